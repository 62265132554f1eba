import numpy as np
import pytest
from pyspark.sql import functions as F

from sessionsim.functions import metrics

rng = np.random.default_rng(4)
SAMPLES = {
    "discrete": (metrics.Discrete(), list("abcab")),
    "letters": (metrics.LetterCase(), list("abcABC")),
    "order": (metrics.ORDER, [{"priority": str(rng.integers(3)), "status": str(rng.integers(2)), "price": float(rng.uniform(0, 9e5))} for _ in range(20)]),
    "jaccard": (metrics.Jaccard(), [[*x] for x in ("ab", "bc", "abc", "", "d", "abcd")]),
    "box": (metrics.BOX, list(rng.uniform(0, 1 / np.sqrt(5), size=(20, 5)))),
    "angular": (metrics.Angular(), list(rng.normal(size=(15, 4)))),
    "edit": (metrics.EditShare(), ["", "a", "ab", "abc", "xbc", "kitten", "sitting"]),
    "bag": (metrics.AttributeBag(), [{"a": "1"}, {"a": "2"}, {"a": "1", "b": "1"}, {}]),
    "turn": (metrics.TURN, [{"role": r, "tokens": t} for r in "xy" for t in (["a"], ["a", "b"], [])]),
}


@pytest.mark.parametrize("name", SAMPLES)
def test_is_a_metric(name):
    metrics.validate_metric(*SAMPLES[name])


def test_one_minus_cosine_is_refused():
    class Cosine(metrics.ActionMetric):
        def block(self, xs, ys):
            x, y = np.array(xs), np.array(ys)
            return 1 - (x / np.linalg.norm(x, axis=1, keepdims=True)) @ (y / np.linalg.norm(y, axis=1, keepdims=True)).T

    with pytest.raises(metrics.Violation):
        metrics.validate_metric(Cosine(), [[1, 0], [1, 1], [0, 1]])


def test_columns_equal_blocks(spark):
    kinds = {"letters": "string", "jaccard": "array<string>", "edit": "string", "box": "array<double>", "angular": "array<double>", "order": "struct<priority:string,status:string,price:double>", "bag": "map<string,string>"}
    for name, kind in kinds.items():
        metric, sample = SAMPLES[name]
        sample = [s.tolist() if isinstance(s, np.ndarray) else s for s in sample]
        df = spark.createDataFrame([(i, j, a, b) for i, a in enumerate(sample) for j, b in enumerate(sample)], f"i int, j int, a {kind}, b {kind}")
        got = {(r.i, r.j): r.d for r in df.select("i", "j", metric.column(F.col("a"), F.col("b")).alias("d")).collect()}
        want = metric.block(sample, sample)
        assert all(abs(want[i, j] - d) < 1e-7 for (i, j), d in got.items()), name
