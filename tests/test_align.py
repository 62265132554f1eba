"""The measure: worked example, agreement of all forms, invariants."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from sessionsim.config import ProblemParams
from sessionsim.functions import align, kernels, metrics
from sessionsim.operators.metricise import score_of

P = ProblemParams()
LETTER = metrics.LetterCase()
VECTORS = {
    ("ABAB", "abcAB"): [0, 0.3500, 0.9050, 0.7145, 1.3209, 2.2788],
    ("ABAB", "ABabc"): [0, 0.8000, 1.8100, 1.6695, 2.0925, 1.7833],
    ("ABABc", "abcAB"): [0, 0.2150, 0.7145, 1.7330, 1.4597, 1.9509],
    ("ABABc", "ABabc"): [0, 0.6200, 1.5290, 1.5661, 1.7833, 2.6950],
    ("ABABC", "abcAB"): [0, 0.2150, 0.7145, 1.2330, 1.0888, 1.9509],
    ("ABABC", "ABabc"): [0, 0.6200, 1.5290, 1.4661, 1.7833, 2.1950],
}


def vector(live, session, params=P, metric=LETTER):
    v = np.zeros((1, len(session) + 1))
    for a in live:
        v = kernels.step(v, 1 - metric.block([a], list(session)), params)
    return v[0]


@pytest.mark.parametrize("pair", VECTORS)
def test_worked_example(pair):
    assert np.allclose(vector(*pair), VECTORS[pair], atol=5e-5)


def test_matrix_corner_and_rescaling():
    sims = 1 - LETTER.block(list("ABAB"), list("abcAB"))
    cells = kernels.full_matrix(sims, P)
    assert round(cells[4, 5], 2) == 2.28
    # inner cells of the last row, rescaled, are the prefixes' scores; any inner cell is that of its own prefix pair
    assert np.allclose([cells[4, j] / P.beta ** (5 - j) for j in range(6)], VECTORS["ABAB", "abcAB"], atol=5e-5)
    inner = kernels.full_matrix(sims[:2, :3], P)
    assert np.allclose(cells[2, 3] / P.beta ** (2 + 2), inner[2, 3])


def test_spark_forms_agree(spark):
    rng = np.random.default_rng(1)
    words = ["".join(rng.choice(list("abcABC"), size=rng.integers(1, 7))) for _ in range(12)]
    df = spark.createDataFrame([([*"abAcB"], [*w]) for w in words], "live array<string>, session array<string>")
    for params in (P, ProblemParams(1.0, 0.1), ProblemParams(0.3, 0.5)):
        got = df.select(
            align.prefix_vector(F.col("live"), F.col("session"), LETTER, params).alias("a"), align.prefix_vector_of_matrix(F.col("live"), F.col("session"), LETTER, params).alias("b"),
            align.score(F.col("live"), F.col("session"), LETTER, params).alias("s"), align.score(F.col("live"), F.col("session"), LETTER, params, read="max", decay_gaps=False).alias("m"),
        ).collect()
        for word, row in zip(words, got, strict=True):
            want = vector("abAcB", word, params)
            assert np.allclose(row.a, want) and np.allclose(row.b, want) and np.isclose(row.s, want[-1])
            assert row.m >= -1e-12


def test_invariants_of_the_score():
    rng = np.random.default_rng(2)
    for _ in range(200):
        a, b = ("".join(rng.choice(list("abAB"), size=rng.integers(1, 8))) for _ in range(2))
        params = ProblemParams(float(rng.choice([0.3, 0.9, 1.0])), float(rng.choice([0.0, 0.1, 1.0])))
        s = score_of(a, b, LETTER, params)
        assert -1e-12 <= s <= params.cap(min(len(a), len(b))) + 1e-9
        assert np.isclose(s, score_of(b, a, LETTER, params))
        # a whole prefix never scores below a shorter stretch with the same end
        assert s >= score_of(a, b[-1:], LETTER, params) - 1e-9


def test_trace_of_the_worked_example():
    moves = kernels.trace(1 - LETTER.block(list("ABAB"), list("abcAB")), P)
    assert moves == [(1, 1, "match"), (2, 2, "match"), (2, 3, "skip_right"), (3, 4, "match"), (4, 5, "match")]


def test_catch_up_equals_single_steps():
    rng = np.random.default_rng(3)
    lengths = rng.integers(1, 30, size=40)
    sims = [[rng.random(n) for _ in range(rng.integers(0, 5))] for n in lengths]
    done, ops = kernels.advance([np.zeros(n + 1) for n in lengths], sims, P)
    for n, many, got, spent in zip(lengths, sims, done, ops, strict=True):
        v = np.zeros((1, n + 1))
        for s in many:
            v = kernels.step(v, s[None, :], P)
        assert np.allclose(v[0], got) and spent == n * len(many)


def test_parameters_are_checked():
    for bad in ((0.0, 0.1, 3), (1.1, 0.1, 3), (0.9, -0.1, 3), (0.9, 1.1, 3), (0.9, 0.1, 0)):
        with pytest.raises(ValueError):
            ProblemParams(*bad)
    assert ProblemParams(beta=1.0).unseen_gain(4) == 3 and ProblemParams(beta=1.0).unseen_gain(4, literal_note=True) == 0


def test_golden_rows_of_orders(spark):
    """Customer 1's first six orders against all other customers, with priority and status at one half each."""
    from sessionsim.operators import scans, topk
    from sessionsim.sources.repositories import REPOSITORIES

    packed = REPOSITORIES["orders"].packed(spark, "/root/testdata/sf0.01")
    _, live = scans.live_session(packed, 6, session_id=1)
    repo = packed.where("session_id <> 1")
    rows = topk.take(scans.replay_arrow(repo, live, metrics.ORDER_PLAIN, P, every=False), 5).orderBy("rank").collect()
    want = [(79, 6, 3.076194268), (1093, 10, 3.039389322), (348, 12, 3.010157929), (505, 8, 3.006762059), (905, 4, 2.997541000)]
    assert [(r.session_id, r.prefix_len, round(r.score, 9)) for r in rows] == want


def test_stated_invariants():
    from sessionsim.plans import invariants

    assert invariants.floor_ok(1.951, 2.2788, P) and not invariants.floor_ok(1.5, 2.2788, P)
    assert invariants.prefix_dominates("ABAB", "abcAB", LETTER, P)
    assert invariants.proper(1.0, 0.5, 0.0) and invariants.proper(0.1, 0.5, 0.6) and not invariants.proper(0.1, 0.5, 0.4)
    assert invariants.same_answers([(1.0, 1, 2)], [(1.0 + 1e-12, 1, 2)])


def test_other_measures():
    from sessionsim.functions.others import edits, warping

    assert warping("aab", "ab", metrics.Discrete()) == 0 and edits("kitten", "sitting", metrics.Discrete()) == 3
