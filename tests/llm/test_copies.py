"""Nearest neighbours where many vectors are equal or point the same way."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from sessionsim.llm import forest


@pytest.mark.parametrize("scaled", [False, True])
@pytest.mark.parametrize("part", [0.6, 1.0])
def test_large_groups_of_copies(spark, part, scaled):
    rng = np.random.default_rng(4)
    x = rng.normal(size=(2000, 8))
    x[: int(part * 2000)] = x[0]
    if scaled:  # powers of two keep the direction to the bit
        x[: int(part * 2000)] *= 2.0 ** rng.integers(-9, 9, size=(int(part * 2000), 1))
    ids = rng.permutation(2000)
    df = spark.createDataFrame([(int(i), v.tolist()) for i, v in zip(ids, x)], "vec_id bigint, embedding array<double>")
    got = {(r.query_id, r.vec_id) for r in forest.nearest(df, F.col("vec_id") % 50 == 0, k=5, trees=8, rows=4_000).collect()}
    unit = x / np.linalg.norm(x, axis=1, keepdims=True)
    of_copies = [int(i) for i in ids[: int(part * 2000)] if i % 50 == 0]
    want = {(q, int(i)) for q in of_copies for i in [c for c in np.sort(ids[: int(part * 2000)]) if c != q][:5]}
    assert {q for q, _ in got} == {int(i) for i in ids if i % 50 == 0}
    assert len(want & got) == len(want) and len(got) == 200 and np.isfinite(unit).all()


def test_a_long_run_is_not_cut_and_trees_order_ties_differently():
    keys = np.sort(np.arange(1000, dtype=np.int64))  # one string, all tie bits
    low, high = forest.runs(keys, keys[[0, 500]], np.array([forest.BITS, 3]))
    assert (low.tolist(), high.tolist()) == ([0, 0], [1000, 1000])
    made = forest.Forest(np.ones((4, 3)), trees=6, seed=1)
    ties = made.keys(np.ones((300, 3)), np.arange(300)) & ((1 << forest.TIE_BITS) - 1)
    after = lambda t: {int(a): int(b) for a, b in zip(np.argsort(t), np.roll(np.argsort(t), -1))}
    orders = [after(t) for t in ties]
    assert all(sum(orders[0][i] == o[i] for i in range(300)) < 30 for o in orders[1:])


def test_trees_go_up_together_until_there_are_enough_rows():
    rng = np.random.default_rng(5)
    x = rng.normal(size=(300, 6))
    made = forest.Forest(x, trees=3, seed=2)
    keys = made.keys(x, np.arange(300))
    strings = keys >> forest.TIE_BITS
    bits = forest.common_bits(strings, strings[:, :1])
    assert all(int(b) == next((i for i, (u, v) in enumerate(zip(f"{s:040b}", f"{o:040b}")) if u != v), 40) for s, o, b in zip(strings[1], [strings[1, 0]] * 300, bits[1]))
    sizes = np.array([[(b[1:] >= level).sum() for level in range(forest.BITS + 1)] for b in bits])
    rows = forest.ascent(sizes)
    for step in (0, 2, 3, 60, 100, 119, len(rows) - 1):
        left = [int(forest.lengths(np.int64(step), t, 3)) for t in range(3)]
        assert max(left) - min(left) <= 1  # together
        in_runs = sum(int(np.subtract(*forest.runs(np.sort(k), k[:1], np.array([n]))[::-1])[0]) - 1 for k, n in zip(keys, left))
        met = (forest.step_of(bits[:, 1:]) <= step)
        assert rows[step] == in_runs and (met == (bits[:, 1:] >= np.array(left)[:, None]).any(axis=0)).all()
    for wanted in (1, 10, 200, 10**9):
        step = forest.step_for(sizes, wanted)
        assert (rows[step] >= wanted or step == len(rows) - 1) and (step == 0 or rows[step - 1] < wanted)


def test_recall_and_rows_compared_with_the_registered_parameters():
    """50,000 vectors without structure: at least 0.9 of the true neighbours, and what share of the rows is compared."""
    import inspect

    p = {k: v.default for k, v in inspect.signature(forest.nearest).parameters.items()}
    rng = np.random.default_rng(3)
    x = rng.normal(size=(50_000, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    made = forest.Forest(x[: p["sample_rows"]], p["trees"], p["seed"])
    strings = made.strings(x)
    rows, met, share, found = [], [], [], []
    for q in range(2 * p["probes"]):  # measured on the first queries, judged on others
        score = x @ x[q]
        score[q] = -2
        best = np.argsort(-score)[:5]
        bits = np.delete(forest.common_bits(strings, strings[:, q : q + 1]), q, axis=1)
        sizes = np.array([np.bincount(b, minlength=forest.BITS + 1)[::-1].cumsum()[::-1] for b in bits])
        at = best - (best > q)
        if q < p["probes"]:
            rows.append(forest.ascent(sizes))
            met.append(forest.step_of(bits[:, at]))
        else:
            wanted = forest.enough(rows, met, p["recall"])
            reached = forest.step_of(bits) <= forest.step_for(sizes, wanted)
            share.append(reached.mean())
            found.append(reached[at].mean())
    assert np.mean(found) >= 0.9 and np.mean(share) <= 0.4, (np.mean(found), np.mean(share))
