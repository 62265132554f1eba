"""What lets the searches finish over large tables."""

import numpy as np
from pyspark.sql import functions as F

from sessionsim.config import ProblemParams
from sessionsim.functions import kernels, metrics
from sessionsim.operators import index, scans, topk
from sessionsim.operators.bounded import advanced
from sessionsim.operators.local import LocalRepository, LocalSearch
from sessionsim.plans import evaluate
from sessionsim.sources.repositories import pack


def repository(spark, sessions: int = 300):
    rows = spark.range(sessions).select(F.col("id").alias("session_id"), F.explode(F.sequence(F.lit(1), (F.col("id") % 7 + 1).cast("int"))).alias("pos"))
    return pack(rows.withColumn("payload", F.array(F.pmod(F.xxhash64("session_id", "pos"), F.lit(97)) / 97.0, F.pmod(F.xxhash64("pos", "session_id"), F.lit(89)) / 89.0)))


def test_naive_gives_its_best_per_batch_and_equals_the_step_scan(spark):
    repo, params = repository(spark).coalesce(2).cache(), ProblemParams(k=5)
    live = spark.createDataFrame([(1, [0.1, 0.2]), (2, [0.5, 0.5]), (3, [0.9, 0.1])], "t int, payload array<double>")
    metric = metrics.Euclid(2.0)
    naive = scans.naive(repo, live, metric, params)
    assert naive.count() <= 2 * 3 * 5  # before, a row for every prefix and step
    ranked = lambda rows: [(r.t, r["rank"], r.session_id, r.prefix_len, round(r.score, 9)) for r in topk.take(rows, 5, ["t"]).orderBy("t", "rank").collect()]
    assert ranked(naive) == ranked(scans.replay_arrow(repo, live, metric, params))


def test_actions_are_dealt_by_batches_and_postings_need_no_exchange(spark):
    rng = np.random.default_rng(3)
    points, pivots = rng.random((500, 2)), rng.random((9, 2))
    actions = spark.createDataFrame([(i, i % 2, x.tolist()) for i, x in enumerate(points)], "action_id bigint, held int, payload array<double>")
    dealt = index._dealt(actions, [(i % 2, i, x.tolist()) for i, x in enumerate(pivots)], metrics.Euclid(2.0))
    d = ((points[:, None, :] - pivots[None, :, :]) ** 2).sum(axis=2)
    d[np.arange(500)[:, None] % 2 != np.arange(9)[None, :] % 2] = np.inf
    assert {r.action_id: r.part for r in dealt.collect()} == dict(enumerate(d.argmin(axis=1).tolist()))
    repo = repository(spark).localCheckpoint()
    held = index.occurrences(repo)
    assert "Exchange" not in held._jdf.queryExecution().executedPlan().toString()
    from sessionsim.sources.repositories import unpack

    assert sorted(map(tuple, held.collect())) == sorted((r.action_id, r.session_id) for r in index.postings(unpack(repo)).collect())


def test_rows_are_caught_up_by_blocks(spark):
    rng, params = np.random.default_rng(5), ProblemParams()
    lengths, late = rng.integers(1, 40, 60), rng.integers(0, 4, 60)
    vectors = [rng.random(n + 1) * (np.arange(n + 1) > 0) if i % 3 else np.zeros(n + 1) for i, n in enumerate(lengths)]
    sims = [rng.random((m, n)) for m, n in zip(late, lengths)]
    rows = [(1, i, 0, int(n), 3, v.tolist() if i % 3 else None, s.tolist()) for i, (n, v, s) in enumerate(zip(lengths, vectors, sims))]
    found = advanced(spark.createDataFrame(rows, "user bigint, session_id bigint, since int, len int, now int, vec array<double>, sims array<array<double>>").coalesce(1), params).orderBy("session_id").collect()
    done, ops = kernels.advance(vectors, sims, params)
    for r, v, n in zip(found, done, ops, strict=True):
        assert np.allclose(r.vec, v) and np.isclose(r.best, v.max()) and r.ops == n


def test_settings_that_do_not_concern_a_method_are_measured_once(monkeypatch):
    calls = []
    real = evaluate.measured
    monkeypatch.setattr(evaluate, "measured", lambda repo, actions, params, method, *rest: calls.append(method) or real(repo, actions, params, method, *rest))
    rng = np.random.default_rng(1)
    repo = LocalRepository.of([(i, rng.random((1 + i % 6, 2)).tolist()) for i in range(80)], metrics.Euclid(2.0)).index()
    settings = [evaluate.Setting("idle_ops", i, idle_ops=i) for i in (0, 50, 500)]
    live = rng.random((3, 2)).tolist()
    out = evaluate._run([(s, m, 0, 5, live) for s in settings for m in ("step", "bounded")], lambda _: repo, [c.split()[0] for c in evaluate.RESULT.split(", ")])
    assert calls.count("step") == 1 and calls.count("bounded") == 3 and len(out) == 6
    assert len({str([(x["session_id"], x["prefix_len"]) for x in a]) for a in out["answer"]}) == 1


def test_idle_seconds_find_the_order_once(monkeypatch):
    rng = np.random.default_rng(2)
    repo = LocalRepository.of([(i, rng.random((1 + i % 9, 2)).tolist()) for i in range(400)], metrics.Euclid(2.0)).index()
    search, exact = LocalSearch(repo, ProblemParams(k=3), "bounded"), LocalSearch(repo, ProblemParams(k=3), "step")
    orders = []
    monkeypatch.setattr(search, "_stale", lambda order, held=search._stale: orders.append(order) or held(order))
    for a in rng.random((5, 2)).tolist():
        assert [(s, n) for _, s, n in search.act(a)] == [(s, n) for _, s, n in exact.act(a)]
        search.idle_for(30.0, portion=100)
        assert (search.tau == search.t).all()
    assert len(orders) == 5
