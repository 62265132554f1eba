"""Filter and refine gives the scan's answers: distributed and local, static and growing repositories, every option."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from sessionsim.config import BoundedOptions, GeneratorParams, ProblemParams
from sessionsim.functions import metrics
from sessionsim.operators import bounds, topk
from sessionsim.operators.bounded import BoundedSearch, run
from sessionsim.operators.index import ActionIndex, LocalTree, check_ids, dictionary, postings
from sessionsim.operators.local import LocalRepository, LocalSearch, closed_form, measured
from sessionsim.plans import bounded_queries, evaluate
from sessionsim.sources import synth
from sessionsim.sources.repositories import REPOSITORIES, unpack

P = ProblemParams()


def random_repository(seed, n=60, kinds=12):
    rng = np.random.default_rng(seed)
    points = [p.tolist() for p in rng.uniform(0, 1 / np.sqrt(2), size=(kinds, 2))]
    rows = [(i, [points[a] for a in rng.integers(kinds, size=rng.integers(1, 9))]) for i in range(n)]
    return LocalRepository.of(rows, metrics.BOX).index(capacity=4), points, rng


def rounded(answer):
    return [(round(s, 9), i, n) for s, i, n in answer]


OPTIONS = [BoundedOptions(), BoundedOptions(use_one=False), BoundedOptions(use_two=False), BoundedOptions(use_one=False, use_two=False), BoundedOptions(use_tree=False), BoundedOptions(use_early_exit=False)]


@pytest.mark.parametrize("beta", [0.3, 0.9, 1.0])
@pytest.mark.parametrize("options", OPTIONS, ids=str)
def test_local_bounded_equals_scan(beta, options):
    for seed in range(12):
        repo, points, rng = random_repository(seed)
        params = ProblemParams(beta, float(rng.choice([0.05, 0.1, 1.0])), int(rng.choice([1, 3, 6])))
        searches = [LocalSearch(repo, params, "step"), LocalSearch(repo, params, "bounded", options), LocalSearch(repo, params, "matrix"), LocalSearch(repo, params, "naive")]
        for _ in range(7):
            action = points[rng.integers(len(points))]
            answers = [rounded(s.act(action)) for s in searches]
            assert answers[0] == answers[1] == answers[2] == answers[3]
            if rng.random() < 0.3:
                searches[1].idle(int(rng.integers(200)))


def test_literal_note_for_beta_one_loses_answers():
    """With beta 1 the printed middle term is 0: a session whose unseen steps add up is then cut off although it wins."""
    params = ProblemParams(1.0, 0.1, 1)
    unseen, true_gain = params.unseen_gain(2, literal_note=True), params.unseen_gain(2)
    best, similarity, exact = 1.0, 1.0, 3.0  # three equal actions, state last computed at step 1
    assert best + unseen + similarity < exact <= best + true_gain + similarity


def test_floor_and_radius_of_the_worked_example():
    letter = metrics.LetterCase()
    repo = LocalRepository.of([(1, list("abcAB")), (2, list("ABabc"))], letter).index()
    search = LocalSearch(repo, ProblemParams(k=1), "bounded")
    for a in "ABAB":
        answer = search.act(a)
    assert answer[0][1:] == (1, 5) and abs(answer[0][0] - 2.2788) < 1e-4
    floor = 1.9509
    assert abs(bounds.radius(floor, answer[0][0], P) - 0.895) < 1e-3
    assert P.beta * answer[0][0] - P.delta <= floor + 1e-4
    answer = search.act("c")
    assert answer[0][1:] == (2, 5) and abs(answer[0][0] - 2.6950) < 1e-4


def test_closed_forms():
    repo, points, _ = random_repository(3)
    for method in ("naive", "matrix", "step"):
        s = LocalSearch(repo, P, method)
        for t in range(1, 5):
            s.act(points[t])
            assert s.ledger.total(t) == closed_form(method, repo.lengths, t)


def test_idle_time_changes_no_answer_and_saves_work():
    repo, points, rng = random_repository(5, n=150)
    actions = [points[i] for i in rng.integers(len(points), size=6)]
    spent = []
    answers = []
    for idle in (0, 200, 10_000):
        s = LocalSearch(repo, ProblemParams(k=3), "bounded")
        for a in actions:
            answer = s.act(a)
            s.idle(idle)
        answers.append(rounded(answer))
        spent.append(sum(o for _, seg, o, _ in s.ledger.rows if seg in ("floor", "candidates")))
    assert answers[0] == answers[1] == answers[2] and spent[0] >= spent[1] >= spent[2]


@pytest.mark.parametrize("metric,items", [(metrics.BOX, [p.tolist() for p in np.random.default_rng(1).uniform(0, 0.5, size=(400, 3))]), (metrics.LetterCase(), list("abcABCabc")), (metrics.EditShare(), ["a", "ab", "abc", "b", "xyz", "xy", ""] * 5)])
@pytest.mark.parametrize("split", ["sum_radii", "random", "balanced"])
def test_tree_equals_brute_force(metric, items, split):
    tree = LocalTree(items, metric, capacity=5, split=split)
    for q in items[:5]:
        d = metric.block([q], items)[0]
        for r in (0.0, 0.1, 0.4, 1.0):
            found, distances, _ = tree.range(q, r)
            assert sorted(found.tolist()) == np.flatnonzero(d <= r + 1e-9).tolist() and np.allclose(distances, d[found])
        ids, distances, _ = tree.nearest(q, 7)
        assert np.allclose(distances, np.sort(d)[:7])
    assert LocalTree([], metric).range("x", 1.0)[0].size == 0


def test_distributed_index(spark, small):
    rows = REPOSITORIES["vectors"].long(spark, small)
    actions = dictionary(rows)
    check_ids(actions)
    index = ActionIndex.build(actions.where("action_id % 3 <> 0"), metrics.CHORD, leaf_actions=60).insert(actions)
    all_ = actions.collect()
    query = all_[0].payload
    d = metrics.CHORD.block([query], [r.payload for r in all_])[0]
    for radius in (0.5, 0.65):
        got = {r.action_id for r in index.range([(1, query, radius)]).where("action_id IS NOT NULL").collect()}
        assert got == {r.action_id for r, x in zip(all_, d, strict=True) if x <= radius}
    near = [r.distance for r in index.nearest(query, 5).collect()]
    assert np.allclose(near, np.sort(d)[:5])


@pytest.mark.parametrize("tree", [False, True])
def test_distributed_bounded_equals_scan(spark, small, tree):
    from sessionsim.plans.search_queries import opened, searched

    spec = REPOSITORIES["orders"]
    repo, live = opened(spark, small, "orders", 4)
    long = unpack(repo)
    index = ActionIndex.build(dictionary(long), spec.metric, leaf_actions=300) if tree else None
    search = BoundedSearch(repo, spec.metric, P, BoundedOptions(use_tree=tree), index, postings(long) if tree else None)
    got = topk.rounded(run(search, live.withColumn("user", F.lit(7).cast("bigint")), 4, idle_ops=100)).collect()
    want = searched(spark, small, "orders", "step", actions=4).collect()
    assert sorted(map(tuple, got)) == sorted(map(tuple, want))
    assert {x["segment"] for x in search.ledger} >= {"full", "floor", "candidates"}


def test_late_arrivals_are_found(spark, small):
    from oracle import same

    for name in ("append_mid_session", "extend_mid_session"):
        same(spark, small, bounded_queries.queries()[name], bounded_queries.oracle_sql()[name])


def test_generator_is_the_same_on_any_partitioning(spark):
    g = GeneratorParams(sessions=60, clusters=10, dims=4, actions_per_cluster=5, random_share=0.0, seed_share=0.1)
    a = sorted(map(tuple, synth.sessions(spark, g).collect()))
    b = sorted(map(tuple, synth.sessions(spark, g).repartition(7).collect()))
    assert a == b
    points = {r.action_id: (r.cluster, r.payload) for r in synth.actions(spark, g).collect()}
    assert all(0 <= x <= 1 / np.sqrt(4) + 1e-12 for _, p in points.values() for x in p)
    # without random actions every session follows the clusters of one seed session
    by = {}
    for s, pos, action in a:
        by.setdefault(s, []).append(points[action][0])
    seeds = [by[s] for s in range(6)]
    assert all(any(all(c == seed[i % len(seed)] for i, c in enumerate(by[s])) for seed in seeds) for s in by if s >= 6)


def test_sweep_trends(spark, small):
    rows = {(r.value, r.method): r for r in evaluate.run_sweep(spark, small, "idle", n=4).collect()}
    assert all(r.agrees for r in rows.values())
    assert rows[100_000.0, "bounded"].mean_ops <= rows[0.0, "bounded"].mean_ops
    assert rows[100_000.0, "bounded"].model_ops <= rows[0.0, "bounded"].model_ops and rows[0.0, "step"].model_ops is None
    assert all(r.peak_mb * 2**20 > r.state_bytes for r in rows.values())
    cost = {r.method: r.mean_ops for r in evaluate.comparison(spark, small, "orders", n=4).collect()}
    assert cost["naive"] > cost["matrix"] > cost["step"]


def test_metricised_baselines(spark, small):
    safe = evaluate.metricised(spark, small, "shift").first()
    assert safe.recall == 1.0 and safe.ops >= safe.naive_ops  # a safe constant leaves nothing to prune
    assert evaluate.metricised(spark, small, "modifier").first().recall > 0


def test_more_answers_than_prefixes(spark):
    repo = spark.createDataFrame([(1, 2, ["a", "b"]), (2, 1, ["a"])], "session_id bigint, len int, payloads array<string>")
    search = BoundedSearch(repo, metrics.LetterCase(), ProblemParams(k=10), BoundedOptions(use_tree=False))
    for a in "ab":
        answer = search.act(spark.createDataFrame([(1, a)], "user bigint, payload string"))
    assert answer.count() == 3


def test_users_with_steps_of_their_own(spark):
    """Users start late, pause and go on; sessions arrive while some of them pause. Each gets the answers of a scan."""
    rng = np.random.default_rng(11)
    letter = metrics.LetterCase()
    rows = [(i, [str(c) for c in rng.choice(list("abcAB"), size=rng.integers(1, 7))]) for i in range(40)]
    frame = lambda some: spark.createDataFrame([(i, len(a), a) for i, a in some], "session_id bigint, len int, payloads array<string>")
    params = ProblemParams(k=3)
    search = BoundedSearch(frame(rows[:25]), letter, params, BoundedOptions(use_tree=False))
    history = {}
    for turn, acting in enumerate([{1: "a"}, {1: "B", 2: "c"}, {2: "A"}, {1: "c", 3: "b"}, {2: "B", 3: "a", 1: "a"}]):
        if turn == 3:
            search.append(frame(rows[25:]))
        answer = search.act(spark.createDataFrame(list(acting.items()), "user bigint, payload string"))
        have = LocalRepository.of(rows if turn >= 3 else rows[:25], letter)
        for user, action in acting.items():
            history.setdefault(user, []).append(action)
            scan = LocalSearch(have, params, "step")
            for a in history[user]:
                want = scan.act(a)
            got = [(round(r.score, 9), r.session_id, r.prefix_len) for r in answer.where(F.col("user") == user).orderBy("rank").collect()]
            assert got == rounded(want) and answer.where(F.col("user") == user).first().t == len(history[user])
        search.idle(30, order="highest_ceiling" if turn % 2 else "stalest")


class Counted(metrics.Euclid):
    """Counts every distance that is evaluated."""

    calls = 0

    def block(self, xs, ys):
        Counted.calls += len(xs) * len(ys)
        return super().block(xs, ys)

    def gaps(self, query, packed, some):
        Counted.calls += len(some)
        return super().gaps(query, packed, some)


@pytest.mark.parametrize("method", ["naive", "matrix", "step", "bounded"])
def test_ledger_counts_every_call(method):
    plain, points, rng = random_repository(9, n=120)
    Counted.calls = 0
    rows = [(int(i), [plain.payloads[a] for a in s[:n]]) for i, s, n in zip(plain.ids, plain.sessions, plain.lengths, strict=True)]
    repo = LocalRepository.of(rows, Counted()).index(capacity=4)
    assert Counted.calls == repo.tree.built > 0
    search = LocalSearch(repo, ProblemParams(0.5, 0.1, 3), method)
    for t in range(1, 7):
        Counted.calls = 0
        search.act(points[rng.integers(len(points))])
        if method == "bounded":
            search.idle(40)
        assert Counted.calls == search.ledger.total(t, idle=True, calls=True)
        if method in ("naive", "matrix"):
            assert Counted.calls == closed_form(method, repo.lengths, t)


def test_cost_formula_is_the_cost_when_sessions_are_of_one_length():
    """Without an early exit every candidate is caught up, so the formula is exact but for the floor."""
    rng = np.random.default_rng(8)
    points = [p.tolist() for p in rng.uniform(0, 0.7, size=(9, 2))]
    repo = LocalRepository.of([(i, [points[a] for a in rng.integers(9, size=5)]) for i in range(80)], metrics.BOX).index(capacity=4)
    seen = 0
    for _ in range(10):
        r = measured(repo, [points[a] for a in rng.integers(9, size=6)], ProblemParams(0.5, 0.1, 3), "bounded", BoundedOptions(use_early_exit=False))
        assert r["mean_length"] == 5 and r["candidates"] == (r["n_candidates"] + r["missing"]) * r["mean_length"]
        assert r["ops"] == r["tree"] + r["floor"] + r["candidates"] and r["peak_mb"] > 1
        seen += r["n_candidates"]
    assert seen


def test_a_stored_tree_is_only_descended(spark):
    items = [p.tolist() for p in np.random.default_rng(2).uniform(0, 0.5, size=(500, 3))]
    tree = LocalTree(items, Counted(), capacity=5)
    Counted.calls = 0
    held = LocalTree(items, Counted(), nodes=tree.nodes)
    assert Counted.calls == held.built == 0
    for r in (0.01, 0.1, 0.3):
        Counted.calls = 0
        found, _, evaluated = held.range(items[7], r)
        assert Counted.calls == evaluated and (r > 0.1 or evaluated < 250) and sorted(found) == sorted(tree.range(items[7], r)[0])


@pytest.mark.parametrize("name", ["events", "orders", "lines", "turns", "vectors", "tags"])
def test_packed_payloads_have_the_distances_of_blocks(spark, small, name):
    """From Python payloads and from an Arrow column alike."""
    from sessionsim.plans.evaluate import plain

    spec = REPOSITORIES[name]
    frame = spec.long(spark, small).select("payload").limit(300)
    column = frame.toArrow()["payload"].combine_chunks()
    rows = [plain(r.payload) for r in frame.collect()]
    some = np.arange(len(rows))[3::2]
    for q in rows[:5]:
        want = spec.metric.block([q], rows)[0][some]
        for packed in (spec.metric.pack(rows), spec.metric.pack(column)):
            assert np.allclose(spec.metric.gaps(q, packed, some), want, atol=1e-12)
        part = column.slice(10, 50)
        assert np.allclose(spec.metric.gaps(q, spec.metric.pack(part), np.arange(50)), spec.metric.block([q], rows[10:60])[0], atol=1e-12)


def test_index_grows_and_splits_as_actions_arrive(spark):
    """Many small additions: leaves of their own, merged from time to time, and groups no pivot tells apart are cut."""
    rng = np.random.default_rng(6)
    points = [p.tolist() for p in rng.uniform(0, 0.7, size=(240, 2))]
    frame = lambda some: spark.createDataFrame([(i, points[i]) for i in some], "action_id bigint, payload array<double>")
    index = ActionIndex.build(frame(range(60)), metrics.BOX, leaf_actions=10)
    for at in range(60, 240, 60):
        index = index.insert(frame(range(at - 5, at + 60)), most=2)
    assert sum(h[3] for h in index.heads) == 240 and len(index.added) <= 2 and index.leaves.count() == len(index.heads)
    for radius in (0.05, 0.3):
        got = sorted(r.action_id for r in index.range([(1, points[3], radius)]).where("action_id IS NOT NULL").collect())
        assert got == np.flatnonzero(metrics.BOX.block([points[3]], points)[0] <= radius).tolist()
    same = spark.createDataFrame([(i, [0.2, 0.2]) for i in range(100)], "action_id bigint, payload array<double>")
    flat = ActionIndex.build(same, metrics.BOX, leaf_actions=5)
    assert len(flat.heads) > 1 and flat.range([(1, [0.2, 0.2], 0.0)]).where("action_id IS NOT NULL").count() == 100


def test_arrivals_are_found_through_the_index(spark, small):
    """With the index on: sessions that arrive before steps 2 to 4, and many small arrivals, against the scan."""
    spec = REPOSITORIES["orders"]
    from sessionsim.plans.search_queries import opened, searched

    repo, live = opened(spark, small, "orders", 4)
    repo = repo.cache()
    begun = repo.where("session_id % 4 = 0")
    search = BoundedSearch(begun, spec.metric, P, BoundedOptions(), ActionIndex.build(dictionary(unpack(begun)), spec.metric, leaf_actions=100), postings(unpack(begun)))
    for t in range(1, 5):
        if t > 1:
            search.append(repo.where(f"session_id % 4 = {t - 1}"))
        answer = search.act(live.where(F.col("t") == t).select(F.lit(7).alias("user"), "payload"))
    want = searched(spark, small, "orders", "step", actions=4).where("t = 4").collect()
    assert sorted(map(tuple, topk.rounded(answer).collect())) == sorted(map(tuple, want))
    assert {"build", "tree"} <= {x["segment"] for x in search.ledger}


@pytest.fixture(scope="session")
def many_sessions(tmp_path_factory):
    """Over 20,000 sessions of orders and of events, nearly all of one action and of few kinds."""
    import duckdb

    at = tmp_path_factory.mktemp("many")
    some = "SELECT i, CASE WHEN i < 60 THEN i % 3 + 2 ELSE 1 END AS n FROM range(21000) t(i)"
    each = f"SELECT i, j, hash(i * 7 + j) % 97 AS h FROM ({some}), range(4) s(j) WHERE j < n"
    stamp = "TIMESTAMP '2024-01-01' + to_seconds(j)"
    duckdb.sql(f"COPY (SELECT i * 10 + j AS event_id, {stamp} AS ts, i AS user_id, 'e' || h % 5 AS event_type, (h % 7)::DOUBLE AS value, '{{\"k\": ' || h % 3 || '}}' AS props FROM ({each})) TO '{at}/events.parquet'")
    duckdb.sql(f"COPY (SELECT i * 10 + j AS o_orderkey, i AS o_custkey, substr('OFP', (h % 3 + 1)::INTEGER, 1) AS o_orderstatus, (h * 100)::DOUBLE AS o_totalprice, {stamp} AS o_orderdate, 'p' || h % 5 AS o_orderpriority FROM ({each})) TO '{at}/orders.parquet'")
    return str(at)


def test_cost_report_of_many_sessions(spark, many_sessions):
    rows = {r.radius: r for r in evaluate.cost_report(spark, many_sessions).collect()}
    assert len(rows) == 6 and all(0 < r.predicted and 0 < r.measured <= 2 * r.actions for r in rows.values())
    assert sum(r.measured for r in rows.values()) > 0 and rows[0.02].measured <= rows[0.8].measured


def test_level_report_counts_every_tree(spark, small, many_sessions):
    splits = {r.split for r in evaluate.level_report(spark, many_sessions).collect()}
    assert splits == {"sum_radii", "random", "balanced"}
    roots = {r.split: r.nodes for r in evaluate.level_report(spark, small, sessions=30).collect() if r.level == 0}
    assert set(roots.values()) == {-(-REPOSITORIES["events"].packed(spark, small).count() // 30)}


def test_method_choice_of_many_sessions(spark, many_sessions, small):
    rows = bounded_queries.method_choice(spark, many_sessions).collect()
    assert len(rows) == 12 and all(r.method == "step" for r in rows if r.radius == 1.0)
    assert {r.method for r in evaluate.choices(spark, small).collect()} == {"step", "bounded"}


def test_grid_accuracy_of_many_sessions_and_by_shard(spark, many_sessions, small):
    assert evaluate.grid_accuracy(spark, many_sessions, n=3).count() == 8
    whole, parts = ({(r.beta, r.delta, r.k): r.hit_rate for r in evaluate.grid_accuracy(spark, small, n=10, sessions=most).collect()} for most in (20_000, 40))
    assert whole == parts
    # by hand, one search after the other
    repo = evaluate.localised(spark, small, "orders")
    key = lambda p: (p["priority"], p["status"])
    packed = REPOSITORIES["orders"].packed(spark, small).where("len >= 3")
    hits = 0
    held = [r.session_id for r in packed.orderBy(F.xxhash64("session_id", F.lit(5)), "session_id").limit(10).collect()]
    for session in held:
        row = repo.ids.tolist().index(session)
        actions = repo.sessions[row, : repo.lengths[row]]
        search, votes = LocalSearch(repo, ProblemParams(0.9, 0.1, 4), "step", skip=session), {}
        for a in actions[:-1]:
            answer = search.act(repo.payloads[a])
        for score, other, n in answer:
            at = repo.ids.tolist().index(other)
            if n < repo.lengths[at]:
                kind = key(repo.payloads[repo.sessions[at, n]])
                votes[kind] = votes.get(kind, 0.0) + score
        hits += key(repo.payloads[actions[-1]]) in sorted(votes, key=lambda x: (-votes[x], x))[:5]
    assert whole[0.9, 0.1, 4] == hits / len(held)


def test_bounded_searches_pack_their_repository_once(spark, small):
    from sessionsim.plans.search_queries import opened

    repo, live = opened(spark, small, "orders", 4, once=True)
    plain, same_live = opened(spark, small, "orders", 4)
    assert "Exchange" not in repo._jdf.queryExecution().executedPlan().toString()
    assert sorted(repo.collect()) == sorted(plain.collect()) and live.collect() == same_live.collect()
