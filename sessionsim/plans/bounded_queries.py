"""Registered bounded searches, bounds, index searches, dynamics, recommendations and experiments."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import BoundedOptions, ProblemParams
from ..operators import bounds, scans, topk
from ..operators.bounded import BoundedSearch, ledger_frame, run
from ..operators.index import ActionIndex, dictionary, distance_cdf, occurrences, postings
from ..operators.state import cut
from ..sources.repositories import REPOSITORIES, unpack
from . import evaluate, oracle
from .search_queries import P, STEPS, opened

FEW = 4  # steps of the distributed bounded searches


def prepared(spark: SparkSession, sf_dir: str, name: str, params: ProblemParams = P, options: BoundedOptions = BoundedOptions(), actions: int = FEW) -> tuple[BoundedSearch, DataFrame]:
    """A bounded search over a repository, and the stock live session."""
    spec = REPOSITORIES[name]
    repo, live = opened(spark, sf_dir, name, actions, once=True)
    index = held = None
    if options.use_tree:
        index, held = ActionIndex.build(dictionary(unpack(repo)), spec.metric), cut(occurrences(repo))
    return BoundedSearch(repo, spec.metric, params, options, index, held), live.select(F.lit(1).cast("bigint").alias("user"), "t", "payload")


def bounded(spark: SparkSession, sf_dir: str, name: str, params: ProblemParams = P, options: BoundedOptions = BoundedOptions()) -> DataFrame:
    search, live = prepared(spark, sf_dir, name, params, options)
    return topk.rounded(run(search, live, FEW))


def sharded(spark: SparkSession, sf_dir: str, name: str, method: str = "bounded") -> DataFrame:
    """The bounded search of every shard on its own, the answers merged: one job for the whole replay, and no cut on the size of a repository."""
    spec = REPOSITORIES[name]
    repo, live = opened(spark, sf_dir, name, STEPS)
    held = evaluate.shards(repo.select("session_id", "payloads"), spec.metric, least=spark.sparkContext.defaultParallelism)
    return topk.rounded(evaluate.sharded_search(spark, held, live, P, method))


def bounded_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ledger of a bounded search: evaluations by step and segment."""
    search, live = prepared(spark, sf_dir, "orders")
    run(search, live, FEW, idle_ops=5_000)
    return ledger_frame(search).groupBy("t", "segment").agg(F.sum("ops").alias("ops"), F.sum("sessions").alias("sessions"))


def exact_vectors(spark: SparkSession, sf_dir: str, name: str, steps: int) -> tuple[DataFrame, DataFrame]:
    """All prefixes' scores at a step, and the live session."""
    spec = REPOSITORIES[name]
    repo, live = opened(spark, sf_dir, name, STEPS)
    some = live.where(F.col("t") <= steps)
    vectors = repo.crossJoin(F.broadcast(scans.actions_of(some)))
    from ..functions import align

    return vectors.select("session_id", "payloads", align.prefix_vector(F.col("actions"), F.col("payloads"), spec.metric, P).alias("vec")), live


def orders_floor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lower bound of step 6 and what it is made of."""
    before, live = exact_vectors(spark, sf_dir, "orders", STEPS - 1)
    now, _ = exact_vectors(spark, sf_dir, "orders", STEPS)
    prev = cut(topk.take(topk.exploded(cut(before.select("session_id", "vec"))), P.k))
    sessions = prev.select("session_id").distinct()
    held = cut(now.join(F.broadcast(sessions), "session_id").select("session_id", "vec"))
    floor = topk.take(topk.exploded(held), P.k).agg(F.min("score").alias("floor"))
    return prev.agg(F.min("score").alias("prev_kth")).crossJoin(floor).select(F.round(F.col("prev_kth") + F.lit(1e-9), 6).alias("prev_kth"), F.round(F.col("floor") + F.lit(1e-9), 6).alias("floor"))


def orders_ceilings(spark: SparkSession, sf_dir: str, known: int = 3) -> DataFrame:
    """Both upper bounds of every session at step 6, its vector last computed at step 3."""
    spec = REPOSITORIES["orders"]
    from ..functions import align

    before, live = exact_vectors(spark, sf_dir, "orders", STEPS - 1)
    stale, _ = exact_vectors(spark, sf_dir, "orders", known)
    prev = topk.take(topk.exploded(cut(before.select("session_id", "vec"))), P.k).agg(F.min("score").alias("prev_kth"))
    action = live.where(F.col("t") == STEPS).select(F.col("payload").alias("action"))
    rows = stale.crossJoin(F.broadcast(action)).crossJoin(F.broadcast(prev)).withColumn("best_similarity", F.array_max(align.similarities(spec.metric, F.col("action"), F.col("payloads"))))
    one = bounds.ceiling_one(F.col("prev_kth"), F.col("best_similarity"), P)
    two = bounds.ceiling_two(F.array_max("vec"), F.lit(STEPS - known), F.col("best_similarity"), P)
    r = lambda c: F.round(c + F.lit(1e-9), 6)
    return rows.select("session_id", r(F.col("best_similarity")).alias("best_similarity"), r(one).alias("ceiling_one"), r(two).alias("ceiling_two"), r(F.least(one, two)).alias("ceiling"))


def _exact_sql(tail: str) -> str:
    spec = REPOSITORIES["orders"]
    return f"WITH {oracle.live_ctes(spec, STEPS)}, {oracle.steps(spec.metric, P, STEPS)}, {tail}"


_RANKED = "p AS (SELECT session_id, v FROM (SELECT *, row_number() OVER (ORDER BY round(v, 9) DESC, session_id, pos) AS rk FROM v5) WHERE rk <= 12)"
FLOOR_SQL = _exact_sql(f"""{_RANKED}, f AS (SELECT v FROM v6 WHERE session_id IN (SELECT session_id FROM p) ORDER BY v DESC LIMIT 12)
    SELECT round((SELECT min(v) FROM p) + 1e-9, 6) AS prev_kth, round((SELECT min(v) FROM f) + 1e-9, 6) AS floor""")
_SIM = f"max(1.0::DOUBLE - {REPOSITORIES['orders'].metric.sql('q', 'payload')})"
CEILING_SQL = _exact_sql(f"""{_RANKED}, s6 AS (SELECT session_id, {_SIM} AS sim FROM s, (SELECT payload AS q FROM a WHERE t = 6) GROUP BY session_id),
    b3 AS (SELECT session_id, max(v) AS best FROM v3 GROUP BY session_id),
    c AS (SELECT session_id, sim, (SELECT min(v) FROM p) * 0.81::DOUBLE + sim AS one, best * pow(0.81::DOUBLE, 3) + 0.81::DOUBLE + 0.81::DOUBLE * 0.81::DOUBLE + sim AS two FROM s6 JOIN b3 USING (session_id))
    SELECT session_id, round(sim + 1e-9, 6) AS best_similarity, round(one + 1e-9, 6) AS ceiling_one, round(two + 1e-9, 6) AS ceiling_two, round(least(one, two) + 1e-9, 6) AS ceiling FROM c""".replace("b3 AS (SELECT session_id, max", "b_three AS (SELECT session_id, max").replace("JOIN b3 USING", "JOIN b_three USING"))


def orders_candidates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions outside the previous answer whose ceiling reaches the floor, at step 6 with vectors of step 3; the sessions that truly beat the floor are among them."""
    before, _ = exact_vectors(spark, sf_dir, "orders", STEPS - 1)
    prev = topk.take(topk.exploded(cut(before.select("session_id", "vec"))), P.k).select("session_id").distinct()
    floor = orders_floor(spark, sf_dir).select("floor")
    return orders_ceilings(spark, sf_dir).join(F.broadcast(prev), "session_id", "left_anti").crossJoin(F.broadcast(floor)).where("ceiling >= floor").select("session_id", "ceiling")


CANDIDATES_SQL = f"SELECT c.session_id, c.ceiling FROM ({CEILING_SQL}) c, ({FLOOR_SQL}) f WHERE c.ceiling >= f.floor AND c.session_id NOT IN ({_exact_sql(_RANKED + ' SELECT session_id FROM p')})"


def embedding_knn(spark: SparkSession, sf_dir: str, k: int = 10) -> DataFrame:
    """The nearest actions to action 0 through the index."""
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select(F.col("vec_id").alias("action_id"), F.col("embedding").cast("array<double>").alias("payload"))
    metric = REPOSITORIES["vectors"].metric
    index = ActionIndex.build(rows, metric, leaf_actions=200)
    query = rows.where("action_id = 0").first().payload
    return index.nearest(query, k).select(F.col("action_id").alias("vec_id"), F.round(F.col("distance") + F.lit(1e-9), 6).alias("distance"))


def event_range_sessions(spark: SparkSession, sf_dir: str, radius: float = 0.05) -> DataFrame:
    """Sessions with an action within a radius of the live session's first action, and their largest similarity, through tree and postings."""
    repo, live = opened(spark, sf_dir, "events")
    long = unpack(repo)
    index = ActionIndex.build(dictionary(long), REPOSITORIES["events"].metric, leaf_actions=1_000)
    query = live.where("t = 1").first().payload
    found = index.range([(1, query, radius)]).where("action_id IS NOT NULL")
    hits = found.join(postings(long), "action_id").groupBy("session_id").agg(F.max(F.lit(1.0) - F.col("distance")).alias("s"))
    return hits.select("session_id", F.round(F.col("s") + F.lit(1e-9), 6).alias("best_similarity"))


_EVENT_D = REPOSITORIES["events"].metric.sql("q", "payload")
EVENT_RANGE_SQL = f"WITH {oracle.live_ctes(REPOSITORIES['events'], STEPS)} SELECT session_id, round(max(1 - {_EVENT_D}) + 1e-9, 6) AS best_similarity FROM s, (SELECT payload AS q FROM a WHERE t = 1) WHERE {_EVENT_D} <= 0.05 + 1e-9 GROUP BY session_id"


def orders_distance_cdf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distribution of the distance between two kinds of orders."""
    from ..functions.metrics import ORDER_PLAIN

    kinds = REPOSITORIES["orders"].long(spark, sf_dir).select(F.struct("payload.priority", "payload.status").alias("payload")).distinct().withColumn("action_id", F.xxhash64("payload"))
    cdf = distance_cdf(kinds, ORDER_PLAIN)
    return cdf.select(F.round("distance", 6).alias("distance"), F.round("share", 6).alias("share"))


CDF_SQL = """WITH k AS (SELECT DISTINCT o_orderpriority AS p, o_orderstatus AS s FROM orders),
    d AS (SELECT 0.5 * (a.p <> b.p)::INTEGER + 0.5 * (a.s <> b.s)::INTEGER AS distance FROM k a, k b WHERE (a.p, a.s) < (b.p, b.s)),
    c AS (SELECT distance, count(*) AS n FROM d GROUP BY 1)
    SELECT round(distance::DOUBLE, 6) AS distance, round((sum(n) OVER (ORDER BY distance) / sum(n) OVER ())::DOUBLE, 6) AS share FROM c"""


def _growing(spark: SparkSession, sf_dir: str, tree: bool, early: Callable[[DataFrame], DataFrame], arrive: Callable[[BoundedSearch, DataFrame], None]) -> DataFrame:
    """Answers of steps 3 and on of a search that starts over a part of the orders and has the rest arrive between steps 2 and 3."""
    spec = REPOSITORIES["orders"]
    whole, live = opened(spark, sf_dir, "orders", FEW, once=True)
    begun = cut(early(whole))
    index = ActionIndex.build(dictionary(unpack(begun)), spec.metric) if tree else None
    search = BoundedSearch(begun, spec.metric, P, BoundedOptions(use_tree=tree), index, cut(occurrences(begun)) if tree else None)
    out = None
    for t in range(1, FEW + 1):
        if t == 3:
            arrive(search, whole.where("session_id % 5 = 0"))
        answer = search.act(live.where(F.col("t") == t).select(F.lit(1).alias("user"), "payload"))
        if t >= 3:
            out = answer if out is None else out.unionByName(answer)
    return topk.rounded(out)


def append_mid_session(spark: SparkSession, sf_dir: str, tree: bool = False) -> DataFrame:
    """Every fifth session arrives between steps 2 and 3; from then on the answers are those of the whole repository."""
    return _growing(spark, sf_dir, tree, lambda whole: whole.where("session_id % 5 <> 0"), BoundedSearch.append)


def extend_mid_session(spark: SparkSession, sf_dir: str, tree: bool = False) -> DataFrame:
    """Every fifth session has only its first action until step 2 is over; then it has all."""
    short = lambda whole: whole.select("session_id", F.when(F.col("session_id") % 5 == 0, 1).otherwise(F.col("len")).alias("len"), F.when(F.col("session_id") % 5 == 0, F.slice("payloads", 1, 1)).otherwise(F.col("payloads")).alias("payloads"))
    return _growing(spark, sf_dir, tree, short, BoundedSearch.extend)


def _few(name: str, params: ProblemParams = P, since: int = 1) -> str:
    return f"SELECT * FROM ({oracle.topk(REPOSITORIES[name], params, FEW)}) WHERE t >= {since}"


def topk_per_user(spark: SparkSession, sf_dir: str, tree: bool = False) -> DataFrame:
    """Three live sessions at once: customers 1, 2 and 4, each against all others."""
    repo = cut(REPOSITORIES["orders"].packed(spark, sf_dir))
    users = repo.where("len >= 3").orderBy("session_id").limit(3)
    live = cut(users.select(F.col("session_id").alias("user"), F.posexplode(F.slice("payloads", 1, 3)).alias("at", "payload")).select("user", (F.col("at") + 1).alias("t"), "payload"))
    own = cut(users.select(F.col("session_id").alias("user"), "session_id"))
    metric = REPOSITORIES["orders"].metric
    index = ActionIndex.build(dictionary(unpack(repo)), metric) if tree else None
    search = BoundedSearch(repo, metric, P, BoundedOptions(use_tree=tree), index, cut(occurrences(repo)) if tree else None, exclude=own)
    answers = run(search, live, 3).where("t = 3")
    return answers.select("user", F.col("rank").cast("int").alias("rank"), "session_id", "prefix_len", F.round(F.col("score") + F.lit(1e-9), 6).alias("score"))


def _per_user_sql() -> str:
    spec = REPOSITORIES["orders"]
    users = f"SELECT session_id FROM ({spec.sql}) GROUP BY session_id HAVING count(*) >= 3 ORDER BY session_id LIMIT 3"
    parts = []
    for n in range(3):
        ctes = f"r AS MATERIALIZED ({spec.sql}), lv AS (SELECT session_id AS sid FROM ({users}) ORDER BY session_id LIMIT 1 OFFSET {n}), a AS (SELECT pos AS t, payload FROM r, lv WHERE session_id = sid AND pos <= 3), s AS (SELECT session_id, pos, payload FROM r, lv WHERE session_id <> sid)"
        parts.append(f"SELECT * FROM (WITH {ctes}, {oracle.steps(spec.metric, P, 3)} SELECT (SELECT sid FROM lv) AS user, row_number() OVER (ORDER BY round(v, 9) DESC, session_id, pos)::INTEGER AS rank, session_id, pos AS prefix_len, round(v + 1e-9::DOUBLE, 6) AS score FROM v3) WHERE rank <= 12")
    return " UNION ALL ".join(parts)


def best_prefix_per_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The best prefix of each session after six steps, the shortest of equals."""
    now, _ = exact_vectors(spark, sf_dir, "orders", STEPS)
    rows = topk.exploded(cut(now.select("session_id", "vec")))
    w = Window.partitionBy("session_id").orderBy(F.desc(F.round("score", 9)), "prefix_len")
    return rows.withColumn("place", F.row_number().over(w)).where("place = 1").select("session_id", "prefix_len", F.round(F.col("score") + F.lit(1e-9), 6).alias("score"))


BEST_SQL = _exact_sql("m AS (SELECT *, row_number() OVER (PARTITION BY session_id ORDER BY round(v, 9) DESC, pos) AS place FROM v6) SELECT session_id, pos AS prefix_len, round(v + 1e-9, 6) AS score FROM m WHERE place = 1")


def next_action_vote(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Kinds of actions that follow the matched prefixes after six steps, weighed by score."""
    now, _ = exact_vectors(spark, sf_dir, "orders", STEPS)
    answer = topk.take(topk.exploded(cut(now.select("session_id", "vec"))), P.k)
    following = REPOSITORIES["orders"].long(spark, sf_dir).select("session_id", (F.col("pos") - 1).alias("prefix_len"), "payload.priority", "payload.status")
    votes = following.join(F.broadcast(answer.select("session_id", "prefix_len", "score")), ["session_id", "prefix_len"]).groupBy("priority", "status").agg(F.sum("score").alias("w"))
    return votes.select("priority", "status", F.round(F.col("w") + F.lit(1e-9), 6).alias("weight"), F.row_number().over(Window.orderBy(F.desc(F.round("w", 9)), "priority", "status")).alias("rank"))


VOTE_SQL = _exact_sql("""top AS (SELECT session_id, pos, v FROM (SELECT *, row_number() OVER (ORDER BY round(v, 9) DESC, session_id, pos) AS rk FROM v6) WHERE rk <= 12),
    w AS (SELECT (r.payload).priority AS priority, (r.payload).status AS status, sum(v) AS w FROM top JOIN r ON r.session_id = top.session_id AND r.pos = top.pos + 1 GROUP BY 1, 2)
    SELECT priority, status, round(w + 1e-9, 6) AS weight, row_number() OVER (ORDER BY round(w, 9) DESC, priority, status)::INTEGER AS rank FROM w""")


def method_agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows in which a scan and the bounded search differ: none."""
    from .search_queries import searched

    a = searched(spark, sf_dir, "turns", "step", actions=FEW)
    b = bounded(spark, sf_dir, "turns")
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("differing"))


def state_bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of the dense state of each repository: a double for each prefix and the empty one, a step and a best score for each session."""
    out = None
    for name, spec in REPOSITORIES.items():
        lengths = spec.long(spark, sf_dir).groupBy("session_id").agg(F.max("pos").cast("bigint").alias("len"))
        row = lengths.agg(F.lit(name).alias("repository"), F.count(F.lit(1)).alias("sessions"), F.sum((F.col("len") + 1) * 8 + 16).alias("bytes"))
        out = row if out is None else out.unionByName(row)
    return out


STATE_SQL = " UNION ALL ".join(
    f"SELECT '{name}' AS repository, count(*) AS sessions, sum((len + 1) * 8 + 16)::BIGINT AS bytes FROM (SELECT max(pos)::BIGINT AS len FROM ({spec.sql}) GROUP BY session_id)" for name, spec in REPOSITORIES.items()
)


def planted_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lines of the first benchmark item of two lines or more as a live session over the documents' lines: documents that hold it come first."""
    from ..sources.repositories import read

    spec = REPOSITORIES["sentences"]
    items = read(spark, sf_dir, "benchmark").select("item_id", F.split("text", "\n").alias("lines")).where(F.size("lines") >= 2)
    first = items.agg(F.min("item_id").alias("item_id"))
    live = cut(items.join(F.broadcast(first), "item_id").select(F.posexplode(F.slice("lines", 1, 2)).alias("at", "line")).select((F.col("at") + 1).alias("t"), F.array_distinct(F.split(F.lower("line"), " ")).alias("payload")))
    return topk.rounded(topk.take(scans.replay_arrow(spec.packed(spark, sf_dir), live, spec.metric, P), P.k, ["t"]))


def _planted_sql() -> str:
    spec = REPOSITORIES["sentences"]
    item = "SELECT string_split(text, chr(10)) AS lines FROM benchmark WHERE len(string_split(text, chr(10))) >= 2 ORDER BY item_id LIMIT 1"
    acts = f"SELECT t, list_distinct(string_split(lower(lines[t]), ' ')) AS payload FROM ({item}), (VALUES (1), (2)) v(t)"
    parts = " UNION ALL ".join(f"SELECT {t} AS t, row_number() OVER (ORDER BY round(v, 9) DESC, session_id, pos)::INTEGER AS rank, session_id, pos AS prefix_len, round(v + 1e-9::DOUBLE, 6) AS score FROM v{t}" for t in (1, 2))
    return f"WITH s AS MATERIALIZED ({spec.sql}), a AS ({acts}), {oracle.steps(spec.metric, P, 2)} SELECT * FROM ({parts}) WHERE rank <= 12"


def method_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Index or scan: what the cost model chooses at growing radius and candidate share."""
    return evaluate.choices(spark, sf_dir)


def measure_comparison(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The session most similar to the live one (the first) by this measure, by time warping and by edit distance, over all conversations."""
    from ..functions.others import edits, warping
    from ..operators.metricise import score_of

    spec = REPOSITORIES["turns"]
    packed = spec.packed(spark, sf_dir).select("session_id", "payloads")
    first = packed.orderBy("session_id").first()
    live = [evaluate.plain(p) for p in first.payloads]

    def measures(payloads: list) -> tuple[float, float, float]:
        other = [evaluate.plain(p) for p in payloads]
        return float(score_of(live, other, spec.metric, P)), float(warping(live, other, spec.metric)), float(edits(live, other, spec.metric))

    rest = packed.where(F.col("session_id") != first.session_id).withColumn("m", F.udf(measures, "alignment double, warping double, edits double")("payloads"))
    best = rest.agg(F.max(F.struct("m.alignment", -F.col("session_id"))).alias("a"), F.min(F.struct("m.warping", "session_id")).alias("w"), F.min(F.struct("m.edits", "session_id")).alias("e")).first()
    found = [("alignment", -best.a[1]), ("warping", best.w[1]), ("edits", best.e[1])] if best.a else []
    return spark.createDataFrame(found, "measure string, session_id bigint")


def sweep_answers(spark: SparkSession, sf_dir: str, beta: float, delta: float, k: int) -> DataFrame:
    """Bounded answers away from the default parameters, against the same oracle."""
    return bounded(spark, sf_dir, "turns", ProblemParams(beta, delta, k))


ANSWERS = {"sweep_answers_beta_one": (1.0, 0.1, 12), "sweep_answers_beta_low": (0.5, 0.1, 12), "sweep_answers_delta_one": (0.9, 1.0, 12), "sweep_answers_k_few": (0.9, 0.1, 4)}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    out: dict[str, Callable] = {f"{name}_topk_bounded": partial(bounded, name=name) for name in ("orders", "events", "lines", "turns", "vectors")}
    out |= {f.__name__: f for f in (
        state_bytes, planted_sessions, method_choice, measure_comparison, bounded_ops, orders_floor, orders_ceilings, orders_candidates, embedding_knn, event_range_sessions, orders_distance_cdf, append_mid_session, extend_mid_session, topk_per_user,
        best_prefix_per_session, next_action_vote, method_agreement,
    )}
    out |= {f"{f.__name__}_tree": partial(f, tree=True) for f in (append_mid_session, extend_mid_session, topk_per_user)}
    out |= {name: partial(sweep_answers, beta=b, delta=d, k=k) for name, (b, d, k) in ANSWERS.items()}
    out |= {f"sweep_{v}": partial(evaluate.run_sweep, varied=v) for v in evaluate.SWEEPS}
    out |= {f"comparison_{name}": partial(evaluate.comparison, repository=name) for name in ("events", "orders", "turns", "vectors")}
    out |= {"comparison_10k": partial(evaluate.comparison_generated, sessions=10_000, n=evaluate.GENERATED_TRIALS), "comparison_100k": partial(evaluate.comparison_generated, sessions=100_000, n=4)}
    out |= {f"{name}_topk_sharded": partial(sharded, name=name) for name in ("orders", "events", "lines")}
    out |= {"ops_closed_forms": partial(evaluate.closed_forms, name="orders"), "index_cost_report": evaluate.cost_report, "index_level_report": evaluate.level_report, "grid_accuracy": evaluate.grid_accuracy}
    out |= {"orders_shift_tree_safe": partial(evaluate.metricised, kind="shift", constant="safe"), "orders_shift_tree_sampled": partial(evaluate.metricised, kind="shift", constant="sampled"), "orders_modifier_tree": partial(evaluate.metricised, kind="modifier")}
    return out


def oracle_sql() -> dict[str, str]:
    out = {f"{name}_topk_bounded": _few(name) for name in ("orders", "events", "lines", "turns", "vectors")}
    out |= {f"{name}_topk_sharded": oracle.topk(REPOSITORIES[name], P, STEPS) for name in ("orders", "events", "lines")}
    out |= {"state_bytes": STATE_SQL, "planted_sessions": _planted_sql()}
    out |= {"orders_floor": FLOOR_SQL, "orders_ceilings": CEILING_SQL, "orders_candidates": CANDIDATES_SQL, "event_range_sessions": EVENT_RANGE_SQL, "orders_distance_cdf": CDF_SQL}
    out["embedding_knn"] = """WITH q AS (SELECT embedding AS e FROM embeddings WHERE vec_id = 0) SELECT vec_id, round(list_distance(embedding::DOUBLE[], e::DOUBLE[]) / 2 + 1e-9, 6) AS distance
        FROM embeddings, q ORDER BY list_distance(embedding::DOUBLE[], e::DOUBLE[]), vec_id LIMIT 10"""
    out |= {"append_mid_session": _few("orders", since=3), "extend_mid_session": _few("orders", since=3), "topk_per_user": _per_user_sql(), "best_prefix_per_session": BEST_SQL, "next_action_vote": VOTE_SQL}
    out |= {f"{name}_tree": out[name] for name in ("append_mid_session", "extend_mid_session", "topk_per_user")}
    out["method_agreement"] = "SELECT 0::BIGINT AS differing"
    out |= {name: _few("turns", ProblemParams(b, d, k)) for name, (b, d, k) in ANSWERS.items()}
    out["ops_closed_forms"] = """WITH l AS (SELECT o_custkey, count(*) AS len FROM orders GROUP BY 1) SELECT 'naive' AS method, sum(len * (len + 1) // 2)::BIGINT * 6 AS ops FROM l
        UNION ALL SELECT 'matrix', sum(len)::BIGINT * 6 FROM l UNION ALL SELECT 'step', sum(len)::BIGINT FROM l"""
    return out
