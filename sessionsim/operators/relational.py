"""Relational operators around a session repository: scoping, sessions, joins beyond equality, aggregates, windows, set operations.

Each is a query over the given tables; its SQL twin stands beside it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import metrics
from ..schemas import PROPS
from ..sources.repositories import REPOSITORIES, read, sessionize, tokens, unpack
from .state import cut

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(sql: str) -> Callable:
    def keep(f: Callable) -> Callable:
        QUERIES[f.__name__] = f
        SQL[f.__name__] = sql
        return f

    return keep


EVENTS_LONG = REPOSITORIES["events"].sql


@query("""SELECT o_custkey, o_orderkey, o_totalprice FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
          WHERE r_name = 'EUROPE' AND c_mktsegment = 'BUILDING' AND o_orderdate >= TIMESTAMP '1995-01-01'""")
def scan_prune_filter(spark: SparkSession, sf: str) -> DataFrame:
    """Scope of a repository by segment, region and time; filters and columns reach the scans."""
    places = read(spark, sf, "nation").join(read(spark, sf, "region").where("r_name = 'EUROPE'"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey")
    people = read(spark, sf, "customer").where("c_mktsegment = 'BUILDING'").join(places, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey")
    orders = read(spark, sf, "orders").where("o_orderdate >= timestamp_ntz '1995-01-01'")
    return orders.join(people, F.col("o_custkey") == F.col("c_custkey")).select("o_custkey", "o_orderkey", "o_totalprice")


@query("""SELECT doc_id, source, n_chars FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1) AND doc_id NOT IN (SELECT doc_id FROM labels WHERE toxic = 1)""")
def quality_scope(spark: SparkSession, sf: str) -> DataFrame:
    labels = read(spark, sf, "labels")
    docs = read(spark, sf, "documents").select("doc_id", "source", "n_chars")
    return docs.join(labels.where("quality = 1"), "doc_id", "left_semi").join(labels.where("toxic = 1"), "doc_id", "left_anti")


@query(f"""SELECT session_id // 10000 AS user_id, session_id % 10000 AS session_no, count(*) AS n, sum((payload).value) AS total FROM ({EVENTS_LONG}) GROUP BY session_id""")
def sessionize_events_24h(spark: SparkSession, sf: str) -> DataFrame:
    """Sessions cut where the gap exceeds a day: number, length and total value."""
    return sessionize(read(spark, sf, "events")).groupBy("user_id", F.col("session_no").alias("session_no")).agg(F.count(F.lit(1)).alias("n"), F.sum("value").alias("total"))


@query("""SELECT user_id, min(ts) AS started, count(*) AS n FROM
          (SELECT *, sum(opens) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS no FROM
            (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 24 HOUR THEN 0 ELSE 1 END AS opens FROM events))
          GROUP BY user_id, no""")
def session_window_stats(spark: SparkSession, sf: str) -> DataFrame:
    """The same through session windows, where a gap of exactly a day already opens a new session."""
    events = read(spark, sf, "events").withColumn("at", F.col("ts").cast("timestamp"))
    rows = events.groupBy("user_id", F.session_window("at", "24 hours")).agg(F.count(F.lit(1)).alias("n"))
    return rows.select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("started"), "n")


def _profile_sql(name: str) -> str:
    return f"""SELECT count(*) AS sessions, sum(len)::BIGINT AS actions, min(len)::INTEGER AS shortest, max(len)::INTEGER AS longest, round(avg(len), 6) AS mean_len, round(stddev_samp(len), 6) AS sd_len
               FROM (SELECT session_id, max(pos) AS len FROM ({REPOSITORIES[name].sql}) GROUP BY session_id)"""


def _profile(name: str) -> Callable:
    def run(spark: SparkSession, sf: str) -> DataFrame:
        lengths = REPOSITORIES[name].long(spark, sf).groupBy("session_id").agg(F.max("pos").alias("len"))
        return lengths.agg(
            F.count(F.lit(1)).alias("sessions"), F.sum("len").alias("actions"), F.min("len").alias("shortest"), F.max("len").alias("longest"), F.round(F.avg("len"), 6).alias("mean_len"), F.round(F.stddev("len"), 6).alias("sd_len")
        )

    run.__name__ = f"session_profile_{name}"
    return run


for _name in ("events", "events_user", "orders", "lines", "turns", "vectors", "tags", "sentences"):
    query(_profile_sql(_name))(_profile(_name))


@query(f"""SELECT count(*) AS rows_differing FROM (SELECT 1 FROM ({REPOSITORIES['orders'].sql}) WHERE pos < 1)""")
def pack_unpack_roundtrip(spark: SparkSession, sf: str) -> DataFrame:
    """Packing and unpacking loses and invents nothing."""
    long = REPOSITORIES["orders"].long(spark, sf)
    back = unpack(REPOSITORIES["orders"].packed(spark, sf)).select("session_id", F.col("pos").cast("int").alias("pos"), "payload")
    return long.exceptAll(back).unionByName(back.exceptAll(long)).agg(F.count(F.lit(1)).alias("rows_differing"))


@query("""SELECT o_orderpriority AS priority, o_orderstatus AS status, count(*) AS freq, dense_rank() OVER (ORDER BY o_orderpriority, o_orderstatus)::INTEGER AS action_no FROM orders GROUP BY 1, 2""")
def action_dictionary_orders(spark: SparkSession, sf: str) -> DataFrame:
    """Distinct actions with their frequency and a dense number."""
    kinds = read(spark, sf, "orders").groupBy(F.col("o_orderpriority").alias("priority"), F.col("o_orderstatus").alias("status")).agg(F.count(F.lit(1)).alias("freq"))
    return kinds.withColumn("action_no", F.dense_rank().over(Window.orderBy("priority", "status")))


@query(f"""SELECT (payload).priority AS priority, (payload).status AS status, session_id, string_agg(pos::VARCHAR, ',' ORDER BY pos) AS positions FROM ({REPOSITORIES['orders'].sql}) GROUP BY 1, 2, 3""")
def postings_orders(spark: SparkSession, sf: str) -> DataFrame:
    """Where each action occurs."""
    long = REPOSITORIES["orders"].long(spark, sf)
    held = long.groupBy("payload.priority", "payload.status", "session_id").agg(F.sort_array(F.collect_list("pos")).alias("p"))
    return held.select("priority", "status", "session_id", F.array_join(F.col("p").cast("array<string>"), ",").alias("positions"))


@query("""SELECT l_orderkey, l_linenumber, p_brand, p_type, l_extendedprice::DECIMAL(12,2)::DOUBLE AS price FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_quantity > 45""")
def line_actions(spark: SparkSession, sf: str) -> DataFrame:
    """Line actions with their part; the side that is small enough by its own statistics is broadcast."""
    part = read(spark, sf, "part").select("p_partkey", "p_brand", "p_type")
    lines = read(spark, sf, "lineitem").where("l_quantity > 45")
    return lines.join(part, F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", "l_linenumber", "p_brand", "p_type", F.col("l_extendedprice").cast("decimal(12,2)").cast("double").alias("price"))


def common_counts(left: list[list[str]], right: list[list[str]], width: int = 4096) -> np.ndarray:
    """How many words each set on the left shares with each on the right, by products of 0/1 matrices over parts of the vocabulary."""
    codes = pd.factorize(np.array([w for words in (*left, *right) for w in words], dtype=object))[0]
    row = np.repeat(np.arange(len(left) + len(right)), [len(x) for x in (*left, *right)])
    order = np.argsort(codes, kind="stable")
    codes, row = codes[order], row[order]
    out = np.zeros((len(left), len(right)), dtype=np.int64)
    for at in range(0, int(codes[-1]) + 1 if len(codes) else 0, width):
        some = slice(*np.searchsorted(codes, [at, at + width]))
        block = np.zeros((len(left) + len(right), width), dtype=np.float32)
        block[row[some], codes[some] - at] = 1
        out += (block[: len(left)] @ block[len(left) :].T).astype(np.int64)
    return out


def best_pairs(left: pd.DataFrame, right: pd.DataFrame, k: int) -> pd.DataFrame:
    """The k pairs left_id < right_id that share most words (one at least); of equal counts the smaller ids."""
    counts = common_counts([list(x) for x in left["tokens"]], [list(x) for x in right["tokens"]])
    a, b = left["session_id"].to_numpy(), right["session_id"].to_numpy()
    counts[a[:, None] == b[None, :]] = 0
    if len(counts.ravel()) > 2 * k:  # a pair stands twice where both sides are the same
        bar = max(1, int(np.partition(counts.ravel(), -2 * k)[-2 * k]))
    else:
        bar = 1
    i, j = np.nonzero(counts >= bar)
    pairs = pd.DataFrame({"left_id": np.minimum(a[i], b[j]), "right_id": np.maximum(a[i], b[j]), "shared": counts[i, j]}).drop_duplicates()
    return pairs.sort_values(["shared", "left_id", "right_id"], ascending=[False, True, True]).head(k)


@query(f"""WITH k AS (SELECT DISTINCT session_id, unnest((payload).tokens) AS token FROM ({REPOSITORIES['turns'].sql}))
           SELECT a.session_id AS left_id, b.session_id AS right_id, count(*) AS shared FROM k a JOIN k b ON a.token = b.token AND a.session_id < b.session_id
           GROUP BY 1, 2 ORDER BY shared DESC, left_id, right_id LIMIT 20""")
def shared_action_sessions(spark: SparkSession, sf: str, k: int = 20, block: int = 512) -> DataFrame:
    """Pairs of conversations that share most words, over all words, however common: sets meet in pairs of blocks and each pair of blocks keeps its best pairs, so no word is joined with itself.

    Sets smaller than the k-th best count among the largest ones cannot be in the answer and stay out.
    """
    words = REPOSITORIES["turns"].long(spark, sf).select("session_id", F.explode("payload.tokens").alias("token"))
    sets = cut(words.where("token IS NOT NULL").groupBy("session_id").agg(F.collect_set("token").alias("tokens")))
    largest = best_pairs(*[sets.orderBy(F.desc(F.size("tokens")), "session_id").limit(block // 2).toPandas()] * 2, k)
    least = int(largest["shared"].min()) if len(largest) == k else 1
    kept = sets.where(F.size("tokens") >= least)
    blocks = max(1, -(-kept.count() // block))
    own = F.pmod(F.xxhash64("session_id"), F.lit(blocks))
    cells = kept.withColumn("own", own).withColumn("other", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(blocks - 1).cast("bigint"))))
    cells = cells.withColumn("low", F.least("own", "other")).withColumn("high", F.greatest("own", "other"))

    def meet(frame: pd.DataFrame) -> pd.DataFrame:
        return best_pairs(frame[frame["own"] == frame["low"]], frame[frame["own"] == frame["high"]], k)

    pairs = cells.groupBy("low", "high").applyInPandas(meet, "left_id bigint, right_id bigint, shared bigint")
    return pairs.orderBy(F.desc("shared"), "left_id", "right_id").limit(k)


_CHORD = metrics.CHORD


@query("""WITH q AS (SELECT embedding AS e FROM embeddings WHERE vec_id = 0) SELECT vec_id, round(list_distance(embedding::DOUBLE[], e::DOUBLE[]) / 2 + 1e-9, 6) AS distance FROM embeddings, q
          WHERE list_distance(embedding::DOUBLE[], e::DOUBLE[]) / 2 <= 0.62""")
def embedding_range_search(spark: SparkSession, sf: str) -> DataFrame:
    """Actions within a radius of action 0: a range join of distances to pivots prunes, the exact distance decides."""
    rows = read(spark, sf, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    pivots = rows.where("vec_id IN (1, 2, 3, 4)").select(F.col("vec_id").alias("pivot_id"), F.col("v").alias("p"))
    reach = rows.where("vec_id = 0").crossJoin(F.broadcast(pivots)).select("pivot_id", "p", F.col("v").alias("q"), _CHORD.column(F.col("v"), F.col("p")).alias("dq"))
    close = rows.crossJoin(F.broadcast(reach)).withColumn("dp", _CHORD.column(F.col("v"), F.col("p"))).where(F.col("dp").between(F.col("dq") - 0.62 - 1e-9, F.col("dq") + 0.62 + 1e-9))
    alive = close.groupBy("vec_id").agg(F.count(F.lit(1)).alias("n"), F.first("v").alias("v"), F.first("q").alias("q")).where("n = 4")
    return alive.withColumn("d", _CHORD.column(F.col("v"), F.col("q"))).where("d <= 0.62").select("vec_id", F.round(F.col("d") + F.lit(1e-9), 6).alias("distance"))


@query("""SELECT round(quantile_cont(d, 0.1) + 1e-9, 6) AS p10, round(quantile_cont(d, 0.5) + 1e-9, 6) AS p50, round(quantile_cont(d, 0.9) + 1e-9, 6) AS p90, count(*) AS pairs FROM
          (SELECT list_distance(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) / 2 AS d FROM embeddings a, embeddings b WHERE a.vec_id < b.vec_id AND b.vec_id < 50)""")
def embedding_cross_sample(spark: SparkSession, sf: str) -> DataFrame:
    """Deciles of the distance between the actions of a stated sample, the vectors with ids below 50."""
    some = read(spark, sf, "embeddings").where("vec_id < 50").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    other = some.select(F.col("vec_id").alias("other_id"), F.col("v").alias("w"))
    d = some.crossJoin(F.broadcast(other)).where("vec_id < other_id").select(_CHORD.column(F.col("v"), F.col("w")).alias("d"))
    return d.agg(*[F.round(F.percentile("d", F.lit(q / 100)) + F.lit(1e-9), 6).alias(f"p{q}") for q in (10, 50, 90)], F.count(F.lit(1)).alias("pairs"))


@query("""SELECT p.event_id, p.user_id, coalesce(v.event_id, -1) AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p
          ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts > v.ts""")
def last_view_before_purchase(spark: SparkSession, sf: str) -> DataFrame:
    """As-of join: one ordered window per user carries the last view forward."""
    events = read(spark, sf, "events").where("event_type IN ('purchase', 'view')")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    view = F.when(F.col("event_type") == "view", F.col("event_id"))
    return events.withColumn("view_id", F.last(view, ignorenulls=True).over(w)).where("event_type = 'purchase'").select("event_id", "user_id", F.coalesce("view_id", F.lit(-1).cast("bigint")).alias("view_id"))


@query("""SELECT a.user_id AS left_user, b.user_id AS right_user, count(*) AS n FROM events a JOIN events b ON a.event_type = b.event_type AND a.user_id < b.user_id
          AND b.ts BETWEEN a.ts - INTERVAL 1 HOUR AND a.ts + INTERVAL 1 HOUR GROUP BY 1, 2""")
def coactive_users(spark: SparkSession, sf: str) -> DataFrame:
    """The pairs of all users."""
    return _coactive(read(spark, sf, "events"))


#: Users of a block, and events of a block where these are many.
BLOCK_USERS, BLOCK_EVENTS = 4_096, 250_000


def _coactive(rows: DataFrame, users: int = BLOCK_USERS) -> DataFrame:
    """Users are dealt to blocks, and every two blocks meet in one task that counts in a matrix of their users: what travels is events, once for each block, not pairs of events."""
    events = rows.select("user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us")).dropna()
    size = events.agg(F.countDistinct("user_id").alias("users"), F.count(F.lit(1)).alias("events")).first()
    blocks = max(1, -(-size.users // users), -(-size.events // BLOCK_EVENTS))
    hour, few = 3_600_000_000, 1_000_000

    def packed(table: pa.Table) -> pa.Table:
        table = table.sort_by([("event_type", "ascending"), ("us", "ascending")])
        return pa.table({"block": table["block"][:1], **{c: pa.array([table[c].to_pylist()], pa.list_(k)) for c, k in (("user_id", pa.int64()), ("event_type", pa.string()), ("us", pa.int64()))}})

    held = cut(events.withColumn("block", F.pmod(F.xxhash64("user_id"), F.lit(blocks)).cast("int")).groupBy("block").applyInArrow(packed, "block int, user_id array<bigint>, event_type array<string>, us array<bigint>"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                a, b = ([batch.column(j).slice(i, 1).flatten() for j in side] for side in ((2, 3, 4), (5, 6, 7)))
                (left, one), (right, two) = (np.unique(x[0].to_numpy(), return_inverse=True) for x in (a, b))
                n = np.zeros(len(left) * len(right), dtype=np.int64)
                kinds, others = (np.array(x[1].to_pylist(), dtype=object) for x in (a, b))
                at, near = a[2].to_numpy(), b[2].to_numpy()
                for kind in set(kinds) & set(others):
                    mine, theirs = np.flatnonzero(kinds == kind), np.flatnonzero(others == kind)
                    low, high = np.searchsorted(near[theirs], at[mine] - hour), np.searchsorted(near[theirs], at[mine] + hour, side="right")
                    ends = np.cumsum(high - low)
                    start = 0
                    while start < len(mine):  # so many events of one side that the pairs of a round are few
                        stop = max(start + 1, int(np.searchsorted(ends, (ends[start - 1] if start else 0) + few)))
                        met = high[start:stop] - low[start:stop]
                        which = np.repeat(low[start:stop] - np.cumsum(met) + met, met) + np.arange(int(met.sum()))
                        np.add.at(n, np.repeat(one[mine[start:stop]], met) * len(right) + two[theirs[which]], 1)
                        start = stop
                same = batch.column(0)[i].as_py() == batch.column(1)[i].as_py()
                for first in range(0, len(left), 256):
                    some = n[first * len(right) : (first + 256) * len(right)]
                    found = np.flatnonzero(some)
                    u, v = left[first + found // len(right)], right[found % len(right)]
                    keep = u < v if same else np.ones(len(found), dtype=bool)
                    u, v, c = u[keep], v[keep], some[found][keep]
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(u, v)), pa.array(np.maximum(u, v)), pa.array(c)], names=["left_user", "right_user", "n"])

    side = lambda x: held.select(F.col("block").alias(x), *[F.col(c).alias(f"{c}_{x}") for c in ("user_id", "event_type", "us")])
    tasks = rows.sparkSession.range(blocks).select(F.col("id").cast("int").alias("a"), F.explode(F.sequence(F.col("id").cast("int"), F.lit(blocks - 1))).alias("b"))
    met = tasks.join(side("a"), "a").join(side("b"), "b").select("a", "b", "user_id_a", "event_type_a", "us_a", "user_id_b", "event_type_b", "us_b")
    return met.repartition(blocks * (blocks + 1) // 2, "a", "b").mapInArrow(count, "left_user bigint, right_user bigint, n bigint")


@query("""SELECT coalesce(event_type, 'all') AS event_type, coalesce(user_id % 4, -1) AS user_group, count(*) AS n, count(DISTINCT user_id) AS users, round(sum(value), 4) AS total FROM events GROUP BY CUBE (event_type, user_id % 4)""")
def action_mix_cube(spark: SparkSession, sf: str) -> DataFrame:
    rows = read(spark, sf, "events").withColumn("user_group", F.col("user_id") % 4)
    return rows.cube("event_type", "user_group").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("user_id").alias("users"), F.round(F.sum("value"), 4).alias("total")).fillna({"event_type": "all", "user_group": -1})


@query("""SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity) AS qty FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)""")
def action_mix_rollup(spark: SparkSession, sf: str) -> DataFrame:
    return read(spark, sf, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("qty"))


@query("""SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderpriority), (o_orderstatus), ())""")
def action_mix_sets(spark: SparkSession, sf: str) -> DataFrame:
    return spark.sql("SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM {orders} GROUP BY GROUPING SETS ((o_orderpriority), (o_orderstatus), ())", orders=read(spark, sf, "orders"))


@query(f"""SELECT quantile_cont(len, 0.25) AS q25, quantile_cont(len, 0.5) AS q50, quantile_cont(len, 0.75) AS q75 FROM (SELECT max(pos)::DOUBLE AS len FROM ({EVENTS_LONG}) GROUP BY session_id)""")
def length_distribution(spark: SparkSession, sf: str) -> DataFrame:
    lengths = REPOSITORIES["events"].long(spark, sf).groupBy("session_id").agg(F.max("pos").alias("len"))
    return lengths.agg(*[F.percentile("len", F.lit(q / 100)).alias(f"q{q}") for q in (25, 50, 75)])


@query(f"""SELECT session_id, len, rank() OVER (ORDER BY len DESC)::INTEGER AS rk, dense_rank() OVER (ORDER BY len DESC)::INTEGER AS dense, round(percent_rank() OVER (ORDER BY len DESC), 6) AS pct,
           ntile(4) OVER (ORDER BY len DESC, session_id)::INTEGER AS quarter FROM (SELECT session_id, max(pos) AS len FROM ({REPOSITORIES['turns'].sql}) GROUP BY session_id)""")
def rank_variants(spark: SparkSession, sf: str) -> DataFrame:
    lengths = REPOSITORIES["turns"].long(spark, sf).groupBy("session_id").agg(F.max("pos").alias("len"))
    w = Window.orderBy(F.desc("len"))
    return lengths.select(
        "session_id", "len", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dense"), F.round(F.percent_rank().over(w), 6).alias("pct"), F.ntile(4).over(Window.orderBy(F.desc("len"), "session_id")).alias("quarter")
    )


@query("""SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS 9 PRECEDING), 4) AS last_ten,
          count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE INTERVAL 1 DAY PRECEDING) AS last_day, lead(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS next_kind FROM events""")
def window_frames(spark: SparkSession, sf: str) -> DataFrame:
    """Rows frame, one-day range frame, and the next action."""
    events = read(spark, sf, "events").withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    day = Window.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
    return events.select("event_id", F.round(F.sum("value").over(w.rowsBetween(-9, 0)), 4).alias("last_ten"), F.count(F.lit(1)).over(day).alias("last_day"), F.lead("event_type").over(w).alias("next_kind"))


@query("""WITH o AS (SELECT user_id, event_type, ts, event_id, row_number() OVER (PARTITION BY user_id ORDER BY ts DESC, event_id DESC) AS back FROM events)
          SELECT user_id, event_type AS kind, round(sum(pow(0.9::DOUBLE, back - 1)), 6) AS weight FROM o WHERE back <= 10 GROUP BY 1, 2""")
def recency_weighted_counts(spark: SparkSession, sf: str) -> DataFrame:
    """How much each kind weighs among a user's last ten actions."""
    back = F.row_number().over(Window.partitionBy("user_id").orderBy(F.desc("ts"), F.desc("event_id")))
    recent = read(spark, sf, "events").withColumn("back", back).where("back <= 10")
    return recent.groupBy("user_id", F.col("event_type").alias("kind")).agg(F.round(F.sum(F.pow(F.lit(0.9), F.col("back") - 1)), 6).alias("weight"))


@query(f"""SELECT session_id, pos, len((payload).tokens)::INTEGER AS n_tokens, array_to_string(list_sort((payload).tokens), ' ') AS words FROM ({REPOSITORIES['turns'].sql})""")
def text_tokens(spark: SparkSession, sf: str) -> DataFrame:
    """Word sets of turns."""
    rows = REPOSITORIES["turns"].long(spark, sf)
    return rows.select("session_id", "pos", F.size("payload.tokens").alias("n_tokens"), F.array_join(F.array_sort("payload.tokens"), " ").alias("words"))


@query(f"""SELECT session_id, string_agg(payload, '>' ORDER BY pos) AS tags FROM ({REPOSITORIES['tags'].sql}) GROUP BY session_id""")
def tag_sequence(spark: SparkSession, sf: str) -> DataFrame:
    """Opening tags of pages in order."""
    held = REPOSITORIES["tags"].long(spark, sf).groupBy("session_id").agg(F.array_sort(F.collect_list(F.struct("pos", "payload"))).alias("h"))
    return held.select("session_id", F.array_join(F.transform("h", lambda x: x["payload"]), ">").alias("tags"))


@query("""SELECT round(quantile_cont(s, 0.25), 6) AS q25, round(quantile_cont(s, 0.5), 6) AS q50, round(quantile_cont(s, 0.75), 6) AS q75, count(*) AS n FROM
          (SELECT (epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id))) / 1e6::DOUBLE AS s FROM events) WHERE s IS NOT NULL""")
def idle_profile(spark: SparkSession, sf: str) -> DataFrame:
    """Seconds between consecutive actions of a user."""
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    gap = (at - F.lag(at).over(Window.partitionBy("user_id").orderBy("ts", "event_id"))) / F.lit(1e6)
    rows = read(spark, sf, "events").select(gap.alias("s")).where("s IS NOT NULL")
    return rows.agg(*[F.round(F.percentile("s", F.lit(q / 100)), 6).alias(f"q{q}") for q in (25, 50, 75)], F.count(F.lit(1)).alias("n"))


@query(f"""SELECT session_id, pos, round({metrics.Jaccard().sql('prev', 'toks')} + 1e-9, 6) AS distance FROM
           (SELECT session_id, pos, (payload).tokens AS toks, lag((payload).tokens) OVER (PARTITION BY session_id ORDER BY pos) AS prev FROM ({REPOSITORIES['turns'].sql})) WHERE prev IS NOT NULL""")
def turn_jaccard(spark: SparkSession, sf: str) -> DataFrame:
    """Distance of consecutive turns."""
    rows = REPOSITORIES["turns"].long(spark, sf).select("session_id", "pos", F.col("payload.tokens").alias("toks"))
    rows = rows.withColumn("prev", F.lag("toks").over(Window.partitionBy("session_id").orderBy("pos"))).where("prev IS NOT NULL")
    return rows.select("session_id", "pos", F.round(metrics.Jaccard().column(F.col("prev"), F.col("toks")) + F.lit(1e-9), 6).alias("distance"))


def _consecutive(name: str, metric: metrics.ActionMetric, label: str) -> None:
    sql = f"""SELECT session_id, pos, round({metric.sql('prev', 'payload')} + 1e-9, 6) AS distance FROM
              (SELECT session_id, pos, payload, lag(payload) OVER (PARTITION BY session_id ORDER BY pos) AS prev FROM ({REPOSITORIES[name].sql})) WHERE prev IS NOT NULL"""

    def run(spark: SparkSession, sf: str) -> DataFrame:
        rows = REPOSITORIES[name].long(spark, sf)
        rows = rows.withColumn("prev", F.lag("payload").over(Window.partitionBy("session_id").orderBy("pos"))).where("prev IS NOT NULL")
        return rows.select("session_id", "pos", F.round(metric.column(F.col("prev"), F.col("payload")) + F.lit(1e-9), 6).alias("distance"))

    run.__name__ = label
    query(sql)(run)


_consecutive("events", metrics.EVENT, "event_mix_distance")
_consecutive("orders", metrics.ORDER, "order_mix_distance")
_consecutive("lines", metrics.LINE, "line_mix_distance")
_consecutive("vectors", metrics.CHORD, "embedding_scaled_euclid")
_consecutive("vectors", metrics.Angular(), "embedding_angular")
_consecutive("tags", metrics.EditShare(), "tag_edit_distance")


@query("""WITH o AS (SELECT event_id, user_id, ts, MAP {'kind': event_type, 'k': regexp_extract(props, '"k": *([0-9]+)', 1)} AS bag FROM events),
               p AS (SELECT *, lag(bag) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS prev FROM o)
          SELECT event_id, round(""" + metrics.AttributeBag().sql("prev", "bag") + """ + 1e-9, 6) AS distance FROM p WHERE prev IS NOT NULL""")
def props_map_distance(spark: SparkSession, sf: str) -> DataFrame:
    """Attribute bags from JSON, compared entry by entry with the one before."""
    bag = F.create_map(F.lit("kind"), F.col("event_type"), F.lit("k"), F.from_json("props", PROPS)["k"].cast("string"))
    rows = read(spark, sf, "events").withColumn("bag", bag)
    rows = rows.withColumn("prev", F.lag("bag").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))).where("prev IS NOT NULL")
    return rows.select("event_id", F.round(metrics.AttributeBag().column(F.col("prev"), F.col("bag")) + F.lit(1e-9), 6).alias("distance"))


@query("""SELECT event_id, regexp_extract(props, '"k": *([0-9]+)', 1)::INTEGER AS k, '{"kind":"' || event_type || '","k":' || regexp_extract(props, '"k": *([0-9]+)', 1) || '}' AS emitted FROM events""")
def json_parse_emit(spark: SparkSession, sf: str) -> DataFrame:
    k = F.from_json("props", PROPS)["k"]
    return read(spark, sf, "events").select("event_id", k.alias("k"), F.to_json(F.struct(F.col("event_type").alias("kind"), k.alias("k"))).alias("emitted"))


@query("""SELECT o_custkey AS user_id, count(*) AS n FROM orders WHERE o_custkey IN (SELECT user_id FROM events) GROUP BY 1
          INTERSECT SELECT o_custkey, count(*) FROM orders GROUP BY 1 HAVING count(*) > 8""")
def set_operations(spark: SparkSession, sf: str) -> DataFrame:
    orders = read(spark, sf, "orders")
    seen = orders.join(read(spark, sf, "events").select(F.col("user_id").alias("o_custkey")), "o_custkey", "left_semi")
    counted = lambda d: d.groupBy(F.col("o_custkey").alias("user_id")).agg(F.count(F.lit(1)).alias("n"))
    return counted(seen).intersect(counted(orders).where("n > 8"))


@query("""SELECT date_trunc('day', ts) AS day, count(*) AS n, count(DISTINCT user_id) AS users, arg_max(event_type, value) AS top_kind FROM events GROUP BY 1""")
def daily_activity(spark: SparkSession, sf: str) -> DataFrame:
    rows = read(spark, sf, "events").withColumn("day", F.date_trunc("day", F.col("ts").cast("timestamp")).cast("timestamp_ntz"))
    return rows.groupBy("day").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("user_id").alias("users"), F.max_by("event_type", "value").alias("top_kind"))


@query("""SELECT b.item_id, d.doc_id FROM benchmark b JOIN documents d ON contains(d.text, b.text)""")
def planted_passages(spark: SparkSession, sf: str) -> DataFrame:
    """Which benchmark passages stand in which documents. The benchmark is the side of bounded size; texts are searched whole."""
    items = read(spark, sf, "benchmark").select("item_id", F.col("text").alias("passage"))
    return read(spark, sf, "documents").select("doc_id", "text").join(F.broadcast(items), F.contains("text", "passage")).select("item_id", "doc_id")
