"""Registered streaming reports, SQL functions and generated sources."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..config import GeneratorParams
from ..functions import sql as sql_functions
from ..functions.metrics import LetterCase
from ..sources import generated, synth
from ..streaming import live
from . import oracle
from .search_queries import P, letter_sessions, letters_sql, live_sql


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return live.event_stream(spark, f"{sf_dir}/events.parque[t]")


def stream_daily_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = live.drained(live.windowed_counts(_events(spark, sf_dir)), "complete")
    return rows.select(F.col("start").cast("timestamp_ntz").alias("day"), "event_type", "n")


def stream_sliding_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = live.drained(live.windowed_counts(_events(spark, sf_dir), slide="12 hours"), "complete")
    return rows.select(F.col("start").cast("timestamp_ntz").alias("start"), "event_type", "n")


def stream_session_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = live.drained(live.session_windows(_events(spark, sf_dir)), "complete")
    return rows.select("user_id", F.col("started").cast("timestamp_ntz").alias("started"), "n")


def stream_live_actions(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = live.drained(live.live_actions(_events(spark, sf_dir)))
    return rows.select("user_id", F.col("session_no").cast("bigint").alias("session_no"), "t", "kind", "value", "k")


def stream_enriched(spark: SparkSession, sf_dir: str) -> DataFrame:
    joined = live.drained(live.enriched(_events(spark, sf_dir), spark.read.parquet(f"{sf_dir}/customer.parquet")))
    return joined.groupBy("c_mktsegment", "event_type").agg(F.count(F.lit(1)).alias("n"))


def stream_followed_by(spark: SparkSession, sf_dir: str) -> DataFrame:
    return live.drained(live.followed_by(_events(spark, sf_dir), "view", "purchase")).select("first_user", "first_id", "then_id")


def _letters(spark: SparkSession, sf_dir: str) -> None:
    """The registered functions, and the sessions of letters as a view."""
    sql_functions.register(spark)
    letter_sessions(spark, sf_dir, "phi").createOrReplaceTempView("letter_sessions")


def sql_align_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whole sessions of letters against a live one, through the registered function."""
    _letters(spark, sf_dir)
    return spark.sql("SELECT session_id, round(align_score(split('ABABc', ''), session) + 1e-9D, 6) AS score FROM letter_sessions")


def sql_align_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The moves of the best alignments of a live session with every session of letters, counted by place."""
    _letters(spark, sf_dir)
    return spark.sql("SELECT f.i, f.j, f.move, count(*) AS n FROM letter_sessions s, LATERAL align_trace(array('A', 'B', 'A', 'B'), s.session) f GROUP BY 1, 2, 3")


def sql_prefixes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All prefixes of page tag sequences by lateral table function."""
    sql_functions.register(spark)
    sql_functions.register_views(spark, sf_dir)
    return spark.sql("""WITH p AS (SELECT session_id, transform(array_sort(collect_list(struct(pos, payload))), x -> x.payload) AS tags FROM repo_tags GROUP BY session_id)
        SELECT p.session_id, f.prefix_len, array_join(f.prefix, '>') AS prefix FROM p, LATERAL prefixes_of(p.tags) f""")


def sql_topk_merge(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The best orders of each day by price, each as customer and place among the customer's orders."""
    sql_functions.register(spark)
    sql_functions.register_views(spark, sf_dir)
    return spark.sql("""WITH o AS (SELECT to_date(o_orderdate) AS day, o_custkey AS session, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS n, o_totalprice / 500000 AS score FROM orders)
        SELECT cast(day AS string) AS day, array_join(topk_merge(session, n, score), ' ') AS best FROM o GROUP BY day""")


def generated_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An artificial repository made in the JVM, one session for each customer: sessions, actions and mean length."""
    ids = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").alias("session_id"))
    rows = synth.sessions(spark, GeneratorParams(sessions=ids.count(), clusters=60), ids)
    lengths = rows.groupBy("session_id").agg(F.max("pos").alias("len"), F.countDistinct("action_id").alias("kinds"))
    return lengths.agg(F.count(F.lit(1)).alias("sessions"), F.sum("len").alias("actions"), F.avg("len").alias("mean_len"), F.avg("kinds").alias("mean_kinds"))


def numbered(events: DataFrame, ranges: int = 1_000) -> DataFrame:
    """Events with their place from 0 on in the order of their ids (`action_id`), counted by range of ids, so that no task sees them all."""
    size = events.agg(F.min("event_id").alias("first"), F.max("event_id").alias("last")).first()
    width = max(1, -(-((size.last or 0) - (size.first or 0) + 1) // ranges))
    held = events.withColumn("range", F.floor((F.col("event_id") - F.lit(size.first)) / F.lit(width)))
    before = F.coalesce(F.sum("n").over(Window.orderBy("range").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = held.groupBy("range").agg(F.count(F.lit(1)).alias("n")).select("range", before.alias("before"))
    place = F.row_number().over(Window.partitionBy("range").orderBy("event_id")) - 1
    return held.withColumn("place", place).join(F.broadcast(offsets), "range").withColumn("action_id", F.col("before") + F.col("place")).drop("range", "place", "before")


def generated_source(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Artificial sessions from the Python data source, whose actions are the given events."""
    generated.register(spark)
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    rows = spark.read.format("sessions").option("sessions", 50).option("actions", events.count()).load()
    return rows.join(numbered(events), "action_id").select("session_id", "pos", "event_id", "event_type", "value")


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (
        stream_daily_counts, stream_sliding_counts, stream_session_windows, stream_live_actions, stream_enriched, stream_followed_by, sql_align_scores, sql_align_trace, sql_prefixes, sql_topk_merge, generated_profile, generated_source,
    )}


def _trace_sql(letters: str) -> str:
    """From the last cell back, over the move that made each cell."""
    b, d = P.beta, P.delta
    cells = " UNION ALL ".join([f"SELECT session_id, {i} AS i, pos AS j, payload, v FROM v{i}" for i in range(5)] + [f"SELECT session_id, {i}, 0, NULL, 0.0::DOUBLE FROM l" for i in range(5)])
    return f"""WITH RECURSIVE {letters}, a AS ({live_sql('ABAB')}), {oracle.steps(LetterCase(), P, 4)}, c AS MATERIALIZED ({cells}),
        m AS MATERIALIZED (SELECT x.session_id, x.i, x.j, CASE WHEN x.v <= 1e-11 THEN NULL WHEN abs(x.v - (k.v * {b * b!r}::DOUBLE + 1 - {LetterCase().sql('a.payload', 'x.payload')})) < 1e-11 THEN 'match'
            WHEN abs(x.v - (y.v * {b}::DOUBLE - {d}::DOUBLE)) < 1e-11 THEN 'skip_right' ELSE 'skip_left' END AS move
            FROM c x JOIN a ON a.t = x.i JOIN c y ON y.session_id = x.session_id AND y.i = x.i AND y.j = x.j - 1 JOIN c k ON k.session_id = x.session_id AND k.i = x.i - 1 AND k.j = x.j - 1 WHERE x.j > 0),
        t AS (SELECT m.session_id, i, j, move FROM m JOIN l ON l.session_id = m.session_id AND i = 4 AND j = len WHERE move IS NOT NULL
            UNION ALL SELECT m.session_id, m.i, m.j, m.move FROM t JOIN m ON m.session_id = t.session_id AND m.i = t.i - (t.move <> 'skip_right')::INTEGER AND m.j = t.j - (t.move <> 'skip_left')::INTEGER WHERE m.move IS NOT NULL)
        SELECT i, j, move, count(*) AS n FROM t GROUP BY 1, 2, 3"""


def oracle_sql() -> dict[str, str]:
    from ..sources.repositories import REPOSITORIES

    events = REPOSITORIES["events"].sql
    letters = f"s AS MATERIALIZED ({letters_sql('phi')}), l AS (SELECT session_id, max(pos) AS len FROM s GROUP BY 1)"
    return {
        "stream_daily_counts": "SELECT date_trunc('day', ts)::TIMESTAMP AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2",
        "stream_sliding_counts": """SELECT start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '2000-01-01'), time_bucket(INTERVAL 12 HOUR, ts, TIMESTAMP '2000-01-01') - INTERVAL 12 HOUR]) AS start FROM events) GROUP BY 1, 2""",
        "stream_session_windows": """SELECT user_id, min(ts) AS started, count(*) AS n FROM (SELECT *, sum(opens) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS no FROM
            (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 24 HOUR THEN 0 ELSE 1 END AS opens FROM events)) GROUP BY user_id, no""",
        "stream_live_actions": f"SELECT session_id // 10000 AS user_id, session_id % 10000 AS session_no, pos AS t, (payload).kind AS kind, (payload).value AS value, (payload).k AS k FROM ({events})",
        "stream_enriched": "SELECT c_mktsegment, event_type, count(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY 1, 2",
        "stream_followed_by": """SELECT a.user_id AS first_user, a.event_id AS first_id, b.event_id AS then_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase'
            AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR""",
        "sql_align_scores": f"WITH {letters}, a AS ({live_sql('ABABc')}), {oracle.steps(LetterCase(), P, 5)} SELECT session_id, round(v + 1e-9, 6) AS score FROM v5 JOIN l USING (session_id) WHERE pos = len",
        "sql_align_trace": _trace_sql(letters),
        "sql_prefixes": f"SELECT a.session_id, a.pos AS prefix_len, string_agg(b.payload, '>' ORDER BY b.pos) AS prefix FROM ({REPOSITORIES['tags'].sql}) a JOIN ({REPOSITORIES['tags'].sql}) b ON a.session_id = b.session_id AND b.pos <= a.pos GROUP BY 1, 2",
        "sql_topk_merge": """WITH o AS (SELECT o_orderdate::DATE AS day, o_custkey AS session, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS n, o_totalprice / 500000 AS score FROM orders),
            p AS (SELECT *, row_number() OVER (PARTITION BY day ORDER BY round(score, 9) DESC, session, n) AS place FROM o)
            SELECT day::VARCHAR AS day, string_agg(session || ':' || n, ' ' ORDER BY place) AS best FROM p WHERE place <= 12 GROUP BY 1""",
    }
