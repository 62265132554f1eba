"""Session repositories made from the given tables, in long form (session_id, pos, payload) and packed (session_id, len, payloads), with the SQL that defines them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import metrics
from ..functions.metrics import ActionMetric
from ..schemas import EVENTS, PROPS


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_events(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """Event logs in Parquet, JSON lines or CSV under the one schema."""
    reader = spark.read.schema(EVENTS)
    return reader.option("header", True).csv(path) if form == "csv" else reader.json(path) if form == "json" else reader.parquet(path)


def write_events(events: DataFrame, path: str, form: str = "parquet") -> None:
    """The log in one of these formats; text keeps microseconds, which Spark's default format would cut."""
    writer = events.write.option("timestampFormat", "yyyy-MM-dd'T'HH:mm:ss.SSSSSSXXX")
    writer.option("header", True).csv(path) if form == "csv" else writer.json(path) if form == "json" else writer.parquet(path)


def event_payload() -> Column:
    return F.struct(F.col("event_type").alias("kind"), "value", F.from_json("props", PROPS)["k"].alias("k")).alias("payload")


def sessionize(events: DataFrame, gap_hours: float = 24.0) -> DataFrame:
    """user_id, session_no (from 1), pos, and the event's columns: a gap above the limit opens a new session. One exchange by user serves both windows."""
    by_user = Window.partitionBy("user_id").orderBy("ts", "event_id")
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    gap = at - F.lag(at).over(by_user)
    opened = events.withColumn("opens", F.when(gap.isNull() | (gap > gap_hours * 3_600_000_000), 1).otherwise(0))
    numbered = opened.withColumn("session_no", F.sum("opens").over(by_user.rowsBetween(Window.unboundedPreceding, 0)))
    return numbered.withColumn("pos", F.row_number().over(Window.partitionBy("user_id", "session_no").orderBy("ts", "event_id"))).drop("opens")


def _events24h(spark: SparkSession, sf: str) -> DataFrame:
    return sessionize(read(spark, sf, "events")).select((F.col("user_id") * 10_000 + F.col("session_no")).alias("session_id"), "pos", event_payload())


def _events_user(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return read(spark, sf, "events").select(F.col("user_id").alias("session_id"), F.row_number().over(w).alias("pos"), event_payload())


def _orders(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    payload = F.struct(F.col("o_orderpriority").alias("priority"), F.col("o_orderstatus").alias("status"), F.col("o_totalprice").alias("price")).alias("payload")
    return read(spark, sf, "orders").select(F.col("o_custkey").alias("session_id"), F.row_number().over(w).alias("pos"), payload)


def _lines(spark: SparkSession, sf: str) -> DataFrame:
    part = read(spark, sf, "part").select("p_partkey", "p_brand", "p_type")
    joined = read(spark, sf, "lineitem").join(part, F.col("l_partkey") == F.col("p_partkey"))
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate")
    payload = F.struct(
        F.col("p_brand").alias("brand"), F.col("p_type").alias("ptype"), F.col("l_returnflag").alias("returnflag"), F.col("l_quantity").alias("qty"), F.col("l_extendedprice").cast("decimal(12,2)").alias("price")
    ).alias("payload")
    return joined.select(F.col("l_orderkey").alias("session_id"), F.row_number().over(w).alias("pos"), payload)


def tokens(text: Column) -> Column:
    """The set of lower-case words of a text, in order of appearance."""
    return F.array_distinct(F.split(F.lower(text), "[^a-z0-9]+"))


def _turns(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("conv_id").orderBy("turn")
    return read(spark, sf, "conversations").select(F.col("conv_id").alias("session_id"), F.row_number().over(w).alias("pos"), F.struct("role", tokens(F.col("text")).alias("tokens")).alias("payload"))


def _vectors(spark: SparkSession, sf: str) -> DataFrame:
    rows = read(spark, sf, "embeddings")
    return rows.select(F.floor(F.col("vec_id") / 8).alias("session_id"), (F.col("vec_id") % 8 + 1).cast("int").alias("pos"), F.col("embedding").cast("array<double>").alias("payload"))


def _page_tags(spark: SparkSession, sf: str) -> DataFrame:
    tags = F.regexp_extract_all("html", F.lit("<([a-zA-Z][a-zA-Z0-9]*)"), 1)
    return read(spark, sf, "pages").select(F.col("page_id").alias("session_id"), F.posexplode(tags).alias("at", "payload")).select("session_id", (F.col("at") + 1).alias("pos"), "payload")


def _sentences(spark: SparkSession, sf: str) -> DataFrame:
    lines = read(spark, sf, "documents").select(F.col("doc_id").alias("session_id"), F.posexplode(F.split("text", "\n")).alias("at", "line"))
    return lines.select("session_id", (F.col("at") + 1).alias("pos"), F.array_distinct(F.split(F.lower("line"), " ")).alias("payload"))


_EVENT_SQL = "{'kind': event_type, 'value': value, 'k': regexp_extract(props, '\"k\": *([0-9]+)', 1)::INTEGER}"


@dataclass(frozen=True)
class Repository:
    """A named repository: its rows, its metric, and its definition in SQL."""

    name: str
    metric: ActionMetric
    build: Callable[[SparkSession, str], DataFrame]
    sql: str

    def long(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return self.build(spark, sf_dir).select("session_id", F.col("pos").cast("int").alias("pos"), "payload")

    def packed(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return pack(self.long(spark, sf_dir))


def pack(rows: DataFrame) -> DataFrame:
    """session_id, len, payloads in order of pos; one exchange by session."""
    held = rows.groupBy("session_id").agg(F.array_sort(F.collect_list(F.struct("pos", "payload"))).alias("held"))
    return held.select("session_id", F.size("held").alias("len"), F.transform("held", lambda x: x["payload"]).alias("payloads"))


def unpack(packed: DataFrame) -> DataFrame:
    """The long form again."""
    return packed.select("session_id", F.posexplode("payloads").alias("at", "payload")).select("session_id", (F.col("at") + 1).alias("pos"), "payload")


REPOSITORIES = {
    r.name: r
    for r in (
        Repository(
            "events", metrics.EVENT, _events24h,
            f"""SELECT user_id * 10000 + session_no AS session_id, row_number() OVER (PARTITION BY user_id, session_no ORDER BY ts, event_id)::INTEGER AS pos, payload
            FROM (SELECT *, sum(opens) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)::BIGINT AS session_no
                  FROM (SELECT user_id, ts, event_id, {_EVENT_SQL} AS payload,
                               CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 24 HOUR THEN 0 ELSE 1 END AS opens FROM events))""",
        ),
        Repository("events_user", metrics.EVENT, _events_user, f"SELECT user_id AS session_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id)::INTEGER AS pos, {_EVENT_SQL} AS payload FROM events"),
        Repository(
            "orders", metrics.ORDER, _orders,
            """SELECT o_custkey AS session_id, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)::INTEGER AS pos,
                      {'priority': o_orderpriority, 'status': o_orderstatus, 'price': o_totalprice} AS payload FROM orders""",
        ),
        Repository(
            "lines", metrics.LINE, _lines,
            """SELECT l_orderkey AS session_id, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate)::INTEGER AS pos,
                      {'brand': p_brand, 'ptype': p_type, 'returnflag': l_returnflag, 'qty': l_quantity, 'price': l_extendedprice::DECIMAL(12,2)} AS payload
               FROM lineitem JOIN part ON l_partkey = p_partkey""",
        ),
        Repository(
            "turns", metrics.TURN, _turns,
            """SELECT conv_id AS session_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn)::INTEGER AS pos,
                      {'role': role, 'tokens': list_distinct(string_split_regex(lower(text), '[^a-z0-9]+'))} AS payload FROM conversations""",
        ),
        Repository("vectors", metrics.CHORD, _vectors, "SELECT vec_id // 8 AS session_id, (vec_id % 8 + 1)::INTEGER AS pos, embedding::DOUBLE[] AS payload FROM embeddings"),
        Repository(
            "tags", metrics.EditShare(), _page_tags,
            """SELECT page_id AS session_id, unnest(range(1, len(t) + 1))::INTEGER AS pos, unnest(t) AS payload
               FROM (SELECT page_id, regexp_extract_all(html, '<([a-zA-Z][a-zA-Z0-9]*)', 1) AS t FROM pages)""",
        ),
        Repository(
            "sentences", metrics.Jaccard(), _sentences,
            """SELECT doc_id AS session_id, pos::INTEGER AS pos, list_distinct(string_split(lower(line), ' ')) AS payload
               FROM (SELECT doc_id, unnest(range(1, len(t) + 1)) AS pos, unnest(t) AS line FROM (SELECT doc_id, string_split(text, chr(10)) AS t FROM documents))""",
        ),
    )
}
