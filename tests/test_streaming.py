"""Streams give the batch answers."""

import pytest
from oracle import same
from pyspark.sql import functions as F

from sessionsim.config import BoundedOptions, ProblemParams
from sessionsim.functions import metrics
from sessionsim.operators import scans, topk
from sessionsim.operators.bounded import BoundedSearch
from sessionsim.plans import stream_queries
from sessionsim.streaming import live


@pytest.mark.parametrize("name", [n for n in stream_queries.queries() if n.startswith("stream_")])
def test_stream_equals_sql(spark, small, name):
    same(spark, small, stream_queries.queries()[name], stream_queries.oracle_sql()[name])


def test_replayed_in_files_with_repeats(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    for i in range(4):
        part = events.where(F.pmod(F.floor(F.unix_micros(F.col("ts").cast("timestamp")) / 86_400_000_000), F.lit(10**6)).between(19_723 + 8 * i, 19_723 + 8 * i + 7))
        part.unionByName(part.where("event_id % 7 = 0")).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    counted = live.windowed_counts(live.event_stream(spark, str(tmp_path / "in")), late="40 days")
    got = live.drained(counted, "complete").agg(F.sum("n")).first()[0]
    assert got == events.count()


def test_answers_per_batch(spark, tmp_path):
    repo = spark.createDataFrame([(1, 5, [*"abcAB"]), (2, 5, [*"ABabc"]), (3, 2, [*"cc"])], "session_id bigint, len int, payloads array<string>")
    spark.createDataFrame([(1, i, c) for i, c in enumerate("ABABc")], "user bigint, at int, payload string").write.parquet(str(tmp_path / "in"))
    params = ProblemParams(k=2)
    search = BoundedSearch(repo, metrics.LetterCase(), params, BoundedOptions(use_tree=False))
    seen = []
    stream = spark.readStream.schema("user bigint, at int, payload string").parquet(str(tmp_path / "in"))
    live.answers(stream, search, lambda answer, number: seen.extend(map(tuple, answer.collect())), idle_ops=20).option("checkpointLocation", str(tmp_path / "log")).trigger(availableNow=True).start().awaitTermination()
    actions = spark.createDataFrame([(t, c) for t, c in enumerate("ABABc", 1)], "t int, payload string")
    want = topk.take(scans.replay_arrow(repo, actions, metrics.LetterCase(), params), 2, ["t"]).collect()
    assert sorted((t, r, s, n, round(x, 9)) for _, t, r, s, n, x in seen) == sorted((r.t, r["rank"], r.session_id, r.prefix_len, round(r.score, 9)) for r in want)
