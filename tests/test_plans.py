"""Physical plans: what should not be exchanged is not, and filters and columns reach the scan."""

from pyspark.sql import functions as F

from sessionsim.functions import metrics
from sessionsim.operators import scans
from sessionsim.operators.relational import QUERIES
from sessionsim.operators.state import save_bucketed
from sessionsim.plans.search_queries import P, opened
from sessionsim.sources.repositories import REPOSITORIES


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_filters_and_columns_reach_the_scan(spark, small):
    text = plan(QUERIES["scan_prune_filter"](spark, small))
    assert "PushedFilters: [IsNotNull(c_mktsegment), EqualTo(c_mktsegment,BUILDING)" in text and "c_acctbal" not in text


def test_a_scan_of_a_packed_repository_exchanges_nothing(spark, small, tmp_path):
    repo, live = opened(spark, small, "orders")
    repo.write.parquet(str(tmp_path / "repo"))
    stored = spark.read.parquet(str(tmp_path / "repo"))
    text = plan(scans.replay_arrow(stored, live, REPOSITORIES["orders"].metric, P))
    assert "Exchange hashpartitioning" not in text and "MapInArrow" in text


def test_bucketed_state_joins_without_exchange(spark, small):
    repo = REPOSITORIES["orders"].packed(spark, small)
    save_bucketed(repo, "repo_bucketed", "session_id", 4)
    save_bucketed(repo.select("session_id", F.array_repeat(F.lit(0.0), F.col("len") + 1).alias("vec")), "vec_bucketed", "session_id", 4)
    text = plan(spark.table("repo_bucketed").hint("merge").join(spark.table("vec_bucketed"), "session_id"))
    assert "Exchange" not in text
    spark.sql("DROP TABLE repo_bucketed")
    spark.sql("DROP TABLE vec_bucketed")


def test_step_search_one_action_at_a_time(spark, small):
    repo, live = opened(spark, small, "orders", 3)
    metric = REPOSITORIES["orders"].metric
    search = scans.StepSearch(repo, metric, P)
    for row in live.orderBy("t").collect():
        p = row.payload
        answer = search.act(F.struct(F.lit(p.priority).alias("priority"), F.lit(p.status).alias("status"), F.lit(p.price).alias("price")))
    got = [(r.session_id, r.prefix_len, round(r.score, 6)) for r in answer.orderBy("rank").collect()]
    want = scans.replay_arrow(repo, live, metric, P, every=False)
    from sessionsim.operators import topk

    assert got == [(r.session_id, r.prefix_len, round(r.score, 6)) for r in topk.take(want, P.k).orderBy("rank").collect()]


def test_window_form_refuses_overflow(spark):
    import pytest

    from sessionsim.config import ProblemParams

    long = spark.range(1).select(F.lit(1).alias("session_id"), F.lit(400).alias("pos"), F.lit("a").alias("payload"))
    live = spark.createDataFrame([(1, "a")], "t int, payload string")
    with pytest.raises(ValueError):
        scans.replay_window(long, live, metrics.LetterCase(), ProblemParams(beta=0.1))


def test_log_formats(spark, small, tmp_path):
    from sessionsim.sources.repositories import read, read_events, write_events

    events = read(spark, small, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    write_events(events, str(tmp_path / "j"), "json")
    write_events(events, str(tmp_path / "c"), "csv")
    want = sorted((r.event_id, r.ts, r.value) for r in events.collect())
    for form, path in (("json", "j"), ("csv", "c")):
        assert sorted((r.event_id, r.ts, r.value) for r in read_events(spark, str(tmp_path / path), form).collect()) == want
