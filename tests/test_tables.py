"""Queries that once made their data up read a given table, all of it."""

import pytest

from sessionsim import registry
from sessionsim.plans import stream_queries

TABLES = {
    "generated_profile": "customer", "generated_source": "events", "letter_case_table": "orders", "letters_matrix_phi": "orders", "letters_matrix_psi": "orders",
    "letters_vectors": "orders", "sql_align_scores": "orders", "sql_align_trace": "orders", "sql_topk_merge": "orders",
}


@pytest.mark.parametrize("name", sorted(TABLES))
def test_reads_its_table(spark, small, name):
    files = registry.queries()[name](spark, small).inputFiles()
    assert any(f.endswith(f"{TABLES[name]}.parquet") for f in files)


def test_every_generated_action_is_an_event(spark, small):
    events = spark.read.parquet(f"{small}/events.parquet").where("event_id % 3 <> 1")
    got = stream_queries.numbered(events, 7).orderBy("event_id").collect()
    assert [r.action_id for r in got] == list(range(events.count()))
    rows = registry.queries()["generated_source"](spark, small).collect()
    longest = {}
    for r in rows:
        longest[r.session_id] = max(longest.get(r.session_id, 0), r.pos)
    assert len(longest) == 50 and len(rows) == sum(longest.values())
