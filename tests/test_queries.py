"""Every registered query of the similarity engine runs, and equals its SQL where it has one."""

import pytest

from oracle import same
from sessionsim import registry

SQL = registry.oracle_sql()
QUERIES = registry.queries()
#: Searches of many jobs; one of each kind is compared in test_bounded.py and the driver compares them all.
SLOW = {n for n in QUERIES if n.endswith("_topk_bounded") or n.startswith(("sweep_", "comparison_", "stream_", "append_", "extend_")) or n in ("method_agreement", "topk_per_user", "bounded_ops", "grid_accuracy")}


@pytest.mark.parametrize("name", sorted(set(SQL) - SLOW))
def test_equals_sql(spark, small, name):
    same(spark, small, QUERIES[name], SQL[name])


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL) - SLOW))
def test_runs(spark, small, name):
    assert QUERIES[name](spark, small).count() > 0


def test_every_sql_has_its_query():
    assert set(SQL) <= set(QUERIES)


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).count() == 72
