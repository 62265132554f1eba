"""Queries over whole tables, against brute force."""

from collections import Counter
from itertools import combinations

import pytest

from sessionsim import registry
from sessionsim.operators import relational
from sessionsim.sources.repositories import REPOSITORIES


@pytest.mark.parametrize("block", [8, 512])
def test_shared_words_of_all_conversations(spark, small, block):
    words = {}
    for r in REPOSITORIES["turns"].long(spark, small).select("session_id", "payload.tokens").collect():
        words.setdefault(r.session_id, set()).update(r.tokens)
    want = sorted(((len(words[a] & words[b]), a, b) for a, b in combinations(sorted(words), 2)), key=lambda x: (-x[0], x[1], x[2]))[:20]
    got = relational.shared_action_sessions(spark, small, block=block).collect()
    assert [(r.shared, r.left_id, r.right_id) for r in got] == [w for w in want if w[0]]


def test_users_active_together(spark, small):
    rows = [(r.user_id, r.event_type, r.ts) for r in spark.read.parquet(f"{small}/events.parquet").collect()]
    want = Counter()
    for (a, kind, s), (b, other, t) in combinations(rows, 2):
        if a != b and kind == other and abs((s - t).total_seconds()) <= 3600:
            want[min(a, b), max(a, b)] += 1
    got = {(r.left_user, r.right_user): r.n for r in registry.queries()["coactive_users"](spark, small).collect()}
    assert got == want and max(b for _, b in want) >= 8


def test_all_prefixes(spark, small):
    long = {}
    for r in REPOSITORIES["tags"].long(spark, small).collect():
        long.setdefault(r.session_id, {})[r.pos] = r.payload
    want = sorted((s, n, ">".join(x[i] for i in range(1, n + 1))) for s, x in long.items() for n in x)
    got = registry.queries()["sql_prefixes"](spark, small).collect()
    assert sorted((r.session_id, r.prefix_len, r.prefix) for r in got) == want and max(n for _, n, _ in want) > 5


def test_measures_over_all_conversations(spark, small):
    from sessionsim.config import ProblemParams
    from sessionsim.functions.others import edits, warping
    from sessionsim.operators.metricise import score_of
    from sessionsim.plans.evaluate import plain

    larger = small.replace("0.001", "0.01")
    spec, p = REPOSITORIES["turns"], ProblemParams()
    rows = [(r.session_id, [plain(x) for x in r.payloads]) for r in spec.packed(spark, larger).orderBy("session_id").collect()]
    live, rest = rows[0][1], rows[1:]
    want = {
        "alignment": max(rest, key=lambda x: (score_of(live, x[1], spec.metric, p), -x[0]))[0],
        "warping": min(rest, key=lambda x: (warping(live, x[1], spec.metric), x[0]))[0],
        "edits": min(rest, key=lambda x: (edits(live, x[1], spec.metric), x[0]))[0],
    }
    assert {r.measure: r.session_id for r in registry.queries()["measure_comparison"](spark, larger).collect()} == want
    assert len(rows) > 20


def test_users_active_together_over_blocks(spark, small):
    events = spark.read.parquet(f"{small}/events.parquet")
    whole, parts = ({(r.left_user, r.right_user): r.n for r in relational._coactive(events, users).collect()} for users in (4_096, 4))
    assert whole == parts and len(parts) > 50
    # pairs of events reach no exchange: their number grows with the square of the events of an hour
    plan = relational.coactive_users(spark, small)._jdf.queryExecution().executedPlan().toString()
    assert not [line for line in plan.splitlines() if "Exchange" in line and "left_user" in line]
