"""What must hold at every step of a search; used by tests and to check a deployment on a sample."""

from __future__ import annotations

from collections.abc import Sequence

from ..config import ProblemParams
from ..functions.metrics import ActionMetric
from ..operators.metricise import score_of


def floor_ok(floor: float, prev_kth: float, params: ProblemParams, slack: float = 1e-9) -> bool:
    """The floor is no lower than the previous k-th score with the new action skipped."""
    return prev_kth * params.beta - params.delta <= floor + slack


def prefix_dominates(live: Sequence, session: Sequence, metric: ActionMetric, params: ProblemParams, slack: float = 1e-9) -> bool:
    """A session scores no less than any shorter stretch of it with the same end."""
    whole = score_of(live, session, metric, params)
    return all(whole >= score_of(live, session[i:], metric, params) - slack for i in range(1, len(session)))


def proper(ceiling: float, best: float, floor: float, slack: float = 1e-9) -> bool:
    """An upper bound may be too low only for sessions that do not beat the floor."""
    return best <= floor + slack or ceiling >= best - slack


def same_answers(*answers: Sequence[tuple]) -> bool:
    """All methods give the same canonical rows (score to nine places, session, prefix length)."""
    canonical = [[(round(s, 9), i, n) for s, i, n in a] for a in answers]
    return all(c == canonical[0] for c in canonical)
