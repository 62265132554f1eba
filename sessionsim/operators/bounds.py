"""The lower bound on the k-th score of a step and the two upper bounds per session, as plain columns."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..config import ProblemParams


def radius(floor: float, prev_kth: float, params: ProblemParams) -> float:
    """How far an action of a session may be from the new action for the session to reach the floor."""
    return 1 - floor + prev_kth * params.beta**2


def ceiling_one(prev_kth: Column, best_similarity: Column, params: ProblemParams) -> Column:
    """From the k-th score of the step before, for sessions outside its answer."""
    return prev_kth * F.lit(params.beta**2) + best_similarity


def unseen_gain(gap: Column, params: ProblemParams) -> Column:
    """One unit for each step not yet computed before the new one, decayed; with beta 1 that is their number."""
    if params.beta == 1:
        return (gap - 1).cast("double")
    b2 = params.beta**2
    return (F.lit(b2) - F.pow(F.lit(b2), gap)) / F.lit(1 - b2)


def ceiling_two(best: Column, gap: Column, best_similarity: Column, params: ProblemParams) -> Column:
    """From the session's own best score `gap` steps ago."""
    return best * F.pow(F.lit(params.beta**2), gap) + unseen_gain(gap, params) + best_similarity


def ceiling(one: Column, two: Column, use_one: bool = True, use_two: bool = True) -> Column:
    """The smaller of the bounds in use."""
    if use_one and use_two:
        return F.least(one, two)
    return one if use_one else two if use_two else F.lit(float("inf"))
