"""The alignment of two sessions as column expressions, without Python workers.

All take an array column of payloads per session. A score is the last cell of the alignment matrix of Definition: match two actions, skip one on either
side, or start afresh; what lies i and j actions before the ends weighs beta ** (i + j).
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..config import ProblemParams
from .metrics import ActionMetric


def similarities(metric: ActionMetric, action: Column, session: Column) -> Column:
    """Similarity of one action to each action of a session."""
    return F.transform(session, lambda x: metric.similarity(action, x))


def step(vector: Column, sims: Column, params: ProblemParams) -> Column:
    """The prefix vector one action later: scores of the longer live session against every prefix, entry 0 for the empty one."""
    b, d = params.beta, params.delta
    start = F.array(F.lit(0.0))

    def grow(done: Column, j: Column) -> Column:
        last = F.element_at(done, -1)
        best = F.greatest(F.get(vector, j - 1) * F.lit(b * b) + F.get(sims, j - 1), last * F.lit(b) - F.lit(d), F.get(vector, j) * F.lit(b) - F.lit(d), F.lit(0.0))
        return F.concat(done, F.array(best))

    return F.aggregate(F.sequence(F.lit(1), F.size(sims)), start, grow)


def zero(session: Column) -> Column:
    """The prefix vector before the first action."""
    return F.array_repeat(F.lit(0.0), F.size(session) + 1)


def prefix_vector(live: Column, session: Column, metric: ActionMetric, params: ProblemParams) -> Column:
    """Scores of the live session against every prefix, by one step per live action."""
    return F.aggregate(live, zero(session), lambda v, a: step(v, similarities(metric, a, session), params))


def matrix(left: Column, right: Column, metric: ActionMetric, params: ProblemParams, decay_gaps: bool = True) -> Column:
    """The alignment matrix itself, rows 0..n of columns 0..m, every cell weighed from the ends of both sessions."""
    n, m = F.size(left), F.size(right)
    empty = F.array_repeat(F.lit(0.0), m + 1)

    def row(above: Column, i: Column) -> Column:
        def cell(done: Column, j: Column) -> Column:
            weight = F.pow(F.lit(params.beta), (n - i) + (m - j))
            gap = F.lit(params.delta) * (weight if decay_gaps else F.lit(1.0))
            match = F.get(above, j - 1) + metric.similarity(F.get(left, i - 1), F.get(right, j - 1)) * weight
            return F.concat(done, F.array(F.greatest(match, F.element_at(done, -1) - gap, F.get(above, j) - gap, F.lit(0.0))))

        return F.aggregate(F.sequence(F.lit(1), m), F.array(F.lit(0.0)), cell)

    return F.when((n == 0) | (m == 0), F.array_repeat(empty, n + 1)).otherwise(
        F.aggregate(F.sequence(F.lit(1), n), F.array(empty), lambda rows, i: F.concat(rows, F.array(row(F.element_at(rows, -1), i))))
    )


def cell_as_score(value: Column, i: Column, j: Column, n: Column, m: Column, params: ProblemParams) -> Column:
    """An inner cell as the score of the prefixes of lengths i and j."""
    return value / F.pow(F.lit(params.beta), (n - i) + (m - j))


def score(left: Column, right: Column, metric: ActionMetric, params: ProblemParams, read: str = "last", decay_gaps: bool = True) -> Column:
    """The last cell; `read="max"` gives the largest cell, and `decay_gaps=False` leaves gaps undecayed, as an earlier measure has it."""
    cells = matrix(left, right, metric, params, decay_gaps)
    return F.array_max(F.flatten(cells)) if read == "max" else F.element_at(F.element_at(cells, -1), -1)


def prefix_vector_of_matrix(left: Column, right: Column, metric: ActionMetric, params: ProblemParams) -> Column:
    """The prefix vector read off the last row of one matrix."""
    m = F.size(right)
    return F.transform(F.element_at(matrix(left, right, metric, params), -1), lambda v, j: v / F.pow(F.lit(params.beta), m - j))
