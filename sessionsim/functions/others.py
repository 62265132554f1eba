"""Other sequence measures, for comparison queries only: none of the bounds of this engine holds for them."""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np

from .metrics import ActionMetric


def warping(left: Sequence, right: Sequence, metric: ActionMetric) -> float:
    """Dynamic time warping distance."""
    d = metric.block(left, right)
    cost = np.full((len(left) + 1, len(right) + 1), np.inf)
    cost[0, 0] = 0
    for i in range(1, len(left) + 1):
        for j in range(1, len(right) + 1):
            cost[i, j] = d[i - 1, j - 1] + min(cost[i - 1, j - 1], cost[i - 1, j], cost[i, j - 1])
    return float(cost[-1, -1])


def edits(left: Sequence, right: Sequence, metric: ActionMetric, gap: float = 1.0) -> float:
    """Edit distance whose substitutions cost the distance of the two actions."""
    d = metric.block(left, right)
    cost = np.add.outer(np.arange(len(left) + 1) * gap, np.arange(len(right) + 1) * gap)
    for i in range(1, len(left) + 1):
        for j in range(1, len(right) + 1):
            cost[i, j] = min(cost[i - 1, j - 1] + d[i - 1, j - 1], cost[i - 1, j] + gap, cost[i, j - 1] + gap)
    return float(cost[-1, -1])
