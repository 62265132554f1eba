"""Steps of many sessions at once in NumPy: sessions of similar length are padded to a block, and each position is one vector operation."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np

from ..config import ProblemParams


def blocks(lengths: np.ndarray, waste: float = 1.5) -> Iterator[np.ndarray]:
    """Indices of sessions by length, so that padding stays below `waste` times the cells."""
    order = np.argsort(lengths, kind="stable")
    at = 0
    while at < len(order):
        low = max(int(lengths[order[at]]), 1)
        stop = int(np.searchsorted(lengths[order], int(low * waste) + 2, side="right"))
        stop = max(stop, at + 1)
        yield order[at:stop]
        at = stop


def step(vectors: np.ndarray, sims: np.ndarray, params: ProblemParams) -> np.ndarray:
    """One step for a block: vectors (sessions, positions + 1), sims (sessions, positions). Padding positions give values that no one reads."""
    b, d = params.beta, params.delta
    out = np.zeros_like(vectors)
    free = np.maximum(np.maximum(vectors[:, :-1] * (b * b) + sims, vectors[:, 1:] * b - d), 0.0)
    for j in range(1, vectors.shape[1]):
        np.maximum(free[:, j - 1], out[:, j - 1] * b - d, out=out[:, j])
    return out


def advance(vectors: Sequence[np.ndarray], sims: Sequence[Sequence[np.ndarray]], params: ProblemParams) -> tuple[list[np.ndarray], np.ndarray]:
    """Catch each session up by its own number of steps: sims[i] holds one similarity row per missing action. Also the evaluations each needed."""
    lengths = np.array([len(v) - 1 for v in vectors], dtype=np.int64)
    steps = np.array([len(s) for s in sims], dtype=np.int64)
    out = [np.asarray(v, dtype=float) for v in vectors]
    for some in blocks(lengths):
        width = int(lengths[some].max(initial=0))
        held = np.zeros((len(some), width + 1))
        for r, i in enumerate(some):
            held[r, : lengths[i] + 1] = out[i]
        for s in range(int(steps[some].max(initial=0))):
            live = np.flatnonzero(steps[some] > s)
            block = np.zeros((len(live), width))
            for r, k in enumerate(live):
                i = some[k]
                block[r, : lengths[i]] = sims[i][s]
            held[live] = step(held[live], block, params)
        for r, i in enumerate(some):
            out[i] = held[r, : lengths[i] + 1]
    return out, lengths * steps


def full_matrix(sims: np.ndarray, params: ProblemParams) -> np.ndarray:
    """The alignment matrix from a similarity table (n, m)."""
    n, m = sims.shape
    cells = np.zeros((n + 1, m + 1))
    for i in range(1, n + 1):
        for j in range(1, m + 1):
            w = params.beta ** ((n - i) + (m - j))
            cells[i, j] = max(cells[i - 1, j - 1] + sims[i - 1, j - 1] * w, cells[i, j - 1] - params.delta * w, cells[i - 1, j] - params.delta * w, 0.0)
    return cells


def trace(sims: np.ndarray, params: ProblemParams) -> list[tuple[int, int, str]]:
    """The moves that lead to the last cell, from the first on: match, skip_left, skip_right."""
    cells = full_matrix(sims, params)
    i, j = sims.shape
    n, m = i, j
    out = []
    while i and j and cells[i, j] > 0:
        w = params.beta ** ((n - i) + (m - j))
        if abs(cells[i, j] - (cells[i - 1, j - 1] + sims[i - 1, j - 1] * w)) < 1e-12:
            out.append((i, j, "match"))
            i, j = i - 1, j - 1
        elif abs(cells[i, j] - (cells[i, j - 1] - params.delta * w)) < 1e-12:
            out.append((i, j, "skip_right"))
            j -= 1
        else:
            out.append((i, j, "skip_left"))
            i -= 1
    return out[::-1]


def top_rows(scores: np.ndarray, sessions: np.ndarray, lengths: np.ndarray, k: int) -> np.ndarray:
    """Places of the best k by score (rounded to 9 places), then session, then prefix length."""
    if len(scores) > 4 * k:
        bar = np.partition(scores, len(scores) - k)[len(scores) - k] - 1e-8
        some = np.flatnonzero(scores >= bar)
    else:
        some = np.arange(len(scores))
    return some[np.lexsort((lengths[some], sessions[some], -np.round(scores[some], 9)))][:k]
