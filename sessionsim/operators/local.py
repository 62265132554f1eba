"""The same searches over a repository that fits one task: the unit of the experiments, which deal trials, not sessions, over the cluster."""

from __future__ import annotations

import resource
import time
from collections.abc import Sequence
from dataclasses import dataclass, field

import numpy as np

from ..config import BoundedOptions, ProblemParams
from ..functions import kernels
from ..functions.metrics import ActionMetric
from .index import LocalTree, _stretches


@dataclass
class LocalRepository:
    """Sessions as rows of action numbers, padded with -1; payloads of the distinct actions."""

    sessions: np.ndarray
    lengths: np.ndarray
    ids: np.ndarray
    payloads: list
    metric: ActionMetric
    packed: object = None
    tree: LocalTree | None = None
    occurs: tuple | None = None

    def __post_init__(self) -> None:
        self.packed = self.metric.pack(self.payloads)

    def __getstate__(self) -> dict:  # what follows from the payloads does not travel
        return self.__dict__ | {"packed": None, "tree": self.tree and self.tree.bare()}

    def __setstate__(self, held: dict) -> None:
        self.__dict__ |= held
        self.packed = self.metric.pack(self.payloads)
        if self.tree is not None:
            self.tree.packed = self.packed

    @staticmethod
    def of(rows: Sequence[tuple[int, Sequence]], metric: ActionMetric, key=repr) -> LocalRepository:
        """From (session id, payloads)."""
        number: dict = {}
        payloads: list = []
        coded = []
        for _, session in rows:
            line = []
            for p in session:
                k = key(p)
                if k not in number:
                    number[k] = len(payloads)
                    payloads.append(p)
                line.append(number[k])
            coded.append(line)
        lengths = np.array([len(c) for c in coded], dtype=np.int64)
        table = np.full((len(coded), int(lengths.max(initial=0))), -1, dtype=np.int64)
        for i, c in enumerate(coded):
            table[i, : len(c)] = c
        return LocalRepository(table, lengths, np.array([i for i, _ in rows], dtype=np.int64), payloads, metric)

    def index(self, capacity: int = 20, split: str = "sum_radii") -> LocalRepository:
        """Build the tree over actions and the list of sessions of each action."""
        self.tree = LocalTree(self.payloads, self.metric, capacity, split)
        self.tree.packed = self.packed
        row, at = np.nonzero(self.sessions >= 0)
        action = self.sessions[row, at]
        order = np.argsort(action, kind="stable")
        self.occurs = (np.searchsorted(action[order], np.arange(len(self.payloads) + 1)), row[order])
        return self

@dataclass
class Ledger:
    """Evaluations by step and segment: per occurrence of an action as published figures count them (`ops`), and calls of the metric (`calls`), which
    the searches by step make once for each distinct action."""

    rows: list[tuple[int, str, int, int]] = field(default_factory=list)
    passed: list[tuple[int, int, int]] = field(default_factory=list)
    stale: list[tuple[int, int, int]] = field(default_factory=list)

    def add(self, t: int, segment: str, ops: int, calls: int) -> None:
        self.rows.append((t, segment, int(ops), int(calls)))

    def total(self, t: int, idle: bool = False, calls: bool = False) -> int:
        return sum(c if calls else o for step, s, o, c in self.rows if step == t and (idle or s != "idle"))


def closed_form(method: str, lengths: np.ndarray, t: int) -> int:
    """Evaluations of the exhaustive methods at step t."""
    total = int(lengths.sum())
    return {"naive": t * int((lengths * (lengths + 1) // 2).sum()), "matrix": t * total, "step": total}[method]


class LocalSearch:
    """One live session against a local repository by any method; `skip` leaves one session out."""

    def __init__(self, repo: LocalRepository, params: ProblemParams, method: str = "bounded", options: BoundedOptions = BoundedOptions(), skip: int | None = None) -> None:
        self.repo, self.params, self.method, self.options = repo, params, method, options
        self.use = np.ones(len(repo.ids), dtype=bool)
        if skip is not None:
            self.use &= repo.ids != skip
        n, width = repo.sessions.shape
        self.vectors = np.zeros((n, width + 1))
        self.tau = np.zeros(n, dtype=np.int64)
        self.best = np.zeros(n)
        self.history: list[np.ndarray] = []  # per step the similarity to each distinct action, NaN where it was not asked for; a last entry of 0 stands for padding
        self.actions: list = []
        self.t = 0
        self.top: list[tuple[float, int, int]] = []  # score, row, prefix length
        self.ledger = Ledger()
        self.late: set[int] = set()
        self._real = np.arange(width)[None, :] < repo.lengths[:, None]

    def _ranked(self, rows: np.ndarray) -> list[tuple[float, int, int]]:
        if not len(rows):
            return []
        k = self.params.k
        if len(rows) > 4 * k:  # the k-th largest best score of a session is a lower bound of the k-th answer
            best = self.best[rows]
            rows = rows[best >= np.partition(best, len(best) - k)[len(best) - k] - 1e-8]
        r, c = np.nonzero(self._real[rows])
        scores = self.vectors[rows][:, 1:][r, c]
        best = kernels.top_rows(scores, self.repo.ids[rows[r]], c + 1, self.params.k)
        return [(float(scores[i]), int(rows[r[i]]), int(c[i] + 1)) for i in best]

    def _merge(self, *lists: list) -> list:
        found = {(r, n): (s, r, n) for some in lists for s, r, n in some}
        return sorted(found.values(), key=lambda x: (-round(x[0], 9), self.repo.ids[x[1]], x[2]))[: self.params.k]

    def _similar(self, s: int, actions: np.ndarray) -> tuple[np.ndarray, int]:
        """Similarities of the action of step s + 1 to some actions (-1: padding), and the calls it took: what is known is not asked for again."""
        known = self.history[s]
        out = known[actions]
        gone = np.isnan(out)
        if not gone.any():
            return out, 0
        wanted = np.zeros(len(known), dtype=bool)
        wanted[actions[gone]] = True
        ask = np.flatnonzero(wanted)
        known[ask] = 1 - self.repo.metric.gaps(self.actions[s], self.repo.packed, ask)
        return known[actions], len(ask)

    def _catch_up(self, rows: np.ndarray, to: int | None = None) -> tuple[int, int]:
        """Bring rows to step `to`; the evaluations and calls it took."""
        to = self.t if to is None else to
        ops = calls = 0
        gaps = to - self.tau[rows]
        for start in np.unique(self.tau[rows][gaps > 0]):
            late = rows[self.tau[rows] == start]
            for part in kernels.blocks(self.repo.lengths[late]):
                some = late[part]
                width = int(self.repo.lengths[some].max(initial=0))
                held = self.vectors[some, : width + 1]
                actions = self.repo.sessions[some, :width]
                for s in range(int(start), to):
                    sims, asked = self._similar(s, actions)
                    calls += asked
                    held = kernels.step(held, sims, self.params)
                self.vectors[some, : width + 1] = held
                real = np.where(self._real[some, :width], held[:, 1:], 0.0)
                self.best[some] = real.max(axis=1, initial=0.0)
            ops += int(self.repo.lengths[late].sum()) * (to - int(start))
            self.tau[late] = to
        return ops, calls

    def act(self, payload: object) -> list[tuple[float, int, int]]:
        """Rows of (score, session id, prefix length) after one more action."""
        self.t += 1
        self.actions.append(payload)
        self.history.append(np.append(np.full(len(self.repo.payloads), np.nan), 0.0))
        rows = np.flatnonzero(self.use)
        if self.method in ("naive", "matrix"):
            calls = self._from_scratch(rows)
            self.ledger.add(self.t, "scan", calls, calls)
        elif self.method == "step" or self.t == 1 or len(self.top) < self.params.k:
            self.ledger.add(self.t, "full", *self._catch_up(rows))
            self.top = self._ranked(rows)
        else:
            self._bounded(rows)
        self.late = set()
        return [(s, int(self.repo.ids[r]), n) for s, r, n in self.top]

    def replay(self, actions: list, history: list[np.ndarray] | None = None) -> list[tuple[float, int, int]]:
        """Rows of (score, row, prefix length) after some first actions, caught up at once; `history` has similarities another search over the same repository and actions has asked for."""
        self.actions, self.t = list(actions), len(actions)
        self.history = history or [np.append(np.full(len(self.repo.payloads), np.nan), 0.0) for _ in actions]
        rows = np.flatnonzero(self.use)
        self.ledger.add(self.t, "full", *self._catch_up(rows))
        self.top = self._ranked(rows)
        return self.top

    def _asked(self, s: int, actions: np.ndarray) -> np.ndarray:
        """Similarities of the action of step s + 1 to a table of actions (-1: padding), every one asked for anew."""
        out = np.zeros(actions.shape)
        real = actions >= 0
        out[real] = 1 - self.repo.metric.gaps(self.actions[s], self.repo.packed, actions[real])
        return out

    def _from_scratch(self, rows: np.ndarray) -> int:
        """Every alignment anew: one pass per session, or one per prefix length; the evaluations it took."""
        sessions, lengths = self.repo.sessions[rows], self.repo.lengths[rows]
        width = int(lengths.max(initial=0))
        calls = 0
        for n in [width] if self.method == "matrix" else range(1, width + 1):
            some = np.arange(len(rows)) if self.method == "matrix" else np.flatnonzero(lengths >= n)
            held = np.zeros((len(some), n + 1))
            actions = sessions[some, :n]
            for s in range(self.t):
                held = kernels.step(held, self._asked(s, actions), self.params)
            calls += self.t * int((actions >= 0).sum())
            if self.method == "matrix":
                self.vectors[rows, : n + 1] = held
            else:
                self.vectors[rows[some], n] = held[:, n]
        self.best[rows] = np.where(self._real[rows, :width], self.vectors[rows, 1 : width + 1], 0.0).max(axis=1, initial=0.0)
        self.top = self._ranked(rows)
        return calls

    def _bounded(self, rows: np.ndarray) -> None:
        p, o, repo, t = self.params, self.options, self.repo, self.t
        kth = self.top[-1][0]
        inside = np.unique([r for _, r, _ in self.top])
        self.ledger.add(t, "floor", *self._catch_up(inside))
        held = self._ranked(inside)
        floor = held[p.k - 1][0] if len(held) >= p.k else 0.0
        radius = 1 - floor + kth * p.beta**2
        best = np.full(len(repo.ids), -1.0)
        if o.use_tree and repo.tree is not None and radius < 1:
            asked, distance, answer = repo.tree.search(self.actions[-1], radius)
            self.ledger.add(t, "tree", len(asked), len(asked))
            self.history[-1][asked] = 1 - distance  # not to be asked for again
            found, similarity = asked[answer], 1 - distance[answer]
            at, who = repo.occurs
            places, owner = _stretches(at, found)
            np.maximum.at(best, who[places], similarity[owner])
        else:
            sims, calls = self._similar(t - 1, repo.sessions)
            best = np.where(self._real, sims, -1.0).max(axis=1, initial=-1.0)
            self.ledger.add(t, "scan", int(repo.lengths[rows].sum()), calls)
        outside = self.use.copy()
        outside[inside] = False
        reached = np.flatnonzero(outside & (best >= 0))
        gap = t - self.tau[reached]
        b2 = p.beta**2
        one = kth * b2 + best[reached]
        unseen = (gap - 1).astype(float) if p.beta == 1 else (b2 - b2**gap) / (1 - b2)
        two = self.best[reached] * b2**gap + unseen + best[reached]
        ceiling = np.minimum(one, two) if o.use_one and o.use_two else one if o.use_one else two if o.use_two else np.full(len(one), np.inf)
        keep = ceiling >= floor - o.slack
        self.ledger.passed.append((t, int((one >= floor - o.slack).sum()), int(keep.sum())))
        candidates, ceiling = reached[keep], ceiling[keep]
        if self.late:
            forced = np.array([r for r in self.late if outside[r]], dtype=np.int64)
            ceiling = np.append(ceiling[~np.isin(candidates, forced)], np.full(len(forced), np.inf))
            candidates = np.append(candidates[~np.isin(candidates, forced)], forced)
        order = np.argsort(-ceiling, kind="stable")
        candidates, ceiling = candidates[order], ceiling[order]
        self.ledger.stale.append((t, len(candidates), int((t - 1 - self.tau[candidates]).clip(0).sum())))
        at, size = 0, max(4 * p.k, 1)
        ops = calls = 0
        while at < len(candidates):
            if o.use_early_exit and len(held) >= p.k and ceiling[at] < held[-1][0] - o.slack:
                break
            some = candidates[at : at + size]
            if o.use_early_exit and len(held) >= p.k:
                some = some[ceiling[at : at + size] >= held[-1][0] - o.slack]
            more, asked = self._catch_up(some)
            ops, calls = ops + more, calls + asked
            held = self._merge(held, self._ranked(some))
            at += size
            size *= 2
        self.ledger.add(t, "candidates", ops, calls)
        self.top = held

    def _stale(self, order: str) -> tuple[np.ndarray, np.ndarray]:
        """The rows that are behind, in the order in which idle time takes them, and the evaluations of each and all before it."""
        stale = np.flatnonzero(self.use & (self.tau < self.t))
        key = self.tau[stale] if order == "stalest" else -self.best[stale] * self.params.beta ** (2 * (self.t - self.tau[stale]))
        stale = stale[np.lexsort((stale, key))]
        return stale, np.cumsum((self.t - self.tau[stale]) * self.repo.lengths[stale])

    def idle(self, budget_ops: int, order: str = "stalest") -> int:
        """Catch up whole sessions within a budget of evaluations."""
        stale, cost = self._stale(order)
        ops, calls = self._catch_up(stale[cost <= budget_ops])
        self.ledger.add(self.t, "idle", ops, calls)
        return ops

    def idle_for(self, seconds: float, order: str = "stalest", portion: int = 2_000) -> int:
        """Catch up whole sessions until the time is over, a portion of evaluations at once; portions grow while the time lasts that the next one would take at the rate so far.

        A session that is caught up is not behind any more and no other one changes, so the order is found once.
        """
        began, ops = time.perf_counter(), 0
        stale, cost = self._stale(order)
        at = 0
        while at < len(stale) and (spent := time.perf_counter() - began) < seconds:
            if ops:
                portion = max(portion, min(4 * portion, int(ops / spent * (seconds - spent) / 2)))
            stop = max(at + 1, int(np.searchsorted(cost, (cost[at - 1] if at else 0) + portion, side="right")))
            more, calls = self._catch_up(stale[at:stop])
            self.ledger.add(self.t, "idle", more, calls)
            ops, at = ops + more, stop
        return ops

    def state_bytes(self) -> int:
        """The vectors held, each with its step and best score."""
        return int(((self.repo.lengths + 1) * 8 + 16)[self.tau > 0].sum())


def trial(repo: LocalRepository, session: int, steps: int, params: ProblemParams, method: str, options: BoundedOptions = BoundedOptions(), idle_ops: int = 0, exclude_self: bool = True) -> dict:
    """Replay the first steps of a repository session, with idle time after each, and measure the last one."""
    row = int(np.flatnonzero(repo.ids == session)[0])
    return measured(repo, [repo.payloads[a] for a in repo.sessions[row, :steps]], params, method, options, idle_ops, 0.0, session if exclude_self else None)


def measured(
    repo: LocalRepository, actions: list, params: ProblemParams, method: str, options: BoundedOptions = BoundedOptions(), idle_ops: int = 0, idle_seconds: float = 0.0, skip: int | None = None, idle_order: str = "stalest"
) -> dict:
    """The cost of the last step of a live session, with idle time (evaluations or seconds) after each step before, and its answer.

    `peak_mb` is the most memory the process has held so far, with the repository, its tree and whatever ran there before.
    """
    steps = len(actions)
    fresh = method in ("naive", "matrix")  # these keep nothing, so only the last step is run
    search = LocalSearch(repo, params, method, options, skip)
    if fresh:
        search.actions, search.t = actions[:-1], steps - 1
        search.history = [np.zeros(0)] * (steps - 1)
    idle = 0
    for t, action in enumerate(actions[-1:] if fresh else actions, steps if fresh else 1):
        began = time.perf_counter()
        answer = search.act(action)
        took = (time.perf_counter() - began) * 1000
        if t < steps and method == "bounded":
            idle += search.idle(idle_ops, idle_order) if idle_ops else search.idle_for(idle_seconds, idle_order) if idle_seconds else 0
    last: dict[str, int] = {}
    for step, s, o, _ in search.ledger.rows:
        if step == steps:
            last[s] = last.get(s, 0) + o
    return {
        "t": steps, "ops": search.ledger.total(steps), "calls": search.ledger.total(steps, calls=True), "ms": took, "answer": answer, "bytes": search.state_bytes(), "idle_ops": idle,
        "floor": last.get("floor", 0), "tree": last.get("tree", 0) + (last.get("scan", 0) if method == "bounded" else 0), "candidates": last.get("candidates", 0),
        "pass_one": next((a for step, a, _ in search.ledger.passed if step == steps), 0), "pass_both": next((b for step, _, b in search.ledger.passed if step == steps), 0),
        "n_candidates": next((n for step, n, _ in search.ledger.stale if step == steps), 0), "missing": next((m for step, _, m in search.ledger.stale if step == steps), 0),
        "mean_length": float(repo.lengths[search.use].mean()) if search.use.any() else 0.0, "peak_mb": resource.getrusage(resource.RUSAGE_SELF).ru_maxrss / 1024,
    }
