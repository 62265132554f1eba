"""The exhaustive searches: one matrix per prefix, one matrix per session, one vector step per session.

A live session is a table (t, payload) of a few rows that is joined by broadcast. `replay` functions answer all steps of a known live session in one pass over the
repository; `StepSearch` takes one action at a time and keeps its vectors in storage.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..config import ProblemParams
from ..functions import align, kernels
from ..functions.metrics import ActionMetric
from . import topk
from .state import commit, cut


def live_session(packed: DataFrame, actions: int, session_id: int | None = None) -> tuple[int, DataFrame]:
    """The first `actions` actions of a session as (t, payload); by default of the session with the smallest id that has as many."""
    chosen = packed.where(F.col("len") >= actions)
    if session_id is None:
        session_id = chosen.agg(F.min("session_id")).first()[0]
    rows = packed.where(F.col("session_id") == F.lit(session_id)).select(F.posexplode(F.slice("payloads", 1, actions)).alias("at", "payload"))
    return session_id, cut(rows.select((F.col("at") + 1).alias("t"), "payload"))


def actions_of(live: DataFrame) -> DataFrame:
    """One row: the live session as an array."""
    return live.agg(F.transform(F.array_sort(F.collect_list(F.struct("t", "payload"))), lambda x: x["payload"]).alias("actions"))


def naive(repo: DataFrame, live: DataFrame, metric: ActionMetric, params: ProblemParams) -> DataFrame:
    """Every step, one alignment for every prefix, each from its start: t, session_id, prefix_len, score. A batch aligns its prefixes of one length at once and gives its best k per step."""
    actions = [r.payload for r in live.orderBy("t").select("payload").collect()]
    steps = len(actions)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            sessions, lengths = batch.column(0).to_numpy(), batch.column(1).to_numpy().astype(np.int64)
            items = batch.column(2).flatten()
            packed, every = metric.pack(items), np.arange(len(items))
            sims = [1 - metric.gaps(a, packed, every) for a in actions]
            starts = np.cumsum(lengths) - lengths
            for t in range(1, steps + 1):
                found = []
                for n in range(1, int(lengths.max()) + 1):
                    some = np.flatnonzero(lengths >= n)
                    vectors = np.zeros((len(some), n + 1))
                    at = starts[some][:, None] + np.arange(n)[None, :]
                    for known in sims[:t]:
                        vectors = kernels.step(vectors, known[at], params)
                    best = kernels.top_rows(vectors[:, n], sessions[some], np.full(len(some), n), params.k)
                    found.append((sessions[some[best]], np.full(len(best), n, dtype=np.int32), vectors[best, n]))
                ids, length, score = (np.concatenate(x) for x in zip(*found, strict=True))
                best = kernels.top_rows(score, ids, length, params.k)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(np.full(len(best), t, dtype=np.int32)), pa.array(ids[best], pa.int64()), pa.array(length[best], pa.int32()), pa.array(score[best])], names=["t", "session_id", "prefix_len", "score"]
                )

    return repo.select("session_id", "len", "payloads").mapInArrow(run, "t int, session_id bigint, prefix_len int, score double")


def matrix(repo: DataFrame, live: DataFrame, metric: ActionMetric, params: ProblemParams) -> DataFrame:
    """Every step, one alignment for every session; the prefixes' scores are read off its last row."""
    steps = repo.crossJoin(F.broadcast(actions_of(live).select(F.posexplode(F.transform(F.sequence(F.lit(1), F.size("actions")), lambda n: F.slice("actions", 1, n))).alias("at", "so_far"))))
    vectors = steps.select((F.col("at") + 1).alias("t"), "session_id", align.prefix_vector_of_matrix(F.col("so_far"), F.col("payloads"), metric, params).alias("vec"))
    return topk.exploded(vectors, "t")


def with_similarities(repo: DataFrame, live: DataFrame, metric: ActionMetric) -> DataFrame:
    """session_id, len, sims: one similarity row per live action. Computed in the JVM; the live session is the broadcast side."""
    sims = F.transform("actions", lambda a: align.similarities(metric, a, F.col("payloads")))
    return repo.crossJoin(F.broadcast(actions_of(live))).select("session_id", "len", sims.alias("sims"))


def replay_arrow(repo: DataFrame, live: DataFrame, metric: ActionMetric, params: ProblemParams, every: bool = True) -> DataFrame:
    """Every step, one vector step per session, in one pass: each batch gives its best k prefixes per step. With `every` false, the last step only."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            sessions, lengths = batch.column(0).to_numpy(), batch.column(1).to_numpy().astype(np.int64)
            steps = len(batch.column(2)[0])
            flat = batch.column(2).flatten().flatten().to_numpy()
            starts = np.concatenate([[0], np.cumsum(lengths * steps)[:-1]])
            found: dict[int, list] = {t: [] for t in range(steps)}
            for some in kernels.blocks(lengths):
                n, width = lengths[some], int(lengths[some].max())
                vectors = np.zeros((len(some), width + 1))
                column = np.arange(width)
                real = column[None, :] < n[:, None]
                for t in range(steps):
                    at = starts[some][:, None] + t * n[:, None] + column[None, :]
                    vectors = kernels.step(vectors, np.where(real, flat[np.where(real, at, 0)], 0.0), params)
                    if every or t == steps - 1:
                        r, c = np.nonzero(real)
                        score = vectors[:, 1:][r, c]
                        best = kernels.top_rows(score, sessions[some][r], c + 1, params.k)
                        found[t].append((sessions[some][r][best], c[best] + 1, score[best]))
            for t, parts in found.items():
                if parts:
                    ids, length, score = (np.concatenate(x) for x in zip(*parts, strict=True))
                    best = kernels.top_rows(score, ids, length, params.k)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(len(best), t + 1, dtype=np.int32)), pa.array(ids[best], pa.int64()), pa.array(length[best].astype(np.int32)), pa.array(score[best])],
                        names=["t", "session_id", "prefix_len", "score"],
                    )

    return with_similarities(repo, live, metric).mapInArrow(run, "t int, session_id bigint, prefix_len int, score double")


def replay_hof(repo: DataFrame, live: DataFrame, metric: ActionMetric, params: ProblemParams) -> DataFrame:
    """The same without Python workers; the state is cut at every step, or the optimizer would inline the steps into one another."""
    state = cut(repo.select("session_id", "payloads", align.zero(F.col("payloads")).alias("vec")))
    out = None
    for t in range(1, live.count() + 1):
        action = F.broadcast(live.where(F.col("t") == t).select(F.col("payload").alias("action")))
        moved = state.crossJoin(action).select("session_id", "payloads", align.step(F.col("vec"), align.similarities(metric, F.col("action"), F.col("payloads")), params).alias("vec"))
        state = cut(moved)
        rows = topk.exploded(state.withColumn("t", F.lit(t)), "t")
        out = rows if out is None else out.union(rows)
    return out


def step_window(long: DataFrame, action: DataFrame, metric: ActionMetric, params: ProblemParams) -> DataFrame:
    """One step over rows (session_id, pos, payload, v): the option of skipping a repository action becomes a running maximum.

    It overflows for long sessions under strong decay, so such a repository is refused.
    """
    b, d = params.beta, params.delta
    w = Window.partitionBy("session_id").orderBy("pos")
    running = w.rowsBetween(Window.unboundedPreceding, 0)
    sim = metric.similarity(F.col("action"), F.col("payload"))
    free = F.greatest(F.coalesce(F.lag("v").over(w), F.lit(0.0)) * F.lit(b * b) + sim, F.col("v") * F.lit(b) - F.lit(d), F.lit(0.0))
    rows = long.crossJoin(F.broadcast(action.select(F.col("payload").alias("action")))).withColumn("b", free)
    if b == 1:
        value = F.max(F.col("b") + F.col("pos") * F.lit(d)).over(running) - F.col("pos") * F.lit(d)
    else:
        c = d / (1 - b)
        scale = F.pow(F.lit(b), F.col("pos"))
        value = scale * F.max((F.col("b") + F.lit(c)) / scale).over(running) - F.lit(c)
    return rows.withColumn("v", F.greatest(value, F.lit(0.0))).select("session_id", "pos", "payload", "v")


def replay_window(long: DataFrame, live: DataFrame, metric: ActionMetric, params: ProblemParams) -> DataFrame:
    """All steps in relational form; one exchange by session serves every window."""
    if params.beta < 1:
        longest = long.agg(F.max("pos")).first()[0] or 0
        if longest * abs(np.log10(params.beta)) > 250:
            raise ValueError("powers of beta overflow for sessions of this length; use another form")
    rows = long.withColumn("v", F.lit(0.0))
    out = None
    for t in range(1, live.count() + 1):
        rows = step_window(rows, live.where(F.col("t") == t), metric, params)
        now = rows.select(F.lit(t).alias("t"), "session_id", F.col("pos").alias("prefix_len"), F.col("v").alias("score"))
        out = now if out is None else out.union(now)
    return out


class StepSearch:
    """The iterative search for one live session whose future is unknown: each action reads the last generation of vectors and writes the next."""

    def __init__(self, repo: DataFrame, metric: ActionMetric, params: ProblemParams, base: str | None = None) -> None:
        self.repo, self.metric, self.params, self.base, self.t = repo, metric, params, base, 0
        self.vectors = repo.select("session_id", align.zero(F.col("payloads")).alias("vec"))

    def act(self, payload: Column) -> DataFrame:
        """Answer after one more action."""
        self.t += 1
        joined = self.repo.join(self.vectors, "session_id")
        moved = joined.select("session_id", align.step(F.col("vec"), align.similarities(self.metric, payload, F.col("payloads")), self.params).alias("vec"))
        moved = moved.withColumn("best", F.array_max("vec"))
        self.vectors = commit(moved, self.base, self.t) if self.base else cut(moved)
        # the k-th largest best score of a session is a lower bound of the k-th answer, so only sessions from there on are expanded
        bars = self.vectors.orderBy(F.desc("best")).limit(self.params.k).agg(F.min("best"), F.count(F.lit(1))).first()
        able = self.vectors.where(F.col("best") >= F.lit(bars[0] - 1e-9)) if bars[1] == self.params.k else self.vectors
        return topk.take(topk.exploded(able), self.params.k).withColumn("t", F.lit(self.t))
