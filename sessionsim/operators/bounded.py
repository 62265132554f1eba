"""The exact filter-and-refine search, for one or many live sessions at once.

State is one row per live and repository session: the last computed step, the best score then, and the prefix vector. A step reads the previous answer's sessions for the
floor, bounds all others from above, and computes only those whose ceiling reaches the floor, those with the highest ceilings first. What a step has computed is
written as one more generation of the state and nothing is rewritten but by merges, each of which takes in several generations. Sessions that arrive or grow bring their
actions into the index and the postings as additions. What comes to the driver is the live sessions, one number per live session, and k rows each.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..config import BoundedOptions, ProblemParams
from ..functions import align, kernels
from ..functions.metrics import ActionMetric
from ..sources.repositories import unpack
from . import bounds
from .index import ActionIndex, dictionary, occurrences
from .state import cut

ADVANCED = "user bigint, session_id bigint, since int, len int, tau int, best double, vec array<double>, ops bigint"
#: So many pairs are computed in one job without a table.
FEW = 4_096
STATE = ("user", "session_id", "since", "len", "tau", "best", "vec")


def advanced(rows: DataFrame, params: ProblemParams) -> DataFrame:
    """Rows (user, session_id, since, len, now, vec, sims) caught up to the user's step `now`: one pass over each session for all its missing steps."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lengths = batch.column(3).to_numpy().astype(np.int64)
            held = batch.column(5)
            none = held.is_null().to_numpy(zero_copy_only=False)
            known = np.cumsum(np.where(none, 0, lengths + 1)) - np.where(none, 0, lengths + 1)
            flat = np.append(held.flatten().to_numpy(), 0.0)  # a last entry of 0 stands for what is not known
            steps = batch.column(6)  # missing steps of each row, similarities of each step
            numbers = np.append(steps.flatten().flatten().to_numpy(), 0.0)
            many = np.diff(steps.offsets.to_numpy()).astype(np.int64)
            asked = np.cumsum(many * lengths) - many * lengths
            starts = np.concatenate([[0], np.cumsum(lengths + 1)])
            done, best = np.zeros(starts[-1]), np.zeros(len(lengths))
            for some in kernels.blocks(lengths):
                n, column = lengths[some][:, None], np.arange(int(lengths[some].max()) + 1)[None, :]
                real = column <= n
                vectors = flat[np.where(real & ~none[some][:, None], known[some][:, None] + column, -1)]
                for s in range(int(many[some].max(initial=0))):
                    late = np.flatnonzero(many[some] > s)
                    at = asked[some[late]][:, None] + s * n[late] + column[:, :-1]
                    vectors[late] = kernels.step(vectors[late], numbers[np.where(real[late, 1:], at, -1)], params)
                best[some] = np.where(real, vectors, 0.0).max(axis=1)
                done[(starts[some][:, None] + column)[real]] = vectors[real]
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(i) for i in range(5)), pa.array(best), pa.ListArray.from_arrays(starts.astype(np.int32), done), pa.array(lengths * many, pa.int64())],
                names=["user", "session_id", "since", "len", "tau", "best", "vec", "ops"],
            )

    return rows.select("user", "session_id", "since", "len", "now", "vec", "sims").mapInArrow(run, ADVANCED)


class BoundedSearch:
    """Answers step by step. `act` takes one action of each of some live sessions (user, payload) and returns user, t, rank, session_id, prefix_len, score.

    Every user has steps of their own; users may start, pause and go on at any time.
    """

    def __init__(
        self, repo: DataFrame, metric: ActionMetric, params: ProblemParams, options: BoundedOptions = BoundedOptions(), index: ActionIndex | None = None, postings: DataFrame | None = None, first_wave: int = 4, exclude: DataFrame | None = None, one_wave: int = 10_000
    ) -> None:
        if options.use_tree and (index is None) != (postings is None):
            raise ValueError("an index needs its postings")
        self.repo = repo.select("session_id", "len", "payloads", F.lit(0).alias("since"))  # since: the repository version in which the session got its present form
        self.metric, self.params, self.options = metric, params, options
        self.index = index if options.use_tree else None
        self.postings = postings.select("action_id", "session_id") if self.index is not None else None
        self.first_wave, self.one_wave = first_wave, one_wave  # in multiples of k; up to `one_wave` candidates a second job costs more than it saves
        self.exclude = exclude  # user, session_id: pairs that are not to be compared
        self.live: dict[int, list] = {}  # the actions of each live session so far
        self.version = 0
        self.seen: dict[int, int] = {}  # the repository version of each user's last step
        self.generations: list[tuple[DataFrame, int]] = []  # state rows as they were computed, and their number
        self.answers: dict[int, list] = {}
        self.ledger: list[dict] = []
        self.report: list[dict] = []

    @property
    def steps(self) -> dict[int, int]:
        return {u: len(a) for u, a in self.live.items()}

    # -- repository changes ------------------------------------------------------------------------------------------------------

    def _arrive(self, sessions: DataFrame, rest: DataFrame, postings: DataFrame | None) -> None:
        self.version += 1
        fresh = cut(sessions.select("session_id", "len", "payloads", F.lit(self.version).alias("since")))
        whole = rest.unionByName(fresh)
        merge = self.version % 8 == 0
        self.repo = cut(whole) if merge else whole
        if self.index is not None:
            long = unpack(fresh)
            before = self.index.built
            self.index = self.index.insert(dictionary(long))
            self.ledger.append({"user": -1, "t": 0, "segment": "build", "ops": self.index.built - before, "sessions": 0})
            held = postings.unionByName(cut(occurrences(fresh)))
            self.postings = cut(held) if merge else held

    def append(self, sessions: DataFrame) -> None:
        """New sessions. They have lost no earlier step, so no ceiling holds for them: each user's next step computes them."""
        self._arrive(sessions, self.repo, self.postings)

    def extend(self, sessions: DataFrame) -> None:
        """Sessions that grew, in full; what is known of them does not count any more, as its version is not theirs."""
        grown = cut(sessions.select("session_id"))
        without = lambda df: df.join(grown, "session_id", "left_anti")
        self._arrive(sessions, without(self.repo), None if self.index is None else without(self.postings).select("action_id", "session_id"))

    # -- state -------------------------------------------------------------------------------------------------------------------

    def _known(self, columns: tuple[str, ...], pairs: DataFrame | None = None) -> DataFrame | None:
        """The latest row of each pair over all generations (of some pairs only)."""
        if not self.generations:
            return None
        rows = reduce(DataFrame.unionByName, [g.select("user", "session_id", "since", "tau", *columns) for g, _ in self.generations])
        if pairs is not None:
            rows = rows.join(pairs, ["user", "session_id"], "left_semi")
        if len(self.generations) == 1:
            return rows
        last = F.max_by(F.struct("since", "tau", *columns), F.struct("since", "tau")).alias("last")
        return rows.groupBy("user", "session_id").agg(last).select("user", "session_id", "last.*")

    def _keep(self, touched: list[tuple[DataFrame, int]], most: int = 8) -> None:
        """Add what was computed as new generations; beyond `most` of them merge the small ones, or all once the small ones are no longer small."""
        self.generations += [(g.select(*STATE), n) for g, n in touched if n]
        if len(self.generations) <= most:
            return
        small = sum(n for _, n in self.generations[1:])
        kept = [] if 2 * small > self.generations[0][1] else self.generations[:1]
        self.generations = self.generations[len(kept) :]
        merged = cut(self._known(("len", "best", "vec")).select(*STATE))
        self.generations = [*kept, (merged, merged.count())]

    # -- one step ----------------------------------------------------------------------------------------------------------------

    def _frame(self, rows: list, schema: str) -> DataFrame:
        return self.repo.sparkSession.createDataFrame(rows, schema)

    def _missing(self, pairs: DataFrame, whole: bool) -> DataFrame:
        """Rows of `pairs` (user, session_id) with the session, what is known of it and the similarities of its missing steps; with `whole` the pairs have their sessions already."""
        rows = pairs if whole else pairs.join(self.repo, "session_id")
        known = self._known(("best", "vec"), None if whole else pairs)
        if known is not None:
            known = known.withColumnRenamed("since", "of")
            rows = rows.join(known, ["user", "session_id"], "left")
            right = F.col("of") == F.col("since")  # else it was computed for an earlier form of the session
            rows = rows.withColumns({"tau": F.when(right, F.col("tau")).otherwise(0), "vec": F.when(right, F.col("vec"))})
        else:
            rows = rows.withColumns({"tau": F.lit(0), "vec": F.lit(None).cast("array<double>")})
        actions = self.repo.sparkSession.createDataFrame(list(self.live.items()), T.StructType().add("user", "long").add("actions", T.ArrayType(self.repo.schema["payloads"].dataType.elementType)))
        rows = rows.join(F.broadcast(actions), "user").withColumn("now", F.size("actions"))
        missing = F.slice("actions", F.col("tau") + 1, F.col("now") - F.col("tau"))
        return rows.withColumn("sims", F.transform(missing, lambda a: align.similarities(self.metric, a, F.col("payloads"))))

    def _compute(self, pairs: DataFrame, segment: str, touched: list, expected: int | None = None, whole: bool = False) -> dict[int, list[tuple[float, int, int]]]:
        """Bring pairs up to date; the best k prefixes among them of each live session. These lie in the k sessions that come first by best score and id.

        Up to `FEW` pairs (a few times k for a live session or some) are read in one job and kept as a local table; others are written and ranked in the executors.
        """
        rows = advanced(self._missing(pairs, whole), self.params)
        if expected is not None and expected <= FEW:
            return self._few(rows, segment, touched)
        done = cut(rows)
        k, by = self.params.k, Window.partitionBy("user")
        first = done.withColumn("place", F.row_number().over(by.orderBy(F.desc(F.round("best", 9)), "session_id"))).where(F.col("place") <= k)
        scores = first.select("user", "session_id", F.posexplode("vec").alias("prefix_len", "score")).where("prefix_len > 0")
        best = scores.withColumn("place", F.row_number().over(by.orderBy(F.desc(F.round("score", 9)), "session_id", "prefix_len"))).where(F.col("place") <= k)
        none = F.lit(None)
        sums = done.groupBy("user").agg(F.sum("ops").alias("session_id"), F.count(F.lit(1)).cast("int").alias("prefix_len")).select("user", "session_id", "prefix_len", none.cast("double").alias("score"), none.cast("int").alias("place"))
        out: dict[int, list] = {}
        number = 0
        for r in sorted(best.select("user", "session_id", "prefix_len", "score", "place").union(sums).collect(), key=lambda r: r.place or 0):
            if r.place is None:
                number += r.prefix_len
                self.ledger.append({"user": r.user, "t": len(self.live[r.user]), "segment": segment, "ops": int(r.session_id or 0), "sessions": r.prefix_len})
            else:
                out.setdefault(r.user, []).append((r.score, r.session_id, r.prefix_len))
        touched.append((done, number))
        return out

    def _few(self, rows: DataFrame, segment: str, touched: list) -> dict[int, list[tuple[float, int, int]]]:
        held = rows.toArrow()
        spent: dict[int, list[int]] = {}
        found: dict[int, list[tuple[float, int, int]]] = {}
        for user, session, vec, ops in zip(*(held[c].to_pylist() for c in ("user", "session_id", "vec", "ops")), strict=True):
            spent.setdefault(user, []).append(ops)
            found.setdefault(user, []).extend((x, session, n) for n, x in enumerate(vec[1:], 1))
        self.ledger += [{"user": u, "t": len(self.live[u]), "segment": segment, "ops": sum(x), "sessions": len(x)} for u, x in spent.items()]
        if held.num_rows:
            touched.append((self.repo.sparkSession.createDataFrame(held, ADVANCED), held.num_rows))
        return {u: sorted(x, key=lambda x: (-round(x[0], 9), x[1], x[2]))[: self.params.k] for u, x in found.items()}

    def _merge(self, a: dict[int, list], b: dict[int, list]) -> dict[int, list]:
        return {u: sorted({*a.get(u, []), *b.get(u, [])}, key=lambda x: (-round(x[0], 9), x[1], x[2]))[: self.params.k] for u in {*a, *b}}

    def _allowed(self, pairs: DataFrame) -> DataFrame:
        return pairs if self.exclude is None else pairs.join(self.exclude, ["user", "session_id"], "left_anti")

    def _pairs(self, users: list[int]) -> DataFrame:
        """Every session, whole, for each of some live sessions that have no answer to start from."""
        return self._allowed(self.repo.crossJoin(F.broadcast(self._frame([(u,) for u in users], "user bigint"))))

    def _similar(self, users: list[int], radii: dict[int, float]) -> tuple[DataFrame, DataFrame | None]:
        """user, session_id, best_similarity: the largest similarity of the new action to an action of the session, at least for all sessions within the radius.
        With the evaluations (query_id, evaluated) of the index, if it was asked."""
        through = [u for u in users if self.index is not None and radii[u] < 1]
        parts, found = [], None
        if through:
            found = cut(self.index.range([(u, self.live[u][-1], radii[u]) for u in through]))
            hits = found.where("action_id IS NOT NULL").select(F.col("query_id").alias("user"), "action_id", (F.lit(1.0) - F.col("distance")).alias("similarity"))
            parts.append(hits.join(self.postings, "action_id").groupBy("user", "session_id").agg(F.max("similarity").alias("best_similarity")))
        rest = [u for u in users if u not in through]
        if rest:
            kind = self.repo.schema["payloads"].dataType.elementType
            asks = self.repo.sparkSession.createDataFrame([(u, self.live[u][-1]) for u in rest], T.StructType().add("user", "long").add("action", kind))
            seen = self.repo.crossJoin(F.broadcast(asks)).select("user", "session_id", F.array_max(align.similarities(self.metric, F.col("action"), F.col("payloads"))).alias("best_similarity"))
            parts.append(seen)
            total = self.repo.agg(F.sum("len")).first()[0] or 0
            self.ledger += [{"user": u, "t": len(self.live[u]), "segment": "scan", "ops": int(total), "sessions": 0} for u in rest]
        return self._allowed(reduce(DataFrame.unionByName, parts)), found

    def act(self, actions: DataFrame) -> DataFrame:
        p, o = self.params, self.options
        users = []
        for r in actions.select(F.col("user").cast("bigint"), "payload").collect():
            self.live.setdefault(r.user, []).append(r.payload)
            users.append(r.user)
        users.sort()
        full = [u for u in users if len(self.live[u]) == 1 or len(self.answers.get(u, [])) < p.k]
        bounded = [u for u in users if u not in full]
        touched: list[tuple[DataFrame, int]] = []
        if full:
            self.answers |= self._compute(self._pairs(full), "full", touched, whole=True)
        if bounded:
            self.answers |= self._bounded(bounded, touched)
        self._keep(touched)
        self.seen |= {u: self.version for u in users}
        return self.answer(users)

    def _bounded(self, users: list[int], touched: list[tuple[DataFrame, int]]) -> dict[int, list]:
        p, o = self.params, self.options
        top = sorted({(u, s) for u in users for _, s, _ in self.answers[u]})
        pairs = self._frame(top, "user bigint, session_id bigint")
        held = self._compute(pairs, "floor", touched, len(top))
        kth = {u: self.answers[u][-1][0] for u in users}
        floors = {u: held[u][p.k - 1][0] if len(held[u]) >= p.k else 0.0 for u in users}
        similar, found = self._similar(users, {u: bounds.radius(floors[u], kth[u], p) for u in users})
        limits = self._frame([(u, floors[u], kth[u], len(self.live[u]), self.seen[u]) for u in users], "user bigint, floor double, prev_kth double, now int, seen int")
        # the first bound needs no state, so only sessions that pass it look theirs up
        one = bounds.ceiling_one(F.col("prev_kth"), F.col("best_similarity"), p)
        rows = similar.join(F.broadcast(limits), "user").join(F.broadcast(pairs), ["user", "session_id"], "left_anti").withColumn("one", one)
        if o.use_one:
            rows = rows.where(F.col("one") >= F.col("floor") - o.slack)
        rows = cut(rows)
        # what was computed for an earlier form of a session gives no bound, but such a session is forced below
        rows = rows.join(self._known(("best",), rows.select("user", "session_id")).select("user", "session_id", "tau", "best"), ["user", "session_id"], "left")
        gap = F.col("now") - F.coalesce("tau", F.lit(0))
        two = bounds.ceiling_two(F.coalesce("best", F.lit(0.0)), gap, F.col("best_similarity"), p)
        rows = rows.withColumn("ceiling", bounds.ceiling(F.col("one"), two, o.use_one, o.use_two)).select("user", "session_id", "floor", "one", "ceiling")
        if any(self.seen[u] < self.version for u in users):
            news = self.repo.where(F.col("since") > 0).select("session_id", "since").join(F.broadcast(limits), F.col("since") > F.col("seen")).join(F.broadcast(pairs), ["user", "session_id"], "left_anti")
            endless = F.lit(float("inf"))
            forced = self._allowed(news.select("user", "session_id", "floor", endless.alias("one"), endless.alias("ceiling")))
            rows = rows.join(forced.select("user", "session_id"), ["user", "session_id"], "left_anti").unionByName(forced)
        reaches: Column = F.col("ceiling") >= F.col("floor") - o.slack
        rows = cut(rows.where((F.col("one") >= F.col("floor") - o.slack) | reaches))
        counted = rows.groupBy("user").agg(F.count(F.lit(1)).alias("one"), F.sum(reaches.cast("bigint")).alias("both"))
        if found is not None:
            counted = counted.union(found.groupBy("query_id").agg(F.sum("evaluated"), F.lit(None).cast("bigint")))
        candidates = 0
        for r in counted.collect():
            if r.both is None:
                self.ledger.append({"user": r.user, "t": len(self.live[r.user]), "segment": "tree", "ops": int(r.one or 0), "sessions": 0})
            else:
                self.report.append({"user": r.user, "t": len(self.live[r.user]), "pass_one": r.one, "pass_both": r.both})
                candidates = max(candidates, r.both)
        if not candidates:
            return held
        able, size = rows.where(reaches).select("user", "session_id", "ceiling"), self.first_wave * p.k
        if not o.use_early_exit or candidates <= max(size, self.one_wave):
            return self._merge(held, self._compute(able.select("user", "session_id"), "candidates", touched, candidates * len(users)))
        # the sessions with the highest ceilings raise the bar for all others; a limit by user is taken before the exchange
        w = Window.partitionBy("user").orderBy(F.desc("ceiling"), "session_id")
        first = [(r.user, r.session_id) for r in able.withColumn("place", F.row_number().over(w)).where(F.col("place") <= size).collect()]
        first, n = self._frame(first, "user bigint, session_id bigint"), len(first)
        held = self._merge(held, self._compute(first, "candidates", touched, n))
        bars = self._frame([(u, held[u][p.k - 1][0] if len(held.get(u, [])) >= p.k else 0.0) for u in users], "user bigint, bar double")
        rest = able.join(F.broadcast(bars), "user").where(F.col("ceiling") >= F.col("bar") - o.slack).join(F.broadcast(first), ["user", "session_id"], "left_anti")
        return self._merge(held, self._compute(rest.select("user", "session_id"), "candidates", touched))

    def answer(self, users: list[int] | None = None) -> DataFrame:
        rows = [(u, len(self.live[u]), i, s, n, float(x)) for u in (users or sorted(self.answers)) for i, (x, s, n) in enumerate(self.answers.get(u, []), 1)]
        return self.repo.sparkSession.createDataFrame(rows, "user bigint, t int, rank int, session_id bigint, prefix_len int, score double")

    # -- idle time ---------------------------------------------------------------------------------------------------------------

    def idle(self, budget_ops: int, order: str = "stalest") -> int:
        """Catch sessions up while the user thinks, up to a number of evaluations; the stalest first, or those with the highest best score."""
        known = self._known(("len", "best"))
        if known is None or budget_ops <= 0:
            return 0
        behind = F.col("now") - F.col("tau")
        key = [F.asc("tau"), F.desc("best")] if order == "stalest" else [F.desc(F.col("best") * F.pow(F.lit(self.params.beta**2), behind)), F.asc("tau")]
        steps = self._frame(list(self.steps.items()), "user bigint, now int")
        stale = known.join(F.broadcast(steps), "user").where(behind > 0).withColumn("cost", behind * F.col("len"))
        # the cheapest session costs at least one evaluation, so no more rows than the budget can be affordable
        first = stale.orderBy(*key, "user", "session_id").limit(budget_ops)
        spent = F.sum("cost").over(Window.orderBy(*key, "user", "session_id").rowsBetween(Window.unboundedPreceding, 0))
        chosen = cut(first.withColumn("spent", spent).where(F.col("spent") <= budget_ops).select("user", "session_id"))
        if not chosen.limit(1).count():
            return 0
        touched: list[tuple[DataFrame, int]] = []
        before = len(self.ledger)
        self._compute(chosen, "idle", touched)
        self._keep(touched)
        return sum(x["ops"] for x in self.ledger[before:] if x["segment"] == "idle")

    def idle_for(self, seconds: float, order: str = "stalest", portion: int = 200_000) -> int:
        """Catch up until the time is over, a portion of evaluations at once."""
        end, total = time.perf_counter() + seconds, 0
        while time.perf_counter() < end:
            spent = self.idle(portion, order)
            if not spent:
                break
            total += spent
        return total


def run(search: BoundedSearch, live: DataFrame, steps: int, idle_ops: int = 0) -> DataFrame:
    """Replay a known live session (user, t, payload) and return the answers of every step."""
    out = None
    for t in range(1, steps + 1):
        answer = search.act(live.where(F.col("t") == t).select("user", "payload"))
        out = answer if out is None else out.unionByName(answer)
        if idle_ops and t < steps:
            search.idle(idle_ops)
    return out


def ledger_frame(search: BoundedSearch) -> DataFrame:
    rows = [(x["user"], x["t"], x["segment"], x["ops"], x["sessions"]) for x in search.ledger]
    return search.repo.sparkSession.createDataFrame(rows, T.StructType().add("user", "long").add("t", "integer").add("segment", "string").add("ops", "long").add("sessions", "long"))
