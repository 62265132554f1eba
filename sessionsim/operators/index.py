"""A metric index over single actions.

`LocalTree` is a tree of bounded node capacity over the actions of one storage leaf, kept as flat arrays. `ActionIndex` deals all distinct actions to storage leaves
around pivots and stores each leaf as one row with the arrays of its tree, built once; a search drops leaves by their pivots on the driver (their number
is bounded) and descends the others' trees in the executors. New actions become leaves of their own, which are merged when there are many of them.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from copy import copy
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.metrics import ActionMetric
from .state import cut

EPS = 1e-9


@dataclass
class Nodes:
    """A tree as arrays. A node has a pivot (an item), a covering radius, the distance `up` to its parent's pivot and a level; its children are kids[kid_at[i]:kid_at[i + 1]], its
    items order[item_at[i]:item_at[i + 1]], `away` from its pivot. Only leaves have items."""

    pivot: np.ndarray
    radius: np.ndarray
    up: np.ndarray
    level: np.ndarray
    kid_at: np.ndarray
    kids: np.ndarray
    item_at: np.ndarray
    order: np.ndarray
    away: np.ndarray

    FIELDS = ("pivot", "radius", "up", "level", "kid_at", "kids", "item_at", "order", "away")
    SCHEMA = "pivot array<int>, radius array<double>, up array<double>, level array<int>, kid_at array<int>, kids array<int>, item_at array<int>, order array<int>, away array<double>"


def _stretches(at: np.ndarray, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places at[i]:at[i + 1] of some nodes in one array, and which of the nodes each belongs to."""
    sizes = at[nodes + 1] - at[nodes]
    owner = np.repeat(np.arange(len(nodes)), sizes)
    return np.arange(len(owner)) - np.repeat(np.cumsum(sizes) - sizes, sizes) + at[nodes][owner], owner


class LocalTree:
    """Nodes with a pivot, a covering radius and the distance to the parent's pivot; leaves hold up to `capacity` items with their distance to the leaf's pivot.

    `built` counts the distances that building took. A tree read back from storage (`nodes`) evaluates none.
    """

    def __init__(self, items: Sequence | pa.Array, metric: ActionMetric, capacity: int = 20, split: str = "sum_radii", seed: int = 0, nodes: Nodes | None = None) -> None:
        self.metric, self.capacity, self.split, self.n = metric, capacity, split, len(items)
        self.packed = metric.pack(items)
        self.built = 0
        if nodes is not None:
            self.nodes = nodes
            return
        self.items = items.to_pylist() if isinstance(items, pa.Array) else items
        self.rng = np.random.default_rng(seed)
        self._rows: list[tuple[int, float, float, int, list[int], np.ndarray, np.ndarray]] = []
        if self.n:
            everything = np.arange(self.n)
            first = int(self.rng.integers(self.n))
            self._grow(everything, first, self._d(first, everything), 0.0, 0)
        cells = list(zip(*self._rows, strict=True)) if self._rows else [()] * 7
        ends = lambda many: np.concatenate([[0], np.cumsum([len(x) for x in many])]).astype(np.int32)
        joined = lambda many, kind: np.concatenate([np.asarray(x, dtype=kind) for x in many]) if many else np.zeros(0, dtype=kind)
        i32 = np.int32
        self.nodes = Nodes(
            np.array(cells[0], dtype=i32), np.array(cells[1], dtype=float), np.array(cells[2], dtype=float), np.array(cells[3], dtype=i32), ends(cells[4]), joined(cells[4], i32), ends(cells[5]), joined(cells[5], i32), joined(cells[6], float)
        )
        del self._rows, self.items, self.rng

    def bare(self) -> LocalTree:
        """The same tree without its packed items."""
        out = copy(self)
        out.packed = None
        return out

    def _d(self, i: int, others: np.ndarray) -> np.ndarray:
        self.built += len(others)
        return self.metric.gaps(self.items[i], self.packed, others)

    def _table(self, rows: np.ndarray, others: np.ndarray) -> np.ndarray:
        self.built += len(rows) * len(others)
        return self.metric.table(self.items, self.packed, rows, others)

    def _grow(self, some: np.ndarray, pivot: int, d: np.ndarray, up: float, level: int) -> int:
        me = len(self._rows)
        reach = float(d.max(initial=0.0))
        none = np.zeros(0, dtype=np.int64)
        if len(some) <= self.capacity or reach == 0.0:
            self._rows.append((pivot, reach, up, level, [], some, d))
            return me
        kids: list[int] = []
        self._rows.append((pivot, reach, up, level, kids, none, np.zeros(0)))
        for child, group, gap in self._groups(some, pivot, d):
            here = int(np.flatnonzero(some == child)[0])
            kids.append(self._grow(group, child, gap, float(d[here]), level + 1))
        return me

    def _groups(self, some: np.ndarray, pivot: int, d: np.ndarray) -> list[tuple[int, np.ndarray, np.ndarray]]:
        """Up to `capacity` groups: the largest is split in two until there are enough."""
        wanted = min(self.capacity, -(-len(some) // self.capacity))
        groups = [(pivot, some, d)]
        while len(groups) < max(2, wanted):
            at = max(range(len(groups)), key=lambda g: len(groups[g][1]))
            if len(groups[at][1]) < 2 or groups[at][2].max() == 0:
                break
            groups[at : at + 1] = self._halves(groups[at][1])
        return groups

    def _halves(self, some: np.ndarray) -> list[tuple[int, np.ndarray, np.ndarray]]:
        """Two groups around two of the members: the pair with the least sum of covering radii, a random pair, or the farthest pair cut at its median."""
        tried = self.rng.choice(some, size=min(len(some), 12 if self.split == "sum_radii" else 2), replace=False)
        if self.split == "balanced":
            a = int(some[self._d(int(tried[0]), some).argmax()])
            b = int(some[self._d(a, some).argmax()])
            tried = np.array([a, b if b != a else int(some[some != a][0])])
        seen = some if len(some) <= 256 else self.rng.choice(some, size=256, replace=False)  # radii are compared on a sample, the chosen two cover all
        table = self._table(tried, seen)
        one, two = np.triu_indices(len(tried), 1)
        near = table[one] <= table[two]
        sums = np.where(near, table[one], 0.0).max(axis=1, initial=0.0) + np.where(near, 0.0, table[two]).max(axis=1, initial=0.0)
        sums[near.all(axis=1) | ~near.any(axis=1)] = np.inf
        chosen = (int(one[sums.argmin()]), int(two[sums.argmin()]))  # the first pair of equals
        if len(seen) < len(some):
            tried = tried[list(chosen)]
            table = self._table(tried, some)
            chosen = (0, 1)
        i, j = chosen
        lean = table[i] - table[j]
        near = np.argsort(np.argsort(lean, kind="stable"), kind="stable") < len(some) // 2 if self.split == "balanced" else lean <= 0
        if near.all() or not near.any():  # all alike: cut by count
            near = np.arange(len(some)) < len(some) // 2
        out = []
        for k, part in ((i, near), (j, ~near)):
            group = some[part]
            head = int(tried[k]) if tried[k] in group else int(group[0])
            gap = table[k][part] if head == tried[k] else self._d(head, group)
            out.append((head, group, gap))
        return out

    def search(self, query: object, radius: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """All items compared with the query, with repetitions, their distances, and whether each is an answer; level by level, one comparison of many items for each."""
        x = self.nodes
        if not self.n:
            return np.zeros(0, dtype=np.int64), np.zeros(0), np.zeros(0, dtype=bool)
        asked, distances, answers = [], [], []

        def compare(items: np.ndarray, leaf: bool) -> np.ndarray:
            d = self.metric.gaps(query, self.packed, items)
            asked.append(items)
            distances.append(d)
            answers.append(d <= radius + EPS if leaf else np.zeros(len(items), dtype=bool))
            return d

        front = np.zeros(1, dtype=np.int64)
        d = compare(x.pivot[front], False)
        while len(front):
            near = d <= radius + x.radius[front] + EPS
            front, d = front[near], d[near]
            at, owner = _stretches(x.item_at, front)
            some = np.abs(d[owner] - x.away[at]) <= radius + EPS
            compare(x.order[at[some]], True)
            at, owner = _stretches(x.kid_at, front)
            kids = x.kids[at]
            some = np.abs(d[owner] - x.up[kids]) <= radius + x.radius[kids] + EPS
            front = kids[some]
            d = compare(x.pivot[front], False)
        return np.concatenate(asked), np.concatenate(distances), np.concatenate(answers)

    def range(self, query: object, radius: float) -> tuple[np.ndarray, np.ndarray, int]:
        """Items within the radius, their distances, and the number of distances evaluated."""
        asked, d, answer = self.search(query, radius)
        return asked[answer], d[answer], len(asked)

    def nearest(self, query: object, k: int) -> tuple[np.ndarray, np.ndarray, int]:
        """The k nearest items: the closest node first, with a radius that shrinks."""
        import heapq

        x = self.nodes
        if not len(x.pivot):
            return np.zeros(0, dtype=np.int64), np.zeros(0), 0
        block = lambda ids: self.metric.gaps(query, self.packed, np.asarray(ids))
        d0 = float(block(x.pivot[:1])[0])
        evaluated, heap = 1, [(max(0.0, d0 - x.radius[0]), 0, d0)]
        ids, distances = np.zeros(0, dtype=np.int64), np.zeros(0)
        while heap:
            low, node, d = heapq.heappop(heap)
            bar = distances[-1] if len(distances) >= k else np.inf
            if low > bar + 1e-12:
                break
            mine = slice(x.item_at[node], x.item_at[node + 1])
            some = x.order[mine][np.abs(d - x.away[mine]) <= bar + 1e-12]
            if len(some):
                dd = block(some)
                evaluated += len(some)
                ids, distances = np.concatenate([ids, some]), np.concatenate([distances, dd])
                order = np.lexsort((ids, distances))[:k]
                ids, distances = ids[order], distances[order]
            kids = x.kids[x.kid_at[node] : x.kid_at[node + 1]]
            kids = kids[np.abs(d - x.up[kids]) - x.radius[kids] <= bar]
            if len(kids):
                dd = block(x.pivot[kids])
                evaluated += len(kids)
                for c, y in zip(kids.tolist(), dd.tolist(), strict=True):
                    heapq.heappush(heap, (max(0.0, y - x.radius[c]), c, y))
        return ids, distances, evaluated

    def level_stats(self) -> list[tuple[int, int, float]]:
        """Level, nodes, mean covering radius; the items count as the level below the last."""
        levels, radii = self.nodes.level, self.nodes.radius
        return [(int(v), int((levels == v).sum()), float(radii[levels == v].mean())) for v in np.unique(levels)]

    def predict_cost(self, radius: float, distances: np.ndarray) -> float:
        """Expected evaluations of a range search: for each level the nodes of the next, times the share of action pairs within radius plus mean covering radius."""
        stats = self.level_stats()
        sorted_ = np.sort(distances)
        share = lambda x: np.searchsorted(sorted_, x, side="right") / max(len(sorted_), 1)
        sizes = [n for _, n, _ in stats[1:]] + [self.n]
        return float(sum(n * share(mean + radius) for n, (_, _, mean) in zip(sizes, stats, strict=True)))


def dictionary(long: DataFrame) -> DataFrame:
    """action_id, payload, freq of the distinct actions. Ids are hashes; two actions with one id are refused, not merged."""
    return long.groupBy("payload").agg(F.count(F.lit(1)).alias("freq")).select(F.xxhash64("payload").alias("action_id"), "payload", "freq")


def check_ids(actions: DataFrame) -> None:
    if actions.groupBy("action_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1").limit(1).count():
        raise ValueError("two distinct actions have the same id; use another hash")


def postings(long: DataFrame) -> DataFrame:
    """action_id, session_id, positions: where each action occurs."""
    return long.groupBy(F.xxhash64("payload").alias("action_id"), "session_id").agg(F.sort_array(F.collect_list("pos")).alias("positions"))


def occurrences(packed: DataFrame) -> DataFrame:
    """action_id, session_id: the sessions of each action, from a packed repository without an exchange."""
    return packed.select(F.explode(F.array_distinct(F.transform("payloads", lambda p: F.xxhash64(p)))).alias("action_id"), "session_id")


def _dealt(actions: DataFrame, pivots: list[tuple[int, int, object]], metric: ActionMetric) -> DataFrame:
    """action_id, payload, part: every action goes from its group (column `held`, pivots' first number) to the nearest pivot of that group, the first of equals; a batch is compared with one pivot at once."""
    of: dict[int, list[tuple[int, object]]] = {}
    for held, part, pivot in pivots:
        of.setdefault(held, []).append((part, pivot))
    chosen = actions.sparkSession.sparkContext.broadcast(of)  # at most one payload per leaf

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held, packed = batch.column(2).to_numpy(), metric.pack(batch.column(1))
            part = np.zeros(len(held), dtype=np.int32)
            for group in np.unique(held).tolist():
                some = np.flatnonzero(held == group)
                near = np.full(len(some), np.inf)
                for number, pivot in chosen.value[group]:
                    d = metric.gaps(pivot, packed, some)
                    closer = d < near
                    near[closer] = d[closer]
                    part[some[closer]] = number
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(part)], names=["action_id", "payload", "part"])

    rows = actions.select("action_id", "payload", F.col("held").cast("int").alias("held"))
    return rows.mapInArrow(deal, T.StructType([actions.schema["action_id"], actions.schema["payload"]]).add("part", "integer"))


def _apart(rows: list, metric: ActionMetric, n: int) -> list:
    """Up to n of some payloads, each the farthest from those before it."""
    if not rows:
        return []
    packed, every = metric.pack(rows), np.arange(len(rows))
    picked = [0]
    far = metric.gaps(rows[0], packed, every)
    while len(picked) < n and far.max() > 0:
        picked.append(int(far.argmax()))
        far = np.minimum(far, metric.gaps(rows[picked[-1]], packed, every))
    return [rows[i] for i in picked]


@dataclass(frozen=True)
class ActionIndex:
    """Storage leaves (part, reach, n, built, ids, items and the arrays of their trees), and part, pivot, radius and size of each on the driver.

    `added` counts the leaves that `insert` has made since the last merge, by their first part.
    """

    leaves: DataFrame
    heads: list[tuple[int, object, float, int]]
    metric: ActionMetric
    capacity: int
    split: str
    built: int = 0
    added: tuple[int, ...] = ()
    options: tuple = ()

    #: Leaves are dealt in two rounds of at most this many pivots; their number on the driver is at most `MOST_LEAVES`, above which leaves grow.
    FANOUT, MOST_LEAVES = 256, 65_536

    @staticmethod
    def build(actions: DataFrame, metric: ActionMetric, capacity: int = 20, split: str = "sum_radii", leaf_actions: int = 4_000, sample: int = 2_000, seed: int = 1, first_part: int = 0) -> ActionIndex:
        """Pivots are chosen farthest first from a bounded sample; groups that are still too large are dealt once more, around pivots from samples of their own. What no
        pivot tells apart is cut by a hash of the id. Every leaf builds its tree once, in the task that writes it."""
        actions = cut(actions.select("action_id", "payload"))
        n = actions.count()
        leaf_actions = max(leaf_actions, -(-n // ActionIndex.MOST_LEAVES))
        order = F.xxhash64("action_id", F.lit(seed))
        fanout = lambda size: min(ActionIndex.FANOUT, -(-size // leaf_actions))
        rows = [r.payload for r in actions.orderBy(order, "action_id").limit(sample).collect()]
        pivots = [(0, i, p) for i, p in enumerate(_apart(rows, metric, max(1, fanout(n))))]
        dealt = _dealt(actions.withColumn("held", F.lit(0)), pivots, metric)
        if n > leaf_actions:
            dealt = cut(dealt)
            sizes = {r.part: r.n for r in dealt.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect()}
            large = {p: fanout(2 * x) for p, x in sizes.items() if x > 2 * leaf_actions}
            number, second = 0, []
            if large:
                from pyspark.sql import Window

                some = dealt.where(F.col("part").isin(list(large))).withColumn("place", F.row_number().over(Window.partitionBy("part").orderBy(order, "action_id"))).where(F.col("place") <= 4 * ActionIndex.FANOUT)
                drawn: dict[int, list] = {}
                for r in some.select("part", "payload").collect():
                    drawn.setdefault(r.part, []).append(r.payload)
            for _, p, payload in pivots:
                for head in _apart(drawn[p], metric, large[p]) if p in large else [payload]:
                    second.append((p, number, head))
                    number += 1
            if large:
                dealt = cut(_dealt(dealt.select("action_id", "payload", F.col("part").alias("held")), second, metric))
                sizes = {r.part: r.n for r in dealt.groupBy("part").agg(F.count(F.lit(1)).alias("n")).collect()}
                pivots = second
        else:
            sizes = {0: n} if n else {}
        # the parts a group is cut into if pivots could not make it small
        base, start = [], first_part
        for _, p, payload in pivots:
            cuts = max(1, -(-sizes.get(p, 0) // (4 * leaf_actions)))
            base.append((p, start, cuts, payload))
            start += cuts
        places = actions.sparkSession.createDataFrame([(p, s, c) for p, s, c, _ in base], "part int, start int, cuts int")
        final = dealt.join(F.broadcast(places), "part").select((F.col("start") + F.pmod(F.xxhash64("action_id", F.lit(seed + 1)), "cuts")).cast("int").alias("part"), "action_id", "payload")
        held = final.groupBy("part").agg(F.array_sort(F.collect_list(F.struct("action_id", "payload"))).alias("held"))
        packed = held.select("part", F.transform("held", lambda x: x["action_id"]).alias("ids"), F.transform("held", lambda x: x["payload"]).alias("items"))
        heads_of = {s + i: payload for _, s, c, payload in base for i in range(c)}
        leaves = cut(_planted(packed.sortWithinPartitions("part"), metric, capacity, split, heads_of))
        found = leaves.select("part", "reach", "n", "built").collect()
        heads = [(r.part, heads_of[r.part], r.reach, r.n) for r in sorted(found)]
        return ActionIndex(leaves, heads, metric, capacity, split, n * len(pivots) + sum(r.built for r in found), (), (leaf_actions, sample, seed))

    def surviving(self, query: object, radius: float) -> tuple[list[int], int]:
        """Leaves that can hold an answer, and the distances evaluated for it."""
        if not self.heads:
            return [], 0
        d = self.metric.block([query], [h[1] for h in self.heads])[0]
        return [h[0] for h, x in zip(self.heads, d, strict=True) if x <= radius + h[2] + EPS], len(self.heads)

    def range(self, queries: list[tuple[int, object, float]]) -> DataFrame:
        """query_id, action_id, distance of all actions within each query's radius; rows without action carry the evaluations."""
        wanted: dict[int, list] = {}
        extra = 0
        for query_id, payload, radius in queries:
            parts, evaluated = self.surviving(payload, radius)
            extra += evaluated
            for p in parts:
                wanted.setdefault(p, []).append((query_id, payload, radius))
        metric = self.metric

        def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for part, ids, tree in _trees(batches, metric):
                q, a, d, e = [], [], [], []
                for query_id, payload, radius in wanted[part]:
                    found, distances, evaluated = tree.range(payload, radius)
                    q.append(np.full(len(found) + 1, query_id))
                    a.append(np.append(ids[found], 0))
                    d.append(np.append(distances, np.nan))
                    e.append(np.append(np.zeros(len(found), dtype=np.int64), evaluated))
                d = np.concatenate(d)
                none = np.isnan(d)
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(q), pa.int64()), pa.array(np.concatenate(a), pa.int64(), mask=none), pa.array(d, pa.float64(), mask=none), pa.array(np.concatenate(e), pa.int64())], names=["query_id", "action_id", "distance", "evaluated"])

        columns = ("part", "ids", "items", *Nodes.FIELDS)
        some = self.leaves.where(F.col("part").isin(list(wanted))).select(*columns) if wanted else self.leaves.limit(0).select(*columns)
        found = some.mapInArrow(search, "query_id bigint, action_id bigint, distance double, evaluated bigint")
        if extra:
            found = found.unionByName(found.sparkSession.range(1).select(F.lit(queries[0][0]).cast("bigint").alias("query_id"), F.lit(None).cast("bigint").alias("action_id"), F.lit(None).cast("double").alias("distance"), F.lit(extra).cast("bigint").alias("evaluated")))
        return found

    def nearest(self, query: object, k: int) -> DataFrame:
        """action_id, distance of the k nearest actions: the nearest leaves give a radius, a range search with it the answer."""
        d = self.metric.block([query], [h[1] for h in self.heads])[0]
        order = np.argsort(d)
        parts, have = [], 0
        for i in order:
            parts.append(self.heads[i][0])
            have += self.heads[i][3]
            if have >= k:
                break
        metric = self.metric

        def bound(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for _, _, tree in _trees(batches, metric):
                yield pa.RecordBatch.from_arrays([pa.array(tree.nearest(query, k)[1])], names=["d"])

        first = sorted(r.d for r in self.leaves.where(F.col("part").isin(parts)).select("part", "ids", "items", *Nodes.FIELDS).mapInArrow(bound, "d double").collect())
        radius = first[k - 1] if len(first) >= k else 1.0
        return self.range([(0, query, radius)]).where("action_id IS NOT NULL").select("action_id", "distance").orderBy("distance", "action_id").limit(k)

    def insert(self, actions: DataFrame, most: int = 8) -> ActionIndex:
        """New actions become leaves around pivots of their own, with trees of their own; from `most` such additions on, those are merged into one. Other leaves stay as they are."""
        have = self.leaves.select(F.explode("ids").alias("action_id"))
        fresh = cut(actions.select("action_id", "payload").join(have, "action_id", "left_anti"))
        if not fresh.limit(1).count():
            return self
        leaf_actions, sample, seed = self.options
        first = 1 + max((h[0] for h in self.heads), default=-1)
        added, kept, spent = (*self.added, first), self.leaves, self.built
        if len(added) > most:
            bound = added[0]
            old = self.leaves.where(F.col("part") >= bound).select(F.explode(F.arrays_zip("ids", "items")).alias("x")).select(F.col("x.ids").alias("action_id"), F.col("x.items").alias("payload"))
            fresh, kept, first, added = old.unionByName(fresh), self.leaves.where(F.col("part") < bound), bound, (bound,)
        more = ActionIndex.build(fresh, self.metric, self.capacity, self.split, leaf_actions, sample, seed, first)
        heads = [h for h in self.heads if h[0] < first] + more.heads
        return replace(self, leaves=kept.unionByName(more.leaves), heads=heads, built=spent + more.built, added=added)


def _planted(packed: DataFrame, metric: ActionMetric, capacity: int, split: str, heads_of: dict[int, object]) -> DataFrame:
    """Leaves (part, ids, items) with the radius around their pivot (`reach`) and the arrays of their tree."""
    schema = T.StructType([packed.schema["part"], packed.schema["ids"], packed.schema["items"]]).add("reach", "double").add("n", "integer").add("built", "long")
    for f in T._parse_datatype_string(Nodes.SCHEMA):
        schema = schema.add(f)
    spark_heads = packed.sparkSession.sparkContext.broadcast(heads_of)  # one payload per leaf, at most MOST_LEAVES

    def plant(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1)
                part, items = row.column(0)[0].as_py(), row.column(2).flatten()
                tree = LocalTree(items, metric, capacity, split)
                away = metric.gaps(spark_heads.value[part], tree.packed, np.arange(tree.n))
                x = tree.nodes
                arrays = [pa.array([getattr(x, f)], pa.list_(pa.from_numpy_dtype(getattr(x, f).dtype))) for f in Nodes.FIELDS]
                yield pa.RecordBatch.from_arrays(
                    [row.column(0), row.column(1), row.column(2), pa.array([float(away.max(initial=0.0))]), pa.array([tree.n], pa.int32()), pa.array([tree.built + tree.n], pa.int64()), *arrays],
                    names=[f.name for f in schema],
                )

    return packed.mapInArrow(plant, schema)


def _trees(batches: Iterator[pa.RecordBatch], metric: ActionMetric) -> Iterator[tuple[int, np.ndarray, LocalTree]]:
    """Part, ids and tree of stored leaves (part, ids, items, tree arrays); nothing is compared."""
    for batch in batches:
        for i in range(batch.num_rows):
            row = batch.slice(i, 1)
            nodes = Nodes(*(row.column(3 + f).flatten().to_numpy() for f in range(len(Nodes.FIELDS))))
            yield row.column(0)[0].as_py(), row.column(1).flatten().to_numpy(), LocalTree(row.column(2).flatten(), metric, nodes=nodes)


def distance_cdf(actions: DataFrame, metric: ActionMetric, sample: int = 200, seed: int = 1) -> DataFrame:
    """The distribution of the distance between two actions of a bounded sample: distance, share of pairs up to it."""
    from pyspark.sql import Window

    some = actions.orderBy(F.xxhash64("action_id", F.lit(seed)), "action_id").limit(sample).select("action_id", "payload")
    other = some.select(F.col("action_id").alias("other_id"), F.col("payload").alias("other"))
    pairs = some.crossJoin(F.broadcast(other)).where("action_id < other_id").select(metric.column(F.col("payload"), F.col("other")).alias("distance"))
    return pairs.groupBy("distance").agg(F.count(F.lit(1)).alias("n")).withColumn("share", F.sum("n").over(Window.orderBy("distance")) / F.sum("n").over(Window.partitionBy())).select("distance", "share")
