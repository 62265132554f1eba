"""Approximate nearest neighbours by cosine from a forest of sorted hash strings.

Each tree gives a vector a string of bits: the sides of random hyperplanes, moved so that they halve a bounded sample. Sorted, the strings
of a tree are the leaves of a prefix tree in order. A query descends in each tree to the strings that share its longest prefix; then all trees go up together, one bit
in each tree in turn, until the rows that share what is left of the prefixes number `wanted` over all trees. Those rows are compared exactly, in double
precision, on the original vectors.

`wanted` is measured: some queries (a bounded number) are compared with all rows, which gives their true neighbours, and the rows under each of their prefixes are counted on the
way; `wanted` is the least number with which the forest finds the share `recall` of these neighbours. So the work follows the data: vectors with near neighbours to speak of need few
rows, isotropic ones in 64 dimensions a share of all.

Equal vectors form one class beforehand: only one of them is indexed, and the k + 1 smallest ids of the class answer for it, as no query needs more. Every class is indexed in every tree.

The strings of each tree are dealt out by ranges of their order, of about `rows` strings each, with ends from a sample of the keys (so ranges grow above `MOST_SAMPLE` * `rows` / 20
rows). The lowest bits of a key are a hash of the id, so that even equal strings spread over ranges, in another order in each tree. No end of a range limits a search: in the first pass, which
carries strings alone, the places of both ends of every prefix of a query are counted in the ranges they lie in, and in the second, with vectors, a query visits every range that
its prefix reaches. A query that still has found fewer than k classes, as prefixes of several trees hold the same rows, is compared with all rows.

Defined cases: null, zero or wrong-sized vectors and those with null or non-finite components take no part; ties go to the smaller id; a null id takes no part; repeated
rows count once; with fewer candidates than asked for, all are returned; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, named

FOUND = "asker string, c string, score double"
BITS, TIE_BITS = 40, 16
#: Vectors from which the ends of ranges are taken, at most.
MOST_SAMPLE = 65_536


class Forest:
    """Hyperplanes and offsets of all trees; its size depends on the parameters alone."""

    def __init__(self, sample: np.ndarray, trees: int, seed: int) -> None:
        rng = np.random.default_rng(seed)
        self.trees, self.dim = trees, sample.shape[1]
        self.planes = rng.normal(size=(trees, self.dim, BITS))
        unit = sample / np.linalg.norm(sample, axis=1, keepdims=True)
        self.offsets = np.stack([np.median(unit @ p, axis=0) for p in self.planes])

    def strings(self, vectors: np.ndarray) -> np.ndarray:
        """The hash string of each vector in each tree, as an integer."""
        unit = vectors / np.linalg.norm(vectors, axis=1, keepdims=True)
        powers = 1 << np.arange(BITS - 1, -1, -1, dtype=np.int64)
        return np.stack([((unit @ p) > o).astype(np.int64) @ powers for p, o in zip(self.planes, self.offsets, strict=True)])

    def keys(self, vectors: np.ndarray, ids: np.ndarray) -> np.ndarray:
        mixed = ids.astype(np.uint64)[None, :] + np.arange(1, self.trees + 1, dtype=np.uint64)[:, None] * np.uint64(0x9E3779B97F4A7C15)
        for shift, times in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
            mixed = (mixed ^ (mixed >> np.uint64(shift))) * np.uint64(times)
        mixed ^= mixed >> np.uint64(31)
        return self.strings(vectors) << TIE_BITS | (mixed >> np.uint64(64 - TIE_BITS)).astype(np.int64)


def common_bits(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Length of the longest common prefix of hash strings."""
    return BITS - np.frexp((a ^ b).astype(np.float64))[1]


def ends(queries: np.ndarray, levels: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The first key that shares with each query so many bits of its string, and the first one behind those that do."""
    shift = TIE_BITS + BITS - levels
    first = queries >> shift << shift
    return first, first + (np.int64(1) << shift)


def runs(keys: np.ndarray, queries: np.ndarray, levels: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The stretch of sorted keys that shares with each query the first so many bits of its string."""
    first, behind = ends(queries, levels)
    return np.searchsorted(keys, first), np.searchsorted(keys, behind)


def every_end(queries: np.ndarray) -> np.ndarray:
    """Both ends of every prefix (query, 2 * (BITS + 1)), by length."""
    return np.concatenate(ends(queries[:, None], np.arange(BITS + 1, dtype=np.int64)[None, :]), axis=1)


def ascent(sizes: np.ndarray) -> np.ndarray:
    """Rows over all trees at each step of the way up, from sizes (tree, prefix length): first every tree is at full length, then one after the other drops a bit, and so on."""
    trees = len(sizes)
    down = sizes[:, ::-1]  # from the full length to none
    gained = (down[:, 1:] - down[:, :-1]).T.ravel()  # length by length, tree by tree
    return down[:, 0].sum() + np.concatenate([np.zeros(trees, dtype=sizes.dtype), np.cumsum(gained)])


def step_of(bits: np.ndarray) -> np.ndarray:
    """The step at which a row with so many common bits in each tree (tree, row) is met."""
    trees = len(bits)
    return ((BITS - bits) * trees + np.arange(trees)[:, None]).min(axis=0)


def lengths(step: np.ndarray, tree: int, trees: int) -> np.ndarray:
    """The prefix length of a tree at a step."""
    return np.minimum(BITS - step // trees + (step % trees < tree), BITS)


def step_for(sizes: np.ndarray, wanted: float) -> int:
    """The first step with `wanted` rows, or the last one."""
    rows = ascent(sizes)
    return min(int(np.searchsorted(rows, wanted)), len(rows) - 1)


def enough(rows: list[np.ndarray], met: list[np.ndarray], recall: float) -> float:
    """The least number of rows with which the share `recall` of the neighbours is found, from the ascents of some queries and the steps at which their neighbours are met."""
    needed = np.sort(np.concatenate([r[m] for r, m in zip(rows, met, strict=True)] or [np.zeros(0)]))
    return float(needed[max(0, int(np.ceil(recall * len(needed))) - 1)]) if len(needed) else 0.0


def exact(x: np.ndarray, y: np.ndarray) -> float:
    """The cosine of two vectors."""
    return float(np.sum(x * y) / (np.sqrt(np.sum(x**2)) * np.sqrt(np.sum(y**2))))


def sound(vector: Column, dim: int | None = None) -> Column:
    ok = vector.isNotNull() & F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(vector, lambda x: x != 0)
    return ok if dim is None else ok & (F.size(vector) == dim)


def _partition(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, pa.Table]]:
    """The ranges of a partition sorted by range, one held at a time."""
    held: list[pa.RecordBatch] = []
    number = None
    for batch in batches:
        part = batch.column(0).to_numpy()
        edge = np.concatenate([[0], np.flatnonzero(part[1:] != part[:-1]) + 1, [len(part)]])
        for a, b in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True):
            if b > a:
                if held and part[a] != number:
                    yield number, pa.Table.from_batches(held).combine_chunks()
                    held = []
                number = int(part[a])
                held.append(batch.slice(a, b - a))
    if held:
        yield number, pa.Table.from_batches(held).combine_chunks()


def calibrated(classes: DataFrame, forest: Forest, probes: list, k: int, recall: float) -> float:
    """`wanted`, measured on some queries (vec_id, vector) against all classes; what comes to the driver depends on the parameters alone."""
    if not probes:
        return 0.0
    ids = np.array([r.vec_id for r in probes])
    q = np.array([r.v for r in probes])
    unit, strings = q / np.linalg.norm(q, axis=1, keepdims=True), forest.strings(q)

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros((len(q), forest.trees, BITS + 1), dtype=np.int64)
        tree_at = np.arange(forest.trees)[:, None] * (BITS + 1)
        best: list[tuple[int, float, int, list[int]]] = []
        for batch in batches:
            for at in range(0, batch.num_rows, 2_000):
                part = batch.slice(at, 2_000)
                other, x = part.column(0).to_numpy(), part.column(1).flatten().to_numpy().reshape(-1, forest.dim)
                score = (x / np.linalg.norm(x, axis=1, keepdims=True)) @ unit.T
                held = forest.strings(x)
                for i in range(len(q)):
                    apart = other != ids[i]
                    bits = common_bits(held, strings[:, i : i + 1])
                    counts[i] += np.bincount((bits[:, apart] + tree_at).ravel(), minlength=counts[i].size).reshape(counts[i].shape)
                    score[~apart, i] = -np.inf
                    top = np.argpartition(-score[:, i], min(k, len(x) - 1))[:k]
                    best += [(i, float(score[j, i]), int(other[j]), bits[:, j].tolist()) for j in top if apart[j]]
            best = sorted(best, key=lambda b: (b[0], -b[1], b[2]))
            best = [b for n, b in enumerate(best) if n < k or best[n - k][0] != b[0]]
        i, t, level = np.nonzero(counts)
        none = lambda m, kind: pa.nulls(m, kind)
        names = ["q", "tree", "level", "n", "score", "other", "bits"]
        if len(i):
            yield pa.RecordBatch.from_arrays([pa.array(x.astype(np.int32)) for x in (i, t, level)] + [pa.array(counts[i, t, level]), none(len(i), pa.float64()), none(len(i), pa.int64()), none(len(i), pa.list_(pa.int32()))], names=names)
        if best:
            m = len(best)
            yield pa.RecordBatch.from_arrays(
                [pa.array([x[0] for x in best], pa.int32()), none(m, pa.int32()), none(m, pa.int32()), none(m, pa.int64()), pa.array([x[1] for x in best]), pa.array([x[2] for x in best], pa.int64()), pa.array([x[3] for x in best], pa.list_(pa.int32()))], names=names
            )

    rows = cut(classes.select("vec_id", "v").mapInArrow(compare, "q int, tree int, level int, n bigint, score double, other bigint, bits array<int>"))
    sizes = np.zeros((len(q), forest.trees, BITS + 1))
    for r in rows.where("level IS NOT NULL").groupBy("q", "tree", "level").agg(F.sum("n").alias("n")).toArrow().to_pylist():
        sizes[r["q"], r["tree"], r["level"]] = r["n"]
    sizes = sizes[:, :, ::-1].cumsum(axis=2)[:, :, ::-1]  # rows with at least so many common bits
    near: list[list] = [[] for _ in q]
    place = F.row_number().over(Window.partitionBy("q").orderBy(F.desc("score"), "other"))
    for r in rows.where("level IS NULL").withColumn("place", place).where(F.col("place") <= k).collect():
        near[r.q].append(r.bits)
    some = [i for i, x in enumerate(near) if x]
    return enough([ascent(sizes[i]) for i in some], [step_of(np.array(near[i]).T) for i in some], recall)


def nearest(
    vectors: DataFrame, is_query: Column, k: int = 5, trees: int = 48, recall: float = 0.95, rows: int = 20_000, sample_rows: int = 4_096, probes: int = 128, seed: int = 11, id_col: str = "vec_id", vector_col: str = "embedding"
) -> DataFrame:
    """query_id, rank, vec_id, score for every row that `is_query` (over vec_id) selects, against all other rows."""
    given = named(vectors, vec_id=id_col, v=vector_col).select(F.col("vec_id").cast("bigint"), F.col("v").cast("array<double>")).where("vec_id IS NOT NULL").where(sound(F.col("v")))
    spark = vectors.sparkSession
    given = given.withColumn("v", F.transform("v", lambda x: x + F.lit(0.0)))  # -0.0 is 0.0
    given = given.withColumn("c", F.concat_ws("-", F.hex(F.xxhash64("v", F.lit(1))), F.hex(F.xxhash64("v", F.lit(2)))))
    # the limit by class is taken before the exchange, so that a large class does not meet in one task
    nth = F.row_number().over(Window.partitionBy("c").orderBy("vec_id"))
    members = cut(given.select("c", "vec_id").distinct().withColumn("nth", nth).where(F.col("nth") <= k + 1).select("c", "vec_id", "nth"))
    asking = cut(given.where(is_query).select("c", F.col("vec_id").alias("query_id")).distinct())
    asked_classes = asking.select("c").distinct().withColumn("asks", F.lit(True))
    first = members.where("nth = 1").select("c", "vec_id")
    classes = cut(given.join(first, ["c", "vec_id"]).dropDuplicates(["c", "vec_id"]).join(asked_classes, "c", "left").select("c", "vec_id", F.coalesce("asks", F.lit(False)).alias("asks"), "v"))
    sizes = {r.dim: r.n for r in classes.groupBy(F.size("v").alias("dim")).agg(F.count(F.lit(1)).alias("n")).collect()}
    if not sizes:
        return spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    dim = max(sizes, key=lambda d: (sizes[d], -d))
    n = sizes[dim]
    sized = classes.where(F.size("v") == dim)

    def drawn(some: DataFrame, of: int, most: int) -> list:  # by a hash of the class; twice as many as needed leave their tasks, whatever the size of the table
        h = F.xxhash64("c", F.lit(seed))
        near = some.where(F.pmod(h, F.lit(1 << 30)) < F.lit(min(1 << 30, int((1 << 30) * (2 * most + 64) / max(of, 1)))))
        return near.orderBy(h, "c").limit(most).select("vec_id", "v").collect()

    each = max(1, -(-n // rows))  # ranges of a tree
    some = drawn(sized, n, max(sample_rows, min(MOST_SAMPLE, 20 * each)))
    forest = Forest(np.array([r.v for r in some[:sample_rows]]), trees, seed)
    sampled = np.sort(forest.keys(np.array([r.v for r in some]), np.array([r.vec_id for r in some])), axis=1)
    bounds = sampled[:, (np.arange(1, each) * sampled.shape[1]) // each]  # (tree, each - 1): the first key of each range but the first
    asked = sized.where("asks")
    wanted = calibrated(sized, forest, drawn(asked, asked.count(), probes), k, recall)
    parts = trees * each
    single = dict(vectors.dtypes)[vector_col] == "array<float>"  # then four bytes hold a component in full
    kind = np.float32 if single else np.float64

    def visits(tree: int, keys: np.ndarray, probes: np.ndarray, spans: bool) -> tuple[np.ndarray, np.ndarray]:
        """Queries and the ranges besides their own that hold one of their probes, or (spans) lie between their two."""
        own, places = np.searchsorted(bounds[tree], keys, side="right"), np.searchsorted(bounds[tree], probes, side="right")
        if spans:
            first, last = places[:, 0], np.searchsorted(bounds[tree], probes[:, 1] - 1, side="right")
            who = np.repeat(np.arange(len(keys)), last - first + 1)
            to = np.arange(len(who)) - np.repeat(np.cumsum(last - first + 1) - (last - first + 1), last - first + 1) + first[who]
        else:
            who, to = np.unique(np.stack([np.repeat(np.arange(len(keys)), probes.shape[1]), places.ravel()]), axis=1)
        apart = to != own[who]
        return who[apart], to[apart]

    def index(with_vectors: bool):  # strings of each tree, and queries once more as guests of other ranges; the name of a class is carried where it is needed
        def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for at in range(0, batch.num_rows, 2_000):
                    part = batch.slice(at, 2_000)
                    names, ids = part.column(0), part.column(1)
                    x = part.column(3).flatten().to_numpy().reshape(-1, forest.dim)
                    held = pa.array([v.tobytes() for v in x.astype(kind)], pa.binary()) if with_vectors else None
                    steps = part.column(2).to_numpy().astype(np.int64) if with_vectors else None
                    asks = np.flatnonzero(steps >= 0) if with_vectors else np.flatnonzero(part.column(2).to_numpy(zero_copy_only=False))
                    if not with_vectors:
                        there = np.zeros(len(x), dtype=bool)
                        there[asks] = True
                        names = pa.array([c if a else None for c, a in zip(names.to_pylist(), there, strict=True)], pa.string())
                    keys = forest.keys(x, ids.to_numpy())
                    for t in range(forest.trees):
                        level = np.where(steps < 0, -1, lengths(steps, t, forest.trees)) if with_vectors else None
                        probes = np.stack(ends(keys[t, asks], level[asks]), axis=1) if with_vectors else every_end(keys[t, asks])
                        who, to = visits(t, keys[t, asks], probes, with_vectors)
                        row = np.concatenate([np.arange(len(x)), asks[who]])
                        take = pa.array(row)
                        place = t * each + np.concatenate([np.searchsorted(bounds[t], keys[t], side="right"), to])
                        columns = [pa.array(place.astype(np.int32)), pa.array(keys[t][row]), pa.array(np.arange(len(row)) >= len(x)), names.take(take)]
                        more = [ids.take(take), pa.array(level[row].astype(np.int32)), held.take(take)] if with_vectors else []
                        yield pa.RecordBatch.from_arrays(columns + more, names=["part", "key", "guest", "c", "vec_id", "level", "v"][: 7 if with_vectors else 4])

        return kernel

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, table in _partition(batches):
            keys, names, guest = table["key"].to_numpy(), table["c"].combine_chunks(), table["guest"].to_numpy()
            at = np.flatnonzero(~names.is_null().to_numpy(zero_copy_only=False))
            keys, asking_keys = keys[~guest], keys[at]
            tree, place = divmod(part, each)
            probes = every_end(asking_keys)
            inside = np.searchsorted(bounds[tree], probes, side="right") == place
            flat = np.where(inside, np.searchsorted(keys, probes), -1).astype(np.int64)
            # a row without a class has the rows of the range
            yield pa.RecordBatch.from_arrays(
                [pa.array(names.take(pa.array(at)).to_pylist() + [None], pa.string()), pa.array(np.full(len(at) + 1, part, dtype=np.int32)), pa.array([*flat, np.array([len(keys)])], pa.list_(pa.int64()))], names=["c", "part", "places"]
            )

    def stepped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            steps = []
            for held in batch.column(1).to_pylist():
                places = np.zeros((forest.trees, 2 * (BITS + 1)), dtype=np.int64)
                for x in held:
                    tree, place = divmod(x["part"], each)
                    found = np.array(x["places"])
                    places[tree] += np.where(found >= 0, found + before[tree, place], 0)
                sizes = places[:, BITS + 1 :] - places[:, : BITS + 1] - 1
                steps.append(step_for(sizes, wanted))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(steps, pa.int32())], names=["c", "step"])

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for _, table in _partition(batches):
            level, guest = table["level"].to_numpy(), table["guest"].to_numpy()
            asked = np.flatnonzero(level >= 0)
            if not len(asked):
                continue
            every, ids, names = table["key"].to_numpy(), table["vec_id"].to_numpy(), table["c"]
            home = np.flatnonzero(~guest)  # the rows of the range
            x = np.frombuffer(b"".join(table["v"].to_pylist()), dtype=kind).reshape(-1, forest.dim).astype(np.float64)
            y, norms, own = x[home], np.sqrt(np.einsum("ij,ij->i", x, x)), ids[home]
            low, high = runs(every[home], every[asked], level[asked].astype(np.int64))
            who, what, scores = [], [], []
            for q, a, b in zip(asked.tolist(), low.tolist(), high.tolist(), strict=True):
                score = y[a:b] @ x[q] / (norms[home[a:b]] * norms[q])
                if not guest[q]:
                    score[np.flatnonzero(home[a:b] == q)] = np.inf  # its own class always answers; two more than k, as a query can be in two classes
                if len(score) > k + 2:
                    bar = np.partition(score, len(score) - k - 2)[len(score) - k - 2]
                    near = np.flatnonzero(score >= bar)
                else:
                    near = np.arange(len(score))
                near = home[a + near[np.lexsort((own[a:b][near], -score[near]))][: k + 2]]
                who += [q] * len(near)
                what += near.tolist()
                # each score is made alike, whatever the shape of the block it was found in
                scores += [exact(x[i], x[q]) for i in near]
            text = names.combine_chunks()
            yield pa.RecordBatch.from_arrays([text.take(pa.array(who, pa.int64())), text.take(pa.array(what, pa.int64())), pa.array(scores, pa.float64())], names=["asker", "c", "score"])

    # first pass: the places of both ends of every prefix of the queries, in each tree
    minus = F.lit(-1)
    strings = sized.select("c", "vec_id", "asks", "v").mapInArrow(index(False), "part int, key bigint, guest boolean, c string")
    ranged = strings.repartition(parts, "part").sortWithinPartitions("part", "key")
    places = cut(ranged.mapInArrow(counted, "c string, part int, places array<bigint>"))
    filled = np.zeros((trees, each), dtype=np.int64)
    for r in places.where("c IS NULL").groupBy("part").agg(F.sum(F.col("places")[0]).alias("n")).collect():  # one number for each range
        filled[divmod(r.part, each)] = r.n
    before = np.cumsum(filled, axis=1) - filled
    steps = cut(places.where("c IS NOT NULL").groupBy("c").agg(F.collect_list(F.struct("part", "places")).alias("held")).mapInArrow(stepped, "c string, step int"))
    # second pass: the rows under the prefixes that are left then
    leveled = sized.join(steps, "c", "left").select("c", "vec_id", F.coalesce("step", minus).alias("step"), "v")
    indexed = leveled.mapInArrow(index(True), "part int, key bigint, guest boolean, c string, vec_id bigint, level int, v binary")
    found = cut(indexed.repartition(parts, "part").sortWithinPartitions("part", "key").mapInArrow(search, FOUND).groupBy("asker", "c").agg(F.max("score").alias("score")))
    # classes that found fewer others than asked for, though there are more, meet all rows
    enough_found = found.where("asker <> c").groupBy("asker").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min(k, n - 1)).select(F.col("asker").alias("c"))
    short = cut(asked.join(enough_found, "c", "left_anti").select(F.col("c").alias("asker"), F.col("v").alias("w")))
    if short.limit(1).count():
        scored = F.udf(lambda v, w: exact(np.array(v), np.array(w)), "double")
        pairs = sized.crossJoin(F.broadcast(short)).select("asker", "c", "vec_id", F.when(F.col("asker") == F.col("c"), float("inf")).otherwise(scored("v", "w")).alias("near"), scored("v", "w").alias("score"))
        place = F.row_number().over(Window.partitionBy("asker").orderBy(F.desc("near"), "vec_id"))
        more = pairs.withColumn("place", place).where(F.col("place") <= k + 2).select("asker", "c", "score")
        found = found.union(more).groupBy("asker", "c").agg(F.max("score").alias("score"))
    # the best classes of a class, then the best ids: one more than k, as one can be the query's own
    spread = found.join(members.select("c", "vec_id"), "c").groupBy("asker", "vec_id").agg(F.max("score").alias("score"))
    order = lambda *by: Window.partitionBy(*by).orderBy(F.desc("score"), "vec_id")
    best = cut(spread.withColumn("nth", F.row_number().over(order("asker"))).where(F.col("nth") <= k + 1).select(F.col("asker").alias("c"), "vec_id", "score"))
    answers = asking.join(best, "c").where("query_id <> vec_id").groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    return answers.withColumn("rank", F.row_number().over(order("query_id"))).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def nearest_exact(vectors: DataFrame, is_query: Column, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """The same by comparing every query with every row; for measuring recall on small tables."""
    rows = named(vectors, vec_id=id_col, v=vector_col).select(F.col("vec_id").cast("bigint"), F.col("v").cast("array<double>")).where("vec_id IS NOT NULL").where(sound(F.col("v")))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    asks = rows.where(is_query).select(F.col("vec_id").alias("query_id"), F.col("v").alias("w"))
    score = dot(F.col("v"), F.col("w")) / (F.sqrt(dot(F.col("v"), F.col("v"))) * F.sqrt(dot(F.col("w"), F.col("w"))))
    pairs = rows.join(F.broadcast(asks), (F.col("vec_id") != F.col("query_id")) & (F.size("v") == F.size("w"))).select("query_id", "vec_id", score.alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return pairs.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
