"""Near-duplicate documents: a chosen-path set similarity join on word shingles, and the components of its links.

Documents branch by the tokens (shingle hashes) that are smallest under hash functions chosen by tree and level: at each node a document goes to one child
for each of `branch` functions, so two documents of similarity s part at a node with probability (1 - s) ** branch only. A node
that is small is compared exhaustively; a larger one branches again. All nodes of a level share their functions, so at similarity 0.75 a pair whose nodes
stay large survives the three levels of one tree with probability (1 - 0.25 ** 2) ** 3 = 0.824. Several independent trees bring the recall up: six miss it with
probability 3e-5.

Equal sets form one class beforehand, and only class representatives enter the trees. A node that is still large at the last level holds documents that
are alike nearly for certain; it is compared exactly all the same: first all with a pivot and within blocks, then, once the components
are known, every member outside the main component of the node with every other one, block against block, so that no task holds more than two
blocks however many such members there are. Pairs inside a component need no further link.

Defined cases: null or empty text has no shingles and is linked with nothing; a null id takes part in nothing (its component is null, it is kept); rows
that share an id are one document; a repeated row is reported as often as it occurs; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, keyed_texts, through_arrow

A = [np.uint64(pow(0x9E3779B97F4A7C15, k, 1 << 64)) for k in range(1, 6)]
LINKS = "a bigint, b bigint"


def _mixed(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def shingles(text: str, words: int = 5) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct runs of `words` words; with fewer words, of the whole sequence; none without words."""
    held = text.encode("utf-8", "surrogatepass").lower().split()  # bytes: only A-Z change, only \x09-\x0D and \x20 separate
    n = len(held)
    if not n:
        return np.zeros(0, dtype=np.uint64)
    h = np.fromiter(map(xxhash.xxh3_64_intdigest, held), dtype=np.uint64, count=n)
    size = min(words, n)
    total = np.zeros(n - size + 1, dtype=np.uint64) + np.uint64(size)
    for k in range(size):
        total += h[k : n - size + 1 + k] * (A[k] if k < len(A) else np.uint64(pow(0x9E3779B97F4A7C15, k + 1, 1 << 64)))
    return np.unique(_mixed(total))


def alike(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether 100 * intersection reaches percent * union, on the whole sets."""
    small, large = sorted((len(a), len(b)))
    if not small or 100 * small < percent * large:
        return False
    both = np.intersect1d(a, b, assume_unique=True).size
    return 100 * both >= percent * (small + large - both)


class Chooser:
    """Hash functions by tree, level and branch, and the smallest token of a set under each."""

    def __init__(self, trees: int, levels: int, branch: int, seed: int) -> None:
        rng = np.random.default_rng(seed)
        n = trees * levels * branch
        self.times = rng.integers(0, 1 << 63, size=(n, 1), dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.plus = rng.integers(0, 1 << 63, size=(n, 1), dtype=np.uint64)

    def __call__(self, tokens: np.ndarray, block: int = 1 << 15) -> np.ndarray:
        parts = [(tokens[None, at : at + block] * self.times + self.plus).min(axis=1) for at in range(0, len(tokens), block)]
        return np.minimum.reduce(parts).view(np.int64)


def sets_of(docs: DataFrame, words: int, trees: int, levels: int, branch: int, seed: int) -> DataFrame:
    """doc_id, n_shingles, a 128-bit signature of the set (null when empty), and the chosen tokens."""
    choose = Chooser(trees, levels, branch, seed)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            sizes, signatures, chosen = [], [], []
            for text in batch.column(1).to_pylist():
                tokens = shingles(text, words)
                sizes.append(len(tokens))
                signatures.append(xxhash.xxh3_128_digest(tokens.tobytes()) if len(tokens) else None)
                chosen.append(choose(tokens) if len(tokens) else [])
            yield {"doc_id": batch.column(0), "n_shingles": sizes, "signature": signatures, "chosen": chosen}

    return through_arrow(docs, kernel, "doc_id bigint, n_shingles bigint, signature binary, chosen array<bigint>")


def small_nodes(classes: DataFrame, trees: int, levels: int, branch: int, small: int) -> tuple[list[DataFrame], DataFrame]:
    """Members (node, doc) of the nodes to be compared, by level, and of those that are large at the last level."""

    def children(level: int, tree: Column, path: Column) -> Column:
        return F.array(*[F.xxhash64(path, F.lit(b), F.get("chosen", (tree * levels + level) * branch + b)) for b in range(branch)])

    rows = classes.select("doc", F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("tree"), "chosen")
    rows = rows.select("doc", "tree", F.explode(children(0, F.col("tree"), F.col("tree"))).alias("node"))
    found = []
    for level in range(levels):
        if level:
            rows = large.join(classes.select("doc", "chosen"), "doc").select("doc", "tree", F.explode(children(level, F.col("tree"), F.col("node"))).alias("node"))
        sizes = cut(rows.groupBy("node").agg(F.count(F.lit(1)).alias("n")).where("n > 1"))  # read anew, so that adaptive execution can split a hot node in the join
        sized = cut(rows.join(sizes, "node"))
        found.append(sized.where(F.col("n") <= small).select("node", "doc"))
        large = sized.where(F.col("n") > small).select("doc", "tree", "node")
    return found, large


def common_counts(tokens: list[np.ndarray], left: np.ndarray, right: np.ndarray, width: int = 4096) -> np.ndarray:
    """Sizes of the intersections of the left with the right sets, exactly, by products of 0/1 matrices over parts of the vocabulary."""
    row = np.repeat(np.arange(len(tokens)), [len(t) for t in tokens])
    _, token, times = np.unique(np.concatenate(tokens), return_inverse=True, return_counts=True)
    shared = times > 1
    dense = np.cumsum(shared) - 1
    use = shared[token]
    row, token = row[use], dense[token[use]]
    order = np.argsort(token, kind="stable")
    row, token = row[order], token[order]
    out = np.zeros((len(left), len(right)), dtype=np.float32)
    for at in range(0, int(shared.sum()), width):
        some = slice(*np.searchsorted(token, [at, at + width]))
        block = np.zeros((len(tokens), width), dtype=np.float32)
        block[row[some], token[some] - at] = 1
        out += block[left] @ block[right].T
    return out


def compared(groups: DataFrame, words: int, percent: int, tile: int = 1024) -> DataFrame:
    """Links within groups of rows (part, at, doc, text, role, label) between documents of different labels.

    Role 0: with all others of the group; role 2: with the rows of role 1. What is connected within the group already needs no further link. A group has a
    bounded number of rows.
    """

    def kernel(table: pa.Table) -> pa.Table:
        table = table.sort_by([("doc", "ascending")])
        docs, roles, labels = (table[c].to_numpy() for c in ("doc", "role", "label"))
        tokens = [shingles(t, words) for t in table["text"].to_pylist()]
        sizes = np.array([len(t) for t in tokens])
        found: list[tuple[int, int]] = []
        root: dict[int, int] = {}

        def top(x: int) -> int:
            while root.setdefault(x, x) != x:
                root[x] = root[root[x]]
                x = root[x]
            return x

        def link(i: int, j: int) -> None:
            a, b = top(int(labels[i])), top(int(labels[j]))
            if a != b:
                root[b] = a
                found.append((int(min(docs[i], docs[j])), int(max(docs[i], docs[j]))))

        everywhere, held, asking = (np.flatnonzero(roles == r) for r in (0, 1, 2))
        for left, right in ((everywhere, everywhere), (asking, held)):
            if not len(left) or not len(right):
                continue
            if len(left) * len(right) <= 600:
                for i in left.tolist():
                    for j in right.tolist():
                        if (i < j or roles[j] == 1) and top(int(labels[i])) != top(int(labels[j])) and alike(tokens[i], tokens[j], percent):
                            link(i, j)
                continue
            for a in range(0, len(left), tile):
                for b in range(0, len(right), tile):
                    x, y = left[a : a + tile], right[b : b + tile]
                    both = np.unique(np.concatenate([x, y]))
                    counts = common_counts([tokens[i] for i in both], np.searchsorted(both, x), np.searchsorted(both, y))
                    hits = (100 * counts >= percent * (sizes[x][:, None] + sizes[y][None, :] - counts)) & (labels[x][:, None] != labels[y][None, :])
                    for i, j in zip(*(v.tolist() for v in np.nonzero(hits)), strict=True):
                        link(int(x[i]), int(y[j]))
        return pa.table({"a": pa.array([a for a, _ in found], pa.int64()), "b": pa.array([b for _, b in found], pa.int64())})

    return groups.groupBy("part", "at").applyInArrow(kernel, LINKS)


def components(links: DataFrame) -> DataFrame:
    """node, label: the smallest node reachable. Labels spread along links and jump to the label of their label, until nothing changes."""
    both = cut(links.union(links.select("b", "a")).distinct().toDF("a", "b"))
    labels = cut(both.groupBy("a").agg(F.least("a", F.min("b")).alias("label")).withColumnRenamed("a", "node"))
    while True:
        near = both.join(labels, both.b == labels.node).groupBy("a").agg(F.min("label").alias("near"))
        spread = labels.join(near, labels.node == near.a).select("node", F.least("label", "near").alias("label"), F.col("label").alias("old"))
        target = labels.select(F.col("node").alias("at"), F.col("label").alias("far"))
        jumped = spread.join(target, spread.label == target.at).select("node", F.least("label", "far").alias("label"), "old")
        new = cut(jumped)
        if not new.where("label <> old").limit(1).count():
            return new.select("node", "label")
        labels = new.select("node", "label")


def near_duplicates(
    docs: DataFrame, words: int = 5, percent: int = 75, trees: int = 6, levels: int = 3, branch: int = 2, small: int = 24, block: int = 192, side: int = 512, seed: int = 3, id_col: str = "doc_id", text_col: str = "text"
) -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id (the smallest doc_id reachable by links), kept."""
    rows = keyed_texts(docs, id_col, text_col)
    base = cut(sets_of(rows, words, trees, levels, branch, seed))
    known = base.where("doc_id IS NOT NULL AND signature IS NOT NULL")
    # the smallest id of each distinct set stands for it; the aggregate combines before the exchange, so copies cost nothing
    classes = cut(known.groupBy("signature").agg(F.min("doc_id").alias("doc"), F.min_by("chosen", "doc_id").alias("chosen")))
    texts = rows.withColumnRenamed("doc_id", "doc")

    nodes, large = small_nodes(classes, trees, levels, branch, small)
    members = None
    for found in nodes:
        lists = found.groupBy("node").agg(F.array_sort(F.collect_set("doc")).alias("docs")).select("docs").where(F.size("docs") > 1)
        members = lists if members is None else members.union(lists)
    # one comparison for nodes with the same members
    lists = members.distinct().select(F.xxhash64("docs", F.lit(1)).alias("h1"), F.xxhash64("docs", F.lit(2)).alias("h2"), F.explode("docs").alias("doc"))
    small_rows = lists.select(F.col("h1").alias("part"), F.col("h2").alias("at"), "doc", F.lit(0).alias("role"), F.col("doc").alias("label"))

    # large nodes of the last level: the pivot of a node is its smallest document, that of a document the smallest of its nodes' pivots
    leaf = cut(large.select("node", "doc").distinct())
    pivots = cut(leaf.groupBy("node").agg(F.min("doc").alias("pivot")))
    pairs = cut(leaf.join(pivots, "node").groupBy("doc").agg(F.min("pivot").alias("pivot")).where("doc <> pivot"))
    blocks = cut(pairs.groupBy("pivot").agg(F.ceil(F.count(F.lit(1)) / block).cast("bigint").alias("n_blocks")))
    zero = F.lit(0).cast("bigint")
    spread = pairs.join(blocks, "pivot").select(F.col("pivot").alias("part"), F.pmod(F.xxhash64("doc"), "n_blocks").alias("at"), "doc", F.lit(0).alias("role"), F.col("doc").alias("label"))
    heads = blocks.select("pivot", F.explode(F.sequence(zero, F.col("n_blocks") - 1)).alias("at")).select(F.col("pivot").alias("part"), "at", F.col("pivot").alias("doc"), F.lit(0).alias("role"), F.col("pivot").alias("label"))
    asked = small_rows.union(spread).union(heads)
    links = cut(compared(asked.join(texts, "doc"), words, percent).distinct())
    found = components(links)

    # members of a large node outside its main component, against all others of that node's documents
    if leaf.limit(1).count():
        placed = leaf.join(found.withColumnRenamed("node", "doc"), "doc", "left").select("node", "doc", F.coalesce("label", "doc").alias("label"))
        sizes = placed.groupBy("node", "label").agg(F.count(F.lit(1)).alias("n"))
        main = cut(sizes.groupBy("node").agg(F.max(F.struct("n", (-F.col("label")).alias("back"))).alias("top"), F.count(F.lit(1)).alias("n_labels")).where("n_labels > 1").select("node", (-F.col("top.back")).alias("main")))
        mixed = cut(placed.join(main, "node").select("node", "doc", "label", "main"))
        if mixed.where("label <> main").limit(1).count():
            body = mixed.select("main", "doc", "label").distinct()
            number = lambda inside: F.ceil(F.sum((F.col("label") == F.col("main") if inside else F.col("label") != F.col("main")).cast("int")) / side).cast("bigint")
            count = cut(body.groupBy("main").agg(number(True).alias("n_in"), number(False).alias("n_out")))
            blocked = body.join(count.where("n_out > 0"), "main")
            held = blocked.where("label = main").withColumn("own", F.pmod(F.xxhash64("doc"), "n_in"))
            asking = blocked.where("label <> main").withColumn("own", F.pmod(F.xxhash64("doc"), "n_out"))
            upto = lambda n: F.explode(F.sequence(zero, F.col(n) - 1))
            group = lambda kind, at, role: (F.xxhash64("main", F.lit(kind)).alias("part"), at.alias("at"), "doc", role.alias("role"), "label")
            # a block of the main component with a block of the others, and each two blocks of the others
            cells = held.withColumn("other", upto("n_out")).select(*group(1, F.col("own") * F.col("n_out") + F.col("other"), F.lit(1)))
            cells = cells.union(asking.withColumn("other", upto("n_in")).select(*group(1, F.col("other") * F.col("n_out") + F.col("own"), F.lit(2))))
            role = F.when(F.col("own") == F.col("other"), 0).when(F.col("own") < F.col("other"), 1).otherwise(2)
            cells = cells.union(asking.withColumn("other", upto("n_out")).select(*group(2, F.least("own", "other") * F.col("n_out") + F.greatest("own", "other"), role)))
            more = cut(compared(cells.join(texts, "doc"), words, percent))
            found = components(links.union(more).distinct())

    label_of = classes.join(found.withColumnRenamed("node", "doc"), "doc", "left").select("signature", F.coalesce("label", "doc").alias("component_id"))
    out = base.join(label_of, "signature", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))
