"""Removal of byte strings that an earlier document holds: per-shard suffix arrays over the places where documents can share a string.

A string of `length` bytes that two documents share also shares its smallest fingerprint, a hash of `k` bytes among the length - k + 1 in the string.
The string starts of a document fall into runs with one fingerprint each; only runs whose fingerprint occurs in another document can
share anything. Their bytes go to the shard of the smallest document with that fingerprint, consecutive runs as one stretch, so a pair of near copies
meets in one shard with its text once. Fingerprints of very many documents go to shards of their own, after equal stretches of one task have been
merged into that of the smallest document.

In a shard the suffixes are sorted by Larsson-Sadakane refinement, ranks doubling their depth from eight bytes on; common
prefixes of neighbours are found as Kasai does, by inheritance from the suffix one byte before. Strings with one value are then neighbours, and those of
documents above the smallest are removed. Between shards the sorted fingerprint lists of all tasks are merged by binary search: each task's
list is looked up in the merged one for the smallest document and the number of documents.

Defined cases: null or empty text has no bytes; a document without an id is returned whole and removes nothing; rows that share an id are one document, from
which nothing is removed for its own sake; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keyed_texts, through_arrow

U = np.uint64
B = U(0x9E3779B97F4A7C15)
#: From so many documents on, a fingerprint has shards of its own.
MANY = 64


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> U(32))
    x = x * U(0xBF58476D1CE4E5B9)
    return x ^ (x >> U(29))


def gram_hashes(data: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all strings of k bytes, from hashes of 1, 2, 4, ... bytes."""
    n = len(data) - k + 1
    power, h, size = B, data.astype(U) * U(0xD6E8FEB86659FD93) + U(1), 1
    total, done = None, 0
    while True:
        if k & size:
            part = h[done : done + n]
            total = part if total is None else total * power + part
            done += size
        if size * 2 > k:
            return _mix(total)
        h = h[:-size] * power + h[size:]
        power = U(int(power) * int(power) & 0xFFFFFFFFFFFFFFFF)
        size *= 2


def sliding_minimum(x: np.ndarray, w: int) -> np.ndarray:
    size, m = 1, x
    while size * 2 <= w:
        m = np.minimum(m[:-size], m[size:])
        size *= 2
    n = len(x) - w + 1
    return np.minimum(m[:n], m[w - size : w - size + n])


def runs(data: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Fingerprint of each run, its first string start, and the number of string starts."""
    n = len(data) - length + 1
    if n < 1:
        return np.zeros(0, dtype=U), np.zeros(0, dtype=np.int64), 0
    k = max(1, length * 2 // 5)
    low = sliding_minimum(gram_hashes(data, k), length - k + 1)
    first = np.flatnonzero(np.concatenate([[True], low[1:] != low[:-1]]))
    return _mix(low[first] + B), first, n


def suffix_order(text: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """Positions sorted by their next `depth` bytes or more, and the eight bytes at each position as a number."""
    n = len(text)
    padded = np.concatenate([text, np.zeros(8, dtype=np.uint8)])
    words = np.zeros(n, dtype=U)
    for i in range(8):
        words = words << U(8) | padded[i : i + n].astype(U)
    order = np.argsort(words, kind="stable")
    held = words[order]
    new = np.concatenate([[True], held[1:] != held[:-1]])
    rank = np.empty(n + 1, dtype=np.int64)
    heads = np.flatnonzero(new)
    rank[order] = np.repeat(heads, np.diff(np.append(heads, n)))
    rank[n] = -1
    h = 8
    while h < depth:
        # places of the order whose group is not yet of one: only they are sorted again
        alone = new & np.append(new[1:], True)
        open_ = np.flatnonzero(~alone)
        if not len(open_):
            break
        at = order[open_]
        group = rank[at]
        key = group.astype(U) * U(n + 2) + (rank[np.minimum(at + h, n)] + 1).astype(U)
        turn = np.argsort(key, kind="stable")
        at, key = at[turn], key[turn]
        order[open_] = at
        split = np.concatenate([[True], key[1:] != key[:-1]])
        new[open_] = split
        firsts = np.flatnonzero(split)
        rank[at] = np.repeat(open_[firsts], np.diff(np.append(firsts, len(at))))
        h *= 2
    return order, words


def common_prefixes(order: np.ndarray, words: np.ndarray, left: np.ndarray) -> np.ndarray:
    """For each place of the order but the first, the common prefix with the place before, at most the bytes `left` in either stretch.

    Where both neighbours are one byte further than a neighbouring pair, the prefix is one shorter; only the first of such a chain is compared.
    """
    n = len(words)
    before = np.full(n, -1, dtype=np.int64)
    before[order[1:]] = order[:-1]
    has = before >= 0
    prior = np.maximum(before, 0)
    inherits = np.zeros(n, dtype=bool)
    inherits[1:] = has[1:] & has[:-1] & (before[1:] == before[:-1] + 1) & (left[1:] == left[:-1] - 1) & (left[prior[1:]] == left[prior[:-1]] - 1)
    out = np.zeros(n, dtype=np.int64)

    def compare(at: np.ndarray) -> None:
        most = np.minimum(left[at], left[prior[at]])
        length = np.zeros(len(at), dtype=np.int64)
        live = np.arange(len(at))
        while len(live):
            a, b = at[live] + length[live], prior[at[live]] + length[live]
            differ = words[np.minimum(a, n - 1)] ^ words[np.minimum(b, n - 1)]
            same = np.full(len(live), 8, dtype=np.int64)
            for byte in range(7, -1, -1):
                same[(differ >> U(8 * (7 - byte))) & U(255) != 0] = byte
            length[live] = np.minimum(length[live] + same, most[live])
            live = live[(same == 8) & (length[live] < most[live])]
        out[at] = length

    heads = np.flatnonzero(has & ~inherits)
    compare(heads)
    places = np.arange(n)
    head = np.maximum.accumulate(np.where(inherits, 0, places))
    out = np.where(inherits, out[head] - (places - head), out)
    again = np.flatnonzero(inherits & (out < 1))
    if len(again):
        compare(again)
    return out[order[1:]]


def repeated(stretches: list[bytes], docs: np.ndarray, starts: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Spans (doc, start, stop) of the strings in these stretches that a smaller document among them holds too."""
    sizes = np.array([len(s) for s in stretches], dtype=np.int64)
    text = np.frombuffer(b"".join(stretches), dtype=np.uint8)
    n = len(text)
    owner = np.repeat(np.arange(len(stretches)), sizes)
    ends = np.cumsum(sizes)
    left = np.repeat(ends, sizes) - np.arange(n)
    order, words = suffix_order(text, length)
    order = order[left[order] >= length]
    if not len(order):
        none = np.zeros(0, dtype=np.int64)
        return none, none, none
    fresh = np.concatenate([[True], common_prefixes(order, words, left) < length])
    who = docs[owner[order]]
    first = np.flatnonzero(fresh)
    smallest = np.repeat(np.minimum.reduceat(who, first), np.diff(np.append(first, len(order))))
    gone = np.sort(order[who > smallest])
    if not len(gone):
        return gone, gone, gone
    breaks = np.concatenate([[True], (np.diff(gone) != 1) | (owner[gone[1:]] != owner[gone[:-1]])])
    a = gone[breaks]
    b = gone[np.append(breaks[1:], True)]
    shift = starts[owner[a]] - (ends - sizes)[owner[a]]
    return docs[owner[a]], a + shift, b + shift + length


LISTS = "bucket int, kind int, docs binary, parts binary, counts binary, places binary, prints binary"
ASKED = "part int, docs binary, counts binary, places binary, keys binary"


def _places(places: np.ndarray) -> bytes:
    """Two bytes each where that is enough."""
    return (places.astype(np.uint16) if len(places) and places.max() < 1 << 16 else places.astype(np.uint32)).tobytes()


def _places_of(data: bytes, n: int) -> np.ndarray:
    return np.frombuffer(data, dtype=np.uint16 if len(data) == 2 * n else np.uint32).astype(np.int64)


def _own_key(prints: np.ndarray) -> np.ndarray:
    """Shard key of a fingerprint of many documents; negative, as keys of documents need not be."""
    return ~(prints >> U(1)).view(np.int64)


def _fingerprints(docs: DataFrame, length: int, buckets: int, together: int = 2_500) -> DataFrame:
    """Fingerprint lists of each `together` documents (doc_id, text, part) by bucket (kind 0), their fingerprints of many documents with the smallest one (kind 1), and the
    runs that hold those (kind 2), which need no further question."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            prints, places, which = [], [], []
            ids, parts = batch.column(0).to_numpy(), batch.column(2).to_numpy().astype(np.int32)
            for i, text in enumerate(batch.column(1).to_pylist()):
                values, _, _ = runs(np.frombuffer(text.encode("utf-8", "surrogatepass"), dtype=np.uint8), length)
                if len(values):
                    prints.append(values)
                    places.append(np.arange(len(values), dtype=np.uint32))
                    which.append(np.full(len(values), i, dtype=np.int64))
            if not prints:
                continue
            v, p, i = np.concatenate(prints), np.concatenate(places), np.concatenate(which)
            d = ids[i]
            order = np.lexsort((d, v))
            v, p, d, i = v[order], p[order], d[order], i[order]
            new = np.concatenate([[True], v[1:] != v[:-1]])
            at = np.flatnonzero(new)
            sizes = np.diff(np.append(at, len(v)))
            many = np.add.reduceat(new | np.concatenate([[True], d[1:] != d[:-1]]), at) >= MANY
            out: dict = {c: [] for c in ("bucket", "kind", "docs", "parts", "counts", "places", "prints")}

            def add(bucket: int, kind: int, some: np.ndarray) -> None:
                turn = some if kind == 1 else some[np.argsort(i[some], kind="stable")]
                firsts = np.arange(len(turn)) if kind == 1 else np.flatnonzero(np.concatenate([[True], i[turn[1:]] != i[turn[:-1]]]))
                counts = np.diff(np.append(firsts, len(turn))).astype(np.uint32)
                held = (bucket, kind, d[turn[firsts]].astype(np.int64).tobytes(), parts[i[turn[firsts]]].tobytes(), counts.tobytes(), _places(p[turn]), v[turn].tobytes())
                for name, x in zip(out, held, strict=True):
                    out[name].append(x)

            home = ((v >> U(32)) * U(buckets) >> U(32)).astype(np.int64)  # ascending, as v is
            hot = np.repeat(many, sizes)
            bounds = np.searchsorted(home, np.arange(buckets + 1))
            for bucket in range(buckets):
                some = np.arange(bounds[bucket], bounds[bucket + 1])
                cold = some[~hot[some]]
                if len(cold):
                    add(bucket, 0, cold)
                heads = at[many & (home[at] == bucket)] if many.any() else at[:0]
                if len(heads):
                    add(bucket, 1, heads)
            if hot.any():
                add(int(ids[0]) % buckets, 2, np.flatnonzero(hot))
            if out["bucket"]:
                yield out

    return through_arrow(docs, kernel, LISTS, together)


def _shared(table: pa.Table) -> pa.Table:
    """The runs of a bucket whose fingerprint another document has, by part of the documents, with the key of the shard each goes to."""
    lists, merged, answers = [], [], []
    for row in table.to_pylist():
        d, c = np.frombuffer(row["docs"], dtype=np.int64), np.frombuffer(row["counts"], dtype=np.uint32)
        v = np.frombuffer(row["prints"], dtype=U)
        part = np.repeat(np.frombuffer(row["parts"], dtype=np.int32), c)
        d = np.repeat(d, c)
        p = _places_of(row["places"], len(v))
        if row["kind"] == 2:
            answers.append((part, d, p, _own_key(v)))
            continue
        merged.append((v, d, np.full(len(v), MANY if row["kind"] == 1 else 1)))
        if row["kind"] == 0:
            lists.append((part, d, p, v))
    if lists:
        # one sorted list of all fingerprints of the bucket with their smallest document and how many documents they have
        v, d, weight = (np.concatenate([m[k] for m in merged]) for k in range(3))
        order = np.lexsort((d, v))
        v, d, weight = v[order], d[order], weight[order]
        new = np.concatenate([[True], v[1:] != v[:-1]])
        weight[~(new | np.concatenate([[True], d[1:] != d[:-1]])) & (weight == 1)] = 0
        at = np.flatnonzero(new)
        number, smallest, values = np.add.reduceat(weight, at), d[at], v[at]
        for part, docs, places, prints in lists:
            found = np.searchsorted(values, prints)
            common = number[found] > 1
            found = found[common]
            keys = np.where(number[found] >= MANY, _own_key(prints[common]), smallest[found])
            answers.append((part[common], docs[common], places[common], keys))
    out: dict = {c: [] for c in ("part", "docs", "counts", "places", "keys")}
    if answers:
        part, docs, places, keys = (np.concatenate([x[k] for x in answers]) for k in range(4))
        order = np.lexsort((docs, part))
        part, docs, places, keys = part[order], docs[order], places[order], keys[order]
        edges = [*np.flatnonzero(np.diff(part, prepend=-1)).tolist(), len(part)]
        for a, b in zip(edges[:-1], edges[1:], strict=True):
            some, counts = np.unique(docs[a:b], return_counts=True)
            for name, x in zip(out, (int(part[a]), some.tobytes(), counts.astype(np.uint32).tobytes(), _places(places[a:b]), keys[a:b].tobytes()), strict=True):
                out[name].append(x)
    return pa.table({"part": pa.array(out["part"], pa.int32()), **{c: pa.array(out[c], pa.binary()) for c in ("docs", "counts", "places", "keys")}})


STRETCHES = "shard int, doc_id bigint, start int, stop int, bytes binary"


def _stretches(texts: pa.Table, asked: pa.Table, length: int, shards: int) -> pa.Table:
    """The bytes of one part of the documents that are to be sorted, by shard; what a smaller document of the part has as an equal stretch is a finished span (no bytes)."""
    docs, places, keys = [], [], []
    for row in asked.to_pylist():
        k = np.frombuffer(row["keys"], dtype=np.int64)
        docs.append(np.repeat(np.frombuffer(row["docs"], dtype=np.int64), np.frombuffer(row["counts"], dtype=np.uint32)))
        places.append(_places_of(row["places"], len(k)))
        keys.append(k)
    out: dict = {c: [] for c in ("shard", "doc_id", "start", "stop", "bytes")}
    if docs:
        d, p, k = np.concatenate(docs), np.concatenate(places), np.concatenate(keys)
        order = np.lexsort((p, d))
        d, p, k = d[order], p[order], k[order]
        ids = texts["doc_id"].to_numpy()
        held = texts["text"].to_pylist()
        seen: dict[tuple[int, bytes], int] = {}
        for at in np.argsort(ids, kind="stable").tolist():
            doc = int(ids[at])
            some = slice(*np.searchsorted(d, [doc, doc + 1]))
            if some.start == some.stop:
                continue
            data = held[at].encode("utf-8", "surrogatepass")
            _, first, n = runs(np.frombuffer(data, dtype=np.uint8), length)
            place, key = p[some], k[some]
            good = place < len(first)  # rows that share an id may differ in length
            place, key = place[good], key[good]
            if not len(place):
                continue
            begins = np.concatenate([[True], (place[1:] != place[:-1] + 1) | (key[1:] != key[:-1])])
            cuts = np.flatnonzero(begins)
            stops = np.append(first[1:], n)[place[np.append(cuts[1:], len(place)) - 1]] - 1 + length
            homes = (_mix(key[cuts].view(U)) % U(shards)).tolist()
            for one, a, b, home in zip(key[cuts].tolist(), first[place[cuts]].tolist(), stops.tolist(), homes, strict=True):
                part: bytes | None = data[a:b]
                if one < 0 and seen.setdefault((one, part), doc) < doc:
                    part = None
                for name, x in zip(out, (home, doc, a, b, part), strict=True):
                    out[name].append(x)
    kinds = {"shard": pa.int32(), "doc_id": pa.int64(), "start": pa.int32(), "stop": pa.int32(), "bytes": pa.binary()}
    return pa.table({c: pa.array(x, kinds[c]) for c, x in out.items()})


def _matched(table: pa.Table, length: int) -> pa.Table:
    """Spans of one shard that go."""
    whole = table["bytes"].is_null().to_numpy()
    docs, starts, stops = (table[c].to_numpy() for c in ("doc_id", "start", "stop"))
    d, a, b = docs[whole], starts[whole].astype(np.int64), stops[whole].astype(np.int64)
    rest = np.flatnonzero(~whole)
    if len(rest):
        d2, a2, b2 = repeated(table["bytes"].take(pa.array(rest)).to_pylist(), docs[rest], starts[rest].astype(np.int64), length)
        d, a, b = np.append(d, d2), np.append(a, a2), np.append(b, b2)
    return pa.table({"doc_id": pa.array(d, pa.int64()), "start": pa.array(a, pa.int32()), "stop": pa.array(b, pa.int32())})


KEPT = "doc_id bigint, n_bytes bigint, removed array<struct<start:int,stop:int>>, kept binary"


def _kept(texts: pa.Table, spans: pa.Table) -> pa.Table:
    """The documents of one part with their spans joined and the bytes outside them."""
    of: dict[int, list[tuple[int, int]]] = {}
    for doc, a, b in zip(*(spans[c].to_pylist() for c in ("doc_id", "start", "stop")), strict=True):
        of.setdefault(doc, []).append((a, b))
    sizes, removed, kept = [], [], []
    for doc, text in zip(texts["doc_id"].to_pylist(), texts["text"].to_pylist(), strict=True):
        data = text.encode("utf-8", "surrogatepass")
        joined: list[list[int]] = []
        for a, b in sorted(of.get(doc, [])):
            if joined and a <= joined[-1][1]:
                joined[-1][1] = max(joined[-1][1], b)
            else:
                joined.append([a, b])
        edges = [0, *(x for span in joined for x in span), len(data)]
        sizes.append(len(data))
        removed.append([{"start": a, "stop": b} for a, b in joined])
        kept.append(b"".join([data[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True)]))
    spans_type = pa.list_(pa.struct([("start", pa.int32()), ("stop", pa.int32())]))
    return pa.table({"doc_id": texts["doc_id"], "n_bytes": pa.array(sizes, pa.int64()), "removed": pa.array(removed, spans_type), "kept": pa.array(kept, pa.binary())})


def removed_spans(docs: DataFrame, length: int = 50, id_col: str = "doc_id", text_col: str = "text", bucket_chars: int = 8_000_000, shard_chars: int = 1_000_000) -> DataFrame:
    """One row per document: doc_id, n_bytes, removed (array of start, stop in bytes), kept (the other bytes).

    Documents are dealt into parts of bounded size by a hash of their id; one exchange of the texts by part serves both passes over them.
    """
    rows = keyed_texts(docs, id_col, text_col)
    numbered = rows.where("doc_id IS NOT NULL")
    chars = numbered.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets, shards = max(16, chars // bucket_chars), max(16, chars // shard_chars)
    part = F.pmod(F.xxhash64("doc_id"), F.lit(buckets)).cast("int").alias("part")
    dealt = numbered.select("doc_id", "text", part)
    shared = _fingerprints(dealt, length, buckets).groupBy("bucket").applyInArrow(_shared, ASKED)
    stretches = dealt.groupBy("part").cogroup(shared.groupBy("part")).applyInArrow(lambda texts, asked: _stretches(texts, asked, length, shards), STRETCHES)
    spans = stretches.groupBy("shard").applyInArrow(lambda table: _matched(table, length), "doc_id bigint, start int, stop int")
    done = dealt.groupBy("part").cogroup(spans.select("doc_id", "start", "stop", part).groupBy("part")).applyInArrow(_kept, KEPT)
    whole = rows.where("doc_id IS NULL").select("doc_id", F.octet_length("text").cast("bigint").alias("n_bytes"), F.array().cast("array<struct<start:int,stop:int>>").alias("removed"), F.col("text").cast("binary").alias("kept"))
    return done.unionByName(whole)
