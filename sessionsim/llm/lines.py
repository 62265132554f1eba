"""Substring dedup by unit hashing: of equal units over all documents the earliest one stays, the rest go, with their offsets in the original text.

Units are lines and, as a passage need not fill its lines, windows of `length` words wherever they stand. Both are compared by 128 bits of hashes of
their words in lower case; white space counts for nothing (words as in `words`). A word goes

- in a run of consecutive lines (empty ones aside) that all occur earlier and have `run_words` words or more together: a single short line recurs by chance,
  but several in a row, or a long one, are a repeated block;
- in a window of `length` words that a document with a smaller id also holds.

Earlier means in a document with a smaller id, and for lines also further up in the same document. Documents are compared as they were given, so the
earliest document of a unit keeps it. Words go with the white space that follows them; everything else stays byte by byte.

Windows are not exchanged one by one. Each has as fingerprint the smallest hash among its runs of half as many words, so equal windows have equal fingerprints,
and neighbouring windows mostly share one: such a stretch (about 13 windows at 50 words) is one unit, with the hash of all its words. Lines and fingerprints are
grouped in one exchange. A stretch that an earlier document has in full goes as a whole. Only where one fingerprint has several stretches, which is at the ends of
passages, the windows of one document of each stretch are hashed and grouped themselves. Equal windows of a document that overlap or meet, as in a run of one word or
word pair, travel as one row with all the words they cover. Aggregates combine before the exchange, and each way back is a join of two sides read from exchanges or
tables of their own, of which the other side has one row a key; adaptive execution splits hot keys, and it carries numbers, not texts.

Defined cases: null or empty text stays empty; a document without an id has no rank, so it is returned as it is and removes nothing elsewhere; rows that
share an id have the same rank and keep their units from each other, while a line repeated inside one text goes; a text of fewer than `length` words has no
window; an empty table gives an empty result; further columns are ignored by `substring_dedup` and carried, under any name, by `without_repeats`.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, named, sliced, text_of, through_arrow
from .words import Words, pieces, runs_of

WORD = re.compile(r"[^\x20\x09-\x0D]+[\x20\x09-\x0D]*")
#: at: first word; n: words of a line, or windows of a stretch; again: the text had the line before; h, c: two hashes of a line, or fingerprint and hash of a stretch.
UNITS = "doc_id bigint, body bigint, line boolean, at int, n int, again boolean, h bigint, c bigint"
RUN_WORDS, LENGTH = 25, 50


def units(known: DataFrame, length: int) -> DataFrame:
    """Lines and stretches of all documents."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            ids, bodies = (batch.column(i).to_numpy() for i in (0, 1))
            texts = batch.column(2).to_pylist()
            for some in pieces(texts):
                words = Words.of(texts[some])
                first, last, h = words.lines()
                c, owner = words.check(first, last), words.text[first]
                order = np.lexsort((first, c, h, owner))  # equal lines of one text in a row, the first one first
                same = np.zeros(len(order), dtype=bool)
                same[1:] = (h[order][1:] == h[order][:-1]) & (c[order][1:] == c[order][:-1]) & (owner[order][1:] == owner[order][:-1])
                again = np.empty(len(order), dtype=bool)
                again[order] = same
                at, windows, low, stretch = words.stretches(length)
                at, n = np.concatenate([first, at]), np.concatenate([last - first, windows])
                who = words.text[at]
                lines = np.arange(len(at)) < len(first)
                yield {
                    "doc_id": ids[some][who], "body": bodies[some][who], "line": lines, "at": (at - words.starts[who]).astype(np.int32), "n": n.astype(np.int32),
                    "again": np.concatenate([again, np.zeros(len(windows), dtype=bool)]), "h": _signed(np.concatenate([h, low])), "c": _signed(np.concatenate([c, stretch])),
                }

    return through_arrow(known, kernel, UNITS)


def repeated(rows: DataFrame, length: int) -> DataFrame:
    """doc_id, body (a hash of the text), lines (first word, number of words) that occur earlier and spans (the same) of repeated windows, of the documents that have any."""
    known = rows.where("doc_id IS NOT NULL").select("doc_id", "body", "text")
    # lines are alike when both hashes are, stretches may share windows when their fingerprints are alike
    every = units(known, length).withColumn("k", F.when(F.col("line"), F.col("c")).otherwise(F.lit(0).cast("bigint")))
    groups = every.groupBy("h", "k").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high"), F.min("c").alias("c1"), F.max("c").alias("c2"))
    shared = cut(groups.where("low < high").select("h", "k", "low", (F.col("c1") != F.col("c2")).alias("several")))
    met = every.join(shared, ["h", "k"], "left").where("again OR (line AND doc_id > low) OR (NOT line AND low IS NOT NULL)").drop("k", "low", "again")
    met = cut(met)
    stretches = met.where("NOT line")
    owners = cut(stretches.groupBy("h", "c").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("h", "c", "low"))
    # a stretch of one document alone is its own owner
    owned = cut(stretches.join(owners, ["h", "c"], "left").select("doc_id", "body", "at", "n", "several", (F.col("doc_id") > F.col("low")).alias("whole")))
    apart = owned.where("several AND NOT coalesce(whole, false)").groupBy("doc_id", "body").agg(F.collect_set(F.struct("at", "n")).alias("stretches"))  # a set: rows given twice ask once

    def windows(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            ids, bodies = (batch.column(i).to_numpy() for i in (0, 1))
            texts, asked = batch.column(2).to_pylist(), batch.column(3)
            for some in pieces(texts):
                words = Words.of(texts[some])
                held = asked.slice(some.start, some.stop - some.start)
                owner = np.repeat(np.arange(len(held)), np.diff(held.offsets.to_numpy()))
                first, n = (held.flatten().field(i).to_numpy().astype(np.int64) for i in (0, 1))
                who = np.repeat(owner, n)
                at = np.repeat(first, n) + np.arange(len(who)) - np.repeat(np.cumsum(n) - n, n)
                there = at + words.starts[who]
                h, c = runs_of(words.hashes, length)[there], words.check(there, there + length)
                order = np.lexsort((at, c, h, who))
                who, at, h, c = who[order], at[order], h[order], c[order]
                new = np.ones(len(order), dtype=bool)  # equal windows of one text that overlap or meet are one row
                new[1:] = (who[1:] != who[:-1]) | (h[1:] != h[:-1]) | (c[1:] != c[:-1]) | (at[1:] > at[:-1] + length)
                first = np.flatnonzero(new)
                last = np.append(first[1:], len(new)) - 1  # never empty: only documents with a stretch are asked
                who, n = who[first], at[last] + length - at[first]
                yield {"doc_id": ids[some][who], "body": bodies[some][who], "at": at[first].astype(np.int32), "n": n.astype(np.int32), "h": _signed(h[first]), "c": _signed(c[first])}

    single = cut(through_arrow(known.join(apart, ["doc_id", "body"]).select("doc_id", "body", "text", "stretches"), windows, "doc_id bigint, body bigint, at int, n int, h bigint, c bigint"))
    first = cut(single.groupBy("h", "c").agg(F.min("doc_id").alias("low"), F.max("doc_id").alias("high")).where("low < high").select("h", "c", "low"))
    later = single.join(first, ["h", "c"]).where("doc_id > low")
    wide = F.lit(length)
    found = met.where("line").select("doc_id", "body", "line", "at", "n")
    found = found.union(owned.where("whole").select("doc_id", "body", F.lit(False), "at", (F.col("n") + wide - 1).cast("int"))).union(later.select("doc_id", "body", F.lit(False), "at", "n"))
    pick = lambda line: F.collect_set(F.when(F.col("line") == line, F.struct("at", "n")))
    return found.groupBy("doc_id", "body").agg(pick(True).alias("lines"), pick(False).alias("spans"))


def _signed(x: np.ndarray) -> np.ndarray:
    return x.view(np.int64)


def merged(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Sorted spans, joined where they meet."""
    out: list[list[int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1][1] = max(b, out[-1][1])
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def gone_words(lines: list[dict] | None, spans: list[dict] | None, run_words: int) -> list[tuple[int, int]]:
    """Spans of words that go: runs of repeated lines that are long enough, and repeated windows."""
    pairs = lambda many: [(x["at"], x["at"] + x["n"]) for x in many or []]
    return merged([(a, b) for a, b in merged(pairs(lines)) if b - a >= run_words] + pairs(spans))


def without(text: str, gone: list[tuple[int, int]]) -> tuple[str, list[tuple[int, int]]]:
    """A text without spans of words, and their offsets; each word goes with the white space after it."""
    at = [m.span() for m in WORD.finditer(text)]
    spans = [(at[a][0], at[b - 1][1]) for a, b in gone]
    kept, here = [], 0
    for a, b in spans:
        kept.append(text[here:a])
        here = b
    return "".join(kept) + text[here:], spans


def cleaned(texts: list[str], lines: list, spans: list, run_words: int) -> list[tuple[str, list[tuple[int, int]]]]:
    gone = [gone_words(x, y, run_words) for x, y in zip(lines, spans, strict=True)]
    return [without(t, g) if g else (t, []) for t, g in zip(texts, gone, strict=True)]


def substring_dedup(docs: DataFrame, run_words: int = RUN_WORDS, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, text (what stays) and removed (array of start, stop in code points of the original text)."""
    rows = named(docs, doc_id=id_col, text=text_col).select(F.col("doc_id").cast("bigint"), text_of().alias("text")).withColumn("body", F.xxhash64("text"))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        for batch in batches:
            ids, texts, lines, spans = (c.to_pylist() for c in batch.columns)
            done = cleaned(texts, lines, spans, run_words)
            yield {"doc_id": ids, "text": [t for t, _ in done], "removed": [[{"start": a, "stop": b} for a, b in x] for _, x in done]}

    joined = rows.join(repeated(rows, length), ["doc_id", "body"], "left").select("doc_id", "text", "lines", "spans")
    return through_arrow(joined, kernel, "doc_id bigint, text string, removed array<struct<start:int,stop:int>>")


def without_repeats(docs: DataFrame, run_words: int = RUN_WORDS, length: int = LENGTH) -> DataFrame:
    """The documents with all their columns, their text without what `substring_dedup` removes and n_chars to match; every document stays."""
    # the given columns travel inside one struct, so none of their names can clash
    rows = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), text_of().alias("text"), F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row")).withColumn("body", F.xxhash64("text"))
    joined = rows.join(repeated(rows, length), ["doc_id", "body"], "left").select("text", "lines", "spans", "row")
    names, at = docs.columns, docs.columns.index("text")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches):
            texts, lines, spans = (batch.column(i).to_pylist() for i in range(3))
            columns = batch.column(3).flatten()
            columns[at] = pa.array([t for t, _ in cleaned(texts, lines, spans, run_words)], type=columns[at].type)
            yield pa.RecordBatch.from_arrays(columns, names=names)

    out = joined.mapInArrow(kernel, docs.schema)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType))
