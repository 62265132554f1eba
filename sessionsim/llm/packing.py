"""Packing token sequences into training windows by the sum-of-squares rule.

A task packs the documents of its input split as they come. A document longer than the window gives whole windows of its own; its
rest is one item. An item goes to the fill level for which the sum over levels of the squared number of partly filled windows
is least afterwards; a level array holds these numbers. What is still open when the split ends is closed by cutting items:
the emptiest windows fill up the fullest, and the last one is cut into windows whose sizes are powers of two, which need no padding.

Defined cases: null or empty text is the end token alone; a repeated row is packed again; a null id is carried along; an empty table
gives no pieces; further columns are ignored. Window ids hold the split's number in the upper bits, so no task waits for another.
"""

from __future__ import annotations

import json
import os
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from .common import named, text_of, through_arrow
from .pieces import Memory, byte_letters, is_plain, split_words

PIECES = "doc_id bigint, start bigint, length bigint, ids_crc32 bigint, doc_tokens bigint, sequence_id bigint, offset bigint"


class WordEndTokens:
    """Ids of the vocabulary with word ends, as little-endian 32-bit numbers.

    Plain texts go word by word through a memory. A word it lacks is merged by rank as bytes, its end written as the byte FF, which no text has; this gives the
    library's ids. Texts with other characters or special strings go to the library whole.
    """

    def __init__(self, path: str, limit: int = 400_000) -> None:
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        import tiktoken
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        self.library.no_truncation()
        self.library.no_padding()
        with open(path, encoding="utf-8") as file:
            model = json.load(file)["model"]
        letters = byte_letters()

        def spelled(name: str) -> bytes:
            end = name.endswith("</w>")
            return bytes(letters[c] for c in (name[:-4] if end else name)) + b"\xff" * end

        singles = [bytes([b]) for b in range(256)]
        pairs = [spelled(a) + spelled(b) for a, b in (x.split(" ") if isinstance(x, str) else x for x in model["merges"])]
        ranks = {token: rank for rank, token in enumerate(dict.fromkeys([*singles, *(b + b"\xff" for b in singles), *pairs]))}
        id_of = {spelled(name): i for name, i in model["vocab"].items() if not name.startswith("<|")}
        coded = [array("I", [id_of[token]]).tobytes() if token in id_of else b"" for token in ranks]
        merge = tiktoken.Encoding("words", pat_str=r"\S+", mergeable_ranks=ranks, special_tokens={})._encode_single_piece
        self.memory = Memory(lambda word: b"".join([coded[r] for r in merge(word.encode() + b"\xff")]), limit)

    def encode_all(self, texts: list[str]) -> list[bytes]:
        get = self.memory.__getitem__
        return [
            b"".join(map(get, split_words(text.lower()))) if "<|" not in text and is_plain(text) else array("I", self.library.encode(text, add_special_tokens=False).ids).tobytes()
            for text in texts
        ]


class SumOfSquares:
    """The open windows of one task, by fill level."""

    def __init__(self, window: int, first_id: int) -> None:
        self.window, self.next_id = window, first_id
        self.count = np.zeros(window + 1, dtype=np.int64)
        self.at: list[list[list]] = [[] for _ in range(window + 1)]

    def _fresh(self) -> int:
        self.next_id += 1
        return self.next_id - 1

    def place(self, item: tuple) -> list[tuple] | None:
        """Put (doc, start, ids, doc_tokens) into a window; the rows of that window if it is now full."""
        size = len(item[2]) // 4
        free = self.window - size
        count = self.count
        gain = 2 * count[size:] + 1
        gain[free] = 0
        gain[1:] -= 2 * count[1 : free + 1] - 1
        gain[1:][count[1 : free + 1] == 0] = np.iinfo(np.int64).max
        level = int(gain.argmin())
        if level:
            held = self.at[level].pop()
            count[level] -= 1
        else:
            held = [self._fresh(), []]
        held[1].append(item)
        level += size
        if level == self.window:
            return self.rows(held[0], held[1])
        self.at[level].append(held)
        count[level] += 1
        return None

    @staticmethod
    def rows(sequence: int, items: list[tuple]) -> list[tuple]:
        out, offset = [], 0
        for doc, start, ids, total in items:
            n = len(ids) // 4
            out.append((doc, start, n, zlib.crc32(ids), total, sequence, offset))
            offset += n
        return out

    def close(self) -> list[tuple]:
        """Cut what is open: take items from the emptiest windows into the fullest; the remainder becomes windows of a power of two each."""
        loose = [item for level in range(self.window + 1) for _, items in self.at[level] for item in items]
        sizes = np.array([len(x[2]) // 4 for x in loose], dtype=np.int64)
        left = int(sizes.sum())
        out: list[tuple] = []
        whole = [held for level in range(self.window, 0, -1) for held in self.at[level]]
        want = [self.window] * (left // self.window) + [1 << b for b in range(self.window.bit_length() - 1, -1, -1) if left % self.window >> b & 1]
        # the fullest windows keep their items; the items of the others, cut where need be, complete them
        kept, spare = whole[: len(want)], [item for held in whole[len(want) :] for item in held[1]]
        for goal, held in zip(want, kept, strict=False):
            have = 0
            fixed = []
            for item in held[1]:
                n = len(item[2]) // 4
                take = min(n, goal - have)
                if take:
                    fixed.append((item[0], item[1], item[2][: 4 * take], item[3]))
                if take < n:
                    spare.append((item[0], item[1] + take, item[2][4 * take :], item[3]))
                have += take
            held[1] = fixed
        while len(kept) < len(want):
            kept.append([self._fresh(), []])
        for goal, held in zip(want, kept, strict=True):
            have = sum(len(x[2]) // 4 for x in held[1])
            while have < goal:
                doc, start, ids, total = spare.pop()
                n = len(ids) // 4
                take = min(n, goal - have)
                held[1].append((doc, start, ids[: 4 * take], total))
                if take < n:
                    spare.append((doc, start + take, ids[4 * take :], total))
                have += take
            out += self.rows(held[0], held[1])
        return out


_TOKENS: dict[str, WordEndTokens] = {}


def pack(docs: DataFrame, vocabulary: str, window: int = 2048, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", limit: int = 400_000) -> DataFrame:
    """The pieces of all documents and the window each lies in. `vocabulary` is a path that every executor can read."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        tokens = _TOKENS.setdefault(vocabulary, WordEndTokens(vocabulary, limit)) if vocabulary not in _TOKENS else _TOKENS[vocabulary]
        end = np.array([end_id], dtype="<u4").tobytes()
        state = SumOfSquares(window, TaskContext.get().partitionId() << 32)
        ready: list[tuple] = []

        def columns() -> dict:
            names = ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")
            return dict(zip(names, map(list, zip(*ready, strict=True)), strict=True))

        for batch in batches:
            ids_of, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for doc, coded in zip(ids_of, tokens.encode_all(texts), strict=True):
                coded += end
                total = len(coded) // 4
                start = 0
                while total - start >= window:
                    part = coded[4 * start : 4 * (start + window)]
                    ready.append((doc, start, window, zlib.crc32(part), total, state._fresh(), 0))
                    start += window
                if start < total:
                    ready += state.place((doc, start, coded[4 * start :], total)) or []
            if len(ready) > 5_000:
                yield columns()
                ready = []
        ready += state.close()
        if ready:
            yield columns()

    return through_arrow(named(docs, doc_id=id_col, text=text_col).select("doc_id", text_of().alias("text")), kernel, PIECES)
