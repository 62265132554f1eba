"""Byte-level BPE in linear time: longest token matches from an Aho-Corasick automaton, checked against a table of compatible pairs, with backtracking.

Two neighbouring tokens are compatible if merging their joint bytes by rank gives just these two; a sequence whose neighbours are
all compatible is the sequence that merging gives. Decoding copies token bytes from one buffer by an offset table.

Defined cases: null or empty text has no ids; the vocabulary's special strings inside a text become their ids, as the library does by default;
repeated rows and null ids are carried along; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import json
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import named, text_of, through_arrow
from .pieces import Memory, byte_letters, split_bytes_level

ENCODED = "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string"


class ByteVocabulary:
    """Tokens of a vocabulary file as bytes, the rank of each pair that merges, and the tables of the encoder and the decoder."""

    def __init__(self, path: str, pair_limit: int = 600_000) -> None:
        with open(path, encoding="utf-8") as file:
            held = json.load(file)
        letters = byte_letters()
        model = held["model"]
        names = model["vocab"]
        self.special = {x["content"]: x["id"] for x in held.get("added_tokens", [])}
        size = max([*names.values(), *self.special.values()]) + 1
        self.tokens = [b""] * size
        for name, i in names.items():
            if name not in self.special:
                self.tokens[i] = bytes(letters[c] for c in name)
        self.id_of = {t: i for i, t in enumerate(self.tokens) if t}
        for name, i in self.special.items():
            self.tokens[i] = name.encode()
        self.rank: dict[tuple[int, int], tuple[int, int]] = {}
        for r, pair in enumerate(model["merges"]):
            a, b = pair.split(" ") if isinstance(pair, str) else pair
            self.rank[names[a], names[b]] = (r, names[a + b])
        # for each token the tokens it grows from at its right and its left edge, each with the rank of the merge that makes it
        self.ending: list[tuple] = [((i, -1),) for i in range(size)]
        self.beginning: list[tuple] = [((i, -1),) for i in range(size)]
        for (a, b), (r, new) in self.rank.items():
            self.ending[new] = (*self.ending[b], (new, r))
            self.beginning[new] = (*self.beginning[a], (new, r))
        self.finder = ahocorasick.Automaton()
        for token, i in self.id_of.items():
            self.finder.add_word(token.decode("latin-1"), (len(token), i))
        self.finder.make_automaton()
        self.shorter = self._shorter()
        self.longest_token = max(map(len, self.id_of))
        self.pairs: dict[int, bool] = {}
        self.pair_limit = pair_limit
        self.sizes = np.array([len(t) for t in self.tokens], dtype=np.int64)
        self.offsets = np.concatenate([[0], np.cumsum(self.sizes)[:-1]])
        self.buffer = np.frombuffer(b"".join(self.tokens), dtype=np.uint8)

    def _shorter(self) -> list[int]:
        """For each token the longest other token it begins with, or -1."""
        out = [-1] * len(self.tokens)
        for token, i in self.id_of.items():
            for n in range(len(token) - 1, 0, -1):
                j = self.id_of.get(token[:n])
                if j is not None:
                    out[i] = j
                    break
        return out

    def merged(self, data: bytes) -> list[int]:
        """Merging by rank, step by step: the definition, against which the tables are tested."""
        ids = [self.id_of[data[i : i + 1]] for i in range(len(data))]
        while len(ids) > 1:
            found = [(self.rank[p], i) for i, p in enumerate(zip(ids, ids[1:])) if p in self.rank]
            if not found:
                break
            (_, new), _ = best = min(found)
            pair = (ids[best[1]], ids[best[1] + 1])
            out, i = [], 0
            while i < len(ids):
                if i + 1 < len(ids) and (ids[i], ids[i + 1]) == pair:
                    out.append(new)
                    i += 2
                else:
                    out.append(ids[i])
                    i += 1
            ids = out
        return ids

    def _edges(self, a: int, b: int) -> bool:
        """Whether merging leaves the border between two tokens alone.

        On the left only tokens that end at the border can take part, on the right those that begin there. Each side grows by its own
        merges in the order of rank; the border falls if the pair that meets there merges before either side's next one. Of equal ranks
        the leftmost is first.
        """
        left, right, rank = self.ending[a], self.beginning[b], self.rank
        i, j, last_i, last_j = 0, 0, len(left) - 1, len(right) - 1
        while True:
            next_left = left[i + 1][1] if i < last_i else 1 << 60
            next_right = right[j + 1][1] if j < last_j else 1 << 60
            meets = rank.get((left[i][0], right[j][0]))
            if meets is not None and meets[0] < next_left and meets[0] <= next_right:
                return False
            if i == last_i and j == last_j:
                return True
            if next_left <= next_right:
                i += 1
            else:
                j += 1

    def compatible(self, a: int, b: int) -> bool:
        key = a << 20 | b
        known = self.pairs.get(key)
        if known is None:
            if len(self.pairs) >= self.pair_limit:
                self.pairs.clear()
            known = self.pairs[key] = self._edges(a, b)
        return known

    def longest_at(self, text: str) -> list[int]:
        """For each position of a latin-1 view of the bytes, the longest token that starts there."""
        out = [-1] * len(text)
        for end, (n, i) in self.finder.iter(text):
            out[end - n + 1] = i  # later ends are longer
        return out

    def encode_piece(self, data: bytes) -> list[int]:
        """Ids of one piece. Positions known to lead nowhere are never tried twice, so the work is linear in the length."""
        longest = self.longest_at(data.decode("latin-1"))
        sizes, shorter, compatible = self.sizes_list, self.shorter, self.compatible
        n = len(data)
        ids: list[int] = []
        dead = set()
        at, candidate = 0, longest[0] if n else -1
        while at < n:
            while candidate >= 0:
                end = at + sizes[candidate]
                if end not in dead and (not ids or compatible(ids[-1], candidate)):
                    break
                candidate = shorter[candidate]
            if candidate >= 0:
                ids.append(candidate)
                at += sizes[candidate]
                candidate = longest[at] if at < n else -1
            else:
                dead.add(at)
                last = ids.pop()
                at -= sizes[last]
                candidate = shorter[last]
        return ids

    @property
    def sizes_list(self) -> list[int]:
        held = self.__dict__.get("_sizes_list")
        if held is None:
            held = self.__dict__["_sizes_list"] = self.sizes.tolist()
        return held

    def segments(self, text: str) -> Iterator[tuple[str, int | None]]:
        """Ordinary stretches (text, None) and special strings (text, id), in order."""
        if not any(s in text for s in self.special):
            yield text, None
            return
        at = 0
        while at < len(text):
            found = min(((p, -len(s), s) for s in self.special if (p := text.find(s, at)) >= 0), default=None)
            stop = len(text) if found is None else found[0]
            if stop > at:
                yield text[at:stop], None
            if found is None:
                return
            yield found[2], self.special[found[2]]
            at = stop + len(found[2])

    def decode(self, ids: np.ndarray) -> bytes:
        """Bytes of the ids: one gather from the token buffer."""
        sizes = self.sizes[ids]
        ends = np.cumsum(sizes)
        total = int(ends[-1]) if len(ends) else 0
        shift = np.repeat(self.offsets[ids] - (ends - sizes), sizes)
        return self.buffer[np.arange(total) + shift].tobytes()


class Encoder:
    """Whole texts to little-endian 32-bit ids, with a bounded memory of pieces."""

    def __init__(self, vocabulary: ByteVocabulary, limit: int = 500_000) -> None:
        self.vocabulary = vocabulary
        self.memory = Memory(lambda piece: np.array(vocabulary.encode_piece(piece.encode("utf-8", "surrogatepass")), dtype="<u4").tobytes(), limit)

    def encode(self, text: str) -> bytes:
        out: list[bytes] = []
        for part, special in self.vocabulary.segments(text):
            if special is None:
                out += map(self.memory.__getitem__, split_bytes_level(part))
            else:
                out.append(np.array([special], dtype="<u4").tobytes())
        return b"".join(out)


_ENCODERS: dict[str, Encoder] = {}


def encoder_for(path: str) -> Encoder:
    """One encoder per Python worker and vocabulary."""
    if path not in _ENCODERS:
        _ENCODERS[path] = Encoder(ByteVocabulary(path))
    return _ENCODERS[path]


def encode(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, ids array<int>: the ids of every whole text."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        coder = encoder_for(vocabulary)
        for batch in batches:
            coded = [np.frombuffer(coder.encode(t), dtype="<u4").astype(np.int32) for t in batch.column(1).to_pylist()]
            yield {"doc_id": batch.column(0), "ids": coded}

    return through_arrow(named(docs, doc_id=id_col, text=text_col).select("doc_id", text_of().alias("text")), kernel, "doc_id bigint, ids array<int>")


def decode(encoded: DataFrame, vocabulary: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """doc_id, text: bytes that are no UTF-8 become replacement characters, null ids the empty text."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        vocab = encoder_for(vocabulary).vocabulary
        for batch in batches:
            texts = [vocab.decode(np.array(ids or [], dtype=np.int64)).decode("utf-8", "replace") for ids in batch.column(1).to_pylist()]
            yield {"doc_id": batch.column(0), "text": texts}

    return through_arrow(named(encoded, doc_id=id_col, ids=ids_col).select("doc_id", F.col("ids").cast("array<int>")), kernel, "doc_id bigint, text string")


def round_trip_digests(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode and decode every text in one pass and return digests of both, so that neither ids nor texts leave the task."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        coder = encoder_for(vocabulary)
        for batch in batches:
            out: dict = {"doc_id": batch.column(0), "n_tokens": [], "ids_sha256": [], "decoded_sha256": []}
            for text in batch.column(1).to_pylist():
                coded = coder.encode(text)
                ids = np.frombuffer(coded, dtype="<u4")
                out["n_tokens"].append(len(ids))
                out["ids_sha256"].append(hashlib.sha256(coded).hexdigest())
                out["decoded_sha256"].append(hashlib.sha256(coder.vocabulary.decode(ids).decode("utf-8", "replace").encode()).hexdigest())
            yield out

    return through_arrow(named(docs, doc_id=id_col, text=text_col).select("doc_id", text_of().alias("text")), kernel, ENCODED)
