"""Token counts from finite-state transducers compiled from a byte-level vocabulary.

Two transducers run one after the other. The first reads the classes of characters, of all of Unicode, and marks where pieces begin; a stretch of
text of any length is a map from the state before it to the state after it, so chunks are mapped side by side and the maps composed by a
parallel prefix scan. The second reads the bytes of a piece; each of its transitions carries by how much the token count
changes. Its states are what the next step depends on (the longest suffix that begins a token, and the last tokens and relative counts
along it), found as they are needed and shared by all pieces.

Defined cases: null or empty text has 0 tokens; special strings count one token; repeated rows and null ids are carried along;
an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .bpe import ByteVocabulary
from .common import named, text_of, through_arrow
from .pieces import Memory

COUNTS = "doc_id bigint, n_bytes bigint, n_tokens bigint, over_limit boolean"

# Classes of characters that the piece transducer tells apart.
LETTER, DIGIT, SPACE, BLANK, OTHER, QUOTE, SINGLE, R, V, L, E, END = range(12)
# Its states: before a piece, inside letters, digits, others; after one space, after other white space (one or more characters);
# after a quote that may begin a contraction, and after its first letter.
START, IN_L, IN_N, IN_O, ONE_SP, ONE_BL, RUN_SP, RUN_BL, Q, QR, QV, QL = range(12)
_BYTES = [bytes([b]) for b in range(256)]
HERE, BEFORE = 1, 2  # marks: a piece begins at this character, at the one before it
CHUNK = 256


def _piece_step(state: int, kind: int) -> tuple[int, int]:
    """Next state and marks. After `Q` and its followers the quote itself is already marked."""
    letters = (LETTER, SINGLE, R, V, L, E)
    if kind == END:
        # white space at the end of a text is one piece; a contraction cut short leaves its quote alone
        return START, BEFORE if state in (QR, QV, QL) else 0
    inside = IN_L if kind in letters else IN_N if kind == DIGIT else IN_O if kind in (OTHER, QUOTE) else ONE_SP if kind == SPACE else ONE_BL
    fresh = (Q if kind == QUOTE else inside, HERE)
    if state in (QR, QV, QL):
        if kind == {QR: E, QV: E, QL: L}[state]:
            return START, 0
        if kind in letters:
            return IN_L, BEFORE  # the quote stands alone, its letter begins a word
        nxt, mark = fresh
        return nxt, mark | BEFORE
    if state == Q:
        if kind == SINGLE:
            return START, 0
        if kind in (R, V, L):
            return {R: QR, V: QV, L: QL}[kind], 0
        if kind in (OTHER, QUOTE):
            return IN_O, 0
        return fresh
    if state in (ONE_SP, ONE_BL, RUN_SP, RUN_BL):
        if kind == SPACE:
            return RUN_SP, 0
        if kind == BLANK:
            return RUN_BL, 0
        if state == ONE_SP:
            return inside, 0  # the space belongs to what follows
        if state == RUN_SP:
            return inside, BEFORE
        nxt, mark = fresh
        return nxt, mark | (BEFORE if state == RUN_BL else 0)
    same = {IN_L: letters, IN_N: (DIGIT,), IN_O: (OTHER, QUOTE)}.get(state, ())
    return (state, 0) if kind in same else fresh


def _tables() -> tuple[np.ndarray, np.ndarray]:
    steps = [[_piece_step(s, k) for k in range(12)] for s in range(12)]
    return np.array([[n for n, _ in row] for row in steps], dtype=np.uint8), np.array([[m for _, m in row] for row in steps], dtype=np.uint8)


NEXT, MARK = _tables()


@cache
def kind_table() -> np.ndarray:
    """The class of every code point, one byte each."""
    every = "".join(map(chr, range(0x110000)))
    kinds = np.full(len(every), OTHER, dtype=np.uint8)
    for form, kind in ((r"\p{L}+", LETTER), (r"\p{N}+", DIGIT), (r"\s+", BLANK)):
        for run in regex.finditer(form, every):
            kinds[run.start() : run.end()] = kind
    for text, kind in (("stmd", SINGLE), ("r", R), ("v", V), ("l", L), ("e", E), (" ", SPACE), ("'", QUOTE)):
        for c in text:
            kinds[ord(c)] = kind
    return kinds


def piece_starts(text: str, ends: np.ndarray | None = None) -> np.ndarray:
    """Positions at which pieces begin in a text, or in several that each end with one further character, at the places `ends`.

    Every chunk is mapped from each state at once; the maps are composed by doubling; then each chunk runs from its true state.
    """
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    n = len(codes)
    rows = n // CHUNK + 1  # at least one END follows
    kinds = np.full(rows * CHUNK, END, dtype=np.uint8)
    kinds[:n] = kind_table()[codes]
    if ends is not None:
        kinds[ends] = END
    columns = np.ascontiguousarray(kinds.reshape(rows, CHUNK).T)
    table = NEXT.ravel()
    states = np.tile(np.arange(12, dtype=np.uint8), (rows, 1))
    for i, kind in enumerate(columns):
        states = table[states * np.uint8(12) + kind[:, None]]
        if (states == states[:, :1]).all():
            # from here on each map is constant, so one state per chunk is enough
            one = states[:, 0]
            for later in columns[i + 1 :]:
                one = table[one * np.uint8(12) + later]
            states = np.repeat(one[:, None], 12, axis=1)
            break
    step = 1
    while step < rows:
        later = np.take_along_axis(states[step:], states[:-step].astype(np.int64), axis=1)
        states = np.concatenate([states[:step], later])
        step *= 2
    state = np.full(rows, START, dtype=np.uint8)
    state[1:] = states[:-1, START]
    marks = np.empty((CHUNK, rows), dtype=np.uint8)
    flat = MARK.ravel()
    for i, kind in enumerate(columns):
        at = state * np.uint8(12) + kind
        marks[i] = flat[at]
        state = table[at]
    marks = marks.T.ravel()[: n + 1]
    begins = (marks & HERE).astype(bool)
    begins[: len(marks) - 1] |= (marks[1:] & BEFORE).astype(bool)
    return np.flatnonzero(begins[:n])


class CountTransducer:
    """Token counts of pieces, byte by byte. States are interned; a full table is emptied and found anew."""

    def __init__(self, vocabulary: ByteVocabulary, limit: int = 250_000) -> None:
        self.vocabulary, self.limit = vocabulary, limit
        self.begins = {t[:n] for t in vocabulary.id_of for n in range(1, len(t) + 1)}
        self._clear()

    def _clear(self) -> None:
        first = (b"", (-1,), (0,))
        self.states, self.ids, self.moves = [first], {first: 0}, {}

    def _found(self, state: int, byte: int) -> tuple[int, int]:
        """The transition from a state: the longest suffix that is a token compatible with what stands before it ends the new prefix."""
        suffix, last, rel = self.states[state]
        ids, compatible = self.vocabulary.id_of.get, self.vocabulary.compatible
        grown = suffix + _BYTES[byte]
        n = len(grown)
        for i in range(n):
            token = ids(grown[i:])
            if token is not None and (last[i] < 0 or compatible(last[i], token)):
                break
        else:
            raise AssertionError("every byte is a token")
        change = rel[i] + 1
        # keep what a later token can still begin with; places where none can begin are blank, so that more prefixes share a state
        begins = self.begins
        cut = 0
        while cut < n and grown[cut:] not in begins:
            cut += 1
        kept = [p == n or grown[p:] in begins for p in range(cut, n + 1)]
        new = (
            grown[cut:],
            tuple([x if k else -2 for x, k in zip((*last, token)[cut:], kept)]),
            tuple([r - change if k else 0 for r, k in zip((*rel, change)[cut:], kept)]),
        )
        known = self.ids.get(new)
        if known is None:
            known = self.ids[new] = len(self.states)
            self.states.append(new)
        self.moves[state << 8 | byte] = found = (known, change)
        return found

    def count(self, data: bytes) -> int:
        if len(self.states) > self.limit:
            self._clear()
        state = total = 0
        get = self.moves.get
        for byte in data:
            state, change = get(state << 8 | byte) or self._found(state, byte)
            total += change
        return total


class Counter:
    """Counts of whole texts: pieces from the first transducer, the count of each from the second through a bounded memory."""

    def __init__(self, path: str, limit: int = 600_000) -> None:
        vocabulary = ByteVocabulary(path)
        self.special = list(vocabulary.special)
        self.transducer = CountTransducer(vocabulary)
        self.memory = Memory(lambda piece: self.transducer.count(piece.encode("utf-8", "surrogatepass")), limit)
        self.vocabulary = vocabulary

    def counts(self, texts: list[str], block: int = 2_000_000) -> list[int]:
        out = [0] * len(texts)
        held: list[tuple[int, str]] = []
        size = 0
        for i, text in enumerate(texts):
            for part, special in self.vocabulary.segments(text):
                if special is not None:
                    out[i] += 1
                    continue
                held.append((i, part))
                size += len(part) + 1
                if size >= block:
                    self._through(held, out)
                    held, size = [], 0
        if held:
            self._through(held, out)
        return out

    def _through(self, held: list[tuple[int, str]], out: list[int]) -> None:
        joined = "\x00".join([part for _, part in held]) + "\x00"
        lengths = np.array([len(part) + 1 for _, part in held])
        ends = np.cumsum(lengths) - 1
        starts = piece_starts(joined, ends)
        bounds = np.append(starts, len(joined))
        # a piece ends where the next begins or where its text ends
        stops = np.minimum(bounds[1:], ends[np.searchsorted(ends, starts)])
        get = self.memory.__getitem__
        numbers = np.fromiter((get(joined[a:b]) for a, b in zip(starts.tolist(), stops.tolist())), dtype=np.int64, count=len(starts))
        sums = np.concatenate([[0], np.cumsum(numbers)])
        first = np.searchsorted(starts, ends - lengths + 1)
        last = np.searchsorted(starts, ends)
        for (i, _), n in zip(held, (sums[last] - sums[first]).tolist(), strict=True):
            out[i] += n


_COUNTERS: dict[str, Counter] = {}


def count_tokens(docs: DataFrame, vocabulary: str, limit: int = 1024, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of every whole text."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[dict]:
        if vocabulary not in _COUNTERS:
            _COUNTERS[vocabulary] = Counter(vocabulary)
        for batch in batches:
            texts = batch.column(1).to_pylist()
            numbers = _COUNTERS[vocabulary].counts(texts)
            yield {"doc_id": batch.column(0), "n_bytes": [len(t.encode()) for t in texts], "n_tokens": numbers, "over_limit": [n > limit for n in numbers]}

    return through_arrow(named(docs, doc_id=id_col, text=text_col).select("doc_id", text_of().alias("text")), kernel, COUNTS)
