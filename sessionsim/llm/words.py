"""Hashes of the words of many texts at once, without a Python loop over words.

Words are runs of bytes other than \\x20 and \\x09-\\x0D of the lower-cased text. A hash is a polynomial over random values of the bytes, modulo 2**64, read off
prefix sums: the sum between two places, times the inverse of the power at the first.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np

U = np.uint64
#: White space, the seed of the byte values, an odd base and its inverse modulo 2**64.
SPACE = np.zeros(256, dtype=bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
VALUES = np.random.default_rng(20).integers(1, 1 << 63, size=256, dtype=U)
VALUES[SPACE] = 0
BASE = 0x9E3779B97F4A7C15
INVERSE = pow(BASE, -1, 1 << 64)
_powers: dict[int, np.ndarray] = {}


def powers(base: int, n: int) -> np.ndarray:
    """The first n powers of a base modulo 2**64."""
    held = _powers.get(base)
    if held is None or len(held) < n:
        steps = np.full(max(n, 1 << 16), base, dtype=U)
        steps[0] = 1
        held = np.multiply.accumulate(steps)
        if n <= 1 << 22:
            _powers[base] = held
    return held[:n]


def mixed(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> U(32))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(29))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(32))


def between(values: np.ndarray, first: np.ndarray, last: np.ndarray) -> np.ndarray:
    """Hashes of the stretches values[first:last]; equal stretches have equal hashes wherever they stand."""
    sums = np.zeros(len(values) + 1, dtype=U)
    np.cumsum(values * powers(BASE, len(values)), out=sums[1:])
    return mixed((sums[last] - sums[first]) * powers(INVERSE, len(values) + 1)[first] + (last - first).astype(U))


def runs_of(words: np.ndarray, size: int) -> np.ndarray:
    """The hash of each run of `size` words."""
    n = len(words) - size + 1
    if n < 1:
        return np.zeros(0, dtype=U)
    at = np.arange(n)
    return between(words, at, at + size)


def sliding_minimum(x: np.ndarray, w: int) -> np.ndarray:
    size, m = 1, x
    while size * 2 <= w:
        m = np.minimum(m[:-size], m[size:])
        size *= 2
    n = len(x) - w + 1
    return np.minimum(m[:n], m[w - size : w - size + n])


@dataclass
class Words:
    """All words of some texts in order: their hashes, the text and the line (numbered over all texts) each stands in, and where each text begins."""

    hashes: np.ndarray
    text: np.ndarray
    line: np.ndarray
    starts: np.ndarray

    @staticmethod
    def of(texts: Sequence[str], block: int = 1 << 20) -> Words:
        parts = [t.lower().encode("utf-8", "surrogatepass") for t in texts]
        data = np.frombuffer(b"\n".join([*parts, b""]), dtype=np.uint8)
        ends = np.cumsum(np.array([len(p) + 1 for p in parts], dtype=np.int64))
        space = SPACE[data]
        edge = np.flatnonzero(space[1:] != space[:-1]) + 1 if len(data) else np.zeros(0, dtype=np.int64)
        if len(data) and not space[0]:
            edge = np.concatenate([[0], edge])
        first, last = edge[0::2], edge[1::2]  # every text ends in a break, so each word has its end
        hashes = np.empty(len(first), dtype=U)
        at = 0
        while at < len(first):  # words of about a block of bytes at once
            stop = max(at + 1, int(np.searchsorted(last, first[at] + block, side="right")))
            low = first[at]
            hashes[at:stop] = between(VALUES[data[low : last[stop - 1]]], first[at:stop] - low, last[at:stop] - low)
            at = stop
        text = np.searchsorted(ends, first, side="right")
        line = np.cumsum(data == 0x0A)[first] if len(first) else np.zeros(0, dtype=np.int64)
        return Words(hashes, text, line, np.searchsorted(first, np.concatenate([[0], ends])))

    def stretches(self, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """The windows of `length` words inside each text, in stretches of neighbours with one fingerprint (the smallest hash among the runs of half as many words):
        first word, number of windows, fingerprint, hash of all words."""
        size = (length + 1) // 2
        none = np.zeros(0, dtype=np.int64)
        if len(self.hashes) < length:
            return none, none, np.zeros(0, dtype=U), np.zeros(0, dtype=U)
        low = sliding_minimum(runs_of(self.hashes, size), length - size + 1)
        at = np.flatnonzero(self.text[length - 1 :] == self.text[: len(self.text) - length + 1])
        if not len(at):
            return none, none, np.zeros(0, dtype=U), np.zeros(0, dtype=U)
        low, of = low[at], self.text[at]
        new = np.flatnonzero(np.concatenate([[True], (low[1:] != low[:-1]) | (of[1:] != of[:-1])]))
        n = np.diff(np.append(new, len(at)))
        return at[new], n, low[new], between(self.hashes, at[new], at[new] + n + length - 1)

    def lines(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """First word, end and hash of each line that has words."""
        if not len(self.hashes):
            return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64), np.zeros(0, dtype=U)
        first = np.flatnonzero(np.concatenate([[True], self.line[1:] != self.line[:-1]]))
        last = np.append(first[1:], len(self.hashes))
        return first, last, between(self.hashes, first, last)

    def check(self, first: np.ndarray, last: np.ndarray) -> np.ndarray:
        """A second hash of the same stretches, from other values of the words."""
        return between(mixed(self.hashes ^ U(0xD6E8FEB86659FD93)), first, last)


def pieces(texts: Sequence[str], most: int = 1 << 21) -> Iterator[slice]:
    """Slices of about so many characters, each of one text at least, so that memory follows the longest text and not the batch."""
    at, held = 0, 0
    for i, t in enumerate(texts):
        if held and held + len(t) > most:
            yield slice(at, i)
            at, held = i, 0
        held += len(t) + 1
    if at < len(texts):
        yield slice(at, len(texts))
