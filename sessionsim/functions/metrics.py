"""Distances between actions with values in [0, 1]: as Spark columns, as SQL of the test oracle, and as NumPy blocks.

A search with an index is exact only if the distance is a metric; `validate_metric` looks for triples that break it.
"""

from __future__ import annotations

import itertools
from collections.abc import Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F


class ActionMetric:
    """Distance of two payloads. `column` compares payload columns, `sql` gives the oracle's expression, `block` a matrix for Python payloads.

    `pack` turns many payloads (a list, or an Arrow array straight from a table) into arrays once, and `gaps` compares one payload with any of them.
    """

    def column(self, a: Column, b: Column) -> Column:
        raise NotImplementedError

    def sql(self, a: str, b: str) -> str:
        raise NotImplementedError

    def block(self, xs: Sequence, ys: Sequence) -> np.ndarray:
        raise NotImplementedError

    def pack(self, items: Sequence | pa.Array) -> object:
        return items.to_pylist() if isinstance(items, pa.Array) else list(items)

    def gaps(self, query: object, packed: object, some: np.ndarray) -> np.ndarray:
        """Distances from one payload to the packed ones of the numbers `some`."""
        return self.block([query], [packed[i] for i in some])[0] if len(some) else np.zeros(0)

    def table(self, items: Sequence, packed: object, rows: np.ndarray, some: np.ndarray) -> np.ndarray:
        """Distances from each of the numbers `rows` to those of `some`, as `gaps` has them row by row; `packed` are the items."""
        return np.stack([self.gaps(items[int(i)], packed, some) for i in rows])

    def similarity(self, a: Column, b: Column) -> Column:
        return F.lit(1.0) - self.column(a, b)


def _coded(values: Sequence | pa.Array) -> tuple[np.ndarray, dict]:
    """Numbers of values, and the number of each value."""
    if isinstance(values, pa.Array):
        held = values.dictionary_encode(null_encoding="encode")
        return held.indices.to_numpy(zero_copy_only=False).astype(np.int64), {v: i for i, v in enumerate(held.dictionary.to_pylist())}
    known: dict = {}
    return np.array([known.setdefault(v, len(known)) for v in values], dtype=np.int64), known


def _numbers(values: Sequence | pa.Array) -> np.ndarray:
    return values.cast(pa.float64()).to_numpy(zero_copy_only=False) if isinstance(values, pa.Array) else np.array(values, dtype=float)


def _field(items: Sequence | pa.Array, name: str) -> Sequence | pa.Array:
    return items.field(name) if isinstance(items, pa.Array) else [x[name] for x in items]


def _matrix(items: Sequence | pa.Array) -> np.ndarray:
    if not len(items):
        return np.zeros((0, 1))
    return (_numbers(items.flatten()) if isinstance(items, pa.Array) else np.array(list(items), dtype=float)).reshape(len(items), -1)


def similarity(metric: ActionMetric, a: Column, b: Column) -> Column:
    """1 minus the distance."""
    return metric.similarity(a, b)


def _unequal(xs: Sequence, ys: Sequence) -> np.ndarray:
    known: dict = {}
    code = lambda vs: np.array([known.setdefault(v, len(known)) for v in vs], dtype=np.int64)
    return (code(xs)[:, None] != code(ys)[None, :]).astype(float)


class Discrete(ActionMetric):
    """0 if equal, else 1."""

    def column(self, a: Column, b: Column) -> Column:
        return F.when(a == b, 0.0).otherwise(1.0)

    def sql(self, a: str, b: str) -> str:
        return f"(CASE WHEN {a} = {b} THEN 0.0::DOUBLE ELSE 1.0::DOUBLE END)"

    def block(self, xs: Sequence, ys: Sequence) -> np.ndarray:
        return _unequal(xs, ys)

    def pack(self, items: Sequence | pa.Array) -> object:
        return _coded(items)

    def gaps(self, query: object, packed: object, some: np.ndarray) -> np.ndarray:
        return (packed[0][some] != packed[1].get(query, -1)).astype(float)


class LetterCase(ActionMetric):
    """Letters: 0 equal, 0.5 in the other case, 0.9 another letter of one case, 1 else."""

    def column(self, a: Column, b: Column) -> Column:
        return F.when(a == b, 0.0).when(F.lower(a) == F.lower(b), 0.5).when((a == F.lower(a)) == (b == F.lower(b)), 0.9).otherwise(1.0)

    def sql(self, a: str, b: str) -> str:
        return f"(CASE WHEN {a} = {b} THEN 0.0 WHEN lower({a}) = lower({b}) THEN 0.5 WHEN ({a} = lower({a})) = ({b} = lower({b})) THEN 0.9 ELSE 1.0 END)::DOUBLE"

    def block(self, xs: Sequence, ys: Sequence) -> np.ndarray:
        one = lambda a, b: 0.0 if a == b else 0.5 if a.lower() == b.lower() else 0.9 if a.islower() == b.islower() else 1.0
        return np.array([[one(a, b) for b in ys] for a in xs]).reshape(len(xs), len(ys))


@dataclass(frozen=True)
class Part:
    """One field of a mix: weight, and the range by which a number is scaled (none: compared for equality)."""

    name: str
    weight: float
    span: float | None = None


class WeightedMix(ActionMetric):
    """Weighted sum over fields of a struct; weights add up to 1, numbers count by their difference over a fixed range, at most 1."""

    def __init__(self, *parts: Part) -> None:
        if abs(sum(p.weight for p in parts) - 1) > 1e-9:
            raise ValueError("the weights add up to 1")
        self.parts = parts

    def column(self, a: Column, b: Column) -> Column:
        total = None
        for p in self.parts:
            x, y = a[p.name], b[p.name]
            d = F.when(x == y, 0.0).otherwise(1.0) if p.span is None else F.least(F.abs(x.cast("double") - y.cast("double")) / F.lit(p.span), F.lit(1.0))
            total = d * F.lit(p.weight) if total is None else total + d * F.lit(p.weight)
        return total

    def sql(self, a: str, b: str) -> str:
        terms = []
        for p in self.parts:
            x, y = f"({a}).{p.name}", f"({b}).{p.name}"
            d = f"(CASE WHEN {x} = {y} THEN 0.0::DOUBLE ELSE 1.0::DOUBLE END)" if p.span is None else f"least(abs({x}::DOUBLE - {y}::DOUBLE) / {p.span}::DOUBLE, 1.0::DOUBLE)"
            terms.append(f"{d} * {p.weight}::DOUBLE")
        return "(" + " + ".join(terms) + ")"

    def block(self, xs: Sequence, ys: Sequence) -> np.ndarray:
        total = np.zeros((len(xs), len(ys)))
        for p in self.parts:
            u, v = [x[p.name] for x in xs], [y[p.name] for y in ys]
            d = _unequal(u, v) if p.span is None else np.minimum(np.abs(np.array(u, dtype=float)[:, None] - np.array(v, dtype=float)[None, :]) / p.span, 1.0)
            total += p.weight * d
        return total

    def pack(self, items: Sequence | pa.Array) -> object:
        return [_coded(_field(items, p.name)) if p.span is None else _numbers(_field(items, p.name)) for p in self.parts]

    def gaps(self, query: object, packed: object, some: np.ndarray) -> np.ndarray:
        total = np.zeros(len(some))
        for p, held in zip(self.parts, packed, strict=True):
            d = (held[0][some] != held[1].get(query[p.name], -1)) if p.span is None else np.minimum(np.abs(held[some] - float(query[p.name])) / p.span, 1.0)
            total += p.weight * d
        return total

    def table(self, items: Sequence, packed: object, rows: np.ndarray, some: np.ndarray) -> np.ndarray:
        total = np.zeros((len(rows), len(some)))
        for p, held in zip(self.parts, packed, strict=True):
            values = held[0] if p.span is None else held
            x, y = values[rows][:, None], values[some][None, :]
            d = (x != y) if p.span is None else np.minimum(np.abs(y - x) / p.span, 1.0)
            total += p.weight * d
        return total


class Jaccard(ActionMetric):
    """1 minus intersection over union of two sets of strings; two empty sets are equal."""

    def column(self, a: Column, b: Column) -> Column:
        union = F.size(F.array_union(a, b))
        return F.when(union == 0, 0.0).otherwise(F.lit(1.0) - F.size(F.array_intersect(a, b)) / union)

    def sql(self, a: str, b: str) -> str:
        both = f"len(list_intersect({a}, {b}))"
        return f"(CASE WHEN len(list_distinct(list_concat({a}, {b}))) = 0 THEN 0.0::DOUBLE ELSE 1.0::DOUBLE - {both}::DOUBLE / len(list_distinct(list_concat({a}, {b}))) END)"

    def block(self, xs: Sequence, ys: Sequence) -> np.ndarray:
        us, vs = [frozenset(x) for x in xs], [frozenset(y) for y in ys]
        one = lambda a, b: 1 - len(a & b) / len(a | b) if a or b else 0.0
        return np.array([[one(a, b) for b in vs] for a in us]).reshape(len(us), len(vs))

    def pack(self, items: Sequence | pa.Array) -> object:
        if isinstance(items, pa.Array):
            flat, sizes = items.flatten(), np.diff(items.offsets.to_numpy())
        else:
            sets = [frozenset(x) for x in items]
            flat, sizes = [w for x in sets for w in x], np.array([len(x) for x in sets], dtype=np.int64)
        codes, number = _coded(flat)
        if isinstance(items, pa.Array):  # a word counts once
            pairs = np.unique(np.stack([np.repeat(np.arange(len(sizes)), sizes), codes]), axis=1)
            codes, sizes = pairs[1], np.bincount(pairs[0], minlength=len(sizes))
        return codes, np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64), number

    def gaps(self, query: object, packed: object, some: np.ndarray) -> np.ndarray:
        codes, at, number = packed
        asked = frozenset(query)
        hit = np.zeros(len(number) + 1)
        hit[[number[w] for w in asked if w in number]] = 1
        sizes = (at[1:] - at[:-1])[some]
        place = np.repeat(at[:-1][some] - (np.cumsum(sizes) - sizes), sizes) + np.arange(int(sizes.sum()))
        both = np.bincount(np.repeat(np.arange(len(some)), sizes), weights=hit[codes[place]], minlength=len(some))
        union = sizes + len(asked) - both
        return np.where(union > 0, 1 - both / np.maximum(union, 1), 0.0)


class FieldMix(ActionMetric):
    """Weighted sum of other metrics, each on a field of a struct."""

    def __init__(self, **fields: tuple[float, ActionMetric]) -> None:
        self.fields = fields

    def column(self, a: Column, b: Column) -> Column:
        total = None
        for name, (w, m) in self.fields.items():
            d = m.column(a[name], b[name]) * F.lit(w)
            total = d if total is None else total + d
        return total

    def sql(self, a: str, b: str) -> str:
        return "(" + " + ".join(f"{m.sql(f'({a}).{n}', f'({b}).{n}')} * {w}::DOUBLE" for n, (w, m) in self.fields.items()) + ")"

    def block(self, xs: Sequence, ys: Sequence) -> np.ndarray:
        return sum(w * m.block([x[n] for x in xs], [y[n] for y in ys]) for n, (w, m) in self.fields.items())

    def pack(self, items: Sequence | pa.Array) -> object:
        return {n: m.pack(_field(items, n)) for n, (_, m) in self.fields.items()}

    def gaps(self, query: object, packed: object, some: np.ndarray) -> np.ndarray:
        return sum(w * m.gaps(query[n], packed[n], some) for n, (w, m) in self.fields.items())


class Euclid(ActionMetric):
    """Euclidean distance over `scale`: 1 for points in a box of diameter 1, 2 for unit vectors."""

    def __init__(self, scale: float = 1.0) -> None:
        self.scale = scale

    def column(self, a: Column, b: Column) -> Column:
        squares = F.zip_with(a, b, lambda x, y: (x.cast("double") - y.cast("double")) * (x.cast("double") - y.cast("double")))
        return F.sqrt(F.aggregate(squares, F.lit(0.0), lambda s, x: s + x)) / F.lit(self.scale)

    def sql(self, a: str, b: str) -> str:
        return f"(list_distance({a}::DOUBLE[], {b}::DOUBLE[]) / {self.scale}::DOUBLE)"

    def block(self, xs: Sequence, ys: Sequence) -> np.ndarray:
        x, y = np.array(list(xs), dtype=float).reshape(len(xs), -1), np.array(list(ys), dtype=float).reshape(len(ys), -1)
        if len(x) * len(y) * x.shape[1] <= 5_000_000:
            return np.sqrt(((x[:, None, :] - y[None, :, :]) ** 2).sum(axis=2)) / self.scale
        return np.sqrt(np.maximum((x**2).sum(1)[:, None] + (y**2).sum(1)[None, :] - 2 * x @ y.T, 0)) / self.scale

    def pack(self, items: Sequence | pa.Array) -> object:
        return _matrix(items)

    def gaps(self, query: object, packed: object, some: np.ndarray) -> np.ndarray:
        apart = packed[some] - np.asarray(query, dtype=float)
        return np.sqrt(np.einsum("ij,ij->i", apart, apart)) / self.scale


class Angular(ActionMetric):
    """Angle over pi; one minus the cosine would be no metric."""

    def column(self, a: Column, b: Column) -> Column:
        dot = lambda u, v: F.aggregate(F.zip_with(u, v, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)
        cosine = dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))
        return F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), cosine))) / F.lit(np.pi)

    def sql(self, a: str, b: str) -> str:
        return f"(acos(greatest(-1.0::DOUBLE, least(1.0::DOUBLE, list_cosine_similarity({a}::DOUBLE[], {b}::DOUBLE[])))) / {np.pi}::DOUBLE)"

    def block(self, xs: Sequence, ys: Sequence) -> np.ndarray:
        x, y = np.array(list(xs), dtype=float), np.array(list(ys), dtype=float)
        x, y = x / np.linalg.norm(x, axis=1, keepdims=True), y / np.linalg.norm(y, axis=1, keepdims=True)
        return np.arccos(np.clip(x @ y.T, -1, 1)) / np.pi

    def pack(self, items: Sequence | pa.Array) -> object:
        x = _matrix(items)
        return x / np.linalg.norm(x, axis=1, keepdims=True)

    def gaps(self, query: object, packed: object, some: np.ndarray) -> np.ndarray:
        q = np.asarray(query, dtype=float)
        return np.arccos(np.clip(packed[some] @ (q / np.linalg.norm(q)), -1, 1)) / np.pi


class EditShare(ActionMetric):
    """Edit distance normalised as 2L / (|a| + |b| + L), which keeps the triangle inequality."""

    def column(self, a: Column, b: Column) -> Column:
        edits = F.levenshtein(a, b)
        return F.when((F.length(a) + F.length(b)) == 0, 0.0).otherwise(2.0 * edits / (F.length(a) + F.length(b) + edits))

    def sql(self, a: str, b: str) -> str:
        return f"(CASE WHEN length({a}) + length({b}) = 0 THEN 0.0::DOUBLE ELSE 2.0::DOUBLE * levenshtein({a}, {b}) / (length({a}) + length({b}) + levenshtein({a}, {b})) END)"

    @staticmethod
    def _edits(a: str, b: str) -> int:
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row[0] = row[0], i
            for j, y in enumerate(b, 1):
                last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
        return row[-1]

    def block(self, xs: Sequence, ys: Sequence) -> np.ndarray:
        def one(a: str, b: str) -> float:
            edits = self._edits(a, b)
            return 2 * edits / (len(a) + len(b) + edits) if a or b else 0.0

        return np.array([[one(a, b) for b in ys] for a in xs]).reshape(len(xs), len(ys))


class AttributeBag(ActionMetric):
    """Maps: the share of keys, of all keys of either, that are missing on one side or have another value. This is Jaccard on entries for equal key sets and a metric in general
    when taken over entries, so entries are what is compared."""

    @staticmethod
    def _entries(m: Column) -> Column:
        return F.transform(F.map_entries(m), lambda e: F.concat_ws("=", e["key"], e["value"]))

    def column(self, a: Column, b: Column) -> Column:
        return Jaccard().column(self._entries(a), self._entries(b))

    def sql(self, a: str, b: str) -> str:
        bag = lambda m: f"list_transform(map_entries({m}), lambda e: e.key || '=' || e.value)"
        return Jaccard().sql(bag(a), bag(b))

    def block(self, xs: Sequence, ys: Sequence) -> np.ndarray:
        bag = lambda m: [f"{k}={v}" for k, v in m.items()]
        return Jaccard().block([bag(x) for x in xs], [bag(y) for y in ys])


class Violation(ValueError):
    """A sample of actions for which a distance is no metric."""


def validate_metric(metric: ActionMetric, sample: Sequence, tolerance: float = 1e-9) -> None:
    """Raise `Violation` if the sample breaks range, identity, symmetry or the triangle inequality."""
    d = metric.block(sample, sample)
    if (d < -tolerance).any() or (d > 1 + tolerance).any():
        raise Violation("values outside [0, 1]")
    if (np.abs(np.diag(d)) > 1e-6).any():
        raise Violation("an action is not at distance 0 from itself")
    if (np.abs(d - d.T) > 1e-6).any():
        raise Violation("not symmetric")
    for i in range(len(d)):
        if (d[i][:, None] + d < d[i][None, :] - max(tolerance, 1e-9) - 1e-6).any():
            raise Violation("the triangle inequality does not hold")


def largest_triangle_violation(d: np.ndarray) -> float:
    """Over all triples of a distance matrix, by how much one side exceeds the sum of the others (0 if none does)."""
    worst = 0.0
    for i, j in itertools.combinations(range(len(d)), 2):
        worst = max(worst, float((d[i, j] - d[i] - d[j])[np.arange(len(d)) != i][:].max(initial=0.0)))
    return worst


# Fixed shares and ranges of the given tables: constants, so that a distance is the same at every scale and in every oracle.
EVENT = WeightedMix(Part("kind", 0.6), Part("value", 0.3, 500.0), Part("k", 0.1, 100.0))
ORDER = WeightedMix(Part("priority", 0.4), Part("status", 0.3), Part("price", 0.3, 500_000.0))
ORDER_PLAIN = WeightedMix(Part("priority", 0.5), Part("status", 0.5))
LINE = WeightedMix(Part("brand", 0.3), Part("ptype", 0.2), Part("returnflag", 0.1), Part("qty", 0.2, 50.0), Part("price", 0.2, 120_000.0))
TURN = FieldMix(role=(0.2, Discrete()), tokens=(0.8, Jaccard()))
BOX = Euclid(1.0)
CHORD = Euclid(2.0)
