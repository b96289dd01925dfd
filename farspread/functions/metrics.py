"""Distances, each as a Column expression and as a block kernel over packed coordinates.

All of them obey the triangle inequality, which every guarantee of this engine rests on; squared
Euclidean and cosine distance do not and are refused.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Block = Callable[[object, object], np.ndarray]

#: Points compared with a batch of points at once.
TILE = 512


@dataclass(frozen=True)
class Sets:
    """Rows of integer codes, flat: row i holds codes[first[i]:first[i + 1]], each once and sorted."""

    codes: np.ndarray
    first: np.ndarray

    @staticmethod
    def of(coord: pa.Array) -> "Sets":
        codes = coord.flatten()
        if pa.types.is_string(codes.type) or pa.types.is_large_string(codes.type):
            # the same code for the same text wherever it is packed
            names = codes.dictionary_encode()
            known = np.array([int.from_bytes(hashlib.blake2b(x.encode(), digest_size=8).digest(), "little", signed=True) for x in names.dictionary.to_pylist()], np.int64)
            codes = known[names.indices.to_numpy()] if len(known) else np.zeros(0, np.int64)
        else:
            codes = codes.to_numpy(zero_copy_only=False).astype(np.int64)
        size = pc.list_value_length(coord).to_numpy(zero_copy_only=False).astype(np.int64)
        row = np.repeat(np.arange(len(size)), size)
        order = np.lexsort((codes, row))
        codes, row = codes[order], row[order]
        keep = np.ones(len(codes), bool)
        keep[1:] = (codes[1:] != codes[:-1]) | (row[1:] != row[:-1])
        return Sets(codes[keep], np.concatenate(([0], np.cumsum(np.bincount(row[keep], minlength=len(size))))).astype(np.int64))

    def __len__(self) -> int:
        return len(self.first) - 1

    def __getitem__(self, at) -> "Sets":
        at = np.arange(len(self))[at]
        size = np.diff(self.first)[at]
        first = np.concatenate(([0], np.cumsum(size)))
        return Sets(self.codes[np.repeat(self.first[at] - first[:-1], size) + np.arange(first[-1])], first)


def shingles(coord: pa.Array, k: int = 5) -> Sets:
    """Sets of hashed k-character shingles of texts; a shorter text is one shingle."""
    codes, first = [np.zeros(0, np.uint64)], [0]
    with np.errstate(over="ignore"):
        for t in coord.to_pylist():
            c = np.frombuffer((t or "").encode("utf-32-le"), np.uint32).astype(np.uint64)
            n = max(len(c) - k + 1, 1)
            h = np.full(n, len(c) if len(c) < k else k, np.uint64)
            for j in range(min(k, len(c))):
                h = (h ^ c[j : j + n]) * np.uint64(0x9E3779B97F4A7C15)
                h ^= h >> np.uint64(29)
            h = np.unique(h * np.uint64(0xD6E8FEB86659FD93))
            codes.append(h)
            first.append(first[-1] + len(h))
    return Sets(np.concatenate(codes).view(np.int64), np.array(first, np.int64))


def _shingles_col(text: Column, k: int = 5) -> Column:
    parts = F.transform(F.sequence(F.lit(1), F.greatest(F.length(text) - F.lit(k - 1), F.lit(1))), lambda i: F.substring(text, i, F.lit(k)))
    return F.array_distinct(parts)


@dataclass(frozen=True)
class Texts:
    """Distinct texts as padded character codes, and which of them each row has."""

    chars: np.ndarray
    length: np.ndarray
    row: np.ndarray

    @staticmethod
    def of(coord: pa.Array) -> "Texts":
        names = coord.dictionary_encode()
        texts = names.dictionary.to_pylist()
        length = np.array([len(t) for t in texts], np.int64)
        chars = np.zeros((len(texts), int(length.max()) if len(texts) else 0), np.uint32)
        for i, t in enumerate(texts):
            chars[i, : len(t)] = np.frombuffer(t.encode("utf-32-le"), np.uint32)
        return Texts(chars, length, names.indices.to_numpy().astype(np.int64))

    def __len__(self) -> int:
        return len(self.row)

    def __getitem__(self, at) -> "Texts":
        return Texts(self.chars, self.length, self.row[at])


@dataclass(frozen=True)
class Metric:
    """kind: scalar, vector, set, text or shingle (texts, kept as they are, packed as sets); integer metrics compare with floor(tau)."""

    name: str
    kind: str
    integer: bool
    column: Callable[[Column, Column], Column]
    block: Block
    #: Where the values within a limit of x begin and end among sorted values, for metrics in which they lie side by side.
    span: Callable[[np.ndarray, np.ndarray, float], tuple[np.ndarray, np.ndarray]] | None = None

    def pack(self, coord: pa.Array | pa.ChunkedArray):
        if isinstance(coord, pa.ChunkedArray):
            coord = coord.combine_chunks() if coord.num_chunks else pa.array([], coord.type)
        if self.kind == "scalar":
            return coord.to_numpy(zero_copy_only=False).reshape(-1, 1)
        if self.kind == "vector":
            if not len(coord):
                return np.zeros((0, 1), np.int64)
            flat = coord.flatten().to_numpy(zero_copy_only=False)
            return flat.reshape(len(coord), -1)
        if self.kind == "shingle":
            return shingles(coord)
        return Sets.of(coord) if self.kind == "set" else Texts.of(coord)

    def take(self, packed, at):
        return packed[at]

    def limit(self, tau: float) -> float:
        """The value a distance is compared with: d <= tau and d <= floor(tau) agree on integers."""
        return math.floor(tau) if self.integer else tau

    def within(self, packed_a, packed_b, tau: float) -> np.ndarray:
        return self.block(packed_a, packed_b) <= self.limit(tau)

    def tally(self, packed, weights: np.ndarray | None = None) -> tuple:
        """Points made ready for `near`: sorted, with running totals of their weights, where the metric has spans."""
        if self.span is None:
            return packed, weights
        order = np.argsort(packed[:, 0], kind="stable")
        # the totals are long doubles, as small sums are differences of large ones
        return packed[order, 0], None if weights is None else np.concatenate(([0], np.cumsum(weights[order].astype(np.longdouble))))

    def near(self, packed, tally: tuple, tau: float) -> np.ndarray:
        """For each point the number (or the weight) of the tally's points within tau: by binary search where the metric has spans, else by all distances."""
        q, weights = tally
        if self.span is not None:
            lo, hi = self.span(q, packed[:, 0], self.limit(tau))
            hi = np.maximum(lo, hi)
            return hi - lo if weights is None else (weights[hi] - weights[lo]).astype(np.float64)
        out = np.zeros(len(packed), np.int64 if weights is None else np.float64)
        for lo in range(0, len(q), TILE):
            part = slice(lo, lo + TILE)
            hit = self.within(packed, self.take(q, part), tau)
            out += hit.sum(axis=1) if weights is None else hit @ weights[part]
        return out

    def within_col(self, a: Column, b: Column, tau: float) -> Column:
        limit = self.limit(tau)
        return self.column(a, b) <= F.lit(int(limit) if self.integer else float(limit))


def _by_pick(one: Callable[[np.ndarray, np.ndarray], np.ndarray]) -> Block:
    """A block kernel from a kernel of one row against many: the shorter side is looped over."""

    def block(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        if not len(a) or not len(b):
            return np.zeros((len(a), len(b)), np.int64)
        if len(b) <= len(a):
            return np.stack([one(a, x) for x in b], axis=1)
        return np.stack([one(b, x) for x in a], axis=0)

    return block


def _by_axis(part: Callable[[np.ndarray, np.ndarray], np.ndarray], combine: Callable) -> Block:
    """A block kernel that goes through the coordinates: long contiguous rows, no small inner axis."""

    def block(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        if not len(a) or not len(b):
            return np.zeros((len(a), len(b)), np.int64)
        out = part(a[:, 0][:, None], b[:, 0][None, :])
        for k in range(1, a.shape[1]):
            combine(out, part(a[:, k][:, None], b[:, k][None, :]), out=out)
        return out

    return block


def _gap(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    d = x - y
    return np.abs(d, out=d)


def _interval(q: np.ndarray, x: np.ndarray, limit: float) -> tuple[np.ndarray, np.ndarray]:
    return np.searchsorted(q, x - limit), np.searchsorted(q, x + limit, side="right")


def _equals(q: np.ndarray, x: np.ndarray, limit: float) -> tuple[np.ndarray, np.ndarray]:
    """Of the discrete metric: all values from a limit of 1, the equal ones from 0, none below."""
    if limit >= 1 or limit < 0:
        return np.zeros(len(x), np.int64), np.full(len(x), len(q) if limit >= 1 else 0)
    return np.searchsorted(q, x), np.searchsorted(q, x, side="right")


def _differs(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return (x != y).astype(np.int64)


def _l2(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    a, b = np.asarray(a, np.float64), np.asarray(b, np.float64)
    if not len(a) or not len(b):
        return np.zeros((len(a), len(b)))
    # the direct form, in slices: the expanded form loses digits near zero
    step = max(1, (1 << 22) // max(1, b.size))
    return np.concatenate([np.sqrt(((a[i : i + step, None, :] - b[None, :, :]) ** 2).sum(axis=2)) for i in range(0, len(a), step)])


def _angular(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.arccos(np.clip(np.asarray(a, np.float64) @ np.asarray(b, np.float64).T, -1.0, 1.0))


#: Common members listed at once when sets are compared.
MATCHES = 1 << 23


def _sets(a: Sets, b: Sets) -> np.ndarray:
    """Jaccard distances: every member of a is looked up once among all members of b, and common ones are counted by pair."""
    order = np.argsort(b.codes, kind="stable")
    codes, owner = b.codes[order], np.repeat(np.arange(len(b)), np.diff(b.first))[order]
    lo = np.searchsorted(codes, a.codes)
    n = np.searchsorted(codes, a.codes, side="right") - lo
    ends = np.concatenate(([0], np.cumsum(n)))[a.first]
    both = np.zeros((len(a), len(b)), np.int64)
    x = 0
    while x < len(a):
        z = max(x + 1, int(np.searchsorted(ends, ends[x] + MATCHES, side="right")) - 1)
        part = slice(a.first[x], a.first[z])
        m = n[part]
        at = np.repeat(lo[part], m) + np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m)
        row = np.repeat(np.arange(z - x), np.diff(ends[x : z + 1]))
        both[x:z] = np.bincount(row * len(b) + owner[at], minlength=(z - x) * len(b)).reshape(z - x, len(b))
        x = z
    union = np.diff(a.first)[:, None] + np.diff(b.first)[None, :] - both
    return np.where(union > 0, 1.0 - both / np.maximum(union, 1), 0.0)


def levenshtein(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


#: Longest text whose row of the table of edits is kept as bits of one word.
WORD = 64


def _edits(chars: np.ndarray, length: np.ndarray, one: np.ndarray) -> np.ndarray:
    """Edit distance of one text to many: the usual table, a row of it for all texts at once."""
    if len(one) <= WORD:
        return _edits_by_bits(chars, length, one)
    before = np.repeat(np.arange(len(one) + 1)[None, :], len(length), axis=0)
    out = np.where(length == 0, len(one), 0)
    for i in range(1, chars.shape[1] + 1):
        now = np.empty_like(before)
        now[:, 0] = i
        for j in range(1, len(one) + 1):
            now[:, j] = np.minimum(np.minimum(before[:, j], now[:, j - 1]) + 1, before[:, j - 1] + (chars[:, i - 1] != one[j - 1]))
        out = np.where(length == i, now[:, -1], out)
        before = now
    return out


def _edits_by_bits(chars: np.ndarray, length: np.ndarray, one: np.ndarray) -> np.ndarray:
    """The same table, of which only the steps between neighbours are kept: one bit for each place that goes up, one for each that goes down."""
    if not len(one):
        return length.copy()
    letters = np.unique(one)
    masks = np.array([sum(1 << int(j) for j in np.flatnonzero(one == c)) for c in letters] + [0], np.uint64)
    at = np.searchsorted(letters, chars)
    at[(at == len(letters)) | (letters[np.minimum(at, len(letters) - 1)] != chars)] = len(letters)
    same = np.ascontiguousarray(masks[at].T)
    last, bit = np.uint64(len(one) - 1), np.uint64(1)
    up, down = np.full(len(length), ~np.uint64(0)), np.zeros(len(length), np.uint64)
    d = np.full(len(length), len(one), np.int64)
    out = np.where(length == 0, len(one), 0)
    for i, eq in enumerate(same, 1):
        level = (((eq & up) + up) ^ up) | eq
        rise, fall = down | ~(level | up), up & level
        d += ((rise >> last) & bit).astype(np.int64) - ((fall >> last) & bit).astype(np.int64)
        rise, fall = (rise << bit) | bit, fall << bit
        eq = eq | down
        up, down = fall | ~(eq | rise), rise & eq
        out = np.where(length == i, d, out)
    return out


def _text(a: Texts, b: Texts) -> np.ndarray:
    used_a, row_a = np.unique(a.row, return_inverse=True)
    used_b, row_b = np.unique(b.row, return_inverse=True)
    if len(used_a) < len(used_b):
        return _text(b, a).T
    own = np.zeros((len(used_a), len(used_b)), np.int64)
    for j, t in enumerate(used_b):
        own[:, j] = _edits(a.chars[used_a], a.length[used_a], b.chars[t, : b.length[t]])
    return own[row_a[:, None], row_b[None, :]]


def _fold(a: Column, b: Column, f: Callable[[Column, Column], Column], combine: Callable[[Column, Column], Column], zero) -> Column:
    return F.aggregate(F.zip_with(a, b, f), zero, combine)



def weighted_sum(weights: tuple[int, ...], kinds: tuple[str, ...], name: str = "weighted_sum") -> Metric:
    """Sum of weights times abs1d or discrete distances of the parts of an integer vector."""

    def one(a: np.ndarray, x: np.ndarray) -> np.ndarray:
        out = np.zeros(len(a), np.int64)
        for k, (w, kind) in enumerate(zip(weights, kinds)):
            out += w * (np.abs(a[:, k] - x[k]) if kind == "abs1d" else (a[:, k] != x[k]).astype(np.int64))
        return out

    def column(a: Column, b: Column) -> Column:
        parts = [F.lit(w) * (F.abs(a[k] - b[k]) if kind == "abs1d" else (a[k] != b[k]).cast("bigint")) for k, (w, kind) in enumerate(zip(weights, kinds))]
        out = parts[0]
        for p in parts[1:]:
            out = out + p
        return out

    return Metric(name, "vector", True, column, _by_pick(one))


def _hierarchy_one(a: np.ndarray, x: np.ndarray) -> np.ndarray:
    return np.where(a[:, 0] == x[0], 0, np.where(a[:, 1] == x[1], 1, 2))


def _jaccard_col(a: Column, b: Column) -> Column:
    return F.when(F.size(F.array_union(a, b)) == 0, F.lit(0.0)).otherwise(F.lit(1.0) - F.size(F.array_intersect(a, b)) / F.size(F.array_union(a, b)))


METRICS: dict[str, Metric] = {
    "abs1d": Metric("abs1d", "scalar", True, lambda a, b: F.abs(a - b), _by_axis(_gap, np.add), _interval),
    "l1": Metric("l1", "vector", True, lambda a, b: _fold(a, b, lambda x, y: F.abs(x - y), lambda s, v: s + v, F.lit(0).cast("bigint")), _by_axis(_gap, np.add)),
    "linf": Metric("linf", "vector", True, lambda a, b: F.array_max(F.zip_with(a, b, lambda x, y: F.abs(x - y))), _by_axis(_gap, np.maximum)),
    "l2": Metric("l2", "vector", False, lambda a, b: F.sqrt(_fold(a, b, lambda x, y: (x - y) * (x - y), lambda s, v: s + v, F.lit(0.0))), _l2),
    "angular": Metric("angular", "vector", False, lambda a, b: F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), _fold(a, b, lambda x, y: x * y, lambda s, v: s + v, F.lit(0.0))))), _angular),
    "hamming": Metric("hamming", "vector", True, lambda a, b: F.size(F.filter(F.zip_with(a, b, lambda x, y: x != y), lambda v: v)).cast("bigint"), _by_axis(_differs, np.add)),
    "discrete": Metric("discrete", "scalar", True, lambda a, b: (a != b).cast("bigint"), _by_axis(_differs, np.add), _equals),
    "shingles": Metric("shingles", "shingle", False, lambda a, b: _jaccard_col(_shingles_col(a), _shingles_col(b)), _sets),
    "jaccard": Metric(
        "jaccard", "set", False,
        lambda a, b: _jaccard_col(a, b),
        _sets,
    ),
    "levenshtein": Metric("levenshtein", "text", True, lambda a, b: F.levenshtein(a, b).cast("bigint"), _text),
    "hierarchy": Metric("hierarchy", "vector", True, lambda a, b: F.when(a[0] == b[0], 0).when(a[1] == b[1], 1).otherwise(2).cast("bigint"), _by_pick(_hierarchy_one)),
    "mixed": weighted_sum((1, 100_000), ("abs1d", "discrete"), "mixed"),
}

REFUSED = {"cosine": "use angular: cosine distance breaks the triangle inequality", "sq_l2": "use l2: the squared distance breaks the triangle inequality"}


def check_metric(metric: str | Metric) -> Metric:
    if isinstance(metric, Metric):
        return metric
    if metric in REFUSED:
        raise ValueError(f"{metric} is not a metric; {REFUSED[metric]}")
    if metric not in METRICS:
        raise ValueError(f"unknown metric {metric}; known: {', '.join(sorted(METRICS))}")
    return METRICS[metric]


def triangle_violations(points: DataFrame, metric: str | Metric | Callable[[Column, Column], Column], most: int = 60) -> DataFrame:
    """(a, b, c) with d(a,c) > d(a,b) + d(b,c) among the `most` points of lowest id."""
    dist = metric if callable(metric) and not isinstance(metric, Metric) else check_metric(metric).column
    few = points.select("id", "coord").orderBy("id").limit(most)
    a, b, c = (few.select(F.col("id").alias(n), F.col("coord").alias(f"x{n}")) for n in "abc")
    every = a.join(F.broadcast(b), F.col("a") != F.col("b")).join(F.broadcast(c), (F.col("c") != F.col("a")) & (F.col("c") != F.col("b")))
    slack = F.lit(1e-9)
    return every.where(dist(F.col("xa"), F.col("xc")) > dist(F.col("xa"), F.col("xb")) + dist(F.col("xb"), F.col("xc")) + slack).select("a", "b", "c")
