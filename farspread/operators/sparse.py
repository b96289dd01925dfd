"""Threshold graphs of sets that must be much alike: neighbours, and maximal independent sets of any size,
without comparing all pairs.

Two sets within a Jaccard distance of tau, s = 1 - tau, differ in at most (1 - s) / (1 + s) of their summed
sizes.  With the members of all sets in one order, rarest first, the first member that two neighbours share
stands early in both: all members before it are differences.  So a set is known by its first members, as many as
can be missing and one more, and sets that share none, or none early enough, are no neighbours.  The others are
told apart by parities of their members, and what these leave is compared in full.
"""

from __future__ import annotations

import gc
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from farspread.functions.metrics import Sets
from farspread.operators.points import PointSet
from farspread.plans.arrow import PACK_BYTES, cut, map_arrow, stored, stored_with

#: Beyond it first members are so many that they tell little.
MOST_TAU = 0.3
#: A pass that strikes fewer of the candidates than one of so many is the last.
WORTH = 8
#: In the first round keys are paired without passes when they meet so many others each or fewer.
FEW_MEETINGS = 8
#: So many points are settled at once.
FEW_POINTS = 1000
#: Words of 64 parities by which pairs are told apart first.
WORDS = 4
#: Bits of the places where members are counted, by hash, and of the places of a slice of the counts.
PLACE_BITS, SLICE_BITS = 22, 16
#: Key of the empty set.
EMPTY = -1


def _mix(x: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return x ^ (x >> np.uint64(31))


def _hashes(sets: Sets) -> np.ndarray:
    return _mix(sets.codes.view(np.uint64))


def difference(tau: float) -> float:
    """Largest share of the summed sizes in which neighbours differ."""
    return tau / (2.0 - tau)


def _members(coord: pa.Array, pack: Callable[[pa.Array], Sets]) -> Sets:
    """Sets of rows that hold each member once; codes are taken as they are, not sorted."""
    if not pa.types.is_integer(coord.type.value_type):
        return pack(coord)
    size = pc.list_value_length(coord).to_numpy(zero_copy_only=False).astype(np.int64)
    return Sets(coord.flatten().to_numpy(zero_copy_only=False).astype(np.int64), np.concatenate((np.zeros(1, np.int64), np.cumsum(size))))


def _once(df: DataFrame) -> DataFrame:
    return df.select("id", F.array_distinct("coord").alias("coord"))


def _places(sets: Sets) -> np.ndarray:
    return (_hashes(sets) >> np.uint64(64 - PLACE_BITS)).astype(np.int64)


def commonness(df: DataFrame, pack: Callable[[pa.Array], Sets]) -> np.ndarray:
    """How many sets of (coord), each member once, have a member at each place, as a step of a scale: 1 is one set, 5 are two, 9 are four."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << PLACE_BITS, np.uint32)
        for part in (p for b in batches for p in cut(b, PACK_BYTES)):
            np.add.at(total, _places(_members(part.column("coord"), pack)), np.uint32(1))
        for i, some in enumerate(total.reshape(-1, 1 << SLICE_BITS)):
            if len(at := np.flatnonzero(some)):
                yield pa.RecordBatch.from_pydict({"slice": pa.array([i], pa.int32()), "at": [at.astype(np.uint16).tobytes()], "n": [some[at].tobytes()]})

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        for row in (r for b in batches for r in b.to_pylist()):
            of = total.setdefault(row["slice"], np.zeros(1 << SLICE_BITS, np.int64))
            of[np.frombuffer(row["at"], np.uint16)] += np.frombuffer(row["n"], np.uint32)
        for i, n in total.items():
            step = np.where(n > 0, 1 + np.floor(4 * np.log2(np.maximum(n, 1))), 0).astype(np.uint8)
            yield pa.RecordBatch.from_pydict({"slice": pa.array([i], pa.int32()), "step": [step.tobytes()]})

    slices = df.select("coord").mapInArrow(count, "slice int, at binary, n binary").repartition("slice")
    out = np.zeros((1 << (PLACE_BITS - SLICE_BITS), 1 << SLICE_BITS), np.uint8)
    for row in slices.mapInArrow(add, "slice int, step binary").toLocalIterator():
        out[row["slice"]] = np.frombuffer(row["step"], np.uint8)
    return out.ravel()


def first_members(sets: Sets, tau: float, common: np.ndarray) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Keys of each set and their positions: its rarest members, as many as a neighbour may lack and one more, but for those no other set has."""
    size = np.diff(sets.first)
    step = common[_places(sets)]
    row = np.repeat(np.arange(len(size)), size)
    order = np.lexsort((sets.codes, row * 256 + step))
    position = np.arange(len(row)) - sets.first[:-1][row]
    most = size - np.ceil((1.0 - tau) * size - 1e-6).astype(np.int64) + 1
    keep = (position < most[row]) & (step[order] > 1)
    codes, position, row = sets.codes[order][keep], position[keep], row[keep]
    end = np.searchsorted(row, np.arange(1, len(size)))
    keys, positions = np.split(codes, end), np.split(position.astype(np.int32), end)
    for i in np.flatnonzero(size == 0):
        keys[i], positions[i] = np.array([EMPTY], np.int64), np.zeros(1, np.int32)
    return keys, positions


def parities(sets: Sets) -> np.ndarray:
    """Rows of WORDS words: parities of the numbers of members by hash.  Two sets differ in as many members as these have different bits, or more."""
    bits = 64 * WORDS
    at = np.repeat(np.arange(len(sets)), np.diff(sets.first)) * bits + (_hashes(sets) >> np.uint64(32)).astype(np.int64) % bits
    odd = np.bincount(at, minlength=len(sets) * bits).reshape(len(sets), bits) % 2
    return np.packbits(odd.astype(np.uint8), axis=1).view(np.int64)


def long_parities(sets: Sets) -> list[bytes]:
    """The same with about eight bits for each member, so that few differences fall together."""
    size = np.diff(sets.first)
    width = 1 << np.maximum(6, np.round(np.log2(np.maximum(size, 1) * 8))).astype(np.int64)
    begin = np.concatenate(([0], np.cumsum(width)))
    of = np.repeat(np.arange(len(size)), size)
    # the lower bits say where, so halves laid on each other are what a row of half the width has
    at = begin[of] + ((_hashes(sets) & np.uint64(0xFFFFFFFF)).astype(np.int64) & (width[of] - 1))
    flat = np.packbits((np.bincount(at, minlength=begin[-1]) & 1).astype(np.uint8), bitorder="little")
    return [flat[lo:hi].tobytes() for lo, hi in zip(begin // 8, begin[1:] // 8)]


def apart(a: list[bytes], b: list[bytes]) -> np.ndarray:
    """Different bits of each pair of long parities; the wider one is folded to the width of the other."""
    x, y = np.array([len(t) for t in a], np.int64), np.array([len(t) for t in b], np.int64)
    out = np.zeros(len(a), np.int64)
    for wx, wy in {*zip(x.tolist(), y.tolist())}:
        at, w = np.flatnonzero((x == wx) & (y == wy)), min(wx, wy)
        fold = lambda t: np.bitwise_xor.reduce(np.frombuffer(b"".join([t[i] for i in at]), np.uint64).reshape(len(at), -1, w // 8), axis=1)
        out[at] = np.bitwise_count(fold(a) ^ fold(b)).sum(axis=1, dtype=np.int64)
    return out


def copies(ps: PointSet) -> DataFrame:
    """(id, first) of the points whose whole set another point with a smaller id has.  Sets are equal by two sums of hashed members and their size."""
    pack = ps.metric.pack

    def summed(batch: pa.RecordBatch) -> dict:
        sets = _members(batch.column("coord"), pack)
        once = _hashes(sets)
        with np.errstate(over="ignore"):
            sums = [np.concatenate((np.zeros(1, np.uint64), np.cumsum(h, dtype=np.uint64))) for h in (once, _mix(once + np.uint64(0x9E3779B97F4A7C15)))]
            a, b = (s[sets.first[1:]] - s[sets.first[:-1]] for s in sums)
        return {"id": batch.column("id"), "a": a.view(np.int64), "b": b.view(np.int64), "n": np.diff(sets.first)}

    known = stored(map_arrow(_once(ps.df), summed, "id bigint, a bigint, b bigint, n bigint", PACK_BYTES), "sums")
    same = known.groupBy("a", "b", "n").agg(F.min("id").alias("first"), F.count(F.lit(1)).alias("points")).where("points > 1").drop("points")
    return stored(known.join(same, ["a", "b", "n"]).where("id != first").select("id", "first"), "copies")


class SetGraph:
    """The threshold graph of a point set of kind `set`.

    copies: (id, first) of points that are left out, as they have the set of another one.
    keys: (id, key, n, pos) of the keys that two or more points share, with sizes of sets and positions in their order.
    """

    def __init__(self, ps: PointSet, tau: float, copies: DataFrame | None = None) -> None:
        if ps.metric.kind != "set" or not 0 <= tau <= MOST_TAU:
            raise ValueError(f"sets with a threshold of 0 to {MOST_TAU} only")
        self.ps, self.tau, self.copies, pack = ps, tau, copies, ps.metric.pack
        few = _once(ps.df)
        if copies is not None:
            few = few.join(copies.select("id"), "id", "left_anti")
        common = commonness(few, pack)

        def told(batch: pa.RecordBatch) -> dict:
            sets = _members(batch.column("coord"), pack)
            words = parities(sets)
            key, pos = first_members(sets, tau, common)
            out = {"id": batch.column("id"), "n": np.diff(sets.first), "bits": pa.array(long_parities(sets), pa.binary())}
            out |= {"key": pa.array(key, pa.list_(pa.int64())), "pos": pa.array(pos, pa.list_(pa.int32()))}
            return out | {f"w{i}": words[:, i].copy() for i in range(WORDS)}

        schema = "id bigint, n int, bits binary, key array<bigint>, pos array<int>, " + ", ".join(f"w{i} bigint" for i in range(WORDS))
        self.known = stored(map_arrow(few, told, schema, PACK_BYTES), "known")
        one = self.known.select("id", "n", F.explode(F.arrays_zip("key", "pos")).alias("at")).select("id", F.col("at.key").alias("key"), "n", F.col("at.pos").alias("pos"))
        often = one.groupBy("key").agg(F.count(F.lit(1)).alias("points")).where("points > 1")
        shared = one.join(often, "key").select("id", "key", "n", "pos", "points")
        out, seen = stored_with(shared, "shared_keys", n=F.count(F.lit(1)), meetings=F.sum("points") - F.count(F.lit(1)))
        self.keys, self.n_keys, self.n_meetings = out.drop("points"), seen["n"] or 0, (seen["meetings"] or 0) // 2

    def first_of(self, points: DataFrame) -> DataFrame:
        """(id) of points, of those left out the first with their set."""
        if self.copies is None:
            return points.select("id")
        return points.join(self.copies, "id", "left").select(F.coalesce("first", "id").alias("id"))

    def _meet(self, a: str, b: str) -> Column:
        """Whether what stands before a shared member, and what can't be shared after it, are as few as differences of neighbours."""
        at = lambda s, c: F.col(f"{s}.{c}")
        lost = at(a, "pos") + at(b, "pos") + F.abs((at(a, "n") - at(a, "pos")) - (at(b, "n") - at(b, "pos")))
        return (at(a, "id") != at(b, "id")) & (lost <= (at(a, "n") + at(b, "n")) * F.lit(difference(self.tau)) + F.lit(1e-6))

    def _odd(self, pairs: DataFrame) -> DataFrame:
        """The pairs (u, v), each once, that may be near by their parities.  They are dealt by v, as one u may stand for many."""
        side = lambda c: self.known.select(F.col("id").alias(c), F.col("n").alias(f"{c}n"), *[F.col(f"w{i}").alias(f"{c}{i}") for i in range(WORDS)])
        odd = sum((F.bit_count(F.col(f"u{i}").bitwiseXOR(F.col(f"v{i}"))) for i in range(WORDS)), F.lit(0))
        both = pairs.repartition("v").distinct().join(side("v"), "v").join(side("u"), "u")
        return both.where(odd <= (F.col("un") + F.col("vn")) * F.lit(difference(self.tau)) + F.lit(1e-6)).select("u", "v")

    def pairs(self, left: DataFrame, right: DataFrame) -> DataFrame:
        """Points (u, v) of two lists of keys that share one and may be near."""
        met = left.alias("a").join(right.alias("b"), F.col("a.key") == F.col("b.key")).where(self._meet("a", "b"))
        return self._odd(met.select(F.col("a.id").alias("u"), F.col("b.id").alias("v")))

    def stars(self, keys: DataFrame, order: Callable[[Column], Column]) -> DataFrame:
        """(u, v) that may be near, u being the first point of a key of v."""
        head = keys.groupBy("key").agg(F.max(F.struct(order(F.col("id")).alias("order"), "id", "n", "pos")).alias("head")).select("key", "head.id", "head.n", "head.pos")
        return self.pairs(head, keys)

    def alike(self, pairs: DataFrame) -> DataFrame:
        """The pairs (u, v) that may be near by their long parities: all that are near, and few others."""
        _release(self.ps.df)
        share = difference(self.tau)

        def told(batch: pa.RecordBatch) -> dict:
            total = batch.column("un").to_numpy() + batch.column("vn").to_numpy()
            keep = pa.array(np.flatnonzero(apart(batch.column("a").to_pylist(), batch.column("b").to_pylist()) <= total * share + 1e-6))
            return {c: batch.column(c).take(keep) for c in ("u", "v")}

        few = stored(pairs, "odd")  # Spark sees how few they are and leaves the long parities where they are
        a = self.known.select(F.col("id").alias("u"), F.col("n").alias("un"), F.col("bits").alias("a"))
        b = self.known.select(F.col("id").alias("v"), F.col("n").alias("vn"), F.col("bits").alias("b"))
        return stored(map_arrow(few.join(b, "v").join(a, "u").select("u", "v", "un", "vn", "a", "b"), told, "u bigint, v bigint", PACK_BYTES), "alike")

    def near(self, pairs: DataFrame) -> DataFrame:
        """The pairs (u, v) within tau.  Only points of alike pairs have their sets fetched."""
        left = self.alike(pairs)
        of = lambda c, x: self.ps.df.join(_ids(left, c), "id", "left_semi").select(F.col("id").alias(c), F.array_distinct("coord").alias(x))
        both = F.size(F.array_intersect("x", "y"))
        union = F.size("x") + F.size("y") - both
        d = F.when(union == 0, F.lit(0.0)).otherwise(F.lit(1.0) - both / union)
        return stored(left.join(of("v", "y"), "v").join(of("u", "x"), "u").where(d <= F.lit(float(self.tau))).select("u", "v"), "near")


def _release(df: DataFrame) -> None:
    """Have Spark delete the shuffle files of earlier steps: it does so when the driver's collector finds that nobody asks for them."""
    gc.collect()
    df.sparkSession._jvm.System.gc()


def _ids(df: DataFrame, column: str) -> DataFrame:
    return df.select(F.col(column).alias("id")).distinct()


def _settled(graph: SetGraph, keys: DataFrame, ids: DataFrame) -> DataFrame:
    """(id) of a maximal independent set of a few points: each is taken that is near to none taken before it."""
    near: dict[int, list[int]] = {}
    for row in graph.near(graph.pairs(keys, keys).where("u < v")).collect():
        near.setdefault(row["v"], []).append(row["u"])
    taken: set[int] = set()
    for i in sorted(row["id"] for row in ids.collect()):
        if taken.isdisjoint(near.get(i, ())):
            taken.add(i)
    return ids.sparkSession.createDataFrame([(i,) for i in sorted(taken)], "id bigint")


def sparse_mis(graph: SetGraph, seed: int = 42, max_rounds: int = 50) -> DataFrame:
    """(id) of a maximal independent set.

    Points without a shared key are isolated.  Of the others a round takes candidates: those alike to the first point
    of one of their keys stand back until the next round, in passes while many do, so a large group of near copies
    is never paired.  The candidates that are alike to none before them are chosen, and they and the points found near
    to them in full are struck.  Who stands back in vain stays for the next round; the last few points are
    settled at once.  Hashes decide the order only.
    """
    lone = graph.known.select("id").join(_ids(graph.keys, "id"), "id", "left_anti")
    out, live, n = stored(lone, "lone"), graph.keys, graph.n_keys
    for round_ in range(max_rounds):
        if not n:
            return out

        def order(c: Column) -> Column:
            return F.struct(F.xxhash64(c, F.lit(seed), F.lit(round_)), c)

        ids = stored(_ids(live, "id"), "live_ids")
        points, before = ids.count(), 0
        if points <= FEW_POINTS:
            return out.union(_settled(graph, live, ids))
        many = round_ or graph.n_meetings > n * FEW_MEETINGS
        while many and (before == 0 or before - points >= before / WORTH):
            before = points
            beaten = _ids(graph.alike(graph.stars(live.join(ids, "id", "left_semi"), order)), "v")
            ids, seen = stored_with(ids.join(beaten, "id", "left_anti"), "candidates", n=F.count(F.lit(1)))
            points = seen["n"] or 0
        cand = live.join(ids, "id", "left_semi")
        edges = graph.alike(graph.pairs(cand, cand).where("u < v"))
        second = edges.select(F.when(order(F.col("u")) > order(F.col("v")), F.col("v")).otherwise(F.col("u")).alias("v"))
        chosen = stored(ids.join(_ids(second, "v"), "id", "left_anti"), "chosen")
        out = out.union(chosen)
        # the chosen are not near each other, so only the others are asked for
        rest = stored(live.join(chosen, "id", "left_anti"), "rest")
        struck = _ids(graph.near(graph.pairs(live.join(chosen, "id"), rest)), "v")
        live, seen = stored_with(rest.join(struck, "id", "left_anti"), "live", n=F.count(F.lit(1)))
        n = seen["n"] or 0
    raise RuntimeError(f"no end after {max_rounds} rounds")


def domination(graph: SetGraph, picks: DataFrame) -> tuple[int, int]:
    """(points farther than tau from every pick, pairs of picks within tau), from the picks alone."""
    held = stored(graph.first_of(picks).groupBy("id").agg(F.count(F.lit(1)).alias("c")), "held")
    own, others = graph.keys.join(held.select("id"), "id"), graph.keys.join(held, "id", "left_anti")
    close = graph.near(graph.pairs(own, own).where("u < v"))
    u, v = (held.select(F.col("id").alias(x), F.col("c").alias(f"{x}c")) for x in "uv")
    adjacent = (close.join(u, "u").join(v, "v").agg(F.sum(F.col("uc") * F.col("vc"))).first()[0] or 0) + (held.agg(F.sum(F.expr("c * (c - 1) div 2"))).first()[0] or 0)
    covered = held.select("id").union(_ids(graph.near(graph.pairs(own, others)), "v"))
    return graph.first_of(graph.ps.df).join(covered, "id", "left_anti").count(), int(adjacent)
