"""Sharded farthest-first coresets, their merge, and the constant-factor two-round answers."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farspread.operators.farthest import traverse
from farspread.operators.measures import closest_pair, nearest_of, packed, radius
from farspread.operators.points import PointSet
from farspread.plans.arrow import group_arrow, stored
from farspread.plans.guard import row_bytes


def _number(ps: PointSet) -> str:
    return "bigint" if ps.metric.integer else "double"


def shard_coreset(ps: PointSet, k: int, start: str = "min_id") -> DataFrame:
    """(shard, rank, id, ins, coord): at most m*k rows; every shard runs its own traversal."""
    metric = ps.metric
    if metric.kind == "shingle" and start == "min_id":
        return _coreset_by_passes(ps, k)

    def run(table: pa.Table) -> dict:
        out = traverse(table, metric, k, start)
        return out | {"shard": [table["shard"][0].as_py()] * len(out["rank"])}

    return group_arrow(ps.df, ["shard"], run, f"shard int, rank int, id bigint, ins {_number(ps)}, coord {ps.coord_type}")


#: Points whose distances to the picks are remembered between passes; beyond it every pass compares every point.
STATE_ROWS = 1 << 22
#: Points compared at once.
STEP = 64


def _coreset_by_passes(ps: PointSet, k: int) -> DataFrame:
    """The same coreset, one pass over the points for each rank: nothing is shuffled and no task holds a shard.

    A point's distance to the picks never grows, so a task passes over points whose last known distance is
    below the best it has found in this pass.
    """
    spark, metric = ps.df.sparkSession, ps.metric
    number = float if not metric.integer else int
    picks = {r["shard"]: [r["id"]] for r in ps.df.groupBy("shard").agg(F.min("id").alias("id")).collect()}
    rows = [(s, 1, ids[0], number(-1)) for s, ids in picks.items()]
    coords: dict[int, object] = {}
    remember = ps.n <= STATE_ROWS
    known, near = np.zeros(0, np.int64), np.zeros(0)

    def fetch(ids: list[int]) -> None:
        coords.update((r["id"], r["coord"]) for r in ps.df.where(F.col("id").isin(ids)).select("id", "coord").collect())

    fetch([ids[0] for ids in picks.values()])
    open_ = sorted(picks)
    for rank in range(2, k + 1):
        if not open_:
            break
        packs = {s: (np.array(picks[s], np.int64), packed(metric, [(i, coords[i]) for i in picks[s]], ps.coord_type)) for s in open_}
        sent = spark.sparkContext.broadcast((packs, known, near))

        def run(batches, sent=sent):
            packs, known, near = sent.value
            best: dict[int, tuple] = {}
            for batch in batches:
                ids, shard = batch.column("id").to_numpy(), batch.column("shard").to_numpy()
                upper = near[np.searchsorted(known, ids)] if len(known) else np.full(len(ids), np.inf)
                done = []
                for s, (own, q) in packs.items():
                    at = np.flatnonzero((shard == s) & ~np.isin(ids, own))
                    at = at[np.lexsort((ids[at], -upper[at]))]
                    for lo in range(0, len(at), STEP):
                        part = at[lo : lo + STEP]
                        if s in best:
                            d, i = best[s]
                            part = part[(upper[part] > d) | ((upper[part] == d) & (ids[part] < i))]
                        if not len(part):
                            break
                        d = metric.block(metric.pack(batch.column("coord").take(pa.array(part))), q).min(axis=1)
                        top = np.lexsort((ids[part], -d))[0]
                        if s not in best or (-d[top], ids[part][top]) < (-best[s][0], best[s][1]):
                            best[s] = d[top], ids[part][top]
                        if remember:
                            done.append((np.full(len(part), s), ids[part], d))
                if done:
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c), t) for c, t in zip(zip(*done), (pa.int32(), pa.int64(), pa.float64()))], names=["shard", "id", "near"])
            if best and not remember:
                yield pa.RecordBatch.from_arrays([pa.array(list(best), pa.int32()), pa.array([i for _, i in best.values()], pa.int64()), pa.array([d for d, _ in best.values()], pa.float64())], names=["shard", "id", "near"])

        t = ps.df.select("id", "shard", "coord").mapInArrow(run, "shard int, id bigint, near double").toArrow()
        sent.destroy()
        shard, ids, d = (t[c].to_numpy() for c in ("shard", "id", "near"))
        if remember and rank == 2:
            by = np.argsort(ids, kind="stable")
            known, near = ids[by], d[by]
            # picks are asked for too, and never compared
            known = np.concatenate((known, np.array([i[0] for i in picks.values()], np.int64)))
            near = np.concatenate((near, np.zeros(len(picks))))
            by = np.argsort(known, kind="stable")
            known, near = known[by], near[by]
        elif remember:
            near[np.searchsorted(known, ids)] = d
        fresh = []
        for s in open_[:]:
            at = np.flatnonzero(shard == s)
            if not len(at):
                open_.remove(s)
                continue
            top = at[np.lexsort((ids[at], -d[at]))[0]]
            picks[s].append(int(ids[top]))
            fresh.append(int(ids[top]))
            rows.append((s, rank, int(ids[top]), number(d[top])))
        if fresh:
            fetch(fresh)
    return spark.createDataFrame([(*r, coords[r[2]]) for r in rows], f"shard int, rank int, id bigint, ins {_number(ps)}, coord {ps.coord_type}")


def merge_coreset(ps: PointSet, coreset: DataFrame, k: int) -> DataFrame:
    """(rank, id, ins, coord): traversal of the union of the shards' picks in one executor task (m*k rows)."""
    metric = ps.metric
    return group_arrow(
        coreset.select("id", "coord", F.lit(0).alias("all")), ["all"], lambda t: traverse(t, metric, k), f"rank int, id bigint, ins {_number(ps)}, coord {ps.coord_type}"
    )


#: Bytes of picks that one merging task takes before the merge goes in levels.
MERGE_BYTES = 512 << 20


def default_fan_in(ps: PointSet, k: int) -> int:
    """Shards whose picks fit one merging task."""
    return max(2, MERGE_BYTES // (k * row_bytes(ps.df)))


def _levels(ps: PointSet, coreset: DataFrame, k: int, fan_in: int | None) -> list[DataFrame]:
    """The shards' coreset and, while there are more than fan_in groups, the picks of groups of fan_in groups."""
    metric, out, shards = ps.metric, [coreset], ps.m
    fan_in = fan_in or default_fan_in(ps, k)
    if fan_in < 2:
        raise ValueError("fan_in must be at least 2")

    def run(table: pa.Table) -> dict:
        picks = traverse(table, metric, k)
        return picks | {"shard": [table["shard"][0].as_py()] * len(picks["rank"])}

    while shards > fan_in:
        shards = -(-shards // fan_in)
        grouped = out[-1].select(F.floor(F.col("shard") / F.lit(fan_in)).cast("int").alias("shard"), "id", "coord")
        out.append(stored(group_arrow(grouped, ["shard"], run, f"shard int, rank int, id bigint, ins {_number(ps)}, coord {ps.coord_type}"), "level"))
    return out


def tree_merge(ps: PointSet, coreset: DataFrame, k: int, fan_in: int = 64) -> tuple[DataFrame, int]:
    """Merge in levels of `fan_in` shards when m*k rows are too many for one task; each level adds
    twice the optimum to the covering radius.  Returns the merged picks and the number of levels."""
    levels = _levels(ps, coreset, k, fan_in)
    return merge_coreset(ps, levels[-1], k), len(levels) + 1


@dataclass
class Start:
    """A constant-factor answer: picks [(id, coord)], its value r, where it came from (-1: merged).

    With two levels of traversals (shards, merge) r is within 4, 4 and 9 of the optimum of diversity,
    center and supplier; with L levels within 2 L, 2 L and 4 L + 1, as a point is moved once more at
    each level by at most the value of that level.
    """

    picks: list[tuple]
    r: float
    source: int
    coreset_rows: int
    levels: int = 2

    @property
    def factor(self) -> int:
        return 2 * self.levels


def _rows(df: DataFrame) -> list[tuple]:
    return [(r["id"], r["coord"]) for r in df.orderBy("rank").collect()]


def shard_values(coreset: DataFrame, k: int) -> DataFrame:
    """(shard, r): closest pair of each shard's picks; only shards with exactly k picks count."""
    return coreset.groupBy("shard").agg(F.count(F.lit(1)).alias("n"), F.min(F.when(F.col("rank") > 1, F.col("ins"))).alias("r")).where(F.col("n") == k).select("shard", "r")


def diversity_two_round(ps: PointSet, k: int, fan_in: int | None = None) -> Start:
    """4-approximation: the best of the merged picks and every full shard's picks (and group's, in a tree merge)."""
    if not 2 <= k <= ps.n:
        raise ValueError("diversity needs 2 <= k <= n")
    levels = _levels(ps, stored(shard_coreset(ps, k), "coreset"), k, fan_in)
    merged = stored(merge_coreset(ps, levels[-1], k), "merged")
    best, source, of = merged.where("rank > 1").agg(F.min("ins")).first()[0], -1, merged
    for level in levels:
        top = shard_values(level, k).agg(F.max_by(F.struct("shard", "r"), F.struct("r", -F.col("shard")))).first()[0]
        if top is not None and top["r"] > best:
            best, source, of = top["r"], top["shard"], level.where(F.col("shard") == top["shard"])
    return Start(_rows(of), best, source, levels[0].count(), len(levels) + 1)


def diversity_coreset6(ps: PointSet, k: int) -> Start:
    """The earlier two-round answer (factor 6): the merged picks only."""
    coreset = stored(shard_coreset(ps, k), "coreset")
    merged = stored(merge_coreset(ps, coreset, k), "merged")
    return Start(_rows(merged), merged.where("rank > 1").agg(F.min("ins")).first()[0], -1, coreset.count())


def kcenter_two_round(ps: PointSet, k: int, fan_in: int | None = None) -> Start:
    """4-approximation (also the best earlier distributed answer): merged picks, covering radius."""
    levels = _levels(ps, stored(shard_coreset(ps, k), "coreset"), k, fan_in)
    picks = _rows(merge_coreset(ps, levels[-1], k))
    return Start(picks, radius(ps, picks)[0], -1, levels[0].count(), len(levels) + 1)


@dataclass
class SupplierStart(Start):
    r_customers: float = 0
    r_suppliers: float = 0
    suppliers: list[tuple] = field(default_factory=list)

    @property
    def factor(self) -> int:
        return 4 * self.levels + 1


def ksupplier_start(customers: PointSet, suppliers: PointSet, k: int, fan_in: int | None = None) -> SupplierStart:
    """9-approximation: merged customer picks Q and their nearest suppliers.

    The distance from Q to all suppliers is, per pick, a minimum over supplier shards, and only
    then a maximum over picks.
    """
    base = kcenter_two_round(customers, k, fan_in)
    near = nearest_of(suppliers, base.picks)
    r_s = max(d for _, _, d, _ in near)
    own: dict[int, tuple] = {}
    for _, sid, _, coord in near:
        own.setdefault(sid, (sid, coord))
    return SupplierStart(base.picks, base.r + r_s, -1, base.coreset_rows, base.levels, base.r, r_s, [own[i] for i in sorted(own)])


def start_value(picks: list[tuple], ps: PointSet) -> float:
    return closest_pair(ps.metric, picks, ps.coord_type)


def as_frame(ps: PointSet, picks: list[tuple]) -> DataFrame:
    return ps.df.sparkSession.createDataFrame([(i + 1, p, c) for i, (p, c) in enumerate(picks)], f"rank int, id bigint, coord {ps.coord_type}")


