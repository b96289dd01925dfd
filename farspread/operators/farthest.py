"""Farthest-first traversal: locally in numpy, globally as one pass per pick, and its check."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farspread.functions.hashing import hash_np
from farspread.functions.metrics import Metric
from farspread.operators.points import PointSet
from farspread.plans.arrow import stored


def farthest_first_np(packed, ids: np.ndarray, k: int, metric: Metric, start: str | int = "min_id", seed: int = 42) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(positions, insertion distances, final distance of every point to the picks).

    start: min_id, hash (least hash of the id) or a given id.  Ties go to the smaller id.  The
    first insertion distance is -1.  O(k n) distances, O(n) state.
    """
    n = len(ids)
    if n == 0:
        z = np.zeros(0, np.int64)
        return z, z, z
    order = np.argsort(ids, kind="stable")
    if start == "min_id":
        first = order[0]
    elif start == "hash":
        first = order[int(np.argmin(hash_np(ids[order], seed)))]
    else:
        first = int(np.flatnonzero(ids == start)[0])
    picks, gained = [int(first)], [-1]
    near = metric.block(packed, metric.take(packed, [first]))[:, 0]
    for _ in range(min(k, n) - 1):
        rest = near[order].astype(np.float64) if near.dtype.kind == "f" else near[order].copy()
        rest[np.isin(order, picks)] = -1
        p = int(order[int(np.argmax(rest))])
        gained.append(near[p])
        picks.append(p)
        near = np.minimum(near, metric.block(packed, metric.take(packed, [p]))[:, 0])
    return np.array(picks), np.array(gained), near


def farthest_first_df(ps: PointSet, k: int) -> DataFrame:
    """Exact global traversal (rank, id, ins): one pass over the table for each pick.

    Every pass keeps the running distance to the picks; the next pick is a max_by aggregate that
    combines map-side.  Passes are written to the shared folder, so lineage stays short.
    """
    spark, dist = ps.df.sparkSession, ps.metric.column
    state = ps.df.select("id", "coord")
    first = state.orderBy("id").limit(1).collect()
    if not first:
        raise ValueError("no points")
    out = [(1, first[0]["id"], None)]
    pick = first[0]["coord"]
    kind = ps.coord_type
    near = "near"
    state = state.withColumn(near, dist(F.col("coord"), _literal(pick, kind)))
    for rank in range(2, min(k, ps.n) + 1):
        if rank % 8 == 0:
            state = stored(state, "running")
        top = state.where(~F.col("id").isin([r[1] for r in out])).agg(F.max_by(F.struct("id", "coord", near), F.struct(F.col(near), -F.col("id"))).alias("p")).first()["p"]
        out.append((rank, top["id"], top[near]))
        state = state.withColumn(near, F.least(F.col(near), dist(F.col("coord"), _literal(top["coord"], kind))))
    number = "bigint" if ps.metric.integer else "double"
    return spark.createDataFrame([(r, i, -1 if d is None else d) for r, i, d in out] if ps.metric.integer else [(r, i, -1.0 if d is None else float(d)) for r, i, d in out], f"rank int, id bigint, ins {number}")


def _literal(value, kind: str):
    if isinstance(value, (list, tuple)):
        return F.array(*[F.lit(v) for v in value]).cast(kind)
    return F.lit(value).cast(kind)


def picks_frame(spark, rows: list[tuple], kind: str) -> DataFrame:
    """(rank, id, coord) of a few picks as a DataFrame."""
    return spark.createDataFrame(rows, f"rank int, id bigint, coord {kind}")


def anti_cover(ps: PointSet, picks: DataFrame) -> DataFrame:
    """(r, n_far_apart_violations, n_cover_violations): the two properties of a traversal of k picks."""
    dist = ps.metric.column
    p = picks.select(F.col("id").alias("p"), F.col("coord").alias("x"))
    q = picks.select(F.col("id").alias("q"), F.col("coord").alias("y"))
    pairs = p.join(F.broadcast(q), F.col("p") != F.col("q")).groupBy("p").agg(F.min(dist(F.col("x"), F.col("y"))).alias("apart"))
    r = pairs.agg(F.min("apart").alias("r"))
    cover = ps.df.join(F.broadcast(p)).groupBy("id").agg(F.min(dist(F.col("coord"), F.col("x"))).alias("near"))
    return (
        r.join(cover.join(F.broadcast(r)).agg(F.sum((F.col("near") > F.col("r")).cast("bigint")).alias("n_cover_violations")))
        .join(pairs.join(F.broadcast(r)).agg(F.sum((F.col("apart") < F.col("r")).cast("bigint")).alias("n_apart_violations")))
        .select("r", "n_apart_violations", "n_cover_violations")
    )


def traverse(table: pa.Table, metric: Metric, k: int, start: str | int = "min_id") -> dict:
    """Farthest-first over the rows of an Arrow table (id, coord)."""
    ids = table["id"].to_numpy()
    picks, gained, _ = farthest_first_np(metric.pack(table["coord"]), ids, k, metric, start)
    at = pa.array(picks)
    return {"rank": np.arange(1, len(picks) + 1), "id": ids[picks], "ins": gained, "coord": table["coord"].combine_chunks().take(at) if len(picks) else table["coord"].combine_chunks().slice(0, 0)}
