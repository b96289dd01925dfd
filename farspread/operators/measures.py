"""Radii, diversity, validity of sets, assignment and certified ratios."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import _parse_datatype_string

from farspread.functions.metrics import Metric
from farspread.operators.points import PointSet
from farspread.plans.arrow import PACK_BYTES, map_arrow


def packed(metric: Metric, picks: list[tuple], coord_type: str):
    """Coordinates of a few (id, coord) picks in kernel form."""
    kind = to_arrow_type(_parse_datatype_string(f"c {coord_type}").fields[0].dataType)
    return metric.pack(pa.array([c for _, c in picks], kind))


def closest_pair(metric: Metric, picks: list[tuple], coord_type: str) -> float:
    """Diversity of a small set."""
    if len(picks) < 2:
        return float("inf")
    x = packed(metric, picks, coord_type)
    d = metric.block(x, x).astype(float)
    np.fill_diagonal(d, np.inf)
    v = d.min()
    return int(v) if metric.integer else float(v)


def closest_pair_agg(name: str):
    """Grouped aggregate of the coordinates of a few points a group: the distance of the closest pair, null for one point."""
    from pyspark.sql.functions import pandas_udf

    from farspread.functions.metrics import check_metric

    metric = check_metric(name)

    def run(coords: pd.Series):
        if len(coords) < 2:
            return None
        x = metric.pack(pa.array([c.tolist() if hasattr(c, "tolist") else c for c in coords]))
        d = metric.block(x, x).astype(float)
        np.fill_diagonal(d, np.inf)
        return int(d.min()) if metric.integer else float(d.min())

    kind = "bigint" if metric.integer else "double"
    run.__annotations__ = {"coords": pd.Series, "return": int if metric.integer else float}
    return pandas_udf(run, kind)


def assignment(ps: PointSet, picks: list[tuple]) -> DataFrame:
    """(id, center_id, dist): nearest pick of every point, ties to the smaller pick id.

    Picks are few (at most the k asked for) and travel as a broadcast.
    """
    picks = sorted(picks)
    metric, ids = ps.metric, np.array([i for i, _ in picks], np.int64)
    sent = ps.df.sparkSession.sparkContext.broadcast(packed(metric, picks, ps.coord_type))

    def run(batch: pa.RecordBatch) -> dict:
        d = metric.block(metric.pack(batch.column("coord")), sent.value)
        at = d.argmin(axis=1)
        return {"id": batch.column("id"), "center_id": ids[at], "dist": d[np.arange(len(at)), at]}

    return map_arrow(ps.df.select("id", "coord"), run, f"id bigint, center_id bigint, dist {'bigint' if metric.integer else 'double'}", PACK_BYTES)


def radius(ps: PointSet, picks: list[tuple]) -> tuple[float, int, int]:
    """(largest distance of a point to the picks, that point, its nearest pick)."""
    row = assignment(ps, picks).agg(F.max_by(F.struct("dist", "id", "center_id"), F.struct("dist", -F.col("id"))).alias("t")).first()["t"]
    return row["dist"], row["id"], row["center_id"]


def nearest_of(ps: PointSet, queries: list[tuple]) -> list[tuple]:
    """For each query (id, coord): (query id, nearest point, distance, its coordinate).

    Every batch reports its best point per query; min_by over batches combines them, so the
    combination is a minimum over the parts for each query.
    """
    metric = ps.metric
    ids = np.array([i for i, _ in queries], np.int64)
    sent = ps.df.sparkSession.sparkContext.broadcast(packed(metric, queries, ps.coord_type))

    def run(batch: pa.RecordBatch) -> dict:
        own = batch.column("id").to_numpy()
        d = metric.block(metric.pack(batch.column("coord")), sent.value)
        order = np.argsort(own, kind="stable")
        at = order[d[order].argmin(axis=0)]
        return {"q": ids, "id": own[at], "dist": d[at, np.arange(len(ids))], "coord": batch.column("coord").take(pa.array(at))}

    kind = "bigint" if metric.integer else "double"
    part = map_arrow(ps.df.select("id", "coord"), run, f"q bigint, id bigint, dist {kind}, coord {ps.coord_type}", PACK_BYTES)
    rows = part.groupBy("q").agg(F.min_by(F.struct("id", "dist", "coord"), F.struct("dist", "id")).alias("t")).collect()
    best = {r["q"]: r["t"] for r in rows}
    return [(i, best[i]["id"], best[i]["dist"], best[i]["coord"]) for i, _ in queries]


def independence_violations(metric: Metric, picks: list[tuple], coord_type: str, tau: float) -> int:
    """Pairs of picks at distance <= tau."""
    x = packed(metric, picks, coord_type)
    return int(np.triu(metric.within(x, x, tau), 1).sum()) if len(picks) > 1 else 0


def uncovered(ps: PointSet, picks: list[tuple], tau: float) -> int:
    """Points farther than tau from every pick: zero for a maximal independent set."""
    return assignment(ps, picks).where(F.col("dist") > F.lit(ps.metric.limit(tau))).count() if picks else ps.n


def is_k_bounded(ps: PointSet, picks: list[tuple], tau: float, k: int) -> bool:
    """Independent, and of size k or maximal with at most k members."""
    if len(picks) > k or independence_violations(ps.metric, picks, ps.coord_type, tau):
        return False
    return len(picks) == k or uncovered(ps, picks, tau) == 0


def edge_count(ps: PointSet, tau: float) -> int:
    """Edges of the threshold graph; test and report use only."""
    from farspread.operators.tgraph import exact_degrees

    return int((exact_degrees(ps, tau).agg(F.sum("degree")).first()[0] or 0) // 2)
