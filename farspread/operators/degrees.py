"""Approximate vertex degrees of a threshold graph.

A hashed vertex sample splits vertices by their sampled neighbours into heavy and light.  Heavy
ones get the sampled count times 1/p; light ones are counted exactly, unless they are so many that
an independent set of size k can be taken from a bounded number of them.  Early results are
checked before they are trusted; if they fall short, what was found is struck and the caller goes
on, so errors of chance cost time and never correctness.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from farspread.functions.hashing import P, hash_col
from farspread.functions.metrics import Metric
from farspread.operators.ledger import Ledger
from farspread.operators.points import PointSet
from farspread.operators.tgraph import attach_counts, count_near, exact_degrees, greedy_mis_np, neighbours_of
from farspread.plans.arrow import group_arrow, stored_with

#: delta of the two profiles: what the proofs need at a precision of 1/6, and what small data can use.
PROFILES = {"theory": 432.0, "practical": 2.0}


def delta_of(delta: float | str, deg_eps: float = 1 / 6) -> float:
    """A number, or a profile: theory is what the proofs need for estimates within 1 +- deg_eps."""
    if delta == "theory":
        return max(12.0, 18.0, 12.0 / deg_eps**2)
    return PROFILES[delta] if isinstance(delta, str) else float(delta)


_SAMPLE_J, _LIGHT_J = 0, 999_983


def light_cut(delta: float, n0: int) -> int:
    """Sampled neighbours from which on a vertex is heavy."""
    return math.ceil(delta * math.log(max(n0, 2)))


def vertex_sample(points: DataFrame, p_inv: int, seed: int, round_: int = 0) -> DataFrame:
    """Each vertex with probability 1/p_inv, decided by its id alone."""
    return points.where(hash_col(F.col("id"), seed, round_, _SAMPLE_J) < F.lit(P // p_inv))


def split_light_heavy(points: DataFrame, n: int, metric: Metric, coord_type: str, tau: float, cut: int, p_inv: int, seed: int, round_: int = 0, seen: list[int] | None = None) -> DataFrame:
    """(id, shard, coord, hits, is_light); n bounds the expected sample, which sets the number of passes."""
    hits = count_near(points, vertex_sample(points, p_inv, seed, round_), 2 * n // p_inv + 64, metric, coord_type, tau, seen=seen)
    return hits.withColumn("is_light", F.col("hits") < F.lit(cut))


@dataclass
class Degrees:
    """frame: (id, shard, coord, hits, is_light, pv), mass: expected size of a biased sample.  found: an independent set instead, with exact=True if it has k members."""

    frame: DataFrame | None
    mass: float = 0.0
    found: list[tuple] | None = None
    complete: bool = False
    branch: str = ""


def light_exit(split: DataFrame, n_light: int, limit: int, k: int, metric: Metric, coord_type: str, tau: float, seed: int, round_: int) -> list[tuple]:
    """Greedy independent set among a hashed fraction (about `limit`) of the light vertices, in one task."""
    share = max(1, min(P, int(P * (limit / n_light))))
    few = split.where("is_light").where(hash_col(F.col("id"), seed, round_, _LIGHT_J) < F.lit(share)).select("id", "coord", F.lit(0).alias("all"))

    def run(t: pa.Table) -> dict:
        ids = t["id"].to_numpy()
        at = greedy_mis_np(metric.pack(t["coord"]), ids, tau, metric, k)
        return {"rank": np.arange(1, len(at) + 1), "id": ids[at], "coord": t["coord"].combine_chunks().take(pa.array(at))}

    rows = group_arrow(few, ["all"], run, f"rank int, id bigint, coord {coord_type}").orderBy("rank").collect()
    return [(r["id"], r["coord"]) for r in rows]


def approx_degrees(
    points: DataFrame, n: int, metric: Metric, coord_type: str, tau: float, k: int, n0: int, delta: float = 2.0, p_inv: int = 4,
    seed: int = 42, round_: int = 0, mode: str = "sampled", ledger: Ledger | None = None, deg_eps: float = 1 / 6,
) -> Degrees:
    """Degrees of all vertices within 1 +- deg_eps (light ones exactly), or an independent set.

    mode exact counts every vertex.  n0 is the number of vertices at the start of the whole run.
    delta is a number or the name of a profile.  The points are never shuffled: samples and light
    vertices go to them, and counts come back to them, in blocks of bounded size.
    """
    ledger = ledger or Ledger()
    delta = delta_of(delta, deg_eps)
    if mode == "exact":
        frame = count_near(points, points, n, metric, coord_type, tau, "pv").select("id", "shard", "coord", F.lit(0).cast("bigint").alias("hits"), F.lit(True).alias("is_light"), "pv")
        out, seen = stored_with(frame, "degrees", mass=F.sum(inclusion_weight()), ends=F.sum("pv"))
        ledger.add("exact_degrees", round=round_, rows_in=n, rows_sent_total=n, rows_recv_max_shard=n, dist_evals=n * n, mpc_rounds=2, edges=(seen["ends"] or 0) // 2)
        return Degrees(out, seen["mass"] or 0.0)
    cut = light_cut(delta, n0)
    sent: list[int] = []
    heavy = (F.col("hits") * F.lit(p_inv)).cast("bigint")
    split, seen = stored_with(
        split_light_heavy(points, n, metric, coord_type, tau, cut, p_inv, seed, round_, sent).withColumn("pv", heavy), "split",
        n_light=F.sum(F.col("is_light").cast("bigint")), mass=F.sum(inclusion_weight()),
    )
    n_light = seen["n_light"] or 0
    sampled = sum(sent)
    ledger.add("split", round=round_, rows_in=n, rows_sent_total=sampled * p_inv, rows_recv_max_shard=sampled, dist_evals=n * sampled, mpc_rounds=1, light=n_light, heavy=n - n_light)
    limit = math.ceil(2 * delta * p_inv * k * math.log(max(n0, 2)))
    if n_light > limit:
        found = light_exit(split, n_light, limit, k, metric, coord_type, tau, seed, round_)
        branch = "light_exit" if len(found) >= k else "light_partial"
        ledger.add("light_exit", round=round_, rows_in=n_light, rows_sent_total=limit, mpc_rounds=2, branch=branch, picks=len(found))
        if found:
            return Degrees(None, 0.0, found[:k], len(found) >= k, branch)
    if n_light:
        frame = attach_counts(split.drop("pv"), neighbours_of(points, split.where("is_light"), n_light, metric, tau), n_light, "degree")
        pv = F.when(F.col("is_light"), F.col("degree").cast("bigint")).otherwise(heavy)
        out = _with_mass(frame.select("id", "shard", "coord", "hits", "is_light", pv.alias("pv")))
    else:
        # all are heavy: what was written has their degrees
        out = split.select("id", "shard", "coord", "hits", "is_light", "pv"), seen["mass"] or 0.0
    ledger.add("light_degrees", round=round_, rows_in=n, rows_sent_total=2 * n_light, rows_recv_max_shard=n_light, dist_evals=n * n_light, mpc_rounds=2)
    return Degrees(*out)


def inclusion_weight() -> Column:
    """Probability of a vertex to be in a biased sample: min(1, 1/(2 pv)), 1 for isolated vertices."""
    return F.when(F.col("pv") <= 0, 1.0).otherwise(1.0 / (2.0 * F.col("pv")))


def _with_mass(frame: DataFrame) -> tuple[DataFrame, float]:
    out, seen = stored_with(frame, "degrees", mass=F.sum(inclusion_weight()))
    return out, seen["mass"] or 0.0


def degrees_of(ps: PointSet, tau: float, k: int, **options) -> Degrees:
    return approx_degrees(ps.df, ps.n, ps.metric, ps.coord_type, tau, k, ps.n, **({"p_inv": ps.m} | options))


def degree_error(ps: PointSet, tau: float, degrees: DataFrame) -> DataFrame:
    """(n_light_wrong, worst relative error): approximate against exact degrees."""
    j = degrees.join(exact_degrees(ps, tau), "id")
    off = F.abs(F.col("pv") - F.col("degree"))
    return j.agg(
        F.sum((F.col("is_light") & (off != 0)).cast("bigint")).alias("n_light_wrong"),
        F.max(F.when(F.col("degree") > 0, off / F.col("degree")).otherwise(0.0)).alias("worst_error"),
    )


def light_heavy_bounds(ps: PointSet, tau: float, degrees: DataFrame, cut: int, p_inv: int) -> DataFrame:
    """(n_light, n_heavy, light_over, heavy_under): vertices beyond what a sample of 1/p_inv promises
    with high probability: light ones have fewer than 2 cut p_inv neighbours, heavy ones more than half of cut p_inv."""
    j = degrees.join(exact_degrees(ps, tau), "id")
    count = lambda c, n: F.sum(c.cast("bigint")).alias(n)
    light, d = F.col("is_light"), F.col("degree")
    return j.agg(count(light, "n_light"), count(~light, "n_heavy"), count(light & (d >= 2 * cut * p_inv), "light_over"), count(~light & (2 * d <= cut * p_inv), "heavy_under"))
