"""Joins that Spark would run as nested loops, rewritten as equi-joins on buckets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def interval_join(points: DataFrame, at: str, intervals: DataFrame, start: str, stop: str, width: int) -> DataFrame:
    """Pairs of a point and an interval with start <= at < stop, all three BIGINT.

    Intervals are listed in every bucket of `width` that they touch (choose it near their usual length),
    points in one; the bucket is the join key, so crowded buckets can be split at run time, and the
    bounds remain as a residual condition.  Empty or null intervals and null points match nothing.
    """
    bucket = lambda c: F.floor(c / F.lit(width)).cast("bigint")
    spread = intervals.where(F.col(start) < F.col(stop)).withColumn("__bucket", F.explode(F.sequence(bucket(F.col(start)), bucket(F.col(stop) - 1))))
    return points.withColumn("__bucket", bucket(F.col(at))).join(spread, "__bucket").where((F.col(start) <= F.col(at)) & (F.col(at) < F.col(stop))).drop("__bucket")


def nearest_on_line(points: DataFrame, places: DataFrame, rows_each: int = 1 << 18) -> DataFrame:
    """points (id, x) with the nearest places (sx, sid) below and above: (id, x, below, above), each a struct or null.

    Only distinct x are searched, so a value that very many points share is one row.  The line is cut into
    cells of equal width, about `rows_each` rows if values spread evenly; both neighbours in a cell come
    from window functions, and across cells from the borders: one row for each cell that is not empty, a
    small and known share of the rows.  All frames grow from one end, so a cell costs its sort.
    """
    from pyspark.sql import Window

    xs = points.select("x").distinct()
    span = xs.agg(F.min("x").alias("a"), F.max("x").alias("z"), F.count(F.lit(1)).alias("n")).first()
    width = max(1, ((span["z"] or 0) - (span["a"] or 0)) * rows_each // max(span["n"], 1))
    cell = lambda x: F.floor(F.col(x) / F.lit(width)).cast("bigint")
    ends = places.groupBy(cell("sx").alias("cell")).agg(F.max(F.struct("sx", "sid")).alias("last"), F.min(F.struct("sx", "sid")).alias("first"))
    cells = ends.select("cell").union(xs.select(cell("x").alias("cell")).distinct()).distinct().join(ends, "cell", "left")
    earlier = lambda order: Window.orderBy(order).rowsBetween(Window.unboundedPreceding, -1)
    borders = cells.select("cell", F.last("last", True).over(earlier(F.col("cell"))).alias("before"), F.last("first", True).over(earlier(F.col("cell").desc())).alias("after"))
    rows = xs.select(cell("x").alias("cell"), "x", F.lit(None).cast("struct<sx:bigint,sid:bigint>").alias("s")).union(places.select(cell("sx").alias("cell"), "sx", F.struct("sx", "sid")))
    upto = lambda order: Window.partitionBy("cell").orderBy(order).rangeBetween(Window.unboundedPreceding, 0)
    near = rows.select("cell", "x", "s", F.max("s").over(upto(F.col("x"))).alias("below"), F.min("s").over(upto(F.col("x").desc())).alias("above")).where("s is null")
    near = near.join(borders, "cell", "left").select("x", F.coalesce("below", "before").alias("below"), F.coalesce("above", "after").alias("above"))
    return points.join(near, "x").select("id", "x", "below", "above")
