"""PointSet: ids, logical machines (shards) and coordinates of a finite metric space."""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from farspread.functions.hashing import hash_col
from farspread.functions.metrics import Metric, check_metric
from farspread.plans.arrow import stored


@dataclass
class PointSet:
    """df has (id BIGINT, shard INT, coord); shards are logical and survive retries and re-planning."""

    df: DataFrame
    metric: Metric
    m: int
    _n: int | None = field(default=None, repr=False)
    _largest: int | None = field(default=None, repr=False)

    @property
    def n(self) -> int:
        if self._n is None:
            self._n = self.df.count()
        return self._n

    @property
    def largest_shard(self) -> int:
        """Rows of the largest shard."""
        if self._largest is None:
            self._largest = self.df.groupBy("shard").count().agg(F.max("count")).first()[0] or 0
        return self._largest

    @property
    def coord_type(self) -> str:
        return dict(self.df.dtypes)["coord"]

    def stored(self) -> "PointSet":
        return PointSet(stored(self.df), self.metric, self.m, self._n, self._largest)


def default_shards(n: int, k: int) -> int:
    """Memory per machine, n/m + m*k, is least near sqrt(n/k)."""
    return max(2, round(math.sqrt(n / max(k, 1))))


def sharded(df: DataFrame, metric: str | Metric, k: int, seed: int = 42, row_bytes: int = 64, shard_bytes: int = 1 << 30, null_policy: str = "error") -> PointSet:
    """A stored point set with the number of shards that n and k ask for, and none above `shard_bytes`."""
    first = stored(point_set(df, metric, 1, null_policy=null_policy).df.select("id", "coord"))
    n = first.count()
    ps = point_set(first, metric, max(default_shards(n, k), -(-n * row_bytes // shard_bytes)), "hash", "drop", seed).stored()
    ps._n = n
    return ps


def point_set(df: DataFrame, metric: str | Metric, m: int = 4, shard: str | Column = "hash", null_policy: str = "error", seed: int = 42) -> PointSet:
    """From rows with id and coord.  shard: "hash", "mod" (id modulo m) or a Column."""
    metric = check_metric(metric)
    if null_policy == "drop":
        df = df.where(F.col("id").isNotNull() & F.col("coord").isNotNull())
    elif null_policy == "error":
        bad = F.col("id").isNull() | F.col("coord").isNull()
        df = df.where(~bad | F.raise_error(F.lit("null id or coordinate")).isNull())
    else:
        raise ValueError("null_policy is error or drop")
    by = shard if isinstance(shard, Column) else (F.pmod("id", F.lit(m)) if shard == "mod" else hash_col(F.col("id"), seed) % F.lit(m))
    return PointSet(df.select("id", by.cast("int").alias("shard"), "coord"), metric, m)
