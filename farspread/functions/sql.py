"""SQL surface: distances as SQL expressions, farthest-first as a table function."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from farspread.functions.metrics import METRICS
from farspread.operators.farthest import farthest_first_np


#: Distances as SQL text: the same expressions as the metrics' Column forms, so they run inside the JVM.
DISTANCES = {
    "l1": ("ARRAY<BIGINT>", "BIGINT", "aggregate(zip_with(a, b, (x, y) -> abs(x - y)), 0L, (s, v) -> s + v)"),
    "linf": ("ARRAY<BIGINT>", "BIGINT", "array_max(zip_with(a, b, (x, y) -> abs(x - y)))"),
    "hamming": ("ARRAY<BIGINT>", "BIGINT", "CAST(size(filter(zip_with(a, b, (x, y) -> x <> y), v -> v)) AS BIGINT)"),
    "l2": ("ARRAY<DOUBLE>", "DOUBLE", "sqrt(aggregate(zip_with(a, b, (x, y) -> (x - y) * (x - y)), 0.0D, (s, v) -> s + v))"),
    "angular": ("ARRAY<DOUBLE>", "DOUBLE", "acos(greatest(-1.0D, least(1.0D, aggregate(zip_with(a, b, (x, y) -> x * y), 0.0D, (s, v) -> s + v))))"),
    "jaccard": ("ARRAY<BIGINT>", "DOUBLE", "IF(size(array_union(a, b)) = 0, 0.0D, 1.0D - size(array_intersect(a, b)) / size(array_union(a, b)))"),
}


class FarthestFirst:
    """fs_farthest_first(TABLE(SELECT shard, id, coord …) PARTITION BY (shard), k): picks of each partition on a line."""

    def __init__(self) -> None:
        self.shard, self.ids, self.coords, self.k = None, [], [], 0

    def eval(self, row, k: int) -> None:
        self.shard, self.k = row["shard"], k
        self.ids.append(row["id"])
        self.coords.append(row["coord"])

    def terminate(self) -> Iterator[tuple]:
        if self.ids:
            ids = np.array(self.ids, np.int64)
            at, gained, _ = farthest_first_np(np.array(self.coords, np.int64).reshape(-1, 1), ids, self.k, METRICS["abs1d"])
            for rank, (p, g) in enumerate(zip(at, gained), 1):
                yield int(self.shard), rank, int(ids[p]), int(g)


def register(spark: SparkSession) -> None:
    """Make fs_l1, fs_linf, fs_hamming, fs_l2, fs_angular, fs_jaccard and fs_farthest_first known to SQL."""
    for name, (kind, result, body) in DISTANCES.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION fs_{name}(a {kind}, b {kind}) RETURNS {result} RETURN {body}")
    spark.udtf.register("fs_farthest_first", udtf(FarthestFirst, returnType="shard int, rank int, id bigint, ins bigint"))
