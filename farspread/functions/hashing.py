"""Reproducible coin flips: one arithmetic hash, the same in Spark SQL, numpy and other engines.

h0 mixes id, seed, round and sample number modulo the prime P; four quadratic steps follow.  All
products stay below 2**63, so ANSI arithmetic never overflows.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

# Fixed values.
P = 2147483647
STEPS = ((48271, 11), (69621, 101), (40692, 1009), (52774, 10007))
HIGH, SEED, ROUND, SAMPLE = 7919, 104729, 1299709, 15485863


def offset(seed: int, round_: int) -> int:
    return (seed * SEED + round_ * ROUND) % P


def hash_col(id_: Column, seed: int, round_: int = 0, j: Column | int = 0) -> Column:
    """Hash of a non-negative BIGINT id in [0, P)."""
    p = F.lit(P).cast("bigint")
    sample = (j if isinstance(j, Column) else F.lit(j)).cast("bigint")
    h = (id_ % p + (F.floor(id_ / p).cast("bigint") * F.lit(HIGH)) % p + F.lit(offset(seed, round_)) + (sample * F.lit(SAMPLE)) % p) % p
    # a fold and no nesting: written out, each step would repeat the ones before it two or three times
    steps = F.array(*[F.struct(F.lit(a).cast("bigint").alias("a"), F.lit(b).cast("bigint").alias("b")) for a, b in STEPS])
    return F.aggregate(steps, h.cast("bigint"), lambda h, s: ((h + s["a"]) * h + s["b"]) % p)


def hash_np(ids: np.ndarray, seed: int, round_: int = 0, j: int | np.ndarray = 0) -> np.ndarray:
    ids = np.asarray(ids, np.int64)
    h = (ids % P + (ids // P * HIGH) % P + offset(seed, round_) + (np.asarray(j, np.int64) * SAMPLE) % P) % P
    for a, b in STEPS:
        h = (h * h + a * h + b) % P
    return h


def hash_sql(id_: str, seed: int, round_: int = 0, j: str = "0") -> str:
    """The same hash as DuckDB SQL text."""
    h = f"(({id_}) % {P} + ((({id_}) // {P}) * {HIGH}) % {P} + {offset(seed, round_)} + (({j}) * {SAMPLE}) % {P}) % {P}"
    for a, b in STEPS:
        h = f"(SELECT (t.h * t.h + {a} * t.h + {b}) % {P} FROM (SELECT CAST({h} AS BIGINT) AS h) t)"
    return h
