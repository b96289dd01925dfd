"""Size checks: what may be broadcast, and which joins are refused."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farspread.plans.arrow import stored

#: Bytes of one broadcast block; a larger set is sent in several passes.
BLOCK_BYTES = 64 << 20
#: Largest pair count of a theta join that may run as a nested loop.
PAIR_LIMIT = 2_000_000_000


def row_bytes(df: DataFrame) -> int:
    """A rough width of a packed (id, coord) row."""
    kind = dict(df.dtypes)["coord"]
    if kind in ("bigint", "double"):
        return 16
    first = df.select("coord").limit(64).toArrow()["coord"]
    return 16 + first.nbytes // max(1, len(first))


def blocks(df: DataFrame, rows: int, limit: int = BLOCK_BYTES, extra: list[str] | None = None) -> tuple[int, Iterator[pa.Table]]:
    """How many blocks of bounded size (id, coord) rows are cut into, and the blocks, each fetched when it is asked for.

    extra: numbers that go with the rows."""
    few = df.select("id", "coord", *(extra or []))
    n = max(1, -(-rows * (row_bytes(df) + 8 * len(extra or [])) // limit)) if rows else 1
    if n == 1:
        return 1, iter([few.toArrow()])
    few = stored(few, "blocks")
    return n, (few.where(F.pmod(F.xxhash64("id"), F.lit(n)) == k).toArrow() for k in range(n))


def check_pairs(left: int, right: int, what: str) -> None:
    if left * right > PAIR_LIMIT:
        raise ValueError(f"{what}: {left} x {right} pairs exceed {PAIR_LIMIT}; use the band join or the block kernels")
