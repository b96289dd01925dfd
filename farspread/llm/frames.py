"""Small DataFrame helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import ctypes.util
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from farspread.llm.textkit import mix64
from farspread.plans.arrow import stored as stored_frame

#: Bits of a membership filter: at least 4 MB, and never above 64 MB whatever the input.
LEAST_BITS, MOST_BITS = 1 << 25, 1 << 29
_BLOCK = 1 << 15


def give_back() -> None:
    """Return freed memory to the system: Python workers are reused, and what one keeps others lack."""
    pa.default_memory_pool().release_unused()
    if (libc := _libc()) is not None:
        libc.malloc_trim(0)


@lru_cache(maxsize=1)
def _libc():
    name = ctypes.util.find_library("c")
    libc = ctypes.CDLL(name) if name else None
    return libc if hasattr(libc, "malloc_trim") else None


def plan_bytes(frame: DataFrame) -> int:
    """The optimizer's size estimate of a frame, taken from file sizes without running a job."""
    return int(str(frame._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def buckets_for(frame: DataFrame, bytes_each: int, least: int = 12) -> int:
    """Number of hash buckets that keeps each of them near the stated size at any input size."""
    size = plan_bytes(frame)
    return int(max(least, min(size // bytes_each + 1, 1 << 22))) if size < 1 << 60 else least


def pick(docs: DataFrame, *names: str) -> DataFrame:
    """Only the named columns, so that further columns can't clash with working names."""
    return docs.select(*[docs[n] for n in names])


def text_digest(text: Column) -> Column:
    """Tells rows that share a doc_id apart by their texts."""
    return F.xxhash64(F.coalesce(text, F.lit("")))


def map_batches(frame: DataFrame, fn: Callable[[pa.RecordBatch], Iterator[dict]], schema: str) -> DataFrame:
    """mapInArrow over record batches; fn yields dicts of columns."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    arrow = to_arrow_schema(_parse_datatype_string(schema))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with np.errstate(over="ignore"):
            for batch in batches:
                if batch.num_rows:
                    for out in fn(batch):
                        yield pa.RecordBatch.from_arrays([_array(out[f.name], f.type) for f in arrow], schema=arrow)
                        del out
                    del batch
                    give_back()

    return frame.mapInArrow(run, schema)


def group_tables(frame: DataFrame, keys: list[str], fn: Callable[[pa.Table], dict], schema: str) -> DataFrame:
    """groupBy().applyInArrow with a dict of columns as the result of each group."""
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    arrow = to_arrow_schema(_parse_datatype_string(schema))

    def run(table: pa.Table) -> pa.Table:
        with np.errstate(over="ignore"):
            out = fn(table)
            done = pa.Table.from_arrays([_array(out[f.name], f.type) for f in arrow], schema=arrow)
            del out
            if table.nbytes > 1 << 20:
                give_back()
            return done

    return frame.groupBy(*keys).applyInArrow(run, schema)


def _array(x, kind: pa.DataType) -> pa.Array:
    if isinstance(x, (pa.Array, pa.ChunkedArray)):
        x = x.combine_chunks() if isinstance(x, pa.ChunkedArray) else x
        return x if x.type == kind else x.cast(kind)
    if isinstance(x, np.ndarray):
        return pa.array(x).cast(kind, safe=False) if x.dtype != object else pa.array(x, kind)
    return pa.array(x, kind)


def scatter(bucket: np.ndarray, columns: dict[str, np.ndarray]) -> dict[str, list]:
    """One row for each bucket, each column packed as bytes: few wide rows instead of many small ones."""
    order = np.argsort(bucket, kind="stable")
    b = bucket[order]
    cuts = np.flatnonzero(np.concatenate(([True], b[1:] != b[:-1]))) if len(b) else np.zeros(0, np.int64)
    ends = np.append(cuts[1:], len(b)) if len(cuts) else cuts
    out: dict[str, list] = {"bucket": b[cuts].astype(np.int32)}
    for name, x in columns.items():
        x = np.ascontiguousarray(x[order])
        out[name] = [x[a:z].tobytes() for a, z in zip(cuts, ends)]
    return out


def gather(table: pa.Table, dtypes: dict[str, np.dtype]) -> dict[str, np.ndarray]:
    """The inverse of scatter for the rows of one bucket."""
    return {n: np.frombuffer(b"".join(table[n].to_pylist()), dtype=t) for n, t in dtypes.items()}


def id_hash(ids: np.ndarray) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix64(ids.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(0x1234567))


def filter_bits(docs: DataFrame) -> int:
    """Filter size for the documents of a table: about 16 bits for 512 stored bytes, within fixed limits.

    Beyond some 10**8 documents the filter thins less; what it lets through is settled by the join after it.
    """
    want = min(plan_bytes(docs) // 32, MOST_BITS)
    return max(LEAST_BITS, 1 << max(want - 1, 1).bit_length())


def membership(frame: DataFrame, column: str, bits: int = LEAST_BITS) -> np.ndarray:
    """A Bloom filter of `bits` bits over a BIGINT column, merged block-wise on executors.

    It may pass keys that are not in the column and never drops one that is; it only thins what is
    shuffled next, exactness comes from the join that follows.
    """

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        have = np.zeros(bits // 8, np.uint8)
        with np.errstate(over="ignore"):
            for batch in batches:
                for at in _places(batch.column(0).fill_null(0).to_numpy(zero_copy_only=False), bits):
                    np.bitwise_or.at(have, at >> 3, (128 >> (at & 7)).astype(np.uint8))
        blocks = have.reshape(-1, _BLOCK // 8)
        used = np.flatnonzero(blocks.any(axis=1))
        for lo in range(0, len(used), 64):
            part = used[lo : lo + 64]
            yield pa.RecordBatch.from_arrays([pa.array(part.astype(np.int32)), pa.array([blocks[k].tobytes() for k in part], pa.binary())], names=["block", "bits"])

    def merge(table: pa.Table) -> dict:
        out = np.zeros(_BLOCK // 8, np.uint8)
        for x in table["bits"].to_pylist():
            out |= np.frombuffer(x, np.uint8)
        return {"block": table["block"][:1], "bits": [out.tobytes()]}

    rows = group_tables(frame.select(column).mapInArrow(fill, "block int, bits binary"), ["block"], merge, "block int, bits binary").collect()
    out = np.zeros((bits // _BLOCK, _BLOCK // 8), np.uint8)
    for r in rows:
        out[r["block"]] = np.frombuffer(r["bits"], np.uint8)
    return out.reshape(-1)


def _places(ids: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    h, mask = id_hash(ids), np.uint64(bits - 1)
    return (h & mask).astype(np.int64), ((h >> np.uint64(32)) & mask).astype(np.int64)


def passes(filter_bytes: np.ndarray, ids: np.ndarray) -> np.ndarray:
    ok = np.ones(len(ids), bool)
    for at in _places(ids, len(filter_bytes) * 8):
        ok &= (filter_bytes[at >> 3] >> (7 - (at & 7)).astype(np.uint8)) & 1 == 1
    return ok


def stored(spark: SparkSession, frame: DataFrame, name: str) -> DataFrame:
    """Write a frame to the shared folder and read it back: cuts lineage, survives lost executors."""
    return stored_frame(frame, name)


def components(spark: SparkSession, edges: DataFrame, a: str = "a", b: str = "b", rounds: int = 40) -> DataFrame:
    """Connected components of an undirected edge table: (node, comp), comp = smallest node.

    Each round points every node at its smallest neighbour (an aggregate that combines map-side, so
    a node with very many edges needs no group in memory), follows the pointers to their roots by
    doubling, and contracts the edges to the roots; few edges are left after the first round.
    Every table between rounds is written to the shared folder.
    """
    edges = stored(spark, edges.select(F.least(a, b).alias("u"), F.greatest(a, b).alias("v")).where("u <> v").distinct(), "edges")
    labels = None
    for _ in range(rounds):
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        roots = stored(spark, both.groupBy(F.col("u").alias("node")).agg(F.min("v").alias("near")).select("node", F.least("node", "near").alias("comp")), "roots")
        while True:
            jump = roots.select(F.col("node").alias("at"), F.col("comp").alias("next"))
            moved = stored(spark, roots.join(jump, roots["comp"] == jump["at"]).select("node", F.col("next").alias("comp"), (F.col("next") < F.col("comp")).alias("moved")), "roots")
            roots = moved.select("node", "comp")
            if not moved.where("moved").limit(1).count():
                break
        if labels is None:
            labels = roots
        else:
            up = roots.select(F.col("node").alias("at"), F.col("comp").alias("next"))
            labels = stored(spark, labels.join(up, labels["comp"] == up["at"], "left").select("node", F.coalesce("next", "comp").alias("comp")), "labels")
        at = roots.select(F.col("node").alias("at"), F.col("comp").alias("root"))
        left = edges.join(at, edges["u"] == at["at"]).select(F.col("root").alias("p"), "v")
        both_ends = left.join(at, left["v"] == at["at"]).select("p", F.col("root").alias("q")).where("p <> q")
        edges = stored(spark, both_ends.select(F.least("p", "q").alias("u"), F.greatest("p", "q").alias("v")).distinct(), "edges")
        if not edges.limit(1).count():
            return labels
    raise RuntimeError("components did not settle; raise rounds")
