"""Bounded, reproducible samples of labelled documents for the trained operators."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from farspread.llm.frames import map_batches, pick, stored


def fold(column: str, folds: int):
    """crc32 of the id as text, modulo the number of folds; null ids fall into fold 0."""
    return F.coalesce(F.pmod(F.crc32(F.col(column).cast("string")), F.lit(folds)), F.lit(0)).cast("int")


def sample_ids(labels: DataFrame, label: str, per_class: int, classes: int = 2000) -> dict[int, object]:
    """doc_id -> label of at most `per_class` rows of each class, lowest hash of the id first.

    Ids with more than one label are left out.  Each class gets a hash below which about `per_class`
    of its ids lie, so only these reach the driver, and no task sees a class as a whole; should a class
    have fewer below it (eight standard deviations off), its sample is that much smaller.  More than
    `classes` classes are an error.
    """
    one = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull()).groupBy("doc_id").agg(F.min(label).alias("y"), F.max(label).alias("z")).where("y = z")
    one = stored(labels.sparkSession, one.select("y", "doc_id", F.xxhash64("doc_id").alias("h")), "labelled")
    sizes = one.groupBy("y").count().limit(classes + 1).collect()
    if len(sizes) > classes:
        raise ValueError(f"more than {classes} classes")
    if not sizes:
        return {}
    want = per_class + 8 * int(per_class**0.5) + 64
    cuts = [(r["y"], -(1 << 63) + ((1 << 64) * want) // r["count"] if r["count"] > want else (1 << 63) - 1) for r in sizes]
    # at most `classes` rows
    table = one.sparkSession.createDataFrame(cuts, T.StructType([one.schema["y"], T.StructField("cut", T.LongType())]))
    few = one.join(F.broadcast(table), "y").where(F.col("h") <= F.col("cut")).select("y", "h", "doc_id").collect()
    taken: dict[object, list[tuple]] = {}
    for r in sorted(few, key=lambda r: (r["h"], r["doc_id"])):
        own = taken.setdefault(r["y"], [])
        if len(own) < per_class:
            own.append(r["doc_id"])
    return {i: y for y, own in taken.items() for i in own}


def texts_of(docs: DataFrame, ids: dict[int, object], max_bytes: int) -> dict[int, str]:
    """Whole texts of the sampled ids; documents of more than max_bytes don't take part in training."""
    wanted = docs.sparkSession.sparkContext.broadcast(frozenset(ids))

    def run(batch: pa.RecordBatch):
        keep = [i for i, x in enumerate(batch.column("doc_id").to_pylist()) if x in wanted.value]
        if keep:
            at = pa.array(keep)
            yield {"doc_id": batch.column("doc_id").take(at), "text": batch.column("text").take(at)}

    small = pick(docs, "doc_id", "text").where(F.octet_length("text") <= max_bytes)
    rows = map_batches(small, run, "doc_id bigint, text string").collect()
    return {r["doc_id"]: r["text"] for r in sorted(rows, key=lambda r: (r["doc_id"], r["text"]))}
