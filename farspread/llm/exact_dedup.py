"""Exact deduplication by composable polynomial fingerprints.

A text's fingerprint is the value of its bytes as a polynomial modulo three 31-bit primes,
together with its length.  The bytes are cut into chunks that are hashed side by side (one
matrix product); chunk values are joined by shifting the left value by the length of the right
part, so pieces of a huge document may be hashed apart and combined in any grouping.  Rows with
equal fingerprints are then compared chunk by chunk: per fingerprint and chunk number the
smallest and largest chunk must agree, an aggregate that combines map-side and therefore never
brings a large group of copies into one task.  Should any chunk differ, that group is parted by
its full digest.

Edge cases: null text counts as empty (its own class of equal texts); texts are compared without
any change; rows that repeat a doc_id and its text are one
document and share its decision; a null doc_id ranks below every other; an empty
table gives an empty result; further input columns are ignored by `exact_classes` and kept by
`drop_exact_copies`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

from farspread.llm.frames import filter_bits, map_batches, membership, passes, pick, stored
from farspread.llm.textkit import slabs

#: Primes below 2**31 and one base for each.
PRIMES = (2147483647, 2147483629, 2147483587)
BASES = (1103515245, 1664525, 69069)
#: Bytes hashed in one matrix row: 255 * 2**31 * 4096 stays below 2**53, so doubles are exact.
CHUNK = 4096
#: Characters in one step of the streaming comparison.
COMPARE = 1 << 16


def _powers(n: int) -> np.ndarray:
    """(n, primes) table of base**(n-1-i)."""
    out = np.empty((n, len(PRIMES)), np.uint64)
    for k, (p, b) in enumerate(zip(PRIMES, BASES)):
        v = 1
        for i in range(n - 1, -1, -1):
            out[i, k] = v
            v = v * b % p
    return out


_TABLE = _powers(CHUNK).astype(np.float64)


def combine(left: tuple[int, ...], right: tuple[int, ...], right_len: int) -> tuple[int, ...]:
    """Fingerprint of a concatenation from the fingerprints of its parts and the right length."""
    return tuple((h * pow(b, right_len, p) + g) % p for h, g, p, b in zip(left, right, PRIMES, BASES))


def fingerprints(buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """(rows, primes) polynomial values of each row's bytes."""
    n = np.diff(offs)
    rows = len(n)
    out = np.zeros((rows, len(PRIMES)), np.uint64)
    chunks = -(-n // CHUNK)
    total = int(chunks.sum())
    if not total:
        return out
    row = np.repeat(np.arange(rows), chunks)
    nth = np.arange(total) - (np.cumsum(chunks) - chunks)[row]
    # the first chunk of a row is the short one: leading zeros leave a polynomial unchanged
    end = offs[1:][row] - (chunks[row] - 1 - nth) * CHUNK
    values = np.empty((total, len(PRIMES)), np.uint64)
    padded = np.concatenate((np.zeros(CHUNK, np.uint8), buf))
    for lo in range(0, total, 256):
        e = end[lo : lo + 256]
        block = padded[(e[:, None] + np.arange(CHUNK)[None, :])]
        short = np.maximum(offs[:-1][row[lo : lo + 256]] - (e - CHUNK), 0)
        for i in np.flatnonzero(short):
            block[i, : short[i]] = 0
        values[lo : lo + 256] = (block.astype(np.float64) @ _TABLE).astype(np.uint64)
    after = chunks[row] - 1 - nth
    most = int(after.max()) + 1
    first = np.flatnonzero(nth == 0)
    has = np.flatnonzero(chunks > 0)
    for k, (p, b) in enumerate(zip(PRIMES, BASES)):
        shift = np.empty(most, np.uint64)
        v, step = 1, pow(b, CHUNK, p)
        for i in range(most):
            shift[i] = v
            v = v * step % p
        part = (values[:, k] % np.uint64(p)) * shift[after] % np.uint64(p)
        out[has, k] = np.add.reduceat(part, first) % np.uint64(p)
    return out


def _fingerprinted(docs: DataFrame) -> DataFrame:
    def run(batch: pa.RecordBatch):
        for lo, hi, buf, offs in slabs(batch.column("text")):
            v = fingerprints(buf, offs)
            yield {
                "doc_id": batch.column("doc_id").slice(lo, hi - lo),
                "text_sha256": batch.column("text_sha256").slice(lo, hi - lo),
                "n_bytes": np.diff(offs),
                "f1": (v[:, 0] << np.uint64(31) | v[:, 1]).astype(np.int64),
                "f2": v[:, 2].astype(np.int64),
            }

    digested = pick(docs, "doc_id", "text").withColumn("text_sha256", F.sha2(F.coalesce("text", F.lit("")), 256))
    return map_batches(digested, run, "doc_id bigint, text_sha256 string, n_bytes bigint, f1 bigint, f2 bigint")


KEY = ["n_bytes", "f1", "f2"]


def exact_classes(docs: DataFrame) -> DataFrame:
    """One row per input row: doc_id, keep_id, group_size, kept, text_sha256, n_bytes."""
    spark = docs.sparkSession
    small = stored(spark, _fingerprinted(docs), "fingerprints")
    classes = stored(spark, small.groupBy(*KEY).agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size")), "classes")
    # Only rows whose fingerprint occurs more than once are compared.
    members = small.join(classes.where("group_size > 1").select(*KEY), KEY, "left_semi")
    shared = spark.sparkContext.broadcast(membership(members, "doc_id", filter_bits(docs)))

    def compare(batch: pa.RecordBatch):
        ids = batch.column("doc_id").fill_null(0).to_numpy(zero_copy_only=False)
        keep = np.flatnonzero(passes(shared.value, ids))
        if len(keep):
            text = batch.column("text").take(pa.array(keep)).fill_null("")
            for lo, hi, buf, offs in slabs(text):
                v = fingerprints(buf, offs)
                n = np.diff(offs)
                steps = np.maximum(-(-n // COMPARE), 1)
                row = np.repeat(np.arange(hi - lo), steps)
                nth = np.arange(len(row)) - (np.cumsum(steps) - steps)[row]
                raw = buf.tobytes()
                a = offs[:-1][row] + nth * COMPARE
                z = np.minimum(a + COMPARE, offs[1:][row])
                # copies within a batch meet here already
                seen, at = set(), []
                piece = [raw[x:y] for x, y in zip(a, z)]
                key = list(zip(n[row].tolist(), v[row, 0].tolist(), v[row, 1].tolist(), v[row, 2].tolist(), nth.tolist(), piece))
                for i, k in enumerate(key):
                    if k not in seen:
                        seen.add(k)
                        at.append(i)
                r = row[at]
                yield {
                    "n_bytes": n[r],
                    "f1": (v[r, 0] << np.uint64(31) | v[r, 1]).astype(np.int64),
                    "f2": v[r, 2].astype(np.int64),
                    "nth": nth[at].astype(np.int64),
                    "piece": [piece[i] for i in at],
                }

    pieces = map_batches(pick(docs, "doc_id", "text"), compare, "n_bytes bigint, f1 bigint, f2 bigint, nth bigint, piece binary")
    clash = pieces.groupBy(*KEY, "nth").agg(F.min("piece").alias("least"), F.max("piece").alias("most")).where("least <> most")
    clash = stored(spark, clash.select(*KEY).distinct(), "clash")
    keys = list(KEY)
    if clash.limit(1).count():
        # equal fingerprints, different texts: part those groups by their full digest
        part = F.when(F.col("clash"), F.col("text_sha256")).otherwise(F.lit(""))
        small = stored(spark, small.join(clash.withColumn("clash", F.lit(True)), KEY, "left").withColumn("part", part).drop("clash"), "parted")
        keys.append("part")
        classes = stored(spark, small.groupBy(*keys).agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size")), "classes")
    # both sides are read from files, so a hot class is one skewed join partition that Spark can split
    return small.join(classes, keys).select(
        "doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256", "n_bytes"
    )


def drop_exact_copies(docs: DataFrame) -> DataFrame:
    """The rows that stay, all columns kept: of equal texts the one with the largest doc_id."""
    kept = exact_classes(docs).where("kept").groupBy(F.col("doc_id").alias("__kept_id"), F.col("text_sha256").alias("__kept_sha")).agg(F.count(F.lit(1)).alias("__n"))
    digest = F.sha2(F.coalesce(docs["text"], F.lit("")), 256)
    both = docs.join(kept, docs["doc_id"].eqNullSafe(kept["__kept_id"]) & (digest == kept["__kept_sha"]))
    # copies without an id, and repeated rows, share the largest id: one of them stays
    nth = F.row_number().over(Window.partitionBy("__kept_id", "__kept_sha").orderBy("__n"))
    more = both.where("__n > 1").withColumn("__nth", nth).where("__nth = 1").drop("__nth")
    return both.where("__n = 1").unionByName(more).select(*docs.columns)
