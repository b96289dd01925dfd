"""Substring deduplication by content-defined chunks.

A gear hash rolls over the last 32 bytes; a chunk ends where its low bits are zero, but not before
`least` and at the latest after `most` bytes.  Boundaries depend on the bytes around them only, so
after an insertion the following chunks fall into step again and keep their digests.  Chunks meet
by a 128-bit digest; of equal chunks the first (smallest doc_id, then position) stays.  Neighbouring
repeated chunks form runs, and runs of at least `least_run` bytes are removed, so that a short
chunk that two texts share by chance is left alone.

Copies are collapsed within each input batch before the shuffle, so a digest that a third of the
corpus shares costs one row for each batch.

Edge cases: null or empty texts have no chunks; a text shorter than `least` is one chunk; rows that
repeat a doc_id and text are one document and get the same result; rows that share a doc_id (or have
none) with other texts are documents of their own, ranked by a digest of the text; a null doc_id
ranks before all others; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

from bisect import bisect_left

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from farspread.llm.frames import buckets_for, group_tables, map_batches, stored
from farspread.llm.suffix_dedup import COVERS, FLUSH_SLABS, MARKS, SCHEMA, _emit, _runs, _take, home, keys_of, remove_covered, tagged
from farspread.llm.textkit import mix64, prefix_sums, slabs, span_hash

ROLL = 32
LEAST, BITS, MOST, LEAST_RUN = 16, 5, 192, 64
_GEAR = np.random.Generator(np.random.PCG64(99)).integers(0, 1 << 63, 256, dtype=np.uint64)
_SECOND = np.random.Generator(np.random.PCG64(100)).permutation(256).astype(np.uint8)


def gear(buf: np.ndarray) -> np.ndarray:
    """Gear hash of the last ROLL bytes at every position, by doubling the span."""
    h, span = _GEAR[buf], 1
    while span < ROLL:
        wider = h.copy()
        wider[span:] += h[:-span] << np.uint64(span)
        h, span = wider, span * 2
    return h


def chunks(buf: np.ndarray, offs: np.ndarray, least: int = LEAST, bits: int = BITS, most: int = MOST) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, start, end) of the chunks of each row; they cover every byte."""
    mask = np.uint64(((1 << bits) - 1) << (ROLL - bits))
    cut = np.flatnonzero((gear(buf) & mask) == 0) + 1 if len(buf) else np.zeros(0, np.int64)
    row = np.searchsorted(offs, cut - 1, side="right") - 1
    # the first bytes of a row would see the row before
    cuts = cut[cut - offs[row] >= ROLL].tolist()
    rows, starts, ends = [], [], []
    for r, (at, end) in enumerate(zip(offs[:-1].tolist(), offs[1:].tolist())):
        i = bisect_left(cuts, at + least)
        while at < end:
            while i < len(cuts) and cuts[i] < at + least:
                i += 1
            z = min(cuts[i] if i < len(cuts) else end, at + most, end)
            rows.append(r)
            starts.append(at)
            ends.append(z)
            at = z
    return np.array(rows, np.int64), np.array(starts, np.int64), np.array(ends, np.int64)


DIGESTS = {"h": np.dtype("<u8"), "c": np.dtype("<u8"), **MARKS}


def _first_and_later(x: dict[str, np.ndarray]) -> tuple[dict[str, np.ndarray], np.ndarray, np.ndarray]:
    """Chunks in order of digest and place; which are the first of their digest, and which are copies."""
    order = np.lexsort((x["start"], x["tag"], x["doc"], x["c"], x["h"]))
    x = {n: v[order] for n, v in x.items()}
    lead = _runs(x["h"], x["c"])
    return x, np.flatnonzero(lead), np.flatnonzero(~lead & _runs(x["h"], x["c"], x["doc"], x["tag"], x["start"]))


def repeated_chunks(docs: DataFrame, least: int = LEAST, bits: int = BITS, most: int = MOST, least_run: int = LEAST_RUN, with_text: bool = False) -> DataFrame:
    """Per document row: doc_id, n_bytes, n_removed, n_spans, kept_sha256, spans, kept_text."""
    buckets = buckets_for(docs, 4 << 20)

    def find(batch: pa.RecordBatch):
        ids, tags = keys_of(batch)
        parts: list[tuple] = []
        for lo, hi, buf, offs in slabs(batch.column("text")):
            row, a, z = chunks(buf, offs, least, bits, most)
            if len(row):
                parts.append((span_hash(prefix_sums(buf), a, z), span_hash(prefix_sums(_SECOND[buf]), a, z), ids[lo + row], tags[lo + row], (a - offs[row]).astype(np.int32), (z - a).astype(np.int32)))
            if len(parts) == FLUSH_SLABS:
                yield collapse(parts)
                parts = []
        if parts:
            yield collapse(parts)

    def collapse(parts: list[tuple]) -> dict:
        x, keep, gone = _first_and_later(dict(zip(DIGESTS, (np.concatenate(c) for c in zip(*parts)))))
        copies = {n: x[n][gone] for n in MARKS}
        return _emit((mix64(x["h"][keep]) % np.uint64(buckets)).astype(np.int64), {n: v[keep] for n, v in x.items()}, home(copies["doc"], copies["tag"], buckets), copies)

    def meet(table: pa.Table) -> dict:
        covered = _take(table, MARKS, "c_")
        x, _, gone = _first_and_later(_take(table, DIGESTS))
        out = {n: np.concatenate((covered[n], x[n][gone])) for n in MARKS}
        none = {n: np.zeros(0, t) for n, t in MARKS.items()}
        rows = _emit(np.zeros(0, np.int64), none, home(out["doc"], out["tag"], buckets), out)
        return {n: rows[n] for n in ("bucket", *(f"c_{m}" for m in MARKS))}

    found = map_batches(tagged(docs), find, SCHEMA)
    covers = stored(docs.sparkSession, group_tables(found, ["bucket"], meet, COVERS), "covers")
    return remove_covered(docs, covers, buckets, with_text, least_run)
