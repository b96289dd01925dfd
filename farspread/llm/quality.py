"""Quality classifier: random Fourier features, ridge by normal equations, isotonic calibration.

A document is described by statistics of its whole text (lengths, character classes, repetition).
The standardised statistics are mapped to random Fourier features of a Gaussian kernel; each
partition adds up its part of the normal equations, the parts are summed by row of the matrix on
executors, and the driver solves one system of fixed size.  Scores of a separate fold are made
monotone by pooling adjacent violators and that map turns every score into a probability.

Trained on at most `per_class` labelled rows of each class (lowest hash of doc_id first) outside
the held-out fold; of these one fold (of four) calibrates.  Classes are drawn evenly where both have
that many rows, so a score is calibrated to that mix and not to the base rate.  Text statistics are the
only inputs.

Edge cases: null and empty texts have zero statistics and are scored; ids with contradicting
labels are left out of training; with one class only the score is its share; repeated rows and null
doc_ids are scored like any other row; further columns are ignored; an empty table gives an empty
result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farspread.llm.frames import group_tables, map_batches, pick, stored
from farspread.llm.labelled import fold, sample_ids
from farspread.llm.textkit import LOWER, NONSPACE, prefix_sums, slabs, span_hash, word_spans

FEATURES = 256
PER_CLASS = 10_000
RIDGE = 1e-3
THRESHOLD = 0.3

_CLASSES = np.zeros((256, 8), np.float64)
for _b in range(256):
    _c = chr(_b)
    _CLASSES[_b] = (
        "A" <= _c <= "Z",
        "a" <= _c <= "z",
        "0" <= _c <= "9",
        _c in ".,;:?'\"()-",
        _c in "!",
        _b < 128 and not _c.isalnum() and not _c.isspace() and _c not in ".,;:?'\"()-!",
        _b in (9, 11, 12, 13, 32),
        _b == 10,
    )
_KIND = np.full(256, 8, np.int64)
for _b in range(256):
    if _CLASSES[_b].any():
        _KIND[_b] = int(_CLASSES[_b].argmax())
del _b, _c
N_STATS = 18


def statistics(buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """(rows, N_STATS) statistics of whole texts."""
    rows = len(offs) - 1
    out = np.zeros((rows, N_STATS))
    n = np.diff(offs)
    if not len(buf):
        return out
    row = np.repeat(np.arange(rows), n)
    kinds = np.bincount(row * 9 + _KIND[buf], minlength=rows * 9).reshape(rows, 9)
    per = 1.0 / np.maximum(n, 1)
    out[:, 0] = np.log1p(n)
    out[:, 1:10] = kinds * per[:, None]
    low = LOWER[buf]
    start, end, first = word_spans(low, offs, NONSPACE)
    words = np.diff(first)
    each = 1.0 / np.maximum(words, 1)
    wrow = np.repeat(np.arange(rows), words)
    h = span_hash(prefix_sums(low), start, end)
    size = (end - start).astype(np.float64)
    out[:, 10] = np.log1p(words)
    mean = np.bincount(wrow, size, rows) * each
    out[:, 11] = mean
    out[:, 12] = np.sqrt(np.maximum(np.bincount(wrow, size * size, rows) * each - mean * mean, 0))
    order = np.lexsort((h, wrow))
    hs, rs = h[order], wrow[order]
    new = np.ones(len(hs), bool)
    new[1:] = (hs[1:] != hs[:-1]) | (rs[1:] != rs[:-1])
    at = np.flatnonzero(new)
    runs = np.diff(np.append(at, len(hs)))
    out[:, 13] = np.bincount(rs[at], minlength=rows) / np.maximum(words, 1) ** 0.85
    most = np.zeros(rows)
    np.maximum.at(most, rs[at], runs)
    out[:, 14] = most * each
    twice = np.zeros(len(h), bool)
    twice[1:] = (h[1:] == h[:-1]) & (wrow[1:] == wrow[:-1])
    out[:, 15] = np.bincount(wrow[twice], minlength=rows) * each
    last = _KIND[buf[end - 1]] if len(end) else end
    out[:, 16] = np.bincount(wrow[(last == 4) | (last == 5)], minlength=rows) * each
    lead = _KIND[buf[start]] if len(start) else start
    out[:, 17] = np.bincount(wrow[lead == 0], minlength=rows) * each
    return out


class RidgeModel:
    """Standardisation, random Fourier map, weights and calibration steps."""

    def __init__(self, mean, scale, seed: int, features: int) -> None:
        self.mean, self.scale = mean, scale
        rng = np.random.Generator(np.random.PCG64(seed))
        self.w = rng.normal(size=(len(mean), features)) / np.sqrt(len(mean))
        self.b = rng.uniform(0, 2 * np.pi, features)
        self.weights = np.zeros(features + 1)
        self.steps = (np.array([0.0]), np.array([0.0]))

    def lift(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((x - self.mean) / self.scale, -8, 8)
        z = np.cos(z @ self.w + self.b) * np.sqrt(2.0 / len(self.b))
        return np.concatenate((z, np.ones((len(z), 1))), axis=1)

    def raw(self, x: np.ndarray) -> np.ndarray:
        return self.lift(x) @ self.weights

    def score(self, x: np.ndarray) -> np.ndarray:
        return np.interp(self.raw(x), *self.steps)


def pool_adjacent(score: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Isotonic regression of y on score: (mean score, mean label) of each pooled block."""
    order = np.argsort(score, kind="stable")
    blocks: list[list[float]] = []
    for s, v in zip(score[order].tolist(), y[order].tolist()):
        blocks.append([s, v, 1.0])
        while len(blocks) > 1 and blocks[-2][1] / blocks[-2][2] >= blocks[-1][1] / blocks[-1][2]:
            b = blocks.pop()
            blocks[-1] = [blocks[-1][k] + b[k] for k in range(3)]
    t = np.array(blocks)
    return t[:, 0] / t[:, 2], t[:, 1] / t[:, 2]


def _summed(rows: DataFrame, model) -> tuple[np.ndarray, np.ndarray]:
    """Normal equations added up within partitions, then by matrix row across them."""
    size = len(model.value.b) + 1

    def part(batches):
        total = np.zeros((size, size + 1))
        for b in batches:
            if b.num_rows:
                x = np.frombuffer(b"".join(b.column("stats").to_pylist())).reshape(-1, N_STATS)
                z = model.value.lift(x)
                total[:, :size] += z.T @ z
                total[:, size] += z.T @ b.column("y").to_numpy()
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(size, dtype=np.int32)), pa.array([t.tobytes() for t in total], pa.binary())], names=["line", "sums"])

    def add(table: pa.Table) -> dict:
        return {"line": table["line"][:1], "sums": [np.sum([np.frombuffer(x) for x in table["sums"].to_pylist()], axis=0).tobytes()]}

    lines = group_tables(rows.mapInArrow(part, "line int, sums binary"), ["line"], add, "line int, sums binary").collect()
    out = np.zeros((size, size + 1))
    for r in lines:
        out[r["line"]] = np.frombuffer(r["sums"])
    return out[:, :size], out[:, size]


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", per_class: int = PER_CLASS, features: int = FEATURES, seed: int = 42) -> RidgeModel:
    spark = docs.sparkSession
    ids = sample_ids(pick(labels, "doc_id", label).where(fold("doc_id", 5) != 0), label, per_class, 2)
    wanted = spark.sparkContext.broadcast(ids)

    def describe(batch: pa.RecordBatch):
        keep = [i for i, x in enumerate(batch.column("doc_id").to_pylist()) if x in wanted.value]
        if keep:
            at = pa.array(keep)
            for lo, hi, buf, offs in slabs(batch.column("text").take(at)):
                own = batch.column("doc_id").take(at).slice(lo, hi - lo)
                yield {"doc_id": own, "y": np.array([float(wanted.value[x]) for x in own.to_pylist()]), "stats": [x.tobytes() for x in statistics(buf, offs)]}

    rows = stored(spark, map_batches(pick(docs, "doc_id", "text"), describe, "doc_id bigint, y double, stats binary"), "stats").dropDuplicates(["doc_id"])
    fit, calibrate = rows.where(fold("doc_id", 5) != 4), rows.where(fold("doc_id", 5) == 4)
    # the sample is bounded by 2 * per_class rows of a few numbers
    sample = np.frombuffer(b"".join(bytes(r[0]) for r in fit.select("stats").orderBy("doc_id").collect())).reshape(-1, N_STATS)
    model = RidgeModel(sample.mean(axis=0) if len(sample) else np.zeros(N_STATS), np.maximum(sample.std(axis=0), 1e-6) if len(sample) else np.ones(N_STATS), seed, features)
    if len(sample):
        gram, right = _summed(fit, spark.sparkContext.broadcast(model))
        model.weights = np.linalg.solve(gram + RIDGE * len(sample) / features * np.eye(len(gram)), right)
        held = [(bytes(r[0]), r[1]) for r in calibrate.select("stats", "y").orderBy("doc_id").collect()]
        if held:
            x = np.frombuffer(b"".join(h[0] for h in held)).reshape(-1, N_STATS)
            model.steps = pool_adjacent(model.raw(x), np.array([h[1] for h in held]))
        else:
            model.steps = (np.array([0.0, 1.0]), np.array([0.0, 1.0]))
    return model


def score(docs: DataFrame, model: RidgeModel, threshold: float = THRESHOLD) -> DataFrame:
    """One row per input row: doc_id, held_out, score, predicted."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batch: pa.RecordBatch):
        for lo, hi, buf, offs in slabs(batch.column("text")):
            s = shared.value.score(statistics(buf, offs))
            yield {"doc_id": batch.column("doc_id").slice(lo, hi - lo), "held_out": batch.column("held_out").slice(lo, hi - lo), "score": s, "predicted": (s >= threshold).astype(np.int32)}

    rows = pick(docs, "doc_id", "text").withColumn("held_out", fold("doc_id", 5) == 0)
    return map_batches(rows, run, "doc_id bigint, held_out boolean, score double, predicted int")
