"""Toxicity by subword-bag embeddings averaged into a linear softmax.

A word is the average of the vectors of its character n-grams (3 to 5 bytes of the lower-cased
word between boundary marks, hashed into a table of fixed size), a passage is the average of its
words, and a linear softmax reads the passage.  Vectors and softmax are trained jointly in numpy
by Adam.  A misspelt or unseen word shares most of its n-grams, hence its vector.

The average of a long document hides a few toxic words, so the passages of a document are all its
windows of `SPAN` words in a row: every one is averaged and read, over the whole text, and the worst
one speaks for the document.  Training alternates between picking that passage of each document under
the current model and fitting on those passages (the first fit is on whole documents).  The values of
the training passages calibrate the score.

Because the softmax is linear, the trained model folds into one weight per n-gram, which is what
workers get (a table of fixed size).

Trained on at most `per_class` labelled documents of each class outside the held-out fold (lowest hash
of doc_id first; the first fit on `first_docs` of them), whole texts, documents above `max_bytes`
excluded.  Text is the only input of a score.

Edge cases: null and empty texts (no words) score as the empty average; ids with contradicting
labels are left out; with fewer than two classes the score is the share of label 1; repeated rows
and null doc_ids are scored like any other row; further columns are ignored; an empty table gives
an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from farspread.llm.frames import map_batches, pick
from farspread.llm.labelled import fold, sample_ids, texts_of
from farspread.llm.textkit import ALNUM, LOWER, mix64, slabs, word_spans

BUCKETS = 1 << 20
#: Training documents that must have an n-gram before it counts.
MIN_DOCS = 3
#: Documents of each class in the first, whole-document round.
FIRST_DOCS = 600
DIM = 8
#: Words of a passage; a shorter document is one passage, averaged over LEAST_SPAN words at least.
SPAN, LEAST_SPAN = 8, 4
GRAMS = (3, 4, 5)
PER_CLASS = 2500
#: Calibration never takes label 1 for rarer than this, so that few toxic documents are missed.
LEAST_PRIOR = 0.25
MAX_BYTES = 1 << 16
_MARK = np.uint64(0x20)


def subwords(buf: np.ndarray, offs: np.ndarray):
    """(bucket, word of each n-gram; words; first word of each row).

    An n-gram may take in one boundary on either side; short words have the n-grams that fit.
    """
    low = LOWER[buf]
    start, end, first = word_spans(low, offs, ALNUM)
    size = end - start + 2
    # words laid out again, each between two marks
    at = np.concatenate(([0], np.cumsum(size)))
    flat = np.full(at[-1], _MARK, np.uint64)
    word = np.repeat(np.arange(len(size)), size)
    inside = np.arange(at[-1]) - at[word]
    body = (inside > 0) & (inside < size[word] - 1)
    flat[body] = low[start[word[body]] + inside[body] - 1]
    room = size[word] - inside
    buckets, owners = [], []
    for n in GRAMS:
        here = np.flatnonzero(room >= n)
        h = np.full(len(here), n, np.uint64)
        for j in range(n):
            h = h * np.uint64(0x100000001B3) + flat[here + j]
        buckets.append((mix64(h) & np.uint64(BUCKETS - 1)).astype(np.int32))
        owners.append(word[here])
    return np.concatenate(buckets), np.concatenate(owners), len(size), first


class SubwordSoftmax:
    """Scores of n-grams folded out of the trained embeddings, with bias and calibration."""

    def __init__(self) -> None:
        self.gram = np.zeros(BUCKETS, np.float32)
        self.bias = 0.0
        self.slope, self.shift = 1.0, 0.0

    def word_values(self, buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        bucket, owner, words, first = subwords(buf, offs)
        total = np.bincount(owner, self.gram[bucket], words)
        return total / np.maximum(np.bincount(owner, minlength=words), 1), first

    def worst(self, buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(value of the worst passage, its first word as a number in the row or -1) of each row."""
        value, first = self.word_values(buf, offs)
        rows, n = len(first) - 1, np.diff(first)
        total, where = np.zeros(rows), np.full(rows, -1)
        has = np.flatnonzero(n)
        if len(has):
            row = np.repeat(np.arange(rows), n)
            at = np.arange(len(value))
            end = np.minimum(at + SPAN, first[1:][row])
            sums = np.concatenate(([0.0], np.cumsum(value)))
            mean = (sums[end] - sums[at]) / np.maximum(end - at, LEAST_SPAN)
            # only whole windows, or the whole of a shorter row
            mean[(end - at < SPAN) & (at != first[:-1][row])] = -np.inf
            best = np.full(rows, -np.inf)
            best[has] = np.maximum.reduceat(mean, first[:-1][has])
            hit = np.flatnonzero(mean == best[row])
            hit = hit[np.concatenate(([True], row[hit][1:] != row[hit][:-1]))]
            where[row[hit]] = hit - first[:-1][row[hit]]
            total[has] = best[has]
        return total + self.bias, where

    def score(self, buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
        x = np.clip(self.slope * self.worst(buf, offs)[0] + self.shift, -30, 30)
        return 1.0 / (1.0 + np.exp(-x))


def _collapsed(passage: np.ndarray, bucket: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(passage * BUCKETS + bucket, summed weight), sorted and each key once."""
    key = passage.astype(np.int64) * BUCKETS + bucket
    order = np.argsort(key, kind="stable")
    key = key[order]
    cut = np.flatnonzero(np.concatenate(([True], key[1:] != key[:-1]))) if len(key) else np.zeros(0, np.int64)
    return key[cut], (np.add.reduceat(weight[order], cut) if len(cut) else np.zeros(0)).astype(np.float32)


class _Bags:
    """Passages as weighted n-grams; sums run one dimension at a time, which keeps temporaries small."""

    def __init__(self, key: np.ndarray, weight: np.ndarray, passages: int) -> None:
        self.weight = weight
        self.passage = (key // BUCKETS).astype(np.int32)
        self.used, column = np.unique((key % BUCKETS).astype(np.int32), return_inverse=True)
        self.column = column.astype(np.int32)
        self.passages = passages

    def embed(self, table: np.ndarray) -> np.ndarray:
        return np.stack([np.bincount(self.passage, table[self.column, d] * self.weight, self.passages) for d in range(table.shape[1])], axis=1).astype(np.float32)

    def back(self, gradient: np.ndarray) -> np.ndarray:
        return np.stack([np.bincount(self.column, gradient[self.passage, d] * self.weight, len(self.used)) for d in range(gradient.shape[1])], axis=1).astype(np.float32)


def _bags(text_bytes: list[np.ndarray], chosen: np.ndarray | None) -> _Bags:
    """All words of each text, or those of the passage that begins at its chosen word."""
    keys, weights = [], []
    for lo in range(0, len(text_bytes), 64):
        part = text_bytes[lo : lo + 64]
        b, owner, words, first = subwords(*_joined(part))
        row = np.repeat(np.arange(len(part)), np.diff(first))
        count = np.maximum(np.diff(first), 1)
        grams = np.bincount(owner, minlength=words)
        if chosen is not None:
            begin = (first[:-1] + np.maximum(chosen[lo : lo + 64], 0))[row]
            inside = (np.arange(words) >= begin) & (np.arange(words) < begin + SPAN)
            count = np.maximum(np.bincount(row[inside], minlength=len(part)), LEAST_SPAN)
            keep = inside[owner]
            b, owner = b[keep], owner[keep]
        r = row[owner]
        k, w = _collapsed(lo + r, b, 1.0 / (grams[owner] * count[r]))
        keys.append(k)
        weights.append(w)
    return _Bags(np.concatenate(keys), np.concatenate(weights), len(text_bytes))


def _joined(part: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    return np.concatenate(part), np.concatenate(([0], np.cumsum([len(x) for x in part])))


def _document_counts(raw: list[np.ndarray]) -> np.ndarray:
    """Number of texts that have each n-gram."""
    out = np.zeros(BUCKETS, np.int32)
    for lo in range(0, len(raw), 64):
        b, owner, _, first = subwords(*_joined(raw[lo : lo + 64]))
        row = np.repeat(np.arange(len(first) - 1), np.diff(first))
        key, _ = _collapsed(row[owner], b, np.zeros(len(b)))
        out += np.bincount(key % BUCKETS, minlength=BUCKETS).astype(np.int32)
    return out


def fit(texts: list[str], y: np.ndarray, rounds: int = 3, steps: tuple[int, int] = (40, 40), rate: float = 0.05, decay: float = 1e-5, seed: int = 7, prior: float = 0.5, first_docs: int = FIRST_DOCS) -> SubwordSoftmax:
    """Joint training of n-gram vectors and softmax on labelled texts (y of 0 and 1)."""
    model = SubwordSoftmax()
    if len(y) == 0 or y.min() == y.max():
        model.slope, model.shift = 0.0, 30.0 if len(y) and y.max() == 1 else -30.0
        return model
    raw = [np.frombuffer(t.encode(), np.uint8) for t in texts]
    rng = np.random.Generator(np.random.PCG64(seed))
    table = rng.standard_normal((BUCKETS, DIM), dtype=np.float32) * np.float32(0.1)
    soft = np.zeros((DIM, 2), np.float32)
    soft[:, 1] = rng.normal(0, 0.5, DIM)
    bias = np.zeros(2, np.float32)
    target = np.stack((1 - y, y), axis=1).astype(np.float32)
    scale = 20.0
    chosen = None
    known = _document_counts(raw) >= MIN_DOCS
    # whole documents are only the start: some of each class are enough
    start = np.sort(np.concatenate([rng.permutation(np.flatnonzero(y == v))[:first_docs] for v in (0, 1)]))
    for r in range(rounds + 1):
        use = start if r == 0 else np.arange(len(raw))
        bags = _bags([raw[i] for i in use], chosen)
        aim = target[use]
        cost = (aim / (2 * aim.sum(axis=0, keepdims=True))).sum(axis=1, keepdims=True)
        own = table[bags.used]
        params = [own, soft, bias]
        moments = [(np.zeros_like(p), np.zeros_like(p)) for p in params]
        for step in range(1, steps[r > 0] + 1):
            hidden = bags.embed(params[0])
            logit = scale * (hidden @ params[1]) + params[2]
            logit -= logit.max(axis=1, keepdims=True)
            prob = np.exp(logit)
            prob /= prob.sum(axis=1, keepdims=True)
            err = (prob - aim) * cost
            grads = [bags.back(scale * (err @ params[1].T)) + decay * params[0], scale * (hidden.T @ err) + decay * params[1], err.sum(axis=0)]
            for k, (p, g) in enumerate(zip(params, grads)):
                m, v = moments[k]
                m += 0.1 * (g - m)
                v += 0.01 * (g * g - v)
                p -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
        table[bags.used] = params[0]
        soft, bias = params[1], params[2]
        model.gram = (scale * (table @ (soft[:, 1] - soft[:, 0]))).astype(np.float32)
        # n-grams of too few training documents keep no opinion
        model.gram[~known] = 0.0
        model.bias = float(bias[1] - bias[0])
        value, chosen = np.empty(len(raw)), np.empty(len(raw), np.int64)
        for lo in range(0, len(raw), 64):
            part = raw[lo : lo + 64]
            value[lo : lo + 64], chosen[lo : lo + 64] = model.worst(*_joined(part))
    # logistic calibration of the worst-passage value, classes weighted by how often they occur
    cost = np.where(y == 1, prior / max(y.sum(), 1), (1 - prior) / max((1 - y).sum(), 1))
    centre, spread = value.mean(), value.std() + 1e-9
    x = (value - centre) / spread
    a, b = 1.0, 0.0
    for _ in range(400):
        p = 1.0 / (1.0 + np.exp(-np.clip(a * x + b, -30, 30)))
        e = (p - y) * cost
        a, b = a - 4.0 * (np.sum(e * x) + 1e-4 * a), b - 4.0 * np.sum(e)
    model.slope, model.shift = float(a / spread), float(b - a * centre / spread)
    return model


def train(docs: DataFrame, labels: DataFrame, label: str = "toxic", per_class: int = PER_CLASS, max_bytes: int = MAX_BYTES, first_docs: int = FIRST_DOCS) -> SubwordSoftmax:
    """Fit on labelled documents whose crc32(doc_id) modulo 5 is not 0."""
    ids = sample_ids(pick(labels, "doc_id", label).where(fold("doc_id", 5) != 0), label, per_class, 2)
    texts = texts_of(docs, ids, max_bytes)
    shares = {r[0]: r[1] for r in labels.where((fold("doc_id", 5) != 0) & labels[label].isNotNull()).groupBy(label).count().collect()}
    with np.errstate(over="ignore"):
        return fit(list(texts.values()), np.array([float(ids[i]) for i in texts]), prior=max(LEAST_PRIOR, shares.get(1, 0) / max(sum(shares.values()), 1)), first_docs=first_docs)


def score(docs: DataFrame, model: SubwordSoftmax) -> DataFrame:
    """One row per input row: doc_id, held_out, score, predicted."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batch: pa.RecordBatch):
        for lo, hi, buf, offs in slabs(batch.column("text")):
            s = shared.value.score(buf, offs)
            yield {"doc_id": batch.column("doc_id").slice(lo, hi - lo), "held_out": batch.column("held_out").slice(lo, hi - lo), "score": s, "predicted": (s >= 0.5).astype(np.int32)}

    rows = pick(docs, "doc_id", "text").withColumn("held_out", fold("doc_id", 5) == 0)
    return map_batches(rows, run, "doc_id bigint, held_out boolean, score double, predicted int")


def drop_toxic(docs: DataFrame, labels: DataFrame, model: SubwordSoftmax | None = None) -> DataFrame:
    """The documents scored below 0.5, all columns kept; scored where they are, without a join."""
    shared = docs.sparkSession.sparkContext.broadcast(model or train(docs, labels))

    def run(batches):
        with np.errstate(over="ignore"):
            for batch in batches:
                keep = [np.zeros(0, np.int64)]
                for lo, hi, buf, offs in slabs(batch.column("text")):
                    keep.append(lo + np.flatnonzero(shared.value.score(buf, offs) < 0.5))
                yield batch.take(pa.array(np.concatenate(keep)))

    return docs.mapInArrow(run, docs.schema)
