"""Language identification by prediction by partial matching.

Each language has a variable-order tree of byte contexts (up to three bytes) with symbol counts.
A symbol that a context has not seen costs the context's escape and goes on to the next shorter
context, down to a uniform byte.  Statistics are frozen after training, so the code length of a
text is a sum over its bytes of values that depend on the byte and the three before it; these are
tabulated once and texts are scored exactly by table look-up.  The language with the shortest code
wins; the score is its share among 2 ** -length.

Trained on at most `per_language` whole documents of each language (lowest hash of doc_id first,
documents above `max_bytes` excluded); everything is scored over whole texts.

Edge cases: null text and text without a letter give `und` and score 0; without training rows
every document is `und`; ties go to the first language in order; repeated rows and null doc_ids
are scored like any other row; further columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farspread.llm.frames import map_batches, pick
from farspread.llm.labelled import fold, sample_ids, texts_of
from farspread.llm.textkit import slabs

PER_LANGUAGE = 300
MAX_BYTES = 1 << 16
#: A three-byte context is kept from this many occurrences in all languages on.
KEEP = 24


class ContextTrees:
    """Tabulated code lengths (bits) of every byte after every kept context, by language."""

    def __init__(self, texts: dict[str, list[bytes]], keep: int = KEEP) -> None:
        self.languages = sorted(texts)
        seen = np.zeros(256, bool)
        for t in texts.values():
            for x in t:
                seen[np.frombuffer(x, np.uint8)] = True
        #: 0 stands for bytes that no training text has, and for the start of a text
        self.code = np.zeros(256, np.uint8)
        self.code[seen] = np.arange(1, seen.sum() + 1)
        m = self.m = int(seen.sum()) + 1
        grams = {l: self._grams(texts[l]) for l in self.languages}
        counts3 = np.zeros(m**3, np.int64)
        for g in grams.values():
            counts3 += np.bincount(g[3] // m, minlength=m**3)
        kept = np.flatnonzero(counts3 >= keep)
        # nodes: all pairs (the empty and one-byte contexts are folded in), then the kept triples
        self.node = np.tile(np.arange(m * m, dtype=np.int32), m)
        self.node[kept] = m * m + np.arange(len(kept), dtype=np.int32)
        self.bits = np.empty((m * m + len(kept), m, len(self.languages)), np.float32)
        for k, l in enumerate(self.languages):
            length = np.full(m, 8.0)
            length = self._refine(length[None, :], np.bincount(grams[l][0], minlength=m).reshape(1, m))
            length = self._refine(np.repeat(length, m, axis=0), np.bincount(grams[l][1], minlength=m * m).reshape(m, m))
            length = self._refine(np.tile(length, (m, 1)), np.bincount(grams[l][2], minlength=m**3).reshape(m * m, m))
            self.bits[: m * m, :, k] = length
            four = np.zeros((len(kept), m), np.int64)
            at = np.searchsorted(kept, grams[l][3] // m)
            at[at == len(kept)] = 0
            ok = kept[at] == grams[l][3] // m if len(kept) else np.zeros(len(at), bool)
            np.add.at(four, (at[ok], (grams[l][3] % m)[ok]), 1)
            self.bits[m * m :, :, k] = self._refine(length[kept % (m * m)], four)
        self.bits = self.bits.reshape((m * m + len(kept)) * m, len(self.languages))

    def _grams(self, texts: list[bytes]) -> list[np.ndarray]:
        out: list[list[np.ndarray]] = [[], [], [], []]
        m = self.m
        for t in texts:
            x = self.code[np.frombuffer(t, np.uint8)].astype(np.int64)
            for k in range(4):
                g = np.zeros(max(len(x) - k, 0), np.int64)
                for j in range(k + 1):
                    g = g * m + x[j : len(x) - k + j]
                out[k].append(g)
        return [np.concatenate(g) if g else np.zeros(0, np.int64) for g in out]

    @staticmethod
    def _refine(shorter: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """Code lengths in contexts with the given symbol counts, above those of the shorter contexts."""
        total, kinds = counts.sum(axis=1, keepdims=True), (counts > 0).sum(axis=1, keepdims=True)
        whole = np.maximum(total + kinds, 1)
        escape = np.where(kinds > 0, -np.log2(np.maximum(kinds, 1) / whole), 0.0)
        return np.where(counts > 0, -np.log2(np.maximum(counts, 1) / whole), shorter + escape)

    def lengths(self, buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
        """(rows, languages) code lengths in bits."""
        n = np.diff(offs)
        out = np.zeros((len(n), len(self.languages)))
        if not len(buf):
            return out
        x = self.code[buf].astype(np.int32)
        ctx = np.zeros(len(x), np.int32)
        for back in (3, 2, 1):
            prior = np.zeros(len(x), np.int32)
            prior[back:] = x[:-back] if len(x) > back else 0
            for j in range(back):
                at = offs[:-1][n > j] + j
                prior[at] = 0
            ctx = ctx * self.m + prior
        bits = self.bits[self.node[ctx].astype(np.int64) * self.m + x]
        has = np.flatnonzero(n)
        out[has] = np.add.reduceat(bits, offs[:-1][has], axis=0, dtype=np.float64)
        return out


def train(docs: DataFrame, per_language: int = PER_LANGUAGE, max_bytes: int = MAX_BYTES) -> ContextTrees:
    """Trees from documents whose crc32(doc_id) modulo 3 is not 1."""
    rows = pick(docs, "doc_id", "text", "lang").where((fold("doc_id", 3) != 1) & (F.octet_length("text") <= max_bytes))
    ids = sample_ids(rows.select("doc_id", "lang"), "lang", per_language)
    texts: dict[str, list[bytes]] = {}
    for i, t in texts_of(docs, ids, max_bytes).items():
        texts.setdefault(ids[i], []).append(t.encode())
    return ContextTrees(texts)


def identify(docs: DataFrame, model: ContextTrees | None = None) -> DataFrame:
    """One row per input row: doc_id, held_out, lang_pred, score, bits_per_byte."""
    shared = docs.sparkSession.sparkContext.broadcast(model or train(docs))

    def run(batch: pa.RecordBatch):
        trees = shared.value
        letters = batch.column("letter").fill_null(False).to_numpy(zero_copy_only=False)
        for lo, hi, buf, offs in slabs(batch.column("text")):
            bits = trees.lengths(buf, offs)
            known = letters[lo:hi] & bool(trees.languages)
            if trees.languages:
                best = bits.argmin(axis=1)
                least = bits.min(axis=1)
                share = 1.0 / np.exp2(np.maximum(least[:, None] - bits, -1000.0)).sum(axis=1)
            else:
                best, least, share = np.zeros(hi - lo, int), np.zeros(hi - lo), np.zeros(hi - lo)
            yield {
                "doc_id": batch.column("doc_id").slice(lo, hi - lo),
                "held_out": batch.column("held_out").slice(lo, hi - lo),
                "lang_pred": [trees.languages[b] if k else "und" for b, k in zip(best, known)],
                "score": np.where(known, share, 0.0),
                "bits_per_byte": least / np.maximum(np.diff(offs), 1),
            }

    rows = pick(docs, "doc_id", "text").select("doc_id", "text", (fold("doc_id", 3) == 1).alias("held_out"), F.col("text").rlike(r"\p{L}").alias("letter"))
    return map_batches(rows, run, "doc_id bigint, held_out boolean, lang_pred string, score double, bits_per_byte double")
