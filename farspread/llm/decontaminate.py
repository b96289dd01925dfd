"""Benchmark decontamination by a distributed positional inverted index.

`build_index` stores the token postings of the whole corpus.  A shard is a run of whole documents
(about SHARD_BYTES of text) and one stored row: its sorted terms, the positions of each of them, and
where its documents begin.  The index is cut by documents, so postings are written where the text is
read and never cross the network, and a phrase is answered inside one shard.

Test phrases come in blocks of bounded size, one block at a time.  The corpus frequency of a block's
terms is summed over the stored index; each phrase is then looked up from its rarest term: the
postings of that term, shifted by its offset, are intersected with the shifted postings of the next
rarest term, for all phrases of the block side by side, until none is left or all terms are used.
Phrases with a term that the corpus lacks are out before any shard is read.  `phrase_hits` marks the
words inside exact occurrences; `proximity_hits` answers unordered terms within a span.

A test set beyond `block_bytes` is answered in several passes over the index, whose hits are written
and merged, so what is broadcast or held by the driver never grows with the data.

Edge cases: null or empty documents have no words and are clean; items without words match
nothing; repeated items count once for each item_id; null item_id is ignored in the list of ids
but its windows still count as hits; repeated document rows each get a row; an empty table gives
an empty result; further columns are ignored; a document longer than a shard is a shard of its own.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farspread.llm.frames import group_tables, map_batches, pick, stored, text_digest
from farspread.llm.textkit import ALNUM, LOWER, prefix_sums, slabs, span_hash, word_spans
from farspread.plans.arrow import drop_at_exit, shared_folder

WINDOW = 10
BLOCK_BYTES = 16 << 20
SHARD_BYTES = 1 << 20
#: Parquet row group of the index: a reader holds one at a time.
GROUP_BYTES = 16 << 20
#: Pairs of a phrase and a posting that are compared at once.
PAIRS = 1 << 21


def words_of(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(word hashes, first word of each row) of lower-cased alphanumeric words."""
    low = LOWER[buf]
    start, end, first = word_spans(low, offs, ALNUM)
    return span_hash(prefix_sums(low), start, end), first


SHARDS = "terms binary, starts binary, positions binary, first binary, doc_id array<bigint>, digest array<bigint>"


def postings(words: np.ndarray) -> dict[str, np.ndarray]:
    """Sorted terms, first posting of each (and the end of the last), positions by term and then in order."""
    order = np.argsort(words, kind="stable")
    terms, begin = np.unique(words[order], return_index=True)
    return {"terms": terms, "starts": np.append(begin, len(words)).astype(np.uint32), "positions": order.astype(np.uint32)}


@dataclass
class Index:
    """Stored shards of a corpus; any number of test sets may be looked up in it."""

    shards: DataFrame


def build_index(docs: DataFrame, shard_bytes: int = SHARD_BYTES) -> Index:
    """Token postings of every whole text, written to the shared folder."""
    spark = docs.sparkSession

    def run(batch: pa.RecordBatch):
        for lo, hi, buf, offs in slabs(batch.column("text"), shard_bytes):
            words, first = words_of(buf, offs)
            rows = {n: batch.column(n).slice(lo, hi - lo).to_pylist() for n in ("doc_id", "digest")}
            yield {n: [x.tobytes()] for n, x in postings(words).items()} | {"first": [first.astype(np.uint32).tobytes()]} | {n: [x] for n, x in rows.items()}

    frame = map_batches(pick(docs, "doc_id", "text").withColumn("digest", text_digest(F.col("text"))), run, SHARDS)
    path = shared_folder(spark, "postings")
    frame.write.option("parquet.block.size", GROUP_BYTES).parquet(path)
    drop_at_exit(spark, path)
    return Index(spark.read.schema(frame.schema).parquet(path))


class Shard:
    """One stored shard, ready for look-ups."""

    def __init__(self, terms: bytes, starts: bytes, positions: bytes, first: bytes) -> None:
        self.terms = np.frombuffer(terms, np.uint64)
        self.starts = np.frombuffer(starts, np.uint32).astype(np.int64)
        self.position = np.frombuffer(positions, np.uint32).astype(np.int64)
        self.first = np.frombuffer(first, np.uint32).astype(np.int64)
        self.counts = np.diff(self.starts)

    def among(self, vocabulary: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(terms of the shard that the vocabulary has, where it has them)."""
        if not len(vocabulary):
            z = np.zeros(0, np.int64)
            return z, z
        at = np.searchsorted(vocabulary, self.terms)
        at[at == len(vocabulary)] = 0
        own = np.flatnonzero(vocabulary[at] == self.terms)
        return own, at[own]

    def row_of(self, position: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.first, position, side="right") - 1

    def postings(self, term: int) -> np.ndarray:
        return self.position[self.starts[term] : self.starts[term + 1]]

    def near(self, terms: np.ndarray, span: int) -> np.ndarray:
        """Positions of the rarest term with every other term at most `span` words away in the row."""
        order = np.argsort(self.counts[terms], kind="stable")
        have = self.postings(terms[order[0]])
        row = self.row_of(have)
        for k in order[1:]:
            other = self.postings(terms[k])
            lo = np.searchsorted(other, np.maximum(have - span, self.first[row]))
            hi = np.searchsorted(other, np.minimum(have + span, self.first[row + 1] - 1), side="right")
            have, row = have[hi > lo], row[hi > lo]
        return have


class Phrases:
    """The windows of one block of items: a window is a place in the block's words and a length."""

    def __init__(self, items: list[tuple[list[int], str]], window: int) -> None:
        with np.errstate(over="ignore"):
            buf, offs = next(((b, o) for _, _, b, o in slabs(pa.array([t for _, t in items], pa.large_string()), 1 << 62)), (np.zeros(0, np.uint8), np.zeros(1, np.int64)))
            words, first = words_of(buf, offs)
        self.ids = [np.array(sorted(i), np.int64) for i, _ in items]
        self.vocabulary, words = np.unique(words, return_inverse=True)
        #: padded, so that a window may be read in one go
        self.words = np.concatenate((words, np.zeros(window, np.int64))).astype(np.int32)
        n = np.diff(first)
        size = np.minimum(n, window)
        count = np.where(n > 0, n - size + 1, 0)
        self.item = np.repeat(np.arange(len(n)), count).astype(np.int32)
        self.start = first[:-1][self.item] + np.arange(count.sum()) - (np.cumsum(count) - count)[self.item]
        self.size = size[self.item].astype(np.int8)
        self.window = window

    def rank(self, frequency: np.ndarray) -> None:
        """Order each window's offsets by corpus frequency; drop windows that hold a term the corpus lacks."""
        orders, keep = [np.zeros((0, self.window), np.int8)], [np.zeros(0, bool)]
        for lo in range(0, len(self.start), 1 << 18):
            part = slice(lo, lo + (1 << 18))
            n = frequency[self.words[self.start[part, None] + np.arange(self.window)]].astype(np.float64)
            n[np.arange(self.window) >= self.size[part, None]] = np.inf
            orders.append(np.argsort(n, axis=1, kind="stable").astype(np.int8))
            keep.append(n.min(axis=1) > 0)
        order, keep = np.concatenate(orders), np.concatenate(keep)
        lead = self.words[self.start + order[:, 0]] if len(order) else np.zeros(0, np.int32)
        by = np.flatnonzero(keep)
        by = by[np.argsort(lead[by], kind="stable")]
        self.order, self.start, self.size, self.item = order[by], self.start[by], self.size[by], self.item[by]
        #: windows of each rarest term
        self.first = np.searchsorted(lead[by], np.arange(len(self.vocabulary) + 1))

    def found_in(self, shard: Shard) -> tuple[np.ndarray, np.ndarray]:
        """(start position, window) of every exact occurrence in a shard."""
        own, code = shard.among(self.vocabulary)
        here = np.full(len(self.vocabulary), -1, np.int64)
        here[code] = own
        n = np.diff(self.first)[code]
        window = np.repeat(self.first[code], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        # a window needs all of its terms in the shard
        for lo in range(self.window):
            real = self.size[window] > lo
            window = window[~real | (here[self.words[self.start[window] + lo]] >= 0)]
        offset = self.order[window, 0].astype(np.int64)
        term = here[self.words[self.start[window] + offset]]
        many = shard.counts[term] if len(term) else term
        codes = np.repeat(np.arange(len(shard.terms), dtype=np.int64), shard.counts) << 32 | shard.position
        out = [(np.zeros(0, np.int64), np.zeros(0, np.int64))]
        ends = np.cumsum(many)
        lo = 0
        while lo < len(window):
            hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + PAIRS, side="right")))
            m = many[lo:hi]
            w = np.repeat(window[lo:hi], m)
            at = np.repeat(shard.starts[term[lo:hi]], m) + np.arange(m.sum()) - np.repeat(np.cumsum(m) - m, m)
            begin = shard.position[at] - np.repeat(offset[lo:hi], m)
            for k in range(1, self.window):
                more = np.flatnonzero(self.size[w] > k)
                if not len(more):
                    break
                shift = self.order[w[more], k].astype(np.int64)
                wanted = here[self.words[self.start[w[more]] + shift]] << 32 | np.maximum(begin[more] + shift, 0)
                i = np.searchsorted(codes, wanted)
                i[i == len(codes)] = 0
                keep = np.ones(len(w), bool)
                keep[more] = codes[i] == wanted
                w, begin = w[keep], begin[keep]
            keep = np.flatnonzero(begin >= 0)
            w, begin = w[keep], begin[keep]
            inside = shard.row_of(begin) == shard.row_of(begin + self.size[w] - 1)
            out.append((begin[inside], w[inside]))
            lo = hi
        return tuple(np.concatenate(x) for x in zip(*out))


def _plan(items: DataFrame, block_bytes: int) -> Iterator[Callable[[], list[tuple[list[int], str]]]]:
    """Calls that fetch the (item ids, text) of the distinct texts of a test set, block by block of bounded size."""
    one = stored(items.sparkSession, items.select("item_id", "text").where("text is not null").groupBy("text").agg(F.collect_set("item_id").alias("ids")), "items")
    size = one.agg(F.coalesce(F.sum(F.octet_length("text") + 8 * F.size("ids")), F.lit(0))).first()[0]
    n = int(size // block_bytes) + 1
    slot = F.pmod(F.xxhash64("text"), F.lit(n))
    for k in range(n):
        yield lambda k=k: [(r["ids"], r["text"]) for r in one.where(slot == k).collect()]


def _frequency(index: Index, vocabulary: np.ndarray) -> np.ndarray:
    """Corpus frequency of each term, summed over the stored index; only terms and starts are read."""
    shared = index.shards.sparkSession.sparkContext.broadcast(vocabulary)
    parts = 16
    step = -(-max(len(vocabulary), 1) // parts)

    def count(batches):
        total = np.zeros(step * parts, np.int64)
        for b in batches:
            for terms, starts in zip(b.column("terms").to_pylist(), b.column("starts").to_pylist()):
                own, code = Shard(terms, starts, b"", b"").among(shared.value)
                total[code] += np.diff(np.frombuffer(starts, np.uint32).astype(np.int64))[own]
        if total.any():
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(parts, dtype=np.int32)), pa.array([x.tobytes() for x in total.reshape(parts, step)], pa.binary())], names=["part", "n"])

    def add(table: pa.Table) -> dict:
        total = np.zeros(step, np.int64)
        for x in table["n"].to_pylist():
            total += np.frombuffer(x, np.int64)
        return {"part": table["part"][:1], "n": [total.tobytes()]}

    out = np.zeros((parts, step), np.int64)
    for r in group_tables(index.shards.select("terms", "starts").mapInArrow(count, "part int, n binary"), ["part"], add, "part int, n binary").collect():
        out[r["part"]] = np.frombuffer(r["n"], np.int64)
    return out.reshape(-1)[: len(vocabulary)]


HITS = "doc_id bigint, digest bigint, n_words bigint, spans binary, items array<bigint>"


def _search(index: Index, phrases, every: bool) -> DataFrame:
    """Per document (only those with hits, unless `every`): word count, hit intervals (int64 pairs), items found."""

    def run(batch: pa.RecordBatch):
        for row in batch.to_pylist():
            shard = Shard(row["terms"], row["starts"], row["positions"], row["first"])
            start, window = phrases.value.found_in(shard)
            of = shard.row_of(start)
            by = np.lexsort((start, of))
            start, window, of = start[by], window[by], of[by]
            cut = np.flatnonzero(np.concatenate(([True], of[1:] != of[:-1]))) if len(of) else of
            n = len(row["doc_id"])
            spans: list[bytes] = [b""] * n
            items: list[list[int]] = [[] for _ in range(n)]
            for a, z in zip(cut.tolist(), np.append(cut[1:], len(of)).tolist()):
                r = int(of[a])
                place = start[a:z] - shard.first[r]
                spans[r] = np.stack((place, place + phrases.value.size[window[a:z]]), axis=1).tobytes()
                items[r] = np.unique(np.concatenate([phrases.value.ids[i] for i in np.unique(phrases.value.item[window[a:z]])])).tolist()
            keep = list(range(n)) if every else of[cut].tolist()
            words = np.diff(shard.first)
            yield {"doc_id": [row["doc_id"][i] for i in keep], "digest": [row["digest"][i] for i in keep], "n_words": words[keep], "spans": [spans[i] for i in keep], "items": [items[i] for i in keep]}

    return map_batches(index.shards, run, HITS)


def _covered(spans: bytes) -> int:
    """Number of words inside the union of half-open intervals."""
    if not spans:
        return 0
    p = np.frombuffer(spans, np.int64).reshape(-1, 2)
    p = p[np.argsort(p[:, 0], kind="stable")]
    reach = np.maximum.accumulate(p[:, 1])
    before = np.concatenate(([0], reach[:-1]))
    return int(np.maximum(reach - np.maximum(p[:, 0], before), 0).sum())


def phrase_hits(docs: DataFrame | Index, items: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Per document row: doc_id, n_words, n_hit, n_items, items_sha256, contaminated, item_ids, spans.

    spans holds (start, end) word intervals of the exact matches.  docs may be an index already built.
    """
    return _hits(docs, items, window, block_bytes).drop("digest")


def _hits(docs: DataFrame | Index, items: DataFrame, window: int, block_bytes: int) -> DataFrame:
    """phrase_hits with a digest of the text."""
    spark = items.sparkSession
    index = docs if isinstance(docs, Index) else build_index(docs)
    found, blocks = [], list(_plan(items, block_bytes))
    for fetch in blocks:
        phrases = Phrases(fetch(), window)
        phrases.rank(_frequency(index, phrases.vocabulary))
        found.append(_search(index, spark.sparkContext.broadcast(phrases), len(blocks) == 1))
        if len(blocks) > 1:
            found[-1] = stored(spark, found[-1], "hits")
    hits = found[0]
    if len(blocks) > 1:
        hits = _merged(index, found)

    def finish(batch: pa.RecordBatch):
        n_hit = np.array([_covered(x) for x in batch.column("spans").to_pylist()], np.int64)
        owners = batch.column("items").to_pylist()
        yield {
            "doc_id": batch.column("doc_id"),
            "digest": batch.column("digest"),
            "n_words": batch.column("n_words"),
            "n_hit": n_hit,
            "n_items": np.array([len(x) for x in owners], np.int64),
            "items_sha256": [hashlib.sha256(",".join(sorted(map(str, x))).encode()).hexdigest() for x in owners],
            "contaminated": n_hit > 0,
            "item_ids": owners,
            "spans": batch.column("spans"),
        }

    return map_batches(hits, finish, "doc_id bigint, digest bigint, n_words bigint, n_hit bigint, n_items bigint, items_sha256 string, contaminated boolean, item_ids array<bigint>, spans binary")


def _merged(index: Index, found: list[DataFrame]) -> DataFrame:
    """The hits of several blocks joined to all documents; a document has one row for each block that hit it."""
    parts = found[0]
    for f in found[1:]:
        parts = parts.union(f)
    key = ["doc_id", "digest"]
    # rows that repeat a document have the same hits
    one = parts.dropDuplicates([*key, "spans", "items"]).groupBy(*key).agg(F.collect_list("spans").alias("every"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items"))
    one = one.toDF("hit_id", "hit_digest", "every", "items")

    def words(batch: pa.RecordBatch):
        for row in batch.to_pylist():
            yield {"doc_id": row["doc_id"], "digest": row["digest"], "n_words": np.diff(np.frombuffer(row["first"], np.uint32).astype(np.int64))}

    docs = map_batches(index.shards.select("doc_id", "digest", "first"), words, "doc_id bigint, digest bigint, n_words bigint")
    both = docs.join(one, docs["doc_id"].eqNullSafe(one["hit_id"]) & (docs["digest"] == one["hit_digest"]), "left")
    joined = F.aggregate(F.coalesce("every", F.array().cast("array<binary>")), F.lit(b"").cast("binary"), lambda a, b: F.concat(a, b))
    return both.select("doc_id", "digest", "n_words", joined.alias("spans"), F.coalesce("items", F.array().cast("array<bigint>")).alias("items"))


def proximity_hits(docs: DataFrame | Index, queries: list[str], span: int) -> DataFrame:
    """(doc_id, query, n_found): documents where all words of a query stand within `span` words of
    an occurrence of its rarest word.  The queries are a stated, driver-side list."""
    index = docs if isinstance(docs, Index) else build_index(docs)
    asked = Phrases([([], q) for q in queries], 1)
    shared = index.shards.sparkSession.sparkContext.broadcast((asked.vocabulary, [np.unique(asked.words[asked.start[asked.item == k]]) for k in range(len(queries))]))

    def run(batch: pa.RecordBatch):
        vocabulary, wanted = shared.value
        for row in batch.to_pylist():
            shard = Shard(row["terms"], row["starts"], row["positions"], row["first"])
            own, code = shard.among(vocabulary)
            here = np.full(len(vocabulary), -1, np.int64)
            here[code] = own
            ids, which, count = [], [], []
            for k, c in enumerate(wanted):
                if len(c) and here[c].min() >= 0:
                    rows, n = np.unique(shard.row_of(shard.near(here[c], span)), return_counts=True)
                    ids += [row["doc_id"][r] for r in rows.tolist()]
                    which += [queries[k]] * len(rows)
                    count += n.tolist()
            yield {"doc_id": ids, "query": which, "n_found": count}

    return map_batches(index.shards, run, "doc_id bigint, query string, n_found bigint")


def drop_contaminated(docs: DataFrame, items: DataFrame, window: int = WINDOW, most: float = 0.0) -> DataFrame:
    """The documents whose share of hit words is at most `most`, all columns kept.

    Rows are dropped by doc_id and text, as rows may share an id or have none.
    """
    bad = _hits(docs, items, window, BLOCK_BYTES).where(F.col("n_hit") > F.lit(most) * F.col("n_words"))
    bad = bad.select(F.col("doc_id").alias("__bad_id"), F.col("digest").alias("__bad_text")).distinct()
    return docs.join(bad, docs["doc_id"].eqNullSafe(bad["__bad_id"]) & (text_digest(docs["text"]) == bad["__bad_text"]), "left_anti")
