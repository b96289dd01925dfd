"""Removal of repeated byte strings, decided by suffix arrays built with linear grouping.

A byte goes if it is covered by a `length`-byte string that also starts earlier: in a document with
a smaller doc_id, or earlier in the same one.  Strings are judged on the input and never cross
documents.  One suffix array over 100 TB is out of reach, so strings are first brought together:

1.  Every `length`-byte string contains one *anchor*, the leftmost k-gram of least hash in it.
    Equal strings have equal anchors at equal offsets, so the strings of the corpus fall apart by
    anchor.  The strings that share one anchor occurrence are neighbours; together they are its
    *context* (`length` to 2 * `length` - k bytes).
2.  Anchors meet by hash.  Occurrences with equal contexts are copies: all but the first are
    covered.  An anchor hash with one context only is unique text.  What is left are first
    occurrences of differing contexts, found at the ends of repeated passages.
3.  Their bytes are cut from the documents and meet by anchor.  Strings without an equal hash
    nearby are trimmed off; a suffix array (see `suffix_groups`) over the rest puts equal strings
    side by side, where they are compared byte by byte and the first one is kept.
4.  Covered intervals go back to their documents, which are joined by hash of doc_id; only
    documents that pass a fixed-size membership filter are shuffled.

Copies are collapsed inside each input batch before any shuffle, and a k-gram that is frequent in
a batch is spread by context, so no group follows a hot passage.

Edge cases: null or empty texts have no bytes; texts shorter than `length` lose nothing; rows that
repeat a doc_id and text are one document and get the same result; rows that share a doc_id (or have
none) with other texts are documents of their own, ranked by a digest of the text; a null doc_id
ranks before all others; an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farspread.llm.frames import buckets_for, filter_bits, gather, give_back, group_tables, id_hash, map_batches, membership, passes, pick, scatter, stored, text_digest
from farspread.llm.suffix_groups import equal_windows, suffix_array
from farspread.llm.textkit import mix64, prefix_sums, slabs, sliding_min, span_hash

LENGTH = 100
GRAM = 32
#: Contexts of one k-gram in a batch from which on it is spread by context.
HOT = 8
HOT_MARK = 1 << 30
#: Slabs (of about 1 MB) whose anchors are collapsed and sent together.
FLUSH_SLABS = 12
#: Bytes put into one suffix array, unless one anchor's strings are longer.
ARRAY_BYTES = 1 << 18
NULL_ID = -(1 << 63)


def anchors(buf: np.ndarray, offs: np.ndarray, length: int, k: int):
    """(row, anchor hash, context hash, context start, context end) of each anchor occurrence."""
    n = np.maximum(np.diff(offs) - length + 1, 0)
    total = int(n.sum())
    if not total:
        z = np.zeros(0, np.int64)
        return z, z.astype(np.uint64), z.astype(np.uint64), z, z
    sums = prefix_sums(buf)
    at = np.arange(len(buf) - k + 1)
    grams = span_hash(sums, at, at + k)
    # 32 bits of order and the position: the least entry is the leftmost gram of least order
    least = sliding_min((grams & np.uint64(0xFFFFFFFF00000000)) | at.astype(np.uint64), length - k + 1)
    row = np.repeat(np.arange(len(n)), n)
    start = offs[:-1][row] + np.arange(total) - (np.cumsum(n) - n)[row]
    anchor = (least[start] & np.uint64(0xFFFFFFFF)).astype(np.int64)
    first = np.flatnonzero(np.concatenate(([True], (anchor[1:] != anchor[:-1]) | (row[1:] != row[:-1]))))
    last = np.append(first[1:], total) - 1
    p, a, z = anchor[first], start[first], start[last] + length
    context = mix64(span_hash(sums, a, z) ^ mix64((p - a).astype(np.uint64)))
    return row[first], grams[p], context, a, z


def _runs(*keys: np.ndarray) -> np.ndarray:
    """True where sorted parallel keys begin a new combination."""
    out = np.zeros(len(keys[0]), bool)
    if len(out):
        out[0] = True
        for k in keys:
            out[1:] |= k[1:] != k[:-1]
    return out


#: A document is its id and, as ids may be missing or repeated, a digest of its text.
MARKS = {"doc": np.dtype("<i8"), "tag": np.dtype("<i8"), "start": np.dtype("<i4"), "span": np.dtype("<i4")}
ANCHORS = {"h": np.dtype("<u8"), "c": np.dtype("<u8"), **MARKS}
SCHEMA = "bucket int, h binary, c binary, doc binary, tag binary, start binary, span binary, c_doc binary, c_tag binary, c_start binary, c_span binary"
COVERS = "bucket int, c_doc binary, c_tag binary, c_start binary, c_span binary"


def home(doc: np.ndarray, tag: np.ndarray, buckets: int) -> np.ndarray:
    """Bucket of a document."""
    return (id_hash(doc ^ tag) % np.uint64(buckets)).astype(np.int64)


def tagged(docs: DataFrame) -> DataFrame:
    return pick(docs, "doc_id", "text").withColumn("tag", text_digest(F.col("text")))


def keys_of(batch) -> tuple[np.ndarray, np.ndarray]:
    return tuple(batch.column(n).fill_null(NULL_ID).to_numpy(zero_copy_only=False) for n in ("doc_id", "tag"))


def ranges(doc: np.ndarray, tag: np.ndarray) -> dict[tuple[int, int], tuple[int, int]]:
    """(first, end) rows of each document in columns sorted by document."""
    first = np.flatnonzero(_runs(doc, tag))
    return dict(zip(zip(doc[first].tolist(), tag[first].tolist()), zip(first.tolist(), np.append(first[1:], len(doc)).tolist())))


def _emit(bucket: np.ndarray, cols: dict, c_bucket: np.ndarray, covers: dict) -> dict:
    """Anchors and covers in one row layout; a row holds one of the two."""
    a, b = scatter(bucket, cols), scatter(c_bucket, covers)
    na, nb = len(a["bucket"]), len(b["bucket"])
    out = {"bucket": np.concatenate((a["bucket"], b["bucket"]))}
    for n in cols:
        out[n] = a[n] + [None] * nb
    for n in covers:
        out["c_" + n] = [None] * na + b[n]
    return out


def _take(table: pa.Table, kinds: dict[str, np.dtype], prefix: str = "") -> dict[str, np.ndarray]:
    return {n: np.frombuffer(b"".join(x for x in table[prefix + n].to_pylist() if x), t) for n, t in kinds.items()}


def _find_anchors(docs: DataFrame, length: int, k: int, buckets: int) -> DataFrame:
    def run(batch: pa.RecordBatch):
        ids, tags = keys_of(batch)
        parts: list[tuple] = []
        for lo, hi, buf, offs in slabs(batch.column("text")):
            row, h, c, a, z = anchors(buf, offs, length, k)
            parts.append((ids[lo + row], tags[lo + row], h, c, a - offs[row], z - a))
            if len(parts) == FLUSH_SLABS:
                yield collapse(parts)
                parts = []
        if parts:
            yield collapse(parts)

    def collapse(parts: list[tuple]) -> dict:
        doc, tag, h, c, start, span = (np.concatenate(x) for x in zip(*parts))
        order = np.lexsort((start, tag, doc, c, h))
        doc, tag, h, c, start, span = (x[order] for x in (doc, tag, h, c, start, span))
        new_h = _runs(h)
        lead = _runs(h, c)
        again = ~lead & _runs(h, c, doc, tag, start)
        kinds = np.add.reduceat(lead, np.flatnonzero(new_h))[np.cumsum(new_h) - 1] if len(h) else np.zeros(0, np.int64)
        hot = kinds >= HOT
        gone = np.flatnonzero(again)
        # a hot k-gram is spread by context; one witness of it still goes where its hash meets
        lone = np.flatnonzero(new_h & hot)
        keep = np.concatenate((np.flatnonzero(lead), lone))
        key = np.where(hot, mix64(h ^ c), h)[keep]
        key[len(keep) - len(lone) :] = h[lone]
        start, span = start.astype(np.int32), span.astype(np.int32)
        marked = span | np.where(hot, HOT_MARK, 0).astype(np.int32)
        return _emit(
            (key % np.uint64(buckets)).astype(np.int64),
            {"h": h[keep], "c": c[keep], "doc": doc[keep], "tag": tag[keep], "start": start[keep], "span": marked[keep]},
            home(doc[gone], tag[gone], buckets),
            {"doc": doc[gone], "tag": tag[gone], "start": start[gone], "span": span[gone]},
        )

    return map_batches(tagged(docs), run, SCHEMA)


def _meet_anchors(found: DataFrame, buckets: int) -> DataFrame:
    """By hash of doc_id: covered contexts (c_*), and first occurrences of differing contexts (doc, start, span, h)."""

    def run(table: pa.Table) -> dict:
        x, cov = _take(table, ANCHORS), _take(table, MARKS, "c_")
        order = np.lexsort((x["start"], x["tag"], x["doc"], x["c"], x["h"]))
        x = {n: v[order] for n, v in x.items()}
        new_h, lead = _runs(x["h"]), _runs(x["h"], x["c"])
        again = ~lead & _runs(x["h"], x["c"], x["doc"], x["tag"], x["start"])
        kinds = np.add.reduceat(lead, np.flatnonzero(new_h))[np.cumsum(new_h) - 1] if len(order) else np.zeros(0, np.int64)
        at = np.flatnonzero(new_h)
        hot = (np.add.reduceat(x["span"] >= HOT_MARK, at) > 0)[np.cumsum(new_h) - 1] if len(order) else np.zeros(0, bool)
        x["span"] = x["span"] & (HOT_MARK - 1)
        edge = np.flatnonzero(lead & ((kinds > 1) | hot))
        gone = np.flatnonzero(again)
        covers = {n: np.concatenate((cov[n], x[n][gone])) for n in MARKS}
        edges = {n: x[n][edge] for n in PIECES}
        return _emit(home(edges["doc"], edges["tag"], buckets), edges, home(covers["doc"], covers["tag"], buckets), covers)

    return group_tables(found, ["bucket"], run, SCHEMA.replace("c binary, ", "", 1))


def _ids_in(frame: DataFrame, prefix: str, bits: int) -> np.ndarray:
    """Membership filter over the documents packed in two binary columns."""
    names = [f"{prefix}doc", f"{prefix}tag"]

    def run(batch: pa.RecordBatch):
        doc, tag = (np.frombuffer(b"".join(x for x in batch.column(n).to_pylist() if x), np.int64) for n in names)
        yield {"doc": np.unique(doc ^ tag)}

    return membership(map_batches(frame.where(F.col(names[0]).isNotNull()).select(*names), run, "doc bigint"), "doc", bits)


def _texts(docs: DataFrame, bits, buckets: int) -> DataFrame:
    """Documents that pass a membership filter, with their bucket."""

    def run(batch: pa.RecordBatch):
        ids, tags = keys_of(batch)
        keep = np.flatnonzero(passes(bits.value, ids ^ tags))
        if len(keep):
            at = pa.array(keep)
            yield {"bucket": home(ids[keep], tags[keep], buckets).astype(np.int32), "doc_id": batch.column("doc_id").take(at), "tag": tags[keep], "text": batch.column("text").take(at).fill_null("")}

    return map_batches(tagged(docs), run, "bucket int, doc_id bigint, tag bigint, text string")


def _cogroup(left: DataFrame, right: DataFrame, fn, schema: str) -> DataFrame:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import _parse_datatype_string

    from farspread.llm.frames import _array

    arrow = to_arrow_schema(_parse_datatype_string(schema))

    def run(a: pa.Table, b: pa.Table) -> pa.Table:
        with np.errstate(over="ignore"):
            out = fn(a, b) if a.num_rows else {f.name: [] for f in arrow}
            done = pa.Table.from_arrays([_array(out[f.name], f.type) for f in arrow], schema=arrow)
            del out
            give_back()
            return done

    return left.groupBy("bucket").cogroup(right.groupBy("bucket")).applyInArrow(run, schema)


PIECES = {"h": np.dtype("<u8"), **MARKS}
PIECE_SCHEMA = "bucket int, h binary, doc binary, tag binary, start binary, span binary, bytes binary"


def _cut(edges: DataFrame, texts: DataFrame, buckets: int) -> DataFrame:
    """The bytes of every edge context, by anchor."""

    def run(docs: pa.Table, table: pa.Table) -> dict:
        x = _take(table, PIECES)
        order = np.lexsort((x["h"], x["tag"], x["doc"]))
        x = {n: v[order] for n, v in x.items()}
        wanted, where, data = ranges(x["doc"], x["tag"]), [], []
        for doc, tag, text in zip(docs["doc_id"].fill_null(NULL_ID).to_pylist(), docs["tag"].to_pylist(), docs["text"]):
            # rows that repeat a document are cut once
            lo, hi = wanted.pop((doc, tag), (0, 0))
            if hi > lo:
                raw = text.as_py().encode()
                for j in range(lo, hi):
                    a = int(x["start"][j])
                    where.append(j)
                    data.append(raw[a : a + int(x["span"][j])])
        w = np.array(where, np.int64)
        key = (mix64(x["h"][w]) % np.uint64(buckets)).astype(np.int64)
        out = scatter(key, {n: x[n][w] for n in PIECES})
        pieces: dict[int, list[bytes]] = {}
        for k, d in zip(key.tolist(), data):
            pieces.setdefault(k, []).append(d)
        out["bytes"] = [b"".join(pieces[k]) for k in out["bucket"].tolist()]
        return out

    return _cogroup(texts, edges.where("doc is not null"), run, PIECE_SCHEMA)


def first_occurrences(text: bytes, owner: np.ndarray, begin: np.ndarray, valid: np.ndarray, length: int) -> np.ndarray:
    """For each byte position: does a valid string start there that a valid string of smaller (owner, begin) equals?"""
    order = np.array(suffix_array(text), np.int64)
    same = equal_windows(text, order, length)
    # strings that run out of the text can stand between equal ones only at the front of their run
    run = np.cumsum(~same) - 1
    use = valid[order]
    at, run = order[use], run[use]
    by = np.lexsort((begin[at], owner[at], run))
    at, run = at[by], run[by]
    later = np.zeros(len(text), bool)
    lead = _runs(run)
    head = np.maximum.accumulate(np.where(lead, np.arange(len(at)), 0))
    later[at] = ~lead & ((owner[at] != owner[at[head]]) | (begin[at] != begin[at[head]]))
    return later


def _settle(pieces: DataFrame, length: int, buckets: int) -> DataFrame:
    """Covered intervals among the edge contexts of each anchor."""

    def run(table: pa.Table) -> dict:
        x = _take(table, PIECES)
        buf = np.frombuffer(b"".join(table["bytes"].to_pylist()), np.uint8)
        offs = np.concatenate(([0], np.cumsum(x["span"].astype(np.int64))))
        found: list[dict[str, np.ndarray]] = []
        if len(buf):
            n = x["span"] - length + 1
            piece = np.repeat(np.arange(len(n)), n)
            w = offs[:-1][piece] + np.arange(n.sum()) - (np.cumsum(n) - n)[piece]
            sums = prefix_sums(buf)
            hashes = span_hash(sums, w, w + length) ^ mix64(x["h"][piece])
            order = np.argsort(hashes, kind="stable")
            s = hashes[order]
            twin = np.zeros(len(s), bool)
            twin[1:] = s[1:] == s[:-1]
            twin[:-1] |= s[1:] == s[:-1]
            repeated = np.zeros(len(s), bool)
            repeated[order] = twin
            at = np.flatnonzero(repeated)
            # trim every piece to the strings that have a twin
            first = np.flatnonzero(_runs(piece[at]))
            last = np.append(first[1:], len(at)) - 1
            p, a, z = piece[at[first]], w[at[first]], w[at[last]] + length if len(at) else w[:0]
            h, doc, tag, begin = x["h"][p], x["doc"][p], x["tag"][p], x["start"][p] + (a - offs[:-1][p])
            body = span_hash(sums, a, z)
            order = np.lexsort((begin, tag, doc, body, h))
            p, a, z, h, doc, tag, begin, body = (v[order] for v in (p, a, z, h, doc, tag, begin, body))
            lead = _runs(h, body)
            copy = ~lead & _runs(h, body, doc, tag, begin)
            found.append({"doc": doc[copy], "tag": tag[copy], "start": begin[copy], "span": (z - a)[copy]})
            # an anchor with one trimmed text needs no order, unless the text repeats itself
            new_h = _runs(h)
            kinds = np.add.reduceat(lead, np.flatnonzero(new_h))[np.cumsum(new_h) - 1] if len(h) else np.zeros(0, np.int64)
            inner = _repeats_itself(hashes, piece, w, p, a, z, length)
            todo = np.flatnonzero(lead & ((kinds > 1) | inner))
            lengths = (z - a)[todo]
            groups = np.cumsum(_runs(h[todo])) if len(todo) else todo
            lo = 0
            while lo < len(todo):
                hi, size = lo, 0
                while hi < len(todo) and (size < ARRAY_BYTES or groups[hi] == groups[hi - 1]):
                    size += int(lengths[hi])
                    hi += 1
                t = todo[lo:hi]
                found.append(_array_covers(buf, a[t], z[t], doc[t], tag[t], begin[t], length))
                lo = hi
        out = {n: np.concatenate([f[n] for f in found]).astype(t) if found else np.zeros(0, t) for n, t in MARKS.items()}
        rows = scatter(home(out["doc"], out["tag"], buckets), out)
        return {"bucket": rows["bucket"]} | {f"c_{n}": rows[n] for n in MARKS}

    return group_tables(pieces, ["bucket"], run, COVERS)


def _repeats_itself(hashes, piece, w, p, a, z, length) -> np.ndarray:
    """Does a string occur twice within the same piece?"""
    order = np.lexsort((hashes, piece))
    twice = np.zeros(len(order), bool)
    twice[1:] = (hashes[order][1:] == hashes[order][:-1]) & (piece[order][1:] == piece[order][:-1])
    return np.isin(p, piece[order][twice])


def _array_covers(buf, a, z, doc, tag, begin, length) -> dict[str, np.ndarray]:
    """Suffix array over some pieces: intervals of strings that occur earlier."""
    n = z - a
    piece = np.repeat(np.arange(len(n)), n)
    inside = np.arange(n.sum()) - (np.cumsum(n) - n)[piece]
    text = buf[a[piece] + inside].tobytes()
    start = begin[piece] + inside
    by = np.lexsort((tag, doc))
    owner = np.empty(len(doc), np.int64)
    owner[by] = np.cumsum(_runs(doc[by], tag[by]))
    later = first_occurrences(text, owner[piece], start, inside <= (n - length)[piece], length)
    at = np.flatnonzero(later)
    if not len(at):
        return {n: np.zeros(0, t) for n, t in MARKS.items()}
    cut = np.concatenate(([True], (np.diff(at) != 1) | (piece[at[1:]] != piece[at[:-1]])))
    first = np.flatnonzero(cut)
    last = np.append(first[1:], len(at)) - 1
    own = piece[at[first]]
    return {"doc": doc[own], "tag": tag[own], "start": start[at[first]], "span": start[at[last]] - start[at[first]] + length}


def merged(start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Union of half-open intervals (touching ones joined) as sorted starts and ends."""
    if not len(start):
        return start, end
    o = np.argsort(start, kind="stable")
    start, reach = start[o], np.maximum.accumulate(end[o])
    first = np.concatenate(([True], start[1:] > reach[:-1]))
    return start[first], reach[np.append(np.flatnonzero(first)[1:], len(start)) - 1]


RESULT = "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string, spans array<struct<start:bigint,stop:bigint>>, kept_text string"


def remove_covered(docs: DataFrame, covers: DataFrame, buckets: int, with_text: bool = False, least_run: int = 0) -> DataFrame:
    """Take covered byte intervals out of documents; runs shorter than least_run stay.

    Only documents that may have an interval (by a filter of fixed size) are shuffled.
    """
    spark = docs.sparkSession
    share = spark.sparkContext.broadcast
    bits = share(_ids_in(covers, "c_", filter_bits(docs)))

    def apply(rows: pa.Table, table: pa.Table) -> dict:
        x = _take(table, MARKS, "c_")
        order = np.lexsort((x["start"], x["tag"], x["doc"]))
        start, end = x["start"][order].astype(np.int64), (x["start"][order].astype(np.int64) + x["span"][order])
        found = ranges(x["doc"][order], x["tag"][order])
        out: dict[str, list] = {n.split()[0]: [] for n in ("n_bytes", "n_removed", "n_spans", "kept_sha256", "spans", "kept_text")}
        for doc, tag, text in zip(rows["doc_id"].fill_null(NULL_ID).to_pylist(), rows["tag"].to_pylist(), rows["text"]):
            raw = text.as_py().encode()
            lo, hi = found.get((doc, tag), (0, 0))
            a, z = merged(start[lo:hi], end[lo:hi])
            wide = z - a > max(least_run - 1, 0)
            a, z = a[wide], z[wide]
            edge = [0, *np.stack((a, z), axis=1).reshape(-1).tolist(), len(raw)]
            left = b"".join(raw[edge[j] : edge[j + 1]] for j in range(0, len(edge), 2))
            out["n_bytes"].append(len(raw))
            out["n_removed"].append(len(raw) - len(left))
            out["n_spans"].append(len(a))
            out["kept_sha256"].append(hashlib.sha256(left).hexdigest())
            out["spans"].append([{"start": s, "stop": t} for s, t in zip(a.tolist(), z.tolist())])
            out["kept_text"].append(left.decode(errors="replace") if with_text else None)
        return out | {"doc_id": rows["doc_id"]}

    touched = _cogroup(_texts(docs, bits, buckets), covers, apply, RESULT)

    def clean(batch: pa.RecordBatch):
        ids, tags = keys_of(batch)
        keep = pa.array(np.flatnonzero(~passes(bits.value, ids ^ tags)))
        if len(keep):
            n = len(keep)
            yield {
                "doc_id": batch.column("doc_id").take(keep),
                "n_bytes": batch.column("n_bytes").take(keep),
                "n_removed": np.zeros(n, np.int64),
                "n_spans": np.zeros(n, np.int64),
                "kept_sha256": batch.column("sha").take(keep),
                "spans": [[]] * n,
                "kept_text": batch.column("text").take(keep) if with_text else [None] * n,
            }

    whole = F.coalesce("text", F.lit(""))
    digested = tagged(docs).select("doc_id", "tag", whole.alias("text") if with_text else F.lit(None).cast("string").alias("text"), F.octet_length(whole).cast("bigint").alias("n_bytes"), F.sha2(whole, 256).alias("sha"))
    return touched.unionByName(map_batches(digested, clean, RESULT))


def repeated_bytes(docs: DataFrame, length: int = LENGTH, k: int = GRAM, with_text: bool = False) -> DataFrame:
    """Per document row: doc_id, n_bytes, n_removed, n_spans, kept_sha256, spans, kept_text.

    kept_text (bytes that do not decode are replaced) is null unless asked for.
    """
    spark = docs.sparkSession
    buckets = buckets_for(docs, 4 << 20)
    marks = stored(spark, _meet_anchors(_find_anchors(docs, length, k, buckets), buckets), "marks")
    share = spark.sparkContext.broadcast
    texts = _texts(docs, share(_ids_in(marks, "", filter_bits(docs))), buckets)
    settled = stored(spark, _settle(_cut(marks.select("bucket", *PIECES), texts, buckets), length, buckets), "covers")
    covers = marks.where("c_doc is not null").select(*settled.columns).unionByName(settled)
    return remove_covered(docs, covers, buckets, with_text)
