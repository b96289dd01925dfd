"""Near-duplicate documents by a signature-coordinate inverted join.

Every distinct shingle set gets a minhash signature of `coords` 32-bit values.  Two sets at the
link threshold agree in so many coordinates that fewer than `match` agreements are more
than five standard deviations away.  Sets are posted under (coordinate, value) pairs, rarest first: two sets with
`match` agreements share one of their coords - match + 1 rarest pairs under any common order, so
only that prefix is posted.  The order comes from a count sketch of fixed size, which any input
fills.  Lists of a pair's value are merged bucket by bucket:

*  a list of up to `short` sets gives the pairs of its first set, and its other pairs where those
   have left two members in different components;
*  a longer list (a template, a large group of near copies) gives no pairs of its own.  Its members
   are compared with its first set, the pivot.  Two members that both link with the pivot are in
   one component already.  For any other pair at the threshold, of sizes n and m and differing from
   the pivot in D and E shingles, the two differences must share at least
   (D + E - (n + m) * (1 - t) / (1 + t)) / 2 shingles, which is positive; so each member posts only
   the rarest part of its difference (a prefix filter again), and near copies that were edited in
   different places never meet.  Members that are in one component by then are not paired.

Candidate pairs are screened by counting all signature agreements and then confirmed on the full
64-bit shingle sets.  Components of the confirmed links are found by label propagation in tables.
Equal sets (by two independent 64-bit keys and the size) are one node from the start, so groups of
copies cost one row each.

Edge cases: null, empty or blank texts have no shingles and are linked with nothing; a text of
fewer than `k` words is one shingle of all its words; ties go to the smaller id; repeated rows are
equal sets; null doc_ids rank after all others (a component of null ids only has component_id
null); an empty table gives an empty result; further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farspread.llm.frames import buckets_for, components, filter_bits, group_tables, map_batches, membership, passes, pick, scatter, stored, text_digest
from farspread.llm.textkit import LOWER, NONSPACE, mix64, prefix_sums, shingle_hash, slabs, span_hash, word_spans

SHINGLE = 5
COORDS = 64
SHORT = 32
#: Standard deviations by which a pair at the threshold may fall short of its expected agreements.
SIGMAS = 5.7
#: Slots of the count sketch that orders coordinate values (256k counters, whatever the input).
SKETCH = 1 << 18
#: The same for the shingles of differences, of which there are more.
DELTA_SKETCH = 1 << 20
_RNG = np.random.Generator(np.random.PCG64(4711))
_MUL = (_RNG.integers(0, 1 << 31, COORDS) * 2 + 1).astype(np.uint32)
_XOR = _RNG.integers(0, 1 << 32, COORDS).astype(np.uint32)


def shingle_sets(text: pa.Array, k: int):
    """Yield (first row, end row, distinct shingle hashes by row, first of each row: rows + 1)."""
    for lo, hi, buf, offs in slabs(text):
        low = LOWER[buf]
        start, end, first = word_spans(low, offs, NONSPACE)
        sh, of = shingle_hash(span_hash(prefix_sums(low), start, end), first, k)
        row = np.repeat(np.arange(hi - lo), np.diff(of))
        order = np.lexsort((sh, row))
        sh, row = sh[order], row[order]
        keep = np.ones(len(sh), bool)
        keep[1:] = (sh[1:] != sh[:-1]) | (row[1:] != row[:-1])
        sh, row = sh[keep], row[keep]
        yield lo, hi, sh, np.concatenate(([0], np.cumsum(np.bincount(row, minlength=hi - lo))))


def signature(sets: np.ndarray, first: np.ndarray) -> np.ndarray:
    """(rows, coords) minhash values; rows without shingles are zero."""
    n = np.diff(first)
    out = np.zeros((len(n), COORDS), np.uint32)
    has = np.flatnonzero(n)
    if len(has):
        x = (sets >> np.uint64(32)).astype(np.uint32)
        for c in range(COORDS):
            out[has, c] = np.minimum.reduceat((x ^ _XOR[c]) * _MUL[c], first[:-1][has])
    return out


#: What makes the two keys of a set independent.
_TWIST = (np.uint64(0), np.uint64(0x5851F42D4C957F2D))


def set_keys(sets: np.ndarray, first: np.ndarray, second: bool = False) -> np.ndarray:
    """64-bit key of each set, independent of order; with the second key and the size it stands for the set."""
    n = np.diff(first)
    out = np.zeros(len(n), np.uint64)
    has = np.flatnonzero(n)
    if len(has):
        out[has] = mix64(np.add.reduceat(mix64(sets ^ _TWIST[second]), first[:-1][has]) ^ mix64(n[has].astype(np.uint64)))
    return out.view(np.int64)


#: Keys shared by different sets, of which n**2 / 2**65 are expected; far more than that are an error.
MOST_CLASHES = 1 << 16


def _distinct_sets(spark, rows: DataFrame) -> tuple[DataFrame, DataFrame, np.ndarray]:
    """(rows, one row per distinct set, clashing keys): sets are equal if both keys and the size are.

    A key that stands for several sets is replaced, in the rows and wherever it is computed again, by
    key XOR second key.
    """

    def grouped(of: DataFrame) -> tuple[DataFrame, list[int]]:
        one = [F.min("doc_id").alias("least_id"), F.max("n_shingles").alias("n_shingles"), F.min("sig").alias("sig")]
        alike = [F.min("n_shingles").alias("n_least"), F.min("check").alias("low"), F.max("check").alias("high")]
        sets = stored(spark, of.where("n_shingles > 0").groupBy("key").agg(*one, *alike), "sets")
        mixed = sets.where("low <> high or n_least <> n_shingles").select("key").limit(MOST_CLASHES + 1).collect()
        return sets.select("key", "least_id", "n_shingles", "sig"), [r["key"] for r in mixed]

    sets, mixed = grouped(rows)
    if mixed:
        if len(mixed) > MOST_CLASHES:
            raise RuntimeError("more clashing keys than chance can give")
        table = F.broadcast(spark.createDataFrame([(k,) for k in mixed], "clash bigint"))
        key = F.when(F.col("clash").isNull(), F.col("key")).otherwise(F.col("key").bitwiseXOR(F.col("check")))
        rows = stored(spark, rows.join(table, rows["key"] == F.col("clash"), "left").withColumn("key", key).drop("clash"), "signatures")
        sets, again = grouped(rows)
        if again:
            raise RuntimeError("keys still clash")
    return rows, sets, np.array(mixed, np.int64)


def _described(docs: DataFrame, k: int) -> DataFrame:
    def run(batch: pa.RecordBatch):
        for lo, hi, sets, first in shingle_sets(batch.column("text"), k):
            sig = signature(sets, first)
            yield {
                "doc_id": batch.column("doc_id").slice(lo, hi - lo),
                "n_shingles": np.diff(first),
                "digest": batch.column("digest").slice(lo, hi - lo),
                "key": set_keys(sets, first),
                "check": set_keys(sets, first, True),
                "sig": [x.tobytes() for x in sig],
            }

    rows = pick(docs, "doc_id", "text").withColumn("digest", text_digest(F.col("text")))
    return map_batches(rows, run, "doc_id bigint, n_shingles bigint, digest bigint, key bigint, check bigint, sig binary")


def _signatures(batch) -> np.ndarray:
    return np.frombuffer(b"".join(batch.column("sig").to_pylist()), np.uint32).reshape(-1, COORDS)


def _pairs_of(sig: np.ndarray) -> np.ndarray:
    """64-bit code of every (coordinate, value)."""
    return mix64((np.arange(COORDS, dtype=np.uint64)[None, :] << np.uint64(32)) | sig.astype(np.uint64))


def _sketch(frame: DataFrame, codes, *columns: str, slots: int = SKETCH) -> np.ndarray:
    """How often 64-bit codes occur, in a fixed number of counters summed over all rows on executors.

    A task sends only the counters it has used, so small tasks send little.
    """

    def count(batches):
        total = np.zeros(slots, np.int32)
        with np.errstate(over="ignore"):
            for b in batches:
                if b.num_rows:
                    total += np.bincount((codes(b) & np.uint64(slots - 1)).astype(np.int64).reshape(-1), minlength=slots).astype(np.int32)
        used = np.flatnonzero(total)
        size = slots // 64
        rows = scatter(used // size, {"at": (used % size).astype(np.int32), "counts": total[used]})
        if len(used):
            yield pa.RecordBatch.from_arrays([pa.array(rows["bucket"]), pa.array(rows["at"], pa.binary()), pa.array(rows["counts"], pa.binary())], names=["block", "at", "counts"])

    def add(table: pa.Table) -> dict:
        at, n = (np.frombuffer(b"".join(table[c].to_pylist()), np.int32) for c in ("at", "counts"))
        return {"block": table["block"][:1], "counts": [np.bincount(at, n, slots // 64).astype(np.int64).tobytes()]}

    rows = group_tables(frame.select(*columns).mapInArrow(count, "block int, at binary, counts binary"), ["block"], add, "block int, counts binary").collect()
    out = np.zeros((64, slots // 64), np.int64)
    for r in rows:
        out[r["block"]] = np.frombuffer(r["counts"], np.int64)
    return out.reshape(-1)


def _coordinate_codes(batch) -> np.ndarray:
    return _pairs_of(_signatures(batch))


def _posted(sets: DataFrame, counts, prefix: int, buckets: int) -> DataFrame:
    def run(batch: pa.RecordBatch):
        code = _pairs_of(_signatures(batch))
        weight = counts.value[(code & np.uint64(SKETCH - 1)).astype(np.int64)].astype(np.uint64)
        # rarest first; ties by the code itself, so that the order is the same for all sets
        rank = np.lexsort((code, weight), axis=1)[:, :prefix]
        chosen = np.take_along_axis(code, rank, axis=1)
        keys = batch.column("key").to_numpy()
        flat, owner = chosen.reshape(-1), np.repeat(keys, prefix)
        yield scatter((flat % np.uint64(buckets)).astype(np.int64), {"code": flat, "owner": owner})

    return map_batches(sets.select("key", "sig"), run, "bucket int, code binary, owner binary")


def _lists(code: np.ndarray, owner: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted by code and owner without repeats: (owner, first of each list, length of each list)."""
    order = np.lexsort((owner, code))
    code, owner = code[order], owner[order]
    keep = np.ones(len(code), bool)
    keep[1:] = (code[1:] != code[:-1]) | (owner[1:] != owner[:-1])
    code, owner = code[keep], owner[keep]
    first = np.flatnonzero(np.concatenate(([True], code[1:] != code[:-1]))) if len(code) else np.zeros(0, np.int64)
    return owner, first, np.diff(np.append(first, len(code)))


#: What a pair of a list is: its first set with a member (short or long list), or two other members of a short list.
SPOKE, STAR, RIM = 0, 1, 2


def _merge_lists(posted: DataFrame, short: int) -> DataFrame:
    """(a, b, kind) pairs of each bucket's lists; long lists have pairs with their first set only."""

    def run(table: pa.Table) -> dict:
        code = np.frombuffer(b"".join(table["code"].to_pylist()), np.uint64)
        owner = np.frombuffer(b"".join(table["owner"].to_pylist()), np.int64)
        owner, first, n = _lists(code, owner)
        found: list[list[np.ndarray]] = [[np.zeros((0, 2), np.int64)] for _ in range(3)]
        for size in np.unique(n[n > 1]):
            at = first[n == size]
            members = owner[at[:, None] + np.arange(size)[None, :]]
            lead = np.stack((np.repeat(members[:, 0], size - 1), members[:, 1:].reshape(-1)), axis=1)
            found[STAR if size > short else SPOKE].append(lead)
            if 2 < size <= short:
                i, j = np.triu_indices(int(size) - 1, 1)
                found[RIM].append(np.stack((members[:, 1 + i].reshape(-1), members[:, 1 + j].reshape(-1)), axis=1))
        pairs = [np.unique(np.concatenate(f), axis=0) for f in found]
        every = np.concatenate(pairs)
        return {"a": every[:, 0], "b": every[:, 1], "kind": np.repeat(np.arange(3, dtype=np.int32), [len(p) for p in pairs])}

    return group_tables(posted, ["bucket"], run, "a bigint, b bigint, kind int")


def _screen(pairs: DataFrame, sets: DataFrame, match: int, percent: int) -> DataFrame:
    """Pairs whose sizes allow the threshold and whose signatures agree in `match` coordinates."""
    s = sets.select("key", "n_shingles", "sig")
    a = s.select(F.col("key").alias("a"), F.col("n_shingles").alias("n_a"), F.col("sig").alias("sig_a"))
    b = s.select(F.col("key").alias("b"), F.col("n_shingles").alias("n_b"), F.col("sig").alias("sig_b"))
    both = pairs.join(a, "a").join(b, "b").where(F.least("n_a", "n_b") * 100 >= F.greatest("n_a", "n_b") * percent)

    def run(batch: pa.RecordBatch):
        x, y = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint32).reshape(-1, COORDS) for c in ("sig_a", "sig_b"))
        keep = pa.array(np.flatnonzero((x == y).sum(axis=1) >= match))
        yield {n: batch.column(n).take(keep) for n in ("a", "b", "n_a", "n_b")}

    return map_batches(both, run, "a bigint, b bigint, n_a bigint, n_b bigint")


def _sets_of(docs: DataFrame, wanted: DataFrame, k: int, sizes: DataFrame, clashes: np.ndarray) -> DataFrame:
    """(key, body): the full shingle sets of the wanted nodes, one row each."""
    spark = docs.sparkSession
    ids = sizes.join(wanted, "key", "left_semi").select("least_id")
    bits = spark.sparkContext.broadcast(membership(ids, "least_id", filter_bits(docs)))

    def run(batch: pa.RecordBatch):
        ids = batch.column("doc_id").fill_null(0).to_numpy(zero_copy_only=False)
        keep = pa.array(np.flatnonzero(passes(bits.value, ids)))
        if len(keep):
            for lo, hi, sets, first in shingle_sets(batch.column("text").take(keep), k):
                key = set_keys(sets, first)
                yield {
                    "key": np.where(np.isin(key, clashes), key ^ set_keys(sets, first, True), key) if len(clashes) else key,
                    "body": [sets[a:z].tobytes() for a, z in zip(first[:-1], first[1:])],
                    "doc_id": batch.column("doc_id").take(keep).slice(lo, hi - lo),
                }

    bodies = map_batches(pick(docs, "doc_id", "text"), run, "key bigint, body binary, doc_id bigint")
    one = sizes.join(wanted, "key", "left_semi").select("key", "least_id")
    rows = bodies.join(one.withColumnRenamed("key", "k"), (F.col("key") == F.col("k")) & F.col("doc_id").eqNullSafe(F.col("least_id")))
    return rows.select("key", "body").dropDuplicates(["key"])


def _confirm(pairs: DataFrame, bodies: DataFrame, percent: int) -> DataFrame:
    """Pairs with 100 * intersection >= percent * union, counted on the full sets."""
    a = bodies.select(F.col("key").alias("a"), F.col("body").alias("body_a"))
    b = bodies.select(F.col("key").alias("b"), F.col("body").alias("body_b"))

    def run(batch: pa.RecordBatch):
        keep = []
        for i, (x, y) in enumerate(zip(batch.column("body_a").to_pylist(), batch.column("body_b").to_pylist())):
            x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
            at = np.searchsorted(x, y)
            at[at == len(x)] = 0
            common = int((x[at] == y).sum())
            if 100 * common >= percent * (len(x) + len(y) - common):
                keep.append(i)
        at = pa.array(np.array(keep, np.int64))
        yield {n: batch.column(n).take(at) for n in ("a", "b")}

    return map_batches(pairs.select("a", "b").join(a, "a").join(b, "b"), run, "a bigint, b bigint")


def _differences(stars: DataFrame, bodies: DataFrame, percent: int) -> DataFrame:
    """Each member of a long list against its pivot: linked or not, and the shingles in one of them only."""
    a = bodies.select(F.col("key").alias("a"), F.col("body").alias("body_a"))
    b = bodies.select(F.col("key").alias("b"), F.col("body").alias("body_b"))

    def run(batch: pa.RecordBatch):
        linked, delta, size = [], [], []
        for x, y in zip(batch.column("body_a").to_pylist(), batch.column("body_b").to_pylist()):
            x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
            d = np.setxor1d(x, y, assume_unique=True)
            union = (len(x) + len(y) + len(d)) // 2
            linked.append(100 * (union - len(d)) >= percent * union)
            delta.append(d.tobytes())
            size.append(len(y))
        yield {"a": batch.column("a"), "b": batch.column("b"), "linked": linked, "size": np.array(size, np.int64), "delta": delta}

    # a pivot has as many rows as its lists: the join on it reads files on both sides, so Spark can split it
    return map_batches(stars.join(b, "b").join(a, "a").select("a", "b", "body_a", "body_b"), run, "a bigint, b bigint, linked boolean, size bigint, delta binary")


def _delta_codes(batch) -> np.ndarray:
    pivot = batch.column("a").to_numpy().view(np.uint64)
    parts = [np.frombuffer(d, np.uint64) ^ mix64(pivot[i : i + 1]) for i, d in enumerate(batch.column("delta").to_pylist())]
    return mix64(np.concatenate(parts)) if parts else np.zeros(0, np.uint64)


POSTINGS = {"code": np.uint64, "owner": np.int64, "comp": np.int64, "size": np.int32, "apart": np.int32, "rank": np.int32}
#: Pairs held before repeats among them are dropped.
HELD = 1 << 20


def _star_pairs(apart: DataFrame, percent: int, buckets: int) -> DataFrame:
    """Pairs of members of one pivot, in different components so far, that share a shingle of the
    rarest part of their differences.

    Two members need o = (D + E - slack) / 2 common shingles, slack being the most they may differ
    in; in one order of all shingles the first common one then has rank D - o at most in the first
    and E - o at most in the second.
    """
    counts = apart.sparkSession.sparkContext.broadcast(_sketch(apart, _delta_codes, "a", "delta", slots=DELTA_SKETCH))

    def post(batch: pa.RecordBatch):
        out = {n: [] for n in POSTINGS}
        codes = _delta_codes(batch)
        at = 0
        for owner, comp, size, delta in zip(*(batch.column(n).to_pylist() for n in ("b", "comp", "size", "delta"))):
            n = len(delta) // 8
            code = codes[at : at + n]
            at += n
            # the most two members at the threshold can differ in, given this one's size
            slack = (100 - percent) / (100 + percent) * size * (1 + 100 / percent)
            code = code[np.lexsort((code, counts.value[(code & np.uint64(DELTA_SKETCH - 1)).astype(np.int64)]))][: int(slack) + 1]
            out["code"].append(code)
            out["owner"].append(np.full(len(code), owner))
            out["size"].append(np.full(len(code), size))
            out["apart"].append(np.full(len(code), n))
            out["rank"].append(np.arange(len(code)))
            out["comp"].append(np.full(len(code), comp))
        cols = {n: np.concatenate(v).astype(POSTINGS[n]) for n, v in out.items()}
        yield scatter((cols["code"] % np.uint64(buckets)).astype(np.int64), cols)

    def merge(table: pa.Table) -> dict:
        x = {n: np.frombuffer(b"".join(table[n].to_pylist()), t) for n, t in POSTINGS.items()}
        order = np.lexsort((x["owner"], x["apart"], x["code"]))
        x = {n: v[order] for n, v in x.items()}
        code = x["code"]
        first = np.flatnonzero(np.concatenate(([True], code[1:] != code[:-1]))) if len(code) else np.zeros(0, np.int64)
        ends = np.append(first[1:], len(code))
        out, held = [np.zeros((0, 2), np.int64)], 0
        for at, z in zip(first[ends - first > 1], ends[ends - first > 1]):
            owner, comp, size, apart, rank = (x[n][at:z].astype(np.int64) for n in ("owner", "comp", "size", "apart", "rank"))
            if (comp == comp[0]).all():
                continue
            for i in range(z - at - 1):
                # the first shingle that two members share stands early enough in both of them
                j = slice(i + 1, z - at)
                slack = (100 - percent) / (100 + percent) * (size[i] + size[j]) + 1e-6
                more = apart[j] - apart[i]
                ok = (2 * rank[i] <= slack - more) & (2 * rank[j] <= slack + more) & (comp[j] != comp[i])
                ok &= np.minimum(size[j], size[i]) * 100 >= np.maximum(size[j], size[i]) * percent
                k = i + 1 + np.flatnonzero(ok)
                if len(k):
                    out.append(np.stack((np.minimum(owner[k], owner[i]), np.maximum(owner[k], owner[i])), axis=1))
                    held += len(k)
                    if held > HELD:
                        out = [np.unique(np.concatenate(out), axis=0)]
                        held = 0
        pairs = np.unique(np.concatenate(out), axis=0)
        return {"a": pairs[:, 0], "b": pairs[:, 1]}

    schema = "bucket int, code binary, owner binary, comp binary, size binary, apart binary, rank binary"
    return group_tables(map_batches(apart, post, schema), ["bucket"], merge, "a bigint, b bigint").where("a <> b").distinct()


def least_match(percent: int) -> int:
    """Coordinates in which a pair at the threshold agrees, less SIGMAS standard deviations."""
    t = percent / 100
    return int(COORDS * t - SIGMAS * (COORDS * t * (1 - t)) ** 0.5)


def near_classes(docs: DataFrame, k: int = SHINGLE, percent: int = 85, short: int = SHORT) -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id, kept, set_key, digest (of the text)."""
    spark = docs.sparkSession
    buckets = buckets_for(docs, 8 << 20)
    match = least_match(percent)
    rows, sets, clashes = _distinct_sets(spark, stored(spark, _described(docs, k), "signatures"))
    counts = spark.sparkContext.broadcast(_sketch(sets, _coordinate_codes, "sig"))
    merged = stored(spark, _merge_lists(_posted(sets, counts, COORDS - match + 1, buckets), short), "lists")
    of = lambda kind: merged.where(F.col("kind") == kind).select("a", "b").distinct()
    stars = stored(spark, of(STAR), "stars")
    spokes = stored(spark, _screen(of(SPOKE), sets, match, percent), "spokes")
    ends = lambda pairs: pairs.select(F.explode(F.array("a", "b")).alias("key"))
    wanted = stored(spark, ends(spokes).union(ends(stars)).distinct(), "wanted")
    bodies = stored(spark, _sets_of(docs, wanted, k, sets, clashes), "bodies")
    apart = stored(spark, _differences(stars, bodies, percent), "differences")
    links = stored(spark, _confirm(spokes, bodies, percent).union(apart.where("linked").select("a", "b")), "links")
    # whatever these links have joined needs no further pair
    at = lambda comps, c: comps.select(F.col("node").alias(f"at_{c}"), F.col("comp").alias(f"comp_{c}"))
    comps = components(spark, links)
    named = of(RIM).join(at(comps, "a"), F.col("a") == F.col("at_a"), "left").join(at(comps, "b"), F.col("b") == F.col("at_b"), "left")
    open_rims = named.where(F.coalesce("comp_a", "a") != F.coalesce("comp_b", "b")).select("a", "b")
    open_rims = stored(spark, _screen(open_rims, sets, match, percent), "rims")
    rest = stored(spark, ends(open_rims).distinct().join(wanted, "key", "left_anti"), "wanted")
    bodies = bodies.union(stored(spark, _sets_of(docs, rest, k, sets, clashes), "bodies"))
    links = stored(spark, links.union(_confirm(open_rims, bodies, percent)), "links")
    if stars.limit(1).count():
        comps = components(spark, links)
        labelled = apart.join(at(comps, "b"), F.col("b") == F.col("at_b"), "left").select("a", "b", "size", "delta", F.coalesce("comp_b", "b").alias("comp"))
        open_stars = _screen(_star_pairs(stored(spark, labelled, "differences"), percent, buckets), sets, match, percent)
        links = stored(spark, links.union(_confirm(open_stars, bodies, percent)), "links")
    comps = components(spark, links)
    named = comps.join(sets.select(F.col("key").alias("node"), "least_id"), "node")
    head = named.groupBy("comp").agg(F.min("least_id").alias("component_id"))
    label = named.join(head, "comp").select(F.col("node").alias("key"), "component_id")
    label = stored(spark, sets.join(label, "key", "left").select("key", F.coalesce("component_id", "least_id").alias("component_id")), "classes")
    linked = rows.where("n_shingles > 0").select("doc_id", "n_shingles", "key", "digest").join(label, "key")
    alone = rows.where("n_shingles = 0").select("key", "doc_id", "n_shingles", F.col("doc_id").alias("component_id"), "digest")
    out = linked.select("key", "doc_id", "n_shingles", "component_id", "digest").union(alone)
    return out.select("doc_id", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"), F.col("key").alias("set_key"), "digest")


def drop_near_copies(docs: DataFrame, **options) -> DataFrame:
    """One document of each group of near copies (the smallest doc_id), all columns kept.

    Rows are dropped by doc_id and text: rows that share an id with a dropped one, or have none, are judged by themselves.
    """
    gone = near_classes(docs, **options).where("not kept").select(F.col("doc_id").alias("__gone_id"), F.col("digest").alias("__gone_text")).distinct()
    return docs.join(gone, docs["doc_id"].eqNullSafe(gone["__gone_id"]) & (text_digest(docs["text"]) == gone["__gone_text"]), "left_anti")
