"""Training-data operators against brute force on small made-up tables, edge cases included."""

import hashlib
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from farspread.llm import chunk_dedup, decontaminate, exact_dedup, language, line_dedup, minhash_join, mixing, quality, suffix_dedup, toxicity
from farspread.llm.frames import components
from farspread.llm.suffix_groups import suffix_array

RNG = np.random.default_rng(12)
WORDS = ["".join(RNG.choice(list("abcdefghijklmnop"), RNG.integers(2, 8))) for _ in range(600)]
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def prose(rng, n):
    return " ".join(rng.choice(WORDS, n))


def corpus():
    """Copies, near copies, shared passages, nulls, empty and long texts, repeated rows."""
    rng = np.random.default_rng(3)
    base = [prose(rng, int(rng.integers(20, 160))) for _ in range(40)]
    passage = prose(rng, 70)
    texts = list(base)
    texts += [base[0]] * 6 + [base[1]] * 2
    for i in range(2, 12):
        w = base[i].split()
        w[int(rng.integers(len(w)))] = "changed"
        texts.append(" ".join(w))
    texts += [f"{prose(rng, 25)} {passage} {prose(rng, 25)}" for _ in range(6)]
    texts += ["", None, None, "   \n\t ", "one", "ONE", "two words", "é", passage, prose(rng, 9000), "ab" * 400, "line\nline two\nline three\n" + base[0], "line\nline two\nother"]
    rows = [(int(i), t, "en", ["a", "b", None, "c"][i % 4], None) for i, t in enumerate(texts)]
    return rows + [rows[3], (None, base[5], None, None, None)]


@pytest.fixture(scope="module")
def docs(spark):
    extra = [(*r, i, "x") for i, r in enumerate(corpus())]
    df = spark.createDataFrame(extra, SCHEMA + ", size bigint, bucket string")
    return df.select("*", F.lit(1).alias("key"), F.lit("k").alias("node"), F.lit(2).alias("kept")).repartition(3)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def rows_of(df):
    return [tuple(r) for r in df.collect()]


def text_rows():
    return [(r[0], r[1]) for r in corpus()]


def test_suffix_array_orders_all_suffixes():
    rng = np.random.default_rng(5)
    for _ in range(400):
        s = bytes(rng.choice(list([b"a", b"ab", b"abc", bytes(range(97, 120))][int(rng.integers(4))]), int(rng.integers(0, 50))).astype(np.uint8))
        assert suffix_array(s) == sorted(range(len(s)), key=lambda i: s[i:])


def test_exact_classes(docs, none):
    got = exact_dedup.exact_classes(docs).collect()
    assert len(got) == len(corpus())
    groups = {}
    for i, t in text_rows():
        groups.setdefault(t or "", []).append(i)
    shas = {hashlib.sha256(t.encode()).hexdigest(): v for t, v in groups.items()}
    for r in got:
        own = shas[r["text_sha256"]]
        ids = [i for i in own if i is not None]
        assert r["doc_id"] in own and r["group_size"] == len(own) and r["keep_id"] == max(ids, default=None)
        assert r["kept"] == (r["doc_id"] == r["keep_id"])
    kept = exact_dedup.drop_exact_copies(docs)
    assert kept.columns == docs.columns
    assert sorted(r["text"] or "" for r in kept.dropDuplicates(["doc_id"]).collect()) == sorted(groups)
    assert exact_dedup.exact_classes(none).count() == 0


def test_fingerprints_compose():
    a, b = b"hello " * 3000, b"world" * 2000
    with np.errstate(over="ignore"):
        f = [tuple(int(v) for v in exact_dedup.fingerprints(np.frombuffer(x, np.uint8), np.array([0, len(x)]))[0]) for x in (a, b, a + b)]
    assert exact_dedup.combine(f[0], f[1], len(b)) == f[2]
    assert f[0] == tuple(sum(c * pow(base, len(a) - 1 - i, p) for i, c in enumerate(a)) % p for p, base in zip(exact_dedup.PRIMES, exact_dedup.BASES))


def test_equal_fingerprints_of_different_texts_are_parted(docs, monkeypatch):
    monkeypatch.setattr(exact_dedup, "fingerprints", lambda buf, offs: np.zeros((len(offs) - 1, 3), np.uint64))
    got = exact_dedup.exact_classes(docs.repartition(1)).groupBy("text_sha256").agg(F.countDistinct("keep_id").alias("n")).where("n > 1").count()
    assert got == 0


NEAR = re.compile(r"[^\x20\x09-\x0D]+")


def near_brute(rows, percent):
    sets = []
    for _, t in rows:
        w = NEAR.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({tuple(w[i : i + 5]) for i in range(max(len(w) - 4, 1))} if w else set())
    par = list(range(len(rows)))

    def find(x):
        while par[x] != x:
            x = par[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * len(sets[i] | sets[j]):
                par[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[find(i)] = min(least.get(find(i), d), d)
    return sorted(((d, len(sets[i]), least.get(find(i)) if sets[i] else d) for i, (d, _) in enumerate(rows)), key=str)


@pytest.mark.parametrize("percent,short", [(85, 48), (80, 48), (85, 1)])
def test_near_classes(docs, none, percent, short):
    got = minhash_join.near_classes(docs, percent=percent, short=short)
    assert sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in got.collect()), key=str) == near_brute(text_rows(), percent)
    assert minhash_join.near_classes(none).count() == 0


def test_clashing_set_keys_are_parted(docs, monkeypatch):
    """All sets get one key: the second key and the size still tell them apart."""
    real = minhash_join.set_keys
    monkeypatch.setattr(minhash_join, "set_keys", lambda sets, first, second=False: real(sets, first, True) if second else np.full(len(first) - 1, 77))
    got = minhash_join.near_classes(docs)
    assert sorted(((r["doc_id"], r["n_shingles"], r["component_id"]) for r in got.collect()), key=str) == near_brute(text_rows(), 85)


def test_near_copies_of_one_base(spark):
    """A long list: many differently edited copies of one text, close and far ones."""
    rng = np.random.default_rng(8)
    base, rows = prose(rng, 120).split(), []
    for i in range(150):
        w = list(base)
        for _ in range(int(rng.integers(0, 7))):
            w[int(rng.integers(len(w)))] = f"x{int(rng.integers(10**6))}"
        rows.append((i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    for short in (4, 48):
        got = minhash_join.near_classes(df, short=short).select("doc_id", "n_shingles", "component_id")
        assert sorted(rows_of(got), key=str) == near_brute(rows, 85)
    assert minhash_join.drop_near_copies(df).count() == len({c for _, _, c in near_brute(rows, 85)})


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(0, 40)] + [(100, 101), (103, 101), (7, 7), (200, 201), (200, 201)], "a bigint, b bigint")
    got = dict(rows_of(components(spark, edges)))
    assert {got[i] for i in range(41)} == {0} and got[103] == 100 and got[201] == 200
    assert components(spark, edges.where("a < 0")).count() == 0


def cut_brute(rows, length):
    first, out = {}, {}
    for d, t in sorted({r for r in rows}, key=lambda r: (r[0] is not None, r[0] or 0)):
        b = (t or "").encode()
        gone = np.zeros(len(b), bool)
        for i in range(len(b) - length + 1):
            w = b[i : i + length]
            if first.setdefault(w, (d, i)) != (d, i):
                gone[i : i + length] = True
        left = bytes(np.frombuffer(b, np.uint8)[~gone])
        runs = int((gone & ~np.concatenate(([False], gone[:-1]))).sum()) if len(b) else 0
        out[(d, t or "")] = (len(b), int(gone.sum()), runs, hashlib.sha256(left).hexdigest())
    return out


@pytest.mark.parametrize("hot", [8, 2])
def test_repeated_bytes(docs, none, hot, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "HOT", hot)
    want = cut_brute(text_rows(), 100)
    got = suffix_dedup.repeated_bytes(docs, with_text=True).collect()
    assert len(got) == len(corpus())
    values = {(k[0], v) for k, v in want.items()}
    for r in got:
        assert (r["doc_id"], (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"])) in values
        assert hashlib.sha256(r["kept_text"].encode()).hexdigest() == r["kept_sha256"]
    assert suffix_dedup.repeated_bytes(none).count() == 0


def test_repeated_chunks(docs, none):
    got = {r["doc_id"]: r for r in chunk_dedup.repeated_chunks(docs).collect()}
    by_id = dict(text_rows())
    for d, r in got.items():
        raw = (by_id[d] or "").encode()
        left = b"".join(raw[a:z] for a, z in zip([0] + [s["stop"] for s in r["spans"]], [s["start"] for s in r["spans"]] + [len(raw)]))
        assert r["n_bytes"] == len(raw) and hashlib.sha256(left).hexdigest() == r["kept_sha256"] and r["n_removed"] == len(raw) - len(left)
    first_copy, later = 0, 41
    assert by_id[first_copy] == by_id[later] and got[first_copy]["n_removed"] == 0 and got[later]["n_removed"] == got[later]["n_bytes"]
    shared = [d for d, t in by_id.items() if t and d is not None and 58 <= d < 64]
    assert sum(got[d]["n_removed"] > 200 for d in shared) == len(shared) - 1
    assert chunk_dedup.repeated_chunks(none).count() == 0


def test_repeated_chunks_against_brute_force(docs):
    """Chunks of every text on its own, first occurrences in order of id and place, runs of later ones."""
    rows = sorted({(d, t or "") for d, t in text_rows()}, key=lambda r: (r[0] is not None, r[0] or 0))
    seen, want = {}, {}
    for d, t in rows:
        raw, runs = t.encode(), []
        with np.errstate(over="ignore"):
            _, start, end = chunk_dedup.chunks(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]))
        for a, z in zip(start.tolist(), end.tolist()):
            if seen.setdefault(raw[a:z], (d, a)) != (d, a):
                if runs and runs[-1][1] == a:
                    runs[-1][1] = z
                else:
                    runs.append([a, z])
        want[(d, len(raw))] = [(a, z) for a, z in runs if z - a >= chunk_dedup.LEAST_RUN]
    got = chunk_dedup.repeated_chunks(docs).collect()
    assert len(got) == len(corpus())
    assert {(r["doc_id"], r["n_bytes"]): [(p["start"], p["stop"]) for p in r["spans"]] for r in got} == want
    assert all(r["n_spans"] == len(r["spans"]) and r["n_removed"] == sum(p["stop"] - p["start"] for p in r["spans"]) for r in got)


def test_documents_that_share_an_id_are_cut_apart(spark):
    """A repeated id, or none, with another text: each text is judged and cut by itself."""
    rng = np.random.default_rng(50)
    fresh, shared, tail = prose(rng, 120), prose(rng, 40), prose(rng, 60)
    rows = [(1, prose(rng, 30) + " " + shared), (2, fresh), (2, tail + " " + shared), (None, prose(rng, 90)), (None, shared + tail), (2, fresh)]
    digest = lambda t: (xxhash.xxh64(t, seed=42).intdigest() + (1 << 63)) % (1 << 64) - (1 << 63)
    order = sorted(set(rows), key=lambda r: (r[0] is not None, r[0] or 0, digest(r[1])))
    want = {order[i]: v for (i, _), v in cut_brute([(i, t) for i, (_, t) in enumerate(order)], 100).items()}
    df = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(2)
    assert digest(fresh) == df.select(F.xxhash64(F.lit(fresh))).first()[0]
    got = suffix_dedup.repeated_bytes(df, with_text=True).collect()
    assert sorted(((r["doc_id"], r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in got), key=str) == sorted(((r[0], *want[r]) for r in rows), key=str)
    assert sum(v[1] > 0 for v in want.values()) >= 2
    texts = {(i, len(t)): t.encode() for i, t in rows}
    for r in chunk_dedup.repeated_chunks(df).collect():
        raw, cuts = texts[(r["doc_id"], r["n_bytes"])], [x for p in r["spans"] for x in (p["start"], p["stop"])]
        edge = [0, *cuts, len(raw)]
        assert hashlib.sha256(b"".join(raw[edge[j] : edge[j + 1]] for j in range(0, len(edge), 2))).hexdigest() == r["kept_sha256"]
        assert fresh.encode() != raw or r["n_removed"] == 0


def test_chunks_resist_shifts():
    rng = np.random.default_rng(2)
    body = bytes(rng.integers(97, 123, 20_000, dtype=np.uint8))
    with np.errstate(over="ignore"):
        pieces = []
        for x in (body, b"inserted" + body):
            _, a, z = chunk_dedup.chunks(np.frombuffer(x, np.uint8), np.array([0, len(x)]))
            assert a[0] == 0 and z[-1] == len(x) and (a[1:] == z[:-1]).all() and (z - a).max() <= chunk_dedup.MOST
            pieces.append({x[i:j] for i, j in zip(a, z)})
    assert len(pieces[0] & pieces[1]) > 0.97 * len(pieces[0])


def test_repeated_lines(docs, none):
    got = line_dedup.repeated_lines(docs, with_text=True).collect()
    assert len(got) == len(corpus())
    by = {r["doc_id"]: r for r in got}
    n = len(text_rows()) - 2
    assert by[n - 1]["kept_text"] == "other" and by[n - 1]["n_removed"] == 2 and by[n - 2]["n_removed"] == 0
    assert all(r["n_removed"] == 0 for r in got if r["doc_id"] != n - 1)
    assert line_dedup.repeated_lines(none).count() == 0
    plan = line_dedup.repeated_lines(docs)._jdf.queryExecution().toString()
    assert not re.search("Python|Pandas|Arrow", plan)


def lines_brute(rows, window):
    """Every run of `window` lines or more, not all blank, against all that stands before it."""
    docs = [(d, t.split("\n")) for d, t in sorted({(d, t or "") for d, t in rows})]
    out = {}
    for k, (d, own) in enumerate(docs):
        gone = set()
        for i in range(len(own)):
            for m in range(k + 1):
                for j in range(i if m == k else len(docs[m][1])):
                    n = 0
                    while i + n < len(own) and j + n < len(docs[m][1]) and own[i + n] == docs[m][1][j + n]:
                        n += 1
                    if n >= window and any(x.strip(" ") for x in own[i : i + n]):
                        gone |= set(range(i, i + n))
        out[d] = "\n".join(x for i, x in enumerate(own) if i not in gone)
    return out


@pytest.mark.parametrize("window", [2, 3])
def test_repeated_lines_every_occurrence(spark, none, window):
    a, b = sorted(["one", "two"], key=lambda t: hashlib.md5(t.encode()).hexdigest())
    rng = np.random.default_rng(window)
    # the least line of the run occurred first with another neighbour
    rows = [(1, f"{a}\nother"), (2, f"{a}\n{b}"), (3, f"{a}\n{b}"), (4, None), (5, ""), (6, "\n\n\n")]
    rows += [(i, "\n".join(rng.choice(["", " ", "a", "b", "c", "d", "e"], int(rng.integers(1, 14)), p=[0.3, 0.1, 0.2, 0.1, 0.1, 0.1, 0.1]))) for i in range(10, 70)]
    got = line_dedup.repeated_lines(spark.createDataFrame([*rows, rows[2]], "doc_id bigint, text string"), window, with_text=True).collect()
    want = lines_brute(rows, window)
    assert len(got) == len(rows) + 1 and {r["doc_id"]: r["kept_text"] for r in got} == want
    assert window > 2 or want[3] == ""
    assert line_dedup.repeated_lines(none).count() == 0


def test_repeated_long_line(spark):
    long, short = prose(RNG, 50), prose(RNG, 49)
    rows = [(1, f"a\n{long}\nb"), (2, f"c\n{long}\nd"), (3, f"e\n{short}"), (4, f"{short}\nf"), (5, long), (6, "")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r["kept_text"] for r in line_dedup.repeated_lines(df, with_text=True, alone=50).collect()}
    assert got == dict(rows) | {2: "c\nd", 5: ""}
    assert all(r["n_removed"] == 0 for r in line_dedup.repeated_lines(df).collect())


def item_rows():
    w = corpus()[4][1].split()
    return [(1, " ".join(w[3:18])), (2, "two WORDS"), (3, None), (4, ""), (5, "never seen words at all in any of these texts here"), (None, " ".join(w[:12])), (1, " ".join(w[3:18]))]


@pytest.mark.parametrize("block", [1 << 24, 40])
def test_phrase_hits(spark, docs, none, block):
    pattern = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    words = lambda t: pattern.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    windows = {}
    for i, t in item_rows():
        w = words(t)
        for j in range(len(w) - min(10, len(w)) + 1) if w else ():
            windows.setdefault(tuple(w[j : j + min(10, len(w))]), set()).add(i)
    items = spark.createDataFrame(item_rows(), "item_id bigint, text string")
    want = []
    for d, t in text_rows():
        w, hit, own = words(t), set(), set()
        for g, ids in windows.items():
            for j in range(len(w) - len(g) + 1):
                if tuple(w[j : j + len(g)]) == g:
                    hit |= set(range(j, j + len(g)))
                    own |= ids
        own = sorted(str(x) for x in own if x is not None)
        want.append((d, len(w), len(hit), len(own), hashlib.sha256(",".join(own).encode()).hexdigest(), bool(hit)))
    got = decontaminate.phrase_hits(docs, items, block_bytes=block).drop("item_ids", "spans")
    assert sorted(rows_of(got), key=str) == sorted(want, key=str)
    assert decontaminate.phrase_hits(none, items).count() == 0
    assert decontaminate.phrase_hits(docs, items.limit(0)).where("contaminated").count() == 0
    bad = {d for d, _, h, *_ in want if h}
    assert {r["doc_id"] for r in decontaminate.drop_contaminated(docs, items).collect()} == {d for d, _ in text_rows()} - bad


def test_one_index_serves_many_test_sets(spark):
    """Small shards, one stored index, phrases whose words are common or missing, and a text longer than a shard."""
    rng = np.random.default_rng(60)
    common = [WORDS[i] for i in range(6)]
    texts = [" ".join(rng.choice(common, 80)) for _ in range(12)] + [prose(rng, 3000), "", None]
    rows = [(i, t) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(2)
    index = decontaminate.build_index(df, shard_bytes=700)
    assert index.shards.count() > 6
    for size, window in ((10, 10), (4, 4), (3, 10)):
        w = texts[3].split()
        items = [(1, " ".join(w[5 : 5 + size])), (2, " ".join(texts[12].split()[2000 : 2000 + size])), (3, "nowhere to be found " * 3), (4, " ".join(common[:2] * 2))]
        want = {i: {k for k, p in items if any(f" {g} " in f" {t or ''} " for g in {" ".join(p.split()[j : j + min(window, len(p.split()))]) for j in range(len(p.split()) - min(window, len(p.split())) + 1)})} for i, t in rows}
        for block in (1 << 24, 30):
            got = decontaminate.phrase_hits(index, spark.createDataFrame(items, "item_id bigint, text string"), window, block)
            assert {r["doc_id"]: set(r["item_ids"]) for r in got.collect()} == want


def test_class_samples_are_the_lowest_hashes(spark):
    from farspread.llm.labelled import sample_ids

    df = spark.range(4000).select(F.col("id").alias("doc_id"), (F.col("id") % 40 == 0).cast("int").alias("y"))
    df = df.union(spark.createDataFrame([(5, 1), (None, 1), (6, None)], "doc_id bigint, y int"))
    got = sample_ids(df, "y", 30)
    hashes = {r["id"]: r["h"] for r in spark.range(4000).select("id", F.xxhash64("id").alias("h")).collect()}
    for y in (0, 1):
        own = sorted((i for i in range(4000) if (i % 40 == 0) == bool(y) and i != 5), key=lambda i: (hashes[i], i))
        assert sorted(i for i, v in got.items() if v == y) == sorted(own[:30])
    with pytest.raises(ValueError):
        sample_ids(df, "y", 30, classes=1)
    assert sample_ids(df.limit(0), "y", 30) == {}


def test_proximity(spark):
    df = spark.createDataFrame([(1, "alpha x x beta"), (2, "alpha x x x x x beta"), (3, "beta alpha"), (4, None)], "doc_id bigint, text string")
    assert sorted(r["doc_id"] for r in decontaminate.proximity_hits(df, ["Alpha beta"], 3).collect()) == [1, 3]


def test_mix(docs, none):
    got = mixing.mix(docs).collect()
    assert len(got) == len(corpus())
    size = {}
    for (i, t), r in zip(text_rows(), corpus()):
        size[r[3]] = size.get(r[3], 0) + len(NEAR.findall(t or ""))
    order = sorted(size, key=lambda s: (s is None, (s or "").encode()))
    target = dict(zip(order, mixing.water_fill([size[s] for s in order], [1.0, 2.0, 3.0, 1.0], 3.0)))
    assert abs(sum(target.values()) - sum(size.values())) < 1e-6
    taken, largest = {}, {}
    for r in got:
        largest[r["source"]] = max(largest.get(r["source"], 0), r["size"])
        assert r["source_size"] == size[r["source"]] and abs(r["target"] - target[r["source"]]) < 1e-6 and 0 <= r["copies"] <= 3
        taken[r["source"]] = taken.get(r["source"], 0) + r["taken"]
    for s in order:
        assert abs(taken[s] - target[s]) <= 0.05 * target[s] + largest[s] / 2, s  # documents are not divisible
    again = mixing.mix(docs.repartition(5))
    assert sorted(rows_of(again), key=str) == sorted((tuple(r) for r in got), key=str)
    # several levels of blocks
    small = mixing.mix(docs, block_rows=5).groupBy("source").agg(F.sum("taken").alias("k"), F.first("target").alias("t"), F.max("size").alias("m")).collect()
    assert all(abs(r["k"] - r["t"]) <= 0.3 * r["t"] + r["m"] for r in small)
    assert mixing.mix(none).count() == 0
    # a column of the input keeps its name and values
    applied = mixing.apply_mix(docs)
    assert applied.columns == [*docs.columns, "mix_size", "source_size", "target", "copies", "taken"]
    assert {(r["doc_id"], r["size"]) for r in applied.collect()} <= {(r["doc_id"], r["size"]) for r in docs.collect()}


def test_water_fill_and_flight():
    assert mixing.water_fill([1, 1000], [3.0, 1.0], 3.0) == [3.0, 998.0]
    assert mixing.water_fill([0, 0], [1.0, 2.0], 3.0) == [0.0, 0.0]
    rng = np.random.Generator(np.random.PCG64(1))
    x = [float(v) for v in np.random.default_rng(0).integers(1, 900, 400)]
    means = np.zeros(400)
    for _ in range(60):
        p = mixing.flight([0.3] * 400, x, rng)
        assert sum(0 < v < 1 for v in p) <= 3
        assert abs(sum(p) - 120) < 1e-6 and abs(sum(a * b for a, b in zip(p, x)) - 0.3 * sum(x)) < 1e-3
        means += p
    assert abs((means / 60).mean() - 0.3) < 1e-6 and (means / 60).std() < 0.08


def test_filters_judge_rows_without_or_with_shared_ids(spark):
    """A decision about one row leaves the others of its id alone, null ids included."""
    rng = np.random.default_rng(40)
    a, clean, other, twin = (prose(rng, 60) for _ in range(4))
    rows = [(1, a), (None, a + " more"), (None, clean), (2, a + " again"), (2, other), (None, twin), (None, twin)]
    df = spark.createDataFrame([(i, t, "en", "s", 0) for i, t in rows], SCHEMA)
    texts = lambda x: sorted(r["text"] for r in x.collect())
    assert texts(minhash_join.drop_near_copies(df)) == sorted([a, clean, other, twin, twin])
    item = spark.createDataFrame([(1, twin), (2, a)], "item_id bigint, text string")
    assert texts(decontaminate.drop_contaminated(df, item)) == sorted([clean, other])
    assert texts(exact_dedup.drop_exact_copies(df)) == sorted(t for t in {t for _, t in rows})
    sized = spark.createDataFrame([(None, prose(rng, n), "en", s, 0) for n, s in [(5, "a"), (7, "a"), (300, "b"), (9, "b"), (9, "c")] for _ in range(3)] + [(None, "w w", "en", "a", 0)] * 4, SCHEMA)
    want, got = mixing.mix(sized).where("copies > 0"), mixing.apply_mix(sized)
    names = ("source", "size", "target", "copies", "taken")
    assert sorted(rows_of(want.select(*names))) == sorted(rows_of(got.select(*names)))
    assert all(len(NEAR.findall(r["text"])) == r["size"] for r in got.collect())


def labelled(spark):
    rng = np.random.default_rng(21)
    rows, labels = [], []
    for i in range(400):
        w, bad, low = list(rng.choice(WORDS, int(rng.integers(30, 120)))), i % 4 == 0, i % 5 == 1
        if bad:
            for _ in range(3):
                w.insert(int(rng.integers(len(w))), str(rng.choice(["vilest", "vilely", "vilepig", "vileness", "vileify"])))
        if low:
            w = [x.upper() + "!!" for x in w]
        rows.append((i, " ".join(w), ["en", "xx"][i % 2], "s", 0))
        labels.append((i, int(not low), int(bad)))
    return spark.createDataFrame(rows, SCHEMA), spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int")


def test_toxicity_and_quality(spark, docs, none):
    df, labels = labelled(spark)
    truth = {r["doc_id"]: r for r in labels.collect()}
    for model, module, name in ((toxicity.train(df, labels), toxicity, "toxic"), (quality.train(df, labels), quality, "quality")):
        got = module.score(df, model).collect()
        held = [r for r in got if r["held_out"]]
        assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) for r in got)
        right = sum(r["predicted"] == truth[r["doc_id"]][name] for r in held)
        assert right >= 0.9 * len(held), name
        odd = module.score(docs, model).collect()
        assert len(odd) == len(corpus()) and all(0 <= r["score"] <= 1 for r in odd)
        assert module.score(none, model).count() == 0
    # an ending that training never saw shares its stem's n-grams
    unseen = spark.createDataFrame([(1, prose(np.random.default_rng(1), 40) + " vilexo vilexa"), (2, prose(np.random.default_rng(1), 40))], "doc_id bigint, text string")
    s = {r["doc_id"]: r["score"] for r in toxicity.score(unseen, toxicity.train(df, labels)).collect()}
    assert s[1] > s[2]
    # no labels at all: still a score for each row
    nothing = labels.limit(0)
    assert quality.score(docs, quality.train(df, nothing)).count() == toxicity.score(docs, toxicity.train(df, nothing)).count() == len(corpus())
    assert toxicity.drop_toxic(df, labels).columns == df.columns


def test_language(spark, docs, none):
    rng = np.random.default_rng(30)
    rows = []
    for i in range(160):
        letters = ["abcdeou", "klmnuwyz", "стуфх"][i % 3]
        words = ["".join(rng.choice(list(letters), int(rng.integers(2, 7)))) for _ in range(30)]
        rows.append((i, " ".join(words), ["aa", "kk", "ru"][i % 3], "s", 0))
    df = spark.createDataFrame(rows, SCHEMA)
    model = language.train(df)
    got = language.identify(df, model).collect()
    truth = {r[0]: r[2] for r in rows}
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in got)
    assert all(r["lang_pred"] == truth[r["doc_id"]] for r in got)
    odd = {r["doc_id"]: r for r in language.identify(docs, model).collect()}
    empty = [d for d, t in text_rows() if not re.search(r"[^\W\d_]", t or "")]
    assert all(odd[d]["lang_pred"] == "und" and odd[d]["score"] == 0 for d in empty)
    assert language.identify(none, model).count() == 0
    assert {r["lang_pred"] for r in language.identify(df, language.train(df.limit(0))).collect()} == {"und"}


def test_code_lengths_are_exact():
    """Tabulated lengths against escape-by-escape prediction, and probabilities that sum to one at most."""
    texts = {"a": [b"abracadabra abracadabra"], "b": [b"cabbage cab"]}
    trees = language.ContextTrees(texts, keep=2)

    def bits(lang, context, symbol):
        whole = b"".join(texts[lang])
        for k in range(len(context), -1, -1):
            c = context[len(context) - k :]
            if k == 3 and sum(t.count(c) > 0 and sum(t[i : i + 3] == c for i in range(len(t) - 3)) for ts in texts.values() for t in ts) < 2:
                continue
            after = [t[i + k : i + k + 1] for t in texts[lang] for i in range(len(t) - k) if t[i : i + k] == c]
            if not after:
                continue
            n, kinds, own = len(after), len(set(after)), after.count(symbol)
            if own:
                return -np.log2(own / (n + kinds))
            return -np.log2(kinds / (n + kinds)) + bits(lang, context[len(context) - k + 1 :] if k else None, symbol) if k else -np.log2(kinds / (n + kinds)) + 8
        assert whole
        return 8.0

    probe = b"abrac cab dz"
    got = trees.lengths(np.frombuffer(probe, np.uint8), np.array([0, len(probe)]))[0]
    for k, lang in enumerate(trees.languages):
        want = sum(bits(lang, probe[max(0, i - 3) : i], probe[i : i + 1]) for i in range(len(probe)))
        assert abs(got[k] - want) < 1e-3


def test_pipeline_stages(spark, tmp_path):
    import corpus_pipeline

    df, labels = labelled(spark)
    df.write.parquet(str(tmp_path / "documents.parquet"))
    labels.write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([(1, df.where("doc_id = 7").first()["text"])], "item_id bigint, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    docs, seen = df, []
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, str(tmp_path))
        seen.append(docs.count())
        assert set(df.columns) <= set(docs.columns)
        if name != "mixing":
            assert docs.columns == df.columns
    assert seen[0] <= 310 and seen == sorted(seen, reverse=True) and docs.where("doc_id = 7").count() == 0
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == seen[-1]


def test_pipeline_filters_against_brute_force(spark, docs, tmp_path):
    """Exact copies, near copies and benchmark passages: each stage on what the one before it kept."""
    import corpus_pipeline

    spark.createDataFrame(item_rows(), "item_id bigint, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    pairs = lambda df: sorted(((r["doc_id"], r["text"] or "") for r in df.collect()), key=str)
    exact = corpus_pipeline.exact_stage(spark, docs, str(tmp_path))
    newest = {}
    for d, t in text_rows():
        newest[t or ""] = max((x for x in (d, newest.get(t or "")) if x is not None), default=None)
    assert pairs(exact) == sorted(((d, t) for t, d in newest.items()), key=str)
    kept = pairs(exact)
    near = corpus_pipeline.near_stage(spark, exact, str(tmp_path))
    alone = {(d, n) for d, n, c in near_brute(kept, corpus_pipeline.NEAR_PERCENT) if d == c}
    size = lambda t: max(len({tuple(w[i : i + 5]) for i in range(max(len(w) - 4, 1))}) if (w := NEAR.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t))) else 0, 0)
    assert pairs(near) == sorted(((d, t) for d, t in kept if (d, size(t)) in alone), key=str)
    kept = pairs(near)
    pattern = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    words = lambda t: pattern.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    windows = {tuple(w[j : j + min(10, len(w))]) for _, t in item_rows() if (w := words(t)) for j in range(len(w) - min(10, len(w)) + 1)}
    held = lambda t: any(tuple(w[j : j + len(g)]) == g for w in [words(t)] for g in windows for j in range(len(w) - len(g) + 1))
    leak = corpus_pipeline.leak_stage(spark, near, str(tmp_path))
    assert pairs(leak) == [(d, t) for d, t in kept if not held(t)] and len(pairs(leak)) < len(kept)
