"""Work that must not grow with the number of pairs: kernels that refuse all-pairs distances, against brute force."""

import dataclasses

import numpy as np
import pytest
from pyspark.sql import functions as F

from farspread.functions.hashing import hash_col, hash_np
from farspread.functions.metrics import METRICS
from farspread.operators import bmis, degrees, tgraph
from farspread.operators.points import PointSet, point_set


def no_pairs(name):
    """The metric without its kernel of all distances."""

    def refuse(a, b):
        raise AssertionError("all distances were asked for")

    return dataclasses.replace(METRICS[name], block=refuse)


def numbers(spark, values, name):
    ps = point_set(spark.createDataFrame([(i, int(v)) for i, v in enumerate(values)], "id bigint, coord bigint"), name, 4, "mod").stored()
    return PointSet(ps.df, no_pairs(name), 4)


@pytest.mark.parametrize("name,taus", [("abs1d", (0, 7, 60.5)), ("discrete", (0, 0.5, 1, 3))])
def test_counts_on_a_line_take_no_pairs(spark, name, taus):
    x = np.random.default_rng(6).integers(0, 300, 400)
    ps = numbers(spark, x, name)
    for tau in taus:
        near = METRICS[name].within(x[:, None], x[:, None], tau)
        np.fill_diagonal(near, False)
        got = {r["id"]: r["degree"] for r in tgraph.exact_degrees(ps, tau).collect()}
        assert [got[i] for i in range(400)] == near.sum(axis=1).tolist()
        few = ps.df.where("id % 3 = 0")
        got = {r["id"]: r["degree"] for r in tgraph.neighbours_of(ps.df, few, 134, ps.metric, tau).collect()}
        assert [got.get(i, 0) for i in range(0, 400, 3)] == near[::3].sum(axis=1).tolist()
        deg = degrees.degrees_of(ps, tau, 200, p_inv=2).frame
        pv = {r["id"]: r["pv"] for r in deg.collect()}
        want = near @ np.array([1 / (2 * pv[i]) if pv[i] else 0.0 for i in range(400)])
        lam = {r["id"]: r["lam"] for r in bmis.lambda_weights(ps, tau, deg).collect()}
        assert np.allclose([lam[i] for i in range(400)], want, atol=1e-12)


def test_hash_expression_is_short(spark):
    ids = [0, 1, 5, 2**31 - 1, 2**40 + 17]
    df = spark.createDataFrame([(i,) for i in ids], "id bigint").select(hash_col(F.col("id"), 42, 3, 9).alias("h"))
    assert [r["h"] for r in df.collect()] == hash_np(np.array(ids), 42, 3, 9).tolist()
    plan = df._jdf.queryExecution().analyzed().toString()
    assert plan.count("id#") < 20, "each step repeats the ones before it"


@pytest.mark.parametrize("name", ["ladder_up", "ladder_down", "ladder_supplier", "cost_explain"])
def test_made_up_numbers_come_from_tables(spark, name):
    import __spark_entry__
    from test_surface import _duck

    data = "/root/testdata/sf0.001"
    df = __spark_entry__.queries()[name](spark, data)
    cols = sorted(df.columns)
    want = _duck(data).sql(f"SELECT {', '.join(cols)} FROM ({__spark_entry__.oracle_sql()[name]})").fetchall()
    assert sorted(map(repr, (tuple(r) for r in df.select(*cols).collect()))) == sorted(map(repr, want)) and len(want) >= 3


def test_brute_force_takes_any_number_of_suppliers(spark):
    from farspread.operators import baselines

    rng = np.random.default_rng(8)
    for n in (1, 2, 7, 25):
        x, s = rng.integers(-400, 400, 60), rng.integers(-500, 300, n)
        d = np.abs(x[:, None] - s[None, :])
        assert baselines.pair_on_line(spark, x, s) == min(d[:, [a, b]].min(axis=1).max() for a in range(n) for b in range(n))
    s = rng.integers(0, 200, 30)
    assert baselines.triple_on_line(s) == baselines.brute_diversity(np.arange(30), s[:, None], METRICS["abs1d"], 3)
    wide = lambda n, first: point_set(spark.range(first, first + n).selectExpr("id", "(id * 7919) % 1000003 as coord"), "abs1d", 4, "mod").stored()
    c, p = wide(9000, 0), wide(5000, 50_000)
    best = baselines.line_ksupplier(baselines.places(c), baselines.places(p), 3)
    picks, value = baselines.ksupplier_threshold(c, p, 3)
    assert 0 < len(picks) <= 3 and best <= value <= 3 * best
    assert baselines.pair_on_line(spark, baselines.places(c), baselines.places(p)) == baselines.line_ksupplier(baselines.places(c), baselines.places(p), 2)


@pytest.mark.parametrize("state", [1 << 22, 0])
def test_shingle_coreset_moves_no_texts(spark, state, monkeypatch):
    from farspread.operators import coreset as cs
    from farspread.operators.farthest import traverse

    monkeypatch.setattr(cs, "STATE_ROWS", state)
    rng = np.random.default_rng(2)
    words = ["alpha", "beta", "gamma", "delta", "eps", "zeta", "eta"]
    texts = [" ".join(rng.choice(words, rng.integers(0, 9))) for _ in range(90)] + ["", "abc", "abc"]
    ps = point_set(spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "id bigint, coord string"), "shingles", 5, F.least(F.col("id") % 5, F.col("id") / 20)).stored()
    monkeypatch.setattr(cs, "group_arrow", None)
    got = sorted((r["shard"], r["rank"], r["id"], r["ins"]) for r in cs.shard_coreset(ps, 6).collect())
    want = []
    for s in {r["shard"] for r in ps.df.collect()}:
        t = ps.df.where(F.col("shard") == s).toArrow()
        out = traverse(t, ps.metric, 6)
        want += [(s, int(r), int(i), float(d)) for r, i, d in zip(out["rank"], out["id"], out["ins"])]
    assert got == sorted(want)


def test_long_batches_are_cut():
    import pyarrow as pa

    from farspread.plans.arrow import cut

    batch = pa.RecordBatch.from_arrays([pa.array(range(1000)), pa.array(["x" * 1000] * 1000)], names=["id", "coord"])
    parts = list(cut(batch, 50_000))
    assert max(p.nbytes for p in parts) < 60_000 and pa.Table.from_batches(parts)["id"].to_pylist() == list(range(1000))


def test_edit_distances_by_bits():
    import pyarrow as pa

    from farspread.functions import metrics

    rng = np.random.default_rng(4)
    texts = ["".join(rng.choice(list("abé😀"), n)) for n in (0, 1, 2, 3, 30, 62, 63, 64, 65, 70, 7, 7, 64, 1)] + [""]
    x = METRICS["levenshtein"].pack(pa.array(texts))
    assert METRICS["levenshtein"].block(x, x).tolist() == [[metrics.levenshtein(a, b) for b in texts] for a in texts]
    one = np.frombuffer(texts[6].encode("utf-32-le"), np.uint32)
    assert metrics._edits_by_bits(x.chars, x.length, one).tolist() == [metrics.levenshtein(a, texts[6]) for a in dict.fromkeys(texts)]


def test_url_edits_take_no_pairs(spark):
    from farspread.operators import solvers
    from farspread.sources.views import points
    from farspread.workloads.queries import OPTIONS

    ps = points(spark, "/root/testdata/sf0.001", "url_str", 4, "hash")
    sol = solvers.diversity(ps, 8, **OPTIONS.get("w12_diversity_url_edits", {}))
    assert len(sol.picks) == 8
    assert sol.report["dist_evals"] < 8 * 8 * ps.n


@pytest.mark.parametrize("tau", [0, 0.2, 0.3])
def test_set_graphs_take_no_pairs(spark, tau):
    import pyarrow as pa

    from farspread.operators import sparse

    rng = np.random.default_rng(5)
    rows = [[], [], [7], [7]] + [sorted(rng.choice(90, 30, replace=False).tolist())] * 5
    for n in rng.integers(1, 60, 40):
        base = rng.choice(5000, n, replace=False).tolist()
        rows += [base] + [[c for c in base if rng.random() > 0.1] + rng.choice(5000, n // 12).tolist() for _ in range(6)]
    x = METRICS["jaccard"].pack(pa.array(rows, pa.list_(pa.int64())))
    near = METRICS["jaccard"].within(x, x, tau)
    df = spark.createDataFrame([(i, [int(c) for c in r]) for i, r in enumerate(rows)], "id bigint, coord array<bigint>")
    stored = point_set(df, "jaccard", 4, "mod").stored()
    graph = sparse.SetGraph(PointSet(stored.df, no_pairs("jaccard"), 4), tau)
    found = {(r["u"], r["v"]) for r in graph.near(graph.pairs(graph.keys, graph.keys)).collect()}
    assert found == {(i, j) for i, j in zip(*np.nonzero(near)) if i != j}
    picks = sparse.sparse_mis(graph)
    at = [r["id"] for r in picks.collect()]
    assert len(at) == len(set(at)) and near[:, at].any(axis=1).all() and near[np.ix_(at, at)].sum() == len(at)
    assert sparse.domination(graph, picks) == (0, 0)
    few = picks.where(F.col("id") != at[-1])
    alone = int((~near[:, at[:-1]].any(axis=1)).sum())
    assert sparse.domination(graph, few) == (alone, 0) and alone > 0
    pair = next(((i, j) for i, j in found if i < j))
    both = spark.createDataFrame([(int(i),) for i in pair], "id bigint")
    assert sparse.domination(graph, both) == (int((~near[:, list(pair)].any(axis=1)).sum()), 1)


def test_representatives_take_no_pairs(spark, monkeypatch):
    from farspread.operators import measures
    from farspread.workloads.queries import QUERIES

    monkeypatch.setitem(METRICS, "jaccard", no_pairs("jaccard"))
    monkeypatch.setattr(measures, "map_arrow", None)
    row = QUERIES["w10_representatives"](spark, "/root/testdata/sf0.001").first()
    assert row["n_documents"] > 0 and (row["n_undominated"], row["n_adjacent"]) == (0, 0)


def test_sweeps_share_the_start_and_extend_it(spark, monkeypatch):
    from farspread.operators import coreset as cs
    from farspread.operators import solvers
    from farspread.workloads import queries

    starts, sols = [], []
    two_round, kcenter = cs.kcenter_two_round, solvers.kcenter
    monkeypatch.setattr(cs, "kcenter_two_round", lambda *a, **o: starts.append(1) or two_round(*a, **o))
    monkeypatch.setattr(solvers, "kcenter", lambda *a, **o: sols.append(kcenter(*a, **o)) or sols[-1])
    n = load_rows(spark, "customer")
    assert all(r["certified"] for r in queries.eps_sweep_customer(spark, "/root/testdata/sf0.001").collect())
    assert len(starts) == 1 and len(sols) == len(queries.EPS)
    assert all(r["certified"] for r in queries.m_sweep_customer(spark, "/root/testdata/sf0.001").collect())
    # no sample of a quarter of the points is compared with all of them
    assert all(max(r.get("rows_in", 0) for r in s.ledger.rows if r["phase"] == "split") < n / 2 for s in sols if any(r["phase"] == "split" for r in s.ledger.rows))


def load_rows(spark, name):
    return spark.read.parquet(f"/root/testdata/sf0.001/{name}.parquet").count()


def test_heavy_degrees_are_written_once(spark, monkeypatch):
    from farspread.plans import arrow

    names = []
    monkeypatch.setattr(degrees, "stored_with", lambda df, name, **m: names.append(name) or arrow.stored_with(df, name, **m))
    x = np.random.default_rng(7).integers(0, 40, 600)
    got = degrees.degrees_of(numbers(spark, x, "abs1d"), 30, 3, p_inv=2)
    assert names == ["split"]
    frame = got.frame.collect()
    assert all(not r["is_light"] and r["pv"] == 2 * r["hits"] for r in frame) and abs(got.mass - sum(1 / (2 * r["pv"]) for r in frame)) < 1e-9


def test_small_wide_sources_are_spread(spark, tmp_path):
    from farspread.sources import views

    spark.range(400_000).coalesce(1).write.parquet(str(tmp_path / "t"))
    one = spark.read.parquet(str(tmp_path / "t"))
    assert one.rdd.getNumPartitions() == 1 and views.spread(one).rdd.getNumPartitions() > 1
    assert views.spread(one).count() == 400_000 and views.spread(spark.range(5).coalesce(1)).rdd.getNumPartitions() == 1


def test_sets_of_common_members_do_not_meet(spark):
    """Sets that share only members many have, and hold enough that no other has, have no key in common."""
    from farspread.operators import sparse

    rng = np.random.default_rng(8)
    rows = [(i, rng.choice(60, 40, replace=False).tolist() + list(range(1000 + 20 * i, 1020 + 20 * i))) for i in range(400)]
    ps = point_set(spark.createDataFrame(rows, "id bigint, coord array<bigint>"), "jaccard", 4, "mod").stored()
    graph = sparse.SetGraph(PointSet(ps.df, no_pairs("jaccard"), 4), 0.2)
    assert graph.n_keys == 0
    assert sparse.sparse_mis(graph).count() == 400


@pytest.mark.parametrize("meetings", [0, 1 << 30])
def test_rounds_leave_no_near_pair(spark, monkeypatch, meetings):
    """Rounds with and without passes, to the last point, against all distances."""
    import pyarrow as pa

    from farspread.operators import sparse

    monkeypatch.setattr(sparse, "FEW_POINTS", 0)
    monkeypatch.setattr(sparse, "FEW_MEETINGS", meetings)
    rng = np.random.default_rng(10)
    rows = []
    for n in (3, 12, 30, 80):
        base = rng.choice(4000, n, replace=False)
        rows += [np.concatenate((base[rng.random(n) > 0.08], rng.choice(4000, n // 12))).tolist() for _ in range(40)]
    rows = [[int(c) for c in r] for r in rows]
    x = METRICS["jaccard"].pack(pa.array(rows, pa.list_(pa.int64())))
    near = METRICS["jaccard"].within(x, x, 0.2)
    ps = point_set(spark.createDataFrame(list(enumerate(rows)), "id bigint, coord array<bigint>"), "jaccard", 4, "mod").stored()
    graph = sparse.SetGraph(PointSet(ps.df, no_pairs("jaccard"), 4), 0.2, sparse.copies(ps))
    at = [r["id"] for r in sparse.sparse_mis(graph).collect()]
    assert near[:, at].any(axis=1).all() and near[np.ix_(at, at)].sum() == len(at)


def test_copies_of_sets_stand_for_each_other(spark):
    from farspread.operators import sparse

    rng = np.random.default_rng(9)
    base = [rng.choice(900, n, replace=False).tolist() for n in (1, 5, 20, 20, 60)] + [[]]
    base.append(base[4][:-3])  # near to the one of 60
    rows = [(i, rng.permutation(base[i % 7] + base[i % 7][:2]).tolist()) for i in range(210)]
    rows = [(i, [int(c) for c in r]) for i, r in rows]
    ps = point_set(spark.createDataFrame(rows, "id bigint, coord array<bigint>"), "jaccard", 4, "mod").stored()
    ps = PointSet(ps.df, no_pairs("jaccard"), 4)
    same = sparse.copies(ps)
    assert sorted((r["id"], r["first"]) for r in same.collect()) == [(i, i % 7) for i in range(7, 210)]
    graph = sparse.SetGraph(ps, 0.2, same)
    assert graph.known.count() == 7
    picks = sparse.sparse_mis(graph)
    at = {r["id"] for r in picks.collect()}
    assert len(at) == 6 and at < set(range(7)) and sparse.domination(graph, picks) == (0, 0)
    some = spark.createDataFrame([(0,), (7,), (14,), (4,), (6,), (13,)], "id bigint")
    assert sparse.domination(graph, some) == (4 * 30, 3 + 3)
