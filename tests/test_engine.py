"""Solvers, bounded sets, degrees: guarantees as hard assertions, on small tables and made-up spaces."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from farspread.operators import baselines, bmis, degrees, solvers, tgraph
from farspread.operators import coreset as cs
from farspread.operators.farthest import anti_cover, farthest_first_df
from farspread.operators.measures import assignment, is_k_bounded, nearest_of, radius, uncovered
from farspread.operators.points import point_set
from farspread.sources.tables import load, write_picks, write_report
from farspread.sources.views import points

DATA = "/root/testdata/sf0.001"


def line(spark, values, m=3, shard="mod", first=0):
    return point_set(spark.createDataFrame([(first + i, int(v)) for i, v in enumerate(values)], "id bigint, coord bigint"), "abs1d", m, shard)


NINE = [0, 1, 2, 10, 11, 12, 20, 21, 22]


def test_miniature_starts(spark):
    ps = line(spark, NINE)
    d = cs.diversity_two_round(ps, 3)
    assert (d.r, d.source, d.coreset_rows) == (11, -1, 9)
    assert cs.kcenter_two_round(ps, 3).r == 2
    sup = line(spark, [3, 11, 19, 40], 2, first=100)
    s = cs.ksupplier_start(ps, sup, 3)
    assert (s.r_customers, s.r_suppliers, s.r) == (2, 3, 5)
    # suppliers near one end on one shard, near the other end on another: still a minimum per pick
    apart = point_set(spark.createDataFrame([(1, 3, 0), (2, 40, 0), (3, 11, 1), (4, 19, 1)], "id bigint, coord bigint, s int"), "abs1d", 2, F.col("s"))
    assert cs.ksupplier_start(ps, apart, 3).r_suppliers == 3
    assert (anti_cover(ps, farthest_first_df(ps, 3).join(ps.df, "id")).first().asDict()) == {"r": 11, "n_apart_violations": 0, "n_cover_violations": 0}


def test_miniature_solvers(spark):
    ps = line(spark, NINE)
    d = solvers.diversity(ps, 3)
    assert d.value == 11
    c = solvers.kcenter(ps, 3)
    assert c.value <= 2.5 and len(c.picks) <= 3
    s = solvers.ksupplier(ps, line(spark, [3, 11, 19, 40], 2, first=100), 3)
    assert s.value <= 3.5 * 3
    assert solvers.ksupplier(ps, line(spark, [3, 11, 19, 40], 2, first=100), 3, pad_to_k=True).value <= s.value


@pytest.mark.parametrize("m,eps", [(1, 0.5), (4, 0.5), (8, 0.25)])
def test_factors_on_a_line(spark, m, eps):
    values = np.random.default_rng(m).integers(0, 5000, 120)
    ps = line(spark, values, m, "hash").stored()
    k = 5
    c, d = solvers.kcenter(ps, k, eps), solvers.diversity(ps, k, eps)
    best_c, best_d = baselines.line_kcenter(values, k), baselines.line_diversity(values, k)
    assert c.value <= (2 + eps) * best_c and c.report["lower_bound"] <= best_c
    assert d.value * (2 + eps) >= best_d and d.report["upper_bound"] >= best_d and len(d.picks) == k
    assert c.value / c.ratio <= best_c


def test_search_and_best(spark):
    ps = line(spark, np.random.default_rng(9).integers(0, 900, 60), 4, "hash").stored()
    a, b = solvers.kcenter(ps, 4, 0.5, search="all"), solvers.kcenter(ps, 4, 0.5, keep_best=True, warm_start=True)
    best = baselines.line_kcenter(np.array([r["coord"] for r in ps.df.collect()]), 4)
    assert max(a.value, b.value) <= 2.5 * best
    assert a.ledger.summary(spark).count() > 3


@pytest.mark.parametrize("options", [{}, {"mode": "exact"}, {"delta": 432.0}, {"delta": 0.1}, {"prune_factor": 0.001}, {"tie_rule": "strict"}, {"j_count": 1}, {"remaining_k": True}])
def test_bounded_sets(spark, options):
    ps = line(spark, np.random.default_rng(4).integers(0, 3000, 150), 4, "hash").stored()
    for tau, k in ((40, 6), (900, 6)):
        b = bmis.kbmis(ps, tau, k, **options)
        assert is_k_bounded(ps, b.picks, tau, k), (options, tau)


def test_every_branch_runs(spark):
    ps = line(spark, range(0, 4000, 10), 4, "hash").stored()
    seen = set()
    for o in ({"delta": 0.05}, {"prune_factor": 1e-4, "delta": 50.0}, {}, {"warm_start": [(0, 0), (5, 50)]}):
        b = bmis.kbmis(ps, 15, 9, **o)
        assert is_k_bounded(ps, b.picks, 15, 9)
        seen |= b.ledger.branches
    assert {"light_exit", "replay", "warm_start"} <= seen and seen & {"prune_exit", "prune_shard"}


def test_degenerate_spaces(spark):
    same = line(spark, [7] * 20, 4)
    assert solvers.diversity(same, 3).value == 0 and solvers.kcenter(same, 3).value == 0
    b = bmis.kbmis(same, 1, 5)
    assert len(b) == 1 and b.maximal
    few = line(spark, [0, 0, 5, 5, 9, 9], 2)
    assert solvers.kcenter(few, 3).value == 0 and solvers.diversity(few, 4).value == 0
    assert solvers.diversity(line(spark, [1, 4], 2), 2).value == 3
    assert solvers.kcenter(line(spark, [1, 4], 2), 5).value == 0
    one = solvers.kcenter(line(spark, NINE), 1)
    assert one.value <= 2.5 * 11
    with pytest.raises(ValueError):
        solvers.diversity(line(spark, [1, 2]), 3)
    with pytest.raises(ValueError):
        solvers.kcenter(line(spark, [1]).__class__(spark.createDataFrame([], "id bigint, shard int, coord bigint"), same.metric, 2), 1)
    # a shard with two far points must not set the start value for k = 4
    short = point_set(spark.createDataFrame([(i, i, 0) for i in range(10)] + [(50, -10**6, 1), (51, 10**6, 1)], "id bigint, coord bigint, s int"), "abs1d", 2, F.col("s"))
    best = baselines.line_diversity(np.array(list(range(10)) + [-(10**6), 10**6]), 4)
    assert cs.diversity_two_round(short, 4).r <= best


def test_nulls(spark):
    df = spark.createDataFrame([(1, 5), (None, 3), (2, None)], "id bigint, coord bigint")
    assert point_set(df, "abs1d", 2, null_policy="drop").n == 1
    with pytest.raises(Exception):
        point_set(df, "abs1d", 2).df.collect()


def test_degrees_and_edges(spark):
    values = np.random.default_rng(5).integers(0, 2000, 200)
    ps = line(spark, values, 4, "hash").stored()
    tau = 60
    near = (np.abs(values[:, None] - values[None, :]) <= tau).sum(axis=1) - 1
    exact = {r["id"]: r["degree"] for r in tgraph.exact_degrees(ps, tau).collect()}
    assert [exact[i] for i in range(200)] == near.tolist()
    assert {tuple(r) for r in tgraph.threshold_edges(ps, tau).collect()} == {tuple(r) for r in tgraph.band_edges(ps, tau).collect()}
    deg = degrees.degrees_of(ps, tau, 60, delta=1.0).frame
    for r in deg.collect():
        assert not r["is_light"] or r["pv"] == near[r["id"]]
    lam = {r["id"]: r["lam"] for r in bmis.lambda_weights(ps, tau, degrees.degrees_of(ps, tau, 60, mode="exact").frame).collect()}
    want = [sum(1 / (2 * near[j]) for j in range(200) if j != i and abs(values[i] - values[j]) <= tau) for i in range(200)]
    assert np.allclose([lam[i] for i in range(200)], want)


def test_several_broadcast_blocks(spark, monkeypatch):
    from farspread.plans import guard

    ps = line(spark, np.random.default_rng(6).integers(0, 500, 80), 4, "hash").stored()
    whole = {r["id"]: r["degree"] for r in tgraph.exact_degrees(ps, 20).collect()}
    monkeypatch.setattr(guard.blocks, "__defaults__", (200,))
    assert {r["id"]: r["degree"] for r in tgraph.exact_degrees(ps, 20).collect()} == whole
    hits = tgraph.count_near(ps.df, ps.df, ps.n, ps.metric, ps.coord_type, 20)
    assert {r["id"]: r["hits"] for r in hits.collect()} == whole


def _exchanges(df):
    plan = df._jdf.queryExecution().optimizedPlan().toString() + df._jdf.queryExecution().sparkPlan().toString()
    return [w for w in ("Join", "Aggregate", "Repartition", "FlatMapGroups", "Sort ") if w in plan]


def test_points_stay_where_they_are(spark, monkeypatch):
    """After sharding no step moves rows that carry coordinates, with one block or many, but for bounded samples."""
    from farspread.plans import guard

    ps = line(spark, np.random.default_rng(12).integers(0, 3000, 150), 4, "hash").stored()
    whole = {r["id"]: r["pv"] for r in degrees.degrees_of(ps, 90, 60, delta=1.0).frame.collect()}
    for limit in (None, 300):
        if limit:
            monkeypatch.setattr(guard.blocks, "__defaults__", (limit,))
            monkeypatch.setattr(tgraph, "BLOCK_BYTES", limit)
        split = degrees.split_light_heavy(ps.df, ps.n, ps.metric, ps.coord_type, 90, 3, 4, 42)
        deg = degrees.degrees_of(ps, 90, 60, delta=1.0).frame
        for df in (split, deg, bmis.biased_samples(deg, 8, 42, 1, "stratified"), tgraph.remove_closed_nbrs(deg, [(1, 50)], ps.metric, ps.coord_type, 90)):
            assert not _exchanges(df)
        assert {r["id"]: r["pv"] for r in deg.collect()} == whole


def test_stratified_samples():
    """Each vertex is once in every 2 pv samples, at an even place, independent of the others."""
    ids, pv = np.arange(4000), np.repeat([0, 1, 3, 40], 1000)
    at, j = bmis.stratified(ids, pv, 240, 5, 1)
    count = np.bincount(at, minlength=4000)
    assert (count[:1000] == 240).all() and (count[1000:2000] == 120).all() and (count[2000:3000] == 40).all() and (count[3000:] == 3).all()
    assert (np.bincount(at * 241 + j) <= 1).all() and j.min() == 1 and j.max() == 240
    share = np.bincount(j[at >= 3000], minlength=241)[1:] / 1000
    assert abs(share.mean() - 1 / 80) < 1e-9 and share.max() < 5 / 80
    thin = np.bincount(bmis.stratified(ids, pv, 240, 5, 1, 4)[0], minlength=4000)
    assert (thin[:1000] == 60).all() and (thin[2000:3000] == 10).all()


def test_prune_stops_at_one_shard(spark):
    """Isolated points: a shard has k members on its own, and no more than k of it are ever sent."""
    ps = line(spark, range(0, 40000, 100), 4, "hash").stored()
    b = bmis.kbmis(ps, 10, 7, delta=50.0, prune_factor=1e-3)
    assert len(b) == 7 and is_k_bounded(ps, b.picks, 10, 7) and "prune_shard" in b.ledger.branches
    assert max(r.get("pool") or 0 for r in b.ledger.rows) == 7
    # where no shard has enough the samples meet, at most k of each shard and sample
    far = bmis.kbmis(ps, 10, 150, delta=50.0, prune_factor=1e-3)
    assert is_k_bounded(ps, far.picks, 10, 150) and far.ledger.branches & {"prune_exit", "prune_partial"}


def test_pool_is_bounded(spark):
    ps = line(spark, np.random.default_rng(13).integers(0, 20000, 300), 4, "hash").stored()
    n, k = ps.n, 6
    free = bmis.kbmis(ps, 40, k)
    pools = [r["pool"] for r in free.ledger.rows if r.get("pool")]
    assert max(pools) <= 20 * max(4, 10 * np.log(n)) * k * np.log(n)
    tight = bmis.kbmis(ps, 40, 40, max_pool=120)
    assert is_k_bounded(ps, tight.picks, 40, 40)
    assert max(r["pool"] for r in tight.ledger.rows if r.get("pool")) <= 2 * 120 + n // 2
    assert all(r["memory_rows"] >= ps.largest_shard for r in tight.ledger.rows if r.get("memory_rows"))


def test_degree_promises_over_seeds(spark):
    """Light vertices are exact and below the bound, heavy ones above theirs, estimates near, for nearly all seeds."""
    ps = line(spark, np.random.default_rng(14).integers(0, 600, 240), 4, "hash").stored()
    cut, bad, off = degrees.light_cut(2.0, 240), 0, []
    for seed in range(12):
        deg = degrees.degrees_of(ps, 150, 200, seed=seed).frame
        r = degrees.light_heavy_bounds(ps, 150, deg, cut, 4).first()
        bad += bool(r["light_over"] or r["heavy_under"])
        e = degrees.degree_error(ps, 150, deg).first()
        assert e["n_light_wrong"] == 0
        off.append(e["worst_error"])
    assert bad <= 1 and np.median(off) < 0.6


def test_removal_frequency():
    """A vertex of weight lam is struck by a filtered sample with probability min(lam / 10, 3 / 100) at least."""
    rng = np.random.default_rng(15)
    x = rng.integers(0, 300, (60, 1))
    ids, metric = np.arange(60), baselines.METRICS["abs1d"]
    near = metric.within(x, x, 25)
    np.fill_diagonal(near, False)
    pv = near.sum(axis=1)
    lam = (near / np.maximum(2 * pv, 1)[None, :]).sum(axis=1)
    gone = np.zeros(60)
    for seed in range(1500):
        at = np.flatnonzero(bmis.inclusion(ids, pv, seed, 1, 1))
        new = at[bmis.local_max_np(x[at], ids[at], pv[at], 25, metric)]
        gone += near[:, new].any(axis=1)
        gone[new] += ~near[new][:, new].any(axis=1)
    bound = np.minimum(lam / 10, 0.03)
    assert (gone / 1500 >= bound - 3 * np.sqrt(bound / 1500)).all()


def test_rounds_and_edges(spark):
    """With many shards few rounds are needed, and the edges that are left fall every round."""
    ps = line(spark, np.random.default_rng(16).integers(0, 30000, 400), 32, "hash").stored()
    b = bmis.kbmis(ps, 60, 400, j_count=3, count_edges=True, draw="independent")
    edges = [r["edges"] for r in b.ledger.rows if r["phase"] == "edges"]
    assert b.maximal and b.rounds <= 8 and edges == sorted(edges, reverse=True) and len(set(edges)) == len(edges)


@pytest.mark.parametrize("fan_in", [2, 4])
def test_tree_start_in_solvers(spark, fan_in):
    values = np.random.default_rng(17).integers(0, 9000, 300)
    ps = line(spark, values, 16, "hash").stored()
    sup = line(spark, values[::7] + 11, 4, "hash", first=1000).stored()
    c, d, s = solvers.kcenter(ps, 4, fan_in=fan_in), solvers.diversity(ps, 4, fan_in=fan_in), solvers.ksupplier(ps, sup, 3, fan_in=fan_in)
    best = baselines.line_kcenter(values, 4), baselines.line_diversity(values, 4), baselines.line_ksupplier(values, values[::7] + 11, 3)
    assert best[0] <= c.value <= 2.5 * best[0] and c.report["lower_bound"] <= best[0]
    assert best[1] >= d.value >= best[1] / 2.5 and d.report["upper_bound"] >= best[1]
    assert best[2] <= s.value <= 3.5 * best[2] and s.report["lower_bound"] <= best[2]
    assert max(c.ratio, d.ratio) <= 2.5 + 1e-9 and s.ratio <= 3.5 + 1e-9


def test_line_optima_of_suppliers():
    rng = np.random.default_rng(18)
    for _ in range(30):
        c, s = rng.integers(0, 90, 8), rng.integers(0, 90, 6)
        for k in (1, 2, 3):
            assert baselines.line_ksupplier(c, s, k) == baselines.brute_ksupplier(c.reshape(-1, 1), s.reshape(-1, 1), baselines.METRICS["abs1d"], k)


def test_sharded_by_size(spark):
    from farspread.operators.points import default_shards, sharded

    df = spark.createDataFrame([(i, i * 7) for i in range(500)], "id bigint, coord bigint")
    ps = sharded(df, "abs1d", 5)
    assert ps.m == default_shards(500, 5) == 10 and ps.n == 500 and ps.df.select("shard").distinct().count() <= 10
    assert sharded(df, "abs1d", 5, row_bytes=64, shard_bytes=640).m == 50


def test_joins(spark):
    from farspread.plans.joins import interval_join, nearest_on_line

    rng = np.random.default_rng(19)
    at, spans = rng.integers(-50, 400, 80).tolist(), [(int(a), int(a + w)) for a, w in zip(rng.integers(-60, 380, 30), rng.integers(-3, 90, 30))]
    p = spark.createDataFrame([(i, v) for i, v in enumerate(at)] + [(999, None)], "id int, at bigint")
    i = spark.createDataFrame([(k, a, z) for k, (a, z) in enumerate(spans)] + [(99, None, 5)], "k int, a bigint, z bigint")
    got = {(r["id"], r["k"]) for r in interval_join(p, "at", i, "a", "z", 25).collect()}
    assert got == {(x, k) for x, v in enumerate(at) for k, (a, z) in enumerate(spans) if a <= v < z}
    c = spark.createDataFrame([(k, v) for k, v in enumerate(at)], "id bigint, x bigint")
    places = sorted(set(rng.integers(-50, 400, 9).tolist()))
    s = spark.createDataFrame([(v, v + 1000) for v in places], "sx bigint, sid bigint")
    for each in (1 << 20, 3):
        for r in nearest_on_line(c, s, each).collect():
            below, above = [v for v in places if v <= r["x"]], [v for v in places if v >= r["x"]]
            assert (r["below"]["sx"] if r["below"] else None) == max(below, default=None) and (r["above"]["sx"] if r["above"] else None) == min(above, default=None)


def test_partition_invariance(spark):
    ps = line(spark, np.random.default_rng(8).integers(0, 3000, 100), 4, "hash").stored()
    got = []
    for parts in (1, 5, 16):
        again = type(ps)(ps.df.repartition(parts), ps.metric, ps.m)
        got.append([i for i, _ in bmis.kbmis(again, 100, 8).picks])
    assert got[0] == got[1] == got[2]


def test_dominating_and_luby(spark):
    ps = line(spark, np.random.default_rng(10).integers(0, 4000, 80), 4, "hash").stored()
    s = solvers.dominating_set(ps, 50)
    assert s.maximal and uncovered(ps, s.picks, 50) == 0
    l = bmis.luby_mis(ps, 50)
    assert is_k_bounded(ps, l.picks, 50, len(l))
    greedy = tgraph.greedy_mis(ps, 50).count()
    assert len(s) <= 2 * greedy and greedy <= 2 * len(s)


def test_tables(spark, tmp_path):
    c, s = points(spark, DATA, "customer_bal"), points(spark, DATA, "supplier_bal")
    sol = solvers.ksupplier(c, s, 2)
    ids, x = baselines.local_points(s)
    best = baselines.brute_ksupplier(baselines.local_points(c)[1], x, s.metric, 2)
    assert best <= sol.value <= 3.5 * best and sol.report["lower_bound"] <= best
    assert baselines.ksupplier_threshold(c, s, 2)[1] <= 3 * best
    near = nearest_of(s, [(0, 5)])[0]
    assert near[2] == min(abs(5 - int(v)) for v in x[:, 0])
    assert assignment(c, sol.picks).count() == c.n
    assert radius(c, sol.picks)[0] == sol.value
    write_picks(sol.frame(), str(tmp_path), "r1")
    write_report(spark, sol.report, str(tmp_path), "r1")
    assert spark.read.parquet(str(tmp_path / "run=r1")).count() == len(sol.picks)
    assert load(spark, DATA, "nation", ["n_name"]).columns == ["n_name"]


def test_tree_merge(spark):
    values = np.random.default_rng(11).integers(0, 9000, 300)
    ps = line(spark, values, 16, "hash").stored()
    picks, levels = cs.tree_merge(ps, cs.shard_coreset(ps, 4), 4, fan_in=4)
    rows = [(r["id"], r["coord"]) for r in picks.collect()]
    # each level adds twice the optimum to the covering radius
    assert levels == 3 and radius(ps, rows)[0] <= 2 * levels * baselines.line_kcenter(values, 4)
