"""Registered queries: one for each method, variant, baseline, measure, workload and operator."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from farspread.functions.hashing import hash_col
from farspread.functions.metrics import triangle_violations
from farspread.operators import baselines, bmis, degrees, solvers, sparse, tgraph
from farspread.operators import coreset as cs
from farspread.operators.farthest import anti_cover, farthest_first_df, traverse
from farspread.operators.ladder import ladder_down, ladder_supplier, ladder_up
from farspread.operators.measures import assignment, closest_pair_agg, edge_count, independence_violations, is_k_bounded, radius, uncovered
from farspread.operators.points import PointSet
from farspread.plans.arrow import group_arrow, stored
from farspread.plans.cost import explain_cost
from farspread.plans.guard import check_pairs
from farspread.plans.joins import interval_join, nearest_on_line
from farspread.sources.tables import load
from farspread.sources.views import VIEWS, points
from farspread.workloads.oracles import BOUNDED, EDGE_TAU, EMB_TAU, EPS, FIXED, J, K_DEG, M, MANY, QUANTILES, RUNS, SEED_USED, SWEEP, SWEEP_M, TAU

Query = Callable[[SparkSession, str], DataFrame]


def _fixed(ps: PointSet) -> list[tuple]:
    return [(r["id"], r["coord"]) for r in ps.df.where(F.col("id").isin(list(FIXED))).orderBy("id").collect()]


def _local_traversal(view: str, k: int) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        ps = points(s, d, view, store=False)
        metric = ps.metric
        one = ps.df.select("id", "coord", F.lit(0).alias("all"))
        return group_arrow(one, ["all"], lambda t: traverse(t, metric, k), f"rank int, id bigint, ins bigint, coord {ps.coord_type}").select("rank", "id", "ins")

    return run


def ff_global_customer_k5(s: SparkSession, d: str) -> DataFrame:
    return farthest_first_df(points(s, d, "customer_bal"), 5)


def _shard_coreset(view: str, k: int) -> Query:
    return lambda s, d: cs.shard_coreset(points(s, d, view, store=False), k).select("shard", "rank", "id", "ins")


def merge_coreset_customer(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "customer_bal", store=False)
    return cs.merge_coreset(ps, cs.shard_coreset(ps, 5), 5).select("rank", "id", "ins")


def tree_merge_customer(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "customer_bal", m=16)
    picks, levels = cs.tree_merge(ps, cs.shard_coreset(ps, 5), 5, fan_in=4)
    return picks.select("rank", "id", "ins").withColumn("levels", F.lit(levels))


def diversity_two_round_customer(s: SparkSession, d: str) -> DataFrame:
    """Every candidate of the two-round answer with its closest pair."""
    ps = points(s, d, "customer_bal")
    core = stored(cs.shard_coreset(ps, 5), "coreset")
    merged = cs.merge_coreset(ps, core, 5).where("rank > 1").agg(F.min("ins").alias("r")).select(F.lit(-1).alias("source"), "r")
    every = merged.union(cs.shard_values(core, 5).select(F.col("shard").alias("source"), "r"))
    return every.select("source", "r", (F.col("r") == F.max("r").over(Window.partitionBy(F.lit(0)))).alias("is_best"))


def coreset6_customer(s: SparkSession, d: str) -> DataFrame:
    b = baselines.diversity_coreset6(points(s, d, "customer_bal"), 5)
    return s.createDataFrame([(b.r, len(b.picks))], "r bigint, n_picks bigint")


def kcenter_two_round_customer(s: SparkSession, d: str) -> DataFrame:
    b = cs.kcenter_two_round(points(s, d, "customer_bal"), 5)
    return s.createDataFrame([(i, b.r) for i, _ in b.picks], "id bigint, r bigint")


def radius_customer(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "customer_bal")
    return s.createDataFrame([radius(ps, _fixed(ps))], "r bigint, far_id bigint, center_id bigint")


def ksupplier_start(s: SparkSession, d: str) -> DataFrame:
    b = cs.ksupplier_start(points(s, d, "customer_bal"), points(s, d, "supplier_bal"), 3)
    return s.createDataFrame([(int(b.r_customers), int(b.r_suppliers), int(b.r))], "r_customers bigint, r_suppliers bigint, r bigint")


def anti_cover_supplier(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "supplier_bal")
    return anti_cover(ps, farthest_first_df(ps, 5).join(ps.df, "id"))


def _ladder(fn, start: Callable[[PointSet, SparkSession, str], float]) -> Query:
    """The ladder of a step of 0.5 over the start value that a solver takes from the customers."""
    return lambda s, d: s.createDataFrame([(i, round(t, 6)) for i, t in enumerate(fn(float(start(points(s, d, "customer_bal"), s, d)), 0.5))], "i int, tau double")


def threshold_edges_supplier(s: SparkSession, d: str) -> DataFrame:
    return tgraph.threshold_edges(points(s, d, "supplier_bal", store=False), EDGE_TAU)


def threshold_edges_band_customer(s: SparkSession, d: str) -> DataFrame:
    return tgraph.band_edges(points(s, d, "customer_bal", store=False), EDGE_TAU)


def threshold_edges_embeddings(s: SparkSession, d: str) -> DataFrame:
    return tgraph.threshold_edges(points(s, d, "emb_q"), EMB_TAU).groupBy("u").agg(F.count(F.lit(1)).alias("n_edges"))


def exact_degrees_customer(s: SparkSession, d: str) -> DataFrame:
    return tgraph.exact_degrees(points(s, d, "customer_bal"), TAU)


def vertex_sample_customer(s: SparkSession, d: str) -> DataFrame:
    return degrees.vertex_sample(points(s, d, "customer_bal", store=False).df, M, SEED_USED).select("id")


def light_heavy_customer(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "customer_bal")
    cut = degrees.light_cut(2.0, ps.n)
    return degrees.split_light_heavy(ps.df, ps.n, ps.metric, ps.coord_type, TAU, cut, M, SEED_USED).select("id", "hits", "is_light")


def _degrees(s: SparkSession, d: str) -> tuple[PointSet, DataFrame]:
    ps = points(s, d, "customer_bal")
    return ps, degrees.degrees_of(ps, TAU, K_DEG, p_inv=M, seed=SEED_USED).frame


def approx_degrees_customer(s: SparkSession, d: str) -> DataFrame:
    return _degrees(s, d)[1].select("id", "is_light", "pv")


def degree_error_customer(s: SparkSession, d: str) -> DataFrame:
    ps, deg = _degrees(s, d)
    return degrees.degree_error(ps, TAU, deg).select("n_light_wrong", F.round("worst_error", 9).alias("worst_error"))


def _samples(s: SparkSession, d: str) -> tuple[PointSet, DataFrame]:
    ps, deg = _degrees(s, d)
    return ps, stored(bmis.biased_samples(deg, J, SEED_USED, 1).withColumn("j", F.explode("js")).drop("js"), "samples")


def biased_samples_customer(s: SparkSession, d: str) -> DataFrame:
    return _samples(s, d)[1].select("id", "j")


def _local_max(rule: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        ps, smp = _samples(s, d)
        parts = [bmis.local_max(smp.where(F.col("j") == j), ps, TAU, rule).select("j", "id") for j in range(1, J + 1)]
        out = parts[0]
        for p in parts[1:]:
            out = out.union(p)
        return out

    return run


def local_max_nested(s: SparkSession, d: str) -> DataFrame:
    ps, smp = _samples(s, d)
    return bmis.local_max_nested(smp, ps.metric, ps.coord_type, TAU).select("j", "id")


def lambda_weights(s: SparkSession, d: str) -> DataFrame:
    ps, deg = _degrees(s, d)
    return bmis.lambda_weights(ps, TAU, deg).select("id", F.round("lam", 6).alias("lam"))


def prune_mass(s: SparkSession, d: str) -> DataFrame:
    import math

    ps, deg = _degrees(s, d)
    mass = bmis.sample_mass(deg)
    return s.createDataFrame([(round(mass, 6), mass > 10 * 5 * math.log(ps.n))], "mass double, prune boolean")


def remove_closed_nbrs(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "customer_bal")
    return tgraph.remove_closed_nbrs(ps.df, _fixed(ps), ps.metric, ps.coord_type, TAU).select("id")


def set_checks(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "customer_bal")
    f = _fixed(ps)
    return s.createDataFrame([(independence_violations(ps.metric, f, ps.coord_type, TAU), uncovered(ps, f, TAU))], "n_adjacent bigint, n_uncovered bigint")


def greedy_mis_supplier(s: SparkSession, d: str) -> DataFrame:
    return tgraph.greedy_mis(points(s, d, "supplier_bal", store=False), TAU)


def _optimum(s: SparkSession, value: float) -> DataFrame:
    return s.createDataFrame([(int(value),)], "optimum bigint")


def brute_diversity_nation_k3(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "nation_line")
    return _optimum(s, baselines.brute_diversity(*baselines.local_points(ps), ps.metric, 3))


def brute_kcenter_nation_k3(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "nation_line")
    return _optimum(s, baselines.brute_kcenter(*baselines.local_points(ps), ps.metric, 3))


def _supplier_optima(s: SparkSession, d: str, which: str) -> tuple[PointSet, PointSet, int]:
    """Optima over all triples or pairs of suppliers, of any number of places on the line."""
    c, p = points(s, d, "customer_bal"), points(s, d, "supplier_bal")
    x = baselines.places(p)
    if which == "diversity":
        return c, p, baselines.triple_on_line(x)
    return c, p, baselines.pair_on_line(s, x if which == "kcenter" else baselines.places(c), x)


def brute_ksupplier_k2(s: SparkSession, d: str) -> DataFrame:
    return _optimum(s, _supplier_optima(s, d, "ksupplier")[2])


def _versus(which: str) -> Query:
    """The optimum, and whether the solver is within its proved factor of it."""

    def run(s: SparkSession, d: str) -> DataFrame:
        c, p, opt = _supplier_optima(s, d, which)
        if which == "diversity":
            ok = solvers.diversity(p, 3, 0.5).value * 2.5 >= opt
        elif which == "kcenter":
            ok = solvers.kcenter(p, 2, 0.5).value <= 2.5 * opt
        else:
            ok = solvers.ksupplier(c, p, 2, 0.5).value <= 3.5 * opt
        return s.createDataFrame([(opt, bool(ok))], "optimum bigint, within_factor boolean")

    return run


def start_factors_supplier(s: SparkSession, d: str) -> DataFrame:
    c, p, div = _supplier_optima(s, d, "diversity")
    cen, sup = _supplier_optima(s, d, "kcenter")[2], _supplier_optima(s, d, "ksupplier")[2]
    a, b, e = cs.diversity_two_round(p, 3), cs.kcenter_two_round(p, 2), cs.ksupplier_start(c, p, 2)
    ok = a.r <= div <= 4 * a.r and cen <= b.r <= 4 * cen and sup <= e.r <= 9 * sup
    return s.createDataFrame([(div, cen, sup, bool(ok))], "opt_diversity bigint, opt_kcenter bigint, opt_ksupplier bigint, within_4_4_9 boolean")


def assignment_customer(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "customer_bal")
    return assignment(ps, _fixed(ps))


def cluster_profile_rollup(s: SparkSession, d: str) -> DataFrame:
    c = load(s, d, "customer", ["c_custkey", "c_mktsegment"])
    a = assignment_customer(s, d).join(c, F.col("id") == F.col("c_custkey"))
    r = a.rollup("center_id", F.col("c_mktsegment").alias("segment")).agg(F.count(F.lit(1)).alias("n"), F.sum("dist").alias("total"), F.max("dist").alias("radius"))
    return r.fillna(-1, ["center_id"]).fillna("all", ["segment"])


def cluster_windows(s: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("center_id").orderBy(F.col("dist").desc(), "id")
    a = assignment_customer(s, d).withColumn("place", F.row_number().over(w)).withColumn("gap", F.coalesce(F.col("dist") - F.lag("dist").over(w), F.lit(0)))
    return a.where("place <= 5").select("center_id", "id", "place", "dist", "gap")


def nearest_supplier(s: SparkSession, d: str) -> DataFrame:
    """Nearest supplier of every customer on a line: one sort of both sides, no pairs.

    Both neighbours of a customer in the merged order are carried along by window functions; the
    line is cut into cells of equal width, so the windows are partitioned, and suppliers carry
    over cell borders through the borders' own nearest values.
    """
    c = points(s, d, "customer_bal", store=False).df.select("id", F.col("coord").alias("x"))
    sup = points(s, d, "supplier_bal", store=False).df.groupBy(F.col("coord").alias("sx")).agg(F.min("id").alias("sid"))
    return _nearest_on_line(c, sup)


def _nearest_on_line(c: DataFrame, sup: DataFrame) -> DataFrame:
    near = nearest_on_line(c, sup)
    to = lambda n: F.when(F.col(n).isNotNull(), F.struct(F.abs(F.col("x") - F.col(f"{n}.sx")).alias("dist"), F.col(f"{n}.sid").alias("sid")))
    best = F.array_min(F.filter(F.array(to("below"), to("above")), lambda v: v.isNotNull()))
    return near.withColumn("best", best).select("id", F.col("best.sid").alias("supplier_id"), F.col("best.dist").alias("dist"), F.col("below.sx").alias("below"), F.col("above.sx").alias("above"))


def random_customer_k8(s: SparkSession, d: str) -> DataFrame:
    return points(s, d, "customer_bal", store=False).df.orderBy(hash_col(F.col("id"), SEED_USED), "id").select("id").limit(8)


def _flat(view: str, width: int, with_id: bool = True) -> Query:
    return lambda s, d: VIEWS[view].rows(s, d).select(*(["id"] if with_id else []), *[F.col("coord")[i].alias(f"c{i}") for i in range(width)])


def _sized(view: str) -> Query:
    return lambda s, d: VIEWS[view].rows(s, d).select("id", F.size("coord").cast("bigint").alias("n"))


def event_windows_batch(s: SparkSession, d: str) -> DataFrame:
    e = load(s, d, "events", ["ts", "event_type", "value"])
    day = F.unix_micros(F.to_timestamp(F.date_trunc("day", F.col("ts")).cast("string")))
    return e.groupBy(day.alias("day_start"), "event_type").agg(F.count(F.lit(1)).alias("n"), F.sum(F.floor(F.col("value") * 100).cast("bigint")).alias("cents"))


def label_coverage(s: SparkSession, d: str) -> DataFrame:
    few = load(s, d, "documents", ["doc_id"]).orderBy(hash_col(F.col("doc_id"), SEED_USED), "doc_id").limit(50).withColumn("picked", F.lit(1))
    j = load(s, d, "labels").join(F.broadcast(few), "doc_id", "left")
    return j.groupBy("quality", "toxic").agg(F.count(F.lit(1)).alias("n_all"), F.count("picked").alias("n_picked"))


# Solver runs.  An answer depends on coin flips, so a row holds the start value, which SQL replays, and
# whether the answer keeps its promises: its size, no worse than the start, and within the proved factor
# of the bound that the run itself certifies.

RUN = "problem string, view string, k int, start_value double, size_ok boolean, not_worse_than_start boolean, certified boolean"


def _promises(sol: solvers.Solution, k: int, eps: float) -> tuple[bool, bool, bool]:
    r = sol.report["r"]
    factor = (3 if sol.problem == "ksupplier" else 2) + eps
    if sol.problem == "diversity":
        return len(sol.picks) == k, sol.value >= r - 1e-9, sol.ratio <= factor + 1e-9
    worst = r if sol.problem == "kcenter" else factor * r
    return 0 < len(sol.picks) <= k, sol.value <= worst + 1e-9, sol.ratio <= factor + 1e-9


def _row(s: SparkSession, sol: solvers.Solution, view: str, k: int, eps: float = 0.5) -> DataFrame:
    return s.createDataFrame([(sol.problem, view, k, round(float(sol.report["r"]), 6), *(bool(p) for p in _promises(sol, k, eps)))], RUN)


def _run(problem: str, view: str, k: int, m: int | None = 4, **options) -> Query:
    solver = getattr(solvers, problem)
    return lambda s, d: _row(s, solver(points(s, d, view, m, "hash", k=k), k, **options), view, k)


def _run_supplier(c: str, p: str, k: int, **options) -> Query:
    return lambda s, d: _row(s, solvers.ksupplier(points(s, d, c, 4, "hash"), points(s, d, p, 4, "hash"), k, **options), f"{c} x {p}", k)


def ksupplier_flagship(s: SparkSession, d: str) -> DataFrame:
    """Suppliers chosen for all customers, with the customers they serve."""
    sol = solvers.ksupplier(points(s, d, "customer_bal"), points(s, d, "supplier_bal"), 5)
    a = sol.assignment()
    return a.groupBy(F.col("center_id").alias("supplier_id")).agg(F.count(F.lit(1)).alias("n_customers"), F.max("dist").alias("radius"))


def kcenter_assignment_customer(s: SparkSession, d: str) -> DataFrame:
    return solvers.kcenter(points(s, d, "customer_bal"), 5).assignment()


def _bounded(name: str, **options) -> Query:
    view, tau, k = BOUNDED[name]

    def run(s: SparkSession, d: str) -> DataFrame:
        ps = points(s, d, view, 4, "hash")
        b = bmis.kbmis(ps, tau, k, **options)
        return s.createDataFrame([(ps.n, edge_count(ps, tau), k, is_k_bounded(ps, b.picks, tau, k))], "n_vertices bigint, n_edges bigint, k int, k_bounded boolean")

    return run


def luby_supplier(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "supplier_bal")
    b = bmis.luby_mis(ps, TAU)
    return s.createDataFrame([(ps.n, edge_count(ps, TAU), is_k_bounded(ps, b.picks, TAU, max(len(b), 1)), bool(b.maximal))], "n_vertices bigint, n_edges bigint, k_bounded boolean, maximal boolean")


def kbmis_round1_customer(s: SparkSession, d: str) -> DataFrame:
    """What the first round's replay chooses from J samples."""
    ps, deg = _degrees(s, d)
    chosen, _ = bmis.central_replay(bmis.biased_samples(deg, J, SEED_USED, 1), ps.metric, ps.coord_type, TAU, K_DEG)
    return s.createDataFrame([(i + 1, p) for i, (p, _) in enumerate(chosen)], "rank int, id bigint")


def biased_samples_stratified(s: SparkSession, d: str) -> DataFrame:
    _, deg = _degrees(s, d)
    return bmis.biased_samples(deg, MANY, SEED_USED, 1, "stratified").select("id", F.explode("js").alias("j"))


def light_heavy_bounds_customer(s: SparkSession, d: str) -> DataFrame:
    ps, deg = _degrees(s, d)
    return degrees.light_heavy_bounds(ps, TAU, deg, degrees.light_cut(2.0, ps.n), M)


def dominating_set_supplier(s: SparkSession, d: str) -> DataFrame:
    """On a line a neighbourhood has two independent points at most, so the set is within twice the least."""
    ps = points(s, d, "supplier_bal")
    b = solvers.dominating_set(ps, TAU)
    least = baselines.line_dominating(baselines.places(ps), TAU)
    return s.createDataFrame([(least, uncovered(ps, b.picks, TAU), len(b) <= 2 * least)], "least bigint, n_undominated bigint, within_2 boolean")


def _line(s: SparkSession, d: str, view: str = "customer_bal", m: int = 4):
    ps = points(s, d, view, m, "hash")
    return ps, baselines.places(ps)


def ksupplier_threshold_k3(s: SparkSession, d: str) -> DataFrame:
    (c, x), (p, y) = _line(s, d), _line(s, d, "supplier_bal")
    best = baselines.line_ksupplier(x, y, 3)
    picks, value = baselines.ksupplier_threshold(c, p, 3)
    return s.createDataFrame([(best, 0 < len(picks) <= 3, bool(value <= 3 * best))], "optimum bigint, size_ok boolean, within_3 boolean")


def opt_1d_diversity_customer(s: SparkSession, d: str) -> DataFrame:
    ps, x = _line(s, d)
    best = baselines.line_diversity(x, 5)
    seq = cs.start_value(baselines.sequential_farthest_first(ps, 5), ps)
    ladder, start = solvers.diversity(ps, 5).value, cs.diversity_two_round(ps, 5).r
    return s.createDataFrame([(best, bool(best >= ladder >= best / 2.5), bool(best >= start >= best / 4), bool(best >= seq >= best / 2))], "optimum bigint, ladder_ok boolean, two_round_ok boolean, sequential_ok boolean")


def opt_1d_kcenter_customer(s: SparkSession, d: str) -> DataFrame:
    ps, x = _line(s, d)
    best = baselines.line_kcenter(x, 5)
    seq = radius(ps, baselines.sequential_farthest_first(ps, 5))[0]
    ladder, start = solvers.kcenter(ps, 5).value, cs.kcenter_two_round(ps, 5).r
    return s.createDataFrame([(best, bool(best <= ladder <= 2.5 * best), bool(best <= start <= 4 * best), bool(best <= seq <= 2 * best))], "optimum bigint, ladder_ok boolean, two_round_ok boolean, sequential_ok boolean")


def opt_1d_kcenter_tree_customer(s: SparkSession, d: str) -> DataFrame:
    """16 shards merged two at a time: five levels of traversals, a ladder that spans 10, the same promise."""
    ps, x = _line(s, d, m=16)
    best = baselines.line_kcenter(x, 5)
    start, sol = cs.kcenter_two_round(ps, 5, fan_in=2), solvers.kcenter(ps, 5, fan_in=2)
    return s.createDataFrame([(best, bool(best <= start.r <= start.factor * best and start.factor == 10), bool(best <= sol.value <= 2.5 * best and all(_promises(sol, 5, 0.5))))], "optimum bigint, tree_ok boolean, ladder_ok boolean")


def opt_1d_ksupplier(s: SparkSession, d: str) -> DataFrame:
    (c, x), (p, y) = _line(s, d), _line(s, d, "supplier_bal")
    best = baselines.line_ksupplier(x, y, 3)
    ladder, start = solvers.ksupplier(c, p, 3).value, cs.ksupplier_start(c, p, 3).r
    return s.createDataFrame([(best, bool(best <= ladder <= 3.5 * best), bool(best <= start <= 9 * best))], "optimum bigint, ladder_ok boolean, start_ok boolean")


def method_comparison_customer(s: SparkSession, d: str) -> DataFrame:
    """The deterministic methods side by side on one view, with the optimum; the ladder's answers are in opt_1d_*."""
    ps, x = _line(s, d)
    k, rows = 5, []
    start = cs.kcenter_two_round(ps, k)
    sets = {"sequential": baselines.sequential_farthest_first(ps, k), "two_round_coreset": start.picks, "random": baselines.random_picks(ps, k), "first_by_id": baselines.first_k(ps, k)}
    for name, picks in sets.items():
        rows.append(("kcenter", name, int(radius(ps, picks)[0])))
        rows.append(("diversity", name, int(cs.start_value(picks, ps))))
    rows.append(("diversity", "two_round_best", int(cs.diversity_two_round(ps, k).r)))
    rows.append(("kcenter", "optimum_on_line", int(baselines.line_kcenter(x, k))))
    rows.append(("diversity", "optimum_on_line", int(baselines.line_diversity(x, k))))
    return s.createDataFrame(rows, "problem string, method string, value bigint")


def eps_sweep_customer(s: SparkSession, d: str) -> DataFrame:
    """One start for all, as it does not depend on eps; every rung extends it."""
    ps = points(s, d, "customer_bal", 4, "hash")
    start, rows = cs.kcenter_two_round(ps, 5), []
    for eps in EPS:
        sol = solvers.kcenter(ps, 5, eps, start=start, warm_start=True)
        rows.append((eps, float(sol.report["r"]), all(_promises(sol, 5, eps))))
    return s.createDataFrame(rows, "eps double, start_value double, certified boolean")


def m_sweep_customer(s: SparkSession, d: str) -> DataFrame:
    rows = []
    for m in SWEEP_M:
        sol = solvers.kcenter(points(s, d, "customer_bal", m, "hash"), 5, warm_start=True)
        rows.append((m, float(sol.report["r"]), all(_promises(sol, 5, 0.5))))
    return s.createDataFrame(rows, "m int, start_value double, certified boolean")


def constants_sweep_customer(s: SparkSession, d: str) -> DataFrame:
    """Numbers of samples, degree constants and tie rules change the rounds and never the kind of answer."""
    ps = points(s, d, "customer_bal", 4, "hash")
    rows = []
    for j, delta, tie in SWEEP:
        b = bmis.kbmis(ps, TAU, 8, j_count=j, delta=delta, tie_rule=tie)
        rows.append((j, delta, tie, is_k_bounded(ps, b.picks, TAU, 8)))
    return s.createDataFrame(rows, "j_count int, delta double, tie_rule string, k_bounded boolean")


def w2_label_purity(s: SparkSession, d: str) -> DataFrame:
    """Per center of the two-round answer: members, and how many have its commonest label."""
    ps = points(s, d, "emb_q", 4, "hash")
    a = assignment(ps, cs.kcenter_two_round(ps, 10).picks).join(load(s, d, "embeddings", ["vec_id", "label"]), F.col("id") == F.col("vec_id"))
    return a.groupBy("center_id", "label").agg(F.count(F.lit(1)).alias("n")).groupBy("center_id").agg(F.sum("n").alias("n"), F.max("n").alias("n_top_label"))


def w14_label_coverage(s: SparkSession, d: str) -> DataFrame:
    """Label classes hit by diverse documents and by as many random ones."""
    ps = points(s, d, "doc_shingles", 4, "hash", store=False)  # the documents themselves are read again, no copy of them is written
    picks = [("diverse", i) for i, _ in cs.diversity_two_round(ps, 10).picks] + [("random", i) for i, _ in baselines.random_picks(ps, 10)]
    few = s.createDataFrame(picks, "method string, id bigint")
    j = few.join(load(s, d, "labels"), F.col("id") == F.col("doc_id"), "left")
    kinds = F.count_distinct(F.when(F.col("doc_id").isNotNull(), F.struct("quality", "toxic")))
    return j.groupBy("method").agg(F.count("doc_id").alias("n_labelled"), kinds.alias("n_classes"))


def w10_representatives(s: SparkSession, d: str) -> DataFrame:
    """A dominating set of the near-duplicate graph (Jaccard distance 0.2 or less): one document stands for its copies."""
    ps = points(s, d, "doc_words", 4, "hash")
    graph = sparse.SetGraph(ps, 0.2, sparse.copies(ps))
    left, adjacent = sparse.domination(graph, sparse.sparse_mis(graph))
    return s.createDataFrame([(ps.n, left, adjacent)], "n_documents bigint, n_undominated bigint, n_adjacent bigint")


def w16_densities_supplier(s: SparkSession, d: str) -> DataFrame:
    """Graphs of set density: thresholds at quantiles of the pair distances."""
    ps = points(s, d, "supplier_bal", 4, "hash")
    a, b = (ps.df.select(F.col("id").alias(i), F.col("coord").alias(x)) for i, x in (("u", "x"), ("v", "y")))
    check_pairs(ps.n, ps.n, "w16_densities")
    gaps = a.join(b, F.col("u") < F.col("v")).select(F.abs(F.col("x") - F.col("y")).alias("d"))
    taus = gaps.agg(*[F.expr(f"percentile_disc({q}) within group (order by d)").cast("bigint").alias(f"q{i}") for i, q in enumerate(QUANTILES)]).first()
    rows = []
    for i, q in enumerate(QUANTILES):
        picks = bmis.kbmis(ps, taus[i], 8).picks
        rows.append((q, taus[i], edge_count(ps, taus[i]), is_k_bounded(ps, picks, taus[i], 8)))
    return s.createDataFrame(rows, "q double, tau bigint, n_edges bigint, k_bounded boolean")


def interval_join_events(s: SparkSession, d: str) -> DataFrame:
    """Events in 25 half-open intervals of 10 to 90 hours."""
    hour = 3_600_000_000
    origin = F.unix_micros(F.to_timestamp(F.lit("2024-01-01 00:00:00")))
    begin = origin + F.col("n_nationkey").cast("bigint") * F.lit(29 * hour)
    spans = load(s, d, "nation", ["n_nationkey"]).select(F.col("n_nationkey").cast("bigint").alias("k"), begin.alias("a"), (begin + (F.lit(10) + F.lit(40) * (F.col("n_nationkey") % 3)).cast("bigint") * F.lit(hour)).alias("z"))
    e = load(s, d, "events", ["ts", "value"]).select(F.unix_micros(F.to_timestamp(F.col("ts").cast("string"))).alias("at"), F.floor(F.col("value") * 100).cast("bigint").alias("cents"))
    return interval_join(e, "at", spans, "a", "z", 48 * hour).groupBy("k").agg(F.count(F.lit(1)).alias("n"), F.sum("cents").alias("cents"))


def set_operations_picks(s: SparkSession, d: str) -> DataFrame:
    one = _local_traversal("customer_bal", 8)(s, d).select("id")
    many = _shard_coreset("customer_bal", 8)(s, d).select("id")
    side = lambda df, name: df.select(F.lit(name).alias("side"), "id")
    return side(one.intersect(many), "both").union(side(one.exceptAll(many), "sequential_only")).union(side(many.subtract(one), "shards_only"))


def cluster_profile_cube(s: SparkSession, d: str) -> DataFrame:
    """Members, median distance and distinct nations by center and segment, with all subtotals."""
    c = load(s, d, "customer", ["c_custkey", "c_mktsegment", "c_nationkey"])
    a = assignment_customer(s, d).join(c, F.col("id") == F.col("c_custkey"))
    r = a.cube("center_id", F.col("c_mktsegment").alias("segment")).agg(
        F.count(F.lit(1)).alias("n"), F.percentile("dist", 0.5).alias("median"), F.count_distinct("c_nationkey").alias("nations"), F.count_distinct("dist").alias("distances"),
        (F.abs(F.approx_count_distinct("dist") - F.count_distinct("dist")) <= F.greatest(F.lit(3), F.count_distinct("dist") * 0.2)).alias("approx_ok"),
    )
    return r.fillna(-1, ["center_id"]).fillna("all", ["segment"])


def coreset_closest_pairs(s: SparkSession, d: str) -> DataFrame:
    """The closest pair of each shard's picks, by the grouped aggregate function."""
    c = cs.shard_coreset(points(s, d, "customer_bal", store=False), 5)
    return c.groupBy("shard").agg(closest_pair_agg("abs1d")("coord").alias("r"))


def ledger_customer(s: SparkSession, d: str) -> DataFrame:
    sol = solvers.kcenter(points(s, d, "customer_bal", 4, "hash"), 5)
    return sol.ledger.summary(s)


def memory_by_method_customer(s: SparkSession, d: str) -> DataFrame:
    """Rows that the fullest machine holds: its shard, or all points, and the picks that meet on it."""
    ps = points(s, d, "customer_bal", 4, "hash")
    core = cs.kcenter_two_round(ps, 5).coreset_rows
    groups = -(-4 // 2)
    rows = [("sequential", ps.n), ("two_round_coreset", ps.largest_shard + core), ("tree_of_two", ps.largest_shard + 5 * groups)]
    return s.createDataFrame(rows, "method string, memory_rows bigint")


#: Views whose runs are explained, with the bytes of a point and the shards.
EXPLAINED = (("customer_bal", 16, 4), ("order_feat", 24, 16), ("lineitem_feat", 40, 64))


def cost_explain(s: SparkSession, d: str) -> DataFrame:
    """Sizes of a run on each of three views, as many points as its table has."""
    rows = []
    for view, width, m in EXPLAINED:
        n = VIEWS[view].rows(s, d).count()
        c = explain_cost(n, width, 10, m)
        rows.append((view, n, m, c["shard_bytes"], c["coreset_rows"], float(c["degree_distances"]), c["pool_rows"], len(c["warnings"])))
    return s.createDataFrame(rows, "view string, n bigint, m int, shard_bytes bigint, coreset_rows bigint, degree_distances double, pool_rows bigint, n_warnings int")


def triangle_check_nation(s: SparkSession, d: str) -> DataFrame:
    ps = points(s, d, "nation_hier", store=False)
    return triangle_violations(ps.df, ps.metric).agg(F.count(F.lit(1)).alias("n_violations"))


#: Solver options of single workloads.
OPTIONS = {
    "w1_diversity_embeddings_angular": {"warm_start": True},
    "w6_kcenter_orders": {"warm_start": True},
    "w9_kcenter_event_times": {"warm_start": True},
    "w10_diversity_document_words": {"warm_start": True},
    "w10_diversity_documents": {"warm_start": True},
    "w12_diversity_url_edits": {"warm_start": True},
}

QUERIES: dict[str, Query] = {
    "ff_customer_k8": _local_traversal("customer_bal", 8),
    "ff_supplier_k5": _local_traversal("supplier_bal", 5),
    "ff_embeddings_l1_k8": _local_traversal("emb_q", 8),
    "ff_global_customer_k5": ff_global_customer_k5,
    "shard_coreset_customer": _shard_coreset("customer_bal", 5),
    "shard_coreset_supplier": _shard_coreset("supplier_bal", 3),
    "shard_coreset_embeddings": _shard_coreset("emb_q", 4),
    "merge_coreset_customer": merge_coreset_customer,
    "tree_merge_customer": tree_merge_customer,
    "diversity_two_round_customer": diversity_two_round_customer,
    "coreset6_customer": coreset6_customer,
    "kcenter_two_round_customer": kcenter_two_round_customer,
    "radius_customer": radius_customer,
    "ksupplier_start": ksupplier_start,
    "anti_cover_supplier": anti_cover_supplier,
    "ladder_up": _ladder(ladder_up, lambda ps, s, d: cs.diversity_two_round(ps, 5).r),
    "ladder_down": _ladder(ladder_down, lambda ps, s, d: cs.kcenter_two_round(ps, 5).r),
    "ladder_supplier": _ladder(ladder_supplier, lambda ps, s, d: cs.ksupplier_start(ps, points(s, d, "supplier_bal"), 3).r),
    "threshold_edges_supplier": threshold_edges_supplier,
    "threshold_edges_band_customer": threshold_edges_band_customer,
    "threshold_edges_embeddings": threshold_edges_embeddings,
    "exact_degrees_customer": exact_degrees_customer,
    "vertex_sample_customer": vertex_sample_customer,
    "light_heavy_customer": light_heavy_customer,
    "approx_degrees_customer": approx_degrees_customer,
    "degree_error_customer": degree_error_customer,
    "biased_samples_customer": biased_samples_customer,
    "local_max_strict": _local_max("strict"),
    "local_max_id": _local_max("id"),
    "local_max_nested": local_max_nested,
    "lambda_weights": lambda_weights,
    "prune_mass": prune_mass,
    "remove_closed_nbrs": remove_closed_nbrs,
    "set_checks": set_checks,
    "greedy_mis_supplier": greedy_mis_supplier,
    "brute_diversity_nation_k3": brute_diversity_nation_k3,
    "brute_kcenter_nation_k3": brute_kcenter_nation_k3,
    "brute_ksupplier_k2": brute_ksupplier_k2,
    "solver_vs_opt_diversity": _versus("diversity"),
    "solver_vs_opt_kcenter": _versus("kcenter"),
    "solver_vs_opt_ksupplier": _versus("ksupplier"),
    "start_factors_supplier": start_factors_supplier,
    "assignment_customer": assignment_customer,
    "cluster_profile_rollup": cluster_profile_rollup,
    "cluster_windows": cluster_windows,
    "nearest_supplier": lambda s, d: nearest_supplier(s, d).select("id", "supplier_id", "dist"),
    "nearest_supplier_asof": lambda s, d: nearest_supplier(s, d).select("id", F.coalesce("below", F.lit(-1000000000)).alias("below"), F.coalesce("above", F.lit(1000000000)).alias("above")),
    "random_customer_k8": random_customer_k8,
    "view_event_user": _flat("event_user", 6),
    "view_conv": _flat("conv_feat", 3),
    "view_doc_words": _sized("doc_words"),
    "view_url_tokens": _sized("url_tokens"),
    "view_orders": _flat("order_feat", 2),
    "view_parts": _flat("part_feat", 2),
    "view_lineitem": _flat("lineitem_feat", 4, False),
    "view_event_prop": lambda s, d: VIEWS["event_prop"].rows(s, d).select("id", F.col("coord").alias("k")),
    "event_windows_batch": event_windows_batch,
    "label_coverage": label_coverage,
    "ksupplier_flagship": ksupplier_flagship,
    "kcenter_assignment_customer": kcenter_assignment_customer,
    "kbmis_customer": _bounded("kbmis_customer"),
    "kbmis_customer_exact_degrees": _bounded("kbmis_customer_exact_degrees", mode="exact"),
    "kbmis_customer_theory": _bounded("kbmis_customer_theory", delta="theory"),
    "kbmis_customer_light_exit": _bounded("kbmis_customer_light_exit", delta=0.2),
    "kbmis_customer_prune_exit": _bounded("kbmis_customer_prune_exit", prune_factor=0.01),
    "kbmis_customer_independent_draws": _bounded("kbmis_customer_independent_draws", draw="independent"),
    "kbmis_embeddings": _bounded("kbmis_embeddings"),
    "kbmis_round1_customer": kbmis_round1_customer,
    "biased_samples_stratified": biased_samples_stratified,
    "light_heavy_bounds_customer": light_heavy_bounds_customer,
    "opt_1d_diversity_customer": opt_1d_diversity_customer,
    "opt_1d_kcenter_customer": opt_1d_kcenter_customer,
    "opt_1d_kcenter_tree_customer": opt_1d_kcenter_tree_customer,
    "opt_1d_ksupplier": opt_1d_ksupplier,
    "coreset_closest_pairs": coreset_closest_pairs,
    "interval_join_events": interval_join_events,
    "set_operations_picks": set_operations_picks,
    "cluster_profile_cube": cluster_profile_cube,
    "luby_supplier": luby_supplier,
    "dominating_set_supplier": dominating_set_supplier,
    "ksupplier_threshold_k3": ksupplier_threshold_k3,
    "method_comparison_customer": method_comparison_customer,
    "eps_sweep_customer": eps_sweep_customer,
    "m_sweep_customer": m_sweep_customer,
    "constants_sweep_customer": constants_sweep_customer,
    "ledger_customer": ledger_customer,
    "cost_explain": cost_explain,
    "memory_by_method_customer": memory_by_method_customer,
    "triangle_check_nation": triangle_check_nation,
    **{name: _run(*run, **OPTIONS.get(name, {})) for name, run in RUNS.items()},
    "w7_kcenter_lineitem": _run("kcenter", "lineitem_feat", 16, None, warm_start=True),
    "w4_ksupplier_balance": _run_supplier("customer_bal", "supplier_bal", 5),
    "w4_ksupplier_mixed": _run_supplier("customer_mixed", "supplier_mixed", 5),
    "w11_ksupplier_documents_benchmark": _run_supplier("doc_words", "bench_words", 5, warm_start=True),
    "w2_label_purity": w2_label_purity,
    "w10_representatives": w10_representatives,
    "w14_label_coverage": w14_label_coverage,
    "w16_densities_supplier": w16_densities_supplier,
}
