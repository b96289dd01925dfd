"""Bounded maximal independent sets of threshold graphs, in few rounds.

One round: approximate degrees; sample every vertex into several samples with probability
1/(2 * degree); if the samples would be too large, thin them to a bounded size, take the best of the
filtered samples and stop (after a check); else replay them one after the other in one task on the
pool of sampled points only, of a bounded size; then strike the chosen vertices and their neighbours
everywhere.

The local-maximum filter emits an independent set whatever the degrees are, and the loop ends only
with k vertices or with none left, so the result is right with certainty; degrees decide how fast.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from farspread.functions.hashing import P, hash_col, hash_np
from farspread.functions.metrics import Metric
from farspread.operators.degrees import approx_degrees, inclusion_weight
from farspread.operators.ledger import Ledger
from farspread.operators.points import PointSet
from farspread.operators.tgraph import count_near, greedy_mis_np, remove_closed_nbrs, weigh_near
from farspread.plans.arrow import group_arrow, map_arrow, stored, stored_with

_COARSE = 1 << 20
_SECOND = 7_000_003
#: Rows of a replay's pool; its task holds them with their coordinates.
MAX_POOL = 4_000_000


def inclusion(ids: np.ndarray, pv: np.ndarray, seed: int, round_: int, j: int) -> np.ndarray:
    """Mask of the vertices in sample j: probability 1/(2 pv) each, isolated vertices always.

    The hash is compared with P // (2 pv), never multiplied by pv.  For very large pv that quotient
    is coarse: a second hash then settles the remainder, so the probability never becomes zero.
    """
    h = hash_np(ids, seed, round_, j)
    out = h < P // (2 * np.maximum(pv, 1))
    big = np.flatnonzero(pv >= _COARSE)
    if len(big):
        out[big] = (h[big] < P // (2 * _COARSE)) & (hash_np(ids[big], seed + _SECOND, round_, j) < P // (pv[big] // _COARSE + 1))
    return out | (pv <= 0)


def stratified(ids: np.ndarray, pv: np.ndarray, j_count: int, seed: int, round_: int, thin: int = 1) -> tuple[np.ndarray, np.ndarray]:
    """(position, j) of all memberships: of every 2 * pv * thin samples in a row a vertex is in exactly one.

    A vertex is in each sample with probability 1/(2 pv thin), vertices are independent of each other,
    and the work is that of the memberships and not of vertices times samples.  Isolated vertices are
    in one of `thin` samples.
    """
    width = np.where(pv > 0, 2 * pv, 1) * thin
    n = -(-j_count // width)
    at = np.repeat(np.arange(len(ids)), n)
    block = np.arange(n.sum()) - (np.cumsum(n) - n)[at]
    wide = hash_np(ids[at], seed, round_, block) + P * hash_np(ids[at], seed + _SECOND, round_, block)
    j = block * width[at] + wide % width[at] + 1
    keep = np.flatnonzero(j <= j_count)
    return at[keep], j[keep]


def biased_samples(degrees: DataFrame, j_count: int, seed: int, round_: int = 0, draw: str = "independent", thin: int = 1) -> DataFrame:
    """(id, shard, coord, pv, js): the numbers of the samples that took each vertex; vertices in none
    are dropped where they are.

    draw: independent flips a coin for each vertex and sample; stratified spreads the memberships of a
    vertex evenly over the samples, with one hash for each of them.  thin divides all probabilities.
    """
    if draw not in ("independent", "stratified") or (thin > 1 and draw != "stratified"):
        raise ValueError("draw is independent or stratified; only stratified samples are thinned")

    def run(batch: pa.RecordBatch) -> dict:
        ids, pv = batch.column("id").to_numpy(), batch.column("pv").to_numpy()
        if draw == "stratified":
            at, j = stratified(ids, pv, j_count, seed, round_, thin)
        else:
            at, j = np.nonzero(np.stack([inclusion(ids, pv, seed, round_, j) for j in range(1, j_count + 1)], axis=1))
            j = j + 1
        keep, first = np.unique(at, return_index=True)
        some = batch.take(pa.array(keep))
        js = pa.ListArray.from_arrays(pa.array(np.append(first, len(at)).astype(np.int32)), pa.array(j.astype(np.int32)))
        return {n: some.column(n) for n in ("id", "shard", "coord", "pv")} | {"js": js}

    kind = dict(degrees.dtypes)["coord"]
    return map_arrow(degrees.select("id", "shard", "coord", "pv"), run, f"id bigint, shard int, coord {kind}, pv bigint, js array<int>")


def sample_mass(degrees: DataFrame) -> float:
    """Expected size of one sample: sum of min(1, 1/(2 pv))."""
    return degrees.agg(F.sum(inclusion_weight())).first()[0] or 0.0


def local_max_np(packed, ids: np.ndarray, pv: np.ndarray, tau: float, metric: Metric, tie_rule: str = "id", enough: int | None = None) -> np.ndarray:
    """Mask of the members that beat all their neighbours within the sample.

    strict: larger pv than every neighbour.  id: larger (pv, id), a superset that is independent too.
    With `enough`, members are tried in their order until at least that many are found.
    """
    if tie_rule not in ("id", "strict"):
        raise ValueError("tie_rule is id or strict")
    keep, found = np.zeros(len(ids), bool), 0
    step = 2048 if enough is None else max(64, min(2048, 4 * enough))
    for lo in range(0, len(ids), step):
        part = slice(lo, lo + step)
        near = metric.within(metric.take(packed, part), packed, tau) & (ids[part][:, None] != ids[None, :])
        beaten = pv[None, :] >= pv[part][:, None] if tie_rule == "strict" else (pv[None, :] > pv[part][:, None]) | ((pv[None, :] == pv[part][:, None]) & (ids[None, :] > ids[part][:, None]))
        keep[part] = ~(near & beaten).any(axis=1)
        found += int(keep[part].sum())
        if enough is not None and found >= enough:
            break
    return keep


def local_max(sample: DataFrame, ps: PointSet, tau: float, tie_rule: str = "id") -> DataFrame:
    """The filter as a left-anti theta join, for samples given as (id, coord, pv)."""
    u = sample.select(F.col("id").alias("uid"), F.col("coord").alias("ucoord"), F.col("pv").alias("upv"))
    beats = F.col("upv") >= F.col("pv") if tie_rule == "strict" else (F.col("upv") > F.col("pv")) | ((F.col("upv") == F.col("pv")) & (F.col("uid") > F.col("id")))
    return sample.join(u, (F.col("id") != F.col("uid")) & beats & ps.metric.within_col(F.col("coord"), F.col("ucoord"), tau), "left_anti")


def _filtered(table: pa.Table, metric: Metric, tau: float, tie_rule: str, enough: int | None = None) -> pa.Table:
    if enough is not None:
        table = table.sort_by("id")
    keep = local_max_np(metric.pack(table["coord"]), table["id"].to_numpy(), table["pv"].to_numpy(), tau, metric, tie_rule, enough)
    table = table.filter(pa.array(keep))
    return table if enough is None else table.slice(0, enough)


def _by_groups(samples: DataFrame, keys: list[str], metric: Metric, coord_type: str, tau: float, tie_rule: str, enough: int | None = None) -> DataFrame:
    names = ["j", "shard", "id", "pv", "coord"]

    def run(t: pa.Table) -> dict:
        out = _filtered(t, metric, tau, tie_rule, enough)
        return {n: out[n] for n in names}

    return group_arrow(samples.select(*names), keys, run, f"j int, shard int, id bigint, pv bigint, coord {coord_type}")


def local_max_nested(samples: DataFrame, ps_metric: Metric, coord_type: str, tau: float, tie_rule: str = "id") -> DataFrame:
    """Filter within (shard, j), then within j: contains what one filter over the whole sample keeps."""
    first = _by_groups(samples, ["shard", "j"], ps_metric, coord_type, tau, tie_rule)
    return _by_groups(first, ["j"], ps_metric, coord_type, tau, tie_rule)


def prune_exit(samples: DataFrame, metric: Metric, coord_type: str, tau: float, k: int, tie_rule: str) -> tuple[list[tuple], str, int]:
    """(members, branch, rows that met): k members of one shard's filtered sample where there are as
    many, else at most k members of the largest nested-filter sample.

    A shard stops at k members, so k rows of a shard and sample are all that ever meet elsewhere.
    """
    kept = stored(_by_groups(samples.withColumn("j", F.explode("js")), ["shard", "j"], metric, coord_type, tau, tie_rule, k), "pruned")
    sizes = kept.groupBy("j", "shard").count()
    full, rows = sizes.agg(F.min(F.when(F.col("count") >= k, F.struct("j", "shard"))).alias("full"), F.sum("count")).first()
    if full is not None:
        one = kept.where((F.col("j") == full["j"]) & (F.col("shard") == full["shard"]))
        return [(r["id"], r["coord"]) for r in one.orderBy("id").limit(k).collect()], "prune_shard", k
    if not rows:
        return [], "prune_partial", 0
    kept = stored(_by_groups(kept, ["j"], metric, coord_type, tau, tie_rule), "pruned")
    best = kept.groupBy("j").count().agg(F.max_by("j", F.struct("count", -F.col("j")))).first()[0]
    chosen = [(r["id"], r["coord"]) for r in kept.where(F.col("j") == best).orderBy("id").limit(k).collect()]
    return chosen, "prune_exit" if len(chosen) >= k else "prune_partial", rows


def replay_np(packed, ids: np.ndarray, pv: np.ndarray, js: list[list[int]], tau: float, metric: Metric, need: int, tie_rule: str = "id") -> list[int]:
    """Positions chosen by taking the samples in order: filter those still alive, add, strike their
    neighbours inside the pool; stops at `need`."""
    members: dict[int, list[int]] = {}
    for p, numbers in enumerate(js):
        for j in numbers:
            members.setdefault(j, []).append(p)
    alive, out = np.ones(len(ids), bool), []
    for j in sorted(members):
        at = np.array(members[j])
        at = at[alive[at]]
        if not len(at):
            continue
        at = at[np.argsort(ids[at])]
        new = at[local_max_np(metric.take(packed, at), ids[at], pv[at], tau, metric, tie_rule)]
        out += new.tolist()
        if len(out) >= need:
            return out[:need]
        if len(new):
            alive[new] = False
            for lo in range(0, len(ids), 4096):
                alive[lo : lo + 4096] &= ~metric.within(metric.take(packed, slice(lo, lo + 4096)), metric.take(packed, new), tau).any(axis=1)
    return out


def central_replay(samples: DataFrame, metric: Metric, coord_type: str, tau: float, need: int, tie_rule: str = "id") -> tuple[list[tuple], int]:
    """(chosen, pool size): replay in one executor task; the pool is bounded by the mass test and the number of samples."""

    def run(t: pa.Table) -> dict:
        ids = t["id"].to_numpy()
        at = replay_np(metric.pack(t["coord"]), ids, t["pv"].to_numpy(), t["js"].to_pylist(), tau, metric, need, tie_rule)
        return {"rank": np.arange(1, len(at) + 1), "id": ids[at], "coord": t["coord"].combine_chunks().take(pa.array(at, pa.int64()))}

    seen = Observation()
    pool = samples.select("id", "coord", "pv", "js", F.lit(0).alias("all")).observe(seen, F.count(F.lit(1)).alias("pool"))
    rows = group_arrow(pool, ["all"], run, f"rank int, id bigint, coord {coord_type}").collect()
    return [(r["id"], r["coord"]) for r in sorted(rows, key=lambda r: r["rank"])], seen.get["pool"]


@dataclass
class BoundedSet:
    """picks in the order chosen; maximal is True if no vertex was left, None if not known."""

    picks: list[tuple]
    maximal: bool | None
    rounds: int
    ledger: Ledger = field(repr=False, default_factory=Ledger)

    def __len__(self) -> int:
        return len(self.picks)


def kbmis(
    ps: PointSet, tau: float, k: int, *, delta: float = 2.0, p_inv: int | None = None, j_count: int | None = None, seed: int = 42, tie_rule: str = "id",
    mode: str = "sampled", prune_factor: float = 10.0, warm_start: list[tuple] | None = None, remaining_k: bool = False, max_rounds: int = 50, ledger: Ledger | None = None, rung: int = -1,
    draw: str = "stratified", deg_eps: float = 1 / 6, max_pool: int = MAX_POOL, count_edges: bool = False,
) -> BoundedSet:
    """An independent set of size k, or a maximal one of at most k vertices.

    warm_start: points (such as a coreset) from which a greedy independent set is taken first; any
    independent set extends to a maximal one.  remaining_k: early exits look only for what is missing.
    delta: a number or a profile of degrees.PROFILES.  draw: how the samples are drawn.  max_pool: rows
    that the replay may hold; fewer samples are drawn where they would be more.  count_edges: put the
    edges that are left into the ledger every round (n * n distances, for reports).
    """
    if k < 1:
        raise ValueError("k must be positive")
    metric, kind = ps.metric, ps.coord_type
    ledger = ledger or Ledger()
    n0 = n = ps.n
    log_n = math.log(max(n0, 2))
    p_inv = p_inv or ps.m
    j_count = j_count or max(ps.m, math.ceil(10 * log_n))
    if not ledger.shard_rows:
        ledger.shard_rows = ps.largest_shard
    residual, picks = ps.df.select("id", "shard", "coord"), []

    def strike(chosen: list[tuple], rest: DataFrame, branch: str, round_: int) -> tuple[DataFrame, int]:
        rest, seen = stored_with(remove_closed_nbrs(rest, chosen, metric, kind, tau), "residual", left=F.count(F.lit(1)))
        left = seen["left"]
        ledger.add("strike", rung=rung, tau=float(tau), round=round_, rows_in=n, rows_sent_total=len(chosen) * ps.m, rows_recv_max_shard=len(chosen), dist_evals=n * len(chosen), mpc_rounds=2, picks=len(picks), residual=left, branch=branch)
        return rest, left

    if warm_start:
        from farspread.operators.measures import packed

        w = sorted(warm_start)
        at = greedy_mis_np(packed(metric, w, kind), np.array([i for i, _ in w], np.int64), tau, metric, k)
        picks = [w[i] for i in at]
        if len(picks) >= k:
            ledger.add("warm_start", rung=rung, tau=float(tau), branch="warm_start", picks=len(picks))
            return BoundedSet(picks[:k], None, 0, ledger)
        residual, n = strike(picks, residual, "warm_start", 0)
    round_ = 0
    while n and len(picks) < k:
        round_ += 1
        if round_ > max_rounds:
            raise RuntimeError(f"no end after {max_rounds} rounds; ledger: {ledger.rows[-3:]}")
        want = k - len(picks) if remaining_k else k
        if count_edges:
            ends = count_near(residual, residual, n, metric, kind, tau).agg(F.sum("hits")).first()[0] or 0
            ledger.add("edges", rung=rung, tau=float(tau), round=round_, rows_in=n, edges=ends // 2)
        deg = approx_degrees(residual, n, metric, kind, tau, want, n0, delta, p_inv, seed, round_, mode, ledger, deg_eps)
        if deg.found is not None:
            chosen, branch = deg.found, deg.branch
        else:
            mass = deg.mass
            if mass > prune_factor * want * log_n:
                # a few samples of bounded size are enough: larger ones are thinned to 20 k ln n
                few, thin = min(j_count, math.ceil(10 * log_n)), 1
                if draw == "stratified":
                    thin = max(1, int(mass // (20 * want * log_n)))
                samples = biased_samples(deg.frame, few, seed, round_, draw, thin)
                chosen, branch, pool = prune_exit(samples, metric, kind, tau, want, tie_rule)
            else:
                drawn = max(1, min(j_count, int(max_pool // max(mass, 1.0))))
                chosen, pool = central_replay(biased_samples(deg.frame, drawn, seed, round_, draw), metric, kind, tau, k - len(picks), tie_rule)
                branch = "replay"
            ledger.add("sampling", rung=rung, tau=float(tau), round=round_, rows_in=n, mass=mass, mpc_rounds=1, picks=len(chosen), branch=branch, pool=pool, rows_sent_total=pool, rows_recv_max_shard=pool)
            if not chosen:
                row = deg.frame.orderBy(hash_col(F.col("id"), seed, round_), "id").select("id", "coord").first()
                chosen, branch = [(row["id"], row["coord"])], "force_progress"
        # what is still there is not adjacent to earlier picks, so all of it may join
        picks += chosen[: k - len(picks)]
        if len(picks) >= k:
            ledger.add("done", rung=rung, tau=float(tau), round=round_, picks=len(picks), branch=branch)
            return BoundedSet(picks, None, round_, ledger)
        residual, n = strike(chosen, residual, branch, round_)
    return BoundedSet(picks, n == 0, round_, ledger)


def luby_mis(ps: PointSet, tau: float, k: int | None = None, seed: int = 42, **options) -> BoundedSet:
    """The classic randomised parallel set: one sample for each round, exact degrees."""
    return kbmis(ps, tau, k or ps.n, j_count=1, mode="exact", seed=seed, prune_factor=float("inf"), **({"max_rounds": 400, "draw": "independent"} | options))


def lambda_weights(ps: PointSet, tau: float, degrees: DataFrame) -> DataFrame:
    """(id, lam): sum of 1/(2 pv) over the neighbours of each vertex.  Vertices without neighbours weigh nothing, as they are in no such sum."""
    w = F.when(F.col("pv") > 0, 1.0 / (2.0 * F.greatest("pv", F.lit(1)))).otherwise(0.0)
    return weigh_near(ps.df, degrees.select("id", "coord", w.alias("w")), "w", ps.n, ps.metric, ps.coord_type, tau, "lam").select("id", "lam")
