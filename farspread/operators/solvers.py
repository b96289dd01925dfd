"""k-diversity, k-center and k-supplier within 2+eps, 2+eps and 3+eps of the optimum.

All three start from a coreset answer of constant factor (two rounds, or a tree of merges with a
factor that grows by two for each further level), span a geometric ladder of thresholds over that
factor, and look for two neighbouring rungs where a bounded maximal
independent set of the threshold graph changes from success to failure.  The proved factors are
2(1+s), 2(1+s) and 3(1+s) for a ladder step s, so s = eps/2 or eps/3.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame

from farspread.operators import coreset as cs
from farspread.operators.bmis import BoundedSet, kbmis
from farspread.operators.ladder import find_flip, ladder_down, ladder_supplier, ladder_up
from farspread.operators.ledger import Ledger
from farspread.operators.measures import assignment, closest_pair, nearest_of, radius
from farspread.operators.points import PointSet


@dataclass
class Solution:
    """picks [(id, coord)], measured value, the bound that certifies it, and how it was found."""

    problem: str
    picks: list[tuple]
    value: float
    ratio: float
    report: dict
    ledger: Ledger = field(repr=False)
    points: PointSet | None = field(repr=False, default=None)

    def frame(self) -> DataFrame:
        return self.points.df.sparkSession.createDataFrame([(i + 1, p) for i, (p, _) in enumerate(self.picks)], "rank int, id bigint")

    def assignment(self) -> DataFrame:
        return assignment(self.points, self.picks)


class _Rungs:
    """Evaluates rungs once each, remembering their sets."""

    def __init__(self, run) -> None:
        self.run, self.seen = run, {}

    def __call__(self, i: int) -> BoundedSet:
        if i not in self.seen:
            self.seen[i] = self.run(i)
        return self.seen[i]


def _report(start: cs.Start, taus: list[float], rungs: _Rungs, j: int, step: float, ledger: Ledger) -> dict:
    return {"r": start.r, "rungs": len(taus), "evaluated": len(rungs.seen), "flip": j, "step": step, "rounds": sum(s.rounds for s in rungs.seen.values()), "dist_evals": int(ledger.total("dist_evals")), "branches": sorted(ledger.branches)}


def diversity(ps: PointSet, k: int, target_eps: float = 0.5, search: str = "bisect", keep_best: bool = False, warm_start: bool = False, fan_in: int | None = None, **options) -> Solution:
    """k points whose closest pair is as far apart as possible."""
    ledger = Ledger("diversity")
    start = cs.diversity_two_round(ps, k, fan_in)
    ledger.shard_rows = ps.largest_shard
    ledger.add("coreset", rows_in=ps.n, rows_sent_total=start.coreset_rows, rows_recv_max_shard=start.coreset_rows, dist_evals=ps.n * k, mpc_rounds=start.levels)
    if start.r == 0:
        return Solution("diversity", start.picks, 0, 1.0, {"r": 0, "rungs": 0, "evaluated": 0}, ledger, ps)
    step = target_eps / 2
    taus = ladder_up(start.r, step, start.factor)
    warm = start.picks if warm_start else None
    rungs = _Rungs(lambda i: BoundedSet(start.picks, None, 0) if i == 0 else kbmis(ps, taus[i], k, ledger=ledger, rung=i, warm_start=warm, **options))
    j = find_flip(lambda i: len(rungs(i)) == k, 0, len(taus) - 1, True, search)
    picks = rungs(j).picks
    if keep_best:
        full = [s.picks for s in rungs.seen.values() if len(s) == k]
        picks = max(full, key=lambda p: closest_pair(ps.metric, p, ps.coord_type))
    value = closest_pair(ps.metric, picks, ps.coord_type)
    bound = start.factor * start.r
    if j + 1 in rungs.seen and len(rungs(j + 1)) < k:
        # a maximal set of fewer than k: two of any k points share one of its balls
        bound = min(bound, 2 * taus[j + 1], 2 * radius(ps, rungs(j + 1).picks)[0])
    elif j + 1 == len(taus) - 1:
        bound = min(bound, 2 * taus[j + 1])
    return Solution("diversity", picks, value, bound / value if value else 1.0, _report(start, taus, rungs, j, step, ledger) | {"upper_bound": bound}, ledger, ps)


def kcenter(ps: PointSet, k: int, target_eps: float = 0.5, search: str = "bisect", keep_best: bool = False, warm_start: bool = False, fan_in: int | None = None, start: cs.Start | None = None, **options) -> Solution:
    """At most k points from which every point is as near as possible.  start: what `kcenter_two_round` gave for these points, k and fan_in."""
    ledger = Ledger("kcenter")
    if ps.n == 0:
        raise ValueError("no points")
    if k < 1:
        raise ValueError("k must be positive")
    if k >= ps.n:
        rows = ps.df.select("id", "coord").orderBy("id").collect()
        return Solution("kcenter", [(r["id"], r["coord"]) for r in rows], 0, 1.0, {"r": 0, "rungs": 0, "evaluated": 0}, ledger, ps)
    start = start or cs.kcenter_two_round(ps, k, fan_in)
    ledger.shard_rows = ps.largest_shard
    ledger.add("coreset", rows_in=ps.n, rows_sent_total=start.coreset_rows, rows_recv_max_shard=start.coreset_rows, dist_evals=2 * ps.n * k, mpc_rounds=start.levels + 1)
    if start.r == 0:
        return Solution("kcenter", start.picks, 0, 1.0, {"r": 0, "rungs": 0, "evaluated": 0}, ledger, ps)
    step = target_eps / 2
    taus = ladder_down(start.r, step, start.factor)
    warm = start.picks if warm_start else None
    rungs = _Rungs(lambda i: BoundedSet(start.picks, None, 0) if i == 0 else kbmis(ps, taus[i], k + 1, ledger=ledger, rung=i, warm_start=warm, **options))
    j = find_flip(lambda i: len(rungs(i)) <= k, 0, len(taus) - 1, True, search)
    picks = rungs(j).picks
    value = start.r if j == 0 else radius(ps, picks)[0]
    if keep_best:
        for s in rungs.seen.values():
            if len(s) <= k and (v := radius(ps, s.picks)[0]) < value:
                picks, value = s.picks, v
    lower = start.r / start.factor
    if j + 1 in rungs.seen and len(rungs(j + 1)) > k:
        # k+1 points pairwise this far apart: two of them share a center of any solution
        lower = max(lower, closest_pair(ps.metric, rungs(j + 1).picks, ps.coord_type) / 2)
    elif j + 1 == len(taus) - 1:
        lower = max(lower, taus[j + 1] / 2)
    return Solution("kcenter", picks, value, value / lower, _report(start, taus, rungs, j, step, ledger) | {"lower_bound": lower}, ledger, ps)


def ksupplier(customers: PointSet, suppliers: PointSet, k: int, target_eps: float = 0.5, search: str = "bisect", pad_to_k: bool = False, warm_start: bool = False, fan_in: int | None = None, **options) -> Solution:
    """At most k suppliers from which every customer is as near as possible."""
    ledger = Ledger("ksupplier")
    if customers.n == 0 or suppliers.n == 0:
        raise ValueError("no customers or no suppliers")
    if k >= suppliers.n:
        rows = [(r["id"], r["coord"]) for r in suppliers.df.select("id", "coord").orderBy("id").collect()]
        return Solution("ksupplier", rows, radius(customers, rows)[0], 1.0, {"rungs": 0, "evaluated": 0}, ledger, customers)
    start = cs.ksupplier_start(customers, suppliers, k, fan_in)
    ledger.shard_rows = customers.largest_shard
    ledger.add("coreset", rows_in=customers.n, rows_sent_total=start.coreset_rows, rows_recv_max_shard=start.coreset_rows, dist_evals=2 * customers.n * k + suppliers.n * k, mpc_rounds=start.levels + 2)
    if start.r == 0:
        return Solution("ksupplier", start.suppliers, 0, 1.0, {"r": 0, "rungs": 0, "evaluated": 0}, ledger, customers)
    step = target_eps / 3
    taus = ladder_supplier(start.r, step, start.factor)
    top = len(taus) - 1
    warm = start.picks if warm_start else None
    rungs = _Rungs(lambda i: BoundedSet(start.picks, None, 0) if i == top else kbmis(customers, 2 * taus[i], k + 1, ledger=ledger, rung=i, warm_start=warm, **options))
    near: dict[int, list[tuple]] = {}

    def good(i: int) -> bool:
        s = rungs(i)
        if len(s) > k:
            return False
        near[i] = nearest_of(suppliers, s.picks)
        ledger.add("suppliers", rung=i, tau=taus[i], dist_evals=suppliers.n * len(s), mpc_rounds=2)
        return i == top or max(d for _, _, d, _ in near[i]) <= taus[i]

    j = 0 if good(0) else find_flip(good, 0, top, False, search)
    if j not in near:
        good(j)
    chosen: dict[int, object] = {sid: c for _, sid, _, c in near[j]}
    if pad_to_k and len(chosen) < k:
        for r in suppliers.df.select("id", "coord").orderBy("id").limit(k + len(chosen)).collect():
            if len(chosen) < k:
                chosen.setdefault(r["id"], r["coord"])
    picks = sorted(chosen.items())
    value = radius(customers, picks)[0]
    # below a bad rung lies no solution; below the ladder's foot neither
    lower = max(start.r / start.factor, taus[j - 1] if j > 0 else 0.0)
    return Solution("ksupplier", picks, value, value / lower, _report(start, taus, rungs, j, step, ledger) | {"lower_bound": lower}, ledger, customers)


def dominating_set(ps: PointSet, tau: float, k0: int = 4, **options) -> BoundedSet:
    """Vertices within tau of everything: a maximal independent set, found with a growing bound.

    Each vertex of a least dominating set has at most beta members of it in its closed
    neighbourhood, beta being the neighbourhood independence (at least 1), so the size is within
    that factor; on a line beta is 2.
    """
    k, found = k0, None
    while True:
        # what was found for the smaller bound is independent and is extended
        s = kbmis(ps, tau, min(k, ps.n), warm_start=found, **options)
        if s.maximal or len(s) < min(k, ps.n) or k >= ps.n:
            return s
        k, found = 4 * k, s.picks
