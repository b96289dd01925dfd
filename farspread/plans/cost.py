"""What a run will cost, before it runs."""

from __future__ import annotations

import math


def explain_cost(n: int, dim_bytes: int, k: int, m: int, p_inv: int | None = None, delta: float = 2.0, j_count: int | None = None, eps: float = 0.5, task_bytes: int = 2 << 30) -> dict:
    """Sizes and counts of one solver run, with warnings where an assumption fails."""
    p_inv = p_inv or m
    log_n = math.log(max(n, 2))
    j_count = j_count or max(m, math.ceil(10 * log_n))
    rungs = 1
    while (1 + eps) ** (rungs - 1) <= 4:
        rungs += 1
    out = {
        "shard_bytes": n * dim_bytes // m,
        "coreset_rows": m * k,
        "coreset_bytes": m * k * dim_bytes,
        "sample_rows": n // p_inv,
        "degree_distances": n * (n // p_inv),
        "coreset_distances": n * k,
        "light_limit": math.ceil(2 * delta * p_inv * k * log_n),
        "pool_rows": math.ceil(20 * j_count * k * log_n),
        "rungs": rungs,
        "evaluations": max(1, math.ceil(math.log2(rungs))),
        "edge_shrink": math.sqrt(m) / 5,
        "memory_rows": n // m + m * k,
    }
    warn = []
    if out["edge_shrink"] <= 1:
        warn.append("m <= 25: the edge count of a round need not fall")
    if m < 45 * log_n**2:
        warn.append("m < 45 ln^2 n: the round bound is not proved")
    if out["light_limit"] > n:
        warn.append("light limit above n: exact degrees may be asked for every vertex")
    if out["coreset_bytes"] > task_bytes:
        warn.append("coreset above one task's memory: use tree_merge")
    return out | {"warnings": warn}
