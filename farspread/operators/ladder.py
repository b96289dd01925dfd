"""Geometric threshold ladders and the search for a neighbouring pair of rungs that differ."""

from __future__ import annotations

from collections.abc import Callable


def ladder_up(r: float, eps: float, span: float = 4.0) -> list[float]:
    """r * (1+eps)**i until strictly above span * r."""
    out, f = [r], 1.0
    while f <= span:
        f *= 1 + eps
        out.append(r * f)
    return out


def ladder_down(r: float, eps: float, span: float = 4.0) -> list[float]:
    """r / (1+eps)**i until strictly below r / span."""
    out, f = [r], 1.0
    while f <= span:
        f *= 1 + eps
        out.append(r / f)
    return out


def ladder_supplier(r: float, eps: float, span: float = 9.0) -> list[float]:
    """(r/span) * (1+eps)**i up to at least r."""
    f = 1.0
    out = [r / span]
    while f < span:
        f *= 1 + eps
        out.append(r / span * f)
    return out


def find_flip(good: Callable[[int], bool], lo: int, hi: int, lo_good: bool, mode: str = "bisect") -> int:
    """A rung j with outcome `good` whose neighbour on the other side is not.

    lo and hi have known, different outcomes (lo_good says lo's).  bisect keeps one end on each
    side and needs no monotone outcomes; all evaluates every rung between them.
    """
    if mode == "all":
        seen = {lo: lo_good, hi: not lo_good} | {i: good(i) for i in range(lo + 1, hi)}
        pairs = [i for i in range(lo, hi) if seen[i] != seen[i + 1] and seen[i] == lo_good]
        j = pairs[0] if not lo_good else pairs[-1]
        return j if lo_good else j + 1
    while hi - lo > 1:
        mid = (lo + hi) // 2
        if good(mid) == lo_good:
            lo = mid
        else:
            hi = mid
    return lo if lo_good else hi
