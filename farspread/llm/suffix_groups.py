"""Suffix arrays by linear grouping over Lyndon prefixes.

First part: suffixes are kept in ordered groups that share a prefix.  Groups are taken from the
highest to the lowest; each of their suffixes points to the nearest suffix before it that stands
in a lower group, and the suffixes pointed to extend their prefix by that of the group, so they
leave their own group for a new one just above it (the more often pointed to, the higher).  At
the end every suffix stands in the group of its longest Lyndon prefix.  Second part: in rising
order each suffix releases the suffixes whose Lyndon prefix ends where it starts, and every one of
those takes the next free place of its group.  Nothing is renamed and no recursion is used.
"""

from __future__ import annotations

import numpy as np


def suffix_array(text: bytes) -> list[int]:
    """Start positions of all suffixes in rising byte order."""
    n = len(text)
    if n < 2:
        return list(range(n))
    codes = np.frombuffer(text, np.uint8)
    sa = np.argsort(codes, kind="stable")
    ordered = codes[sa]
    begins = np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1])))
    which = np.zeros(256, np.int64)
    which[ordered[begins]] = begins
    group = which[codes].tolist()
    size = [0] * n
    for b, z in zip(begins.tolist(), np.append(begins[1:], n).tolist()):
        size[b] = z - b
    place = np.empty(n, np.int64)
    place[sa] = np.arange(n)
    place, sa = place.tolist(), sa.tolist()
    before = [-1] * n
    end = n - 1
    while end >= 0:
        here = group[sa[end]]
        members = sa[here : end + 1]
        end = here - 1
        if len(members) > 1:
            members.sort()
        pointed: dict[int, int] = {}
        for i in members:
            p = i - 1
            while p >= 0 and group[p] > here:
                p = before[p]
            if p >= 0:
                if group[p] == here:
                    p = before[p]
                if p >= 0:
                    pointed[p] = pointed.get(p, 0) + 1
            before[i] = p
        if not pointed:
            continue
        levels: list[list[int]]
        if len(pointed) == 1 or max(pointed.values()) == 1:
            levels = [list(pointed)]
        else:
            by: dict[int, list[int]] = {}
            for p, c in pointed.items():
                by.setdefault(c, []).append(p)
            levels = [by[c] for c in sorted(by, reverse=True)]
        for level in levels:
            for p in level:
                g = group[p]
                left = size[g] - 1
                size[g] = left
                to = g + left
                at = place[p]
                if at != to:
                    q = sa[to]
                    sa[at], place[q] = q, at
                    sa[to], place[p] = p, to
            fresh = [group[p] + size[group[p]] for p in level]
            for p, f in zip(level, fresh):
                group[p] = f
            for f in fresh:
                size[f] += 1
    free = list(range(n))
    out = [0] * n
    placed = bytearray(n)
    s = n
    k = -1
    while True:
        p = s - 1
        while p >= 0 and not placed[p]:
            g = group[p]
            f = free[g]
            out[f] = p
            free[g] = f + 1
            placed[p] = 1
            p = before[p]
        k += 1
        if k == n:
            return out
        s = out[k]


def equal_windows(text: bytes, order: np.ndarray, length: int) -> np.ndarray:
    """For each place k > 0 of a suffix array: do suffixes k-1 and k share `length` bytes?"""
    codes = np.frombuffer(text, np.uint8)
    n = len(codes)
    a, b = order[:-1], order[1:]
    same = np.zeros(n, bool)
    ok = np.flatnonzero(np.maximum(a, b) + length <= n)
    for j in range(length):
        ok = ok[codes[a[ok] + j] == codes[b[ok] + j]]
        if not len(ok):
            break
    same[ok + 1] = True
    return same
