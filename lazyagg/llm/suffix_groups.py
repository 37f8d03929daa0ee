"""Suffix array by linear grouping.

Suffixes are grouped by their Lyndon prefix.  Groups are taken in descending order; every
member's previous-smaller pointer names the nearest earlier suffix of a smaller group,
whose own prefix the member's word extends.  Suffixes that are extended more often move
to higher subgroups.  A second pass then emits each group in order from left to right:
placing a suffix places, through the pointers, all suffixes whose Lyndon prefix ends there.
Nothing is renamed or sorted again.
"""

from __future__ import annotations

import numpy as np


def suffix_array(symbols: np.ndarray) -> np.ndarray:
    """Order of all suffixes of a string of non-negative integers; its end counts as least."""
    n = len(symbols) + 1
    text = np.zeros(n, np.int64)
    text[:-1] = np.unique(symbols, return_inverse=True)[1] + 1
    by = np.argsort(text, kind="stable")
    first = np.flatnonzero(np.concatenate([[True], np.diff(text[by]) > 0]))
    starts = np.repeat(first, np.diff(np.append(first, n)))
    order = by.tolist()
    place = np.empty(n, np.int64)
    place[by] = np.arange(n)
    where = place.tolist()  # suffix -> place in order
    group = np.empty(n, np.int64)
    group[by] = starts
    group = group.tolist()  # suffix -> start of its group
    until = [0] * (n + 1)  # group start -> end of what is left of it
    for a, b in zip(first.tolist(), np.append(first[1:], n).tolist(), strict=True):
        until[a] = b
    open_left = list(range(-1, n - 1))  # nearest candidate to the left; skips what is done
    done = bytearray(n + 1)
    smaller = [-1] * n
    hi = n
    while hi > 0:
        lo = group[order[hi - 1]]
        members = order[lo:hi]
        for s in members:
            done[s] = 1
        times: dict[int, int] = {}
        for s in members:
            p = open_left[s]
            if p >= 0 and done[p]:
                trail = [s]
                while p >= 0 and done[p]:
                    trail.append(p)
                    p = open_left[p]
                for t in trail:
                    open_left[t] = p
            smaller[s] = p
            if p >= 0:
                times[p] = times.get(p, 0) + 1
        if times:
            if len(times) == 1 or max(times.values()) == 1:
                levels = [list(times)]
            else:
                shelf: dict[int, list[int]] = {}
                for p, t in times.items():
                    shelf.setdefault(t, []).append(p)
                levels = [shelf[t] for t in sorted(shelf, reverse=True)]
            for level in levels:
                tops: dict[int, int] = {}
                for p in level:
                    g = group[p]
                    at = until[g] - 1
                    if g not in tops:
                        tops[g] = at + 1
                    until[g] = at
                    other, old = order[at], where[p]
                    order[at], order[old] = p, other
                    where[p], where[other] = at, old
                for p in level:
                    g = group[p]
                    new = until[g]
                    if new != g:
                        until[new] = tops[g]
                        group[p] = new
                for g, top in tops.items():
                    if until[g] == g:  # all of the group moved: it stays under its start
                        until[g] = top
        hi = lo
    # second pass: the groups are final
    out = [-1] * n
    head = group[:]  # by group start: next free place
    free = {}
    placed = bytearray(n)
    out[0] = n - 1
    placed[n - 1] = 1
    for i in range(n):
        s = out[i] - 1
        while s >= 0 and not placed[s]:
            g = head[s]
            at = free.get(g, g)
            out[at] = s
            free[g] = at + 1
            placed[s] = 1
            s = smaller[s]
    return np.array(out[1:], np.int64)
