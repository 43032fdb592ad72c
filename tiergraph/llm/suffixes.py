"""Suffix arrays by linear grouping, and repeated windows found with them."""

from __future__ import annotations

import numpy as np


def suffix_array(symbols: np.ndarray) -> np.ndarray:
    """Positions of all suffixes in ascending order; a suffix that is another's prefix comes first.

    Suffixes are first grouped by their first symbol. Groups are then taken in descending order: each member finds the
    nearest position before it that lies in a lower group, and the positions so found leave their group for a new one
    right above it, those found more often for a higher one. In the end a group holds the suffixes with the same longest
    Lyndon prefix, groups stand in order, and one ascending pass hands each suffix its place in its group: nothing is
    renamed and nothing recurs.
    """
    n = len(symbols) + 1
    kinds, first = np.unique(symbols, return_inverse=True)
    group = [0] * n
    group[:-1] = (first + 1).tolist()  # the end of the string is a group of its own, the lowest
    group[-1] = 0
    count = len(kinds) + 1
    members: list[list[int]] = [[] for _ in range(count)]
    for i, g in enumerate(group):
        members[g].append(i)
    size = [len(m) for m in members]
    above, below = list(range(1, count)) + [-1], list(range(-1, count - 1))
    nearest = list(range(-1, n))  # nearest[i + 1]: a position at or before i that may still be in a lower group, shifted by 1
    for i in range(n + 1):
        nearest[i] = i
    smaller = [-1] * n
    g = count - 1
    while g >= 0:
        own = [i for i in members[g] if group[i] == g]
        for i in own:
            nearest[i + 1] = i
        found: dict[int, int] = {}
        for i in own:
            k = i
            while nearest[k] != k:
                nearest[k] = nearest[nearest[k]]
                k = nearest[k]
            nearest[i + 1] = k
            smaller[i] = k - 1
            if k:
                found[k - 1] = found.get(k - 1, 0) + 1
        if found:
            most = max(found.values())
            if most == 1:
                levels = [list(found)]
            else:
                by: dict[int, list[int]] = {}
                for p, c in found.items():
                    by.setdefault(c, []).append(p)
                levels = [by[c] for c in sorted(by, reverse=True)]
            for level in levels:
                fresh: dict[int, int] = {}
                for p in level:
                    h = group[p]
                    new = fresh.get(h)
                    if new is None:
                        new = fresh[h] = len(members)
                        members.append([])
                        size.append(0)
                        up = above[h]
                        above.append(up)
                        below.append(h)
                        above[h] = new
                        below[up] = new
                    group[p] = new
                    members[new].append(p)
                    size[h] -= 1
                    size[new] += 1
        g = below[g]
    place, at, g = [0] * len(size), 0, 0
    while g >= 0:
        place[g] = at
        at += size[g]
        g = above[g]
    out, put = [-1] * n, [False] * n
    out[0], put[n - 1] = n - 1, True
    for i in range(n):
        j = out[i] - 1
        while j >= 0 and not put[j]:
            h = group[j]
            out[place[h]] = j
            place[h] += 1
            put[j] = True
            j = smaller[j]
    return np.array(out[1:], np.int64)


def repeated_windows(symbols: np.ndarray, length: int) -> np.ndarray:
    """Which positions begin a window of `length` symbols that also begins elsewhere: neighbours in suffix order that
    agree on their first `length` symbols. Windows that would pass the end never do."""
    n = len(symbols)
    out = np.zeros(n, bool)
    if n < length:
        return out
    order = suffix_array(symbols)
    order = order[order + length <= n]
    if len(order) < 2:
        return out
    same = np.ones(len(order) - 1, bool)
    for k in range(length):
        live = np.flatnonzero(same)
        if not len(live):
            break
        same[live] = symbols[order[live] + k] == symbols[order[live + 1] + k]
    out[order[:-1][same]] = True
    out[order[1:][same]] = True
    return out
