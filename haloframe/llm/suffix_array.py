"""Linear suffix sorting by grouping, in two sweeps and without recursion.

The first sweep goes through the groups of suffixes (those that share a Lyndon prefix) from the largest down. Each
member finds the nearest suffix before it that lies in a smaller group, by following the pointers of larger groups;
suffixes found that way move up behind the rest of their group, those found more often further up. The second sweep
goes through the order from the smallest suffix up and puts each suffix's chain of pointers at the front of their
groups.
"""

from __future__ import annotations

import numpy as np


def suffix_array(symbols: np.ndarray) -> np.ndarray:
    """Start positions of the suffixes of ``symbols`` (whole numbers) in ascending order; a shorter prefix comes first."""
    text = np.asarray(symbols)
    n = len(text)
    if n == 0:
        return np.zeros(0, np.int64)
    _, ranks = np.unique(text, return_inverse=True)
    ranks = np.append(ranks + 1, 0)  # an end mark below all symbols
    group, before = _group(ranks)
    return np.array(_emit(group, before)[1:], np.int64)


def _group(ranks: np.ndarray) -> tuple[list[int], list[int]]:
    """(group of each suffix, named by its first place in the order; nearest earlier suffix of a smaller group or -1)."""
    n = len(ranks)
    members = np.argsort(ranks, kind="stable")
    sizes = np.bincount(ranks)
    firsts = np.cumsum(sizes) - sizes
    group = firsts[ranks].tolist()
    place = np.empty(n, np.int64)
    place[members] = np.arange(n)
    order, place = members.tolist(), place.tolist()
    size = [0] * n
    for first, count in zip(firsts.tolist(), sizes.tolist()):
        if count:
            size[first] = count
    before = [-1] * n
    end = n
    while end > 0:
        g = group[order[end - 1]]
        inside = order[g:end]
        inside.sort()
        found: dict[int, int] = {}
        for i in inside:
            p = i - 1
            while p >= 0:
                q = group[p]
                if q < g:
                    break
                p = before[p]
            before[i] = p
            if p >= 0:
                found[p] = found.get(p, 0) + 1
        if found:
            by_count: dict[int, list[int]] = {}
            for p, c in found.items():
                by_count.setdefault(c, []).append(p)
            for c in sorted(by_count, reverse=True):
                moved: dict[int, list[int]] = {}
                for p in by_count[c]:
                    moved.setdefault(group[p], []).append(p)
                for old, ps in moved.items():
                    k, total = len(ps), size[old]
                    if k == total:
                        continue
                    top = old + total
                    new = top - k
                    for t, p in enumerate(ps):  # swap the moved ones to the end of their group
                        at, to = place[p], top - 1 - t
                        other = order[to]
                        order[at], order[to] = other, p
                        place[other], place[p] = at, to
                        group[p] = new
                    size[old], size[new] = total - k, k
        end = g
    return group, before


def _emit(group: list[int], before: list[int]) -> list[int]:
    n = len(group)
    front = list(range(n))  # next free place of each group, by the group's first place
    done = bytearray(n)
    out = [n - 1] * n
    done[n - 1] = 1
    for i in range(n):
        j = out[i] - 1
        while j >= 0 and not done[j]:
            g = group[j]
            out[front[g]] = j
            front[g] += 1
            done[j] = 1
            j = before[j]
    return out


def common_prefixes(symbols: np.ndarray, order: np.ndarray) -> np.ndarray:
    """Symbols that each suffix shares with the one before it in ``order`` (0 for the first)."""
    n = len(order)
    text, sa = np.asarray(symbols).tolist(), np.asarray(order).tolist()
    rank = [0] * n
    for r, i in enumerate(sa):
        rank[i] = r
    out, h = [0] * n, 0
    for i in range(n):
        r = rank[i]
        if r:
            j = sa[r - 1]
            top = n - max(i, j)
            while h < top and text[i + h] == text[j + h]:
                h += 1
            out[r] = h
            h = h - 1 if h else 0
        else:
            h = 0
    return np.array(out, np.int64)
