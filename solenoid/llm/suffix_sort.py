"""Suffix array by linear grouping over Lyndon prefixes.

Suffixes start in groups of equal first symbols. Groups are taken from the greatest down: each member finds the nearest
earlier position in a lower group (its previous smaller suffix, reached through the pointers of greater groups), and
positions that so precede k members of the group are longer by k copies of its prefix, hence greater than the rest of
their own group: they split off above it, larger k higher. When all groups are done each holds the suffixes that share
their longest Lyndon prefix. The order inside groups follows by one ascending pass: when a suffix is placed, those whose
next smaller suffix it is take the next free places of their groups. No renaming, no recursion, linear time.
"""

from __future__ import annotations

from array import array

#: Longer strings keep their integers packed: 8 bytes each instead of 40, a little slower.
PACKED = 400_000


def lyndon_groups(s: list[int]) -> tuple:
    """For each position the first rank of its final group, and its previous smaller suffix (-1: none).

    ``s`` ends with a symbol smaller than all others.
    """
    n = len(s)
    order = sorted(range(n), key=s.__getitem__)
    order, rank, head, size, before = _ints(n, order), _ints(n, [0]) * n, _ints(n, [0]) * n, _ints(n, [0]) * n, _ints(n, [-1]) * n
    begin = 0
    for r, i in enumerate(order):
        if s[i] != s[order[begin]]:
            begin = r
        rank[i], head[i] = r, begin
        size[begin] += 1
    top = n - 1
    while top > 0:
        low = head[order[top]]
        members = sorted(order[low : top + 1])
        copies: dict[int, int] = {}
        for i in members:
            p = i - 1
            while p >= 0 and head[p] > low:
                p = before[p]
            if p >= 0 and head[p] == low:
                p = before[p]
            before[i] = p
            if p >= 0:
                copies[p] = copies.get(p, 0) + 1
        by_count: dict[int, list[int]] = {}
        for p, k in copies.items():
            by_count.setdefault(k, []).append(p)
        for k in sorted(by_count, reverse=True):
            touched: dict[int, list[int]] = {}
            for p in by_count[k]:
                g = head[p]
                last = g + size[g] - 1
                other, r = order[last], rank[p]
                order[r], order[last] = other, p
                rank[other], rank[p] = r, last
                size[g] -= 1
                touched.setdefault(g, []).append(p)
            for g, moved in touched.items():
                new = g + size[g]
                size[new] = len(moved)
                for p in moved:
                    head[p] = new
        top = low - 1
    return head, before


def suffix_array(symbols: list[int]) -> list[int]:
    """Start positions of all suffixes in ascending order; ``symbols`` are integers above 0."""
    s = [*symbols, 0]
    head, before = lyndon_groups(s)
    n = len(s)
    free, placed = _ints(n, range(n)), bytearray(n)
    out = _ints(n, [0]) * n
    out[0], placed[n - 1] = n - 1, 1
    for r in range(n):
        i = out[r] - 1
        while i >= 0 and not placed[i]:
            g = head[i]
            out[free[g]] = i
            free[g] += 1
            placed[i] = 1
            i = before[i]
    return out[1:].tolist() if isinstance(out, array) else out[1:]


def _ints(n: int, values):
    return array("q", values) if n > PACKED else list(values)


def common_prefixes(symbols: list[int], suffixes: list[int]) -> list[int]:
    """Length of the longest common prefix of each suffix with the one before it in order (0 for the first)."""
    n = len(symbols)
    rank, out, h = [0] * n, [0] * n, 0
    for r, i in enumerate(suffixes):
        rank[i] = r
    for i in range(n):
        r = rank[i]
        if r:
            j = suffixes[r - 1]
            most = n - max(i, j)
            while h < most and symbols[i + h] == symbols[j + h]:
                h += 1
            out[r] = h
            if h:
                h -= 1
        else:
            h = 0
    return out
