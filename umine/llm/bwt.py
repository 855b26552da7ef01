"""Long repeats from a Burrows-Wheeler transform by threshold-bounded interval expansion.

Intervals of suffixes that share a prefix are expanded breadth first by one character to the left, so prefixes are met by
increasing length, and the boundary where an interval first ends gets its common-prefix value at that length. The search
stops at the minimum length: boundaries without a value by then separate suffixes that agree on at least that many bytes.
All intervals of one length are expanded at once with array operations. The transform is bounded in depth: suffixes are sorted by
their first bytes only, at least as many as the minimum length, since no longer prefix is ever looked at.
"""

from __future__ import annotations

import numpy as np


def suffix_array(data: np.ndarray, depth: int | None = None) -> np.ndarray:
    """Order of all suffixes by their first ``depth`` bytes or more (by default whole): prefix doubling from keys of seven bytes."""
    n = len(data)
    padded = np.zeros(n + 7, np.uint64)
    padded[:n] = data
    padded[:n] += np.uint64(1)
    key = np.zeros(n, np.uint64)
    for i in range(7):
        key <<= np.uint64(9)
        key |= padded[i : i + n]
    span = 7
    order = np.argsort(key)
    ranks = np.zeros(n, np.int64)  # by place in the order: the number of smaller keys' runs
    same = key[order]
    np.cumsum(same[1:] != same[:-1], out=ranks[1:])
    rank = np.empty(n + 1, np.uint64)
    while n and ranks[-1] < n - 1 and (depth is None or span < depth):
        rank[order] = ranks
        rank[:n] += np.uint64(1)
        rank[n] = 0  # what follows the end
        tied = np.ones(n, bool)  # only suffixes that still share a rank are sorted again
        tied[1:] = ranks[1:] == ranks[:-1]
        tied[:-1] |= tied[1:]
        tied[0] = n > 1 and ranks[0] == ranks[1]
        at = np.flatnonzero(tied)
        own = order[at]
        both = rank[own] << np.uint64(32) | rank[np.minimum(own + span, n)]
        sub = np.argsort(both)
        order[at] = own[sub]
        both = both[sub]
        new = np.ones(n, bool)
        new[at[1:]] = both[1:] != both[:-1]
        ranks = np.cumsum(new) - 1
        span *= 2
    return order


def classes(data: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """(order, class by rank): suffixes of ``data`` with equal first ``least`` bytes have equal classes.

    The text counts as ended by a symbol of its own, so suffixes shorter than ``least`` share no class with others.
    """
    n = len(data)
    if n == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    order = np.concatenate(([n], suffix_array(data, least)))
    n += 1
    symbols = np.concatenate((data.astype(np.int16) + 1, [0])).astype(np.int16)
    bwt = symbols[order - 1]
    to = np.empty(n, np.int32)  # rank of the suffix that starts one to the left
    psi = np.argsort(bwt, kind="stable").astype(np.int32)
    to[psi] = np.arange(n, dtype=np.int32)
    first = symbols[order]
    known = np.zeros(n + 1, bool)  # boundaries whose common prefix is under the minimum length
    known[0] = known[n] = True
    lo, hi = np.array([0]), np.array([n])
    owner = np.zeros(n, np.int32)
    for _ in range(least):
        if not len(lo):
            break
        size = hi - lo
        total = int(size.sum())
        base = np.repeat(lo - np.concatenate(([0], np.cumsum(size)[:-1])), size)
        rows = base + np.arange(total)
        owner[rows] = np.repeat(np.arange(len(lo), dtype=np.int32), size)
        left = np.sort(to[rows])
        who = owner[psi[left]]
        new = np.ones(total, bool)
        new[1:] = (who[1:] != who[:-1]) | (first[left[1:]] != first[left[:-1]])
        starts = np.flatnonzero(new)
        lo = left[starts]
        hi = lo + np.diff(np.append(starts, total))
        fresh = ~known[hi]
        lo, hi = lo[fresh], hi[fresh]
        known[hi] = True
    return order, np.cumsum(known[:n])
