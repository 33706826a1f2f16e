"""Sorted runs of suffixes: front coding, and a loser-tree merge that never compares a known common prefix again."""

from __future__ import annotations

import numpy as np


def common_prefix(a: bytes, b: bytes, known: int) -> int:
    """Length of the common prefix of a and b, which agree on their first ``known`` bytes."""
    n = min(len(a), len(b))
    if a[known:n] == b[known:n]:
        return n
    lo, hi = known, n - 1
    while lo < hi:
        mid = (lo + hi) >> 1
        if a[lo : mid + 1] == b[lo : mid + 1]:
            lo = mid + 1
        else:
            hi = mid
    return lo


def front_code(matrix: np.ndarray, lengths: np.ndarray) -> tuple[np.ndarray, bytes]:
    """(common prefix with the entry before, bytes after it) of sorted rows; row i holds lengths[i] bytes."""
    n, width = matrix.shape
    lcp = np.zeros(n, np.int64)
    if n > 1:
        differ = matrix[1:] != matrix[:-1]
        first = np.where(differ.any(1), differ.argmax(1), width)
        lcp[1:] = np.minimum(first, np.minimum(lengths[1:], lengths[:-1]))
    at = np.arange(width)
    tails = matrix[(at >= lcp[:, None]) & (at < lengths[:, None])]
    return lcp, tails.tobytes()


def decode(lcp: list[int], lengths: list[int], tails: bytes) -> list[bytes]:
    out, at, last = [], 0, b""
    for common, length in zip(lcp, lengths):
        to = at + length - common
        last = last[:common] + tails[at:to]
        out.append(last)
        at = to
    return out


def merge(runs: list[tuple[list[bytes], list[int]]]) -> tuple[list[int], list[int]]:
    """Merge sorted runs, each (strings, common prefix of each with the one before it).

    Returns the run of every output entry in order, and each entry's common prefix with the output before it. A run's
    entries keep their order, so the i-th occurrence of a run number is that run's i-th entry.

    Every inner node keeps the loser of its match with the length it shares with that match's winner. When the next
    string climbs, lengths decide most matches: the one that shares more with the last output is smaller. Only at equal
    lengths are bytes compared, from that length on.
    """
    k = len(runs)
    if k == 1:
        return [0] * len(runs[0][0]), list(runs[0][1])
    leaves = 1
    while leaves < k:
        leaves *= 2
    strings = [r[0] for r in runs]
    shared = [r[1] for r in runs]
    sizes = [len(s) for s in strings]
    at = [0] * k
    end = -1  # stands for a run that is used up
    loser, loser_lcp, head = [end] * leaves, [0] * leaves, [None] * k

    def play(a, la, b, lb):
        """(winner, its length, loser, its length); both lengths are shares of the same earlier string."""
        if b == end:
            return a, la, b, lb
        if a == end or la < lb:
            return b, lb, a, la
        if la > lb:
            return a, la, b, lb
        x, y = head[a], head[b]
        n = common_prefix(x, y, la)
        if n == len(x) or (n < len(y) and x[n] < y[n]):
            return a, la, b, n
        return b, lb, a, n

    for r in range(k):
        head[r] = strings[r][0] if sizes[r] else None
    level = [(r if r < k and sizes[r] else end, 0) for r in range(leaves)]
    node = leaves
    while node > 1:
        node //= 2
        nxt = []
        for i in range(node):
            (a, la), (b, lb) = level[2 * i], level[2 * i + 1]
            w, lw, lo, ll = play(a, la, b, lb)
            loser[node + i], loser_lcp[node + i] = lo, ll
            nxt.append((w, lw))
        level = nxt
    win, win_lcp = level[0]
    order, lcps = [], []
    while win != end:
        order.append(win)
        lcps.append(win_lcp)
        r = win
        at[r] += 1
        if at[r] < sizes[r]:
            head[r] = strings[r][at[r]]
            cand, cand_lcp = r, shared[r][at[r]]
        else:
            cand, cand_lcp = end, 0
        node = (leaves + r) >> 1
        while node:
            other = loser[node]
            if other != end:
                other_lcp = loser_lcp[node]
                if cand == end or cand_lcp < other_lcp:
                    loser[node], loser_lcp[node] = cand, cand_lcp
                    cand, cand_lcp = other, other_lcp
                elif cand_lcp == other_lcp:
                    x, y = head[cand], head[other]
                    n = len(x) if x == y else common_prefix(x, y, cand_lcp)
                    if n == len(x) or (n < len(y) and x[n] < y[n]):
                        loser_lcp[node] = n
                    else:
                        loser[node], loser_lcp[node] = cand, n
                        cand = other
            node >>= 1
        win, win_lcp = cand, cand_lcp
    return order, lcps
