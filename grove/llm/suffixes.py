"""Enhanced suffix arrays over short byte segments, and the common-prefix interval tree read from them."""

from __future__ import annotations

import numpy as np

U64 = np.uint64


def words_at(text: np.ndarray, at: np.ndarray, left: np.ndarray) -> np.ndarray:
    """The 8 bytes from each position as a big-endian number; bytes from `left` on count as zero. text is padded by 8."""
    raw = np.lib.stride_tricks.as_strided(text, (len(text) - 7, 8), (1, 1))[at]
    key = raw.view(">u8").ravel().astype(U64)
    short = np.flatnonzero(left < 8)
    if len(short):
        gone = (8 - np.maximum(left[short], 0)).astype(U64) * U64(8)
        kept = np.where(gone >= 64, U64(0), (U64(0xFFFFFFFFFFFFFFFF) << np.minimum(gone, U64(63))))
        key[short] &= kept
    return key


def equal_bytes(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Leading bytes that two big-endian numbers share."""
    x = a ^ b
    out = np.zeros(len(x), np.int64)
    for i in range(1, 9):
        out += (x >> U64(64 - 8 * i) == 0) if i < 8 else (x == 0)
    return out


STEP = 5  # bytes that each refinement looks at: a group number and 40 bits make one sort key


def suffix_array(text: np.ndarray, start: np.ndarray, end: np.ndarray, prefix: np.ndarray | None = None, known: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Orders the suffixes [start, end) and gives the common prefix of each with its predecessor.

    Refines only what is still tied, so unrelated suffixes cost one sort.  With prefix
    (a 64-bit hash of the first `known` bytes, which every suffix must have) groups of
    equal prefixes come in hash order and lexicographic order holds within them; the
    common prefix of different groups is then given as 0.  text must be padded by 8 bytes.
    """
    n = len(start)
    lcp = np.zeros(n, np.int64)
    if prefix is None:
        order, label, offset = np.arange(n), np.zeros(n, np.int64), 0
        where = order.copy()
    else:
        order = np.argsort(prefix)
        split = np.ones(n, bool)
        split[1:] = prefix[order[1:]] != prefix[order[:-1]]
        lcp[~split] = known
        label, offset = np.cumsum(split), known
        size = np.bincount(label)
        where = np.flatnonzero(size[label] > 1)
        label = label[where]
    while len(where) > 1:
        rows = order[where]
        left = end[rows] - start[rows] - offset
        key = words_at(text, np.minimum(start[rows] + offset, len(text) - 8), np.minimum(left, STEP)) >> U64(64 - 8 * STEP)
        dense = np.cumsum(np.concatenate([[0], label[1:] != label[:-1]])).astype(U64)
        o = np.argsort(dense << U64(8 * STEP) | key, kind="stable")
        rows, key, left, label = rows[o], key[o], left[o], label[o]
        order[where] = rows
        same = np.zeros(len(where), bool)
        same[1:] = label[1:] == label[:-1]
        both = np.minimum(left, STEP)
        both[1:] = np.minimum(both[1:], both[:-1])
        at = np.flatnonzero(same)
        lcp[where[at]] = offset + np.minimum(equal_bytes(key[at] << U64(64 - 8 * STEP), key[at - 1] << U64(64 - 8 * STEP)), np.maximum(both[at], 0))
        tied = same.copy()
        tied[1:] &= key[1:] == key[:-1]
        label = np.cumsum(~tied)
        keep = (np.bincount(label)[label] > 1) & ((np.bincount(label, weights=left > STEP) > 0)[label])
        offset += STEP
        where, label = where[keep], label[keep]
    return order, lcp


def intervals(lcp: np.ndarray, least: int) -> list[tuple[int, int, int]]:
    """Nodes of the common-prefix interval tree with depth >= least as (lo, hi, depth), hi exclusive.

    Clusters of neighbours whose common prefixes are all alike are one node, found
    without a loop; the rest go through the usual stack scan.
    """
    n = len(lcp)
    deep = lcp >= least
    deep[:1] = False
    edge = np.flatnonzero(np.diff(np.concatenate([[False], deep, [False]]).astype(np.int8)))
    lo, hi = edge[0::2] - 1, edge[1::2]  # suffixes lo..hi-1; common prefixes lo+1..hi-1
    if not len(lo):
        return np.empty((0, 3), np.int64)
    low = np.minimum.reduceat(lcp, np.stack([lo + 1, hi], 1).ravel()[: 2 * len(lo) - (hi[-1] == n)])[::2]
    high = np.maximum.reduceat(lcp, np.stack([lo + 1, hi], 1).ravel()[: 2 * len(lo) - (hi[-1] == n)])[::2]
    plain = low == high
    found = [np.stack([lo[plain], hi[plain], low[plain]], 1)]
    for a, b in zip(lo[~plain].tolist(), hi[~plain].tolist()):
        stack, out, values = [], [], lcp[a + 1 : b].tolist()
        for i, depth in enumerate([*values, 0]):
            begin = a + i
            while stack and stack[-1][1] > depth:
                begin, d = stack.pop()
                out.append((begin, a + i + 1, d))
            if depth and (not stack or stack[-1][1] < depth):
                stack.append((begin, depth))
        found.append(np.array(out, np.int64).reshape(-1, 3))
    return np.concatenate(found)


def maximal_repeats(text: np.ndarray, start: np.ndarray, end: np.ndarray, before: np.ndarray, least: int, prefix: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Maximal repeats of at least `least` bytes among the suffixes given.

    before: symbol to the left of each suffix; a negative one stands for a border
    and differs from every other.  prefix: hashes of the first `least` bytes.  Returns
    the suffix order and the intervals (lo, hi, length) whose members have two or more
    different left symbols; all occurrences of a repeat are order[lo:hi].
    """
    order, lcp = suffix_array(text, start, end, prefix, least)
    nodes = intervals(lcp, least)
    if not len(nodes):
        return order, nodes
    sym = before[order]
    border = np.concatenate([[0], np.cumsum(sym < 0)])
    change = np.concatenate([[0], np.cumsum(sym[1:] != sym[:-1])])
    lo, hi = nodes[:, 0], nodes[:, 1]
    diverse = (border[hi] > border[lo]) | (change[hi - 1] > change[lo])
    return order, nodes[diverse]
