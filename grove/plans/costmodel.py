"""Counts that need no run: passes of a full tree, pairs that a mapper emits, rows of statistics."""

from __future__ import annotations


def passes(depth: int, cap: int | None = None, local_depth: int | None = None) -> int:
    """Scan passes of a full binary tree; nodes from local_depth on are finished locally."""
    levels = depth if local_depth is None else min(depth, local_depth)
    return sum(1 if cap is None else -(-(1 << level) // cap) for level in range(levels))


def emitted_pairs(frontier: int, cuts: int, ordered: int, values: list[int], reducers: int) -> dict[str, int]:
    """Key-value pairs of one mapper: totals go to every reducer, one pair for each cut and one for each value."""
    return {"totals": frontier * reducers, "cuts": frontier * ordered * cuts, "values": frontier * sum(values), "ours": frontier * (ordered * (cuts + 1) + sum(values))}


def local_depth(records: int, threshold: int) -> int:
    """Depth at which balanced nodes fit the threshold."""
    d = 0
    while records / (1 << d) > threshold:
        d += 1
    return d


def worth(times: list[tuple[int, float]]) -> list[tuple[int, float]]:
    """Seconds saved by each step up in workers."""
    return [(b[0], a[1] - b[1]) for a, b in zip(times, times[1:])]
