"""Local finish: whole subtrees of small nodes, each grown in memory by one task."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame

from grove.plans.model import SPLIT, Node
from grove.plans.schema import ORDERED, GrowParams

ROWS = "tree_id int, node_id long, n long, prediction double, state string, attr int, cut double, cut_bin int, left_codes array<long>, gain double"


def stops(n: int, depth: int, params: GrowParams) -> bool:
    return depth >= params.max_depth or (n <= params.min_records if params.stop_inclusive else n < params.min_records)


def prefix_gain(n: np.ndarray, s: np.ndarray) -> np.ndarray:
    """Gain of cutting after each of a row of cells but the last."""
    ln, ls = np.cumsum(n)[:-1].astype(float), np.cumsum(s)[:-1].astype(float)
    tn, ts = float(n.sum()), float(s.sum())
    with np.errstate(divide="ignore", invalid="ignore"):
        return np.where((ln > 0) & (tn > ln), ls * ls / ln + (ts - ls) ** 2 / (tn - ln) - ts * ts / tn, -np.inf)


def best_split(codes: list[np.ndarray], raw: list[np.ndarray | None], y: np.ndarray, kinds: list[str], cuts: list[list[float]]):
    """(gain, attr, go-left mask, cut, cut_bin, left codes) or None, by the tie rule of the scan pass."""
    best = None
    for a, kind in enumerate(kinds):
        if kind == ORDERED and raw[a] is not None:
            seen = ~np.isnan(raw[a])
            values, at = np.unique(raw[a][seen], return_inverse=True)
            n, s = np.bincount(at, minlength=len(values)), np.bincount(at, y[seen], minlength=len(values))
            n, s = np.append(n, (~seen).sum()), np.append(s, y[~seen].sum())
            g = prefix_gain(n, s)[: max(0, len(values) - 1)]  # nulls stay on the right: no cut before them
            if len(g) and g[k := int(np.argmax(g))] > (best[0] if best else -np.inf):
                with np.errstate(invalid="ignore"):
                    best = (float(g[k]), a, np.nan_to_num(raw[a], nan=np.inf) < values[k + 1], float(values[k + 1]), None, None)
            continue
        b = codes[a]
        good = b >= 0
        used, at = np.unique(b[good], return_inverse=True)  # codes may be fingerprints
        n, s = np.bincount(at, minlength=len(used)), np.bincount(at, y[good], minlength=len(used))
        place = np.lexsort((used, s / np.maximum(n, 1))) if kind != ORDERED else np.arange(len(used))
        order = used[place]
        g = prefix_gain(np.append(n[place], (~good).sum()), np.append(s[place], y[~good].sum()))
        if not len(g):
            continue
        k = int(np.argmax(g))
        if g[k] > (best[0] if best else -np.inf):
            if kind == ORDERED:
                edge = int(order[k]) + 1
                if edge - 1 < len(cuts[a]):
                    best = (float(g[k]), a, good & (b < edge), cuts[a][edge - 1], edge, None)
            else:
                left = np.sort(order[: k + 1])
                best = (float(g[k]), a, np.isin(b, left), None, None, [int(c) for c in left])
    return best


def grow_subtree(codes: list[np.ndarray], raw: list[np.ndarray | None], y: np.ndarray, kinds: list[str], cuts: list[list[float]], params: GrowParams, tree_id: int, node_id: int) -> list[Node]:
    """Greedy depth-first induction; the in-memory learner that the scan passes are measured against."""
    out = []
    todo = [(node_id, np.arange(len(y)))]
    while todo:
        i, rows = todo.pop()
        part = y[rows]
        node = Node(tree_id, i, len(rows), float(part.mean()) if len(rows) else 0.0)
        out.append(node)
        if stops(len(rows), node.depth, params) or (params.stop_pure and (part == part[0]).all()):
            continue
        found = best_split([c[rows] for c in codes], [None if r is None else r[rows] for r in raw], part, kinds, cuts)
        if found is None or found[0] <= params.min_gain:
            continue
        node.state = SPLIT
        node.gain, node.attr, left, node.cut, node.cut_bin, node.left_codes = found
        todo += [(2 * i + 1, rows[~left]), (2 * i, rows[left])]
    return out


def finish(rows: DataFrame, kinds: list[str], cuts: list[list[float]], params: GrowParams, unit: float = 1.0) -> DataFrame:
    """rows: tree_id, node_id, y, b0.. (x0.. for exact cuts) of small nodes only; the nodes below each, itself included.

    unit: y counts such parts of a target; whole parts are summed exactly, in whatever order they come.
    """
    exact = params.local_cuts == "exact"

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        codes = [pdf[f"b{i}"].to_numpy(np.int64) for i in range(len(kinds))]
        raw = [pdf[f"x{i}"].to_numpy(np.float64) if exact and k == ORDERED else None for i, k in enumerate(kinds)]
        nodes = grow_subtree(codes, raw, pdf["y"].to_numpy(np.float64), kinds, cuts, params.with_(min_gain=params.min_gain * unit * unit), int(pdf["tree_id"].iloc[0]), int(pdf["node_id"].iloc[0]))
        return pd.DataFrame([(n.tree_id, n.node_id, n.n, n.prediction / unit, n.state, n.attr, n.cut, n.cut_bin, n.left_codes, None if n.gain is None else n.gain / (unit * unit)) for n in nodes], columns=["tree_id", "node_id", "n", "prediction", "state", "attr", "cut", "cut_bin", "left_codes", "gain"]).astype({"attr": "Int32", "cut_bin": "Int32"})

    return rows.where("y is not null").groupBy("tree_id", "node_id").applyInPandas(run, ROWS)
