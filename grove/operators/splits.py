"""Split search on additive statistics: cuts of ordered attributes, mean-ordered prefixes of unordered ones."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from grove.functions.moments import IMPURITIES, NUMERIC, gain

NODE = ["tree_id", "node_id"]


def key_of(kinds: list[str]) -> Column:
    """What orders the cells of an attribute: the bin, or the mean of an unordered value; missing values come last."""
    unordered = [i for i, k in enumerate(kinds) if k != "ordered"]
    is_set = F.col("attr").isin(unordered) if unordered else F.lit(False)
    return F.when(F.col("bin") < 0, F.lit(float("inf"))).when(is_set, F.col("s").cast("double") / F.col("n")).otherwise(F.col("bin").cast("double"))


def scored(stats: DataFrame, kinds: list[str], impurity: str = "variance") -> DataFrame:
    """Every candidate: NODE, attr, pos, bin, key, l_n, l_s, n, s (l_q, q if stats has squares), gain.

    An ordered attribute goes by bin; an unordered one by the mean of each value, so its
    best subset is a prefix.  Bin -1 (null or unseen value) always stays on the right.
    """
    cells = [c for c in "nsq" if c in stats.columns]
    part = Window.partitionBy(*NODE, "attr")
    along = part.orderBy("key", "bin")
    so_far = along.rowsBetween(Window.unboundedPreceding, 0)
    out = stats.withColumn("key", key_of(kinds)).select("*", *[F.sum(c).over(so_far).alias(f"l_{c}") for c in cells], *[F.sum(c).over(part).alias(f"t_{c}") for c in cells], F.row_number().over(along).alias("pos"))
    out = out.where("bin >= 0").select(*NODE, "attr", "pos", "bin", "key", *[f"l_{c}" for c in cells], *[F.col(f"t_{c}").alias(c) for c in cells])
    return out.withColumn("gain", IMPURITIES[impurity](F.col("n"), F.col("s"), F.col("l_n"), F.col("l_s"))).where("gain is not null")


def top1(candidates: DataFrame) -> DataFrame:
    """Best candidate of every node: greatest gain, then lower attribute, then earlier place."""
    rest = [c for c in ("bin", "key", "l_n", "l_s", "l_q", "n", "s", "q") if c in candidates.columns]
    best = candidates.groupBy(*NODE).agg(F.max(F.struct(F.col("gain"), (-F.col("attr")).alias("a"), (-F.col("pos")).alias("p"), *rest)).alias("w"))
    return best.select(*NODE, (-F.col("w.a")).alias("attr"), (-F.col("w.p")).alias("pos"), "w.gain", *[f"w.{c}" for c in rest])


def topk(candidates: DataFrame, k: int) -> DataFrame:
    """The k best candidates of every node."""
    order = Window.partitionBy(*NODE).orderBy(F.desc("gain"), "attr", "pos")
    return candidates.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def best_splits(stats: DataFrame, kinds: list[str], impurity: str = "variance") -> DataFrame:
    """One row for each node that can be split, with the codes of the left side for unordered attributes.

    If stats has lo and hi, so has each side of the winner (l_lo, l_hi, r_lo, r_hi): a side is pure if its two are equal.
    """
    winners = top1(scored(stats, kinds, impurity))
    unordered = [i for i, k in enumerate(kinds) if k != "ordered"]
    ranges = "lo" in stats.columns
    if not unordered and not ranges:
        return winners.withColumn("left_codes", F.array().cast("array<long>"))
    w = winners.select(*NODE, "attr", F.col("key").alias("w_key"), F.col("bin").alias("w_bin"))
    cells = stats.withColumn("key", key_of(kinds)).join(w, [*NODE, "attr"])
    left = (F.col("bin") >= 0) & ((F.col("key") < F.col("w_key")) | ((F.col("key") == F.col("w_key")) & (F.col("bin") <= F.col("w_bin"))))
    is_set = F.col("attr").isin(unordered) if unordered else F.lit(False)
    aggs = [F.sort_array(F.collect_list(F.when(left & is_set, F.col("bin").cast("long")))).alias("left_codes")]
    if ranges:
        aggs += [f(F.when(side, F.col(c))).alias(f"{name}_{c}") for name, side in (("l", left), ("r", ~left)) for c, f in (("lo", F.min), ("hi", F.max))]
    return winners.join(cells.groupBy(*NODE).agg(*aggs), NODE)


def search(stats: pa.Table, kinds: list[str], impurity: str = "variance") -> list[dict]:
    """best_splits of a collected table of statistics, for tables of a checked size: the same formula, order and ties."""
    if not stats.num_rows:
        return []
    score = NUMERIC[impurity]
    tree, node, attr, bin_, n = (stats.column(c).to_numpy().astype(np.int64) for c in ("tree_id", "node_id", "attr", "bin", "n"))
    s, lo, hi = (exact(stats.column(c)) for c in ("s", "lo", "hi"))
    is_set = np.array([k != "ordered" for k in kinds])[attr]
    key = np.where(bin_ < 0, np.inf, np.where(is_set, s.astype(np.float64) / n, bin_.astype(np.float64)))
    o = np.lexsort((bin_, key, attr, node, tree))
    tree, node, attr, bin_, n, s, lo, hi = (x[o] for x in (tree, node, attr, bin_, n, s, lo, hi))
    edge = np.flatnonzero(np.concatenate([[True], (tree[1:] != tree[:-1]) | (node[1:] != node[:-1]) | (attr[1:] != attr[:-1]), [True]]))
    best: dict[tuple[int, int], dict] = {}
    for a, b in zip(edge[:-1].tolist(), edge[1:].tolist()):
        ln, ls = np.cumsum(n[a:b]), np.cumsum(s[a:b])
        tn, ts = int(ln[-1]), ls[-1]
        use = np.flatnonzero((bin_[a:b] >= 0) & (ln < tn))
        if not len(use):
            continue
        gains = score(float(tn), float(ts), ln[use].astype(np.float64), ls[use].astype(np.float64))
        k = int(np.argmax(gains))
        at = (int(tree[a]), int(node[a]))
        if at in best and not gains[k] > best[at]["gain"]:
            continue
        p = int(use[k])
        codes = np.sort(bin_[a : a + p + 1]).tolist() if kinds[int(attr[a])] != "ordered" else []
        best[at] = {"tree_id": at[0], "node_id": at[1], "attr": int(attr[a]), "bin": int(bin_[a + p]), "gain": float(gains[k]), "l_n": int(ln[p]), "l_s": ls[p], "n": tn, "s": ts, "left_codes": codes,
                    "l_lo": lo[a : a + p + 1].min(), "l_hi": hi[a : a + p + 1].max(), "r_lo": lo[a + p + 1 : b].min(), "r_hi": hi[a + p + 1 : b].max()}
    return list(best.values())


def exact(column: pa.ChunkedArray) -> np.ndarray:
    """Whole numbers and doubles as they are, decimals as Python numbers."""
    return np.array(column.to_pylist(), object) if pa.types.is_decimal(column.type) else column.to_numpy()


#: Ranges of values of an attribute that are summed apart before running sums are taken.
RANGES = 256


def shares(parts: int) -> Column:
    """1/parts, 2/parts, ... as one array literal, parsed as text: a call for each number would cost more than the job."""
    return F.expr("array(" + ", ".join(f"{j / parts!r}D" for j in range(1, parts)) + ")")


def range_edges(df: DataFrame, columns: list[Column]) -> list[list[float]]:
    """At most RANGES - 1 values of each column that part its records about evenly, from mergeable sketches."""
    steps = shares(RANGES)
    row = df.agg(*[F.percentile_approx(c.cast("double"), steps, 4 * RANGES).alias(f"p{i}") for i, c in enumerate(columns)]).first()
    return [sorted({e for e in found or [] if e == e}) for found in row]


def range_of(v: Column, edges: list[list[float]], which: Column | None = None) -> Column:
    """How many edges (of list number `which`) are not above v, by halving steps."""
    texts = ", ".join("array(" + ", ".join([f"double('{e!r}')" for e in x] + ["double('Infinity')"] * (RANGES - 1 - len(x))) + ")" for x in edges)
    own = F.element_at(F.expr(f"array({texts})"), F.lit(1) if which is None else which + 1)
    halves = F.array(*[F.lit(1 << k) for k in reversed(range(RANGES.bit_length() - 1))])
    return F.aggregate(halves, F.lit(0), lambda at, step: F.when(F.element_at(own, at + step) <= v, at + step).otherwise(at))


def exact_ordered(df: DataFrame, nodes: list[str], x: str, y: str) -> DataFrame:
    """Every cut between neighbouring values of each node: nodes, cut, l_n, l_s, n, s, gain (predicate x < cut).

    Values fall into RANGES parts: running sums are taken within a part and added to the
    parts' own, so that no task orders all values of a node.
    """
    seen = df.where(F.col(x).isNotNull())
    part = range_of(F.col(x).cast("double"), range_edges(seen, [F.col(x)])).alias("part")
    values = seen.groupBy(*nodes, x).agg(F.count(y).alias("k"), F.sum(y).alias("t")).select("*", part)
    along, whole = Window.partitionBy(*nodes).orderBy("part"), Window.partitionBy(*nodes)
    sums = values.groupBy(*nodes, "part").agg(F.sum("k").alias("pk"), F.sum("t").alias("pt"))
    parts = sums.select(*nodes, "part", (F.sum("pk").over(along) - F.col("pk")).alias("bk"), (F.sum("pt").over(along) - F.col("pt")).alias("bt"), F.sum("pk").over(whole).alias("n"), F.sum("pt").over(whole).alias("s"))
    here = Window.partitionBy(*nodes, "part").orderBy(x)
    out = values.join(parts, [*nodes, "part"]).select(*nodes, F.col(x).alias("cut"), (F.col("bk") + F.sum("k").over(here) - F.col("k")).alias("l_n"), (F.col("bt") + F.sum("t").over(here) - F.col("t")).alias("l_s"), "n", "s")
    return out.where("l_n > 0").withColumn("gain", gain(F.col("n"), F.col("s"), F.col("l_n"), F.col("l_s")))
