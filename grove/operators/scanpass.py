"""A scan pass: one aggregation over all records that gathers the statistics of every frontier node."""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grove.functions.moments import NUMERIC
from grove.operators.splits import NODE, best_splits, search

EXACT = ("tinyint", "smallint", "int", "bigint")
#: Attributes from which on records are counted in NumPy instead of being repeated for each.
WIDE = 32
#: Rows that are gathered before they are counted.
BUFFER_ROWS = 100_000


def sums(y: Column, kind: str, squares: bool = True, ranges: bool = False) -> list[Column]:
    """n, s, q (squares) and lo, hi (ranges) of a target that is never null.

    Whole targets are summed as whole numbers, so partition order cannot matter; kind wide:
    as decimals, where a sum of longs could run over; squares always as decimals.
    """
    whole = kind in EXACT or kind == "wide"
    wide = y.cast("decimal(19,0)")
    out = [F.count("*").alias("n"), F.sum(wide if kind == "wide" else y.cast("long") if whole else y).alias("s")]
    if squares:
        out.append(F.sum(wide * wide if whole else y * y).alias("q"))
    if ranges:
        out += [F.min(y).alias("lo"), F.max(y).alias("hi")]
    return out


def node_stats(rows: DataFrame, n_attributes: int, variant: str = "auto", kind: str = "double", attributes: list[int] | None = None, sizes: list[int] | None = None, binary: bool = False, squares: bool = True, ranges: bool = False) -> DataFrame:
    """rows: tree_id, node_id, y, b0..; returns NODE, attr, bin, n, s (and q with squares; lo, hi with ranges).

    Each record adds to one bin of each attribute (not to every cut above it); partial
    aggregation below the exchange keeps the shuffle at tasks x nodes x bins rows.
    """
    use = list(range(n_attributes)) if attributes is None else attributes
    rows = rows.where("y is not null")
    if variant == "auto":
        variant = "explode" if len(use) <= WIDE else "arrow"
    y = F.col("y")
    total = sums(y.cast("long"), "bigint", False, ranges) + ([F.sum(y.cast("long")).alias("q")] if squares else []) if binary else sums(y, kind, squares, ranges)
    code = dict(rows.dtypes)
    wide = "bigint" if any(code[f"b{i}"] == "bigint" for i in use) else "int"
    b = lambda i: F.col(f"b{i}").cast(wide)
    if variant == "explode":
        pairs = F.explode(F.array(*[F.struct(F.lit(i).alias("attr"), b(i).alias("bin")) for i in use])).alias("c")
        return rows.select(*NODE, "y", pairs).select(*NODE, "y", "c.attr", "c.bin").groupBy(*NODE, "attr", "bin").agg(*total)
    if variant == "union":
        parts = [rows.groupBy(*NODE, F.lit(i).alias("attr"), b(i).alias("bin")).agg(*total) for i in use]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionAll(p)
        return out
    if variant == "grouping_sets":
        sets = [[F.col(c) for c in NODE] + [F.col(f"b{i}")] for i in use]
        columns = [F.col(c) for c in NODE] + [F.col(f"b{i}") for i in use]
        out = rows.groupingSets(sets, *columns).agg(F.grouping_id().alias("__g"), *total)
        width = len(use)
        attr = F.coalesce(*[F.when(F.col("__g") == F.lit(((1 << width) - 1) ^ (1 << (width - 1 - k))), F.lit(i)) for k, i in enumerate(use)])
        bin_ = F.coalesce(*[F.when(F.col("__g") == F.lit(((1 << width) - 1) ^ (1 << (width - 1 - k))), b(i)) for k, i in enumerate(use)])
        return out.select(*NODE, attr.alias("attr"), bin_.alias("bin"), *[c for c in out.columns if c in ("n", "s", "q", "lo", "hi")])
    if variant == "arrow":
        return arrow_stats(rows, use, binary or kind in EXACT or kind == "wide", squares, ranges)
    raise ValueError(f"unknown variant {variant!r}")


class Counter:
    """Statistics of a task's records by (tree, node, attribute, code), counted in blocks with one flat index for each."""

    def __init__(self, use: list[int], whole: bool):
        self.use, self.whole = use, whole
        self.held: list[tuple] = []
        self.waiting: list[tuple] = []
        self.rows = 0

    def add(self, tree: np.ndarray, node: np.ndarray, y: np.ndarray, codes: list[np.ndarray]) -> None:
        self.waiting.append((tree, node, y, codes))
        self.rows += len(y)
        if self.rows >= BUFFER_ROWS:
            self.count()

    def count(self) -> None:
        if not self.rows:
            return
        tree, node, y = (np.concatenate([w[i] for w in self.waiting]) for i in range(3))
        codes = [np.concatenate([w[3][k] for w in self.waiting]) for k in range(len(self.use))]
        self.waiting, self.rows = [], 0
        spot, slot = np.unique(np.stack([tree.astype(np.int64), node.astype(np.int64)]), axis=1, return_inverse=True)
        slot = slot.ravel()
        for i, b in zip(self.use, codes):
            values, at = np.unique(b, return_inverse=True) if int(b.max()) > 4 * len(b) + 1024 else (np.arange(-1, int(b.max()) + 1), b.astype(np.int64) + 1)
            flat = slot * len(values) + at
            top = spot.shape[1] * len(values)
            n = np.bincount(flat, minlength=top)
            seen = np.flatnonzero(n)
            lo, hi = (np.full(top, fill, y.dtype) for fill in limits(y.dtype))
            np.minimum.at(lo, flat, y)
            np.maximum.at(hi, flat, y)
            if self.whole:  # sums of both halves are exact in doubles
                low = y & 0xFFFFF
                s = (np.bincount(flat, (y >> 20).astype(np.float64), top).astype(np.int64) << 20) + np.bincount(flat, low.astype(np.float64), top).astype(np.int64)
            else:
                s = np.bincount(flat, y, top)
            q = np.bincount(flat, y.astype(np.float64) ** 2, top)
            self.held.append((spot[0, seen // len(values)], spot[1, seen // len(values)], np.full(len(seen), i), values[seen % len(values)], n[seen], s[seen], q[seen], lo[seen], hi[seen]))

    def batch(self, squares: bool, ranges: bool) -> pa.RecordBatch | None:
        self.count()
        if not self.held:
            return None
        tree, node, attr, bin_, n, s, q, lo, hi = (np.concatenate(x) for x in zip(*self.held))
        out = {"tree_id": pa.array(tree, pa.int32()), "node_id": pa.array(node, pa.int64()), "attr": pa.array(attr, pa.int32()), "bin": pa.array(bin_, pa.int64()), "n": pa.array(n, pa.int64()), "s": s}
        out |= {"q": q} if squares else {}
        return pa.RecordBatch.from_pydict(out | ({"lo": lo, "hi": hi} if ranges else {}))


def limits(kind: np.dtype) -> tuple:
    return (np.inf, -np.inf) if kind.kind == "f" else (np.iinfo(kind).max, np.iinfo(kind).min)


def part_schema(whole: bool, squares: bool, ranges: bool) -> str:
    kind = "long" if whole else "double"
    return f"tree_id int, node_id long, attr int, bin long, n long, s {kind}" + (", q double" if squares else "") + (f", lo {kind}, hi {kind}" if ranges else "")


def merged(part: DataFrame, whole: bool, squares: bool, ranges: bool) -> DataFrame:
    s = F.sum(F.col("s").cast("decimal(38,0)") if whole else F.col("s"))
    more = ([F.sum("q").alias("q")] if squares else []) + ([F.min("lo").alias("lo"), F.max("hi").alias("hi")] if ranges else [])
    return part.groupBy(*NODE, "attr", "bin").agg(F.sum("n").alias("n"), s.alias("s"), *more)


def target(y: pa.Array, whole: bool) -> np.ndarray:
    return y.cast(pa.int64() if whole else pa.float64()).to_numpy(zero_copy_only=False)


def arrow_stats(rows: DataFrame, use: list[int], whole: bool = False, squares: bool = True, ranges: bool = False) -> DataFrame:
    """Counts in NumPy, one table a task; for many attributes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = Counter(use, whole)
        for batch in batches:
            tree, node = (batch.column(c).to_numpy(zero_copy_only=False) for c in NODE)
            counter.add(tree, node, target(batch.column("y"), whole), [batch.column(f"b{i}").to_numpy(zero_copy_only=False) for i in use])
        out = counter.batch(squares, ranges)
        if out is not None:
            yield out

    part = rows.select(*NODE, "y", *[f"b{i}" for i in use]).mapInArrow(run, part_schema(whole, squares, ranges))
    return merged(part, whole, squares, ranges)


#: Property of a job that tells its tasks the nodes to count and the way to them.
ORDER = "grove.order"
#: Longest order that is sent along with a job's tasks.
ORDER_BYTES = 500_000


def order_of(trees: dict[int, dict], nodes: list[tuple[int, int]]) -> str:
    """trees: by tree the split nodes (node id -> attr, cut bin or left codes)."""
    return json.dumps({"trees": {t: {i: [n.attr, n.cut_bin if n.kind == "ordered" else list(n.left_codes)] for i, n in tree.items()} for t, tree in trees.items()}, "nodes": nodes})


def waiting_pass(rows: DataFrame, n_attributes: int, whole: bool) -> DataFrame:
    """A pass that is planned before its work is known: its tasks read the job's ORDER when they start.

    rows: tree_id (of every tree of the run), y, b0...  Good for one collect.
    """
    use = list(range(n_attributes))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        order = json.loads(TaskContext.get().getLocalProperty(ORDER))
        splits = {int(t): {int(i): (a, np.array(w, np.int64) if isinstance(w, list) else int(w)) for i, (a, w) in tree.items()} for t, tree in order["trees"].items()}
        wanted: dict[int, list[int]] = {}
        for t, i in order["nodes"]:
            wanted.setdefault(t, []).append(i)
        counter = Counter(use, whole)
        for batch in batches:
            codes = [batch.column(f"b{i}").to_numpy(zero_copy_only=False) for i in use]
            y, tree = target(batch.column("y"), whole), batch.column("tree_id").to_numpy(zero_copy_only=False)
            for t, ids in wanted.items():
                node = np.full(len(y), -1, np.int64)
                todo = [(1, np.flatnonzero(tree == t))]
                while todo:
                    i, at = todo.pop()
                    if i in splits.get(t, {}):
                        a, way = splits[t][i]
                        left = np.isin(codes[a][at], way) if isinstance(way, np.ndarray) else codes[a][at] < way
                        todo += [(2 * i, at[left]), (2 * i + 1, at[~left])]
                    else:
                        node[at] = i
                keep = np.flatnonzero(np.isin(node, ids))
                if len(keep):
                    counter.add(np.full(len(keep), t), node[keep], y[keep], [c[keep] for c in codes])
        out = counter.batch(False, True)
        if out is not None:
            yield out

    part = rows.where("y is not null").select("tree_id", "y", *[f"b{i}" for i in use]).mapInArrow(run, part_schema(whole, False, True))
    return merged(part, whole, False, True)


def share_of(stats: DataFrame, fraction: float, salt: int, hash_: str = "xxhash64") -> DataFrame:
    """Forests: a node sees a hashed share of the attributes."""
    if fraction >= 1.0:
        return stats
    if hash_ == "md5":  # the same in any SQL engine
        text = F.concat_ws("-", *[F.col(c).cast("string") for c in (*NODE, "attr")], F.lit(str(salt)))
        ticket = F.pmod(F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long"), F.lit(1_000_000))
    else:
        ticket = F.pmod(F.xxhash64(*NODE, "attr", F.lit(salt)), F.lit(1_000_000))
    return stats.where(ticket < round(fraction * 1_000_000))


def winners(stats: DataFrame, kinds: list[str], impurity: str, few: bool) -> list:
    """Best split of every node.  few: the statistics are known to be so few that they may come to the driver."""
    if few and impurity in NUMERIC:
        return search(stats.toArrow(), kinds, impurity)
    return best_splits(stats, kinds, impurity).collect()
