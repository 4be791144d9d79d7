"""Routing: which node of a growing tree a record has reached, as one expression over its codes or raw values."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grove.functions.fingerprints import fingerprint, fingerprint_of
from grove.operators.quantize import numeric
from grove.plans.model import SPLIT, Model, Node


def goes_left(node: Node, member: str = "code", source: DataFrame | None = None) -> Column:
    """member: code (coded records), string or fp (raw records of `source`; fp compares 63-bit fingerprints).  Nulls go right."""
    if member == "code":
        if node.kind == "ordered":
            test = F.col(f"b{node.attr}") < node.cut_bin if node.cut_bin is not None else F.col(f"x{node.attr}") < node.cut
        else:
            test = F.col(f"b{node.attr}").isin([int(c) for c in node.left_codes])
    elif node.kind == "ordered":
        test = (numeric(source, node.name) if source is not None else F.col(node.name).cast("double")) < node.cut
    elif member == "fp" or node.left_values is None:  # without a dictionary only fingerprints are known
        test = fingerprint(F.col(node.name)).isin(fingerprints(node))
    else:
        test = F.col(node.name).cast("string").isin(list(node.left_values))
    return F.coalesce(test, F.lit(False))


def fingerprints(node: Node) -> list[int]:
    """The hash set of an unordered split."""
    return [int(c) for c in node.left_codes] if node.left_values is None else [fingerprint_of(v) for v in node.left_values]


#: Splits and set members from which on a model goes to the records as a table, not as an expression.
LARGE = 3_000


def is_large(trees: dict[int, dict[int, Node]]) -> bool:
    return sum(1 + len(n.left_codes or ()) for tree in trees.values() for n in tree.values() if n.state == SPLIT) > LARGE


def node_column(tree: dict[int, Node], member: str = "code", source: DataFrame | None = None, leaf_value: str | None = None) -> Column:
    """Nested CASE over the tree: the node id reached, or its prediction if leaf_value is 'prediction'."""

    def at(i: int) -> Column:
        node = tree[i]
        if node.state != SPLIT or 2 * i not in tree:
            return F.lit(float(node.prediction)) if leaf_value else F.lit(i).cast("long")
        return F.when(goes_left(node, member, source), at(2 * i)).otherwise(at(2 * i + 1))

    return at(1) if tree else F.lit(1).cast("long")


def walk_column(tree: dict[int, Node], n_attributes: int) -> Column:
    """The same as data: a fold over the levels with the splits in map literals, so the expression does not grow with the tree."""
    splits = {i: n for i, n in tree.items() if n.state == SPLIT and 2 * i in tree}
    if not splits:
        return F.lit(1).cast("long")
    depth = max(i.bit_length() for i in splits)
    keys = F.array(*[F.lit(i).cast("long") for i in splits])
    as_map = lambda values: F.map_from_arrays(keys, F.array(*values))
    attr = as_map([F.lit(n.attr) for n in splits.values()])
    cut = as_map([F.lit(n.cut_bin if n.kind == "ordered" else -1) for n in splits.values()])
    left = as_map([F.array(*[F.lit(int(c)) for c in (n.left_codes or [])]).cast("array<long>") for n in splits.values()])
    codes = F.array(*[F.col(f"b{i}").cast("long") for i in range(n_attributes)])

    def step(node: Column, _: Column) -> Column:
        a = F.element_at(attr, node)
        b = F.element_at(codes, a + 1)
        c = F.element_at(cut, node)
        goes = F.when(c >= 0, b < c).otherwise(F.array_contains(F.element_at(left, node), b))
        return F.when(a.isNull(), node).otherwise(node * 2 + F.when(goes, 0).otherwise(1))

    return F.aggregate(F.sequence(F.lit(1), F.lit(depth)), F.lit(1).cast("long"), step)


def step_rows(rows: DataFrame, splits: list[Node], n_attributes: int) -> DataFrame:
    """Node ids moved one level down by a broadcast join with the split table of the level (it has a row a node)."""
    spark = rows.sparkSession
    table = spark.createDataFrame([(n.tree_id, n.node_id, n.attr, n.cut_bin if n.kind == "ordered" else None, [int(c) for c in n.left_codes or []]) for n in splits], "tree_id int, node_id long, a int, c int, l array<long>")
    b = F.element_at(F.array(*[F.col(f"b{i}").cast("long") for i in range(n_attributes)]), F.col("a") + 1)
    goes = F.coalesce(F.when(F.col("c").isNotNull(), b < F.col("c")).otherwise(F.array_contains("l", b)), F.lit(False))
    joined = rows.join(F.broadcast(table), ["tree_id", "node_id"], "left")
    moved = F.when(F.col("a").isNull(), F.col("node_id")).otherwise(F.col("node_id") * 2 + F.when(goes, 0).otherwise(1))
    return joined.withColumn("__next", moved).drop("node_id", "a", "c", "l").withColumnRenamed("__next", "node_id")


def stepped(rows: DataFrame, trees: dict[int, dict[int, Node]], n_attributes: int) -> DataFrame:
    """rows with tree_id: adds the node that each record has reached, level by level from the root."""
    rows = rows.withColumn("node_id", F.lit(1).cast("long"))
    splits = [n for tree in trees.values() for i, n in tree.items() if n.state == SPLIT and 2 * i in tree]
    for depth in sorted({n.depth for n in splits}):
        rows = step_rows(rows, [n for n in splits if n.depth == depth], n_attributes)
    return rows


def leaf_regions(df: DataFrame, model: Model, tree_id: int = 1) -> DataFrame:
    """Records, sum and squared error of every leaf's region, by raw values."""
    leaf = node_column(model.tree(tree_id), "string", df)
    y = df[model.spec.target]
    return df.select(leaf.alias("leaf"), y.alias("y")).groupBy("leaf").agg(F.count("*").alias("n"), F.sum("y").alias("s"))
