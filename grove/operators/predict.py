"""Scores: a tree's leaf value, a boosted sum, a bagged mean."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from grove.functions.fingerprints import fingerprint
from grove.operators.quantize import numeric
from grove.operators.route import is_large, node_column
from grove.plans.model import SPLIT, Model


def tree_column(model: Model, tree_id: int, member: str = "code", source: DataFrame | None = None) -> Column:
    return node_column(model.tree(tree_id), member, source, "prediction")


def raw_column(model: Model, member: str = "string", source: DataFrame | None = None, trees: list[int] | None = None) -> Column:
    """Before the link: mean of a bag, weighted sum of a boost, the leaf of a single tree."""
    use = model.trees if trees is None else trees
    total = F.lit(0.0)
    for t in use:
        total = total + tree_column(model, t, member, source)
    if model.kind == "bag":
        return total / max(1, len(use))
    return F.lit(float(model.f0)) + F.lit(float(model.shrinkage)) * total if model.kind == "boost" else total


def link(model: Model, raw: Column) -> Column:
    return 1 / (1 + F.exp(-raw)) if model.kind == "boost" and model.spec.task == "binary" else raw


def score(df: DataFrame, model: Model, style: str = "auto", member: str = "string", name: str = "score") -> DataFrame:
    """Adds a score to raw rows.  case: one expression in generated code; arrow: NumPy, for models too large for one; auto: by the model's size."""
    if style not in ("auto", "case", "arrow"):
        raise ValueError(f"unknown style {style!r}")
    if style == "arrow" or style == "auto" and is_large({t: model.tree(t) for t in model.trees}):
        return arrow_score(df, model, name)
    return df.withColumn(name, link(model, raw_column(model, member, df)))


def classify(df: DataFrame, model: Model, threshold: float = 0.5) -> DataFrame:
    return score(df, model).withColumn("predicted", F.when(F.col("score") >= threshold, 1).otherwise(0))


def inputs(df: DataFrame, model: Model) -> list[Column]:
    """The attributes as numbers for NumPy: doubles, dictionary texts, or fingerprints where there is no dictionary."""
    out = []
    for i, a in enumerate(model.spec.attributes):
        if a.kind == "ordered":
            c = numeric(df, a.name)
        elif a.name in model.values:
            c = df[a.name].cast("string")
        else:
            c = F.coalesce(fingerprint(df[a.name]), F.lit(-1).cast("long"))
        out.append(c.alias(f"__a{i}"))
    return out


class Trees:
    """A model that values batches of such inputs in NumPy, tree by tree."""

    def __init__(self, model: Model):
        self.trees = [{i: (n.prediction, None if n.state != SPLIT else (n.attr, n.cut if n.kind == "ordered" else None, None if n.kind == "ordered" else np.array(n.left_codes, np.int64))) for i, n in model.tree(t).items()} for t in model.trees]
        self.known = {i: {v: c for c, v in enumerate(model.values[a.name])} for i, a in enumerate(model.spec.attributes) if a.kind != "ordered" and a.name in model.values}
        self.width = len(model.spec.attributes)

    def columns(self, arrays: list[pa.Array]) -> list[np.ndarray]:
        return [np.array([self.known[i].get(v, -1) for v in c.to_pylist()], np.int64) if i in self.known else c.to_numpy(zero_copy_only=False) for i, c in enumerate(arrays)]

    def leaves(self, columns: list[np.ndarray], n: int) -> Iterator[np.ndarray]:
        """The value that each tree gives to every record."""
        for tree in self.trees:
            out = np.zeros(n)
            todo = [(1, np.arange(n))]
            while todo:
                i, rows = todo.pop()
                value, split = tree[i]
                if split is None or not len(rows):
                    out[rows] = value
                    continue
                attr, cut, codes = split
                x = columns[attr][rows]
                with np.errstate(invalid="ignore"):
                    left = np.isin(x, codes) if cut is None else x < cut
                todo += [(2 * i, rows[left]), (2 * i + 1, rows[~left])]
            yield out


def arrow_score(df: DataFrame, model: Model, name: str = "score") -> DataFrame:
    kind, f0, shrinkage, task, trees = model.kind, model.f0, model.shrinkage, model.spec.task, Trees(model)
    width, names = len(df.columns), df.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            total = np.zeros(batch.num_rows)
            for leaf in trees.leaves(trees.columns(batch.columns[width:]), batch.num_rows):
                total += leaf
            if kind == "bag":
                total /= max(1, len(trees.trees))
            elif kind == "boost":
                total = f0 + shrinkage * total
                if task == "binary":
                    total = 1 / (1 + np.exp(-total))
            yield pa.RecordBatch.from_arrays([*batch.columns[:width], pa.array(total)], names=[*names, name])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema) + f", `{name}` double"
    return df.select(*[df[c] for c in names], *inputs(df, model)).mapInArrow(run, schema)
