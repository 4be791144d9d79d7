"""A model as SQL functions, a table function of paths and an aggregate, for users of spark.sql."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from grove.plans.model import SPLIT, Model


def literal(value: str) -> str:
    return "'" + value.replace("\\", "\\\\").replace("'", "\\'") + "'"


def tree_sql(model: Model, tree_id: int) -> str:
    """CASE expression of one tree over raw column names."""
    tree = model.tree(tree_id)

    def at(i: int) -> str:
        n = tree[i]
        if n.state != SPLIT:
            return f"{n.prediction!r}D"
        test = f"{n.name} < {n.cut!r}D" if n.kind == "ordered" else f"{n.name} IN ({', '.join(map(literal, n.left_values))})"
        return f"CASE WHEN {test} THEN {at(2 * i)} ELSE {at(2 * i + 1)} END"

    return at(1)


def model_sql(model: Model) -> str:
    trees = [tree_sql(model, t) for t in model.trees]
    if model.kind == "bag":
        return f"({' + '.join(trees)}) / {len(trees)}D"
    if model.kind != "boost":
        return trees[0]
    raw = f"{model.f0!r}D" + "".join(f" + {model.shrinkage!r}D * ({t})" for t in trees)
    return f"1D / (1D + exp(-({raw})))" if model.spec.task == "binary" else raw


def register(spark: SparkSession, model: Model, name: str) -> None:
    """CREATE TEMPORARY FUNCTION score_<name>(attributes): inlined by the analyser, no Python worker."""
    args = ", ".join(f"{a.name} {'DOUBLE' if a.kind == 'ordered' else 'STRING'}" for a in model.spec.attributes)
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION score_{name}({args}) RETURNS DOUBLE RETURN {model_sql(model)}")


def register_gain(spark: SparkSession) -> None:
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION split_gain(n DOUBLE, s DOUBLE, ln DOUBLE, ls DOUBLE) RETURNS DOUBLE RETURN CASE WHEN ln > 0 AND n > ln THEN ls * ls / ln + (s - ls) * (s - ls) / (n - ln) - s * s / n END")


PATHS = T.StructType([T.StructField("tree_id", T.IntegerType()), T.StructField("leaf", T.LongType()), T.StructField("rule", T.StringType()), T.StructField("prediction", T.DoubleType()), T.StructField("n", T.LongType())])


@F.udtf(returnType=PATHS)
class TreePaths:
    """tree_paths(model_json): one row for each leaf."""

    def eval(self, text: str):
        yield from Model.from_json(text).rules()


CANDIDATES = T.StructType([T.StructField("pos", T.LongType()), T.StructField("l_n", T.LongType()), T.StructField("gain", T.DoubleType())])


@F.udtf(returnType=CANDIDATES)
class SplitCandidates:
    """split_candidates(counts, sums): the gain of a cut after each cell of an attribute but the last."""

    def eval(self, counts: list, sums: list):
        n, s, ln, ls = sum(counts), sum(sums), 0, 0
        for pos, (k, t) in enumerate(zip(counts[:-1], sums[:-1]), 1):
            ln, ls = ln + k, ls + t
            if 0 < ln < n:
                yield pos, ln, ls * ls / ln + (s - ls) * (s - ls) / (n - ln) - s * s / n


@F.pandas_udf(T.DoubleType())
def variance_gain(y: pd.Series, left: pd.Series) -> float:
    """Aggregate: gain of the split that a boolean column describes."""
    y, left = y.astype(float), left.astype(bool)
    n, s, ln, ls = len(y), y.sum(), left.sum(), y[left].sum()
    return float(ls * ls / ln + (s - ls) ** 2 / (n - ln) - s * s / n) if 0 < ln < n else float("nan")
