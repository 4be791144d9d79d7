"""Holdout error, error against the number of trees, and the price of approximate cuts."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from grove.functions.moments import gain
from grove.functions.sampling import split_of
from grove.operators.predict import Trees, inputs
from grove.operators.quantize import numeric
from grove.operators.splits import exact_ordered
from grove.plans.model import Model


def holdout(df: DataFrame, record_id: str = "record_id", train_share: float = 0.9, salt: int = 7, fn: str = "xxhash64") -> DataFrame:
    return df.withColumn("split", split_of(F.col(record_id), train_share, salt, fn))


def error_curve(model: Model, df: DataFrame) -> DataFrame:
    """n_trees, split, sse, reduction (1 - SSE_t / SSE_0) of a boosted model, all prefixes in one pass over df (which has `split`).

    Each task adds the trees one by one and gives one row for each prefix and split.
    """
    f0, shrinkage, binary, trees = float(model.f0), float(model.shrinkage), model.spec.task == "binary", Trees(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, np.ndarray] = {}
        for batch in batches:
            y = batch.column("y").to_numpy(zero_copy_only=False)
            split = np.array(batch.column("split").to_pylist(), object)
            total, errors = np.full(len(y), f0), []
            for leaf in (np.zeros(len(y)), *trees.leaves(trees.columns(batch.columns[2:]), len(y))):
                total = total + shrinkage * leaf
                out = 1 / (1 + np.exp(-total)) if binary else total
                errors.append((y - out) ** 2)
            for name in set(split.tolist()):
                held[name] = held.get(name, 0) + np.array([e[split == name].sum() for e in errors])
        for name, sse in held.items():
            yield pa.RecordBatch.from_pydict({"split": pa.array([name] * len(sse), pa.string()), "n_trees": pa.array(range(len(sse)), pa.int32()), "e": sse})

    rows = df.select("split", F.col(model.spec.target).cast("double").alias("y"), *inputs(df, model)).where("y is not null")
    long = rows.mapInArrow(run, "split string, n_trees int, e double").groupBy("split", "n_trees").agg(F.sum("e").alias("sse"))
    first = Window.partitionBy("split").orderBy("n_trees")
    return long.select("n_trees", "split", "sse", (1 - F.col("sse") / F.first("sse").over(first)).alias("reduction"))


def smoothed(curve: DataFrame, width: int = 3) -> DataFrame:
    w = Window.partitionBy("split").orderBy("n_trees").rowsBetween(-(width - 1), 0)
    return curve.withColumn("smooth", F.avg("sse").over(w))


def gain_regret(df: DataFrame, x: str, y: str, cuts: list[float]) -> float:
    """1 - best gain of the given cuts / best gain of any cut."""
    rows = df.select(F.lit(1).alias("node"), numeric(df, x).alias("x"), df[y].alias("y"))
    exact = exact_ordered(rows, ["node"], "x", "y")
    best = exact.agg(F.max("gain").alias("g"), F.max(F.when(F.col("cut").isin(cuts), F.col("gain"))).alias("b")).first()
    # a cut that is no value of the data splits like the next value above it
    r = rows.agg(F.count("*").alias("n"), F.sum("y").alias("s"), *[F.struct(F.sum(F.when(F.col("x") < c, 1).otherwise(0)).alias("n"), F.sum(F.when(F.col("x") < c, F.col("y")).otherwise(0)).alias("s")).alias(f"c{i}") for i, c in enumerate(cuts)]).first()
    gains = []
    for i in range(len(cuts)):
        ln, ls = r[f"c{i}"]["n"], float(r[f"c{i}"]["s"])
        if 0 < ln < r["n"]:
            n, s = r["n"], float(r["s"])
            gains.append(ls * ls / ln + (s - ls) ** 2 / (n - ln) - s * s / n)
    return 1 - max(gains, default=0.0) / best["g"] if best["g"] else 0.0
