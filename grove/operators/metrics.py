"""Losses and precision-recall curves over scored rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

LOSSES = {
    "squared": lambda y, s: (y - s) * (y - s),
    "absolute": lambda y, s: F.abs(y - s),
    "logistic": lambda y, s: -(y * F.log(F.greatest(s, F.lit(1e-15))) + (1 - y) * F.log(F.greatest(1 - s, F.lit(1e-15)))),
    "zero_one": lambda y, s: F.when((s >= 0.5).cast("int") == y, 0).otherwise(1),
}


def net_loss(df: DataFrame, score: str, y: str, loss: str = "squared") -> DataFrame:
    return df.agg(F.count("*").alias("n"), F.sum(LOSSES[loss](F.col(y), F.col(score))).alias("loss"))


def confusion(df: DataFrame, predicted: str, y: str) -> DataFrame:
    return df.groupBy(F.col(y).alias("y"), F.col(predicted).alias("predicted")).agg(F.count("*").alias("n"))


def pr_curve(df: DataFrame, score: str, y: str) -> DataFrame:
    """threshold, tp, fp, precision, recall at every distinct score (a tree has as many as leaves)."""
    by = df.groupBy(F.col(score).alias("threshold")).agg(F.sum(F.col(y)).cast("long").alias("p"), F.count("*").alias("n"))
    down = Window.orderBy(F.desc("threshold"))
    out = by.select("threshold", F.sum("p").over(down).alias("tp"), F.sum(F.col("n") - F.col("p")).over(down).alias("fp"))
    total = by.agg(F.sum("p").alias("positives"))
    return out.crossJoin(F.broadcast(total)).select("threshold", "tp", "fp", (F.col("tp") / (F.col("tp") + F.col("fp"))).alias("precision"), (F.col("tp") / F.col("positives")).alias("recall"))


def pr_auc(curve: DataFrame) -> float:
    """Area under the steps of the curve."""
    step = Window.orderBy(F.desc("threshold"))
    return float(curve.select(((F.col("recall") - F.coalesce(F.lag("recall").over(step), F.lit(0.0))) * F.col("precision")).alias("a")).agg(F.sum("a")).first()[0] or 0.0)
