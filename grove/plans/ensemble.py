"""Boosting on residuals and bagging on hash samples."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.operators.predict import tree_column
from grove.operators.quantize import Prepared
from grove.operators.route import node_column
from grove.plans import checkpoint
from grove.plans.checkpoint import scratch as scratch_path
from grove.plans.coordinator import SCALE, Grower, size_columns, size_of
from grove.plans.model import TODO_LOCAL, TODO_SCAN, Model
from grove.plans.monitor import Live
from grove.plans.schema import GrowParams


def f0(df: DataFrame, y: str, task: str) -> float:
    """Mean for regression; log-odds of the mean for a 0/1 target."""
    m = df.agg(F.avg(F.col(y).cast("double"))).first()[0]
    if m is None:
        return 0.0
    if task == "regression":
        return float(m)
    p = min(max(m, 1e-9), 1 - 1e-9)
    return math.log(p / (1 - p))


@dataclass
class StopRule:
    """Stops when the validation error has not fallen by min_delta for `patience` trees."""

    patience: int = 5
    min_delta: float = 0.0

    def stop(self, errors: list[float]) -> bool:
        if len(errors) <= self.patience:
            return False
        return min(errors[-self.patience :]) >= min(errors[: -self.patience]) - self.min_delta


def scratch(df: DataFrame) -> str:
    return scratch_path(df.sparkSession)


def residual(y, score, task: str):
    return y - score if task == "regression" else y - 1 / (1 + F.exp(-score))


def boost(prepared: Prepared, trees: int = 100, depth: int = 3, params: GrowParams | None = None, valid: str | None = None, stop: StopRule | None = None, resume: bool = False) -> Model:
    """Tree k is grown on a sample and on what the sum of the trees before leaves of y; roots come one after another.

    residual='stored': the score stands beside each record, moves by the newest tree only
    and is written again every `refresh` trees (the copy before goes); 'recompute': each
    pass evaluates the whole model.  valid: a boolean column of the coded rows that marks
    validation records; the squared errors of both parts are kept in the model's log.
    resume: goes on from the last pass committed below checkpoint_dir, within a tree if need be.
    """
    p = (params or prepared.params).with_(max_depth=depth)
    spec, spark = prepared.spec, prepared.binned.sparkSession
    is_train = F.lit(True) if valid is None else ~F.col(valid)
    model = checkpoint.resume(spark, p.checkpoint_dir) if resume and p.checkpoint_dir else None
    if model is None:
        model = Model(spec, kind="boost", f0=f0(prepared.binned.where(is_train), "y", spec.task), shrinkage=p.shrinkage, values=prepared.values)
    open_ = sorted({t for (t, _), n in model.nodes.items() if n.state in (TODO_SCAN, TODO_LOCAL)})
    grown = [t for t in model.trees if t not in open_]
    rows = prepared.binned.withColumn("score", F.lit(model.f0))
    for t in grown:
        rows = rows.withColumn("score", F.col("score") + F.lit(model.shrinkage) * tree_column(model, t))
    copy: str | None = None
    live = Live(spark, p.monitor_dir) if p.monitor_dir else None
    errors = [e["valid_sse"] if valid else e["train_sse"] for e in model.log if "trees" in e]
    watched = valid is not None or stop is not None or live is not None
    every = p.fraction >= 1.0 and not p.replacement
    z = F.round(residual(F.col("y"), F.col("score"), spec.task) * SCALE).cast("long")

    def survey(k: int) -> dict | None:
        """One job: the errors of the k trees so far and, where a tree sees every record, the size of the next root."""
        out = F.col("score") if spec.task == "regression" else 1 / (1 + F.exp(-F.col("score")))
        err = (F.col("y") - out) * (F.col("y") - out)
        r = rows.agg(F.sum(F.when(is_train, err)).alias("train"), F.sum(F.when(~is_train, err)).alias("valid"), *size_columns(F.when(is_train, z), True)).first()
        if watched and not any(e.get("trees") == k for e in model.log):
            model.log.append({"trees": k, "train_sse": r["train"], "valid_sse": r["valid"]})
            errors.append(r["valid"] if valid else r["train"])
            if live is not None:
                live.event(what="error", trees=k, train_sse=r["train"], valid_sse=r["valid"])
        return {k + 1: size_of(r, SCALE)} if every else None

    for k in range(len(grown) + 1, trees + 1):
        if live is not None and live.stop_requested():
            break
        frame = rows.where(is_train).withColumn("z", residual(F.col("y"), F.col("score"), spec.task))
        if k in open_:
            grower = Grower(prepared, p, model, target="z", scaled=True, rows=frame)
        else:
            sizes = survey(k - 1) if watched or every else None
            if stop and stop.stop(errors):
                break
            grower = Grower(prepared, p, model, target="z", scaled=True, rows=frame)
            grower.start([k], sizes)
        grower.run()
        rows = rows.withColumn("score", F.col("score") + F.lit(p.shrinkage) * tree_column(model, k))
        if p.residual == "stored" and k % p.refresh == 0:
            path, old = checkpoint.scratch(spark), copy
            rows.write.parquet(path)
            rows, copy = spark.read.schema(rows.schema).parquet(path), path
            if old:
                checkpoint.remove(spark, old)
    else:
        if watched:
            survey(trees)
    if copy:
        checkpoint.remove(spark, copy)
    return model


def bag(prepared: Prepared, trees: int = 10, fraction: float = 0.5, params: GrowParams | None = None, resume: bool = False) -> Model:
    """All roots are queued at the start, so a pass holds nodes of many trees; predictions are averaged.  resume: as for boost."""
    p = (params or prepared.params).with_(fraction=fraction)
    model = checkpoint.resume(prepared.binned.sparkSession, p.checkpoint_dir) if resume and p.checkpoint_dir else None
    grower = Grower(prepared, p, model or Model(prepared.spec, kind="bag", values=prepared.values))
    if model is None:
        grower.start(list(range(1, trees + 1)))
    return grower.run()


def forest(prepared: Prepared, trees: int = 10, fraction: float = 0.5, attr_fraction: float = 0.5, params: GrowParams | None = None) -> Model:
    """A bag whose nodes each see a hashed share of the attributes (scan passes only)."""
    return bag(prepared, trees, fraction, (params or prepared.params).with_(attr_fraction=attr_fraction, local_finish=False))


def one_vs_rest(prepared: Prepared, label: str, classes: list, params: GrowParams | None = None) -> dict:
    """A binary tree for each class over one coded copy (prepared with keep=(label,)); the target is whether a record has the class."""
    spec = replace(prepared.spec, task="binary")
    p = params or prepared.params
    out = {}
    for c in classes:
        rows = prepared.binned.withColumn("y", (F.col(label) == F.lit(c)).cast("int"))
        grower = Grower(replace(prepared, spec=spec, binned=rows), p)
        grower.start([1])
        out[c] = grower.run()
    return out


def vote(df: DataFrame, models: dict, name: str = "predicted") -> DataFrame:
    """The class whose tree gives the greatest share; the first of equal ones."""
    scores = [tree_column(m, 1, "string", df) for m in models.values()]
    best = F.greatest(*scores) if len(scores) > 1 else scores[0]
    out = F.lit(None)
    for c, s in reversed(list(zip(models, scores))):
        out = F.when(s == best, F.lit(c)).otherwise(out)
    return df.withColumn(name, out)


def leaf_sums(df: DataFrame, model: Model, tree_id: int = 1) -> DataFrame:
    """leaf, n, s of raw records that have a target."""
    y = df[model.spec.target]
    leaf = node_column(model.tree(tree_id), "string", df)
    return df.where(y.isNotNull()).select(leaf.alias("leaf"), y.alias("y")).groupBy("leaf").agg(F.count("*").alias("n"), F.sum("y").alias("s"))


def refreshed(model: Model, sums: DataFrame, tree_id: int = 1) -> Model:
    """Incremental learning without new splits: counts and means of a tree's nodes after more records (leaf_sums of these) have come."""
    out = Model.from_json(model.to_json())
    tree = out.tree(tree_id)
    for r in sums.collect():  # a row for each leaf
        i = r["leaf"]
        while i >= 1:
            node = tree[i]
            node.prediction = (node.n * node.prediction + float(r["s"])) / (node.n + r["n"])
            node.n += r["n"]
            i //= 2
    return out
