"""What the engine is compared with."""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.functions.moments import gain
from grove.functions.sampling import ticket
from grove.operators.local import grow_subtree
from grove.operators.quantize import numeric
from grove.plans.model import Model
from grove.plans.schema import ORDERED, GrowParams, TrainSpec


def frame_arrays(pdf: pd.DataFrame, spec: TrainSpec) -> tuple[list, list, list, dict]:
    codes, raw, cuts, values = [], [], [], {}
    for a in spec.attributes:
        if a.kind == ORDERED:
            x = pdf[a.name].to_numpy(np.float64)
            found = np.unique(x[~np.isnan(x)])
            codes.append(np.searchsorted(found[1:], x, side="right"))
            raw.append(x)
            cuts.append(found[1:].tolist())
        else:
            values[a.name] = sorted(v for v in pdf[a.name].dropna().astype(str).unique())
            at = {v: i for i, v in enumerate(values[a.name])}
            codes.append(np.array([at.get(str(v), -1) if v is not None else -1 for v in pdf[a.name]]))
            raw.append(None)
            cuts.append([])
    return codes, raw, cuts, values


def local_exact_tree(pdf: pd.DataFrame, spec: TrainSpec, params: GrowParams) -> Model:
    """Greedy in-memory learner over all records with exact cuts."""
    codes, raw, cuts, values = frame_arrays(pdf, spec)
    model = Model(spec, values=values)
    for node in grow_subtree(codes, raw, pdf[spec.target].to_numpy(np.float64), spec.kinds, cuts, params, 1, 1):
        if node.attr is not None:
            a = spec.attributes[node.attr]
            node.name, node.kind = a.name, a.kind
            if a.kind != ORDERED:
                node.left_values = [values[a.name][c] for c in node.left_codes]
        model.add(node)
    return model


def in_memory_tree(df: DataFrame, spec: TrainSpec, params: GrowParams, most: int = 10_000_000) -> Model:
    """The in-memory learner over all records, in one executor task; refuses a table of more than `most` records."""
    if df.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} records: the in-memory learner takes a sample")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"model": [local_exact_tree(pdf, spec, params).to_json()]})

    part = plain(df, spec).groupBy(F.lit(1).alias("one")).applyInPandas(run, "model string").collect()
    return Model.from_json(part[0]["model"]) if part else Model(spec)


def plain(df: DataFrame, spec: TrainSpec) -> DataFrame:
    """Target, doubles and texts of the records that have a target."""
    return df.where(df[spec.target].isNotNull()).select(spec.target, *[numeric(df, a.name).alias(a.name) if a.kind == ORDERED else df[a.name].cast("string").alias(a.name) for a in spec.attributes])


def sampled_local(df: DataFrame, spec: TrainSpec, fraction: float = 1 / 30, depths: range = range(1, 11), trees: int = 10, params: GrowParams = GrowParams(), most: int = 10_000_000) -> DataFrame:
    """In-memory boosting on a hash sample of at most about `most` records, in one task: depth, records, seconds, sse on the sample, peak MB of the worker."""
    share = min(fraction, most / max(1, df.count()))
    part = plain(df.where(ticket(F.col(spec.record_id), F.lit(0), params.salt) < round(share * 1_000_000)), spec)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        import resource

        codes, raw, cuts, _ = frame_arrays(pdf, spec)
        y = pdf[spec.target].to_numpy(np.float64)
        out = []
        for depth in depths:
            began, score = time.time(), np.full(len(y), y.mean())
            for _ in range(trees):
                z = y - score
                nodes = {n.node_id: n for n in grow_subtree(codes, [None] * len(raw), z, spec.kinds, cuts, params.with_(max_depth=depth), 1, 1)}
                todo = [(1, np.arange(len(y)))]
                while todo:
                    i, rows = todo.pop()
                    n = nodes[i]
                    if n.attr is None:
                        score[rows] += n.prediction
                        continue
                    b = codes[n.attr][rows]
                    left = b < n.cut_bin if n.cut_bin is not None else np.isin(b, n.left_codes)
                    todo += [(2 * i, rows[left]), (2 * i + 1, rows[~left])]
            out.append((depth, len(y), time.time() - began, float(((y - score) ** 2).sum()), resource.getrusage(resource.RUSAGE_SELF).ru_maxrss / 1024))
        return pd.DataFrame(out, columns=["depth", "records", "seconds", "sse", "peak_mb"])

    return part.groupBy(F.lit(1).alias("one")).applyInPandas(run, "depth int, records long, seconds double, sse double, peak_mb double")


def best_subset(stats: DataFrame, top: int = 12) -> DataFrame:
    """Power-set search over (code, n, s) of one unordered attribute with at most `top` values: mask, l_n, l_s, gain of every subset."""
    k = stats.count()
    if k > top:
        raise ValueError(f"{k} values: the power set is for at most {top}")
    masks = stats.sparkSession.range(1, (1 << k) - 1).withColumnRenamed("id", "mask")
    inside = masks.crossJoin(F.broadcast(stats)).where(F.expr("shiftright(mask, code) & 1") == 1).groupBy("mask").agg(F.sum("n").alias("l_n"), F.sum("s").alias("l_s"))
    total = stats.agg(F.sum("n").alias("n"), F.sum("s").alias("s"))
    return inside.crossJoin(F.broadcast(total)).withColumn("gain", gain(F.col("n"), F.col("s"), F.col("l_n"), F.col("l_s")))


def constant(df: DataFrame, y: str) -> DataFrame:
    """The starting aggregate as predictor: mean and squared error."""
    return df.agg(F.count("*").alias("n"), F.avg(y).alias("prediction"), (F.var_pop(F.col(y)) * F.count("*")).alias("sse"))


def mllib_reference(df: DataFrame, spec: TrainSpec, depth: int = 3, kind: str = "tree", trees: int = 10):
    """Public library models on ordered attributes and indexed unordered ones, as an outside check only."""
    from pyspark.ml.feature import StringIndexer, VectorAssembler
    from pyspark.ml.regression import DecisionTreeRegressor, GBTRegressor, RandomForestRegressor

    sets = [a.name for a in spec.attributes if a.kind != ORDERED]
    rows = df
    for c in sets:
        rows = StringIndexer(inputCol=c, outputCol=f"{c}__i", handleInvalid="keep").fit(rows).transform(rows)
    rows = VectorAssembler(inputCols=[a.name if a.kind == ORDERED else f"{a.name}__i" for a in spec.attributes], outputCol="features").transform(rows)
    make = {"tree": lambda: DecisionTreeRegressor(maxDepth=depth, maxBins=1024), "boost": lambda: GBTRegressor(maxDepth=depth, maxIter=trees, maxBins=1024), "forest": lambda: RandomForestRegressor(maxDepth=depth, numTrees=trees, maxBins=1024)}[kind]
    model = make().setLabelCol(spec.target).fit(rows)
    return model.transform(rows)
