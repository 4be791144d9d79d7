"""Connected components of a table of links, by contraction to the least neighbour."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grove.llm.common import BROADCAST_ROWS, cut, looked_up


def named(rows: DataFrame, key: str, table: DataFrame, weights: DataFrame | None) -> DataFrame:
    """rows with what table (one row for each value of key) has for them.

    weights: key and how many rows have it; None: the table is known to be small.
    """
    if weights is None:
        return rows.join(F.broadcast(table), key)
    return looked_up(rows, table.join(weights, key), [key])


def least_reachable(links: DataFrame) -> DataFrame:
    """links: a, b (longs).  Returns node, component: the least node that each linked node can reach.

    Every round each node adopts the least label among its neighbours and then that
    label's own label (pointer jumping), so long chains halve.  Rounds are checkpointed
    to shared storage; only counts come to the driver.  Labels are looked up by broadcast
    while a count proves them few, else apart for nodes that very many rows point to.
    """
    both = cut(links.where("a <> b").select("a", "b").unionAll(links.where("a <> b").select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    labels = cut(both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("label")).withColumnRenamed("a", "node"))
    large = labels.limit(BROADCAST_ROWS + 1).count() > BROADCAST_ROWS
    degree = cut(both.groupBy("b").agg(F.count("*").alias("rows"))) if large else None
    weigh = lambda rows, key: rows.groupBy(key).agg(F.count("*").alias("rows")) if large else None
    while True:
        near = named(both, "b", labels.select(F.col("node").alias("b"), "label"), degree).groupBy("a").agg(F.min("label").alias("near")).withColumnRenamed("a", "node")
        met = cut(labels.join(near, "node").select("node", "label", F.least("label", "near").alias("low")))
        # what the old label's own node has found helps all that carry it
        root = met.select(F.col("node").alias("label"), F.col("low").alias("root"))
        jumped = cut(named(met, "label", root, weigh(met, "label")).select("node", "label", F.least("low", "root").alias("low")))
        hop = jumped.select(F.col("node").alias("low"), F.col("low").alias("end"))
        new = cut(named(jumped, "low", hop, weigh(jumped, "low")).select("node", F.col("label").alias("old"), F.least("low", "end").alias("label")))
        changed = new.where("label <> old").limit(1).count()
        labels = new.select("node", "label")
        if not changed:
            return labels.withColumnRenamed("label", "component")
