"""Progress of a run as an append-only table, readable as a stream: live events while it runs, the passes when it ends."""

from __future__ import annotations

import json
import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grove.plans import checkpoint
from grove.plans.model import Model

PROGRESS = "model_id string, pass_id int, ts double, kind string, frontier int, rows_used long, todo_scan int, todo_local int, wall_ms long, trees int, train_sse double, valid_sse double"
EVENT = "seq long, ts double, what string, pass_id int, kind string, frontier int, rows_used long, running int, todo_scan int, todo_local int, nodes int, wall_ms long, set_up_ms long, trees int, train_sse double, valid_sse double"


class Live:
    """One small file for each event of a run below `directory`/events; a file STOP in the directory asks the run to end."""

    def __init__(self, spark: SparkSession, directory: str):
        self.spark, self.directory = spark, directory.rstrip("/")
        self.seq = int(time.time() * 1000) * 1000

    def event(self, **fields) -> None:
        self.seq += 1
        checkpoint.put_text(self.spark, f"{self.directory}/events/{self.seq}.json", json.dumps({"seq": self.seq, "ts": time.time(), **fields}) + "\n")

    def stop_requested(self) -> bool:
        return checkpoint.exists(self.spark, f"{self.directory}/STOP")


def request_stop(spark: SparkSession, directory: str) -> None:
    checkpoint.put_text(spark, f"{directory.rstrip('/')}/STOP", "")


def live(spark: SparkSession, directory: str) -> DataFrame:
    """The events so far."""
    return spark.read.schema(EVENT).json(f"{directory.rstrip('/')}/events")


def live_feed(spark: SparkSession, directory: str) -> DataFrame:
    """The same events as a stream."""
    return spark.readStream.schema(EVENT).json(f"{directory.rstrip('/')}/events")


def now(spark: SparkSession, directory: str) -> DataFrame:
    """What runs and what waits, by the last event; and the error so far."""
    e = live(spark, directory)
    latest = lambda c: F.max_by(c, F.when(F.col(c).isNotNull(), F.col("seq"))).alias(c)
    return e.agg(F.count_if(F.col("what") == "committed").alias("passes"), *[latest(c) for c in ("running", "todo_scan", "todo_local", "nodes", "trees", "train_sse", "valid_sse")])


def error_plot(spark: SparkSession, directory: str) -> DataFrame:
    """trees, train_sse, valid_sse of a boosted model as it grows."""
    return live(spark, directory).where("what = 'error'").groupBy("trees").agg(F.max_by("train_sse", "seq").alias("train_sse"), F.max_by("valid_sse", "seq").alias("valid_sse"))


def precision_recall(df: DataFrame, model: Model) -> DataFrame:
    """The precision-recall curve of a classification model on validation records."""
    from grove.operators.metrics import pr_curve
    from grove.operators.predict import score

    return pr_curve(score(df, model), "score", model.spec.target)


def rows_of(model: Model, model_id: str) -> list[tuple]:
    out = []
    for e in model.log:
        out.append((model_id, e.get("pass_id"), time.time(), e.get("kind", "error"), len(e.get("nodes", [])), e.get("rows_used"), e.get("todo_scan"), e.get("todo_local"), e.get("wall_ms"), e.get("trees"), e.get("train_sse"), e.get("valid_sse")))
    return out


def publish(spark: SparkSession, model: Model, model_id: str, directory: str) -> None:
    spark.createDataFrame(rows_of(model, model_id), PROGRESS).coalesce(1).write.mode("append").parquet(directory)


def snapshot(spark: SparkSession, directory: str) -> DataFrame:
    """Passes, nodes in them, records that reached a node, open work at the last pass."""
    p = spark.read.schema(PROGRESS).parquet(directory).where("pass_id is not null")
    return p.groupBy("model_id").agg(F.countDistinct("pass_id").alias("passes"), F.sum("frontier").alias("nodes"), F.sum("rows_used").alias("rows_used"), F.max_by("todo_scan", "pass_id").alias("todo_scan"), F.max_by("todo_local", "pass_id").alias("todo_local"), F.sum("wall_ms").alias("wall_ms"))


def curve(spark: SparkSession, directory: str) -> DataFrame:
    return spark.read.schema(PROGRESS).parquet(directory).where("trees is not null").select("model_id", "trees", "train_sse", "valid_sse")


def feed(spark: SparkSession, directory: str) -> DataFrame:
    """The same rows as a stream, for a live view."""
    return spark.readStream.schema(PROGRESS).parquet(directory)


def set_up_share(model: Model) -> dict[str, float]:
    """Milliseconds of set-up on the path of the scan passes, by pass and in all, and how many passes were ready before."""
    scans = [e for e in model.log if e.get("kind") == "scan"]
    waited = sum(e["set_up_ms"] for e in scans)
    return {"passes": len(scans), "set_up_ms": waited, "per_pass_ms": waited / max(1, len(scans)), "prepared": sum(e["prepared"] for e in scans)}
