"""Session helpers of the corpus operators: tables, shared scratch space, size-checked broadcasts."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Words are maximal runs outside space and the five ASCII controls 0x09-0x0D.
WORD = r"[^\x20\x09-\x0D]+"
#: Rows of two longs that may be broadcast: at most 16 MB.
BROADCAST_ROWS = 1_000_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession) -> str:
    """A new path below the cluster's shared checkpoint folder (own folder only where none is set, as in tests)."""
    conf = spark.sparkContext.getConf()
    base = conf.get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        held = spark.sparkContext.getCheckpointDir()
        if held is None:
            if not spark.sparkContext.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="grove-checkpoint-"))
            held = spark.sparkContext.getCheckpointDir()
        base = held
    return f"{base.rstrip('/')}/grove-{uuid.uuid4().hex}"


def stored(df: DataFrame) -> DataFrame:
    """Writes df once to shared storage and reads it back: cuts lineage and survives lost executors."""
    path = scratch(df.sparkSession)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint for small iterated tables."""
    scratch(df.sparkSession)
    return df.checkpoint(eager=True)


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """df marked for broadcast if a count proves it small, else unmarked so that Spark shuffles."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


#: Rows from which on a key counts as heavy where a join on it is too large to broadcast.
HEAVY = 100_000


def looked_up(rows: DataFrame, found: DataFrame, keys: list[str], how: str = "inner", weight: str = "rows", most: int = BROADCAST_ROWS) -> DataFrame:
    """rows joined with at most one row of `found` a key, whatever share of the rows a key has.

    weight: a column of found that tells how many rows have the key (it is dropped).  found
    is broadcast if a count proves it small (at most `most` rows).  Else only its heavy
    keys are, whose number the number of rows bounds; the others are joined by a shuffle.
    """
    near = small(found, most)
    if near is not found:
        return rows.join(F.broadcast(found.drop(weight)), keys, how)
    least = HEAVY
    while small(top := found.where(F.col(weight) > least), most) is top:
        least *= 10
    heavy = F.broadcast(top.drop(weight))
    light = rows.join(F.broadcast(top.select(*keys)), keys, "left_anti").join(found.where(F.col(weight) <= least).drop(weight), keys, how)
    return light.unionByName(rows.join(heavy, keys))


def text_bytes(docs: DataFrame, column: str = "text") -> int:
    """Bytes of all texts: sizes groups and buckets so that tasks stay alike at every scale."""
    return int(docs.agg(F.sum(F.octet_length(column)).alias("b")).first()["b"] or 0)


def as_text(docs: DataFrame, column: str = "text") -> Column:
    return F.coalesce(docs[column].cast("string"), F.lit(""))
