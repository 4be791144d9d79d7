"""Shared folders: scratch space, and committed passes, so that a dead coordinator goes on where it was."""

from __future__ import annotations

import tempfile
import uuid
from typing import TYPE_CHECKING

from pyspark.sql import SparkSession

if TYPE_CHECKING:
    from grove.plans.model import Model


def scratch(spark: SparkSession, name: str = "scores") -> str:
    """A new path below the cluster's shared checkpoint folder (an own folder only where none is set, as in tests)."""
    context = spark.sparkContext
    base = context.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not base:
        if not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        context.setCheckpointDir(tempfile.mkdtemp(prefix="grove-"))
        base = context.getCheckpointDir()
    return f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def remove(spark: SparkSession, path: str) -> None:
    at, fs = _fs(spark, path)
    fs.delete(at, True)


def exists(spark: SparkSession, path: str) -> bool:
    at, fs = _fs(spark, path)
    return fs.exists(at)


def put_text(spark: SparkSession, path: str, text: str) -> None:
    """One small file, written by the driver through Spark's file system."""
    at, fs = _fs(spark, path)
    out = fs.create(at, True)
    try:
        out.write(bytearray(text.encode()))
    finally:
        out.close()


def _fs(spark: SparkSession, path: str):
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at, at.getFileSystem(spark._jsc.hadoopConfiguration())


def save_pass(spark: SparkSession, model: Model, directory: str, pass_id: int) -> None:
    """Written aside, then renamed: a pass is there whole or not at all."""
    staged, final = f"{directory}/_staged-{pass_id:06d}", f"{directory}/pass-{pass_id:06d}"
    put_text(spark, staged, model.to_json())
    at, fs = _fs(spark, staged)
    to = spark._jvm.org.apache.hadoop.fs.Path(final)
    fs.delete(to, True)
    fs.rename(at, to)


def saved(spark: SparkSession, directory: str) -> list[int]:
    """Numbers of the models saved; 0 is that of the queued roots."""
    at, fs = _fs(spark, directory)
    if not fs.exists(at):
        return []
    names = [s.getPath().getName() for s in fs.listStatus(at)]
    return sorted(int(n.removeprefix("pass-")) for n in names if n.startswith("pass-"))


def committed(spark: SparkSession, directory: str) -> list[int]:
    """The passes that are done."""
    return [n for n in saved(spark, directory) if n]


def resume(spark: SparkSession, directory: str) -> Model | None:
    """The last saved model, or None."""
    from grove.plans.model import Model

    done = saved(spark, directory)
    return Model.from_json(spark.read.text(f"{directory}/pass-{done[-1]:06d}").first()[0]) if done else None
