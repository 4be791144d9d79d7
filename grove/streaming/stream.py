"""Event streams: windows, sessions, de-duplication, joins, per-user state, additive statistics, scoring."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from grove.plans.checkpoint import scratch

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def events(spark: SparkSession, sf_dir: str, delay: str = "1 hour") -> DataFrame:
    """The events table as a stream of one file; watermarks need an instant, so ts is cast."""
    rows = spark.readStream.schema(EVENTS).option("pathGlobFilter", "events.parquet").option("maxFilesPerTrigger", 1).parquet(f"{sf_dir}/")
    return rows.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def replayed(spark: SparkSession, sf_dir: str, files: int = 3, late: bool = False, delay: str = "1 hour", closing: str | None = None) -> DataFrame:
    """The events table in `files` files by time, one a batch, so that state lives across batches; late: the first file's events come once more at the end; closing: so long after the last event (more than delay and gap) comes a row of a time only, which no window gives back but whose watermark closes all before."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    steps = [k / files for k in range(1, files)]
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    edges = e.agg(F.percentile_approx(micros, steps, 10_000)).first()[0] or [] if files > 1 else []  # none without events
    bounds = list(zip([None, *edges], [*edges, None]))
    path = scratch(spark, "events")
    for lo, hi in [*bounds, *bounds[:1]] if late else bounds:
        part = e if lo is None else e.where(micros >= lo)
        part = part if hi is None else part.where(micros < hi)
        part.coalesce(1).write.mode("append").parquet(path)  # a batch is a file; a cluster's source has its own
    if closing:
        clock = e.agg((F.max("ts") + F.expr(f"interval {closing}")).alias("ts"))
        clock.select(*[F.col(c) if c == "ts" else F.lit(None).cast(t).alias(c) for c, t in e.dtypes]).write.mode("append").parquet(path)
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", 1).parquet(path)
    return rows.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


#: State on local disk, with one bound on the native memory of all stores of a process: for keys that grow with the events.
ON_DISK = {"providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider", "rocksdb.boundedMemoryUsage": "true", "rocksdb.maxMemoryUsageMB": "200"}


@contextmanager
def state_store(spark: SparkSession, settings: dict[str, str]) -> Iterator[None]:
    """Streams started within keep their state as set."""
    names = {f"spark.sql.streaming.stateStore.{k}": v for k, v in settings.items()}
    before = {k: spark.conf.get(k, None) for k in names}
    try:
        for k, v in names.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def drain(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Runs a stream over what is there and gives its rows: appended ones from files, so they may be many, others from memory (results of bounded size)."""
    spark = stream.sparkSession
    writer = stream.writeStream.queryName(name).outputMode(mode).trigger(availableNow=True)
    path = None
    if mode == "append":
        path = scratch(spark, "drained")
        query = writer.format("parquet").option("path", f"{path}/rows").option("checkpointLocation", f"{path}/state").start()
    else:
        query = writer.format("memory").start()
    try:
        query.awaitTermination()
    finally:
        query.stop()
    return spark.table(name) if path is None else spark.read.schema(stream.schema).parquet(f"{path}/rows")


def tumbling_clicks(e: DataFrame, width: str = "1 day") -> DataFrame:
    return e.groupBy(F.window("ts", width).alias("w")).agg(F.count_if(F.col("event_type") == "click").alias("clicks"), F.count("*").alias("n")).select(F.col("w.start").alias("start"), "clicks", "n")


def sliding_value(e: DataFrame, width: str = "2 days", step: str = "1 day") -> DataFrame:
    return e.groupBy(F.window("ts", width, step).alias("w")).agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total")).select(F.col("w.start").alias("start"), "n", "total")


def user_sessions(e: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """An event a whole gap after the last one begins a session; session windows join those that only touch, hence the microsecond."""
    return e.groupBy("user_id", F.session_window("ts", f"{gap} -1 microseconds").alias("w")).agg(F.count("*").alias("n"), F.count_if(F.col("event_type") == "click").alias("clicks")).select("user_id", F.col("w.start").alias("start"), "n", "clicks")


def click_returns(e: DataFrame, within: str = "30 minutes") -> DataFrame:
    """Stream-stream join: a click and a view of the same user soon after."""
    clicks = e.where("event_type = 'click'").select(F.col("user_id").alias("u"), F.col("event_id").alias("click_id"), F.col("ts").alias("click_ts"))
    views = e.where("event_type = 'view'").select("user_id", F.col("event_id").alias("view_id"), F.col("ts").alias("view_ts"))
    return clicks.join(views, (F.col("u") == F.col("user_id")) & (F.col("view_ts") >= F.col("click_ts")) & (F.col("view_ts") <= F.col("click_ts") + F.expr(f"interval {within}"))).select("user_id", "click_id", "view_id")


def deduplicated(e: DataFrame) -> DataFrame:
    """Replayed events go (the key is remembered for the watermark's span)."""
    return e.dropDuplicatesWithinWatermark(["event_id"])


def bounce_state(e: DataFrame, forget_hours: int = 24) -> DataFrame:
    """Per user, across batches: clicks seen and clicks whose next event was a view; a user without events for forget_hours begins anew."""

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        open_, clicks, bounced = state.get if state.exists else (False, 0, 0)
        rows = pd.concat(list(batches)).sort_values(["ts", "event_id"])
        for kind in rows["event_type"]:
            if open_:
                clicks += 1
                bounced += kind == "view"
            open_ = kind == "click"
        state.update((bool(open_), int(clicks), int(bounced)))
        # by the events' own clock
        state.setTimeoutTimestamp(max(int(rows["ts"].max().timestamp() * 1000), state.getCurrentWatermarkMs()) + forget_hours * 3600 * 1000)
        yield pd.DataFrame({"user_id": [key[0]], "clicks": [clicks], "bounced": [int(bounced)]})

    return e.select("user_id", "event_id", "ts", "event_type").groupBy("user_id").applyInPandasWithState(update, "user_id long, clicks long, bounced long", "open boolean, clicks long, bounced long", "update", GroupStateTimeout.EventTimeTimeout)


def incremental_moments(e: DataFrame, path: str, checkpoint: str) -> DataFrame:
    """New statistics are added batch by batch; each batch writes its own folder, so a replayed one replaces itself."""

    def add(batch: DataFrame, number: int) -> None:
        batch.groupBy("event_type").agg(F.count("value").alias("n"), F.sum(F.round(F.col("value") * 100).cast("long")).alias("s")).write.mode("overwrite").parquet(f"{path}/batch={number}")

    query = e.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return e.sparkSession.read.schema("event_type string, n long, s long").option("recursiveFileLookup", "true").parquet(path).groupBy("event_type").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))


def refresh_sums(stream: DataFrame, model, path: str, checkpoint: str) -> DataFrame:
    """Leaf sums of a model over a stream of raw records, batch by batch into folders of their own: for ensemble.refreshed."""
    from grove.plans.ensemble import leaf_sums

    def add(batch: DataFrame, number: int) -> None:
        leaf_sums(batch, model).select("leaf", "n", F.col("s").cast("double").alias("s")).write.mode("overwrite").parquet(f"{path}/batch={number}")

    query = stream.writeStream.foreachBatch(add).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.read.schema("leaf long, n long, s double").option("recursiveFileLookup", "true").parquet(path).groupBy("leaf").agg(F.sum("n").alias("n"), F.sum("s").alias("s"))
