"""Reading and writing: given tables, user files, bucketed tables, synthetic rows."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Parquet, CSV, JSON, ORC or text; give a schema, as inference reads text formats twice."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def bucketed(df: DataFrame, name: str, column: str, buckets: int) -> DataFrame:
    """Saves a table bucketed and sorted by a column: joins on it then need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, column).sortBy(column).saveAsTable(name)
    return df.sparkSession.table(name)


class _Rows(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, rows: int, parts: int):
        self.rows, self.parts = rows, parts

    def partitions(self) -> list[InputPartition]:
        step = -(-self.rows // self.parts)
        return [_Rows(lo, min(self.rows, lo + step)) for lo in range(0, self.rows, step)]

    def read(self, partition: _Rows) -> Iterator[tuple]:
        for i in range(partition.lo, partition.hi):
            h = (i * 2654435761) & 0xFFFFFFFF
            quantity, price = float(h % 50 + 1), float((h >> 7) % 100_000) / 10
            yield i, int(quantity * price > 125_000), quantity, price, f"c{(h >> 3) % 500}", "ABC"[(h >> 11) % 3]


class SyntheticClicks(DataSource):
    """spark.read.format('grove_synth').option('rows', n): click-like records with a learnable 0/1 target, for volume tests."""

    @classmethod
    def name(cls) -> str:
        return "grove_synth"

    def schema(self) -> str:
        return "record_id long, y int, quantity double, price double, cluster string, flag string"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(int(self.options.get("rows", 1000)), int(self.options.get("partitions", 4)))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SyntheticClicks)
