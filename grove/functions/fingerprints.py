"""Fingerprints of text values: 63 bits, the same in Spark and in Python."""

from __future__ import annotations

import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Seed of Spark's xxhash64 (fixed value).
SEED = 42
MASK = (1 << 63) - 1


def fingerprint(c: Column) -> Column:
    """A non-negative long for each value, null for null."""
    text = c.cast("string")
    return F.when(text.isNotNull(), F.xxhash64(text).bitwiseAND(F.lit(MASK)))


def fingerprint_of(value: str) -> int:
    return xxhash.xxh64_intdigest(value.encode(), seed=SEED) & MASK


def collisions(df: DataFrame, name: str) -> DataFrame:
    """fp, values: fingerprints that two or more different values share."""
    values = df.select(df[name].cast("string").alias("value")).where("value is not null").distinct()
    return values.groupBy(fingerprint(values["value"]).alias("fp")).agg(F.count("*").alias("values")).where("values > 1")
