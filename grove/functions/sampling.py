"""Reproducible samples: a record belongs to a tree's sample by the hash of its id and the tree's."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BUCKETS = 1_000_000


def ticket(record_id: Column, tree: Column, salt: int, fn: str = "xxhash64") -> Column:
    """A number below BUCKETS, the same on every call."""
    if fn == "md5":  # the same in any SQL engine
        text = F.concat_ws("-", record_id.cast("string"), tree.cast("string"), F.lit(str(salt)))
        return F.pmod(F.conv(F.substring(F.md5(text), 1, 8), 16, 10).cast("long"), F.lit(BUCKETS))
    return F.pmod(F.xxhash64(record_id, tree.cast("long"), F.lit(salt).cast("long")), F.lit(BUCKETS))


def in_sample(record_id: Column, tree: Column, fraction: float, salt: int = 42, fn: str = "xxhash64") -> Column:
    """Without replacement: a Bernoulli choice for each record and tree."""
    return ticket(record_id, tree, salt, fn) < F.lit(round(fraction * BUCKETS))


def poisson_weight(record_id: Column, tree: Column, salt: int = 42, fn: str = "xxhash64") -> Column:
    """With replacement, approximately: how often a record is drawn, Poisson(1) by its hash.

    A hash has BUCKETS values, so no draw is above 9 (nine or more have a probability of 1.1e-6, a bucket's).
    """
    import math

    u = ticket(record_id, tree, salt, fn) / BUCKETS
    out, below, k = F.lit(0), 0.0, 0
    while below < 1 - 1 / BUCKETS:
        below += math.exp(-1) / math.factorial(k)
        k += 1
        out = F.when(u >= below, F.lit(k)).otherwise(out) if below < 1 - 1 / BUCKETS else out
    return out


def split_of(record_id: Column, train_share: float = 0.9, salt: int = 7, fn: str = "xxhash64") -> Column:
    """'train' or 'valid', fixed for a record."""
    return F.when(ticket(record_id, F.lit(0), salt, fn) < F.lit(round(train_share * BUCKETS)), "train").otherwise("valid")
