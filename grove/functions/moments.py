"""Additive statistics of a target and the impurity they give, as Column expressions and as plain numbers."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


def moments(y: Column) -> list[Column]:
    """Count, sum and sum of squares; whole numbers are summed exactly."""
    return [F.count(y).alias("n"), F.sum(y).alias("s"), F.sum(y * y).alias("q")]


def minus(total: Column, left: Column) -> Column:
    return total - left


def mean(n: Column, s: Column) -> Column:
    return F.when(n > 0, s / n)


def square_error(n: Column, s: Column, q: Column) -> Column:
    """Count times population variance."""
    return q - s * s / n


def gain(n: Column, s: Column, left_n: Column, left_s: Column) -> Column:
    """Reduction of the squared error by a split: the sums of squares cancel, so counts and sums suffice."""
    as_double = lambda c: c.cast("double")
    n, s, ln, ls = as_double(n), as_double(s), as_double(left_n), as_double(left_s)
    rn, rs = n - ln, s - ls
    return F.when((ln > 0) & (rn > 0), ls * ls / ln + rs * rs / rn - s * s / n)


def gini_total(n: Column, s: Column) -> Column:
    """Count-weighted Gini impurity of a 0/1 target."""
    p = s / n
    return n * 2 * p * (1 - p)


def entropy_total(n: Column, s: Column) -> Column:
    """Count-weighted entropy (bits) of a 0/1 target."""
    p = s / n
    part = lambda x: F.when(x > 0, -x * F.log2(x)).otherwise(F.lit(0.0))
    return n * (part(p) + part(1 - p))


def weighted(total: Callable[[Column, Column], Column]) -> Callable:
    """The gain of any impurity that is given by count and sum and scaled by the count."""

    def score(n: Column, s: Column, left_n: Column, left_s: Column) -> Column:
        n, s, ln, ls = (c.cast("double") for c in (n, s, left_n, left_s))
        return F.when((ln > 0) & (n > ln), total(n, s) - total(ln, ls) - total(n - ln, s - ls))

    return score


IMPURITIES: dict[str, Callable] = {"variance": gain, "gini": weighted(gini_total), "entropy": weighted(entropy_total)}


def _entropy(n, s):
    p = s / n
    with np.errstate(divide="ignore", invalid="ignore"):
        part = lambda x: np.where(x > 0, -x * np.log(x) / np.log(2.0), 0.0)
        return n * (part(p) + part(1 - p))


def _gini(n, s):
    return n * 2 * (s / n) * (1 - s / n)


#: The same gains on arrays, for 0 < left_n < n.
NUMERIC: dict[str, Callable] = {
    "variance": lambda n, s, ln, ls: ls * ls / ln + (s - ls) * (s - ls) / (n - ln) - s * s / n,
    "gini": lambda n, s, ln, ls: _gini(n, s) - _gini(ln, ls) - _gini(n - ln, s - ls),
    "entropy": lambda n, s, ln, ls: _entropy(n, s) - _entropy(ln, ls) - _entropy(n - ln, s - ls),
}


def register(name: str, score: Callable, numeric: Callable | None = None) -> None:
    """score(n, s, left_n, left_s) -> gain Column; numeric: the same on NumPy arrays (without it all searches run as Columns)."""
    IMPURITIES[name] = score
    if numeric is not None:
        NUMERIC[name] = numeric
    else:
        NUMERIC.pop(name, None)
