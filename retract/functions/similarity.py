"""Similarities of two items from counts: c users have both, n_a and n_b one each, of u users in all."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def xlogx(x: Column) -> Column:
    return F.when(x > 0, x * F.log(x.cast("double"))).otherwise(0.0)


def score(kind: str, c: Column, a: Column, b: Column, u: Column | None = None) -> Column:
    if kind == "jaccard":
        return c.cast("double") / (a + b - c).cast("double")
    if kind == "cosine":
        return c.cast("double") / F.sqrt((a * b).cast("double"))
    if kind == "dice":
        return (c * 2).cast("double") / (a + b).cast("double")
    if kind == "overlap":
        return c.cast("double") / F.least(a, b).cast("double")
    if kind == "llr":  # twice the log-likelihood ratio of the two-by-two table
        rest = u - a - b + c
        cells = xlogx(c) + xlogx(a - c) + xlogx(b - c) + xlogx(rest)
        return F.greatest(F.lit(0.0), 2 * (cells - xlogx(a) - xlogx(u - a) - xlogx(b) - xlogx(u - b) + xlogx(u)))
    raise ValueError(kind)
