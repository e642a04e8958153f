"""Preprocessing whose state can forget: a scaler from moments, category counts; and why extremes can't without a multiset."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from retract.operators import zset


@dataclass(frozen=True)
class Scaler:
    """n, sum and sum of squares of each column; mean and deviation are views."""

    moments: DataFrame
    cols: tuple[str, ...]

    @staticmethod
    def _of(rows: DataFrame, cols: tuple[str, ...], sign: int = 1) -> DataFrame:
        long = rows.select(F.explode(F.array(*[F.struct(F.lit(c).alias("col"), F.col(c).alias("x")) for c in cols])).alias("e")).select("e.col", "e.x").where("x IS NOT NULL")
        return long.groupBy("col").agg((F.count("x") * sign).alias("n"), (F.sum("x") * sign).alias("sum"), (F.sum(F.col("x") * F.col("x")) * sign).alias("sumsq"))

    @staticmethod
    def learn(rows: DataFrame, cols: list[str]) -> Scaler:
        return Scaler(Scaler._of(rows, tuple(cols)), tuple(cols))

    def changed(self, rows: DataFrame, sign: int) -> Scaler:
        both = self.moments.unionByName(self._of(rows, self.cols, sign))
        return replace(self, moments=both.groupBy("col").agg(*[F.sum(c).alias(c) for c in ("n", "sum", "sumsq")]).where("n > 0"))

    def partial_fit(self, rows: DataFrame) -> Scaler:
        return self.changed(rows, 1)

    def forget(self, rows: DataFrame) -> Scaler:
        return self.changed(rows, -1)

    def parameters(self, digits: int = 9) -> DataFrame:
        mean = F.col("sum") / F.col("n")
        return self.moments.select("col", "n", F.round(mean, digits).alias("mean"), F.round(F.sqrt(F.greatest(F.lit(0.0), F.col("sumsq") / F.col("n") - mean * mean)), digits).alias("std"))


@dataclass(frozen=True)
class OneHot:
    """Counts of the values of each column; a value without a count has no code, so a value that only the withdrawn user had goes."""

    counts: DataFrame
    cols: tuple[str, ...]

    @staticmethod
    def _values(rows: DataFrame, cols: tuple[str, ...]) -> DataFrame:
        return rows.select(F.explode(F.array(*[F.struct(F.lit(c).alias("col"), F.col(c).cast("string").alias("value")) for c in cols])).alias("e")).select("e.col", "e.value").where("value IS NOT NULL")

    @staticmethod
    def learn(rows: DataFrame, cols: list[str]) -> OneHot:
        return OneHot(OneHot._values(rows, tuple(cols)).groupBy("col", "value").agg(F.count(F.lit(1)).alias("n")), tuple(cols))

    def partial_fit(self, rows: DataFrame) -> OneHot:
        return replace(self, counts=zset.merged(self.counts, zset.delta(self._values(rows, self.cols), 1), ["col", "value"], "n", True))

    def forget(self, rows: DataFrame) -> OneHot:
        return replace(self, counts=zset.merged(self.counts, zset.delta(self._values(rows, self.cols), -1), ["col", "value"], "n", False))


def extremes_multiset(rows: DataFrame, col: str) -> DataFrame:
    """value, n: what minimum and maximum need to forget, since the next extreme can't be told from the extreme itself."""
    return rows.where(F.col(col).isNotNull()).groupBy(F.col(col).alias("value")).agg(F.count(F.lit(1)).alias("n"))
