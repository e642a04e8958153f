"""Signed change sets: rows with a column diff, +1 for an insertion and -1 for a removal, and the rules that carry changes through
joins, counts and maps without the unchanged data.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from retract.functions.lineage import cut

#: Rows up to which a change is joined to a model by broadcast: about 100 MB at 32 bytes a row. Larger changes are merged by a shuffle.
BROADCAST_ROWS = 3_000_000


class NegativeCountError(ValueError):
    """The rows to remove aren't the rows that were learnt."""


def delta(df: DataFrame, sign: int) -> DataFrame:
    return df.withColumn("diff", F.lit(sign).cast("bigint"))


def consolidate(df: DataFrame, keys: list[str]) -> DataFrame:
    """Net change of each key; keys without one vanish."""
    return df.groupBy(*keys).agg(F.sum("diff").cast("bigint").alias("diff")).where("diff != 0")


def delta_join(a: DataFrame, da: DataFrame, b: DataFrame, db: DataFrame, on: list[str]) -> DataFrame:
    """Change of a join b: da with b, a with db, da with db; multiplicities multiply."""
    parts = []
    for left, right in ((da, b), (a, db), (da, db)):
        joined = left.withColumnRenamed("diff", "_l").join(right.withColumnRenamed("diff", "_r"), on)
        parts.append(joined.withColumn("diff", F.col("_l") * F.col("_r")).drop("_l", "_r"))
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def delta_count(da: DataFrame, keys: list[str]) -> DataFrame:
    """Change of a count by keys: linear, so it needs the change only."""
    return consolidate(da, keys)


def explode_weighted(df: DataFrame, map_col: str, key: str = "feature") -> DataFrame:
    """One row a map entry; the entry's value multiplies the row's weight."""
    others = [c for c in df.columns if c not in (map_col, "diff")]
    return df.select(*others, "diff", F.explode(map_col).alias(key, "_v")).select(*others, key, (F.col("_v") * F.col("diff")).cast("bigint").alias("diff"))


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> bool:
    """Whether df has at most so many rows; reads no more than that."""
    return df.limit(rows + 1).count() <= rows


def nonnegative(value: Column, what: str) -> Column:
    return F.when(value < 0, F.raise_error(F.lit(NOT_LEARNT.format(what)))).otherwise(value)


NOT_LEARNT = "NegativeCountError: {} below zero: these rows weren't learnt"


def merged(base: DataFrame, change: DataFrame, keys: list[str], value: str, adds_keys: bool, at_rest: bool = True) -> DataFrame:
    """base with the change added to its value; zero cells vanish, negative ones are an error, also in cells that base doesn't have.

    A base at rest in files stays where it is if the change, which can't add keys, passes the size check: it takes the change by broadcast, and the keys of the change are looked up in its key
    columns. A base that is still to be computed is computed once: a full outer join finds cells of both sides, for which only the change moves if base is already parted by the keys.
    A large change, or one that adds keys, is summed with the base after one shuffle.
    """
    net = consolidate(change, keys)
    if not adds_keys:
        net = cut(net)
        few = small(net)
        if few and at_rest:
            hit = base.join(F.broadcast(net), keys, "left")
            new = nonnegative(F.col(value) + F.coalesce("diff", F.lit(0)), value)
            left = hit.withColumn(value, new).where(F.col(value) > 0).select(*base.columns)
            met = base.select(*keys).join(F.broadcast(net.select(*keys)), keys, "left_semi").withColumn("_met", F.lit(1))  # at most as many rows as net
            known = F.when(F.col("_met").isNull(), F.raise_error(F.lit(NOT_LEARNT.format(value)))).otherwise(F.lit(0))
            unknown = net.where("diff < 0").join(met, keys, "left").withColumn(value, known.cast(base.schema[value].dataType)).where(F.col(value) > 0)
            return left.unionByName(unknown.select(*base.columns))
        if few:
            both = base.join(net.hint("shuffle_hash"), keys, "full")
            new = nonnegative(F.coalesce(value, F.lit(0)) + F.coalesce("diff", F.lit(0)), value)
            return both.withColumn(value, new.cast("bigint")).where(F.col(value) > 0).select(*base.columns)
    both = base.select(*keys, F.col(value).alias("diff")).unionByName(net.select(*keys, "diff"))
    total = both.groupBy(*keys).agg(F.sum("diff").cast("bigint").alias(value))
    return total.withColumn(value, nonnegative(F.col(value), value)).where(F.col(value) > 0).select(*base.columns)
