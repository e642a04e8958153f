"""Connected groups of a pair list, by rounds of hooking every node and its partners to the least of them.

Each partition first unites its own pairs (union-find with path halving) and passes on one pair per node; the rounds between
partitions alternate hooking of larger and of smaller partners until nothing changes. The number of rounds grows with the
logarithm of the group size. Lineage is cut after each round.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from retract.functions.lineage import cut


def united(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """a, b -> (node, least node of its group within the partition)."""
    up: dict[int, int] = {}

    def root(x: int) -> int:
        while up.setdefault(x, x) != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for batch in batches:
        for x, y in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            x, y = root(x), root(y)
            if x != y:
                up[max(x, y)] = min(x, y)
    nodes = list(up)
    for at in range(0, len(nodes), 1 << 16):
        some = nodes[at : at + (1 << 16)]
        yield pa.RecordBatch.from_arrays([pa.array(some, pa.int64()), pa.array([root(x) for x in some], pa.int64())], ["a", "b"])


def groups(pairs: DataFrame) -> DataFrame:
    """a, b -> node, root (the least node of the group) for every node of a pair with two different ends."""
    edges = cut(pairs.select("a", "b").mapInArrow(united, "a bigint, b bigint").where("a > b").distinct())
    while True:
        both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = F.least(F.col("a"), F.min("b").over(W.partitionBy("a")))
        large = both.withColumn("m", least).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        own = large.where("a > b").withColumn("m", F.min("b").over(W.partitionBy("a")))
        small = own.select("a", F.col("m").alias("b")).union(own.where("b > m").select(F.col("b").alias("a"), F.col("m").alias("b"))).distinct()
        after = cut(small)
        if after.exceptAll(edges).isEmpty() and edges.exceptAll(after).isEmpty():
            return after.select(F.col("a").alias("node"), F.col("b").alias("root"))
        edges = after
