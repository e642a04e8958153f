"""The dependency graph between training records and parts of a model."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from retract.operators import cf, knn


def cf_edges(h: DataFrame) -> DataFrame:
    """src user, dst item pair."""
    return cf.pairs(h).select(F.col("user_id").cast("string").alias("src"), F.concat_ws("~", "item_a", "item_b").alias("dst"))


def lsh_edges(vectors: DataFrame, params: knn.LSHParams) -> DataFrame:
    return knn.keys(vectors, params).select(F.col("vec_id").cast("string").alias("src"), F.concat_ws("~", "h", "bucket").alias("dst"))


def mnb_edges(feats: DataFrame) -> DataFrame:
    """src example, dst class-feature cell; and the class total."""
    cells = feats.where("value > 0").select(F.col("example_id").cast("string").alias("src"), F.concat_ws("~", "label", "feature").alias("dst"))
    totals = feats.where("value > 0").select(F.col("example_id").cast("string").alias("src"), F.concat_ws("~", "label", F.lit("*total")).alias("dst"))
    return cells.union(totals).distinct()


def ridge_edges(rows: DataFrame, d: int, key: str = "row_key") -> DataFrame:
    """Every row meets all d (d + 1) / 2 cells of G and d of z: dense in the features, never in the rows."""
    cells = [f"g~{i}~{j}" for i in range(d) for j in range(i, d)] + [f"z~{i}" for i in range(d)]
    return rows.select(F.col(key).cast("string").alias("src"), F.explode(F.array(*[F.lit(c) for c in cells])).alias("dst"))


def degrees(edges: DataFrame) -> DataFrame:
    """inputs, min_degree, mean_degree, max_degree."""
    per = edges.groupBy("src").agg(F.count(F.lit(1)).alias("d"))
    return per.agg(F.count(F.lit(1)).alias("inputs"), F.min("d").alias("min_degree"), F.round(F.avg("d"), 6).alias("mean_degree"), F.max("d").alias("max_degree"))


def density(edges: DataFrame) -> DataFrame:
    """edges, inputs, parts, density = edges / (inputs * parts)."""
    n = edges.agg(F.count(F.lit(1)).alias("edges"), F.countDistinct("src").alias("inputs"), F.countDistinct("dst").alias("parts"))
    return n.withColumn("density", F.round(F.col("edges") / (F.col("inputs") * F.col("parts")), 9))


def affected(edges: DataFrame, ids: DataFrame) -> DataFrame:
    """affected, parts, share of the model that has to be computed again if the records, named by the one column of ids, go."""
    gone = ids.select(F.col(ids.columns[0]).cast("string").alias("src"))
    touched = edges.join(gone, "src", "left_semi").agg(F.countDistinct("dst").alias("affected"))
    return touched.crossJoin(edges.agg(F.countDistinct("dst").alias("parts"))).withColumn("share", F.round(F.col("affected") / F.col("parts"), 9))


def plan_forget(share: float, forget_cost: float, learn_cost: float, most: float = 0.5) -> str:
    """Whether to forget or to retrain: forgetting needs a small part of the model and fewer operations."""
    return "forget" if share <= most and forget_cost < learn_cost else "retrain"
