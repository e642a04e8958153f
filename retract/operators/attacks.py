"""What a stale model gives away about withdrawn data."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from retract.operators import cf


def _compared(stale: cf.CFModel, h_after: DataFrame) -> DataFrame:
    fresh = cf.CFModel.learn(h_after, stale.params)
    now = fresh.similarity().select("item_a", "item_b", F.col("c").alias("c_now"), F.col("s").alias("s_now"))
    a, b = (fresh.counts.select(F.col("item_id").alias(x), F.col("n").alias(n)) for x, n in (("item_a", "n_a_now"), ("item_b", "n_b_now")))
    old = stale.similarity().select("item_a", "item_b", "s")
    return old.join(now, ["item_a", "item_b"], "full").join(a, "item_a", "left").join(b, "item_b", "left").where(~F.col("s").eqNullSafe(F.col("s_now")))


def _items(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.explode(F.array("item_a", "item_b")).alias("item_id")).distinct()


def restore_literal(stale: cf.CFModel, h_after: DataFrame) -> DataFrame:
    """Items with any changed similarity. It finds all of the history, and many neighbours of it besides."""
    return _items(_compared(stale, h_after))


def restore_resolved(stale: cf.CFModel, h_after: DataFrame) -> DataFrame:
    """Items of pairs whose stale similarity is what it would be if exactly this pair had one more user. Blind to items that only the withdrawn user had, to
    histories of one item, and to pairs of similarity 1 before and after. Jaccard models of one withdrawn user."""
    a, b, c = (F.coalesce(x, F.lit(0)) for x in ("n_a_now", "n_b_now", "c_now"))
    expected = (c + 1).cast("double") / (a + b - c + 1).cast("double")
    return _items(_compared(stale, h_after).where(F.col("s") == expected))


def score_restore(found: DataFrame, truth: DataFrame, col: str = "item_id") -> DataFrame:
    """found, truth, hits, precision, recall."""
    hits = found.select(col).distinct().join(truth.select(col).distinct(), col, "left_semi")
    one = lambda df, name: df.select(col).distinct().agg(F.count(F.lit(1)).alias(name))
    n = one(found, "found").crossJoin(one(truth, "truth")).crossJoin(one(hits, "hits"))
    return n.select("found", "truth", "hits", F.round(F.try_divide("hits", "found"), 9).alias("precision"), F.round(F.try_divide("hits", "truth"), 9).alias("recall"))


def stale_neighbours(h: DataFrame, victim: int, k: int = 10, sample: int = 100, seed: str = "42") -> DataFrame:
    """user_id, rank, s, shared, sample_mean: the users whom the stale model calls most similar to the victim, how many of the victim's items each has,
    and the mean similarity to a sample of users."""
    mine = h.where(F.col("user_id") == victim).select("item_id").distinct()
    sizes = h.select("user_id", "item_id").distinct().groupBy("user_id").agg(F.count(F.lit(1)).alias("n"))
    own = mine.agg(F.count(F.lit(1)).alias("n_v"))
    common = h.where(F.col("user_id") != victim).select("user_id", "item_id").distinct().join(mine, "item_id", "left_semi").groupBy("user_id").agg(F.count(F.lit(1)).alias("shared"))
    others = sizes.where(F.col("user_id") != victim).join(common, "user_id", "left").crossJoin(own)
    shared = F.coalesce("shared", F.lit(0))
    scored = others.select("user_id", shared.alias("shared"), (shared.cast("double") / (F.col("n") + F.col("n_v") - shared).cast("double")).alias("s"))
    drawn = scored.orderBy(F.md5(F.concat(F.col("user_id").cast("string"), F.lit(f"-sample-{seed}"))), "user_id").limit(sample)
    mean = drawn.agg(F.round(F.avg("s"), 9).alias("sample_mean"))
    best = scored.orderBy(F.col("s").desc(), "user_id").limit(k).withColumn("rank", F.row_number().over(cf.W.partitionBy(F.lit(1)).orderBy(F.col("s").desc(), "user_id")))
    return best.crossJoin(mean).select("user_id", "rank", "s", "shared", "sample_mean")


def recurrence(h: DataFrame, victim: int, k: int = 10) -> DataFrame:
    """item_id, times: how many of the k stale neighbours still have each item of the victim."""
    near = stale_neighbours(h, victim, k).select("user_id")
    mine = h.where(F.col("user_id") == victim).select("item_id").distinct()
    return h.select("user_id", "item_id").distinct().join(near, "user_id", "left_semi").join(mine, "item_id", "left_semi").groupBy("item_id").agg(F.count(F.lit(1)).alias("times"))


def restore_mnb(stale: DataFrame, fresh: DataFrame, how: str = "resolved", digits: int = 9) -> DataFrame:
    """label, feature, resolved. stale and fresh are theta tables over the same vocabulary (label, feature, theta, with the unseen cells that either has).

    literal: every changed estimate, which is all of the class, since its total changed. resolved: the ratio of old to new is one constant for untouched
    features and larger for touched ones; the smallest ratio counts as that constant if two features confirm it, else the class isn't resolved.
    """
    both = stale.select("label", "feature", F.col("theta").alias("old")).join(fresh.select("label", "feature", F.col("theta").alias("new")), ["label", "feature"], "full").where(~F.col("old").eqNullSafe(F.col("new")))
    if how == "literal":
        return both.select("label", "feature", F.lit(True).alias("resolved"))
    ratio = both.withColumn("ratio", F.round(F.col("old") / F.col("new"), digits))
    low = ratio.groupBy("label").agg(F.min("ratio").alias("low"))
    least = ratio.join(low, "label").withColumn("at_low", F.col("ratio") == F.col("low"))
    known = least.groupBy("label").agg(F.sum(F.col("at_low").cast("bigint")).alias("support"))
    rows = least.join(known, "label")
    return rows.where("NOT at_low OR support < 2").select("label", "feature", (F.col("support") >= 2).alias("resolved"))


def restore_ridge_plane(w: np.ndarray, candidates: DataFrame, y: float, tol: float, ranges: dict[int, tuple[float, float]] | None = None, unit_norm: bool = False, features: str = "features") -> DataFrame:
    """Candidate rows on the plane w.x = y, within the known ranges of features and of norm 1 if so known."""
    weights = F.array(*[F.lit(float(v)) for v in w])
    dot = F.aggregate(F.zip_with(F.col(features), weights, lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
    out = candidates.where(F.abs(dot - y) <= tol)
    for k, (lo, hi) in (ranges or {}).items():
        out = out.where(F.col(features)[k].between(lo, hi))
    if unit_norm:
        norm = F.aggregate(F.zip_with(F.col(features), F.col(features), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
        out = out.where(F.abs(norm - 1) <= 1e-6)
    return out


def restore_ridge_direction(w: np.ndarray, g_after: np.ndarray, z_after: np.ndarray, lam: float) -> np.ndarray:
    """Unit vector along the withdrawn row: what the stale weights leave of the normal equations of the remaining data."""
    v = (g_after + lam * np.eye(len(w))) @ w - z_after
    n = np.linalg.norm(v)
    return v / n if n > 0 else v
