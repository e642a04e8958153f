"""Naive Bayes that forgets: multinomial over counts, and Gaussian over moments."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from retract.functions.lineage import cut
from retract.operators import zset


@dataclass(frozen=True)
class MNBParams:
    alpha: float = 1.0
    vocabulary_size: int | None = None  # fixed at learning; None counts the features seen then
    score: str = "multinomial"  # or "printed": the logarithm of value times probability
    prior: str = "uniform"  # or "empirical"
    binarize: bool = False


@dataclass(frozen=True)
class MNBModel:
    """State: counts (label, feature, cnt) and examples (label, n). Class totals are sums of counts. alphas (feature, alpha) is the smoothing of single features of the
    vocabulary; the others have params.alpha."""

    counts: DataFrame
    examples: DataFrame
    params: MNBParams
    alphas: DataFrame | None = None
    at_rest: bool = True  # the tables are files, not plans that are still to run

    @staticmethod
    def _cells(feats: DataFrame, params: MNBParams) -> DataFrame:
        value = F.lit(1).cast("bigint") if params.binarize else F.col("value").cast("bigint")
        return feats.where("value > 0").select("example_id", "label", "feature", value.alias("value"))

    @staticmethod
    def learn(feats: DataFrame, params: MNBParams = MNBParams(), alphas: DataFrame | None = None) -> MNBModel:
        """The counts are put to rest in the shared folder, since all that is asked of a model reads them again. feats may have several rows of one example and feature, such as one a word, if they
        aren't binarised."""
        cells = MNBModel._cells(feats, params)
        counts = cut(cells.groupBy("label", "feature").agg(F.sum("value").cast("bigint").alias("cnt")))
        examples = cut(cells.groupBy("label").agg(F.countDistinct("example_id").alias("n")))
        if params.vocabulary_size is None:
            params = replace(params, vocabulary_size=counts.select("feature").distinct().count())
        return MNBModel(counts, examples, params, alphas)

    def _changed(self, feats: DataFrame, sign: int) -> MNBModel:
        cells = self._cells(feats, self.params)
        cell = cells.select("label", "feature", (F.col("value") * sign).alias("diff"))
        example = zset.delta(cells.select("label", "example_id").distinct().select("label"), sign)
        counts = zset.merged(self.counts, cell, ["label", "feature"], "cnt", sign > 0, self.at_rest)
        examples = zset.merged(self.examples, example, ["label"], "n", sign > 0, self.at_rest)
        return replace(self, counts=counts, examples=examples, at_rest=False)

    def partial_fit(self, feats: DataFrame) -> MNBModel:
        return self._changed(feats, 1)

    def forget(self, feats: DataFrame) -> MNBModel:
        """The model without these examples; touches their non-zero cells only."""
        return self._changed(feats, -1)

    def totals(self) -> DataFrame:
        return self.counts.groupBy("label").agg(F.sum("cnt").cast("bigint").alias("total"))

    def smoothing(self) -> float:
        """The sum of alpha over the vocabulary."""
        a, v = self.params.alpha, self.params.vocabulary_size
        if self.alphas is None:
            return a * v
        given = self.alphas.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum("alpha"), F.lit(0.0)).alias("s")).first()
        return given["s"] + a * (v - given["n"])

    def _with_alpha(self, cells: DataFrame) -> DataFrame:
        """cells with the alpha of their feature as _a."""
        if self.alphas is None:
            return cells.withColumn("_a", F.lit(float(self.params.alpha)))
        own = self.alphas.select("feature", F.col("alpha").cast("double").alias("_a"))
        own = F.broadcast(own) if zset.small(own) else own
        return cells.join(own, "feature", "left").withColumn("_a", F.coalesce("_a", F.lit(float(self.params.alpha))))

    def theta(self) -> DataFrame:
        """label, feature, cnt, theta of the features seen in the class; an unseen one has its alpha / (total + the sum of alpha)."""
        cells = self._with_alpha(self.counts).join(F.broadcast(self.totals()), "label")
        return cells.select("label", "feature", "cnt", ((F.col("cnt") + F.col("_a")) / (F.col("total") + F.lit(float(self.smoothing())))).alias("theta"))

    def scores(self, feats: DataFrame, digits: int = 6) -> DataFrame:
        """example_id, label, score of every class.

        Features outside the vocabulary are impossible when it is fixed, and count as unseen when it isn't. An example's score for a class is the sum over its
        non-zeros; unseen cells are put in by subtraction, so no example is crossed with all classes and features.
        """
        x = self._cells(feats, self.params).select("example_id", "feature", "value")
        printed = self.params.score != "multinomial"
        weight = F.lit(1) if printed else F.col("value")
        known = self._with_alpha(self.counts).select("label", "feature", F.log((F.col("cnt") + F.col("_a")) / F.col("_a")).alias("lift"))  # log theta - log theta of an unseen cell
        gain = x.join(known, "feature").groupBy("example_id", "label").agg(F.sum(F.col("lift") * weight).alias("gain"))
        own = F.log("_a") * weight + (F.log(F.col("value").cast("double")) if printed else F.lit(0.0))
        size = self._with_alpha(x).groupBy("example_id").agg(F.sum(weight).alias("size"), F.sum(own).alias("own"))
        unseen = self.totals().withColumn("base", -F.log(F.col("total") + F.lit(float(self.smoothing()))))
        scored = size.crossJoin(F.broadcast(unseen)).join(gain, ["example_id", "label"], "left")  # one row a class: bounded by the number of classes
        score = F.col("size") * F.col("base") + F.col("own") + F.coalesce("gain", F.lit(0.0))
        if self.params.prior == "empirical":
            n = self.examples.agg(F.sum("n")).first()[0] or 1
            scored = scored.join(F.broadcast(self.examples), "label")
            score = score + F.log(F.col("n") / F.lit(float(n)))
        return scored.select("example_id", "label", F.round(score, digits).alias("score"))

    def predict(self, feats: DataFrame, digits: int = 6) -> DataFrame:
        """example_id, label, score, margin over the second class; ties go to the smaller label."""
        w = W.partitionBy("example_id").orderBy(F.col("score").desc(), "label")
        ranked = self.scores(feats, digits).withColumn("r", F.row_number().over(w)).withColumn("margin", F.round(F.col("score") - F.lead("score").over(w), digits))
        return ranked.where("r = 1").select("example_id", "label", "score", "margin")

    def state(self) -> dict[str, DataFrame]:
        return {"counts": self.counts, "examples": self.examples}


@dataclass(frozen=True)
class GNBModel:
    """Gaussian naive Bayes. State: (label, dim, n, sum, sumsq); with integer features the sums are exact, so forgetting leaves no rounding."""

    moments: DataFrame
    var_floor: float = 1e-9

    @staticmethod
    def moments_of(rows: DataFrame, dims: list[str]) -> DataFrame:
        """rows: label and one column a dimension."""
        long = rows.select("label", F.explode(F.array(*[F.struct(F.lit(d).alias("dim"), F.col(d).alias("x")) for d in dims])).alias("e")).select("label", "e.dim", "e.x")
        return long.groupBy("label", "dim").agg(F.count("x").alias("n"), F.sum("x").alias("sum"), F.sum(F.col("x") * F.col("x")).alias("sumsq"))

    @staticmethod
    def learn(rows: DataFrame, dims: list[str], var_floor: float = 1e-9) -> GNBModel:
        return GNBModel(GNBModel.moments_of(rows, dims), var_floor)

    def _changed(self, rows: DataFrame, dims: list[str], sign: int) -> GNBModel:
        change = GNBModel.moments_of(rows, dims).select("label", "dim", *[(F.col(c) * sign).alias(c) for c in ("n", "sum", "sumsq")])
        both = self.moments.unionByName(change).groupBy("label", "dim").agg(F.sum("n").alias("n"), F.sum("sum").alias("sum"), F.sum("sumsq").alias("sumsq"))
        return replace(self, moments=both.withColumn("n", zset.nonnegative(F.col("n"), "n")).where("n > 0"))

    def partial_fit(self, rows: DataFrame, dims: list[str]) -> GNBModel:
        return self._changed(rows, dims, 1)

    def forget(self, rows: DataFrame, dims: list[str]) -> GNBModel:
        return self._changed(rows, dims, -1)

    def parameters(self) -> DataFrame:
        """label, dim, n, mean, var (population variance, not below the floor)."""
        mean = F.col("sum") / F.col("n")
        var = F.greatest(F.lit(self.var_floor), F.col("sumsq") / F.col("n") - mean * mean)
        return self.moments.select("label", "dim", "n", mean.alias("mean"), var.alias("var"))

    def predict(self, rows: DataFrame, dims: list[str], key: str = "example_id", digits: int = 6) -> DataFrame:
        """key, label, score. The parameters of all classes are literals of the plan: bounded by classes times dimensions."""
        known: dict = {}
        for r in self.parameters().collect():
            known.setdefault(r["label"], {})[r["dim"]] = (r["mean"], r["var"])
        classes = []
        for label in sorted(known):
            total = F.lit(0.0)
            for d in dims:
                mean, var = known[label][d]
                off = F.col(d) - F.lit(float(mean))
                total = total - F.lit(0.5 * math.log(2 * math.pi * var)) - off * off / F.lit(2 * var)
            classes.append(F.struct(F.round(total, digits).alias("score"), F.lit(label).alias("label")))
        best = F.array_sort(F.array(*classes), lambda x, y: F.when(x["score"] > y["score"], -1).when(x["score"] < y["score"], 1).when(x["label"] < y["label"], -1).otherwise(1))[0]
        return rows.select(key, best.alias("best")).select(key, "best.label", "best.score")


@dataclass(frozen=True)
class StableGNB:
    """Gaussian moments for real-valued features as (label, dim, n, mean, m2), m2 the sum of squared deviations. Parts are joined and taken apart by their means,
    which doesn't cancel digits as sums of squares do."""

    moments: DataFrame

    @staticmethod
    def moments_of(rows: DataFrame, features: str = "features") -> DataFrame:
        long = rows.select("label", F.posexplode(features).alias("dim", "x"))
        return long.groupBy("label", "dim").agg(F.count("x").alias("n"), F.avg("x").alias("mean"), (F.var_pop("x") * F.count("x")).alias("m2"))

    @staticmethod
    def learn(rows: DataFrame, features: str = "features") -> StableGNB:
        return StableGNB(StableGNB.moments_of(rows, features))

    def _joined(self, rows: DataFrame, features: str) -> DataFrame:
        part = self.moments_of(rows, features).select("label", "dim", F.col("n").alias("pn"), F.col("mean").alias("pm"), F.col("m2").alias("p2"))
        return self.moments.join(part, ["label", "dim"], "full").fillna(0, ["n", "pn"]).fillna(0.0, ["mean", "m2", "pm", "p2"])

    def partial_fit(self, rows: DataFrame, features: str = "features") -> StableGNB:
        n = F.col("n") + F.col("pn")
        off = F.col("pm") - F.col("mean")
        new = self._joined(rows, features).select("label", "dim", n.alias("n"), (F.col("mean") + off * F.col("pn") / n).alias("mean"), (F.col("m2") + F.col("p2") + off * off * F.col("n") * F.col("pn") / n).alias("m2"))
        return StableGNB(new)

    def forget(self, rows: DataFrame, features: str = "features") -> StableGNB:
        """The moments of what is left: its mean first, then the spread without that of the part and that between the two means."""
        rest = zset.nonnegative(F.col("n") - F.col("pn"), "n")
        left = self._joined(rows, features).withColumn("rest", rest).where("rest > 0")
        mean = (F.col("mean") * F.col("n") - F.col("pm") * F.col("pn")) / F.col("rest")
        off = F.col("pm") - mean
        m2 = F.greatest(F.lit(0.0), F.col("m2") - F.col("p2") - off * off * F.col("rest") * F.col("pn") / F.col("n"))
        return StableGNB(left.select("label", "dim", F.col("rest").alias("n"), mean.alias("mean"), m2.alias("m2")))

    def predict(self, rows: DataFrame, features: str = "features", key: str = "vec_id", var_floor: float = 1e-9, digits: int = 6) -> DataFrame:
        """key, label, score: the class of the largest sum of log densities; ties go to the smaller label. Classes times dimensions numbers are one array a class in the plan."""
        known: dict = {}
        for r in self.moments.where("n > 0").select("label", "dim", "mean", F.greatest(F.lit(var_floor), F.col("m2") / F.col("n")).alias("var")).collect():
            known.setdefault(r["label"], {})[r["dim"]] = (r["mean"], r["var"])
        classes = []
        for label in sorted(known):
            dims = [known[label][d] for d in sorted(known[label])]
            mean, var = (F.array(*[F.lit(float(v[k])) for v in dims]) for k in (0, 1))
            off = F.zip_with(F.zip_with(F.col(features), mean, lambda x, m: (x - m) * (x - m)), var, lambda q, v: q / (2 * v))
            fixed = sum(0.5 * math.log(2 * math.pi * v) for _, v in dims)
            total = -F.aggregate(off, F.lit(0.0), lambda s, v: s + v) - F.lit(fixed)
            classes.append(F.struct(F.round(total, digits).alias("score"), F.lit(label).alias("label")))
        best = F.array_sort(F.array(*classes), lambda x, y: F.when(x["score"] > y["score"], -1).when(x["score"] < y["score"], 1).when(x["label"] < y["label"], -1).otherwise(1))[0]
        return rows.select(key, best.alias("best")).select(key, "best.label", "best.score")

    def parameters(self, var_floor: float = 1e-9, digits: int = 6) -> DataFrame:
        return self.moments.select("label", "dim", "n", F.round("mean", digits).alias("mean"), F.round(F.greatest(F.lit(var_floor), F.col("m2") / F.col("n")), digits).alias("var"))
