"""Models kept as files, which people leave by request.

Each model has a folder of versioned state (state.py). Learning writes the state once. A request, known by its id, brings the rows of the people who come or leave; its signed change is written beside the
state, checked against the cells it touches, and published. Training data is read by learn() only. compact() folds the changes in and deletes what tells of them.

All of a request's parts are checked before the first is published. A request that names what isn't there fails and changes nothing.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable
from dataclasses import asdict

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from retract.operators import cf, knn, nb, zset
from retract.operators.ridge import RidgeModel
from retract.operators.state import Manifests, StateStore


class Stored:
    """A model of several state stores."""

    def __init__(self, spark: SparkSession, path: str, stores: dict[str, StateStore]):
        self.spark, self.path, self.stores = spark, path.rstrip("/"), stores

    def apply(self, request: str, changes: dict[str, DataFrame]) -> None:
        staged: dict[str, dict | None] = {}
        try:
            for name, change in changes.items():
                staged[name] = self.stores[name].stage(request, change)
        except zset.NegativeCountError:
            for name, segment in staged.items():
                self.stores[name].discard(segment)
            raise
        for name, segment in staged.items():
            self.stores[name].publish(request, segment)

    def write(self, tables: dict[str, DataFrame]) -> None:
        for name, df in tables.items():
            self.stores[name].write_base(df)

    def compact(self, purge: bool = True) -> None:
        for store in self.stores.values():
            store.compact(purge)


class StoredCF(Stored):
    def __init__(self, spark: SparkSession, path: str, params: cf.CFParams = cf.CFParams(), buckets: int = 64):
        if params.kind == "llr":
            raise ValueError("the likelihood ratio needs the number of users, which isn't kept")
        self.params = params
        pairs = StateStore(spark, f"{path}/pairs", ["item_a", "item_b"], "c", buckets)
        super().__init__(spark, path, {"pairs": pairs, "items": StateStore(spark, f"{path}/items", ["item_id"], "n", buckets)})

    def learn(self, h: DataFrame) -> None:
        h = cf.prepare(h, self.params)
        self.write({"pairs": cf.cooccurrences(h), "items": cf.item_counts(h)})

    def _changed(self, request: str, rows: DataFrame, sign: int) -> None:
        h = cf.prepare(rows, self.params)
        self.apply(request, {"pairs": zset.delta(cf.pairs(h).select("item_a", "item_b"), sign), "items": zset.delta(h.select("item_id"), sign)})

    def partial_fit(self, request: str, rows: DataFrame) -> None:
        self._changed(request, rows, 1)

    def forget(self, request: str, rows: DataFrame) -> None:
        """rows: all interactions of the users who leave."""
        self._changed(request, rows, -1)

    def model(self) -> cf.CFModel:
        return cf.CFModel(self.stores["pairs"].read(), self.stores["items"].read(), self.params, None, False)


class StoredMNB(Stored):
    def __init__(self, spark: SparkSession, path: str, params: nb.MNBParams = nb.MNBParams(), buckets: int = 64):
        self.params, self.size = params, Manifests(f"{path}/vocabulary")
        counts = StateStore(spark, f"{path}/counts", ["label", "feature"], "cnt", buckets, ["feature"])
        super().__init__(spark, path, {"counts": counts, "examples": StateStore(spark, f"{path}/examples", ["label"], "n", 1)})

    def learn(self, feats: DataFrame) -> None:
        model = nb.MNBModel.learn(feats, self.params)
        self.write(model.state())
        self.size._publish({**self.size.manifest(), "vocabulary_size": model.params.vocabulary_size})

    def _changed(self, request: str, feats: DataFrame, sign: int) -> None:
        cells = nb.MNBModel._cells(feats, self.params)
        example = zset.delta(cells.select("label", "example_id").distinct().select("label"), sign)
        self.apply(request, {"counts": cells.select("label", "feature", (F.col("value") * sign).alias("diff")), "examples": example})

    def partial_fit(self, request: str, feats: DataFrame) -> None:
        self._changed(request, feats, 1)

    def forget(self, request: str, feats: DataFrame) -> None:
        """feats: all features of the examples that leave."""
        self._changed(request, feats, -1)

    def model(self) -> nb.MNBModel:
        params = nb.MNBParams(**asdict(self.params) | {"vocabulary_size": self.size.manifest()["vocabulary_size"]})
        return nb.MNBModel(self.stores["counts"].read(), self.stores["examples"].read(), params, None, False)


class StoredLSH(Stored):
    def __init__(self, spark: SparkSession, path: str, params: knn.LSHParams = knn.LSHParams(), buckets: int = 64):
        self.params = params
        vectors = StateStore(spark, f"{path}/vectors", ["vec_id", "features", "label"], "n", buckets)
        index = StateStore(spark, f"{path}/index", ["h", "bucket", "vec_id"], "n", buckets, ["h", "bucket"])
        super().__init__(spark, path, {"vectors": vectors, "index": index})

    def _counted(self, rows: DataFrame) -> dict[str, DataFrame]:
        model = knn.LSHModel.learn(rows, self.params)
        n = lambda df: df.groupBy(*df.columns).agg(F.count(F.lit(1)).alias("n"))
        vectors = model.vectors.select(F.col("vec_id").cast("bigint").alias("vec_id"), F.col("features").cast("array<double>").alias("features"), "label")
        return {"vectors": n(vectors), "index": n(model.index)}

    def learn(self, vectors: DataFrame) -> None:
        self.write(self._counted(vectors))

    def _changed(self, request: str, rows: DataFrame, sign: int) -> None:
        self.apply(request, {k: df.select(*self.stores[k].keys, (F.col("n") * sign).alias("diff")) for k, df in self._counted(rows).items()})

    def partial_fit(self, request: str, rows: DataFrame) -> None:
        self._changed(request, rows, 1)

    def forget(self, request: str, rows: DataFrame) -> None:
        """rows: the vec_id of those who leave; their index entries come from the stored vectors, whatever else the rows have. An unknown id fails."""
        ids = rows.select(F.col("vec_id").cast("bigint").alias("vec_id")).where("vec_id IS NOT NULL").distinct()
        known = self.stores["vectors"].read_cells(ids)
        if request not in self.stores["vectors"].manifest()["requests"] and not ids.join(known.select("vec_id"), "vec_id", "left_anti").isEmpty():
            raise zset.NegativeCountError(f"request {request}: vectors that aren't stored")
        self._changed(request, known.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("n")))).select("vec_id", "features", "label"), -1)

    def model(self) -> knn.LSHModel:
        each = lambda name, cols: self.stores[name].read().withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("n")))).select(*cols)
        return knn.LSHModel(each("vectors", ["vec_id", "features", "label"]), each("index", ["h", "bucket", "vec_id"]), self.params)


class StoredRidge(Manifests):
    """The factor, and what repairs it, as one row a version; older versions are deleted, since they have the withdrawn rows in them."""

    def __init__(self, spark: SparkSession, path: str, lam: float = 1.0):
        super().__init__(path)
        self.spark, self.lam = spark, lam

    def _saved(self, m: dict, model: RidgeModel, request: str | None) -> dict:
        name = f"factor-{uuid.uuid4().hex}"
        model.state(self.spark).coalesce(1).write.parquet(f"{self.path}/{name}")
        return {**m, "state": name, "requests": [*m["requests"], *([request] if request else [])]}

    def learn(self, rows: DataFrame, features: str = "features", target: str = "y") -> None:
        model = RidgeModel.learn(rows, self.lam, features, target)
        self._retried(lambda m: self._saved(m, model, None))

    def _changed(self, request: str, change: Callable[[RidgeModel], RidgeModel]) -> None:
        self._retried(lambda m: m if request in m["requests"] else self._saved(m, change(self._load(m)), request))

    def partial_fit(self, request: str, rows: DataFrame, strategy: str = "auto") -> None:
        self._changed(request, lambda model: model.partial_fit(rows, strategy=strategy))

    def forget(self, request: str, rows: DataFrame, strategy: str = "rank1") -> None:
        """rows: features and y of those who leave; by default each is a rank-one update of the factor."""
        self._changed(request, lambda model: model.forget(rows, strategy=strategy))

    def _load(self, m: dict) -> RidgeModel:
        return RidgeModel.from_state(self.spark.read.parquet(f"{self.path}/{m['state']}"))

    def model(self) -> RidgeModel:
        return self._load(self.manifest())

    def compact(self, purge: bool = True) -> None:
        m = self.manifest()
        keep = {f"manifest-{m['version']:08d}.json", m["state"]}
        from pyarrow import fs

        for i in self.fs.get_file_info(fs.FileSelector(self.root)) if purge else []:
            if i.base_name not in keep:
                self.fs.delete_dir(i.path) if i.type == fs.FileType.Directory else self.fs.delete_file(i.path)


def space(stored: Stored | StoredRidge) -> dict[str, int]:
    """Bytes on disk of each part of a stored model."""
    from pyarrow import fs

    parts = stored.stores.items() if isinstance(stored, Stored) else [("factor", stored)]
    return {name: sum(i.size for i in s.fs.get_file_info(fs.FileSelector(s.root, recursive=True)) if i.type == fs.FileType.File and i.base_name.endswith(".parquet")) for name, s in parts}
