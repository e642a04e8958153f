"""Versioned model state as signed segments.

A state is a folder: segments of Parquet files by key bucket, and numbered manifests that name, for each bucket, its base segment, and the
signed deltas since. A manifest is published under a number that no other has, else the writer reads the newer one and tries again, so readers see the version before or after and no
request is lost. Reading sums base and deltas. Compaction rewrites
the buckets that deltas touch and only those; with purge it then deletes what no longer counts, older manifests included, since removals and old
versions tell what was withdrawn. A request is known by its id, and a second time does nothing.
"""

from __future__ import annotations

import json
import os
import time
import uuid
from collections.abc import Callable

import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from retract.operators import zset


class PublishedMeanwhileError(RuntimeError):
    """Another writer has published a version with this number."""


class Manifests:
    """Numbered JSON files in a folder."""

    EMPTY: dict = {"version": 0, "time": 0.0, "requests": []}
    TRIES = 20

    def __init__(self, path: str):
        self.path = path.rstrip("/")
        remote = "://" in path or path.startswith("file:")
        self.fs, self.root = pafs.FileSystem.from_uri(self.path) if remote else (pafs.LocalFileSystem(), self.path)

    def versions(self) -> list[int]:
        if self.fs.get_file_info(self.root).type != pafs.FileType.Directory:
            return []
        names = [i.base_name for i in self.fs.get_file_info(pafs.FileSelector(self.root))]
        return sorted(int(n[9:-5]) for n in names if n.startswith("manifest-") and n.endswith(".json"))

    def manifest(self, version: int | None = None) -> dict:
        known = self.versions()
        if not known:
            return dict(self.EMPTY)
        with self.fs.open_input_stream(f"{self.root}/manifest-{version or known[-1]:08d}.json") as f:
            return json.loads(f.read())

    def as_of(self, when: float) -> int | None:
        """Latest version published at or before a time."""
        return max((v for v in self.versions() if self.manifest(v)["time"] <= when), default=None)

    def _publish(self, m: dict) -> dict:
        """m as the version after its own. A local file is linked, which fails if the name is taken; elsewhere it is looked up before the rename, which HDFS refuses in the same case."""
        m = m | {"version": m["version"] + 1, "time": time.time()}
        draft, target = f"{self.root}/.draft-{uuid.uuid4().hex}", f"{self.root}/manifest-{m['version']:08d}.json"
        self.fs.create_dir(self.root, recursive=True)
        with self.fs.open_output_stream(draft) as f:
            f.write(json.dumps(m).encode())
        if isinstance(self.fs, pafs.LocalFileSystem):
            try:
                os.link(draft, target)
            except FileExistsError:
                raise PublishedMeanwhileError(target) from None
            finally:
                self.fs.delete_file(draft)
        else:
            if self.fs.get_file_info(target).type != pafs.FileType.NotFound:
                self.fs.delete_file(draft)
                raise PublishedMeanwhileError(target)
            self.fs.move(draft, target)
        return m

    def _retried(self, step: Callable[[dict], dict]) -> dict:
        """step makes the next manifest from the latest; if another writer was first, it is made again from theirs."""
        for _ in range(self.TRIES):
            m = self.manifest()
            new = step(m)
            if new is m:
                return m
            try:
                return self._publish(new)
            except PublishedMeanwhileError:
                continue
        raise PublishedMeanwhileError(f"{self.TRIES} times in a row")


class StateStore(Manifests):
    EMPTY: dict = {"version": 0, "time": 0.0, "base": {}, "deltas": [], "requests": []}

    def __init__(self, spark: SparkSession, path: str, keys: list[str], value: str, buckets: int = 64, bucket_by: list[str] | None = None):
        super().__init__(path)
        self.spark, self.keys, self.value, self.buckets, self.bucket_by = spark, keys, value, buckets, bucket_by or keys[:1]

    # segments
    def _bucket(self):  # noqa: ANN202
        return F.pmod(F.xxhash64(*self.bucket_by), F.lit(self.buckets)).cast("int")

    def _write(self, df: DataFrame, kind: str) -> tuple[str, list[int]]:
        name = f"{kind}-{uuid.uuid4().hex}"
        df.withColumn("slot", self._bucket()).repartition("slot").write.partitionBy("slot").parquet(f"{self.path}/{name}")
        found = [i.base_name for i in self.fs.get_file_info(pafs.FileSelector(f"{self.root}/{name}"))]
        return name, sorted(int(n[5:]) for n in found if n.startswith("slot="))

    def write_base(self, df: DataFrame) -> dict:
        self.schema = df.select(*self.keys, self.value).schema
        name, buckets = self._write(df.select(*self.keys, self.value), "base")
        return self._publish({**self.manifest(), "base": {str(b): name for b in buckets}, "deltas": [], "schema": self.schema.json()})

    def append_delta(self, request: str, change: DataFrame) -> dict:
        """change: keys and diff. Removing more than there is fails before anything is published."""
        return self.publish(request, self.stage(request, change))

    def stage(self, request: str, change: DataFrame) -> dict | None:
        """The change as a segment that no manifest names yet; None if the request is known."""
        if request in self.manifest()["requests"]:
            return None
        name, buckets = self._write(zset.consolidate(change, self.keys), "delta")
        segment = {"segment": name, "buckets": buckets}
        m = self.manifest()
        segment["checked"] = m["version"]
        try:
            self._check(m, request, segment)
        except zset.NegativeCountError:
            self.discard(segment)
            raise
        return segment

    def publish(self, request: str, segment: dict | None) -> dict:
        if segment is None:
            return self.manifest()
        def step(m: dict) -> dict:
            if request in m["requests"]:
                return m
            if m["version"] != segment["checked"]:
                self._check(m, request, segment)
            return {**m, "deltas": [*m["deltas"], segment], "requests": [*m["requests"], request]}

        return self._retried(step)

    def discard(self, segment: dict | None) -> None:
        if segment is not None:
            self.fs.delete_dir(f"{self.root}/{segment['segment']}")

    def _check(self, m: dict, request: str, segment: dict) -> None:
        """Only cells of the change can become negative, so only they are summed."""
        if not segment["buckets"]:
            return
        new = {**m, "deltas": [*m["deltas"], segment]}
        change = self.spark.read.parquet(*[f"{self.path}/{segment['segment']}/slot={b}" for b in segment["buckets"]]).select(*self.keys)
        change = F.broadcast(change) if zset.small(change) else change
        if not self._read(new, segment["buckets"], change).where(F.col(self.value) < 0).isEmpty():
            raise zset.NegativeCountError(f"request {request}: these rows weren't learnt")

    def _read(self, m: dict, only: list[int] | None = None, cells: DataFrame | None = None) -> DataFrame:
        """The sum of base and deltas, in some buckets, or of some cells."""
        schema = StructType.fromJson(json.loads(m["schema"]))
        base = [f"{self.path}/{s}/slot={b}" for b, s in m["base"].items() if only is None or int(b) in only]
        deltas = [f"{self.path}/{d['segment']}/slot={b}" for d in m["deltas"] for b in d["buckets"] if only is None or b in only]
        rows = self.spark.read.schema(schema).parquet(*base) if base else self.spark.createDataFrame([], schema)
        some = (lambda df: df.join(cells, self.keys, "left_semi")) if cells is not None else (lambda df: df)
        if not deltas:
            return some(rows)
        change = self.spark.read.parquet(*deltas).select(*self.keys, "diff")
        both = some(rows).select(*self.keys, F.col(self.value).alias("diff")).unionByName(some(change))
        return both.groupBy(*self.keys).agg(F.sum("diff").cast("bigint").alias(self.value))

    def buckets_of(self, keys: DataFrame) -> list[int]:
        """Buckets that hold cells with these values of the bucketing columns; at most `buckets` numbers."""
        return sorted(r[0] for r in keys.select(self._bucket()).distinct().collect())

    def read_cells(self, keys: DataFrame) -> DataFrame:
        """The cells with these values of the bucketing columns, from their buckets only."""
        m = self.manifest()
        few = keys.select(*self.bucket_by).distinct()
        rows = self._read(m, self.buckets_of(few)).where(F.col(self.value) != 0)
        return rows.join(F.broadcast(few) if zset.small(few) else few, self.bucket_by, "left_semi")

    def read(self, version: int | None = None) -> DataFrame:
        return self._read(self.manifest(version)).where(F.col(self.value) != 0)

    def compact(self, purge: bool = True) -> dict:
        """New base segments for the touched buckets; then, with purge, nothing else of the past stays."""
        def step(m: dict) -> dict:
            touched = sorted({b for d in m["deltas"] for b in d["buckets"]})
            if not touched:
                return m
            name, written = self._write(self._read(m, touched).where(F.col(self.value) > 0), "base")
            base = {b: s for b, s in m["base"].items() if int(b) not in touched} | {str(b): name for b in written}
            return {**m, "base": base, "deltas": []}

        m = self._retried(step)
        if purge:
            self._purge(m)
        return m

    def _purge(self, m: dict) -> None:
        live = {(s, int(b)) for b, s in m["base"].items()}
        for i in self.fs.get_file_info(pafs.FileSelector(self.root)):
            if i.base_name.startswith("manifest-") and i.base_name != f"manifest-{m['version']:08d}.json":
                self.fs.delete_file(i.path)
            elif i.base_name.startswith(("base-", "delta-")):
                buckets = [x for x in self.fs.get_file_info(pafs.FileSelector(i.path)) if x.base_name.startswith("slot=")]
                keep = [x for x in buckets if (i.base_name, int(x.base_name[5:])) in live]
                if not keep:
                    self.fs.delete_dir(i.path)
                for x in buckets if keep else []:
                    if x not in keep:
                        self.fs.delete_dir(x.path)
