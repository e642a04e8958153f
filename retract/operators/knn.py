"""Approximate nearest neighbours that forget: random-projection hash tables, exact re-ranking, majority vote.

A removal names ids. The index entries to remove are computed from the stored vectors of these ids, not from what the request brings along, so none can stay behind; ids that aren't stored fail or are
left out, as `unknown` says, and unknown_ids() lists them. Neighbours are searched bucket by bucket: queries and vectors of a bucket meet in one matrix computation in Arrow batches and
only the k best of each query leave it, so pairs are never written out. A bucket of more than BLOCK vectors is cut into blocks, and its queries go to each. Where the buckets of all tables
have a DENSE share of all pairs or more, as with few bits, groups of queries meet groups of vectors instead, each once, and pairs without a common bucket are masked (met). Such groups are packed
and written once; that each task reads two of them is a Cartesian product of a few dozen groups, not of vectors.

Defined cases: rows with a null id or features, or a null among them, are neither stored nor queries with candidates; rows that repeat an id are vectors of their own and leave together; ties go to the smaller id.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from retract.functions.lineage import cut
from retract.operators import zset


@dataclass(frozen=True)
class LSHParams:
    tables: int = 20
    bits: int = 4  # recall@10 of at least 0.9 on the given embeddings; more bits compare less and miss more
    k: int = 10
    dims: int = 64
    seed: str = "42"
    on_empty: str = "null"  # or "exact", "global_majority"

    @staticmethod
    def for_rows(rows: int, dims: int, bucket_rows: int = 1000, tables: int = 20, **more) -> LSHParams:  # noqa: ANN003
        """As many bits as leave about bucket_rows vectors in a bucket, so that the number of comparisons grows with the rows and not with their square. Recall then
        depends on how clustered the vectors are: measure it (lsh_sweep), and add tables where it is low."""
        return LSHParams(tables=tables, bits=max(1, min(60, math.ceil(math.log2(max(2, rows) / bucket_rows)))) if rows > bucket_rows else 1, dims=dims, **more)


@lru_cache(8)
def projections(tables: int, bits: int, dims: int, seed: str) -> np.ndarray:
    """(tables * bits) x dims normal numbers from md5, by the polar form: the same on every machine and in SQL."""
    out = np.empty((tables * bits, dims))
    for t in range(tables):
        for b in range(bits):
            for d in range(dims):
                h = hashlib.md5(f"{seed}-{t}-{b}-{d}".encode()).hexdigest()
                u, v = (int(h[:8], 16) + 1) / 4294967297.0, int(h[8:16], 16) / 4294967296.0
                out[t * bits + b, d] = math.sqrt(-2 * math.log(u)) * math.cos(2 * math.pi * v)
    return out


def usable(vectors: DataFrame, key: str = "vec_id") -> DataFrame:
    return vectors.where(F.col(key).isNotNull() & F.col("features").isNotNull() & ~F.exists("features", lambda x: x.isNull()))


def keys(vectors: DataFrame, params: LSHParams) -> DataFrame:
    """vec_id, h, bucket: the packed sign bits (1 for a projection of 0 or more) in each table, one matrix product a batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        omega = projections(params.tables, params.bits, params.dims, params.seed)
        weights = 1 << np.arange(params.bits, dtype=np.int64)
        for b in batches:
            if not b.num_rows:
                continue
            x = b.column("features").flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, params.dims)
            bits = (x @ omega.T >= 0).reshape(b.num_rows, params.tables, params.bits)
            ids = np.repeat(b.column("vec_id").to_numpy(zero_copy_only=False), params.tables)
            tables = np.tile(np.arange(params.tables, dtype=np.int32), b.num_rows)
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(tables), pa.array((bits @ weights).ravel())], ["vec_id", "h", "bucket"])

    rows = vectors.select(F.col("vec_id").cast("bigint").alias("vec_id"), F.col("features").cast("array<double>").alias("features"))
    return usable(rows).mapInArrow(run, "vec_id bigint, h int, bucket bigint")


#: Vectors whose packed buckets a task sums at once.
SUMMED = 2_000_000


def bucket_sums(vectors: DataFrame, params: LSHParams, make: Callable | None = None) -> DataFrame:
    """h, bucket, entries, ids_sum, ids (distinct vec_id) of the index of these vectors. What moves, by vec_id, is a vector's buckets as bytes, not an index row for each table. make: gives the features
    of a batch, where vectors have them in another form."""
    kept = np.uint8 if params.bits <= 8 else np.uint32 if params.bits <= 32 else np.int64

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        omega = projections(params.tables, params.bits, params.dims, params.seed).T.copy()
        weights = 1 << np.arange(params.bits, dtype=np.int64)
        for b in batches:
            if make is None and b.column("features").flatten().null_count:  # rows with a null among the features aren't usable
                whole = np.ones(b.num_rows, bool)
                whole[pc.list_parent_indices(b.column("features")).to_numpy()[b.column("features").flatten().is_null().to_numpy(zero_copy_only=False)]] = False
                b = b.filter(pa.array(whole))
            if b.num_rows:
                x = make(b) if make else b.column("features").flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, params.dims)
                bits = (x @ omega >= 0).reshape(b.num_rows, params.tables, params.bits)
                codes = sum(bits[:, :, k] * weights[k] for k in range(params.bits)).astype(kept)
                at = np.arange(b.num_rows + 1, dtype=np.int32) * codes[0].nbytes
                yield pa.RecordBatch.from_arrays([b.column("vec_id"), pa.Array.from_buffers(pa.binary(), b.num_rows, [None, pa.py_buffer(at), pa.py_buffer(codes)])], ["vec_id", "codes"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = []
        for b in batches:
            held.append(b)
            if sum(x.num_rows for x in held) >= SUMMED:
                # rows are ordered by id; the last id may go on in the next batch
                all_ = pa.Table.from_batches(held).combine_chunks()
                ids = all_.column("vec_id").to_numpy()
                end = int(np.searchsorted(ids, ids[-1]))
                if end:
                    yield summed(all_.slice(0, end), kept, params.tables)
                held = all_.slice(end).combine_chunks().to_batches()
        if held:
            yield summed(pa.Table.from_batches(held), kept, params.tables)

    rows = vectors.where("vec_id IS NOT NULL").withColumn("vec_id", F.col("vec_id").cast("bigint")) if make else vectors.where("vec_id IS NOT NULL AND features IS NOT NULL").select(F.col("vec_id").cast("bigint").alias("vec_id"), F.col("features").cast("array<double>").alias("features"))
    packed = rows.mapInArrow(pack, "vec_id bigint, codes binary").repartition("vec_id").sortWithinPartitions("vec_id")
    parts = packed.mapInArrow(run, "h int, bucket bigint, entries bigint, ids_sum bigint, ids bigint")
    return parts.groupBy("h", "bucket").agg(*[F.sum(c).cast("bigint").alias(c) for c in ("entries", "ids_sum", "ids")])


def bucket_sums_without(vectors: DataFrame, rows: DataFrame, params: LSHParams, make: Callable | None = None) -> DataFrame:
    """bucket_sums() of the index after the ids that the rows name left: those of all vectors less those of the stored vectors of these ids, whose rows leave together. Unknown ids fail."""
    ids = cut(rows.select("vec_id").where("vec_id IS NOT NULL").distinct())
    ids = F.broadcast(ids) if zset.small(ids) else ids
    mine = cut(vectors.join(ids, "vec_id", "left_semi"))
    mine = mine if make else usable(mine)
    if not ids.join(mine.select("vec_id").distinct(), "vec_id", "left_anti").isEmpty():
        raise zset.NegativeCountError("vectors to remove aren't stored; see unknown_ids()")
    sums = ["entries", "ids_sum", "ids"]
    gone = bucket_sums(mine, params, make).select("h", "bucket", *[(-F.col(c)).alias(c) for c in sums])
    both = bucket_sums(vectors, params, make).unionByName(gone).groupBy("h", "bucket").agg(*[F.sum(c).cast("bigint").alias(c) for c in sums])
    return both.withColumn("entries", zset.nonnegative(F.col("entries"), "entries")).where("entries > 0")


def summed(rows: pa.Table, kept: type, tables: int) -> pa.RecordBatch:
    """The sums of rows ordered by vec_id, all rows of an id among them."""
    rows = rows.combine_chunks()
    ids, column = rows.column("vec_id").to_numpy(), rows.column("codes")
    codes = np.concatenate([np.zeros(0, kept), *(np.frombuffer(c.buffers()[2], kept, len(c) * tables, np.frombuffer(c.buffers()[1], np.int32)[c.offset]) for c in column.chunks if len(c))]).reshape(-1, tables)
    person = np.cumsum(np.r_[False, ids[1:] != ids[:-1]][: len(ids)])
    out = []
    for h in range(tables):
        own = np.ascontiguousarray(codes[:, h])
        order = np.argsort(own, kind="stable")
        own, who = own[order], person[order]
        edge = np.flatnonzero(np.r_[True, own[1:] != own[:-1]][: len(own)])
        fresh = np.r_[True, (who[1:] != who[:-1]) | (own[1:] != own[:-1])][: len(own)]
        out.append((np.full(len(edge), h, np.int32), own[edge].astype(np.int64), np.diff(np.r_[edge, len(own)]), np.add.reduceat(ids[order], edge), np.add.reduceat(fresh.astype(np.int64), edge)))
    return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out)], ["h", "bucket", "entries", "ids_sum", "ids"])


#: Vectors of a bucket that are compared at once: 2 MB of 64 numbers.
BLOCK = 4096
FOUND = "query_id bigint, vec_id bigint, dist double"


def bucket_best(batches: Iterator[pa.RecordBatch], k: int, exclude_self: bool) -> Iterator[pa.RecordBatch]:
    """Rows ordered by table, bucket and block, vectors and queries together -> the k best of each query in it."""
    key, held = None, []

    def close() -> Iterator[pa.RecordBatch]:
        ids, query, x = (np.concatenate([part[n] for part in held]) for n in range(3))
        vec_ids, vecs = ids[~query], x[~query]
        if not len(vec_ids) or not query.any():
            return
        order = np.argsort(vec_ids, kind="stable")  # ties: the smaller id stands first
        vec_ids, vecs = vec_ids[order], vecs[order]
        step = max(1, (1 << 21) // max(1, vecs.size))
        q_ids, qs = ids[query], x[query]
        for at in range(0, len(q_ids), step):
            mine = q_ids[at : at + step]
            dist = np.sqrt(((qs[at : at + step, None] - vecs[None]) ** 2).sum(-1))
            if exclude_self:
                dist[mine[:, None] == vec_ids[None]] = np.inf
            best = np.argsort(dist, axis=1, kind="stable")[:, :k]
            near = np.take_along_axis(dist, best, 1)
            real = np.isfinite(near).ravel()
            out = [np.repeat(mine, best.shape[1])[real], vec_ids[best].ravel()[real], near.ravel()[real]]
            yield pa.RecordBatch.from_arrays([pa.array(v) for v in out], ["query_id", "vec_id", "dist"])

    for b in batches:
        k3 = np.stack([b.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("h", "bucket", "block")], 1)
        edge = np.flatnonzero(np.r_[True, (k3[1:] != k3[:-1]).any(1)][: len(k3)])
        ids, query = (b.column(c).to_numpy(zero_copy_only=False) for c in ("id", "query"))
        x = b.column("features").flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1) if b.num_rows else None
        for lo, hi in zip(edge.tolist(), np.append(edge[1:], len(k3)).tolist()):
            now = tuple(k3[lo].tolist())
            if held and now != key:
                yield from close()
                held = []
            key = now
            held.append((ids[lo:hi], query[lo:hi].astype(bool), x[lo:hi]))
    if held:
        yield from close()


def distance(a: str, b: str):  # noqa: ANN201
    return F.sqrt(F.aggregate(F.zip_with(F.col(a), F.col(b), lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + v))


def nearest(found: DataFrame, k: int) -> DataFrame:
    """The k best of (query_id, vec_id, dist): equal distances go to the smaller id."""
    return found.withColumn("rank", F.row_number().over(W.partitionBy("query_id").orderBy("dist", "vec_id"))).where(F.col("rank") <= k)


def vote(near: DataFrame) -> DataFrame:
    """query_id, label, n_votes: most votes, then smaller mean distance, then smaller label."""
    votes = near.groupBy("query_id", "label").agg(F.count(F.lit(1)).alias("n_votes"), F.avg("dist").alias("far"))
    best = F.row_number().over(W.partitionBy("query_id").orderBy(F.col("n_votes").desc(), F.round("far", 9), "label"))
    return votes.withColumn("r", best).where("r = 1").select("query_id", "label", "n_votes")


@dataclass(frozen=True)
class LSHModel:
    """State: vectors (vec_id, features, label), stored once, and index (h, bucket, vec_id)."""

    vectors: DataFrame
    index: DataFrame
    params: LSHParams

    @staticmethod
    def learn(vectors: DataFrame, params: LSHParams = LSHParams()) -> LSHModel:
        rows = usable(vectors.select("vec_id", "features", "label"))
        return LSHModel(rows, keys(rows, params).select("h", "bucket", "vec_id"), params)

    def partial_fit(self, rows: DataFrame) -> LSHModel:
        rows = usable(rows.select("vec_id", "features", "label"))
        return replace(self, vectors=self.vectors.unionByName(rows), index=self.index.unionByName(keys(rows, self.params).select("h", "bucket", "vec_id")))

    def unknown_ids(self, rows: DataFrame) -> DataFrame:
        """vec_id of the rows that name no stored vector."""
        return rows.select("vec_id").distinct().join(self.vectors.select("vec_id"), "vec_id", "left_anti")

    def entries(self, ids: DataFrame) -> DataFrame:
        """h, bucket, vec_id of the index rows that the stored vectors of these ids have."""
        return keys(self.vectors.join(ids, "vec_id", "left_semi"), self.params).select("h", "bucket", "vec_id")

    def forget(self, rows: DataFrame, unknown: str = "error") -> LSHModel:
        """The model without the vectors that the rows name by vec_id; what else the rows have isn't used. unknown: an id that isn't stored is an "error" or is to "ignore"."""
        ids = rows.select("vec_id").where("vec_id IS NOT NULL").distinct()
        few = zset.small(ids, zset.BROADCAST_ROWS // self.params.tables)
        ids = F.broadcast(ids) if few else ids
        if unknown == "error" and not self.unknown_ids(ids).isEmpty():
            raise zset.NegativeCountError("vectors to remove aren't stored; see unknown_ids()")
        gone = self.entries(ids)
        gone = F.broadcast(gone) if few else gone
        return replace(self, vectors=self.vectors.join(ids, "vec_id", "left_anti"), index=self.index.join(gone, ["h", "bucket", "vec_id"], "left_anti"))

    def dense(self, queries: DataFrame) -> int:
        """The number of vectors, if groups cost less than buckets; else 0. An id that repeats among the vectors or queries goes by buckets."""
        sizes = self.index.groupBy("h", "bucket").agg(F.count(F.lit(1)).alias("n"))
        asked = keys(queries.select(F.col("query_id").alias("vec_id"), "features"), self.params).groupBy("h", "bucket").agg(F.count(F.lit(1)).alias("q"))
        entries, shared = sizes.join(asked, ["h", "bucket"], "left").agg(F.sum("n"), F.sum(F.col("n") * F.col("q"))).first()
        rows = (entries or 0) // self.params.tables
        if not shared or shared < DENSE * MANY:
            return 0
        ids = lambda df, c: df.agg(F.count(c).alias("n"), F.countDistinct(c).alias("d")).first()
        v, q = ids(self.vectors, "vec_id"), ids(queries, "query_id")
        plain = v.n == v.d == rows and q.n == q.d
        return rows if plain and rows * q.n >= MANY and shared >= DENSE * rows * q.n else 0

    def candidates(self, queries: DataFrame, exclude_self: bool = False) -> DataFrame:
        """query_id, vec_id, once each, of the vectors that share a bucket with the query. For measures: their number is that of all compared pairs."""
        if rows := self.dense(queries):
            return met(queries, self.vectors, self.params.k, exclude_self, self.params, "pairs", rows)
        q = keys(queries.select(F.col("query_id").alias("vec_id"), "features"), self.params).withColumnRenamed("vec_id", "query_id")
        found = q.join(self.index, ["h", "bucket"]).select("query_id", "vec_id").distinct()
        return found.where("query_id != vec_id") if exclude_self else found

    def neighbours(self, queries: DataFrame, exclude_self: bool = False) -> DataFrame:
        """query_id, vec_id, label, dist, rank."""
        return self.found(queries, exclude_self, False)[0]

    def found(self, queries: DataFrame, exclude_self: bool = False, count: bool = True) -> tuple[DataFrame, DataFrame | None]:
        """neighbours(), and with count query_id, n_candidates of the queries that have some."""
        if rows := self.dense(queries):
            lists = met(queries, self.vectors, self.params.k, exclude_self, self.params, "lists", rows)
            both = lists.groupBy("query_id").agg(F.sum("n").alias("n_candidates"), F.slice(F.array_sort(F.flatten(F.collect_list("near"))), 1, self.params.k).alias("near"))  # by dist, then vec_id
            both = cut(both) if count else both
            best = both.select("query_id", F.posexplode("near").alias("at", "near")).select("query_id", "near.vec_id", "near.label", "near.dist", (F.col("at") + 1).alias("rank"))
            return best, both.select("query_id", "n_candidates").where("n_candidates > 0") if count else None
        counts = self.candidates(queries, exclude_self).groupBy("query_id").agg(F.count(F.lit(1)).alias("n_candidates")) if count else None
        return self.by_buckets(queries, exclude_self), counts

    def by_buckets(self, queries: DataFrame, exclude_self: bool = False) -> DataFrame:
        sizes = self.index.groupBy("h", "bucket").agg(F.ceil(F.count(F.lit(1)) / F.lit(BLOCK)).cast("int").alias("blocks"))
        x = F.col("features").cast("array<double>").alias("features")
        stored = self.index.join(self.vectors.select("vec_id", x), "vec_id").join(sizes, ["h", "bucket"])
        stored = stored.select("h", "bucket", F.pmod(F.xxhash64("vec_id"), F.col("blocks")).cast("int").alias("block"), F.col("vec_id").cast("bigint").alias("id"), F.lit(False).alias("query"), "features")
        asked = queries.select(F.col("query_id").cast("bigint").alias("vec_id"), x)
        placed = keys(asked, self.params).join(asked, "vec_id").join(sizes, ["h", "bucket"])
        placed = placed.select("h", "bucket", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), F.col("vec_id").alias("id"), F.lit(True).alias("query"), "features")
        met = stored.unionByName(placed).repartition("h", "bucket", "block").sortWithinPartitions("h", "bucket", "block")
        k = self.params.k
        best = nearest(met.mapInArrow(lambda it: bucket_best(it, k, exclude_self), FOUND).groupBy("query_id", "vec_id").agg(F.min("dist").alias("dist")), k)
        return best.join(self.vectors.select(F.col("vec_id").cast("bigint").alias("vec_id"), "label").dropDuplicates(["vec_id"]), "vec_id").select("query_id", "vec_id", "label", "dist", "rank")

    def predict(self, queries: DataFrame, exclude_self: bool = False, count: bool = True) -> DataFrame:
        """query_id, label, n_votes, and with count n_candidates (the number of vectors compared, which takes the pairs themselves). A query without a candidate has no label, the exact one, or the majority's, as on_empty
        says."""
        near, counts = self.found(queries, exclude_self, count)
        out = queries.select("query_id").join(vote(near), "query_id", "left")
        out = out.select("query_id", "label", F.coalesce("n_votes", F.lit(0)).cast("bigint").alias("n_votes"))
        if self.params.on_empty == "global_majority":
            common = self.vectors.groupBy("label").count().orderBy(F.col("count").desc(), "label").first()
            out = out.withColumn("label", F.coalesce("label", F.lit(common["label"] if common else None)))
        if self.params.on_empty == "exact":
            empty = queries.join(out.where("n_votes = 0").select("query_id"), "query_id", "left_semi")
            exact = vote(exact_neighbours(empty, self.vectors, self.params.k, exclude_self)).select("query_id", F.col("label").alias("_label"))
            out = out.join(exact, "query_id", "left").withColumn("label", F.coalesce("label", "_label")).drop("_label")
        if count:
            out = out.join(counts, "query_id", "left").withColumn("n_candidates", F.coalesce("n_candidates", F.lit(0)))
        return out

    def state(self) -> dict[str, DataFrame]:
        return {"vectors": self.vectors, "index": self.index}


#: Share of all pairs, those of a common bucket counted once a table, from which groups cost less than buckets; pairs from which it is looked at; vectors of a group; pairs that are listed at once.
DENSE, MANY, GROUP, CELLS = 0.1, 4_000_000, 40_000, 1 << 21
#: Queries of a product, its first columns and most columns; buckets of a table up to which each has a row of bits.
ASKED, FIRST, COLUMNS, BITMAPS = 256, 1024, 4096, 256
#: Vectors and queries of a packed group, groups of queries at least, rows that are packed at once.
VECTORS, QUERIES, LEAST, PACKED = 60_000, 8192, 16, 20_000


def met_in(batches: Iterator[pa.RecordBatch], k: int, exclude_self: bool, what: str) -> Iterator[pa.RecordBatch]:
    """Rows ordered by cell of the grid, its vectors before its queries -> what: best (a row for each of the k nearest of each query with a vector of a common bucket, or of all where there are no
    buckets), lists (a row for each query: the number n of such vectors and the k nearest in their order), or pairs. Matrix products leave out what is farther than the k-th beyond their error; the
    rest is compared number by number."""
    cell, held, stored = None, [], None

    for b in batches:
        cells = b.column("cell").to_numpy(zero_copy_only=False)
        query = b.column("query").to_numpy(zero_copy_only=False).astype(bool)
        edge = np.flatnonzero(np.r_[True, (cells[1:] != cells[:-1]) | (query[1:] != query[:-1])][: len(cells)])
        for lo, hi in zip(edge.tolist(), np.append(edge[1:], len(cells)).tolist()):
            part = b.slice(lo, hi - lo)
            if cells[lo] != cell:
                cell, held, stored = cells[lo], [], None
            if not query[lo]:
                held.append(part)
                continue
            if held:
                t = pa.Table.from_batches(held).combine_chunks().sort_by("id")  # ties: the smaller id stands first
                stored, held = Group.of(*columns(t), t.column("label").combine_chunks()), []
            if stored is None:
                continue
            for at in range(0, hi - lo, ASKED):
                yield from met_block(columns(part.slice(at, ASKED)), stored, k, exclude_self, what)


def columns(t) -> tuple[np.ndarray, np.ndarray, np.ndarray]:  # noqa: ANN001
    """ids, features, buckets by table."""
    flat = lambda c: (c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c).flatten().to_numpy(zero_copy_only=False)
    codes = flat(t.column("buckets")).reshape(t.num_rows, -1)
    return t.column("id").to_numpy(), flat(t.column("features")).reshape(t.num_rows, -1), np.ascontiguousarray(codes.T)


@dataclass(frozen=True)
class Group:
    """The vectors of a group in the order of their ids."""

    ids: np.ndarray
    x: np.ndarray
    codes: np.ndarray
    labels: pa.Array
    buckets: list[tuple[np.ndarray, np.ndarray]] | None  # of each table: its buckets and, a row for each and an empty one, bits of the vectors in it; None if there are many
    sides: np.ndarray  # columns of -2 x and its square, so that a product with (q, 1) is the squared distance less the query's own square
    most: float  # the largest norm

    @staticmethod
    def of(ids: np.ndarray, x: np.ndarray, codes: np.ndarray, labels: pa.Array) -> Group:
        size = (x * x).sum(1)
        real = size[np.isfinite(size)]
        most = float(np.sqrt(real.max())) if len(real) else 0.0
        kind = np.float32 if 1e-10 < most < 1e15 else np.float64
        with np.errstate(over="ignore"):
            sides = np.empty((x.shape[1] + 1, len(x)), kind)
            np.multiply(x.T, -2, out=sides[:-1], casting="same_kind")
            sides[-1] = size
        values = [np.unique(c) for c in codes]
        few = all(len(v) <= BITMAPS for v in values)
        # rows are whole words of 64 bits
        rows = lambda c, v: bits_of(np.concatenate([v[:, None] == c[None], np.zeros((1, len(c)), bool)]))
        return Group(ids, x, codes, labels, [(v, rows(c, v)) for c, v in zip(codes, values)] if few else None, sides, most)

    def open(self, q_ids: np.ndarray, q_codes: np.ndarray, exclude_self: bool) -> np.ndarray:
        """A row of bits for each query: which vectors share a bucket with it, all where there are no tables."""
        if not len(self.codes):
            out = np.repeat(bits_of(np.ones((1, len(self.ids)), bool)), len(q_ids), 0)
        elif self.buckets is None:
            shared = np.zeros((len(q_ids), len(self.ids)), bool)
            for a, b in zip(q_codes, self.codes):
                shared |= a[:, None] == b[None]
            out = bits_of(shared)
        else:
            out = np.zeros((len(q_ids), self.buckets[0][1].shape[1]), np.uint8)
            taken = np.empty_like(out)
            for a, (values, rows) in zip(q_codes, self.buckets):
                at = np.searchsorted(values, a)
                at[values[np.minimum(at, len(values) - 1)] != a] = len(values)
                np.take(rows, at, axis=0, out=taken, mode="clip")
                out |= taken
        if exclude_self:
            lo, hi = np.searchsorted(self.ids, q_ids), np.searchsorted(self.ids, q_ids, "right")
            row = np.repeat(np.arange(len(q_ids)), hi - lo)
            own = lo[row] + np.arange(len(row)) - np.searchsorted(row, row)
            np.bitwise_and.at(out, (row, own >> 3), ~(128 >> (own & 7)).astype(np.uint8))
        return out


def bits_of(x: np.ndarray) -> np.ndarray:
    bits = np.packbits(x, axis=1)
    return np.pad(bits, ((0, 0), (0, -bits.shape[1] % 8)))


def met_block(asked: tuple, stored: Group, k: int, exclude_self: bool, what: str) -> Iterator[pa.RecordBatch]:
    (q_ids, q, q_codes), ids, x = asked, stored.ids, stored.x
    open_ = stored.open(q_ids, q_codes, exclude_self)
    if what == "pairs":
        step = max(1, CELLS // len(ids))
        for at in range(0, len(q_ids), step):
            bits = open_[at : at + step]
            n = np.bitwise_count(bits.view(np.uint64)).sum(1, dtype=np.int64)
            j = np.flatnonzero(np.unpackbits(bits, axis=1, count=len(ids)).view(bool)) - np.repeat(np.arange(len(bits)) * len(ids), n)
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(q_ids[at : at + step], n)), pa.array(ids[j])], ["query_id", "vec_id"])
        return
    n = np.bitwise_count(open_.view(np.uint64)).sum(1, dtype=np.int64)
    i, j = nearby(q, open_, stored, k)
    dist = np.sqrt(np.cumsum((q[i] - x[j]) ** 2, axis=1)[:, -1])
    order = np.lexsort((j, dist, i))
    i, j, dist = i[order], j[order], dist[order]
    best = np.arange(len(i)) - np.searchsorted(i, i) < k
    i, j, dist = i[best], j[best], dist[best]
    out = {"dist": pa.array(dist), "vec_id": pa.array(ids[j]), "label": stored.labels.take(pa.array(j))}
    if what == "best":
        yield pa.RecordBatch.from_arrays([pa.array(q_ids[i]), out["vec_id"], out["label"], out["dist"]], ["query_id", "vec_id", "label", "dist"])
        return
    near = pa.ListArray.from_arrays(pa.array(np.searchsorted(i, np.arange(len(q_ids) + 1)), pa.int32()), pa.StructArray.from_arrays([*out.values()], [*out]))
    yield pa.RecordBatch.from_arrays([pa.array(q_ids), pa.array(n), near], ["query_id", "n", "near"])


def nearby(q: np.ndarray, open_: np.ndarray, stored: Group, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Query and vector of all open pairs that may be among the k nearest of the query. Products of few digits tell them, with twice their error to spare; the k-th best so far leaves out nearly all pairs of
    later columns."""
    kind = stored.sides.dtype
    with np.errstate(over="ignore"):
        size = np.sqrt((q * q).sum(1))
        rows = np.concatenate([q, np.ones((len(q), 1))], 1).astype(kind)
    spare = (2 * np.finfo(kind).eps * (q.shape[1] + 4) * (2 * size + stored.most) * stored.most + (1e-35 if kind == np.float32 else 1e-290))[:, None]
    limit = np.full((len(q), 1), np.inf, kind)
    i, j, far = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, kind)
    lo, width = 0, FIRST
    while lo < len(stored.ids):
        hi = min(len(stored.ids), lo + width)
        with np.errstate(invalid="ignore", over="ignore"):
            now = rows @ stored.sides[:, lo:hi]
        if not lo and hi > k:
            held = np.where(np.unpackbits(open_[:, : -(-hi // 8)], axis=1, count=hi).view(bool), now, np.inf)
            limit = (np.partition(held, k - 1, axis=1)[:, k - 1 : k] + spare).astype(kind)
        at = np.flatnonzero(now <= limit)
        row, col = at // (hi - lo), at % (hi - lo) + lo
        real = (open_[row, col >> 3] >> (7 - (col & 7)).astype(np.uint8)) & 1 == 1
        at, row, col = at[real], row[real], col[real]
        i, j, far = np.concatenate([i, row]), np.concatenate([j, col]), np.concatenate([far, now.ravel()[at]])
        order = np.lexsort((far, i))
        i, j, far = i[order], j[order], far[order]
        last = np.searchsorted(i, np.arange(len(q))) + k - 1
        full = last < np.searchsorted(i, np.arange(len(q)), "right")
        limit[full] = (far[last[full]][:, None] + spare[full]).astype(kind)
        kept = far <= limit[i, 0]
        i, j, far = i[kept], j[kept], far[kept]
        lo, width = hi, min(COLUMNS, 3 * hi)
    return i, j


def packed(vectors: DataFrame, key: str, params: LSHParams, groups: int) -> DataFrame:
    """chunks of each group of the usable rows, a group alone in its partition. A chunk is an Arrow stream of id, features, buckets (one of each table) and label, where there is one. Features take four
    bytes where these hold each exactly, as they do where they were read as such; buckets take as few as they need."""
    others = [c for c in ("label",) if c in vectors.columns]
    rows = usable(vectors, key).select(F.col(key).cast("bigint").alias("id"), F.col("features").cast("array<double>").alias("features"), *others)

    def pack(held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = pa.Table.from_batches(held).combine_chunks()
        group = t.column("group").to_numpy()
        x = t.column("features").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(t.num_rows, params.dims)
        codes = (x @ projections(params.tables, params.bits, params.dims, params.seed).T >= 0).reshape(t.num_rows, params.tables, params.bits) @ (1 << np.arange(params.bits, dtype=np.int64))
        codes = codes.astype(np.uint8 if params.bits <= 8 else np.uint32 if params.bits <= 32 else np.int64)
        with np.errstate(over="ignore"):
            short = x.astype(np.float32)
        x = short if (short == x).all() else x
        lists = lambda v: pa.FixedSizeListArray.from_arrays(pa.array(v.ravel()), v.shape[1])
        t = pa.table({"id": t.column("id"), "features": lists(x), "buckets": lists(codes), **{c: t.column(c) for c in others}})
        order = np.argsort(group, kind="stable")
        edge = np.flatnonzero(np.r_[True, np.diff(group[order]) != 0])
        for lo, hi in zip(edge.tolist(), np.append(edge[1:], len(order)).tolist()):
            to = pa.BufferOutputStream()
            with pa.ipc.new_stream(to, t.schema) as stream:
                stream.write_table(t.take(pa.array(order[lo:hi])))
            yield pa.RecordBatch.from_arrays([pa.array([group[order[lo]]], pa.int32()), pa.array([to.getvalue().to_pybytes()], pa.binary())], ["group", "chunk"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = []
        for b in batches:
            held += [b] if b.num_rows else []
            if sum(x.num_rows for x in held) >= PACKED:
                yield from pack(held)
                held = []
        if held:
            yield from pack(held)

    chunks = rows.withColumn("group", F.pmod(F.xxhash64("id"), F.lit(groups)).cast("int")).mapInArrow(run, "group int, chunk binary")
    return chunks.repartitionById(groups, F.col("group")).groupBy("group").agg(F.collect_list("chunk").alias("chunks")).select("chunks")


def unpacked(chunks: pa.ListScalar) -> tuple[np.ndarray, np.ndarray, np.ndarray, pa.Array | None]:
    """ids, features, buckets by table and labels, if there are some, in the order of ids."""
    parts = [pa.ipc.open_stream(c.as_buffer()).read_all().combine_chunks() for c in chunks.values]
    ids = np.concatenate([t.column("id").to_numpy() for t in parts])
    order = np.argsort(ids, kind="stable")  # ties: the smaller id stands first
    place = np.empty(len(ids), np.int64)
    place[order] = np.arange(len(ids))
    out, at = [None, None], 0
    for t in parts:
        for k, (name, kind) in enumerate((("features", np.float64), ("buckets", None))):
            own = t.column(name).combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(t.num_rows, -1)
            if out[k] is None:
                out[k] = np.empty((len(ids), own.shape[1]), kind or own.dtype)
            out[k][place[at : at + t.num_rows]] = own
        at += t.num_rows
    labels = pa.chunked_array([c for t in parts for c in t.column("label").chunks]).combine_chunks().take(pa.array(order)) if "label" in parts[0].column_names else None
    return ids[order], out[0], np.ascontiguousarray(out[1].T), labels


def met_packed(batches: Iterator[pa.RecordBatch], k: int, exclude_self: bool, what: str) -> Iterator[pa.RecordBatch]:
    """Rows with the chunks of a group of vectors (stored) and of a group of queries (asked) -> as met_in."""
    for b in batches:
        for stored, asked in zip(b.column("stored"), b.column("asked")):
            group = Group.of(*unpacked(stored))
            ids, x, codes, _ = unpacked(asked)
            for at in range(0, len(ids), ASKED):
                yield from met_block((ids[at : at + ASKED], x[at : at + ASKED], codes[:, at : at + ASKED]), group, k, exclude_self, what)


def met(queries: DataFrame, vectors: DataFrame, k: int, exclude_self: bool, params: LSHParams | None, what: str = "best", rows: int | None = None) -> DataFrame:
    """Each group of queries meets each group of vectors. With params groups are packed, written once and read as often as there are groups of the other side (met_packed). Without, met_in works over a
    square grid of groups: a vector goes to each group of queries and a query to each group of vectors, so a row is written as often as the grid is wide."""
    rows = rows or max(1, vectors.count())
    kind = next(f.dataType for f in vectors.schema.fields if f.name == "label").simpleString()
    out = {
        "pairs": "query_id bigint, vec_id bigint", "best": f"query_id bigint, vec_id bigint, label {kind}, dist double",
        "lists": f"query_id bigint, n bigint, near array<struct<dist: double, vec_id: bigint, label: {kind}>>",
    }[what]
    if params:
        stored = packed(vectors.select("vec_id", "features", "label"), "vec_id", params, math.ceil(rows / VECTORS)).withColumnRenamed("chunks", "stored")
        asked = packed(queries.select("query_id", "features"), "query_id", params, max(LEAST, math.ceil(rows / QUERIES))).withColumnRenamed("chunks", "asked")
        return stored.hint("shuffle_replicate_nl").crossJoin(asked).mapInArrow(lambda it: met_packed(it, k, exclude_self, what), out)
    wide = max(4, math.ceil(rows / GROUP))
    shown = lambda df, key: usable(df, key).select(F.col(key).cast("bigint").alias("id"), F.col("features").cast("array<double>").alias("features"), F.array().cast("array<bigint>").alias("buckets"), "label")
    stored = shown(vectors.select("vec_id", "features", "label"), "vec_id")
    asked = shown(queries.select("query_id", "features", F.lit(None).cast(kind).alias("label")), "query_id")
    all_ = F.explode(F.sequence(F.lit(0), F.lit(wide - 1)))
    group = lambda: F.pmod(F.xxhash64("id"), F.lit(wide)).cast("int")
    place = lambda df, query: df.withColumn("mine", group()).withColumn("other", all_).select(
        (F.col("other") * wide + F.col("mine") if query else F.col("mine") * wide + F.col("other")).alias("cell"), F.lit(query).alias("query"), "id", "features", "buckets", "label")
    parts = place(stored, False).unionByName(place(asked, True)).repartition(min(wide * wide, 4096), "cell").sortWithinPartitions("cell", "query")
    return parts.mapInArrow(lambda it: met_in(it, k, exclude_self, what), out)


def exact_neighbours(queries: DataFrame, vectors: DataFrame, k: int, exclude_self: bool = False) -> DataFrame:
    """query_id, vec_id, label, dist, rank by comparing every query with every vector; the yardstick of recall."""
    return nearest(met(queries, vectors, k, exclude_self, None), k)


def restore(index: DataFrame, ids_now: DataFrame) -> DataFrame:
    """vec_id of the vectors that a stale index still has."""
    return index.select("vec_id").distinct().join(ids_now.select("vec_id"), "vec_id", "left_anti")
