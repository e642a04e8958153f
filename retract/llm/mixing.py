"""Mixing sources to target weights by pivotal sampling.

Every document of a source is wanted the same number of times, mostly not a whole number. The whole part is kept; the fraction is a
probability of one more copy. Pivotal sampling settles them: two documents duel, one hands its mass to the other at random until one of
them is 0 or 1, and the one with a fraction left meets another survivor. Every duel keeps both expectations and has a random number of its own, as has the last draw, so
expectations are exact; a source gets its total to within one copy. Documents of a source meet in buckets of about `bucket_rows`; the one that each bucket leaves
undecided goes up a tree, `fan` buckets a node, until one is left for the source, which a last draw settles. Random numbers are hashes of seed, level, round and
ids, so a task that runs again decides the same.

Defined cases: rows with a null id take no part and stay once; a null source is a source of its own; rows that repeat an id share its
number of copies (source: the least, size: the largest); null or negative sizes count 0; an empty table gives an empty result; a source whose target is 0
or missing gets no copy; a source of size 0 keeps its documents once; ties don't
matter, since duels follow a hash of the id and then the id; texts aren't read by copies(), so their length doesn't matter. Helper columns are made in narrow tables, so names can't clash.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from retract.functions.lineage import cut
from retract.llm import arrays as A

EPS = 1e-9
STATE = "id bigint, source string, bucket bigint, rest double"


def factors(docs: DataFrame, power: float, targets: DataFrame | None = None) -> DataFrame:
    """source, size, n, copies: how often each document of the source is wanted. Targets are shares of the total size (source, weight);
    without them the share of a source is its size to `power`. The scale is the least at which no wanted source loses documents."""
    sizes = docs.groupBy("source").agg(F.sum("size").cast("double").alias("size"), F.count(F.lit(1)).alias("n"))
    if targets is None:
        sizes = sizes.withColumn("weight", F.when(F.col("size") > 0, F.pow("size", F.lit(power))).otherwise(0.0))
    else:
        wanted = targets.select(F.coalesce("source", F.lit("")).alias("source"), F.greatest(F.coalesce(F.col("weight").cast("double"), F.lit(0.0)), F.lit(0.0)).alias("weight"))
        sizes = sizes.join(wanted, "source", "left").fillna(0.0, ["weight"])
    scale = sizes.where("weight > 0 AND size > 0").agg(F.max(F.col("size") / F.col("weight")).alias("scale"))
    copies = F.when(F.col("size") <= 0, 1.0).otherwise(F.coalesce(F.col("scale") * F.col("weight") / F.col("size"), F.lit(0.0)))
    return sizes.crossJoin(scale).select("source", "size", "n", copies.alias("copies"))


def draws(salt: int, *parts: np.ndarray) -> np.ndarray:
    """Uniform numbers in [0, 1), one for each row of the parts; another salt gives independent ones."""
    h = np.full(len(parts[0]), salt % (1 << 64), np.uint64)
    for x in parts:
        h = A.mix(h * A.U(0x9E3779B97F4A7C15) + x.astype(np.int64).view(np.uint64))
    return (h >> A.U(11)).astype(float) * 2.0**-53


def settle(ids: np.ndarray, rest: np.ndarray, salt: int, final: bool) -> np.ndarray:
    """The fractions of one bucket after its duels. All neighbours duel at once and survivors meet in the next round, so the number of rounds is the
    logarithm of the rows. Every duel, and the last draw, has random numbers of its own."""
    rest = np.where(rest <= EPS, 0.0, np.where(rest >= 1 - EPS, 1.0, rest))
    live = np.flatnonzero((rest > 0) & (rest < 1))
    turn = 0
    while len(live) > 1:
        a, b = live[: len(live) // 2 * 2 : 2], live[1::2]
        p, q = rest[a], rest[b]
        u, both = draws(salt + 2 * turn, ids[a], ids[b]), p + q
        empty = both <= 1  # the mass goes to one of them and the other gets none; else one is filled up and the other keeps what is left
        first = np.where(empty, u * both < p, u * (2 - both) < 1 - q)
        won, lost = np.where(empty, both, 1.0), np.where(empty, 0.0, both - 1)
        rest[a], rest[b] = np.where(first, won, lost), np.where(first, lost, won)
        rest[a], rest[b] = (np.where(x <= EPS, 0.0, np.where(x >= 1 - EPS, 1.0, x)) for x in (rest[a], rest[b]))
        live = live[(rest[live] > 0) & (rest[live] < 1)]
        turn += 1
    if final and len(live):
        rest[live] = draws(salt + 2 * turn + 1, ids[live], ids[live]) < rest[live]
    return rest


def duels(batches: Iterator[pa.RecordBatch], seed: int, final: bool) -> Iterator[pa.RecordBatch]:
    """Rows ordered by source and bucket -> id, source, bucket, rest: 1 or 0 where settled, a fraction where left over. A bucket, of about `bucket_rows` rows, is held at once."""
    key, held = None, []
    salt = seed * 0x632BE59BD9B4E019 + 0x2545F4914F6CDD1D

    def close() -> pa.RecordBatch:
        ids, rest = (np.concatenate(x) for x in zip(*held))
        source = pa.array([key[0]], pa.string()).take(pa.array(np.zeros(len(ids), np.int32)))
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), source, pa.array(np.full(len(ids), key[1])), pa.array(settle(ids, rest, salt, final))], ["id", "source", "bucket", "rest"])

    for b in batches:
        ids, bucket, rest = (b.column(c).to_numpy(zero_copy_only=False) for c in ("id", "bucket", "rest"))
        code = b.column("source").dictionary_encode().indices.to_numpy(zero_copy_only=False)
        edge = np.flatnonzero(np.r_[True, (code[1:] != code[:-1]) | (bucket[1:] != bucket[:-1])][: len(ids)])
        for lo, hi in zip(edge.tolist(), np.append(edge[1:], len(ids)).tolist()):
            now = (b.column("source")[lo].as_py(), int(bucket[lo]))
            if held and now != key:
                yield close()
                held = []
            key = now
            held.append((ids[lo:hi], rest[lo:hi]))
    if held:
        yield close()


def level(rows: DataFrame, seed: int, final: bool) -> DataFrame:
    ordered = rows.repartition("source", "bucket").sortWithinPartitions("source", "bucket", F.xxhash64("id"), "id")
    return cut(ordered.mapInArrow(lambda it: duels(it, seed, final), STATE))


def copies(docs: DataFrame, power: float = 0.8, targets: DataFrame | None = None, seed: int = 42, bucket_rows: int = 50_000, fan: int = 1024, id_col: str = "doc_id", source_col: str = "source", size: Column | str = "n_chars") -> DataFrame:
    """doc_id, source, wanted (the fraction), copies (the whole number) of every document that has an id."""
    size = F.col(size) if isinstance(size, str) else size
    narrow = (
        docs.select(F.col(id_col).cast("bigint").alias("id"), F.coalesce(F.col(source_col).cast("string"), F.lit("")).alias("source"), F.greatest(F.coalesce(size.cast("double"), F.lit(0.0)), F.lit(0.0)).alias("size"))
        .where("id IS NOT NULL").groupBy("id").agg(F.min("source").alias("source"), F.max("size").alias("size"))
    )
    wanted = cut(factors(narrow, power, targets))
    largest = wanted.agg(F.max("n")).first()[0] or 0
    per = wanted.select("source", "copies", F.ceil(F.col("n") / F.lit(bucket_rows)).alias("buckets"))
    rows = narrow.join(per, "source").select("id", "source", F.pmod(F.xxhash64("id", F.lit(seed)), F.col("buckets")).alias("bucket"), (F.col("copies") - F.floor("copies")).alias("rest"))
    depth, width = 0, -(-largest // bucket_rows)
    settled = None
    while True:
        final = width <= 1
        done = level(rows, seed + depth, final)
        whole = done.where(f"rest <= {EPS} OR rest >= {1 - EPS}").select("id", F.round("rest").alias("extra"))
        settled = whole if settled is None else settled.union(whole)
        if final:
            break
        rows = done.where(f"rest > {EPS} AND rest < {1 - EPS}").withColumn("bucket", F.floor(F.col("bucket") / F.lit(fan)))
        depth, width = depth + 1, -(-width // fan)
    return narrow.join(wanted.select("source", F.col("copies").alias("wanted")), "source").join(settled, "id").select(F.col("id").alias("doc_id"), "source", "wanted", (F.floor("wanted") + F.col("extra")).cast("int").alias("copies"))


def mixed(docs: DataFrame, id_col: str = "doc_id", **how) -> DataFrame:  # noqa: ANN003
    """docs with each row as often as copies() says; the text moves once, to meet the number."""
    n = copies(docs, id_col=id_col, **how).select(F.col("doc_id").alias("_mix_id"), F.col("copies").alias("_mix_n"))
    joined = docs.join(n, docs[id_col] == n["_mix_id"], "left")
    row = F.struct(*[docs[c] for c in docs.columns]).alias("row")
    return joined.select(row, F.explode(F.array_repeat(F.lit(0), F.coalesce(n["_mix_n"], F.lit(1))))).select("row.*")
