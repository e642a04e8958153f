"""Near-duplicate groups by SuperMinHash signatures.

An element (a shingle of `shingle` tokens) gives every slot of the signature a rank: step j of a random permutation of the
slots gets j plus a uniform number, so one element's ranks are correlated and each value class is used once. A slot keeps its
least rank. All elements of a batch of texts take step j together; a text stops as soon as all its slots hold values
below j, since later steps can't lower them. The permutation of an element is drawn step by step (Fisher-Yates).

Pairs come from banding. In a bucket, texts are first compared with the least member by exact Jaccard similarity of their shingle sets; members that this leaves apart
are all compared with each other, in pairs of blocks of BLOCK members, so that a hot bucket is many tasks and each set moves once a block pair and not once a pair. Pairs that
reach the threshold are joined by union-find, and a group is named by its least id.

Defined cases: rows with a null id are left out; a null or token-less text has no shingle and is in a group of its own; a text shorter
than a shingle is one shingle; rows that repeat an id count as one row, that whose lower-cased text has the least hash (xxhash64), everywhere; a text of any length is hashed whole, with
about 126 bytes a shingle while its signature is made; an empty table gives an empty result. Other columns are neither read nor returned by groups().
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from retract.functions.lineage import cut
from retract.llm import arrays as A
from retract.llm import union_find

U = np.uint64
BLOCK = 1000


def shingles(values: np.ndarray, text: np.ndarray, n_texts: int, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Shingle hashes and their text numbers, ordered by text; a short text is one shingle of all its tokens."""
    starts, h = A.window_hash(values, text, width)
    first = A.first_token(text, n_texts)
    count = np.diff(np.append(first, len(text)))
    short = np.flatnonzero((count > 0) & (count < width))
    if not len(short):
        return h, text[starts]
    extra = A.segment_hash(values, first[short], first[short] + count[short])
    owner = np.r_[text[starts], short]
    order = np.argsort(owner, kind="stable")
    return np.r_[h, extra][order], owner[order]


def signatures(h: np.ndarray, owner: np.ndarray, n_texts: int, slots: int = 128) -> np.ndarray:
    """SuperMinHash signature of each text as n_texts x slots fixed-point numbers: 24 bits of fraction below the step.
    A text without elements has the largest value in all slots."""
    none = np.iinfo(np.uint32).max
    out = np.full((n_texts, slots), none, np.uint32)
    if not len(h):
        return out
    flat = out.reshape(-1)
    swapped: np.ndarray | None = None
    live = np.arange(len(h))
    for j in range(slots):
        r = A.mix(h[live] + U((j + 1) * 0x9E3779B97F4A7C15 % (1 << 64)))
        k = j + ((r >> U(40)) * U(slots - j) >> U(24)).astype(np.int64)
        rank = (np.uint32(j) << np.uint32(24)) | (r & U(0xFFFFFF)).astype(np.uint32)
        if j == 0:
            slot, first_k = k, k
        else:
            if swapped is None:
                swapped = np.tile(np.arange(slots, dtype=np.uint8 if slots <= 256 else np.uint16), (len(live), 1))
                rows = np.arange(len(live))
                swapped[rows, first_k] = 0
                swapped[:, 0] = first_k
            rows = np.arange(len(live))
            slot = swapped[rows, k].astype(np.int64)
            swapped[rows, k] = swapped[:, j]
        np.minimum.at(flat, owner[live] * slots + slot, rank)
        done = out.max(axis=1) < np.uint32(min(j + 1, 255)) << np.uint32(24)
        stay = ~done[owner[live]]
        if not stay.any():
            break
        live = live[stay]
        if swapped is not None:
            swapped = swapped[stay]
        else:
            first_k = first_k[stay]
    return out


def signature_rows(batches: Iterator[pa.RecordBatch], shingle: int, slots: int, rows: int) -> Iterator[pa.RecordBatch]:
    """id, raw, content (128-bit hash of the token string, as two numbers) and the bucket keys, one a band; no keys for a text without tokens."""
    n_bands = slots // rows
    for b in batches:
        data, offsets = A.text_bytes(b.column("text"))
        ids = b.column("id").to_numpy(zero_copy_only=False)
        for i, j in A.slices(offsets, A.SLICE_BYTES // 2):
            values, text, _, _ = A.tokens(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
            first = A.first_token(text, j - i)
            last = np.append(first[1:], len(text))
            content, second = A.segment_hash(values, first, last), A.segment_hash(A.mix(values ^ U(0x5851F42D4C957F2D)), first, last)
            h, owner = shingles(values, text, j - i, shingle)
            s = signatures(h, owner, j - i, slots)[:, : n_bands * rows].astype(U).reshape(-1, rows)
            key = np.tile(np.arange(n_bands, dtype=U), j - i) + U(1)
            for c in range(rows):
                key = A.mix(key * U(0x9FB21C651E98DF25) + s[:, c])
            key = key.reshape(j - i, n_bands)[last > first]
            ends = np.r_[0, np.cumsum((last > first) * n_bands)].astype(np.int32)
            keys = pa.ListArray.from_arrays(pa.array(ends), pa.array(A.signed(key.reshape(-1))))
            yield pa.RecordBatch.from_arrays([pa.array(ids[i:j]), b.column("raw").slice(i, j - i), pa.array(A.signed(content)), pa.array(A.signed(second)), keys], ["id", "raw", "content", "second", "keys"])


def shingle_sets(batches: Iterator[pa.RecordBatch], shingle: int) -> Iterator[pa.RecordBatch]:
    """id and the sorted distinct shingle hashes, cut to four bytes each; equal rows of one id, which the join by id brings together, once."""
    seen: set[int] = set()
    for b in batches:
        fresh = [i for i in b.column("id").to_pylist() if not (i in seen or seen.add(i))]
        if len(fresh) < b.num_rows:
            at = {i: k for k, i in enumerate(b.column("id").to_pylist())}
            b = b.take(pa.array([at[i] for i in fresh], pa.int64()))
        data, offsets = A.text_bytes(b.column("text"))
        ids = b.column("id").to_numpy(zero_copy_only=False)
        for i, j in A.slices(offsets):
            values, text, _, _ = A.tokens(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
            h, owner = shingles(values, text, j - i, shingle)
            h = (h >> U(32)).astype(np.uint32)
            edge = np.searchsorted(owner, np.arange(j - i + 1))
            sets = [np.unique(h[edge[k] : edge[k + 1]]).tobytes() for k in range(j - i)]
            yield pa.RecordBatch.from_arrays([pa.array(ids[i:j]), pa.array(sets, pa.binary())], ["id", "shingles"])


def jaccard(a: bytes, b: bytes) -> float:
    x, y = np.frombuffer(a, np.uint32), np.frombuffer(b, np.uint32)
    if not len(x) and not len(y):
        return 1.0
    both = len(np.intersect1d(x, y, assume_unique=True))
    return both / (len(x) + len(y) - both)


def verified(pairs: DataFrame, sets: DataFrame, threshold: float) -> DataFrame:
    """a, b of the pairs whose shingle sets are similar enough."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x, y = b.column("sa").to_pylist(), b.column("sb").to_pylist()
            good = pa.array([jaccard(p, q) >= threshold for p, q in zip(x, y)], pa.bool_())
            yield b.select(["a", "b"]).filter(good)

    left = sets.select(F.col("id").alias("a"), F.col("shingles").alias("sa"))
    right = sets.select(F.col("id").alias("b"), F.col("shingles").alias("sb"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "sa", "sb").mapInArrow(compare, "a bigint, b bigint")


def matches(ids: np.ndarray, roots: np.ndarray, blocks: np.ndarray, sets: list[bytes], threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of a bucket (or of two of its blocks) that have different roots, blocks that differ unless all are of one, and sets that are similar enough."""
    n, one = len(ids), len(np.unique(blocks)) == 1
    if n <= 8:
        found = [(i, j) for i in range(n) for j in range(i) if roots[i] != roots[j] and (one or blocks[i] != blocks[j]) and jaccard(sets[i], sets[j]) >= threshold]
        return ids[[i for i, _ in found]], ids[[j for _, j in found]]
    arrays = [np.frombuffer(x, np.uint32) for x in sets]
    size = np.array([len(x) for x in arrays])
    owner = np.repeat(np.arange(n), size)
    _, code, times = np.unique(np.concatenate(arrays), return_inverse=True, return_counts=True)
    shared = times[code] > 1
    owner, code = owner[shared], np.unique(code[shared], return_inverse=True)[1]
    order = np.argsort(code, kind="stable")
    owner, code = owner[order], code[order]
    both = np.zeros((n, n), np.float32)  # exact: counts stay below 2**24
    width = 4096
    for lo in range(0, int(code[-1]) + 1 if len(code) else 0, width):
        i, j = np.searchsorted(code, (lo, lo + width))
        part = np.zeros((n, width), np.float32)
        part[owner[i:j], code[i:j] - lo] = 1
        both += part @ part.T
    union = size[:, None] + size[None] - both
    good = (both >= threshold * union) & (union > 0) & (roots[:, None] != roots[None])
    if not one:
        good &= blocks[:, None] != blocks[None]
    x, y = np.nonzero(np.tril(good, -1))
    return ids[x], ids[y]


def block_matches(batches: Iterator[pa.RecordBatch], threshold: float) -> Iterator[pa.RecordBatch]:
    """Rows ordered by bucket and block pair -> a, b."""
    key, held = None, []

    def close() -> pa.RecordBatch:
        ids, roots, blocks = (np.concatenate([h[k] for h in held]) for k in range(3))
        x, y = matches(ids, roots, blocks, [v for h in held for v in h[3]], threshold)
        return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()), pa.array(y, pa.int64())], ["a", "b"])

    for b in batches:
        k = np.stack([b.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("key", "x", "y")], 1)
        edge = np.flatnonzero(np.r_[True, (k[1:] != k[:-1]).any(1)][: len(k)])
        ids, roots, blocks = (b.column(c).to_numpy(zero_copy_only=False) for c in ("id", "root", "block"))
        for lo, hi in zip(edge.tolist(), np.append(edge[1:], len(k)).tolist()):
            now = tuple(k[lo].tolist())
            if held and now != key:
                yield close()
                held = []
            key = now
            held.append((ids[lo:hi], roots[lo:hi], blocks[lo:hi], b.column("shingles").slice(lo, hi - lo).to_pylist()))
    if held:
        yield close()


def across(apart: DataFrame, sets: DataFrame, threshold: float, block: int) -> DataFrame:
    """a, b of all similar pairs of key, id, root that share a key and have different roots."""
    blocks = F.ceil(F.count(F.lit(1)).over(W.partitionBy("key")) / F.lit(block)).cast("int")
    placed = apart.withColumn("blocks", blocks).withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    pairs = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    rows = pairs.join(sets, "id").select("key", F.least("block", "other").alias("x"), F.greatest("block", "other").alias("y"), "id", "root", "block", "shingles")
    return rows.repartition("key", "x", "y").sortWithinPartitions("key", "x", "y").mapInArrow(lambda it: block_matches(it, threshold), "a bigint, b bigint")


def groups(docs: DataFrame, threshold: float = 0.5, shingle: int = 5, slots: int = 126, rows: int = 3, id_col: str = "doc_id", text_col: str = "text", block: int = BLOCK) -> DataFrame:
    """doc_id, group_id (least id of the group), group_size of every document that has an id."""
    low = F.lower(F.coalesce(F.col(text_col), F.lit("")))
    texts = A.bounded(docs).select(F.col(id_col).cast("bigint").alias("id"), low.alias("text"), F.xxhash64(low).alias("raw")).where("id IS NOT NULL")
    signed = cut(one_per_content(texts.mapInArrow(lambda it: signature_rows(it, shingle, slots, rows), "id bigint, raw bigint, content bigint, second bigint, keys array<bigint>")))
    in_bucket = W.partitionBy("key")
    members = cut(
        signed.where("id = rep").select("id", "raw", F.explode("keys").alias("key"))
        .select("key", "id", "raw", F.min("id").over(in_bucket).alias("leader"), F.max("id").over(in_bucket).alias("last"))
        .where("leader < last").drop("last")
    )
    compared = members.where("id != leader").select(F.col("leader").alias("a"), F.col("id").alias("b")).distinct()
    wanted = members.select("id", "raw").distinct()
    sets = cut(texts.join(wanted, ["id", "raw"], "left_semi").select("id", "text").mapInArrow(lambda it: shingle_sets(it, shingle), "id bigint, shingles binary"))
    stars = cut(verified(compared, sets, threshold))
    roots = union_find.groups(stars)
    # members of a bucket that the stars haven't united: each pair of them is compared too
    labelled = members.join(roots, members["id"] == roots["node"], "left").select("key", "id", F.coalesce("root", "id").alias("root"))
    apart = labelled.withColumn("low", F.min("root").over(in_bucket)).withColumn("high", F.max("root").over(in_bucket)).where("low < high").select("key", "id", "root")
    same = signed.where("id != rep").select(F.col("rep").alias("a"), F.col("id").alias("b"))
    final = union_find.groups(stars.union(across(cut(apart), sets, threshold, block)).union(same))
    ids = signed.select(F.col("id").alias("doc_id"))
    named = ids.join(final, ids["doc_id"] == final["node"], "left").select("doc_id", F.coalesce("root", "doc_id").alias("group_id"))
    return named.withColumn("group_size", F.count(F.lit(1)).over(W.partitionBy("group_id")))


def one_per_content(rows: DataFrame) -> DataFrame:
    """id, raw, rep, keys: one row an id (the least raw), with rep, the least id whose row has the same tokens in the same order."""
    one = rows.groupBy("id").agg(F.min(F.struct("raw", "content", "second", "keys")).alias("x")).select("id", "x.*")
    rep = F.min("id").over(W.partitionBy("content", "second"))
    return one.select("id", "raw", F.when(F.size("keys") > 0, rep).otherwise(F.col("id")).alias("rep"), "keys")
