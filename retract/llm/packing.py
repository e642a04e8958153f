"""Packing documents into training sequences by patterns fitted with non-negative least squares.

A document takes its tokens and one end token. A longer one is cut into whole sequences and a rest. Pieces fall into size classes of `quantum`
tokens. Patterns are all sets of up to `most` classes that fill a sequence to within `slack` classes; how often each is used is
the non-negative least-squares fit of pattern contents to the histogram of classes, rounded down. What is left over is packed best-fit from the
largest class down, on counts, not on documents. So the plan costs the same for any number of documents; the documents then
find their places by their rank within the class.

Defined cases: rows with a null id, and texts that are null or empty, have no piece; rows that repeat an id are packed each; documents of equal size are
ordered by id; an empty table gives an empty result. Only id and text are read, so other columns can't clash.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from retract.functions.lineage import cut
from retract.llm import arrays as A

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"


@lru_cache(1)
def encoder(path: str):  # noqa: ANN201
    import tiktoken

    with open(path, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return tiktoken.Encoding("byte-level", pat_str=SPLIT, mergeable_ranks=ranks, special_tokens={})


def token_counts(docs: DataFrame, path: str = VOCABULARY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n of the documents that have an id and a token."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(path).encode_ordinary
        for b in batches:
            texts = b.column("text")
            yield pa.RecordBatch.from_arrays([b.column("id"), pa.array([len(encode(texts[i].as_py())) for i in range(b.num_rows)], pa.int64())], ["id", "n"])

    return A.bounded(docs).select(F.col(id_col).cast("bigint").alias("id"), F.col(text_col).cast("string").alias("text")).where("id IS NOT NULL AND text != ''").mapInArrow(count, "id bigint, n bigint").where("n > 0")


def patterns(size: int, most: int, slack: int) -> np.ndarray:
    """One row a pattern: how many pieces of class 1..size it holds."""
    found: list[tuple[int, ...]] = []

    def extend(parts: tuple[int, ...], left: int) -> None:
        if parts and left <= slack:
            found.append(parts)
        if len(parts) < most:
            for k in range(1, min(left, parts[-1] if parts else size) + 1):
                if left - k <= slack or (most - len(parts) - 1) * k >= left - k - slack:  # else it can't be filled
                    extend((*parts, k), left - k)

    extend((), size)
    out = np.zeros((len(found), size))
    for r, parts in enumerate(found):
        for k in parts:
            out[r, k - 1] += 1
    return out


def nnls(a: np.ndarray, b: np.ndarray, rounds: int = 600) -> np.ndarray:
    """x >= 0 that minimises |a x - b|, by an active set."""
    x, active = np.zeros(a.shape[1]), np.zeros(a.shape[1], bool)
    for _ in range(rounds):
        gain = a.T @ (b - a @ x)
        gain[active] = -np.inf
        best = int(np.argmax(gain))
        if gain[best] <= 1e-10:
            break
        active[best] = True
        while True:
            at = np.flatnonzero(active)
            s = np.linalg.lstsq(a[:, at], b, rcond=None)[0]
            if s.min() > 1e-14:
                x[:] = 0
                x[at] = s
                break
            low = s <= 1e-14
            step = np.min(x[at][low] / np.maximum(x[at][low] - s[low], 1e-300))
            x[at] += step * (s - x[at])
            gone = at[(x[at] <= 1e-14) & low]
            if not len(gone):
                gone = at[low]
            x[gone] = 0
            active[gone] = False
            if not active.any():
                break
    return x


def plan(histogram: np.ndarray, most: int = 4, slack: int = 1) -> list[tuple[np.ndarray, int]]:
    """Contents by class and number of sequences for each kind of sequence; together they hold exactly the histogram."""
    size, total = len(histogram), int(histogram.sum())
    if not total:
        return []
    shapes = patterns(size, most, slack)
    times = np.floor(nnls(shapes.T, histogram / total) * total + 1e-6).astype(np.int64)
    left, kinds = histogram.astype(np.int64).copy(), []
    for r in np.argsort(-times, kind="stable"):
        used = shapes[r].astype(np.int64)
        n = min(int(times[r]), *(int(left[k] // used[k]) for k in np.flatnonzero(used)))
        if n > 0:
            left -= n * used
            kinds.append((used, n))
    opened: list[list] = []  # room, number, contents
    for k in range(size, 0, -1):
        need = int(left[k - 1])
        while need:
            room = min((o for o in opened if o[0] >= k), key=lambda o: o[0], default=None)
            if room is None:
                each = min(size // k, need)
                n = need // each
                contents = np.zeros(size, np.int64)
                contents[k - 1] = each
                opened.append([size - k * each, n, contents])
                need -= n * each
                continue
            n = min(need, room[1])
            contents = room[2].copy()
            contents[k - 1] += 1
            room[1] -= n
            if not room[1]:
                opened = [o for o in opened if o is not room]
            opened.append([room[0] - k, n, contents])
            need -= n
    return kinds + [(contents, n) for _, n, contents in opened]


def packed(docs: DataFrame, capacity: int = 2048, quantum: int = 32, most: int = 4, slack: int = 1, path: str = VOCABULARY, bucket_rows: int = 200_000, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """pack_id, slot, doc_id, piece, start_token, n_tokens of every piece; n_tokens counts the end token, which only the last piece of a document has."""
    spark, size = docs.sparkSession, capacity // quantum
    counts = cut(token_counts(docs, path, id_col, text_col))
    pieces = counts.select("id", "n", F.explode(F.sequence(F.lit(0), F.floor(F.col("n") / F.lit(capacity)))).alias("piece")).select(
        "id", F.col("piece").cast("int").alias("piece"), F.least(F.lit(capacity), F.col("n") + 1 - F.col("piece") * capacity).cast("int").alias("len")
    )
    pieces = pieces.withColumn("class", F.ceil(F.col("len") / F.lit(quantum)).cast("int"))
    rows = counts.count()
    pieces = pieces.withColumn("bucket", F.pmod(F.xxhash64("id"), F.lit(max(1, -(-rows // bucket_rows)))))
    tally = cut(pieces.groupBy("class", "bucket").agg(F.count(F.lit(1)).alias("n")))
    histogram = np.zeros(size, np.int64)
    for r in tally.groupBy("class").agg(F.sum("n").alias("n")).collect():  # at most capacity / quantum rows
        histogram[r["class"] - 1] = r["n"]
    places, pack, begun = [], 0, np.zeros(size, np.int64)
    for contents, n in plan(histogram, most, slack):
        slot = 0
        for k in np.flatnonzero(contents)[::-1]:
            each = int(contents[k])
            places.append((int(k) + 1, int(begun[k]), int(begun[k]) + n * each, pack, each, slot))
            begun[k] += n * each
            slot += each
        pack += n
    table = spark.createDataFrame(places, "class int, lo bigint, hi bigint, base bigint, each bigint, slot bigint")
    before = tally.withColumn("before", F.sum("n").over(W.partitionBy("class").orderBy("bucket").rowsBetween(W.unboundedPreceding, -1))).select("class", "bucket", F.coalesce("before", F.lit(0)).alias("before"))
    ranked = pieces.withColumn("rank", F.row_number().over(W.partitionBy("class", "bucket").orderBy("id", "piece", "len")) - 1).join(before, ["class", "bucket"])
    ranked = ranked.withColumn("rank", F.col("rank") + F.col("before"))
    at = (ranked["class"] == table["class"]) & (ranked["rank"] >= table["lo"]) & (ranked["rank"] < table["hi"])
    inside = F.col("rank") - F.col("lo")
    return ranked.join(F.broadcast(table), at).select(  # one row a kind and class, however many documents
        (F.col("base") + F.floor(inside / F.col("each"))).alias("pack_id"), (F.col("slot") + inside % F.col("each")).cast("int").alias("slot"),
        F.col("id").alias("doc_id"), "piece", (F.col("piece").cast("bigint") * capacity).alias("start_token"), F.col("len").alias("n_tokens"),
    )
