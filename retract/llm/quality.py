"""Quality rules: logistic regression on hashed word and character n-grams, calibrated, scored in Arrow batches.

Features of a text are the shares of its n-grams (among them `PRIOR` without weight) in 2**`BITS` hash buckets: byte n-grams of 3 and 4, words and word pairs between white
space, and a mark for a word that repeats the one before. The model is fitted on a bounded sample of labelled
rows (`max_rows`, by hash of the id, as documented below); a quarter of the sample, weighted back to the class shares of all labels, sets the
two parameters of the calibration. Scoring reads every text whole.

Defined cases: a text that is null or has no word gets quality 0.0 and is rejected; rows with a null id are scored and returned; repeated rows
get the same score each; labels that are null are left out; labels that repeat an id count once each; without rows of both classes
there is nothing to learn, so every text with a word gets the share of good labels (1.0 without labels). Only id and text are read, so other columns can't
clash.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from retract.llm import arrays as A

BITS = 18
SCALE = 60.0
PRIOR = 30  # n-grams without weight that every text has besides its own, so that a few words are weak evidence
U = np.uint64


@dataclass(frozen=True)
class Model:
    weights: np.ndarray
    bias: float
    slope: float
    shift: float
    constant: float | None = None

    def probability(self, raw: np.ndarray) -> np.ndarray:
        if self.constant is not None:
            return np.full(len(raw), self.constant)
        return 1 / (1 + np.exp(-np.clip(self.slope * (raw * SCALE + self.bias) + self.shift, -60, 60)))


def buckets(data: np.ndarray, offsets: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each kind of n-gram, the bucket of every n-gram of the batch in order, and n+1 positions that part the texts."""
    n = len(data)
    wide = data.astype(np.uint32)
    for order, salt in ((3, 0x9E3779B1), (4, 0x85EBCA6B)):
        m = max(0, n - order + 1)
        gram = wide[:m].copy()
        for k in range(1, order):
            gram |= wide[k : k + m] << np.uint32(8 * k)
        gram ^= gram >> np.uint32(15)
        gram *= np.uint32(salt)
        gram ^= gram >> np.uint32(13)
        gram *= np.uint32(0xC2B2AE35)
        inside = np.ones(m, bool)
        for e in range(1, order):  # n-grams that run over the end of a text
            over = offsets[1:-1] - e
            inside[over[(over >= 0) & (over < m)]] = False
        kept = np.concatenate(([0], np.cumsum(inside)))
        yield (gram >> np.uint32(32 - BITS))[inside].astype(np.int32), kept[np.minimum(offsets, m)]
    space = data <= 32
    edge = np.ones(n + 1, bool)
    edge[1:n] = False
    cuts = np.zeros(n + 1, bool)
    cuts[offsets] = True
    starts = np.flatnonzero(~space & (np.r_[True, space[:-1]] | cuts[:-1])) if n else np.zeros(0, np.int64)
    ends = np.flatnonzero(~space & (np.r_[space[1:], True] | cuts[1:])) + 1 if n else np.zeros(0, np.int64)
    words = A.segment_hash(data, starts, ends) if n else np.zeros(0, U)
    parts = np.searchsorted(starts, offsets)
    yield (words >> U(64 - BITS)).astype(np.int32), parts
    text = np.repeat(np.arange(len(offsets) - 1), np.diff(parts))
    near = np.flatnonzero(text[1:] == text[:-1])
    first, second = words[near], words[near + 1]
    pair = np.where(first == second, U(0x5851F42D4C957F2D), A.mix(first * U(0x2545F4914F6CDD1D) + second))
    yield (A.mix(pair) >> U(64 - BITS)).astype(np.int32), np.searchsorted(text[near], np.arange(len(offsets)))


def raw_scores(weights: np.ndarray, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Mean weight of the n-grams of each text, and whether it has a word."""
    total, count = np.zeros(len(offsets) - 1), np.zeros(len(offsets) - 1)
    words = None
    for kind, (index, parts) in enumerate(buckets(data, offsets)):
        sums = np.concatenate(([0.0], np.cumsum(weights[index], dtype=np.float64)))
        total += sums[parts[1:]] - sums[parts[:-1]]
        count += np.diff(parts)
        words = np.diff(parts) > 0 if kind == 2 else words
    return total / (count + PRIOR), words


def vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Sparse feature vector of each labelled text: buckets and shares."""
    for b in batches:
        data, offsets = A.text_bytes(b.column("text"))
        kinds = []
        for i, j in A.slices(offsets):
            kinds += [(i, [(x, p) for x, p in buckets(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])], j)]
        index, share = [], []
        for i, parts, j in kinds:
            for t in range(j - i):
                mine = np.concatenate([x[p[t] : p[t + 1]] for x, p in parts])
                u, c = np.unique(mine, return_counts=True)
                index.append(u.astype(np.int32).tobytes())
                share.append((c / (len(mine) + PRIOR)).astype(np.float32).tobytes())
        yield pa.RecordBatch.from_arrays([b.column("label"), b.column("order"), pa.array(index, pa.binary()), pa.array(share, pa.binary())], ["label", "order", "index", "share"])


def fit(docs: DataFrame, labels: DataFrame, max_rows: int = 2000, steps: int = 120, decay: float = 1e-4, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality") -> Model:
    """Fit on at most max_rows labelled rows, up to half of them bad ones; the class shares are counted over all labels."""
    known = labels.select(F.col(id_col).alias("_lid"), F.col(label_col).cast("int").alias("label")).where(f"_lid IS NOT NULL AND label IN (0, 1)")
    share = {r["label"]: r["n"] for r in known.groupBy("label").agg(F.count(F.lit(1)).alias("n")).collect()}
    if len(share) < 2:
        return Model(np.zeros(1 << BITS, np.float32), 0.0, 1.0, 0.0, 1.0 if share.get(0, 0) == 0 else 0.0)
    ranked = known.withColumn("order", F.xxhash64("_lid"))
    picks = [ranked.where(f"label = {k}").orderBy("order", "_lid").limit(max_rows // 2) for k in (0, 1)]
    sample = F.broadcast(picks[0].union(picks[1]))  # at most max_rows rows of three numbers
    texts = A.bounded(docs).select(F.col(id_col).alias("_id"), F.col(text_col).alias("text")).where("text IS NOT NULL").join(sample, F.col("_id") == F.col("_lid"))
    rows = sorted(texts.select("label", "order", "text").mapInArrow(vectors, "label int, order bigint, index binary, share binary").collect(), key=lambda r: (r["order"], r["index"]))
    y = np.array([r["label"] for r in rows], float)
    if len(set(y)) < 2:
        return Model(np.zeros(1 << BITS, np.float32), 0.0, 1.0, 0.0, share[1] / (share[0] + share[1]))
    labelled = len(rows)
    index = [np.frombuffer(r["index"], np.int32) for r in rows]
    values = [np.frombuffer(r["share"], np.float32) for r in rows]
    held = np.arange(labelled) % 4 == 3 if labelled >= 40 else np.zeros(labelled, bool)
    train = np.flatnonzero(~held)
    flat, val = np.concatenate([index[i] for i in train]), np.concatenate([values[i] for i in train]) * np.float32(SCALE)
    size = np.array([len(index[i]) for i in train])
    cuts = np.r_[0, np.cumsum(size)]
    keep = {i: (index[i].copy(), values[i].copy()) for i in (np.flatnonzero(held) if held.any() else train).tolist()}
    del rows, index, values
    target = y[train]
    balance = np.where(target == 1, 0.5 / max(1, target.sum()), 0.5 / max(1, (1 - target).sum()))

    def sums(w: np.ndarray) -> np.ndarray:
        out = np.zeros(len(train))
        for lo in range(0, len(train), 200):
            hi = min(lo + 200, len(train))
            part = np.concatenate(([0.0], np.cumsum(w[flat[cuts[lo] : cuts[hi]]] * val[cuts[lo] : cuts[hi]], dtype=np.float64)))
            out[lo:hi] = part[cuts[lo + 1 : hi + 1] - cuts[lo]] - part[cuts[lo:hi] - cuts[lo]]
        return out

    w, bias, m, v = np.zeros(1 << BITS), 0.0, np.zeros(1 << BITS), np.zeros(1 << BITS)
    mb = vb = 0.0
    for t in range(1, steps + 1):
        p = 1 / (1 + np.exp(-np.clip(sums(w.astype(np.float32)) + bias, -60, 60)))
        error = (p - target) * balance
        g = decay * w
        for lo in range(0, len(train), 200):  # in pieces, so that no second copy of the sample is made
            at = slice(cuts[lo], cuts[min(lo + 200, len(train))])
            g += np.bincount(flat[at], val[at] * np.repeat(error[lo : lo + 200], size[lo : lo + 200]), 1 << BITS)
        gb = error.sum()
        m, v, mb, vb = 0.9 * m + 0.1 * g, 0.99 * v + 0.01 * g * g, 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb * gb
        step = 0.1 * np.sqrt(1 - 0.99**t) / (1 - 0.9**t)
        w -= step * m / (np.sqrt(v) + 1e-9)
        bias -= step * mb / (np.sqrt(vb) + 1e-9)
    if held.any() and len(set(y[held])) == 2:
        check = np.flatnonzero(held)
        z = np.array([float(w[keep[i][0]] @ keep[i][1]) * SCALE + bias for i in check.tolist()])
    else:
        check, z = train, sums(w.astype(np.float32)) + bias
    yc = y[check]
    weight = np.where(yc == 1, share[1] / max(1, yc.sum()), share[0] / max(1, (1 - yc).sum())) / (share[0] + share[1])
    n1, n0 = yc.sum(), (1 - yc).sum()
    soft = np.where(yc == 1, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    a, c = 1.0, 0.0
    for _ in range(200):  # Newton's method on slope and shift
        p = 1 / (1 + np.exp(-np.clip(a * z + c, -60, 60)))
        r, h = weight * (p - soft), weight * p * (1 - p) + 1e-12
        g, H = np.array([r @ z, r.sum()]), np.array([[h @ (z * z), h @ z], [h @ z, h.sum()]]) + 1e-9 * np.eye(2)
        d = np.linalg.solve(H, g)
        a, c = a - np.clip(d[0], -1, 1), c - np.clip(d[1], -1, 1)
        if abs(d).max() < 1e-9:
            break
    return Model(w.astype(np.float32), float(bias), float(a), float(c))


def scored(docs: DataFrame, model: Model, threshold: float = 0.25, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, quality (calibrated probability of a good text), keep."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # 1 MB, whatever the data

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for b in batches:
            data, offsets = A.text_bytes(b.column("text"))
            out = np.zeros(b.num_rows)
            for i, j in A.slices(offsets):
                raw, words = raw_scores(model.weights, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                out[i:j] = np.where(words, model.probability(raw), 0.0)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array(out), pa.array(out >= threshold)], ["doc_id", "quality", "keep"])

    return A.bounded(docs).select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(score, f"doc_id {dict(docs.dtypes)[id_col]}, quality double, keep boolean")


def kept(docs: DataFrame, model: Model, threshold: float = 0.25, text_col: str = "text") -> DataFrame:
    """The rows that pass, unchanged."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def passing(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for b in batches:
            data, offsets = A.text_bytes(b.column(b.schema.get_field_index(text_col)))
            good = np.zeros(b.num_rows, bool)
            for i, j in A.slices(offsets):
                raw, words = raw_scores(model.weights, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                good[i:j] = words & (model.probability(raw) >= threshold)
            yield b.filter(pa.array(good))

    return A.bounded(docs).mapInArrow(passing, docs.schema)
