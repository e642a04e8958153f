"""Context-triggered piecewise hashing of documents.

A rolling hash over seven bytes ends a chunk wherever it is one short of a multiple of the block size, so chunk ends follow the content.
A chunk gives one of 64 characters. The block size is 3 * 2**k, the largest that gives about half of the `LENGTH` characters, and a
fingerprint has the signatures for it and for its double; beyond `LENGTH` characters the last one stands for all the rest of the text. Signatures of equal
block size are compared by the edit distance of insertions and deletions: score = 100 - 100 * distance / (sum of lengths), after runs of one character are cut to three.
Pairs must share seven consecutive characters, which is how they are found: every document is looked up by all its
seven-character pieces. Equal fingerprints are collapsed first.

The result has one row a document: its class, which is all that equal fingerprints and matches connect, and its number of links. All pairs that share a piece are
compared and every match is counted, but matches leave a worker as sums of many, so the result doesn't grow with the square of a group. `matches` gives the pairs.

Defined cases: rows with a null id are left out; a null text has a null fingerprint and no partner; an empty text has the fingerprint "3::"; texts with
signatures under seven characters match only texts with the same fingerprint; rows that repeat an id count as one with the least fingerprint; an empty table gives an
empty result. Only id and text are read.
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
LENGTH = 64
PIECE = 7
ALPHABET = np.frombuffer(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/", np.uint8)
CODE = np.zeros(256, np.uint8)
CODE[ALPHABET] = np.arange(64)
PAIRS = "a bigint, b bigint, score double, copies_a bigint, copies_b bigint"
LINKS = "id bigint, root bigint, links bigint, linked_docs bigint, match_id bigint, score double"


def triggers(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions at which some block size ends a chunk, and the largest k at which it does."""
    n = len(data)
    byte = data.astype(np.uint32)
    fresh = offsets[:-1][np.diff(offsets) > 0]
    total, shifted = np.zeros(n, np.uint32), np.zeros(n, np.uint32)
    for back in range(7):
        part = byte if not back else np.concatenate((np.zeros(min(back, n), np.uint32), byte[: n - back]))
        for k in range(back):  # the window doesn't reach into the text before
            at = fresh + k
            part[at[at < n]] = 0
        total += part * np.uint32(8 - back)  # the sum of the window and its sum by age
        shifted ^= part << np.uint32(5 * back)
    total += shifted + np.uint32(1)
    third = total // np.uint32(3)
    at = np.flatnonzero((third * np.uint32(3) == total) & (total > 0))
    t = third[at].astype(np.int64)
    return at, np.frexp((t & -t).astype(np.float64))[1] - 1


def fingerprints(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, list[tuple[np.ndarray, np.ndarray]]]:
    """k of each text, and for block sizes k and k + 1 the characters of all signatures with the n+1 positions that part them."""
    n, size = len(offsets) - 1, np.diff(offsets)
    at, depth = triggers(data, offsets)
    text = np.searchsorted(offsets, at, "right") - 1
    top = 32
    depth = np.minimum(depth, top - 1)
    reach = np.bincount(text * top + depth, minlength=n * top).reshape(n, top)[:, ::-1].cumsum(1)[:, ::-1]
    guess = np.ceil(np.log2(np.maximum(size, 1) / (3.0 * LENGTH))).clip(0, top - 2).astype(int)
    enough = (reach >= LENGTH // 2) & (np.arange(top) <= guess[:, None])
    k = np.where(enough.any(1), top - 1 - enough[:, ::-1].argmax(1), 0)
    out = []
    for more in (0, 1):
        mine = depth >= k[text] + more
        ends, owner = at[mine] + 1, text[mine]
        rank = np.arange(len(owner)) - np.searchsorted(owner, np.arange(n))[owner] if len(owner) else owner
        ends = np.union1d(ends[rank < LENGTH - 1], offsets[1:][size > 0])
        owner = np.searchsorted(offsets, ends - 1, "right") - 1
        starts = np.maximum(np.r_[0, ends[:-1]], offsets[owner]) if len(ends) else ends
        chars = ALPHABET[(A.segment_hash(data, starts, ends) >> U(58)).astype(np.int64)] if len(ends) else np.zeros(0, np.uint8)
        out.append((chars, np.searchsorted(owner, np.arange(n + 1))))
    return k, out


def strings(chars: np.ndarray, parts: np.ndarray) -> pa.Array:
    return pa.StringArray.from_buffers(len(parts) - 1, pa.py_buffer(parts.astype(np.int32).tobytes()), pa.py_buffer(chars.tobytes()))


def fingerprint_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        data, offsets = A.text_bytes(b.column("text"))
        ids = b.column("id")
        for i, j in A.slices(offsets):
            k, ((c1, p1), (c2, p2)) = fingerprints(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
            yield pa.RecordBatch.from_arrays([ids.slice(i, j - i), pa.array(k.astype(np.int32)), strings(c1, p1), strings(c2, p2)], ["id", "k", "s1", "s2"])


def coded(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Signatures as rows of codes, with runs cut to three and 255 behind the end; and their lengths."""
    data, offsets = A.text_bytes(column)
    text = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    code = CODE[data]
    keep = np.ones(len(code), bool)
    if len(code) > 3:
        keep[3:] = ~((code[3:] == code[2:-1]) & (code[3:] == code[1:-2]) & (code[3:] == code[:-3]) & (text[3:] == text[:-3]))
    code, text = code[keep], text[keep]
    length = np.bincount(text, minlength=len(offsets) - 1)
    out = np.full((len(offsets) - 1, LENGTH), 255, np.uint8)
    first = np.r_[0, np.cumsum(length)[:-1]] if len(length) else length
    out[text, np.arange(len(text)) - first[text]] = code
    return out, length


def piece_keys(k: np.ndarray, more: int, column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Codes and lengths of signatures; for each the sorted keys of its distinct pieces, which also tell the block size, and how many there are. Behind the
    last one stand numbers of the top range that no two columns share."""
    code, length = coded(column)
    m = LENGTH - PIECE + 1
    piece = np.zeros((len(length), m), U)
    for c in range(PIECE):
        piece = piece << U(6) | code[:, c : c + m].astype(U)
    key = A.mix(piece * U(64) + (k.astype(U) + U(more))[:, None]) >> U(1)
    none = np.iinfo(np.uint64).max
    key[np.arange(m) >= (length - PIECE + 1)[:, None]] = none
    key.sort(axis=1)
    key[:, 1:][key[:, 1:] == key[:, :-1]] = none
    key.sort(axis=1)
    return code, length, key, (key != none).sum(1)


def piece_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """key, id for each distinct piece of each signature."""
    for b in batches:
        for lo in range(0, b.num_rows, 2000):
            some = b.slice(lo, 2000)
            ids, k = some.column("id").to_numpy(zero_copy_only=False), some.column("k").to_numpy(zero_copy_only=False)
            for more, name in ((0, "s1"), (1, "s2")):
                key, n = piece_keys(k, more, some.column(name))[2:]
                held = np.arange(key.shape[1]) < n[:, None]
                yield pa.RecordBatch.from_arrays([pa.array(A.signed(key[held])), pa.array(np.repeat(ids, n))], ["key", "id"])


def common(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Longest common subsequence of each pair of rows, one bit a character of x."""
    n = len(x)
    masks = np.zeros((n, 256), U)
    rows = np.arange(n)
    for i in range(LENGTH):
        masks[rows, x[:, i]] |= U(1 << i)
    masks[:, 255] = 0
    v = np.full(n, np.iinfo(np.uint64).max, U)
    for j in range(LENGTH):
        u = v & masks[rows, y[:, j]]
        v = (v + u) | (v - u)
    return np.bitwise_count(~v).astype(int)


def compared(k: np.ndarray, sides: tuple, a: np.ndarray, b: np.ndarray, via: np.ndarray | None = None, least: float = 0.0) -> tuple[np.ndarray, np.ndarray]:
    """Which of the pairs of rows count, and their best score over the block sizes at which both have a signature and a piece in common.

    With `via`, the key that brought each pair together, a pair counts only at its least common key, so that it is compared once however many
    pieces it shares.
    """
    none = np.iinfo(np.uint64).max
    first, shared = np.full(len(a), none, U), {}
    for da in (0, 1):
        for db in (0, 1):
            at = np.flatnonzero(k[a] + da == k[b] + db)
            if len(at):
                both = np.sort(np.concatenate((sides[da][2][a[at]], sides[db][2][b[at]]), axis=1), axis=1)
                same = (both[:, 1:] == both[:, :-1]) & (both[:, 1:] != none)
                has = same.any(1)
                low = np.where(has, both[np.arange(len(at)), same.argmax(1)], none)
                first[at] = np.minimum(first[at], low)
                shared[da, db] = at[has]
    counts = first != none if via is None else first == via
    score = np.zeros(len(a))
    for (da, db), at in shared.items():
        at = at[counts[at]]
        x, y = sides[da], sides[db]
        total = x[1][a[at]] + y[1][b[at]]
        score[at] = np.maximum(score[at], 200.0 * common(x[0][a[at]], y[0][b[at]]) / np.maximum(total, 1))
    return counts & (score >= least), score


def bucket_pairs(batches: Iterator[pa.RecordBatch], least: float) -> Iterator[pa.RecordBatch]:
    """Rows ordered by bucket (key, i, j) -> a, b, score of the pairs that match, and how many documents a and b stand for. A bucket is a block of a key's
    documents with itself (i = j) or with another one."""
    held: pa.Table | None = None
    for b in batches:
        table = pa.Table.from_batches([b]) if held is None else pa.concat_tables([held, pa.Table.from_batches([b])])
        key, i, j = (table.column(c).to_numpy() for c in ("key", "i", "j"))
        cut_at = np.flatnonzero((key[1:] != key[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])) + 1
        ready = int(cut_at[-1]) if len(cut_at) else 0  # the last bucket may go on in the next batch
        if ready:
            yield from whole_buckets(table.slice(0, ready), least)
        held = table.slice(ready)
    if held is not None and held.num_rows:
        yield from whole_buckets(held, least)


def whole_buckets(table: pa.Table, least: float, pairs: int = 20_000) -> Iterator[pa.RecordBatch]:
    key, i, j, block, ids, k, copies = (table.column(c).to_numpy() for c in ("key", "i", "j", "block", "id", "k", "copies"))
    sides = tuple(piece_keys(k, more, table.column(name).combine_chunks()) for more, name in ((0, "s1"), (1, "s2")))
    new = np.r_[True, (key[1:] != key[:-1]) | (i[1:] != i[:-1]) | (j[1:] != j[:-1])]
    start = np.maximum.accumulate(np.where(new, np.arange(len(key)), 0))
    before = np.arange(len(key)) - start  # each row meets those before it in its bucket
    lo = 0
    while lo < len(key):
        hi = max(lo + 1, int(np.searchsorted(np.cumsum(before[lo:]), pairs, "right")) + lo)
        n = before[lo:hi]
        y = np.repeat(np.arange(lo, hi), n)
        x = np.arange(len(y)) - np.repeat(np.cumsum(n) - n, n) + start[y]
        across = (i[y] == j[y]) | (block[x] != block[y])
        x, y = x[across], y[across]
        if len(x):
            good, score = compared(k, sides, x, y, key[y].view(np.uint64), least)
            x, y = x[good], y[good]
            a, b = np.where(ids[x] < ids[y], x, y), np.where(ids[x] < ids[y], y, x)
            yield pa.RecordBatch.from_arrays([pa.array(v) for v in (ids[a], ids[b], score[good], copies[a], copies[b])], ["a", "b", "score", "copies_a", "copies_b"])
        lo = hi


def summed(batches: Iterator[pa.RecordBatch], pairs: int = 100_000) -> Iterator[pa.RecordBatch]:
    """Pairs that match -> a row for each end of about `pairs` of them at a time: the least end they connect it with, the number of its partners and of the documents
    these stand for, and the best partner, of equal ones that with the least id."""
    held, n = [], 0
    for b in batches:
        held.append(b)
        n += b.num_rows
        if n >= pairs:
            yield ends(pa.Table.from_batches(held))
            held, n = [], 0
    if n:
        yield ends(pa.Table.from_batches(held))


def ends(table: pa.Table) -> pa.RecordBatch:
    a, b, score, copies_a, copies_b = (table.column(c).to_numpy() for c in ("a", "b", "score", "copies_a", "copies_b"))
    node, at = np.unique(np.r_[a, b], return_inverse=True)
    other, score, copies = np.r_[b, a], np.r_[score, score], np.r_[copies_b, copies_a]
    links = np.bincount(at)
    best = np.lexsort((other, -score, at))[np.cumsum(links) - links]
    root = np.empty_like(node)
    for part in union_find.united([pa.RecordBatch.from_arrays([pa.array(at[: len(a)]), pa.array(at[len(a) :])], ["a", "b"])]):
        root[part.column(0).to_numpy()] = node[part.column(1).to_numpy()]
    docs = np.bincount(at, copies).astype(np.int64)  # exact: sums stay below 2**53
    return pa.RecordBatch.from_arrays([pa.array(v) for v in (node, root, links, docs, other[best], score[best])], ["id", "root", "links", "linked_docs", "match_id", "score"])


def documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, k, s1, s2, rep, copies of every document with an id; rep is the least id that has the same fingerprint, copies the number of those that have it."""
    texts = A.bounded(docs).select(F.col(id_col).cast("bigint").alias("id"), F.col(text_col).cast("string").alias("text")).where("id IS NOT NULL")
    known = texts.where("text IS NOT NULL").mapInArrow(fingerprint_rows, "id bigint, k int, s1 string, s2 string")
    missing = texts.where("text IS NULL").select("id", F.lit(None).cast("int").alias("k"), F.lit(None).cast("string").alias("s1"), F.lit(None).cast("string").alias("s2"))
    one = known.union(missing).groupBy("id").agg(F.min(F.struct("k", "s1", "s2")).alias("f")).select("id", "f.*")
    equal, null = W.partitionBy("k", "s1", "s2"), F.col("k").isNull()
    rep, copies = F.when(null, F.col("id")).otherwise(F.min("id").over(equal)), F.when(null, 1).otherwise(F.count(F.lit(1)).over(equal))
    return one.select("id", "k", "s1", "s2", rep.alias("rep"), copies.cast("bigint").alias("copies"))


def buckets(known: DataFrame, block: int) -> DataFrame:
    """Rows of bucket_pairs, in its order.

    Documents meet at the keys of their pieces. A key's documents are parted into blocks, and each two blocks are one bucket, so the work of a common piece
    spreads over tasks. Pairs are made and compared inside the bucket; only matches, or sums of them, leave it.
    """
    reps = known.where("id = rep AND k IS NOT NULL").select("id", "k", "s1", "s2", "copies")
    pieces = reps.mapInArrow(piece_rows, "key bigint, id bigint")
    of_key = W.partitionBy("key")
    met = pieces.select("key", "id", F.count(F.lit(1)).over(of_key).alias("n"), (F.row_number().over(of_key.orderBy("id")) - 1).alias("at")).where("n > 1")
    met = met.select("key", "id", F.floor(F.col("at") / block).cast("int").alias("block"), F.floor((F.col("n") - 1) / block).cast("int").alias("last"))
    whole = met.join(reps, "id").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("last"))))
    rows = whole.select("key", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "id", "k", "s1", "s2", "copies")
    return rows.repartition("key", "i", "j").sortWithinPartitions("key", "i", "j")


def matches(known: DataFrame, least: float = 60.0, block: int = 512) -> DataFrame:
    """a, b, score (a < b) of the representatives that match, and how many documents each stands for."""
    return buckets(known, block).mapInArrow(lambda it: bucket_pairs(it, least), PAIRS)


def fingerprinted(docs: DataFrame, least: float = 60.0, id_col: str = "doc_id", text_col: str = "text", block: int = 512) -> DataFrame:
    """A row for each document: doc_id, fingerprint, same_as (least id with this fingerprint), copies (documents that have it, this one included), class_id (least id of
    all that equal fingerprints and matches connect), links (other fingerprints that match), linked_docs (documents that have one of those), and match_id (least id of
    the one that matches best, of equal ones the least) with its score; without a match 0, 0 and nulls."""
    known = cut(documents(docs, id_col, text_col))
    found = cut(buckets(known, block).mapInArrow(lambda it: summed(bucket_pairs(it, least)), LINKS))
    roots = union_find.groups(found.select(F.col("id").alias("a"), F.col("root").alias("b")))
    best = F.min(F.struct((-F.col("score")).alias("less"), "match_id")).alias("best")
    total = found.groupBy("id").agg(F.sum("links").alias("links"), F.sum("linked_docs").alias("linked_docs"), best)
    total = total.join(roots, total["id"] == roots["node"], "left").select("id", "root", "links", "linked_docs", F.col("best.match_id").alias("match_id"), (-F.col("best.less")).alias("score"))
    printed = F.concat_ws(":", (F.lit(3) * F.pow(F.lit(2), "k")).cast("bigint"), "s1", "s2")
    rows = known.select(F.col("id").alias("doc_id"), F.when(F.col("k").isNotNull(), printed).alias("fingerprint"), F.col("rep").alias("same_as"), "copies")
    none = F.lit(0).cast("bigint")
    return rows.join(total, rows["same_as"] == total["id"], "left").select(
        "doc_id", "fingerprint", "same_as", "copies", F.coalesce("root", "id", "same_as").alias("class_id"),
        F.coalesce("links", none).alias("links"), F.coalesce("linked_docs", none).alias("linked_docs"), "match_id", "score",
    )
