"""What both finders of repeated passages share: exact comparison of token windows in the regions they propose, and the
joining of repeated windows into spans.

Texts that are equal in lower case (by 128 bits) are compared once, with their number as weight, and get the same spans, so a group of copies costs as much as one text.

Rows with a null id or text are left out. Rows that share an id are occurrences of their own (and their spans are joined). A text of fewer tokens
than the threshold has no window and so no span. An empty table gives an empty result. Columns beside id and text are
neither read nor returned, so their names can't clash. A text may be of any length: it is one slice, and needs some 40 times its size while it is hashed. Ties need no
rule: a span's numbers are a largest and a least over its windows.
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

MARK = "key bigint, id bigint, lo int, hi int"
DIGITS = 3


def prepared(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """id, lower-cased text and two 64-bit hashes of the text, of the rows that have both."""
    rows = A.bounded(docs).select(F.col(id_col).cast("bigint").alias("id"), F.lower(F.col(text_col)).alias("text"))
    return rows.where(F.col("id").isNotNull() & F.col("text").isNotNull()).withColumns({"content": F.xxhash64("text"), "second": F.xxhash64(F.lit(1), "text")})


def copies(texts: DataFrame) -> DataFrame:
    """id, content, second, rep, rows of each id that has a text: rep is the least id with that text, rows the number of rows with it. Narrow: texts aren't moved."""
    same = W.partitionBy("content", "second")
    return texts.select("id", "content", "second").select("id", "content", "second", F.min("id").over(same).alias("rep"), F.count(F.lit(1)).over(same).alias("rows"))


def representatives(texts: DataFrame, known: DataFrame) -> DataFrame:
    """id, text, weight of one id a text. The weights of its rows add up to the number of rows with the text, so that equal texts are compared
    once however many there are."""
    reps = known.where("id = rep").groupBy("id", "content", "second").agg((F.max("rows") / F.count(F.lit(1))).alias("weight")).select(F.col("id").alias("rid"), F.col("content").alias("rc"), F.col("second").alias("rs"), "weight")
    same = (F.col("content").bitwiseXOR(F.col("rc")) == 0) & (F.col("second").bitwiseXOR(F.col("rs")) == 0)  # not a join key: texts are parted by id alone, which the next join can use
    return texts.join(reps, (texts["id"] == reps["rid"]) & same).select("id", "text", "weight")


def runs_of(keys: np.ndarray, mark: np.ndarray, starts: np.ndarray, text: np.ndarray, ids: np.ndarray) -> pa.RecordBatch:
    """MARK rows, one for each run of window starts that follow each other and have the same mark; starts, text and ids as in arrays.py."""
    owner = text[starts]
    new = np.flatnonzero(np.r_[True, (mark[1:] != mark[:-1]) | (starts[1:] != starts[:-1] + 1) | (owner[1:] != owner[:-1])])
    end = starts[np.r_[new[1:], len(starts)] - 1] + 1
    t = owner[new]
    first = A.first_token(text, len(ids))[t]
    out = [A.signed(keys[new]), ids[t], (starts[new] - first).astype(np.int32), (end - first).astype(np.int32)]
    return pa.RecordBatch.from_arrays([pa.array(x) for x in out], ["key", "id", "lo", "hi"])


def shared(marks: DataFrame) -> DataFrame:
    """The marks whose key occurs at least twice. One exchange and one sort by key; the sort spills."""
    return marks.withColumn("n", F.count(F.lit(1)).over(W.partitionBy("key"))).where("n > 1").drop("n")


def regions(marks: DataFrame, known: DataFrame) -> DataFrame:
    """Per text, the proposed ranges of window starts: all of a text that has copies."""
    whole = known.where("id = rep AND rows > 1").select("id", F.lit(0).alias("lo"), F.lit(0x7FFFFFFF).alias("hi")).distinct()
    return marks.select("id", "lo", "hi").union(whole).groupBy("id").agg(F.collect_list(F.struct("lo", "hi")).alias("ranges"))


def repeated_windows(texts: DataFrame, proposed: DataFrame, width: int) -> DataFrame:
    """id, at, n, first_id of the windows of the proposed ranges that occur at least twice among them.

    The order of the windows is that of DIGITS digits, each a 64-bit hash of its share of the tokens, the first tokens in the most significant one. Passes go from that digit to the least significant
    one; a window that is alone with its digits so far is done. All passes run over one exchange by the first digit and one sort by all.
    """
    cuts = [width * k // DIGITS for k in range(DIGITS + 1)]
    digits = [f"d{k}" for k in range(1, DIGITS + 1)]

    def hashes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            data, offsets = A.text_bytes(b.column("text"))
            ids, weight = (b.column(c).to_numpy(zero_copy_only=False) for c in ("id", "weight"))
            ranges = b.column("ranges")
            per = np.diff(ranges.offsets.to_numpy())
            flat = ranges.flatten()
            lo, hi = (flat.field(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in (0, 1))
            owner = np.repeat(np.arange(len(ids)), per)
            for i, j in A.slices(offsets):
                values, text, _, _ = A.tokens(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                n = len(values) - width + 1
                if n <= 0:
                    continue
                starts = np.flatnonzero(text[:n] == text[width - 1 :])
                first = A.first_token(text, j - i)
                count = np.diff(np.append(first, len(text)))
                mine = (owner >= i) & (owner < j)
                who = owner[mine] - i
                edges = np.zeros(len(values) + 1, np.int64)
                np.add.at(edges, first[who] + np.clip(lo[mine], 0, count[who]), 1)
                np.add.at(edges, first[who] + np.clip(hi[mine], 0, count[who]), -1)
                starts = starts[np.cumsum(edges)[starts] > 0]
                if len(starts):
                    t = text[starts]
                    parts = [A.signed(A.segment_hash(values, starts + x, starts + y)) for x, y in zip(cuts, cuts[1:])]
                    yield pa.RecordBatch.from_arrays([pa.array(x) for x in (*parts, ids[i + t], (starts - first[t]).astype(np.int32), weight[i + t])], [*digits, "id", "at", "weight"])

    kinds = ", ".join(f"{d} bigint" for d in digits)
    left = texts.join(proposed, "id").select("id", "text", "weight", "ranges").mapInArrow(hashes, f"{kinds}, id bigint, at int, weight double")
    left = left.repartition(digits[0]).sortWithinPartitions(*digits)
    for k in range(1, DIGITS + 1):
        same = W.partitionBy(*digits[:k])
        left = left.withColumn("n", F.round(F.sum("weight").over(same)).cast("bigint"))
        if k == DIGITS:
            left = left.withColumn("first_id", F.min("id").over(same))
        left = left.where("n > 1")
    return left.select("id", "at", "n", "first_id")


def repeated_spans(docs: DataFrame, marks, width: int, id_col: str, text_col: str) -> DataFrame:  # noqa: ANN001
    """Spans of the table; marks: from batches of id and text to batches of MARK."""
    texts = prepared(docs, id_col, text_col)
    known = cut(copies(texts))
    one = representatives(texts, known)
    found = spans(repeated_windows(one, regions(shared(one.select("id", "text").mapInArrow(marks, MARK)), known), width), width)
    held = known.select("id", "rep").distinct().select(F.col("id").alias("of"), "rep")
    return found.join(held, found["doc_id"] == held["rep"]).select(F.col("of").alias("doc_id"), *found.columns[1:])


def spans(windows: DataFrame, width: int) -> DataFrame:
    """Windows that overlap or touch become one span: doc_id, start_token, end_token (exclusive), n_tokens, copies (most occurrences
    of one of its windows), first_doc_id (smallest id that has one of them)."""

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids = b.column("id").to_numpy(zero_copy_only=False)
            per = np.diff(b.column("w").offsets.to_numpy())
            both, first = (b.column(c).flatten().to_numpy(zero_copy_only=False) for c in ("w", "f"))
            at, n = both >> 32, both & 0x7FFFFFFF
            owner = np.repeat(np.arange(len(ids)), per)
            order = np.lexsort((at, owner))
            at, n, first, owner = at[order], n[order], first[order], owner[order]
            if not len(at):
                continue
            new = np.flatnonzero(np.r_[True, (owner[1:] != owner[:-1]) | (at[1:] - at[:-1] > width)])
            last = np.r_[new[1:], len(at)] - 1
            lo, hi = at[new], at[last] + width
            out = [ids[owner[new]], lo.astype(np.int32), hi.astype(np.int32), (hi - lo).astype(np.int32), np.maximum.reduceat(n, new), np.minimum.reduceat(first, new)]
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in out], ["doc_id", "start_token", "end_token", "n_tokens", "copies", "first_doc_id"])

    packed = F.shiftleft(F.col("at").cast("bigint"), 32) + F.least(F.col("n"), F.lit(0x7FFFFFFF))  # two plain lists: structs would take three times the room
    return (
        windows.groupBy("id")
        .agg(F.collect_list(packed).alias("w"), F.collect_list("first_id").alias("f"))
        .mapInArrow(merge, "doc_id bigint, start_token int, end_token int, n_tokens int, copies bigint, first_doc_id bigint")
    )


def span_sql(table: str, width: int, id_col: str = "doc_id", text_col: str = "text") -> str:
    """The same spans in SQL, by sorting all windows."""
    return f"""
    WITH toks AS (SELECT {id_col} AS id, regexp_extract_all(lower({text_col}), '[a-z0-9_\\x{{80}}-\\x{{10FFFF}}]+') AS t FROM {table} WHERE {id_col} IS NOT NULL AND {text_col} IS NOT NULL),
    win AS (SELECT id, CAST(pos AS INTEGER) AS pos, md5(array_to_string(list_slice(t, pos + 1, pos + {width}), ' ')) AS h
            FROM (SELECT id, t, unnest(range(0, len(t) - {width} + 1)) AS pos FROM toks WHERE len(t) >= {width})),
    rep AS (SELECT id, pos, count(*) OVER (PARTITION BY h) AS n, min(id) OVER (PARTITION BY h) AS f FROM win),
    dup AS (SELECT *, CASE WHEN pos - lag(pos) OVER (PARTITION BY id ORDER BY pos) <= {width} THEN 0 ELSE 1 END AS brk FROM rep WHERE n > 1),
    isl AS (SELECT *, sum(brk) OVER (PARTITION BY id ORDER BY pos ROWS UNBOUNDED PRECEDING) AS g FROM dup)
    SELECT id AS doc_id, CAST(min(pos) AS INTEGER) AS start_token, CAST(max(pos) + {width} AS INTEGER) AS end_token, CAST(max(pos) + {width} - min(pos) AS INTEGER) AS n_tokens,
           CAST(max(n) AS BIGINT) AS copies, min(f) AS first_doc_id FROM isl GROUP BY id, g"""


def without_spans(docs: DataFrame, found: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with the tokens of each span cut out of the text, but for spans whose first_doc_id is the text's own id."""
    gone = (
        found.where("doc_id != first_doc_id")
        .groupBy("doc_id")
        .agg(F.collect_list(F.struct("start_token", "end_token")).alias("ranges"))
        .select(F.col("doc_id").alias("_cut_id"), "ranges")
    )

    @F.pandas_udf("string")
    def removed(text, ranges):  # noqa: ANN001, ANN202
        out = []
        for t, r in zip(text, ranges):
            if t is None or r is None:
                out.append(t)
                continue
            raw = np.frombuffer(t.encode(), np.uint8)
            starts, ends, _ = A.token_bounds(raw, np.array([0, len(raw)]))
            keep = np.ones(len(raw), bool)
            for x in r:
                keep[starts[x["start_token"]] : ends[x["end_token"] - 1]] = False
            out.append(raw[keep].tobytes().decode())
        return __import__("pandas").Series(out)

    joined = docs.join(gone, docs[id_col] == gone["_cut_id"], "left")
    return joined.select(*[removed(docs[text_col], gone["ranges"]).alias(text_col) if c == text_col else docs[c] for c in docs.columns])
