"""Repeated passages by a depth-limited radix sort of all suffixes, most significant digits first.

Suffixes are ordered only by their first `threshold` tokens. Before the first pass they are parted: a suffix's part is the least hash among the `gram`-token pieces of those
tokens, which equal prefixes share, and as neighbouring suffixes mostly share the piece, one record stands for a run of suffixes and this moves about 2 / (threshold - gram)
records a token. Suffixes of a part that no other run has are done. The passes then order the rest by digits, from the first tokens to the last: a digit is the 64-bit
name of a third of the tokens, suffixes alone with their digits so far are done after each pass, and groups left after the last, which is at depth `threshold`, are exactly the repeated
windows (repeats.py). The order of names isn't alphabetical, which makes no difference to what is equal.

Nulls, repeated ids, short and long texts, ties and empty tables: see repeats.py.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from retract.llm import arrays as A
from retract.llm import repeats as R


def part_records(batches: Iterator[pa.RecordBatch], threshold: int, gram: int) -> Iterator[pa.RecordBatch]:
    """key, id, lo, hi: the suffixes lo..hi-1 of a text have this part. Of equal least pieces the first counts."""
    reach = threshold - gram + 1
    for b in batches:
        data, offsets = A.text_bytes(b.column("text"))
        ids = b.column("id").to_numpy(zero_copy_only=False)
        for i, j in A.slices(offsets):
            values, text, _, _ = A.tokens(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
            n = len(values) - threshold + 1
            starts = np.flatnonzero(text[:n] == text[threshold - 1 :]) if n > 0 else np.zeros(0, np.int64)
            if not len(starts):
                continue
            at = np.arange(len(values) - gram + 1)
            pieces = A.segment_hash(values, at, at + gram)
            order = np.argsort(pieces, kind="stable")
            rank = np.empty(len(order), np.int64)
            rank[order] = np.arange(len(order))
            least = A.sliding(rank, reach, np.minimum)[starts]
            yield R.runs_of(pieces[order[least]], least, starts, text, ids[i:j])


def repeated_spans(docs: DataFrame, threshold: int = 50, gram: int = 16, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Spans of `threshold` or more tokens that occur more than once in the table; columns as in repeats.spans."""
    gram = min(gram, threshold)
    return R.repeated_spans(docs, lambda it: part_records(it, threshold, gram), threshold, id_col, text_col)
