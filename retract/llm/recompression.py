"""Repeated passages by recompression of the token string.

Rounds alternate two steps. Runs of one symbol become a symbol named after it and the run's length; then every symbol is put on the left or the right side by a bit
of its name that changes from round to round, and each left symbol with a right one behind it becomes a new symbol named after both. Names are 64-bit
fingerprints of what they stand for, so all executors give equal strings equal names and a round needs no dictionary exchange: all rounds of a text run in one pass over it.

What becomes of a symbol depends on its neighbours, so the rounds keep for each symbol the stretch of tokens that settled it. Wherever that stretch occurs again, it has
the same symbol at the same place. Among the symbols whose stretch lies inside a window of `threshold` tokens, the one of the highest round (then of the
greatest name) stands for the window; equal windows have the same one. Windows inside no stretch, as in long runs, stand for themselves. Hence nothing can be
missed, and `rounds` and `span` only settle how much is compared.

Symbols that stand for windows are met across the corpus in one Spark round by name. Those met twice reveal the windows that may repeat, and a second Spark round verifies these by 192 bits of all
their tokens (repeats.py).

Nulls, repeated ids, short and long texts, ties and empty tables: see repeats.py.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from retract.llm import arrays as A
from retract.llm import repeats as R

U = np.uint64
#: Runs are looked for in every so many rounds: to know that there is none takes the neighbours on both sides.
RUN_EVERY = 4


def symbols(values: np.ndarray, text: np.ndarray, width: int, span: int, rounds: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Round, name, and first and end token of the settling stretch, of the symbols of `span` tokens or more whose stretch has at most `width` tokens. A text's end beyond which nothing is known
    counts as a token outside."""
    n = len(values)
    name, lo, part = values.astype(U), np.arange(n), text
    hi, dl, dh = lo + 1, lo.copy(), lo + 1  # the symbol's own tokens, and the stretch; both ends of the stretches ascend
    found: list[tuple[np.ndarray, ...]] = []

    def keep(at: np.ndarray, r: int) -> None:
        at = at[(hi[at] - lo[at] >= span) & (dh[at] - dl[at] <= width)]
        found.append((np.full(len(at), r, np.int64), name[at], dl[at], dh[at]))

    for r in range(rounds):
        if len(name) < 2 or not (dh - dl <= width).any():
            break
        near = part[1:] == part[:-1]
        if r % RUN_EVERY == 0:
            new = np.flatnonzero(np.r_[True, ~(near & (name[1:] == name[:-1]))])
            last = np.r_[new[1:], len(name)] - 1
            length = last - new + 1
            before, after = np.maximum(new - 1, 0), np.minimum(last + 1, len(name) - 1)
            left = np.where((new > 0) & (part[before] == part[new]), dl[before], lo[new] - 1)
            right = np.where((last < len(name) - 1) & (part[after] == part[last]), dh[after], hi[last] + 1)
            run = A.mix(name[new] * U(0x9FB21C651E98DF25) + length.astype(U))
            name, lo, hi, dl, dh, part = np.where(length > 1, run, name[new]), lo[new], hi[last], np.minimum(left, dl[new]), np.maximum(right, dh[last]), part[new]
            keep(np.flatnonzero(length > 1), r)
            if len(name) < 2:
                break
            near = part[1:] == part[:-1]
        right_side = (A.mix(name + U(r * 0x2545F4914F6CDD1D % (1 << 64))) >> U(63)).astype(bool)
        begins = np.r_[near & ~right_side[:-1] & right_side[1:], False]
        ends = np.r_[False, begins[:-1]]
        has_next, has_prev = np.r_[near, False], np.r_[False, near]
        next_dh, prev_dl = np.r_[dh[1:], 0], np.r_[0, dl[:-1]]
        # a left symbol without a partner knows its successor, a right one its predecessor; a pair needs nothing but itself
        new_dh = np.where(begins | (~ends & ~right_side), np.where(has_next, next_dh, hi + 1), dh)
        new_dl = np.where(~begins & ~ends & right_side, np.where(has_prev, prev_dl, lo - 1), dl)
        at = np.flatnonzero(begins)
        name[at] = A.mix(name[at] * U(0xC2B2AE3D27D4EB4F) ^ (name[at + 1] + U(0x165667B19E3779F9)))
        hi = hi.copy()
        hi[at] = hi[at + 1]
        stay = ~ends
        name, lo, hi, dl, dh, part = name[stay], lo[stay], hi[stay], new_dl[stay], new_dh[stay], part[stay]
        keep(np.flatnonzero(begins[stay]), r)
    if not found:
        return np.zeros(0, np.int64), np.zeros(0, U), np.zeros(0, np.int64), np.zeros(0, np.int64)
    return tuple(np.concatenate(x) for x in zip(*found))


def best_of(n: int, first: np.ndarray, last: np.ndarray, rank: np.ndarray) -> np.ndarray:
    """For each of n places the largest rank (ranks are 1 or more, 0 is none) of the intervals first..last that hold it: each interval is two of a power of two of places, handed down by halves."""
    size = last - first + 1
    k = np.log2(np.maximum(size, 1)).astype(np.int64)
    levels = [np.zeros(n, np.int64) for _ in range(int(k.max(initial=0)) + 1)]
    for level, cells in enumerate(levels):
        mine = (k == level) & (size > 0)
        np.maximum.at(cells, first[mine], rank[mine])
        np.maximum.at(cells, last[mine] - (1 << level) + 1, rank[mine])
    for level in range(len(levels) - 1, 0, -1):
        half = 1 << (level - 1)
        np.maximum(levels[level - 1], levels[level], out=levels[level - 1])
        np.maximum(levels[level - 1][half:], levels[level][:-half], out=levels[level - 1][half:])
    return levels[0]


def symbol_records(batches: Iterator[pa.RecordBatch], width: int, span: int, rounds: int) -> Iterator[pa.RecordBatch]:
    """key, id, lo, hi: the windows that begin at lo..hi-1 have this symbol (or, as the only one, these tokens) standing for them."""
    for b in batches:
        data, offsets = A.text_bytes(b.column("text"))
        ids = b.column("id").to_numpy(zero_copy_only=False)
        for i, j in A.slices(offsets):
            values, text, _, _ = A.tokens(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
            starts, whole = A.window_hash(values, text, width)
            if not len(starts):
                continue
            level, name, dl, dh = symbols(values, text, width, span, rounds)
            key = (level.astype(U) + U(1)) << U(57) | name >> U(7)
            order = np.lexsort((dl, key))
            rank = np.empty(len(order), np.int64)
            rank[order] = np.arange(1, len(order) + 1)
            first, last = np.maximum(dh - width, 0), np.minimum(dl, len(values) - width)
            owner = text[np.minimum(dl, len(text) - 1)]  # a stretch that leaves its text lies in no window of it, whatever this says
            best = best_of(len(values), first, last, rank)[starts]
            own = best > 0
            chosen = np.maximum(best - 1, 0)
            own &= (text[starts] == owner[order[chosen]]) if len(order) else False
            keys = np.where(own, key[order[chosen]] if len(order) else U(0), whole)
            yield R.runs_of(keys, np.where(own, best, -1 - np.arange(len(best))), starts, text, ids[i:j])


def repeated_spans(docs: DataFrame, threshold: int = 50, span: int = 4, id_col: str = "doc_id", text_col: str = "text", rounds: int = 24) -> DataFrame:
    """Spans of `threshold` or more tokens that occur more than once in the table; columns as in repeats.spans."""
    return R.repeated_spans(docs, lambda it: symbol_records(it, threshold, span, rounds), threshold, id_col, text_col)
