"""Vectorised text kernels: a batch of texts is one byte array with offsets, and tokens, n-grams and windows are found
and hashed for the whole batch at once, so that no Python statement runs per token.

A token is a maximal run of ASCII letters, digits, underscores or non-ASCII characters of the lower-cased text.
Hashes are 64-bit polynomials over the segment, finished by a bit mixer; equal segments have equal hashes everywhere.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
BASE = 0x9E3779B97F4A7C15
INVERSE = pow(BASE, -1, 1 << 64)
SLICE_BYTES = 1 << 20

BATCH_ROWS, BATCH_BYTES = 2000, 8 << 20


def bounded(df):  # noqa: ANN001, ANN201
    """df, after making sure that Arrow batches in its session have at most BATCH_ROWS rows and about BATCH_BYTES bytes, so that what a Python worker holds depends
    on neither the number nor the usual length of texts. Both are settings of the session, not fixed at start."""
    conf = df.sparkSession.conf
    for key, most in (("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS), ("spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES)):
        now = str(conf.get(key)).rstrip("b")
        if not now.isdigit() or not 0 < int(now) <= most:
            conf.set(key, str(most))
    return df


_WORD = np.zeros(256, bool)
_WORD[128:] = True
for _c in b"abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789_":
    _WORD[_c] = True

_powers: list[np.ndarray] = [np.ones(1, U), np.ones(1, U)]


def mix(x: np.ndarray) -> np.ndarray:
    """Finish a hash: every input bit reaches every output bit."""
    x = np.asarray(x, U).copy()
    x ^= x >> U(30)
    x *= U(0xBF58476D1CE4E5B9)
    x ^= x >> U(27)
    x *= U(0x94D049BB133111EB)
    x ^= x >> U(31)
    return x


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """BASE**i and BASE**-i modulo 2**64 for i < n, kept between calls."""
    if len(_powers[0]) < n:
        for at, base in ((0, BASE), (1, INVERSE)):
            steps = np.full(max(n, SLICE_BYTES), base, U)
            steps[0] = 1
            _powers[at] = np.cumprod(steps, dtype=U)
    return _powers[0], _powers[1]


def segment_hash(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Hash of values[start:end] for each pair of bounds."""
    up, down = powers(len(values) + 1)
    sums = np.zeros(len(values) + 1, U)
    np.cumsum(values.astype(U, copy=False) * up[: len(values)], out=sums[1:])
    return mix((sums[ends] - sums[starts]) * down[starts] + (ends - starts).astype(U) * U(0xD6E8FEB86659FD93))


def text_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of all texts of a column, and the n+1 offsets of the texts in them. A null is an empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary()).fill_null(b"")
    offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    data = np.frombuffer(column.buffers()[2], np.uint8) if column.buffers()[2] is not None else np.zeros(0, np.uint8)
    return data[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(offsets: np.ndarray, most: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Runs of whole texts of about so many bytes; a longer text is a run of its own."""
    n, at = len(offsets) - 1, 0
    while at < n:
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1)
        yield at, min(to, n)
        at = to


def token_bounds(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """First byte, end byte and text number of every token."""
    if not len(data):
        none = np.zeros(0, np.int64)
        return none, none, none
    word = _WORD[data]
    inner = offsets[1:-1]
    inner = inner[inner < len(data)]
    before = np.empty(len(data), bool)
    before[0] = False
    before[1:] = word[:-1]
    before[inner] = False
    starts = np.flatnonzero(word & ~before)
    after = np.empty(len(data), bool)
    after[-1] = False
    after[:-1] = word[1:]
    after[inner[inner > 0] - 1] = False
    ends = np.flatnonzero(word & ~after) + 1
    return starts, ends, np.searchsorted(offsets, starts, "right") - 1


def tokens(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hash, text number, first byte and end byte of every token."""
    starts, ends, text = token_bounds(data, offsets)
    if not len(starts):
        return np.zeros(0, U), text, starts, ends
    return segment_hash(data, starts, ends), text, starts, ends


def window_hash(values: np.ndarray, text: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Starts of the windows of so many tokens that lie in one text, and their hashes."""
    n = len(values) - width + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(0, U)
    starts = np.flatnonzero(text[:n] == text[width - 1 :])
    return starts, segment_hash(values, starts, starts + width)


def sliding(values: np.ndarray, width: int, of: np.ufunc) -> np.ndarray:
    """of.reduce over every run of so many values, in about log2(width) passes."""
    done, step = values, 1
    while step * 2 <= width:
        done = of(done[:-step], done[step:])
        step *= 2
    if step < width:
        done = of(done[: len(done) - (width - step)], done[width - step :])
    return done


def first_token(text: np.ndarray, n_texts: int) -> np.ndarray:
    """Number of the first token of each text."""
    return np.searchsorted(text, np.arange(n_texts))


def signed(x: np.ndarray) -> np.ndarray:
    """The same 64 bits as a BIGINT."""
    return np.ascontiguousarray(x, U).view(np.int64)
