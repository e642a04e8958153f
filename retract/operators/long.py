"""Item-based collaborative filtering over long histories, where the cells (pairs of items) are many times the interactions and are never written.

State: histories as sorted lists of item codes with a sign, 1 of those learnt and -1 of those withdrawn, and the signed item counts. Cells are linear in the histories, so a withdrawal takes part in
the same sums as a negative history; the learnt ones aren't read again to make it. Items fall into blocks by code; a task has the parts of all histories that lie in two blocks, counts every cell between
them and passes on only a view of the cells: how many there are of each count, or each item's k most similar.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from retract.functions.lineage import cut
from retract.operators import zset
from retract.operators.cf import CFParams, prepare, top_k

#: Interactions of a block of items, blocks at least, pairs or cells of a matrix that are in memory at once.
BLOCK, BLOCKS, PAIRS = 12_000_000, 6, 1 << 22


def coded(vocabulary: DataFrame) -> DataFrame:
    """item_id, code: 0, 1, ... in the order of item_id."""
    items = vocabulary.select("item_id").where("item_id IS NOT NULL").distinct()
    return cut(items.select("item_id", (F.row_number().over(W.orderBy("item_id")) - 1).alias("code")))


@dataclass(frozen=True)
class LongCF:
    lists: DataFrame  # sign, codes
    items: DataFrame  # item_id, code
    params: CFParams

    @staticmethod
    def learn(h: DataFrame, vocabulary: DataFrame, params: CFParams = CFParams()) -> LongCF:
        """vocabulary: the items (item_id) of the model; others are left out."""
        if params.kind != "jaccard" or params.min_similarity > 0:
            raise ValueError("long histories have Jaccard similarities without a threshold")
        items = coded(vocabulary)
        return LongCF(cut(LongCF._lists(h, items, params, 1)), items, params)

    @staticmethod
    def _lists(h: DataFrame, items: DataFrame, params: CFParams, sign: int) -> DataFrame:
        """Codes are what moves, once, by user; caps look at the items' names again after that."""
        side = F.broadcast(items) if zset.small(items) else items
        moved = h.join(side, "item_id").select("user_id", "code").repartition("user_id").distinct()
        if params.user_cut is not None or params.item_cap is not None:
            moved = prepare(moved.join(side, "code"), params).join(side, "item_id")
        return moved.groupBy("user_id").agg(F.sort_array(F.collect_list("code")).alias("codes")).select(F.lit(sign).alias("sign"), "codes")

    def _changed(self, rows: DataFrame, sign: int) -> LongCF:
        return replace(self, lists=self.lists.unionByName(cut(self._lists(rows, self.items, self.params, sign))))

    def partial_fit(self, rows: DataFrame) -> LongCF:
        return self._changed(rows, 1)

    def forget(self, rows: DataFrame) -> LongCF:
        """The model without these users: rows are all their interactions."""
        return self._changed(rows, -1)

    def counts(self) -> DataFrame:
        """code, n of the items that are left."""
        n = self.lists.select("sign", F.explode("codes").alias("code")).groupBy("code").agg(F.sum("sign").cast("bigint").alias("n"))
        return n.withColumn("n", zset.nonnegative(F.col("n"), "n")).where("n > 0")

    def _met(self, view: Callable, kind: str) -> DataFrame:
        """view(blocks, a, b, lists of a, lists of b, signs) of each pair of blocks a <= b."""
        size, top = self.lists.agg(F.sum(F.size("codes")), F.max(F.element_at("codes", -1))).first()
        wide = max(BLOCKS, -(-(size or 0) // BLOCK))
        kept = np.uint16 if (top or 0) // wide < 1 << 16 else np.uint32
        cells = [(a, b) for a in range(wide) for b in range(a, wide)]
        spark, many = self.lists.sparkSession, len(cells)
        # a number for each pair of blocks that the exchange sends to a partition of its own
        place = dict(spark.range(64 * many).select(F.pmod(F.hash(F.col("id").cast("int")), F.lit(many)), F.col("id").cast("int")).collect())
        cells = {place.get(k, -1 - k): cell for k, cell in enumerate(cells)}

        def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for at in range(0, batch.num_rows, 500):
                    yield from parted(batch.slice(at, 500), wide, cells, kept)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            now, held = None, []
            for b in batches:
                cell = b.column("cell").to_numpy()
                edge = np.flatnonzero(np.r_[True, cell[1:] != cell[:-1]][: len(cell)]).tolist()
                for lo, hi in zip(edge, [*edge[1:], len(cell)]):
                    if held and cell[lo] != now:
                        yield from close(now, held)
                        held = []
                    now = int(cell[lo])
                    held.append(b.slice(lo, hi - lo))
            if held:
                yield from close(now, held)

        def close(cell: int, held: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            signs = np.concatenate([b.column("sign").to_numpy() for b in held])
            yield from view(wide, *cells[cell], *(Lists.of([b.column(c) for b in held], kept) for c in ("a", "b")), signs)

        parts = self.lists.mapInArrow(part, "cell int, sign int, a binary, b binary")
        return parts.repartition(many, "cell").sortWithinPartitions("cell").mapInArrow(run, kind)

    def cell_sizes(self) -> DataFrame:
        """c, cells: how many cells (item_a < item_b) have this count."""

        def view(wide: int, a: int, b: int, xs: Lists, ys: Lists, signs: np.ndarray) -> Iterator[pa.RecordBatch]:
            total = np.zeros(1, np.int64)
            for row, col, c in met(xs, ys, signs, a == b):
                more = np.bincount(c[row < col] if a == b else c)
                total = np.pad(total, (0, max(0, len(more) - len(total))))
                total[: len(more)] += more
            c = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(c), pa.array(total[c])], ["c", "cells"])

        return self._met(view, "c bigint, cells bigint").groupBy("c").agg(F.sum("cells").cast("bigint").alias("cells"))

    def similar_items(self, k: int = 10) -> DataFrame:
        """item_id, rank, other_id, s. Codes have the order of the items, so ties go to the smaller item."""
        table = self.counts().toArrow()
        n = np.zeros((pc.max(table.column("code")).as_py() if table.num_rows else -1) + 1, np.int64)
        n[table.column("code").to_numpy()] = table.column("n").to_numpy()

        def view(wide: int, a: int, b: int, xs: Lists, ys: Lists, signs: np.ndarray) -> Iterator[pa.RecordBatch]:
            for (i, rows), (j, cols) in [((a, xs), (b, ys)), ((b, ys), (a, xs))][: 1 + (a != b)]:
                for row, col, c in met(rows, cols, signs, a == b):
                    row, col, s = best(row, col, c, n[i::wide], n[j::wide], k)
                    yield pa.RecordBatch.from_arrays([pa.array((row * wide + i).astype(np.int32)), pa.array((col * wide + j).astype(np.int32)), pa.array(s)], ["code", "other", "s"])

        near = top_k(self._met(view, "code int, other int, s double"), "code", "s", "other", k)
        side = F.broadcast(self.items) if zset.small(self.items) else self.items
        other = side.select(F.col("item_id").alias("other_id"), F.col("code").alias("other"))
        return near.join(side, "code").join(other, "other").select("item_id", "rank", "other_id", "s")


def parted(batch: pa.RecordBatch, wide: int, cells: dict[int, tuple[int, int]], kept: type) -> Iterator[pa.RecordBatch]:
    """For each pair of blocks the histories that have items in both: cell, sign, and their places in the blocks as bytes."""
    lists, sign = batch.column("codes"), batch.column("sign")
    codes = lists.flatten().to_numpy()
    owner = np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy())
    block = codes % wide
    bits, sizes = [], []
    for k in range(wide):
        mine = block == k
        count = np.bincount(owner[mine], minlength=len(lists))
        at = np.r_[0, np.cumsum(count * np.dtype(kept).itemsize)].astype(np.int32)
        bits.append(pa.Array.from_buffers(pa.binary(), len(lists), [None, pa.py_buffer(at), pa.py_buffer((codes[mine] // wide).astype(kept))]))
        sizes.append(count)
    for cell, (a, b) in cells.items():
        both = np.flatnonzero(sizes[a] > 1 if a == b else (sizes[a] > 0) & (sizes[b] > 0))
        if len(both):
            take = pa.array(both)
            second = pa.nulls(len(both), pa.binary()) if a == b else bits[b].take(take)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(both), cell, np.int32)), sign.take(take), bits[a].take(take), second], ["cell", "sign", "a", "b"])


@dataclass(frozen=True)
class Lists:
    """The parts of histories in a block, one after another."""

    flat: np.ndarray
    size: np.ndarray

    @staticmethod
    def of(arrays: list[pa.Array], kept: type) -> Lists:
        flat, size = [], []
        for x in arrays:
            at = np.frombuffer(x.buffers()[1], np.int32)[x.offset : x.offset + len(x) + 1]
            flat.append(np.frombuffer(x.buffers()[2] or b"", np.uint8)[at[0] : at[-1]])
            size.append(np.diff(at) // np.dtype(kept).itemsize)
        return Lists(np.concatenate(flat).view(kept), np.concatenate(size).astype(np.int64))


def met(xs: Lists, ys: Lists, signs: np.ndarray, diagonal: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """row, col, c of all cells between two blocks, each row whole, sorted within the rows; a diagonal block meets itself, each cell from both ends. Rows with many pairs are counted in a matrix, the others by sorting."""
    ys = xs if diagonal else ys
    if not len(xs.flat) or not len(ys.flat):
        return
    width = int(ys.flat.max()) + 1
    first = np.r_[0, np.cumsum(ys.size)[:-1]]
    order = np.argsort(xs.flat, kind="stable")
    owner = np.repeat(np.arange(len(xs.size), dtype=np.int32), xs.size)[order]
    posted = np.bincount(xs.flat)
    start = np.r_[0, np.cumsum(posted)]
    pairs = np.diff(np.r_[0, np.cumsum(ys.size[owner])][start])
    heavy = pairs >= width // 4
    for rows in (np.flatnonzero(heavy), np.flatnonzero(~heavy & (pairs > 0))):
        dense = len(rows) and heavy[rows[0]]
        at, sums = 0, np.cumsum(pairs[rows])
        while at < len(rows):
            most = max(1, PAIRS // width) if dense else min(int(np.searchsorted(sums, (sums[at - 1] if at else 0) + PAIRS)) - at, (1 << 31) // width - 1)
            mine = rows[at : at + max(1, most)]
            at += len(mine)
            entries = np.repeat(start[mine] - np.r_[0, np.cumsum(posted[mine])[:-1]], posted[mine]) + np.arange(posted[mine].sum())
            row = np.repeat(np.arange(len(mine)), posted[mine])
            key, c = counted(row, owner[entries], ys, first, width, signs, len(mine) if dense else 0)
            row, col = mine[key // width], key % width
            if diagonal:
                other = row != col
                row, col, c = row[other], col[other], c[other]
            yield row, col, c


def counted(row: np.ndarray, owner: np.ndarray, ys: Lists, first: np.ndarray, width: int, signs: np.ndarray, dense: int) -> tuple[np.ndarray, np.ndarray]:
    """The cells (row * width + col) in order and their counts, of rows that meet the lists of their owners; dense: the number of rows, if a matrix of them counts."""

    def pieces(row: np.ndarray, owner: np.ndarray) -> Iterator[np.ndarray]:
        size = ys.size[owner]
        sums = np.cumsum(size)
        lo = 0
        while lo < len(row):
            hi = max(lo + 1, int(np.searchsorted(sums, (sums[lo - 1] if lo else 0) + PAIRS, "right")))
            n = size[lo:hi]
            place = np.repeat((first[owner[lo:hi]] - (sums[lo:hi] - n) + (sums[lo - 1] if lo else 0)).astype(np.int32), n) + np.arange(n.sum(), dtype=np.int32)
            yield np.repeat((row[lo:hi] * width).astype(np.int32), n) + ys.flat[place].astype(np.int32)
            lo = hi

    def sums(side: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if dense:
            total = np.zeros(dense * width, np.int64)
            for key in pieces(row[side], owner[side]):
                total += np.bincount(key, minlength=len(total))
            return (key := np.flatnonzero(total)), total[key]
        key = np.concatenate([np.zeros(0, np.int32), *pieces(row[side], owner[side])])
        key.sort()
        edge = np.flatnonzero(np.r_[True, key[1:] != key[:-1]][: len(key)])
        return key[edge].astype(np.int64), np.diff(np.r_[edge, len(key)])

    gone = signs[owner] < 0
    if not gone.any():
        return sums(slice(None))
    key, c = sums(~gone)
    less, by = sums(gone)
    place = np.searchsorted(key, less)
    if len(less) and (not len(key) or (key[np.minimum(place, len(key) - 1)] != less).any() or (c[place] < by).any()):
        raise zset.NegativeCountError(zset.NOT_LEARNT.format("c"))
    c[place] -= by
    return key[c > 0], c[c > 0]


def best(row: np.ndarray, col: np.ndarray, c: np.ndarray, n_row: np.ndarray, n_col: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """row, col, s of the k largest Jaccard similarities of each row: sorted numbers of 40 bits tell what can be among them, ties included, and these are compared by s and column."""
    if not len(row):
        return row, col, np.zeros(0)
    s = c / (n_row[row] + n_col[col] - c)
    edge = np.flatnonzero(np.r_[True, row[1:] != row[:-1]])
    size = np.diff(np.r_[edge, len(row)])
    packed = (np.repeat(np.arange(len(edge), dtype=np.int64), size) << 41) + ((1 - s) * (1 << 40)).astype(np.int64)
    bound = np.sort(packed)[edge + np.minimum(size, k) - 1]
    may = np.flatnonzero(packed <= np.repeat(bound, size))
    may = may[np.lexsort((col[may], -s[may], row[may]))]
    r = row[may]
    head = np.flatnonzero(np.r_[True, r[1:] != r[:-1]])
    may = may[np.arange(len(r)) - np.repeat(head, np.diff(np.r_[head, len(r)])) < k]
    return row[may], col[may], s[may]
