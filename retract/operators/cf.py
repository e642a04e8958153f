"""Item-based collaborative filtering that forgets.

State: item counts and the upper triangle of the co-occurrence matrix, both exact integers. Similarities are a view, so a pair counts as refreshed
as soon as its counts are; this also refreshes pairs of which only one end is in the withdrawn history, at either end.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from retract.functions.lineage import cut
from retract.functions.similarity import score
from retract.operators import zset


@dataclass(frozen=True)
class CFParams:
    kind: str = "jaccard"
    user_cut: int | None = None  # interactions kept a user, chosen by hash (the reference cuts at 500); None keeps all
    item_cap: float | None = None  # share of (user, item) pairs kept, by hash: membership doesn't depend on other users
    min_similarity: float = 0.0
    seed: str = "42"


def prepare(h: DataFrame, params: CFParams) -> DataFrame:
    """Distinct interactions after the caps. Both caps look at one user only, so they are the same before and after others leave."""
    h = h.select("user_id", "item_id").distinct()
    mark = F.md5(F.concat(F.col("user_id").cast("string"), F.lit("-"), F.col("item_id").cast("string"), F.lit("-" + params.seed)))
    if params.item_cap is not None:
        h = h.where(F.conv(F.substring(mark, 1, 8), 16, 10).cast("bigint") < F.lit(int(params.item_cap * (1 << 32))))
    if params.user_cut is not None:
        rank = F.row_number().over(W.partitionBy("user_id").orderBy(mark, "item_id"))
        h = h.withColumn("_rank", rank).where(F.col("_rank") <= params.user_cut).drop("_rank")
    return h


def item_counts(h: DataFrame) -> DataFrame:
    return h.groupBy("item_id").agg(F.count(F.lit(1)).alias("n"))


def pairs(h: DataFrame) -> DataFrame:
    """item_a < item_b of each user, by one shuffle by user: a history becomes a sorted array, and pairs come from the array."""
    lists = h.groupBy("user_id").agg(F.sort_array(F.collect_set("item_id")).alias("items")).where("size(items) > 1")
    heads = lists.select("user_id", "items", F.posexplode("items").alias("p", "item_a")).where("p < size(items) - 1")
    return heads.select("user_id", "item_a", F.explode(F.expr("slice(items, p + 2, size(items))")).alias("item_b"))


def cooccurrences(h: DataFrame) -> DataFrame:
    return pairs(h).groupBy("item_a", "item_b").agg(F.count(F.lit(1)).alias("c"))


def cooccurrences_selfjoin(h: DataFrame) -> DataFrame:
    """The same cells by a self-join on the user: the plan of the declarative dataflow."""
    a, b = h.select("user_id", F.col("item_id").alias("item_a")), h.select("user_id", F.col("item_id").alias("item_b"))
    return a.join(b, "user_id").where("item_a < item_b").groupBy("item_a", "item_b").agg(F.count(F.lit(1)).alias("c"))


def cooccurrences_around(h: DataFrame, items: DataFrame) -> DataFrame:
    """The cells that have one of these items at either end: only partners of these items in a history make pairs."""
    items = items.select(F.col("item_id").alias("_item")).distinct()
    items = F.broadcast(items) if zset.small(items) else items
    marked = h.join(items, h["item_id"] == F.col("_item"), "left")
    lists = marked.groupBy("user_id").agg(F.collect_set("item_id").alias("items"), F.collect_set("_item").alias("mine")).where("size(mine) > 0 AND size(items) > 1")
    heads = lists.select("items", "mine", F.explode("mine").alias("_a")).select("mine", "_a", F.explode("items").alias("_b"))
    once = heads.where("_a != _b AND (_a < _b OR NOT array_contains(mine, _b))")
    return once.groupBy(F.least("_a", "_b").alias("item_a"), F.greatest("_a", "_b").alias("item_b")).agg(F.count(F.lit(1)).alias("c"))


#: Items up to which histories meet as rows of a matrix, and cells of a product.
DENSE_ITEMS, CELLS = 2048, 1 << 21
#: Users of a group; histories of a group are in memory as lists.
GROUP = 40_000
#: Users that ask for their most similar at once, the first users that these meet and the most.
ASKED, FIRST, COLUMNS = 256, 1024, 4096


def few_items(items: DataFrame) -> pa.Array | None:
    """item_id in order, on the driver, if there are at most DENSE_ITEMS."""
    ids = items.select("item_id").where("item_id IS NOT NULL").distinct().orderBy("item_id").limit(DENSE_ITEMS + 1).toArrow().column(0).combine_chunks()
    return ids if len(ids) <= DENSE_ITEMS else None


def lists_of(h: DataFrame) -> DataFrame:
    return h.groupBy("user_id").agg(F.collect_set("item_id").alias("items"))


def packed(lists: DataFrame, ids: pa.Array) -> DataFrame:
    """user_id, items: the places among ids, two bytes each."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            items = b.column("items")
            codes = pc.index_in(items.flatten(), value_set=ids)
            known = codes.is_valid().to_numpy(zero_copy_only=False)
            owner = np.repeat(np.arange(b.num_rows), items.value_lengths().to_numpy())[known]
            at = np.r_[0, np.cumsum(2 * np.bincount(owner, minlength=b.num_rows))].astype(np.int32)
            yield pa.RecordBatch.from_arrays([b.column("user_id"), pa.Array.from_buffers(pa.binary(), b.num_rows, [None, pa.py_buffer(at), pa.py_buffer(codes.drop_null().to_numpy().astype(np.uint16))])], ["user_id", "items"])

    return lists.select("user_id", "items").mapInArrow(run, f"user_id {dict(lists.dtypes)['user_id']}, items binary")


def dense_rows(lists: pa.ListArray | pa.BinaryArray, ids: pa.Array, kind: type = np.float32) -> np.ndarray:
    """0 or 1 of each list (or packed list) and item; items that aren't among ids have no column."""
    out = np.zeros((len(lists), len(ids)), kind)
    if pa.types.is_binary(lists.type):
        at = np.frombuffer(lists.buffers()[1], np.int32)[lists.offset : lists.offset + len(lists) + 1]
        codes = np.frombuffer(lists.buffers()[2] or b"", np.uint8)[at[0] : at[-1]].view(np.uint16)
        out[np.repeat(np.arange(len(lists)), np.diff(at) // 2), codes] = 1
        return out
    codes = pc.index_in(lists.flatten(), value_set=ids)
    known = codes.is_valid().to_numpy(zero_copy_only=False)
    owner = np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy())
    out[owner[known], codes.drop_null().to_numpy()] = 1
    return out


def best_columns(score: np.ndarray, valid: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows, columns and ranks of the k largest valid scores of each row: ties go to the first column."""
    held = np.where(valid, score, -np.inf)
    bound = np.partition(held, held.shape[1] - k, axis=1)[:, held.shape[1] - k] if held.shape[1] > k else np.full(len(held), -np.inf)
    i, j = np.nonzero((held >= bound[:, None]) & valid)
    order = np.lexsort((j, -held[i, j], i))
    i, j = i[order], j[order]
    rank = np.arange(len(i)) - np.searchsorted(i, i)
    return i[rank < k], j[rank < k], rank[rank < k] + 1


def most_similar(q_users: np.ndarray, q: np.ndarray, users: np.ndarray, sides: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, column and Jaccard similarity of the k most similar of each row, never itself, ties to the first column. sides: columns of 0 and 1, and the number of ones in each. A later column has to be strictly better
    than the k-th best so far, c / (n_q + n) > c_k / (n_q + n_k), which as c (n_q + n_k) - c_k n > c_k n_q is one product of whole numbers, exact below 2^24."""
    own = q.sum(1).astype(float)
    i, j, s = np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0)
    c_k, n_k = np.zeros(len(q)), np.zeros(len(q))
    lo, width = 0, FIRST
    while lo < len(users):
        hi = min(len(users), lo + width)
        n = sides[-1, lo:hi].astype(float)
        if not lo:
            c = q @ sides[:-1, :hi]
            at = best_columns(c / (own[:, None] + n[None] - c), (c > 0) & (q_users[:, None] != users[None, :hi]), k)
            row, col = at[0], at[1]
            both = c[row, col].astype(float)
        else:
            times = own + n_k
            ahead = np.concatenate([q * times[:, None].astype(np.float32), -c_k[:, None].astype(np.float32)], 1) @ sides[:, lo:hi]
            at = np.flatnonzero(ahead > (c_k * own).astype(np.float32)[:, None])
            row, col = at // (hi - lo), at % (hi - lo)
            other = q_users[row] != users[lo + col]
            at, row, col = at[other], row[other], col[other]
            both = np.rint((ahead.ravel()[at] + c_k[row] * n[col]) / times[row])
        i, j, s = np.concatenate([i, row]), np.concatenate([j, col + lo]), np.concatenate([s, both / (own[row] + n[col] - both)])
        order = np.lexsort((j, -s, i))
        order = order[np.arange(len(i)) - np.searchsorted(i[order], i[order]) < k]
        i, j, s = i[order], j[order], s[order]
        last = np.searchsorted(i, np.arange(len(q))) + k - 1
        full = np.flatnonzero(last < np.searchsorted(i, np.arange(len(q)), "right"))
        n_k[full] = sides[-1, j[last[full]]]
        c_k[full] = np.rint(s[last[full]] * (own[full] + n_k[full]) / (1 + s[last[full]]))
        lo, width = hi, min(COLUMNS, 3 * hi)
    return i, j, s


def rounded(x: np.ndarray, digits: int) -> np.ndarray:
    return np.floor(x * 10.0**digits + 0.5) / 10.0**digits


def ranked(users: pa.Array, ids: pa.Array, score: np.ndarray, valid: np.ndarray, k: int) -> pa.RecordBatch:
    i, j, rank = best_columns(score, valid, k)
    return pa.RecordBatch.from_arrays([users.take(pa.array(i)), pa.array(rank.astype(np.int32)), ids.take(pa.array(j)), pa.array(score[i, j])], ["user_id", "rank", "item_id", "score"])


def ranked_kind(h: DataFrame) -> str:
    kinds = dict(h.dtypes)
    return f"user_id {kinds['user_id']}, rank int, item_id {kinds['item_id']}, score double"


def users_met(lists: DataFrame, ids: pa.Array, k: int | None) -> DataFrame:
    """user_a < user_b, c, n_a, n_b, s (Jaccard) of all users with an item in common, or with k each user's k most similar (user_id, near, s) within each cell. Groups of users meet groups of
    users as matrix products in Arrow batches, so a history is written as often as there are groups, and no pair is shuffled."""
    wide = max(4, -(-lists.count() // GROUP))
    mine, other = F.pmod(F.xxhash64("user_id"), F.lit(wide)).cast("int"), F.explode(F.sequence(F.lit(0), F.lit(wide - 1)))
    spread = lists.select("user_id", "items", mine.alias("mine"), other.alias("other"))
    place = lambda query: spread.where(F.lit(True) if k else F.col("other") <= F.col("mine") if query else F.col("other") >= F.col("mine")).select(
        (F.col("other") * wide + F.col("mine") if query else F.col("mine") * wide + F.col("other")).alias("cell"), F.lit(query).alias("query"), "user_id", "items")
    parts = place(False).unionByName(place(True)).repartition(min(wide * wide, 4096), "cell").sortWithinPartitions("cell", "query")

    def block(asked: pa.RecordBatch, users: np.ndarray, x: np.ndarray, n: np.ndarray, diagonal: bool) -> pa.RecordBatch:
        q_users, q = asked.column("user_id").to_numpy(), dense_rows(asked.column("items"), ids)
        if k:
            i, j, s = most_similar(q_users, q, users, x, k)
            return pa.RecordBatch.from_arrays([pa.array(q_users[i]), pa.array(users[j]), pa.array(s)], ["user_id", "near", "s"])
        c = q @ x.T
        i, j = np.nonzero((c > 0) & (q_users[:, None] < users[None]) if diagonal else c > 0)
        both, turn = c[i, j].astype(np.int64), q_users[i] > users[j]
        pick = lambda a, b: (np.where(turn, b, a), np.where(turn, a, b))
        (a, b), (n_a, n_b) = pick(q_users[i], users[j]), pick(q.sum(1).astype(np.int64)[i], n.astype(np.int64)[j])
        return pa.RecordBatch.from_arrays([pa.array(v) for v in (a, b, both, n_a, n_b, both / (n_a + n_b - both))], ["user_a", "user_b", "c", "n_a", "n_b", "s"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell, held, stored = None, [], None
        for b in batches:
            cells, query = b.column("cell").to_numpy(), b.column("query").to_numpy(zero_copy_only=False).astype(bool)
            edge = np.flatnonzero(np.r_[True, (cells[1:] != cells[:-1]) | (query[1:] != query[:-1])][: len(cells)])
            for lo, hi in zip(edge.tolist(), np.append(edge[1:], len(cells)).tolist()):
                part = b.slice(lo, hi - lo)
                if cells[lo] != cell:
                    cell, held, stored = cells[lo], [], None
                if not query[lo]:
                    held.append(part)
                    continue
                if held:
                    t = pa.Table.from_batches(held).combine_chunks().sort_by("user_id")  # ties: the smaller id stands first
                    stored, held = (t.column("user_id").to_numpy(), t.column("items").combine_chunks()), []
                if stored is None:
                    continue
                users, items = stored
                # as many stored users at once as make 64 MB of columns; the k best of the parts meet later
                width = max(256, (1 << 24) // max(1, len(ids)))
                for v in range(0, len(users), width):
                    x = dense_rows(items.slice(v, width), ids)
                    n = x.sum(1).astype(float)
                    step = ASKED if k else max(1, CELLS // len(x))
                    x = np.concatenate([x, n[:, None].astype(np.float32)], 1).T.copy() if k else x
                    for at in range(0, hi - lo, step):
                        yield block(part.slice(at, step), users[v : v + width], x, n, cell // wide == cell % wide)

    kind = dict(lists.dtypes)["user_id"]
    return parts.mapInArrow(run, f"user_id {kind}, near {kind}, s double" if k else f"user_a {kind}, user_b {kind}, c bigint, n_a bigint, n_b bigint, s double")


def similarity(cooc: DataFrame, counts: DataFrame, kind: str = "jaccard", users: int | None = None) -> DataFrame:
    """item_a, item_b, c, n_a, n_b, s. The counts, 16 bytes an item, are broadcast if they pass the size check, so the cells needn't move; else both sides are shuffled."""
    counts = cut(counts)
    side = F.broadcast if zset.small(counts) else lambda df: df
    a = counts.select(F.col("item_id").alias("item_a"), F.col("n").alias("n_a"))
    b = counts.select(F.col("item_id").alias("item_b"), F.col("n").alias("n_b"))
    joined = cooc.join(side(a), "item_a").join(side(b), "item_b")
    u = F.lit(users).cast("bigint") if users is not None else None
    return joined.select("item_a", "item_b", "c", "n_a", "n_b", score(kind, F.col("c"), F.col("n_a"), F.col("n_b"), u).alias("s"))


def both_ways(sim: DataFrame) -> DataFrame:
    """item_id, other_id, s for either end."""
    return sim.select(F.col("item_a").alias("item_id"), F.col("item_b").alias("other_id"), "s").union(sim.select("item_b", "item_a", "s"))


def top_k(rows: DataFrame, by: str, value: str, then: str, k: int) -> DataFrame:
    """rank 1..k within `by`, largest value first; ties by `then`."""
    w = W.partitionBy(by).orderBy(F.col(value).desc(), F.col(then))
    return rows.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


@dataclass(frozen=True)
class CFModel:
    cooc: DataFrame
    counts: DataFrame
    params: CFParams
    users: int | None = None
    at_rest: bool = True  # the tables are files, not plans that are still to run

    @staticmethod
    def learn(h: DataFrame, params: CFParams = CFParams(), around: DataFrame | None = None) -> CFModel:
        """around: items, for a model that has only the cells of these; its counts are those of all items."""
        h = prepare(h, params)
        users = h.select("user_id").distinct().count() if params.kind == "llr" else None
        return CFModel(cooccurrences(h) if around is None else cooccurrences_around(h, around), item_counts(h), params, users, False)

    def _changed(self, rows: DataFrame, sign: int) -> CFModel:
        h = prepare(rows, self.params)
        pair = zset.delta(pairs(h).select("item_a", "item_b"), sign)
        item = zset.delta(h.select("item_id"), sign)
        users = self.users + sign * h.select("user_id").distinct().count() if self.users is not None else None
        return self._merged(pair, item, sign > 0, users)

    def _merged(self, pair: DataFrame, item: DataFrame, adds: bool, users: int | None) -> CFModel:
        cooc = zset.merged(self.cooc, pair, ["item_a", "item_b"], "c", adds, self.at_rest)
        counts = zset.merged(self.counts, item, ["item_id"], "n", adds, self.at_rest)
        return replace(self, cooc=cooc, counts=counts, users=users, at_rest=False)

    def partial_fit(self, rows: DataFrame) -> CFModel:
        """The model with more users; the rows of a mini-batch of users are summed first."""
        return self._changed(rows, 1)

    def forget(self, rows: DataFrame) -> CFModel:
        """The model without these users: rows are all their interactions. The training set isn't read."""
        return self._changed(rows, -1)

    def forget_interactions(self, rows: DataFrame, history: DataFrame) -> CFModel:
        """Remove single interactions. `history` is what the model has of the same users, the removed rows included; with a user cut, items that enter in
        place of removed ones are added."""
        old = prepare(history, self.params)
        new = prepare(history.select("user_id", "item_id").distinct().join(rows.select("user_id", "item_id").distinct(), ["user_id", "item_id"], "left_anti"), self.params)
        cols = ["item_a", "item_b"]
        pair = zset.delta(pairs(old).select(*cols), -1).union(zset.delta(pairs(new).select(*cols), 1))
        item = zset.delta(old.select("item_id"), -1).union(zset.delta(new.select("item_id"), 1))
        adds = self.params.user_cut is not None
        return self._merged(pair, item, adds, self.users)

    def similarity(self) -> DataFrame:
        s = similarity(self.cooc, self.counts, self.params.kind, self.users)
        return s.where(F.col("s") >= self.params.min_similarity) if self.params.min_similarity > 0 else s

    def affected(self, history: DataFrame, refresh: str = "symmetric") -> DataFrame:
        """Cells (item_a, item_b) whose similarity a withdrawal of this history can change. symmetric: with an item of it at either end; rows_only: with the item as the row's own, the lower one,
        as if rows were refreshed and not their mirror images (an ablation: what it misses is stale)."""
        items = history.select(F.col("item_id").alias("gone")).distinct()
        items = F.broadcast(items) if zset.small(items) else items
        ends = ["item_a", "item_b"] if refresh == "symmetric" else ["item_a"]
        cells = [self.cooc.join(items, self.cooc[e] == F.col("gone"), "left_semi") for e in ends]
        return cells[0].select("item_a", "item_b") if len(cells) == 1 else cells[0].union(cells[1]).select("item_a", "item_b").distinct()

    def similar_items(self, k: int = 10, items: list | None = None) -> DataFrame:
        """item_id, rank, other_id, s. An item is never its own partner."""
        rows = both_ways(self.similarity())
        if items is not None:
            rows = rows.where(F.col("item_id").isin(items))
        return top_k(rows, "item_id", "s", "other_id", k).select("item_id", "rank", "other_id", "s")

    def recommend(self, histories: DataFrame, k: int = 10, normalize: bool = False, digits: int = 6) -> DataFrame:
        """user_id, rank, item_id, score: the sum of similarities to the user's items, for items the user hasn't; normalised by the number of items that
        contribute. Scores are rounded before ranking, so that the order of summation can't change ranks. Histories over few items meet the similarities as matrices, one row a user; else
        users and partners are joined."""
        ids = few_items(self.counts)
        if ids is not None:
            cells = self.similarity().select("item_a", "item_b", "s").toArrow()
            a, b = (pc.index_in(cells.column(c).combine_chunks(), value_set=ids).to_numpy() for c in ("item_a", "item_b"))
            sim = np.zeros((len(ids), len(ids)))
            there = np.zeros((len(ids), len(ids)), np.float32)
            sim[a, b] = sim[b, a] = cells.column("s").to_numpy()
            there[a, b] = there[b, a] = 1

            def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                for batch in batches:
                    step = max(1, CELLS // max(1, len(ids)))
                    for part in (batch.slice(at, step) for at in range(0, batch.num_rows, step)):
                        own = dense_rows(part.column("items"), ids)
                        n = own @ there
                        score = own.astype(float) @ sim
                        if normalize:
                            score /= np.maximum(n, 1)
                        yield ranked(part.column("user_id"), ids, rounded(score, digits), (n > 0) & (own == 0), k)

            return lists_of(histories).mapInArrow(run, ranked_kind(histories))
        near = histories.select("user_id", "item_id").distinct().join(both_ways(self.similarity()), "item_id")
        total = F.sum("s") / F.count("s") if normalize else F.sum("s")
        sums = near.groupBy("user_id", "other_id").agg(F.round(total, digits).alias("score")).withColumnRenamed("other_id", "item_id")
        unseen = sums.join(histories.select("user_id", "item_id").distinct(), ["user_id", "item_id"], "left_anti")
        return top_k(unseen, "user_id", "score", "item_id", k).select("user_id", "rank", "item_id", "score")

    def state(self) -> dict[str, DataFrame]:
        return {"cooc": self.cooc, "counts": self.counts}


def refreshed(stored: DataFrame, model: CFModel, history: DataFrame, refresh: str = "symmetric") -> DataFrame:
    """Stored directed similarities (item_id, other_id, s) after a withdrawal: only cells of the withdrawn history's items are computed again and put in place of the old ones; `model` has
    the counts after the withdrawal. symmetric refreshes cells with such an item at either end; rows_only only the rows of these items, which leaves their mirror images stale."""
    items = history.select(F.col("item_id").alias("gone")).distinct()
    items = F.broadcast(items) if zset.small(items) else items
    touched = lambda df, x: df.join(items, df[x] == F.col("gone"), "left_semi")
    kept = stored.join(items, stored["item_id"] == F.col("gone"), "left_anti")
    if refresh == "symmetric":
        kept = kept.join(items, kept["other_id"] == F.col("gone"), "left_anti")
    cooc = touched(model.cooc, "item_a").union(touched(model.cooc, "item_b")).distinct()
    fresh = both_ways(similarity(cooc, model.counts, model.params.kind, model.users))
    if refresh == "rows_only":
        fresh = touched(fresh, "item_id")
    else:
        fresh = fresh.distinct()
    return kept.unionByName(fresh.select("item_id", "other_id", "s"))


def stale_mirror_cells(stale: CFModel, fresh: CFModel, items: DataFrame) -> DataFrame:
    """Directed cells that stay wrong if only the rows of the withdrawn user's items are refreshed: those of other items that point to one of them
    and changed."""
    old, new = both_ways(stale.similarity()), both_ways(fresh.similarity()).withColumnRenamed("s", "s_new")
    gone = items.select(F.col("item_id").alias("gone")).distinct()
    cells = old.join(new, ["item_id", "other_id"], "left").where(~F.col("s").eqNullSafe(F.col("s_new")))
    return cells.join(gone, cells["item_id"] == gone["gone"], "left_anti").select("item_id", "other_id", "s", "s_new")


def user_similarity(h: DataFrame, kind: str = "jaccard") -> DataFrame:
    """user_a, user_b, c, n_a, n_b, s: the same computation with users and items exchanged. Its pairs grow with the square of the users of an item; over few items they come from matrix products
    (Jaccard of users with whole numbers as ids) and none is shuffled."""
    h = prepare(h, CFParams())
    ids = matrix_items(h) if kind == "jaccard" else None
    if ids is not None:
        return users_met(lists_of(h.where("item_id IS NOT NULL AND user_id IS NOT NULL")), ids, None)
    turned = h.select(F.col("item_id").alias("user_id"), F.col("user_id").alias("item_id"))
    s = similarity(cooccurrences(turned), item_counts(turned), kind)
    return s.withColumnsRenamed({"item_a": "user_a", "item_b": "user_b"})


def matrix_items(h: DataFrame) -> pa.Array | None:
    return few_items(h) if dict(h.dtypes)["user_id"] in ("bigint", "int") else None


def recommend_by_users(h: DataFrame, neighbours: int = 10, k: int = 10, digits: int = 6) -> DataFrame:
    """user_id, rank, item_id, score: items of the most similar users, weighted by similarity, that the user hasn't."""
    ids = matrix_items(h)
    if ids is not None:
        lists = cut(packed(lists_of(h.where("item_id IS NOT NULL AND user_id IS NOT NULL")), ids))
        near = top_k(users_met(lists, ids, neighbours), "user_id", "s", "near", neighbours).select("user_id", "near", "s")
        theirs = near.join(lists.withColumnRenamed("user_id", "near"), "near").groupBy("user_id").agg(F.sort_array(F.collect_list(F.struct("s", "near", "items"))).alias("theirs"))
        mine = lists.join(theirs, "user_id")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                step = max(1, CELLS // max(1, len(ids) * neighbours))
                for part in (batch.slice(at, step) for at in range(0, batch.num_rows, step)):
                    own, all_ = dense_rows(part.column("items"), ids), part.column("theirs")
                    weight, rows = all_.flatten().field("s").to_numpy(), dense_rows(all_.flatten().field("items"), ids, float)
                    at = np.r_[0, np.cumsum(all_.value_lengths().to_numpy())[:-1]]
                    score, there = np.add.reduceat(rows * weight[:, None], at), np.add.reduceat(rows, at)
                    yield ranked(part.column("user_id"), ids, rounded(score, digits), (there > 0) & (own == 0), k)

        return mine.select("user_id", "items", "theirs").mapInArrow(run, ranked_kind(h))
    sim = user_similarity(h).select("user_a", "user_b", "s")
    ways = sim.select(F.col("user_a").alias("user_id"), F.col("user_b").alias("near"), "s").union(sim.select("user_b", "user_a", "s"))
    near = top_k(ways, "user_id", "s", "near", neighbours).select("user_id", "near", "s")
    theirs = h.select(F.col("user_id").alias("near"), "item_id").distinct()
    sums = near.join(theirs, "near").groupBy("user_id", "item_id").agg(F.round(F.sum("s"), digits).alias("score"))
    unseen = sums.join(h.select("user_id", "item_id").distinct(), ["user_id", "item_id"], "left_anti")
    return top_k(unseen, "user_id", "score", "item_id", k).select("user_id", "rank", "item_id", "score")
