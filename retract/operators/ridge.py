"""Ridge regression that forgets.

State: z = X'y, the QR factor of G + lambda I, and G itself for repair; state() and from_state() keep it as one row. Sums are held as two numbers each, the second what the first
has no digits for, so G and z of whole numbers below 2**53 are exact up to about 2**100. Learning is one pass that reduces to d * d numbers by tree aggregation. Forgetting a row is a rank-one change of the factor on the driver; rows stream to it one by one.

Defined cases: rows without a target, without features, or with a null among them take no part; an empty table can't be learnt unless its number of columns is
given (EmptyTrainingError); removing more rows than there are fails (TooManyRemovedError); removing none changes nothing; repeated rows count each.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class EmptyTrainingError(ValueError):
    """No complete row, and no number of columns."""


class RankLossError(ValueError):
    """A diagonal cell of R is too small to solve with."""


class TooManyRemovedError(ValueError):
    """More rows are to leave than were learnt."""


STATE_KIND = "g string, m bigint, v array<double>, rest array<double>"
#: Rows of one product, and the bits of a limb: sums of so many products of two limbs stay below 2**53.
CHUNK, LIMB = 8192, 20
#: A sum of doubles: the nearest double, and the rest.
Sum = tuple[np.ndarray, np.ndarray]


def two_sum(a: np.ndarray, b: np.ndarray) -> Sum:
    """a + b rounded, and the rounding error."""
    s = a + b
    t = s - a
    return s, (a - (s - t)) + (b - t)


def added(a: Sum, b: Sum, sign: int = 1) -> Sum:
    s, e = two_sum(a[0], sign * b[0])
    t, f = two_sum(a[1], sign * b[1])
    s, e = two_sum(s, e + t)
    return two_sum(s, e + f)


def nothing(d: int) -> Sum:
    return np.zeros(d * d + d), np.zeros(d * d + d)


def products(x: np.ndarray, y: np.ndarray) -> Sum:
    """X'X and X'y as one flat sum. Whole numbers that are too large for a product in doubles are cut into limbs, each pair of which is."""
    total = nothing(x.shape[1])
    for at in range(0, len(y), CHUNK):
        cols = np.column_stack((x[at : at + CHUNK], y[at : at + CHUNK]))
        most = np.abs(cols).max()
        limbs = [cols]
        if most < 2.0**53 and most * most * len(cols) >= 2.0**53 and (np.rint(cols) == cols).all():
            limbs = []
            while cols.any():
                high = np.rint(cols / 2.0**LIMB)
                limbs.append(cols - high * 2.0**LIMB)
                cols = high
        for i, a in enumerate(limbs):
            for j, b in enumerate(limbs):
                part = (a[:, :-1].T @ b) * 2.0 ** (LIMB * (i + j))
                flat = np.concatenate((part[:, :-1].ravel(), part[:, -1]))
                total = added(total, (flat, np.zeros(len(flat))))
    return total


def packed(total: dict[str, tuple[int, Sum]]) -> pa.RecordBatch:
    groups = pa.array(list(total), pa.string())
    counts = pa.array([m for m, _ in total.values()], pa.int64())
    sums = [pa.array([v[k].tolist() for _, v in total.values()], pa.list_(pa.float64())) for k in (0, 1)]
    return pa.RecordBatch.from_arrays([groups, counts, *sums], ["g", "m", "v", "rest"])


def gram_partials(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row a partition and group: group, m, and G, z as one array of d * d + d numbers, with their rests. The list column is one flat array, so a batch costs a few matrix products a group."""
    total: dict[str, tuple[int, Sum]] = {}
    for b in batches:
        if not b.num_rows:
            continue
        x = b.column("x").flatten().to_numpy(zero_copy_only=False).reshape(b.num_rows, -1)
        y = b.column("y").to_numpy(zero_copy_only=False)
        coded = b.column("g").dictionary_encode()
        names, code = coded.dictionary.to_pylist(), coded.indices.to_numpy(zero_copy_only=False)
        for k, name in enumerate(names):
            mine = slice(None) if len(names) == 1 else code == k
            xs, ys = x[mine], y[mine]
            m, before = total.get(name) or (0, nothing(x.shape[1]))
            total[name] = (m + len(ys), added(before, products(xs, ys)))
    if total:
        yield packed(total)


def summed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total: dict[str, tuple[int, Sum]] = {}
    for b in batches:
        v, rest = (b.column(c).to_numpy(zero_copy_only=False) for c in ("v", "rest"))
        for g, m, *own in zip(b.column("g").to_pylist(), b.column("m").to_pylist(), v, rest):
            n, before = total.get(g) or (0, None)
            total[g] = (n + m, added(before, own) if before else tuple(own))
    if total:
        yield packed(total)


def complete(rows: DataFrame, features: str, target: str) -> DataFrame:
    """x and y of the rows that have a target and features without a null among them; others take no part, in learning as in forgetting."""
    x = F.col(features).cast("array<double>")
    own = rows.withColumns({"_x": x, "_y": F.col(target).cast("double")})
    return own.where("_y IS NOT NULL AND _x IS NOT NULL AND NOT exists(_x, v -> v IS NULL)")


def sums(rows: DataFrame, features: str = "features", target: str = "y", group: str | None = None, fan: int = 64) -> dict[str, tuple[int, Sum]]:
    """m, and G, z as one flat sum, of each group (of all rows: ''). Partials meet in fan-in steps, so the driver gets a few rows, however many partitions. No complete row, no group."""
    name = F.coalesce(F.col(group).cast("string"), F.lit("null")) if group else F.lit("")
    cols = complete(rows, features, target).select(F.col("_x").alias("x"), F.col("_y").alias("y"), name.alias("g"))
    parts = cols.mapInArrow(gram_partials, STATE_KIND)
    parts = parts.repartition(fan, "g", F.spark_partition_id()) if group else parts.coalesce(fan)
    out: dict = {}
    for r in parts.mapInArrow(summed, STATE_KIND).collect():
        own = np.array(r["v"]), np.array(r["rest"])
        m, before = out.get(r["g"]) or (0, None)
        out[r["g"]] = (m + r["m"], added(before, own) if before else own)
    return out


def unflat(v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """G and z from one array."""
    d = int((np.sqrt(1 + 4 * len(v)) - 1) / 2)
    return v[: d * d].reshape(d, d), v[d * d :]


def grams(rows: DataFrame, features: str = "features", target: str = "y", group: str | None = None) -> dict[str, tuple[int, np.ndarray, np.ndarray]]:
    """m, G, z of each group as plain doubles."""
    return {k: (m, *unflat(v)) for k, (m, (v, _)) in sums(rows, features, target, group).items()}


def qr_rank1(q: np.ndarray, r: np.ndarray, u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Factor of q r + (q u) v': plane rotations fold u to its first entry from below, which leaves r with one subdiagonal; the change lands in
    the first row; rotations from above clear the subdiagonal."""
    q, r, u = q.copy(), r.copy(), u.copy()
    n = len(u)

    def turn(k: int, a: float, b: float) -> tuple[float, float]:
        h = np.hypot(a, b)
        c, s = (1.0, 0.0) if h == 0 else (a / h, b / h)
        rot = np.array([[c, s], [-s, c]])
        r[k : k + 2] = rot @ r[k : k + 2]
        q[:, k : k + 2] = q[:, k : k + 2] @ rot.T
        return c, s

    for k in range(n - 2, -1, -1):
        c, s = turn(k, u[k], u[k + 1])
        u[k], u[k + 1] = c * u[k] + s * u[k + 1], 0.0
    r[0] += u[0] * v
    for k in range(n - 1):
        turn(k, r[k, k], r[k + 1, k])
        r[k + 1, k] = 0.0
    return q, r


@dataclass(frozen=True)
class RidgeModel:
    m: int
    lam: float
    g: np.ndarray
    z: np.ndarray
    q: np.ndarray
    r: np.ndarray
    w: np.ndarray
    rank1_updates: int = 0  # rows that changed the factor one by one since it was made
    refactors: int = 0
    rest: np.ndarray | None = None  # of G and z as one array: what g and z have no digits for

    @staticmethod
    def from_gram(m: int, g: np.ndarray, z: np.ndarray, lam: float, refactors: int = 0, rest: np.ndarray | None = None) -> RidgeModel:
        q, r = np.linalg.qr(g + lam * np.eye(len(z)))
        return RidgeModel(m, lam, g, z, q, r, RidgeModel.solve(q, r, z), 0, refactors, rest)

    def sum(self) -> Sum:
        """G and z as one flat sum."""
        flat = np.concatenate((self.g.ravel(), self.z))
        return flat, np.zeros(len(flat)) if self.rest is None else self.rest

    @staticmethod
    def learn(rows: DataFrame, lam: float = 1.0, features: str = "features", target: str = "y", dims: int | None = None) -> RidgeModel:
        found = sums(rows, features, target)
        if not found and dims is None:
            raise EmptyTrainingError("no complete row to learn from, and no number of columns")
        m, (v, rest) = found.get("") or (0, nothing(dims or 0))
        return RidgeModel.from_gram(m, *unflat(v), lam, rest=rest)

    @staticmethod
    def solve(q: np.ndarray, r: np.ndarray, z: np.ndarray) -> np.ndarray:
        d = np.abs(np.diag(r))
        if d.min() <= 1e-13 * max(1.0, d.max()):
            raise RankLossError(f"smallest diagonal cell {d.min():g}")
        w, b = np.zeros(len(z)), q.T @ z
        for k in range(len(z) - 1, -1, -1):
            w[k] = (b[k] - r[k, k + 1 :] @ w[k + 1 :]) / r[k, k]
        return w

    def few(self) -> int:
        """Rows up to which changing the factor one by one needs fewer operations than a new factor."""
        return max(1, len(self.z) // 11)

    def refactored_by(self, m: int, change: Sum, sign: int) -> RidgeModel:
        """The change of many rows at once, by their Gram matrix, and a new factor."""
        self._enough(m, sign)
        v, rest = added(self.sum(), change, sign)
        return RidgeModel.from_gram(self.m + sign * m, *unflat(v), self.lam, self.refactors + 1, rest)

    def changed(self, x: np.ndarray, y: np.ndarray, sign: int, strategy: str = "auto") -> RidgeModel:
        """Add (+1) or withdraw (-1) rows. rank1: one factor update a row; refactor: one change of G and a new factor; auto: whichever needs fewer operations."""
        x, y = np.atleast_2d(np.asarray(x, float)), np.atleast_1d(np.asarray(y, float))
        if strategy == "refactor" or strategy == "auto" and len(x) > self.few():
            return self.refactored_by(len(x), products(x, y), sign)
        return self._one_by_one(zip(x, y), sign)

    def _one_by_one(self, rows: Iterable[tuple[np.ndarray, float]], sign: int) -> RidgeModel:
        total, q, r, n = self.sum(), self.q, self.r, 0
        for x, y in rows:
            total = added(total, products(x[None], np.array([y])), sign)
            q, r = qr_rank1(q, r, sign * (q.T @ x), x)
            n += 1
        if not n:
            return self
        self._enough(n, sign)
        g, z = unflat(total[0])
        return RidgeModel(self.m + sign * n, self.lam, g, z, q, r, self.solve(q, r, z), self.rank1_updates + n, self.refactors, total[1])

    def _enough(self, rows: int, sign: int) -> None:
        if self.m + sign * rows < 0:
            raise TooManyRemovedError(f"{rows} rows to remove of {self.m}")

    def partial_fit(self, rows: DataFrame, features: str = "features", target: str = "y", strategy: str = "auto") -> RidgeModel:
        return self._from_rows(rows, features, target, 1, strategy)

    def forget(self, rows: DataFrame, features: str = "features", target: str = "y", strategy: str = "auto") -> RidgeModel:
        """The model without these rows, which are the withdrawn users' own."""
        return self._from_rows(rows, features, target, -1, strategy)

    def _from_rows(self, rows: DataFrame, features: str, target: str, sign: int, strategy: str) -> RidgeModel:
        """rank1 streams the rows through the factor, one after another, however many; refactor sums them in Spark; auto looks whether there are few."""
        own = complete(rows, features, target).select("_x", "_y")
        if strategy == "auto":
            few = own.limit(self.few() + 1).collect()
            strategy = "rank1" if len(few) <= self.few() else "refactor"
            stream = iter(few)
        else:
            stream = own.toLocalIterator(prefetchPartitions=True) if strategy == "rank1" else iter(())
        if strategy == "rank1":
            return self._one_by_one(((np.array(r["_x"]), r["_y"]) for r in stream), sign)
        change = sums(own, "_x", "_y").get("")
        return self.refactored_by(*change, sign) if change else self

    def state(self, spark: SparkSession) -> DataFrame:
        """The model as one row, to be kept in a file: m, lam, g, z, q, r, rank1_updates, refactors, rest."""
        row = (self.m, float(self.lam), *[v.ravel().tolist() for v in (self.g, self.z, self.q, self.r)], self.rank1_updates, self.refactors, self.sum()[1].tolist())
        return spark.createDataFrame([row], "m bigint, lam double, g array<double>, z array<double>, q array<double>, r array<double>, rank1_updates bigint, refactors bigint, rest array<double>")

    @staticmethod
    def from_state(state: DataFrame) -> RidgeModel:
        row = state.first()
        z = np.array(row["z"])
        g, q, r = (np.array(row[c]).reshape(len(z), len(z)) for c in "gqr")
        rest = np.array(row["rest"]) if "rest" in state.columns and row["rest"] is not None else None  # files of before have none
        return RidgeModel(row["m"], row["lam"], g, z, q, r, RidgeModel.solve(q, r, z), row["rank1_updates"], row["refactors"], rest)

    def sherman_morrison(self, x: np.ndarray, y: float, sign: int) -> np.ndarray:
        """Weights after one row by updating the inverse; kept as a comparison."""
        inverse = np.linalg.inv(self.g + self.lam * np.eye(len(self.z)))
        ix = inverse @ x
        return (inverse - sign * np.outer(ix, ix) / (1 + sign * x @ ix)) @ (self.z + sign * x * y)

    def predict(self, rows: DataFrame, features: str = "features") -> DataFrame:
        """rows with y_hat, the dot product of features and weights, as one expression."""
        w = F.array(*[F.lit(float(v)) for v in self.w])
        dot = F.aggregate(F.zip_with(F.col(features), w, lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
        return rows.withColumn("y_hat", dot)

    def health(self) -> dict[str, float]:
        n = len(self.z)
        return {
            "orthogonality": float(np.abs(self.q.T @ self.q - np.eye(n)).max()), "residual": float(np.abs(self.q @ self.r - self.g - self.lam * np.eye(n)).max()),
            "min_diagonal": float(np.abs(np.diag(self.r)).min()), "below_diagonal": float(np.abs(np.tril(self.r, -1)).max()), "rank1_updates": float(self.rank1_updates),
        }

    def refactored(self) -> RidgeModel:
        """Repair: a new factor of the exact Gram matrix."""
        return RidgeModel.from_gram(self.m, self.g, self.z, self.lam, self.refactors + 1, self.rest)


def cv_lambda(rows: DataFrame, grid: list[float], folds: int, key: str, features: str = "features", target: str = "y") -> list[tuple[float, float]]:
    """(lambda, mean squared error) by cross-validation in one pass: a fold is a group, and the model without it is the whole one that forgets the fold.
    Errors come from G, z and y'y of the fold."""
    fold = F.pmod(F.conv(F.substring(F.md5(F.col(key).cast("string")), 1, 8), 16, 10).cast("bigint"), F.lit(folds)).cast("string")
    parted = complete(rows, features, target).withColumn("_fold", fold)
    parts = grams(parted, features, target, "_fold")
    yy = {r["_fold"]: r["s"] for r in parted.groupBy("_fold").agg(F.sum(F.col(target).cast("double") * F.col(target)).alias("s")).collect()}
    g, z, m = sum(p[1] for p in parts.values()), sum(p[2] for p in parts.values()), sum(p[0] for p in parts.values())
    out = []
    for lam in grid:
        error = 0.0
        for k, (_, gk, zk) in parts.items():
            w = np.linalg.solve(g - gk + lam * np.eye(len(z)), z - zk)
            error += yy[k] - 2 * w @ zk + w @ gk @ w
        out.append((lam, float(error / m)))
    return out


def learn_grouped(rows: DataFrame, group: str, lam: float = 1.0, features: str = "features", target: str = "y") -> dict[str, RidgeModel]:
    """One model a group; the driver gets one Gram matrix a group and partial."""
    return {k: RidgeModel.from_gram(m, *unflat(v), lam, rest=rest) for k, (m, (v, rest)) in sums(rows, features, target, group).items()}
