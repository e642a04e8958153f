"""Costs, spaces and accuracies; the law that forgetting equals retraining."""

from __future__ import annotations

import json
import math
import subprocess
import sys
import time
from collections.abc import Callable, Iterable
from pathlib import Path

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from retract.functions.lineage import cut


def check_law(forgot: dict[str, DataFrame], retrained: dict[str, DataFrame], keys: dict[str, list[str]] | None = None, tol: float = 0.0) -> DataFrame:
    """component, n_cells, n_diff: cells of either side that the other hasn't. With tol, cells are met by key and numbers may differ by tol."""
    out = None
    for name, a in forgot.items():
        b = retrained[name].select(*a.columns)
        if tol and keys:
            k = keys[name]
            values = [c for c in a.columns if c not in k]
            joined = a.join(b.withColumnsRenamed({c: f"_{c}" for c in values}), k, "full")
            bad = F.lit(False)
            for c in values:
                bad = bad | F.coalesce(F.abs(F.col(c) - F.col(f"_{c}")) > tol, F.lit(True))
            one = joined.agg(F.count(F.lit(1)).alias("n_cells"), F.coalesce(F.sum(bad.cast("bigint")), F.lit(0)).alias("n_diff"))
        else:
            extra = a.exceptAll(b).union(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("n_diff"))
            one = b.agg(F.count(F.lit(1)).alias("n_cells")).crossJoin(extra)
        one = one.select(F.lit(name).alias("component"), "n_cells", "n_diff")
        out = one if out is None else out.union(one)
    return out


def check_inverse(model, rows: DataFrame) -> DataFrame:  # noqa: ANN001
    """The law for adding and then forgetting the same rows."""
    return check_law(model.partial_fit(rows).forget(rows).state(), model.state())


def check_batch(model, parts: list[DataFrame]) -> DataFrame:  # noqa: ANN001
    """The law for forgetting parts one after another and at once."""
    step, whole = model, parts[0]
    for k, p in enumerate(parts):
        step = step.forget(p)
        whole = whole if not k else whole.unionByName(p)
    return check_law(step.state(), model.forget(whole).state())


def cost_cf(h: DataFrame, ids: DataFrame) -> DataFrame:
    """user_id, history, count_changes (ordered pairs), stored_changes (unordered), cells_worst = history times items."""
    items = h.agg(F.countDistinct("item_id").alias("items"))
    n = h.join(ids, "user_id", "left_semi").groupBy("user_id").agg(F.countDistinct("item_id").alias("history"))
    k = F.col("history")
    return n.crossJoin(items).select("user_id", "history", (k * k).alias("count_changes"), F.expr("history * (history - 1) div 2").alias("stored_changes"), (k * F.col("items")).alias("cells_worst"))


def cost_ridge(d: int, rows: int, m: int) -> dict[str, int]:
    """Operations to forget so many rows one by one, to refactor, and to retrain."""
    return {"forget": rows * (2 * d + d * d + 26 * d * d) + d * d + d * d, "refactor": rows * d * d + 8 * d**3 // 3, "retrain": m * d * d}


def cost_lsh(tables: int, d: int, bits: int, rows: int, m: int) -> dict[str, int]:
    return {"forget": rows * (tables * d * bits + tables), "retrain": m * (tables * d * bits + tables)}


def cost_mnb(feats: DataFrame, ids: DataFrame) -> DataFrame:
    """example_id, nonzeros, changes: two a non-zero, in the cell and in the class total."""
    return feats.join(ids, "example_id", "left_semi").where(F.col("value") > 0).groupBy("example_id").agg(F.count(F.lit(1)).alias("nonzeros")).withColumn("changes", F.col("nonzeros") * 2)


def state_size(state: dict[str, DataFrame]) -> DataFrame:
    """component, n_rows, n_columns."""
    out = None
    for name, df in state.items():
        one = df.agg(F.count(F.lit(1)).alias("n_rows")).select(F.lit(name).alias("component"), "n_rows", F.lit(len(df.columns)).alias("n_columns"))
        out = one if out is None else out.union(one)
    return out


def history_stats(h: DataFrame) -> DataFrame:
    """users, mean, p50, p90, longest: why some withdrawals take longer than others."""
    per = h.groupBy("user_id").agg(F.countDistinct("item_id").alias("n"))
    return per.agg(F.count(F.lit(1)).alias("users"), F.round(F.avg("n"), 6).alias("mean"), F.round(F.percentile("n", F.lit(0.5)), 6).alias("p50"), F.round(F.percentile("n", F.lit(0.9)), 6).alias("p90"), F.max("n").alias("longest"))


def timed(run: Callable[[object], object], ids: Iterable) -> list[float]:
    """Seconds of run for each id."""
    out = []
    for i in ids:
        t = time.perf_counter()
        run(i)
        out.append(time.perf_counter() - t)
    return out


def quantiles(seconds: list[float]) -> dict[str, float]:
    """Median, tenth and ninetieth percentile, and the shares below a second and a millisecond."""
    x = sorted(seconds)
    at = lambda p: x[min(len(x) - 1, max(0, round(p * (len(x) - 1))))]
    return {"p10": at(0.1), "median": at(0.5), "p90": at(0.9), "under_second": sum(v < 1 for v in x) / len(x), "under_millisecond": sum(v < 1e-3 for v in x) / len(x)}


def measure_forget(stored, rows: DataFrame, ids: Iterable, key: str = "user_id") -> dict[str, float]:  # noqa: ANN001
    """Quantiles of the seconds in which a stored model forgets one person after another: change, check and publication. The people's own rows are read beforehand, as they come with the request."""
    own = {i: cut(rows.where(F.col(key) == i)) for i in ids}
    return quantiles(timed(lambda i: stored.forget(f"measure-{i}", own[i]), own))


def measure_retrain(learn: Callable[[DataFrame], object], rows: DataFrame, ids: Iterable, key: str = "user_id") -> dict[str, float]:
    """Quantiles of the seconds to learn and store the model anew without each of the people; learn gets the rows and must carry the work out."""
    return quantiles(timed(lambda i: learn(rows.where(F.col(key) != i)), ids))


def speedup(forget: dict[str, float], retrain: dict[str, float]) -> dict[str, float]:
    """How many times faster forgetting is, by the medians, and the whole orders of magnitude of that."""
    times = retrain["median"] / forget["median"]
    return {"times": times, "orders": math.floor(math.log10(times))}


def measure_scaling(sf_dir: str, kinds: Iterable[str], workers: Iterable[int], repeats: int = 20, removals: int = 100) -> list[dict]:
    """For each interaction set and number of workers, quantiles of the seconds of one removal of many users, with check and publication, each in a session of its own (local[workers])."""
    out = []
    for kind in kinds:
        for n in workers:
            args = [sys.executable, "-m", "retract.local.scaling", sf_dir, kind, str(n), str(repeats), str(removals)]
            run = subprocess.run(args, check=True, capture_output=True, text=True, cwd=Path(__file__).resolve().parents[2])
            out.append(json.loads(run.stdout.strip().splitlines()[-1]))
    return out


def space_cells(model) -> DataFrame:  # noqa: ANN001
    """component, n_cells: numbers that each table of a model's state holds, an array counting by its elements."""
    out = None
    for name, df in model.state().items():
        cells = sum((F.size(c).cast("bigint") if kind.startswith("array") else F.lit(1).cast("bigint") for c, kind in df.dtypes), F.lit(0).cast("bigint"))
        one = df.agg(F.coalesce(F.sum(cells), F.lit(0)).alias("n_cells")).select(F.lit(name).alias("component"), "n_cells")
        out = one if out is None else out.union(one)
    return out


def accuracy(predicted: DataFrame, truth: DataFrame, key: str = "example_id") -> DataFrame:
    """n, correct, accuracy."""
    joined = truth.select(key, F.col("label").alias("_true")).distinct().join(predicted.select(key, "label"), key)
    return joined.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum((F.col("label") == F.col("_true")).cast("bigint")), F.lit(0)).alias("correct")).withColumn("accuracy", F.round(F.try_divide("correct", "n"), 9))


def rmse(rows: DataFrame, target: str = "y", guess: str = "y_hat") -> DataFrame:
    return rows.agg(F.round(F.sqrt(F.avg((F.col(target) - F.col(guess)) ** 2)), 6).alias("rmse"))


def hit_rate(recommended: DataFrame, held_out: DataFrame) -> DataFrame:
    """users, hits, hit_rate: users with a held-out item among the recommended ones."""
    hit = recommended.select("user_id", "item_id").join(held_out.select("user_id", "item_id"), ["user_id", "item_id"], "left_semi").agg(F.countDistinct("user_id").alias("hits"))
    return held_out.agg(F.countDistinct("user_id").alias("users")).crossJoin(hit).withColumn("hit_rate", F.round(F.try_divide("hits", "users"), 9))


def training_scans(df: DataFrame, paths: list[str]) -> list[str]:
    """Which of the files the plan of df reads: none of the training files, if df is a forgotten model kept as files."""
    return [f for f in df.inputFiles() if any(p in f for p in paths)]
