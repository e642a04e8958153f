"""Forgetting against retraining, and one batch of 100 withdrawals on growing numbers of workers.

python bench/withdrawals.py [SF_DIR] prints a table of median, p10 and p90 seconds over 20 users for each model and workload: kernel (one thread, model in
memory), retraining the kernel's model from data in memory, and the speed-up. python bench/withdrawals.py SF_DIR stored times the same withdrawals from models stored as files, with check and publication, against learning and
storing anew, in Spark. python bench/withdrawals.py SF_DIR workers 1 2 4 8 times the batch
removal of 100 users from each of the three stored CF models in separate sessions, with check and publication.
"""

from __future__ import annotations

import json
import sys
import time
from pathlib import Path

import numpy as np

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))

from retract.local import kernels as K  # noqa: E402
from retract.operators.knn import projections  # noqa: E402
from retract.operators.measures import quantiles, timed  # noqa: E402


def line(name: str, forget: list[float], retrain: list[float]) -> None:
    f, r = quantiles(forget), quantiles(retrain)
    times = r["median"] / f["median"]
    print(f"| {name} | {f['median'] * 1e6:.1f} | {f['p10'] * 1e6:.1f} | {f['p90'] * 1e6:.1f} | {r['median']:.4f} | {times:,.0f} | {int(np.log10(times))} |", flush=True)


def session(workers: int = 8):  # noqa: ANN201
    from pyspark.sql import SparkSession

    return SparkSession.builder.master(f"local[{workers}]").config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").getOrCreate()


def users_of(ids: np.ndarray, n: int = 20) -> list:
    return np.random.default_rng(42).choice(np.unique(ids), n, replace=False).tolist()


def kernels(sf: str) -> None:
    from retract.sources import tables as T

    s = session()
    print("| workload | forget median, us | p10 | p90 | retrain median, s | times faster | orders |\n|-|-|-|-|-|-|-|")
    for name, kind in (("CF few items (customer x brand-type)", "brandtype"), ("CF long histories (document x word)", "tokens"), ("CF many items (customer x part)", "parts")):
        h = T.interactions(s, sf, kind).toPandas()
        h["i"] = h["item_id"].astype("category").cat.codes
        per = {u: g.to_numpy() for u, g in h.groupby("user_id")["i"]}
        items = int(h["i"].max()) + 1
        if items <= 20_000:
            build = lambda per=per, items=items: K.LocalCF(per, items)
        else:
            per = {u: v[:500].tolist() for u, v in per.items()}
            build = lambda per=per: K.LocalSparseCF(per)
        t = time.perf_counter()
        model = build()
        again = time.perf_counter() - t
        ids = users_of(np.array(list(per)))
        line(name, timed(lambda u: model.forget(per[u]), ids), [again] * 3)
        del model
    lines = T.line_features(s, sf).select("features", "y").toPandas()
    x90, y90 = np.stack(lines["features"]), lines["y"].to_numpy()
    orders = T.order_features(s, sf).toPandas()
    x8, y8 = orders[[f"f{k}" for k in range(8)]].to_numpy(float), orders["y"].to_numpy(float)
    e = T.vectors(s, sf).toPandas()
    xe = np.stack(e["features"])
    for name, x, y in (("ridge 13 columns", xe[:, :13], xe @ np.arange(64)), ("ridge 8 columns", x8, y8), ("ridge 90 columns", x90, y90)):
        scale = np.maximum(np.abs(x).max(0), 1e-9)
        x = x / scale
        retrain = timed(lambda _: K.LocalRidge(x, y), [0] * 3)
        inverse, z = np.linalg.inv(x.T @ x + np.eye(x.shape[1])), x.T @ y
        model = K.LocalRidge(x, y)
        line(name + ", factor", timed(lambda i: model.forget(x[i], y[i]), users_of(np.arange(len(x)))), retrain)
        line(name + ", inverse", timed(lambda i: model.forget_inverse(inverse, z, x[i], y[i]), users_of(np.arange(len(x)))), retrain)
    for name, x in (("k-NN 64 columns", xe), ("k-NN 90 columns, lines", (x90[:100_000] - x90.mean(0)))):
        omega = projections(20, 6, x.shape[1], "42")
        t = time.perf_counter()
        model = K.LocalLSH(x, omega, 20, 6)
        line(name, timed(lambda i: model.forget(i, x[i]), users_of(np.arange(len(x)))), [time.perf_counter() - t] * 3)
    b = (x90 > 0).astype(np.int64)
    label = b[:, -12:].argmax(1)
    retrain = timed(lambda _: K.LocalMNB(b, label, 12), [0] * 3)
    model = K.LocalMNB(b, label, 12)
    at = [np.flatnonzero(b[i]) for i in range(len(b))]
    one = np.ones(b.shape[1], np.int64)
    line("multinomial NB, lines binarised", timed(lambda i: model.forget(at[i], one[: len(at[i])], label[i]), users_of(np.arange(len(b)))), retrain)


def kept(sf: str, people: int = 20) -> None:
    """Stored models in Spark: one withdrawal after another against learning and storing anew, by the reported protocol."""
    from retract.operators import measures
    from retract.plans import workloads
    from retract.sources import tables as T

    s = session()
    s.sparkContext.setLogLevel("ERROR")
    print("| stored model | forget median, s | p10 | p90 | below 1 s | learn and store anew median, s | times faster |\n|-|-|-|-|-|-|-|")
    for name, (model, df, key) in workloads.stored_models(s, sf).items():
        model.learn(df)
        ids = T.withdrawals(df, people, key)
        f = measures.measure_forget(model, df, ids, key)
        fresh = workloads.stored_models(s, sf)[name][0]
        r = measures.measure_retrain(fresh.learn, df, ids[:3], key)
        print(f"| {name} | {f['median']:.2f} | {f['p10']:.2f} | {f['p90']:.2f} | {f['under_second']:.2f} | {r['median']:.2f} | {measures.speedup(f, r)['times']:.1f} |", flush=True)


if __name__ == "__main__":
    where = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.1"
    if len(sys.argv) > 3 and sys.argv[2] == "workers":
        from retract.operators.measures import measure_scaling

        for row in measure_scaling(where, ("brandtype", "tokens", "parts"), [int(n) for n in sys.argv[3:]]):
            print(json.dumps(row), flush=True)
    elif len(sys.argv) > 2 and sys.argv[2] == "stored":
        kept(where)
    else:
        kernels(where)
