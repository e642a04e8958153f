import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F
from retract.llm import mixing as M


def docs(spark, n=900):
    return spark.range(n).select(F.col("id").alias("doc_id"), F.when(F.col("id") % 10 == 0, "a").when(F.col("id") % 10 < 4, "b").otherwise("c").alias("source"), F.lit(10).alias("n_chars"))


@pytest.mark.parametrize(("rows", "fan"), [(50_000, 1024), (7, 2), (40, 3)])
def test_totals_hold_to_within_one_copy(spark, rows, fan):
    got = M.copies(docs(spark), bucket_rows=rows, fan=fan, power=0.7).toPandas()
    assert len(got) == 900 and got["doc_id"].is_unique
    per = got.groupby("source").agg(n=("copies", "size"), want=("wanted", "first"), have=("copies", "sum"))
    assert ((per["have"] - per["n"] * per["want"]).abs() < 1).all()
    low = got["wanted"].astype(int)
    assert ((got["copies"] == low) | (got["copies"] == low + 1)).all()
    assert got["wanted"].min() == pytest.approx(1.0) and (got["copies"] >= 1).all()


def test_expectations_and_repeatability(spark):
    small = docs(spark, 60)
    runs = [M.copies(small, bucket_rows=8, fan=2, power=0.5, seed=s).toPandas().set_index("doc_id") for s in range(12)]
    again = M.copies(small.repartition(7), bucket_rows=8, fan=2, power=0.5, seed=3).toPandas().set_index("doc_id")
    assert again["copies"].sort_index().equals(runs[3]["copies"].sort_index())
    mean = sum(r["copies"].sort_index() for r in runs) / len(runs)
    assert (mean - runs[0]["wanted"].sort_index()).abs().mean() < 0.2
    assert any(not runs[0]["copies"].sort_index().equals(r["copies"].sort_index()) for r in runs[1:])


def test_given_targets(spark):
    want = spark.createDataFrame([("a", 0.5), ("b", 0.5), (None, 1.0), ("zzz", None)], "source string, weight double")
    per = M.copies(docs(spark), targets=want).groupBy("source").agg(F.sum("copies").alias("n")).toPandas().set_index("source")["n"]
    assert abs(per["a"] - per["b"]) <= 1 and per["c"] == 0


def test_defined_cases(spark):
    rows = [(1, "a", 5, "x"), (1, "a", 5, "y"), (None, "a", 5, "z"), (2, None, 3, "w"), (3, "a", None, "v"), (4, "b", -1, None), (5, "a", 5, "u" * 100_000)]
    df = spark.createDataFrame(rows, "doc_id bigint, source string, n_chars bigint, text string").selectExpr("*", "1 as _mix_n", "2 as _mix_k", "3 as copies", "4 as bucket", "5 as row")
    out = M.mixed(df)
    assert out.columns == df.columns
    n = {(r.doc_id, r.text and r.text[0]): r.n for r in out.groupBy("doc_id", F.substring("text", 1, 1).alias("text")).agg(F.count(F.lit(1)).alias("n")).collect()}
    assert n[None, "z"] == 1 and n[1, "x"] == n[1, "y"] and n[4, None] == 1 and min(n.values()) >= 1
    assert M.mixed(df.limit(0)).count() == 0 and M.copies(df.limit(0)).count() == 0


def outcomes(p):
    """Brute force: probability of every end state of the duels of the fractions p, first neighbours, survivors next."""
    live = [i for i, x in enumerate(p) if 0 < x < 1]
    if not live:
        return {tuple(round(x) for x in p): 1.0}
    if len(live) == 1:
        i = live[0]
        ends = [({i: 1.0}, p[i]), ({i: 0.0}, 1 - p[i])]
    else:
        ends = [({}, 1.0)]
        for i, j in zip(live[::2], live[1::2]):
            both = p[i] + p[j]
            one, two, share = ({i: both, j: 0.0}, {i: 0.0, j: both}, p[i] / both) if both <= 1 else ({i: 1.0, j: both - 1}, {i: both - 1, j: 1.0}, (1 - p[j]) / (2 - both))
            ends = [(e | n, w * q) for e, w in ends for n, q in ((one, share), (two, 1 - share))]
    out = {}
    for change, w in ends:
        for end, q in outcomes([round(change.get(i, x), 12) for i, x in enumerate(p)]).items():
            out[end] = out.get(end, 0) + w * q
    return out


@pytest.mark.parametrize("p", [[0.3, 0.4], [0.3, 0.9], [0.5, 0.5, 0.5], [0.2, 0.7, 0.6, 0.35], [0.15, 0.85, 0.4, 0.4, 0.95], [0.3]])
def test_expectations_and_joint_distribution_are_exact(p):
    seeds = 20_000
    ids = np.arange(len(p)) * 7 + 3
    got = np.array([M.settle(ids, np.array(p), s * 0x632BE59BD9B4E019, True) for s in range(seeds)]).astype(int)
    exact = outcomes(p)
    assert sum(exact.values()) == pytest.approx(1)
    for i, x in enumerate(p):
        assert sum(w for end, w in exact.items() if end[i]) == pytest.approx(x)
        assert abs(got[:, i].mean() - x) < 3.5 * (x * (1 - x) / seeds) ** 0.5
    seen = {end: (got == end).all(axis=1).mean() for end in itertools.product((0, 1), repeat=len(p))}
    for end, share in seen.items():
        w = exact.get(end, 0.0)
        assert abs(share - w) < 4 * (w * (1 - w) / seeds) ** 0.5 + 1e-9
    assert (abs(got.sum(axis=1) - sum(p)) < 1).all()


def test_batches_do_not_matter():
    import pyarrow as pa

    ids, n = np.arange(1000, dtype=np.int64), 1000
    rows = pa.RecordBatch.from_arrays([pa.array(ids), pa.array(["a"] * 400 + ["b"] * 600), pa.array(np.r_[np.zeros(300), np.ones(400), np.full(300, 2)].astype(np.int64)), pa.array((ids % 97 + 1) / 100)], ["id", "source", "bucket", "rest"])
    whole = pa.Table.from_batches(list(M.duels(iter([rows]), 5, False)))
    parts = pa.Table.from_batches(list(M.duels((rows.slice(k, 13) for k in range(0, n, 13)), 5, False)))
    assert whole.equals(parts) and whole.num_rows == n and not list(M.duels(iter([rows.slice(0, 0)]), 5, True))
