import time
from pathlib import Path

import pytest
from pyspark.sql import functions as F
from retract.operators import cf, measures, zset
from retract.operators import knn, stored
from retract.operators.state import PublishedMeanwhileError, StateStore
from retract.streaming.replay import CFFeed


def rows(spark, pairs):
    return spark.createDataFrame(pairs, "item_id bigint, diff bigint")


@pytest.fixture()
def store(spark, tmp_path):
    s = StateStore(spark, str(tmp_path / "state"), ["item_id"], "n", 4)
    s.write_base(spark.createDataFrame([(i, i + 1) for i in range(20)], "item_id bigint, n bigint"))
    return s


def contents(store, version=None):
    return {r.item_id: r.n for r in store.read(version).collect()}


def test_versions_deltas_and_requests(spark, store):
    store.append_delta("r1", rows(spark, [(0, -1), (5, -1), (77, 2)]))
    store.append_delta("r1", rows(spark, [(5, -1)]))  # known already
    now = time.time()
    assert contents(store)[5] == 5 and 0 not in contents(store) and contents(store)[77] == 2
    assert contents(store, 1)[5] == 6 and store.as_of(now) == 2 and store.as_of(0) is None
    with pytest.raises(zset.NegativeCountError):
        store.append_delta("r2", rows(spark, [(3, -9)]))
    assert store.versions() == [1, 2] and contents(store)[3] == 4


def test_compaction_rewrites_touched_buckets_and_purges(spark, store):
    before = store.manifest()["base"]
    store.append_delta("r1", rows(spark, [(5, -6)]))
    m = store.compact(purge=True)
    assert sum(m["base"].get(b) != s for b, s in before.items()) == 1
    assert 5 not in contents(store) and len(contents(store)) == 19
    assert store.versions() == [m["version"]]
    names = {p.name.split("-")[0] for p in Path(store.path).iterdir()}
    assert "delta" not in names
    found = [r.item_id for d in Path(store.path).iterdir() if d.name.startswith("base-") for r in spark.read.parquet(str(d)).collect()]
    assert 5 not in found and sorted(found) == sorted(contents(store))


def test_forgetting_reads_no_training_data(spark, small, tmp_path):
    """The forgotten model's plan scans state files and the withdrawn user's rows only."""
    from retract.sources import tables as T

    h = T.interactions(spark, small, "brandtype")
    pairs, items = StateStore(spark, str(tmp_path / "p"), ["item_a", "item_b"], "c", 4), StateStore(spark, str(tmp_path / "i"), ["item_id"], "n", 4)
    pairs.write_base(cf.cooccurrences(h))
    items.write_base(cf.item_counts(h))
    victim = T.withdrawals(h, 1)
    own = spark.createDataFrame([tuple(r) for r in T.user_rows(h, victim).collect()], "user_id bigint, item_id string")
    after = cf.CFModel(pairs.read(), items.read(), cf.CFParams()).forget(own)
    assert not measures.training_scans(after.cooc, [small]) and after.cooc.inputFiles()
    law = measures.check_law(after.state(), cf.CFModel.learn(h.where(~F.col("user_id").isin(victim))).state())
    assert all(r.n_diff == 0 for r in law.collect())


@pytest.mark.parametrize("batches", [1, 3, 10])
def test_feed_equals_batch_model(spark, tmp_path, batches):
    """Events of three users in micro-batches with a withdrawal between, and single removals, give the model of what is left."""
    events = [(u, f"i{(u * 7 + k * 3) % 11}", 1) for k in range(10) for u in (1, 2, 3)]
    feed = CFFeed(spark, str(tmp_path / f"feed{batches}"))
    schema = "user_id bigint, item_id string, op int"
    feed.start(spark.createDataFrame([], "user_id bigint, item_id string"))
    size = -(-len(events) // batches)
    for n in range(batches):
        feed.apply(spark.createDataFrame(events[n * size : (n + 1) * size] or [], schema), n)
    feed.apply(spark.createDataFrame([(2, None, -1), (3, "i10", -1), (9, "zz", -1)], schema), "gone")
    left = spark.createDataFrame([(u, i) for u, i, _ in events if u != 2 and (u, i) != (3, "i10")], "user_id bigint, item_id string").distinct()
    want = cf.CFModel.learn(left)
    feed.compact()
    assert all(r.n_diff == 0 for r in measures.check_law(feed.model().state(), want.state()).collect())
    feed.apply(spark.createDataFrame([(1, "i0", 1)], schema), "gone")  # a batch id that was applied before
    assert all(r.n_diff == 0 for r in measures.check_law(feed.model().state(), want.state()).collect())


def test_requests_of_two_writers_are_both_kept(spark, store):
    """Another writer publishes between staging and publishing: the change is checked against theirs and kept beside it."""
    other = StateStore(spark, store.path, ["item_id"], "n", 4)
    mine = store.stage("mine", rows(spark, [(4, -5)]))
    other.append_delta("theirs", rows(spark, [(5, -1)]))
    store.publish("mine", mine)
    assert contents(store)[5] == 5 and 4 not in contents(store) and set(store.manifest()["requests"]) == {"mine", "theirs"}
    late = store.stage("late", rows(spark, [(6, -7)]))
    other.append_delta("first", rows(spark, [(6, -1)]))
    with pytest.raises(zset.NegativeCountError):
        store.publish("late", late)
    old = store.manifest()
    store.append_delta("more", rows(spark, [(7, -1)]))
    with pytest.raises(PublishedMeanwhileError):
        store._publish(old)


def models(spark, small, path):
    from retract.plans import regression
    from retract.sources import tables as T

    return {
        "cf": (stored.StoredCF(spark, f"{path}/cf", buckets=4), T.interactions(spark, small, "brandtype"), "user_id"),
        "mnb": (stored.StoredMNB(spark, f"{path}/mnb", buckets=4), T.turn_features(spark, small), "user_id"),
        "lsh": (stored.StoredLSH(spark, f"{path}/lsh", knn.LSHParams(bits=6), buckets=4), T.vectors(spark, small), "vec_id"),
        "ridge": (stored.StoredRidge(spark, f"{path}/ridge"), regression.eight(spark, small), "user_id"),
    }


@pytest.mark.parametrize("name", ["cf", "mnb", "lsh", "ridge"])
def test_stored_models_forget_without_training_data(spark, small, tmp_path, name):
    """Learn, forget two people by request, the second request twice: the state equals that of a model learnt without them, and no plan of it reads a training file."""
    from retract.sources import tables as T

    model, df, key = models(spark, small, str(tmp_path))[name]
    model.learn(df)
    first, second = T.withdrawals(df, 2, key)
    own = {i: spark.createDataFrame(df.where(F.col(key) == i).collect(), df.schema) for i in (first, second)}
    for request in (first, second, second):
        model.forget(f"r{request}", own[request])
    rest = df.where(~F.col(key).isin([first, second]))
    if name == "ridge":
        again = stored.StoredRidge(spark, str(tmp_path / "again"))
        again.learn(rest)
        m = model.model()
        assert abs(m.w - again.model().w).max() < 1e-6 and m.rank1_updates == df.count() - rest.count() and m.m == again.model().m
    else:
        fresh, *_ = models(spark, small, str(tmp_path / "again"))[name]
        fresh.learn(rest)
        for part in model.stores:
            assert not measures.training_scans(model.stores[part].read(), [small])
            assert {tuple(r) for r in map(str, model.stores[part].read().collect())} == {tuple(r) for r in map(str, fresh.stores[part].read().collect())}
    model.compact()
    left = [p.name for p in (tmp_path / name).rglob("*") if p.is_dir() and p.name.startswith("delta")]
    assert not left and all(n >= 0 for n in stored.space(model).values())
    if name == "lsh":
        with pytest.raises(zset.NegativeCountError):
            model.forget("again", own[first])


def test_measures_of_forgetting(spark, small, tmp_path):
    model, df, key = models(spark, small, str(tmp_path))["ridge"]
    model.learn(df)
    fast = measures.measure_forget(model, df, [1, 2, 4], key)
    slow = measures.measure_retrain(lambda rows: stored.StoredRidge(spark, str(tmp_path / "re")).learn(rows), df, [1], key)
    gain = measures.speedup(fast, slow)
    assert 0 < fast["p10"] <= fast["median"] <= fast["p90"] and 0 <= fast["under_millisecond"] <= fast["under_second"] <= 1 and gain["times"] > 0
    assert measures.speedup({"median": 0.001}, {"median": 5.0})["orders"] == 3
