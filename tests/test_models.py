"""The tiny hand-checked cases, and the law that forgetting equals retraining."""

import numpy as np
import pytest
from pyspark.sql import functions as F
from retract.local import kernels as K
from retract.operators import attacks, cf, deps, gd, knn, long, measures, nb, prep, ridge, zset

A_TO_D = [("a", i) for i in (1, 2, 3)] + [("b", i) for i in (1, 2)] + [("c", i) for i in (2, 3, 4)] + [("d", 5)]


@pytest.fixture(scope="module")
def h(spark):
    return spark.createDataFrame(A_TO_D, "user_id string, item_id bigint")


def without(h, *users):
    return h.where(~F.col("user_id").isin(*users))


def own(h, *users):
    return h.where(F.col("user_id").isin(*users))


def cells(model):
    return {(r.item_a, r.item_b): (r.c, round(r.s, 9)) for r in model.similarity().collect()}


def test_cf_counts_and_similarities(h):
    m = cf.CFModel.learn(h)
    assert {r.item_id: r.n for r in m.counts.collect()} == {1: 2, 2: 3, 3: 2, 4: 1, 5: 1}
    assert cells(m) == {(1, 2): (2, round(2 / 3, 9)), (1, 3): (1, round(1 / 3, 9)), (2, 3): (2, round(2 / 3, 9)), (2, 4): (1, round(1 / 3, 9)), (3, 4): (1, 0.5)}
    assert cf.cooccurrences(h).exceptAll(cf.cooccurrences_selfjoin(h)).count() == 0


def test_cf_forget(h):
    m = cf.CFModel.learn(h).forget(own(h, "b"))
    assert cells(m) == {(1, 2): (1, 0.5), (1, 3): (1, 0.5), (2, 3): (2, 1.0), (2, 4): (1, 0.5), (3, 4): (1, 0.5)}
    for users in (["a"], ["b", "c"], ["a", "b", "c", "d"], ["nobody"]):
        law = measures.check_law(cf.CFModel.learn(h).forget(own(h, *users)).state(), cf.CFModel.learn(without(h, *users)).state())
        assert all(r.n_diff == 0 for r in law.collect())


def test_cf_shuffled_merge_equals_broadcast(h, monkeypatch):
    small = cells(cf.CFModel.learn(h).forget(own(h, "a", "d")))
    monkeypatch.setattr(zset, "small", lambda *a: False)
    assert cells(cf.CFModel.learn(h).forget(own(h, "a", "d"))) == small


def test_cf_inverse_batch_and_order(h):
    m = cf.CFModel.learn(h)
    new = h.sparkSession.createDataFrame([("e", 1), ("e", 5), ("f", 9)], "user_id string, item_id bigint")
    assert all(r.n_diff == 0 for r in measures.check_inverse(m, new).collect())
    assert all(r.n_diff == 0 for r in measures.check_batch(m, [own(h, "a"), own(h, "c")]).collect())


def test_cf_forgetting_twice_fails(h):
    m = cf.CFModel.learn(h).forget(own(h, "b"))
    with pytest.raises(Exception, match="NegativeCountError"):
        m.forget(own(h, "b", "c")).forget(own(h, "c")).cooc.collect()


def test_cf_rows_only_refresh_leaves_three_cells(h):
    stale = cf.CFModel.learn(h)
    left = cf.stale_mirror_cells(stale, stale.forget(own(h, "b")), own(h, "b").select("item_id"))
    assert {(r.item_id, r.other_id) for r in left.collect()} == {(3, 1), (3, 2), (4, 2)}


def test_cf_restoration(h):
    stale = cf.CFModel.learn(h)
    literal = lambda u: {r.item_id for r in attacks.restore_literal(stale, without(h, u)).collect()}
    resolved = lambda u: {r.item_id for r in attacks.restore_resolved(stale, without(h, u)).collect()}
    assert literal("b") == {1, 2, 3, 4} and resolved("b") == {1, 2}
    assert literal("a") == {1, 2, 3, 4} and resolved("a") == {1, 2, 3}
    assert resolved("c") == {2, 3, 4}
    assert literal("d") == resolved("d") == set()


def test_cf_predictions(h):
    m = cf.CFModel.learn(h)
    assert [(r.rank, r.other_id) for r in m.similar_items(2, [2]).orderBy("rank").collect()] == [(1, 1), (2, 3)]
    rec = {(r.user_id, r.rank): (r.item_id, r.score) for r in m.recommend(h, 2).collect()}
    assert rec["b", 1] == (3, 1.0) and rec["a", 1] == (4, round(1 / 3 + 0.5, 6)) and ("d", 1) not in rec


def test_cf_caps(h):
    p = cf.CFParams(user_cut=2)
    m = cf.CFModel.learn(h, p)
    assert cells(m.forget(own(h, "a")).partial_fit(own(h, "a"))) == cells(m)
    assert cells(m.forget(own(h, "a"))) == cells(cf.CFModel.learn(without(h, "a"), p))
    cap = cf.CFParams(item_cap=0.6)
    assert cells(cf.CFModel.learn(h, cap).forget(own(h, "c"))) == cells(cf.CFModel.learn(without(h, "c"), cap))
    assert cf.prepare(h, cap).count() < h.count()


def test_cf_single_interactions(h):
    rows = own(h, "a").where("item_id = 3")
    m = cf.CFModel.learn(h).forget_interactions(rows, own(h, "a"))
    assert cells(m) == cells(cf.CFModel.learn(h.exceptAll(rows)))
    p = cf.CFParams(user_cut=2)
    kept = cf.prepare(own(h, "c"), p)
    gone = kept.limit(1)
    assert cells(cf.CFModel.learn(h, p).forget_interactions(gone, own(h, "c"))) == cells(cf.CFModel.learn(h.exceptAll(gone), p))


def test_cf_against_local_kernels(h):
    per = {u: [i for v, i in A_TO_D if v == u] for u in "abcd"}
    dense, sparse = K.LocalCF(per, 6), K.LocalSparseCF(per)
    dense.forget(per["b"])
    sparse.forget(per["b"])
    want = cells(cf.CFModel.learn(without(h, "b")))
    assert {(i, j): (int(dense.c[i, j]), round(float(dense.row(i)[j]), 9)) for i in range(6) for j in range(i + 1, 6) if dense.c[i, j]} == want
    assert {(i, j): c for i, row in sparse.c.items() for j, c in row.items() if i < j} == {p: c for p, (c, _) in want.items()}
    dense.partial_fit(per["b"])
    assert dense.similar(2, 1) == [1]


def test_cf_users_and_recommendations_by_matrices(spark, monkeypatch):
    """Few items: products of matrices give what joins give, with ties, users without partners and several groups."""
    r = np.random.default_rng(2)
    rows = [(u, f"i{i:02}") for u in range(90) for i in r.choice(25, 1 + u % 6, replace=False).tolist()] + [(500, "lone"), (501, "i03"), (502, "i03")]
    h = spark.createDataFrame(rows, "user_id bigint, item_id string")
    m = cf.CFModel.learn(h)
    sets = lambda df: sorted(tuple(r) for r in df.collect())
    got = lambda: [sets(df) for df in (cf.user_similarity(h), cf.recommend_by_users(h, 4, 3), m.recommend(h, 3), m.recommend(h, 3, normalize=True))]
    monkeypatch.setattr(cf, "GROUP", 20)
    monkeypatch.setattr(cf, "CELLS", 500)
    whole = got()
    monkeypatch.setattr(cf, "DENSE_ITEMS", 3)
    assert cf.few_items(h) is None and got() == whole


def test_cf_user_similarity_capped_has_every_pair(spark, small):
    from retract.plans import collaborative

    h = collaborative.h(spark, small).join(collaborative.h(spark, small).select("user_id").distinct().orderBy("user_id").limit(1), "user_id", "left_semi").first()
    all_ = collaborative.QUERIES["cf_user_similarity_capped"](spark, small)
    both = collaborative.h(spark, small).where(F.col("item_id") == h.item_id).select("user_id").distinct().count()
    assert all_.where((F.col("user_a") == h.user_id) | (F.col("user_b") == h.user_id)).count() >= both - 1
    assert "sampl" not in collaborative.SQL["cf_user_similarity_capped"] and "substr" not in collaborative.SQL["cf_user_similarity_capped"]


def test_cf_cells_around_items(h):
    items = own(h, "b").select("item_id")
    some = {(r.item_a, r.item_b): r.c for r in cf.cooccurrences_around(h, items).collect()}
    assert some == {(r.item_a, r.item_b): r.c for r in cf.cooccurrences(h).collect() if {r.item_a, r.item_b} & {1, 2}}
    part = cf.CFModel.learn(h, around=items)
    assert {(r.item_id, r.other_id) for r in cf.stale_mirror_cells(part, part.forget(own(h, "b")), items).collect()} == {(3, 1), (3, 2), (4, 2)}


def test_stale_neighbours(spark):
    rows = [(u, u * 1000 + k) for u in range(130) for k in range(20)] + [(u, 7 + k) for u in range(130) for k in (0, 1)]
    rows += [(0, 900000 + k) for k in range(4)] + [(1, 900000), (1, 900001), (1, 900002), (2, 900000), (2, 900001), (3, 900000)]
    hh = spark.createDataFrame(rows, "user_id bigint, item_id bigint")
    near = attacks.stale_neighbours(hh, 0, 3).orderBy("rank").collect()
    assert [r.user_id for r in near] == [1, 2, 3] and all(r.s > r.sample_mean for r in near)
    again = {r.item_id: r.times for r in attacks.recurrence(hh, 0, 3).where("item_id >= 900000 AND item_id < 900004").collect()}
    assert sum(again.values()) == 6 and again[900000] == 3


X, Y = np.array([[1.0, 0], [1, 1], [1, 2], [1, 3]]), np.array([1.0, 3, 5, 8])


def test_ridge_by_hand(spark):
    rows = spark.createDataFrame([(x.tolist(), float(y)) for x, y in zip(X, Y)], "features array<double>, y double").repartition(3)
    m = ridge.RidgeModel.learn(rows, 1.0)
    assert np.allclose(m.w, [33 / 39, 83 / 39])
    f = m.changed(X[3], Y[3], -1, "rank1")
    assert np.allclose(f.w, [1, 5 / 3]) and f.m == 3
    assert np.allclose(m.forget(rows.where("y = 8")).w, [1, 5 / 3]) and np.allclose(m.sherman_morrison(X[3], Y[3], -1), [1, 5 / 3])
    v = attacks.restore_ridge_direction(m.w, f.g, f.z, 1.0)
    assert np.allclose(np.abs(v), np.array([1, 3]) / np.sqrt(10))
    assert np.allclose([r.y_hat for r in m.predict(rows.where("y = 5")).collect()], [X[2] @ m.w])
    assert np.allclose(m.partial_fit(rows).forget(rows).w, m.w)


def test_ridge_factor_stays_a_factor():
    r = np.random.default_rng(1)
    x, y = r.normal(size=(400, 30)), r.normal(size=400)
    m = ridge.RidgeModel.from_gram(400, x.T @ x, x.T @ y, 1.0)
    for k in range(200):
        m = m.changed(x[k], y[k], -1, "rank1")
    h = m.health()
    assert h["orthogonality"] < 1e-12 and h["residual"] < 1e-9 and h["below_diagonal"] < 1e-12
    assert np.allclose(m.w, np.linalg.solve(x[200:].T @ x[200:] + np.eye(30), x[200:].T @ y[200:]))
    assert np.allclose(m.refactored().w, m.w)


def test_ridge_rank_loss():
    m = ridge.RidgeModel.from_gram(2, np.eye(2), np.ones(2), 0.0)
    with pytest.raises(ridge.RankLossError):
        m.changed(np.array([1.0, 0]), np.array([1.0]), -1, "refactor")


def test_ridge_cross_validation(spark):
    r = np.random.default_rng(2)
    x = r.normal(size=(60, 4))
    y = x @ np.arange(4) + r.normal(size=60)
    rows = spark.createDataFrame([(i, a.tolist(), float(b)) for i, (a, b) in enumerate(zip(x, y))], "row_key bigint, features array<double>, y double")
    got = dict(ridge.cv_lambda(rows, [0.1, 100.0], 3, "row_key"))
    import hashlib

    fold = np.array([int(hashlib.md5(str(i).encode()).hexdigest()[:8], 16) % 3 for i in range(60)])
    for lam in got:
        e = 0.0
        for k in range(3):
            t = fold != k
            w = np.linalg.solve(x[t].T @ x[t] + lam * np.eye(4), x[t].T @ y[t])
            e += ((x[~t] @ w - y[~t]) ** 2).sum()
        assert np.isclose(got[lam], e / 60)


POINTS = [(1, [1.0, 1.0], "A"), (2, [2.0, 1.0], "A"), (3, [1.0, 2.0], "B"), (4, [-1.0, 1.0], "B"), (5, [0.0, 1.0], "B")]


def test_lsh_by_hand(spark, monkeypatch):
    monkeypatch.setattr(knn, "projections", lambda *a: np.tile(np.eye(2), (2, 1)))
    p = knn.LSHParams(tables=2, bits=2, k=3, dims=2)
    v = spark.createDataFrame(POINTS, "vec_id bigint, features array<double>, label string")
    omega = np.tile(np.eye(2), (2, 1))

    def key(x):
        return ((np.array(x) @ omega.T >= 0).reshape(2, 2) @ [1, 2]).tolist()

    index = spark.createDataFrame([(t, k, i) for i, x, _ in POINTS for t, k in enumerate(key(x))], "h int, bucket bigint, vec_id bigint")
    monkeypatch.setattr(knn, "keys", lambda df, _: spark.createDataFrame([(r.vec_id, t, k) for r in df.collect() for t, k in enumerate(key(r.features))], "vec_id bigint, h int, bucket bigint"))
    m = knn.LSHModel(v, index, p)
    q = lambda *x: spark.createDataFrame([(9, list(x))], "query_id bigint, features array<double>")
    order = lambda m, *x: [r.vec_id for r in m.neighbours(q(*x)).orderBy("rank").collect()]
    assert order(m, 1.0, 1.2) == [1, 3, 2] and m.predict(q(1.0, 1.2)).first().label == "A"
    f = m.forget(v.where("vec_id = 1"))
    assert order(f, 1.0, 1.2) == [3, 2, 5] and f.predict(q(1.0, 1.2)).first().label == "B"
    assert order(m, 1.0, 1.6) == [3, 1, 2] and m.predict(q(1.0, 1.6)).first().label == "A"
    assert [r.vec_id for r in knn.restore(m.index, f.vectors).collect()] == [1]
    lone = m.predict(q(1.0, -5.0)).first()
    assert lone.label is None and lone.n_candidates == 0
    exact = knn.LSHModel(v, index, knn.LSHParams(2, 2, 3, 2, "42", "exact")).predict(q(1.0, -5.0)).first()
    assert exact.label == "A"
    assert knn.LSHModel(v, index, knn.LSHParams(2, 2, 3, 2, "42", "global_majority")).predict(q(1.0, -5.0)).first().label == "B"


def test_lsh_law_on_real_keys(spark, small):
    v = spark.read.parquet(f"{small}/embeddings.parquet").selectExpr("vec_id", "cast(embedding as array<double>) features", "label")
    p = knn.LSHParams()
    gone = v.where("vec_id < 30")
    law = measures.check_law({"index": knn.LSHModel.learn(v, p).forget(gone).index}, {"index": knn.LSHModel.learn(v.where("vec_id >= 30"), p).index})
    assert law.first().n_diff == 0 and law.first().n_cells == 20 * (v.count() - 30)
    degree = deps.degrees(deps.lsh_edges(v, p)).first()
    assert degree.min_degree == degree.max_degree == 20


@pytest.mark.parametrize("sf", ["sf0.001", "sf0.01", "sf0.1"])
def test_default_tables_find_nine_of_ten_neighbours(sf):
    import pyarrow.parquet as pq

    x = np.array(pq.read_table(f"/root/testdata/{sf}/embeddings.parquet", columns=["embedding"])["embedding"].to_pylist(), float)
    p = knn.LSHParams()
    bucket = (x @ knn.projections(p.tables, p.bits, p.dims, p.seed).T >= 0).reshape(len(x), p.tables, p.bits) @ (1 << np.arange(p.bits))
    far = ((x[:, None] - x[None]) ** 2).sum(2) if len(x) < 1000 else (x**2).sum(1)[:, None] + (x**2).sum(1) - 2 * x @ x.T
    np.fill_diagonal(far, np.inf)
    near = np.argsort(far, axis=1, kind="stable")[:, :10]
    assert (bucket[:, None] == bucket[near]).any(2).mean() >= 0.9


def test_wide_queries_find_nine_of_ten_neighbours(spark, small):
    from retract.plans import neighbours

    got = neighbours.QUERIES["lsh_recall_wide"](spark, small).first()
    assert got.recall >= 0.9 and got.compared_share < 1 and neighbours.WIDE == knn.LSHParams()


DOCS = [(1, "A", "x", 2), (1, "A", "y", 1), (2, "A", "y", 1), (3, "B", "x", 1), (3, "B", "z", 3)]


@pytest.fixture(scope="module")
def feats(spark):
    return spark.createDataFrame(DOCS, "example_id bigint, label string, feature string, value bigint")


def test_mnb_by_hand(spark, feats):
    m = nb.MNBModel.learn(feats, nb.MNBParams(vocabulary_size=4))
    theta = {(r.label, r.feature): r.theta for r in m.theta().collect()}
    assert theta == {("A", "x"): 3 / 8, ("A", "y"): 3 / 8, ("B", "x"): 2 / 8, ("B", "z"): 4 / 8}
    q = lambda *x: spark.createDataFrame([(9, "?", f, n) for f, n in x], feats.schema)
    assert m.predict(q(("x", 1), ("z", 1))).first().label == "B"
    two = q(("x", 5), ("z", 1))
    assert m.predict(two).first().label == "A"
    printed = nb.MNBModel(m.counts, m.examples, nb.MNBParams(vocabulary_size=4, score="printed"))
    assert printed.predict(two).first().label == "B"
    f = m.forget(feats.where("example_id = 1"))
    assert {(r.label, r.feature): r.cnt for r in f.counts.collect()} == {("A", "y"): 1, ("B", "x"): 1, ("B", "z"): 3}
    assert {(r.label, r.feature): round(r.theta, 9) for r in f.theta().collect()}["A", "y"] == 0.4


def test_mnb_restoration(spark, feats):
    names = ("label", "feature", "theta")
    old = spark.createDataFrame([("A", f, t / 8) for f, t in (("x", 3), ("y", 3), ("z", 1), ("w", 1))] + [("B", "x", 0.25)], names)
    new = spark.createDataFrame([("A", f, t / 5) for f, t in (("x", 1), ("y", 2), ("z", 1), ("w", 1))] + [("B", "x", 0.25)], names)
    assert {r.feature for r in attacks.restore_mnb(old, new, "literal").collect()} == {"x", "y", "z", "w"}
    got = attacks.restore_mnb(old, new).collect()
    assert {r.feature for r in got} == {"x", "y"} and all(r.resolved for r in got)
    whole = attacks.restore_mnb(spark.createDataFrame([("A", "x", 0.5), ("A", "y", 0.5)], names), spark.createDataFrame([("A", "x", 0.4), ("A", "y", 0.6)], names)).collect()
    assert whole and not any(r.resolved for r in whole)


def test_gaussian_by_hand(spark):
    rows = spark.createDataFrame([(1, "c", 1), (2, "c", 3), (3, "c", 5)], "example_id bigint, label string, x bigint")
    m = nb.GNBModel.learn(rows, ["x"])
    one = lambda m: [(r.n, round(r["mean"], 9), round(r["var"], 9)) for r in m.parameters().collect()]
    assert one(m) == [(3, 3.0, round(8 / 3, 9))]
    m = m.forget(rows.where("x = 5"), ["x"])
    assert one(m) == [(2, 2.0, 1.0)]
    m = m.forget(rows.where("x = 3"), ["x"])
    assert one(m) == [(1, 1.0, 1e-9)]
    assert one(m.forget(rows.where("x = 1"), ["x"])) == []
    assert one(m.partial_fit(rows.where("x = 3"), ["x"])) == [(2, 2.0, 1.0)]


def test_zset(spark):
    z = lambda rows: spark.createDataFrame(rows, "k string, diff bigint")
    assert [(r.k, r["diff"]) for r in zset.consolidate(z([("a", 1), ("a", 1), ("a", -1), ("b", 1), ("b", -1)]), ["k"]).collect()] == [("a", 1)]
    a, b = spark.createDataFrame([("k", "x", 1), ("l", "y", 1)], "k string, p string, diff bigint"), spark.createDataFrame([("k", 1, 1), ("l", 2, 1)], "k string, q bigint, diff bigint")
    da, db = spark.createDataFrame([("k", "z", 1), ("l", "y", -1)], "k string, p string, diff bigint"), spark.createDataFrame([("k", 1, -1), ("l", 3, 2)], "k string, q bigint, diff bigint")
    join = lambda a, b: a.withColumnRenamed("diff", "m").join(b.withColumnRenamed("diff", "n"), "k").selectExpr("k", "p", "q", "m * n as diff")
    keys = ["k", "p", "q"]
    change = zset.consolidate(zset.delta_join(a, da, b, db, ["k"]).select(*keys, "diff"), keys)
    whole = zset.consolidate(join(a.union(da), b.union(db)).unionByName(join(a, b).withColumn("diff", -F.col("diff"))), keys)
    assert sorted(map(tuple, change.collect())) == sorted(map(tuple, whole.collect()))


def test_gradient_descent_is_dense(spark):
    rows = spark.createDataFrame([(float(a), float(b), float(y)) for (a, b), y in zip(X, Y)], "f0 double, f1 double, y double")
    out = gd.iterates(rows, ["f0", "f1"], 2, 0.1)
    assert out[0][2:] == (4, 4) and np.allclose(out[0][1], 0.1 * (X.T @ Y) / 4)
    gaps = gd.naive_forget(rows, rows.where("y = 8"), ["f0", "f1"], 3, 0.1)
    assert gaps[0][1] < 1e-12 and gaps[1][1] > 1e-3


def test_graph_and_costs(h):
    degree = {r.src: r["count"] for r in deps.cf_edges(h).groupBy("src").count().collect()}
    assert degree == {"a": 3, "b": 1, "c": 3}
    touched = deps.affected(deps.cf_edges(h), h.sparkSession.createDataFrame([("b",)], "user_id string")).first()
    assert (touched.affected, touched.parts) == (1, 5)
    assert deps.plan_forget(0.2, 10, 100) == "forget" and deps.plan_forget(0.9, 10, 100) == "retrain" and deps.plan_forget(0.1, 100, 10) == "retrain"
    cost = measures.cost_cf(h, h.sparkSession.createDataFrame([("a",)], "user_id string")).first()
    assert (cost.count_changes, cost.stored_changes, cost.cells_worst) == (9, 3, 15)
    c = measures.cost_ridge(90, 1, 1000)
    assert c["forget"] == 180 + 8100 * 29 and c["retrain"] == 8_100_000


def test_preprocessing_forgets(spark):
    rows = spark.createDataFrame([(1, 2.0, "x"), (2, 4.0, "y"), (3, 9.0, "x")], "u int, v double, c string")
    s = prep.Scaler.learn(rows, ["v"]).forget(rows.where("u = 3")).parameters().first()
    assert (s.n, s["mean"], s["std"]) == (2, 3.0, 1.0)
    o = prep.OneHot.learn(rows, ["c"]).forget(rows.where("u = 2"))
    assert [(r.value, r.n) for r in o.counts.collect()] == [("x", 2)]
    assert prep.extremes_multiset(rows, "v").count() == 3


def test_local_naive_bayes_and_lsh():
    r = np.random.default_rng(4)
    x, y = r.integers(0, 3, (50, 8)), r.integers(0, 3, 50)
    m = K.LocalMNB(x, y, 3)
    at = np.flatnonzero(x[7])
    m.forget(at, x[7][at], y[7])
    again = K.LocalMNB(np.delete(x, 7, 0), np.delete(y, 7), 3)
    assert (m.n == again.n).all() and (m.total == again.total).all()
    v = r.normal(size=(40, 6))
    omega = r.normal(size=(15, 6))
    a, b = K.LocalLSH(v, omega, 5, 3), K.LocalLSH(v[:39], omega, 5, 3)
    a.forget(39, v[39])
    assert a.index == b.index and 0 in a.candidates(v[0])


def test_stable_moments_keep_their_digits(spark):
    r = np.random.default_rng(5)
    x = 1e8 + r.normal(size=(60, 2))
    rows = spark.createDataFrame([("a" if i % 2 else "b", v.tolist(), i) for i, v in enumerate(x)], "label string, features array<double>, i int")
    m = nb.StableGNB.learn(rows.where("i < 50")).partial_fit(rows.where("i >= 50")).forget(rows.where("i < 20"))
    got = {(g.label, g.dim): (g.n, g["mean"], g["var"]) for g in m.parameters(digits=9).collect()}
    for label, k in got:
        left = np.array([v[k] for i, v in enumerate(x) if i >= 20 and ("a" if i % 2 else "b") == label])
        n, mean, var = got[label, k]
        assert n == len(left) and abs(mean - left.mean()) < 1e-6 and abs(var - left.var()) < 1e-5
    assert nb.StableGNB.learn(rows).forget(rows).parameters().count() == 0


def ridge_rows(spark, n=60, d=3, extra=()):
    r = np.random.default_rng(5)
    x = r.normal(size=(n, d))
    data = [(i, i % 7, x[i].tolist(), float(x[i] @ np.arange(1, d + 1) + r.normal())) for i in range(n)]
    return spark.createDataFrame([*data, *extra], "row_key bigint, user_id bigint, features array<double>, y double")


def test_ridge_strategies_are_followed_whatever_the_rows(spark):
    df = ridge_rows(spark)
    model = ridge.RidgeModel.learn(df)
    own, rest = df.where("user_id = 2"), df.where("user_id != 2")
    n, want = own.count(), ridge.RidgeModel.learn(rest).w
    assert n > len(want)
    one, whole, auto = (model.forget(own, strategy=s) for s in ("rank1", "refactor", "auto"))
    assert (one.rank1_updates, one.refactors) == (n, 0) and (whole.rank1_updates, whole.refactors) == (0, 1) == (auto.rank1_updates, auto.refactors)
    assert all(np.allclose(m.w, want, atol=1e-9) for m in (one, whole, auto))
    assert model.forget(df.where("row_key = 4")).rank1_updates == 1
    assert np.allclose(one.partial_fit(own, strategy="rank1").w, model.w) and one.partial_fit(own, strategy="rank1").rank1_updates == 2 * n
    assert model.forget(df.limit(0), strategy="rank1") is model and model.forget(df.limit(0)) is model and model.forget(df.limit(0), strategy="refactor") is model
    many = ridge.RidgeModel.learn(df).forget(df.where("row_key < 59"), strategy="rank1")
    assert many.rank1_updates == 59 and many.health()["orthogonality"] < 1e-9
    with pytest.raises(ridge.TooManyRemovedError):
        many.forget(df)


def test_ridge_nulls_and_empty_tables(spark):
    odd = [(900, 1, None, 1.0), (901, 1, [1.0, None, 2.0], 1.0), (902, 1, [1.0, 2.0, 3.0], None)]
    plain, df = ridge.RidgeModel.learn(ridge_rows(spark)), ridge_rows(spark, extra=odd)
    model = ridge.RidgeModel.learn(df)
    assert model.m == plain.m == 60 and np.allclose(model.w, plain.w)
    assert model.forget(df.where("row_key >= 900"), strategy="rank1") is model
    with pytest.raises(ridge.EmptyTrainingError):
        ridge.RidgeModel.learn(df.limit(0))
    empty = ridge.RidgeModel.learn(df.limit(0), dims=3)
    assert empty.m == 0 and np.allclose(empty.w, 0) and np.allclose(empty.partial_fit(df).w, plain.w)


def test_ridge_state_round_trip(spark, tmp_path):
    model = ridge.RidgeModel.learn(ridge_rows(spark)).forget(ridge_rows(spark).where("row_key < 5"), strategy="rank1")
    model.state(spark).write.parquet(str(tmp_path / "s"))
    back = ridge.RidgeModel.from_state(spark.read.parquet(str(tmp_path / "s")))
    assert np.array_equal(back.w, model.w) and np.array_equal(back.q, model.q) and back.rank1_updates == 5


def test_ridge_sums_of_large_whole_numbers_are_exact(spark, tmp_path):
    """Beyond 2**53, where doubles have no units."""
    r = np.random.default_rng(3)
    data = [(i, i % 5, [float(v) for v in r.integers(-(2**41), 2**41, 2)] + [float(i % 3 * 2**30)], float(r.integers(0, 2**30))) for i in range(300)]
    df = spark.createDataFrame(data, "row_key bigint, user_id bigint, features array<double>, y double")
    value = lambda total: [int(a) + int(b) for a, b in zip(*total)]

    def want(keep):
        x, y = [[int(v) for v in row[2]] for row in data if keep(row[1])], [int(row[3]) for row in data if keep(row[1])]
        return [sum(a[i] * a[j] for a in x) for i in range(3) for j in range(3)] + [sum(a[i] * t for a, t in zip(x, y)) for i in range(3)]

    assert value(ridge.sums(df)[""][1]) == want(lambda u: True)
    model, own = ridge.RidgeModel.learn(df), df.where("user_id = 2")
    for strategy in ("rank1", "refactor"):
        left = model.forget(own, strategy=strategy)
        assert value(left.sum()) == want(lambda u: u != 2) and value(left.partial_fit(own, strategy=strategy).sum()) == value(model.sum())
    left.state(spark).write.parquet(str(tmp_path / "s"))
    assert value(ridge.RidgeModel.from_state(spark.read.parquet(str(tmp_path / "s"))).sum()) == value(left.sum())
    assert {k: value(m.sum()) for k, m in ridge.learn_grouped(df, "user_id").items()} == {str(k): want(lambda u, k=k: u == k) for k in range(5)}


def vectors_of(spark, n=200, d=64):
    r = np.random.default_rng(11)
    return spark.createDataFrame([(i, r.normal(size=d).tolist(), i % 3) for i in range(n)], "vec_id bigint, features array<double>, label int")


def test_lsh_forgets_by_stored_vectors(spark):
    v = vectors_of(spark)
    m = knn.LSHModel.learn(v)
    wrong = v.where("vec_id IN (1, 5)").withColumn("features", F.transform("features", lambda x: -x))
    f = m.forget(wrong)
    assert f.index.where("vec_id IN (1, 5)").count() == 0 == f.vectors.where("vec_id IN (1, 5)").count()
    assert f.index.count() == 198 * 20
    asked = spark.createDataFrame([(1,), (777,), (None,)], "vec_id bigint")
    with pytest.raises(zset.NegativeCountError):
        m.forget(asked)
    assert m.forget(asked, unknown="ignore").index.where("vec_id = 1").count() == 0
    assert {r.vec_id for r in m.unknown_ids(asked.where("vec_id IS NOT NULL")).collect()} == {777}


@pytest.mark.parametrize("block", [7, 4096])
def test_neighbours_against_brute_force_over_candidates(spark, monkeypatch, block):
    """Blocks of a bucket, repeated vectors and ties change nothing."""
    monkeypatch.setattr(knn, "BLOCK", block)
    v = vectors_of(spark, 120)
    v = v.union(v.where("vec_id < 6").withColumn("vec_id", F.col("vec_id") + 500))
    m = knn.LSHModel.learn(v, knn.LSHParams(bits=3, tables=4, k=5))
    q = v.select(F.col("vec_id").alias("query_id"), "features")
    got = {(r.query_id, r["rank"]): r.vec_id for r in m.neighbours(q, True).collect()}
    x = {r.vec_id: np.array(r.features) for r in v.collect()}
    cand = {}
    for r in m.candidates(q, True).collect():
        cand.setdefault(r.query_id, []).append(r.vec_id)
    for i, others in cand.items():
        best = sorted(others, key=lambda j: (np.sqrt(((x[i] - x[j]) ** 2).sum()), j))[:5]
        assert [got[i, k + 1] for k in range(len(best))] == best
    assert len(got) == sum(min(5, len(c)) for c in cand.values())


def test_groups_find_what_buckets_find(spark, monkeypatch):
    """Neighbours, candidates, counts, forgotten vectors and ties, whichever way the pairs meet; repeated ids go by buckets."""
    v = vectors_of(spark, 150)
    v = v.union(v.where("vec_id < 6").withColumn("vec_id", F.col("vec_id") + 500))
    q = v.select(F.col("vec_id").alias("query_id"), "features")
    m = knn.LSHModel.learn(v, knn.LSHParams(bits=3, tables=4, k=5)).forget(v.where("vec_id IN (2, 9)"))
    rows = lambda df: sorted(tuple(r) for r in df.collect())
    ranks = lambda m: rows(m.neighbours(q, True).select("query_id", "vec_id", "label", "rank"))
    assert m.dense(q) == 0
    want = ranks(m), rows(m.candidates(q, True)), rows(m.predict(q, True))
    for name, value in (("MANY", 1), ("GROUP", 30), ("CELLS", 1000)):
        monkeypatch.setattr(knn, name, value)
    assert m.dense(q) == 154 and (ranks(m), rows(m.candidates(q, True)), rows(m.predict(q, True))) == want
    assert knn.LSHModel.learn(v.union(v.limit(1)), m.params).dense(q) == 0


def test_packed_groups_are_written_once(spark, monkeypatch):
    """No row is copied for each group it meets, a vector takes four bytes a number where these are exact, and several groups find what one finds."""
    from test_plans import plan

    v = vectors_of(spark, 150)
    v = v.union(v.where("vec_id < 6").withColumn("vec_id", F.col("vec_id") + 500))
    short = v.withColumn("features", F.col("features").cast("array<float>").cast("array<double>"))
    p = knn.LSHParams(bits=3, tables=4, k=5)
    rows = lambda df: sorted(tuple(r) for r in df.collect())
    for v in (v, short):  # noqa: B020
        q = v.select(F.col("vec_id").alias("query_id"), "features")
        assert "Generate" not in plan(knn.met(q, v, 5, True, p, "best", 156))
        found = lambda q=q, v=v: (rows(knn.nearest(knn.met(q, v, 5, True, p, "best", 156), 5)), rows(knn.met(q, v, 5, True, p, "pairs", 156)))
        whole = found()
        with monkeypatch.context() as few:
            for name, value in (("VECTORS", 40), ("QUERIES", 30), ("LEAST", 2), ("PACKED", 25)):
                few.setattr(knn, name, value, raising=False)
            assert found() == whole
    sizes = [sum(len(c) for r in knn.packed(x.coalesce(1), "vec_id", p, 2).collect() for c in r.chunks) for x in (v.withColumn("features", F.transform("features", lambda x: x * 1.1)), v)]
    assert sizes[0] - sizes[1] == 156 * 64 * 4 and sizes[1] < 156 * 64 * 4 + 8192


def test_exact_neighbours_never_write_pairs(spark):
    from test_plans import plan

    v = vectors_of(spark, 90)
    v = v.union(v.where("vec_id < 4").withColumn("vec_id", F.col("vec_id") + 500)).union(spark.createDataFrame([(7000, None, 1)], v.schema))
    near = knn.exact_neighbours(v.select(F.col("vec_id").alias("query_id"), "features"), v, 4, True)
    assert "Cartesian" not in plan(near) and "NestedLoop" not in plan(near)
    x = {r.vec_id: np.array(r.features) for r in v.collect() if r.features}
    got = {(r.query_id, r["rank"]): r.vec_id for r in near.collect()}
    for i in x:
        best = sorted((j for j in x if j != i), key=lambda j: (((x[i] - x[j]) ** 2).cumsum()[-1], j))[:4]
        assert [got.pop((i, k + 1)) for k in range(4)] == best
    assert not got


def test_alpha_by_feature_against_plain(spark):
    feats = spark.createDataFrame([(1, "a", "x", 2), (1, "a", "y", 1), (2, "b", "y", 3), (3, "b", "z", 1)], "example_id bigint, label string, feature string, value bigint")
    alphas = spark.createDataFrame([("x", 0.5), ("z", 2.0)], "feature string, alpha double")
    m = nb.MNBModel.learn(feats, nb.MNBParams(alpha=1.5), alphas)
    a = {"x": 0.5, "y": 1.5, "z": 2.0}
    total, cnt = {"a": 3, "b": 4}, {("a", "x"): 2, ("a", "y"): 1, ("b", "y"): 3, ("b", "z"): 1}
    theta = lambda c, f: (cnt.get((c, f), 0) + a[f]) / (total[c] + sum(a.values()))
    assert {(r.label, r.feature): round(r.theta, 9) for r in m.theta().collect()} == {k: round(theta(*k), 9) for k in cnt}
    scores = {(r.example_id, r.label): r.score for r in m.scores(feats).collect()}
    rows = feats.collect()
    for (e, c), s in scores.items():
        assert s == pytest.approx(sum(r.value * np.log(theta(c, r.feature)) for r in rows if r.example_id == e), abs=1e-6)
    after = m.forget(feats.where("example_id = 3"))
    assert after.smoothing() == m.smoothing() and {r.feature for r in after.counts.where("label = 'b'").collect()} == {"y"}


def test_refresh_of_affected_cells(spark):
    r = np.random.default_rng(2)
    h = spark.createDataFrame([(u, int(i)) for u in range(30) for i in r.choice(12, r.integers(1, 7), False)], "user_id bigint, item_id bigint")
    model = cf.CFModel.learn(h)
    own = h.where("user_id = 4")
    after = model.forget(own)
    ways = lambda m: {(x.item_id, x.other_id): x.s for x in cf.both_ways(m.similarity()).collect()}
    stored, fresh, mine = ways(model), ways(after), {x.item_id for x in own.collect()}
    get = lambda how: {(x.item_id, x.other_id): x.s for x in cf.refreshed(cf.both_ways(model.similarity()), after, own, how).collect()}
    assert get("symmetric") == fresh
    assert get("rows_only") == {k: s for k, s in fresh.items() if k[0] in mine} | {k: s for k, s in stored.items() if k[0] not in mine} != fresh
    changed = {tuple(sorted(k)) for k in stored if stored[k] != fresh.get(k)}
    assert changed <= {(x.item_a, x.item_b) for x in model.affected(own).collect()}


def test_stable_gaussian_predictions(spark):
    r = np.random.default_rng(8)
    x = np.r_[r.normal(0, 1, (40, 3)), r.normal(3, 2, (40, 3))]
    rows = spark.createDataFrame([(i, v.tolist(), int(i >= 40)) for i, v in enumerate(x)], "vec_id bigint, features array<double>, label int")
    got = {p.vec_id: (p.label, p.score) for p in nb.StableGNB.learn(rows).predict(rows).collect()}
    for i, v in enumerate(x):
        s = [-(0.5 * np.log(2 * np.pi * part.var(0)) + (v - part.mean(0)) ** 2 / (2 * part.var(0))).sum() for part in (x[:40], x[40:])]
        assert got[i] == (int(np.argmax(s)), pytest.approx(max(s), abs=1e-5))


def test_long_histories_count_cells_without_writing_them(spark, monkeypatch):
    rng = np.random.default_rng(3)
    rows = {(int(u), f"w{i}") for u in range(60) for i in np.minimum(rng.zipf(1.3, 25), 90)}
    h = spark.createDataFrame(sorted(rows), "user_id bigint, item_id string")
    vocabulary = h.groupBy("item_id").count().where("count >= 2")
    known = h.join(vocabulary, "item_id", "left_semi").select("user_id", "item_id")
    p = cf.CFParams(user_cut=9)
    plain = cf.CFModel.learn(known, p).forget(known.where("user_id < 5"))
    sizes = {(r.c, r.cells) for r in plain.cooc.groupBy("c").agg(F.count(F.lit(1)).alias("cells")).collect()}
    for pairs, blocks in ((1 << 22, 6), (64, 3), (7, 1)):  # as matrices, as sorted pairs, in one block
        monkeypatch.setattr(long, "PAIRS", pairs)
        monkeypatch.setattr(long, "BLOCKS", blocks)
        model = long.LongCF.learn(h, vocabulary, p).forget(known.where("user_id < 5"))
        assert {(r.c, r.cells) for r in model.cell_sizes().collect()} == sizes
        assert {tuple(r) for r in model.similar_items(4).collect()} == {tuple(r) for r in plain.similar_items(4).collect()}
    again = model.partial_fit(known.where("user_id < 5"))
    assert {(r.c, r.cells) for r in again.cell_sizes().collect()} == {(r.c, r.cells) for r in cf.CFModel.learn(known, p).cooc.groupBy("c").agg(F.count(F.lit(1)).alias("cells")).collect()}


def test_long_histories_refuse_what_was_not_learnt(spark):
    h = spark.createDataFrame([(1, "a"), (1, "b"), (2, "a"), (3, "b"), (3, "c")], "user_id bigint, item_id string")
    model = long.LongCF.learn(h, h)
    stranger = spark.createDataFrame([(9, "a"), (9, "c")], "user_id bigint, item_id string")
    for ask in (lambda m: m.cell_sizes(), lambda m: m.similar_items()):
        with pytest.raises(Exception, match="NegativeCountError"):
            ask(model.forget(stranger)).collect()
    assert model.forget(h).similar_items().count() == model.forget(h).cell_sizes().count() == 0


def test_long_histories_write_no_cells(spark, small):
    from retract.plans import catalogue

    for name in ("cf_long_cells", "cf_long_topk_forget"):
        plan = catalogue.queries()[name](spark, small)._jdf.queryExecution().toString()
        assert "item_a" not in plan and "item_b" not in plan


def test_bucket_sums_after_leaving_equal_the_index(spark, monkeypatch):
    rng = np.random.default_rng(5)
    rows = [(int(v), [float(x) for x in rng.normal(size=6)], "a") for v in rng.integers(0, 40, 150)] + [(7, [1.0, None, 1.0, 1.0, 1.0, 1.0], "a"), (None, [1.0] * 6, "a"), (3, None, "b")]
    v = spark.createDataFrame(rows, "vec_id bigint, features array<double>, label string")
    gone = v.where("vec_id < 5").select("vec_id")
    for bits in (3, 9):
        p = knn.LSHParams(tables=4, bits=bits, dims=6)
        index = knn.LSHModel.learn(v, p).forget(gone).index
        plain = index.groupBy("h", "bucket").agg(F.count(F.lit(1)).alias("entries"), F.sum("vec_id").alias("ids_sum"), F.countDistinct("vec_id").alias("ids"))
        for most in (2_000_000, 1):
            monkeypatch.setattr(knn, "SUMMED", most)
            assert sorted(map(tuple, knn.bucket_sums_without(v, gone, p).collect())) == sorted(map(tuple, plain.collect()))
    with pytest.raises(zset.NegativeCountError):
        knn.bucket_sums_without(v, spark.createDataFrame([(1000,)], "vec_id bigint"), p)


def test_line_indexes_move_vectors_once_and_count_no_distinct_ids(spark, small):
    from retract.plans import catalogue

    plan = catalogue.queries()["lsh_112_forget_index"](spark, small)._jdf.queryExecution().toString()
    assert "codes" in plan and "distinct vec_id" not in plan and "CASE WHEN" not in plan.split("Physical Plan")[1].split("MapInArrow")[-1]


def test_places_make_the_features_of_line_vectors(spark, small):
    from retract.sources import tables

    want = tables.line_vectors(spark, small, tables.WIDE_112).orderBy("vec_id", "features").toArrow()
    rows = tables.line_places(spark, small, tables.WIDE_112).toArrow().combine_chunks().to_batches()[0]
    got = sorted(zip(rows.column("vec_id").to_pylist(), tables.placed(tables.WIDE_112)(rows).tolist()))
    assert got == list(zip(want.column("vec_id").to_pylist(), want.column("features").to_pylist()))


def test_groups_pass_over_vectors_that_are_not_numbers(spark, monkeypatch):
    """One such vector hides no other, columns beyond the first are found, and many buckets are compared as numbers."""
    rng = np.random.default_rng(8)
    rows = [(int(i), [float(x) for x in rng.integers(-3, 4, 6)], "a") for i in range(90)]  # with ties
    v = spark.createDataFrame([*rows, (90, [float("nan")] + [1.0] * 5, "b")], "vec_id bigint, features array<double>, label string")
    q = v.select(F.col("vec_id").alias("query_id"), "features")
    x = np.array([r[1] for r in rows])
    for first, bitmaps in ((1024, 256), (7, 2)):
        monkeypatch.setattr(knn, "FIRST", first, raising=False)
        monkeypatch.setattr(knn, "BITMAPS", bitmaps, raising=False)
        for p in (None, knn.LSHParams(tables=3, bits=2, dims=6), knn.LSHParams(tables=3, bits=60, dims=6)):
            codes = np.stack([(x @ knn.projections(3, p.bits, 6, "42").T >= 0)[:, h * p.bits : (h + 1) * p.bits] for h in range(3)]) if p else np.zeros((1, 90, 1))
            got = {}
            for r in knn.nearest(knn.met(q, v, 4, True, p, "best", 91).where("vec_id IS NOT NULL AND query_id < 90"), 4).collect():
                got.setdefault(r.query_id, []).append((r.dist, r.vec_id))
            for i in range(90):
                near = sorted((float(np.sqrt(((x[i] - x[j]) ** 2).sum())), j) for j in range(90) if j != i and (codes[:, i] == codes[:, j]).all(1).any())
                assert sorted(got.get(i, [])) == near[:4]


def test_document_vectors_are_made_once(spark, small):
    from retract.plans import catalogue

    assert "documents.parquet" not in catalogue.queries()["lsh_documents"](spark, small)._jdf.queryExecution().toString()


def test_most_similar_users_against_plain(monkeypatch):
    """Blocks of columns, ties, users without a common item and the user itself."""
    for name, value in (("FIRST", 3), ("COLUMNS", 9)):
        monkeypatch.setattr(cf, name, value)
    rng = np.random.default_rng(4)
    x = (rng.random((80, 11)) < rng.random((80, 1)) * 0.6).astype(np.float32)
    x[x.sum(1) == 0, 0] = 1
    x[7], users = x[60], np.arange(80) * 2
    q, q_users = np.concatenate([x[30:50], x[:6]]), np.r_[users[30:50], 1001:1007]
    i, j, s = cf.most_similar(q_users, q, users, np.concatenate([x, x.sum(1)[:, None]], 1).T.copy(), 5)
    for row in range(len(q)):
        c = x @ q[row]
        alike = c / (x.sum(1) + q[row].sum() - c)
        best = sorted((-float(alike[k]), k) for k in range(80) if c[k] and users[k] != q_users[row])[:5]
        assert [(k, round(v, 6)) for k, v in zip(j[i == row], s[i == row])] == [(k, round(-v, 6)) for v, k in best]


def test_histories_of_users_are_made_once_and_packed(spark, small):
    from retract.plans import catalogue

    plan = catalogue.queries()["cf_user_recommend"](spark, small)._jdf.queryExecution().toString()
    assert "lineitem" not in plan and "collect_set" not in plan
