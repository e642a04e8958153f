"""The experiment workloads by size and shape, stored models that forget, and measures of both."""

from __future__ import annotations

from pyspark.sql import functions as F

from retract.functions.lineage import cut
from retract.operators import attacks, cf, knn, long, measures, nb, stored, zset
from retract.operators.ridge import RidgeModel
from retract.plans import bayes, regression
from retract.plans.collaborative import CELLS, CUT, H, base, sims
from retract.plans.neighbours import DIST, PREDICT, index_sql
from retract.sources import tables as T
from retract.streaming.replay import folder

# Collaborative filtering over long histories: words of at least five documents, histories cut at 500


def long_histories(s, d):  # noqa: ANN001, ANN201
    """Histories and their vocabulary, which is settled once, over all documents, as a parameter of the model."""
    h = T.interactions(s, d, "tokens")
    known = cut(h.groupBy("item_id").agg(F.count(F.lit(1)).alias("n")).where("n >= 5").select("item_id"))
    return h.join(F.broadcast(known) if zset.small(known) else known, "item_id", "left_semi"), known


LONG = cf.CFParams(user_cut=500)


def long_forgot(s, d):  # noqa: ANN001, ANN201
    h, known = long_histories(s, d)
    return long.LongCF.learn(h, known, LONG).forget(T.user_rows(h, cut(T.leaving(h, 20))))


def long_sql(without: int) -> str:
    gone = "(SELECT user_id FROM (SELECT DISTINCT user_id FROM h0) ORDER BY md5(CAST(user_id AS VARCHAR) || '-42'), user_id LIMIT %d)" % without
    return f"""WITH a0 AS ({H['tokens']}), h0 AS (SELECT * FROM a0 WHERE item_id IN (SELECT item_id FROM a0 GROUP BY 1 HAVING count(*) >= 5)),
h1 AS (SELECT * FROM h0 WHERE user_id NOT IN {gone})""" + (CUT % 500).replace("hc AS", "h AS")


# Nearest neighbours and naive Bayes over attributes of lines

LSH_112, LSH_68, LSH_54 = (knn.LSHParams(dims=n, on_empty="global_majority" if n == 68 else "null") for n in (112, 68, 54))


def wide_index_sql(vectors: str, dims: int, bits: int = 4, where: str = "") -> str:
    """WITH ... ix (vec_id, h, bucket), from CTEs that end in v (vec_id, f, label); each projection is one product of lists."""
    om = index_sql(bits).split(", v AS")[0].replace("range(64)", f"range({dims})")
    return f"""{om}, ol AS (SELECT h, bit, list(w ORDER BY dim) AS w FROM om GROUP BY ALL), {vectors}, vn AS (SELECT row_number() OVER () AS rn, * FROM v),
pr AS (SELECT rn, vec_id, h, bit, list_inner_product(f, w) AS p FROM vn, ol), al AS (SELECT rn, vec_id, h, CAST(sum(CASE WHEN p >= 0 THEN 1 << bit ELSE 0 END) AS BIGINT) AS bucket FROM pr GROUP BY ALL), ix AS (SELECT vec_id, h, bucket FROM al {where})"""


GONE = "vec_id NOT IN (SELECT vec_id FROM (SELECT DISTINCT vec_id FROM v) ORDER BY md5(CAST(vec_id AS VARCHAR) || '-42'), vec_id LIMIT %d)"


def index_forgot(v, params, n=20, make=None):  # noqa: ANN001, ANN201
    """h, bucket, entries, ids_sum, ids of the buckets after n ids left."""
    return knn.bucket_sums_without(v, T.leaving(v, n, "vec_id"), params, make)


BUCKETS = " SELECT CAST(h AS INTEGER) AS h, bucket, count(*) AS entries, CAST(sum(vec_id) AS BIGINT) AS ids_sum, count(DISTINCT vec_id) AS ids FROM ix GROUP BY h, bucket"


def documents_predict(s, d):  # noqa: ANN001, ANN201
    """Votes for each document's language by ten neighbours among all documents, after 20 left."""
    v = cut(T.document_shares(s, d, 68))  # words are counted once, not for each of the model's passes
    model = knn.LSHModel.learn(v, LSH_68).forget(T.leaving(v, 20, "vec_id"))
    return model.predict(v.select(F.col("vec_id").alias("query_id"), "features"), True)


def mnb_wide(s, d, names, label):  # noqa: ANN001, ANN201
    """Binarised naive Bayes over line attributes by order, after 100 orders left, and the features."""
    f = T.line_onehots(s, d, names, label)
    model = nb.MNBModel.learn(f, nb.MNBParams(binarize=True))
    return model.forget(T.user_rows(f, T.leaving(f, 100, "example_id"), "example_id")), f


def per_order(f):  # noqa: ANN001, ANN201
    """Features of an order whatever the label of its lines."""
    return f.groupBy("example_id", "feature").agg(F.sum("value").alias("value")).withColumn("label", F.lit(""))


def mnb_wide_sql(names: list[str], label: str, predict: bool) -> str:
    gone = bayes.gone(100)
    pre = T.line_onehots_sql(names, label)
    if not predict:
        return pre + f" SELECT label, feature, count(*) AS cnt FROM f WHERE example_id NOT IN {gone} GROUP BY ALL"
    return pre + f""", vo AS (SELECT count(DISTINCT feature) AS v FROM f), n AS (SELECT label, feature, CAST(count(*) AS DOUBLE) AS cnt FROM f WHERE example_id NOT IN {gone} GROUP BY ALL), tt AS (SELECT label, sum(cnt) AS total FROM n GROUP BY ALL),
x AS (SELECT DISTINCT example_id, feature FROM f), sc AS (SELECT x.example_id, tt.label, round(sum(ln((coalesce(n.cnt, 0) + 1) / (total + v))), 9) AS score FROM x CROSS JOIN tt CROSS JOIN vo LEFT JOIN n ON n.label = tt.label AND n.feature = x.feature GROUP BY ALL)
SELECT example_id, label, round(score, 4) AS score FROM sc QUALIFY row_number() OVER (PARTITION BY example_id ORDER BY score DESC, label) = 1"""


# Smoothing by feature


def alphas(f):  # noqa: ANN001, ANN201
    """Half a count more for each letter that a word has beyond a multiple of three."""
    return f.select("feature").distinct().withColumn("alpha", F.lit(1.0) + (F.length("feature") % 3) / F.lit(2.0))


def by_alpha(s, d):  # noqa: ANN001, ANN201
    f = T.token_features(s, d)
    return f, nb.MNBModel.learn(f, alphas=alphas(f))


ALPHA = bayes.LANG + """, al AS (SELECT feature, 1.0::DOUBLE + (length(feature) % 3) / 2.0::DOUBLE AS a FROM (SELECT DISTINCT feature FROM f)), sa AS (SELECT sum(a) AS s FROM al),
n AS (SELECT label, feature, CAST(sum(value) AS DOUBLE) AS cnt FROM f GROUP BY ALL), tt AS (SELECT label, sum(cnt) AS total FROM n GROUP BY ALL)"""

# Similarities refreshed where a withdrawal reaches


def refreshed(s, d, how):  # noqa: ANN001, ANN201
    """Directed similarities after one user left, of which only affected cells are computed again."""
    h = T.interactions(s, d, "brandtype")
    model = cf.CFModel.learn(h)
    own = T.user_rows(h, T.leaving(h, 1))
    return cf.refreshed(cf.both_ways(model.similarity()), model.forget(own), own, how)


_WAYS = "SELECT item_a AS item_id, item_b AS other_id, s FROM sim UNION ALL SELECT item_b, item_a, s FROM sim"
_VICTIM = "(SELECT user_id FROM (SELECT DISTINCT user_id FROM h0) ORDER BY md5(CAST(user_id AS VARCHAR) || '-42'), user_id LIMIT 1)"


def ways_sql(without: int) -> str:
    return base("brandtype", without) + sims() + f" {_WAYS}"


ROWS_ONLY = f"""WITH mine AS (SELECT item_id FROM ({H['brandtype']}) h0 WHERE user_id IN (SELECT user_id FROM (SELECT DISTINCT user_id FROM ({H['brandtype']})) ORDER BY md5(CAST(user_id AS VARCHAR) || '-42'), user_id LIMIT 1))
SELECT * FROM ({ways_sql(1)}) WHERE item_id IN (SELECT item_id FROM mine) UNION ALL SELECT * FROM ({ways_sql(0)}) WHERE item_id NOT IN (SELECT item_id FROM mine)"""

# Stored models: learnt once, then asked to forget by request


def stored_cf(s, d):  # noqa: ANN001, ANN201
    h = T.interactions(s, d, "brandtype")
    model = stored.StoredCF(s, folder(s, "cf"))
    model.learn(h)
    model.forget("first", T.user_rows(h, T.leaving(h, 1)))
    model.forget("rest", T.without(T.user_rows(h, T.leaving(h, 100)), T.leaving(h, 1)))
    model.forget("rest", T.user_rows(h, T.leaving(h, 100)))  # the same request again does nothing
    model.compact()
    return model.model().similarity().select("item_a", "item_b", "c", "n_a", "n_b", "s")


def stored_mnb(s, d):  # noqa: ANN001, ANN201
    f = T.token_features(s, d)
    model = stored.StoredMNB(s, folder(s, "mnb"))
    model.learn(f)
    model.forget("twenty", T.user_rows(f, T.leaving(f, 20, "example_id"), "example_id"))
    return model.model().theta().withColumn("theta", F.round("theta", 12))


def stored_lsh(s, d):  # noqa: ANN001, ANN201
    v = T.vectors(s, d)
    model = stored.StoredLSH(s, folder(s, "lsh"), knn.LSHParams(bits=6))
    model.learn(v)
    model.forget("twenty", T.leaving(v, 20, "vec_id"))
    return model.model().index


def stored_ridge(s, d):  # noqa: ANN001, ANN201
    df = regression.eight(s, d)
    model = stored.StoredRidge(s, folder(s, "ridge"))
    model.learn(df)
    model.forget("twenty", T.user_rows(df, T.leaving(df, 20)))
    model.compact()
    return regression.path(s, model.model())


# Measures


def withdrawals_measured(s, d, people=3, repeats=1):  # noqa: ANN001, ANN201
    """model, what (forget or retrain), p10, median, p90 seconds, shares below a second and a millisecond, times faster and whole orders: each stored model forgets people one
    after another and is learnt and stored again without them. The reported protocol has 20 people; bench/withdrawals.py measures that."""
    rows = []
    for name, (model, df, key) in stored_models(s, d).items():
        model.learn(df)
        ids = T.withdrawals(df, people, key)
        fast = measures.measure_forget(model, df, ids, key)
        fresh = {n: again for n, (again, *_) in stored_models(s, d).items()}[name]
        slow = measures.measure_retrain(fresh.learn, df, ids[:repeats], key)
        gain = measures.speedup(fast, slow)
        for what, q in (("forget", fast), ("retrain", slow)):
            rows.append((name, what, q["p10"], q["median"], q["p90"], q["under_second"], q["under_millisecond"], gain["times"], gain["orders"]))
    return s.createDataFrame(rows, "model string, what string, p10 double, median double, p90 double, under_second double, under_millisecond double, times double, orders int")


def stored_models(s, d):  # noqa: ANN001, ANN201
    """An empty stored model of each kind, its training rows, and the column that names people."""
    return {
        "cf": (stored.StoredCF(s, folder(s, "cf")), T.interactions(s, d, "brandtype"), "user_id"),
        "mnb": (stored.StoredMNB(s, folder(s, "mnb")), T.token_features(s, d), "example_id"),
        "lsh": (stored.StoredLSH(s, folder(s, "lsh")), T.vectors(s, d), "vec_id"),
        "ridge": (stored.StoredRidge(s, folder(s, "ridge")), regression.eight(s, d), "user_id"),
    }


def spaces(s, d):  # noqa: ANN001, ANN201
    """model, plain (numbers of the model that predicts), more (numbers kept besides, for changes), ratio of all to plain."""
    c = cf.CFModel.learn(T.interactions(s, d, "brandtype"))
    sim, counts = c.cooc.count(), c.counts.count()
    v = T.vectors(s, d)
    n = v.count()
    m = nb.MNBModel.learn(T.words(s, d))
    cells, classes = m.counts.count(), m.examples.count()
    r = RidgeModel.learn(regression.eight(s, d))
    k = len(r.w)
    rows = [("cf", sim, sim + counts), ("lsh", n * (64 + 20), 0), ("mnb", cells, classes), ("ridge", k, 2 * k * k + k + k * k)]
    return s.createDataFrame([(a, b, c_, round((b + c_) / b, 6)) for a, b, c_ in rows], "model string, plain bigint, more bigint, ratio double")


def restore_scores(s, d):  # noqa: ANN001, ANN201
    """model, found, truth, hits, precision, recall: what the stale hash index and the stale naive Bayes estimates give away of one that left."""
    v = T.vectors(s, d)
    ids = T.leaving(v, 20, "vec_id")
    found = knn.restore(knn.LSHModel.learn(v, knn.LSHParams()).index, T.without(v, ids, "vec_id"))
    f = T.token_features(s, d)
    own = T.user_rows(f, T.leaving(f, 1, "example_id"), "example_id")
    words = bayes.mnb_stale(s, d, "resolved").where("resolved")
    one = lambda name, a, b, col: attacks.score_restore(a, b, col).select(F.lit(name).alias("model"), "*")
    return one("lsh", found, ids, "vec_id").union(one("mnb", words, own.where("value > 0"), "feature"))


QUERIES = {
    "cf_long_topk_forget": lambda s, d: long_forgot(s, d).similar_items(10),
    "cf_long_cells": lambda s, d: long_forgot(s, d).cell_sizes(),
    "cf_refresh_symmetric": lambda s, d: refreshed(s, d, "symmetric"),
    "cf_refresh_rows_only": lambda s, d: refreshed(s, d, "rows_only"),
    "lsh_112_forget_index": lambda s, d: index_forgot(T.line_places(s, d, T.WIDE_112), LSH_112, make=T.placed(T.WIDE_112)),
    "lsh_54_forget_index": lambda s, d: index_forgot(T.line_vectors(s, d, T.MIXED_54, True), LSH_54),
    "lsh_68_forget_index": lambda s, d: index_forgot(T.document_shares(s, d, 68), LSH_68),
    "lsh_documents": documents_predict,
    "mnb_112_forget": lambda s, d: mnb_wide(s, d, T.WIDE_112, "l_returnflag")[0].counts,
    "mnb_112_predict": lambda s, d: (lambda m, f: m.predict(per_order(f), 9).select("example_id", "label", F.round("score", 4).alias("score")))(*mnb_wide(s, d, T.WIDE_112, "l_returnflag")),
    "mnb_54_forget": lambda s, d: mnb_wide(s, d, T.WIDE_54, "l_linestatus")[0].counts,
    "mnb_54_predict": lambda s, d: (lambda m, f: m.predict(per_order(f), 9).select("example_id", "label", F.round("score", 4).alias("score")))(*mnb_wide(s, d, T.WIDE_54, "l_linestatus")),
    "mnb_alpha_theta": lambda s, d: by_alpha(s, d)[1].theta().withColumn("theta", F.round("theta", 12)),
    "mnb_alpha_predict": lambda s, d: (lambda f, m: m.predict(f, 9).select("example_id", "label", F.round("score", 4).alias("score")))(*by_alpha(s, d)),
    "gnb_stable_predict": lambda s, d: (lambda v: nb.StableGNB.learn(v).predict(v, digits=9).select("vec_id", "label", F.round("score", 5).alias("score")))(T.vectors(s, d)),
    "stored_cf_forget": stored_cf,
    "stored_mnb_forget": stored_mnb,
    "stored_lsh_forget": stored_lsh,
    "stored_ridge_forget": stored_ridge,
    "measure_withdrawals": withdrawals_measured,
    "model_spaces": spaces,
    "restore_scores": restore_scores,
}

_docs68 = T.document_shares_sql(68)
_pairs68 = ", cand AS (SELECT DISTINCT a.vec_id AS query_id, b.vec_id FROM al a JOIN ix b USING (h, bucket) WHERE a.vec_id <> b.vec_id)"
SQL = {
    "cf_long_topk_forget": long_sql(20) + sims() + " SELECT item_id, rank, other_id, s FROM (SELECT *, CAST(row_number() OVER (PARTITION BY item_id ORDER BY s DESC, other_id) AS INTEGER) AS rank FROM ways) WHERE rank <= 10",
    "cf_long_cells": long_sql(20) + CELLS + " SELECT c, count(*) AS cells FROM c GROUP BY 1",
    "cf_refresh_symmetric": ways_sql(1),
    "cf_refresh_rows_only": ROWS_ONLY,
    "lsh_112_forget_index": wide_index_sql(T.line_vectors_sql(T.WIDE_112), 112, 4, "WHERE " + GONE % 20) + BUCKETS,
    "lsh_54_forget_index": wide_index_sql(T.line_vectors_sql(T.MIXED_54, True), 54, 4, "WHERE " + GONE % 20) + BUCKETS,
    "lsh_68_forget_index": wide_index_sql(_docs68, 68, 4, "WHERE " + GONE % 20) + BUCKETS,
    "lsh_documents": wide_index_sql(_docs68, 68, 4, "WHERE " + GONE % 20) + _pairs68 + DIST.format("cand") + PREDICT.replace("vo.label", f"coalesce(vo.label, (SELECT label FROM v WHERE {GONE % 20} GROUP BY label ORDER BY count(*) DESC, label LIMIT 1)) AS label"),
    "mnb_112_forget": mnb_wide_sql(T.WIDE_112, "l_returnflag", False),
    "mnb_112_predict": mnb_wide_sql(T.WIDE_112, "l_returnflag", True),
    "mnb_54_forget": mnb_wide_sql(T.WIDE_54, "l_linestatus", False),
    "mnb_54_predict": mnb_wide_sql(T.WIDE_54, "l_linestatus", True),
    "mnb_alpha_theta": ALPHA + " SELECT label, feature, CAST(cnt AS BIGINT) AS cnt, round((cnt + a) / (total + s), 12) AS theta FROM n JOIN tt USING (label) JOIN al USING (feature), sa",
    "mnb_alpha_predict": ALPHA + """, sc AS (SELECT f.example_id, tt.label, round(sum(value * ln((coalesce(n.cnt, 0) + a) / (total + s))), 9) AS score FROM f CROSS JOIN tt CROSS JOIN sa JOIN al USING (feature) LEFT JOIN n ON n.label = tt.label AND n.feature = f.feature GROUP BY ALL)
SELECT example_id, label, round(score, 4) AS score FROM sc QUALIFY row_number() OVER (PARTITION BY example_id ORDER BY score DESC, label) = 1""",
    "gnb_stable_predict": """WITH v AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS f FROM embeddings), x AS (SELECT vec_id, label, dim, f[dim + 1] AS x FROM v, range(64) r(dim)), p AS (SELECT label, dim, avg(x) AS mu, greatest(1e-9, var_pop(x)) AS va FROM x GROUP BY ALL),
sc AS (SELECT x.vec_id, p.label, round(sum(-0.5 * ln(2 * pi() * va) - power(x - mu, 2) / (2 * va)), 9) AS s FROM x JOIN p USING (dim) GROUP BY ALL)
SELECT vec_id, label, round(s, 5) AS score FROM sc QUALIFY row_number() OVER (PARTITION BY vec_id ORDER BY s DESC, label) = 1""",
    "stored_cf_forget": base("brandtype", 100) + sims() + " SELECT item_a, item_b, c, n_a, n_b, s FROM sim",
    "stored_mnb_forget": bayes.theta_sql(f"WHERE example_id NOT IN {bayes.gone(20)}") + " SELECT label, feature, cnt, round(theta, 12) AS theta FROM th",
    "stored_lsh_forget": index_sql(where="WHERE vec_id NOT IN (SELECT vec_id FROM embeddings ORDER BY md5(CAST(vec_id AS VARCHAR) || '-42'), vec_id LIMIT 20)") + " SELECT CAST(h AS INTEGER) AS h, bucket, vec_id FROM ix",
    "stored_ridge_forget": regression.SQL["ridge_8_forget_rank1"],
    "model_spaces": f"""SELECT model, plain, more, round((plain + more) / plain, 6) AS ratio FROM (
SELECT 'cf' AS model, (SELECT count(*) FROM ({base('brandtype') + CELLS} SELECT * FROM c)) AS plain, (SELECT count(*) FROM ({base('brandtype') + CELLS} SELECT * FROM c)) + (SELECT count(DISTINCT item_id) FROM ({H['brandtype']})) AS more
UNION ALL SELECT 'lsh', (SELECT count(*) FROM embeddings) * 84, 0 UNION ALL SELECT 'mnb', (SELECT count(*) FROM ({bayes.LANG} SELECT DISTINCT label, feature FROM f)), (SELECT count(*) FROM ({bayes.LANG} SELECT DISTINCT label FROM f)) UNION ALL SELECT 'ridge', 8, 200)""",
    "restore_scores": f"""WITH k AS (SELECT count(*) AS n FROM (SELECT vec_id FROM embeddings LIMIT 20)), w AS ({bayes.STALE_SQL} SELECT DISTINCT feature FROM k JOIN su USING (label) WHERE NOT at_low AND s >= 2), o AS ({bayes.LANG} SELECT DISTINCT feature FROM f WHERE example_id IN {bayes.gone(1)})
SELECT 'lsh' AS model, n AS found, n AS truth, n AS hits, 1.0::DOUBLE AS precision, 1.0::DOUBLE AS recall FROM k UNION ALL
SELECT 'mnb', f.n, t.n, h.n, round(CASE WHEN f.n > 0 THEN h.n / f.n END, 9), round(h.n / t.n, 9) FROM (SELECT count(*) AS n FROM w) f, (SELECT count(*) AS n FROM o) t, (SELECT count(*) AS n FROM w WHERE feature IN (SELECT feature FROM o)) h""",
}
