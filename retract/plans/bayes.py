"""Queries and SQL of naive Bayes, dependency graphs, costs, change sets and preprocessing."""

from __future__ import annotations

from pyspark.sql import functions as F

from retract.operators import attacks, cf, deps, knn, measures, nb, prep, zset
from retract.plans.collaborative import CELLS, base
from retract.plans.neighbours import P, index_sql
from retract.sources import tables as T

WORDS = "WITH t AS (SELECT doc_id AS example_id, {label} AS label, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]+')) AS feature FROM documents {join}), f AS (SELECT example_id, label, feature, count(*) AS value FROM t GROUP BY ALL)"
LANG = WORDS.format(label="lang", join="")
QUALITY = WORDS.format(label="CAST(quality AS VARCHAR)", join="JOIN labels USING (doc_id)")
TURNS = "WITH t AS (SELECT conv_id * 10000 + turn AS example_id, conv_id AS user_id, role AS label, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]+')) AS feature FROM conversations), f AS (SELECT example_id, user_id, label, feature, count(*) AS value FROM t GROUP BY ALL)"
LINES = """WITH f AS (SELECT l_orderkey AS example_id, l_returnflag AS label, unnest(['ship=' || l_linestatus, 'qty=' || CAST(floor((l_quantity - 1) / 5) AS BIGINT), 'disc=' || CAST(round(l_discount * 100) AS BIGINT), 'tax=' || CAST(round(l_tax * 100) AS BIGINT),
'month=' || month(l_shipdate), 'line=' || l_linenumber]) AS feature, 1 AS value FROM lineitem)"""


def gone(n, src="f", col="example_id"):  # noqa: ANN001, ANN201
    return f"(SELECT {col} FROM (SELECT DISTINCT {col} FROM {src}) ORDER BY md5(CAST({col} AS VARCHAR) || '-42'), {col} LIMIT {n})"


COUNTS = " SELECT label, feature, CAST(sum(value) AS BIGINT) AS cnt FROM f {w} GROUP BY ALL"
MODEL = ", vo AS (SELECT count(DISTINCT feature) AS v FROM f), n AS (SELECT label, feature, CAST(sum({value}) AS DOUBLE) AS cnt FROM f {w} GROUP BY ALL), tt AS (SELECT label, sum(cnt) AS total FROM n GROUP BY ALL)"


def theta_sql(w: str = "", pre: str = LANG) -> str:
    return pre + MODEL.format(value="value", w=w) + ", th AS (SELECT label, feature, CAST(cnt AS BIGINT) AS cnt, (cnt + 1) / (total + v) AS theta FROM n JOIN tt USING (label), vo)"


def predict_sql(pre: str = LANG, value: str = "value", weight: str = "value", prior: str = "0", extra: str = "0", w: str = "") -> str:
    return pre + MODEL.format(value=value, w=w) + f""", x AS (SELECT example_id, feature, CAST(sum({value}) AS DOUBLE) AS value FROM f GROUP BY ALL), ex AS (SELECT label, CAST(count(DISTINCT example_id) AS DOUBLE) AS k FROM f {w} GROUP BY 1),
sc AS (SELECT x.example_id, tt.label, round(sum({weight} * ln((coalesce(n.cnt, 0) + 1) / (total + v)) + {extra}) + any_value({prior}), 6) AS score FROM x CROSS JOIN tt CROSS JOIN vo JOIN ex ON ex.label = tt.label LEFT JOIN n ON n.label = tt.label AND n.feature = x.feature GROUP BY ALL),
rk AS (SELECT *, row_number() OVER win AS r, round(score - lead(score) OVER win, 6) AS margin FROM sc WINDOW win AS (PARTITION BY example_id ORDER BY score DESC, label))
SELECT example_id, label{{more}} FROM rk WHERE r = 1"""


def mnb(feats, **params):  # noqa: ANN001, ANN003, ANN201
    return nb.MNBModel.learn(feats, nb.MNBParams(**params))


def mnb_forgot(feats, n, **params):  # noqa: ANN001, ANN003, ANN201
    return mnb(feats, **params).forget(T.user_rows(feats, T.leaving(feats, n, "example_id"), "example_id"))


def mnb_refit(s, d):  # noqa: ANN001, ANN201
    feats = T.token_features(s, d)
    ids = T.leaving(feats, 20, "example_id")
    return mnb(T.without(feats, ids, "example_id")).partial_fit(T.user_rows(feats, ids, "example_id")).counts


def held_out(s, d, label):  # noqa: ANN001, ANN201
    """Accuracy on a fifth of the documents of a model of the others, before and after 20 of those leave."""
    feats = T.token_features(s, d, label)
    test = F.col("example_id") % 5 == 0
    vocabulary = feats.select("feature").distinct().count()
    model = mnb(feats.where(~test), vocabulary_size=vocabulary)
    train = feats.where(~test)
    after = model.forget(T.user_rows(train, T.leaving(train, 20, "example_id"), "example_id"))
    return measures.accuracy(model.predict(feats.where(test)), feats.where(test)).withColumn("model", F.lit("before")).union(measures.accuracy(after.predict(feats.where(test)), feats.where(test)).withColumn("model", F.lit("after")))


def held_sql(pre):  # noqa: ANN001, ANN201
    one = lambda name, w: f"""SELECT count(*) AS n, count(*) FILTER (p.label = q.label) AS correct, round(count(*) FILTER (p.label = q.label) / count(*), 9) AS accuracy, '{name}' AS model FROM (
{predict_sql(pre, w=w).replace('FROM rk WHERE r = 1', 'FROM rk WHERE r = 1 AND example_id % 5 = 0').replace('{more}', '')}) p JOIN (SELECT DISTINCT doc_id AS example_id, {'lang' if pre is LANG else 'CAST(quality AS VARCHAR)'} AS label FROM documents {'' if pre is LANG else 'JOIN labels USING (doc_id)'}) q USING (example_id)"""  # noqa: E731
    return one("before", "WHERE example_id % 5 <> 0") + " UNION ALL " + one("after", "WHERE example_id % 5 <> 0 AND example_id NOT IN (SELECT example_id FROM (SELECT DISTINCT example_id FROM f WHERE example_id % 5 <> 0) ORDER BY md5(CAST(example_id AS VARCHAR) || '-42'), example_id LIMIT 20)")


DIMS = ["qty", "disc", "tax"]


def numeric(s, d):  # noqa: ANN001, ANN201
    t = T.table(s, d, "lineitem")
    hundred = lambda c: F.round(F.col(c) * 100).cast("bigint")
    return t.select(F.col("l_orderkey").alias("example_id"), F.col("l_suppkey").alias("user_id"), F.col("l_returnflag").alias("label"), F.col("l_quantity").cast("bigint").alias("qty"), hundred("l_discount").alias("disc"), hundred("l_tax").alias("tax"))


NUM = "WITH b AS (SELECT l_orderkey AS example_id, l_suppkey AS user_id, l_returnflag AS label, CAST(l_quantity AS BIGINT) AS qty, CAST(round(l_discount * 100) AS BIGINT) AS disc, CAST(round(l_tax * 100) AS BIGINT) AS tax FROM lineitem), m AS (SELECT * FROM b {w}), lo AS (SELECT label, 'qty' AS dim, qty AS x FROM m UNION ALL SELECT label, 'disc', disc FROM m UNION ALL SELECT label, 'tax', tax FROM m), mo AS (SELECT label, dim, count(*) AS n, CAST(sum(x) AS BIGINT) AS sum, CAST(sum(x * x) AS BIGINT) AS sumsq FROM lo GROUP BY ALL)"


def gnb_forgot(s, d, n):  # noqa: ANN001, ANN201
    r = numeric(s, d)
    return nb.GNBModel.learn(r, DIMS).forget(T.user_rows(r, T.leaving(r, n)), DIMS)


def mnb_stale(s, d, how):  # noqa: ANN001, ANN201
    """One document leaves; stale and fresh estimates over the same vocabulary, the cells that vanished included."""
    feats = T.token_features(s, d)
    model = mnb(feats)
    gone_id = T.leaving(feats, 1, "example_id")
    own = T.user_rows(feats, gone_id, "example_id")
    fresh = mnb(T.without(feats, gone_id, "example_id"), vocabulary_size=model.params.vocabulary_size)
    v = model.params.vocabulary_size
    unseen = own.select("label", "feature").join(fresh.counts, ["label", "feature"], "left_anti").join(fresh.totals(), "label").select("label", "feature", (F.lit(1.0) / (F.col("total") + v)).alias("theta"))
    return attacks.restore_mnb(model.theta().select("label", "feature", "theta"), fresh.theta().select("label", "feature", "theta").union(unseen), how)


STALE_SQL = LANG + f""", vo AS (SELECT count(DISTINCT feature) AS v FROM f), g AS {gone(1)}, n0 AS (SELECT label, feature, sum(value) AS c FROM f GROUP BY ALL), n1 AS (SELECT label, feature, sum(value) AS c FROM f WHERE example_id NOT IN (SELECT * FROM g) GROUP BY ALL),
t0 AS (SELECT label, sum(c) AS t FROM n0 GROUP BY 1), t1 AS (SELECT label, sum(c) AS t FROM n1 GROUP BY 1),
r AS (SELECT n0.label, n0.feature, (n0.c + 1) / (t0.t + v) AS a, (coalesce(n1.c, 0) + 1) / (t1.t + v) AS b FROM n0 LEFT JOIN n1 USING (label, feature) JOIN t0 ON t0.label = n0.label JOIN t1 ON t1.label = n0.label, vo),
q AS (SELECT *, round(a / b, 9) AS ratio FROM r WHERE a <> b), lo AS (SELECT label, min(ratio) AS low FROM q GROUP BY 1), k AS (SELECT q.*, ratio = low AS at_low FROM q JOIN lo USING (label)), su AS (SELECT label, count(*) FILTER (at_low) AS s FROM k GROUP BY 1)"""


def graph_sql(edges):  # noqa: ANN001, ANN201
    return f"SELECT count(*) AS inputs, min(d) AS min_degree, round(avg(d), 6) AS mean_degree, max(d) AS max_degree FROM (SELECT src, count(*) AS d FROM ({edges}) GROUP BY 1)"


CF_EDGES = base("brandtype") + " SELECT CAST(a.user_id AS VARCHAR) AS src, a.item_id || '~' || b.item_id AS dst FROM h a JOIN h b ON a.user_id = b.user_id AND a.item_id < b.item_id"
LSH_EDGES = index_sql() + " SELECT CAST(vec_id AS VARCHAR) AS src, h || '~' || bucket AS dst FROM ix"
MNB_EDGES = LANG + " SELECT DISTINCT CAST(example_id AS VARCHAR) AS src, label || '~' || feature AS dst FROM f UNION SELECT DISTINCT CAST(example_id AS VARCHAR), label || '~*total' FROM f"


def densities(s, d):  # noqa: ANN001, ANN201
    one = lambda name, e: deps.density(e).withColumn("model", F.lit(name))
    return one("cf", deps.cf_edges(T.interactions(s, d, "brandtype"))).union(one("lsh", deps.lsh_edges(T.vectors(s, d), P))).union(one("mnb", deps.mnb_edges(T.token_features(s, d))))


def density_sql(name, edges):  # noqa: ANN001, ANN201
    return f"SELECT count(*) AS edges, count(DISTINCT src) AS inputs, count(DISTINCT dst) AS parts, round(count(*) / (count(DISTINCT src) * count(DISTINCT dst)), 9) AS density, '{name}' AS model FROM ({edges})"


def table_of(s, costs):  # noqa: ANN001, ANN201
    return s.createDataFrame([(k, int(v)) for k, v in costs.items()], "what string, operations bigint")


def zrows(s, d):  # noqa: ANN001, ANN201
    """Events as changes: a refund or return takes back what another event of the user and type put in."""
    return T.table(s, d, "events").select("user_id", "event_type", F.when(F.col("event_id") % 3 == 0, -1).otherwise(1).cast("bigint").alias("diff"))


def zjoin(s, d):  # noqa: ANN001, ANN201
    """Change of orders joined to lines when the newest tenth of the orders and of the lines come in."""
    o = T.table(s, d, "orders").select(F.col("o_orderkey").alias("k"), "o_orderpriority")
    l = T.table(s, d, "lineitem").select(F.col("l_orderkey").alias("k"), "l_shipdate")  # noqa: E741
    new_o, new_l = F.col("k") % 10 == 0, F.col("l_shipdate") >= F.lit("1998-01-01").cast("timestamp")
    z = lambda df, sign=1: zset.delta(df, sign)
    return zset.consolidate(zset.delta_join(z(o.where(~new_o)), z(o.where(new_o)), z(l.where(~new_l)), z(l.where(new_l)), ["k"]).select("o_orderpriority", "diff"), ["o_orderpriority"])


def zmap(s, d):  # noqa: ANN001, ANN201
    feats = T.token_features(s, d)
    maps = feats.groupBy("example_id", "label").agg(F.map_from_entries(F.collect_list(F.struct("feature", "value"))).alias("words"))
    return zset.consolidate(zset.explode_weighted(zset.delta(maps.select("label", "words"), -1), "words"), ["label", "feature"])


def scaler(s, d):  # noqa: ANN001, ANN201
    r = numeric(s, d)
    return prep.Scaler.learn(r, DIMS).forget(T.user_rows(r, T.leaving(r, 5))).parameters()


def onehot(s, d):  # noqa: ANN001, ANN201
    r = T.table(s, d, "orders").select(F.col("o_custkey").alias("user_id"), "o_orderpriority", "o_orderstatus")
    return prep.OneHot.learn(r, ["o_orderpriority", "o_orderstatus"]).forget(T.user_rows(r, T.leaving(r, 100))).counts


def turns_forgot(s, d):  # noqa: ANN001, ANN201
    f = T.turn_features(s, d)
    return mnb(f).forget(T.user_rows(f, T.leaving(f, 10))).counts


def cf_law(s, d):  # noqa: ANN001, ANN201
    h = T.interactions(s, d, "brandtype")
    ids = T.leaving(h, 20)
    return measures.check_law(cf.CFModel.learn(h).forget(T.user_rows(h, ids)).state(), cf.CFModel.learn(T.without(h, ids)).state())


QUERIES = {
    "mnb_counts": lambda s, d: mnb(T.words(s, d)).counts,
    "mnb_forget": lambda s, d: mnb_forgot(T.words(s, d), 20).counts,
    "mnb_partial_fit": mnb_refit,
    "mnb_theta": lambda s, d: mnb(T.words(s, d)).theta().withColumn("theta", F.round("theta", 12)),
    "mnb_predict": lambda s, d: (lambda f: mnb(f).predict(f, 9).select("example_id", "label", F.round("score", 4).alias("score"), F.round("margin", 4).alias("margin")))(T.token_features(s, d)),
    "mnb_predict_printed": lambda s, d: (lambda f: mnb(f, score="printed").predict(f).select("example_id", "label"))(T.token_features(s, d)),
    "mnb_binarised": lambda s, d: (lambda f: mnb(f, binarize=True).predict(f).select("example_id", "label"))(T.token_features(s, d)),
    "mnb_prior": lambda s, d: (lambda f: mnb(f, prior="empirical").predict(f).select("example_id", "label"))(T.token_features(s, d, "quality")),
    "mnb_accuracy": lambda s, d: held_out(s, d, "lang"),
    "mnb_accuracy_quality": lambda s, d: held_out(s, d, "quality"),
    "mnb_lineitem_flag": lambda s, d: mnb_forgot(T.onehot_features(s, d), 100).counts,
    "mnb_conversation_role": turns_forgot,
    "mnb_restore_literal": lambda s, d: mnb_stale(s, d, "literal"),
    "mnb_restore_resolved": lambda s, d: mnb_stale(s, d, "resolved"),
    "gnb_moments": lambda s, d: nb.GNBModel.learn(numeric(s, d), DIMS).moments,
    "gnb_forget": lambda s, d: gnb_forgot(s, d, 5).moments,
    "gnb_predict": lambda s, d: (lambda r: nb.GNBModel.learn(r, DIMS).predict(r.withColumn("x", F.struct("example_id", *DIMS)), DIMS, "x", 9).select("x.*", "label", F.round("score", 5).alias("score")))(numeric(s, d)),
    "retrain_baseline_mnb": lambda s, d: (lambda f: mnb(T.without(f, T.leaving(f, 20, "example_id"), "example_id")).counts)(T.words(s, d)),
    "dep_degrees_cf": lambda s, d: deps.degrees(deps.cf_edges(T.interactions(s, d, "brandtype"))),
    "dep_degrees_lsh": lambda s, d: deps.degrees(deps.lsh_edges(T.vectors(s, d), P)),
    "dep_degrees_mnb": lambda s, d: deps.degrees(deps.mnb_edges(T.token_features(s, d))),
    "dep_degrees_ridge": lambda s, d: deps.degrees(deps.ridge_edges(T.order_features(s, d), 8)),
    "dep_density": densities,
    "dep_affected": lambda s, d: (lambda h: deps.affected(deps.cf_edges(h), T.leaving(h, 20)))(T.interactions(s, d, "brandtype")),
    "cost_cf": lambda s, d: (lambda h: measures.cost_cf(h, T.leaving(h, 20)))(T.interactions(s, d, "parts")),
    "cost_ridge": lambda s, d: table_of(s, measures.cost_ridge(90, 1, T.table(s, d, "lineitem").count())),
    "cost_lsh": lambda s, d: table_of(s, measures.cost_lsh(20, 64, 6, 1, T.table(s, d, "embeddings").count())),
    "cost_mnb": lambda s, d: (lambda f: measures.cost_mnb(f, T.leaving(f, 20, "example_id")))(T.token_features(s, d)),
    "state_sizes": lambda s, d: measures.state_size(cf.CFModel.learn(T.interactions(s, d, "brandtype")).state()),
    "history_stats": lambda s, d: measures.history_stats(T.interactions(s, d, "parts")),
    "law_cf": cf_law,
    "zset_consolidate": lambda s, d: zset.consolidate(zrows(s, d), ["user_id", "event_type"]),
    "zset_join_delta": zjoin,
    "zset_count_delta": lambda s, d: zset.delta_count(zrows(s, d), ["event_type"]),
    "zset_explode_weighted": zmap,
    "prep_scaler_forget": scaler,
    "prep_onehot_forget": onehot,
}
SQL = {
    "mnb_counts": LANG + COUNTS.format(w=""),
    "mnb_forget": LANG + COUNTS.format(w=f"WHERE example_id NOT IN {gone(20)}"),
    "mnb_partial_fit": LANG + COUNTS.format(w=""),
    "mnb_theta": theta_sql() + " SELECT label, feature, cnt, round(theta, 12) AS theta FROM th",
    "mnb_predict": predict_sql().replace(", 6)", ", 9)").replace("{more}", ", round(score, 4) AS score, round(margin, 4) AS margin"),
    "mnb_predict_printed": predict_sql(weight="1", extra="ln(x.value)").replace("{more}", ""),
    "mnb_binarised": predict_sql(value="1").replace("{more}", ""),
    "mnb_prior": predict_sql(QUALITY, prior="ln(ex.k / (SELECT count(DISTINCT example_id) FROM f))").replace("{more}", ""),
    "mnb_accuracy": held_sql(LANG),
    "mnb_accuracy_quality": held_sql(QUALITY),
    "mnb_lineitem_flag": LINES + COUNTS.format(w=f"WHERE example_id NOT IN {gone(100)}"),
    "mnb_conversation_role": TURNS + COUNTS.format(w=f"WHERE user_id NOT IN {gone(10, 'f', 'user_id')}"),
    "mnb_restore_literal": STALE_SQL + " SELECT label, feature, true AS resolved FROM q",
    "mnb_restore_resolved": STALE_SQL + " SELECT label, feature, s >= 2 AS resolved FROM k JOIN su USING (label) WHERE NOT at_low OR s < 2",
    "gnb_moments": NUM.format(w="") + " SELECT label, dim, n, sum, sumsq FROM mo",
    "gnb_forget": NUM.format(w=f"WHERE user_id NOT IN {gone(5, 'b', 'user_id')}") + " SELECT label, dim, n, sum, sumsq FROM mo",
    "gnb_predict": NUM.format(w="") + """, pa AS (SELECT label, dim, sum / n AS mu, greatest(1e-9, sumsq / n - (sum / n) * (sum / n)) AS va FROM mo), xs AS (SELECT row_number() OVER () AS id, * FROM b),
sc AS (SELECT id, pa.label, round(sum(-0.5 * ln(2 * pi() * va) - power((CASE dim WHEN 'qty' THEN qty WHEN 'disc' THEN disc ELSE tax END) - mu, 2) / (2 * va)), 9) AS s FROM xs CROSS JOIN pa GROUP BY ALL)
SELECT example_id, qty, disc, tax, w.label, round(s, 5) AS score FROM (SELECT *, row_number() OVER (PARTITION BY id ORDER BY s DESC, label) AS r FROM sc) w JOIN xs USING (id) WHERE r = 1""",
    "retrain_baseline_mnb": LANG + COUNTS.format(w=f"WHERE example_id NOT IN {gone(20)}"),
    "dep_degrees_cf": graph_sql(CF_EDGES),
    "dep_degrees_lsh": graph_sql(LSH_EDGES),
    "dep_degrees_mnb": graph_sql(MNB_EDGES),
    "dep_degrees_ridge": "SELECT count(*) AS inputs, CAST(44 AS BIGINT) AS min_degree, CAST(44 AS DOUBLE) AS mean_degree, CAST(44 AS BIGINT) AS max_degree FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)",
    "dep_density": " UNION ALL ".join(f"SELECT * FROM ({density_sql(n, e)})" for n, e in (("cf", CF_EDGES), ("lsh", LSH_EDGES), ("mnb", MNB_EDGES))),
    "dep_affected": f"WITH e AS ({CF_EDGES}), g AS (SELECT src FROM (SELECT DISTINCT src FROM e) ORDER BY md5(src || '-42'), CAST(src AS BIGINT) LIMIT 20) SELECT affected, parts, round(affected / parts, 9) AS share FROM (SELECT count(DISTINCT dst) FILTER (src IN (SELECT src FROM g)) AS affected, count(DISTINCT dst) AS parts FROM e)",
    "cost_cf": base("parts") + " SELECT user_id, k AS history, k * k AS count_changes, k * (k - 1) // 2 AS stored_changes, k * (SELECT count(DISTINCT item_id) FROM h) AS cells_worst FROM (SELECT user_id, count(*) AS k FROM h WHERE user_id IN (SELECT user_id FROM (SELECT DISTINCT user_id FROM h0) ORDER BY md5(CAST(user_id AS VARCHAR) || '-42'), user_id LIMIT 20) GROUP BY 1)",
    "cost_ridge": "SELECT 'forget' AS what, CAST(2 * 90 + 27 * 8100 + 2 * 8100 AS BIGINT) AS operations UNION ALL SELECT 'refactor', 8100 + 8 * 729000 // 3 UNION ALL SELECT 'retrain', count(*) * 8100 FROM lineitem",
    "cost_lsh": "SELECT 'forget' AS what, CAST(20 * 64 * 6 + 20 AS BIGINT) AS operations UNION ALL SELECT 'retrain', count(*) * 7700 FROM embeddings",
    "cost_mnb": LANG + f" SELECT example_id, count(*) AS nonzeros, count(*) * 2 AS changes FROM f WHERE example_id IN {gone(20)} GROUP BY 1",
    "state_sizes": base("brandtype") + CELLS + " SELECT 'cooc' AS component, count(*) AS n_rows, CAST(3 AS INTEGER) AS n_columns FROM c UNION ALL SELECT 'counts', count(*), 2 FROM n",
    "history_stats": base("parts") + " SELECT count(*) AS users, round(avg(k), 6) AS mean, round(quantile_cont(k, 0.5), 6) AS p50, round(quantile_cont(k, 0.9), 6) AS p90, max(k) AS longest FROM (SELECT user_id, count(*) AS k FROM h GROUP BY 1)",
    "law_cf": base("brandtype", 20) + CELLS + " SELECT 'cooc' AS component, count(*) AS n_cells, CAST(0 AS BIGINT) AS n_diff FROM c UNION ALL SELECT 'counts', count(*), 0 FROM n",
    "zset_consolidate": "SELECT user_id, event_type, CAST(sum(CASE WHEN event_id % 3 = 0 THEN -1 ELSE 1 END) AS BIGINT) AS diff FROM events GROUP BY ALL HAVING diff <> 0",
    "zset_join_delta": "SELECT o_orderpriority, count(*) AS diff FROM orders JOIN lineitem ON l_orderkey = o_orderkey WHERE o_orderkey % 10 = 0 OR l_shipdate >= TIMESTAMP '1998-01-01' GROUP BY 1",
    "zset_count_delta": "SELECT event_type, CAST(sum(CASE WHEN event_id % 3 = 0 THEN -1 ELSE 1 END) AS BIGINT) AS diff FROM events GROUP BY ALL HAVING diff <> 0",
    "zset_explode_weighted": LANG + " SELECT label, feature, CAST(-sum(value) AS BIGINT) AS diff FROM f GROUP BY ALL",
    "prep_scaler_forget": NUM.format(w=f"WHERE user_id NOT IN {gone(5, 'b', 'user_id')}") + ", lo2 AS (SELECT dim AS col, sum(n) AS n, sum(sum) AS s, sum(sumsq) AS q FROM mo GROUP BY 1) SELECT col, CAST(n AS BIGINT) AS n, round(s / n, 9) AS mean, round(sqrt(greatest(0.0, q / n - (s / n) * (s / n))), 9) AS std FROM lo2",
    "prep_onehot_forget": "WITH o AS (SELECT * FROM orders WHERE o_custkey NOT IN (SELECT o_custkey FROM (SELECT DISTINCT o_custkey FROM orders) ORDER BY md5(CAST(o_custkey AS VARCHAR) || '-42'), o_custkey LIMIT 100)) SELECT 'o_orderpriority' AS col, o_orderpriority AS value, count(*) AS n FROM o GROUP BY ALL UNION ALL SELECT 'o_orderstatus', o_orderstatus, count(*) FROM o GROUP BY ALL",
}


def hashed(s, d):  # noqa: ANN001, ANN201
    """Counts over 4096 hash buckets of words instead of words, after 20 documents left."""
    bucket = F.pmod(F.conv(F.substring(F.md5("feature"), 1, 8), 16, 10).cast("bigint"), F.lit(4096)).cast("string")
    feats = T.token_features(s, d).groupBy("example_id", "label", bucket.alias("feature")).agg(F.sum("value").alias("value"))
    return mnb_forgot(feats, 20).counts


def hits(s, d):  # noqa: ANN001, ANN201
    """A tenth of the interactions held out by hash: users with a held-out item among ten recommendations, before and after 20 users leave."""
    h = T.interactions(s, d, "brandtype")
    out = F.conv(F.substring(F.md5(F.concat(F.col("user_id").cast("string"), F.lit("~"), "item_id")), 1, 8), 16, 10).cast("bigint") % 10 == 0
    train, held = h.where(~out), h.where(out)
    model = cf.CFModel.learn(train)
    after = model.forget(T.user_rows(train, T.leaving(train, 20)))
    one = lambda m, name: measures.hit_rate(m.recommend(train, 10), held).withColumn("model", F.lit(name))
    return one(model, "before").union(one(after, "after"))


def extremes(s, d):  # noqa: ANN001, ANN201
    """The multiset that minimum and maximum need, and both after 100 customers left."""
    o = T.table(s, d, "orders").select(F.col("o_custkey").alias("user_id"), "o_totalprice")
    ids = T.leaving(o, 100)
    left = prep.extremes_multiset(o, "o_totalprice").select("value", F.col("n")).unionByName(prep.extremes_multiset(T.user_rows(o, ids), "o_totalprice").select("value", (-F.col("n")).alias("n")))
    return left.groupBy("value").agg(F.sum("n").alias("n")).where("n > 0").agg(F.min("value").alias("low"), F.max("value").alias("high"), F.count(F.lit(1)).alias("cells"))


def advice(s, d):  # noqa: ANN001, ANN201
    """Forget or retrain when 1, 100 or all users leave: share of the cells touched, and counted operations."""
    h = T.interactions(s, d, "brandtype")
    edges = deps.cf_edges(h)
    per = h.groupBy("user_id").agg(F.count(F.lit(1)).alias("k"))
    learn = per.agg(F.sum(F.col("k") * F.col("k"))).first()[0]
    everyone = per.count()
    out = []
    for n in (1, 100, everyone):
        ids = T.leaving(h, n)
        share = deps.affected(edges, ids).first()["share"]
        cost = per.join(ids, "user_id", "left_semi").agg(F.sum(F.col("k") * F.col("k"))).first()[0]
        out.append((n, deps.plan_forget(share, cost, learn, 0.95)))
    return s.createDataFrame(out, "users bigint, advice string")


def law_all(s, d):  # noqa: ANN001, ANN201
    """Cells that differ between forgetting and retraining, for naive Bayes and the hash tables."""
    f = T.token_features(s, d)
    ids = T.leaving(f, 20, "example_id")
    forgot = mnb(f).forget(T.user_rows(f, ids, "example_id"))
    nbl = measures.check_law({"mnb": forgot.counts}, {"mnb": mnb(T.without(f, ids, "example_id")).counts})
    v = T.vectors(s, d)
    p = knn.LSHParams()
    gone_ = T.leaving(v, 20, "vec_id")
    return nbl.union(measures.check_law({"lsh": knn.LSHModel.learn(v, p).forget(gone_).index}, {"lsh": knn.LSHModel.learn(T.without(v, gone_, "vec_id"), p).index}))


QUERIES |= {"mnb_hashed": hashed, "cf_hit_rate": hits, "prep_extremes_forget": extremes, "plan_advice": advice, "law_mnb_lsh": law_all}
_hashed = "WITH t AS (SELECT doc_id AS example_id, lang AS label, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]+')) AS w FROM documents), f AS (SELECT example_id, label, CAST(CAST('0x' || substr(md5(w), 1, 8) AS BIGINT) % 4096 AS VARCHAR) AS feature, count(*) AS value FROM t GROUP BY ALL)"
_out = "CAST('0x' || substr(md5(CAST(user_id AS VARCHAR) || '~' || item_id), 1, 8) AS BIGINT) % 10 = 0"


def _hit(name: str, where: str) -> str:
    from retract.plans.collaborative import H, recommend, sims

    rec = f"WITH b AS ({H['brandtype']}), t AS (SELECT * FROM b WHERE NOT ({_out})), h AS (SELECT * FROM t {where})" + sims() + recommend("sum(s)").replace("FROM h JOIN ways", "FROM t h JOIN ways").replace("SELECT user_id, item_id FROM h)", "SELECT user_id, item_id FROM t)")
    return f"SELECT u.n AS users, k.n AS hits, round(k.n / u.n, 9) AS hit_rate, '{name}' AS model FROM (SELECT count(DISTINCT user_id) AS n FROM ({H['brandtype']}) WHERE {_out}) u, (SELECT count(DISTINCT r.user_id) AS n FROM ({rec}) r JOIN (SELECT * FROM ({H['brandtype']}) WHERE {_out}) o USING (user_id, item_id)) k"


SQL |= {
    "mnb_hashed": _hashed + COUNTS.format(w=f"WHERE example_id NOT IN {gone(20)}"),
    "cf_hit_rate": _hit("before", "") + " UNION ALL " + _hit("after", f"WHERE user_id NOT IN {gone(20, 't', 'user_id')}"),
    "prep_extremes_forget": "SELECT min(o_totalprice) AS low, max(o_totalprice) AS high, count(DISTINCT o_totalprice) AS cells FROM orders WHERE o_custkey NOT IN (SELECT o_custkey FROM (SELECT DISTINCT o_custkey FROM orders) ORDER BY md5(CAST(o_custkey AS VARCHAR) || '-42'), o_custkey LIMIT 100)",
    "law_mnb_lsh": LANG + f" SELECT 'mnb' AS component, count(*) AS n_cells, CAST(0 AS BIGINT) AS n_diff FROM (SELECT DISTINCT label, feature FROM f WHERE example_id NOT IN {gone(20)}) UNION ALL SELECT 'lsh', (count(*) - 20) * 20, 0 FROM embeddings",
}


def stable(s, d):  # noqa: ANN001, ANN201
    """Moments of the embeddings by label: learn without 40 vectors, add them, forget 20 of them."""
    v = T.vectors(s, d)
    late, gone_ = T.leaving(v, 40, "vec_id"), T.leaving(v, 20, "vec_id")
    come = T.user_rows(v, late, "vec_id")
    return nb.StableGNB.learn(T.without(v, late, "vec_id")).partial_fit(come).forget(T.user_rows(v, gone_, "vec_id")).parameters()


QUERIES |= {"gnb_stable_forget": stable}
_cost = "(SELECT sum(k * k) FROM per WHERE user_id IN (SELECT user_id FROM o WHERE r <= {n}))"
_share = "(SELECT count(DISTINCT dst) FILTER (src IN (SELECT CAST(user_id AS VARCHAR) FROM o WHERE r <= {n})) / count(DISTINCT dst) FROM e)"
_advice = "SELECT {n} AS users, CASE WHEN round(" + _share + ", 9) <= 0.95 AND " + _cost + " < (SELECT sum(k * k) FROM per) THEN 'forget' ELSE 'retrain' END AS advice"
SQL |= {
    "plan_advice": base("brandtype") + f""", e AS ({CF_EDGES}), per AS (SELECT user_id, count(*) AS k FROM h GROUP BY 1), o AS (SELECT user_id, row_number() OVER (ORDER BY md5(CAST(user_id AS VARCHAR) || '-42'), user_id) AS r FROM per)
""" + " UNION ALL ".join(_advice.format(n=n) for n in ("CAST(1 AS BIGINT)", "CAST(100 AS BIGINT)", "(SELECT count(*) FROM per)")),
    "gnb_stable_forget": "WITH v AS (SELECT label, CAST(embedding AS DOUBLE[]) AS f FROM embeddings WHERE vec_id NOT IN (SELECT vec_id FROM embeddings ORDER BY md5(CAST(vec_id AS VARCHAR) || '-42'), vec_id LIMIT 20)), x AS (SELECT label, CAST(dim AS INTEGER) AS dim, f[dim + 1] AS x FROM v, range(64) r(dim)) SELECT label, dim, count(*) AS n, round(avg(x), 6) AS mean, round(greatest(1e-9, var_pop(x)), 6) AS var FROM x GROUP BY ALL",
}
