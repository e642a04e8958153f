"""Queries and SQL of the operators around the models: scans, joins, aggregates, windows, sets, functions, user-defined functions."""

from __future__ import annotations

import uuid

import numpy as np
import pandas as pd
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructType

from retract.functions.lineage import shared_folder
from retract.operators import cf
from retract.plans.collaborative import H, base, sims
from retract.sources import tables as T


def t(s, d, name):  # noqa: ANN001, ANN201
    return T.table(s, d, name)


def round_trip(kind):  # noqa: ANN001, ANN201
    """Item counts written in a format and read back with an explicit schema."""

    def run(s, d):  # noqa: ANN001, ANN202
        path = f"{shared_folder(s).rstrip('/')}/{kind}-{uuid.uuid4().hex}"
        n = cf.item_counts(T.interactions(s, d, "brandtype"))
        if kind == "text":
            n.select(F.concat_ws("\t", "item_id", "n").alias("value")).write.text(path)
            parts = F.split("value", "\t")
            return s.read.text(path).select(parts[0].alias("item_id"), parts[1].cast("bigint").alias("n"))
        n.write.format(kind).save(path)
        return s.read.schema("item_id string, n bigint").format(kind).load(path)

    return run


def bucketed(s, d):  # noqa: ANN001, ANN201
    """Counts written in partitions by a remainder of the item, and all of them read back; a filter on one partition prunes the others' files (tests/test_plans.py)."""
    path = f"{shared_folder(s).rstrip('/')}/parted-{uuid.uuid4().hex}"
    n = cf.item_counts(T.interactions(s, d, "parts")).withColumn("bucket", F.col("item_id") % 16)
    n.repartition("bucket").write.partitionBy("bucket").parquet(path)
    return s.read.parquet(path).select("item_id", "n", F.col("bucket").cast("int").alias("bucket"))


def within(s, d):  # noqa: ANN001, ANN201
    """Events within two days after a removal event of the same user: an interval join as an equi-join on day buckets with the exact test behind it."""
    e = t(s, d, "events")
    kinds = e.select("event_type").distinct().orderBy("event_type").limit(1)
    gone = e.join(F.broadcast(kinds), "event_type", "left_semi").select("user_id", F.col("ts").alias("from_ts"), F.explode(F.array(*[F.expr(f"date_add(to_date(ts), {k})") for k in range(3)])).alias("day"))
    later = e.select("user_id", "event_id", "ts", F.to_date("ts").alias("day"))
    hit = later.join(gone, ["user_id", "day"]).where("ts > from_ts AND ts <= from_ts + INTERVAL 2 DAYS")
    return hit.groupBy("user_id").agg(F.count(F.lit(1)).alias("pairs"), F.countDistinct("event_id").alias("n_events"))


def asof(s, d):  # noqa: ANN001, ANN201
    """For each event of the last type, the latest event of the first type of the user before it: a union and one window, no inequality join."""
    e = t(s, d, "events")
    kinds = e.agg(F.min("event_type").alias("lo"), F.max("event_type").alias("hi"))
    rows = e.crossJoin(kinds).where("event_type IN (lo, hi)").withColumn("version", F.when(F.col("event_type") == F.col("lo"), F.col("event_id")))
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, W.currentRow)
    return rows.withColumn("model", F.last("version", ignorenulls=True).over(w)).where("event_type = hi").select("event_id", F.coalesce("model", F.lit(-1)).alias("model"))


@F.pandas_udf(DoubleType())
def norm(v: pd.Series) -> pd.Series:
    return pd.Series(np.sqrt((np.stack(v) ** 2).sum(1)) if len(v) else [], dtype=float)


@F.pandas_udf(DoubleType())
def second_moment(v: pd.Series) -> float:
    return float((v**2).sum())


@F.udtf(returnType=StructType().add("item_a", StringType()).add("item_b", StringType()))
class Pairs:
    """Pairs of a sorted list of items."""

    def eval(self, items: list):  # noqa: ANN201
        for i in range(len(items)):
            for j in range(i + 1, len(items)):
                yield items[i], items[j]


def pairs_udtf(s, d):  # noqa: ANN001, ANN201
    s.udtf.register("history_pairs", Pairs)
    T.interactions(s, d, "events").groupBy("user_id").agg(F.sort_array(F.collect_set("item_id")).alias("items")).createOrReplaceTempView("histories_for_pairs")
    return s.sql("SELECT item_a, item_b, count(*) AS c FROM histories_for_pairs, LATERAL history_pairs(items) GROUP BY item_a, item_b")


def recursive(s, d):  # noqa: ANN001, ANN201
    """Links of the chain part -> its best partner -> that one's ..., five steps from the least item."""
    cf.CFModel.learn(T.interactions(s, d, "brandtype")).similar_items(1).createOrReplaceTempView("best_partner")
    return s.sql("""WITH RECURSIVE walk(step, item_id) AS (SELECT 0, min(item_id) FROM best_partner UNION ALL SELECT step + 1, b.other_id FROM walk w JOIN best_partner b ON b.item_id = w.item_id WHERE step < 5)
    SELECT step, item_id FROM walk""")


def sample(s, d):  # noqa: ANN001, ANN201
    """A tenth of the customers by hash: the same ones in any run."""
    mark = F.conv(F.substring(F.md5(F.concat(F.col("c_custkey").cast("string"), F.lit("-42"))), 1, 8), 16, 10).cast("bigint")
    return t(s, d, "customer").where(mark < int(0.1 * (1 << 32))).select("c_custkey")


EXPAND = "(SELECT label, feature, source, value FROM (SELECT lang AS label, source, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]+')) AS feature, 1 AS value FROM documents))"


def words(s, d):  # noqa: ANN001, ANN201
    return t(s, d, "documents").select(F.col("lang").alias("label"), "source", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(T.TOKEN), F.lit(1))).alias("feature"))


def dense(s, d):  # noqa: ANN001, ANN201
    labels = ["de", "en", "es", "fr"]
    wide = words(s, d).groupBy("feature").pivot("label", labels).count().fillna(0, labels)
    return wide


def law_sets(s, d, op):  # noqa: ANN001, ANN201
    h = T.interactions(s, d, "brandtype")
    ids = T.withdrawals(h, 20)
    a = cf.CFModel.learn(h).counts
    b = cf.CFModel.learn(h).forget(T.user_rows(h, ids)).counts
    return getattr(a, op)(b)


QUERIES = {
    "scan_pruned": lambda s, d: t(s, d, "lineitem").where("l_returnflag = 'R' AND l_quantity > 45").select("l_orderkey", "l_partkey"),
    **{f"source_{k}": round_trip(k) for k in ("json", "csv", "orc", "text", "parquet")},
    "source_range": lambda s, d: s.range(0, 1000, 7).select("id", (F.col("id") * F.col("id")).alias("sq")),
    "sink_partitioned": bucketed,
    "join_history": lambda s, d: T.interactions(s, d, "parts"),
    "join_outer": lambda s, d: t(s, d, "customer").join(t(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")),
    "join_full": lambda s, d: t(s, d, "orders").select("o_custkey").distinct().join(t(s, d, "events").select("user_id").distinct(), F.col("o_custkey") == F.col("user_id"), "full").select(F.coalesce("o_custkey", F.lit(-1)).alias("o_custkey"), F.coalesce("user_id", F.lit(-1)).alias("user_id")),
    "join_semi": lambda s, d: t(s, d, "part").join(t(s, d, "lineitem").where("l_quantity = 50"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey"),
    "join_anti": lambda s, d: t(s, d, "orders").join(t(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").select("o_orderkey"),
    "join_cross": lambda s, d: t(s, d, "nation").crossJoin(F.broadcast(t(s, d, "region").select("r_name"))).select("n_name", "r_name"),
    "range_join": within,
    "asof_join": asof,
    "users_per_item": lambda s, d: t(s, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users")),
    "users_per_item_approx": lambda s, d: t(s, d, "events").groupBy("event_type").agg((F.abs(F.approx_count_distinct("user_id") / F.countDistinct("user_id") - 1) < 0.15).alias("close")),
    "feature_rollup": lambda s, d: words(s, d).rollup("label", "feature").agg(F.count(F.lit(1)).alias("n")),
    "feature_cube": lambda s, d: words(s, d).cube("label", "source").agg(F.count(F.lit(1)).alias("n")),
    "feature_grouping_sets": lambda s, d: (words(s, d).createOrReplaceTempView("words_for_sets"), s.sql("SELECT label, source, count(*) AS n FROM words_for_sets GROUP BY GROUPING SETS ((label), (source))"))[1],
    "dense_counts": dense,
    "sparse_counts": lambda s, d: dense(s, d).unpivot("feature", ["de", "en", "es", "fr"], "label", "cnt").where("cnt > 0"),
    "statistics": lambda s, d: t(s, d, "lineitem").agg(F.round(F.percentile("l_quantity", F.lit(0.5)), 6).alias("median_qty"), F.round(F.stddev_pop("l_quantity"), 6).alias("sd_qty"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr_qp"), F.round(F.regr_slope("l_extendedprice", "l_quantity"), 3).alias("slope")),
    "window_ranking": lambda s, d: (lambda w: cf.item_counts(T.interactions(s, d, "brandtype")).select("item_id", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w.orderBy(F.desc("n"), "item_id")).alias("quartile")))(W.partitionBy(F.substring("item_id", 1, 8)).orderBy(F.desc("n"))),
    "window_analytic": lambda s, d: (lambda w: t(s, d, "events").select("event_id", F.count(F.lit(1)).over(w.rowsBetween(W.unboundedPreceding, 0)).alias("seen"), F.lag("event_id", 1, -1).over(w).alias("before"), F.lead("event_id", 1, -1).over(w).alias("after"), F.round(F.sum("value").over(w.rowsBetween(-2, 0)), 6).alias("last3")))(W.partitionBy("user_id").orderBy("ts", "event_id")),
    "window_range": lambda s, d: t(s, d, "events").select("event_id", F.count(F.lit(1)).over(W.partitionBy("user_id").orderBy(F.col("ts").cast("bigint")).rangeBetween(-86400, 0)).alias("last_day")),
    "topk_item": lambda s, d: cf.item_counts(T.interactions(s, d, "parts")).orderBy(F.desc("n"), "item_id").limit(20),
    "union_all": lambda s, d: (lambda h: h.unionByName(T.user_rows(h, T.withdrawals(h, 5))).groupBy("user_id").agg(F.count(F.lit(1)).alias("n")))(T.interactions(s, d, "brandtype")),
    "except_all": lambda s, d: law_sets(s, d, "exceptAll"),
    "intersect_all": lambda s, d: law_sets(s, d, "intersectAll"),
    "intersect_histories": lambda s, d: (lambda h, ids: T.user_rows(h, ids[:1]).select("item_id").intersect(T.user_rows(h, ids[1:]).select("item_id")))(*(lambda h: (h, T.withdrawals(h, 2)))(T.interactions(s, d, "brandtype"))),
    "array_functions": lambda s, d: t(s, d, "embeddings").select("vec_id", F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda a, x: a + x), 6).alias("sq"), F.round(F.array_max("embedding").cast("double"), 6).alias("top"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive")),
    "map_functions": lambda s, d: T.token_features(s, d).groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.max(F.struct("value", "feature")).alias("m")).select("label", F.map_filter(F.create_map(F.lit("n"), F.col("n"), F.lit("top"), F.col("m.value")), lambda k, v: v > 1).alias("x")).select("label", F.col("x")["n"].alias("n"), F.col("x")["top"].alias("top")),
    "json_functions": lambda s, d: t(s, d, "events").select(F.from_json("props", "k int")["k"].alias("k")).groupBy("k").agg(F.count(F.lit(1)).alias("n")),
    "string_functions": lambda s, d: t(s, d, "pages").select("page_id", F.length(F.regexp_replace("html", "<[^>]*>", "")).cast("bigint").alias("plain"), F.lower(F.regexp_extract("url", "^https?://([^/:?#]+)", 1)).alias("host"), F.md5("html").alias("mark")),
    "date_functions": lambda s, d: t(s, d, "orders").select(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month"), F.dayofweek("o_orderdate").alias("dow")).groupBy("month", "dow").agg(F.count(F.lit(1)).alias("n")),
    "math_functions": lambda s, d: t(s, d, "lineitem").agg(F.round(F.sum(F.log(F.col("l_extendedprice"))), 3).alias("logs"), F.sum(F.bit_count("l_orderkey")).alias("bits"), F.sum(F.expr("shiftleft(1, l_linenumber)")).cast("bigint").alias("shifted"), F.sum(F.signum(F.col("l_discount") - 0.05)).cast("bigint").alias("signs")),
    "null_functions": lambda s, d: t(s, d, "customer").join(t(s, d, "events"), F.col("c_custkey") == F.col("user_id"), "left").groupBy("c_custkey").agg(F.try_divide(F.sum("event_id"), F.count("event_id")).alias("mean"), F.coalesce(F.max("event_id"), F.lit(-1)).alias("last_id")),
    "sample_by_hash": sample,
    "udf_scalar": lambda s, d: t(s, d, "embeddings").select("vec_id", F.round(norm("embedding"), 5).alias("norm")),
    "udaf_moment": lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag").agg(second_moment("l_quantity").alias("m2")),
    "udtf_pairs": pairs_udtf,
    "recursive_walk": recursive,
}
_ev = "SELECT user_id FROM (SELECT DISTINCT user_id FROM h0) ORDER BY md5(CAST(user_id AS VARCHAR) || '-42'), user_id"
_counts = "SELECT item_id, count(*) AS n FROM h0 GROUP BY 1"
_after = f"SELECT item_id, count(*) AS n FROM h0 WHERE user_id NOT IN ({_ev} LIMIT 20) GROUP BY 1"
SQL = {
    "scan_pruned": "SELECT l_orderkey, l_partkey FROM lineitem WHERE l_returnflag = 'R' AND l_quantity > 45",
    **{f"source_{k}": f"WITH h0 AS ({H['brandtype']}) {_counts}" for k in ("json", "csv", "orc", "text", "parquet")},
    "source_range": "SELECT range AS id, range * range AS sq FROM range(0, 1000, 7)",
    "sink_partitioned": f"WITH h0 AS ({H['parts']}) SELECT *, CAST(item_id % 16 AS INTEGER) AS bucket FROM ({_counts})",
    "join_history": H["parts"],
    "join_outer": "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1",
    "join_full": "SELECT coalesce(o_custkey, -1) AS o_custkey, coalesce(user_id, -1) AS user_id FROM (SELECT DISTINCT o_custkey FROM orders) FULL JOIN (SELECT DISTINCT user_id FROM events) ON o_custkey = user_id",
    "join_semi": "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity = 50)",
    "join_anti": "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)",
    "join_cross": "SELECT n_name, r_name FROM nation, region",
    "range_join": "WITH g AS (SELECT user_id, ts FROM events WHERE event_type = (SELECT min(event_type) FROM events)) SELECT e.user_id, count(*) AS pairs, count(DISTINCT event_id) AS n_events FROM events e JOIN g ON e.user_id = g.user_id AND e.ts > g.ts AND e.ts <= g.ts + INTERVAL 2 DAY GROUP BY 1",
    "asof_join": "WITH k AS (SELECT min(event_type) AS lo, max(event_type) AS hi FROM events), r AS (SELECT *, last_value(CASE WHEN event_type = lo THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS model FROM events, k WHERE event_type IN (lo, hi)) SELECT event_id, coalesce(model, -1) AS model FROM r WHERE event_type = hi",
    "users_per_item": "SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1",
    "users_per_item_approx": "SELECT DISTINCT event_type, true AS close FROM events",
    "feature_rollup": f"SELECT label, feature, count(*) AS n FROM {EXPAND} GROUP BY ROLLUP (label, feature)",
    "feature_cube": f"SELECT label, source, count(*) AS n FROM {EXPAND} GROUP BY CUBE (label, source)",
    "feature_grouping_sets": f"SELECT label, source, count(*) AS n FROM {EXPAND} GROUP BY GROUPING SETS ((label), (source))",
    "dense_counts": "SELECT feature, " + ", ".join(f"count(*) FILTER (label = '{k}') AS {k}" for k in ("de", "en", "es", "fr")) + f" FROM {EXPAND} GROUP BY 1",
    "sparse_counts": f"SELECT feature, label, count(*) AS cnt FROM {EXPAND} GROUP BY ALL",
    "statistics": "SELECT round(quantile_cont(l_quantity, 0.5), 6) AS median_qty, round(stddev_pop(l_quantity), 6) AS sd_qty, round(corr(l_quantity, l_extendedprice), 6) AS corr_qp, round(regr_slope(l_extendedprice, l_quantity), 3) AS slope FROM lineitem",
    "window_ranking": f"WITH h0 AS ({H['brandtype']}) SELECT item_id, CAST(rank() OVER w AS INTEGER) AS rk, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(ntile(4) OVER (PARTITION BY substr(item_id, 1, 8) ORDER BY n DESC, item_id) AS INTEGER) AS quartile FROM ({_counts}) WINDOW w AS (PARTITION BY substr(item_id, 1, 8) ORDER BY n DESC)",
    "window_analytic": "SELECT event_id, count(*) OVER (w ROWS UNBOUNDED PRECEDING) AS seen, lag(event_id, 1, -1) OVER w AS before, lead(event_id, 1, -1) OVER w AS after, round(sum(value) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS last3 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)",
    "window_range": "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS last_day FROM events",
    "topk_item": f"WITH h0 AS ({H['parts']}) {_counts} ORDER BY n DESC, item_id LIMIT 20",
    "union_all": f"WITH h0 AS ({H['brandtype']}) SELECT user_id, count(*) AS n FROM (SELECT * FROM h0 UNION ALL SELECT * FROM h0 WHERE user_id IN ({_ev} LIMIT 5)) GROUP BY 1",
    "except_all": f"WITH h0 AS ({H['brandtype']}) {_counts} EXCEPT ALL {_after}",
    "intersect_all": f"WITH h0 AS ({H['brandtype']}) {_counts} INTERSECT ALL {_after}",
    "intersect_histories": f"WITH h0 AS ({H['brandtype']}) SELECT item_id FROM h0 WHERE user_id IN ({_ev} LIMIT 2) GROUP BY 1 HAVING count(*) = 2",
    "array_functions": "SELECT vec_id, round(list_sum([CAST(x AS DOUBLE) * CAST(x AS DOUBLE) FOR x IN embedding]), 6) AS sq, round(CAST(list_max(embedding) AS DOUBLE), 6) AS top, CAST(len([x FOR x IN embedding IF x > 0]) AS INTEGER) AS positive FROM embeddings",
    "map_functions": "WITH t AS (SELECT doc_id, lang AS label, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]+')) AS feature FROM documents), f AS (SELECT doc_id, label, feature, count(*) AS value FROM t GROUP BY ALL) SELECT label, count(*) AS n, max(value) AS top FROM f GROUP BY 1",
    "json_functions": "SELECT CAST(props->>'$.k' AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1",
    "string_functions": "SELECT page_id, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS plain, lower(regexp_extract(url, '^https?://([^/:?#]+)', 1)) AS host, md5(html) AS mark FROM pages",
    "date_functions": "SELECT strftime(o_orderdate, '%Y-%m') AS month, CAST(dayofweek(o_orderdate) + 1 AS INTEGER) AS dow, count(*) AS n FROM orders GROUP BY ALL",
    "math_functions": "SELECT round(sum(ln(l_extendedprice)), 3) AS logs, CAST(sum(bit_count(l_orderkey)) AS BIGINT) AS bits, CAST(sum(1 << l_linenumber) AS BIGINT) AS shifted, CAST(sum(sign(l_discount - 0.05)) AS BIGINT) AS signs FROM lineitem",
    "null_functions": "SELECT c_custkey, CAST(sum(event_id) AS DOUBLE) / nullif(count(event_id), 0) AS mean, coalesce(max(event_id), -1) AS last_id FROM customer LEFT JOIN events ON c_custkey = user_id GROUP BY 1",
    "sample_by_hash": f"SELECT c_custkey FROM customer WHERE CAST('0x' || substr(md5(CAST(c_custkey AS VARCHAR) || '-42'), 1, 8) AS BIGINT) < {int(0.1 * (1 << 32))}",
    "udf_scalar": "SELECT vec_id, round(sqrt(list_sum([CAST(x AS DOUBLE) * CAST(x AS DOUBLE) FOR x IN embedding])), 5) AS norm FROM embeddings",
    "udaf_moment": "SELECT l_returnflag, sum(l_quantity * l_quantity) AS m2 FROM lineitem GROUP BY 1",
    "udtf_pairs": base("events") + " SELECT a.item_id AS item_a, b.item_id AS item_b, count(*) AS c FROM h a JOIN h b ON a.user_id = b.user_id AND a.item_id < b.item_id GROUP BY ALL",
    "recursive_walk": (base("brandtype") + sims()).replace("WITH h0", "WITH RECURSIVE h0") + ", best AS (SELECT item_id, other_id FROM (SELECT *, row_number() OVER (PARTITION BY item_id ORDER BY s DESC, other_id) AS r FROM ways) WHERE r = 1), walk(step, item_id) AS (SELECT 0, min(item_id) FROM best UNION ALL SELECT step + 1, b.other_id FROM walk w JOIN best b ON b.item_id = w.item_id WHERE step < 5) SELECT step, item_id FROM walk",
}
