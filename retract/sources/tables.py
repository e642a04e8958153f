"""The given tables, and the training sets that the models need from them.

Timestamps without a zone are read as UTC timestamps. Every adapter prunes to the columns it uses; joins to dimension tables are left to
the optimizer, which broadcasts a side only below spark.sql.autoBroadcastJoinThreshold.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SEED = "42"
TOKEN = "([a-zà-ÿ]+)"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.withColumns({c: F.col(c).cast("timestamp") for c, kind in df.dtypes if kind == "timestamp_ntz"})


def interactions(spark: SparkSession, sf_dir: str, kind: str = "parts") -> DataFrame:
    """Distinct (user_id, item_id). Kinds: parts (customer and part), brandtype (customer and brand with type), tokens (document and
    word), events (user and event type with key)."""
    t = lambda name: table(spark, sf_dir, name)
    if kind in ("parts", "brandtype"):
        h = t("orders").join(t("lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_custkey").alias("user_id"), F.col("l_partkey").alias("item_id"))
        if kind == "brandtype":
            item = t("part").select("p_partkey", F.concat_ws("|", "p_brand", "p_type").alias("item"))
            h = h.join(item, h["item_id"] == item["p_partkey"]).select("user_id", F.col("item").alias("item_id"))
        return h.distinct()
    if kind == "tokens":
        return t("documents").select(F.col("doc_id").alias("user_id"), F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit(TOKEN), F.lit(1)))).alias("item_id"))
    if kind == "events":
        return t("events").select("user_id", F.concat_ws(":", "event_type", F.get_json_object("props", "$.k")).alias("item_id")).distinct()
    raise ValueError(kind)


def user_rows(rows: DataFrame, ids: list | DataFrame, col: str = "user_id") -> DataFrame:
    """The rows of some users; a list of ids is a predicate that reaches the scan."""
    if isinstance(ids, DataFrame):
        return rows.join(ids.select(F.col(ids.columns[0]).alias("_id")), rows[col] == F.col("_id"), "left_semi")
    return rows.where(F.col(col).isin(ids))


def leaving(rows: DataFrame, n: int, col: str = "user_id", seed: str = SEED) -> DataFrame:
    """The n users with the least md5 of id and seed, as a table of one column."""
    order = F.md5(F.concat(F.col(col).cast("string"), F.lit(f"-{seed}")))
    return rows.select(col).distinct().orderBy(order, col).limit(n)


def withdrawals(rows: DataFrame, n: int, col: str = "user_id", seed: str = SEED) -> list:
    """The same as a list on the driver: for a few requests that are timed or followed one by one."""
    return [r[0] for r in leaving(rows, n, col, seed).collect()]


def without(rows: DataFrame, ids: DataFrame, col: str = "user_id") -> DataFrame:
    """The rows of all other users."""
    return rows.join(ids.select(F.col(ids.columns[0]).alias("_id")), rows[col] == F.col("_id"), "left_anti")


def order_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row an order that has lines: user_id, eight integer features f0..f7 and y, the total in whole currency units."""
    lines = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(
        F.count(F.lit(1)).alias("f0"), F.sum(F.col("l_quantity").cast("bigint")).alias("f1"), F.expr("sum(cast(round(l_extendedprice * 100) as bigint)) div 100").alias("f2"),
        F.sum(F.round(F.col("l_discount") * 100).cast("bigint")).alias("f3"), F.max(F.round(F.col("l_tax") * 100).cast("bigint")).alias("f4"),
    )
    orders = table(spark, sf_dir, "orders").select(
        "o_orderkey", F.col("o_custkey").alias("user_id"), F.month("o_orderdate").cast("bigint").alias("f5"), F.substring("o_orderpriority", 1, 1).cast("bigint").alias("f6"),
        F.dayofweek("o_orderdate").cast("bigint").alias("f7"), F.expr("cast(round(o_totalprice * 100) as bigint) div 100").alias("y"),
    )
    return orders.join(lines, orders["o_orderkey"] == lines["l_orderkey"]).select(F.col("o_orderkey").alias("row_key"), "user_id", *[f"f{k}" for k in range(8)], "y")


def line_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """row_key, user_id, 90 features and y of every line: an intercept, six numbers and one-hots of brand, type, month, nation, flags, priority and segment."""
    t = lambda name: table(spark, sf_dir, name)
    rows = (
        t("lineitem").join(t("orders").select("o_orderkey", "o_custkey", "o_orderpriority"), F.col("o_orderkey") == F.col("l_orderkey"))
        .join(t("part").select("p_partkey", "p_brand", "p_type", "p_size", "p_retailprice"), F.col("p_partkey") == F.col("l_partkey"))
        .join(t("supplier").select("s_suppkey", "s_nationkey"), F.col("s_suppkey") == F.col("l_suppkey"))
        .join(t("customer").select("c_custkey", "c_mktsegment"), F.col("c_custkey") == F.col("o_custkey"))
    )
    hot = lambda col, values: [F.when(F.col(col) == v, 1.0).otherwise(0.0) for v in values]
    values = lambda name, col: [r[0] for r in t(name).select(col).distinct().orderBy(col).limit(32).collect()]
    features = [F.lit(1.0), F.col("l_quantity"), F.col("l_discount"), F.col("l_tax"), F.col("l_linenumber"), F.col("p_size"), F.col("p_retailprice") / 1000]
    for col, known in (("p_brand", values("part", "p_brand")), ("p_type", values("part", "p_type")), ("s_nationkey", range(25)), ("l_returnflag", "ANR"), ("l_linestatus", "FO"), ("o_orderpriority", values("orders", "o_orderpriority")), ("c_mktsegment", values("customer", "c_mktsegment"))):
        features += hot(col, known)
    rows = rows.withColumn("month", F.month("l_shipdate"))
    features += hot("month", range(1, 13))
    key = F.sha2(F.concat_ws("|", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice"), 256)
    return rows.select(key.alias("row_key"), F.col("o_custkey").alias("user_id"), F.array(*[f.cast("double") for f in features]).alias("features"), F.col("l_extendedprice").alias("y"))


def vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """vec_id, features (double array), label of the embeddings."""
    return table(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("features"), "label")


def token_features(spark: SparkSession, sf_dir: str, label: str = "lang") -> DataFrame:
    """example_id, label, feature, value: how often each word is in each document; label lang, quality or toxic."""
    docs = table(spark, sf_dir, "documents")
    if label != "lang":
        docs = docs.drop("lang").join(table(spark, sf_dir, "labels").select("doc_id", F.col(label).cast("string").alias("lang")), "doc_id")
    words = docs.select(F.col("doc_id").alias("example_id"), F.col("lang").alias("label"), F.explode(F.regexp_extract_all(F.lower("text"), F.lit(TOKEN), F.lit(1))).alias("feature"))
    return words.groupBy("example_id", "label", "feature").agg(F.count(F.lit(1)).alias("value"))


def turn_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """example_id, user_id, label (role), feature, value of the words of each turn."""
    turns = table(spark, sf_dir, "conversations")
    words = turns.select((F.col("conv_id") * 10000 + F.col("turn")).alias("example_id"), F.col("conv_id").alias("user_id"), F.col("role").alias("label"), F.explode(F.regexp_extract_all(F.lower("text"), F.lit(TOKEN), F.lit(1))).alias("feature"))
    return words.groupBy("example_id", "user_id", "label", "feature").agg(F.count(F.lit(1)).alias("value"))


#: Attributes of a line: as a column, in SQL, and their values.
ATTRIBUTES = {
    "flag": (F.col, "l_returnflag", "l_returnflag", ["A", "N", "R"]),
    "status": (F.col, "l_linestatus", "l_linestatus", ["F", "O"]),
    "qty": (lambda c: F.floor((F.col(c) - 1) / 5), "l_quantity", "CAST(floor((l_quantity - 1) / 5) AS BIGINT)", range(10)),
    "disc": (lambda c: F.round(F.col(c) * 100), "l_discount", "CAST(round(l_discount * 100) AS BIGINT)", range(11)),
    "tax": (lambda c: F.round(F.col(c) * 100), "l_tax", "CAST(round(l_tax * 100) AS BIGINT)", range(9)),
    "month": (F.month, "l_shipdate", "month(l_shipdate)", range(1, 13)),
    "line": (F.col, "l_linenumber", "l_linenumber", range(1, 8)),
    "year": (F.year, "l_shipdate", "year(l_shipdate)", range(1995, 2002)),
    "wday": (F.dayofweek, "l_shipdate", "dayofweek(l_shipdate) + 1", range(1, 8)),
    "day": (F.dayofmonth, "l_shipdate", "day(l_shipdate)", range(1, 32)),
    "supp": (lambda c: F.col(c) % 16, "l_suppkey", "l_suppkey % 16", range(16)),
}
#: Sets of attributes by their number of columns, and numbers that stand before them.
WIDE_112 = ["status", "qty", "disc", "tax", "month", "line", "year", "wday", "day", "supp"]
WIDE_54 = ["flag", "qty", "disc", "tax", "line", "year", "wday"]
MIXED_54 = ["status", "disc", "tax", "month", "year", "wday"]
NUMBERS = {"l_quantity": 50.0, "l_discount": 0.1, "l_tax": 0.08, "l_extendedprice": 105000.0, "l_linenumber": 7.0, "l_suppkey": 100.0}


def attribute(name: str):  # noqa: ANN201
    """The attribute of a line as text."""
    make, col, _, values = ATTRIBUTES[name]
    return make(col).cast("string") if isinstance(values, list) else make(col).cast("bigint").cast("string")


def line_onehots(spark: SparkSession, sf_dir: str, names: list[str], label: str) -> DataFrame:
    """example_id (order), label, feature, value: in how many lines of the order and label the attribute has the value."""
    bits = F.array(*[F.concat(F.lit(f"{n}="), attribute(n)) for n in names])
    rows = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("example_id"), F.col(label).alias("label"), F.explode(bits).alias("feature"))
    return rows.groupBy("example_id", "label", "feature").agg(F.count(F.lit(1)).alias("value"))


def line_onehots_sql(names: list[str], label: str) -> str:
    """The same as CTE f."""
    bits = ", ".join(f"'{n}=' || {ATTRIBUTES[n][2]}" for n in names)
    return f"WITH t AS (SELECT l_orderkey AS example_id, {label} AS label, unnest([{bits}]) AS feature FROM lineitem), f AS (SELECT example_id, label, feature, count(*) AS value FROM t GROUP BY ALL)"


def line_vectors(spark: SparkSession, sf_dir: str, names: list[str], numbers: bool = False) -> DataFrame:
    """vec_id (order: its lines leave together), features and label (return flag) of every line: numbers over their largest value less a half, and one-hots less their mean."""
    parts = [F.array(*[(F.col(c) / F.lit(top) - F.lit(0.5)).cast("double") for c, top in NUMBERS.items()])] if numbers else []
    for n in names:
        # the block of each value, that of no value first, as one constant: a condition for each column makes methods too large to compile
        values = [str(v) for v in ATTRIBUTES[n][3]]
        blocks = F.array(*[F.array(*[F.lit(1.0 - 1.0 / len(values) if v == k else -1.0 / len(values)) for v in values]) for k in [None, *values]])
        parts.append(F.get(blocks, F.coalesce(F.array_position(F.array(*[F.lit(v) for v in values]), attribute(n)), F.lit(0)).cast("int")))
    return table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("vec_id"), F.concat(*parts).alias("features"), F.col("l_returnflag").alias("label"))


def line_places(spark: SparkSession, sf_dir: str, names: list[str]) -> DataFrame:
    """vec_id and places: the line_vectors of at most ten attributes with up to 63 values as one number, six bits for the place of each value and 0 for none. placed() makes the features of it in Python, so that
    they needn't be handed over one by one."""
    places = F.lit(0).cast("bigint")
    for k, n in enumerate(names):
        values = F.array(*[F.lit(str(v)) for v in ATTRIBUTES[n][3]])
        places = places + F.coalesce(F.array_position(values, attribute(n)), F.lit(0)).cast("bigint") * F.lit(1 << 6 * k).cast("bigint")
    return table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("vec_id"), places.alias("places"))


def placed(names: list[str]):  # noqa: ANN201
    """The features of a batch of line_places, as a matrix."""
    sizes = [len(ATTRIBUTES[n][3]) for n in names]

    def make(batch) -> np.ndarray:  # noqa: ANN001
        places = batch.column("places").to_numpy()
        parts = []
        for k, size in enumerate(sizes):
            one = np.full((size + 1, size), -1.0 / size)
            one[np.arange(1, size + 1), np.arange(size)] = 1.0 - 1.0 / size
            parts.append(one[places >> 6 * k & 63])
        return np.concatenate(parts, axis=1)

    return make


def line_vectors_sql(names: list[str], numbers: bool = False) -> str:
    """The same as CTE v (vec_id, f, label)."""
    cells = [f"{c} / {top}::DOUBLE - 0.5::DOUBLE" for c, top in NUMBERS.items()] if numbers else []
    for n in names:
        _, _, sql, values = ATTRIBUTES[n]
        quoted = lambda v: f"'{v}'" if isinstance(v, str) else str(v)
        cells += [f"CASE WHEN {sql} = {quoted(v)} THEN {1.0 - 1.0 / len(values)!r}::DOUBLE ELSE {-1.0 / len(values)!r}::DOUBLE END" for v in values]
    return f"v AS (SELECT l_orderkey AS vec_id, [{', '.join(cells)}] AS f, l_returnflag AS label FROM lineitem)"


def words(spark: SparkSession, sf_dir: str) -> DataFrame:
    """example_id, label (language), feature, value 1 of each word of each document, one row a word: counts by label and word need no counts by document."""
    word = F.explode(F.regexp_extract_all(F.lower("text"), F.lit(TOKEN), F.lit(1))).alias("feature")
    return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("example_id"), F.col("lang").alias("label"), word, F.lit(1).cast("bigint").alias("value"))


def document_shares(spark: SparkSession, sf_dir: str, dims: int = 68) -> DataFrame:
    """vec_id, features, label: the shares of a document's words that fall to each of so many hash buckets, less their mean, and its language. A document without a word has none."""
    bucket = F.pmod(F.conv(F.substring(F.md5("feature"), 1, 8), 16, 10).cast("bigint"), F.lit(dims))
    cells = words(spark, sf_dir).groupBy("example_id", "label", bucket.alias("b")).agg(F.count(F.lit(1)).alias("v"))
    total = cells.groupBy("example_id", "label").agg(F.sum("v").alias("t"), F.map_from_entries(F.collect_list(F.struct("b", "v"))).alias("m"))
    shares = F.transform(F.sequence(F.lit(0), F.lit(dims - 1)), lambda k: F.coalesce(F.col("m")[k.cast("bigint")], F.lit(0)) / F.col("t") - F.lit(1.0 / dims))
    return total.select(F.col("example_id").alias("vec_id"), shares.alias("features"), "label")


def document_shares_sql(dims: int = 68) -> str:
    """The same as CTEs up to v (vec_id, f, label)."""
    word = "CAST('0x' || substr(md5(w), 1, 8) AS BIGINT)"
    return f"""t AS (SELECT doc_id AS vec_id, lang AS label, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]+')) AS w FROM documents),
bk AS (SELECT vec_id, label, {word} % {dims} AS d, count(*) AS n FROM t GROUP BY ALL), tot AS (SELECT vec_id, label, sum(n) AS t FROM bk GROUP BY ALL),
al0 AS (SELECT vec_id, label, t, d FROM tot, range({dims}) r(d)),
v AS (SELECT vec_id, label, list(coalesce(n, 0) / t - {1.0 / dims!r}::DOUBLE ORDER BY d) AS f FROM al0 LEFT JOIN bk USING (vec_id, label, d) GROUP BY vec_id, label)"""


def onehot_features(spark: SparkSession, sf_dir: str, label: str = "l_returnflag") -> DataFrame:
    """example_id (order), label, feature, value: attribute-value pairs of every line, one each."""
    lines = table(spark, sf_dir, "lineitem")
    bits = [("ship", F.col("l_linestatus" if label == "l_returnflag" else "l_returnflag")), ("qty", F.floor((F.col("l_quantity") - 1) / 5).cast("string")), ("disc", F.round(F.col("l_discount") * 100).cast("bigint").cast("string")), ("tax", F.round(F.col("l_tax") * 100).cast("bigint").cast("string")), ("month", F.month("l_shipdate").cast("string")), ("line", F.col("l_linenumber").cast("string"))]
    return lines.select(F.col("l_orderkey").alias("example_id"), F.col(label).alias("label"), F.explode(F.array(*[F.concat(F.lit(n + "="), c) for n, c in bits])).alias("feature"), F.lit(1).cast("bigint").alias("value"))
