"""Queries and SQL of hashed nearest neighbours."""

from __future__ import annotations

from pyspark.sql import functions as F

from retract.functions.lineage import cut
from retract.operators import knn
from retract.sources import tables as T

P = knn.LSHParams(bits=6)  # as in the SQL of the queries that have no _wide in their name; recall@10 is 0.61 to 0.67
WIDE = knn.LSHParams()
#: Few candidates, so that some queries have none.
SPARSE = {how: knn.LSHParams(bits=12, on_empty=how) for how in ("exact", "global_majority")}
OMEGA = """om AS (SELECT t AS h, b AS bit, d AS dim, sqrt(-2 * ln(CAST(CAST('0x' || substr(m, 1, 8) AS BIGINT) + 1 AS DOUBLE) / 4294967297.0)) * cos(2 * pi() * (CAST(CAST('0x' || substr(m, 9, 8) AS BIGINT) AS DOUBLE) / 4294967296.0)) AS w
FROM (SELECT t, b, d, md5('42-' || t || '-' || b || '-' || d) AS m FROM range(20) r1(t), range(%d) r2(b), range(64) r3(d)))"""
GONE = "(SELECT vec_id FROM embeddings ORDER BY md5(CAST(vec_id AS VARCHAR) || '-42'), vec_id LIMIT %d)"


def index_sql(bits: int = 6, where: str = "") -> str:
    return f"""WITH {OMEGA % bits}, v AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS f FROM embeddings), x AS (SELECT vec_id, dim, f[dim + 1] AS x FROM v, range(64) r(dim)),
pr AS (SELECT vec_id, h, bit, sum(x * w) AS p FROM x JOIN om USING (dim) GROUP BY ALL), al AS (SELECT vec_id, h, CAST(sum(CASE WHEN p >= 0 THEN 1 << bit ELSE 0 END) AS BIGINT) AS bucket FROM pr GROUP BY ALL),
ix AS (SELECT * FROM al {where})"""


NEAR = """, cand AS (SELECT DISTINCT a.vec_id AS query_id, b.vec_id FROM al a JOIN ix b USING (h, bucket) WHERE a.vec_id <> b.vec_id)"""
DIST = """, di AS (SELECT query_id, c.vec_id, b.label, list_distance(a.f, b.f) AS dist FROM {0} c JOIN v a ON a.vec_id = query_id JOIN v b ON b.vec_id = c.vec_id),
ne AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist, vec_id) AS rank FROM di QUALIFY rank <= 10),
vo AS (SELECT query_id, label, count(*) AS n_votes, row_number() OVER (PARTITION BY query_id ORDER BY count(*) DESC, round(avg(dist), 9), label) AS r FROM ne GROUP BY query_id, label)"""
PREDICT = """ SELECT q.vec_id AS query_id, vo.label, coalesce(n_votes, 0) AS n_votes, coalesce(nc, 0) AS n_candidates FROM v q LEFT JOIN (SELECT * FROM vo WHERE r = 1) vo ON vo.query_id = q.vec_id
LEFT JOIN (SELECT query_id, count(*) AS nc FROM cand GROUP BY 1) n ON n.query_id = q.vec_id"""


def data(s, d, p=P):  # noqa: ANN001, ANN201
    v = T.vectors(s, d)
    return v, knn.LSHModel.learn(v, p), v.select(F.col("vec_id").alias("query_id"), "features")


def forgotten(s, d, n, p=P):  # noqa: ANN001, ANN201
    v, model, q = data(s, d, p)
    return model.forget(T.leaving(v, n, "vec_id")), q


def refit(s, d):  # noqa: ANN001, ANN201
    v = T.vectors(s, d)
    ids = T.leaving(v, 20, "vec_id")
    return knn.LSHModel.learn(T.without(v, ids, "vec_id"), P).partial_fit(T.user_rows(v, ids, "vec_id")).index


def truth(s, d):  # noqa: ANN001, ANN201
    """query_id, vec_id of the true ten nearest neighbours, as files."""
    v, _, q = data(s, d)
    return cut(knn.exact_neighbours(q, v, 10, True).select("query_id", "vec_id"))


def quality(s, d, bits, tables=20, true=None):  # noqa: ANN001, ANN201
    """Share of the true ten nearest neighbours that the tables find, and share of the vectors that are compared."""
    v, _, q = data(s, d)
    true = truth(s, d) if true is None else true
    near, counts = knn.LSHModel.learn(v, knn.LSHParams(bits=bits, tables=tables)).found(q, True)
    hits = near.select("query_id", "vec_id").join(true, ["query_id", "vec_id"])
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    compared = counts.agg(F.coalesce(F.sum("n_candidates"), F.lit(0)).alias("compared"))
    n = one(hits, "hits").crossJoin(one(true, "truth")).crossJoin(compared).crossJoin(one(v, "m"))
    return n.select(F.lit(bits).alias("bits"), F.round(F.col("hits") / F.col("truth"), 9).alias("recall"), F.round(F.col("compared") / (F.col("m") * (F.col("m") - 1)), 9).alias("compared_share"))


def sweep(s, d):  # noqa: ANN001, ANN201
    out, true = None, truth(s, d)
    for bits in (4, 6, 8, 10):
        one = quality(s, d, bits, true=true)
        out = one if out is None else out.union(one)
    return out


def sweep_tables(s, d):  # noqa: ANN001, ANN201
    """Recall and compared share with 1, 5, 10 and 20 tables of 6 bits."""
    out, true = None, truth(s, d)
    for tables in (1, 5, 10, 20):
        one = quality(s, d, 6, tables, true).withColumn("tables", F.lit(tables))
        out = one if out is None else out.union(one)
    return out


def forgot_by_id(s, d):  # noqa: ANN001, ANN201
    """Requests that bring wrong vectors along: the index loses the stored vectors' entries all the same."""
    v = T.vectors(s, d)
    wrong = T.user_rows(v, T.leaving(v, 20, "vec_id"), "vec_id").withColumn("features", F.transform("features", lambda x: -x))
    return knn.LSHModel.learn(v, P).forget(wrong).index


def unknown_ids(s, d):  # noqa: ANN001, ANN201
    """Of requests for the ids of all vectors and as many numbers beyond, those that name none."""
    v = T.vectors(s, d)
    asked = v.select("vec_id").union(v.select((F.col("vec_id") + 1_000_000).alias("vec_id")))
    return knn.LSHModel.learn(v, P).unknown_ids(asked)


def quality_sql(bits, tables=20):  # noqa: ANN001, ANN201
    index = index_sql(bits).replace("FROM pr GROUP BY ALL)", f"FROM pr WHERE h < {tables} GROUP BY ALL)")
    return index + NEAR + DIST.format("cand") + """, ex AS (SELECT a.vec_id AS query_id, b.vec_id, row_number() OVER (PARTITION BY a.vec_id ORDER BY list_distance(a.f, b.f), b.vec_id) AS rank FROM v a JOIN v b ON a.vec_id <> b.vec_id QUALIFY rank <= 10)
SELECT CAST(%d AS INTEGER) AS bits, round((SELECT count(*) FROM ex JOIN ne USING (query_id, vec_id)) / (SELECT count(*) FROM ex), 9) AS recall, round((SELECT count(*) FROM cand) / ((SELECT count(*) FROM v) * ((SELECT count(*) FROM v) - 1)), 9) AS compared_share""" % bits


QUERIES = {
    "lsh_bucket_keys": lambda s, d: knn.keys(T.vectors(s, d), P),
    "lsh_index_sizes": lambda s, d: data(s, d)[1].index.groupBy("h", "bucket").agg(F.count(F.lit(1)).alias("n")),
    "lsh_forget_index": lambda s, d: forgotten(s, d, 20)[0].index,
    "lsh_partial_fit_index": refit,
    "lsh_candidates": lambda s, d: (lambda v, m, q: m.candidates(q, True))(*data(s, d)),
    "lsh_predict": lambda s, d: (lambda v, m, q: m.predict(q, True))(*data(s, d)),
    "lsh_predict_after_forget": lambda s, d: (lambda m, q: m.predict(q, True))(*forgotten(s, d, 100)),
    "lsh_candidates_wide": lambda s, d: (lambda v, m, q: m.candidates(q, True))(*data(s, d, WIDE)),
    "lsh_predict_wide": lambda s, d: (lambda v, m, q: m.predict(q, True))(*data(s, d, WIDE)),
    "lsh_predict_after_forget_wide": lambda s, d: (lambda m, q: m.predict(q, True))(*forgotten(s, d, 100, WIDE)),
    "lsh_recall_wide": lambda s, d: quality(s, d, WIDE.bits),
    "knn_exact": lambda s, d: (lambda v, m, q: knn.exact_neighbours(q, v, 10, True).select("query_id", "vec_id", "rank"))(*data(s, d)),
    "lsh_recall": lambda s, d: quality(s, d, 6),
    "lsh_sweep": sweep,
    "lsh_sweep_tables": sweep_tables,
    "lsh_forget_by_id": forgot_by_id,
    "lsh_unknown_ids": unknown_ids,
    "lsh_predict_exact": lambda s, d: (lambda v, m, q: m.predict(q, True))(*data(s, d, SPARSE["exact"])),
    "lsh_predict_majority": lambda s, d: (lambda v, m, q: m.predict(q, True))(*data(s, d, SPARSE["global_majority"])),
    "lsh_restore": lambda s, d: (lambda v, m, q: knn.restore(m.index, T.without(v, T.leaving(v, 20, "vec_id"), "vec_id")))(*data(s, d)),
    "retrain_baseline_lsh": lambda s, d: (lambda v: knn.LSHModel.learn(T.without(v, T.leaving(v, 20, "vec_id"), "vec_id"), P).index)(T.vectors(s, d)),
}
SQL = {
    "lsh_bucket_keys": index_sql() + " SELECT vec_id, CAST(h AS INTEGER) AS h, bucket FROM ix",
    "lsh_index_sizes": index_sql() + " SELECT CAST(h AS INTEGER) AS h, bucket, count(*) AS n FROM ix GROUP BY ALL",
    "lsh_forget_index": index_sql(where=f"WHERE vec_id NOT IN {GONE % 20}") + " SELECT CAST(h AS INTEGER) AS h, bucket, vec_id FROM ix",
    "lsh_partial_fit_index": index_sql() + " SELECT CAST(h AS INTEGER) AS h, bucket, vec_id FROM ix",
    "lsh_candidates": index_sql() + NEAR + " SELECT query_id, vec_id FROM cand",
    "lsh_predict": index_sql() + NEAR + DIST.format("cand") + PREDICT,
    "lsh_predict_after_forget": index_sql(where=f"WHERE vec_id NOT IN {GONE % 100}") + NEAR + DIST.format("cand") + PREDICT,
    "lsh_candidates_wide": index_sql(4) + NEAR + " SELECT query_id, vec_id FROM cand",
    "lsh_predict_wide": index_sql(4) + NEAR + DIST.format("cand") + PREDICT,
    "lsh_predict_after_forget_wide": index_sql(4, f"WHERE vec_id NOT IN {GONE % 100}") + NEAR + DIST.format("cand") + PREDICT,
    "lsh_recall_wide": quality_sql(4),
    "knn_exact": "WITH v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS f FROM embeddings) SELECT a.vec_id AS query_id, b.vec_id, CAST(row_number() OVER (PARTITION BY a.vec_id ORDER BY list_distance(a.f, b.f), b.vec_id) AS INTEGER) AS rank FROM v a JOIN v b ON a.vec_id <> b.vec_id QUALIFY rank <= 10",
    "lsh_recall": quality_sql(6),
    "lsh_sweep": " UNION ALL ".join(f"SELECT * FROM ({quality_sql(b)})" for b in (4, 6, 8, 10)),
    "lsh_sweep_tables": " UNION ALL ".join(f"SELECT *, CAST({t} AS INTEGER) AS tables FROM ({quality_sql(6, t)})" for t in (1, 5, 10, 20)),
    "lsh_forget_by_id": index_sql(where=f"WHERE vec_id NOT IN {GONE % 20}") + " SELECT CAST(h AS INTEGER) AS h, bucket, vec_id FROM ix",
    "lsh_unknown_ids": "SELECT vec_id + 1000000 AS vec_id FROM embeddings",
    "lsh_predict_exact": index_sql(12) + NEAR + DIST.format("pairs").replace(", di AS", """, pairs AS (SELECT * FROM cand UNION ALL SELECT a.vec_id, b.vec_id FROM v a JOIN v b ON a.vec_id <> b.vec_id WHERE a.vec_id NOT IN (SELECT query_id FROM cand)), di AS""")
    + PREDICT.replace("coalesce(n_votes, 0) AS n_votes", "CASE WHEN nc IS NULL THEN 0 ELSE n_votes END AS n_votes"),
    "lsh_predict_majority": index_sql(12) + NEAR + DIST.format("cand") + PREDICT.replace("vo.label", "coalesce(vo.label, (SELECT label FROM v GROUP BY label ORDER BY count(*) DESC, label LIMIT 1)) AS label"),
    "lsh_restore": f"SELECT vec_id FROM {GONE % 20}",
    "retrain_baseline_lsh": index_sql(where=f"WHERE vec_id NOT IN {GONE % 20}") + " SELECT CAST(h AS INTEGER) AS h, bucket, vec_id FROM ix",
}
