"""Queries and SQL of collaborative filtering. The Spark side learns on everything and forgets; the SQL side learns without the withdrawn users."""

from __future__ import annotations

from pyspark.sql import functions as F

from retract.operators import attacks, cf
from retract.sources import tables as T

H = {
    "brandtype": "SELECT DISTINCT o_custkey AS user_id, p_brand || '|' || p_type AS item_id FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON p_partkey = l_partkey",
    "parts": "SELECT DISTINCT o_custkey AS user_id, l_partkey AS item_id FROM orders JOIN lineitem ON l_orderkey = o_orderkey",
    "tokens": "SELECT DISTINCT user_id, item_id FROM (SELECT doc_id AS user_id, unnest(regexp_extract_all(lower(text), '[a-zà-ÿ]+')) AS item_id FROM documents)",
    "events": "SELECT DISTINCT user_id, event_type || ':' || (props->>'$.k') AS item_id FROM events",
}
SIM = {
    "jaccard": "CAST(c AS DOUBLE) / CAST(n_a + n_b - c AS DOUBLE)", "cosine": "CAST(c AS DOUBLE) / sqrt(CAST(n_a * n_b AS DOUBLE))",
    "dice": "CAST(2 * c AS DOUBLE) / CAST(n_a + n_b AS DOUBLE)", "overlap": "CAST(c AS DOUBLE) / CAST(least(n_a, n_b) AS DOUBLE)",
}


def gone(k: int, h: str = "h0", seed: str = T.SEED) -> str:
    return f"(SELECT user_id FROM (SELECT DISTINCT user_id FROM {h}) ORDER BY md5(CAST(user_id AS VARCHAR) || '-{seed}'), user_id LIMIT {k})"


def base(kind: str, without: int = 0, extra: str = "") -> str:
    """WITH h0 (all interactions), h (without some users, and with a further condition)."""
    where = f"WHERE user_id NOT IN {gone(without)}" if without else "WHERE true"
    return f"WITH h0 AS ({H[kind]}), h AS (SELECT * FROM h0 {where} {extra})"


CELLS = """, n AS (SELECT item_id, count(*) AS n FROM h GROUP BY item_id),
c AS (SELECT a.item_id AS item_a, b.item_id AS item_b, count(*) AS c FROM h a JOIN h b ON a.user_id = b.user_id AND a.item_id < b.item_id GROUP BY ALL)"""


def sims(kind: str = "jaccard") -> str:
    return CELLS + f""", s AS (SELECT item_a, item_b, c, na.n AS n_a, nb.n AS n_b FROM c JOIN n na ON na.item_id = item_a JOIN n nb ON nb.item_id = item_b),
sim AS (SELECT *, {SIM[kind]} AS s FROM s), ways AS (SELECT item_a AS item_id, item_b AS other_id, s FROM sim UNION ALL SELECT item_b, item_a, s FROM sim)"""


PAIRS = " SELECT item_a, item_b, c, n_a, n_b, s FROM sim"
TOP = " SELECT item_id, rank, other_id, s FROM (SELECT *, CAST(row_number() OVER (PARTITION BY item_id ORDER BY s DESC, other_id) AS INTEGER) AS rank FROM ways) WHERE rank <= 10"


def recommend(value: str) -> str:
    return f""", sc AS (SELECT h.user_id, other_id AS item_id, round({value}, 6) AS score FROM h JOIN ways USING (item_id) GROUP BY ALL),
un AS (SELECT * FROM sc WHERE (user_id, item_id) NOT IN (SELECT user_id, item_id FROM h))
SELECT user_id, rank, item_id, score FROM (SELECT *, CAST(row_number() OVER (PARTITION BY user_id ORDER BY score DESC, item_id) AS INTEGER) AS rank FROM un) WHERE rank <= 10"""


def mark(user: str = "user_id", item: str = "item_id") -> str:
    return f"md5(CAST({user} AS VARCHAR) || '-' || CAST({item} AS VARCHAR) || '-42')"


CUT = f", hc AS (SELECT user_id, item_id FROM (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY {mark()}, item_id) AS r FROM h1) WHERE r <= %d)"


def h(s, d, kind="brandtype"):  # noqa: ANN001, ANN201
    return T.interactions(s, d, kind)


def learnt(s, d, kind="brandtype", **params):  # noqa: ANN001, ANN003, ANN201
    rows = h(s, d, kind)
    return rows, cf.CFModel.learn(rows, cf.CFParams(**params))


def forgotten(s, d, n, kind="brandtype", **params):  # noqa: ANN001, ANN003, ANN201
    rows, model = learnt(s, d, kind, **params)
    return rows, model.forget(T.user_rows(rows, T.leaving(rows, n)))


def pairs_of(model):  # noqa: ANN001, ANN201
    return model.similarity().select("item_a", "item_b", "c", "n_a", "n_b", "s")


def refit(s, d):  # noqa: ANN001, ANN201
    """Learn without 20 users, then add them as one mini-batch."""
    rows = h(s, d)
    ids = T.leaving(rows, 20)
    return pairs_of(cf.CFModel.learn(T.without(rows, ids)).partial_fit(T.user_rows(rows, ids)))


def single_removal(s, d):  # noqa: ANN001, ANN201
    """Remove the interactions of 20 users with items whose names end in the least digit."""
    rows, model = learnt(s, d)
    own = T.user_rows(rows, T.leaving(rows, 20))
    return pairs_of(model.forget_interactions(own.where("item_id LIKE 'Brand#1%'"), own))


def stale(s, d):  # noqa: ANN001, ANN201
    rows, model = learnt(s, d, "parts")
    victim = T.leaving(rows, 1)
    return rows, model, victim, T.without(rows, victim)


def rows_only(s, d):  # noqa: ANN001, ANN201
    """A withdrawal changes cells of the withdrawn items only, so the model has only these."""
    rows = h(s, d, "parts")
    own = T.user_rows(rows, T.leaving(rows, 1))
    model = cf.CFModel.learn(rows, around=own)
    return cf.stale_mirror_cells(model, model.forget(own), own.select("item_id")).agg(F.count(F.lit(1)).alias("stale_cells"))


def restored(s, d, how):  # noqa: ANN001, ANN201
    rows, model, victim, rest = stale(s, d)
    return how(model, rest)


def restore_scores(s, d):  # noqa: ANN001, ANN201
    rows, model, victim, rest = stale(s, d)
    truth = T.user_rows(rows, victim).select("item_id")
    one = lambda how, name: attacks.score_restore(how(model, rest), truth).select(F.lit(name).alias("how"), "*")
    return one(attacks.restore_literal, "literal").union(one(attacks.restore_resolved, "resolved"))


def flagship(spark, sf_dir):  # noqa: ANN001, ANN201
    """Learn similarities of customer x part, forget one customer, ten best partners of each part."""
    return forgotten(spark, sf_dir, 1, "parts")[1].similar_items(10)


QUERIES = {
    "cf_item_counts": lambda s, d: cf.item_counts(h(s, d, "parts")),
    "cf_cooccurrence": lambda s, d: cf.cooccurrences(h(s, d, "parts")),
    "cf_cooccurrence_selfjoin": lambda s, d: cf.cooccurrences_selfjoin(h(s, d, "parts")),
    "cf_similarity_jaccard": lambda s, d: pairs_of(learnt(s, d)[1]),
    **{f"cf_similarity_{k}": (lambda s, d, k=k: pairs_of(cf.CFModel.learn(h(s, d), cf.CFParams(kind=k)))) for k in ("cosine", "dice", "overlap")},
    "cf_similarity_llr": lambda s, d: pairs_of(cf.CFModel.learn(h(s, d), cf.CFParams(kind="llr"))).withColumn("s", F.round("s", 6)),
    "cf_forget_one": lambda s, d: pairs_of(forgotten(s, d, 1, "parts")[1]),
    "cf_forget_batch": lambda s, d: pairs_of(forgotten(s, d, 100)[1]),
    "cf_forget_events": lambda s, d: pairs_of(forgotten(s, d, 5, "events")[1]),
    "cf_partial_fit": refit,
    "cf_forget_interactions": single_removal,
    "cf_forget_all_law": lambda s, d: pairs_of((lambda rows: cf.CFModel.learn(rows).forget(rows))(h(s, d))).agg(F.count(F.lit(1)).alias("cells_left")),
    "cf_rows_only_stale_cells": rows_only,
    "cf_topk_items": lambda s, d: forgotten(s, d, 1)[1].similar_items(10),
    "cf_recommend_users": lambda s, d: (lambda rows, m: m.recommend(rows, 10))(*learnt(s, d)),
    "cf_recommend_normalised": lambda s, d: (lambda rows, m: m.recommend(rows, 10, normalize=True))(*learnt(s, d)),
    "cf_threshold": lambda s, d: pairs_of(cf.CFModel.learn(h(s, d), cf.CFParams(min_similarity=0.1))),
    "cf_user_cut": lambda s, d: cf.item_counts(cf.prepare(h(s, d, "tokens"), cf.CFParams(user_cut=500))),
    "cf_user_cut_forget": lambda s, d: pairs_of(forgotten(s, d, 20, "brandtype", user_cut=20)[1]),
    "cf_item_cap": lambda s, d: pairs_of(forgotten(s, d, 20, "brandtype", item_cap=0.5)[1]),
    "cf_user_similarity": lambda s, d: cf.user_similarity(h(s, d)),
    "cf_user_similarity_capped": lambda s, d: cf.user_similarity(h(s, d)),
    "cf_user_recommend": lambda s, d: cf.recommend_by_users(h(s, d)),
    "cf_restore_literal": lambda s, d: restored(s, d, attacks.restore_literal),
    "cf_restore_resolved": lambda s, d: restored(s, d, attacks.restore_resolved),
    "cf_restore_score": restore_scores,
    "cf_stale_neighbours": lambda s, d: (lambda rows: attacks.stale_neighbours(rows, T.withdrawals(rows, 1)[0]))(h(s, d, "parts")),
    "cf_neighbour_recurrence": lambda s, d: (lambda rows: attacks.recurrence(rows, T.withdrawals(rows, 1)[0]))(h(s, d, "parts")),
    "retrain_baseline_cf": lambda s, d: (lambda rows: pairs_of(cf.CFModel.learn(T.without(rows, T.leaving(rows, 20)))))(h(s, d)),
    "delete_only": lambda s, d: (lambda rows: T.without(rows, T.leaving(rows, 20)).groupBy("item_id").agg(F.count(F.lit(1)).alias("n")))(h(s, d)),
}

_X = "CASE WHEN %s > 0 THEN (%s) * ln(CAST(%s AS DOUBLE)) ELSE 0.0 END"
_x = lambda e: _X % (e, e, e)
LLR = f"""round(greatest(0.0, 2 * ({_x('c')} + {_x('n_a - c')} + {_x('n_b - c')} + {_x('u - n_a - n_b + c')} - {_x('n_a')} - {_x('u - n_a')} - {_x('n_b')} - {_x('u - n_b')} + {_x('u')})), 6)"""

STALE = f"""WITH h0 AS ({H['parts']}), v AS (SELECT user_id FROM {gone(1)}),
n0 AS (SELECT item_id, count(*) AS n FROM h0 GROUP BY 1), h AS (SELECT * FROM h0 WHERE user_id NOT IN (SELECT user_id FROM v)), n1 AS (SELECT item_id, count(*) AS n FROM h GROUP BY 1),
c0 AS (SELECT a.item_id AS item_a, b.item_id AS item_b, count(*) AS c FROM h0 a JOIN h0 b ON a.user_id = b.user_id AND a.item_id < b.item_id GROUP BY ALL),
c1 AS (SELECT a.item_id AS item_a, b.item_id AS item_b, count(*) AS c FROM h a JOIN h b ON a.user_id = b.user_id AND a.item_id < b.item_id GROUP BY ALL),
d AS (SELECT c0.item_a, c0.item_b, CAST(c0.c AS DOUBLE) / CAST(x.n + y.n - c0.c AS DOUBLE) AS s0, coalesce(c1.c, 0) AS c1, coalesce(p.n, 0) AS na, coalesce(q.n, 0) AS nb,
      CASE WHEN c1.c IS NULL THEN NULL ELSE CAST(c1.c AS DOUBLE) / CAST(p.n + q.n - c1.c AS DOUBLE) END AS s1
      FROM c0 LEFT JOIN c1 USING (item_a, item_b) JOIN n0 x ON x.item_id = item_a JOIN n0 y ON y.item_id = item_b LEFT JOIN n1 p ON p.item_id = item_a LEFT JOIN n1 q ON q.item_id = item_b),
ch AS (SELECT * FROM d WHERE s0 IS DISTINCT FROM s1),
lit AS (SELECT item_a AS item_id FROM ch UNION SELECT item_b FROM ch),
rp AS (SELECT * FROM ch WHERE s0 = CAST(c1 + 1 AS DOUBLE) / CAST(na + nb - c1 + 1 AS DOUBLE)), res AS (SELECT item_a AS item_id FROM rp UNION SELECT item_b FROM rp),
mine AS (SELECT item_id FROM h0 WHERE user_id IN (SELECT user_id FROM v))"""
_score = lambda name: f"""SELECT '{name[0]}' AS how, f.n AS found, t.n AS truth, k.n AS hits, round(k.n / f.n, 9) AS precision, round(k.n / t.n, 9) AS recall
FROM (SELECT count(*) AS n FROM {name[1]}) f, (SELECT count(*) AS n FROM mine) t, (SELECT count(*) AS n FROM {name[1]} WHERE item_id IN (SELECT item_id FROM mine)) k"""  # noqa: E731
NEIGHBOURS = f"""WITH h0 AS ({H['parts']}), v AS (SELECT user_id FROM {gone(1)}), mine AS (SELECT item_id FROM h0 WHERE user_id IN (SELECT user_id FROM v)),
o AS (SELECT user_id, count(*) AS n, count(*) FILTER (item_id IN (SELECT item_id FROM mine)) AS shared FROM h0 WHERE user_id NOT IN (SELECT user_id FROM v) GROUP BY 1),
sc AS (SELECT user_id, shared, CAST(shared AS DOUBLE) / CAST(n + (SELECT count(*) FROM mine) - shared AS DOUBLE) AS s FROM o),
sm AS (SELECT round(avg(s), 9) AS sample_mean FROM (SELECT * FROM sc ORDER BY md5(CAST(user_id AS VARCHAR) || '-sample-42'), user_id LIMIT 100)),
best AS (SELECT user_id, CAST(row_number() OVER (ORDER BY s DESC, user_id) AS INTEGER) AS rank, s, shared FROM sc QUALIFY rank <= 10)"""
_turned = "WITH h0 AS (" + H["brandtype"] + "), h AS (SELECT user_id AS item_id, item_id AS user_id FROM h0)"

SQL = {
    "cf_item_counts": base("parts") + " SELECT item_id, count(*) AS n FROM h GROUP BY 1",
    "cf_cooccurrence": base("parts") + CELLS + " SELECT item_a, item_b, c FROM c",
    "cf_cooccurrence_selfjoin": base("parts") + CELLS + " SELECT item_a, item_b, c FROM c",
    **{f"cf_similarity_{k}": base("brandtype") + sims(k) + PAIRS for k in SIM},
    "cf_similarity_llr": base("brandtype") + sims() + f" SELECT item_a, item_b, c, n_a, n_b, {LLR} AS s FROM sim, (SELECT count(DISTINCT user_id) AS u FROM h)",
    "cf_forget_one": base("parts", 1) + sims() + PAIRS,
    "cf_forget_batch": base("brandtype", 100) + sims() + PAIRS,
    "cf_forget_events": base("events", 5) + sims() + PAIRS,
    "cf_partial_fit": base("brandtype") + sims() + PAIRS,
    "cf_forget_interactions": base("brandtype", 0, f"AND NOT (user_id IN {gone(20)} AND item_id LIKE 'Brand#1%')") + sims() + PAIRS,
    "cf_forget_all_law": base("brandtype") + " SELECT count(*) AS cells_left FROM h WHERE user_id NOT IN (SELECT user_id FROM h0)",
    "cf_rows_only_stale_cells": STALE + " SELECT count(*) AS stale_cells FROM (SELECT item_a AS i FROM ch UNION ALL SELECT item_b FROM ch) WHERE i NOT IN (SELECT item_id FROM mine)",
    "cf_topk_items": base("brandtype", 1) + sims() + TOP,
    "cf_recommend_users": base("brandtype") + sims() + recommend("sum(s)"),
    "cf_recommend_normalised": base("brandtype") + sims() + recommend("sum(s) / count(s)"),
    "cf_threshold": base("brandtype") + sims() + PAIRS + " WHERE s >= 0.1",
    "cf_user_cut": base("tokens").replace(", h AS", ", h1 AS") + CUT % 500 + " SELECT item_id, count(*) AS n FROM hc GROUP BY 1",
    "cf_user_cut_forget": base("brandtype", 20).replace(", h AS", ", h1 AS") + (CUT % 20).replace("hc AS", "h AS") + sims() + PAIRS,
    "cf_item_cap": base("brandtype", 20, f"AND CAST('0x' || substr({mark()}, 1, 8) AS BIGINT) < {1 << 31}") + sims() + PAIRS,
    "cf_user_similarity": _turned + sims() + " SELECT item_a AS user_a, item_b AS user_b, c, n_a, n_b, s FROM sim",
    "cf_user_similarity_capped": _turned + sims() + " SELECT item_a AS user_a, item_b AS user_b, c, n_a, n_b, s FROM sim",
    "cf_user_recommend": _turned + sims() + """, near AS (SELECT item_id AS user_id, other_id AS near, s FROM (SELECT *, row_number() OVER (PARTITION BY item_id ORDER BY s DESC, other_id) AS r FROM ways) WHERE r <= 10),
sc AS (SELECT near.user_id, h0.item_id, round(sum(s), 6) AS score FROM near JOIN h0 ON h0.user_id = near.near GROUP BY ALL), un AS (SELECT * FROM sc WHERE (user_id, item_id) NOT IN (SELECT user_id, item_id FROM h0))
SELECT user_id, rank, item_id, score FROM (SELECT *, CAST(row_number() OVER (PARTITION BY user_id ORDER BY score DESC, item_id) AS INTEGER) AS rank FROM un) WHERE rank <= 10""",
    "cf_restore_literal": STALE + " SELECT item_id FROM lit",
    "cf_restore_resolved": STALE + " SELECT item_id FROM res",
    "cf_restore_score": STALE + " " + _score(("literal", "lit")) + " UNION ALL " + _score(("resolved", "res")),
    "cf_stale_neighbours": NEIGHBOURS + " SELECT user_id, rank, s, shared, sample_mean FROM best, sm",
    "cf_neighbour_recurrence": NEIGHBOURS + " SELECT item_id, count(*) AS times FROM h0 WHERE user_id IN (SELECT user_id FROM best) AND item_id IN (SELECT item_id FROM mine) GROUP BY 1",
    "retrain_baseline_cf": base("brandtype", 20) + sims() + PAIRS,
    "delete_only": base("brandtype", 20) + " SELECT item_id, count(*) AS n FROM h GROUP BY 1",
}
