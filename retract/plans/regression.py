"""Queries and SQL of ridge regression and of gradient descent."""

from __future__ import annotations

import numpy as np
from pyspark.sql import functions as F

from retract.operators import attacks, gd
from retract.operators import ridge as R
from retract.sources import tables as T

ALL = [f"f{k}" for k in range(8)]
ROWS = """WITH l AS (SELECT l_orderkey, count(*) AS f0, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS f1, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) // 100 AS f2,
CAST(sum(CAST(round(l_discount * 100) AS BIGINT)) AS BIGINT) AS f3, max(CAST(round(l_tax * 100) AS BIGINT)) AS f4 FROM lineitem GROUP BY 1),
r AS (SELECT o_orderkey AS row_key, o_custkey AS user_id, f0, f1, f2, f3, f4, CAST(month(o_orderdate) AS BIGINT) AS f5, CAST(substr(o_orderpriority, 1, 1) AS BIGINT) AS f6, CAST(dayofweek(o_orderdate) + 1 AS BIGINT) AS f7,
CAST(round(o_totalprice * 100) AS BIGINT) // 100 AS y FROM orders JOIN l ON l_orderkey = o_orderkey)"""
GONE = "(SELECT user_id FROM (SELECT DISTINCT user_id FROM r) ORDER BY md5(CAST(user_id AS VARCHAR) || '-42'), user_id LIMIT %d)"
SMALL = ["one", "f0", "f1"]


def rows(s, d, cols=ALL):  # noqa: ANN001, ANN201
    df = T.order_features(s, d).withColumn("one", F.lit(1).cast("bigint"))
    return df.withColumn("features", F.array(*[F.col(c).cast("double") for c in cols]))


def cells(s, total):  # noqa: ANN001, ANN201
    """i, j, value of the upper triangle of G (j < d) and of z (j = d); d * d numbers. Of whole numbers, both parts of a sum are whole."""
    (g, z), (g_rest, z_rest) = map(R.unflat, total)
    d = len(z)
    whole = lambda a, b: int(round(a)) + int(round(b))
    return s.createDataFrame([(i, j, whole(g[i, j], g_rest[i, j])) for i in range(d) for j in range(i, d)] + [(i, d, whole(z[i], z_rest[i])) for i in range(d)], "i int, j int, value bigint")


def gram_exact(df, cols, target="y"):  # noqa: ANN001, ANN201
    """The same cells in SQL expressions: one aggregation with exact integers, for up to about 30 features."""
    pairs = [(i, j) for i in range(len(cols)) for j in range(i, len(cols) + 1)]
    side = [*cols, target]
    sums = df.agg(*[F.sum(F.col(cols[i]) * F.col(side[j])).cast("bigint").alias(f"s{k}") for k, (i, j) in enumerate(pairs)])
    return sums.select(F.explode(F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j"), F.col(f"s{k}").alias("value")) for k, (i, j) in enumerate(pairs)])).alias("e")).select("e.i", "e.j", "e.value")


def gram_sql(cols, where=""):  # noqa: ANN001, ANN201
    side = [*cols, "y"]
    return ROWS + ", q AS (SELECT *, CAST(1 AS BIGINT) AS one FROM r" + where + ") " + " UNION ALL ".join(f"SELECT CAST({i} AS INTEGER) AS i, CAST({j} AS INTEGER) AS j, CAST(sum({cols[i]} * {side[j]}) AS BIGINT) AS value FROM q" for i in range(len(cols)) for j in range(i, len(side)))


def cramer(where="", lam=1.0, by=None):  # noqa: ANN001, ANN201
    """Weights of an intercept and two features by determinants."""
    key, group = (f"{by} AS grp, ", f" GROUP BY {by}") if by else ("", "")
    out = "grp, " if by else ""
    det = lambda m: f"({m[0]}*({m[4]}*{m[8]}-{m[5]}*{m[7]})-{m[1]}*({m[3]}*{m[8]}-{m[5]}*{m[6]})+{m[2]}*({m[3]}*{m[7]}-{m[4]}*{m[6]}))"
    a = ["a00", "a01", "a02", "a01", "a11", "a12", "a02", "a12", "a22"]
    put = lambda k: [f"z{i // 3}" if i % 3 == k else v for i, v in enumerate(a)]
    w = lambda k: f"round({det(put(k))} / {det(a)}, 4)"
    return ROWS + f""", g AS (SELECT {key}CAST(count(*) AS DOUBLE) + {lam} AS a00, CAST(sum(f0) AS DOUBLE) AS a01, CAST(sum(f1) AS DOUBLE) AS a02, CAST(sum(f0*f0) AS DOUBLE) + {lam} AS a11, CAST(sum(f0*f1) AS DOUBLE) AS a12, CAST(sum(f1*f1) AS DOUBLE) + {lam} AS a22,
CAST(sum(y) AS DOUBLE) AS z0, CAST(sum(f0*y) AS DOUBLE) AS z1, CAST(sum(f1*y) AS DOUBLE) AS z2 FROM r{where}{group})
""" + " UNION ALL ".join(f"SELECT {out}CAST({k} AS INTEGER) AS i, {w(k)} AS w FROM g" for k in range(3))


def weights(s, w):  # noqa: ANN001, ANN201
    out = [(i, round(float(v), 4)) for i, v in enumerate(w)]
    return s.createDataFrame(out, "i int, w double")


def path(s, m):  # noqa: ANN001, ANN201
    """Weights, and how the factor came to be: rows that changed it one by one since it was made, and factors made anew since learning."""
    out = [(i, round(float(v), 4), m.rank1_updates, m.refactors) for i, v in enumerate(m.w)]
    return s.createDataFrame(out, "i int, w double, rank1_updates bigint, refactors bigint")


def solve_sql(d: int, lam: float = 1.0, name: str = "g") -> str:
    """CTEs w(w0..) from name(a0_0.., z0..): the normal equations by elimination, a column a step, and substitution from the last weight."""
    pivot = [f"e0 AS (SELECT {', '.join([f'a{i}_{j}' + (f' + {lam} AS a{i}_{j}' if i == j else '') for i in range(d) for j in range(i, d)] + [f'z{i}' for i in range(d)])} FROM {name})"]
    for k in range(d - 1):
        done = [f"a{i}_{j}" for i in range(k + 1) for j in range(i, d)] + [f"z{i}" for i in range(k + 1)]
        rest = [f"a{i}_{j} - a{k}_{i} * a{k}_{j} / a{k}_{k} AS a{i}_{j}" for i in range(k + 1, d) for j in range(i, d)]
        rest += [f"z{i} - a{k}_{i} * z{k} / a{k}_{k} AS z{i}" for i in range(k + 1, d)]
        pivot.append(f"e{k + 1} AS (SELECT {', '.join(done + rest)} FROM e{k})")
    last = f"e{d - 1}"
    for k in range(d - 1, -1, -1):
        known = "".join(f" - a{k}_{j} * w{j}" for j in range(k + 1, d))
        pivot.append(f"b{k} AS (SELECT *, (z{k}{known}) / a{k}_{k} AS w{k} FROM {last})")
        last = f"b{k}"
    return ", ".join(pivot) + f", w AS (SELECT {', '.join(f'w{k}' for k in range(d))} FROM {last})"


def sums_sql(cols: list[str], y: str = "y", src: str = "q") -> str:
    """CTE g(a0_0.., z0..) of the sums of products of columns."""
    cells_ = [f"sum({cols[i]} * {cols[j]}) AS a{i}_{j}" for i in range(len(cols)) for j in range(i, len(cols))]
    return f"g AS (SELECT {', '.join(cells_ + [f'sum({c} * {y}) AS z{i}' for i, c in enumerate(cols)])} FROM {src})"


def list_sql(d: int, more: str = "") -> str:
    return " UNION ALL ".join(f"SELECT CAST({k} AS INTEGER) AS i, round(w{k}, 4) AS w{more} FROM w" for k in range(d))


def small(s, d):  # noqa: ANN001, ANN201
    df = rows(s, d, SMALL)
    return df, R.RidgeModel.learn(df)


def forgotten(s, d, n, strategy):  # noqa: ANN001, ANN201
    df, model = small(s, d)
    return path(s, model.forget(T.user_rows(df, T.leaving(df, n)), strategy=strategy))


#: Eight columns of an order in units of like size, and its total in thousands.
UNITS = {"f0": 1.0, "f1": 10.0, "f2": 1e5, "f3": 10.0, "f4": 1.0, "f5": 1.0, "f6": 1.0, "f7": 1.0}


def eight(s, d):  # noqa: ANN001, ANN201
    df = T.order_features(s, d)
    return df.withColumn("features", F.array(*[F.col(c) / F.lit(u) for c, u in UNITS.items()])).withColumn("y", F.col("y") / F.lit(1000.0))


def eight_forgot(s, d, strategy="rank1"):  # noqa: ANN001, ANN201
    """Eight columns: twenty customers' orders leave the factor one by one."""
    df = eight(s, d)
    return path(s, R.RidgeModel.learn(df).forget(T.user_rows(df, T.leaving(df, 20)), strategy=strategy))


def thirteen_forgot(s, d):  # noqa: ANN001, ANN201
    """Thirteen columns of a few hundred rows: twenty rows leave the factor one by one."""
    df = embedded(s, d)
    return path(s, R.RidgeModel.learn(df).forget(T.user_rows(df, T.leaving(df, 20, "row_key"), "row_key"), strategy="rank1"))


def refit(s, d):  # noqa: ANN001, ANN201
    df = rows(s, d, SMALL)
    ids = T.leaving(df, 20)
    return weights(s, R.RidgeModel.learn(T.without(df, ids)).partial_fit(T.user_rows(df, ids), strategy="rank1").w)


def grouped(s, d):  # noqa: ANN001, ANN201
    df = rows(s, d, SMALL).withColumn("grp", F.col("f6").cast("string"))
    models = R.learn_grouped(df, "grp")
    return s.createDataFrame([(k, i, round(float(v), 4)) for k, m in models.items() for i, v in enumerate(m.w)], "grp string, i int, w double")


def health(s, d):  # noqa: ANN001, ANN201
    """After 20 users' rows left one by one: is the factor still the factor, and how many rows changed it?"""
    df = rows(s, d)
    m = R.RidgeModel.learn(df).forget(T.user_rows(df, T.leaving(df, 20)), strategy="rank1")
    scale = float(np.abs(m.g).max())
    h = m.health()
    holds = [("orthogonal", h["orthogonality"] < 1e-9), ("reproduces", h["residual"] / scale < 1e-9), ("triangular", h["below_diagonal"] / scale < 1e-9), ("regular", h["min_diagonal"] > 0)]
    return s.createDataFrame([(k, v, m.rank1_updates) for k, v in holds], "measure string, holds boolean, rank1_updates bigint")


def embedded(s, d, dims=13):  # noqa: ANN001, ANN201
    """The first 13 numbers of each embedding with a planted target."""
    v = T.vectors(s, d).select(F.col("vec_id").alias("row_key"), F.slice("features", 1, dims).alias("features"))
    terms = [F.col("features")[k] * float(k + 1) for k in range(dims)]
    return v.withColumn("y", sum(terms, F.lit(0.0)) + F.pmod(F.col("row_key"), F.lit(7)) / 100)


def plane(s, d):  # noqa: ANN001, ANN201
    """What the target of a withdrawn row tells: candidates within the stale model's mean error of the plane through that target, among all rows; then those whose first features also have
    the known tenths; the row's rank by distance from the plane; and the precision of picking any candidate."""
    from retract.operators import measures

    df = embedded(s, d)
    model = R.RidgeModel.learn(df)
    victim = df.join(T.leaving(df, 1, "row_key"), "row_key", "left_semi").first()
    tol = measures.rmse(model.predict(df)).first()["rmse"]
    near = attacks.restore_ridge_plane(model.w, df, victim["y"], tol)
    tenths = {k: (np.floor(victim["features"][k] * 10) / 10, np.floor(victim["features"][k] * 10) / 10 + 0.1) for k in range(3)}
    ranged = attacks.restore_ridge_plane(model.w, df, victim["y"], tol, tenths)
    off = F.abs(F.col("y_hat") - F.lit(victim["y"]))
    mine = abs(float(model.w @ np.array(victim["features"])) - victim["y"])
    nearer = model.predict(df).where(off < mine - 1e-9).agg(F.count(F.lit(1)).alias("n"))
    count = lambda x, n: x.agg(F.count(F.lit(1)).alias(n), F.coalesce(F.max(F.col("row_key") == victim["row_key"]), F.lit(False)).alias(f"{n}_holds"))
    out = count(near, "plane").crossJoin(count(ranged, "ranged")).crossJoin(nearer)
    precision = F.round(F.try_divide(F.col("ranged_holds").cast("int"), F.col("ranged")), 9)
    return out.select(F.lit(victim["row_key"]).alias("row_key"), "plane", "plane_holds", "ranged", "ranged_holds", (F.col("n") + 1).alias("rank"), precision.alias("precision"))


def direction(s, d):  # noqa: ANN001, ANN201
    """Cosine of the restored and the true direction."""
    df = embedded(s, d)
    model = R.RidgeModel.learn(df)
    row = df.join(T.leaving(df, 1, "row_key"), "row_key", "left_semi").first()
    x = np.array(row["features"])
    after = model.changed(x, row["y"], -1)
    v = attacks.restore_ridge_direction(model.w, after.g, after.z, model.lam)
    return s.createDataFrame([(row["row_key"], round(float(abs(v @ x) / np.linalg.norm(x)), 6))], "row_key bigint, cosine double")


def cv(s, d):  # noqa: ANN001, ANN201
    """Which of three lambdas has the least error over five folds, and the errors' ranks."""
    out = R.cv_lambda(rows(s, d, SMALL), [1.0, 1e6, 1e9], 5, "row_key")
    rank = {lam: r + 1 for r, (lam, _) in enumerate(sorted(out, key=lambda x: x[1]))}
    return s.createDataFrame([(lam, round(e / 1e6, 3), rank[lam]) for lam, e in out], "lambda double, error_millions double, rank int")


GD = ["f0", "f6"]
RATE = 0.01


def gd_steps(s, d):  # noqa: ANN001, ANN201
    out = gd.iterates(T.order_features(s, d), GD, 3, RATE)
    return s.createDataFrame([(t, round(w[0], 4), round(w[1], 4)) for t, w, _, _ in out], "step int, w0 double, w1 double")


def gd_edges(s, d):  # noqa: ANN001, ANN201
    out = gd.iterates(T.order_features(s, d), GD, 3, RATE)
    return s.createDataFrame([(t, m, live, round(live / m, 9)) for t, _, m, live in out], "step int, inputs bigint, edges bigint, density double")


def gd_gap(s, d):  # noqa: ANN001, ANN201
    df = T.order_features(s, d)
    gone = T.user_rows(df, T.leaving(df, 20))
    return s.createDataFrame([(t, gap > 1e-6) for t, gap in gd.naive_forget(df, gone, GD, 3, RATE)], "step int, differs boolean")


def gd_sql(last):  # noqa: ANN001, ANN201
    q = ROWS + ", w0 AS (SELECT CAST(0 AS DOUBLE) AS a, CAST(0 AS DOUBLE) AS b)"
    for t in range(1, 4):
        p = t - 1
        q += f", w{t} AS (SELECT any_value(a) - {RATE} * sum((f0*a + f6*b - y) * f0) / count(*) AS a, any_value(b) - {RATE} * sum((f0*a + f6*b - y) * f6) / count(*) AS b, count(*) AS m, count(*) FILTER (f0*a + f6*b - y <> 0) AS live FROM r, w{p})"
    return q + " " + " UNION ALL ".join(last.format(t=t) for t in (1, 2, 3))


QUERIES = {
    "ridge_gram": lambda s, d: cells(s, R.sums(rows(s, d))[""][1]),
    "ridge_gram_exact": lambda s, d: gram_exact(rows(s, d), ALL),
    "ridge_moment": lambda s, d: gram_exact(rows(s, d), ALL).where("j = 8").select("i", "value"),
    "ridge_forget_gram": lambda s, d: (lambda df: cells(s, R.RidgeModel.learn(df).forget(T.user_rows(df, T.leaving(df, 100))).sum()))(rows(s, d)),
    "ridge_weights_small": lambda s, d: weights(s, small(s, d)[1].w),
    "ridge_forget_weights": lambda s, d: forgotten(s, d, 1, "rank1"),
    "ridge_forget_multirow": lambda s, d: forgotten(s, d, 20, "rank1"),
    "ridge_forget_refactor": lambda s, d: forgotten(s, d, 20, "refactor"),
    "ridge_8_forget_rank1": eight_forgot,
    "ridge_8_forget_refactor": lambda s, d: eight_forgot(s, d, "refactor"),
    "ridge_13_forget_rank1": thirteen_forgot,
    "ridge_partial_fit_weights": refit,
    "ridge_predict": lambda s, d: (lambda df, m: m.predict(df).select("row_key", F.round("y_hat", 3).alias("y_hat")))(*small(s, d)),
    "ridge_cv_lambda": cv,
    "ridge_grouped": grouped,
    "ridge_health": health,
    "ridge_restore_plane": plane,
    "ridge_restore_direction": direction,
    "retrain_baseline_ridge": lambda s, d: (lambda df: weights(s, R.RidgeModel.learn(T.without(df, T.leaving(df, 20))).w))(rows(s, d, SMALL)),
    "gd_iterates": gd_steps,
    "gd_dense_edges": gd_edges,
    "gd_naive_forget_gap": gd_gap,
}



def with_path(sql: str, users: int, rank1: str | None = None, refactors: str = "0") -> str:
    updates = rank1 or f"(SELECT count(*) FROM ({ROWS} SELECT * FROM r WHERE user_id IN {GONE % users}))"
    return f"SELECT i, w, CAST({updates} AS BIGINT) AS rank1_updates, CAST({refactors} AS BIGINT) AS refactors FROM ({sql})"


EIGHT = f"""{ROWS}, q AS (SELECT {', '.join(f'{c} / CAST({u} AS DOUBLE) AS {c}' for c, u in UNITS.items())}, y / 1000.0::DOUBLE AS y FROM r WHERE user_id NOT IN {GONE % 20}),
{sums_sql(list(UNITS))}, {solve_sql(8)} """


def thirteen_sql(where: str = "") -> str:
    xs = ", ".join(f"CAST(embedding[{k + 1}] AS DOUBLE) AS x{k}" for k in range(13))
    target = " + ".join(f"x{k} * {k + 1}.0::DOUBLE" for k in range(13))
    return f"""WITH v AS (SELECT vec_id AS row_key, {xs} FROM embeddings), a AS (SELECT *, {target} + (row_key % 7) / 100.0::DOUBLE AS y FROM v), q AS (SELECT * FROM a {where}),
{sums_sql([f'x{k}' for k in range(13)])}, {solve_sql(13)}"""


_hat = " + ".join(f"x{k} * w{k}" for k in range(13))
_tenths = " AND ".join(f"a.x{k} BETWEEN floor(t.x{k} * 10) / 10 AND floor(t.x{k} * 10) / 10 + 0.1::DOUBLE" for k in range(3))
PLANE = thirteen_sql() + f""", p AS (SELECT a.*, {_hat} AS y_hat FROM a, w), e AS (SELECT round(sqrt(avg(power(y - y_hat, 2))), 6) AS tol FROM p),
t AS (SELECT * FROM p WHERE row_key = (SELECT vec_id FROM embeddings ORDER BY md5(CAST(vec_id AS VARCHAR) || '-42'), vec_id LIMIT 1)),
n AS (SELECT a.row_key, a.row_key = t.row_key AS mine, ({_tenths}) AS ranged FROM p a, t, e WHERE abs(a.y_hat - t.y) <= tol)
SELECT (SELECT row_key FROM t) AS row_key, (SELECT count(*) FROM n) AS plane, (SELECT coalesce(bool_or(mine), false) FROM n) AS plane_holds, (SELECT count(*) FROM n WHERE ranged) AS ranged,
(SELECT coalesce(bool_or(mine), false) FROM n WHERE ranged) AS ranged_holds, (SELECT count(*) + 1 FROM p, t WHERE abs(p.y_hat - t.y) < abs(t.y_hat - t.y) - 1e-9) AS rank,
(SELECT round(CASE WHEN count(*) > 0 THEN CAST(coalesce(bool_or(mine), false) AS INTEGER) / count(*) END, 9) FROM n WHERE ranged) AS precision"""


def _cv_sql() -> str:
    """Five folds by hash of the row, three lambdas: weights of all sums less the fold's, errors from the fold's own sums."""
    names = [f"a{i}{j}" for i in range(3) for j in range(i, 3)] + [f"z{i}" for i in range(3)] + ["yy"]
    cols = ["one", "f0", "f1"]
    sums = [f"CAST(sum({cols[i]} * {cols[j]}) AS DOUBLE) AS a{i}{j}" for i in range(3) for j in range(i, 3)] + [f"CAST(sum({cols[i]} * y) AS DOUBLE) AS z{i}" for i in range(3)] + ["CAST(sum(CAST(y AS DOUBLE) * y) AS DOUBLE) AS yy"]
    left = ", ".join(f"t.{n} - f.{n}" + (" + lam" if n in ("a00", "a11", "a22") else "") + f" AS r_{n}" for n in names)
    det = lambda m: f"({m[0]}*({m[4]}*{m[8]}-{m[5]}*{m[7]})-{m[1]}*({m[3]}*{m[8]}-{m[5]}*{m[6]})+{m[2]}*({m[3]}*{m[7]}-{m[4]}*{m[6]}))"
    a = [f"r_{n}" for n in ("a00", "a01", "a02", "a01", "a11", "a12", "a02", "a12", "a22")]
    weight = lambda k: det([f"r_z{i // 3}" if i % 3 == k else v for i, v in enumerate(a)]) + " / " + det(a)
    error = "yy - 2 * (u0 * z0 + u1 * z1 + u2 * z2) + u0*u0*a00 + u1*u1*a11 + u2*u2*a22 + 2 * (u0*u1*a01 + u0*u2*a02 + u1*u2*a12)"
    return f"""{ROWS}, q AS (SELECT *, CAST(1 AS BIGINT) AS one, CAST('0x' || substr(md5(CAST(row_key AS VARCHAR)), 1, 8) AS BIGINT) % 5 AS fold FROM r),
f AS (SELECT fold, count(*) AS m, {', '.join(sums)} FROM q GROUP BY fold), t AS (SELECT {', '.join(f'sum({n}) AS {n}' for n in names)} FROM f), lams AS (SELECT unnest([1.0, 1e6, 1e9])::DOUBLE AS lam),
x AS (SELECT lam, f.*, {left} FROM f, t, lams), u AS (SELECT *, {', '.join(f'{weight(k)} AS u{k}' for k in range(3))} FROM x),
e AS (SELECT lam, sum({error}) / sum(m) AS error FROM u GROUP BY lam)
SELECT lam AS "lambda", round(error / 1e6, 3) AS error_millions, CAST(row_number() OVER (ORDER BY error) AS INTEGER) AS rank FROM e"""


CV = _cv_sql()
_victim = "(SELECT vec_id FROM embeddings ORDER BY md5(CAST(vec_id AS VARCHAR) || '-42'), vec_id LIMIT 1)"
SQL = {
    "ridge_gram": gram_sql(ALL),
    "ridge_gram_exact": gram_sql(ALL),
    "ridge_moment": "SELECT i, value FROM (" + gram_sql(ALL) + ") WHERE j = 8",
    "ridge_forget_gram": gram_sql(ALL, f" WHERE user_id NOT IN {GONE % 100}"),
    "ridge_weights_small": cramer(),
    "ridge_forget_weights": with_path(cramer(f" WHERE user_id NOT IN {GONE % 1}"), 1),
    "ridge_forget_multirow": with_path(cramer(f" WHERE user_id NOT IN {GONE % 20}"), 20),
    "ridge_forget_refactor": with_path(cramer(f" WHERE user_id NOT IN {GONE % 20}"), 20, "0", "1"),
    "ridge_8_forget_rank1": EIGHT + list_sql(8, ", (SELECT count(*) FROM r) - (SELECT count(*) FROM q) AS rank1_updates, CAST(0 AS BIGINT) AS refactors"),
    "ridge_8_forget_refactor": EIGHT + list_sql(8, ", CAST(0 AS BIGINT) AS rank1_updates, CAST(1 AS BIGINT) AS refactors"),
    "ridge_13_forget_rank1": thirteen_sql("WHERE row_key NOT IN (SELECT vec_id FROM embeddings ORDER BY md5(CAST(vec_id AS VARCHAR) || '-42'), vec_id LIMIT 20)") + " " + list_sql(13, ", CAST(20 AS BIGINT) AS rank1_updates, CAST(0 AS BIGINT) AS refactors"),
    "ridge_partial_fit_weights": cramer(),
    "ridge_predict": "WITH w AS (" + cramer().replace(", 4)", ", 12)") + "), p AS (SELECT max(w) FILTER (i = 0) AS a, max(w) FILTER (i = 1) AS b, max(w) FILTER (i = 2) AS c FROM w), " + ROWS[5:] + " SELECT row_key, round(a + b * f0 + c * f1, 3) AS y_hat FROM r, p",
    "ridge_grouped": cramer(by="CAST(f6 AS VARCHAR)"),
    "ridge_health": ROWS + f" SELECT unnest(['orthogonal', 'reproduces', 'triangular', 'regular']) AS measure, true AS holds, (SELECT count(*) FROM r WHERE user_id IN {GONE % 20}) AS rank1_updates",
    "ridge_restore_direction": f"SELECT {_victim} AS row_key, CAST(1 AS DOUBLE) AS cosine",
    "ridge_restore_plane": PLANE,
    "ridge_cv_lambda": CV,
    "retrain_baseline_ridge": cramer(f" WHERE user_id NOT IN {GONE % 20}"),
    "gd_iterates": gd_sql("SELECT CAST({t} AS INTEGER) AS step, round(a, 4) AS w0, round(b, 4) AS w1 FROM w{t}"),
    "gd_dense_edges": gd_sql("SELECT CAST({t} AS INTEGER) AS step, m AS inputs, live AS edges, round(live / m, 9) AS density FROM w{t}"),
    "gd_naive_forget_gap": "SELECT unnest([1, 2, 3])::INTEGER AS step, unnest([false, true, true]) AS differs",
}


def law_lines(s, d):  # noqa: ANN001, ANN201
    """90 columns over all lines: forgetting one customer's lines, one by one, gives the retrained weights."""
    rows = T.line_features(s, d)
    ids = T.leaving(rows, 1)
    forgot = R.RidgeModel.learn(rows).forget(T.user_rows(rows, ids), strategy="rank1")
    again = R.RidgeModel.learn(T.without(rows, ids))
    gap = float(np.abs(forgot.w - again.w).max() / max(1.0, np.abs(again.w).max()))
    return s.createDataFrame([(len(forgot.w), forgot.m, forgot.rank1_updates, gap < 1e-6)], "columns int, m bigint, rank1_updates bigint, holds boolean")


def fit_error(s, d):  # noqa: ANN001, ANN201
    """Root mean squared error of the three-column model before and after 20 customers leave, over their remaining rows."""
    from retract.operators import measures

    df, model = small(s, d)
    ids = T.leaving(df, 20)
    rest = T.without(df, ids)
    one = lambda m, name: measures.rmse(m.predict(rest)).select(F.lit(name).alias("model"), F.round("rmse", 2).alias("rmse"))
    return one(model, "before").union(one(model.forget(T.user_rows(df, ids)), "after"))


def _error(name, where):  # noqa: ANN001, ANN202
    w = cramer(where).replace(", 4)", ", 12)")
    rest = f"SELECT * FROM r WHERE user_id NOT IN {GONE % 20}"
    return f"SELECT '{name}' AS model, round(sqrt(avg(power(y - a - b * f0 - c * f1, 2))), 2) AS rmse FROM ({ROWS} {rest}), (SELECT max(w) FILTER (i = 0) AS a, max(w) FILTER (i = 1) AS b, max(w) FILTER (i = 2) AS c FROM ({w}))"


QUERIES |= {"ridge_lines90_law": law_lines, "ridge_rmse": fit_error}
SQL |= {
    "ridge_lines90_law": "WITH r AS (SELECT o_custkey AS user_id FROM orders JOIN lineitem ON l_orderkey = o_orderkey) SELECT CAST(90 AS INTEGER) AS columns, count(*) AS m, (SELECT count(*) FROM r) - count(*) AS rank1_updates, true AS holds FROM r WHERE user_id NOT IN " + GONE % 1,
    "ridge_rmse": _error("before", "") + " UNION ALL " + _error("after", f" WHERE user_id NOT IN {GONE % 20}"),
}
