import numpy as np
import pytest
from retract.llm import packing as P


def test_nnls_meets_the_optimality_conditions():
    r = np.random.default_rng(1)
    for _ in range(20):
        a, b = r.normal(size=(8, 15)), r.normal(size=8)
        x = P.nnls(a, b)
        g = a.T @ (b - a @ x)
        assert (x >= 0).all() and (g <= 1e-7).all() and np.abs(g[x > 0]).max(initial=0) < 1e-7


def test_patterns_are_all_there():
    got = {tuple(p.astype(int)) for p in P.patterns(6, 3, 1)}
    want = set()
    for a in range(7):
        for b in range(a + 1):
            for c in range(b + 1):
                parts = [k for k in (a, b, c) if k]
                if 5 <= sum(parts) <= 6:
                    want.add(tuple(parts.count(k) for k in range(1, 7)))
    assert got == want


@pytest.mark.parametrize("seed", range(6))
def test_plan_holds_the_histogram_and_fits(seed):
    r = np.random.default_rng(seed)
    h = (r.integers(0, 200, 32) * (r.random(32) < 0.7)).astype(np.int64)
    kinds = P.plan(h)
    assert (sum((c * n for c, n in kinds), np.zeros(32, np.int64)) == h).all()
    assert all((c * np.arange(1, 33)).sum() <= 32 for c, _ in kinds)
    packs, room = sum(n for _, n in kinds), (h * np.arange(1, 33)).sum() / 32
    opened: list[int] = []  # first-fit decreasing, one piece after another
    for k in range(32, 0, -1):
        for _ in range(h[k - 1]):
            at = next((i for i, v in enumerate(opened) if v >= k), None)
            if at is None:
                opened.append(32 - k)
            else:
                opened[at] -= k
    assert room <= packs <= max(len(opened) * 1.03, len(opened) + 3)


def test_every_token_is_packed_once(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    rows = P.packed(docs, capacity=512, quantum=16, bucket_rows=20).toPandas()
    counts = P.token_counts(docs).toPandas().set_index("id")["n"]
    assert not rows.duplicated(["pack_id", "slot"]).any() and not rows.duplicated(["doc_id", "piece"]).any()
    assert (rows.groupby("doc_id")["n_tokens"].sum() == counts.sort_index() + 1).all()
    assert (rows["start_token"] == rows["piece"] * 512).all()
    packs = rows.groupby("pack_id")["n_tokens"].sum()
    assert packs.max() <= 512 and packs.index.max() == len(packs) - 1 and packs.mean() > 0.9 * 512


def test_token_counts_are_the_encoder_s(spark):
    texts = ["Hello world!", "it's é\n\n two  spaces ", "a" * 3000, "   "]
    got = {r.id: r.n for r in P.token_counts(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")).collect()}
    assert got == {i: len(P.encoder(P.VOCABULARY).encode_ordinary(t)) for i, t in enumerate(texts)}


def test_defined_cases(spark):
    rows = [(1, "a b", 1), (1, "a b", 1), (None, "a", 1), (2, None, 1), (3, "", 1), (4, "x y z " * 5000, 1), (5, "a b", 1)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, class int").selectExpr("*", "1 as n", "2 as id", "3 as bucket", "4 as piece")
    got = P.packed(df, 64, 8).toPandas()
    assert sorted(got["doc_id"].unique()) == [1, 4, 5] and (got["doc_id"] == 1).sum() == 2
    assert P.packed(df.limit(0), 64, 8).count() == 0 and P.plan(np.zeros(4, np.int64)) == []
    exact = spark.createDataFrame([(9, " a" * 63), (10, " a" * 64), (11, " a" * 127)], "doc_id bigint, text string")
    out = sorted((r.doc_id, r.piece, r.n_tokens) for r in P.packed(exact, 64, 8).collect())
    assert out == [(9, 0, 64), (10, 0, 64), (10, 1, 1), (11, 0, 64), (11, 1, 64)]
