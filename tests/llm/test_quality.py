import numpy as np
from retract.llm import quality as Q


def tables(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")


def test_held_out_accuracy(spark):
    """Fitted on three quarters of the labels, right on the rest; probabilities are calibrated."""
    docs, labels = tables(spark, "/root/testdata/sf0.01")
    model = Q.fit(docs, labels.where("doc_id % 4 != 0"))
    rows = Q.scored(docs, model).join(labels.where("doc_id % 4 = 0").withColumnRenamed("quality", "label"), "doc_id").toPandas()
    right = ((rows["quality"] >= 0.5) == (rows["label"] == 1)).mean()
    assert len(rows) > 80 and right > 0.95
    assert abs(rows["quality"].mean() - rows["label"].mean()) < 0.05
    assert rows[rows["label"] == 1]["keep"].mean() > 0.97


def test_score_is_the_mean_weight_of_the_ngrams(spark):
    r = np.random.default_rng(0)
    w = r.normal(size=1 << Q.BITS).astype(np.float32)
    texts = ["hello hello world", "", "é à", "x", "a b  c\nd", " lead and trail "]
    raw = [t.encode() for t in texts]
    data, offsets = np.frombuffer(b"".join(raw), np.uint8), np.r_[0, np.cumsum([len(t) for t in raw])]
    got, words = Q.raw_scores(w, data, offsets)
    for t, one in enumerate(raw):  # each text alone gives the same n-grams
        alone = [x for x, _ in Q.buckets(np.frombuffer(one, np.uint8), np.array([0, len(one)]))]
        n = sum(map(len, alone))
        assert n == max(0, len(one) - 2) + max(0, len(one) - 3) + len(one.split()) + max(0, len(one.split()) - 1)
        assert words[t] == bool(one.split())
        assert np.isclose(got[t], sum(w[x].sum() for x in alone) / (n + Q.PRIOR), atol=1e-5)


def test_defined_cases(spark):
    docs = spark.createDataFrame([(1, "fine words", 1), (2, None, 1), (3, "", 1), (4, " \n", 1), (None, "fine words", 1), (5, "w " * 200_000, 1), (1, "fine words", 1)], "doc_id bigint, text string, label int")
    none = spark.createDataFrame([], "doc_id bigint, quality int")
    got = [(r.doc_id, r.quality, r.keep) for r in Q.scored(docs, Q.fit(docs, none)).collect()]
    assert sorted(got, key=str) == sorted([(1, 1.0, True), (2, 0.0, False), (3, 0.0, False), (4, 0.0, False), (None, 1.0, True), (5, 1.0, True), (1, 1.0, True)], key=str)
    bad = spark.createDataFrame([(1, 0), (5, 0), (9, None), (None, 1)], "doc_id bigint, quality int")
    assert not any(r.keep for r in Q.scored(docs, Q.fit(docs, bad)).collect())
    both = spark.createDataFrame([(1, 1), (5, 0), (5, 0)], "doc_id bigint, quality int")
    model = Q.fit(docs, both)
    kept = Q.kept(docs, model)
    assert kept.columns == docs.columns and kept.where("doc_id = 1").count() == 2
    assert Q.scored(docs.limit(0), model).count() == 0 and Q.kept(docs.limit(0), model).count() == 0
