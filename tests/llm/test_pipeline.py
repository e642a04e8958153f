"""The pipeline against a plain version of its stages, and its stages on odd rows."""

import corpus_pipeline as C
from pyspark.sql import functions as F
from retract.llm import packing, quality, sanitise

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def test_run_against_a_plain_version(spark, small):
    out = C.run(spark, small).toPandas()
    docs = spark.read.parquet(f"{small}/documents.parquet")
    model = quality.fit(docs, spark.read.parquet(f"{small}/labels.parquet"))
    good = {r.doc_id for r in quality.scored(docs, model).where("keep").collect()}
    texts = {r.doc_id: r.text for r in docs.collect() if r.doc_id in good}
    shingles = {}
    import re

    for d, t in texts.items():
        w = re.findall(r"[a-z0-9_\u0080-\U0010ffff]+", t.lower())
        shingles[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())
    up = {d: d for d in texts}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(texts)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            if shingles[a] and shingles[b] and len(shingles[a] & shingles[b]) >= 0.5 * len(shingles[a] | shingles[b]):
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
    kept = {d for d in texts if root(d) == d}
    assert set(out["doc_id"]) == kept
    shares = sanitise.disclosing(spark.createDataFrame([(d, texts[d]) for d in kept], "doc_id bigint, text string"))
    encode = packing.encoder(packing.VOCABULARY).encode_ordinary
    lengths = {d: len(encode(sanitise.sanitised_text(texts[d], shares, 10, 0.95)[0])) for d in kept}
    per = out.groupby("doc_id")["n_tokens"].sum()
    assert all(per[d] % (lengths[d] + 1) == 0 and per[d] >= lengths[d] + 1 for d in kept)
    assert out.groupby("pack_id")["n_tokens"].sum().max() <= 2048


def test_stages_keep_the_columns_and_take_odd_rows(spark, small, tmp_path):
    rows = [(1, "good plain words of text", "en", "s", 24), (1, "good plain words of text", "en", "s", 24), (2, None, None, None, None), (3, "", "en", "s", 0), (None, "more words without an id", None, "s", 5), (4, "mail me at a@b.co please do", "en", None, 27), (5, "long " * 100_000, "en", "s", 500_000)]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint")
    for table in (docs, docs.limit(0)):
        for name, stage in C.STAGES[:-1]:
            out = stage(spark, table, small)
            assert out.columns == COLUMNS, name
            out.collect()
        C.STAGES[-1][1](spark, table, small).collect()
    assert C.private_data(spark, docs, small).where("doc_id = 4").first().n_chars == len("mail me at [EMAIL] please do")
    kept = sorted(((r.doc_id, r.text) for r in C.near_dedup(spark, docs, small).collect()), key=str)
    assert kept == sorted({(i, t) for i, t, *_ in rows}, key=str)  # the equal rows of id 1 are one
    two = C.near_dedup(spark, docs.unionByName(docs.where("doc_id = 1").withColumn("text", F.lit("another text of the same id"))), small)
    assert two.where("doc_id = 1").count() == 1 and two.where("doc_id IS NULL").count() == 1
    clashing = spark.createDataFrame([(1, "mail a@b.co for plain words", "en", "s", 27, 5, "k", 1, "g")], "doc_id bigint, text string, lang string, source string, n_chars bigint, id int, key string, rep int, group_id string")
    for name, stage in C.STAGES[1:-1]:
        assert stage(spark, clashing, small).columns == clashing.columns, name
    assert C.mix_sources(spark, docs, small).where(F.col("doc_id").isNull()).count() == 1


def test_stage_list():
    assert [n for n, _ in C.STAGES] == ["quality_rules", "near_dedup", "private_data", "mix_sources", "pack"]
