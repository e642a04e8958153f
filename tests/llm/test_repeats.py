"""Repeated passages: both finders against a plain comparison of all windows."""

import random
import re

import numpy as np
import pyarrow as pa
import pytest
from retract.llm import recompression, repeats, suffix_array

SCHEMA = "doc_id bigint, text string, source string"
WORDS = re.compile(r"[a-z0-9_\u0080-\U0010ffff]+")


def plain(rows, width):
    at = {}
    for d, t in rows:
        if d is None or t is None:
            continue
        w = WORDS.findall(t.lower())
        for i in range(len(w) - width + 1):
            at.setdefault(tuple(w[i : i + width]), []).append((d, i))
    dup = {}
    for places in at.values():
        if len(places) > 1:
            for d, i in places:
                n, f = dup.get((d, i), (0, 1 << 62))
                dup[d, i] = max(n, len(places)), min(f, min(p[0] for p in places))
    out, span = set(), None
    for (d, i), (n, f) in sorted(dup.items()):
        if span and span[0] == d and i - span[2] <= width:
            span = [d, span[1], i, max(span[3], n), min(span[4], f)]
        else:
            if span:
                out.add((span[0], span[1], span[2] + width, span[3], span[4]))
            span = [d, i, i, n, f]
    if span:
        out.add((span[0], span[1], span[2] + width, span[3], span[4]))
    return out


def corpus(seed, n=60):
    r = random.Random(seed)
    word = lambda: r.choice("abcdefgh") * r.randint(1, 3) + str(r.randint(0, 60))
    passages = [[word() for _ in range(r.randint(8, 60))] for _ in range(5)]
    rows = []
    for d in range(n):
        w = [word() for _ in range(r.randint(0, 80))]
        if r.random() < 0.5:
            p = r.choice(passages)
            k = r.randint(0, len(w))
            w[k:k] = p[: r.randint(1, len(p))]
        if r.random() < 0.1:
            w += ["same"] * r.randint(5, 40)
        if r.random() < 0.1:
            w += ["x", "y", "z"] * r.randint(3, 15)
        rows.append((d, " ".join(w)))
    return rows + [(n, rows[0][1]), (n + 1, rows[0][1].upper() + "!"), (n + 2, ""), (n + 3, "  \n "), (None, rows[1][1]), (n + 4, None), (n + 5, "Élan vital é" * 3)]


def found(df):
    return {(r.doc_id, r.start_token, r.end_token, r.copies, r.first_doc_id) for r in df.collect()}


@pytest.mark.parametrize("seed", [1, 2, 3])
@pytest.mark.parametrize("width", [12, 20])
def test_suffix_array_is_exact(spark, seed, width):
    rows = corpus(seed)
    df = spark.createDataFrame([(d, t, "s") for d, t in rows], SCHEMA)
    assert found(suffix_array.repeated_spans(df, width, 5)) == plain(rows, width)


@pytest.mark.parametrize("seed", [4, 5])
@pytest.mark.parametrize(("width", "span", "rounds"), [(20, 4, 24), (12, 2, 3)])
def test_recompression_is_exact(spark, seed, width, span, rounds):
    rows = corpus(seed, 80)
    df = spark.createDataFrame([(d, t, "s") for d, t in rows], SCHEMA)
    assert found(recompression.repeated_spans(df, width, span, rounds=rounds)) == plain(rows, width)


@pytest.mark.parametrize("vocabulary", [3, 40, 5000])
def test_equal_windows_have_equal_records(vocabulary):
    """A passage of exactly the window's length, in different contexts: both records are there, whatever stands around it."""
    r = np.random.default_rng(vocabulary)
    for find in (lambda it: recompression.symbol_records(it, 50, 4, 24), lambda it: suffix_array.part_records(it, 50, 16)):
        misses = 0
        for _ in range(300):
            passage = r.integers(0, vocabulary, 50)
            texts = [" ".join(f"w{x}" for x in np.r_[r.integers(0, vocabulary, a), passage, r.integers(0, vocabulary, b)]) for a, b in r.integers(0, 40, (2, 2))]
            tokens = [t.split() for t in texts]
            at = [next(k for k in range(len(t)) if t[k : k + 50] == [f"w{x}" for x in passage]) for t in tokens]
            batch = pa.RecordBatch.from_arrays([pa.array([0, 1]), pa.array(texts)], ["id", "text"])
            keys = [set(), set()]
            for out in find(iter([batch])):
                for row in out.to_pylist():
                    if row["lo"] <= at[row["id"]] < row["hi"]:
                        keys[row["id"]].add(row["key"])
            assert len(keys[0]) == len(keys[1]) == 1
            misses += keys[0] != keys[1]
        assert misses == 0


def test_very_long_and_self_repeating(spark):
    long = " ".join(f"w{i}" for i in range(40_000))
    rows = [(1, long + " " + long), (2, "go " * 300), (3, "ab cd " * 200)]
    df = spark.createDataFrame([(d, t, "s") for d, t in rows], SCHEMA)
    for find in (suffix_array, recompression):
        spans = {(d, a, b) for d, a, b, *_ in found(find.repeated_spans(df, 50))}
        assert (1, 0, 80_000) in spans and (2, 0, 300) in spans and (3, 0, 400) in spans


def test_empty_table_and_other_columns(spark):
    rows = [(1, "a b c d e f g h", "x"), (2, "a b c d e f g h", "y")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, id string").selectExpr("*", "1 as key", "2 as at", "3 as lo", "4 as n", "5 as ranges")
    for find in (suffix_array, recompression):
        assert find.repeated_spans(df.limit(0), 5, 3).count() == 0
        assert {(r.doc_id, r.n_tokens) for r in find.repeated_spans(df, 5, 2).collect()} == {(1, 8), (2, 8)}


def test_repeated_rows_of_one_id(spark):
    df = spark.createDataFrame([(7, "a b c d e f", "s"), (7, "a b c d e f", "s")], SCHEMA)
    assert found(suffix_array.repeated_spans(df, 4, 2)) == {(7, 0, 6, 2, 7)}


def test_cutting_keeps_first_and_columns(spark):
    df = spark.createDataFrame([(1, "One two three four five!", "s"), (2, "x One two three four five. y", "s"), (3, None, "s")], SCHEMA)
    cut = repeats.without_spans(df, suffix_array.repeated_spans(df, 5, 2))
    assert cut.columns == df.columns
    assert {r.doc_id: r.text for r in cut.collect()} == {1: "One two three four five!", 2: "x . y", 3: None}


def test_copies_cost_one_text_and_get_the_same_spans(spark):
    rows = [(d, "p q r s t u v w") for d in range(3, 40)] + [(3, "p q r s t u v w"), (50, "P Q R s t u V w"), (60, "zz p q r s t yy"), (61, "short"), (62, "short")]
    df = spark.createDataFrame([(d, t, "s") for d, t in rows], SCHEMA)
    for find, extra in ((suffix_array.repeated_spans, 2), (recompression.repeated_spans, 2)):
        got = found(find(df, 5, extra))
        assert got == plain(rows, 5) == {(d, 0, 8, 40, 3) for d in [*range(3, 40), 50]} | {(60, 1, 6, 40, 3)}
    texts = repeats.prepared(df, "doc_id", "text")
    assert repeats.representatives(texts, repeats.copies(texts)).where("id = 3").agg({"weight": "sum"}).first()[0] == 39
