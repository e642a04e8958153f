import itertools

import numpy as np
import pytest
from retract.llm import chat as C

TALK = [(1, 0, "system", "Be brief."), (1, 1, "user", "Hello?\nAre you there?"), (1, 2, "assistant", "Yes.\n\nWhat do you need? " + "word " * 60), (1, 3, "user", "Nothing")]
SCHEMA = "conv_id bigint, turn bigint, role string, text string"


def many():
    return [(c, t, r, x) for c in range(12) for _, t, r, x in (TALK if c % 2 else [(1, n, r, x) for n, (_, _, r, x) in enumerate(TALK[1:])])]


@pytest.fixture(scope="module")
def model(spark):
    return C.train(spark.createDataFrame(many(), SCHEMA))


def test_viterbi_is_the_best_of_all_paths(model):
    model = model[0]
    start, step, sees = model
    r = np.random.default_rng(3)
    for n in (1, 2, 4):
        seqs = [r.integers(0, C.SYMBOLS, n).astype(np.int16) for _ in range(6)]
        for s, path in zip(seqs, C.viterbi(seqs, model)):
            value = lambda p: start[p[0]] + sees[p[0], s[0]] + sum(step[a, b] + sees[b, x] for a, b, x in zip(p, p[1:], s[1:]))  # noqa: E731, B023
            assert np.isclose(value(path), max(value(p) for p in itertools.product(range(C.STATES), repeat=n)))


def test_all_styles_round_trip(spark, model):
    rows = many()
    got = C.parsed(C.transcripts(spark.createDataFrame(rows, SCHEMA)), model).collect()
    assert sorted((r.conv_id, r.turn, r.role, r.text) for r in got) == sorted((c, t, r, x.strip()) for c, t, r, x in rows)
    assert all(r.rendered == f"<|{r.role}|>\n{r.text}\n<|end|>" for r in got)


def test_names_are_given_roles_by_the_model(model):
    text = "Anna: hi there?\nBernd: good day to you, what can I do\nand more of it\nAnna: tell me\nBernd: sure"
    assert [r for r, _ in C.turns_of([text], model)[0]] == ["user", "assistant", "user", "assistant"]


def test_marker_like_text_inside_a_turn(model):
    text = "User: see this\nnote that a thing: is not a marker\nAssistant: ok"
    assert C.turns_of([text], model)[0] == [("user", "see this\nnote that a thing: is not a marker"), ("assistant", "ok")]


def test_defined_cases(spark, model):
    raw = spark.createDataFrame([(1, "User: a\nAssistant: b", 0), (2, None, 0), (3, "", 0), (4, " \n ", 0), (None, "User: x", 0), (5, "User: " + "line\n" * 30_000, 0), (1, "User: a\nAssistant: b", 0)], "conv_id bigint, text string, turn int")
    got = sorted(((r.conv_id, r.turn, r.role, len(r.text)) for r in C.parsed(raw, model).collect()), key=str)
    assert got == sorted([(1, 0, "user", 1), (1, 1, "assistant", 1), (1, 0, "user", 1), (1, 1, "assistant", 1), (None, 0, "user", 1), (5, 0, "user", 149_999)], key=str)
    assert C.parsed(raw.limit(0), model).count() == 0


def test_untrained_model_uses_explicit_markers(spark):
    model = C.train(spark.createDataFrame([], SCHEMA))
    assert C.turns_of(["User: a\nAssistant: b\nc"], model)[0] == [("user", "a"), ("assistant", "b\nc")]
    odd = spark.createDataFrame([(1, 0, None, None), (1, 0, "robot", "x"), (1, None, "user", "y")], SCHEMA)
    assert C.transcripts(odd).count() == 1


@pytest.mark.parametrize("left_out", C.MARKED_STYLES)
def test_styles_and_conversations_held_out(spark, small, left_out):
    """Trained on given conversations in the other styles, read on conversations of other roles' order and length in the style that was left out."""
    model = C.train(spark.read.parquet(f"{small}/conversations.parquet"), [s for s in C.MARKED_STYLES if s != left_out])
    talks = [[{"role": r, "text": x} for r, x in t] for t in (
        [("user", "What is new?"), ("assistant", "Not much.\n\nOr is there?\nI see."), ("user", "Fine\nthen"), ("assistant", "ok")],
        [("user", "a"), ("assistant", "b"), ("user", "c"), ("assistant", "d"), ("user", "e?")],
        [("system", "You help."), ("user", "long " * 50), ("assistant", "short")],
    )]
    got = C.turns_of([C.styled(t, left_out)[0] for t in talks], model)
    assert got == [[(x["role"], x["text"].strip()) for x in t] for t in talks]


def test_unmarked_and_other_transcripts(spark, small):
    model = C.train(spark.read.parquet(f"{small}/conversations.parquet"))
    turns = lambda text: C.turns_of([text], model)[0]
    assert turns("USER - hello\nBOT - hi there") == [("user", "hello"), ("assistant", "hi there")]
    assert turns("> hi\nSure\n> printer\nTurn it off\nand on") == [("user", "hi"), ("assistant", "Sure"), ("user", "printer"), ("assistant", "Turn it off\nand on")]
    assert turns("Agent: good day\nCaller: my line is dead\nAgent: I see") == [("assistant", "good day"), ("user", "my line is dead"), ("assistant", "I see")]
    long = "Anna Maria von Au: one\nBernd: two\nAnna Maria von Au: three"
    assert [r for r, _ in turns(long)] == ["user", "assistant", "user"]
    paragraphs = turns("Hello, are you there?\n\nYes.\n\nWhat now?\n\nNothing.")
    assert [x for _, x in paragraphs] == ["Hello, are you there?", "Yes.", "What now?", "Nothing."] and all(a != b for (a, _), (b, _) in zip(paragraphs, paragraphs[1:]))


def test_ids_of_other_types_and_clashing_columns(spark, model):
    rows = [(f"c{c}", t, r, x, 1, "k") for c, t, r, x in many()]
    df = spark.createDataFrame(rows, "conv_id string, turn bigint, role string, text string, turns int, rendered string")
    got = C.parsed(C.transcripts(df), model)
    assert sorted((r.conv_id, r.turn, r.role, r.text) for r in got.collect()) == sorted((c, t, r, x.strip()) for c, t, r, x, *_ in rows)
    assert got.columns == ["conv_id", "turn", "role", "text", "rendered"]
