import random

import numpy as np
import pytest
from retract.llm import arrays as A
from retract.llm import superminhash as S
from retract.llm import union_find


def sequential(h, slots):
    """One element after another, one slot after another."""
    out = [0xFFFFFFFF] * slots
    for x in h:
        p = list(range(slots))
        for j in range(slots):
            r = int(A.mix(np.array([x], np.uint64) + np.uint64((j + 1) * 0x9E3779B97F4A7C15 % (1 << 64)))[0])
            k = j + ((r >> 40) * (slots - j) >> 24)
            p[j], p[k] = p[k], p[j]
            out[p[j]] = min(out[p[j]], (j << 24) | (r & 0xFFFFFF))
    return out


def test_signature_is_that_of_the_sequential_method():
    r = np.random.default_rng(1)
    sizes = [1, 2, 7, 40, 0, 200]
    h = r.integers(0, 1 << 63, sum(sizes)).astype(np.uint64)
    owner = np.repeat(np.arange(len(sizes)), sizes)
    got = S.signatures(h, owner, len(sizes), 16)
    for t in range(len(sizes)):
        assert got[t].tolist() == sequential(h[owner == t].tolist(), 16)


def test_estimate_is_close_to_jaccard():
    r = np.random.default_rng(2)
    base = r.integers(0, 1 << 63, 600).astype(np.uint64)
    errors = []
    for trial in range(40):
        h = base + np.uint64(trial * 1_000_003)
        a, b = h[:400], h[200:]
        s = S.signatures(np.r_[a, b], np.r_[np.zeros(400, int), np.ones(400, int)], 2, 128)
        errors.append((s[0] == s[1]).mean() - 1 / 3)
    assert abs(np.mean(errors)) < 0.02 and np.std(errors) < np.sqrt(1 / 3 * 2 / 3 / 128)


def corpus(seed):
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(4))
    rows = []
    for _ in range(40):
        w = [word() for _ in range(r.randint(3, 60))]
        rows.append(w)
        for _ in range(r.choice([0, 0, 1, 3])):
            v = [x if r.random() > 0.04 else word() for x in w]
            rows.append(v)
    return [(i, " ".join(w)) for i, w in enumerate(rows)]


def plain(rows, threshold, width):
    sets = {}
    for d, t in rows:
        w = t.lower().split()
        sets[d] = {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} or ({tuple(w)} if w else set())
    up = {d: d for d in sets}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            if sets[a] and sets[b] and len(sets[a] & sets[b]) / len(sets[a] | sets[b]) >= threshold:
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
    return {d: root(d) for d in sets}


@pytest.mark.parametrize("seed", [1, 2])
def test_groups_against_all_pairs(spark, seed):
    rows = corpus(seed)
    got = {r.doc_id: r.group_id for r in S.groups(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    want = plain(rows, 0.5, 5)
    wrong = sum(got[d] != want[d] for d in want)
    assert set(got) == set(want) and wrong <= 0.02 * len(want)


def test_defined_cases(spark):
    rows = [(1, "a b c d e f g", 9), (2, "A b c, d e f g!", 9), (3, None, 9), (4, "", 9), (5, "...", 9), (None, "a b c d e f g", 9), (6, "hi", 9), (7, "hi", 9), (8, "word " * 50_000, 9), (1, "a b c d e f g", 9)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, id int").selectExpr("*", "'q' as key", "1 as rep", "2 as group_id", "3 as keys")
    got = {r.doc_id: (r.group_id, r.group_size) for r in S.groups(df).collect()}
    assert got == {1: (1, 2), 2: (1, 2), 3: (3, 1), 4: (4, 1), 5: (5, 1), 6: (6, 2), 7: (6, 2), 8: (8, 1)}
    assert S.groups(df.limit(0)).count() == 0


def test_repeated_ids_count_by_one_text(spark):
    a, b = " ".join(f"a{i}" for i in range(30)), " ".join(f"b{i}" for i in range(30))
    df = spark.createDataFrame([(1, a), (1, b), (2, a + " x"), (3, b + " y"), (1, b)], "doc_id bigint, text string")
    hashes = {r.text: r.h for r in df.selectExpr("text", "xxhash64(lower(text)) AS h").collect()}
    near = 2 if hashes[a] < hashes[b] else 3
    got = {r.doc_id: (r.group_id, r.group_size) for r in S.groups(df).collect()}
    assert got == {1: (1, 2), near: (1, 2), 5 - near: (5 - near, 1)}


@pytest.mark.parametrize("block", [4, 30, 1000])
def test_blocks_of_hot_buckets(spark, block):
    """Texts that share a part, so that a bucket has several groups that the first comparison leaves apart."""
    r = random.Random(7)
    head = [f"h{i}" for i in range(40)]
    rows = []
    for g in range(12):
        tail = [f"g{g}w{i}" for i in range(r.randint(46, 60))]
        rows += [(len(rows) + k, " ".join(head + [x if r.random() > 0.01 else f"n{r.random()}" for x in tail])) for k in range(9)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {x.doc_id: x.group_id for x in S.groups(df, block=block, slots=120, rows=1).collect()}
    assert got == plain(rows, 0.5, 5) and len(set(got.values())) >= 10


def test_block_comparison_against_pairs():
    r = np.random.default_rng(3)
    sets = [np.unique(r.integers(0, 60, 30).astype(np.uint32)) for _ in range(70)] + [np.zeros(0, np.uint32)] * 2
    raw, ids, roots, blocks = [x.tobytes() for x in sets], np.arange(72) * 3, r.integers(0, 9, 72), r.integers(0, 2, 72)
    for which in (blocks, np.zeros(72, int)):
        x, y = S.matches(ids, roots, which, raw, 0.4)
        want = {(ids[i], ids[j]) for i in range(72) for j in range(i) if roots[i] != roots[j] and (which[i] != which[j] or which is not blocks) and len(sets[i]) and len(sets[j]) and S.jaccard(raw[i], raw[j]) >= 0.4}
        assert set(zip(x.tolist(), y.tolist())) == {(int(a), int(b)) for a, b in want} and want


def test_hub_of_many_copies(spark):
    text = " ".join(f"t{i}" for i in range(40))
    df = spark.createDataFrame([(i, text + f" e{i}") for i in range(300)], "doc_id bigint, text string")
    assert {(r.group_id, r.group_size) for r in S.groups(df).collect()} == {(0, 300)}


def test_union_find_on_chains(spark):
    pairs = [(i, i + 1) for i in range(60)] + [(100, 101), (101, 100), (5, 5)]
    got = {r.node: r.root for r in union_find.groups(spark.createDataFrame(pairs, "a bigint, b bigint").repartition(7)).collect()}
    assert got == {**{i: 0 for i in range(1, 61)}, 101: 100}
