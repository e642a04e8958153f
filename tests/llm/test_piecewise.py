import random

import numpy as np
import pyarrow as pa
import pytest
from retract.llm import arrays as A
from retract.llm import piecewise as P


def rolling(data: bytes):
    """Sum, sum by age and shift-xor of the last seven bytes, plus one, at each position."""
    out = []
    for i in range(len(data)):
        w = [data[i - k] if i - k >= 0 else 0 for k in range(7)]
        x = 0
        for k, c in enumerate(w):
            x ^= (c << (5 * k)) & 0xFFFFFFFF
        out.append((sum(c * (8 - k) for k, c in enumerate(w)) + x + 1) & 0xFFFFFFFF)
    return out


def test_triggers_against_a_plain_rolling_hash():
    r = random.Random(1)
    texts = [bytes(r.randrange(32, 250) for _ in range(n)) for n in (0, 1, 5, 400, 3, 0, 1000)]
    at, depth = P.triggers(np.frombuffer(b"".join(texts), np.uint8), np.r_[0, np.cumsum([len(t) for t in texts])])
    want, base = {}, 0
    for t in texts:
        for i, x in enumerate(rolling(t)):
            if x and x % 3 == 0:
                q, k = x // 3, 0
                while q % 2 == 0:
                    q, k = q // 2, k + 1
                want[base + i] = k
        base += len(t)
    assert dict(zip(at.tolist(), depth.tolist())) == want


def test_fingerprint_does_not_depend_on_neighbours():
    r = random.Random(2)
    texts = [" ".join(str(r.randrange(999)) for _ in range(n)).encode() for n in (3, 500, 0, 90, 2000)]
    cut = lambda c, p, t: bytes(c[p[t] : p[t + 1]])
    k, sigs = P.fingerprints(np.frombuffer(b"".join(texts), np.uint8), np.r_[0, np.cumsum([len(t) for t in texts])])
    for t, one in enumerate(texts):
        k1, alone = P.fingerprints(np.frombuffer(one, np.uint8), np.array([0, len(one)]))
        assert k[t] == k1[0] and [cut(*s, t) for s in sigs] == [cut(*s, 0) for s in alone]
        assert all(len(cut(*s, t)) <= P.LENGTH for s in sigs)


def lcs(a, b):
    row = [0] * (len(b) + 1)
    for x in a:
        new = [0]
        for j, y in enumerate(b):
            new.append(row[j] + 1 if x == y else max(row[j + 1], new[j]))
        row = new
    return row[-1]


def plain_score(a, b):
    def squeeze(s):
        return "".join(c for i, c in enumerate(s) if not (i >= 3 and s[i - 3 : i] == c * 3))

    best = 0
    for da in (0, 1):
        for db in (0, 1):
            if a[0] + da == b[0] + db:
                x, y = squeeze(a[1 + da]), squeeze(b[1 + db])
                if {x[i : i + 7] for i in range(len(x) - 6)} & {y[i : i + 7] for i in range(len(y) - 6)}:
                    best = max(best, 100 - 100 * (len(x) + len(y) - 2 * lcs(x, y)) / (len(x) + len(y)))
    return best


def corpus(seed):
    r = random.Random(seed)
    out = []
    for _ in range(25):
        w = [str(r.randrange(10_000)) for _ in range(r.choice([2, 30, 200, 600]))]
        out.append(w)
        for _ in range(r.randrange(3)):
            v = list(w)
            for _ in range(max(1, len(v) // 100)):
                v[r.randrange(len(v))] = "edit"
            out.append(v + ["tail"] * r.randrange(30))
    return [(i, " ".join(w)) for i, w in enumerate(out)]


@pytest.mark.parametrize("block", [512, 3])
def test_matches_against_all_pairs(spark, block):
    known = P.documents(spark.createDataFrame(corpus(5), "doc_id bigint, text string"))
    got = {(r.a, r.b): r.score for r in P.matches(known, 60.0, block).collect()}
    reps = [r for r in known.collect() if r.id == r.rep]
    want = {}
    for i, a in enumerate(reps):
        for b in reps[i + 1 :]:
            s = plain_score((a.k, a.s1, a.s2), (b.k, b.s1, b.s2))
            if s >= 60:
                want[min(a.id, b.id), max(a.id, b.id)] = s
    assert set(got) == set(want) and len(want) > 5
    assert all(abs(got[p] - want[p]) < 1e-9 for p in want)


def test_defined_cases(spark):
    text = " ".join(str(i * i) for i in range(400))
    rows = [(1, text, "k"), (2, text, "k"), (3, text + " more", "k"), (4, None, "k"), (5, "", "k"), (None, text, "k"), (6, "ab", "k"), (7, "ab", "k"), (8, "z" * 300_000, "k"), (2, text, "k")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, id string").selectExpr("*", "1 as k", "2 as rep", "3 as score")
    got = P.fingerprinted(df).collect()
    same = {r.doc_id: r.same_as for r in got}
    assert same == {1: 1, 2: 1, 3: 3, 4: 4, 5: 5, 6: 6, 7: 6, 8: 8}
    assert {(r.doc_id, r.match_id) for r in got if r.match_id is not None} == {(1, 3), (2, 3), (3, 1)}
    prints = {r.doc_id: r.fingerprint for r in got}
    assert prints[4] is None and prints[5] == "3::" and prints[1] == prints[2]
    assert P.fingerprinted(df.limit(0)).count() == 0


def test_codes_cut_runs_to_three():
    code, length = P.coded(pa.array(["AAAAAB", "", "AB", "AAAA"]))
    assert length.tolist() == [4, 0, 2, 3] and code[0, :4].tolist() == [0, 0, 0, 1]
    assert A.signed(np.array([1], np.uint64))[0] == 1


@pytest.mark.parametrize("block", [512, 3])
def test_one_row_a_document_counts_every_link(spark, block):
    r = random.Random(7)
    rows = corpus(5)
    base = [str(r.randrange(10_000)) for _ in range(400)]
    for n in range(40):  # a chain: each is near the one before, the ends are far apart; every third one has copies
        base[n * 10 : n * 10 + 8] = [str(r.randrange(10_000)) for _ in range(8)]
        rows += [(len(rows) + k, " ".join(base)) for k in range(3 if n % 3 == 0 else 1)]
    r.shuffle(rows)
    docs = spark.createDataFrame([*rows, (-1, None), (-2, "")], "doc_id bigint, text string")
    known = {x.id: x for x in P.documents(docs).collect()}
    reps = [x for x in known.values() if x.id == x.rep and x.k is not None]
    links = {x.id: {} for x in known.values() if x.id == x.rep}
    for i, a in enumerate(reps):
        for b in reps[i + 1 :]:
            s = plain_score((a.k, a.s1, a.s2), (b.k, b.s1, b.s2))
            if s >= 60:
                links[a.id][b.id] = links[b.id][a.id] = s
    least = {}
    for start in sorted(links):  # in this order the first that reaches a node is the least of its class
        todo = [start] if start not in least else []
        while todo:
            x = todo.pop()
            if x not in least:
                least[x] = start
                todo += links[x]
    copies = {x: sum(y.rep == x for y in known.values()) for x in links}
    got = P.fingerprinted(docs, block=block).collect()
    assert len(got) == len({x.doc_id for x in got}) == len(rows) + 2
    for x in got:
        of = links[x.same_as]
        assert (x.same_as, x.copies, x.class_id) == (known[x.doc_id].rep, copies[x.same_as], least[x.same_as])
        assert (x.links, x.linked_docs) == (len(of), sum(copies[y] for y in of))
        assert x.match_id == min(of, key=lambda y: (-of[y], y), default=None)
        assert x.score is None if not of else abs(x.score - max(of.values())) < 1e-9
    chain = [x for x in got if x.links > 2]
    assert max(x.links for x in got) < len(chain) and len({x.class_id for x in chain}) == 1 and any(x.copies == 3 for x in chain)


@pytest.mark.parametrize("pairs", [1, 7, 1000])
def test_sums_of_some_pairs_at_a_time_add_up(pairs):
    r = random.Random(8)
    copies = {i: r.randrange(1, 9) for i in range(-20, 40)}
    found = {p: float(r.choice([60, 70, 80])) for p in ((r.randrange(-20, 20), r.randrange(20, 40)) for _ in range(90))}
    rows = [(a, b, s, copies[a], copies[b]) for (a, b), s in found.items()]
    batches = [pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*rows[i : i + 4])], ["a", "b", "score", "copies_a", "copies_b"]) for i in range(0, len(rows), 4)]
    got = [x for b in P.summed(iter([batches[0].slice(0, 0), *batches]), pairs) for x in b.to_pylist()]
    for node in copies:
        of = {b if a == node else a: s for (a, b), s in found.items() if node in (a, b)}
        mine = [x for x in got if x["id"] == node]
        assert (sum(x["links"] for x in mine), sum(x["linked_docs"] for x in mine)) == (len(of), sum(copies[y] for y in of))
        assert not of or min((-x["score"], x["match_id"]) for x in mine) == min((-s, y) for y, s in of.items())
        assert all(x["root"] <= node for x in mine)
    assert list(P.summed(iter([]))) == [] and (pairs < 1000 or len(got) == len({x["id"] for x in got}))
