"""Information-theoretic sanitisation.

Protected entities are found by pattern (addresses, numbers, secrets, and names behind a title or an introduction; see PATTERNS) and replaced by their class. A term can give
an entity away all the same. How far is estimated from the corpus: with n(t) documents that have the term, n(c) that have the entity, n(c, t) in which the term stands at most
`reach` tokens from it, and N in all,
  PMI(c; t) = log(N n(c, t) / (n(c) n(t))),   IC(c) = log(N / n(c)),
and PMI / IC is the share of the entity's information that the term discloses. This is asked at two levels. For classes (any address, any secret): near an entity of the class, terms with a share of
`generalise` or more become [TERM], with `remove` or more they go; elsewhere such a term tells nothing. For single entities (this address), which a name or place known only with
it gives away wherever it stands: those terms are edited in all documents. A single entity counts, as n(c) and n(c, t), in how many different contexts (the tokens that near terms are taken from) it stands, so that copies of a text
are one piece of evidence, and at least two are needed, since what was seen once is no estimate.

Every pair is judged, over all documents and by no fixed number of them: n(c, t) / n(t) is a proportion, and the
share that follows from the lower end of its Wilson interval (Z_LOWER) has to reach `generalise`, so what counts is evidence, not the size of the table. A number as `support` asks
for n(c, t) >= support instead.

Defined cases: a null text stays null, an empty one empty; rows with a null id are treated like any other; repeated rows count each; an empty
table gives an empty result; texts without an entity and without a term that names one are returned unchanged, byte for byte; of overlapping patterns the first in PATTERNS that begins first counts; a term with the shares of
several entities is treated by the largest; a text of any length is read whole. All columns of the input are kept; the counts are added
only by report(), which returns nothing else of the input but the id.
"""

from __future__ import annotations

import hashlib
import re
import sys
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from retract.functions.lineage import cut
from retract.llm import arrays as A

TITLES = "Mr|Mrs|Ms|Dr|Prof|Herr|Frau|Monsieur|Madame|Mme|Señora?|Doña"
CAPITAL = r"[A-ZÀ-ÖØ-Þ][^\W\d_]*(?:[-'’][^\W\d_]+)*"
PATTERNS = {
    "EMAIL": r"[\w.%+\-]+@[\w\-]+(?:\.[\w\-]+)+",
    "SECRET": r"(?<![0-9A-Za-z])(?:[0-9a-fA-F]{32,128}|AKIA[0-9A-Z]{16}|gh[pousr]_[0-9A-Za-z]{30,}|sk-[0-9A-Za-z_\-]{20,}|eyJ[\w\-]{10,}\.[\w\-]{10,}\.[\w\-]{5,})(?![0-9A-Za-z])",
    "IBAN": r"\b[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?\b",
    "PHONE": r"(?:\+\d{1,3}[ .\-]?)?\(\d{3}\)[ .\-]?\d{3}[ .\-]\d{4}(?!\d)|(?<![\d.\-])(?:\+\d{1,3}[ .\-])?\d{3}[.\-]\d{3}[.\-]\d{4}(?![\d\-])|\+\d{1,3}(?:[ .\-]?\d{2,4}){2,5}(?!\d)",
    "SSN": r"(?<![\d\-])\d{3}-\d{2}-\d{4}(?![\d\-])",
    "CARD": r"(?<![\d.])(?:\d{4}[ \-]){3}\d{1,7}(?!\d)|(?<!\d)\d{13,19}(?!\d)",
    "NAME": rf"\b(?:(?:{TITLES})\.? |(?:[Mm]y name is|[Ii]ch hei(?:ß|ss)e|[Jj]e m['’]appelle|[Mm]e llamo) )(?:{CAPITAL})(?: {CAPITAL}){{0,2}}",
    "IP": r"(?<![\d.])(?:(?:25[0-5]|2[0-4]\d|1?\d?\d)\.){3}(?:25[0-5]|2[0-4]\d|1?\d?\d)(?!\.?\d)",
}
ENTITY = re.compile("|".join(f"(?P<{k}>{p})" for k, p in PATTERNS.items()))
Z_LOWER = 1.96
TOKEN = re.compile(r"[a-z0-9_\u0080-\U0010ffff]+")


def hint() -> str:
    r"""An RE2 pattern that every text with an entity matches: each alternative of PATTERNS needs an @, a decimal digit of any script (as \d has them here, not as RE2 has), 32 hexadecimal letters, the literal start of a key, or a title or introduction."""
    digits: list[list[int]] = []
    for c in range(sys.maxunicode + 1):
        if chr(c).isdecimal():
            if digits and digits[-1][1] == c - 1:
                digits[-1][1] = c
            else:
                digits.append([c, c])
    return "[@" + "".join(rf"\x{{{a:x}}}-\x{{{b:x}}}" for a, b in digits) + f"]|AKIA|gh[pousr]_|sk-|eyJ|[a-fA-F]{{32}}|(?:{TITLES})\\.? [A-ZÀ-ÖØ-Þ]|y name is |ch hei(?:ß|ss)e |e m['’]appelle |e llamo "


HINT = hint()


def hinted(column: pa.Array) -> np.ndarray:
    """Rows that may have an entity; the others have none."""
    return np.flatnonzero(pc.match_substring_regex(column, HINT).fill_null(False).to_numpy(zero_copy_only=False))


def entities(text: str) -> list[tuple[int, int, str]]:
    return [(m.start(), m.end(), m.lastgroup) for m in ENTITY.finditer(text)]


def lowered(text: str) -> str:
    """Lower case, letter by letter where that would change the length."""
    low = text.lower()
    return low if len(low) == len(text) else "".join(c.lower() if len(c.lower()) == 1 else c for c in text)


def value_of(text: str, entity: tuple[int, int, str]) -> str:
    """A single entity's name as a kind: its class and its letters and digits."""
    start, end, kind = entity
    return f"={kind}:" + "".join(c for c in text[start:end].lower() if c.isalnum() or c in "@.")


def near_terms(text: str, found: list[tuple[int, int, str]], reach: int) -> Iterator[tuple[int, str, int, int, str]]:
    """Number of the entity, term, start, end, and the entity's context as a hash, of the tokens outside entities that stand at most `reach` tokens from one."""
    low = lowered(text)
    for k, (start, end, _) in enumerate(found):
        left = found[k - 1][1] if k else 0
        right = found[k + 1][0] if k + 1 < len(found) else len(text)
        span = 40
        while True:  # tokens to the left, from a piece that is long enough to hold them
            at = max(left, start - span * reach)
            before = [(m.group(), m.start() + at, m.end() + at) for m in TOKEN.finditer(low[at:start])]
            if at == left or len(before) > reach:
                break
            span *= 4
        after = []
        for m in TOKEN.finditer(low, end, right):
            after.append((m.group(), m.start(), m.end()))
            if len(after) == reach:
                break
        line = [*before[-reach:], ("", start, end), *after]
        place = hashlib.blake2b(" ".join(w for w, _, _ in line).encode(), digest_size=8).hexdigest()
        for word, a, b in line:
            yield k, word, a, b, place  # the entity itself has the term ''


def contexts(batches: Iterator[pa.RecordBatch], reach: int) -> Iterator[pa.RecordBatch]:
    """kind, term, n, place: documents with the class (term ''), with the term near the class, and all (kind ''); and for single entities, one row for each context of the entity, alone (term '') and with a term."""
    for b in batches:
        counts: dict[tuple[str, str, str | None], int] = {("", "", None): b.num_rows}
        texts = b.column("text")
        for i in hinted(texts).tolist():
            text = texts[i].as_py()
            if found := entities(text):
                mine = set()
                for k, w, _, _, place in near_terms(text, found, reach):
                    mine |= {(found[k][2], w, None), (value_of(text, found[k]), w, place)}
                for key in mine:
                    counts[key] = counts.get(key, 0) + 1
        columns = [pa.array(x, pa.string()) for x in zip(*counts)]
        yield pa.RecordBatch.from_arrays([*columns[:2], pa.array(list(counts.values()), pa.int64()), columns[2]], ["kind", "term", "n", "place"])


def with_hash(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """kind, term, n, n_kind and the hash that the term has as a token."""
    for b in batches:
        hashes = A.signed(A.tokens(*A.text_bytes(b.column("term")))[0])
        yield pa.RecordBatch.from_arrays([b.column("kind"), b.column("term"), b.column("n"), b.column("n_kind"), pa.array(hashes)], ["kind", "term", "both", "n_kind", "term_hash"])


def document_counts(texts: DataFrame, known: np.ndarray) -> DataFrame:
    """term_hash, n: documents that have each of the terms, given as sorted hashes."""
    shared = texts.sparkSession.sparkContext.broadcast(known)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shared.value
        table = np.zeros(1 << 16, bool)
        table[(known >> np.uint64(48)).astype(np.int64)] = True
        total = np.zeros(len(known), np.int64)
        for b in batches:
            data, offsets = A.text_bytes(b.column("low"))
            for i, j in A.slices(offsets):
                h, text, _, _ = A.tokens(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
                may = np.flatnonzero(table[(h >> np.uint64(48)).astype(np.int64)])
                place = np.minimum(np.searchsorted(known, h[may]), len(known) - 1)
                hit = known[place] == h[may]
                seen = np.unique(text[may][hit].astype(np.int64) * len(known) + place[hit])
                total += np.bincount(seen % len(known), minlength=len(known))
        yield pa.RecordBatch.from_arrays([pa.array(A.signed(known[total > 0])), pa.array(total[total > 0])], ["term_hash", "n"])

    return texts.select(F.lower("text").alias("low")).mapInArrow(count, "term_hash bigint, n bigint").groupBy("term_hash").agg(F.sum("n").alias("n"))


def wilson_lower(hits: Column, n: Column) -> Column:
    """Lower end of the Wilson interval of hits / n."""
    p, z2 = hits / n, Z_LOWER**2
    return (p + z2 / (2 * n) - Z_LOWER * F.sqrt(p * (1 - p) / n + z2 / (4 * n * n))) / (1 + z2 / n)


def disclosing(docs: DataFrame, reach: int = 10, support: int | None = None, generalise: float = 0.8, text_col: str = "text", terms_a_pass: int = 1_000_000) -> dict[tuple[str, str], float]:
    """Share of the class's information for each (class, term) that surely has at least the share `generalise`, or with a number as support, that has it
    and the support. Pairs stay in Spark; the driver gets the hashes of the terms that can reach it whatever n(t) is, terms_a_pass (8 MB) for one pass over the texts, and the result."""
    texts = A.bounded(docs).select(F.col(text_col).cast("string").alias("text"))
    seen = texts.mapInArrow(lambda it: contexts(it, reach), "kind string, term string, n bigint, place string")
    places = F.when(F.col("kind").startswith("="), F.countDistinct("place")).otherwise(F.sum("n"))
    rows = cut(seen.groupBy("kind", "term").agg(places.alias("n")))
    total = rows.where("kind = ''").agg(F.coalesce(F.max("n"), F.lit(0))).first()[0]
    whole = rows.where((F.col("term") == "") & (F.col("kind") != "") & (F.col("n") < total)).select(F.col("kind").alias("_kind"), F.col("n").alias("n_kind"))
    whole = whole.where(~F.col("_kind").startswith("=") | (F.col("n_kind") >= 2))
    met = rows.where("term != ''").join(whole, F.col("kind") == F.col("_kind"))
    ic, both, n, n_kind = F.log(F.lit(total) / F.col("n_kind")), F.col("both"), F.col("n"), F.col("n_kind")
    may = 1 + F.log(wilson_lower(n, n)) / ic >= generalise if support is None else n >= support
    may = may & (~F.col("kind").startswith("=") | (n >= 2))
    pairs = cut(met.where(may).select("kind", "term", "n", "n_kind").mapInArrow(with_hash, "kind string, term string, both bigint, n_kind bigint, term_hash bigint"))
    known = np.unique(pairs.select("term_hash").distinct().toArrow()["term_hash"].to_numpy().view(np.uint64))
    if not len(known):
        return {}
    counts = reduce(DataFrame.union, [document_counts(texts, known[at : at + terms_a_pass]) for at in range(0, len(known), terms_a_pass)])
    pairs = pairs.join(counts, "term_hash", "left").withColumn("n", F.greatest("n", "both"))  # no count, if Spark and Python differ in a letter's lower case: at least `both`
    share = F.log(total * both / (n_kind * n)) / ic
    sure = 1 + F.log(wilson_lower(both, n)) / ic if support is None else share
    return {(r["kind"], r["term"]): r["share"] for r in pairs.where(sure >= generalise).select("kind", "term", share.alias("share")).collect()}


def named_terms(shares: dict[tuple[str, str], float]) -> dict[str, float]:
    """The terms that give a single entity away, with their largest share."""
    out: dict[str, float] = {}
    for (kind, term), share in shares.items():
        if kind.startswith("="):
            out[term] = max(share, out.get(term, 0.0))
    return out


def holders(column: pa.Array, terms: np.ndarray) -> np.ndarray:
    """Rows whose lower-cased text has one of the terms, given as sorted hashes."""
    if not len(terms):
        return np.zeros(0, np.int64)
    data, offsets = A.text_bytes(pc.utf8_lower(column.cast(pa.large_string())))
    found = []
    for i, j in A.slices(offsets):
        h, text, _, _ = A.tokens(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])
        place = np.minimum(np.searchsorted(terms, h), len(terms) - 1)
        found.append(np.unique(text[terms[place] == h]) + i)
    return np.concatenate(found) if found else np.zeros(0, np.int64)


def sanitised_text(text: str, shares: dict[tuple[str, str], float], reach: int, remove: float, named: dict[str, float] | None = None) -> tuple[str, int, int]:
    """The text without what it must not disclose, and how many entities and terms it had."""
    found = entities(text)
    named = named_terms(shares) if named is None else named
    if not found and not named:
        return text, 0, 0
    edits = {(a, b): f"[{k}]" for a, b, k in found}
    if shares and found:
        for k, term, a, b, _ in near_terms(text, found, reach):
            share = shares.get((found[k][2], term))
            if share is not None and term:
                edits[a, b] = "" if share >= remove or edits.get((a, b)) == "" else "[TERM]"
    if named:
        for m in TOKEN.finditer(lowered(text)):
            share = named.get(m.group())
            if share is not None and not any(a < m.end() and m.start() < b for a, b, _ in found):
                edits[m.span()] = "" if share >= remove or edits.get(m.span()) == "" else "[TERM]"
    if not edits:
        return text, 0, 0
    out, at = [], 0
    for (a, b), new in sorted(edits.items()):
        if a >= at:
            out += [text[at:a], new]
            at = b
    return "".join([*out, text[at:]]), len(found), len(edits) - len(found)


def replaced(column: pa.Array, rows: list[int], values: list) -> pa.Array:
    """The column with new values in some rows, given in ascending order."""
    mask = np.zeros(len(column), bool)
    mask[rows] = True
    return pc.replace_with_mask(column, pa.array(mask), pa.array(values, column.type))


class Rewriter:
    """What a worker needs to sanitise texts, made once a worker from what disclosing() found."""

    def __init__(self, shares: dict[tuple[str, str], float], reach: int, remove: float):
        self.shares, self.reach, self.remove, self.named = shares, reach, remove, named_terms(shares)
        words = pa.array(sorted(self.named), pa.string())
        self.hashes = np.unique(A.tokens(*A.text_bytes(words))[0]) if len(words) else np.zeros(0, np.uint64)

    def changed(self, texts: pa.Array) -> dict[int, tuple[str, int, int]]:
        """New text, entities and terms of the rows that have any, by ascending row."""
        rows = np.union1d(hinted(texts), holders(texts, self.hashes))
        new = {i: sanitised_text(texts[i].as_py(), self.shares, self.reach, self.remove, self.named) for i in rows.tolist()}
        return {i: x for i, x in new.items() if x[1] or x[2]}


def sanitised(docs: DataFrame, reach: int = 10, support: int | None = None, generalise: float = 0.8, remove: float = 0.95, text_col: str = "text", chars_col: str | None = None) -> DataFrame:
    """docs with sanitised texts; chars_col, if given, gets the new length of each changed text."""
    shared = docs.sparkSession.sparkContext.broadcast(disclosing(docs, reach, support, generalise, text_col))

    def rewrite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rewriter = Rewriter(shared.value, reach, remove)
        for b in batches:
            at, texts = b.schema.get_field_index(text_col), b.column(b.schema.get_field_index(text_col))
            new = {i: x[0] for i, x in rewriter.changed(texts).items()}
            if new:
                columns = list(b.columns)
                columns[at] = replaced(texts, list(new), list(new.values()))
                if chars_col:
                    k = b.schema.get_field_index(chars_col)
                    columns[k] = replaced(columns[k], list(new), [len(x) for x in new.values()])
                b = pa.RecordBatch.from_arrays(columns, schema=b.schema)
            yield b

    return docs.mapInArrow(rewrite, docs.schema)


def report(docs: DataFrame, reach: int = 10, support: int | None = None, generalise: float = 0.8, remove: float = 0.95, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, text (sanitised), n_entities, n_terms."""
    shared = docs.sparkSession.sparkContext.broadcast(disclosing(docs, reach, support, generalise, text_col))

    def rewrite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rewriter = Rewriter(shared.value, reach, remove)
        for b in batches:
            texts, n, m = b.column("text"), np.zeros(b.num_rows, np.int32), np.zeros(b.num_rows, np.int32)
            new = rewriter.changed(texts)
            for i, (_, n[i], m[i]) in new.items():
                pass
            if new:
                texts = replaced(texts, list(new), [x[0] for x in new.values()])
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), texts, pa.array(n), pa.array(m)], ["doc_id", "text", "n_entities", "n_terms"])

    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(rewrite, f"doc_id {dict(docs.dtypes)[id_col]}, text string, n_entities int, n_terms int")
