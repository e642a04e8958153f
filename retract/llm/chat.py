"""Transcripts to chat turns: a hidden Markov model over lines recovers who speaks.

A line is seen as a marker class and a shape. Marker classes: a word for user, assistant or system in one of the usual forms ("User:", "### Human",
"<|user|>", "[user]", "**User**:", "Q:", "AGENT - "), the first, second or a later of the other names that open lines with a colon, a quotation mark ("> "), a line right behind a quoted one, a blank line, or none. A name of more than two
words or 25 letters is one only if it opens several lines. The shape is the
length class, whether it ends as a question, and whether a blank line stands before. States are the roles, each as the first line of a turn or a
later one. Transition and emission probabilities are counts over labelled conversations, smoothed by `SMOOTH` and pooled over the roles for later lines, gathered in one aggregation whose
result has a few hundred rows whatever the data. Viterbi's algorithm runs for all transcripts of a batch line by line.

There are three such models, of one form, learnt from the conversations in styles with speaker marks, as quoted lines and answers, and as bare paragraphs. A transcript is read by the first if a line of it has a
speaker mark, else by the second if one is quoted, else by the third.

A turn begins where the best path enters a first-line state; the marker is cut off, the text stripped of outer white space, and the turn
rendered as <|role|>, text, <|end|> on lines of their own.

Defined cases: a transcript that is null, empty or blank has no turn; rows with a null id are parsed and returned with it; rows that repeat an id are parsed
each; ids may be of any type; a transcript may be of any length (memory in proportion to its lines); equally likely paths: the one with the earlier state; third and later names share a class; with no labelled conversation all probabilities are equal but for the
markers, which DEFAULTS name; an empty table gives an empty result. Of labelled conversations, unknown roles count as user, null texts as empty, and rows that repeat
conversation and turn stand one after another. Other columns are neither read nor returned.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from retract.llm import arrays as A

ROLES = ("system", "user", "assistant")
WORDS = {"system": ("system", "instructions", "sys"), "user": ("user", "human", "customer", "question", "prompter", "q", "caller", "client", "visitor", "guest"), "assistant": ("assistant", "ai", "bot", "answer", "model", "gpt", "a", "agent", "operator", "support", "advisor")}
ROLE_OF = {w: r for r, ws in WORDS.items() for w in ws}
NAMES = "|".join(sorted(ROLE_OF, key=len, reverse=True))
MARKER = re.compile(
    rf"\s*(?:<\|(?P<tag>{NAMES})\|>|\[(?P<box>{NAMES})\]:?|\#{{2,4}} ?(?P<head>{NAMES}) ?:?(?=\s|$)|\*\*(?P<bold>{NAMES}):?\*\*:?|(?P<word>{NAMES}) ?:(?=\s|$)|(?P<dash>{NAMES}) [-–—] |(?P<name>[^\W\d_][\w.\-]{{0,39}}(?: [^\W\d_][\w.\-]{{0,39}}){{0,3}}):(?=\s|$))[ \t]*",
    re.IGNORECASE,
)
USUAL_NAME = re.compile(r"[^ ]{1,25}( [^ ]{1,25})?")
QUOTE = re.compile(r">[ \t]+")
MARKS = ("none", "blank", "system", "user", "assistant", "speaker1", "speaker2", "speaker3", "quote", "reply")
MARKED_STYLES, QUOTED_STYLES, BARE_STYLES = range(7), range(7, 8), range(8, 9)
SHAPES = 12
STATES = 2 * len(ROLES)  # 2 r: first line of a turn of role r; 2 r + 1: a later line
SYMBOLS = len(MARKS) * SHAPES
SMOOTH, BACK_OFF = 0.05, 2.0


def observed(text: str) -> tuple[list[str], np.ndarray, list[int], int]:
    """Lines, their symbols, where the text begins behind the marker, and which model is to read them."""
    lines, names, after_blank = text.split("\n"), {}, False
    symbols, cuts = np.empty(len(lines), np.int16), [0] * len(lines)
    found = [MARKER.match(line) for line in lines]
    times = Counter(m.group("name").lower() for m in found if m and m.group("name"))
    family, quoted = 2, False
    for n, (line, m) in enumerate(zip(lines, found)):
        bare = line.strip()
        mark = 0 if bare else 1
        if bare and m:
            name = m.group("name")
            word = name is None and next(w for w in m.groups() if w).lower()
            if word or times[name.lower()] > 1 or USUAL_NAME.fullmatch(name):
                mark = MARKS.index(ROLE_OF[word]) if word else 5 + min(2, names.setdefault(name.lower(), len(names)))
                cuts[n], family = m.end(), 0
        elif bare and (m := QUOTE.match(line)):
            mark, cuts[n], family = 8, m.end(), min(family, 1)
        elif bare and quoted:
            mark = 9
        quoted = mark == 8
        size = len(bare)
        shape = (0 if size < 40 else 1 if size < 160 else 2) + 3 * bare.endswith(("?", "؟", "？")) + 6 * after_blank
        symbols[n] = mark * SHAPES + shape
        after_blank = not bare
    return lines, symbols, cuts, family


def styled(turns: list[dict], style: int) -> tuple[str, list[int]]:
    """A raw transcript of labelled turns in one of nine styles, and the state of each line. The last two have no speaker marks: quoted lines of the user, and paragraphs."""
    lines, states = [], []
    for t in turns:
        role = t["role"] if t["role"] in ROLES else "user"
        body = (t["text"] or "").strip().split("\n")
        word = {
            0: role.capitalize() + ": ", 1: "### " + {"user": "Human", "assistant": "Assistant", "system": "System"}[role] + "\n", 2: f"<|{role}|> ", 3: {"user": "Q: ", "assistant": "A: ", "system": "System: "}[role],
            4: {"user": "Maro: ", "assistant": "Delin: ", "system": "System: "}[role], 5: f"**{role.upper()}:** ", 6: {"user": "CALLER - ", "assistant": "AGENT - ", "system": "SYSTEM - "}[role],
            7: "> " if role == "user" else "", 8: "",
        }[style]
        if style == 7 and role == "user":
            body = [body[0], *[f"> {x}" for x in body[1:]]]
        if style == 8:
            body = [x for x in body if x.strip()] or [""]
            if lines:
                lines, states = [*lines, ""], [*states, states[-1] // 2 * 2 + 1]
        body = (word + "\n".join(body)).split("\n")
        lines += body
        r = ROLES.index(role)
        states += [2 * r] + [2 * r + 1] * (len(body) - 1)
    return "\n".join(lines), states


def assembled(conversations: DataFrame) -> DataFrame:
    """conv_id, turns in order; a conversation is one row."""
    turn = F.struct(F.col("turn").cast("bigint").alias("turn"), F.col("role").cast("string").alias("role"), F.col("text").cast("string").alias("text"))
    return A.bounded(conversations).groupBy("conv_id").agg(F.array_sort(F.collect_list(turn)).alias("turns"))


def style_of(conv_id: object) -> int:
    number = conv_id if isinstance(conv_id, int) else zlib.crc32(str(conv_id).encode()) if conv_id is not None else 0
    return number % len(MARKED_STYLES)


def transcripts(conversations: DataFrame) -> DataFrame:
    """conv_id, text: the raw transcript of each conversation, in a marked style chosen by its id (a number's remainder, another id's checksum)."""

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, turns = b.column("conv_id").to_pylist(), b.column("turns").to_pylist()
            yield pa.RecordBatch.from_arrays([b.column("conv_id"), pa.array([styled(t, style_of(i))[0] for i, t in zip(ids, turns)], pa.string())], ["conv_id", "text"])

    return assembled(conversations).mapInArrow(write, f"conv_id {dict(conversations.dtypes)['conv_id']}, text string")


Model = tuple[np.ndarray, np.ndarray, np.ndarray]


def train(conversations: DataFrame, marked: Iterable[int] = MARKED_STYLES) -> tuple[Model, Model, Model]:
    """The models for transcripts with speaker marks, with quoted lines, and with neither: logarithms of start, transition and emission probabilities, from the counts of all labelled conversations, each in
    all given styles."""
    families = tuple(marked), tuple(QUOTED_STYLES), tuple(BARE_STYLES)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: Counter = Counter()
        for b in batches:
            for turns in b.column("turns").to_pylist():
                for family, styles in enumerate(families):
                    for style in styles:
                        text, states = styled(turns, style)
                        if not states:
                            continue
                        symbols = observed(text)[1].tolist()
                        total[f"start{family}", 0, states[0]] += 1
                        total.update((f"step{family}", a, c) for a, c in zip(states, states[1:]))
                        total.update((f"sees{family}", a, c) for a, c in zip(states, symbols))
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in total], pa.string()), pa.array([k[1] for k in total], pa.int32()), pa.array([k[2] for k in total], pa.int32()), pa.array(list(total.values()), pa.int64())], ["what", "x", "y", "n"])

    counts: dict = {}
    for r in assembled(conversations).mapInArrow(count, "what string, x int, y int, n bigint").groupBy("what", "x", "y").agg(F.sum("n").alias("n")).collect():
        counts[r["what"], r["x"], r["y"]] = r["n"]
    return tuple(estimated({(w[:-1], x, y): n for (w, x, y), n in counts.items() if w[-1] == str(k)}) for k in range(3))


def estimated(counts: dict[tuple[str, int, int], int]) -> Model:
    start, step, sees = np.full(STATES, SMOOTH), np.full((STATES, STATES), SMOOTH), defaults()
    for (what, x, y), n in counts.items():
        if what == "start":
            start[y] += n
        else:
            (step if what == "step" else sees)[x, y] += n
    cells = sees.reshape(STATES, len(MARKS) * 2, SHAPES // 2)  # BACK_OFF lines more a state, of its marks and blanks before, but of any length and ending: what was never seen in one shape may have been in others
    sees = (cells + BACK_OFF * cells.sum(2, keepdims=True) / cells.sum((1, 2), keepdims=True) / (SHAPES // 2)).reshape(STATES, SYMBOLS)
    inside = np.arange(1, STATES, 2)  # later lines are pooled over the roles, or a long turn would drift to the role with the longest ones
    sees[inside] = sees[inside].mean(0)
    for k in (0, 1):  # from a first line, from a later line
        at = np.arange(k, STATES, 2)
        going = step[at, inside].sum() / step[at].sum()
        ending = step[at][:, ::2]
        step[at] = 0
        step[np.ix_(at, np.arange(0, STATES, 2))] = (1 - going) * ending / ending.sum(1, keepdims=True)
        step[at, inside] = going
    for other in range(STATES):  # a later line follows its own role only
        step[other, [2 * r + 1 for r in range(len(ROLES)) if r != other // 2]] = 1e-12
    start[1::2] = 1e-12
    return tuple(np.log(x / x.sum(-1, keepdims=True)) for x in (start, step, sees))


def defaults() -> np.ndarray:
    """Emission counts before any data: explicit markers go with the first lines of their roles."""
    sees = np.full((STATES, len(MARKS), SHAPES), SMOOTH / SHAPES)
    for r, role in enumerate(ROLES):
        sees[2 * r, MARKS.index(role)] = 1 / SHAPES
        sees[2 * r + 1, 0] = 1 / SHAPES
        sees[2 * r + 1, 2:5] = SMOOTH / 100 / SHAPES
    user, assistant = 2 * ROLES.index("user"), 2 * ROLES.index("assistant")
    sees[user, [5, 8]] = sees[assistant, [6, 9]] = 1 / SHAPES
    sees[[user, assistant], 7] = 0.5 / SHAPES
    return sees.reshape(STATES, SYMBOLS)


def viterbi(symbols: list[np.ndarray], model: Model) -> list[np.ndarray]:
    """Best path of each sequence; all sequences that have a line t take it together."""
    start, step, sees = model
    order = np.argsort([-len(s) for s in symbols], kind="stable")
    lengths = np.array([len(symbols[i]) for i in order])
    begin = np.r_[0, np.cumsum(lengths)[:-1]]
    flat = np.concatenate([symbols[i] for i in order]) if len(order) else np.zeros(0, np.int16)
    out: list[np.ndarray] = [np.zeros(0, np.int8)] * len(symbols)
    if not len(flat):
        return out
    back, score = [], start[None] + sees.T[flat[begin[lengths > 0]]]
    ends = np.zeros(len(order), np.int8)
    for t in range(1, lengths[0] + 1):
        n = int(np.searchsorted(-lengths, -t, "left"))  # sequences longer than t
        done = np.arange(n, len(score))
        ends[done] = score[done].argmax(1)
        if not n:
            break
        ways = score[:n, :, None] + step[None]
        best = ways.argmax(1)
        back.append(best.astype(np.int8))
        score = np.take_along_axis(ways, best[:, None], 1)[:, 0] + sees.T[flat[begin[:n] + t]]
    paths = np.empty(len(flat), np.int8)
    state = ends.copy()
    for t in range(lengths[0] - 1, -1, -1):
        n = int(np.searchsorted(-lengths, -t, "left"))
        paths[begin[:n] + t] = state[:n]
        if t:
            state[:n] = back[t - 1][np.arange(n), state[:n]]
    for i, at, k in zip(order.tolist(), begin.tolist(), lengths.tolist()):
        out[i] = paths[at : at + k]
    return out


def turns_of(texts: list[str | None], models: tuple[Model, Model, Model]) -> list[list[tuple[str, str]]]:
    """Role and text of the turns of each transcript."""
    seen = [observed(t) if t and t.strip() else ([], np.zeros(0, np.int16), [], 0) for t in texts]
    paths: list[np.ndarray] = [np.zeros(0, np.int8)] * len(texts)
    for family, model in enumerate(models):
        at = [i for i, x in enumerate(seen) if x[3] == family]
        for i, path in zip(at, viterbi([seen[i][1] for i in at], model)):
            paths[i] = path
    out = []
    for (lines, symbols, cuts, _), path in zip(seen, paths):
        turns: list[tuple[str, list[str]]] = []
        for line, k, symbol, state in zip(lines, cuts, symbols.tolist(), path.tolist()):
            if state % 2 == 0 or not turns:
                turns.append((ROLES[state // 2], [line[k:]]))
            else:
                turns[-1][1].append(line[k:] if symbol // SHAPES == 8 and turns[-1][0] == "user" else line)
        out.append([(r, "\n".join(x).strip()) for r, x in turns])
    return out


def rendered(role: str, text: str) -> str:
    return f"<|{role}|>\n{text}\n<|end|>"


def parsed(raw: DataFrame, model: tuple[Model, Model, Model], id_col: str = "conv_id", text_col: str = "text") -> DataFrame:
    """conv_id, turn, role, text, rendered: the turns of each transcript."""
    shared = raw.sparkSession.sparkContext.broadcast(model)

    def parse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                some = b.slice(lo, 500)
                found = turns_of(some.column("text").to_pylist(), shared.value)
                rows = [(i, n, role, text) for i, turns in enumerate(found) for n, (role, text) in enumerate(turns)]
                ids = some.column("conv_id").take(pa.array([r[0] for r in rows], pa.int32()))
                yield pa.RecordBatch.from_arrays([ids, pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.string()), pa.array([r[3] for r in rows], pa.string()), pa.array([rendered(r[2], r[3]) for r in rows], pa.string())], ["conv_id", "turn", "role", "text", "rendered"])

    return A.bounded(raw).select(F.col(id_col).alias("conv_id"), F.col(text_col).cast("string").alias("text")).mapInArrow(parse, f"conv_id {dict(raw.dtypes)[id_col]}, turn bigint, role string, text string, rendered string")


SQL = """
SELECT conv_id, CAST(row_number() OVER (PARTITION BY conv_id ORDER BY turn, role, text) - 1 AS BIGINT) AS turn, role, trim(text, ' ' || chr(10) || chr(9) || chr(13)) AS text,
       '<|' || role || '|>' || chr(10) || trim(text, ' ' || chr(10) || chr(9) || chr(13)) || chr(10) || '<|end|>' AS rendered FROM conversations"""
