"""Language identification of mixed-language text.

Script ranges decide which languages a word can be in at all.  Within these,
each word has a score per language (character trigrams with word borders), and
a Viterbi pass with a penalty for switching gives the best labelling of the
whole word sequence; runs of one label are the spans.

All rows of a block run through Viterbi side by side: step t handles the t-th
word of every row that has one.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import bytescan as B
from .frames import only

#: Training reads at most so many labelled documents of a language, of at most so many bytes each.
TRAIN_DOCS = 200
TRAIN_BYTES = 1 << 15
SWITCH = 12.0
BUCKETS = 1 << 16
IMPOSSIBLE = -60.0
WORDS_AT_ONCE = 1 << 20
#: Words of one text that are labelled in sequence; parts of longer texts advance side by side.
PART = 1 << 12

#: First code points of script ranges, the script there, and its language if no labelled text has that script.
_RANGES = [
    (0, "Latin"), (0x370, "Greek"), (0x400, "Cyrillic"), (0x530, "Armenian"), (0x590, "Hebrew"), (0x600, "Arabic"), (0x780, "Other"), (0x900, "Devanagari"), (0x980, "Bengali"),
    (0xA00, "Other"), (0xB80, "Tamil"), (0xC00, "Other"), (0xE00, "Thai"), (0xE80, "Other"), (0x10A0, "Georgian"), (0x1100, "Hangul"), (0x1200, "Other"), (0x1E00, "Latin"), (0x1F00, "Greek"),
    (0x2000, "Other"), (0x3040, "Kana"), (0x3100, "Other"), (0x3130, "Hangul"), (0x3190, "Other"), (0x3400, "Han"), (0xA000, "Other"), (0xAC00, "Hangul"), (0xD7B0, "Other"), (0xF900, "Han"), (0xFB00, "Other"), (0x20000, "Han"), (0x30000, "Other"),
]
SCRIPTS = sorted({s for _, s in _RANGES})
_FIRST = np.array([a for a, _ in _RANGES])
_SCRIPT = np.array([SCRIPTS.index(s) for _, s in _RANGES], np.int8)
LATIN = SCRIPTS.index("Latin")
FALLBACK = {"Greek": ["el"], "Cyrillic": ["ru"], "Armenian": ["hy"], "Hebrew": ["he"], "Arabic": ["ar"], "Devanagari": ["hi"], "Bengali": ["bn"], "Tamil": ["ta"], "Thai": ["th"], "Georgian": ["ka"], "Hangul": ["ko"], "Kana": ["ja"], "Han": ["zh", "ja"], "Latin": ["und"], "Other": ["und"]}


@dataclass
class Model:
    languages: list[str]  # trained ones first, then those known by script only
    trained: int
    table: np.ndarray  # BUCKETS x trained, log-probabilities
    allowed: np.ndarray  # scripts x languages, added to a word's scores


def scan(k: B.Block) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words as runs of letters of one script: starts, ends, row, script."""
    d = k.data
    if not (d >= 0xCD).any():
        s, e = B.runs(B.LETTER[d], k)
        return s, e, k.row_of(s), np.full(len(s), LATIN, np.int8)
    lead = (d & 0xC0) != 0x80
    at = np.flatnonzero(lead)
    b = np.zeros((4, len(at)), np.int64)
    for j in range(4):
        b[j] = d[np.minimum(at + j, len(d) - 1)]
    point = np.select(
        [b[0] < 0x80, b[0] < 0xE0, b[0] < 0xF0],
        [b[0], (b[0] & 31) << 6 | b[1] & 63, (b[0] & 15) << 12 | (b[1] & 63) << 6 | b[2] & 63],
        (b[0] & 7) << 18 | (b[1] & 63) << 12 | (b[2] & 63) << 6 | b[3] & 63,
    )
    script = _SCRIPT[np.searchsorted(_FIRST, point, side="right") - 1]
    letter = np.where(point < 128, B.LETTER[np.minimum(point, 127)], ~((point >= 0x2000) & (point < 0x2070)) & ~((point >= 0x3000) & (point < 0x3040)) & (point != 0xA0) & ~((point >= 0xFF00) & (point < 0xFF10)))
    per_char = np.where(letter, script, -1).astype(np.int8)
    per_byte = per_char[np.cumsum(lead) - 1]
    starts, ends = [], []
    for c in np.unique(per_char[per_char >= 0]):
        s, e = B.runs(per_byte == c, k)
        starts.append(s)
        ends.append(e)
    if not starts:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int8)
    s, e = np.concatenate(starts), np.concatenate(ends)
    order = np.argsort(s, kind="stable")
    s, e = s[order], e[order]
    return s, e, k.row_of(s), per_byte[s]


def trigrams(k: B.Block) -> np.ndarray:
    """Bucket of the trigram around every byte; bytes outside words and rows count as a border."""
    d = np.where(B.LETTER[k.data], B.LOWER[k.data], 32).astype(np.uint32)
    n = len(d)
    left, right = np.empty(n, np.uint32), np.empty(n, np.uint32)
    left[1:], right[:-1] = d[:-1], d[1:]
    left[k.starts[k.starts < n]] = 32
    right[k.ends[k.ends > 0] - 1] = 32
    return ((left | d << np.uint32(8) | right << np.uint32(16)) * np.uint32(0x9E3779B1)) >> np.uint32(16)


def fit(texts: pa.Array, langs: list[str]) -> Model:
    names = sorted(set(langs))
    of = np.array([names.index(x) for x in langs], np.int64)
    counts = np.zeros((len(names), BUCKETS))
    uses = np.zeros((len(names), len(SCRIPTS)))
    for k in B.blocks(texts):
        rows = of[k.first : k.first + k.n]
        t = trigrams(k)
        inside = B.LETTER[k.data]
        lang = np.repeat(rows, k.ends - k.starts)
        counts += np.bincount(lang[inside] * BUCKETS + t[inside], minlength=counts.size).reshape(counts.shape)
        s, _, row, script = scan(k)
        uses += np.bincount(rows[row] * len(SCRIPTS) + script, minlength=uses.size).reshape(uses.shape)
    total = counts.sum(1, keepdims=True)
    table = np.log((counts + 0.3) / (total + 0.3 * BUCKETS))
    table -= table.max(0, keepdims=True, initial=-np.inf) if names else 0  # 0 for the likeliest; a constant a trigram changes no labelling
    has = uses >= 0.2 * np.maximum(uses.sum(1, keepdims=True), 1)
    languages = list(names)
    for script in SCRIPTS:
        if not has[:, SCRIPTS.index(script)].any():
            languages += [x for x in FALLBACK[script] if x not in languages]
    allowed = np.full((len(SCRIPTS), len(languages)), IMPOSSIBLE)
    for i, script in enumerate(SCRIPTS):
        mine = [names[j] for j in np.flatnonzero(has[:, i])] or FALLBACK[script]
        for rank, x in enumerate(mine):
            allowed[i, languages.index(x)] = 0 if has[:, i].any() else -float(rank)
    return Model(languages, len(names), table.T.astype(np.float32).copy(), allowed.astype(np.float32))


def train(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", per_language: int = TRAIN_DOCS, max_bytes: int = TRAIN_BYTES) -> Model:
    """Model from at most ``per_language`` labelled texts of each language (lowest id hash), each of at most ``max_bytes``.

    Null labels, null or empty texts are left out.  Without any label, languages are known by script only.
    """
    src = only(docs, id=id_col, text=text_col, lang=lang_col)
    src = src.where(F.col("lang").isNotNull() & F.octet_length("text").between(1, max_bytes))
    keys = src.select("lang", F.xxhash64("id", F.length("text")).alias("seed"))
    cut = keys.withColumn("n", F.row_number().over(W.partitionBy("lang").orderBy("seed"))).where(F.col("n") <= per_language).groupBy("lang").agg(F.max("seed").alias("last"))
    rows = src.join(F.broadcast(cut), "lang").where(F.xxhash64("id", F.length("text")) <= F.col("last")).select("text", "lang", F.xxhash64("id", "text").alias("o"))
    # rows that share id and length share the hash, so the bound holds only with a second count
    rows = rows.withColumn("n", F.row_number().over(W.partitionBy("lang").orderBy("o"))).where(F.col("n") <= per_language).orderBy("lang", "o").toArrow()
    texts = rows.column("text").combine_chunks() if rows.num_rows else pa.array([], pa.string())
    return fit(texts, rows.column("lang").to_pylist())


def word_scores(model: Model, k: B.Block) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and row of words, and their scores (words x languages)."""
    s, e, row, script = scan(k)
    t = trigrams(k)
    out = model.allowed[script]
    for j in range(model.trained):
        total = np.zeros(len(t) + 1)
        np.cumsum(model.table[:, j][t], out=total[1:])
        out[:, j] += total[e] - total[s]
    return s, e, row, out


def viterbi(scores: np.ndarray, counts: np.ndarray, penalty: float, part: int = PART) -> np.ndarray:
    """Best label of every word; rows are consecutive runs of ``counts`` words. Ties go to the lower label, and to staying.

    Rows of more than ``part`` words are cut into parts that advance side by side:
    first from every label they may begin with, which tells what each costs; then,
    with the best totals at all cuts known, once more to find the labels.
    """
    n, width = scores.shape
    labels = np.zeros(n, np.int16)
    if n == 0 or width == 1:
        return labels
    start = np.cumsum(counts) - counts
    pieces = np.maximum(1, -(-counts // part))
    row = np.repeat(np.arange(len(counts)), pieces)
    no = np.arange(len(row)) - np.repeat(np.cumsum(pieces) - pieces, pieces)
    begin = start[row] + no * part
    size = np.minimum(counts[row] - no * part, part)
    inner = np.flatnonzero(no > 0)
    entry = np.full((len(row), width), np.nan)  # totals before the first word of a part; nan for none
    if len(inner):
        final = np.flatnonzero(no < pieces[row] - 1)  # parts that another follows
        cost = np.full((len(row), width, width), -np.inf)  # from the label before to the last label
        for a in range(width):
            first = np.full((len(final), width), -np.inf)
            first[:, a] = 0
            first[no[final] == 0] = np.nan
            cost[final, a] = _advance(scores, begin[final], size[final], first, penalty)[0]
        for i in inner.tolist():  # one step per part
            before = cost[i - 1, 0] if no[i] == 1 else (entry[i - 1][:, None] + cost[i - 1]).max(0)
            entry[i] = before - before.max()
    total, came = _advance(scores, begin, size, entry, penalty, True)
    # backwards: the label after a part tells its last one
    order, longest = np.argsort(-size, kind="stable"), int(size.max(initial=0))
    active = np.searchsorted(-size[order], -np.arange(longest), side="left")
    path = np.tile(np.arange(width, dtype=np.int16), (len(row), 1))  # label of the word before the part, for every last label
    for t in range(longest - 1, -1, -1) if len(inner) else ():
        at = order[: active[t]]
        prev = came[begin[at] + t][np.arange(len(at))[:, None], path[at]]
        path[at] = np.where(prev >= 0, prev, path[at])
    last = np.zeros(len(row), np.int16)
    for i in range(len(row) - 1, -1, -1) if len(inner) else ():
        last[i] = path[i + 1, last[i + 1]] if i + 1 < len(row) and row[i + 1] == row[i] else (total[i].argmax() if size[i] else 0)
    if not len(inner):
        last = total.argmax(1).astype(np.int16)
    now = last
    for t in range(longest - 1, -1, -1):
        at = order[: active[t]]
        labels[begin[at] + t] = now[at]
        prev = came[begin[at] + t, now[at]]
        now[at] = np.where(prev >= 0, prev, now[at])
    return labels


def _advance(scores: np.ndarray, begin: np.ndarray, size: np.ndarray, first: np.ndarray, penalty: float, trace: bool = False) -> tuple[np.ndarray, np.ndarray | None]:
    """Totals by last label of runs of words, all side by side; ``first`` are totals before the run, nan where there are none.

    With ``trace`` also the label before each word, for each of its labels (-1: the same one).
    """
    n, width = scores.shape
    state = np.where(np.isnan(first), 0.0, first)
    free = np.isnan(first[:, 0]) if len(first) else np.zeros(0, bool)
    came = np.full((n, width), -1, np.int8 if width < 128 else np.int16) if trace else None
    order, longest = np.argsort(-size, kind="stable"), int(size.max(initial=0))
    begin, state, free = begin[order], state[order], free[order]
    active = np.searchsorted(-size[order], -np.arange(longest), side="left")
    for t in range(longest):
        a = active[t]
        v = state[:a]
        best = v.argmax(1)
        move = (v[np.arange(a), best] - penalty)[:, None] > v
        if t == 0:
            move &= ~free[:a, None]
        if trace:
            came[begin[:a] + t] = np.where(move, best[:, None], -1)
        state[:a] = np.where(move, (v[np.arange(a), best] - penalty)[:, None], v) + scores[begin[:a] + t]
    out = np.empty_like(state)
    out[order] = state
    return out, came


def spans(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", penalty: float = SWITCH) -> DataFrame:
    """Language spans: (doc_id, span_no, start, end, lang, n_words), offsets in characters.

    Spans tile the words of a text in order; the first starts at the first word,
    each ends where its last word ends.  A text without words, an empty one
    and a null one have one span 0..0 of language ``und`` without words, so every
    input row is in the result.  Null ids stay, repeated rows give repeated
    spans, and other columns (such as ``lang``) don't matter.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)  # fixed size: BUCKETS x languages

    def label(m: Model, ids: pa.Array, held: list) -> pa.RecordBatch:
        scores = np.concatenate([x[1] for x in held])
        counts = np.concatenate([x[0] for x in held])
        begin, end = np.concatenate([x[2] for x in held]), np.concatenate([x[3] for x in held])
        row = np.repeat(np.arange(len(counts)), counts)
        use = np.append(np.arange(m.trained), m.trained + np.flatnonzero((scores[:, m.trained :] > IMPOSSIBLE / 2).any(0))) if len(scores) else np.arange(1)
        names = m.languages if m.languages else ["und"]
        lab = use[viterbi(scores[:, use], counts, penalty)] if len(scores) else np.zeros(0, np.int64)
        first = np.ones(len(lab), bool)
        first[1:] = (lab[1:] != lab[:-1]) | (row[1:] != row[:-1])
        at = np.flatnonzero(first)
        stop = np.append(at[1:], len(lab)) - 1
        none = np.flatnonzero(counts == 0)
        out_row = np.concatenate([row[at], none])
        order = np.argsort(out_row, kind="stable")
        zero = np.zeros(len(none), np.int64)
        r = out_row[order]
        no = np.arange(len(r)) - np.searchsorted(r, r, side="left")
        lang = np.array(names + ["und"], object)[np.concatenate([lab[at], np.full(len(none), len(names))])[order]]
        col = lambda x: pa.array(np.concatenate([x, zero])[order])
        return pa.RecordBatch.from_arrays(
            [ids.take(pa.array(r)), pa.array(no.astype(np.int32)), col(begin[at] if len(at) else zero[:0]), col(end[stop] if len(at) else zero[:0]), pa.array(lang, pa.string()), col(stop - at + 1)],
            names=["doc_id", "span_no", "start", "end", "lang", "n_words"],
        )

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        m = shared.value
        held, from_row, n_words = [], 0, 0
        for k in B.blocks(batch.column(1)):
            s, e, row, scores = word_scores(m, k)
            chars = np.zeros(len(k.data) + 1, np.int64)
            np.cumsum((k.data & 0xC0) != 0x80, out=chars[1:])
            lead = chars[k.starts][row]
            held.append((np.bincount(row, minlength=k.n), scores, chars[s] - lead, chars[e] - lead))
            n_words += len(s)
            if n_words >= WORDS_AT_ONCE:
                yield label(m, batch.column(0).slice(from_row, k.first + k.n - from_row), held)
                held, from_row, n_words = [], k.first + k.n, 0
        if held:
            yield label(m, batch.column(0).slice(from_row), held)

    src = only(docs, doc_id=id_col, text=text_col)
    return src.mapInArrow(B.arrow_map(run), f"doc_id {src.dtypes[0][1]}, span_no int, start bigint, end bigint, lang string, n_words bigint")
