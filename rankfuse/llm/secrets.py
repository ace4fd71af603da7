"""Secret scan: random strings told from ordinary identifiers by character Markov models.

One first-order Markov model per kind of random string (hexadecimal, letters and
digits, base64) and one of ordinary identifiers are trained from labelled
samples.  A token is reported when the log-likelihood ratio of its best random
kind against the identifier model reaches a threshold per character.
"""

from __future__ import annotations

import random
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytescan as B
from .frames import only

MIN_LENGTH = 16
#: Nats a character by which a random kind must beat the identifier model.
THRESHOLD = 0.3
#: Ordinary identifiers are made of the words of at most so many documents, of at most so many bytes each.
SAMPLE_DOCS = 400
SAMPLE_BYTES = 1 << 14
ORDINARY = "ordinary"

_CHARS = "0123456789abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ+/_-"
_CODE = np.full(256, 255, np.uint8)
for _i, _c in enumerate(_CHARS):
    _CODE[ord(_c)] = _i + 1
_N = len(_CHARS) + 1  # 0 is the border
TOKEN = _CODE < 255


@dataclass
class Model:
    kinds: list[str]  # random kinds
    tables: np.ndarray  # kinds x previous x next: log ratio to the identifier model


def ordinary_identifiers(words: list[str], n: int = 20000, seed: int = 5) -> list[str]:
    """Identifiers as programs write them, from running words."""
    rng = random.Random(seed)
    words = [w for w in words if w.isascii() and w.isalpha()] or ["value", "index", "name"]
    out = []
    for _ in range(n):
        part = [rng.choice(words).lower() for _ in range(rng.randint(1, 5))]
        style = rng.randrange(6)
        token = (
            "_".join(part) if style == 0 else "-".join(part) if style == 1 else "".join(x.title() for x in part) if style == 2
            else part[0] + "".join(x.title() for x in part[1:]) if style == 3 else "".join(part) if style == 4 else "/".join(part)
        )
        if rng.random() < 0.3:
            token += f"{rng.choice('_-') if rng.random() < 0.5 else ''}{rng.randint(0, 9999)}"
        if rng.random() < 0.15:
            token = token.upper()
        out.append(token)
    return out


def random_strings(n: int = 4000, seed: int = 6) -> list[tuple[str, str]]:
    """(token, kind) of keys as services issue them."""
    rng = random.Random(seed)
    hexa, alnum = _CHARS[:16], _CHARS[:62]
    kinds = {"hex": (hexa, (32, 40, 64)), "hex_upper": (hexa.upper(), (32, 40, 64)), "alphanumeric": (alnum, (16, 20, 24, 32, 40)), "base64": (_CHARS[:64], (24, 40, 44, 64))}
    return [("".join(rng.choice(chars) for _ in range(rng.choice(sizes))), kind) for kind, (chars, sizes) in kinds.items() for _ in range(n)]


def fit(tokens: list[str], kinds: list[str]) -> Model:
    """Model from labelled tokens; label ``ordinary`` is the other side of the ratio."""
    names = sorted({k for k in kinds if k != ORDINARY})
    counts = {k: np.full((_N, _N), 0.05) for k in [*names, ORDINARY]}
    counts[ORDINARY] += 0.2
    for kind in counts:
        text = "\0".join(t for t, x in zip(tokens, kinds, strict=True) if x == kind)
        code = _CODE[np.frombuffer(("\0" + text + "\0").encode(), np.uint8)]
        code = np.where(code == 255, 0, code).astype(np.int64)
        counts[kind] += np.bincount(code[:-1] * _N + code[1:], minlength=_N * _N).reshape(_N, _N)
    log = {k: np.log(c / c.sum(1, keepdims=True)) for k, c in counts.items()}
    return Model(names, np.stack([log[k] - log[ORDINARY] for k in names]))


def labelled_samples(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", max_docs: int = SAMPLE_DOCS, max_bytes: int = SAMPLE_BYTES) -> tuple[list[str], list[str]]:
    """Tokens and labels: random strings from a seeded generator, identifiers from the words of a bounded sample."""
    src = only(docs, id=id_col, text=text_col).where(F.octet_length("text").between(1, max_bytes))
    keys = src.select(F.xxhash64("id", F.length("text")).alias("o")).orderBy("o").limit(max_docs).agg(F.max("o")).first()[0]
    words: list[str] = []
    if keys is not None:
        rows = src.where(F.xxhash64("id", F.length("text")) <= keys).orderBy(F.xxhash64("id", "text")).limit(max_docs).toArrow()
        words = [w for t in rows.column("text").to_pylist() for w in t.replace(".", " ").replace(",", " ").split()]
        words = [w for w in words if w.isalpha()]  # texts may hold secrets; words don't mix in digits
    good = ordinary_identifiers(words) + words
    bad = random_strings()
    return good + [t for t, _ in bad], [ORDINARY] * len(good) + [k for _, k in bad]


def train(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> Model:
    return fit(*labelled_samples(docs, id_col, text_col))


def ratios(model: Model, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Best ratio per character of each token, and its kind."""
    code = np.zeros(int((ends - starts + 1).sum()) + 1, np.int64)
    packed, offsets = B.gather(data, starts, ends)
    owner = np.repeat(np.arange(len(starts)), ends - starts)
    code[np.arange(len(packed)) + owner + 1] = _CODE[packed]  # a border before each token
    pair = code[:-1] * _N + code[1:]
    first = offsets[:-1] + np.arange(len(starts))
    last = offsets[1:] + np.arange(len(starts)) + 1
    score = np.stack([B.segment_sum(t.ravel()[pair], first, np.minimum(last, len(pair))) for t in model.tables])
    score /= ends - starts
    best = score.argmax(0)
    return score[best, np.arange(len(starts))], best


def scan(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD, min_length: int = MIN_LENGTH) -> DataFrame:
    """Probable secrets: (doc_id, start, end, kind, score, masked), offsets in bytes.

    Tokens are maximal runs of letters, digits and ``+ / _ -`` of at least
    ``min_length``.  Runs of digits only are numbers and not reported.  ``masked``
    shows the first four characters.  Null and empty texts have no tokens; null
    ids stay; repeated rows give repeated results; other columns are ignored.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)  # fixed size

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for k in B.blocks(batch.column(1)):
            s, e = B.runs(TOKEN[k.data], k)
            long = e - s >= min_length
            s, e = s[long], e[long]
            if len(s):
                letters = np.zeros(len(k.data) + 1, np.int64)
                np.cumsum(~B.DIGIT[k.data], out=letters[1:])
                some = letters[e] > letters[s]
                s, e = s[some], e[some]
            if not len(s):
                continue
            score, kind = ratios(m, k.data, s, e)
            hit = score >= threshold
            s, e, score, kind = s[hit], e[hit], score[hit], kind[hit]
            row = k.row_of(s)
            heads = B.slices(batch.column(1), row, s, np.minimum(s + 4, e), k)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).take(pa.array(row + k.first)), pa.array(s - k.starts[row]), pa.array(e - k.starts[row]), pa.array(np.array(m.kinds, object)[kind], pa.string()), pa.array(np.round(score, 6)), pa.array([f"{h}***" for h in heads.to_pylist()], pa.string())],
                names=["doc_id", "start", "end", "kind", "score", "masked"],
            )

    src = only(docs, doc_id=id_col, text=text_col)
    return src.mapInArrow(B.arrow_map(run), f"doc_id {src.dtypes[0][1]}, start bigint, end bigint, kind string, score double, masked string")
