"""Toxicity by multiple-instance learning.

A document is a bag of sentences.  Only documents carry labels, so a sentence
model (logistic over words) is trained through the noisy-or of its sentences,
P(toxic) = 1 - prod(1 - p_sentence), and afterwards points at the sentences that
made a document toxic.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytescan as B
from .frames import only

#: Training reads at most so many labelled documents (those of lowest id hash) ...
TRAIN_DOCS = 5000
#: ... of at most so many bytes each.  Scoring has no such bounds.
TRAIN_BYTES = 1 << 16
THRESHOLD = 0.5
STEMS = (4, 5)

_END = np.zeros(256, bool)
_END[[10, 33, 46, 63]] = True


@dataclass
class Model:
    """Word hashes in ascending order with their weights."""

    words: np.ndarray
    weights: np.ndarray
    bias: float

    def __post_init__(self):
        self.seen = np.zeros(1 << 18, bool)
        self.seen[(self.words >> B.U64(46)).astype(np.int64)] = True

    def of(self, h: np.ndarray) -> np.ndarray:
        """Weight of every word hash, 0 for unknown words."""
        out = np.zeros(len(h))
        if len(self.words):
            maybe = np.flatnonzero(self.seen[(h >> B.U64(46)).astype(np.int64)])
            at = np.minimum(np.searchsorted(self.words, h[maybe]), len(self.words) - 1)
            out[maybe] = np.where(self.words[at] == h[maybe], self.weights[at], 0)
        return out


def sentences(k: B.Block) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Sentence starts, ends and rows; feature hashes and the sentence of each.

    Features are the words, and as stems of inflected words their first 4 and 5 bytes.
    """
    s, e = B.runs(~_END[k.data], k)
    ws, we, _ = B.words(k)
    hasher = B.RangeHash(k.data, fold=True)
    of = np.searchsorted(e, ws, side="right")
    found, where = [hasher(ws, we)], [of]
    for size in STEMS:
        long = we - ws >= size
        found.append(hasher(ws[long], ws[long] + size) ^ B.U64(size))
        where.append(of[long])
    return s, e, k.row_of(s), np.concatenate(found), np.concatenate(where)


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -35, 35)))


def fit(texts: pa.Array, toxic: np.ndarray, epochs: int = 70, rate: float = 0.15, l1: float = 1e-4, min_docs: int = 5) -> Model:
    """Train on features of at least ``min_docs`` documents from document labels by full-batch Adam with a soft threshold on weights."""
    empty = Model(np.zeros(0, np.uint64), np.zeros(0), -20.0)
    y = np.asarray(toxic).astype(bool)
    if not y.any() or y.all():
        return empty
    # words of enough documents: a block holds whole documents, so each is counted once there
    once = []
    for k in B.blocks(texts):
        _, _, row, h, sent = sentences(k)
        owner = row[sent]
        _, first = np.unique(B.mix64(h + owner.astype(np.uint64) * B.U64(0x9E3779B97F4A7C15)), return_index=True)
        once.append(h[first])
    vocabulary, count = np.unique(np.concatenate(once), return_counts=True)
    vocabulary = vocabulary[count >= min_docs]
    del once, count
    if not len(vocabulary):
        return empty
    feats, sent_of, doc_of, base = [], [], [], 0
    for k in B.blocks(texts):
        s, _, row, h, sent = sentences(k)
        at = np.minimum(np.searchsorted(vocabulary, h), len(vocabulary) - 1)
        known = vocabulary[at] == h
        feats.append(at[known].astype(np.int32))
        sent_of.append((sent[known] + base).astype(np.int32))
        doc_of.append(row + k.first)
        base += len(s)
    feat, sent, doc = np.concatenate(feats), np.concatenate(sent_of), np.concatenate(doc_of)
    del feats, sent_of, doc_of
    w, b = np.zeros(len(vocabulary)), -5.0
    m, v, mb, vb = np.zeros_like(w), np.zeros_like(w), 0.0, 0.0
    n = len(y)
    for step in range(1, epochs + 1):
        z = b + np.bincount(sent, w[feat], minlength=base)
        p = _sigmoid(z)
        stay = np.bincount(doc, np.log1p(-np.minimum(p, 1 - 1e-12)), minlength=n)
        q = np.exp(stay)
        share = np.where(y, -q / np.maximum(1 - q, 1e-9), 1.0)
        g = p * share[doc] / n
        gw, gb = np.bincount(feat, g[sent], minlength=len(w)), g.sum()
        m, v = 0.9 * m + 0.1 * gw, 0.99 * v + 0.01 * gw**2
        mb, vb = 0.9 * mb + 0.1 * gb, 0.99 * vb + 0.01 * gb**2
        a, c = 1 - 0.9**step, 1 - 0.99**step
        pace = rate / (np.sqrt(v / c) + 1e-6)
        w -= pace * m / a
        w = np.sign(w) * np.maximum(np.abs(w) - pace * l1, 0)
        b -= rate * (mb / a) / (np.sqrt(vb / c) + 1e-6)
    keep = np.abs(w) > 1e-3
    return Model(vocabulary[keep], w[keep], float(b))


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", max_docs: int = TRAIN_DOCS, max_bytes: int = TRAIN_BYTES) -> Model:
    """Model from a bounded sample of labelled documents (``max_docs``, ``max_bytes``).

    A document with several labels counts as toxic if one says so; null labels,
    ids and texts are left out.  Without both classes the model rejects nothing.
    """
    seed = F.xxhash64(F.col("id"), F.lit(7))
    lab = only(labels, id=id_col, toxic=label_col).dropna().groupBy("id").agg(F.max("toxic").alias("toxic"))
    # a few times the bound, as some labels are of long or absent documents; bounded, so it may be broadcast
    lab = lab.orderBy(seed, "id").limit(4 * max_docs)
    text = only(docs, id=id_col, text=text_col).where(F.col("text").isNotNull() & (F.octet_length("text") <= max_bytes))
    rows = text.join(F.broadcast(lab), "id").orderBy(seed, "id", "text").limit(max_docs).toArrow()
    return fit(rows.column("text").combine_chunks() if rows.num_rows else pa.array([], pa.string()), np.asarray(rows.column("toxic")))


def document_scores(model: Model, k: B.Block):
    """Noisy-or per row and the parts it is made of."""
    s, e, row, h, sent = sentences(k)
    p = _sigmoid(model.bias + np.bincount(sent, model.of(h), minlength=len(s)))
    score = 1 - np.exp(np.bincount(row, np.log1p(-np.minimum(p, 1 - 1e-12)), minlength=k.n))
    return score, s, e, row, p


def offending(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """Sentences that make documents toxic.

    One row per offending sentence of a document whose noisy-or reaches
    ``threshold``: (doc_id, doc_score, sentence_no, start, end, sentence_score,
    sentence), offsets in bytes of the text.  Offending are the sentences that
    reach the threshold by themselves, else the highest one (the first of ties).
    Null and empty texts are never toxic; null ids stay; repeated rows give
    repeated results; other columns are ignored.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)  # at most the words of TRAIN_DOCS documents

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        for k in B.blocks(batch.column(1)):
            score, s, e, row, p = document_scores(shared.value, k)
            bad = score >= threshold
            if not bad.any() or not len(s):
                continue
            lead = np.searchsorted(row, np.arange(k.n))
            has = np.flatnonzero(np.diff(np.append(lead, len(s))) > 0)
            top = np.zeros(k.n)
            top[has] = np.maximum.reduceat(p, lead[has])
            hit = bad[row] & (p >= np.minimum(threshold, top[row]))
            low = hit & (p < threshold)  # only the first of these
            i = np.flatnonzero(low)
            hit[i[1:][row[i[1:]] == row[i[:-1]]]] = False
            i = np.flatnonzero(hit)
            r = row[i]
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column(0).take(pa.array(r + k.first)),
                    pa.array(np.round(score[r], 6)),
                    pa.array((i - lead[r]).astype(np.int32)),
                    pa.array(s[i] - k.starts[r]),
                    pa.array(e[i] - k.starts[r]),
                    pa.array(np.round(p[i], 6)),
                    B.slices(batch.column(1), r, s[i], e[i], k),
                ],
                names=["doc_id", "doc_score", "sentence_no", "start", "end", "sentence_score", "sentence"],
            )

    src = only(docs, doc_id=id_col, text=text_col)
    return src.mapInArrow(B.arrow_map(run), f"doc_id {src.dtypes[0][1]}, doc_score double, sentence_no int, start bigint, end bigint, sentence_score double, sentence string")


def reject(docs: DataFrame, model: Model, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """Rows whose text is not toxic, with all their columns, in one pass and without a join.

    Null and empty texts stay, as do rows with a null id; each repeated row is judged alike.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index(text_col)

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        keep = [document_scores(shared.value, k)[0] < threshold for k in B.blocks(batch.column(at))]
        yield batch.filter(pa.array(np.concatenate(keep)))

    return docs.mapInArrow(B.arrow_map(run), docs.schema)
