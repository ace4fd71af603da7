"""Language-model scores from a log-frequency Bloom filter.

Counts of all words and word pairs of the corpus are quantised to levels, level q
standing for counts from 2**(q-1) to 2**q - 1, and an n-gram of level q enters a
Bloom filter once for each of the levels 1..q.  Reading a count back means
probing levels 1, 2, ... until one is missing.  Pair and word counts are
interpolated into a smoothed probability of each word.

The filter consists of shards by n-gram hash, each built by the task that adds
up the shard's counts.  While all shards together are below a limit they are
broadcast; beyond it the levels of the n-grams of each chunk of documents come
back from the shards instead, which gives the same scores.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytescan as B
from .frames import discard, only, written

#: Bits of the filter for an n-gram and level, and bits set for each.
BITS = 10
PROBES = 6
#: Weight of the pair estimate against the word estimate.
LAMBDA = 0.7
#: Text per shard; sets the number of shards.
SHARD_BYTES = 8 << 20
#: Text of a chunk, whose n-grams are added up before they leave a task.
FLUSH_BYTES = 8 << 20
#: Filters up to this size are broadcast.
BROADCAST_FILTER = 8 << 20
#: Size of a filter against its text, for a guess before it is built.
FILTER_SHARE = 0.1

_ENTRY = np.dtype([("id", np.uint64), ("count", np.uint32)])


def ngrams(k: B.Block) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row of each word, word ids, pair ids); pair i ends at word i, 0 for the first word of a row. Word ids are even, pair ids odd."""
    s, e, row = B.words(k)
    h = B.RangeHash(k.data, fold=True)(s, e)
    pair = np.zeros(len(h), np.uint64)
    if len(h) > 1:
        pair[1:] = np.where(row[1:] == row[:-1], B.mix64(h[:-1] * B.U64(3) + h[1:]) | B.U64(1), B.U64(0))
    return row, h & ~B.U64(1), pair


def shard_of(ids: np.ndarray, shards: int) -> np.ndarray:
    """Shards are ranges of the hash, so ids in order are in order of shards."""
    return ((ids >> B.U64(32)) * B.U64(shards) >> B.U64(32)).astype(np.int64)


def _slot(ids: np.ndarray, level: int, probe: int, bits: np.ndarray | int) -> np.ndarray:
    """Bit position of a probe for (id, level) in a shard of ``bits`` bits."""
    h = B.mix64(ids + B.U64(level * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF))
    low = B.U64(0xFFFFFFFF)
    at = ((((h & low) + ((h >> B.U64(32)) | B.U64(1)) * B.U64(probe)) & low) * np.asarray(bits).astype(np.uint64)) >> B.U64(32)
    return at.astype(np.int64)


def build_shard(ids: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Filter bytes of distinct ids with their counts."""
    level = np.frexp(counts.astype(np.float64))[1]  # 1 for 1, 2 for 2..3, 3 for 4..7
    bits = max(64, -(-int(level.sum()) * BITS // 64) * 64)
    out = np.zeros(bits, bool)
    for q in range(1, int(level.max(initial=0)) + 1):
        for j in range(PROBES):
            out[_slot(ids[level >= q], q, j, bits)] = True
    return np.packbits(out, bitorder="little")


class Filter:
    """Shards laid end to end."""

    def __init__(self, shards: int, parts: dict[int, np.ndarray]):
        self.shards = shards
        self.bits = np.zeros(shards, np.int64)
        for s, p in parts.items():
            self.bits[s] = len(p) * 8
        self.first = np.cumsum(self.bits) - self.bits
        self.data = np.concatenate([parts[s] for s in sorted(parts)]) if parts else np.zeros(0, np.uint8)

    def levels(self, ids: np.ndarray) -> np.ndarray:
        """Level of each id, 0 if absent; may err upwards."""
        shard = shard_of(ids, self.shards)
        out = np.zeros(len(ids), np.uint8)
        left = np.flatnonzero(self.bits[shard] > 0)
        q = 0
        while len(left):
            q += 1
            for j in range(PROBES):
                at = self.first[shard[left]] + _slot(ids[left], q, j, self.bits[shard[left]])
                left = left[(self.data[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1]
                if not len(left):
                    break
            out[left] = q
            if q == 64:
                break
        return out


def expected(level: np.ndarray) -> np.ndarray:
    """Middle of the counts that a level stands for."""
    q = level.astype(np.float64)
    return np.where(level > 0, (2 ** (q - 1) + 2**q - 1) / 2, 0)


def word_log2(row: np.ndarray, word_level: np.ndarray, pair_level: np.ndarray, tokens: int) -> np.ndarray:
    """log2 probability of each word after the one before it."""
    word = np.maximum(expected(word_level), 0.5)
    pair = expected(pair_level)
    before = np.ones(len(word))
    before[1:] = word[:-1]
    p = LAMBDA * pair / np.maximum(before, pair + 1e-9) + (1 - LAMBDA) * np.minimum(word / max(tokens, 1), 1)
    return np.log2(p)


def _row_scores(k: B.Block, row: np.ndarray, logs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words and summed log2 per row; each row is summed by itself."""
    count = np.bincount(row, minlength=k.n)
    total = np.zeros(k.n)
    some = np.flatnonzero(count)
    if len(some):
        total[some] = np.add.reduceat(logs, (np.cumsum(count) - count)[some])
    return count, total


def _result(ids: pa.Array, count: np.ndarray, total: np.ndarray) -> pa.RecordBatch:
    none = count == 0
    mean = total / np.maximum(count, 1)
    return pa.RecordBatch.from_arrays([ids, pa.array(count), pa.array(np.round(total, 4), mask=none), pa.array(np.round(2**-mean, 4), mask=none)], names=["doc_id", "n_words", "log2_prob", "perplexity"])


def _chunks(batches: Iterator[pa.RecordBatch], text: int) -> Iterator[tuple[int, pa.RecordBatch]]:
    """Rows with the number of their chunk: about ``FLUSH_BYTES`` of text of one partition, by the order of its rows alone and not by batches."""
    from pyspark import TaskContext

    first, before = TaskContext.get().partitionId() << 32, 0
    for batch in batches:
        size = np.diff(B.text_buffers(batch.column(text))[1])
        ends = before + np.cumsum(size)
        chunk = (ends - size) // FLUSH_BYTES
        edge = np.flatnonzero(np.append(True, chunk[1:] != chunk[:-1])) if len(chunk) else np.zeros(0, np.int64)
        for at, upto in zip(edge.tolist(), np.append(edge[1:], len(chunk)).tolist(), strict=True):
            yield first | int(chunk[at]), batch.slice(at, upto - at)
        before = int(ends[-1]) if len(ends) else before


def _edges(ids: np.ndarray, shards: int) -> tuple[np.ndarray, np.ndarray]:
    """Shards that ascending ids lie in, and where each one's begin."""
    shard = shard_of(ids, shards)
    edge = np.flatnonzero(np.append(True, shard[1:] != shard[:-1])) if len(ids) else np.zeros(0, np.int64)
    return shard[edge].astype(np.int32), edge


def _entries(src: DataFrame, shards: int, counted: bool = True, asked: bool = False) -> DataFrame:
    """(shard, chunk, entries) of the n-grams of each chunk: with a count of 0 unless ``counted``, under chunk -1 unless ``asked``."""

    def flush(chunk: int, held: list[np.ndarray]) -> pa.RecordBatch:
        ids, counts = np.unique(np.concatenate(held), return_counts=True)
        if len(ids) and ids[0] == 0:
            ids, counts = ids[1:], counts[1:]
        entry = np.empty(len(ids), _ENTRY)
        entry["id"], entry["count"] = ids, counts if counted else 0
        shard, edge = _edges(ids, shards)
        name = pa.array(np.full(len(edge), chunk if asked else -1))
        return pa.RecordBatch.from_arrays([pa.array(shard), name, B.binary_array(entry.view(np.uint8), np.append(edge, len(ids)) * _ENTRY.itemsize)], names=["shard", "chunk", "entries"])

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, held = -1, []
        for chunk, batch in _chunks(batches, 0):
            if chunk != last and held:
                yield flush(last, held)
                held = []
            last = chunk
            for k in B.blocks(batch.column(0)):
                held += ngrams(k)[1:]
        if held:
            yield flush(last, held)

    return src.select("text").mapInArrow(count, "shard int, chunk bigint, entries binary")


def _shard_counts(group: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(distinct ids of a shard, their counts, place of each entry among them)."""
    entry = np.frombuffer(b"".join(group.column("entries").to_pylist()), _ENTRY)
    order = np.argsort(entry["id"], kind="stable")
    ids = entry["id"][order]
    new = np.append(True, ids[1:] != ids[:-1])
    lead = np.flatnonzero(new)
    place = np.empty(len(ids), np.int64)
    place[order] = np.cumsum(new) - 1
    return ids[lead], np.add.reduceat(entry["count"][order].astype(np.int64), lead), place


def _shards(src: DataFrame, shards: int | None) -> tuple[int, int]:
    """(bytes of text, shards)."""
    size = src.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    return size, shards or max(1, -(-size // SHARD_BYTES))


def count_filter(docs: DataFrame, text_col: str = "text", shards: int | None = None) -> tuple[DataFrame, int]:
    """(shard, bits, tokens, entries) of the whole corpus as a written table, and the number of shards."""
    src = only(docs, text=text_col)
    if shards is None:
        _, shards = _shards(src, None)

    def add_up(group: pa.Table) -> pa.Table:
        ids, counts, _ = _shard_counts(group)
        return pa.table({"shard": group.column("shard").slice(0, 1), "bits": pa.array([build_shard(ids, counts).tobytes()], pa.binary()), "tokens": pa.array([int(counts[ids & B.U64(1) == 0].sum())], pa.int64()), "entries": pa.array([len(ids)], pa.int64())})

    table = _entries(src, shards).groupBy("shard").applyInArrow(add_up, "shard int, bits binary, tokens bigint, entries bigint")
    return written(table, "ngram-filter"), shards


def scores(docs: DataFrame, corpus: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text", broadcast_limit: int = BROADCAST_FILTER) -> DataFrame:
    """Score of every document under the word-pair model of ``corpus`` (the documents themselves if not given).

    Returns (doc_id, n_words, log2_prob, perplexity), one row per input row.  Words
    are runs of letters and digits, case folded; the first word of a text has no
    pair.  Null and empty texts, and texts without words, have 0 words and null
    scores.  Null ids stay, repeated rows count and give results each,
    an empty table gives an empty result; other columns are ignored.
    """
    src = only(docs, doc_id=id_col, text=text_col)
    model = src if corpus is None else only(corpus, text=text_col)
    schema = f"doc_id {src.dtypes[0][1]}, n_words bigint, log2_prob double, perplexity double"
    text, shards = _shards(model, None)
    if text * FILTER_SHARE > broadcast_limit:
        return _by_shard(src, None if corpus is None else model, shards, schema)
    table, shards = count_filter(model, "text", shards)
    size, tokens = table.agg(F.sum(F.octet_length("bits")), F.sum("tokens")).first()
    if (size or 0) > broadcast_limit:  # unlike other corpora
        discard(table)
        return _by_shard(src, None if corpus is None else model, shards, schema)
    bloom = _collect(table, shards)
    shared = docs.sparkSession.sparkContext.broadcast((bloom, tokens or 0))
    del bloom

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        bloom, total = shared.value
        for k in B.blocks(batch.column(1)):
            row, word, pair = ngrams(k)
            ids, which = np.unique(np.concatenate([word, pair]), return_inverse=True)
            level = bloom.levels(ids)
            level[ids == 0] = 0
            level = level[which]
            logs = word_log2(row, level[: len(word)], level[len(word) :], total)
            yield _result(batch.column(0).slice(k.first, k.n), *_row_scores(k, row, logs))

    return src.mapInArrow(B.arrow_map(run), schema)


def _collect(table: DataFrame, shards: int) -> Filter:
    rows = table.select("shard", "bits").toArrow().combine_chunks()
    if not rows.num_rows:
        return Filter(shards, {})
    raw, offsets, _ = B.text_buffers(rows.column("bits"))
    return Filter(shards, {s: raw[a:b] for s, a, b in zip(rows.column("shard").to_pylist(), offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)})


def _by_shard(src: DataFrame, model: DataFrame | None, shards: int, schema: str) -> DataFrame:
    """Scores without a broadcast: the distinct n-grams of a chunk of documents go to their shards once, and a byte each comes back.

    Both sides have a chunk's n-grams in ascending order, so levels travel without them.
    """
    if not _plain_scan(src):
        src = written(src, "documents-to-score")
    entries = _entries(src, shards, model is None, True)
    if model is not None:
        entries = entries.unionByName(_entries(model, shards))

    def answer(group: pa.Table) -> pa.Table:
        ids, counts, place = _shard_counts(group)
        known = counts > 0
        s = group["shard"][0].as_py()
        bloom = Filter(shards, {s: build_shard(ids[known], counts[known])} if known.any() else {})
        level = bloom.levels(ids)[place]
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(ids[place])])
        ends = np.cumsum(pc.binary_length(group["entries"].combine_chunks()).to_numpy()) // _ENTRY.itemsize
        starts = np.append(0, ends[:-1]).astype(np.int64)
        chunk = np.asarray(group["chunk"])
        asked = np.flatnonzero(chunk >= 0)
        data, offsets = B.gather(level, starts[asked], ends[asked])
        none = pa.nulls(len(asked), pa.int64())
        out = pa.table({"chunk": pa.array(chunk[asked]), "shard": pa.array(np.full(len(asked), s, np.int32)), "levels": B.binary_array(data, offsets), "ids_sum": pa.array((sums[ends] - sums[starts])[asked].view(np.int64)), "tokens": none})
        total = {"chunk": [None], "shard": [s], "levels": [None], "ids_sum": [None], "tokens": [int(counts[ids & B.U64(1) == 0].sum())]}
        return pa.concat_tables([out, pa.Table.from_pydict(total, schema=out.schema)])

    levels = written(entries.groupBy("shard").applyInArrow(answer, "chunk bigint, shard int, levels binary, ids_sum bigint, tokens bigint"), "ngram-levels")
    tokens = levels.agg(F.sum("tokens")).first()[0] or 0

    def tag(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk, batch in _chunks(batches, 1):
            yield batch.append_column("chunk", pa.array(np.full(batch.num_rows, chunk)))

    def settle(texts: pa.Table, replies: pa.Table) -> pa.Table:
        replies = replies.sort_by("shard")
        level = np.frombuffer(b"".join(replies["levels"].to_pylist()), np.uint8)
        blocks = [(batch, k, *ngrams(k)) for batch in texts.to_batches() for k in B.blocks(batch.column("text"))]
        grams = [x for _, _, _, word, pair in blocks for x in (word, pair)]
        ids, which = np.unique(np.concatenate([np.zeros(1, np.uint64), *grams]), return_inverse=True)
        asked = np.asarray(replies["ids_sum"]).view(np.uint64).sum() if replies.num_rows else 0
        if len(level) != len(ids) - 1 or asked != ids.sum():
            raise RuntimeError("the documents to score changed between two reads")
        level = np.append(np.uint8(0), level)[which[1:]]
        out, at = [], 0
        for batch, k, row, word, pair in blocks:
            n = len(word)
            out.append(_result(batch.column("doc_id").slice(k.first, k.n), *_row_scores(k, row, word_log2(row, level[at : at + n], level[at + n : at + 2 * n], tokens))))
            at += 2 * n
        return pa.Table.from_batches(out) if out else pa.table({"doc_id": texts.column("doc_id"), "n_words": pa.array([], pa.int64()), "log2_prob": pa.array([], pa.float64()), "perplexity": pa.array([], pa.float64())})

    texts = src.mapInArrow(tag, f"doc_id {src.dtypes[0][1]}, text string, chunk bigint")
    replies = levels.where("chunk IS NOT NULL").select("chunk", "shard", "levels", "ids_sum")
    return texts.groupBy("chunk").cogroup(replies.groupBy("chunk")).applyInArrow(settle, schema)


def _plain_scan(df: DataFrame) -> bool:
    """Whether a table is only columns of files, which come in the same partitions and order each time they are read."""
    steps = df._jdf.queryExecution().optimizedPlan().toString().splitlines()
    return all(re.match(r"[ :+-]*(Project|Relation)\b", x) and "(" not in x for x in steps) and " Relation " in f" {steps[-1].lstrip(' :+-')}"
