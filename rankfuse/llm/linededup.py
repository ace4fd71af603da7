"""Removal of repeated and nearly repeated lines by a segment-partition edit join.

Two lines within ``limit`` edits share one of ``limit + 1`` segments of the
shorter line at a position that a few shifts allow.  Each line therefore enters
an index under its segments (with segment number and line length) and probes it
with the substrings that a line of each possible length could have as segments.
Equal keys are brought together by a sort; each candidate pair is verified by
banded bit-parallel edit distance.  Lengths and edits count bytes of UTF-8.
Lines of one template share a key in great numbers: the pairs of a key with more than
``HOT_PAIRS`` are formed in pairs of blocks, spread over the cluster, and kept
only if the parities of their bytes differ in few enough places.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import bytescan as B
from .frames import BROADCAST_BYTES, block_pairs, discard, keys_side, only, written

LIMIT = 2
#: Shorter lines take no part in the edit join; they are compared for equality.
MIN_BYTES = 16
PAIRS_AT_ONCE = 1 << 18
#: Places that pairs of lines laid side by side take at once (2 bytes each, for either line), and bytes of lines taken out of Arrow together.
CELLS_AT_ONCE = 1 << 23
LINE_BYTES_AT_ONCE = 1 << 24
#: Pairs under one key that a task forms by itself, and rows of a block beyond that.
HOT_PAIRS = 1 << 22
BLOCK_ROWS = 2048


def plan(limit: int) -> list[tuple[int, int, int]]:
    """Probes as (length difference, segment, shift of the substring against the segment's place)."""
    out = []
    for delta in range(limit + 1):
        for i in range(limit + 1):
            low = max(-i, delta - (limit - i))
            high = min(i, delta + (limit - i))
            out += [(delta, i, shift) for shift in range(low, high + 1)]
    return out


def segment(length: np.ndarray, i: int, limit: int) -> tuple[np.ndarray, np.ndarray]:
    """Start and size of segment ``i`` of lines of these lengths; later segments take the rest."""
    base, rest = length // (limit + 1), length % (limit + 1)
    long = i - (limit + 1 - rest)  # longer segments before this one
    return i * base + np.maximum(long, 0), base + (long >= 0)


def segment_keys(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, names: np.ndarray, limit: int) -> tuple[np.ndarray, np.ndarray]:
    """(keys, ids): the lowest bit of an id is 1 for a probe, 0 for an index entry."""
    size = ends - starts
    hasher = B.RangeHash(data)
    keys, ids = [], []

    def add(begin, n, length, i, role, who):
        tag = (length.astype(np.uint64) << B.U64(8)) | B.U64(i)
        keys.append(B.mix64(hasher(begin, begin + n) + tag * B.U64(0x9E3779B97F4A7C15)))
        ids.append((who & ~B.U64(1)) | B.U64(role))

    for i in range(limit + 1):
        at, n = segment(size, i, limit)
        add(starts + at, n, size, i, 0, names)
    for delta, i, shift in plan(limit):
        length = size - delta
        at, n = segment(length, i, limit)
        at = at + shift
        ok = (at >= 0) & (at + n <= size) & (length > limit)
        add(starts[ok] + at[ok], n[ok], length[ok], i, 1, names[ok])
    return np.concatenate(keys), np.concatenate(ids)


def _lines(k: B.Block, min_bytes: int):
    s, e, row, no = B.splits(k, 10)
    long = e - s >= min_bytes
    return s[long], e[long], row[long], no[long]


def _first_seen(names: np.ndarray, seen: list[np.ndarray]) -> np.ndarray:
    """Indexes of the lines not met before by this task; bounded by the lines of one input split."""
    _, first = np.unique(names, return_index=True)
    for old in seen:
        at = np.minimum(np.searchsorted(old, names[first]), len(old) - 1)
        first = first[old[at] != names[first]]
    seen.append(np.sort(names[first]))
    if len(seen) > 8:
        seen[:] = [np.sort(np.concatenate(seen))]
    return first


def parities(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Per line and class of bytes whether their number is odd, as bits; an edit turns at most two of them."""
    bit = B.U64(1) << (B.mix64(np.arange(256, dtype=np.uint64)) >> B.U64(58))
    packed, offsets = B.gather(data, starts, ends)
    return np.bitwise_xor.reduceat(bit[packed], offsets[:-1]) if len(starts) else np.zeros(0, np.uint64)


def _hot(keys: np.ndarray, ids: np.ndarray, most: int) -> np.ndarray:
    """Rows (of sorted keys) under keys with more than ``most`` pairs."""
    run = np.cumsum(np.append(True, keys[1:] != keys[:-1])) - 1 if len(keys) else np.zeros(0, np.int64)
    probes = np.bincount(run, ids & B.U64(1))
    stored = np.bincount(run) - probes
    return (probes * stored > most)[run]


def _pairs(keys: np.ndarray, ids: np.ndarray) -> Iterator[np.ndarray]:
    """Distinct (lower, higher) ids of index entries and probes under one key; keys are sorted."""
    edge = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    size = np.diff(np.append(edge, len(keys)))
    multi = np.flatnonzero(size > 1)
    if not len(multi):
        return
    at = np.concatenate([np.arange(a, a + n) for a, n in zip(edge[multi].tolist(), size[multi].tolist(), strict=True)]) if len(multi) < 50 else np.arange(size[multi].sum()) + np.repeat(edge[multi] - (np.cumsum(size[multi]) - size[multi]), size[multi])
    run = np.repeat(np.arange(len(multi)), size[multi])
    who = ids[at]
    role = who & B.U64(1)
    who = who & ~B.U64(1)
    stored, probe = np.flatnonzero(role == 0), np.flatnonzero(role == 1)
    n_probe = np.bincount(run[probe], minlength=len(multi))
    first_probe = np.cumsum(n_probe) - n_probe
    per = n_probe[run[stored]]
    done = 0
    total = np.cumsum(per)
    while done < len(stored):
        upto = max(done + 1, int(np.searchsorted(total, (total[done - 1] if done else 0) + PAIRS_AT_ONCE, side="right")))
        some = stored[done:upto]
        n = per[done:upto]
        a = np.repeat(who[some], n)
        j = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(first_probe[run[some]], n)
        b = who[probe[j]]
        differ = a != b
        low, high = np.minimum(a[differ], b[differ]), np.maximum(a[differ], b[differ])
        if len(low):
            yield np.unique(np.stack([low, high], 1), axis=0)
        done = upto


def banded(a: list[bytes], b: list[bytes], limit: int) -> np.ndarray:
    """Edit distance of each pair, or ``limit + 1`` if it is larger; all pairs advance side by side.

    The band holds the ``2 * limit + 1`` diagonals around the main one as bits of
    one integer per pair (limit up to 31).
    """
    n = len(a)
    out = np.full(n, limit + 1, np.int64)
    cores = []
    for i, (x, y) in enumerate(zip(a, b, strict=True)):
        if abs(len(x) - len(y)) > limit:
            continue
        if len(x) < len(y):
            x, y = y, x
        u, v = np.frombuffer(x, np.uint8), np.frombuffer(y, np.uint8)
        short = len(v)
        odd = u[:short] != v
        p = int(odd.argmax()) if odd.any() else short
        odd = u[len(u) - (short - p) :][::-1] != v[p:][::-1]
        q = int(odd.argmax()) if len(odd) and odd.any() else short - p
        u, v = u[p : len(u) - q], v[p : short - q]
        if len(v) == 0:
            out[i] = min(len(u), limit + 1)
        elif len(u) <= limit + 1:
            out[i] = min(_small(u.tolist(), v.tolist()), limit + 1)
        else:
            cores.append((len(u), i, u, v))
    cores.sort(key=lambda c: c[0])
    width = 2 * limit + 1
    kind = np.uint8 if width <= 8 else np.uint16 if width <= 16 else np.uint32 if width <= 32 else np.uint64
    for part in _side_by_side([c[0] for c in cores], cores):
        m = np.array([c[0] for c in part])
        t = np.array([len(c[3]) for c in part])
        count, longest = len(part), int(t.max())
        # pattern and text by position, pairs along the second axis; 256 and 257 never match
        pattern = np.full((longest + 2 * limit + 2, count), 256, np.int16)
        text = np.full((longest, count), 257, np.int16)
        for j, (_, _, u, v) in enumerate(part):
            fit = min(len(u), longest + limit + 1)
            pattern[limit : limit + fit, j] = u[:fit]
            text[: len(v), j] = v
        one, top = kind(1), kind(width - 1)
        full = kind((1 << width) - 1)
        vp = np.full(count, ((1 << (limit + 1)) - 1) << limit, kind)
        vn = np.zeros(count, kind)
        cost = np.full(count, limit, np.int64)
        x = np.empty(count, kind)
        for i in range(longest):
            x[:] = 0
            for d in range(width):
                x |= (pattern[i + d] == text[i]).astype(kind) << kind(d)
            d0 = (((((x & vp) + vp) & full) ^ vp) | x | vn) & full
            hp = (vn | ~(d0 | vp)) & full
            hn = d0 & vp
            over = i + limit - (m - 1)  # > 0 once the upper edge of the band has left the pattern
            bit = np.clip(width - 1 - over, 0, width - 1).astype(kind)
            step = np.where(over > 0, ((hp >> bit) & one).astype(np.int64) - ((hn >> bit) & one), 1 - ((d0 >> top) & one).astype(np.int64))
            cost += np.where(i < t, step, 0)
            vp = (hn | ~((d0 >> one) | hp)) & full
            vn = (d0 >> one) & hp
            if i % 64 == 63 and (cost > 3 * limit + 1).all():
                break
        out[[c[1] for c in part]] = np.minimum(cost, limit + 1)
    return out


def _side_by_side(sizes: list[int], cores: list) -> Iterator[list]:
    """Consecutive parts of ascending sizes; a part of more than one has at most ``CELLS_AT_ONCE`` places when all are as long as its longest."""
    lo = 0
    while lo < len(sizes):
        hi = lo + 1
        while hi < len(sizes) and hi - lo < 2048 and sizes[hi] * (hi + 1 - lo) <= CELLS_AT_ONCE:
            hi += 1
        yield cores[lo:hi]
        lo = hi


def _small(u: list[int], v: list[int]) -> int:
    row = list(range(len(v) + 1))
    for i, x in enumerate(u):
        last, row[0] = row[0], i + 1
        for j, y in enumerate(v):
            last, row[j + 1] = row[j + 1], min(last + (x != y), row[j] + 1, row[j + 1] + 1)
    return row[-1]


def duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT, min_bytes: int = MIN_BYTES) -> DataFrame:
    """Lines that repeat an earlier line.

    Lines are ordered by (doc_id, line_no), line_no from 0.  A line of at least
    ``min_bytes`` goes if an earlier one is within ``limit`` edits of it; a shorter one
    that is not empty goes if an earlier one equals it.
    Returns (doc_id, line_no, kept_doc_id, kept_line_no, distance) with the earliest
    such line.  Rows with a null id or text take no part.  Rows that repeat a doc_id
    share the places of its lines: equal lines at one place are one line.  Empty
    texts and tables give no rows; other columns are ignored.
    """
    if not 0 <= limit < min_bytes // 2:
        raise ValueError("limit must be below half of min_bytes")
    src = only(docs, doc_id=id_col, text=text_col).where(F.col("doc_id").isNotNull() & F.col("text").isNotNull())
    id_type = src.dtypes[0][1]

    def list_lines(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        for k in B.blocks(batch.column(1)):
            s, e, row, no = _lines(k, 1)
            h1, h2 = (B.RangeHash(k.data, lane)(s, e) & ~B.U64(1 - lane) for lane in (0, 1))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(row + k.first)), pa.array(no.astype(np.int32)), pa.array(h1.view(np.int64)), pa.array(h2.view(np.int64))], names=["doc_id", "line_no", "h1", "h2"])

    def list_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: list[np.ndarray] = []
        for batch in batches:
            for k in B.blocks(batch.column(0)):
                s, e, _, _ = _lines(k, min_bytes)
                if len(s):
                    h = B.RangeHash(k.data)(s, e) & ~B.U64(1)
                    new = _first_seen(h, seen)
                    keys, ids = segment_keys(k.data, s[new], e[new], h[new], limit)
                    yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(ids.view(np.int64))], names=["key", "id"])

    def match(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held_k, held_i = np.zeros(0, np.int64), np.zeros(0, np.uint64)
        for last, batch in _with_last(batches):
            if batch is not None:
                held_k = np.concatenate([held_k, np.asarray(batch.column(0))])
                held_i = np.concatenate([held_i, np.asarray(batch.column(1)).view(np.uint64)])
            cut = len(held_k) if last else int(np.searchsorted(held_k, held_k[-1], side="left")) if len(held_k) else 0
            k, i = held_k[:cut], held_i[:cut]
            hot = _hot(k, i, HOT_PAIRS)
            for p in _pairs(k[~hot], i[~hot]):
                none = pa.nulls(len(p), pa.int32())
                yield pa.RecordBatch.from_arrays([pa.array(p[:, 0].view(np.int64)), pa.array(p[:, 1].view(np.int64)), none], names=["a", "b", "block"])
            if hot.any():
                k, i = k[hot], i[hot]
                lead = np.flatnonzero(np.append(True, k[1:] != k[:-1]))
                place = np.arange(len(k)) - np.repeat(lead, np.diff(np.append(lead, len(k))))
                yield pa.RecordBatch.from_arrays([pa.array(k), pa.array(i.view(np.int64)), pa.array((place // BLOCK_ROWS).astype(np.int32))], names=["a", "b", "block"])
            held_k, held_i = held_k[cut:], held_i[cut:]

    lines = written(src.mapInArrow(B.arrow_map(list_lines), f"doc_id {id_type}, line_no int, h1 bigint, h2 bigint"), "lines")
    distinct = written(lines.groupBy("h1", "h2").agg(F.min(F.struct("doc_id", "line_no")).alias("first"), F.count(F.lit(1)).alias("n")), "distinct-lines")
    keys = src.select("text").mapInArrow(list_keys, "key bigint, id bigint")
    matched = written(keys.repartition("key").sortWithinPartitions("key").mapInArrow(match, "a bigint, b bigint, block int"), "line-matches")
    pairs = matched.where("block IS NULL").select("a", "b")
    large = matched.where("block IS NOT NULL").select(F.col("a").alias("key"), F.col("b").alias("id"), "block")
    if not large.isEmpty():
        pairs = pairs.unionByName(_pairs_of_blocks(src, large, limit, min_bytes))
    pairs = written(pairs.distinct(), "line-pairs")

    # texts of the lines in candidate pairs
    wanted = pairs.select(F.explode(F.array("a", "b")).alias("h1")).distinct()
    n_wanted = wanted.count()
    small = n_wanted * 32 <= BROADCAST_BYTES
    names = docs.sparkSession.sparkContext.broadcast(np.sort(np.asarray(wanted.toArrow().column(0)).view(np.uint64)) if small else None)

    def list_texts(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        for k in B.blocks(batch.column(0)):
            s, e, _, _ = _lines(k, min_bytes)
            h1 = B.RangeHash(k.data)(s, e) & ~B.U64(1)
            if names.value is not None:
                if not len(names.value):
                    return
                at = np.minimum(np.searchsorted(names.value, h1), len(names.value) - 1)
                hit = names.value[at] == h1
                s, e, h1 = s[hit], e[hit], h1[hit]
            h2 = B.RangeHash(k.data, 1)(s, e)
            _, first = np.unique(h1, return_index=True)
            s, e, h1, h2 = s[first], e[first], h1[first], h2[first]
            yield pa.RecordBatch.from_arrays([pa.array(h1.view(np.int64)), pa.array(h2.view(np.int64)), B.slices(batch.column(0), None, s, e, k)], names=["h1", "h2", "line"])

    def verify(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        size = np.cumsum([pc.binary_length(batch.column(x)).to_numpy() for x in ("line_a", "line_b")], axis=1, dtype=np.int64).sum(0)
        edge = np.flatnonzero(np.diff(size // LINE_BYTES_AT_ONCE, prepend=-1))
        for at, upto in zip(edge.tolist(), [*edge[1:].tolist(), batch.num_rows], strict=True):
            some = batch.slice(at, upto - at)
            d = banded([x.as_buffer().to_pybytes() for x in some.column("line_a")], [x.as_buffer().to_pybytes() for x in some.column("line_b")], limit)
            yield some.select(["a", "a2", "b", "b2"]).append_column("distance", pa.array(d.astype(np.int32))).filter(pa.array(d <= limit))

    texts = src.select("text").mapInArrow(B.arrow_map(list_texts), "h1 bigint, h2 bigint, line string")
    if not small:
        texts = texts.join(wanted.hint("merge"), "h1", "left_semi")
    texts = written(texts.dropDuplicates(["h1", "h2"]), "candidate-lines")
    side = lambda x: texts.select(F.col("h1").alias(x), F.col("h2").alias(x + "2"), F.col("line").alias("line_" + x))
    close = pairs.join(side("a"), "a").join(side("b"), "b").select("a", "a2", "b", "b2", "line_a", "line_b").mapInArrow(B.arrow_map(verify), "a bigint, a2 bigint, b bigint, b2 bigint, distance int")
    close = written(close, "close-lines")
    discard(matched, pairs, texts)
    place = lambda x: distinct.select(F.col("h1").alias(x), F.col("h2").alias(x + "2"), F.col("first").alias("at_" + x))
    placed = close.join(place("a"), ["a", "a2"]).join(place("b"), ["b", "b2"])
    later = F.col("at_a") > F.col("at_b")
    near = placed.select(
        F.when(later, F.col("a")).otherwise(F.col("b")).alias("h1"),
        F.when(later, F.col("a2")).otherwise(F.col("b2")).alias("h2"),
        F.struct(F.least("at_a", "at_b").alias("at"), "distance").alias("kept"),
    )
    near = near.groupBy("h1", "h2").agg(F.min("kept").alias("kept"))
    # every distinct line that has an earlier partner or repeats
    groups = distinct.join(near, ["h1", "h2"], "left").where((F.col("n") > 1) | F.col("kept").isNotNull())
    groups = written(groups.select("h1", "h2", "first", F.col("kept").isNotNull().alias("all_go"), F.coalesce("kept", F.struct(F.col("first").alias("at"), F.lit(0).alias("distance"))).alias("kept")), "line-groups")
    out = lines.join(keys_side(groups, groups.count(), 64), ["h1", "h2"])
    out = out.where(F.col("all_go") | (F.struct("doc_id", "line_no") != F.col("first")))
    return out.select("doc_id", "line_no", F.col("kept.at.doc_id").alias("kept_doc_id"), F.col("kept.at.line_no").alias("kept_line_no"), F.col("kept.distance").alias("distance")).distinct()


def _pairs_of_blocks(src: DataFrame, large: DataFrame, limit: int, min_bytes: int) -> DataFrame:
    """(a, b) of index entries and probes (key, id, block) under hot keys whose parities allow ``limit`` edits."""

    def list_parities(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        for k in B.blocks(batch.column(0)):
            s, e, _, _ = _lines(k, min_bytes)
            h1, first = np.unique(B.RangeHash(k.data)(s, e) & ~B.U64(1), return_index=True)
            yield pa.RecordBatch.from_arrays([pa.array(h1.view(np.int64)), pa.array(parities(k.data, s[first], e[first]).view(np.int64))], names=["h1", "odd"])

    def one(group: pa.Table) -> pa.Table:
        ids, odd = np.asarray(group["id"]).view(np.uint64), np.asarray(group["odd"]).view(np.uint64)
        high = np.asarray(group["block"]) == group["high"][0].as_py()
        crossed = group["low"][0].as_py() != group["high"][0].as_py()
        probe = (ids & B.U64(1)).astype(bool)
        ids = ids & ~B.U64(1)
        out = []
        other = np.flatnonzero(probe)
        for i in np.flatnonzero(~probe).tolist():
            j = other[np.bitwise_count(odd[other] ^ odd[i]) <= 2 * limit]
            j = j[(ids[j] != ids[i]) & ((high[j] != high[i]) | (not crossed))]
            if len(j):
                out.append(np.stack([np.minimum(ids[i], ids[j]), np.maximum(ids[i], ids[j])], 1))
        p = np.unique(np.concatenate(out), axis=0) if out else np.zeros((0, 2), np.uint64)
        return pa.table({"a": pa.array(p[:, 0].view(np.int64)), "b": pa.array(p[:, 1].view(np.int64))})

    large = large.withColumn("h1", F.col("id").bitwiseAND(F.lit(-2)))
    names = large.select("h1").distinct()
    odd = src.select("text").mapInArrow(B.arrow_map(list_parities), "h1 bigint, odd bigint").join(names, "h1", "left_semi").dropDuplicates(["h1"])
    return block_pairs(large.join(odd, "h1").select("key", "id", "block", "odd")).groupBy("key", "low", "high").applyInArrow(one, "a bigint, b bigint")


def _with_last(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[bool, pa.RecordBatch | None]]:
    for batch in batches:
        if batch.num_rows:
            yield False, batch
    yield True, None


def remove(docs: DataFrame, dropped: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Documents without the dropped lines, with all their columns.

    Documents that lose lines and keep no line but empty ones go; all others stay,
    with every line that was not dropped, also those of null or empty text and those
    with a null id.  A column ``n_chars`` follows the text.
    """
    per = written(dropped.groupBy("doc_id").agg(F.collect_set("line_no").alias("gone")), "gone-lines").select(F.col("doc_id").alias("__id"), F.col("gone").alias("__gone"))
    side = keys_side(per, dropped.count(), 16)
    joined = docs.join(side, docs[id_col] == side["__id"], "left")
    gone = side["__gone"]
    parts = F.split(docs[text_col], "\n", -1)
    kept = F.filter(parts, lambda x, i: ~F.array_contains(gone, i))
    rest = F.array_join(kept, "\n")
    left = F.when(gone.isNull(), docs[text_col]).otherwise(rest)
    columns = [left.alias(c) if c == text_col else docs[c] for c in docs.columns]
    out = joined.where(gone.isNull() | F.exists(kept, lambda x: x != "")).select(*columns)
    if "n_chars" in docs.columns and text_col != "n_chars":
        out = out.withColumn("n_chars", F.when(F.col(text_col).isNotNull(), F.length(text_col)).cast(dict(docs.dtypes)["n_chars"]))
    return out
