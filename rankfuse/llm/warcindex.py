"""External merge of a capture index.

Every input partition becomes one locally sorted capture run (URL key, timestamp,
id).  Splitters cut each run into key ranges; a range's pieces travel as packed
blocks, and one k-way loser-tree merge per range turns them into its part of the
globally ordered index.  Ranges are cut on the whole sort key, so a URL with very
many captures spreads over as many ranges as it needs.
"""

from __future__ import annotations

from bisect import bisect_left, bisect_right
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from .frames import keys_side, written

#: Captures in a merged range; a task holds one range at a time.
ROWS_PER_RANGE = 100_000
SAMPLES_PER_RANGE = 20


def url_key(url: Column) -> Column:
    """Sortable key of a URL: reversed host, then path and query; no scheme, ``www``, port or fragment; lower case."""
    bare = F.regexp_replace(F.regexp_replace(F.lower(url), r"^[a-z][a-z0-9+.-]*://", ""), "#.*$", "")
    host = F.regexp_replace(F.regexp_replace(F.regexp_extract(bare, r"^([^/?]*)", 1), ":[0-9]*$", ""), r"^www\.", "")
    rest = F.regexp_replace(F.regexp_extract(bare, r"^[^/?]*(.*)$", 1), "^/$", "")
    return F.concat(F.array_join(F.reverse(F.split(host, r"\.")), ","), F.lit(")"), rest)


class LoserTree:
    """k-way merge of sorted iterators of comparable items; one comparison per level and item.

    Equal items come in the order of their runs.
    """

    def __init__(self, runs: list[Iterator]):
        self.runs = runs
        k = len(runs)
        self.heads = [next(r, None) for r in runs]
        self.tree = [-1] * max(k, 1)  # losers; node 0 holds the winner
        for i in range(k):
            self._replay(i)

    def _beats(self, a: int, b: int) -> bool:
        x, y = self.heads[a], self.heads[b]
        if x is None or y is None:
            return y is None and (x is not None or a < b)
        return x < y or (x == y and a < b)

    def _replay(self, i: int) -> None:
        node = (i + len(self.runs)) // 2
        while node > 0:
            other = self.tree[node]
            if other < 0:  # while the tree is filled, the first to come waits here
                self.tree[node] = i
                return
            if self._beats(other, i):
                self.tree[node], i = i, other
            node //= 2
        self.tree[0] = i

    def __iter__(self):
        if not self.runs:
            return
        while True:
            w = self.tree[0]
            item = self.heads[w]
            if item is None:
                return
            yield item
            self.heads[w] = next(self.runs[w], None)
            self._replay(w)


def merge(captures: DataFrame, url_col: str = "url", time_col: str = "ts", id_col: str = "page_id", digest_col: str = "digest", rows_per_range: int = ROWS_PER_RANGE) -> DataFrame:
    """Capture histories in global order.

    Returns (seq, url_key, ts, page_id, digest, capture_no): ``seq`` numbers all
    captures by (url_key, ts, page_id, digest) from 1, ``capture_no`` those of one
    URL key.  ``ts`` is a 14-digit string.  Captures with a null URL or timestamp
    have no place in the order and are left out; null ids and digests sort first.
    Ids are of any orderable type.  Ties and repeated rows stay, each with its own number.  An empty table gives an
    empty index; other columns are ignored.
    """
    spark = captures.sparkSession
    src = captures.select(url_key(captures[url_col]).alias("url_key"), captures[time_col].cast("string").alias("ts"), captures[id_col].alias("page_id"), captures[digest_col].cast("string").alias("digest"))
    src = written(src.where(F.col("url_key").isNotNull() & F.col("ts").isNotNull()), "captures")
    id_type, id_kind = src.schema["page_id"].dataType.simpleString(), to_arrow_type(src.schema["page_id"].dataType)
    total = src.count()
    ranges = -(-total // rows_per_range)
    splitters: list[tuple] = []
    if ranges > 1:
        wanted = SAMPLES_PER_RANGE * ranges
        order = ["url_key", "ts", F.col("page_id").asc_nulls_first(), F.col("digest").asc_nulls_first()]
        # the sample is sorted and thinned to one key per range on the executors
        picked = src.sample(min(1.0, 1.2 * wanted / total), seed=17).select("url_key", "ts", "page_id", "digest")
        picked = picked.repartitionByRange(max(1, wanted // 200_000 + 1), *order).sortWithinPartitions(*order)

        def thin(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            n = 0
            for batch in batches:
                first = -n % SAMPLES_PER_RANGE
                n += batch.num_rows
                yield batch.take(pa.array(range(first, batch.num_rows, SAMPLES_PER_RANGE), pa.int64()))

        few = picked.mapInArrow(thin, picked.schema).toArrow().to_pydict()  # one key per range
        splitters = sorted(set(zip(few["url_key"], few["ts"], map(_low, few["page_id"]), map(_text, few["digest"]), strict=True)))
    shared = spark.sparkContext.broadcast(splitters)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        run, n = TaskContext.get().partitionId(), 0
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = list(zip(*(f(c) for f, c in zip((list, list, lambda x: map(_low, x), lambda x: map(_text, x)), (batch.column(i).to_pylist() for i in range(4)), strict=True)), strict=True))
            low = bisect_left(shared.value, keys[0])  # only the splitters within this batch
            high = bisect_left(shared.value, keys[-1])
            edges = [0, *(bisect_right(keys, s) for s in shared.value[low:high]), len(keys)]
            for r, (a, b) in enumerate(zip(edges[:-1], edges[1:], strict=True), low):
                if b > a:
                    piece = batch.slice(a, b - a)
                    sink = pa.BufferOutputStream()
                    with pa.ipc.new_stream(sink, piece.schema) as out:
                        out.write_batch(piece)
                    yield pa.RecordBatch.from_pylist([{"range_id": r, "run": run, "block": n, "packed": sink.getvalue().to_pybytes()}], schema=_BLOCK)
                    n += 1

    def play(blocks: list[bytes]) -> Iterator[tuple]:
        for b in blocks:
            for batch in pa.ipc.open_stream(b):
                yield from zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), map(_low, batch.column(2).to_pylist()), map(_text, batch.column(3).to_pylist()), strict=True)

    def together(group: pa.Table) -> pa.Table:
        group = group.sort_by([("run", "ascending"), ("block", "ascending")])
        r = group.column("range_id")[0].as_py()
        runs: dict[int, list[bytes]] = {}
        for run, packed in zip(group.column("run").to_pylist(), group.column("packed").to_pylist(), strict=True):
            runs.setdefault(run, []).append(packed)
        rows = list(LoserTree([play(b) for b in runs.values()]))
        key, ts, page, digest = zip(*rows, strict=True)
        number, last = [], None
        for k in key:
            number.append(number[-1] + 1 if k == last else 1)
            last = k
        return pa.table({"range_id": pa.array([r] * len(rows), pa.int32()), "pos": pa.array(range(1, len(rows) + 1), pa.int64()), "in_range": pa.array(number, pa.int64()), "url_key": pa.array(key), "ts": pa.array(ts), "page_id": pa.array([p[1] for p in page], id_kind), "digest": pa.array([d[1] for d in digest], pa.string())})

    runs = src.sortWithinPartitions("url_key", "ts", "page_id", "digest")
    merged = runs.mapInArrow(cut, "range_id int, run int, block int, packed binary").groupBy("range_id").applyInArrow(together, f"range_id int, pos bigint, in_range bigint, url_key string, ts string, page_id {id_type}, digest string")
    merged = written(merged, "merged")
    # one row per range: where its numbers start, and how many captures of its first URL lie in earlier ranges
    edge = merged.groupBy("range_id").agg(F.max("pos").alias("n"), F.min("url_key").alias("first"), F.max("url_key").alias("last"), F.max_by("in_range", "pos").alias("tail")).orderBy("range_id").collect()
    offset, carry, before, starts = 0, 0, None, []
    for e in edge:
        carried = carry if before == e["first"] else 0
        starts.append((e["range_id"], offset, e["first"], carried))
        offset += e["n"]
        carry = e["tail"] + (carried if e["first"] == e["last"] else 0)
        before = e["last"]
    starts = spark.createDataFrame(starts, "range_id int, offset bigint, first string, carried bigint")
    out = merged.join(keys_side(starts, len(edge), 100), "range_id")
    return out.select((F.col("offset") + F.col("pos")).alias("seq"), "url_key", "ts", "page_id", "digest", (F.col("in_range") + F.when(F.col("url_key") == F.col("first"), F.col("carried")).otherwise(0)).alias("capture_no"))


_BLOCK = pa.schema([("range_id", pa.int32()), ("run", pa.int32()), ("block", pa.int32()), ("packed", pa.binary())])


def _low(x: int | None) -> tuple:
    """Order with nulls first."""
    return (x is not None, x)


_text = _low
