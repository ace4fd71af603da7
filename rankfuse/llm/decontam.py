"""Benchmark decontamination by embedding edit distance into Hamming distance.

A random walk (CGK) maps a string to a longer one such that few edits give few
differing places.  Repeated bit sampling of these places is an LSH for edit
distance: the sampled places of every item are stored in hash tables, item-sized
windows of a document are embedded by the same walks and probe the tables, and
an item that a window meets in some table is verified by exact edit distance.
The number of tables grows until copies of the items with all the edits allowed
meet them with the target recall.

Items are handled in classes of nearly equal length, so that one window serves
all items of a class; an item longer than ``WINDOW`` is stored in parts of equal
size, one of which has at most its share of the edits of any copy.

Windows that cannot match are passed over before they are embedded, without
loss: ``e`` edits leave at least ``pieces - e`` of the disjoint pieces of an item
intact, all within ``e`` of one diagonal.  Pieces have 8 bytes, or 6 where an item
would have no more pieces of 8 than edits.

Texts are compared in lower case, with every run of other bytes than letters and
digits as one space.
"""

from __future__ import annotations

import random
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from . import bytescan as B
from .frames import only

#: Edits allowed, as a share of the item's normalised length; items under 16 bytes must match exactly.
EDIT_RATE = 0.1
#: Items of fewer normalised bytes prove nothing and are left out.
MIN_ITEM = 8
TARGET_RECALL = 0.99
WALKS = 4
SAMPLED = 3
PIECE = 8
SHORT_PIECE = 6
#: Longest window; longer items are stored in parts.
WINDOW = 1024
#: Lengths within a class differ by at most this factor.
SPREAD = 1.2
#: Edited copies that the number of tables is fitted on, a class.
TRIALS = 400
#: Items are handled in groups of so many bytes, each one pass over the documents.
GROUP_BYTES = 4 << 20
WINDOWS_AT_ONCE = 1 << 12
_SLOTS = 20


def normalise(k: B.Block) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, original positions, starts, ends per row) of the normalised rows."""
    d = k.data
    word = B.WORD[d]
    first = np.zeros(len(d), bool)
    first[k.starts[k.ends > k.starts]] = True
    keep = word.copy()
    if len(d) > 1:
        keep[1:] |= word[:-1] & ~first[1:]  # the byte after a word stands for the whole gap
    at = np.flatnonzero(keep)
    out = np.where(word[at], B.LOWER[d[at]], 32).astype(np.uint8)
    n = np.concatenate([[0], np.cumsum(keep)])
    return out, at, n[k.starts], n[k.ends]


def normal_text(text: str) -> bytes:
    k = next(B.blocks(pa.array([text])))
    return normalise(k)[0].tobytes().strip(b" ")


def allowed(n: int, rate: float) -> int:
    return int(n * rate) if n >= 2 * PIECE else 0


def rolling(d: np.ndarray, width: int = PIECE) -> np.ndarray:
    """The ``width`` bytes (up to 8) from each position as one integer."""
    if len(d) < width:
        return np.zeros(0, np.uint64)
    v = np.concatenate([d, np.zeros(PIECE - width, np.uint8)]).astype(np.uint64)
    for step in (1, 2, 4):
        v = v[:-step] | v[step:] << B.U64(8 * step)
    return v & B.U64((1 << 8 * width) - 1) if width < PIECE else v


class Walk:
    """One random walk: whether to advance after emitting byte c at step j."""

    def __init__(self, seed: int, steps: int):
        self.go = np.random.default_rng(seed).integers(0, 2, (steps, 257)).astype(np.uint8)

    def embed(self, flat: np.ndarray, starts: np.ndarray, ends: np.ndarray, wanted: np.ndarray) -> np.ndarray:
        """Bytes that the walks from ``starts`` emit at the ``wanted`` steps (ascending): strings x steps; 256 stands past the end."""
        out = np.full((len(wanted), len(starts)), 256, np.int16)
        if not len(flat):
            return out.T
        at, last, j = starts.copy(), len(flat) - 1, 0
        for place, step in enumerate(wanted.tolist()):
            while j <= step:
                c = np.where(at < ends, flat[np.minimum(at, last)], 256)
                at += self.go[j][c]
                j += 1
            out[place] = c
        return out.T


@dataclass
class Tables:
    """Hash tables of one class of entries: for every table the sampled places of all entries."""

    entries: np.ndarray
    walks: list[Walk]
    wanted: list[np.ndarray]  # per walk: steps to emit
    places: list[np.ndarray]  # per walk: tables x SAMPLED, as indexes of these steps
    keys: np.ndarray = field(default=None)  # sorted
    owner: np.ndarray = field(default=None)

    @property
    def count(self) -> int:
        return sum(map(len, self.places))

    def samples(self, flat: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Packed sampled places with their table's number: strings x tables."""
        out, done = [], 0
        for walk, wanted, places in zip(self.walks, self.wanted, self.places, strict=True):
            emitted = walk.embed(flat, starts, ends, wanted)
            packed = np.zeros((len(starts), len(places)), np.uint64)
            for j in range(SAMPLED):
                packed = packed * B.U64(257) + emitted[:, places[:, j]].astype(np.uint64)
            out.append(packed | np.arange(done, done + len(places), dtype=np.uint64) << B.U64(32))
            done += len(places)
        return np.concatenate(out, 1)

    def probe(self, flat: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Distinct (window, entry) pairs that meet in some table."""
        asked = self.samples(flat, starts, ends)
        low = np.searchsorted(self.keys, asked.ravel(), side="left")
        n = np.searchsorted(self.keys, asked.ravel(), side="right") - low
        hit = np.flatnonzero(n)
        n, low = n[hit], low[hit]
        at = np.repeat(low - (np.cumsum(n) - n), n) + np.arange(n.sum())
        pair = np.unique(np.repeat(hit // asked.shape[1], n) * (1 << 32) + self.owner[at])
        return pair >> 32, pair & 0xFFFFFFFF


@dataclass
class Seeds:
    """Pieces of one width in order, and where they come from."""

    width: int
    value: np.ndarray
    owner: np.ndarray
    offset: np.ndarray
    bitmap: np.ndarray


@dataclass
class Index:
    ids: list
    texts: list[bytes]
    edits: np.ndarray  # of items
    item: np.ndarray  # of each entry
    offset: np.ndarray  # of the entry in its item
    size: np.ndarray
    most: np.ndarray  # edits of an entry
    need: np.ndarray  # intact pieces that a copy of an entry has at least
    seeds: list[Seeds] = field(default_factory=list)
    tables: list[Tables] = field(default_factory=list)
    class_of: np.ndarray = field(default=None)  # number of the entry's tables


def _class(n: int) -> int:
    return int(np.log(n) / np.log(SPREAD))


def build(ids: list, texts: list[bytes], rate: float = EDIT_RATE, recall: float = TARGET_RECALL, seed: int = 11) -> Index | None:
    """Index of normalised items; None if none is long enough."""
    kept = [(i, t) for i, t in zip(ids, texts, strict=True) if len(t) >= MIN_ITEM]
    if not kept:
        return None
    ids, texts = [i for i, _ in kept], [t for _, t in kept]
    cut = [np.linspace(0, len(t), -(-len(t) // WINDOW) + 1).astype(int) for t in texts]
    item = np.repeat(np.arange(len(texts)), [len(c) - 1 for c in cut])
    offset = np.concatenate([c[:-1] for c in cut])
    size = np.concatenate([np.diff(c) for c in cut])
    most = np.array([allowed(int(n), rate) for n in size])
    width = np.where(size // PIECE > most, PIECE, SHORT_PIECE)
    pieces = np.minimum(size // width, np.iinfo(np.int32).max)
    x = Index(ids, texts, np.array([allowed(len(t), rate) for t in texts]), item, offset, size, most, pieces - most)
    parts = [texts[i][o : o + n] for i, o, n in zip(item.tolist(), offset.tolist(), size.tolist(), strict=True)]
    for w in np.unique(width).tolist():
        mine = np.flatnonzero(width == w)
        value = np.concatenate([rolling(np.frombuffer(parts[e], np.uint8), w)[: pieces[e] * w : w] for e in mine])
        owner = np.repeat(mine, pieces[mine])
        at = np.concatenate([np.arange(pieces[e]) * w for e in mine])
        order = np.argsort(value, kind="stable")
        bitmap = np.zeros(1 << _SLOTS, bool)
        bitmap[_slot(value)] = True
        x.seeds.append(Seeds(w, value[order], owner[order], at[order], bitmap))
    kind = np.array([_class(int(n)) for n in size])
    x.class_of = np.searchsorted(np.unique(kind), kind)
    for c in np.unique(kind).tolist():
        mine = np.flatnonzero(kind == c)
        x.tables.append(_tables([parts[e] for e in mine], mine, most[mine], recall, seed + c))
    return x


def _tables(parts: list[bytes], entries: np.ndarray, most: np.ndarray, recall: float, seed: int) -> Tables:
    """Tables for one class, as many as its edited copies need."""
    rng = random.Random(seed)
    steps = max(SAMPLED, int(1.8 * min(map(len, parts))))
    walks = [Walk(seed * WALKS + w, steps) for w in range(WALKS)]
    every = [np.arange(steps)] * WALKS
    # copies as they stand in a text: with all their edits, and other words after them
    some = [i % len(parts) for i in range(0, max(TRIALS, 1))]
    copies = [_edited(parts[i], int(most[i]), rng) + bytes(rng.choices(b"etaoin shrdlu", k=len(parts[i]) // 4)) for i in some]
    chosen = sorted(set(some))
    left = [w.embed(*_flat([parts[i] for i in chosen]), steps_) for w, steps_ in zip(walks, every, strict=True)]
    right = [w.embed(*_flat(copies), steps_) for w, steps_ in zip(walks, every, strict=True)]
    of = np.searchsorted(chosen, some)
    same = [a[of] == b for a, b in zip(left, right, strict=True)]
    draw = np.random.default_rng(seed)
    places: list[list[np.ndarray]] = [[] for _ in walks]
    met, n = np.zeros(len(some), bool), 0
    while met.mean() < recall or n < WALKS:
        place = np.sort(draw.integers(0, steps, SAMPLED))
        met |= same[n % WALKS][:, place].all(1)
        places[n % WALKS].append(place)
        n += 1
    wanted = [np.unique(np.concatenate(p)) for p in places]
    t = Tables(entries, walks, wanted, [np.searchsorted(w, np.stack(p)) for w, p in zip(wanted, places, strict=True)])
    keys = t.samples(*_flat(parts))
    order = np.argsort(keys.ravel(), kind="stable")
    t.keys, t.owner = keys.ravel()[order], np.repeat(entries, t.count)[order]
    return t


def _flat(strings: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    ends = np.cumsum([len(s) for s in strings])
    return np.frombuffer(b"".join(strings), np.uint8), ends - np.array([len(s) for s in strings]), ends


def _slot(v: np.ndarray) -> np.ndarray:
    return ((v * B.U64(0x9E3779B97F4A7C15)) >> B.U64(64 - _SLOTS)).astype(np.int64)


def _edited(t: bytes, edits: int, rng: random.Random) -> bytes:
    b = bytearray(t)
    for _ in range(edits):
        p, o = rng.randrange(len(b)), rng.randrange(3)
        if o == 0:
            b[p] = rng.randrange(97, 123)
        elif o == 1:
            b.insert(p, rng.randrange(97, 123))
        elif len(b) > 1:
            del b[p]
    return bytes(b)


def best_match(item: bytes, region: bytes, limit: int) -> tuple[int, int, int] | None:
    """(distance, start, end) of the substring of ``region`` nearest to ``item``, if within ``limit``; bit-parallel, exact."""
    at = region.find(item)
    if at >= 0:
        return 0, at, at + len(item)
    end = _scan(item, region)
    d = min(end)
    if d > limit:
        return None
    stop = end.index(d) + 1
    back = _scan(item[::-1], region[:stop][::-1], anchored=True)
    size = max(i for i, v in enumerate(back) if v == d) + 1 if d in back else 0
    return d, stop - size, stop


def _scan(item: bytes, region: bytes, anchored: bool = False) -> list[int]:
    m = len(item)
    peq: dict[int, int] = {}
    for i, c in enumerate(item):
        peq[c] = peq.get(c, 0) | 1 << i
    full, high = (1 << m) - 1, 1 << (m - 1)
    vp, vn, d, out = full, 0, m, []
    for c in region:
        x = peq.get(c, 0) | vn
        d0 = (((x & vp) + vp) ^ vp) | x
        hn, hp = vp & d0, (vn | ~(vp | d0)) & full
        if hp & high:
            d += 1
        elif hn & high:
            d -= 1
        hp = hp << 1 | anchored
        vn = hp & d0 & full
        vp = (hn << 1 | ~(hp | d0)) & full
        out.append(d)
    return out


def diagonals(x: Index, d: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Places where an entry may lie: row, entry, lowest and highest diagonal (start of the entry in the block)."""
    found = []
    for seeds in x.seeds:
        v = rolling(d, seeds.width)
        at = np.flatnonzero(seeds.bitmap[_slot(v)])
        lo = np.searchsorted(seeds.value, v[at], side="left")
        n = np.searchsorted(seeds.value, v[at], side="right") - lo
        if not n.any():
            continue
        pos = np.repeat(at, n)
        s = np.repeat(lo, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        entry, diag = seeds.owner[s], pos - seeds.offset[s]
        row = np.searchsorted(ends, pos, side="right")
        ok = pos + seeds.width <= ends[row]
        row, entry, diag, s = row[ok], entry[ok], diag[ok], s[ok]
        if not len(row):
            continue
        wide = 2 * (2 * x.most[entry] + 1)
        for shift in (0, 1):
            bin_ = (diag + 2 * WINDOW + shift * (wide // 2)) // wide
            order = np.lexsort((s, bin_, entry, row))
            r, i, b, g, p = row[order], entry[order], bin_[order], diag[order], s[order]
            new = np.ones(len(r), bool)
            new[1:] = (r[1:] != r[:-1]) | (i[1:] != i[:-1]) | (b[1:] != b[:-1])
            fresh = new.copy()
            fresh[1:] |= p[1:] != p[:-1]  # each piece counts once
            lead = np.flatnonzero(new)
            count = np.add.reduceat(fresh.astype(np.int64), lead)
            good = count >= x.need[i[lead]]
            found.append((r[lead][good], i[lead][good], np.minimum.reduceat(g, lead)[good], np.maximum.reduceat(g, lead)[good]))
    r, i, a, b = (np.concatenate(f) for f in zip(*found, strict=True)) if found else (np.zeros(0, np.int64),) * 4
    order = np.lexsort((a, i, r))
    out: list[list[int]] = []
    for q in zip(r[order].tolist(), i[order].tolist(), a[order].tolist(), b[order].tolist(), strict=True):  # join overlapping ranges
        if out and out[-1][:2] == list(q[:2]) and q[2] <= out[-1][3] + 1:
            out[-1][3] = max(out[-1][3], q[3])
        else:
            out.append(list(q))
    return tuple(np.array(c, np.int64) for c in zip(*out, strict=True)) if out else (np.zeros(0, np.int64),) * 4


def meet(x: Index, windows: list[bytes], item: np.ndarray) -> np.ndarray:
    """Whether each window, taken alone, meets an entry of its item in some table."""
    hit = np.zeros(len(windows), bool)
    for t in x.tables:
        w, e = t.probe(*_flat(windows))
        hit[w[x.item[e] == item[w]]] = True
    return hit


@dataclass
class Place:
    """Part of a row where an entry may lie, or with entry -1 a whole row where any may."""

    row: int  # of the batch
    entry: int
    text: np.ndarray  # normalised block
    origin: np.ndarray  # position of each of its bytes in the original block
    base: int  # start of the row in the original block
    first: int
    last: int  # of the row in the text
    begins: np.ndarray  # windows


def places(x: Index, k: B.Block, everywhere: bool = False) -> list[Place]:
    """Places of a block.  ``everywhere`` takes all words of all rows against all entries, without passing over any."""
    d, at, starts, ends = normalise(k)
    gap = d == 32
    head = np.zeros(len(d), bool)
    head[1:] = ~gap[1:] & gap[:-1]
    head[starts[starts < ends]] = True
    head &= ~gap
    if everywhere:
        return [Place(k.first + r, -1, d, at, int(k.starts[r]), int(starts[r]), int(ends[r]), starts[r] + np.flatnonzero(head[starts[r] : ends[r]])) for r in np.flatnonzero(ends > starts).tolist()]
    out = []
    for r, i, a, b in zip(*(p.tolist() for p in diagonals(x, d, starts, ends)), strict=True):
        e, first, last = int(x.most[i]), int(starts[r]), int(ends[r])
        low, high = max(a - e, first), min(b + e, last - 1)
        begin = low + np.flatnonzero(head[low : high + 1])
        middle = min(max((a + b) // 2, first), last - 1)
        begin = np.unique(np.append(begin, middle))
        size, edits = len(x.texts[x.item[i]]), int(x.edits[x.item[i]])
        if size > WINDOW:  # its parts share the block
            out.append(Place(k.first + r, i, d, at, int(k.starts[r]), first, last, begin))
            continue
        lo, hi = max(low - 2 * edits, first), min(high + size + 2 * edits + 1, last)  # all that is read here; the block can go
        out.append(Place(k.first + r, i, d[lo:hi].copy(), at[lo:hi].copy(), int(k.starts[r]), 0, hi - lo, begin - lo))
    return out


def settle(x: Index, found: list[Place]) -> Iterator[tuple[int, int, int, int, int]]:
    """(row, item, start, end, distance) of the places that hold an item; offsets in the original bytes of the row."""
    if not found:
        return
    texts = {id(p.text): p.text for p in found}
    shift, total = {}, 0
    for key, text in texts.items():
        shift[key], total = total, total + len(text)
    flat = np.concatenate(list(texts.values()))
    of = np.repeat(np.arange(len(found)), [len(p.begins) for p in found])
    begin = np.concatenate([p.begins + shift[id(p.text)] for p in found])
    end = np.array([p.last + shift[id(p.text)] for p in found])[of]
    asked = np.array([p.entry for p in found])[of]
    met: dict[tuple[int, int, int], list[tuple[int, int]]] = {}
    for c, t in enumerate(x.tables):
        mine = np.flatnonzero((asked < 0) | (x.class_of[np.maximum(asked, 0)] == c))
        for done in range(0, len(mine), WINDOWS_AT_ONCE):
            part = mine[done : done + WINDOWS_AT_ONCE]
            w, e = t.probe(flat, begin[part], end[part])
            w = part[w]
            ok = (asked[w] < 0) | (asked[w] == e)
            w, e = w[ok], e[ok]
            for j, i, at in zip(of[w].tolist(), x.item[e].tolist(), (begin[w] - x.offset[e]).tolist(), strict=True):
                met.setdefault((found[j].row, i, id(found[j].text)), []).append((at, j))  # where the item would start
    best: dict[tuple[int, int], set[tuple[int, int, int]]] = {}
    for (row, item, _), spots in met.items():
        text, edits = x.texts[item], int(x.edits[item])
        spots.sort()
        first = 0
        for n in range(1, len(spots) + 1):  # overlapping windows are verified together
            if n < len(spots) and spots[n][0] <= spots[n - 1][0] + len(text):
                continue
            p = found[spots[first][1]]
            moved = shift[id(p.text)]
            lo = max(spots[first][0] - moved - 2 * edits, p.first)
            hi = min(spots[n - 1][0] - moved + len(text) + 2 * edits, p.last)
            m = best_match(text, p.text[lo:hi].tobytes(), edits)
            if m and m[2] > m[1]:
                best.setdefault((row, item), set()).add((m[0], int(p.origin[lo + m[1]]) - p.base, int(p.origin[lo + m[2] - 1]) + 1 - p.base))
            first = n
    for (row, item), spots in sorted(best.items()):
        taken: list[tuple[int, int]] = []
        for dist, a, b in sorted(spots):
            if all(b <= c or a >= e for c, e in taken):
                taken.append((a, b))
                yield row, item, a, b, dist


def search(x: Index, column: pa.Array, everywhere: bool = False) -> Iterator[tuple[int, int, int, int, int]]:
    """Items in the texts of a column; windows of many blocks are embedded together."""
    held: list[Place] = []
    for k in B.blocks(column):
        held += places(x, k, everywhere)
        if sum(len(p.begins) for p in held) > WINDOWS_AT_ONCE:
            yield from settle(x, held)
            held = []
    yield from settle(x, held)


def _indexes(items: DataFrame, id_col: str, text_col: str, rate: float, recall: float) -> Iterator[Index]:
    """Indexes of groups of items; the driver holds one group at a time."""
    src = only(items, item_id=id_col, text=text_col).where(F.col("text").isNotNull())
    size = src.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    groups = max(1, -(-size // GROUP_BYTES))
    for g in range(groups):
        part = src if groups == 1 else src.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(groups)) == g)
        rows = sorted(part.collect(), key=lambda r: (r[0] is not None, str(r[0]), r[1]))  # one group of items
        x = build([r[0] for r in rows], [normal_text(r[1]) for r in rows], rate, recall)
        if x:
            yield x


def leaks(docs: DataFrame, items: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_id_col: str = "item_id", item_text_col: str = "text", rate: float = EDIT_RATE, recall: float = TARGET_RECALL, everywhere: bool = False) -> DataFrame:
    """Benchmark items found in documents: (doc_id, item_id, start, end, distance), offsets in bytes.

    An item is found where a substring is within ``rate`` of its length in
    edits; of overlapping places of one item the nearest counts, the first of ties.
    Items with null text or under ``MIN_ITEM`` normalised bytes are left out;
    equal items are each reported.  Null and empty texts hold nothing.  Null
    ids stay; repeated rows give repeated results; no rows on either side
    give an empty result; other columns are ignored.  Ids are of any type.
    An item of any length is held by the driver as a whole, and verified
    against a stretch of a text of its own size.
    """
    src = only(docs, doc_id=id_col, text=text_col)
    schema = f"doc_id {src.dtypes[0][1]}, item_id {dict(items.dtypes)[item_id_col]}, start bigint, end bigint, distance int"
    out = docs.sparkSession.createDataFrame([], schema)
    items_type = to_arrow_type(items.schema[item_id_col].dataType)
    for x in _indexes(items, item_id_col, item_text_col, rate, recall):
        shared = docs.sparkSession.sparkContext.broadcast(x)  # at most GROUP_BYTES of items

        def run(batch: pa.RecordBatch, shared=shared) -> Iterator[pa.RecordBatch]:
            ids = pa.array(shared.value.ids, items_type)
            found = list(search(shared.value, batch.column(1), everywhere))
            if found:
                r, i, a, b, dist = (np.array(c) for c in zip(*found, strict=True))
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(r)), ids.take(pa.array(i)), pa.array(a), pa.array(b), pa.array(dist.astype(np.int32))], names=["doc_id", "item_id", "start", "end", "distance"])

        out = out.unionByName(src.mapInArrow(B.arrow_map(run), schema))
    return out


def reject(docs: DataFrame, items: DataFrame, text_col: str = "text", item_id_col: str = "item_id", item_text_col: str = "text", rate: float = EDIT_RATE, recall: float = TARGET_RECALL) -> DataFrame:
    """Rows without any benchmark item, with all their columns, by one pass per group of items and no join.

    Null and empty texts stay, as do rows with a null id; each repeated row is judged alike.
    """
    at = docs.columns.index(text_col)
    for x in _indexes(items, item_id_col, item_text_col, rate, recall):
        shared = docs.sparkSession.sparkContext.broadcast(x)

        def run(batch: pa.RecordBatch, shared=shared) -> Iterator[pa.RecordBatch]:
            keep = np.ones(batch.num_rows, bool)
            keep[[f[0] for f in search(shared.value, batch.column(at))]] = False
            yield batch.filter(pa.array(keep))

        docs = docs.mapInArrow(B.arrow_map(run), docs.schema)
    return docs
