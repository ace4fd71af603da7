"""Vectorised scanning of UTF-8 text that arrives in Arrow batches.

The text operators never turn a column into Python strings.  They look at the
data buffer of the Arrow column as a ``uint8`` array, cut it into blocks of
whole rows of about ``BLOCK`` bytes (one longer row makes one longer block) and
work on whole blocks with numpy.  Peak memory of a worker is a small multiple
of max(BLOCK, longest row).

Hashes are polynomial prefix hashes modulo 2**64 over a random byte alphabet,
so the hash of any byte range is O(1) after one cumulative sum.  They choose
candidates or name rows; where two things must be *equal*, either two
independent lanes (128 bit) or the bytes themselves decide.
"""

from __future__ import annotations

import ctypes
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa

BLOCK = 1 << 19
U64 = np.uint64

_rng = np.random.default_rng(20240229)
_ALPHABET = _rng.integers(1, 2**63, size=(2, 256), dtype=np.uint64) * U64(2) + U64(1)
_BASE = (0x9E3779B97F4A7C15 | 1, 0xD6E8FEB86659FD93 | 1)
_INV = tuple(pow(b, -1, 1 << 64) for b in _BASE)
_powers: list[tuple[np.ndarray, np.ndarray]] = []

# byte classes ------------------------------------------------------------
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
LETTER = np.zeros(256, bool)
LETTER[65:91] = LETTER[97:123] = True
LETTER[128:] = True
DIGIT = np.zeros(256, bool)
DIGIT[48:58] = True
WORD = LETTER | DIGIT
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser: every input bit reaches every output bit."""
    x = x ^ (x >> U64(33))
    x = x * U64(0xFF51AFD7ED558CCD)
    x = x ^ (x >> U64(29))
    x = x * U64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> U64(32))


def _power_tables(n: int, lane: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers[0][0]) < n:
        size = max(n, BLOCK + 1)
        made = []
        for i in range(2):
            up = np.full(size, U64(_BASE[i]))
            down = np.full(size, U64(_INV[i]))
            up[0] = down[0] = 1
            made.append((np.multiply.accumulate(up), np.multiply.accumulate(down)))
        _powers[:] = made
    return _powers[lane]


class RangeHash:
    """Hash of any byte range of ``data`` in O(1)."""

    def __init__(self, data: np.ndarray, lane: int = 0, fold: bool = False):
        n = len(data)
        up, self.down = _power_tables(n + 1, lane)
        table = _ALPHABET[lane]
        if fold:
            table = table[LOWER]
        self.prefix = np.zeros(n + 1, np.uint64)
        np.cumsum(table[data] * up[:n], out=self.prefix[1:])

    def __call__(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        raw = (self.prefix[ends] - self.prefix[starts]) * self.down[starts]
        return mix64(raw + (ends - starts).astype(np.uint64) * U64(0x9E3779B97F4A7C15))


@dataclass
class Block:
    """Whole rows ``first .. first+n`` of a batch."""

    first: int
    data: np.ndarray  # bytes of these rows, without gaps
    starts: np.ndarray  # per row, into data
    ends: np.ndarray
    valid: np.ndarray  # False where the text is null (then starts == ends)

    @property
    def n(self) -> int:
        return len(self.starts)

    def row_of(self, positions: np.ndarray) -> np.ndarray:
        """Row (within the block) that holds each byte position."""
        return np.searchsorted(self.ends, positions, side="right")

    def row_ids(self) -> np.ndarray:
        """Row number of every byte."""
        return np.repeat(np.arange(self.n, dtype=np.int32), self.ends - self.starts)


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bytes, offsets, valid) of a string or binary column; nulls have length 0."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    n = len(column)
    valid = np.ones(n, bool) if column.null_count == 0 else np.asarray(column.is_valid())
    _, offs, data = column.buffers()
    kind = np.int64 if wide else np.int32
    offsets = np.frombuffer(offs, kind, count=n + 1, offset=column.offset * kind().itemsize).astype(np.int64) if n else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw, offsets, valid


def blocks(column: pa.Array, size: int = BLOCK) -> Iterator[Block]:
    """Cut a text column into blocks of whole rows."""
    raw, offsets, valid = text_buffers(column)
    n = len(valid)
    i = 0
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + size, side="right")) - 1
        j = min(max(j, i + 1), n)
        base = offsets[i]
        ends = offsets[i + 1 : j + 1] - base
        starts = offsets[i:j] - base
        yield Block(i, raw[base : offsets[j]], starts, ends, valid[i:j])
        i = j


def runs(mask: np.ndarray, block: Block) -> tuple[np.ndarray, np.ndarray]:
    """Maximal runs of True that don't cross a row border: (starts, ends)."""
    n = len(mask)
    if n == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    before = np.empty(n, bool)
    before[0] = False
    before[1:] = mask[:-1]
    first = block.starts[block.starts < n]
    before[first] = False
    after = np.empty(n, bool)
    after[-1] = False
    after[:-1] = mask[1:]
    last = block.ends[block.ends > 0] - 1
    after[last] = False
    return np.flatnonzero(mask & ~before), np.flatnonzero(mask & ~after) + 1


def words(block: Block) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word runs (letters, digits, any byte of a multi-byte character): starts, ends, row."""
    s, e = runs(WORD[block.data], block)
    return s, e, block.row_of(s)


def splits(block: Block, byte: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Pieces of every non-null row between separators: starts, ends, row, index in row.

    An empty text has one empty piece, as ``split`` of a string has.
    """
    cut = np.flatnonzero(block.data == byte)
    row_cut = block.row_of(cut)
    per = np.bincount(row_cut, minlength=block.n) + block.valid
    per[~block.valid] = 0
    total = int(per.sum())
    row = np.repeat(np.arange(block.n), per)
    first = np.cumsum(per) - per
    index = np.arange(total) - first[row]
    starts = np.empty(total, np.int64)
    ends = np.empty(total, np.int64)
    lead = first[block.valid & (per > 0)]
    starts[lead] = block.starts[block.valid]
    tail = lead + per[block.valid] - 1
    ends[tail] = block.ends[block.valid]
    place = first[row_cut] + (np.arange(len(cut)) - np.searchsorted(row_cut, row_cut, side="left"))
    ends[place] = cut
    starts[place + 1] = cut + 1
    return starts, ends, row, index


def gather(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of many ranges laid end to end, and their offsets."""
    lengths = ends - starts
    offsets = np.zeros(len(starts) + 1, np.int64)
    np.cumsum(lengths, out=offsets[1:])
    at = np.arange(offsets[-1]) + np.repeat(starts - offsets[:-1], lengths)
    return data[at], offsets


def binary_array(data: np.ndarray, offsets: np.ndarray, text: bool = False) -> pa.Array:
    """Arrow string/binary array over packed bytes."""
    kind = pa.string() if text else pa.binary()
    return pa.Array.from_buffers(kind, len(offsets) - 1, [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(np.ascontiguousarray(data))])


def slices(column: pa.Array, rows: np.ndarray, starts: np.ndarray, ends: np.ndarray, block: Block) -> pa.Array:
    """String array of byte ranges of a block."""
    return binary_array(*gather(block.data, starts, ends), text=True)


def segment_sum(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Sum of values[starts:ends] for each range, also for empty ranges."""
    total = np.zeros(len(values) + 1, np.float64)
    np.cumsum(values, out=total[1:])
    return total[ends] - total[starts]


def _free() -> None:
    """Hand freed memory back to the system, so that idle workers stay small."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def _trimmer() -> Callable[[int], int] | None:
    try:
        return ctypes.CDLL("libc.so.6").malloc_trim
    except (OSError, AttributeError):  # not glibc
        return None


_trim = _trimmer()


def arrow_map(make: Callable[[pa.RecordBatch], Iterator[pa.RecordBatch]]):
    """mapInArrow body from a function of one batch."""

    def over(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from rankfuse.llm.bytescan import _free  # here, as a function of the C library can't be shipped

        for batch in batches:
            if batch.num_rows:
                yield from make(batch)
            del batch
            _free()

    return over
