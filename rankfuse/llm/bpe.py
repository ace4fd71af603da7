"""Byte-pair encoding with forced boundaries, and decoding.

A pair of bytes that is adjacent inside no vocabulary token can never be merged,
nor can any merge span it: the border between the two is a cut of the final
encoding whatever the rest of the text is.  A text is therefore cut at all such
pairs, the fragments are encoded independently of each other, and their token
lists are laid end to end.  In running text nearly every word border is a forced
cut, so the fragments repeat; one block encodes each distinct fragment once.

The vocabulary's own pre-splitting pattern is respected: a forced cut is used
only where scanning the pattern anew from the cut gives the same pieces (not
after white space, not inside a character, not before an apostrophe that
follows a symbol).  The result equals the reference encoder's on the whole text.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import bytescan as B
from .frames import only

DEFAULT_VOCABULARY = "/opt/tokenizers/byte_bpe_50k.tiktoken"
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
_coders: dict[bytes, Coder] = {}  # of this worker, by digest of the vocabulary


class Coder:
    """Encoder and decoder of one vocabulary of byte tokens with ranks."""

    def __init__(self, vocabulary: bytes, pattern: str = PATTERN):
        import tiktoken

        pairs = [line.split() for line in vocabulary.splitlines() if line.strip()]
        ranks = {base64.b64decode(token): int(rank) for token, rank in pairs}
        self.piece = tiktoken.Encoding("fragments", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})._core_bpe.encode_ordinary
        self.joinable = np.zeros((256, 256), bool)
        size = max(ranks.values()) + 1
        lengths = np.zeros(size, np.int64)
        for token, rank in ranks.items():
            lengths[rank] = len(token)
            if len(token) > 1:
                t = np.frombuffer(token, np.uint8)
                self.joinable[t[:-1], t[1:]] = True
        self.token_offsets = np.concatenate([[0], np.cumsum(lengths)])
        self.token_bytes = np.zeros(self.token_offsets[-1], np.uint8)
        for token, rank in ranks.items():
            self.token_bytes[self.token_offsets[rank] : self.token_offsets[rank + 1]] = np.frombuffer(token, np.uint8)
        self.lengths = lengths

    def cuts(self, block: B.Block) -> np.ndarray:
        """Positions at which a fragment starts (row starts included)."""
        d = block.data
        n = len(d)
        if n == 0:
            return np.zeros(0, np.int64)
        left, right = d[:-1], d[1:]
        ok = ~self.joinable[left, right] & ((right & 0xC0) != 0x80) & ~B.SPACE[left]
        two = np.empty(n - 1, np.uint8)  # byte before left
        if n > 1:
            two[0] = 0
            two[1:] = d[:-2]
        tail = (left & 0xC0) == 0x80
        long_char = tail & ((two & 0xC0) == 0x80)
        blank = tail & (two == 0xC2) & ((left == 0x85) | (left == 0xA0))
        plain = (B.LETTER | B.DIGIT)[left] & (left < 128)
        ok &= ~long_char & ~blank & ((right != 39) | plain)
        start = np.zeros(n, bool)
        start[1:] = ok
        start[block.starts[block.ends > block.starts]] = True
        return np.flatnonzero(start)

    def encode_block(self, block: B.Block) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all rows end to end, offsets per row)."""
        begin = self.cuts(block)
        if len(begin) == 0:
            return np.zeros(0, np.int32), np.zeros(block.n + 1, np.int64)
        end = np.append(begin[1:], len(block.data))
        h = B.RangeHash(block.data)(begin, end)
        check = B.RangeHash(block.data, 1)(begin, end)
        _, first, which = np.unique(h, return_index=True, return_inverse=True)
        if (check != check[first][which]).any():  # two fragments with one hash
            _, first, which = np.unique(np.stack([h, check], 1), axis=0, return_index=True, return_inverse=True)
            which = which.ravel()
        raw = block.data.tobytes()
        piece = self.piece
        found = [piece(raw[a:b].decode()) for a, b in zip(begin[first].tolist(), end[first].tolist(), strict=True)]
        size = np.fromiter(map(len, found), np.int64, len(found))
        flat = np.fromiter((t for f in found for t in f), np.int32, int(size.sum()))
        offset = np.cumsum(size) - size
        per = size[which]
        out = np.zeros(len(per) + 1, np.int64)
        np.cumsum(per, out=out[1:])
        ids = flat[np.arange(out[-1]) + np.repeat(offset[which] - out[:-1], per)]
        edge = np.searchsorted(begin, np.append(block.starts, len(block.data)), side="left")
        return ids, out[edge]

    def decode_ids(self, ids: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(bytes end to end, offsets per row)."""
        data, at = B.gather(self.token_bytes, self.token_offsets[ids], self.token_offsets[ids] + self.lengths[ids])
        return data, at[offsets]


def _coder(shared) -> Coder:
    key, vocabulary = shared.value
    if key not in _coders:
        _coders.clear()
        _coders[key] = Coder(vocabulary)
    return _coders[key]


def _vocabulary(df: DataFrame, path: str):
    with open(path, "rb") as f:  # a fixed file of about 1 MB, whatever the corpus
        vocabulary = f.read()
    return df.sparkSession.sparkContext.broadcast((hashlib.sha256(vocabulary).digest(), vocabulary))


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", vocabulary: str = DEFAULT_VOCABULARY) -> DataFrame:
    """Token ids of every text.

    Returns (doc_id, n_tokens, token_ids, round_trip), one row per input row in
    no fixed order.  A null text has null tokens, count and round_trip; an empty
    text has none (0, [], true).  Null ids stay, repeated rows give repeated
    results, an empty table gives an empty result and other columns are ignored.
    Texts are encoded whole, whatever their length.  ``round_trip`` says that
    decoding the ids gave the text's bytes again.
    """
    shared = _vocabulary(docs, vocabulary)

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        coder = _coder(shared)
        for k in B.blocks(batch.column(1)):
            ids, offsets = coder.encode_block(k)
            data, at = coder.decode_ids(ids, offsets)
            same = np.diff(at) == k.ends - k.starts
            if len(data) == len(k.data):
                odd = np.flatnonzero(data != k.data)
                same[k.row_of(odd)] = False
            absent = ~k.valid
            lists = pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32), mask=np.append(absent, False)), pa.array(ids))
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(k.first, k.n), pa.array(np.diff(offsets).astype(np.int32), mask=absent), lists, pa.array(same, mask=absent)],
                names=["doc_id", "n_tokens", "token_ids", "round_trip"],
            )

    src = only(docs, doc_id=id_col, text=text_col)
    return src.mapInArrow(B.arrow_map(run), f"doc_id {src.dtypes[0][1]}, n_tokens int, token_ids array<int>, round_trip boolean")


def decode(tokens: DataFrame, id_col: str = "doc_id", ids_col: str = "token_ids", vocabulary: str = DEFAULT_VOCABULARY) -> DataFrame:
    """Texts of token ids: (doc_id, text).  A null list gives a null text, an empty list an empty one.

    Bytes that aren't UTF-8 (ids cut inside a character) become U+FFFD; an id outside
    the vocabulary or a null id raises.
    """
    shared = _vocabulary(tokens, vocabulary)

    def run(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        coder = _coder(shared)
        column = batch.column(1)
        ids = np.asarray(column.flatten())
        lengths = np.asarray(column.value_lengths().fill_null(0)).astype(np.int64)
        if len(ids) and (ids.dtype.kind != "i" or ids.min() < 0 or ids.max() >= len(coder.lengths) or (coder.lengths[ids] == 0).any()):
            raise ValueError("a token id is not in the vocabulary")
        offsets = np.concatenate([[0], np.cumsum(lengths)])
        data, at = coder.decode_ids(ids, offsets)
        raw = data.tobytes()
        texts = [raw[a:b].decode("utf-8", "replace") if ok else None for a, b, ok in zip(at[:-1].tolist(), at[1:].tolist(), column.is_valid().to_pylist(), strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    src = only(tokens, doc_id=id_col, token_ids=ids_col)
    return src.mapInArrow(B.arrow_map(run), f"doc_id {src.dtypes[0][1]}, text string")
