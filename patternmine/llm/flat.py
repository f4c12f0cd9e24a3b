"""Words of many texts at once, as numpy arrays over the bytes of an Arrow column.

Nothing here makes a Python string.  Pieces of a batch are taken so that the
working arrays stay small however long the texts of the batch are together;
one very long text costs about ten times its bytes.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

PIECE_BYTES = 6_000_000
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_rng = np.random.RandomState(20240229)
_TABLE = (_rng.randint(0, 2**32, 256, np.uint64) << np.uint64(32)) | _rng.randint(0, 2**32, 256, np.uint64)
_STEP = np.uint64(0x9E3779B97F4A7C15)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def pieces(batch: pa.RecordBatch, column: str, limit: int = PIECE_BYTES) -> Iterator[pa.RecordBatch]:
    """Row ranges of ``batch`` whose texts have at most ``limit`` bytes together (one row at least)."""
    n = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    ends = np.cumsum(n)
    at = 0
    while at < batch.num_rows:
        base = ends[at - 1] if at else 0
        to = max(at + 1, int(np.searchsorted(ends, base + limit, "right")))
        yield batch.slice(at, to - at)
        at = to


class Flat:
    """Bytes, words and word hashes of a text column (null counts as empty)."""

    def __init__(self, texts: pa.Array):
        texts = pc.fill_null(texts, "") if texts.null_count else texts
        wide = pa.types.is_large_string(texts.type)
        _, offsets, data = texts.buffers()
        o = np.frombuffer(offsets, np.int64 if wide else np.int32)[texts.offset : texts.offset + len(texts) + 1].astype(np.int64)
        self.bytes = np.frombuffer(data, np.uint8)[o[0] : o[-1]] if data is not None and len(o) > 1 else np.zeros(0, np.uint8)
        self.offsets = o - o[0]
        self.docs = len(texts)

    def find_words(self) -> None:
        """Sets ``starts``, ``ends`` (byte positions) and ``first`` (word range of each text)."""
        b, o = self.bytes, self.offsets
        solid = ~_SPACE[b]
        begin, end = solid.copy(), solid.copy()
        begin[1:] &= ~solid[:-1]
        end[:-1] &= ~solid[1:]
        full = o[1:] > o[:-1]
        begin[o[:-1][full]] = solid[o[:-1][full]]
        end[o[1:][full] - 1] = solid[o[1:][full] - 1]
        self.starts = np.flatnonzero(begin)
        self.ends = np.flatnonzero(end) + 1
        self.first = np.searchsorted(self.starts, o)

    def word_hashes(self, lower: bool = True) -> np.ndarray:
        """A 64-bit hash of each word; A-Z count as a-z when ``lower``."""
        out = np.empty(len(self.starts), np.uint64)
        table = _TABLE[_LOWER] if lower else _TABLE
        at, n = 0, len(self.starts)
        while at < n:
            to = max(at + 1, int(np.searchsorted(self.ends, self.starts[at] + 2_000_000, "right")))
            s, e = self.starts[at:to], self.ends[at:to]
            length = e - s
            offset = np.cumsum(length) - length
            index = np.arange(int(length.sum())) - np.repeat(offset - s, length)
            place = index - np.repeat(s, length)
            power = np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(int(length.max()), _STEP, np.uint64))])
            value = table[self.bytes[index]] * power[place]
            out[at:to] = mix(np.add.reduceat(value, offset) ^ (length.astype(np.uint64) << np.uint64(48)))
            at = to
        return out

    def doc_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(self.docs), np.diff(self.first))
