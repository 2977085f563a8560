"""Word spans and word fingerprints of Arrow text columns, without Python strings."""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash

#: Bytes of text that are handled at once, unless one text alone is longer.
SLICE_BYTES = 2 << 20
_BLOCK = 1 << 20
_BASE = 0x9E3779B97F4A7C15
_ONE = np.uint64(1)


def _white() -> np.ndarray:
    """Bytes of words that white space separates: all but space and 09 to 0D."""
    word = np.ones(256, dtype=bool)
    word[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = False
    return word


def _alnum() -> np.ndarray:
    """Bytes of words made of digits, ASCII letters and everything beyond ASCII."""
    word = np.zeros(256, dtype=bool)
    word[0x30:0x3A] = True
    word[0x41:0x5B] = True
    word[0x61:0x7B] = True
    word[0x80:] = True
    return word


def _lower() -> np.ndarray:
    table = np.arange(256, dtype=np.uint8)
    table[0x41:0x5B] += 0x20
    return table


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection on 64-bit numbers whose output bits all depend on all input bits."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the base and of its inverse modulo 2**64."""
    step = np.full(n, _BASE, dtype=np.uint64)
    back = np.full(n, pow(_BASE, -1, 1 << 64), dtype=np.uint64)
    step[:1] = back[:1] = 1
    return np.cumprod(step, dtype=np.uint64), np.cumprod(back, dtype=np.uint64)


def text_bytes(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a text column and the len + 1 offsets of its rows; null is empty.

    Bytes with their offsets are also taken as they are.
    """
    if isinstance(column, tuple):
        return column
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if isinstance(column, pa.ChunkedArray):
        column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.large_string())
    column = pc.fill_null(column.cast(pa.large_string()), "")
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, ends, data = column.buffers()
    at = np.frombuffer(ends, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8)[at[0] : at[-1]] if data is not None and at[-1] > at[0] else np.zeros(0, np.uint8)
    return raw, at - at[0]


class Words:
    """Words of the rows of a text column.

    starts, ends: byte positions; row: row of each word; first: for each row the
    number of words before it, with the total last.
    """

    def __init__(self, column, kind: str = "white", lower: bool = False):
        self.data, self.at = text_bytes(column)
        table = _white() if kind == "white" else _alnum()
        if kind == "letters":
            table[0x30:0x3A] = False
        inside = table[self.data]
        if lower:
            self.data = _lower()[self.data]
        edge = np.zeros(len(self.data) + 1, dtype=bool)
        edge[self.at] = True
        opens = inside.copy()
        opens[1:] &= ~inside[:-1] | edge[1:-1]
        closes = inside
        closes[:-1] &= ~inside[1:] | edge[1:-1]
        self.starts = np.flatnonzero(opens)
        self.ends = np.flatnonzero(closes) + 1
        self.first = np.searchsorted(self.starts, self.at)
        self.row = np.repeat(np.arange(len(self.at) - 1), np.diff(self.first))
        self.n = len(self.starts)

    def hashes(self) -> np.ndarray:
        """A 64-bit fingerprint for each word, from its bytes alone."""
        out = np.empty(self.n, np.uint64)
        if not self.n:
            return out
        pw, back = powers(min(_BLOCK, int(self.ends[-1] - self.starts[0])) + 1)
        salt = mix(np.arange(1, 257, dtype=np.uint64))
        i = 0
        while i < self.n:
            lo = self.starts[i]
            j = int(np.searchsorted(self.ends, lo + _BLOCK, side="right"))
            if j <= i:  # one word longer than a block
                out[i] = xxhash.xxh64_intdigest(self.data[lo : self.ends[i]].tobytes(), seed=7)
                i += 1
                continue
            part = self.data[lo : self.ends[j - 1]]
            sums = np.zeros(len(part) + 1, np.uint64)
            np.cumsum(salt[part] * pw[: len(part)], out=sums[1:])
            s, e = self.starts[i:j] - lo, self.ends[i:j] - lo
            out[i:j] = (sums[e] - sums[s]) * back[s] + (e - s).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
            i = j
        return mix(out)


def run_hashes(h: np.ndarray, start: np.ndarray, stop: np.ndarray) -> np.ndarray:
    """A fingerprint for each run start..stop of word fingerprints."""
    out = np.empty(len(start), np.uint64)
    if not len(start):
        return out
    order = np.argsort(start, kind="stable")
    i, start_o, stop_o = 0, start[order], stop[order]
    while i < len(order):
        lo = int(start_o[i])
        j = max(i + 1, int(np.searchsorted(start_o, lo + (_BLOCK >> 1))))
        part = h[lo : int(stop_o[i:j].max())]
        pw, back = powers(len(part) + 1)
        sums = np.zeros(len(part) + 1, np.uint64)
        np.cumsum(part * pw[: len(part)], out=sums[1:])
        s, e = start_o[i:j] - lo, stop_o[i:j] - lo
        out[order[i:j]] = (sums[e] - sums[s]) * back[s] + (e - s).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)
        i = j
    return mix(out)


def classes(h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The number of each value's class, by first occurrence, and where each class occurs first."""
    code = pa.array(h).dictionary_encode().indices.to_numpy(zero_copy_only=False).astype(np.int64)
    first = np.flatnonzero(np.diff(np.maximum.accumulate(code), prepend=-1))
    return code, first


def take_ranges(data: np.ndarray, start: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of the given ranges one after another, and their offsets."""
    size = stop - start
    at = np.zeros(len(size) + 1, np.int64)
    np.cumsum(size, out=at[1:])
    out = np.empty(at[-1], np.uint8)
    i = 0
    while i < len(size):  # bytes of a block at a time, so that their places need little memory
        j = max(i + 1, int(np.searchsorted(at, at[i] + _BLOCK, side="right")) - 1)
        if j == i + 1:
            out[at[i] : at[j]] = data[start[i] : stop[i]]
        else:
            out[at[i] : at[j]] = data[np.arange(at[j] - at[i]) + np.repeat(start[i:j] - at[i:j] + at[i], size[i:j])]
        i = j
    return out, at


def binary_column(data: np.ndarray, at: np.ndarray, kind: pa.DataType | None = None) -> pa.Array:
    return pa.Array.from_buffers(kind or pa.large_binary(), len(at) - 1, [None, pa.py_buffer(at.astype(np.int64)), pa.py_buffer(np.ascontiguousarray(data))])


def release() -> None:
    """Gives back to the machine what a worker has freed, as Spark keeps workers from stage to stage."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):  # not glibc
        pass


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Batches cut so that each holds at most that many bytes of text, or one row."""
    release()
    for batch in batches:
        if not batch.num_rows:
            continue
        size = pc.fill_null(pc.binary_length(batch.column(batch.schema.get_field_index(text))), 0).to_numpy(zero_copy_only=False)
        total = np.concatenate([[0], np.cumsum(size, dtype=np.int64)])
        lo = 0
        while lo < batch.num_rows:
            hi = max(lo + 1, int(np.searchsorted(total, total[lo] + most, side="right")) - 1)
            yield batch.slice(lo, hi - lo)
            lo = hi
        release()
