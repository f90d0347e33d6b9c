"""Vectorised text primitives on Arrow string arrays: code points, word runs, rolling hashes.

Everything works on the flat buffers of a slice of a batch, so no Python loop visits a
character or a word.  A slice holds a bounded number of bytes (``slices``), except that one
single text longer than the bound forms a slice by itself.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401

U64 = np.uint64
_GOLD, _M1, _M2 = U64(0x9E3779B97F4A7C15), U64(0xBF58476D1CE4E5B9), U64(0x94D049BB133111EB)
#: An odd base of the polynomial hash and its inverse modulo 2**64.
_BASE = 0xD1342543DE82EF95
_BASE_INV = pow(_BASE, -1, 1 << 64)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of 64-bit integers."""
    z = x.astype(U64) + _GOLD
    z = (z ^ (z >> U64(30))) * _M1
    z = (z ^ (z >> U64(27))) * _M2
    return z ^ (z >> U64(31))


@lru_cache(maxsize=4)
def symbol_table(size: int) -> np.ndarray:
    """A random 64-bit value for each symbol."""
    return mix64(np.arange(1, size + 1, dtype=U64))


@lru_cache(maxsize=1)
def _powers(size: int) -> tuple[np.ndarray, np.ndarray]:
    up, down = np.full(size, _BASE, U64), np.full(size, _BASE_INV, U64)
    up[0] = down[0] = 1
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse, at least n of each."""
    return _powers(1 << max(16, int(n).bit_length()))


@lru_cache(maxsize=1)
def _trim():
    return getattr(ctypes.CDLL(None), "malloc_trim", None)


def release() -> None:
    """Gives freed memory back to the system: drivers run many fits, and idle workers would keep theirs."""
    pa.default_memory_pool().release_unused()
    if trim := _trim():
        trim(0)


def slices(batch: pa.RecordBatch, column: str, max_bytes: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Consecutive slices whose texts have about max_bytes at most; what was used for them goes back to the system after the last."""
    if batch.num_rows == 0:
        return
    lengths = pa.compute.fill_null(pa.compute.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    block = np.concatenate([[0], np.cumsum(lengths.astype(np.int64) + 16)]) // max_bytes
    cuts = np.concatenate([[0], np.flatnonzero(np.diff(block[:-1])) + 1, [batch.num_rows]])
    for a, b in zip(cuts[:-1], cuts[1:], strict=True):
        if b > a:
            yield batch.slice(int(a), int(b - a))
    release()


def utf8(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of the texts, and where each text starts (one offset more than texts); null is empty."""
    if arr.null_count:
        arr = pa.compute.fill_null(arr, "")
    wide = pa.types.is_large_string(arr.type)
    offs = np.frombuffer(arr.buffers()[1], np.int64 if wide else np.int32)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64)
    raw = arr.buffers()[2]
    data = np.frombuffer(raw, np.uint8)[offs[0] : offs[-1]] if raw is not None else np.zeros(0, np.uint8)
    return data, offs - offs[0]


def code_points(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """All code points of the texts, and where each text starts.  A malformed byte counts as one symbol."""
    data, offs = utf8(arr)
    heads = (data & 0xC0) != 0x80
    text = data.tobytes().decode("utf-8", "surrogateescape")
    if len(text) == int(heads.sum()):
        at = np.concatenate([[0], np.cumsum(heads, dtype=np.int64)])[offs]
    else:
        parts = [data[a:b].tobytes().decode("utf-8", "surrogateescape") for a, b in zip(offs[:-1], offs[1:], strict=True)]
        at, text = np.concatenate([[0], np.cumsum([len(x) for x in parts], dtype=np.int64)]), "".join(parts)
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32), at


def runs(inside: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Maximal runs of symbols that belong to words, never across texts: starts, ends, and where each text's runs start."""
    n = len(inside)
    if n == 0:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offs), np.int64)
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    edges = offs[(offs > 0) & (offs < n)]
    first[edges] = inside[edges]
    last[edges - 1] = inside[edges - 1]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.searchsorted(starts, offs)


def run_hashes(symbols: np.ndarray, starts: np.ndarray, ends: np.ndarray, table: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each run, a function of its symbols alone."""
    up, down = powers(len(symbols))
    total = np.zeros(len(symbols) + 1, U64)
    np.cumsum(table[symbols] * up[: len(symbols)], out=total[1:])
    return mix64((total[ends] - total[starts]) * down[starts])


@lru_cache(maxsize=1)
def _unicode() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """By code point: lower case (where it is one symbol), letter or digit, white space."""
    size = 0x110000
    lower, word, space = np.arange(size, dtype=np.uint32), np.zeros(size, bool), np.zeros(size, bool)
    for i in range(0x30000):
        c = chr(i)
        word[i], space[i] = c.isalnum(), c.isspace()
        if len(low := c.lower()) == 1:
            lower[i] = ord(low)
    word[0x30000:0xE0000] = True
    return lower, word, space


def lower_table() -> np.ndarray:
    return _unicode()[0]


def word_table() -> np.ndarray:
    return _unicode()[1]


def space_table() -> np.ndarray:
    return _unicode()[2]


def ascii_words(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words ``[^\\x20\\x09-\\x0D]+`` with A-Z in lower case, and where each text's words start."""
    data, offs = utf8(arr)
    inside = (data != 0x20) & ((data < 0x09) | (data > 0x0D))
    starts, ends, at = runs(inside, offs)
    low = np.arange(256, dtype=np.uint8)
    low[65:91] += 32
    return run_hashes(data, starts, ends, symbol_table(256)[low]), at


def segment_ids(at: np.ndarray) -> np.ndarray:
    """The number of the segment for each element, from the segments' starts."""
    return np.repeat(np.arange(len(at) - 1), np.diff(at))
