"""Vectorised views of Arrow text columns: byte buffers, word spans and word hashes.

Operators that run in Python work on whole Arrow batches through these helpers,
a few megabytes of text at a time, so that memory is bounded by the slice and
no Python code runs per word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash

#: Bytes that part words of the class [^\x20\x09-\x0D].
SPACE = np.zeros(256, bool)
SPACE[[0x20, 9, 10, 11, 12, 13]] = True
#: Bytes that part words of the class [^\x00-\x2F\x3A-\x60\x7B-\x7F] in lower-cased text.
NOT_ALNUM = np.zeros(256, bool)
NOT_ALNUM[:0x30] = NOT_ALNUM[0x3A:0x61] = NOT_ALNUM[0x7B:0x80] = True
#: Maps A-Z to a-z and leaves all other bytes.
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32

#: Text bytes that are worked on at a time; a longer text makes a slice of its own.
SLICE_BYTES = 1 << 20
#: Words longer than this are hashed one by one.
LONG_WORD = 256

_KEEP = np.array([(1 << (8 * n)) - 1 for n in range(8)] + [(1 << 64) - 1], np.uint64)
_M1, _M2, _GOLD = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB), np.uint64(0x9E3779B97F4A7C15)
_S27, _S30, _S31 = np.uint64(27), np.uint64(30), np.uint64(31)


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (all bits depend on all bits)."""
    x = (x ^ (x >> _S30)) * _M1
    x = (x ^ (x >> _S27)) * _M2
    return x ^ (x >> _S31)


def text_buffer(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The UTF-8 bytes of a string column and the offsets of its rows; null counts as empty."""
    if column.null_count:
        column = column.fill_null("")
    if pa.types.is_large_string(column.type):
        kind = np.int64
    else:
        column, kind = column.cast(pa.string()), np.int32
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, where, data = column.buffers()
    offsets = np.frombuffer(where, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    if data is None or offsets[0] == offsets[-1]:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]], offsets - offsets[0]


def slices(batch: pa.RecordBatch, text: str = "text", limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Parts of a batch with at most `limit` bytes of text each, at least one row in each."""
    column = batch.column(batch.schema.get_field_index(text))
    _, offsets = text_buffer(column)
    row = 0
    while row < batch.num_rows:
        end = max(row + 1, int(np.searchsorted(offsets, offsets[row] + limit, "right")) - 1)
        yield batch.slice(row, end - row)
        row = end


def word_spans(buf: np.ndarray, offsets: np.ndarray, separator: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and for each row the number of words before it (one more entry than rows)."""
    n = len(buf)
    if not n:
        none = np.zeros(0, np.int64)
        return none, none, np.zeros(len(offsets), np.int64)
    inside = ~separator[buf]
    before, after = np.empty(n, bool), np.empty(n, bool)
    before[0], before[1:] = False, inside[:-1]
    after[-1], after[:-1] = False, inside[1:]
    first = offsets[:-1][offsets[:-1] < offsets[1:]]
    before[first] = False
    after[first[first > 0] - 1] = False
    starts, ends = np.flatnonzero(inside & ~before), np.flatnonzero(inside & ~after) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each span; equal in every process."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    padded = np.concatenate([buf, np.zeros(8, np.uint8)])
    eight = np.ndarray((len(buf) + 1,), "<u8", buffer=padded, strides=(1,))
    length = ends - starts
    out = mix((eight[starts] & _KEEP[np.minimum(length, 8)]) + length.astype(np.uint64) * _GOLD)
    live, done = np.flatnonzero((length > 8) & (length <= LONG_WORD)), 8
    while len(live):
        rest = length[live] - done
        out[live] = mix(out[live] * _GOLD ^ (eight[starts[live] + done] & _KEEP[np.minimum(rest, 8)]))
        live, done = live[rest > 8], done + 8
    for i in np.flatnonzero(length > LONG_WORD):
        out[i] = xxhash.xxh64_intdigest(buf[starts[i] : ends[i]])
    return out


def hash_of(word: bytes) -> np.uint64:
    """The hash that word_hashes() gives this word."""
    buf = np.frombuffer(word, np.uint8)
    return word_hashes(buf, np.array([0]), np.array([len(word)]))[0]


def sums(mask: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Number of true entries of a mask in each row."""
    total = np.zeros(len(mask) + 1, np.int64)
    np.cumsum(mask, out=total[1:])
    return total[offsets[1:]] - total[offsets[:-1]]


def spread(counts: np.ndarray) -> np.ndarray:
    """The row number of each of sum(counts) items that lie row after row."""
    return np.repeat(np.arange(len(counts)), counts)


def table(names: list[str], arrays: list, types: list[pa.DataType]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([a if isinstance(a, pa.Array) else pa.array(a, t) for a, t in zip(arrays, types, strict=True)], names=names)
