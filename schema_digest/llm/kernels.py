"""Numpy kernels over Arrow string buffers, shared by the operators of this subpackage.

A batch of texts is one flat UTF-8 byte array and its offsets, exactly as Arrow holds it, so that cutting words,
hashing them and hashing windows of them are a few vector operations for thousands of documents at once. Batches are
cut into slices of a bounded number of bytes first (`slices`), which bounds the memory of a Python worker whatever
the length of the texts in a batch.

All hashes are 64-bit and depend on content only, never on the session, so that every task computes the same ones.
"""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SLICE_BYTES = 3 << 20
_U = np.uint64


def mix(x: np.ndarray) -> np.ndarray:
    """The splitmix64 finaliser: a bijection whose output bits all depend on all input bits."""
    x = np.asarray(x, dtype=_U).copy()
    x ^= x >> _U(30)
    x *= _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x *= _U(0x94D049BB133111EB)
    x ^= x >> _U(31)
    return x


def stream(seed: int, n: int) -> np.ndarray:
    """n reproducible 64-bit values."""
    with np.errstate(over="ignore"):
        return mix(np.arange(1, n + 1, dtype=_U) * _U(0x9E3779B97F4A7C15) + _U(seed * 0x632BE59BD9B4E019 & (2**64 - 1)))


BYTE_VALUES = stream(1, 256)
STEP = int(stream(2, 1)[0]) | 1
INVERSE = pow(STEP, -1, 2**64)
#: Bytes that end a word of white-space separated text: space and \t..\r.
SPACE_WORDS = np.ones(256, dtype=bool)
SPACE_WORDS[[9, 10, 11, 12, 13, 32]] = False
#: Bytes of a word of letters, digits and everything outside ASCII.
ALNUM_WORDS = np.zeros(256, dtype=bool)
ALNUM_WORDS[48:58] = ALNUM_WORDS[65:91] = ALNUM_WORDS[97:123] = ALNUM_WORDS[128:] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


_POWERS: dict[int, np.ndarray] = {}
KEPT = (1 << 20) + 1


def powers(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, by doubling; short ones are kept."""
    if n <= len(_POWERS.get(base, ())):
        return _POWERS[base][:n]
    out = np.ones(max(n, 1), dtype=_U)
    have = 1
    while have < n:
        more = min(have, n - have)
        out[have : have + more] = out[:more] * _U(pow(base, have, 2**64))
        have += more
    if n <= KEPT:
        _POWERS[base] = out
    return out[:n]


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of an Arrow string or binary array; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64) if len(column) else np.zeros(1, np.int64)
    flat = np.frombuffer(data, dtype=np.uint8)[offsets[0] : offsets[-1]] if data is not None and len(column) else np.zeros(0, np.uint8)
    return flat, offsets - offsets[0]


def give_back() -> None:
    """Returns what was freed to the system, where the C library can; else a worker that is used again, and the driver, keep the most that anything took."""
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", most: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Batches of at most `most` bytes of text, or of one row."""
    give_back()
    for batch in batches:
        at, n = 0, batch.num_rows
        _, offsets = buffers(batch.column(batch.schema.get_field_index(text)))
        while at < n:
            to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1)
            yield batch.slice(at, to - at)
            at = to


def words(flat: np.ndarray, offsets: np.ndarray, of_word: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(first byte, byte after the last, first word of each row and their number at the end) of all words."""
    return runs_of(of_word[flat], offsets)


def runs_of(mask: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The same for the runs of a mask over the bytes."""
    n = len(mask)
    inside = np.zeros(n + 1, dtype=bool)
    inside[:n] = mask
    begin = inside[:n].copy()
    begin[1:] &= ~inside[: n - 1]
    finish = inside[:n] & ~inside[1:]
    edges = offsets[1:-1]
    edges = edges[(edges > 0) & (edges < n)]
    begin[edges] = inside[edges]
    finish[edges - 1] = inside[edges - 1]
    starts, ends = np.flatnonzero(begin), np.flatnonzero(finish) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(flat: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hashes of the words, by differences of one running sum.

    The sum of BYTE_VALUES[b] * STEP**position up to each byte gives a word's polynomial as a difference, which a
    power of the inverse of STEP moves to position 0.
    """
    if not len(starts):
        return np.zeros(0, _U)
    run = np.zeros(len(flat) + 1, dtype=_U)
    np.cumsum(BYTE_VALUES[flat] * powers(STEP, len(flat)), out=run[1:])
    return mix((run[ends] - run[starts]) * powers(INVERSE, len(flat) + 1)[starts] + (ends - starts).astype(_U))


def window_hashes(hashes: np.ndarray, width: int, step: int = STEP) -> np.ndarray:
    """Hashes of all runs of `width` consecutive values, whatever rows they span (see `windows_of_rows`)."""
    n = len(hashes) - width + 1
    if n <= 0:
        return np.zeros(0, _U)
    out = hashes[:n].copy()
    for i in range(1, width):
        out *= _U(step)
        out += hashes[i : i + n]
    return mix(out)


def windows_of_rows(first: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(start of each window that stays within a row, its row), given the first word of each row."""
    count = np.maximum(np.diff(first) - width + 1, 0)
    row = np.repeat(np.arange(len(count)), count)
    return np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count) + first[row], row


def cover(starts: np.ndarray, length: int, n: int) -> np.ndarray:
    """Of n places, those within `length` places from any of the starts."""
    edge = np.zeros(n + 1, dtype=np.int32)
    np.add.at(edge, starts, 1)
    np.add.at(edge, np.minimum(starts + length, n), -1)
    return np.cumsum(edge[:n]) > 0


def sliding_minima(values: np.ndarray, span: int) -> np.ndarray:
    """The smallest of each `span` consecutive values, by doubling."""
    out, width = values, 1
    while width * 2 <= span:
        out = np.minimum(out[: len(out) - width], out[width:])
        width *= 2
    return np.minimum(out[: len(values) - span + 1], out[span - width : len(values) - width + 1]) if len(values) >= span else values[:0]


def take_ranges(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The indices of all ranges [start, start + size), one after the other."""
    ends = np.cumsum(sizes)
    return np.repeat(starts - (ends - sizes), sizes) + np.arange(ends[-1] if len(ends) else 0)


def sorted_suffixes(key: np.ndarray, depth: int) -> np.ndarray:
    """The suffix array of a text, from numbers whose order is that of the first `depth` symbols at each place (beyond the end a symbol that the text hasn't)."""
    n = len(key)
    order = np.argsort(key).astype(np.int32)
    sorted_key = key[order]
    new = np.ones(n, bool)
    new[1:] = sorted_key[1:] != sorted_key[:-1]
    # ranks count from 1, so that 0 is the end of the text
    rank = np.zeros(n + 1, np.int32)
    rank[order] = np.maximum.accumulate(np.where(new, np.arange(n, dtype=np.int32), 0)) + 1
    bits = n.bit_length()
    fold = 3 if bits <= 21 else 2
    open_ = np.flatnonzero(~(new & np.append(new[1:], True)))
    while len(open_):
        some = order[open_]
        pair = rank[some].astype(np.int64)
        for i in range(1, fold):
            pair = (pair << bits) | rank[np.minimum(some + i * depth, n)]
        by = np.argsort(pair)
        some, pair = some[by], pair[by]
        order[open_] = some
        first = np.ones(len(some), bool)
        first[1:] = pair[1:] != pair[:-1]
        rank[some] = open_[np.maximum.accumulate(np.where(first, np.arange(len(some), dtype=np.int32), 0))] + 1
        open_ = open_[~(first & np.append(first[1:], True))]
        depth *= fold
    return order
