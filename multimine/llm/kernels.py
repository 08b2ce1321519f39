"""Vectorised text kernels shared by the corpus operators.

A block of texts is one byte buffer with row offsets (Arrow's own layout), so
words, hashes and windows of thousands of documents come out of a few numpy
passes.  Word boundaries are decided on bytes: every separator used here is
ASCII, so UTF-8 continuation bytes are always word bytes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc

BLOCK_BYTES = 1 << 20

_M = np.uint64


def _byte_set(*ranges: tuple[int, int]) -> np.ndarray:
    lut = np.ones(256, bool)
    for a, b in ranges:
        lut[a : b + 1] = False
    return lut


#: Bytes of words: all but space and \t..\r.
SPACED = _byte_set((0x20, 0x20), (0x09, 0x0D))
#: Bytes of words: ASCII letters and digits, and all beyond ASCII.
ALNUM = _byte_set((0x00, 0x2F), (0x3A, 0x60), (0x7B, 0x7F))
FOLD = np.arange(256, dtype=np.uint8)
FOLD[65:91] += 32

#: Masks of the first 0 to 8 bytes of a little-endian word.
_MASKS = np.array([(1 << 8 * i) - 1 for i in range(9)], np.uint64)
_STEP, _PAIR, _SIZE = _M(0x9E3779B97F4A7C15), _M(0xD6E8FEB86659FD93), _M(0xA24BAED4963EE407)
#: Longer words are hashed one by one.
LONG_WORD = 256


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that scatters them."""
    x = x ^ (x >> _M(30))
    x = x * _M(0xBF58476D1CE4E5B9)
    x ^= x >> _M(27)
    x *= _M(0x94D049BB133111EB)
    x ^= x >> _M(31)
    return x


def text_buffer(texts: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets of a string column; null counts as empty."""
    if isinstance(texts, pa.ChunkedArray):
        texts = texts.combine_chunks()
        if isinstance(texts, pa.ChunkedArray):
            texts = pa.concat_arrays(texts.chunks) if texts.num_chunks else pa.array([], texts.type)
    texts = pc.fill_null(texts, "")
    wide = pa.types.is_large_string(texts.type)
    _, offs, data = texts.buffers()
    n = len(texts)
    if n == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    o = np.frombuffer(offs, np.int64 if wide else np.int32, n + 1, texts.offset * (8 if wide else 4)).astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[o[0] : o[-1]], o - o[0]


def blocks(texts: pa.Array | pa.ChunkedArray, limit: int = BLOCK_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets) of runs of rows of about ``limit`` bytes; a longer row is a run of its own."""
    data, offs = text_buffer(texts)
    row, n = 0, len(offs) - 1
    while row < n:
        end = max(row + 1, int(np.searchsorted(offs, offs[row] + limit, "right")) - 1)
        yield row, end, data[offs[row] : offs[end]], offs[row : end + 1] - offs[row]
        row = end


def find_words(data: np.ndarray, offs: np.ndarray, lut: np.ndarray = SPACED) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words in bytes, and for each row the number of words before it."""
    n = len(data)
    if n == 0:
        empty = np.zeros(0, np.int64)
        return empty, empty, np.zeros(len(offs), np.int64)
    word = lut[data]
    cut = np.zeros(n + 1, bool)
    cut[offs] = True
    before = np.empty(n, bool)
    before[0] = False
    before[1:] = word[:-1]
    starts = np.flatnonzero(word & (~before | cut[:-1]))
    after = np.empty(n, bool)
    after[-1] = False
    after[:-1] = word[1:]
    ends = np.flatnonzero(word & (~after | cut[1:])) + 1
    return starts, ends, np.searchsorted(starts, offs)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold: bool) -> np.ndarray:
    """A 64-bit hash of each word's bytes, with A-Z lower-cased if ``fold``.

    Eight bytes at a time, scattered after each step, so no regular pattern in
    a long word cancels out; words beyond LONG_WORD take a cryptographic hash.
    """
    if not len(starts):
        return np.zeros(0, np.uint64)
    padded = np.zeros(len(data) + 8, np.uint8)
    padded[: len(data)] = FOLD[data] if fold else data
    wide = np.ndarray(len(data) + 1, "<u8", padded, strides=(1,))
    sizes = ends - starts
    h = mix64((wide[starts] & _MASKS[np.minimum(sizes, 8)]) ^ sizes.astype(np.uint64) * _SIZE)
    live, at = np.flatnonzero(sizes > 8), 8
    while len(live) and at < LONG_WORD:
        h[live] = mix64(h[live] * _STEP + (wide[starts[live] + at] & _MASKS[np.minimum(sizes[live] - at, 8)]))
        at += 8
        live = live[sizes[live] > at]
    for i in live.tolist():
        h[i] = int.from_bytes(hashlib.blake2b(padded[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "little")
    return h


def _joined(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    x = left * _PAIR
    x += right
    x ^= x >> _M(32)
    x *= _STEP
    x ^= x >> _M(29)
    return x


def window_hashes(words: np.ndarray, length: int) -> np.ndarray:
    """A hash of each run of ``length`` word hashes, by its first position; runs may cross rows.

    Runs of doubled length are hashed from their halves, the last ones from two
    that overlap.
    """
    if len(words) < length:
        return np.zeros(0, np.uint64)
    have, reach = words, 1
    while reach * 2 <= length:
        have = _joined(have[:-reach], have[reach:])
        reach *= 2
    rest = length - reach
    if rest:
        have = _joined(have[: len(have) - rest], have[rest:])
    return mix64(have + _M(length))


def distinct(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct values in order and each value's place among them, by hashing: only the distinct ones are sorted."""
    codes, names = pd.factorize(x)
    order = np.argsort(names)
    rank = np.empty(len(names), np.int64)
    rank[order] = np.arange(len(names))
    return names[order], rank[codes]


def cuts_of(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct values of sorted ``keys`` and where each begins, with the end last; work in proportion to the keys."""
    if not len(keys):
        return keys, np.zeros(1, np.int64)
    heads = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    return keys[heads], np.append(heads, len(keys))


def row_of_word(first: np.ndarray) -> np.ndarray:
    return np.repeat(np.arange(len(first) - 1), np.diff(first))


def window_fits(first: np.ndarray, length: int) -> np.ndarray:
    """For each possible window start in the block: does the window end within its row?"""
    total = int(first[-1])
    n = max(0, total + 1 - length)
    if not n:
        return np.zeros(0, bool)
    return (np.arange(n) + length) <= np.repeat(first[1:], np.diff(first))[:n]


def covered(marks: np.ndarray, starts: np.ndarray, length: int) -> np.ndarray:
    """``marks`` with the ``length`` places from each of ``starts`` set."""
    step = np.zeros(len(marks) + 1, np.int32)
    np.add.at(step, starts, 1)
    np.add.at(step, np.minimum(starts + length, len(marks)), -1)
    return marks | (np.cumsum(step[:-1]) > 0)


def sliding(op: np.ufunc, x: np.ndarray, width: int) -> np.ndarray:
    """op (minimum or maximum) over each run of ``width`` values, by doubling."""
    if len(x) < width:
        return x[:0]
    have, reach = x, 1
    while reach * 2 <= width:
        have = op(have[:-reach], have[reach:])
        reach *= 2
    rest = width - reach
    return op(have[: len(have) - rest], have[rest:]) if rest else have


def covered_ranges(size: int, spans: np.ndarray) -> np.ndarray:
    """Marks of the places within any of the (start, end) rows of ``spans``."""
    step = np.zeros(size + 1, np.int32)
    if len(spans):
        np.add.at(step, spans[:, 0], 1)
        np.add.at(step, spans[:, 1], -1)
    return np.cumsum(step[:-1]) > 0
