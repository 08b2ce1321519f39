"""An n-gram trie in Elias-Fano levels.

Each level is one monotone sequence: entry (parent, symbol) of the level is the
number parent * universe + symbol, parents being places in the level above.  So
the children of a parent lie together, and a child is found by a successor
search for its number: the high bits name a bucket, which holds about one entry.
Values (smoothed probabilities, and back-off weights) are codes on a fixed logarithmic scale.

Levels can be written to files and mapped into memory; all queries are vectorised.
"""

from __future__ import annotations

import os
from typing import NamedTuple

import numpy as np

_U = np.uint64


class EliasFano:
    """A strictly growing sequence of non-negative 64-bit integers."""

    def __init__(self, arrays: dict[str, np.ndarray], count: int, low_bits: int):
        self.low, self.high, self.ones = arrays["low"], arrays["high"], arrays["ones"]
        self.count, self.low_bits = count, low_bits

    @classmethod
    def build(cls, values: np.ndarray) -> EliasFano:
        values = values.astype(np.uint64)
        n = len(values)
        top = int(values[-1]) if n else 0
        bits = max(0, (top // max(n, 1)).bit_length() - 1) if n else 0
        high = np.zeros(n + (top >> bits) + 2, bool)
        high[(values >> _U(bits)).astype(np.int64) + np.arange(n)] = True
        packed = np.packbits(high, bitorder="little")
        words = np.concatenate([packed, np.zeros(-len(packed) % 8 + 8, np.uint8)]).view("<u8")
        ones = np.concatenate([[0], np.cumsum(np.bitwise_count(words))]).astype(np.uint32 if n < 2**32 else np.uint64)
        low = np.zeros((n * bits + 7) // 8 + 16, np.uint8)
        for at in range(0, n if bits else 0, 1 << 20):  # so many entries that their bits end with a byte
            plain = np.unpackbits(values[at : at + (1 << 20)].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, count=bits, bitorder="little")
            some = np.packbits(plain, bitorder="little")
            low[at * bits // 8 : at * bits // 8 + len(some)] = some
        return cls({"low": low, "high": words, "ones": ones}, n, bits)

    def _lows(self, i: np.ndarray) -> np.ndarray:
        if not self.low_bits:
            return np.zeros(len(i), np.uint64)
        at = i.astype(np.int64) * self.low_bits
        wide = np.ndarray(len(self.low) - 8, "<u8", self.low, strides=(1,))
        first = wide[at >> 3] >> (at & 7).astype(np.uint64)
        if self.low_bits > 57:
            spill = (at & 7) + self.low_bits > 64
            over = self.low[np.minimum((at >> 3) + 8, len(self.low) - 1)].astype(np.uint64)
            first = np.where(spill, first | (over << (_U(64) - (at & 7).astype(np.uint64)) % _U(64)), first)
        return first & _U((1 << self.low_bits) - 1)

    def _select(self, rank: np.ndarray, zeros: bool) -> np.ndarray:
        """Place of the rank-th (from 0) zero or one of the high bits; where many are asked for, all are read off at once."""
        if len(rank) * 4 >= len(self.high):
            bits = np.unpackbits(np.asarray(self.high).view(np.uint8), bitorder="little")
            return np.flatnonzero(bits == 0 if zeros else bits)[rank]
        base = np.arange(len(self.ones), dtype=np.int64) * 64 - self.ones if zeros else self.ones
        word = np.searchsorted(base, rank, "right") - 1
        left = rank - base[word]
        x = np.asarray(self.high)[np.minimum(word, len(self.high) - 1)]
        x = ~x if zeros else x.copy()
        place = np.zeros(len(rank), np.int64)
        for half in (32, 16, 8, 4, 2, 1):
            n = np.bitwise_count(x & _U((1 << half) - 1)).astype(np.int64)
            up = left >= n
            left = np.where(up, left - n, left)
            x = np.where(up, x >> _U(half), x)
            place += np.where(up, half, 0)
        return word * 64 + place

    def access(self, i: np.ndarray) -> np.ndarray:
        i = np.asarray(i, np.int64)
        return ((self._select(i, False) - i).astype(np.uint64) << _U(self.low_bits)) | self._lows(i)

    def successor(self, x: np.ndarray) -> np.ndarray:
        """For each x the place of the first value that isn't smaller; ``count`` if there is none."""
        x = np.asarray(x, np.uint64)
        out = np.full(len(x), self.count, np.int64)
        if not self.count or not len(x):
            return out
        bucket = (x >> _U(self.low_bits)).astype(np.int64)
        zeros = len(self.high) * 64 - int(self.ones[-1])
        inside = np.flatnonzero(bucket < zeros - 1)
        b = bucket[inside]
        lo = np.where(b > 0, self._select(np.maximum(b - 1, 0), True) - b + 1, 0)
        hi = self._select(b, True) - b
        hi = np.minimum(hi, self.count)
        lo = np.minimum(lo, hi)
        want = x[inside] & _U((1 << self.low_bits) - 1)
        # binary search among the low bits of the bucket
        while True:
            live = np.flatnonzero(lo < hi)
            if not len(live):
                break
            mid = (lo[live] + hi[live]) >> 1
            small = self._lows(mid) < want[live]
            lo[live] = np.where(small, mid + 1, lo[live])
            hi[live] = np.where(small, hi[live], mid)
        out[inside] = lo
        return out

    def find(self, x: np.ndarray) -> np.ndarray:
        """Place of each x, -1 where it isn't there."""
        at = self.successor(x)
        fine = at < self.count
        hit = np.zeros(len(at), bool)
        if fine.any():
            hit[fine] = self.access(at[fine]) == np.asarray(x, np.uint64)[fine]
        return np.where(hit, at, -1)

    def bytes(self) -> int:
        return self.low.nbytes + self.high.nbytes + self.ones.nbytes


#: Values are quantised by their logarithm: this many codes of a step of this size (base 10), the first for 1.
CODES, STEP = 4095, 0.003


def quantise(values: np.ndarray) -> np.ndarray:
    """Codes of values in (0, 1], to the nearest step, so the error is 0.35 % at most down to 1e-12; code 0 stands for no value."""
    values = np.asarray(values, np.float64)
    there = values > 0
    steps = np.round(-np.log10(values, where=there, out=np.zeros(len(values))) / STEP)
    return np.where(there, np.clip(steps, 0, CODES - 1) + 1, 0).astype(np.uint16)


def dequantise(codes: np.ndarray) -> np.ndarray:
    return np.where(codes > 0, 10.0 ** (-STEP * (codes.astype(np.float64) - 1)), 0.0)


class Level(NamedTuple):
    """Entries, the codes of their probabilities, and of the weights they give to what stands below them (none on the last level)."""

    entries: EliasFano
    codes: np.ndarray
    weights: np.ndarray


class NgramTrie:
    """Levels over symbols below ``universe``; level k's entries are children of level k - 1's."""

    def __init__(self, universe: int, levels: list[Level]):
        self.universe, self.levels = universe, levels

    @classmethod
    def build(cls, universe: int, parents: list[np.ndarray], symbols: list[np.ndarray], values: list[np.ndarray], weights: list[np.ndarray]) -> NgramTrie:
        """For each level: places of the parents in the level above (zeros for the first), symbols, values, weights; sorted by parent and symbol."""
        made = []
        for p, s, v, w in zip(parents, symbols, values, weights, strict=True):
            made.append(Level(EliasFano.build(p.astype(np.uint64) * _U(universe) + s.astype(np.uint64)), quantise(v), quantise(w)))
        return cls(universe, made)

    def child(self, level: int, parents: np.ndarray, symbols: np.ndarray) -> np.ndarray:
        """Place in ``level`` of each symbol below each parent; -1 where it isn't there, or the parent is -1, or the symbol beyond the universe."""
        out = np.full(len(symbols), -1, np.int64)
        real = np.flatnonzero((parents >= 0) & (symbols < self.universe))
        out[real] = self.levels[level].entries.find(parents[real].astype(np.uint64) * _U(self.universe) + symbols[real].astype(np.uint64))
        return out

    @staticmethod
    def _at(codes: np.ndarray, places: np.ndarray) -> np.ndarray:
        return np.where(places >= 0, codes[np.maximum(places, 0)], 0).astype(np.uint16) if len(codes) else np.zeros(len(places), np.uint16)

    def codes(self, level: int, places: np.ndarray) -> np.ndarray:
        """Codes of the probabilities at places; 0 for -1."""
        return self._at(np.asarray(self.levels[level].codes), places)

    def weights(self, level: int, places: np.ndarray) -> np.ndarray:
        """Codes of the weights at places; 0 for -1."""
        return self._at(np.asarray(self.levels[level].weights), places)

    def save(self, folder: str) -> None:
        os.makedirs(folder, exist_ok=True)
        for i, lv in enumerate(self.levels):
            for name, x in (("low", lv.entries.low), ("high", lv.entries.high), ("ones", lv.entries.ones), ("codes", lv.codes), ("weights", lv.weights)):
                np.save(f"{folder}/{i}-{name}.npy", x)
            np.save(f"{folder}/{i}-shape.npy", np.array([lv.entries.count, lv.entries.low_bits, self.universe], np.uint64))

    @classmethod
    def mapped(cls, folder: str) -> NgramTrie:
        """The trie in ``folder``, its levels mapped into memory."""
        levels, i, universe = [], 0, 1
        while os.path.exists(f"{folder}/{i}-shape.npy"):
            count, bits, universe = (int(x) for x in np.load(f"{folder}/{i}-shape.npy"))
            x = {n: np.load(f"{folder}/{i}-{n}.npy", mmap_mode="r") for n in ("low", "high", "ones", "codes", "weights")}
            levels.append(Level(EliasFano(x, count, bits), x["codes"], x["weights"]))
            i += 1
        return cls(universe, levels)
