"""Elias-Fano coding of a non-decreasing sequence: low bits packed, high bits in unary.

The high parts make a bit vector in which element i sets bit ``high_i + i``.  ``get`` finds the
i-th set bit, ``successor`` the i-th clear one; both start at a sampled position and finish inside
one word, for whole arrays of queries at a time.  The coded form is a handful of flat arrays.
"""

from __future__ import annotations

import numpy as np

_BYTES = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little")
_ONES = _BYTES.sum(1).astype(np.uint8)
#: Position of the k-th set bit of a byte.
_PLACE = np.full((256, 8), 8, np.uint8)
for _b in range(256):
    _at = np.flatnonzero(_BYTES[_b])
    _PLACE[_b, : len(_at)] = _at
del _b, _at
_ALL = np.uint64(0xFFFFFFFFFFFFFFFF)
_PAIRS, _FOURS, _NIBBLES, _LANES, _TOPS = (np.uint64(x * 0x0101010101010101) for x in (0x55, 0x33, 0x0F, 0x01, 0x80))


def encode(values: np.ndarray) -> dict[str, np.ndarray]:
    values = np.asarray(values, np.uint64)
    n = len(values)
    top = int(values[-1]) + 1 if n else 1
    low = max(0, (top // max(n, 1)).bit_length() - 1)
    high = (values >> np.uint64(low)).astype(np.int64)
    bits = np.zeros((int(high[-1]) if n else 0) + n + 2, np.uint8)
    bits[high + np.arange(n)] = 1
    packed = np.packbits(bits, bitorder="little")
    packed = np.concatenate([packed, np.zeros(-len(packed) % 8, np.uint8)])
    ones = _ONES[packed].reshape(-1, 8).sum(1)
    lows = np.zeros((n * low + 63) // 64 + 2, np.uint64)
    if low and n:
        at = np.arange(n, dtype=np.int64) * low
        part = values & np.uint64((1 << low) - 1)
        word, shift = at >> 6, (at & 63).astype(np.uint64)
        np.bitwise_or.at(lows, word, part << shift)
        over = np.flatnonzero(shift + np.uint64(low) > 64)
        np.bitwise_or.at(lows, word[over] + 1, part[over] >> (np.uint64(64) - shift[over]))
    return {"n": np.array([n, low, len(bits)], np.int64), "high": packed, "rank": np.concatenate([[0], np.cumsum(ones)]).astype(np.uint32), "low": lows}


class EliasFano:
    def __init__(self, parts: dict[str, np.ndarray]):
        self.n, self.low, self.size = (int(x) for x in parts["n"])
        self.high, self.rank, self.lows = parts["high"], parts["rank"], parts["low"]
        self.words = self.high.view(np.uint64)
        self.clear = (np.arange(len(self.rank), dtype=np.int64) * 64 - self.rank).astype(np.int64)

    def __len__(self) -> int:
        return self.n

    def _select(self, k: np.ndarray, before: np.ndarray, flip: np.uint64) -> np.ndarray:
        """Position of the k-th set (flip 0) or clear (flip all ones) bit."""
        at = np.searchsorted(before, k, side="right") - 1
        rest = (k - before[at].astype(np.int64)).astype(np.uint64)
        word = self.words[np.minimum(at, len(self.words) - 1)] ^ flip
        # Set bits of each byte, then of each byte and all below it, a byte's lane each.
        sums = word - ((word >> np.uint64(1)) & _PAIRS)
        sums = (sums & _FOURS) + ((sums >> np.uint64(2)) & _FOURS)
        sums = ((sums + (sums >> np.uint64(4))) & _NIBBLES) * _LANES
        full = ((sums | _TOPS) - (rest + np.uint64(1)) * _LANES) & _TOPS
        byte = np.uint64(8) - np.bitwise_count(full).astype(np.uint64)
        shift = np.minimum(byte, np.uint64(7)) << np.uint64(3)
        rest -= ((sums << np.uint64(8)) >> shift) & np.uint64(255)
        return at * 64 + shift.astype(np.int64) + _PLACE[(word >> shift) & np.uint64(255), np.minimum(rest, np.uint64(7))]

    def _next_clear(self, position: np.ndarray, k: np.ndarray) -> np.ndarray:
        """The clear bit after the one at ``position``, which is the (k-1)-th; mostly in the same word."""
        word, bit = position >> 6, (position & 63).astype(np.uint64)
        rest = ~self.words[word] & ~((np.uint64(2) << bit) - np.uint64(1))
        low = np.bitwise_count((rest & (~rest + np.uint64(1))) - np.uint64(1))
        found = word * 64 + low
        far = np.flatnonzero(rest == 0)
        found[far] = self._select(k[far], self.clear, _ALL)
        return found

    def get(self, i: np.ndarray) -> np.ndarray:
        i = np.asarray(i, np.int64)
        high = self._select(i, self.rank, np.uint64(0)) - i
        return (high.astype(np.uint64) << np.uint64(self.low)) | self._low(i)

    def _low(self, i: np.ndarray) -> np.ndarray:
        if not self.low:
            return np.zeros(len(i), np.uint64)
        at = i * self.low
        word, shift = at >> 6, (at & 63).astype(np.uint64)
        value = self.lows[word] >> shift
        spill = (np.uint64(64) - shift) & np.uint64(63)
        value |= np.where(shift > 0, self.lows[word + 1] << spill, np.uint64(0))
        return value & np.uint64((1 << self.low) - 1)

    def successor(self, x: np.ndarray) -> np.ndarray:
        """Index of the first element that is not less than each x; the length if none is."""
        return self._locate(x)[0]

    def find(self, x: np.ndarray) -> np.ndarray:
        """Index of the first element equal to each x, or -1."""
        at, equal = self._locate(x)
        return np.where(equal, at, -1)

    def _locate(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        x = np.asarray(x, np.uint64)
        out, equal = np.full(len(x), self.n, np.int64), np.zeros(len(x), bool)
        if not self.n:
            return out, equal
        high = (x >> np.uint64(self.low)).astype(np.int64)
        zeros = self.size - self.n
        inside = np.flatnonzero(high < zeros)
        h = high[inside]
        # Elements whose high part is h lie between the (h-1)-th and the h-th clear bit.
        position = self._select(np.maximum(h - 1, 0), self.clear, _ALL)
        first = np.where(h > 0, position - np.maximum(h - 1, 0), 0)
        last = np.minimum(np.where(h > 0, self._next_clear(position, h), position) - h, self.n)
        want = x[inside] & np.uint64((1 << self.low) - 1)
        lo, hi = first.copy(), last.copy()
        open_ = np.flatnonzero(lo < hi)
        while len(open_):  # binary search among the low parts
            mid = (lo[open_] + hi[open_]) >> 1
            less = self._low(mid) < want[open_]
            lo[open_[less]] = mid[less] + 1
            hi[open_[~less]] = mid[~less]
            open_ = open_[lo[open_] < hi[open_]]
        out[inside] = lo
        near = np.flatnonzero(lo < last)
        equal[inside[near]] = self._low(lo[near]) == want[near]
        return out, equal
