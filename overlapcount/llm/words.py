"""Words of a slice of texts and their 64-bit hashes, as whole-slice numpy operations.

A word's hash is a polynomial in its bytes modulo 2**64. Prefix sums of byte * p**i give it for every word
at once: the odd base has an inverse, so the difference of two sums is shifted back to exponent zero.
The same arithmetic over word hashes gives hashes of word windows.
"""

from __future__ import annotations

import numpy as np

U = np.uint64
BASE, WINDOW_BASE, MIX = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93, U(0xFF51AFD7ED558CCD)
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32
#: Bytes of words of ASCII letters and digits and of anything beyond ASCII.
ALNUM = np.zeros(256, bool)
ALNUM[[*range(0x30, 0x3A), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True
#: Bytes of words cut at white space.
DARK = np.ones(256, bool)
DARK[[0x20, *range(0x09, 0x0E)]] = False

_tables: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def powers(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """base**i and base**-i modulo 2**64, for i under at least n."""
    if base not in _tables or len(_tables[base][0]) < n:
        size = 1 << max(16, int(n).bit_length())
        both = [np.ones(size, U), np.ones(size, U)]
        for x, b in zip(both, (base, pow(base, -1, 1 << 64)), strict=True):
            x[1:] = U(b)
            np.cumprod(x, out=x)
        _tables[base] = (both[0], both[1])
    return _tables[base]


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> U(32))) * MIX
    return h ^ (h >> U(29))


def sums(values: np.ndarray, base: int) -> np.ndarray:
    """Prefix sums of values * base**i, one longer than the values."""
    out = np.zeros(len(values) + 1, U)
    np.cumsum(values.astype(U) * powers(base, len(values))[0][: len(values)], out=out[1:])
    return out


def between(prefix: np.ndarray, begin: np.ndarray, end: np.ndarray, base: int) -> np.ndarray:
    return mixed((prefix[end] - prefix[begin]) * powers(base, len(prefix))[1][begin])


class Words:
    """begin, end: byte positions; row: index of the text; hash: 64 bits; data: the bytes, A-Z lower-cased."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, inside: np.ndarray = ALNUM, hashed: bool = True):
        self.data = LOWER[data]
        word = inside[self.data]
        before = np.zeros(len(word), bool)
        before[1:] = word[:-1]
        after = np.zeros(len(word), bool)
        after[:-1] = word[1:]
        cuts = offsets[1:-1]
        cuts = cuts[(cuts > 0) & (cuts < len(word))]
        before[cuts] = False
        after[cuts - 1] = False
        self.begin = np.flatnonzero(word & ~before)
        self.end = np.flatnonzero(word & ~after) + 1
        self.row = np.searchsorted(offsets, self.begin, "right") - 1
        #: Words before each text; one longer than the texts.
        self.first = np.searchsorted(self.begin, offsets)
        if hashed:
            self.sums = sums(self.data.astype(U) + U(1), BASE)
            self.hash = between(self.sums, self.begin, self.end, BASE)

    def windows(self, n: int, prefix: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """First words of the windows of n words that lie in one text, and their hashes."""
        if len(self.begin) < n:
            return np.zeros(0, np.int64), np.zeros(0, U)
        at = np.arange(len(self.begin) - n + 1)
        at = at[self.row[at] == self.row[at + n - 1]]
        return at, between(self.prefix() if prefix is None else prefix, at, at + n, WINDOW_BASE)

    def prefix(self) -> np.ndarray:
        return sums(self.hash, WINDOW_BASE)

    def spelled(self, begin: int, n: int) -> bytes:
        return b" ".join(self.data[a:b].tobytes() for a, b in zip(self.begin[begin : begin + n], self.end[begin : begin + n], strict=True))
