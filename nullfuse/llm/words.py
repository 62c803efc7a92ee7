"""Word sequences as 128-bit hashes, and rolling hashes over them, in numpy."""

from __future__ import annotations

from itertools import chain

import numpy as np
import xxhash

#: Odd multipliers of the two rolling lanes (fixed values; 3 modulo 8, so powers less one keep few factors of two).
BASES = (0x9E3779B97F4A7C1B, 0xC2B2AE3D27D4EB53)
MEMO = 100_000


class WordHashes(dict):
    """Memo from a word's bytes to its row in a growing table of 128-bit hashes."""

    def __init__(self) -> None:
        self.raw = bytearray()

    def __missing__(self, word: bytes) -> int:
        at = self[word] = len(self)
        self.raw += xxhash.xxh3_128_digest(word)
        return at

    def rows(self, docs: list[list[bytes]]) -> np.ndarray:
        """Hashes of all words of docs, one after the other: (n, 2) unsigned."""
        if len(self) > MEMO:
            self.clear()
            self.raw = bytearray()
        n = sum(map(len, docs))
        at = np.fromiter(map(self.__getitem__, chain.from_iterable(docs)), np.int64, n)
        return np.frombuffer(bytes(self.raw), "<u8").reshape(-1, 2)[at]


class Rolling:
    """Rabin-Karp hash, modulo 2**64, of any run of a sequence of numbers."""

    def __init__(self, values: np.ndarray, base: int):
        n = len(values)
        self.power = np.cumprod(np.concatenate([[np.uint64(1)], np.full(n, base, np.uint64)]), dtype=np.uint64)
        inverse = np.cumprod(np.concatenate([[np.uint64(1)], np.full(n, pow(base, -1, 1 << 64), np.uint64)]), dtype=np.uint64)
        self.sums = np.concatenate([[np.uint64(0)], np.cumsum(values * inverse[:n], dtype=np.uint64)])

    def of(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.sums[end] - self.sums[start]) * self.power[end - 1]

    def every(self, width: int) -> np.ndarray:
        """The hash at every start of a run of that width."""
        return (self.sums[width:] - self.sums[:-width]) * self.power[width - 1 : -1]


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection on 64-bit numbers whose order looks random."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Least value of each run of width values."""
    have = 1
    while have * 2 <= width:
        x = np.minimum(x[:-have], x[have:])
        have *= 2
    rest = width - have
    return np.minimum(x[:-rest], x[rest:]) if rest else x
