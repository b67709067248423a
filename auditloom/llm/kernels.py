"""Vectorised text arithmetic: words of many texts at once, their 64-bit hashes and rolling hashes of n-grams.

All hashes are prefix sums of table values times powers of an odd multiplier modulo 2**64: the hash of any
slice is a difference of two prefix sums times an inverse power, so one pass serves all slices and lengths.
"""

from __future__ import annotations

import functools

import numpy as np

#: Fixed odd multipliers and their inverses modulo 2**64.
_BASES = {name: (b, pow(b, -1, 1 << 64)) for name, b in (("byte", 0x9E3779B97F4A7C15), ("word", 0xD6E8FEB86659FD93), ("other", 0xC2B2AE3D27D4EB4F))}
_BYTE = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
#: ASCII white space: \t \n \v \f \r and the space.
SPACE = np.zeros(256, bool)
SPACE[[9, 10, 11, 12, 13, 32]] = True
#: Lower-cases A-Z and turns the other ASCII characters that aren't letters or digits into spaces.
PLAIN = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (shift, multiply)."""
    x = (x ^ (x >> np.uint64(33))) * np.uint64(0xFF51AFD7ED558CCD)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xC4CEB9FE1A85EC53)
    return x ^ (x >> np.uint64(32))


@functools.lru_cache(8)
def _powers_cached(base: str, n: int) -> tuple[np.ndarray, np.ndarray]:
    out = []
    for b in _BASES[base]:
        p = np.full(n, b, np.uint64)
        p[0] = 1
        out.append(np.cumprod(p, dtype=np.uint64))
    return out[0], out[1]


def powers(base: str, n: int) -> tuple[np.ndarray, np.ndarray]:
    size = 1 << max(12, int(n).bit_length())
    return _powers_cached(base, size) if size <= 1 << 22 else _powers_cached.__wrapped__(base, size)


class Words:
    """Words of a list of texts. ``first[d] : first[d + 1]`` are those of text d; starts and ends are places in ``buf``."""

    def __init__(self, texts: list[str], plain: bool = False):
        raw = [t.encode("utf-8", "surrogatepass") for t in texts]
        joined = b"\n" + b"\n".join(raw) + b"\n"
        self.buf = np.frombuffer(joined.translate(PLAIN) if plain else joined, np.uint8)
        sizes = np.fromiter((len(r) for r in raw), np.int64, len(raw))
        self.text_start = 1 + np.concatenate([[0], np.cumsum(sizes + 1)]).astype(np.int64)
        self.space = SPACE[self.buf]
        turn = np.flatnonzero(self.space[1:] != self.space[:-1]) + 1
        self.starts, self.ends = turn[::2], turn[1::2]
        self.first = np.searchsorted(self.starts, self.text_start)
        self.n_words = np.diff(self.first)

    @functools.cached_property
    def doc(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.n_words)), self.n_words)

    @functools.cached_property
    def _sums(self) -> np.ndarray:
        up, _ = powers("byte", len(self.buf) + 1)
        sums = np.zeros(len(self.buf) + 1, np.uint64)
        np.cumsum(_BYTE[self.buf] * up[: len(self.buf)], out=sums[1:])
        return sums

    def slices(self, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Hashes of byte slices."""
        _, down = powers("byte", len(self.buf) + 1)
        return mix((self._sums[ends] - self._sums[starts]) * down[starts])

    @functools.cached_property
    def hashes(self) -> np.ndarray:
        return self.slices(self.starts, self.ends)

    def prefix_sums(self, base: str = "word") -> np.ndarray:
        up, _ = powers(base, len(self.hashes) + 1)
        sums = np.zeros(len(self.hashes) + 1, np.uint64)
        np.cumsum(self.hashes * up[: len(self.hashes)], out=sums[1:])
        return sums

    def grams(self, n: int, base: str = "word", sums: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """(places of the first words, hashes) of all runs of n words inside one text."""
        sums = self.prefix_sums(base) if sums is None else sums
        at = np.arange(max(0, len(self.hashes) - n + 1))
        at = at[at + n <= self.first[1:][self.doc[at]]]
        _, down = powers(base, len(self.hashes) + 1)
        return at, mix((sums[at + n] - sums[at]) * down[at])

    def whole(self) -> np.ndarray:
        """A hash of each text's word sequence."""
        sums = self.prefix_sums()
        _, down = powers("word", len(self.hashes) + 1)
        return mix((sums[self.first[1:]] - sums[self.first[:-1]]) * down[self.first[:-1]] + self.n_words.astype(np.uint64))


def covered(n: int, at: np.ndarray, width: int) -> np.ndarray:
    """Which of n places lie in one of the runs of ``width`` places that start at ``at``."""
    step = np.zeros(n + 1, np.int64)
    np.add.at(step, at, 1)
    np.add.at(step, at + width, -1)
    return np.cumsum(step[:-1]) > 0
