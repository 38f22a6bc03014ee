"""Words of texts as arrays of 64-bit hashes, for operators that work on numbers."""

from __future__ import annotations

import re

import numpy as np
import xxhash

CACHE_WORDS = 100_000


class WordHashes(dict):
    """word (bytes) -> 64-bit hash; remembers up to CACHE_WORDS words."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= CACHE_WORDS:
            self.clear()
        out = self[word] = xxhash.xxh64_intdigest(word)
        return out

    def of(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


def split_lower(text: str | None) -> list[bytes]:
    """Blank-separated words; bytes.lower() and bytes.split() touch ASCII letters and ASCII blanks alone."""
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit (the SplitMix64 finaliser)."""
    h = h ^ (h >> np.uint64(30))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


#: Odd multipliers for the places of a window, so that order counts.
PLACES = mix(np.arange(1, 65, dtype=np.uint64)) | np.uint64(1)


def windows(h: np.ndarray, size: int) -> np.ndarray:
    """One hash for every run of ``size`` words (a shorter sequence counts as one run; none: none).

    Word hashes times a multiplier for each place, added up and mixed once."""
    if not len(h):
        return h
    size_here = min(size, len(h))
    n = len(h) - size_here + 1
    out = np.full(n, size_here, np.uint64)
    term = np.empty(n, np.uint64)
    for k in range(size_here):
        np.multiply(h[k : k + n], PLACES[k], out=term)
        out += term
    return mix(out)


#: A word's hash is a polynomial over random letter values; the base is 3 modulo 8, so that its powers differ early.
BASE = np.uint64(0x9E3779B97F4A7C1B)
UNBASE = np.uint64(pow(int(BASE), -1, 1 << 64))
LETTERS = np.random.default_rng(29).integers(0, 1 << 64, 256, dtype=np.uint64)
#: Bytes handled at once; longer words get a hash of their own.
PIECE, LONG_WORD = 1 << 20, 512
_powers = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _power_tables(n: int) -> list[np.ndarray]:
    if len(_powers[0]) < n:
        size = max(n, 1 << 12, 2 * len(_powers[0]))
        for k, base in enumerate((BASE, UNBASE)):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            _powers[k] = np.multiply.accumulate(steps)
    return _powers


def word_hashes(text: str | None) -> np.ndarray:
    """64-bit hashes of the lower-cased words of a text (as ``split_lower`` gives them), by sums over its bytes."""
    data = (text or "").encode("utf-8", "surrogatepass").lower()
    if len(data) <= PIECE:
        return _hashes_of(data)
    out, at = [], 0
    blanks = re.compile(rb"[\x20\x09-\x0D]")
    while at < len(data):
        # pieces end at a blank, so no word is cut
        m = blanks.search(data, at + PIECE)
        end = m.end() if m else len(data)
        out.append(_hashes_of(data[at:end]))
        at = end
    return np.concatenate(out)


def _hashes_of(data: bytes) -> np.ndarray:
    b = np.frombuffer(data, np.uint8)
    n = len(b)
    if not n:
        return np.zeros(0, np.uint64)
    solid = np.ones(n + 2, bool)
    solid[0] = solid[-1] = False
    np.logical_not((b == 32) | (b - np.uint8(9) < 5), out=solid[1:-1])
    edges = np.flatnonzero(solid[1:] != solid[:-1])
    starts, ends = edges[::2], edges[1::2]
    power, unpower = _power_tables(n)
    sums = np.zeros(n + 1, np.uint64)
    np.cumsum(LETTERS[b] * power[:n], out=sums[1:])
    size = ends - starts
    out = mix((sums[ends] - sums[starts]) * unpower[starts] + size.astype(np.uint64))
    for k in np.flatnonzero(size > LONG_WORD):
        out[k] = xxhash.xxh64_intdigest(data[starts[k] : ends[k]])
    return out
