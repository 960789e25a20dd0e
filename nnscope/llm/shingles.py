"""Hashed word shingles of many texts at once, in numpy.

A word is hashed by chaining its bytes, eight at a time, through a mixing
bijection, behind its length; very long words go through BLAKE2. Every word has
two such hashes from different seeds, and every shingle two hashes made of
them: the first orders a set and is compared, both together name it.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np

#: Words of a shingle.
WIDTH = 5
#: Bytes hashed at a time; a longer text is cut at white space.
BLOCK = 1 << 18
#: Bytes from which on a word is hashed on its own.
LONG = 256

_U = np.uint64
_STEP = _U(0x9E3779B97F4A7C15)


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit words that spreads every bit."""
    x = x ^ (x >> _U(30))
    x = x * _U(0xBF58476D1CE4E5B9)
    x ^= x >> _U(27)
    x = x * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_IS_SPACE = np.zeros(256, bool)
_IS_SPACE[[32, 9, 10, 11, 12, 13]] = True
_TAGS = np.arange(WIDTH + 1, dtype=np.uint64) * _STEP
_PLACES = [mixed(np.array([k + 1], np.uint64) * _STEP)[0] | _U(1) for k in range(WIDTH)]
_SEEDS = mixed(np.array([11, 13], np.uint64) * _STEP)
#: Masks of the first 0 to 8 bytes of a little-endian word.
_FIRST = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)


def eights(b: np.ndarray) -> np.ndarray:
    """The eight bytes from every position on as one number, zeros behind the end."""
    padded = np.concatenate((b, np.zeros(8, np.uint8)))
    return np.ndarray((len(b) + 1,), "<u8", buffer=padded.data, strides=(1,))


def hashed(b: np.ndarray, start: np.ndarray, end: np.ndarray, lanes: int = 1) -> np.ndarray:
    """``lanes`` (1 or 2) independent 64-bit hashes of runs of bytes, one row a lane."""
    size = end - start
    h = mixed(_SEEDS[:lanes, None] + (size.astype(np.uint64) * _STEP)[None, :])
    if not len(size):
        return h
    at = eights(b)
    rows = slice(None)
    for k in range(0, min(int(size.max()), LONG), 8):
        if k:
            rows = np.flatnonzero(size > k)
        part = at[start[rows] + k] & _FIRST[np.minimum(size[rows] - k, 8)]
        h[:, rows] = mixed(h[:, rows] ^ part)
    for i in np.flatnonzero(size > LONG):
        h[:, i] = np.frombuffer(hashlib.blake2b(b[start[i] : end[i]].tobytes(), digest_size=16).digest(), np.uint64)[:lanes]
    return h


class WordHasher:
    """Hashes of the words of a byte string, A-Z as a-z."""

    def __init__(self, is_space: np.ndarray = _IS_SPACE, lanes: int = 2):
        self.is_space, self.lanes = is_space, lanes

    def spans(self, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Hashes (a row a lane), start and end of every word."""
        inside = np.concatenate(([False], ~self.is_space[b], [False])).view(np.int8)
        edge = np.diff(inside)
        start, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        return hashed(_LOWER[b], start, end, self.lanes), start, end

    def blocks(self, data: bytes) -> Iterator[bytes]:
        white = (b" ", b"\n", b"\t", b"\r", b"\v", b"\f")
        begin = 0
        while len(data) - begin > BLOCK:
            at = max(data.rfind(s, begin + 1, begin + BLOCK) for s in white)
            if at < 0:
                at = min((x for s in white if (x := data.find(s, begin + BLOCK)) > 0), default=len(data))
            yield data[begin:at]
            begin = at
        yield data[begin:]

    def texts(self, texts: list[str | None]) -> Iterator[np.ndarray]:
        """Word hashes of each text (a row a lane), hashing many short texts together."""
        held: list[bytes] = []
        size = 0
        for t in texts:
            raw = (t or "").encode()
            if len(raw) > BLOCK:
                yield from self._together(held)
                held, size = [], 0
                yield np.concatenate([self.spans(np.frombuffer(x, np.uint8))[0] for x in self.blocks(raw)], axis=1)
                continue
            if size + len(raw) > BLOCK:
                yield from self._together(held)
                held, size = [], 0
            held.append(raw)
            size += len(raw) + 1
        yield from self._together(held)

    def _together(self, held: list[bytes]) -> Iterator[np.ndarray]:
        if held:
            h, start, _ = self.spans(np.frombuffer(b" ".join(held), np.uint8))
            ends = np.cumsum([len(x) + 1 for x in held])
            yield from np.split(h, np.searchsorted(start, ends[:-1]), axis=1)


def shingle_set(words: np.ndarray) -> tuple[np.ndarray, bytes | None]:
    """Sorted distinct shingles and the digest of the set under both hashes.

    Fewer than ``WIDTH`` words make one shingle, none make none (no digest).
    """
    n = words.shape[1]
    if n == 0:
        return words[0], None
    k = min(WIDTH, n)
    total = words[:, : n - k + 1] * _PLACES[0]
    for i in range(1, k):
        total += words[:, i : n - k + 1 + i] * _PLACES[i]
    total = mixed(total + _TAGS[k])
    out, first = np.unique(total[0], return_index=True)
    return out, hashlib.blake2b(out.tobytes() + total[1][first].tobytes(), digest_size=16).digest()
