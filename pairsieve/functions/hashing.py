"""The hashes of functions.keys on numpy arrays, for tasks that make pairs themselves: equal values, without a row for each pair."""

from __future__ import annotations

import math

import numpy as np

_P1, _P2, _P3, _P4, _P5 = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
_MASK = np.uint64((1 << 56) - 1)


def _turned(x, n: int):
    return (x << np.uint64(n)) | (x >> np.uint64(64 - n))


def _mixed(h):
    h = (h ^ (h >> np.uint64(33))) * _P2
    h = (h ^ (h >> np.uint64(29))) * _P3
    return h ^ (h >> np.uint64(32))


def _xx_long(x: np.ndarray, seed) -> np.ndarray:
    """XXH64 of 64-bit integers, with a seed each or one for all; all is uint64."""
    h = _turned(x * _P2, 31) * _P1
    h ^= seed + (_P5 + np.uint64(8))
    return _mixed(_turned(h, 27) * _P1 + _P4)


def _product(x: int, prime: np.uint64) -> np.uint64:
    return np.uint64(x * int(prime) & 0xFFFFFFFFFFFFFFFF)


def _xx_text(text: bytes, seed: np.ndarray) -> np.ndarray:
    """XXH64 of a text of fewer than 8 bytes."""
    h, at = seed + (_P5 + np.uint64(len(text))), 0
    if len(text) >= 4:
        h = _turned(h ^ _product(int.from_bytes(text[:4], "little"), _P1), 23) * _P2 + _P3
        at = 4
    for c in text[at:]:
        h = _turned(h ^ _product(c, _P5), 11) * _P1
    return _mixed(h)


_SEED = np.array([42], np.uint64)


def _bits(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x, np.int64).view(np.uint64)


def rest(x: np.ndarray, m: int) -> np.ndarray:
    """x % m; numpy divides by one number several times faster than it takes rests."""
    return x - x // np.int64(m) * np.int64(m)


def tile(ids: np.ndarray, tiles: int) -> np.ndarray:
    """pmod(xxhash64(id), tiles)."""
    return rest(_xx_long(_bits(ids), _SEED).view(np.int64), tiles)


def shard(i: np.ndarray, j: np.ndarray, shards: int, n: np.ndarray | None = None) -> np.ndarray:
    """keys.shard() of the family xxhash; n: how many of j each of i is with, one each otherwise."""
    seed = _xx_long(_bits(i), _xx_text(b"shard", _SEED))
    return rest(_xx_long(_bits(j), seed if n is None else np.repeat(seed, n)).view(np.int64), shards)


def halves(i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """keys.halves() of the family xxhash."""
    i, j = _bits(i), _bits(j)
    a = _xx_long(j, _xx_long(i, _SEED))
    b = _xx_long(i, _xx_text(b"b", _xx_long(j, _SEED)))
    return (a & _MASK).view(np.int64), (b & _MASK).view(np.int64)


_SINES = [int(abs(math.sin(n + 1)) * 2**32) for n in range(64)]
_TURNS = [t for four in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for t in four * 4]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
#: Pairs hashed at once, so that arrays stay in the caches.
_AT_ONCE = 1 << 15


def _md5(words: list, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The first two words of the digests of n messages of one block; a word is an array, or a number that all have."""
    a, b, c, d = (np.full(n, x, np.uint32) for x in _START)
    for r in range(64):
        if r < 16:
            f, at = c ^ d, r
            f &= b
            f ^= d
        elif r < 32:
            f, at = b ^ c, (5 * r + 1) % 16
            f &= d
            f ^= c
        elif r < 48:
            f, at = b ^ c, (3 * r + 5) % 16
            f ^= d
        else:
            f, at = ~d, 7 * r % 16
            f |= b
            f ^= c
        a += f
        if isinstance(words[at], int):
            a += np.uint32((_SINES[r] + words[at]) & 0xFFFFFFFF)
        else:
            a += words[at]
            a += np.uint32(_SINES[r])
        high = a >> np.uint32(32 - _TURNS[r])
        a <<= np.uint32(_TURNS[r])
        a |= high
        a += b
        a, b, c, d = d, a, b, c
    a += np.uint32(_START[0])
    b += np.uint32(_START[1])
    return a, b


class PairDigests:
    """The first half of keys.halves() of the family md5, for pairs of given ids by their places."""

    def __init__(self, ids: np.ndarray):
        text = np.ascontiguousarray(ids, np.int64).astype("S20")
        raw = text.view(np.uint8).reshape(len(ids), 20)
        self.size = np.char.str_len(text).astype(np.int64)
        rows, self.second = np.arange(len(ids)), []

        def words(shift: int, end: int) -> np.ndarray:
            out = np.zeros((len(ids), 24), np.uint8)
            out[:, shift : shift + 20] = raw
            out[rows, shift + self.size] = end
            return np.ascontiguousarray(out.view("<u4").T)

        self.first = words(0, ord(":"))
        self.second = [words(s, 0x80) for s in range(4)]
        self.most = int(self.size.max()) if len(ids) else 0

    def halves(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Of the pairs of the ids at places i and j."""
        out, size = np.empty(len(i), np.int64), self.size[i]
        for length in np.unique(size).tolist():
            mine = np.nonzero(size == length)[0]
            for at in range(0, len(mine), _AT_ONCE):
                some = mine[at : at + _AT_ONCE]
                out[some] = self._of_length(i[some], j[some], length)
        return out

    def _of_length(self, i, j, length: int) -> np.ndarray:
        words: list = [0] * 16
        for k in range(length // 4 + 1):
            words[k] = self.first[k][i]
        lead, shift = divmod(length + 1, 4)
        for k in range((shift + self.most) // 4 + 1):
            more = self.second[shift][k][j]
            words[lead + k] = more if isinstance(words[lead + k], int) else words[lead + k] | more
        words[14] = ((self.size[j] + (length + 1)) * 8).astype(np.uint32)
        a, b = (x.byteswap().astype(np.int64) for x in _md5(words, len(i)))
        return a << 24 | b >> 8
