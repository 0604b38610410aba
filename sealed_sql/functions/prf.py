"""Keyed pseudo-random function of whole arrays: SipHash-2-4 over 64-bit words, in array operations.

One call hashes a batch of messages of as many words each; ``one`` is the same for a single message."""

from __future__ import annotations

import hashlib

import numpy as np

_INIT = (0x736F6D6570736575, 0x646F72616E646F6D, 0x6C7967656E657261, 0x7465646279746573)
_ALL = (1 << 64) - 1
#: Messages hashed at once, so that the state stays in a core's cache.
_BLOCK = 1 << 13


class Prf:
    """``key``: of any length; 128 bits are derived from it for each use, told apart by ``use``."""

    def __init__(self, key: bytes, use: bytes):
        k = hashlib.blake2b(key, digest_size=16, person=use).digest()
        k0, k1 = int.from_bytes(k[:8], "little"), int.from_bytes(k[8:], "little")
        self.start = tuple(c ^ x for c, x in zip(_INIT, (k0, k1, k0, k1), strict=True))

    def one(self, *words: int) -> int:
        v = list(self.start)

        def rotated(x: int, by: int) -> int:
            return (x << by | x >> (64 - by)) & _ALL

        def mix() -> None:
            for a, b, by in ((0, 1, 13), (2, 3, 16)):
                v[a] = (v[a] + v[b]) & _ALL
                v[b] = rotated(v[b], by) ^ v[a]
            v[0] = rotated(v[0], 32)
            for a, b, by in ((0, 3, 21), (2, 1, 17)):
                v[a] = (v[a] + v[b]) & _ALL
                v[b] = rotated(v[b], by) ^ v[a]
            v[2] = rotated(v[2], 32)

        for m in (*[w & _ALL for w in words], (8 * len(words) % 256) << 56):
            v[3] ^= m
            mix()
            mix()
            v[0] ^= m
        v[2] ^= 0xFF
        for _ in range(4):
            mix()
        return v[0] ^ v[1] ^ v[2] ^ v[3]

    def all(self, *words: np.ndarray) -> np.ndarray:
        """``one`` of every row of the uint64 arrays."""
        n = len(words[0])
        if n > _BLOCK:
            return np.concatenate([self.all(*[w[k : k + _BLOCK] for w in words]) for k in range(0, n, _BLOCK)])
        v = [np.full(n, x, np.uint64) for x in self.start]
        high = np.empty(n, np.uint64)

        def rotate(x: np.ndarray, by: int) -> None:
            np.right_shift(x, np.uint64(64 - by), out=high)
            np.left_shift(x, np.uint64(by), out=x)
            np.bitwise_or(x, high, out=x)

        def mix() -> None:
            for a, b, by in ((0, 1, 13), (2, 3, 16)):
                np.add(v[a], v[b], out=v[a])
                rotate(v[b], by)
                np.bitwise_xor(v[b], v[a], out=v[b])
            rotate(v[0], 32)
            for a, b, by in ((0, 3, 21), (2, 1, 17)):
                np.add(v[a], v[b], out=v[a])
                rotate(v[b], by)
                np.bitwise_xor(v[b], v[a], out=v[b])
            rotate(v[2], 32)

        for m in (*words, np.uint64((8 * len(words) % 256) << 56)):
            np.bitwise_xor(v[3], m, out=v[3])
            mix()
            mix()
            np.bitwise_xor(v[0], m, out=v[0])
        np.bitwise_xor(v[2], np.uint64(0xFF), out=v[2])
        for _ in range(4):
            mix()
        return v[0] ^ v[1] ^ v[2] ^ v[3]
