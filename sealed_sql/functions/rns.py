"""Products of big numbers for whole batches: residue number systems, so that a modular product is two small matrix products.

A number is held by its signed residues in two sets of primes below 2**24, each set with a product of at least four times as many multiples
of the modulus as it has primes.  Every sum of the matrix products stays below 2**53, so floating-point arithmetic is exact.
"""

from __future__ import annotations

import math

import numpy as np

PRIME_BITS, LIMB_BITS = 24, 16
#: Numbers worked on at once, so that they stay in a core's cache.
_BLOCK = 512


def _primes(modulus: int) -> list[int]:
    """The greatest primes of 24 bits, enough for two sets."""
    found, x = [], (1 << PRIME_BITS) - 1
    while len(found) % 2 or math.prod(found[len(found) // 2 :]) < 2 * (len(found) + 1) * modulus:
        if all(x % d for d in range(3, math.isqrt(x) + 1, 2)) and modulus % x:
            found.append(x)
        x -= 2
    return found


def _limbs(values: list[int], count: int) -> np.ndarray:
    size = count * LIMB_BITS // 8
    return np.frombuffer(b"".join(v.to_bytes(size, "little") for v in values), "<u2").reshape(len(values), count).astype(np.float64)


class FixedProducts:
    """Products of one entry of every row of ``rows`` (as many entries in each) modulo an odd number."""

    def __init__(self, rows: list[list[int]], modulus: int):
        found = _primes(modulus)
        self.k = k = len(found) // 2
        m, w = found[:k], found[k:]
        first, second = math.prod(m), math.prod(w)
        self.m, self.w = np.array(m, np.float64), np.array(w, np.float64)
        self.m_inv, self.w_inv = 1 / self.m, 1 / self.w
        units = [pow(second // x, -1, x) for x in w]  # of the second set: a number's residues are kept times these

        def signed(values: list[list[int]], by: list[int]) -> np.ndarray:
            return np.array([[(v + p // 2) % p - p // 2 for v, p in zip(vs, by, strict=True)] for vs in values], np.float64)

        self.over = signed([[modulus * pow(x, -1, y) * u for y, u in zip(w, units, strict=True)] for x in m], w)
        self.back = signed([*[[second // y] * k for y in w], [-second] * k], m)
        size = (second.bit_length() + PRIME_BITS) // LIMB_BITS + 1
        self.places = np.concatenate([_limbs([second // y for y in w], size), -_limbs([second], size), _limbs([(k + 1) * modulus], size)])
        powers = [1 << LIMB_BITS * i for i in range(size)]
        to_m, to_w = (signed([[p] * k for p in powers], by) for by in (m, w))

        def residues(values: list[int], by_m: list[int], by_w: list[int]) -> np.ndarray:
            x = _limbs(values, size)
            a, b = self._mod(x @ to_m, self.m, self.m_inv), self._mod(x @ to_w, self.w, self.w_inv)
            return np.concatenate([self._mod(a * signed([by_m], m), self.m, self.m_inv), self._mod(b * signed([by_w], w), self.w, self.w_inv)], 1)

        shift = pow(first, len(rows) - 1, modulus)  # every later factor divides by the first set's product
        inner = [-pow(modulus, -1, x) * pow(first // x, -1, x) for x in m]
        outer = [pow(first, -1, y) for y in w]
        self.tables = [residues([v * shift % modulus for v in rows[0]], [1] * k, units), *[residues(r, inner, outer) for r in rows[1:]]]

    @staticmethod
    def _mod(x: np.ndarray, by: np.ndarray, inverse: np.ndarray) -> np.ndarray:
        """Signed remainders, in place."""
        q = x * inverse
        np.rint(q, out=q)
        q *= by
        x -= q
        return x

    def all(self, picks: np.ndarray) -> list[int]:
        """A number for each row of ``picks`` (the entry's place in each row of the tables); it may be several times the modulus."""
        return [x for at in range(0, len(picks), _BLOCK) for x in self._some(picks[at : at + _BLOCK])]

    def _some(self, picks: np.ndarray) -> list[int]:
        k = self.k
        start = self.tables[0][picks[:, 0]]
        low, high = start[:, :k], start[:, k:]
        ext = np.empty((len(picks), k + 1))
        for r, table in enumerate(self.tables[1:], 1):
            entry = table[picks[:, r]]
            if r > 1:
                low = self._mod(ext @ self.back, self.m, self.m_inv)
            quotient = self._mod(low * entry[:, :k], self.m, self.m_inv)
            high = quotient @ self.over + high * entry[:, k:]
            ext[:, :k] = high = self._mod(high, self.w, self.w_inv)
            ext[:, k] = np.rint(high @ self.w_inv)
        if len(self.tables) == 1:
            ext[:, :k], ext[:, k] = high, np.rint(high @ self.w_inv)
        sums = (ext @ self.places[:-1] + self.places[-1]).astype(np.int64).T
        carry = np.zeros(len(picks), np.int64)
        for limb in sums:
            limb += carry
            np.right_shift(limb, LIMB_BITS, out=carry)
            limb &= (1 << LIMB_BITS) - 1
        raw, size = sums.T.astype("<u2").tobytes(), len(sums) * LIMB_BITS // 8
        return [int.from_bytes(raw[at : at + size], "little") for at in range(0, len(raw), size)]
