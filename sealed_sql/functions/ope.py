"""Order-preserving encryption of integers: a keyed, stateless descent that halves the domain and splits the range pseudo-randomly.

Ciphertexts are plain BIGINTs in the order of the plaintexts, so range filters, MIN/MAX, sorting and Parquet statistics work on them.
The ideal form (ranks kept by the client) leaks the order only, but has to be rebuilt for new values.
"""

from __future__ import annotations

import bisect

import numpy as np

from .prf import Prf

RANGE_BITS = 62


class OpeCipher:
    def __init__(self, key: bytes, lo: int, hi: int):
        self.splits, self.leaves = Prf(key, b"ope split"), Prf(key, b"ope leaf")
        self.lo, self.hi = lo, max(hi, lo + 1)

    def _split(self, a: int, b: int, ra: int, rb: int) -> tuple[int, int]:
        """Middle of the domain [a, b] and the first range value of its upper half; each half keeps room for its values."""
        mid = (a + b) // 2
        least, most = ra + (mid - a + 1), rb - (b - mid) + 1
        quarter = (most - least) // 4  # stay off the edges: long runs of unlucky splits would use up the room
        least, most = least + quarter, most - quarter
        return mid, least + self.splits.one(a, b) % (most - least + 1)

    def encrypt(self, v: int) -> int:
        if not self.lo <= v <= self.hi:
            raise ValueError("value outside its declared domain")
        a, b, ra, rb = self.lo, self.hi, 0, (1 << RANGE_BITS) - 1
        while a < b:
            mid, cut = self._split(a, b, ra, rb)
            if v <= mid:
                b, rb = mid, cut - 1
            else:
                a, ra = mid + 1, cut
        return ra + self.leaves.one(a) % (rb - ra + 1)

    def bound(self, v: int, low: bool) -> int:
        """Ciphertext of a constant that may lie outside the domain."""
        if v < self.lo:
            return -1
        if v > self.hi:
            return 1 << RANGE_BITS
        return self.encrypt(v)

    def decrypt(self, c: int) -> int:
        a, b, ra, rb = self.lo, self.hi, 0, (1 << RANGE_BITS) - 1
        while a < b:
            mid, cut = self._split(a, b, ra, rb)
            if c < cut:
                b, rb = mid, cut - 1
            else:
                a, ra = mid + 1, cut
        return a

    def _descent(self, x: np.ndarray, back: bool) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Where sorted plain values, or with ``back`` stored ones, end: (value, first and last of its range), level by level for all at once.
        A node of the descent holds a run of the values, so it is split once, however many there are."""
        nodes = [np.array([v] if len(x) else [], np.int64) for v in (self.lo, self.hi, 0, (1 << RANGE_BITS) - 1, 0, len(x))]
        ended = [[v[:0]] for v in nodes]
        while len(nodes[0]):
            if (leaf := nodes[0] >= nodes[1]).any():
                for out, v in zip(ended, nodes, strict=True):
                    out.append(v[leaf])
                nodes = [v[~leaf] for v in nodes]
            p, q, rp, rq, start, stop = nodes
            mid = p + ((q - p) >> 1)
            least, most = rp + (mid - p + 1), rq - (q - mid) + 1
            quarter = (most - least) >> 2
            least, most = least + quarter, most - quarter
            cut = least + (self.splits.all(p.view(np.uint64), q.view(np.uint64)) % (most - least + 1).view(np.uint64)).view(np.int64)
            at = np.searchsorted(x, cut, "left") if back else np.searchsorted(x, mid, "right")
            halves = ((p, mid + 1), (mid, q), (rp, cut), (cut - 1, rq), (start, at), (at, stop))
            nodes = [np.stack(h, 1).ravel() for h in halves]
            some = nodes[4] < nodes[5]
            nodes = [v[some] for v in nodes]
        a, _, ra, rb, start, stop = [np.concatenate(v) for v in ended]
        order = np.argsort(start)
        return tuple(np.repeat(v[order], (stop - start)[order]) for v in (a, ra, rb))

    def encrypt_all(self, v: np.ndarray) -> np.ndarray:
        """``encrypt`` of an int64 array; each distinct value is encrypted once."""
        known, at = np.unique(v.astype(np.int64), return_inverse=True)
        if len(known) and not self.lo <= known[0] <= known[-1] <= self.hi:
            raise ValueError("value outside its declared domain")
        a, ra, rb = self._descent(known, False)
        return (ra + (self.leaves.all(a.view(np.uint64)) % (rb - ra + 1).view(np.uint64)).view(np.int64))[at]

    def decrypt_all(self, c: np.ndarray) -> np.ndarray:
        """``decrypt`` of an int64 array."""
        known, at = np.unique(c.astype(np.int64), return_inverse=True)
        return self._descent(known, True)[0][at]


class IdealOpe:
    """Order only: the rank among the values known at set-up, with gaps of the whole range."""

    def __init__(self, values: list[int]):
        self.values = sorted(set(values))
        self.step = (1 << RANGE_BITS) // (len(self.values) + 1)

    def encrypt(self, v: int) -> int:
        i = bisect.bisect_left(self.values, v)
        if i == len(self.values) or self.values[i] != v:
            raise ValueError("a new value: the column has to be encoded again")
        return (i + 1) * self.step

    def decrypt(self, c: int) -> int:
        return self.values[c // self.step - 1]
