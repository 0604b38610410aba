"""Vectorised hashing of the words, word shingles and characters of a text (numpy; runs inside Arrow batches)."""

from __future__ import annotations

import numpy as np

_B = np.uint64(0x9E3779B97F4A7C15)
_INV = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_C1, _C2 = np.uint64(0xFF51AFD7ED558CCD), np.uint64(0xC4CEB9FE1A85EC53)
_CHUNK = 1 << 20

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_IN_WORD = np.zeros(256, dtype=bool)
_IN_WORD[48:58] = _IN_WORD[97:123] = _IN_WORD[128:] = True
_powers: dict[str, np.ndarray] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: spreads every input bit over the output."""
    x = (x ^ (x >> np.uint64(33))) * _C1
    x = (x ^ (x >> np.uint64(33))) * _C2
    return x ^ (x >> np.uint64(33))


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers 0..n of the base and of its inverse modulo 2**64."""
    if len(_powers.get("b", ())) <= n:
        m = 1 << int(n).bit_length()
        for name, base in (("b", _B), ("i", _INV)):
            x = np.full(m + 1, base, dtype=np.uint64)
            x[0] = 1
            _powers[name] = np.cumprod(x, dtype=np.uint64)
    return _powers["b"], _powers["i"]


def _words_of(raw: np.ndarray) -> np.ndarray:
    up, down = _power(len(raw) + 1)
    low = _LOWER[raw]
    edge = np.flatnonzero(np.diff(_IN_WORD[low].view(np.int8), prepend=np.int8(0), append=np.int8(0)))
    start, end = edge[::2], edge[1::2]
    total = np.zeros(len(raw) + 1, dtype=np.uint64)
    np.cumsum((low.astype(np.uint64) + np.uint64(1)) * up[: len(raw)], dtype=np.uint64, out=total[1:])
    return mix((total[end] - total[start]) * down[start] + (end - start).astype(np.uint64))


def words(text: str) -> np.ndarray:
    """A 64-bit hash of each word, in order; long texts in pieces cut between words."""
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), dtype=np.uint8)
    if len(raw) <= _CHUNK:
        return _words_of(raw)
    out, at = [], 0
    while at < len(raw):
        size = _CHUNK
        while True:
            end = min(at + size, len(raw))
            gaps = np.flatnonzero(~_IN_WORD[_LOWER[raw[at:end]]])
            if end == len(raw) or len(gaps):
                break
            size *= 2
        end = end if end == len(raw) else at + int(gaps[-1]) + 1
        out.append(_words_of(raw[at:end]))
        at = end
    return np.concatenate(out)


def shingles(text: str | None, k: int = 5) -> np.ndarray:
    """The sorted set of hashes of k consecutive words; a shorter text with words is one shingle."""
    w = words(text or "")
    if not len(w):
        return w
    n = max(1, len(w) - k + 1)
    out = np.full(n, min(k, len(w)), dtype=np.uint64)
    for j in range(min(k, len(w))):
        out = mix(out + w[j : j + n]) * _B
    return np.unique(mix(out))
