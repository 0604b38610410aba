"""Packing of several values into one homomorphic plaintext.

A layout has columns at fixed offsets, each wide enough for its largest value times the most rows that may be added up (so sums never
spill into a neighbour), and r rows per ciphertext; no row is split across two.  Signed columns are shifted by their least value; the
count of rows, which every result carries, takes the shift out again.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

DEFAULT_MAX_ROWS = 1 << 27


@dataclass(frozen=True)
class PackLayout:
    columns: tuple[str, ...]
    lows: tuple[int, ...]
    widths: tuple[int, ...]
    rows_per_ct: int
    max_rows: int = DEFAULT_MAX_ROWS

    @classmethod
    def plan(cls, domains: dict[str, tuple[int, int]], plain_bits: int, max_rows: int = DEFAULT_MAX_ROWS, rows_per_ct: int | None = None) -> PackLayout:
        """Widths for columns with domains (lo, hi); as many rows per ciphertext as fit into plain_bits, or the number asked for."""
        pad = max(1, (max_rows - 1).bit_length())
        lows = tuple(min(0, lo) for lo, _ in domains.values())
        widths = tuple(max(1, (hi - low).bit_length()) + pad for (_, hi), low in zip(domains.values(), lows, strict=True))
        fit = plain_bits // sum(widths)
        if fit < 1:
            raise ValueError("a row does not fit into one plaintext")
        r = fit if rows_per_ct is None else rows_per_ct
        if r > fit:
            raise ValueError("so many rows do not fit into one plaintext")
        return cls(tuple(domains), lows, widths, r, max_rows)

    @property
    def row_width(self) -> int:
        return sum(self.widths)

    @property
    def bits(self) -> int:
        """Of a product's plaintext, if no sum in it is of more than max_rows rows."""
        return self.row_width * self.rows_per_ct

    def pack(self, rows: dict[int, list[int | None]]) -> int:
        """Plaintext of a block: slot -> values; a null adds nothing (its column counts its own rows)."""
        out = 0
        for slot, values in rows.items():
            if not 0 <= slot < self.rows_per_ct:
                raise ValueError("no such slot")
            at = slot * self.row_width
            for v, low, w in zip(values, self.lows, self.widths, strict=True):
                if v is not None:
                    x = v - low
                    if x < 0 or x.bit_length() > w:
                        raise ValueError("value outside its declared domain")
                    out |= x << at
                at += w
        return out

    def pack_all(self, blocks: np.ndarray, slots: np.ndarray, values: list[np.ndarray]) -> tuple[np.ndarray, list[int]]:
        """``pack`` of many rows in the order of their blocks, by columns (a null is its column's low): the blocks, and their plaintexts."""
        if len(slots) and not 0 <= slots.min() <= slots.max() < self.rows_per_ct:
            raise ValueError("no such slot")
        known, of = np.unique(blocks, return_inverse=True)
        words = np.zeros((len(known), self.rows_per_ct * self.row_width // 32 + 4), np.uint64)  # 32 bits in each; no two values share a bit
        at = slots.astype(np.int64) * self.row_width
        for v, low, w in zip(values, self.lows, self.widths, strict=True):
            x = v - low
            if len(x) and (x.min() < 0 or int(x.max()).bit_length() > w):
                raise ValueError("value outside its declared domain")
            word, bit, x = at >> 5, (at & 31).astype(np.uint64), x.view(np.uint64)
            for k, half in enumerate((x & np.uint64(0xFFFFFFFF), x >> np.uint64(32))):
                half = half << bit
                np.add.at(words, (of, word + k), half & np.uint64(0xFFFFFFFF))
                np.add.at(words, (of, word + k + 1), half >> np.uint64(32))
            at = at + w
        raw, size = words.astype("<u4").tobytes(), 4 * words.shape[1]
        return known, [int.from_bytes(raw[k : k + size], "little") for k in range(0, len(raw), size)]

    def unpack(self, plain: int, slots: list[int]) -> list[int]:
        """Column sums (still shifted) over the given slots of a decrypted product."""
        sums = [0] * len(self.columns)
        for slot in slots:
            at = slot * self.row_width
            for i, w in enumerate(self.widths):
                sums[i] += plain >> at & ((1 << w) - 1)
                at += w
        return sums
