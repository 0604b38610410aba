"""Encrypted items: what can be stored for a column or a per-row expression, and at what size."""

from __future__ import annotations

from dataclasses import dataclass

from ..sources.schema import TABLES, TEXTS
from .ir import E

#: Weakest last.
STRENGTH = {"rnd": 3, "hom": 3, "search": 3, "det": 2, "ope": 1, "plain": 0}


@dataclass(frozen=True, order=True)
class Item:
    """One encryption of one per-row expression of a table."""

    table: str
    expr: str
    scheme: str
    kind: str = "int"  # int, date, str, bool
    lo: int = 0
    hi: int = (1 << 40) - 1
    family: str = ""
    form: str = ""  # of a det or ope item: "" (space-efficient), "block" (a whole AES block) or "plain" (stored as it is)

    @property
    def key(self) -> tuple[str, str, str]:
        return self.table, self.expr, self.scheme

    @property
    def name(self) -> str:
        """Physical column name: tells nothing but which columns and schemes there are."""
        from hashlib import blake2b

        return f"c{blake2b(f'{self.table}.{self.expr}'.encode(), digest_size=5).hexdigest()}_{self.scheme}"

    @property
    def precomputed(self) -> bool:
        return all(self.expr != c.name for c in TABLES[self.table].columns)

    def width(self, strings: float = 12.0, rows_per_ct: float = 1.0) -> float:
        """Stored bytes per row."""
        if self.scheme == "hom":
            return 256.0 / rows_per_ct
        if self.scheme == "search":
            return 17.0 * max(1.0, strings / 6) + 8
        if self.scheme == "rnd":
            return 32.0 if self.kind != "str" else 32 + strings
        if self.form == "block":
            return 16.0
        if self.kind == "str":
            return strings + (0 if self.form == "plain" else 9)
        return 8.0 if self.scheme == "ope" else max(1, ((self.hi - self.lo).bit_length() + 7) // 8)


def bounds(e: E) -> tuple[int, int]:
    """Interval of an integer expression over base columns."""
    if e.op == "base":
        c = TABLES[e.val[1]].column(e.val[2])
        return c.lo, c.hi
    if e.op == "lit" and isinstance(e.val, int):
        return int(e.val), int(e.val)
    if e.op == "cast":
        return bounds(e.args[0])
    if e.op in ("add", "subtract", "multiply"):
        (a, b), (c, d) = map(bounds, e.args)
        if e.op == "add":
            return a + c, b + d
        if e.op == "subtract":
            return a - d, b - c
        ends = [a * c, a * d, b * c, b * d]
        return min(ends), max(ends)
    if e.op == "year":
        return 0, 9999
    if e.op in ("month", "weekofyear", "hour", "day"):
        return 0, 127
    return -(1 << 40), 1 << 40


def make_item(e: E, table: str, text: str, scheme: str) -> Item | None:
    """The item for an expression, or None where the scheme cannot hold it."""
    t = TABLES[table]
    if e.op == "base":
        c = t.column(e.val[2])
        if c.kind == "str":
            return Item(table, text, scheme, "str", family=c.family or f"{table}.{text}") if scheme in ("det", "rnd", "search") and (c.name not in TEXTS or scheme != "det") else None
        return Item(table, text, scheme, c.kind, c.lo, c.hi, c.family or f"{table}.{text}") if scheme != "search" else None
    family = f"{table}.{text}"
    leaves = list(e.walk())
    if any(x.op == "base" and x.val[2] in TEXTS for x in leaves) or any(x.op == "lit" and (x.dtype == "double" or x.dtype.startswith("decimal")) for x in leaves):
        return None
    if e.dtype == "boolean":
        return Item(table, text, scheme, "bool", 0, 1, family) if scheme == "det" else None
    if e.dtype == "string":
        return Item(table, text, scheme, "str", family=family) if scheme == "det" else None
    if e.dtype in ("bigint", "int") and scheme in ("det", "ope", "hom"):
        lo, hi = bounds(e)
        if hi - lo >= 1 << 62:
            return None
        return Item(table, text, scheme, "int", lo, hi, family)
    return None


def base_items() -> dict[tuple[str, str, str], Item]:
    """Default design: every column once, deterministic (long texts randomised), so that every plan can at least download."""
    out = {}
    for t in TABLES.values():
        for c in t.columns:
            e = E("base", (), (0, t.name, c.name))
            item = make_item(e, t.name, c.name, "rnd" if c.name in TEXTS else "det")
            out[item.key] = item
    return out
