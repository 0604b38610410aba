"""Keyword search: each row stores salted tokens of its words (or of its 3-grams, for substrings); a trapdoor for one word lets the
server find the rows that hold it and tells nothing before it is asked.  All built-in functions."""

from __future__ import annotations

import hashlib

from pyspark.sql import Column
from pyspark.sql import functions as F

GRAM = 3


def pieces(c: Column, mode: str = "word") -> Column:
    """Distinct words (between blanks), or 3-grams of the text."""
    if mode == "word":
        return F.array_distinct(F.array_remove(F.split(c, r"\s+"), ""))
    n = F.char_length(c)
    at = F.when(n >= GRAM, F.sequence(F.lit(1), n - (GRAM - 1))).otherwise(F.array().cast("array<int>"))
    return F.array_distinct(F.transform(at, lambda i: F.substring(c, i, GRAM)))


def search_tokens(c: Column, key: bytes, salt: Column, mode: str = "word") -> Column:
    """Array of binary tokens: hash of the row's salt and the keyed hash of a piece; order carries no meaning."""
    k = F.lit(key.hex())
    return F.array_sort(F.transform(pieces(c, mode), lambda w: F.unhex(F.substring(F.sha2(F.concat(salt.cast("string"), F.sha2(F.concat(k, w), 256)).cast("binary"), 256), 1, 16))))


def trapdoor(word: str, key: bytes) -> str:
    return hashlib.sha256((key.hex() + word).encode()).hexdigest()


def search_match(tokens: Column, salt: Column, door: str) -> Column:
    """Whether a row holds the trapdoor's piece; needs no key."""
    return F.array_contains(tokens, F.unhex(F.substring(F.sha2(F.concat(salt.cast("string"), F.lit(door)).cast("binary"), 256), 1, 16)))


def like_pieces(pattern: str, mode: str) -> list[str] | None:
    """Pieces that every match of a LIKE pattern holds, or None if none is certain (a word is certain between blanks or ends)."""
    parts = pattern.split("%")
    if "_" in pattern:
        return None
    if mode == "ngram":
        out = [p[i : i + GRAM] for p in parts for i in range(len(p) - GRAM + 1)]
        return list(dict.fromkeys(out)) or None
    out = []
    for k, p in enumerate(parts):
        words = p.split(" ")
        for i, w in enumerate(words):
            left = i > 0 or k == 0
            right = i < len(words) - 1 or k == len(parts) - 1
            if w and left and right:
                out.append(w)
    return list(dict.fromkeys(out)) or None
