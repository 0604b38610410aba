"""Randomised encryption with Spark's built-in AES (a fresh IV per value)."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def rnd_encrypt(c: Column, key: bytes, mode: str = "CBC") -> Column:
    return F.aes_encrypt(c.cast("string").cast("binary"), F.lit(key), F.lit(mode), F.lit("PKCS" if mode == "CBC" else "DEFAULT"))


def rnd_decrypt(c: Column, key: bytes, mode: str = "CBC") -> Column:
    return F.aes_decrypt(c, F.lit(key), F.lit(mode), F.lit("PKCS" if mode == "CBC" else "DEFAULT")).cast("string")


def det_block(c: Column, key: bytes) -> Column:
    """A whole AES block per integer: the wasteful deterministic form that space-efficient encryption replaces."""
    return F.aes_encrypt(c.cast("string").cast("binary"), F.lit(key), F.lit("ECB"), F.lit("PKCS"))


def block_encrypt(c: Column, key: bytes, kind: str) -> Column:
    """The block form of a column of an item kind; dates as days."""
    return det_block(F.unix_date(c) if kind == "date" else c.cast("int") if kind == "bool" else c, key)


def block_decrypt(c: Column, key: bytes, kind: str) -> Column:
    text = rnd_decrypt(c, key, "ECB")
    return F.date_from_unix_date(text.cast("int")) if kind == "date" else text.cast("int").cast("boolean") if kind == "bool" else text if kind == "str" else text.cast("long")
