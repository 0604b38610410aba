"""Per-task encoders and decoders of item columns (client zone)."""

from __future__ import annotations

import datetime
import random
from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession

from .det import BytesCipher, IntCipher
from .keys import KeyRing
from .ope import OpeCipher

_EPOCH = datetime.date(1970, 1, 1)
#: Arrow batches are joined up to so many rows and bytes, as ciphers of whole arrays do less work a value for many.
JOINED_ROWS, JOINED_BYTES = 1 << 17, 1 << 24


class DecryptCache:
    """Results of a function by argument, with random eviction at a fixed size."""

    def __init__(self, f: Callable, size: int = 512, seed: int = 0):
        self.f, self.size, self.rng = f, size, random.Random(seed)
        self.known: dict = {}
        self.order: list = []
        self.hits = self.misses = 0

    def __call__(self, x):
        if x in self.known:
            self.hits += 1
            return self.known[x]
        self.misses += 1
        v = self.f(x)
        if len(self.order) < self.size:
            self.order.append(x)
        else:
            i = self.rng.randrange(self.size)
            del self.known[self.order[i]]
            self.order[i] = x
        self.known[x] = v
        return v


def to_int(v, kind: str) -> int:
    return (v - _EPOCH).days if kind == "date" and not isinstance(v, int) else int(v)


def from_int(v: int, kind: str):
    return _EPOCH + datetime.timedelta(days=v) if kind == "date" else bool(v) if kind == "bool" else v


def int_bits(item) -> int:
    return max(2, (item.hi - item.lo).bit_length())


class PlainCipher:
    """Columns that a policy reveals: values stand for themselves, in order."""

    encrypt = decrypt = encrypt_all = decrypt_all = staticmethod(lambda v: v)

    @staticmethod
    def bound(v: int, _flip: bool = False) -> int:
        return v


class BlockCipher:
    """One constant at a time, with the JVM's AES (client zone, driver): equals functions.rnd.det_block."""

    def __init__(self, key: bytes):
        jvm = SparkSession.getActiveSession().sparkContext._jvm
        self.aes = jvm.javax.crypto.Cipher.getInstance("AES/ECB/PKCS5Padding")
        self.aes.init(1, jvm.javax.crypto.spec.SecretKeySpec(bytearray(key), "AES"))

    def encrypt(self, v: int | bytes) -> bytes:
        return bytes(self.aes.doFinal(bytearray(v if isinstance(v, bytes) else str(v).encode())))


def is_native(item) -> bool:
    """Whether built-in functions encrypt and decrypt the item."""
    return item.scheme == "rnd" or (item.scheme == "det" and item.form == "block")


def cipher(item, keys: KeyRing):
    if item.form == "plain":
        return PlainCipher
    if item.form == "block" and item.scheme == "det":
        return BlockCipher(keys.derive(item.family, "block"))
    if item.scheme == "ope":
        return OpeCipher(keys.derive(item.family, "ope"), item.lo, item.hi)
    key = keys.derive(item.family, "det")
    if item.kind == "str":
        return BytesCipher(key)
    return (_wide if int_bits(item) > 32 else _narrow)(key, item.lo, item.hi, int_bits(item))


@lru_cache(maxsize=4)
def _wide(key: bytes, lo: int, hi: int, bits: int) -> IntCipher:
    """Kept between the tasks of a Python worker, with what its tables have."""
    return IntCipher(key, lo, hi, bits)


@lru_cache(maxsize=16)
def _narrow(key: bytes, lo: int, hi: int, bits: int) -> IntCipher:
    return IntCipher(key, lo, hi, bits)


def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The same rows in larger batches."""
    held, rows, size = [], 0, 0

    def out() -> Iterator[pa.RecordBatch]:
        return iter(held if len(held) < 2 else pa.Table.from_batches(held).combine_chunks().to_batches())

    for b in batches:
        if held and (rows + b.num_rows > JOINED_ROWS or size + b.nbytes > JOINED_BYTES):
            yield from out()
            held, rows, size = [], 0, 0
        held.append(b)
        rows, size = rows + b.num_rows, size + b.nbytes
    yield from out()


def encoder(item, keys: KeyRing) -> Callable:
    """Value to ciphertext for a det or ope item."""
    c = cipher(item, keys)
    if item.kind == "str":
        return lambda v: c.encrypt(v.encode("utf-8", "surrogatepass"))
    return lambda v: c.encrypt(to_int(v, item.kind))


def decoder(item, keys: KeyRing) -> Callable:
    c = cipher(item, keys)
    if item.kind == "str":
        return lambda v: c.decrypt(v).decode("utf-8", "surrogatepass")
    return lambda v: from_int(c.decrypt(v), item.kind)


def _mapped(f: Callable, col: pa.Array, kind: pa.DataType) -> pa.Array:
    """f over the int64 values of an array without nulls; nulls stay."""
    gone = np.asarray(col.is_null()) if col.null_count else None
    values = np.asarray(col.drop_null().cast(pa.int64()))
    if gone is None:
        return pa.array(f(values)).cast(kind)
    out = np.zeros(len(col), np.int64)
    out[~gone] = f(values)
    return pa.array(out, mask=gone).cast(kind)


def encode_all(item, keys: KeyRing, kind: pa.DataType) -> Callable[[pa.Array], pa.Array]:
    """Plain column to stored column: deterministic and ordered integers as whole arrays, others by value through a cache."""
    if item.scheme in ("det", "ope") and item.kind != "str":
        c = cipher(item, keys)

        def run(col: pa.Array) -> pa.Array:
            return _mapped(c.encrypt_all, col.cast(pa.int32()) if pa.types.is_date32(col.type) else col, kind)

        return run
    return _distinct(DecryptCache(encoder(item, keys), 1 << 15), kind)


def _distinct(one: Callable, kind: pa.DataType) -> Callable[[pa.Array], pa.Array]:
    """A function of single values over a column, once for each distinct value; nulls stay."""

    def run(col: pa.Array) -> pa.Array:
        found = col.dictionary_encode()
        return pa.array([one(v) for v in found.dictionary.to_pylist()], kind).take(found.indices)

    return run


def decode_all(item, keys: KeyRing, kind: pa.DataType, cache: int) -> Callable[[pa.Array], pa.Array]:
    """Stored column to plain column, likewise."""
    if item.scheme in ("det", "ope") and item.kind in ("int", "date"):
        c = cipher(item, keys)
        whole = pa.int32() if item.kind == "date" else pa.int64()
        return lambda col: _mapped(c.decrypt_all, col, whole).cast(kind)
    return _distinct(DecryptCache(decoder(item, keys), cache), kind)


def list_sums(item, keys: KeyRing, cache: int) -> Callable[[pa.ListArray], list]:
    """Exact sums of lists of stored values."""
    c, one = cipher(item, keys), DecryptCache(decoder(item, keys), cache)
    widest = max(abs(item.lo), abs(item.hi), 1)

    def run(col: pa.ListArray) -> list:
        values = col.flatten()
        if item.scheme != "det" or item.kind != "int" or len(values) * widest >= 1 << 62:
            return [sum(one(v) for v in vs or ()) for vs in col.to_pylist()]
        upto = np.concatenate([[0], np.cumsum(c.decrypt_all(np.asarray(values.cast(pa.int64()))))])
        ends = np.cumsum(np.asarray(col.value_lengths().fill_null(0), dtype=np.int64))
        return (upto[ends] - upto[np.concatenate([[0], ends[:-1]])]).tolist() if len(ends) else []

    return run


def constant(item, value, keys: KeyRing, op: str = "", flip: bool = False):
    """Ciphertext of a query constant; constants outside an ordered domain become bounds, outside a deterministic one nothing matches."""
    if item.scheme == "ope":
        return cipher(item, keys).bound(to_int(value, item.kind), flip)
    try:
        return encoder(item, keys)(value)
    except ValueError:
        return -1


def sql_type(item) -> str:
    """Type of the stored column."""
    if is_native(item) or item.kind == "str":
        return "binary"
    if item.form == "plain":
        return "long"
    return "int" if item.scheme == "det" and int_bits(item) <= 31 else "long"


def plain_type(item) -> str:
    return {"int": "long", "date": "date", "str": "string", "bool": "boolean"}[item.kind]
