import datetime
import math
import random

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from sealed_sql.functions import codec
from sealed_sql.functions.codec import DecryptCache
from sealed_sql.functions.det import BytesCipher, IntCipher
from sealed_sql.functions.hom import keygen
from sealed_sql.functions.keys import KeyRing
from sealed_sql.functions.ope import IdealOpe, OpeCipher
from sealed_sql.functions.packing import PackLayout
from sealed_sql.functions.prf import _INIT, Prf
from sealed_sql.functions.rnd import det_block, rnd_decrypt, rnd_encrypt
from sealed_sql.functions.rns import FixedProducts
from sealed_sql.functions.search import like_pieces, search_match, search_tokens, trapdoor
from sealed_sql.plans.items import Item

KEY = b"k" * 32


@pytest.mark.parametrize("lo, hi, bits", [(0, 1, None), (0, 127, 7), (-99428, 999741, None), (0, (1 << 40) - 1, 40), (5, 5, None)])
def test_det_ints_round_trip_within_their_domain(lo, hi, bits):
    c, rng = IntCipher(KEY, lo, hi, bits), random.Random(1)
    values = {lo, hi} | {rng.randint(lo, hi) for _ in range(200)}
    cts = {v: c.encrypt(v) for v in values}
    assert len(set(cts.values())) == len(values)
    assert all(c.decrypt(x) == v for v, x in cts.items())
    assert all(0 <= x < max(4, 1 << c.bits) for x in cts.values())
    with pytest.raises(ValueError):
        IntCipher(KEY, 0, 9).encrypt(10)


@pytest.mark.parametrize("lo, hi, bits", [(0, 1, None), (-99428, 999741, None), (3, 1 << 20, 21), (0, (1 << 40) - 1, 40), (5, 5, None), (-(1 << 61), 1 << 61, 63)])
def test_det_ints_as_arrays_equal_the_single_form(lo, hi, bits):
    c, rng = IntCipher(KEY, lo, hi, bits), random.Random(2)
    v = np.array([lo, hi, *[rng.randint(lo, hi) for _ in range(300)], hi, lo], np.int64)
    cts = c.encrypt_all(v)
    assert cts.tolist() == [c.encrypt(x) for x in v.tolist()]
    assert c.decrypt_all(cts).tolist() == v.tolist()
    assert len(c.decrypt_all(v[:0])) == len(c.encrypt_all(v[:0])) == 0
    for outside in (lo - 1, lo + (1 << c.bits)):
        with pytest.raises(ValueError):
            c.encrypt_all(np.array([lo, outside], np.int64))


@pytest.mark.parametrize("kind, lo, hi, values, plain", [("int", -5, 100, [None, -5, 100, 0, None], pa.int64()), ("date", 0, 20000, [None, datetime.date(2001, 2, 3)], pa.date32()), ("bool", 0, 1, [True, None, False], pa.bool_())])
def test_columns_are_encoded_as_their_values(kind, lo, hi, values, plain):
    item, keys = Item("t", "e", "det", kind, lo, hi, "f"), KeyRing(b"m" * 32)
    stored = pa.int32()
    one, put, get = codec.encoder(item, keys), codec.encode_all(item, keys, stored), codec.decode_all(item, keys, plain, 16)
    col = put(pa.array(values, plain))
    assert col.to_pylist() == [None if v is None else one(v) for v in values]
    assert get(col).to_pylist() == values and get(col.slice(1)).to_pylist() == values[1:]
    assert put(pa.array([], plain)).to_pylist() == [] and get(pa.array([None], stored)).to_pylist() == [None]


def test_lists_are_summed_exactly():
    item, keys = Item("t", "e", "det", "int", -5, 100, "f"), KeyRing(b"m" * 32)
    one, sums = codec.encoder(item, keys), codec.list_sums(item, keys, 16)
    lists = pa.array([[one(3), one(-5)], [], None, [one(100)]], pa.list_(pa.int32()))
    assert sums(lists) == [-2, 0, 0, 100] and sums(lists.slice(1)) == [0, 0, 100] and sums(lists.slice(0, 0)) == []


@given(st.binary(max_size=80))
@settings(max_examples=60, deadline=None)
def test_det_bytes_round_trip(v):
    c = BytesCipher(KEY)
    ct = c.encrypt(v)
    assert c.decrypt(ct) == v and c.encrypt(v) == ct
    assert len(ct) == len(v) + (1 if len(v) >= 16 else 9)


@given(st.lists(st.integers(-1000, 100000), min_size=2, max_size=20, unique=True))
@settings(max_examples=30, deadline=None)
def test_ope_keeps_order(vs):
    for c in (OpeCipher(KEY, -1000, 100000), IdealOpe(vs)):
        cts = [c.encrypt(v) for v in sorted(vs)]
        assert cts == sorted(set(cts))
        assert [c.decrypt(x) for x in cts] == sorted(vs)
    assert OpeCipher(KEY, 0, 9).bound(-5, True) < OpeCipher(KEY, 0, 9).encrypt(0)


def test_hom_adds_scales_and_packs():
    k = keygen(512, random.Random(3))
    p = k.public
    assert k.decrypt(p.add(p.encrypt(20), p.encrypt(22))) == 42
    assert k.decrypt(p.scale(p.encrypt(7), 6)) == 42
    assert p.encrypt(5) != p.encrypt(5)
    lay = PackLayout.plan({"a": (0, 255), "b": (-100, 100)}, 511, max_rows=1 << 10)
    rng = random.Random(5)
    rows = [(rng.randint(0, 255), rng.randint(-100, 100)) for _ in range(40)]
    total = p.encrypt(0)
    for i in range(0, 40, lay.rows_per_ct):
        total = p.add(total, p.encrypt(lay.pack({s: list(r) for s, r in enumerate(rows[i : i + lay.rows_per_ct])})))
    a, b = lay.unpack(k.decrypt(total), list(range(lay.rows_per_ct)))
    assert (a, b + lay.lows[1] * 40) == (sum(r[0] for r in rows), sum(r[1] for r in rows))


def test_blocks_are_packed_and_encrypted_together():
    rng, k = random.Random(7), keygen(512, random.Random(3))
    lay = PackLayout.plan({"a": (-(1 << 24), (1 << 30) - 1), "b": (0, 127), "c": (-(1 << 40), 1 << 40)}, 511, max_rows=1 << 10)
    rows = [[rng.choice([lo, hi, rng.randint(lo, hi)]) for lo, hi in ((-(1 << 24), (1 << 30) - 1), (0, 127), (-(1 << 40), 1 << 40))] for _ in range(1500)]
    r = lay.rows_per_ct
    blocks, slots = np.array([3 * (i // r) for i in range(1500)]), np.array([i % r for i in range(1500)])
    known, plains = lay.pack_all(blocks, slots, [np.array([x[c] for x in rows]) for c in range(3)])
    assert known.tolist() == sorted(set(blocks.tolist()))
    assert plains == [lay.pack(dict(enumerate(rows[i : i + r]))) for i in range(0, 1500, r)]
    sealed = k.encrypt_all(plains)
    assert [k.decrypt(c) for c in sealed] == plains and len({*sealed, *k.encrypt_all(plains)}) == 2 * len(plains)
    assert k.encrypt_all([]) == [] and [k.decrypt(c) for c in k.encrypt_all([0, k.public.n - 1])] == [0, k.public.n - 1]
    for wrong in (([0], [r], [1]), ([0], [0], [-(1 << 24) - 1]), ([0], [0], [1 << 60])):
        with pytest.raises(ValueError):
            lay.pack_all(np.array(wrong[0]), np.array(wrong[1]), [np.array(wrong[2]), np.array([0]), np.array([0])])
    with pytest.raises(ValueError):
        k.encrypt_all([k.public.n])


def test_products_of_residues_equal_those_of_numbers():
    rng = random.Random(9)
    for bits, rows in ((60, 1), (200, 2), (1024, 32)):
        modulus = rng.getrandbits(bits) | 1 | 1 << bits - 1
        tables = [[0, 1, modulus - 1, *[rng.randrange(modulus) for _ in range(13)]] for _ in range(rows)]
        picks = np.array([[i % 16 if i < 16 else rng.randrange(16) for _ in range(rows)] for i in range(600)])
        want = [math.prod(t[j] for t, j in zip(tables, p, strict=True)) % modulus for p in picks.tolist()]
        assert [x % modulus for x in FixedProducts(tables, modulus).all(picks)] == want


def test_packing_does_not_spill_at_the_most_rows():
    lay = PackLayout.plan({"a": (0, 255), "b": (0, 7)}, 200, max_rows=64, rows_per_ct=1)
    assert lay.unpack(64 * lay.pack({0: [255, 7]}), [0]) == [255 * 64, 7 * 64]
    with pytest.raises(ValueError):
        PackLayout.plan({"a": (0, 1 << 60)}, 50)


def test_rnd_and_search_are_built_in(spark):
    df = spark.createDataFrame([(1, "the gear turns"), (2, "red wheel"), (3, ""), (4, None), (5, "red wheel")], "id long, t string")
    key = KEY
    ct = df.select("id", "t", rnd_encrypt(F.col("t"), key).alias("c"), det_block(F.col("id"), key).alias("b"))
    rows = ct.withColumn("back", rnd_decrypt(F.col("c"), key)).orderBy("id").collect()
    assert all(r["back"] == r["t"] for r in rows) and rows[1]["c"] != rows[4]["c"] and len(rows[0]["b"]) == 16
    tok = df.select("id", F.lit(9).alias("salt"), search_tokens(F.col("t"), key, F.lit(9), "ngram").alias("w"))
    assert [r["id"] for r in tok.where(search_match(F.col("w"), F.col("salt"), trapdoor("gea", key))).collect()] == [1]
    assert like_pieces("%gear%", "ngram") == ["gea", "ear"] and like_pieces("red %", "word") == ["red"] and like_pieces("%ed%", "word") is None


def test_keys_differ_by_family_and_scheme_and_cache_evicts():
    k = KeyRing(b"m")
    assert len({k.derive(f, s) for f in ("a", "b") for s in ("det", "ope")}) == 4 and "m" not in repr(k).replace("KeyRing", "")
    c = DecryptCache(lambda x: x + 1, 3)
    assert [c(i) for i in (1, 2, 3, 4, 4)] == [2, 3, 4, 5, 5] and c.hits == 1 and len(c.known) == 3


def test_array_prf_equals_the_single_form_and_the_published_vector():
    p = Prf(KEY, b"test")
    words = np.array([0, 1, (1 << 64) - 1, 1 << 56], np.uint64)
    assert p.all(words, words[::-1]).tolist() == [p.one(a, b) for a, b in zip(words.tolist(), words[::-1].tolist(), strict=True)]
    raw = np.frombuffer(bytes(range(16)), "<u8").tolist()
    p.start = tuple(c ^ raw[k % 2] for k, c in enumerate(_INIT))
    assert p.one(int.from_bytes(bytes(range(8)), "little")) == 0x93F5F5799A932462


@pytest.mark.parametrize("lo, hi", [(0, 1), (5, 5), (-(1 << 24), (1 << 30) - 1), (0, (1 << 16) - 1), (-(1 << 61), (1 << 61) - 1)])
def test_ordered_ints_as_arrays_equal_the_single_form(lo, hi):
    c, rng = OpeCipher(KEY, lo, hi), random.Random(3)
    v = np.array([lo, hi, *[rng.randint(lo, hi) for _ in range(300)], hi, lo], np.int64)
    cts = c.encrypt_all(v)
    assert cts.tolist() == [c.encrypt(x) for x in v.tolist()]
    assert c.decrypt_all(cts).tolist() == v.tolist() == [c.decrypt(x) for x in cts.tolist()]
    assert len(c.decrypt_all(v[:0])) == len(c.encrypt_all(v[:0])) == 0
    with pytest.raises(ValueError):
        c.encrypt_all(np.array([lo, hi + 2], np.int64))


def test_strings_of_a_column_are_encrypted_once_each():
    item, keys, called = Item("t", "e", "det", "str", 0, 1, "f"), KeyRing(b"m" * 32), []
    one = codec._distinct(lambda v: called.append(v) or v.encode(), pa.binary())
    values = [*[f"v{i}" for i in range(1000)], None] * 2
    assert one(pa.array(values)).to_pylist() == [None if v is None else v.encode() for v in values] and len(called) == 1000
    col = codec.encode_all(item, keys, pa.binary())(pa.array(["a", None, "", "a"]))
    assert codec.decode_all(item, keys, pa.string(), 16)(col).to_pylist() == ["a", None, "", "a"]
    assert codec.encode_all(item, keys, pa.binary())(pa.array([None], pa.string())).to_pylist() == [None]


def test_joined_batches_hold_all_rows_within_their_bounds():
    batches = [pa.RecordBatch.from_arrays([pa.array(range(k, k + n), pa.int64())], names=["x"]) for k, n in ((0, 100_000), (100_000, 0), (100_000, 31_072), (131_072, 1), (131_073, 200_000))]
    found = list(codec.joined(iter(batches)))
    assert [b.num_rows for b in found] == [131_072, 1, 200_000] and [x for b in found for x in b.column(0).to_pylist()] == list(range(331_073))
    assert list(codec.joined(iter([]))) == []
    wide = [pa.RecordBatch.from_arrays([pa.array(["x" * (1 << 23)])], names=["x"])] * 3
    assert [b.num_rows for b in codec.joined(iter(wide))] == [1, 1, 1]


def test_integer_ciphers_are_kept_with_their_round_values(monkeypatch):
    item, keys = Item("t", "e", "det", "int", 0, (1 << 40) - 1, "f"), KeyRing(b"m" * 32)
    v = np.arange(5000, dtype=np.int64)
    cts = codec.cipher(item, keys).encrypt_all(v)
    hashed, real = [], Prf.all
    monkeypatch.setattr(Prf, "all", lambda self, *w: hashed.append(len(w[0])) or real(self, *w))
    assert (codec.cipher(item, keys).encrypt_all(v) == cts).all() and not hashed
    assert codec.cipher(item, KeyRing(b"n" * 32)) is not codec.cipher(item, keys)


def test_a_node_of_the_ordered_descent_is_split_once(monkeypatch):
    hashed, real = [], Prf.all
    monkeypatch.setattr(Prf, "all", lambda self, *w: hashed.append(len(w[0])) or real(self, *w))
    c = OpeCipher(KEY, 0, (1 << 40) - 1)
    cts = c.encrypt_all(np.arange(4096))
    assert sum(hashed) < 3 * 4096 + 100
    assert c.decrypt_all(np.repeat(cts, 2)).tolist() == np.repeat(np.arange(4096), 2).tolist()


def test_sums_are_encrypted_by_the_private_key_as_by_the_public_one():
    k = keygen(256, random.Random(5))
    for m in (0, 1, k.public.n - 1, 12345):
        assert k.decrypt(k.encrypt(m)) == k.decrypt(k.public.encrypt(m)) == m and k.encrypt(m) != k.encrypt(m)
    assert k.decrypt(k.public.add(k.encrypt(40), k.public.encrypt(2))) == 42 and len(k.encrypt(7)) == k.public.bytes
    for m in (-1, k.public.n):
        with pytest.raises(ValueError):
            k.encrypt(m)
