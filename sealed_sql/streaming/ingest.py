"""Structured Streaming: encrypted ingest, and running homomorphic sums.

The client encrypts each micro-batch before it leaves the client zone: event type and hour deterministically, the value homomorphically (one
value a ciphertext, since rows arrive one by one).  The server keeps one product per group as state; the client decrypts it.  Event time
is encrypted, so watermarks belong into the client zone, before encryption.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..cluster import ship
from ..functions import codec
from ..functions.keys import KeyRing
from ..plans.items import Item

TYPE = Item("ev", "e_type", "det", "str", family="ev.e_type")
HOUR = Item("ev", "e_hour", "det", "int", 0, 31, "ev.e_hour")


def encrypt_events(events: DataFrame, keys: KeyRing) -> DataFrame:
    """Client zone, batch or stream: (type_det, hour_det, value_hom) of events (ts, event_type, value); rows without a value are left out."""
    ship(events.sparkSession)
    public = keys.hom().public
    rows = events.where(F.col("value").isNotNull()).select("event_type", F.hour("ts").alias("hour"), F.round(F.col("value") * 100).cast("long").alias("cents"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = codec.DecryptCache(codec.encoder(TYPE, keys), 4096), codec.DecryptCache(codec.encoder(HOUR, keys), 64)
        for batch in batches:
            t, h, v = (c.to_pylist() for c in batch.columns)
            yield pa.RecordBatch.from_arrays([pa.array([None if x is None else a(x) for x in t], pa.binary()), pa.array([None if x is None else b(x) for x in h], pa.int32()), pa.array([public.encrypt(x % public.n) for x in v], pa.binary())], names=["type_det", "hour_det", "value_hom"])

    return rows.mapInArrow(run, "type_det binary, hour_det int, value_hom binary")


def running_products(stream: DataFrame, n2: int) -> DataFrame:
    """Server zone: after each batch, the product and count per (type_det, hour_det) so far.  State: one ciphertext a group."""
    size = (n2.bit_length() + 7) // 8

    def update(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        product, n = state.get if state.exists else (b"\x01", 0)
        x = int.from_bytes(product, "big")
        for b in batches:
            for ct in b["value_hom"]:
                x, n = x * int.from_bytes(ct, "big") % n2, n + 1
        product = x.to_bytes(size, "big")
        state.update((product, n))
        yield pd.DataFrame({"type_det": [key[0]], "hour_det": [key[1]], "product": [product], "n": [n]})

    out = "type_det binary, hour_det int, product binary, n long"
    return stream.groupBy("type_det", "hour_det").applyInPandasWithState(update, out, "product binary, n long", "update", GroupStateTimeout.NoTimeout)


def decrypt_products(products: DataFrame, keys: KeyRing) -> DataFrame:
    """Client zone: (event_type, hour, n, cents); sums may be negative."""
    ship(products.sparkSession)
    private = keys.hom()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        a, b = codec.decoder(TYPE, keys), codec.decoder(HOUR, keys)
        half = private.public.n // 2
        for batch in batches:
            t, h, p, n = (c.to_pylist() for c in batch.columns)
            sums = [private.decrypt(x) for x in p]
            yield pa.RecordBatch.from_arrays([pa.array([None if x is None else a(x) for x in t]), pa.array([None if x is None else b(x) for x in h], pa.int64()), pa.array(n, pa.int64()), pa.array([s if s <= half else s - private.public.n for s in sums], pa.int64())], names=["event_type", "hour", "n", "cents"])

    return products.select("type_det", "hour_det", "product", "n").mapInArrow(run, "event_type string, hour long, n long, cents long")
