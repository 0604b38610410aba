"""Server zone: grouped homomorphic addition over packed ciphertexts.

Rows name their ciphertext by block and slot.  Slot mode multiplies once per row and keeps one product per slot; mask mode first finds, per
group and block, which slots are selected, multiplies once per touched block, and keeps one product per selection mask.  Products are
made in two levels: per task and key without a shuffle, then per key.  Only n**2 is needed.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..cluster import ship

#: Most rows per ciphertext for which masks are used: beyond, there would be too many of them.
MASK_ROWS = 6
#: Products that a task holds before it passes them on.
HELD = 20_000


def multiply(df: DataFrame, keys: list[str], n2: int, final: bool) -> DataFrame:
    """Products of ct by key: partial per task, or final on partitions sorted by key."""
    size = (n2.bit_length() + 7) // 8
    at = len(keys)
    names = [*keys, "ct"]
    types = df.schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        have: dict[tuple, int] = {}
        kinds = None

        def out() -> pa.RecordBatch:
            rows = list(have.items())
            have.clear()
            return pa.RecordBatch.from_arrays([*[pa.array([k[i] for k, _ in rows], kinds[i]) for i in range(at)], pa.array([v.to_bytes(size, "big") for _, v in rows], pa.binary())], names=names)

        last = None
        for b in batches:
            kinds = [c.type for c in b.columns]
            cols = [c.to_pylist() for c in b.columns]
            for *k, ct in zip(*cols, strict=True):
                k = tuple(k)
                x = int.from_bytes(ct, "big")
                y = have.get(k)
                if y is not None:
                    have[k] = x * y % n2
                else:
                    if len(have) >= HELD and (not final or k != last):
                        yield out()
                    have[k] = x
                last = k
        if have:
            yield out()

    return df.select(*names).mapInArrow(run, ", ".join(f"`{c}` {types[c].dataType.simpleString()}" for c in names))


def products(rows: DataFrame, keys: list[str], cts: DataFrame, rows_per_ct: int, n2: int, mask: bool) -> DataFrame:
    """(keys, products: array of (sel, ct)) for rows (keys, rid); sel is a slot number, or a mask of slots."""
    ship(rows.sparkSession)
    block, slot = F.floor(F.col("rid") / rows_per_ct).cast("long").alias("block"), F.pmod("rid", F.lit(rows_per_ct)).cast("int")
    if mask:
        picked = rows.select(*keys, block, slot.alias("slot")).withColumn("bit", F.expr("shiftleft(1, slot)")).groupBy(*keys, "block").agg(F.bit_or("bit").cast("long").alias("sel"))
    else:
        picked = rows.select(*keys, block, slot.cast("long").alias("sel"))
    found = picked.join(cts, "block").select(*keys, "sel", "ct")
    part = multiply(found, [*keys, "sel"], n2, False)
    full = multiply(part.repartition(*keys, "sel").sortWithinPartitions(*keys, "sel"), [*keys, "sel"], n2, True)
    return full.groupBy(*keys).agg(F.collect_list(F.struct("sel", "ct")).alias("products"))
