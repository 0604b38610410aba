"""Client zone: encrypting the tables of a design into the server's folder."""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from ..cluster import at_once, ship
from ..functions import codec
from ..functions.keys import KeyRing
from ..functions.packing import PackLayout
from ..functions.rnd import block_encrypt, rnd_encrypt
from ..functions.search import search_tokens
from ..plans.items import Item
from ..plans.split import Stats
from .schema import TABLES


#: Times that a join may repeat the rows of a table under a homomorphic sum.
FAN_OUT = 4
#: Row ids of an appended batch start at a multiple of this, so a block of packed rows never holds rows of two batches.
BATCH = 1 << 52


@dataclass
class PublicDb:
    """All that the server knows: where the tables are, the stored columns, the packing groups, and the modulus."""

    path: str
    tables: dict[str, list[str]]
    groups: dict[str, tuple[str, int]]  # group -> (table, rows per ciphertext)
    n2: int
    schemas: dict[str, StructType] = field(default_factory=dict)  # of tables and groups, as they are first read
    places: dict[str, list[str]] = field(default_factory=dict)  # folders of a table or group, if not path/name: appended batches, re-designs

    def folders(self, name: str) -> list[str]:
        return self.places.get(name) or [f"{self.path}/{name}"]

    def read(self, spark: SparkSession, name: str) -> DataFrame:
        if name not in self.schemas:
            self.schemas[name] = spark.read.parquet(self.folders(name)[0]).schema
        return spark.read.schema(self.schemas[name]).parquet(*self.folders(name))


@dataclass
class ClientDb:
    public: PublicDb
    items: dict[tuple, Item]
    layouts: dict[tuple, tuple[str, PackLayout, int]] = field(default_factory=dict)  # hom item key -> (group, layout, place)

    def rows_per_ct(self, item: Item) -> int:
        return self.layouts[item.key][1].rows_per_ct if item.key in self.layouts else 15


def plain(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The logical table (client zone)."""
    t = TABLES[name]
    view = f"plain_{uuid.uuid4().hex}"
    spark.read.parquet(f"{sf_dir}/{t.source}.parquet").createOrReplaceTempView(view)
    out = spark.sql(t.sql.replace(f" FROM {t.source}", f" FROM {view}"))
    return out


def collect_stats(spark: SparkSession, sf_dir: str, names: list[str], fraction: float = 1.0, columns: set[str] | None = None) -> Stats:
    """One pass per table over a sample: rows, distinct values, least and greatest (of some ``columns``, or of all)."""
    rows, known = {}, {}
    for name in names:
        t, df = TABLES[name], plain(spark, sf_dir, name)
        df = df.sample(fraction, 7) if fraction < 1 else df
        mine = [c for c in t.columns if columns is None or c.name in columns]
        cols = [c for c in mine if c.kind in ("int", "date")]
        num = {c.name: F.unix_date(c.name) if c.kind == "date" else F.col(c.name) for c in cols}
        exprs = [F.count(F.lit(1)).alias("n")] + [F.approx_count_distinct(c.name).alias(f"d_{c.name}") for c in mine]
        exprs += [f(num[c.name]).alias(f"{p}_{c.name}") for c in cols for p, f in (("lo", F.min), ("hi", F.max))]
        r = df.agg(*exprs).first()
        rows[name] = float(r["n"]) / fraction
        for c in mine:
            if c in cols:
                known[c.name] = (float(r[f"d_{c.name}"]), float(r[f"lo_{c.name}"] or 0), float(r[f"hi_{c.name}"] or 0))
            else:
                known[c.name] = (float(r[f"d_{c.name}"]), 0.0, 0.0)
    return Stats(rows, known)


def _encode(df: DataFrame, exprs: list[str], items: list[Item], keys: KeyRing, passed: list[str]) -> DataFrame:
    """Encrypt expression columns e0.. into item columns, batch by batch."""
    at = {e: i for i, e in enumerate(exprs)}
    kinds = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}
    types = [kinds[codec.sql_type(i)] for i in items]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = [codec.encode_all(i, keys, t) for i, t in zip(items, types, strict=True)]
        for b in codec.joined(batches):
            new = [f(b.column(len(passed) + at[i.expr])) for i, f in zip(items, enc, strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(passed)], *new], names=[*passed, *[i.name for i in items]])

    head = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in passed)
    return df.select(*passed, *[f"e{k}" for k in range(len(exprs))]).mapInArrow(run, head + "".join(f", {i.name} {codec.sql_type(i)}" for i in items))


def _pack(df: DataFrame, exprs: dict[str, int], group: list[Item], layout: PackLayout, keys: KeyRing) -> DataFrame:
    """Ciphertext per block of rows_per_ct rows; a block never crosses the rows' partitions."""
    r = layout.rows_per_ct
    cols = [f"e{exprs[i.expr]}" for i in group]
    rows = df.select(F.floor(F.col("rid") / r).cast("long").alias("block"), F.pmod("rid", F.lit(r)).cast("int").alias("slot"), *cols)

    private = keys.hom()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def sealed(blocks: np.ndarray, slots: np.ndarray, values: list[np.ndarray]) -> pa.RecordBatch:
            known, plains = layout.pack_all(blocks, slots, values)
            return pa.RecordBatch.from_arrays([pa.array(known, pa.int64()), pa.array(private.encrypt_all(plains), pa.binary())], names=["block", "ct"])

        left = None  # rows of the last block, which may go on in the next batch
        for b in codec.joined(batches):
            have = [np.asarray(b.column(k), np.int64) for k in (0, 1)] + [np.asarray(c.cast(pa.int64()).fill_null(low), np.int64) for c, low in zip(b.columns[2:], layout.lows, strict=True)]
            if left:
                have = [np.concatenate(x) for x in zip(left, have, strict=True)]
            end = np.searchsorted(have[0], have[0][-1]) if len(have[0]) else 0
            left = [x[end:] for x in have]
            if end:
                yield sealed(have[0][:end], have[1][:end], [x[:end] for x in have[2:]])
        if left and len(left[0]):
            yield sealed(left[0], left[1], left[2:])

    return rows.repartition("block").sortWithinPartitions("block").mapInArrow(run, "block long, ct binary")


def _fixed(rows: DataFrame, exprs: list[str], client: str, sort: str | None = None, batch: int = 0) -> DataFrame:
    """Rows with ids and the plain columns e0.., as written to the client zone, which fixes the ids."""
    spark = rows.sparkSession
    if rows.rdd.getNumPartitions() < spark.sparkContext.defaultParallelism:
        rows = rows.repartition(spark.sparkContext.defaultParallelism)
    rows = rows.sortWithinPartitions(sort) if sort else rows
    rows = rows.select((F.monotonically_increasing_id() + F.lit(batch * BATCH)).alias("rid"), *[F.expr(e).alias(f"e{k}") for k, e in enumerate(exprs)])
    rows.write.mode("overwrite").parquet(client)
    return spark.read.schema(rows.schema).parquet(client)


def _order(items: list[Item], column: str | None) -> str | None:
    """The column to sort rows by, if the order serves what is stored: an item of the column, or sums whose blocks hold rows of one time."""
    return column if column and any(i.scheme == "hom" or column in re.findall(r"\w+", i.expr) for i in items) else None


def _store(rows: DataFrame, exprs: list[str], items: list[Item], keys: KeyRing, path: str, kept: tuple[str, ...] = ()) -> list[str]:
    """Write the items of a table but sums, beside stored columns that are ``kept`` as they are; returns the column names."""
    native = [i for i in items if i.scheme == "search" or codec.is_native(i)]
    others = [i for i in items if i.scheme in ("det", "ope") and i not in native]
    at = {e: k for k, e in enumerate(exprs)}
    salt = F.xxhash64("rid", F.rand(11))
    for i in native:
        c = F.col(f"e{at[i.expr]}")
        if i.scheme == "rnd":
            rows = rows.withColumn(i.name, rnd_encrypt(c, keys.derive(i.family, "rnd")))
        elif i.scheme == "det":
            rows = rows.withColumn(i.name, block_encrypt(c, keys.derive(i.family, "block"), i.kind))
        else:
            rows = rows.withColumn(f"{i.name}_salt", salt).withColumn(i.name, F.when(c.isNotNull(), search_tokens(c, keys.derive(i.family, "search"), F.col(f"{i.name}_salt"), "ngram")))
    passed = ["rid", *kept, *[n for i in native for n in _columns(i)]]
    _encode(rows, exprs, others, keys, passed).write.mode("overwrite").parquet(path)
    return [*passed, *[i.name for i in others]]


def _columns(item: Item) -> list[str]:
    return [f"{item.name}_salt", item.name] if item.scheme == "search" else [item.name]


def _pack_groups(db: ClientDb, name: str, rows: DataFrame, exprs: list[str], homs: list[Item], keys: KeyRing, path: str, together: dict[str, list[list[str]]] | None, max_rows: int | None, row_packing: bool, made: dict | None = None) -> None:
    """Plan the packing groups of a table's sums, and write them, but those that ``made`` has of the same rows."""
    if not homs:
        return
    most = max_rows or max(1 << 10, FAN_OUT * rows.count())
    sets = [[i for e in group for i in homs if i.expr == e] for group in (together or {}).get(name, [])]
    sets = [g for g in sets if g]
    sets += [[i] for i in homs if not any(i in g for g in sets)]
    at, label = {e: k for k, e in enumerate(exprs)}, 0
    for g in sets:
        while f"{name}__hom_{label}" in db.public.groups:
            label += 1
        layout = PackLayout.plan({i.expr: (i.lo, i.hi) for i in g}, keys.hom().public.n.bit_length() - 1, most, None if row_packing else 1)
        new = f"{name}__hom_{label}"
        made = {} if made is None else made
        if (tuple(g), layout) not in made:
            _pack(rows, at, g, layout, keys).write.mode("overwrite").parquet(f"{path}/{new}")
            made[tuple(g), layout] = f"{path}/{new}"
        db.public.groups[new] = (name, layout.rows_per_ct)
        db.public.places[new] = [made[tuple(g), layout]]
        for place, i in enumerate(g):
            db.layouts[i.key] = (new, layout, place)


@dataclass
class Shared:
    """What databases over the same plain tables share: rows with fixed ids, and stored tables and packing groups that would be the same in each.

    ``coming``: items that are going to be stored, so that one copy of the rows has the expressions of all."""

    path: str
    coming: set[Item] = field(default_factory=set)
    copies: dict[tuple, list[tuple[list[str], DataFrame, dict]]] = field(default_factory=dict)  # (table, order) -> expressions, rows, folders by what they hold

    def rows(self, spark: SparkSession, sf_dir: str, name: str, mine: list[Item], column: str | None) -> tuple[list[str], DataFrame, dict]:
        wanted, sort = {i.expr for i in mine}, _order(mine, column)
        copies = self.copies.setdefault((name, sort), [])
        found = next((c for c in copies if wanted <= set(c[0])), None)
        if found is None:
            exprs = sorted(wanted | {i.expr for i in self.coming if i.table == name})
            found = exprs, _fixed(plain(spark, sf_dir, name), exprs, f"{self.path}-client/{name}-{sort}-{len(copies)}", sort), {}
            copies.append(found)
        return found


def encrypt_database(spark: SparkSession, sf_dir: str, path: str, items: dict[tuple, Item], keys: KeyRing, together: dict[str, list[list[str]]] | None = None, max_rows: int | None = None, cluster_by: dict[str, str] | None = None, row_packing: bool = True, shared: Shared | None = None) -> ClientDb:
    """Write the encrypted tables.  ``together``: packing groups of expressions of a table; other sums are packed alone.
    Without ``row_packing`` a ciphertext holds one row.

    ``max_rows``: rows that a sum may add up without spilling into its neighbour (by default FAN_OUT times the table's rows, as a join may
    repeat rows); the client refuses sums of more.  ``shared``: of what it has, nothing is written again."""
    ship(spark)
    cluster_by = cluster_by or {"li": "l_shipdate", "ord": "o_orderdate"}

    def one(name: str) -> ClientDb:
        db = ClientDb(PublicDb(path, {}, {}, 0), {})
        mine = sorted(i for i in items.values() if i.table == name)
        if shared:
            exprs, rows, made = shared.rows(spark, sf_dir, name, mine, cluster_by.get(name))
        else:
            exprs, made = sorted({i.expr for i in mine}), {}
            rows = _fixed(plain(spark, sf_dir, name), exprs, f"{path}-client/{name}", _order(mine, cluster_by.get(name)))
        kept = tuple(i for i in mine if i.scheme != "hom")
        if kept not in made:
            made[kept] = f"{path}/{name}", _store(rows, exprs, mine, keys, f"{path}/{name}")
        place, db.public.tables[name] = made[kept]
        if shared:
            db.public.places[name] = [place]
        _pack_groups(db, name, rows, exprs, [i for i in mine if i.scheme == "hom"], keys, path, together, max_rows, row_packing, made)
        return db

    db = ClientDb(PublicDb(path, {}, {}, keys.hom().public.n2), dict(items))
    for part in at_once(one, sorted({i.table for i in items.values()})):
        db.layouts |= part.layouts
        db.public.tables |= part.public.tables
        db.public.groups |= part.public.groups
        db.public.places |= part.public.places
    return db
