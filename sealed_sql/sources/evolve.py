"""Client zone: stored databases that change: appended batches, re-designs, and the catalog that names what is valid.

Both write new folders only and return a database that names them; until its catalog is committed, readers see the old one, so a job that
dies leaves folders that nothing names and can be run again.
"""

from __future__ import annotations

import json
import re
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..cluster import ship
from ..functions import codec
from ..functions.keys import KeyRing
from ..functions.rnd import block_decrypt, rnd_decrypt
from ..plans.items import Item
from .load import BATCH, ClientDb, PublicDb, _columns, _fixed, _pack, _pack_groups, _store
from .schema import TABLES

_ARROW = {"long": pa.int64(), "date": pa.date32(), "string": pa.string(), "boolean": pa.bool_()}


def _copy(db: ClientDb) -> ClientDb:
    p = db.public
    return ClientDb(PublicDb(p.path, dict(p.tables), dict(p.groups), p.n2, dict(p.schemas), {n: p.folders(n) for n in (*p.tables, *p.groups)}), dict(db.items), dict(db.layouts))


def append(spark: SparkSession, db: ClientDb, name: str, rows: DataFrame, keys: KeyRing) -> ClientDb:
    """The database with ``rows`` (logical columns of the table ``name``) added, packed blocks of its sums included.

    Nothing that is stored is read or rewritten.  A table that outgrows the padding of its sums stays right: the client refuses sums of
    more rows than the layout holds.  Batches of one table are appended one after another (the number of folders numbers them)."""
    ship(spark)
    out = _copy(db)
    mine = sorted(i for i in db.items.values() if i.table == name)
    exprs = sorted({i.expr for i in mine})
    at = {e: k for k, e in enumerate(exprs)}
    batch = len(out.public.places[name])
    to = f"{db.public.path}/batch-{batch}-{uuid.uuid4().hex}"
    rows = _fixed(rows, exprs, f"{db.public.path}-client/{to.rsplit('/', 1)[1]}/{name}", batch=batch)
    if _store(rows, exprs, mine, keys, f"{to}/{name}") != db.public.tables[name]:
        raise ValueError("the stored columns have another order: migrate the table first")
    out.public.places[name] = [*out.public.places[name], f"{to}/{name}"]
    for group, (table, _) in db.public.groups.items():
        if table == name:
            members = sorted((place, key, layout) for key, (g, layout, place) in db.layouts.items() if g == group)
            if [m[0] for m in members] != list(range(len(members))):
                raise ValueError("a packing group has lost members: migrate the table first")
            _pack(rows, at, [db.items[key] for _, key, _ in members], members[0][2], keys).write.parquet(f"{to}/{group}")
            out.public.places[group] = [*out.public.places[group], f"{to}/{group}"]
    return out


def _opened(df: DataFrame, sources: dict[str, Item], keys: KeyRing, passed: list[str]) -> DataFrame:
    """Stored columns ``passed`` as they are, and the plain values of the base columns in ``sources``."""
    names, kinds = list(sources), [_ARROW[codec.plain_type(i)] for i in sources.values()]
    cols = []
    for c, i in sources.items():
        x = F.col(i.name)
        cols.append((rnd_decrypt(x, keys.derive(i.family, "rnd")) if i.scheme == "rnd" else block_decrypt(x, keys.derive(i.family, "block"), i.kind) if codec.is_native(i) else x).alias(c))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        dec = [None if codec.is_native(i) else codec.decode_all(i, keys, k, 1 << 14) for i, k in zip(sources.values(), kinds, strict=True)]
        for b in batches:
            new = [b.column(len(passed) + j) if f is None else f(b.column(len(passed) + j)) for j, f in enumerate(dec)]
            yield pa.RecordBatch.from_arrays([*b.columns[: len(passed)], *[c.cast(k) for c, k in zip(new, kinds, strict=True)]], names=[*passed, *names])

    head = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in passed)
    return df.select(*passed, *cols).mapInArrow(run, head + "".join(f", `{n}` {codec.plain_type(i)}" for n, i in sources.items()))


def migrate(spark: SparkSession, db: ClientDb, items: dict[tuple, Item], keys: KeyRing, together: dict[str, list[list[str]]] | None = None, row_packing: bool = True) -> ClientDb:
    """Re-design: the database with exactly ``items`` stored.

    Tables whose columns stay, and packing groups of which a member stays, are named and not touched.  Of a changed table, columns that stay
    pass as ciphertext; the client decrypts the base columns of new expressions alone and encrypts these.  Row ids stay, so packed blocks
    of old and new sums still match their rows.  A new item needs its base columns stored in some scheme that decrypts (the default design
    has them all); tables that were not stored cannot be made."""
    ship(spark)
    out = _copy(db)
    out.items = dict(items)
    out.layouts = {k: v for k, v in db.layouts.items() if k in items}
    used = {v[0] for v in out.layouts.values()}
    for group in set(db.public.groups) - used:
        del out.public.groups[group], out.public.places[group]
    to = f"{db.public.path}/design-{uuid.uuid4().hex}"
    for name in list(db.public.tables):
        old = {k: i for k, i in db.items.items() if i.table == name}
        new = {k: i for k, i in items.items() if i.table == name}
        if not new:
            del out.public.tables[name], out.public.places[name]
            continue
        added = sorted(i for k, i in new.items() if old.get(k) != i)
        if not added and set(old) == set(new):
            continue
        exprs = sorted({i.expr for i in added})
        words = set(re.findall(r"\w+", " ".join(exprs)))
        sources = {}
        for c in (c.name for c in TABLES[name].columns if c.name in words):
            sources[c] = next((old[name, c, s] for s in ("det", "rnd", "ope") if (name, c, s) in old), None)
            if sources[c] is None:
                raise ValueError(f"{name}.{c} is not stored in a scheme that decrypts")
        kept = [c for k, i in sorted(old.items()) if i.scheme != "hom" and new.get(k) == i for c in _columns(i)]
        stored = db.public.read(spark, name)
        rows = _opened(stored, sources, keys, ["rid", *kept]).select("rid", *kept, *[F.expr(e).alias(f"e{k}") for k, e in enumerate(exprs)])
        if any(i.scheme != "hom" for i in added) or {k for k in old if k[2] != "hom"} != {k for k in new if k[2] != "hom"}:
            out.public.tables[name] = _store(rows, exprs, [i for i in added if i.scheme != "hom"], keys, f"{to}/{name}", tuple(kept))
            out.public.places[name] = [f"{to}/{name}"]
            out.public.schemas.pop(name, None)
        _pack_groups(out, name, rows, exprs, [i for i in added if i.scheme == "hom"], keys, to, together, None, row_packing)
    if missing := {i.table for i in items.values()} - set(out.public.tables):
        raise ValueError(f"tables never stored: {sorted(missing)}")
    return out


def commit(spark: SparkSession, public: PublicDb) -> int:
    """Publish what is valid as the next version of the catalog; a writer that lost the race gets an error and changes nothing."""
    fs, at = _fs(spark, public.path)
    version = max(_versions(fs, at), default=0) + 1
    jvm = spark.sparkContext._jvm
    body = json.dumps({"path": public.path, "tables": public.tables, "groups": public.groups, "n2": hex(public.n2), "places": public.places})
    staged = jvm.org.apache.hadoop.fs.Path(at, f"_{uuid.uuid4().hex}")
    stream = fs.create(staged, False)
    stream.write(bytearray(body.encode()))
    stream.close()
    target = jvm.org.apache.hadoop.fs.Path(at, f"v{version:08d}.json")
    if fs.exists(target) or not fs.rename(staged, target):
        fs.delete(staged, False)
        raise FileExistsError(f"version {version} was committed by another writer")
    return version


def open_public(spark: SparkSession, path: str, version: int | None = None) -> PublicDb:
    """The server's view as of a version (the last by default)."""
    fs, at = _fs(spark, path)
    version = version or max(_versions(fs, at))
    body = json.loads("\n".join(r["value"] for r in spark.read.text(f"{at.toString()}/v{version:08d}.json").collect()))
    return PublicDb(body["path"], body["tables"], {k: tuple(v) for k, v in body["groups"].items()}, int(body["n2"], 16), {}, body["places"])


def _fs(spark: SparkSession, path: str):
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path, "_catalog")
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), at


def _versions(fs, at) -> list[int]:
    return [int(m[1]) for s in (fs.listStatus(at) if fs.exists(at) else ()) if (m := re.fullmatch(r"v(\d+)\.json", s.getPath().getName()))]


__all__ = ["BATCH", "append", "commit", "migrate", "open_public"]
