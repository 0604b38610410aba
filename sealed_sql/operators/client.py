"""Client zone: binds constants, fetches and decrypts server results, and runs the local rest of a split plan."""

from __future__ import annotations

import time
import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..cluster import ship
from ..functions import codec
from ..functions.keys import KeyRing
from ..functions.rnd import block_decrypt, block_encrypt, rnd_decrypt
from ..functions.search import trapdoor
from ..plans.ir import E, all_of, render
from ..plans.split import Client, Server
from .server import ServerStage

_ARROW = {"long": pa.int64(), "date": pa.date32(), "string": pa.string(), "boolean": pa.bool_(), "double": pa.float64()}
_HOW = {"semi": "left_semi", "anti": "left_anti"}


def _name(e: E) -> str:
    if e.op == "col":
        return f"a{e.val}"
    if e.op == "base":
        return f"b{e.val[0]}_{e.val[2]}"
    return f"g_{e.val[0]}"


def _as_stored(n: Server) -> bool:
    """Whether a server result is a stored table, but for rows with nulls."""
    return n.op == "scan" or (n.op == "filter" and all(s[0] in ("isnull", "isnotnull", "true") for s in n.cond) and _as_stored(n.children[0]))


def _alike(n: Client) -> tuple:
    """Equal for fetches that read the same: they may differ in the numbers of table instances and of result columns."""
    server, leaves, pending = n.val
    seen: dict = {}

    def plain(x):
        if isinstance(x, Server):
            return ("server", x.op, (instance(x.val[0]), x.val[1]) if x.op == "scan" else plain(x.val), *map(plain, (x.children, x.cond, x.keys, x.aggs)))
        if isinstance(x, E):
            return ("expr", x.op, (instance(x.val[0]), *x.val[1:]) if x.op == "base" else plain(x.val), plain(x.args), x.dtype)
        if isinstance(x, tuple) and len(x) > 1 and x[0] == "phys":
            return ("phys", instance(x[1]), *map(plain, x[2:]))
        if isinstance(x, dict):
            return ("dict", *[(plain(k), plain(v)) for k, v in x.items()])
        if isinstance(x, (list, tuple)):
            return (type(x).__name__, *map(plain, x))
        if isinstance(x, Client):
            return "client", id(x)
        return type(x).__name__, x

    def instance(k) -> int:
        return seen.setdefault(k, len(seen))

    return plain(server), plain(leaves), plain(pending), tuple(plain(e) for _, e in n.exprs) or id(n)


def _opened(private, b: pa.RecordBatch, specs: list[tuple]) -> dict[bytes, int]:
    """The products of a batch by their ciphertexts, each decrypted once; only those that a result reads."""
    found: dict[int, dict[bytes, None]] = {}
    at = 0
    for _, cs, scheme, _, extra in specs:
        if scheme not in ("plain", "rnd", "list") and extra:
            layout, products, counts = extra[1][1], b.column(at), b.column(at + 1)
            rows = pc.max(b.column(at + 2)).as_py() or 0
            bits = layout.bits if rows <= layout.max_rows else private.public.n.bit_length()
            read = products.filter(pc.greater(counts, 0))
            found.setdefault(bits, {}).update(dict.fromkeys(read.flatten().field("ct").to_pylist()))
        at += len(cs)
    return {c: m for bits, cts in found.items() for c, m in zip(cts, private.decrypt_all(list(cts), bits), strict=True)}


class Runner:
    """Runs a client plan.  ``exchange``: folder through which server results reach the client, but for tables as they are stored, which it reads in place."""

    def __init__(self, spark: SparkSession, db, keys: KeyRing, exchange: str, cache: int = 1 << 14):
        self.spark, self.db, self.keys, self.exchange, self.cache = spark, db, keys, exchange, cache
        self.server = ServerStage(spark, db.public, {k: (g, lay.rows_per_ct) for k, (g, lay, _) in db.layouts.items()})
        self.counters = {"stages": 0}
        self.fetched: dict[tuple, tuple[Client, DataFrame]] = {}  # a fetch that several operators use crosses the exchange once
        self.held: list[DataFrame] = []  # decrypted sums that several operators read
        self.uploads: dict[tuple, tuple[Client, str]] = {}
        self.server_frames: list[DataFrame] = []

    # -- binding --------------------------------------------------------------------------------------------------------------

    def bind(self, s):
        """Encrypt the constants of a server condition."""
        if not isinstance(s, tuple) or not s:
            return s
        if s[0] == "cmp":
            _, op, a, b = s
            if a[0] == "const":
                return "cmp", op, ("value", codec.constant(a[1], a[2], self.keys)), b
            if b[0] == "const":
                return "cmp", op, a, ("value", codec.constant(b[1], b[2], self.keys))
            return s
        if s[0] == "eq":
            return "eq", s[1], ("value", codec.constant(s[2][1], s[2][2], self.keys))
        if s[0] == "in":
            return "in", s[1], [("value", codec.constant(c[1], c[2], self.keys)) for c in s[2]]
        if s[0] == "search":
            item = s[1][2]
            return "search", s[1], [trapdoor(p, self.keys.derive(item.family, "search")) for p in s[2]], s[3]
        if s[0] in ("and", "or", "not", "zero"):
            return (s[0], *[self.bind(x) for x in s[1:]])
        return s

    def bind_plan(self, n: Server) -> Server:
        kids = tuple(self.bind_plan(c) for c in n.children)
        if n.op == "semi_values":
            cli, col = n.val
            x = n.cond[0]
            if (id(cli), col, x[2].key) not in self.uploads:
                self.uploads[id(cli), col, x[2].key] = cli, self.upload(self.run(cli).select(f"a{col}"), x[2])
            return Server("semi_values", kids, self.uploads[id(cli), col, x[2].key][1], [x])
        aggs = []
        for a in n.aggs:
            a = dict(a, cond=self.bind(a["cond"]) if a["cond"] else None)
            if "expr" in a:
                base = next(x for x in a["expr"].walk() if x.op == "base")
                item = a["arg"][2] if a["how"] == "list" else next(i for s in ("det", "ope", "rnd") if (i := self.db.items.get((base.val[1], base.val[2], s))))
                a["seen"] = ("phys", a["arg"][1], item)
            aggs.append(a)
        cond = n.cond if n.op == "top" else [self.bind(c) for c in n.cond]
        return Server(n.op, kids, n.val, cond, n.keys, aggs)

    def upload(self, values: DataFrame, item) -> str:
        """Encrypt the distinct values of a column into the exchange, for a semi-join at the server; returns the folder."""
        ship(self.spark)
        keys, path = self.keys, f"{self.exchange}/{uuid.uuid4().hex}"
        kind = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary()}[codec.sql_type(item)]
        inside = values.where(F.col(values.columns[0]).between(item.lo, item.hi)) if item.kind == "int" else values.where(F.col(values.columns[0]).isNotNull())

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            enc = codec.encode_all(item, keys, kind)
            for b in codec.joined(batches):
                yield pa.RecordBatch.from_arrays([enc(b.column(0))], names=["value"])

        inside = inside.distinct()
        sealed = inside.select(block_encrypt(F.col(values.columns[0]), keys.derive(item.family, "block"), item.kind).alias("value")) if codec.is_native(item) else inside.mapInArrow(run, f"value {codec.sql_type(item)}")
        sealed.write.parquet(path)
        self.counters["uploads"] = self.counters.get("uploads", 0) + 1
        return path

    # -- operators ------------------------------------------------------------------------------------------------------------

    def run(self, n: Client) -> DataFrame:
        return getattr(self, f"do_{n.op}")(n)

    def do_fetch(self, n: Client) -> DataFrame:
        key = _alike(n)
        if key not in self.fetched:
            self.fetched[key] = n, self.fetch(n)
            return self.fetched[key][1]
        first, df = self.fetched[key]
        if any(src[3] == "hom" for src in n.val[1].values() if src[0] != "phys") and not df.is_cached:
            self.held.append(df.persist(StorageLevel.DISK_ONLY))
        return df if first is n else df.select(*[F.col(f"a{a}").alias(f"a{b}") for (a, _), (b, _) in zip(first.exprs, n.exprs, strict=True)])

    def close(self) -> None:
        """Let go of what is held for a result; a result that is read later is made again."""
        while self.held:
            self.held.pop().unpersist()

    def fetch(self, n: Client) -> DataFrame:
        server, leaves, pending = n.val
        ship(self.spark)
        bound = self.bind_plan(server)
        began = time.perf_counter()
        df = self.server.run(bound)
        took = time.perf_counter() - began
        agg = {}
        s = server
        while s.op in ("filter", "semi_values", "top"):
            s = s.children[0]
        if s.op == "agg":
            agg = {a["name"]: a for a in s.aggs}
        cols, specs = [], []
        for k, (leaf, src) in enumerate(leaves.items()):
            item, scheme, name = src[2], src[3], _name(leaf)
            if src[0] == "phys":
                c = F.col(f"t{src[1]}_{item.name}")
                cols.append(c.alias(f"v{k}"))
                specs.append((name, [f"v{k}"], scheme, item, None))
            elif scheme == "hom":
                a = agg[src[1]]
                tail = ("l",) if a["how"] == "list" else ("p",)
                cols += [F.col(f"{src[1]}_{t}").alias(f"v{k}_{t}") for t in (*tail, "n", "r")]
                extra = None if a["how"] == "list" else self.db.layouts[item.key]
                specs.append((name, [f"v{k}_{t}" for t in (*tail, "n", "r")], a["how"], item, (a["fn"], extra, bool(a["cond"] and a["cond"][0] == "zero"), a["mask"])))
            else:
                cols.append(F.col(src[1]).alias(f"v{k}"))
                specs.append((name, [f"v{k}"], scheme, item, None))
        if not cols:
            cols, specs = [F.lit(1).alias("v0")], [("one", ["v0"], "plain", None, None)]
        sent = df.select(*cols)
        self.server_frames.append(sent)
        self.counters["stages"] += 1
        if not _as_stored(bound):  # what is stored as it is needs no second copy: the client reads the server's files
            path = f"{self.exchange}/{uuid.uuid4().hex}"
            began = time.perf_counter()
            sent.write.option("compression", "zstd").parquet(path)
            took += time.perf_counter() - began
            sent = self.spark.read.schema(sent.schema).parquet(path)
        self.counters["server_s"] = self.counters.get("server_s", 0.0) + took
        while self.server.kept:
            self.server.kept.pop().unpersist()
        got = self.decrypt(sent, specs)
        if pending:
            got = got.where(render(all_of(pending), _name))
        return got.select(*[F.expr(render(e, _name)).alias(f"a{i}") for i, e in n.exprs]) if n.exprs else got

    def decrypt(self, df: DataFrame, specs: list[tuple]) -> DataFrame:
        """Decrypt the columns of a server result; values of randomised columns by built-in functions, the rest in Arrow batches."""
        keys, size = self.keys, self.cache
        for name, (v, *_), scheme, item, _ in specs:
            if scheme == "rnd":
                df = df.withColumn(v, rnd_decrypt(F.col(v), keys.derive(item.family, "rnd")))
            elif scheme == "det" and item.form == "block":
                df = df.withColumn(v, block_decrypt(F.col(v), keys.derive(item.family, "block"), item.kind))
        specs = [(*s[:2], "plain" if s[2] == "det" and s[3].form == "block" else s[2], *s[3:]) for s in specs]
        types = []
        for _, (v, *_), scheme, item, extra in specs:
            if scheme in ("plain", "rnd"):
                types.append(df.schema[v].dataType.simpleString().replace("bigint", "long"))
            elif extra:
                types.append("double" if extra[0] == "avg" else "long")
            else:
                types.append(codec.plain_type(item))
        order = [c for _, cs, *_ in specs for c in cs]
        if all(s[2] in ("plain", "rnd") for s in specs):
            return df.select(*[F.col(s[1][0]).alias(s[0]) for s in specs])
        kinds = [_ARROW.get(t) or (pa.int32() if t == "int" else pa.string()) for t in types]

        def total(opened, values, n, rows, how, fn, extra, zero, mask, low) -> int | float | None:
            if not n:
                return (0 if zero and rows else None) if fn == "sum" else None
            if how == "list":
                s = values
            else:
                layout, place = extra[1], extra[2]
                if n > layout.max_rows:
                    raise OverflowError(f"a sum of {n} rows in a layout for {layout.max_rows}: sum by lists or at the client")
                s = 0
                for p in values or ():
                    sel = p["sel"]
                    slots = [i for i in range(layout.rows_per_ct) if sel >> i & 1] if mask else [sel]
                    s += layout.unpack(opened[p["ct"]], slots)[place]
                s += layout.lows[place] * n
            return s / n if fn == "avg" else s

        from .hom_sum import MASK_ROWS

        private = keys.hom()
        if any(s[2] not in ("plain", "list") and s[4] for s in specs):  # a decrypted product costs more than to move it
            df = df.repartition(self.spark.sparkContext.defaultParallelism)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            dec = [codec.list_sums(s[3], keys, size) if s[2] == "list" else codec.decode_all(s[3], keys, kind, size) if s[2] in ("det", "ope") else None for s, kind in zip(specs, kinds, strict=True)]
            for b in codec.joined(batches):
                at, out, opened = 0, [], _opened(private, b, specs)
                for (_, cs, scheme, _item, extra), f, kind in zip(specs, dec, kinds, strict=True):
                    col = b.column(at)
                    if scheme in ("plain", "rnd"):
                        out.append(col.cast(kind) if col.type != kind else col)
                    elif extra:
                        fn, layout, zero, mask = extra
                        masked = bool(layout and mask and layout[1].rows_per_ct <= MASK_ROWS)
                        vs = [total(opened, v, n, r, scheme, fn, layout, zero, masked, 0) for v, n, r in zip(f(col) if scheme == "list" else col.to_pylist(), b.column(at + 1).to_pylist(), b.column(at + 2).to_pylist(), strict=True)]
                        out.append(pa.array(vs, kind))
                    else:
                        out.append(f(col))
                    at += len(cs)
                yield pa.RecordBatch.from_arrays(out, names=[s[0] for s in specs])

        return df.select(*order).mapInArrow(run, ", ".join(f"`{s[0]}` {t}" for s, t in zip(specs, types, strict=True)))

    def do_project(self, n: Client) -> DataFrame:
        return self.run(n.children[0]).select(*[F.expr(render(e, _name)).alias(f"a{i}") for i, e in n.exprs])

    def do_filter(self, n: Client) -> DataFrame:
        return self.run(n.children[0]).where(render(n.exprs[0], _name))

    def do_join(self, n: Client) -> DataFrame:
        a, b = self.run(n.children[0]), self.run(n.children[1])
        return a.join(b, F.expr(render(n.exprs[0], _name)), _HOW.get(n.val, n.val)) if n.exprs else a.crossJoin(b)

    def do_aggregate(self, n: Client) -> DataFrame:
        df = self.run(n.children[0])
        leaf: dict[E, E] = {k: E("aggout", (), (f"k{i}",), k.dtype) for i, k in enumerate(n.keys)}
        found = []
        for _, e in n.exprs:
            for x in e.walk():
                if x.op == "agg" and x not in leaf:
                    leaf[x] = E("aggout", (), (f"x{len(found)}",), x.dtype)
                    found.append(x)
        keys = [F.expr(render(k, _name)).alias(_name(leaf[k])) for k in n.keys]
        aggs = [F.expr(render(x, _name)).alias(_name(leaf[x])) for x in found]
        df = df.groupBy(*keys).agg(*aggs) if aggs else df.select(*keys).distinct() if keys else df.limit(1)
        return df.select(*[F.expr(render(e.replace(lambda x: leaf.get(x)), _name)).alias(f"a{i}") for i, e in n.exprs])

    def do_sort(self, n: Client) -> DataFrame:
        order = [getattr(F.expr(render(e, _name)), f"{'asc' if up else 'desc'}_nulls_{'first' if nulls else 'last'}")() for e, up, nulls in n.exprs]
        return self.run(n.children[0]).orderBy(*order)

    def do_offset(self, n: Client) -> DataFrame:
        return self.run(n.children[0]).offset(n.val)

    def do_window(self, n: Client) -> DataFrame:
        return self.run(n.children[0]).select("*", *[F.expr(render(e, _name)).alias(f"a{i}") for i, e in n.exprs])

    def do_expand(self, n: Client) -> DataFrame:
        """Every row once per grouping set."""
        sets = [", ".join(f"'a{i}', {render(e, _name)}" for (i, _, _), e in zip(n.out, es, strict=True)) for es in n.exprs]
        return self.run(n.children[0]).select(F.expr(f"inline(array({', '.join(f'named_struct({x})' for x in sets)}))"))

    def do_limit(self, n: Client) -> DataFrame:
        return self.run(n.children[0]).limit(n.val)

    def do_union(self, n: Client) -> DataFrame:
        out = None
        for kid, ids in zip(n.children, n.val, strict=True):
            df = self.run(kid).select(*[F.col(f"a{i}").alias(f"a{o}") for i, (o, _, _) in zip(ids, n.out, strict=True)])
            out = df if out is None else out.unionByName(df)
        return out
