"""Server zone: runs the server part of a split plan over ciphertexts.  Knows no keys; constants arrive encrypted."""

from __future__ import annotations

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.search import search_match
from . import hom_sum

_HOW = {"semi": "left_semi", "anti": "left_anti"}


def _joins(n) -> bool:
    return n.op in ("join", "semi_values") or any(map(_joins, n.children))


def _named(x) -> set[str]:
    """Columns that tests and operands read, and the row ids beside them."""
    if isinstance(x, tuple) and x and x[0] == "phys":
        name = f"t{x[1]}_{x[2].name}"
        return {name, f"{name}_salt", f"t{x[1]}_rid"}
    if isinstance(x, tuple) and x and x[0] == "agg":
        return {x[1]}
    return set().union(*map(_named, x)) if isinstance(x, (tuple, list)) else set()


class ServerStage:
    """``public``: path, tables, groups and n2.  ``layouts``: hom item key -> (group, rows per ciphertext)."""

    def __init__(self, spark: SparkSession, public, layouts: dict[tuple, tuple[str, int]]):
        self.spark, self.public, self.layouts = spark, public, layouts
        self.kept: list[DataFrame] = []  # joined rows that counts and products both read, until the result is written

    def operand(self, s: tuple) -> Column:
        kind = s[0]
        if kind == "phys":
            return F.col(f"t{s[1]}_{s[2].name}")
        if kind == "agg":
            return F.col(s[1])
        if kind in ("value", "number"):
            return F.lit(s[1])
        raise ValueError(f"operand {kind}: constants have to be encrypted by the client")

    def test(self, s: tuple) -> Column:
        kind = s[0]
        if kind == "true" or kind == "false":
            return F.lit(kind == "true")
        if kind == "and":
            return self.test(s[1]) & self.test(s[2])
        if kind == "or":
            return self.test(s[1]) | self.test(s[2])
        if kind == "not":
            return ~self.test(s[1])
        if kind == "zero":
            return self.test(s[1])
        if kind == "isnull":
            return self.operand(s[1]).isNull()
        if kind == "isnotnull":
            return self.operand(s[1]).isNotNull()
        if kind == "eq":
            return self.operand(s[1]) == self.operand(s[2])
        if kind == "in":
            return self.operand(s[1]).isin([v[1] for v in s[2]]) if s[2] else F.lit(False)
        if kind == "search":
            c = self.operand(s[1])
            salt = F.col(f"t{s[1][1]}_{s[1][2].name}_salt")
            out = F.lit(True)
            for door in s[2]:
                out = out & search_match(c, salt, door)
            return out
        a, b = self.operand(s[2]), self.operand(s[3])
        return {"equalto": a == b, "equalnullsafe": a.eqNullSafe(b), "lessthan": a < b, "lessthanorequal": a <= b}[s[1]]

    def all(self, tests: list) -> Column:
        out = F.lit(True)
        for t in tests:
            out = out & self.test(t)
        return out

    def run(self, n) -> DataFrame:
        if n.op == "scan":
            inst, name = n.val
            df = self.public.read(self.spark, name)
            return df.select(*[F.col(c).alias(f"t{inst}_{c}") for c in self.public.tables[name]])
        if n.op == "filter":
            return self.run(n.children[0]).where(self.all(n.cond))
        if n.op == "semi_values":
            return self.run(n.children[0]).join(self.spark.read.parquet(n.val).withColumnRenamed("value", "up_value"), self.operand(n.cond[0]) == F.col("up_value"), "left_semi")
        if n.op == "join":
            return self.run(n.children[0]).join(self.run(n.children[1]), self.all(n.cond), _HOW.get(n.val, n.val))
        if n.op == "top":
            df = self.run(n.children[0])
            order = [getattr(self.operand(x), f"{'asc' if up else 'desc'}_nulls_{'first' if nulls else 'last'}")() for x, up, nulls in n.cond[0]]
            return df.orderBy(*order).limit(n.val)
        return self.aggregate(n)

    def aggregate(self, n) -> DataFrame:
        """Groups with plain counts, ciphertext minima and maxima, lists of members, and homomorphic products."""
        df = self.run(n.children[0])
        if _joins(n.children[0]) and any(isinstance(a["arg"], tuple) and a["arg"][2].scheme == "hom" for a in n.aggs):
            used = _named([[s for _, s in n.keys], [[a.get(k) for k in ("arg", "cond", "seen")] for a in n.aggs]])
            df = df.select(*[c for c in df.columns if c in used]).persist(StorageLevel.DISK_ONLY)
            df.count()
            self.kept.append(df)
        keys = [self.operand(s).alias(k) for k, s in n.keys] or [F.lit(0).alias("k_")]
        names = [k for k, _ in n.keys] or ["k_"]
        aggs: list[Column] = []
        products: dict[tuple, list[str]] = {}
        for a in n.aggs:
            cond = self.test(a["cond"]) if a["cond"] else None
            x = self.operand(a["arg"]) if isinstance(a["arg"], tuple) and a["arg"][2].scheme != "hom" else None
            when = lambda c, cond=cond: c if cond is None else F.when(cond, c)
            if a["fn"] == "count":
                aggs.append(F.count(when(F.lit(1) if x is None else x)).alias(a["name"]))
            elif a["fn"] == "count_distinct":
                aggs.append(F.count_distinct(when(x)).alias(a["name"]))
            elif a["fn"] == "count_if":
                some = F.count(when(F.lit(1))) * a["arg"]
                aggs.append((some if a["cond"][0] == "zero" else F.nullif(some, F.lit(0))).alias(a["name"]))
            elif a["fn"] in ("min", "max"):
                aggs.append(getattr(F, a["fn"])(x).alias(a["name"]))
            else:
                present = when(self.operand(a["seen"]))
                aggs += [F.count(present).alias(f"{a['name']}_n"), F.count(F.lit(1)).alias(f"{a['name']}_r")]
                if a["how"] == "list":
                    aggs.append(F.collect_list(when(x)).alias(f"{a['name']}_l"))
                else:
                    group, r = self.layouts[a["arg"][2].key]
                    mask = a["mask"] and r <= hom_sum.MASK_ROWS
                    products.setdefault((group, a["arg"][1], r, mask, str(a["cond"])), []).append((a["name"], a["cond"]))
        out = df.groupBy(*keys).agg(*(aggs or [F.lit(1).alias("one")])) if n.keys else df.agg(*(aggs or [F.lit(1).alias("one")])).withColumn("k_", F.lit(0))
        for (group, inst, r, mask, _), users in products.items():
            cond = users[0][1]
            rows = df.where(self.test(cond)) if cond else df
            cts = self.public.read(self.spark, group)
            rows = rows.select(*keys, F.col(f"t{inst}_rid").alias("rid"))
            sums = hom_sum.products(rows, names, cts, r, self.public.n2, mask)
            cond = None
            for k in names:
                c = out[k].eqNullSafe(sums[k])
                cond = c if cond is None else cond & c
            out = out.join(sums, cond, "left").select(out["*"], *[sums["products"].alias(f"{u}_p") for u, _ in users])
        return out
