"""Logical tables: fixed-point views over the plaintext tables, and what the client knows of each column.

The same SQL defines a view for Spark and for the oracle.  Money is in cents, rates in hundredths, dates are dates; ``ps`` plays the
part of the supply table, derived from lineitem.
"""

from __future__ import annotations

from dataclasses import dataclass

CENTS, WHOLE = "CAST(ROUND({} * 100) AS BIGINT)", "CAST({} AS BIGINT)"


@dataclass(frozen=True)
class Column:
    name: str
    kind: str  # int, date, str
    sql: str
    lo: int = 0
    hi: int = (1 << 40) - 1
    family: str | None = None  # columns of a family share keys and can be joined
    oracle: str | None = None  # the same in the other engine's SQL, where it differs


@dataclass(frozen=True)
class Table:
    name: str
    source: str
    columns: tuple[Column, ...]
    group_by: str = ""

    @property
    def sql(self) -> str:
        return f"SELECT {', '.join(f'{c.sql} AS {c.name}' for c in self.columns)} FROM {self.source}{self.group_by}"

    @property
    def oracle_sql(self) -> str:
        return f"SELECT {', '.join(f'{c.oracle or c.sql} AS {c.name}' for c in self.columns)} FROM {self.source}{self.group_by}"

    def column(self, name: str) -> Column:
        return next(c for c in self.columns if c.name == name)


def _key(name: str, family: str, source: str | None = None) -> Column:
    return Column(name, "int", WHOLE.format(source or name), family=family)


def _int(name: str, lo: int, hi: int, form: str = WHOLE, source: str | None = None, family: str | None = None) -> Column:
    return Column(name, "int", form.format(source or name), lo, hi, family)


def _str(name: str, source: str | None = None, family: str | None = None) -> Column:
    return Column(name, "str", source or name, family=family)


def _date(name: str) -> Column:
    return Column(name, "date", f"CAST({name} AS DATE)", 0, (1 << 16) - 1, "date")


DIMENSIONS = 64
MONEY = (-(1 << 24), (1 << 30) - 1)
TABLES = {
    t.name: t
    for t in (
        Table("reg", "region", (_key("r_regionkey", "region"), _str("r_name"))),
        Table("nat", "nation", (_key("n_nationkey", "nation"), _str("n_name"), _key("n_regionkey", "region"))),
        Table("cust", "customer", (_key("c_custkey", "cust"), _str("c_name"), _key("c_nationkey", "nation"), _int("c_acctbal", *MONEY, CENTS), _str("c_mktsegment"))),
        Table("supp", "supplier", (_key("s_suppkey", "supp"), _str("s_name"), _key("s_nationkey", "nation"), _int("s_acctbal", *MONEY, CENTS))),
        Table("prt", "part", (_key("p_partkey", "part"), _str("p_name"), _str("p_brand"), _str("p_type"), _int("p_size", 0, 127), _int("p_retailprice", *MONEY, CENTS))),
        Table("ps", "lineitem", (_key("ps_partkey", "part", "l_partkey"), _key("ps_suppkey", "supp", "l_suppkey"), _int("ps_availqty", 0, (1 << 24) - 1, "CAST(SUM(CAST({} AS BIGINT)) AS BIGINT)", "l_quantity"), _int("ps_supplycost", *MONEY, "MIN(CAST(ROUND({} * 100) AS BIGINT))", "l_extendedprice")), " GROUP BY l_partkey, l_suppkey"),
        Table("ord", "orders", (_key("o_orderkey", "order"), _key("o_custkey", "cust"), _str("o_orderstatus"), _int("o_totalprice", *MONEY, CENTS), _date("o_orderdate"), _str("o_orderpriority"))),
        Table("li", "lineitem", (_key("l_orderkey", "order"), _key("l_partkey", "part"), _key("l_suppkey", "supp"), _int("l_linenumber", 0, 255), _int("l_quantity", 0, 255), _int("l_extendedprice", *MONEY, CENTS), _int("l_discount", 0, 127, CENTS), _int("l_tax", 0, 127, CENTS), _str("l_returnflag"), _str("l_linestatus"), _date("l_shipdate"))),
        Table("ev", "events", (_key("e_id", "event", "event_id"), _key("e_user", "user", "user_id"), _str("e_type", "event_type"), _int("e_hour", 0, 31, "CAST(EXTRACT(HOUR FROM {}) AS BIGINT)", "ts"), _int("e_value", *MONEY, CENTS, "value"))),
        Table("docs", "documents", (_key("d_id", "doc", "doc_id"), _str("d_text", "text"), _str("d_lang", "lang"), _str("d_source", "source"), _int("d_chars", 0, (1 << 31) - 1, source="n_chars"))),
        Table("pag", "pages", (_key("pg_id", "page", "page_id"), _str("pg_url", "url"), _str("pg_html", "html"))),
        Table("lab", "labels", (_key("lb_id", "doc", "doc_id"), _int("lb_quality", 0, 3, source="quality"), _int("lb_toxic", 0, 3, source="toxic"))),
        Table("emb", "embeddings", (_key("v_id", "vector", "vec_id"), _int("v_label", -1, 255, source="label"), *[Column(f"v_{k:02d}", "int", f"CAST(ROUND(get(embedding, {k}) * CAST(1000 AS FLOAT)) AS BIGINT)", -(1 << 14), (1 << 14) - 1, oracle=f"CAST(ROUND(embedding[{k + 1}] * 1000) AS BIGINT)") for k in range(DIMENSIONS)])),
        Table("conv", "conversations", (_key("cv_id", "conv", "conv_id"), _int("cv_turn", 0, (1 << 16) - 1, source="turn"), _str("cv_role", "role"))),
    )
}
#: Texts too long for a deterministic copy: stored randomised, found by search tokens.
TEXTS = {"d_text", "pg_html", "pg_url"}
OWNER = {c.name: t for t in TABLES.values() for c in t.columns}


def with_views(sql: str) -> str:
    """The query with the logical tables in front, for an engine that has the plain ones."""
    views = ", ".join(f"{t.name} AS ({t.oracle_sql})" for t in TABLES.values())
    body = sql.strip()
    if body[:5].upper() == "WITH ":
        return f"WITH {views}, {body[5:]}"
    return f"WITH {views} {body}"
