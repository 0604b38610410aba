"""Benchmark decontamination with a distributed positional inverted index.

1. A test window is 10 consecutive words of an item, or a whole shorter item.  One pass over the corpus stores the postings of every
   word of a window: (document, position, term), in the order of the documents, so nothing is shuffled for them.
2. The lists' lengths, counted over that index, order the terms of each window from the rarest.
3. Lists are shifted by the term's offset in the window, so equal starts mean that the words stand in their places.  The LEAD rarest lists
   of each window are intersected first, in one aggregation by (document, window, start).
4. What is left asks the index for the other terms at their positions; a start with all of them is an exact phrase.
5. A proximity match has the two rarest words of a window, and in all NEAR of its distinct words in any order, less than a window's width
   from the rarest one; positions meet by cells of that width.

The driver gets row counts only; texts are never shuffled.  Defined cases: null texts have no words; items and documents without words match
nothing; items with null ids take part in hits but not in item lists; repeated rows get equal results; items that share a window all get it.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

WINDOW, LEAD, NEAR = 10, 2, 0.8
#: Rows up to which a table of the benchmark is broadcast (about 64 MB); beyond, the join is left to shuffle.
BROADCAST_ROWS = 1_000_000


class Index(NamedTuple):
    rows: DataFrame  #: key, rk, n_words, a row per document
    postings: DataFrame  #: key, rk, n_words, pos, term
    windows: DataFrame  #: id, phrase, items, lists: (n, term, off) from the rarest


def test_windows(items: DataFrame, item: str, text: str, width: int = WINDOW) -> DataFrame:
    """(phrase, items): the distinct windows of all items."""
    w = items.select(F.col(item).cast("string").alias("item"), common.words(F.col(text)).alias("w")).where("size(w) > 0")
    starts = F.sequence(F.lit(1), F.greatest(F.size("w") - (width - 1), F.lit(1)))
    w = w.select("item", F.explode(F.array_distinct(F.transform(starts, lambda i: F.slice("w", i, width)))).alias("phrase"))
    return w.groupBy("phrase").agg(F.collect_set("item").alias("items"))


def _numbered(df: DataFrame, column: str, name: str) -> DataFrame:
    return common.materialize(df.withColumn(column, F.monotonically_increasing_id()), name)


def _small(df: DataFrame) -> DataFrame:
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else df


def postings(docs: DataFrame, key: str, text: str, terms: DataFrame) -> DataFrame:
    """(key, rk, n_words, pos, term) of all words in terms (word, term); a row of position -1 and term -1 stands for the document itself."""
    rows = docs.select(F.col(key).alias("key"), common.row_key(text).alias("rk"), common.words(F.col(text)).alias("w"))
    rows = rows.select("key", "rk", F.size("w").cast("long").alias("n_words"), F.concat(F.array(F.lit("")), "w").alias("w"))  # no word is empty
    known = terms.unionByName(terms.sparkSession.range(1).select(F.lit("").alias("word"), F.lit(-1).cast("long").alias("term")))
    rows = rows.select("key", "rk", "n_words", F.posexplode("w").alias("pos", "word")).join(_small(known), "word")
    return rows.select("key", "rk", "n_words", (F.col("pos") - 1).alias("pos"), "term")


def build(docs: DataFrame, items: DataFrame, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", width: int = WINDOW) -> Index:
    windows = _numbered(test_windows(items, item, item_text, width), "id", "windows")
    terms = _numbered(windows.select(F.explode("phrase").alias("word")).distinct(), "term", "terms")
    index = common.materialize(postings(docs, key, text, terms), "postings")
    counts = index.groupBy("term").agg(F.count(F.lit(1)).alias("n"))
    places = windows.select("id", F.posexplode("phrase").alias("off", "word")).join(terms, "word").join(counts, "term", "left")
    lists = places.groupBy("id").agg(F.array_sort(F.collect_list(F.struct(F.coalesce("n", F.lit(0)).alias("n"), "term", "off"))).alias("lists"))
    windows = common.materialize(windows.join(lists, "id"), "lists")
    return Index(index.where("term = -1").select("key", "rk", "n_words"), index.where("term >= 0"), windows)


def _of_lists(windows: DataFrame, some: Column) -> DataFrame:
    return windows.select("id", F.size("phrase").alias("len"), F.posexplode(some).alias("rank", "l")).select("id", "len", "rank", "l.term", "l.off")


def _same_row(a: DataFrame, b: DataFrame) -> Column:
    return a["key"].eqNullSafe(b["key"]) & (a["rk"] == b["rk"])


def _of_rows(found: DataFrame, index: Index) -> DataFrame:
    """The postings of the rows that stand in found; written first, so that their size is known when the join is planned."""
    some = common.materialize(found.select("key", "rk").distinct(), "found")
    return index.postings.join(some, _same_row(index.postings, some), "left_semi")


def phrases(index: Index) -> DataFrame:
    """(key, rk, start, id, len): every exact occurrence of a window."""
    lead = _of_lists(index.windows, F.slice("lists", 1, LEAD))
    at = index.postings.join(_small(lead), "term").withColumn("start", F.col("pos") - F.col("off")).where("start >= 0 and start + len <= n_words")
    left = at.groupBy("key", "rk", "id", "start", "len").agg(F.expr("bit_or(shiftleft(1, rank))").alias("seen"))
    left = left.where(F.expr(f"seen = shiftleft(1, least(len, {LEAD})) - 1")).drop("seen")
    left = common.materialize(left, "starts")
    rest = _of_lists(index.windows, F.expr(f"slice(lists, {LEAD + 1}, greatest(size(lists) - {LEAD}, 0))")).drop("len", "rank")
    asked = left.where(F.col("len") > LEAD).join(_small(rest), "id").withColumn("pos", F.col("start") + F.col("off"))
    there = _of_rows(left, index).select("key", "rk", "pos", "term").distinct()
    found = asked.join(there, _same_row(asked, there) & (asked["pos"] == there["pos"]) & (asked["term"] == there["term"]))
    found = found.groupBy(asked["key"], asked["rk"], "id", "start", "len").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == F.col("len") - LEAD).drop("n")
    return found.unionByName(left.where(F.col("len") <= LEAD)).select("key", "rk", "start", "id", "len")


def proximity(index: Index, width: int = WINDOW) -> DataFrame:
    """(key, rk, pos, id, n_near): the rarest word of a window stands at pos, with n_near of its distinct words about it, the second rarest one too."""
    cell, round_about = F.floor(F.col("pos") / width), lambda c: F.explode(F.sequence(c - 1, c + 1))
    distinct = F.array_sort(F.array_distinct(F.transform("lists", lambda x: F.struct(x["n"].alias("n"), x["term"].alias("term"), F.lit(0).alias("off")))))
    words = index.windows.withColumn("lists", distinct)
    need = words.select("id", F.ceil(F.size("lists") * NEAR).alias("need"), F.least(F.size("lists"), F.lit(LEAD)).alias("two"))
    lead = _small(_of_lists(words, F.slice("lists", 1, LEAD)).select("id", "rank", "term"))
    at = index.postings.join(lead, "term").select("key", "rk", "id", "rank", "pos")
    one = at.where("rank = 0").distinct().withColumn("cell", cell).withColumnRenamed("pos", "mid").drop("rank")
    two = at.where("rank > 0").select("key", "rk", "id", "rank", "pos", round_about(cell).alias("cell"))
    meet = lambda a, b: _same_row(a, b) & (a["cell"] == b["cell"]) & (F.abs(a["mid"] - b["pos"]) < width)
    near = one.join(two, meet(one, two) & (one["id"] == two["id"])).select(one["*"], "rank").groupBy("key", "rk", "id", "mid", "cell").agg((F.count_distinct("rank") + 1).alias("k"))
    single = one.join(need.where("two = 1").select("id"), "id").withColumn("k", F.lit(1))
    near = near.unionByName(single.select(near.columns)).join(need, "id").where("k = two").drop("k", "two")
    near = common.materialize(near, "near")
    all_terms = _small(_of_lists(words, F.col("lists")).select("id", "term"))
    asked = near.join(all_terms, "id")
    there = _of_rows(near, index).select("key", "rk", "pos", "term", round_about(cell).alias("cell"))
    found = asked.join(there, meet(asked, there) & (asked["term"] == there["term"])).groupBy(asked["key"], asked["rk"], "mid", "id", "need").agg(F.count_distinct(asked["term"]).alias("n_near"))
    return found.where("n_near >= need").select("key", "rk", F.col("mid").alias("pos"), "id", "n_near")


def search(docs: DataFrame, items: DataFrame, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", width: int = WINDOW) -> tuple[DataFrame, DataFrame]:
    """(rows, matches): per document its key, row key and n_words; per match: key, rk, kind (phrase or proximity), at, phrase, items.

    ``at`` is the first word of a phrase, and for proximity the place of the rarest word; a place of a phrase is no proximity match of it too."""
    index = build(docs, items, key, text, item, item_text, width)
    exact = common.materialize(phrases(index), "phrases")
    first = index.windows.select("id", F.element_at("lists", 1)["off"].alias("off"))
    places = exact.join(first, "id").select(F.col("key").alias("k"), F.col("rk").alias("r"), F.col("id").alias("i"), (F.col("start") + F.col("off")).alias("p"))
    near = proximity(index, width)
    near = near.join(places, F.col("key").eqNullSafe(F.col("k")) & (F.col("rk") == F.col("r")) & (F.col("id") == F.col("i")) & (F.col("pos") == F.col("p")), "left_anti")
    both = exact.select("key", "rk", "id", F.col("start").alias("at"), F.lit("phrase").alias("kind")).unionByName(near.select("key", "rk", "id", F.col("pos").alias("at"), F.lit("proximity").alias("kind")))
    return index.rows, both.join(index.windows, "id").select("key", "rk", "kind", "at", "phrase", "items")


def report(docs: DataFrame, items: DataFrame, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", width: int = WINDOW) -> DataFrame:
    index = build(docs, items, key, text, item, item_text, width)
    rows, matches = index.rows, phrases(index).join(_small(index.windows.select("id", "items")), "id")
    hit = matches.groupBy("key", "rk").agg(F.collect_set(F.struct("start", "len")).alias("spans"), F.array_sort(F.array_distinct(F.flatten(F.collect_set("items")))).alias("items"))
    n_hit = F.size(F.array_distinct(F.flatten(F.transform("spans", lambda x: F.sequence(x["start"], x["start"] + x["len"] - 1)))))
    hit = hit.select("key", "rk", n_hit.cast("long").alias("n_hit"), "items")
    out = rows.join(hit, rows["key"].eqNullSafe(hit["key"]) & (rows["rk"] == hit["rk"]), "left")
    n_hit, ids = F.coalesce("n_hit", F.lit(0)).cast("long"), F.coalesce("items", F.array().cast("array<string>"))
    return out.select(rows["key"].alias(key), rows["rk"].alias("row_key"), "n_words", n_hit.alias("n_hit"), F.size(ids).cast("long").alias("n_items"), F.sha2(F.array_join(ids, ",").cast("binary"), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(common.table(spark, sf_dir, "documents"), common.table(spark, sf_dir, "benchmark")).drop("row_key")


_WORDS = "list_filter(string_split_regex(translate(coalesce({}, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda x: x <> '')"
SQL = f"""
WITH d AS (SELECT doc_id, {_WORDS.format('text')} AS w FROM documents),
b AS (SELECT item_id, {_WORDS.format('text')} AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, list_slice(w, i, i + 9) AS p FROM (SELECT item_id, w, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM b WHERE len(w) > 0)),
lens AS (SELECT DISTINCT len(p) AS l FROM bw),
dw AS (SELECT doc_id, i, l, list_slice(w, i, i + l - 1) AS p FROM (SELECT doc_id, w, l, unnest(range(1, len(w) - l + 2)) AS i FROM d, lens WHERE len(w) >= l)),
m AS (SELECT dw.doc_id, dw.i, dw.l, bw.item_id FROM dw JOIN bw ON dw.p = bw.p),
pos AS (SELECT doc_id, count(DISTINCT x) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + l)) AS x FROM m) GROUP BY doc_id),
it AS (SELECT doc_id, count(*) AS n_items, string_agg(CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS ids FROM (SELECT DISTINCT doc_id, item_id FROM m) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN pos USING (doc_id) LEFT JOIN it USING (doc_id)
"""
