"""Document fingerprints by consistent weighted sampling.

Every document is a weighted set: its distinct lower-cased words (between white space) with weight ``tf * max(length - 3, 1/4)``
(long words identify a text, short function words hardly do).  For sample number k a word draws, from a hash of (word, k) alone, r
and c as Gamma(2, 1) variates (quantile tables, since the JVM's exact logarithm is slow) and a uniform offset beta; with weight w it stands at the quantised level ``t = floor(ln w / r + beta)`` and competes with
``ln c - r * (t - beta) - r``.  The word with the least value is the sample.  That value depends on (word, t) only, so two
documents agree on sample k iff they pick the same word at the same level, and the share of agreeing samples estimates
``sum(min(w)) / sum(max(w))``, the generalised Jaccard similarity.

Everything is a DataFrame expression: word counts come from a sorted array of hashes inside the row, so only one small row per
document (k doubles) is shuffled for a fingerprint.

Defined cases: null and empty texts, and texts without words, share one "empty" fingerprint (likeness 1 with each other);
equal texts have equal fingerprints; rows with equal or null doc_id are ordered by text; one single document is its own successor.
"""

from __future__ import annotations

import math
from functools import cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import common

#: Samples of a fingerprint: an estimate of likeness s has a standard error of sqrt(s (1 - s) / SAMPLES), 0.0625 at most.
SAMPLES = 64
#: Steps of the gamma quantiles.
LEVELS = 256
#: Rows of a run of consecutive documents, and the most runs (the bounds of the runs are literals in the plan).
RUN_ROWS, MOST_RUNS = 4_000, 20_000
_LOWEST = -(2**63)


def weighted_terms(df: DataFrame, text: str, out: str) -> DataFrame:
    """Add ``out``: array of (word, tf), one per distinct word, from the sorted array of words."""
    s, at = f"__{out}_s", f"__{out}_at"
    flat = F.lower(F.coalesce(F.col(text), F.lit("")))
    for blank in "\n\t\r":
        flat = F.replace(flat, F.lit(blank), F.lit(" "))
    df = df.withColumn(s, F.sort_array(F.array_remove(F.split(flat, " "), "")))
    n = F.size(s)
    places = F.when(n > 0, F.sequence(F.lit(0), n - 1)).otherwise(F.array().cast("array<int>"))
    df = df.withColumn(at, F.filter(places, lambda i: (i == 0) | (F.get(s, i) != F.get(s, i - 1))))
    terms = F.transform(at, lambda i, j: F.struct(F.get(s, i).alias("word"), (F.coalesce(F.get(at, j + 1), F.size(s)) - i).alias("tf")))
    return df.withColumn(out, terms).drop(s, at)


def _gamma_quantile(p: float) -> float:
    """x with 1 - (1 + x) exp(-x) = p: the quantile of Gamma(2, 1), by bisection."""
    low, high = 0.0, 60.0
    for _ in range(100):
        x = (low + high) / 2
        low, high = (x, high) if -math.expm1(-x) - x * math.exp(-x) < p else (low, x)
    return low


@cache
def _tables() -> tuple[str, str]:
    """Gamma quantiles at mid-ranks, as foldable text: r has LEVELS of them; ln c has LEVELS, and LEVELS more within the lowest one."""
    r = [_gamma_quantile((i + 0.5) / LEVELS) for i in range(LEVELS)]
    c = r + [_gamma_quantile((i + 0.5) / LEVELS**2) for i in range(LEVELS)]
    return ",".join(map(repr, r)), ",".join(repr(math.log(x)) for x in c)


def _sample(k: int, h: Column, log_w: Column) -> Column:
    """The competing value of sample k.  One 64-bit hash gives the ranks of r (8 bits) and c (16 bits) and beta (33 bits)."""
    rs, cs = (F.split(F.lit(x), ",").cast("array<double>") for x in _tables())
    bits = F.xxhash64(h, F.lit(k))
    part = lambda at: F.shiftrightunsigned(bits, at).bitwiseAND(F.lit(LEVELS - 1)).cast("int")
    r, first = F.get(rs, part(0)), part(8)
    log_c = F.get(cs, F.when(first > 0, first).otherwise(part(16) + LEVELS))
    beta = (F.shiftrightunsigned(bits, 31).cast("double") + 0.5) * (2.0**-33)
    return log_c - r * (F.floor(log_w / r + beta).cast("double") - beta) - r


def signatures(df: DataFrame, keys: list[str], terms: str, samples: int = SAMPLES) -> DataFrame:
    """One row per key: ``sig``, array of ``samples`` 16-bit values.  Keys must be unique in df."""
    rows = df.select(*keys, F.explode_outer(terms).alias("t"))
    rows = rows.select(*keys, F.xxhash64("t.word").alias("h"), F.log(F.col("t.tf") * F.greatest(F.char_length("t.word").cast("double") - 3, F.lit(0.25))).alias("lw"))
    best = rows.groupBy(*keys).agg(*[F.min(_sample(k, F.col("h"), F.col("lw"))).alias(f"m{k}") for k in range(samples)])
    return best.select(*keys, F.array(*[F.shiftrightunsigned(F.xxhash64(F.coalesce(f"m{k}", F.lit(float("inf"))), F.lit(k)), 48).cast("int") for k in range(samples)]).alias("sig"))


def likeness(a: str, b: str) -> Column:
    """Share of equal samples."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: (x == y).cast("int")), F.lit(0), lambda s, x: s + x) / F.size(a)


def as_text(sig: str) -> Column:
    return F.array_join(F.transform(sig, lambda x: F.lpad(F.lower(F.hex(x)), 4, "0")), "")


def with_next(df: DataFrame, key: str, text: str) -> DataFrame:
    """Rows (run, at, sentinel, key, text, next_text) with the text of the next row by descending key, the first row following the last.

    The key range is cut at quantiles into runs; the first rows of a run are also sent to the run before it, as sentinels, so no
    global sort and no single-partition window is needed and each text is shuffled once.
    """
    spark = df.sparkSession
    rows = df.select(F.coalesce(F.col(key).cast("long"), F.lit(_LOWEST)).alias("__k"), F.col(key).alias("key"), F.coalesce(F.col(text), F.lit("")).alias("text"))
    n = rows.count()
    runs = max(1, min(MOST_RUNS, n // RUN_ROWS, 1 << 14))
    bounds = []
    if runs > 1:
        probs = F.array(*[F.lit(i / runs) for i in range(1, runs)])
        bounds = sorted(set(rows.agg(F.percentile_approx("__k", probs, F.lit(max(10_000, 4 * runs)))).first()[0]))
    table = F.lit(bounds) if bounds else F.array().cast("array<long>")
    steps = [1 << i for i in reversed(range(max(1, len(bounds).bit_length())))]
    find = F.aggregate(F.array(*map(F.lit, steps)), F.lit(0), lambda acc, s: F.when((acc + s <= len(bounds)) & (F.get(table, acc + s - 1) <= F.col("__k")), acc + s).otherwise(acc))
    rows = rows.withColumn("run", find)
    firsts = {r["run"]: r["k"] for r in rows.groupBy("run").agg(F.max("__k").alias("k")).collect()}  # a row per run
    down = sorted(firsts)
    before = {run: down[(i + 1) % len(down)] for i, run in enumerate(down)}  # the run whose last row this run's first row follows
    goal = F.lit(None).cast("int")
    if firsts:
        most = max(down)
        goal = F.get(F.array(*[F.lit(before.get(i, -1)) for i in range(most + 1)]), F.col("run"))
        first = F.col("__k") == F.get(F.array(*[F.lit(firsts.get(i, 0)) for i in range(most + 1)]), F.col("run"))
        goal = F.when(first, goal)
    copies = F.when(goal.isNotNull(), F.array(F.struct(F.col("run").alias("run"), F.lit(0).alias("sentinel")), F.struct(goal.alias("run"), F.lit(1).alias("sentinel")))).otherwise(F.array(F.struct(F.col("run").alias("run"), F.lit(0).alias("sentinel"))))
    rows = rows.select("__k", "key", "text", F.inline(copies))
    order = W.partitionBy("run").orderBy("sentinel", F.desc("__k"), "text")
    rows = rows.select("run", "sentinel", "key", "text", F.row_number().over(order).alias("at"), F.lead("text").over(order).alias("next_text"), F.lag("sentinel").over(order).alias("__before"))
    return rows.where((F.col("sentinel") == 0) | (F.coalesce("__before", F.lit(0)) == 0)).drop("__before")


def fingerprints(df: DataFrame, key: str = "doc_id", text: str = "text", samples: int = SAMPLES) -> DataFrame:
    """Per document: its fingerprint, that of its edited text (the last third replaced by the start of the next document), and likenesses."""
    rows = with_next(df, key, text)
    chars = F.char_length("text")
    third = F.floor(chars / 3).cast("int")
    edited = F.concat(F.expr("substring(text, 1, char_length(text) - int(floor(char_length(text) / 3)))"), F.expr("substring(coalesce(next_text, ''), 1, int(floor(char_length(text) / 3)))"))
    both = F.when(F.col("sentinel") == 0, F.array(F.struct(F.lit(0).alias("which"), F.col("text").alias("body"), chars.alias("n"), F.lit("").alias("sha")), F.struct(F.lit(1).alias("which"), F.col("edited").alias("body"), chars.alias("n"), F.sha2(F.encode("edited", "UTF-8"), 256).alias("sha"))))
    both = both.otherwise(F.array(F.struct(F.lit(0).alias("which"), F.col("text").alias("body"), chars.alias("n"), F.lit("").alias("sha"))))
    rows = rows.withColumn("edited", edited).select("run", "at", "sentinel", "key", F.inline(both))
    keys = ["run", "at", "which", "sentinel", "key", "n", "sha"]
    sigs = signatures(weighted_terms(rows, "body", "terms"), keys, "terms", samples)
    one = sigs.groupBy("run", "at").agg(*[F.max(F.when(F.col("which") == w, F.col(c))).alias(a) for c, w, a in (("sig", 0, "sig0"), ("sig", 1, "sig1"), ("key", 0, "key"), ("n", 0, "n"), ("sha", 1, "sha"), ("sentinel", 0, "sentinel"))])
    one = one.withColumn("next_sig", F.lead("sig0").over(W.partitionBy("run").orderBy("at"))).where("sentinel = 0")
    return one.select(F.col("key").alias(key), F.col("n").cast("long").alias("n_chars"), F.col("sha").alias("edited_sha256"), as_text("sig0").alias("fingerprint"), as_text("sig1").alias("edited_fingerprint"), likeness("sig0", "sig1").alias("near_edited"), likeness("sig0", "next_sig").alias("near_next"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints(common.table(spark, sf_dir, "documents"))
