"""Corpus pipeline: language identification, near-duplicate removal, benchmark decontamination, tokenisation.

Each stage is a function (spark, docs, sf_dir) -> DataFrame; its result is written as Parquet and read again as the next one's docs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sealed_sql.llm import chosen_path, common, language_bits, phrase_index, piece_bpe


#: A text fits a language if its score is at least OWN times the score that all but RARE of the language's labelled rows reach.
OWN, RARE = 0.2, 0.01
#: ... and at least so many standard deviations of the filter's false positives on a text of a single n-gram, the least steady one.
SPREAD = 6


_ADDED = ("__lang_pred", "__score")


def least_scores(found: DataFrame, filters: language_bits.Filters) -> dict[str, float]:
    """The threshold of each learned language, from all labelled rows that are taken for their own language."""
    own = found.where(F.col("lang").cast("string") == F.col("lang_pred")).groupBy("lang_pred").agg(F.percentile_approx("score", RARE, 10_000).alias("q"))
    own = {r["lang_pred"]: OWN * r["q"] for r in own.collect()}  # a row per language
    noise = {lang: SPREAD * float(rate) ** 0.5 for lang, rate in zip(filters.langs, filters.rate, strict=True)}
    return {lang: max(own.get(lang, max(own.values(), default=0.0)), noise[lang]) for lang in filters.langs}


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that fit a learned language; texts without letters and texts whose score is under the language's threshold go."""
    filters = language_bits.learn(docs.where(~language_bits.is_held_out("doc_id")), "text", "lang", "doc_id")
    least = least_scores(language_bits.identify(docs.where(F.col("lang").isNotNull()).select("lang", "text"), filters, "text"), filters)
    found = language_bits.identify(docs, filters, "text", _ADDED)
    if not least:
        return docs.limit(0)
    table = F.create_map(*[x for lang, score in least.items() for x in (F.lit(lang), F.lit(score))])
    lang, score = map(F.col, _ADDED)
    return found.where((lang != "und") & (score > 0) & (score >= F.element_at(table, lang))).select(*[F.col(f"`{c}`") for c in docs.columns])


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates (five-word shingles, similarity 0.8), the document of the least id."""
    return chosen_path.keep_one(docs, "doc_id", "text")


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a window of ten words of a benchmark item."""
    report = phrase_index.report(docs.select("doc_id", "text"), common.table(spark, sf_dir, "benchmark"))
    bad = report.where("contaminated").select(F.col("doc_id").alias("__k"), "row_key").distinct()
    keyed = docs.withColumn("__r", common.row_key("text"))
    return keyed.join(bad, keyed["doc_id"].eqNullSafe(bad["__k"]) & (keyed["__r"] == bad["row_key"]), "left_anti").select(*docs.columns)


def tokenise(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Ids of every text, with an end id, and whether they decode to the text."""
    out = piece_bpe.encoded(docs.select("doc_id", "lang", "source", "text"), "text", piece_bpe.default_model())
    return out.select("doc_id", "lang", "source", F.size("piece_ids").cast("long").alias("n_tokens"), "piece_ids", (F.col("piece_text") == F.coalesce("text", F.lit(""))).alias("round_trip"))


STAGES = [("language_id", keep_known_languages), ("ngram_jaccard_join", keep_one_of_each_group), ("decontamination", drop_contaminated), ("piece_encoding", tokenise)]
#: Language learning and the agenda encoder are beyond SQL; tests/llm holds the pipeline against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = common.materialize(stage(spark, docs, sf_dir), name)
    return docs
