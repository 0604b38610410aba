"""Language identification with language-bitmask n-gram filters.

Learning: from a bounded sample of labelled rows (at most TRAIN_DOCS per language, drawn by hash), the character n-grams that make up
at least SHARE of a language's n-grams are put into one Bloom filter whose slots hold a bit per language (bit-sliced): an n-gram's
three slots are and-ed, which gives all languages that may contain it.  A language has at most 1 / SHARE such n-grams, so the filter
is built on the driver from a bounded number of rows and has a fixed size.

Prediction: the bits of all n-grams of the whole text are counted per language.  A language's share of hits is corrected for its
filter's false positives, ``(hits / n - f) / (1 - f)``; the largest corrected share decides and is the score.

Defined cases: null texts and texts without a letter are ``und`` with score 0; ties go to the language with more labelled rows, then
by name; without labelled rows every text is ``und``; null labels are not learned from; up to 64 languages.
"""

from __future__ import annotations

import re
import unicodedata
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common
from .text_hash import mix

#: Documented bounds: labelled rows per language, least share of an n-gram, n-gram length, slots of the filter, hashes.
TRAIN_DOCS, SHARE, N, SLOTS, HASHES = 3_000, 2e-5, 4, 1 << 21, 3
_LETTER = re.compile(r"[^\W\d_]")
_STEP = 1 << 20


def _table() -> np.ndarray:
    """Code points below 0x3000 to lower-case letters; anything but letters to the blank."""
    out = np.full(0x3000, 32, dtype=np.uint32)
    for c in range(0x3000):
        if unicodedata.category(chr(c))[0] in "LM":
            low = chr(c).lower()
            out[c] = ord(low) if len(low) == 1 else c
    return out


_LOW = _table()


def grams(text: str) -> Iterator[np.ndarray]:
    """64-bit hashes of the character n-grams over letters and single blanks, in bounded pieces."""
    points = np.frombuffer(f" {text} ".encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    for at in range(0, max(1, len(points) - N + 1), _STEP):
        p = points[at : at + _STEP + N - 1]
        p = np.where(p < len(_LOW), _LOW[np.minimum(p, len(_LOW) - 1)], p)
        blank = p == 32
        p = p[~(blank & np.concatenate([[False], blank[:-1]]))].astype(np.uint64)
        if len(p) >= N:
            h = p[: len(p) - N + 1].copy()
            for j in range(1, N):
                h = h * np.uint64(0x100000001B3) + p[j : len(p) - N + 1 + j]
            yield mix(h)


def slots(h: np.ndarray) -> list[np.ndarray]:
    """HASHES independent slots of each hash: disjoint ranges of its bits (21 each)."""
    return [(h >> np.uint64(21 * i)) & np.uint64(SLOTS - 1) for i in range(HASHES)]


@dataclass
class Filters:
    """The bit-sliced filter: languages in order of preference, one mask a slot, and each language's false positive rate."""

    langs: list[str]
    masks: np.ndarray
    rate: np.ndarray = field(default=None)

    @classmethod
    def build(cls, langs: list[str], kept: list[np.ndarray]) -> Filters:
        masks = np.zeros(SLOTS, dtype=np.uint64)
        for bit, h in enumerate(kept):
            for s in slots(h):
                np.bitwise_or.at(masks, s, np.uint64(1 << bit))
        fill = np.array([((masks >> np.uint64(b)) & np.uint64(1)).mean() for b in range(len(langs))])
        return cls(langs, masks, fill**HASHES)

    def languages(self, h: np.ndarray) -> np.ndarray:
        """Mask of the languages that contain each n-gram."""
        first, *rest = slots(h)
        out = self.masks[first]
        for s in rest:
            out &= self.masks[s]
        return out

    def predict(self, text: str | None) -> tuple[str, float]:
        if not text or not self.langs or not _LETTER.search(text):
            return "und", 0.0
        n, hits = 0, np.zeros(len(self.langs))
        for h in grams(text):
            m = self.languages(h)
            n += len(m)
            for b in range(len(self.langs)):
                hits[b] += np.count_nonzero(m & np.uint64(1 << b))
        share = np.clip((hits / max(n, 1) - self.rate) / (1 - self.rate), 0, 1)
        best = int(np.argmax(share))
        return self.langs[best], float(share[best])


def is_held_out(key: str) -> Column:
    return F.coalesce(F.crc32(F.col(key).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def learn(df: DataFrame, text: str, lang: str, key: str) -> Filters:
    """Filters from the labelled rows of df.  The driver gets one count per language and at most 1 / SHARE n-grams of each."""
    spark = df.sparkSession
    common.ship(spark)
    labelled = df.where(F.col(lang).isNotNull() & F.col(text).isNotNull()).select(F.col(lang).cast("string").alias("lang"), F.col(text).alias("text"), F.col(key).alias("key"))
    counts = sorted(((r["n"], r["lang"]) for r in labelled.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()), key=lambda x: (-x[0], x[1]))
    if not counts:
        return Filters([], np.zeros(SLOTS, dtype=np.uint64), np.zeros(0))
    if len(counts) > 64:
        raise ValueError("more than 64 languages")
    share = F.create_map(*[x for n, lang in counts for x in (F.lit(lang), F.lit(min(1.0, TRAIN_DOCS / n)))])
    draw = F.pmod(F.xxhash64("key", F.lit("sample")), F.lit(1 << 30)).cast("double") / (1 << 30)
    sample = labelled.where(draw < F.element_at(share, F.col("lang"))).select("lang", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            by: dict[str, list[np.ndarray]] = {}
            for lang, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                by.setdefault(lang, []).extend(grams(t.as_py()))
            for lang, parts in by.items():
                if parts:
                    h, n = np.unique(np.concatenate(parts), return_counts=True)
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(h)), pa.array(h.view(np.int64)), pa.array(n)], names=["lang", "h", "n"])

    found = common.materialize(sample.mapInArrow(count, "lang string, h long, n long").groupBy("lang", "h").agg(F.sum("n").alias("n")), "ngrams")
    total = found.groupBy("lang").agg(F.sum("n").alias("total"))
    kept = found.join(F.broadcast(total), "lang").where(F.col("n") >= F.greatest(SHARE * F.col("total"), F.lit(2))).select("lang", "h").toPandas()
    langs = [lang for _, lang in counts]
    by = dict(iter(kept.groupby("lang")["h"]))
    return Filters.build(langs, [by[x].to_numpy().view(np.uint64) if x in by else np.zeros(0, np.uint64) for x in langs])


def identify(df: DataFrame, filters: Filters, text: str = "text", names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """df with the predicted language and the score, under names that df must not have; only the text is looked at."""
    common.ship(df.sparkSession)
    shared = df.sparkSession.sparkContext.broadcast((filters.langs, filters.masks, filters.rate))  # 16 MB, whatever the data
    at = df.columns.index(text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = Filters(*shared.value)
        for batch in batches:
            found = [known.predict(t.as_py()) for t in batch.column(at)]
            new = [pa.array([x[0] for x in found], pa.string()), pa.array([x[1] for x in found], pa.float64())]
            yield pa.RecordBatch.from_arrays([*batch.columns, *new], names=[*batch.schema.names, *names])

    return df.mapInArrow(run, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields) + f", `{names[0]}` string, `{names[1]}` double")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents").withColumn("held_out", is_held_out("doc_id"))
    filters = learn(docs.where(~F.col("held_out")), "text", "lang", "doc_id")
    return identify(docs.select("doc_id", "held_out", "text"), filters).drop("text")
