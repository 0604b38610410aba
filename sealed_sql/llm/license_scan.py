"""License scan by diagonal voting.

Every adjacent word pair (k = 2) of a text that occurs in some template is looked up in the template positions.  A pair at word i of
the text and word t of the template votes for diagonal i - t.  Votes are summed by diagonal; every diagonal is tried alone and merged
with its neighbours (a few words inserted or left out), and a span counts as a template when it covers enough of the template's pairs
and is not much longer than the template.  Of a group of neighbouring diagonals the best span stays.  A diagonal with all votes of a phrase is a place where the phrase stands word for word.
The join compares the words themselves, so hashes are only the join key.

Defined cases: null and empty texts have no words, labels or places and score 0; repeated rows get equal results; texts of any
length are scanned whole.  Only the pairs found leave the scan, so no text is shuffled.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import common

#: The base phrases and their labels.
BASE = [("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit")]
#: Public licence notices and texts, with labels of their own.
NOTICES = [
    ("licensed under the gnu general public license version 2", "gpl-2.0"),
    ("licensed under the gnu general public license version 3", "gpl-3.0"),
    ("this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation", "gpl-notice"),
    ("gnu lesser general public license", "lgpl"),
    ("gnu affero general public license", "agpl"),
    ("licensed under the apache license version 2 0", "apache-2.0"),
    ("unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis", "apache-notice"),
    ("licensed under cc by nc 4 0", "cc-by-nc"),
    ("licensed under cc by sa 4 0", "cc-by-sa"),
    ("creative commons attribution 4 0 international license", "cc-by-4.0"),
    ("released under the mit license", "mit-release"),
    ("permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", "mit-notice"),
    ("redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met", "bsd-notice"),
    ("permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", "isc-notice"),
    ("this source code form is subject to the terms of the mozilla public license v 2 0", "mpl-2.0"),
    ("this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means", "unlicense"),
    ("this software is provided as is without any express or implied warranty in no event will the authors be held liable for any damages arising from the use of this software permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely", "zlib"),
    ("permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions"
     " the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement"
     " in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software", "mit-text"),
    ("redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer"
     " redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution", "bsd-text"),
    ("permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies", "isc-text"),
]
#: Share of a template's pairs that a span covers, its length against the template's, and how far diagonals of one span lie apart: BAND words, or
#: one in WORDS_A_BAND words of a long template.
COVER, STRETCH, BAND, WORDS_A_BAND = 0.9, 1.5, 3, 12


def templates(spark: SparkSession, notices: list[tuple[str, str]]) -> DataFrame:
    """(g, a, b, tpl, label, base, t, pairs): a row per word pair of each template.  As many rows as the word lists above have."""
    rows = []
    for tpl, (phrase, label) in enumerate([*BASE, *notices]):
        w = phrase.split()
        rows += [(w[t], w[t + 1], tpl, label, tpl < len(BASE), t, len(w) - 1) for t in range(len(w) - 1)]
    df = spark.createDataFrame(rows, "a string, b string, tpl int, label string, base boolean, t int, pairs int")
    return df.select(F.xxhash64("a", "b").alias("g"), "*")


def scan(df: DataFrame, key: str = "doc_id", text: str = "text", notices: list[tuple[str, str]] = NOTICES) -> tuple[DataFrame, DataFrame]:
    """(rows, spans): per input row its key, row key and number of words; per found span: key, row key, label, base, first, last, cover."""
    spark = df.sparkSession
    tpl = templates(spark, notices)
    known = sorted({r["g"] for r in tpl.select("g").collect()})
    rows = df.select(F.col(key).alias("key"), common.row_key(text).alias("rk"), common.words(F.col(text)).alias("w"))
    n = F.size("w")
    at = F.when(n > 1, F.sequence(F.lit(0), n - 2)).otherwise(F.array().cast("array<int>"))
    pairs = F.filter(F.transform(at, lambda i: F.struct(F.xxhash64(F.get("w", i), F.get("w", i + 1)).alias("g"), i.alias("i"))), lambda x: x["g"].isin(known))
    hits = F.transform(pairs, lambda x: F.struct(x["g"].alias("g"), x["i"].alias("i"), F.get("w", x["i"]).alias("a"), F.get("w", x["i"] + 1).alias("b")))
    rows = common.materialize(rows.select("key", "rk", n.cast("long").alias("n_words"), hits.alias("hits")), "license-pairs")
    pair = rows.select("key", "rk", F.inline("hits"))
    votes = pair.join(F.broadcast(tpl), ["g", "a", "b"]).withColumn("d", F.col("i") - F.col("t"))
    diagonals = votes.groupBy("key", "rk", "tpl", "label", "base", "pairs", "d").agg(F.collect_set("t").alias("ts"), F.min("i").alias("first"), F.max("i").alias("last"))
    exact = diagonals.where("base and size(ts) = pairs").select("key", "rk", "label", "base", F.col("d").alias("first"), (F.col("d") + F.col("pairs")).alias("last"), F.lit(1.0).alias("cover"))
    order = W.partitionBy("key", "rk", "tpl").orderBy("d")
    reach = order.rangeBetween(0, max([BAND, *[len(p.split()) // WORDS_A_BAND for p, _ in notices]]))
    # from every diagonal: itself, and it with the neighbours within the template's band; of overlapping candidates the best stays
    band = F.greatest(F.lit(BAND), F.floor((F.col("pairs") + 1) / WORDS_A_BAND))
    some = diagonals.where("not base").withColumn("new", (F.col("d") - F.lag("d", 1, -(10**9)).over(order) > band).cast("int")).withColumn("grp", F.sum("new").over(order))
    near = F.filter(F.collect_list(F.struct("d", "ts", "first", "last")).over(reach), lambda x: x["d"] <= F.col("d") + F.col("band"))
    some = some.withColumn("band", band).withColumn("near", near)
    each = F.explode(F.array_distinct(F.array(F.slice("near", 1, 1), F.col("near"))))
    some = some.select("key", "rk", "tpl", "label", "base", "pairs", "grp", each.alias("near"))
    last = F.array_max("near.last") + 1
    some = some.select("key", "rk", "tpl", "label", "base", "pairs", "grp", F.size(F.array_distinct(F.flatten("near.ts"))).alias("n"), F.array_min("near.first").alias("first"), last.alias("last"))
    some = some.where((F.col("last") - F.col("first") + 1) <= STRETCH * (F.col("pairs") + 1))
    best = some.groupBy("key", "rk", "tpl", "label", "base", "pairs", "grp").agg(F.max(F.struct("n", (F.col("first") - F.col("last")).alias("shortest"), (-F.col("first")).alias("from"), "first", "last")).alias("b"))
    merged = best.select("key", "rk", "label", "base", F.col("b.first").alias("first"), F.col("b.last").alias("last"), (F.col("b.n") / F.col("pairs")).alias("cover"))
    return rows, exact.unionByName(merged)


def report(df: DataFrame, key: str = "doc_id", text: str = "text", notices: list[tuple[str, str]] = NOTICES) -> DataFrame:
    rows, spans = scan(df, key, text, notices)
    found = F.col("base") | (F.col("cover") >= COVER)
    per = spans.groupBy("key", "rk").agg(
        F.sum(F.col("base").cast("long")).alias("n_base"), F.min(F.when(F.col("base"), F.col("first"))).cast("long").alias("first_word"), F.max(F.when(F.col("base"), F.col("first"))).cast("long").alias("last_word"),
        F.array_join(F.array_sort(F.collect_set(F.when(F.col("base"), F.col("label")))), ",").alias("base_labels"), F.array_join(F.array_sort(F.collect_set(F.when(found, F.col("label")))), ",").alias("labels"), F.max("cover").alias("score"),
    )
    rows = rows.select("key", "rk", "n_words")
    out = rows.join(per, rows["key"].eqNullSafe(per["key"]) & (rows["rk"] == per["rk"]), "left")
    return out.select(rows["key"].alias(key), "n_words", F.coalesce("n_base", F.lit(0)).cast("long").alias("n_base"), "first_word", "last_word", F.coalesce("base_labels", F.lit("")).alias("base_labels"), F.coalesce("labels", F.lit("")).alias("labels"), F.coalesce("score", F.lit(0.0)).alias("score"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(common.table(spark, sf_dir, "documents"))
