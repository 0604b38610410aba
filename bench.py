"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Each query is timed over the encrypted tables (client and server parts, exchange included; set-up apart), and over the plain ones.
"""

from __future__ import annotations

import json
import os
import sys
import time
from statistics import median

from pyspark.sql import SparkSession

from sealed_sql.sources.load import plain
from sealed_sql.sources.schema import TABLES
from sealed_sql.workloads.runner import Lab

HEADLINE = [f"tpch_q{i:02d}" for i in (1, 4, 5, 6, 7, 8, 11, 12, 14, 18)] + ["ssb_q11", "ssb_q31", "intro_total", "ext_conv_turns"]


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "12g").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    t = time.time()
    lab = Lab(spark, sf_dir, only=frozenset(TABLES) - {"docs", "pag", "lab", "emb"})
    lab.db  # noqa: B018  encrypts
    setup = time.time() - t
    for name in TABLES:
        plain(spark, sf_dir, name).createOrReplaceTempView(name)
    sealed, open_ = {}, {}
    for q in HEADLINE:
        runs = []
        for _ in range(2):
            t = time.time()
            lab.run(q).collect()
            runs.append(time.time() - t)
        sealed[q] = round(min(runs), 3)
        runs = []
        for _ in range(2):
            t = time.time()
            spark.sql(lab.queries[q]).collect()
            runs.append(time.time() - t)
        open_[q] = round(min(runs), 3)
        print(q, sealed[q], open_[q], file=sys.stderr, flush=True)
    ratios = {q: round(sealed[q] / open_[q], 2) for q in HEADLINE}
    print(json.dumps({"metric": "sealed_workload", "value": round(sum(sealed.values()), 2), "unit": "sec", "queries": sealed, "plain": open_, "slowdown": ratios, "median_slowdown": median(ratios.values()), "setup_sec": round(setup, 1), "sf": sf_dir}))


if __name__ == "__main__":
    main()
