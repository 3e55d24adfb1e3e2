"""Headline queries, timed; one JSON line. BENCH_SF_DIR: tables; BENCH_CPUS: local threads.

Beside the seconds it reports the measures of the paper's experiments on the stand-in strings: seconds per stage without
suffix sorting, the share of suffix sorting, peak bytes per symbol, for each arm.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

from strfac.operators import local, native  # noqa: E402
from strfac.plans import planner  # noqa: E402
from strfac.sources import tables as T  # noqa: E402

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))


def main() -> None:
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", str(2 * CPUS)).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    route = lambda df: planner.route(df, 4 * CPUS)
    docs, pages = (lambda cap=None: route(T.documents(spark, SF_DIR, cap))), (lambda cap=None: route(T.pages(spark, SF_DIR, cap, 128 if cap else 0)))
    dna, protein = (lambda: route(T.nucleotides(spark, SF_DIR))), (lambda: route(T.residues(spark, SF_DIR)))
    total = lambda df: df.agg(F.count("*"), F.sum("len")).collect()
    queries = {
        "factors_documents": lambda: total(local.factors(docs())),
        "factors_pages": lambda: total(local.factors(pages())),
        "factors_dna": lambda: total(local.factors(dna())),
        "factors_protein": lambda: total(local.factors(protein())),
        "factors_overlap_dna": lambda: total(local.factors(dna(), "overlap")),
        "factors_two_minima_dna": lambda: total(local.factors(dna(), disjoint="range_min_two")),
        "factors_direct_dna": lambda: total(local.direct(dna())),
        "factors_mirrored_dna": lambda: total(local.mirrored(dna())),
        "join_rule_documents_64": lambda: native.shrink_columns(native.to_long(local.arrays(docs(64)))).agg(F.sum("disjoint_len")).collect(),
    }
    seconds = {}
    total(local.factors(docs(64)))  # starts the workers
    for name, query in queries.items():
        began = time.perf_counter()
        query()
        seconds[name] = round(time.perf_counter() - began, 3)
    arms = {}
    for workload, df in (("dna", dna), ("pages", pages), ("run", lambda: T.generated(spark, "run", [4096]))):
        for arm in local.ARMS:
            if arm == "P10":
                continue
            rows = local.measure(df(), arm, max_hops=200_000 if workload == "run" else None).groupBy("stage").agg(F.sum("seconds").alias("s"), F.max(F.col("peak_bytes") / F.col("n")).alias("b"), F.sum("hops").alias("h"), F.max("status").alias("status")).collect()
            sort = sum(r.s for r in rows if r.stage == "suffix_sort")
            rest = sum(r.s for r in rows if r.stage not in ("suffix_sort", "walk"))
            arms[f"{workload}:{arm}"] = {"seconds": round(rest, 3), "sort_share": round(sort / (sort + rest), 2), "bytes_per_symbol": round(max(r.b for r in rows), 1), "hops": max(r.h for r in rows), "status": max(r.status for r in rows)}
    print(json.dumps({"metric": "factorization_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "arms": arms, "sf": SF_DIR.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
