"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line."""

import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from patternmine import workloads as w
from patternmine.operators import baselines
from patternmine.sources import adapters as A
from patternmine.sources.readers import discard


def main():
    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    conf = {"spark.sql.shuffle.partitions": str(4 * int(cpus) if cpus.isdigit() else 32), "spark.driver.memory": "16g", "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.sql.session.timeZone": "UTC"}
    spark = SparkSession.builder.master(f"local[{cpus}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    # 200 of sf0.1's baskets are as 20 of sf0.01's, where the published threshold of 20 is run
    c = 20 if d.rstrip("/").endswith(("sf0.01", "sf0.001")) else 200
    runs = {
        "warm_up": lambda: w.w2(spark, d),
        "w1_word_pairs_plain": lambda: baselines.plain_pairs(A.basket_words(spark, d), c),
        "w1_word_pairs_prefiltered": lambda: baselines.prefiltered_pairs(A.basket_words(spark, d), c),
        "w1_word_pairs_screened": lambda: w.w1_screened(spark, d, c),
        "w1_word_pairs_adaptive": lambda: w.w1_adaptive(spark, d, c),
        "w1_word_pairs_one_percent": lambda: w.w1_one_percent(spark, d),
        "w2_supplier_pairs": lambda: w.w2(spark, d),
        "w5_side_effects_single": lambda: w.QUERIES["w5_side_effects_single"](spark, d),
        "w5_side_effects_two_screens": lambda: w.QUERIES["w5_side_effects_two_screens"](spark, d),
        "w6_foreign_words": lambda: w.QUERIES["w6_foreign_words"](spark, d),
        "w8_web_words": lambda: w.w8(spark, d),
        "w9_paths_3": lambda: w.QUERIES["w9_paths_3"](spark, d),
        "w9_paths_chain": lambda: w.w9_chain(spark, d),
        "w3_brand_levels": lambda: w.w3_levels(spark, d),
    }
    took = {}
    for name, make in runs.items():
        began = time.time()
        discard(make().withColumn("__one", F.lit(1)))
        took[name] = round(time.time() - began, 3)
        spark.catalog.clearCache()
    took.pop("warm_up")
    # the plain baseline is what the engine is measured against, not a part of it
    plain = took["w1_word_pairs_plain"]
    print(json.dumps({"metric": "headline_queries_total_without_plain_baseline", "value": round(sum(took.values()) - plain, 3), "unit": "sec", "plain_baseline_seconds": plain, "queries": took, "threshold": c, "screening_speedup": round(took["w1_word_pairs_plain"] / took["w1_word_pairs_screened"], 2), "sf": d.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
