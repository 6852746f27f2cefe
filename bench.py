"""Headline queries timed on local[$BENCH_CPUS] over $BENCH_SF_DIR; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

HEADLINE = [
    "cm_cells_words", "cm_cells_words_arrow", "cm_point_words", "alpha_profile_words", "post_words_summary", "mre_by_band",
    "mre_grid_rollup", "doc_cells_words", "prequential_users", "base_count_sketch",
]


def main() -> int:
    sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
    from countlens import catalog

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(2 * int(cpus))).config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    queries = catalog.queries()
    queries["cm_sizes"](spark, sf_dir).count()  # the session is warm from here
    took, rates = {}, {}
    for name in HEADLINE:
        began = time.time()
        queries[name](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - began, 3)
        spark.catalog.clearCache()
    from countlens.plans import words

    tokens = words.train(spark, sf_dir).count()
    asked = words.test_types(spark, sf_dir).count()
    rates = {
        "build_tokens_per_s": round(tokens / took["cm_cells_words"]), "build_arrow_tokens_per_s": round(tokens / took["cm_cells_words_arrow"]),
        "point_queries_per_s": round(asked / took["cm_point_words"]), "posterior_queries_per_s": round(asked / took["post_words_summary"]),
    }
    print(json.dumps({"metric": "headline_total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "rates": rates, "sf": os.path.basename(sf_dir.rstrip("/"))}))
    spark.stop()
    return 0


if __name__ == "__main__":
    sys.exit(main())
