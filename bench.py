"""Time the headline queries; prints one JSON line.

Nothing is shared between queries: what an earlier one cut is forgotten first, so
every figure holds the whole way from the tables to the answer.
"""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
HEADLINE = ["match_lexical", "match_one_pass", "match_focused_one_pass", "match_focused_flood", "match_full_flood_k1", "match_focused_tuned", "focus_ratio", "overall_weighted", "toy_matches"]


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "12g")).config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from focusmatch import queries as Q

    Q.QUERIES["toy_matches"](spark, SF_DIR).collect()  # start-up is not measured
    seconds = {}
    for name in sys.argv[1:] or HEADLINE:
        Q.forget()
        began = time.time()
        Q.QUERIES[name](spark, SF_DIR).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.time() - began, 3)
    # step 1 as the paper's cost is dominated by it: compared pairs a second, from tables to scores
    Q.forget()
    pair = Q.wd(spark, SF_DIR)
    small, big = pair.small.concepts.count(), pair.big.concepts.count()
    began = time.time()
    Q.M.lexical_pairs(pair.small, pair.big, Q.M.Settings()).write.format("noop").mode("overwrite").save()
    took = time.time() - began
    print(json.dumps({
        "metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": SF_DIR.rstrip("/").rsplit("sf", 1)[-1],
        "step1_pairs": small * big, "step1_seconds": round(took, 3), "step1_pairs_per_second": round(small * big / took),
    }))


if __name__ == "__main__":
    main()
