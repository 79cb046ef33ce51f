"""Times the headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

HEADLINE = ("p1_tokens", "p10_vocabulary", "k8_broad", "c5_key_counts", "c1_stored_by_owner", "r2_lattice", "c7_retrieved", "b2_term_retrieval", "b3_central_bm25", "r10_ranked_forward", "c10_overlap", "t1_zipf_fit", "w01_collection_stats")


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", str(2 * int(cpus))).config("spark.driver.memory", "16g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    from keyset.plans import registry
    from keyset.plans.common import levels

    took: dict[str, float] = {}
    start = time.time()
    levels(spark, sf_dir)
    took["build_index"] = round(time.time() - start, 3)
    for name in HEADLINE:
        start = time.time()
        registry.ALL[name][0](spark, sf_dir).write.format("noop").mode("overwrite").save()
        took[name] = round(time.time() - start, 3)
    print(json.dumps({"metric": "seconds for index build and headline queries", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": os.path.basename(sf_dir.rstrip("/"))}))


if __name__ == "__main__":
    main()
