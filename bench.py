"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; one JSON line. Each query runs once to warm up, then is timed."""

from __future__ import annotations

import json
import os
import time

SF_DIR, CPUS = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    from pyspark.sql import SparkSession

    from graphagg import registry
    from graphagg.workloads import groupings

    conf = {"spark.sql.shuffle.partitions": CPUS, "spark.ui.enabled": "false", "spark.sql.session.timeZone": "UTC", "spark.driver.memory": "8g", "spark.ui.showConsoleProgress": "false"}
    spark = SparkSession.builder.master(f"local[{CPUS}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    q = registry.queries()
    names = ["z1_rev_per_customer", "z2_recommend", "z3_pagerank_sources", "w1_counting", "w1_trail_n10", "w1_enumerated_n10", "w11_source", "w9_cube", "w9_cube_feeds"]
    names += [f"{k}_h{h}" for k in ("w2a", "w2b", "w2c", "w2d", "w2e") for h in (2, 3, 4)] + ["w2d_h2_trail", "w2d_h3_trail"]
    runs = {n: (lambda f=q[n]: [f(spark, SF_DIR)]) for n in names}

    def acc():
        return list(groupings.dedicated(groupings.browsing(spark, SF_DIR)).values())

    runs |= {"w3_q_acc": acc, "w3_q_gs": lambda: [groupings.wasteful_study(groupings.browsing(spark, SF_DIR))]}
    took = {}
    for name, run in runs.items():
        for _ in range(2):
            began = time.time()
            for df in run():
                df.write.format("noop").mode("overwrite").save()
            took[name] = round(time.time() - began, 3)
    print(json.dumps({"metric": "headline queries, total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF_DIR.rpartition("sf")[2]}))


if __name__ == "__main__":
    main()
