"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import time

from pyspark.sql import SparkSession

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    from walkrank import workloads
    from walkrank.queries import QUERIES
    from walkrank.rounds import shared_folder

    shared_folder(spark)
    took: dict[str, float] = {}
    detail = {}

    def timed(name: str, run) -> None:
        began = time.perf_counter()
        run()
        took[name] = round(time.perf_counter() - began, 2)

    for name in ("graph_purchase_edges", "random_neighbor", "walk_doubling_pow2", "walk_sequential", "walk_stepwise", "ppr_doubling_topk"):
        timed(name, lambda n=name: QUERIES[n](spark, SF).write.format("noop").mode("overwrite").save())
    timed("w1_step_vs_doubling_L50", lambda: detail.update(w1=workloads.w1_step_vs_doubling(spark, SF, 50)))
    timed("w7_single_walks", lambda: detail.update(w7=workloads.w7_single_walks(spark, SF)))
    try:
        from walkrank.llm.queries import queries as llm
    except ImportError:
        llm = dict
    for name, query in llm().items():
        timed(name, lambda q=query: q(spark, SF).write.format("noop").mode("overwrite").save())
    print(json.dumps({"metric": "total_seconds", "value": round(sum(took.values()), 2), "unit": "sec", "queries": took, "sf": SF.rsplit("sf", 1)[-1], "detail": detail}))


if __name__ == "__main__":
    main()
