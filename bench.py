"""Headline timings: setup, sort, build and prediction of the tree workloads, at $BENCH_SF_DIR on local[$BENCH_CPUS].

Prints one JSON line.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", str(os.cpu_count() or 4))


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("treegrow-bench")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.shuffle.partitions", CPUS).config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "8g")).getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")

    from treegrow.operators import lists, predict
    from treegrow.operators.kernels import Params
    from treegrow.plans import catalogue, growth

    times: dict[str, float] = {}

    def timed(name: str, f):
        t = time.perf_counter()
        out = f()
        times[name] = round(time.perf_counter() - t, 3)
        return out

    spark.range(1000).selectExpr("sum(id)").collect()
    for name, label in (("f2", "fn2_a8"), ("f7", "fn7_a8"), ("w3", "fn2_a32"), ("w4", "fn7_a32"), ("w5", "fn2_a64"), ("w6", "fn7_a64")):
        df, schema = catalogue.frame(spark, SF_DIR, name)
        df = df.cache()
        timed(f"{label}_setup", df.count)
        model = timed(f"{label}_build", lambda: growth.grow(df, schema, Params()))
        timed(f"{label}_predict", lambda: predict.accuracy(df, model).collect())
        times[f"{label}_nodes"] = len(model.rows)
        if name == "f2":
            timed("fn2_a8_build_depth3_distributed", lambda: growth.grow(df, schema, Params(max_depth=3, local_rows=0)))
            tid, _ = catalogue.frame(spark, SF_DIR, name, tid=True)
            timed("fn2_a8_lists", lambda: lists.build_lists(tid, schema).write.format("noop").mode("overwrite").save())
            timed("fn2_a8_sort", lambda: lists.presort(lists.build_lists(tid, schema)).write.format("noop").mode("overwrite").save())
        df.unpersist()
    seconds = {k: v for k, v in times.items() if not k.endswith("_nodes")}
    print(json.dumps({"metric": "tree_growth_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "nodes": {k: v for k, v in times.items() if k.endswith("_nodes")}, "sf": SF_DIR.rstrip("/").rpartition("sf")[2]}))
    spark.stop()


if __name__ == "__main__":
    main()
