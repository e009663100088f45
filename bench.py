"""Headline queries over $BENCH_SF_DIR on local[$BENCH_CPUS]: one JSON line.

Answers from stored synopses (stored_*), which read no table, stand beside the exact joins of the same questions
(exact_*), the builds of the synopses (build_*) and queries that sample anew."""

from __future__ import annotations

import json
import os
import tempfile
import time

from pyspark.sql import SparkSession

HEADLINE = ["corr_join_filtered", "corr_star3_filtered", "bern_star3", "ftc_join", "sketch_join_filtered", "exact_two", "exact_star3", "var_corr_star3", "corr_heavy_join", "corr_heavy_one_pass", "w1_histogram", "w12_per_city", "w15_heavy"]


def stored(spark: SparkSession, d: str, path: str, seconds: dict[str, float]) -> None:
    from joinsize.operators.exact import exact_join_size
    from joinsize.plans.graph import plan_probabilities
    from joinsize.plans.q_sampling import STAR, TWO, tables
    from joinsize.sources.store import SynopsisStore

    asks = {"two": (TWO, "orders", 0.1, {"customer": "c_nationkey < 13"}), "star3": (STAR, "lineitem", 0.05, {"supplier": "s_nationkey < 13"})}
    attributes = {"customer": ("c_nationkey",), "supplier": ("s_nationkey",)}
    for name, (graph, anchor, p, late) in asks.items():
        store, read = SynopsisStore(spark, f"{path}/{name}"), tables(spark, d, graph)
        began = time.time()
        for t, x in plan_probabilities(graph, anchor, p).items():
            store.build(t, read[t], graph, x, seed=1, attributes=attributes.get(t, ()))
        seconds[f"build_{name}"] = round(time.time() - began, 3)
        for kind, f in (("stored", lambda: store.estimate(graph, late)), ("exact_filtered", lambda: exact_join_size(graph, read, late))):  # noqa: B023
            f().collect()
            began = time.time()
            f().collect()
            seconds[f"{kind}_{name}"] = round(time.time() - began, 3)


def main() -> None:
    from joinsize.plans.catalogue import QUERIES

    d, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "4")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false")
        .config("spark.driver.memory", "6g").config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    QUERIES["exact_two"](spark, d).collect()
    seconds: dict[str, float] = {}
    for name in HEADLINE:
        began = time.time()
        QUERIES[name](spark, d).write.format("noop").mode("overwrite").save()
        seconds[name] = round(time.time() - began, 3)
    with tempfile.TemporaryDirectory() as path:
        stored(spark, d, path, seconds)
    print(json.dumps({"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": os.path.basename(d.rstrip("/")).removeprefix("sf")}))
    spark.stop()


if __name__ == "__main__":
    main()
