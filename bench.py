"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from statistics import median

HERE = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, HERE)
os.environ["PYTHONPATH"] = os.pathsep.join(x for x in (HERE, os.environ.get("PYTHONPATH")) if x)


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    from treematch import workloads as w
    from treematch.operators.run import streams
    from treematch.plans.planner import match
    from treematch.sources import shred

    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    conf = {"spark.sql.shuffle.partitions": cpus, "spark.ui.enabled": "false", "spark.ui.showConsoleProgress": "false", "spark.driver.memory": "8g", "spark.sql.session.timeZone": "UTC"}
    spark = SparkSession.builder.master(f"local[{cpus}]").config(map=conf).getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")

    def noop(df) -> None:
        df.write.format("noop").mode("overwrite").save()

    took: dict[str, float] = {}
    counters: dict[str, int] = {}

    def timed(name: str, make, runs: int = 3) -> None:
        noop(make())
        times = []
        for _ in range(runs):
            t = time.time()
            noop(make())
            times.append(time.time() - t)
        took[name] = round(median(times), 3)

    # The million-node tree of six labels: region-coded once, as the sorted lists are in the published experiment.
    million = shred.random_tree(spark, 1_000_000, 2, 6).select("doc_id", "left", "right", "level", "label", "ref").cache()
    million.count()
    p6 = w.labels_path(6)
    timed("w1_scan", lambda: streams(million, p6))
    timed("w1_path6_sweep", lambda: match(million, p6, "path_sweep"))
    timed("w1_path6_sweep_segmented", lambda: match(million, p6, "path_sweep", segments=int(cpus)))
    timed("w1_path6_count_segmented", lambda: match(million, p6, "path_sweep", "count", segments=int(cpus)))
    timed("w1_path6_binary_left_deep", lambda: match(million, p6, "binary"), 1)
    small = w.heap(spark, d, 2, 10, first=65_536).select("doc_id", "left", "right", "level", "label", "ref").cache()
    small.count()
    for m in ("path_sweep", "path_mpm", "path_mpm_naive"):
        timed(f"w2_path6_{m}", lambda m=m: match(small, w.labels_path(6), m), 1)
        counters |= {f"w2_path6_{m}_{r.counter}": r.value for r in match(small, w.labels_path(6), m, "stats").collect() if r.counter in ("elements_read", "input", "answers")}
    tree_a = w.three_subtrees(spark, d, "a", 0.24).select("doc_id", "left", "right", "level", "label", "ref").cache()
    tree_b = w.three_subtrees(spark, d, "b").select("doc_id", "left", "right", "level", "label", "ref").cache()
    tree_a.count(), tree_b.count()
    for m in ("twig_sweep", "twig_by_paths"):
        timed(f"w6_twig_a_{m}", lambda m=m: match(tree_a, w.TWIG_A, m), 1)
        counters |= {f"w6_{m}_{r.counter}": r.value for r in match(tree_a, w.TWIG_A, m, "stats").collect() if r.counter in ("branch_solutions", "answers")}
    timed("w7_twig_b_twig_sweep", lambda: match(tree_b, w.TWIG_B, "twig_sweep"), 1)
    timed("w5_catalog_word", lambda: match(shred.catalog(w.tables(spark, d)), w.catalog_path("the"), "path_sweep"), 1)
    timed("w16_conv_uau", lambda: match(shred.conversation_chains(w.table(spark, d, "conversations")), w.path("user", "assistant"), "path_sweep"), 1)
    timed("events_svp_count", lambda: w.registry()[0]["events_svp_count"](spark, d), 1)
    print(json.dumps({"metric": "w1_path6_sweep_segmented", "value": took["w1_path6_sweep_segmented"], "unit": "sec", "queries": took, "counters": counters, "sf": d.rsplit("sf", 1)[-1]}))


if __name__ == "__main__":
    main()
