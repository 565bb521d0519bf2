"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

queries: seconds to build each store (number, fold, index, cut blocks), of each query class on the block engine, cold
and warm, and of the item codec's scan for the classes it can answer. relations: the published relations, measured here.
"""

from __future__ import annotations

import json
import os
import sys
import time

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
CORPORA = ("line_table", "order_book", "library", "feed", "dialogue")


def main() -> None:
    from pyspark.sql import SparkSession

    from treestore import measures
    from treestore.baselines import item
    from treestore.io import materialize
    from treestore.plans.evaluate import Evaluator
    from treestore.plans.language import parse
    from treestore.store import store_of
    from treestore.workloads import CLASSES

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.driver.memory", os.environ.get("BENCH_MEMORY", "12g"))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")

    def seconds(f) -> float:
        at = time.perf_counter()
        f().write.format("noop").mode("overwrite").save()
        return round(time.perf_counter() - at, 3)

    spark.range(10).groupBy("id").count().collect()
    store_of(spark, os.path.join(os.path.dirname(SF_DIR), "sf0.001"), "feed").query("//error/k").collect()
    queries: dict[str, float] = {}
    cold, warm, codec, ratios = [], [], [], {}
    for corpus in CORPORA:
        at = time.perf_counter()
        s = store_of(spark, SF_DIR, corpus)
        s.blocks.count(), s.bare.count()
        queries[f"build_{corpus}"] = round(time.perf_counter() - at, 3)
        at = time.perf_counter()
        tables = item.code_tables(s.nodes)
        items = materialize(item.item_encode(s.nodes, tables), "bench-items")
        queries[f"build_item_{corpus}"] = round(time.perf_counter() - at, 3)
        for k, text in enumerate(CLASSES[corpus], 1):
            query = parse(text)
            queries[f"q{k}_{corpus}_cold"] = a = seconds(lambda: s.query(text))  # noqa: B023
            pool = s.keep_decoded()  # warm: other queries on the same names have gone before
            e = Evaluator(s)
            e.result(query)
            for eid in sorted({eid for eid, _, _ in e.touched}):
                seconds(lambda: s.query(f"//{s.names[eid - 1]}"))  # noqa: B023
            queries[f"q{k}_{corpus}_warm"] = b = seconds(lambda: s.query(text))  # noqa: B023
            pool.close()
            if k <= 3:
                queries[f"q{k}_{corpus}_item"] = c = seconds(lambda: item.item_query(s, items, tables, query))  # noqa: B023
                cold.append(a), warm.append(b), codec.append(c)
        ratios[corpus] = {r["method"]: round(r["ratio"], 2) for r in measures.compression(s).collect()}
    mean = {m: round(sum(r[m] for r in ratios.values()) / len(ratios), 2) for m in ("msi", "msi_with_index", "whole_file", "container", "item")}
    relations = {
        "speedup_over_item_cold": round(measures.speedup_ratio_of_sums(cold, codec), 2),
        "speedup_over_item_warm": round(measures.speedup_ratio_of_sums(warm, codec), 2),
        "warm_over_cold": round(measures.speedup_ratio_of_sums([v for k, v in queries.items() if k.endswith("_warm")], [v for k, v in queries.items() if k.endswith("_cold")]), 2),
        "mean_of_ratios_cold": round(measures.mean_of_ratios(cold, codec), 2),
        "build_item_over_build_msi": round(sum(queries[f"build_item_{c}"] for c in CORPORA) / sum(queries[f"build_{c}"] for c in CORPORA), 2),
        "ratio_percent_mean": mean,
        "ratio_percent": ratios,
    }
    total = round(sum(v for k, v in queries.items() if "_item" not in k), 3)
    print(json.dumps({"metric": "build and query five tree views", "value": total, "unit": "sec", "queries": queries, "sf": os.path.basename(SF_DIR.rstrip("/")).removeprefix("sf"), "relations": relations}))
    sys.stdout.flush()
    spark.stop()


if __name__ == "__main__":
    main()
