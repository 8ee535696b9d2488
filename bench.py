"""Headline searches at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

from pyspark.sql import SparkSession

from tuplescout.plans.explore import best_first, breadth_first, exhaustive
from tuplescout.sources.graph import graph_of
from tuplescout.workloads.intents import discovered, example, fixed_intent, hub


def main() -> None:
    sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
    spark = (SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "6g").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", cpus)
             .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    times, facts = {}, {}

    def timed(name: str, f):
        began = time.perf_counter()
        out = f()
        times[name] = round(time.perf_counter() - began, 3)
        print(f"{name}: {times[name]} s", file=sys.stderr)
        return out

    graph = timed("graph_build", lambda: graph_of(spark, sf_dir))
    counts = timed("graph_stats", graph.counts)
    timed("near_build", graph.near)
    facts["edges"], facts["labels"] = sum(counts.values()), len(counts)
    for w, name in (("W-KEY", "key"), ("W-TRADE", "trade"), ("W-PS", "ps")):
        intent = timed(f"intent_{name}", lambda w=w: fixed_intent(graph, example(sf_dir, w), w))
        best = timed(f"topk_{name}", lambda i=intent: best_first(graph, i, 10))
        facts[f"topk_{name}"] = best.stats | {"seconds": round(best.stats["seconds"], 3)}
        if w != "W-PS":  # the pair's baselines store hundreds of millions of rows there
            other = timed(f"exhaustive_{name}", lambda i=intent: exhaustive(graph, i, 10))
            facts[f"same_{name}"] = [r[0] for r in other.rows] == [r[0] for r in best.rows]
        if w == "W-KEY":
            timed(f"breadth_first_{name}", lambda i=intent: breadth_first(graph, i, 10))
    for w in ("W-B", "W-TRADE"):
        intent = timed(f"discover_{w[2:].lower()}", lambda w=w: discovered(graph, example(sf_dir, w), m=8))
        facts[f"intent_{w[2:].lower()}"] = {"edges": len(intent.edges), "weight": round(intent.score(intent.full), 4)}
    for mode in ("exact", "fused"):
        facts[f"hub_{mode}"] = timed(f"hub_{mode}", lambda mode=mode: hub(spark, sf_dir, mode))
    total = sum(times.values())
    print(json.dumps({"metric": "headline searches", "value": round(total, 3), "unit": "sec", "queries": times, "sf": float(name) if (name := os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")).replace(".", "").isdigit() else name, "facts": facts}))


if __name__ == "__main__":
    main()
