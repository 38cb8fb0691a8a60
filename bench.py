"""Headline timings: prints one JSON line. BENCH_SF_DIR and BENCH_CPUS choose the tables and the cores."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import functions as F

from hopindex.operators import baselines, index, labels
from hopindex.plans.inputs import loaded, sampled_pairs
from hopindex.session import durable, local_session, ship

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))


def main() -> None:
    spark = ship(local_session(CPUS, "bench"))
    spark.sparkContext.setLogLevel("ERROR")
    took: dict[str, float] = {}
    facts: dict[str, float] = {}

    def timed(name: str, run):
        began = time.perf_counter()
        out = run()
        took[name] = round(time.perf_counter() - began, 3)
        return out

    timed("warm_up", lambda: spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count().collect())
    graphs = {name: timed(f"graph_{name}", lambda n=name: loaded(spark, SF, n)) for name in ("links", "handoff", "transitions")}
    for name, g in graphs.items():
        batched = timed(f"labels_batched_{name}", lambda g=g: labels.batched_refine(g))
        facts |= {f"{name}_{k}": v for k, v in batched.metrics.items()}
        serial = timed(f"labels_serial_{name}", lambda g=g: labels.serial_order(g))
        facts[f"{name}_entries"] = batched.entries.count()
        facts[f"{name}_entries_that_differ"] = index.diff(batched.entries, serial.entries).count()
        if name == "links":
            packed = timed("pack_links", lambda b=batched: durable(index.pack(b)))
            held = index.to_local(packed)
            pairs = durable(sampled_pairs(g))
            asked = [(r["s"], r["t"]) for r in pairs.collect()]
            timed("query_links", lambda: index.query(packed, pairs).agg(F.count("reachable")).first())
            timed("online_bfs_links", lambda g=g: baselines.online_bfs(g, pairs.orderBy("qid").limit(1000)).agg(F.count("reachable")).first())
            began = time.perf_counter()
            for s, t in asked:
                index.local_query(held, s, t)
            facts["links_local_query_s"] = (time.perf_counter() - began) / len(asked)
    took.pop("warm_up")
    print(json.dumps({"metric": "total", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "sf": SF.rstrip("/").rsplit("/", 1)[-1], "facts": facts}))
    spark.stop()


if __name__ == "__main__":
    main()
