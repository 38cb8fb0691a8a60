"""Experiment 5: the same runs by sessions of more and more cores. python -m hopindex.plans.cores SF_DIR GRAPHS CORES

Each number of cores is a process of its own, since a session's cores are fixed at its start. Prints the tidy table as JSON
lines. On a cluster the same is done by submitting hopindex.plans.cores --one with more and more executors.
"""

from __future__ import annotations

import json
import subprocess
import sys

from hopindex.plans import workloads
from hopindex.plans.inputs import loaded
from hopindex.session import local_session


def one(sf: str, names: list[str], cores: int, cutoff_s: float) -> list[tuple[str, str, float]]:
    """(graph, method, index seconds) with so many cores."""
    spark = local_session(cores, "cores")
    spark.sparkContext.setLogLevel("ERROR")
    out = []
    for name in names:
        g = loaded(spark, sf, name)
        for method in workloads.METHODS:
            rows, _ = workloads._built(spark, name, g, method, cutoff_s)
            out.append((name, method, rows[0][3]))
    spark.stop()
    return out


def run(sf: str, names: list[str], cores: list[int], cutoff_s: float = 7200) -> dict[tuple[str, str], dict[int, float]]:
    times: dict[tuple[str, str], dict[int, float]] = {}
    for c in cores:
        said = subprocess.run([sys.executable, "-m", __spec__.name, "--one", sf, ",".join(names), str(c), str(cutoff_s)], check=True, capture_output=True, text=True).stdout
        for name, method, seconds in json.loads(said.strip().rsplit("\n", 1)[-1]):
            times.setdefault((name, method), {})[c] = seconds
    return times


def main(args: list[str]) -> None:
    if args[0] == "--one":
        print(json.dumps(one(args[1], args[2].split(","), int(args[3]), float(args[4]))))
        return
    times = run(args[0], args[1].split(","), [int(c) for c in args[2].split(",")], float(args[3]) if len(args) > 3 else 7200)
    spark = local_session(1, "cores")
    for r in workloads.exp5(times, spark).collect():
        print(json.dumps(r.asDict()))


if __name__ == "__main__":
    main(sys.argv[1:])
