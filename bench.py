"""Headline queries: load, match, count, at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

``python bench.py --grid`` repeats the operational and whole-graph workloads on 1, 2, 4 and all cores and prints the
speed-ups as well (each core count in a process of its own).
"""

from __future__ import annotations

import json
import os
import statistics
import subprocess
import sys
import time

HERE = os.path.dirname(os.path.abspath(__file__))
SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "8"))
REPS = int(os.environ.get("BENCH_REPS", "3"))


def session():
    from pyspark.sql import SparkSession

    os.environ["PYTHONPATH"] = os.pathsep.join([HERE, os.environ.get("PYTHONPATH", "")])
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", str(CPUS))
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def workloads() -> dict[str, tuple[str, str, str, dict]]:
    """name -> text, vertex rule, edge rule, options."""
    from patternspark import workloads as w
    from patternspark.model import HOMO, ISO
    from patternspark.sources.commerce import SELECTIVITY

    out = {}
    for level, (prop, value) in SELECTIVITY.items():
        out[f"w1_{level}"] = (w.W1.format(prop), HOMO, ISO, {"params": {"x": value}})
        out[f"w2_{level}"] = (w.W2.format(prop), HOMO, ISO, {"params": {"x": value}})
        out[f"w3_{level}"] = (w.W3.format(f" WHERE c1.{prop} = $x"), HOMO, ISO, {"params": {"x": value}})
    out |= {"w4": (w.W4, HOMO, ISO, {}), "w5": (w.W5, HOMO, ISO, {}), "w6": (w.W6, HOMO, ISO, {}), "w7": (w.W7, HOMO, ISO, {}), "w9": (w.W9, HOMO, ISO, {})}
    out["w15"] = ("MATCH (c:Customer)-[:placed]->(o:Order)-[:contains]->(p:Part)-[:suppliedBy]->(s:Supplier) RETURN *", HOMO, ISO, {})
    out["w16"] = ("MATCH (a:Customer)-[:mentions]->(b:Customer)-[:mentions]->(c:Customer) RETURN *", HOMO, HOMO, {})
    return out


def main() -> None:
    spark = session()
    from patternspark.model import PropertyGraph
    from patternspark.sources.commerce import commerce

    graph = PropertyGraph(commerce(spark, SF_DIR))
    seconds, matches = {}, {}
    for name, (text, v, e, options) in workloads().items():
        graph.match(text, v, e, **options).count()  # statistics are pre-computed, code is compiled
        took = []
        for _ in range(REPS):
            spark.catalog.clearCache()
            began = time.perf_counter()
            matches[name] = graph.match(text, v, e, **options).count()
            took.append(time.perf_counter() - began)
        seconds[name] = round(statistics.mean(took), 3)
    print(json.dumps({"metric": "sum of mean seconds to load, match and count", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "matches": matches, "sf": SF_DIR.rsplit("sf", 1)[-1], "cpus": CPUS}))


def grid() -> None:
    runs = {}
    for cpus in sorted({1, 2, 4, CPUS}):
        done = subprocess.run([sys.executable, __file__], env=os.environ | {"BENCH_CPUS": str(cpus)}, capture_output=True, text=True, check=True)
        runs[cpus] = json.loads(done.stdout.strip().splitlines()[-1])["queries"]
    base = runs[1]
    print(json.dumps({"seconds": runs, "speedup": {c: {q: round(base[q] / s, 2) for q, s in r.items()} for c, r in runs.items()}}))


if __name__ == "__main__":
    grid() if "--grid" in sys.argv else main()
