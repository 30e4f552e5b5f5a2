"""python experiments.py [SF_DIR] [TITLE ...]: runs the workloads (all, or those whose titles begin so) and writes what they show to EXPERIMENTS.md.

python experiments.py --cores P SF_DIR: seconds on P partitions and P cores, one JSON line.
"""

import json
import os
import subprocess
import sys
import time

from pyspark.sql import functions as F

from seedrank.operators import measures
from seedrank.plans import workloads as w
from seedrank.plans.graph import graph
from seedrank.session import build_session


def markdown(df, order: list[str]) -> str:
    rows = df.orderBy(*order).collect()
    cell = lambda x: f"{x:.5g}" if isinstance(x, float) else "-" if x is None else str(x)
    return "\n".join(["| " + " | ".join(df.columns) + " |", "| " + " | ".join("---" for _ in df.columns) + " |", *("| " + " | ".join(cell(x) for x in r) + " |" for r in rows)])


def curves(t, marks=(1, 2, 5, 11, 12, 20, 40, 60, 100)):
    """A trace at some supersteps, a row for each graph and method."""
    return t.filter(F.col("superstep").isin(*marks)).groupBy("graph", "scheme", "method").pivot("superstep", list(marks)).agg(F.first("dfc"))


def reached(t):
    return measures.reach(t.withColumn("method", F.concat_ws("/", "graph", "scheme", "method"))).groupBy("method").pivot("delta", list(measures.DELTAS)).agg(F.first("superstep"))


def scaling(sf: str) -> str:
    """A session of its own for each number of cores; a machine with fewer cores than 9 runs 9 partitions on what it has."""
    rows = []
    for p in (3, 6, 9):
        cores = min(p, os.cpu_count() or p)
        done = subprocess.run([sys.executable, __file__, "--cores", str(p), str(cores), sf], capture_output=True, text=True, check=True)
        rows += [r | {"cores": cores} for r in json.loads(done.stdout.strip().splitlines()[-1])]
    first = {(r["graph"], r["delta"]): r["seconds"] for r in rows if r["p"] == 3}
    line = lambda r: f"| {r['graph']} | {r['delta']:g} | {r['p']} | {r['cores']} | {r['superstep']} | {r['seconds']:.2f} | {r['local_s']:.2f} | {first[r['graph'], r['delta']] / r['seconds']:.2f} |"
    return "\n".join(["| graph | delta | p | cores | superstep | seconds, mean of 2 | local phase s | speed-up over p=3 |", "| --- | --- | --- | --- | --- | --- | --- | --- |", *map(line, sorted(rows, key=lambda r: (r["graph"], r["delta"], r["p"])))])


def main() -> None:
    if sys.argv[1:2] == ["--cores"]:
        p, cores, sf = int(sys.argv[2]), int(sys.argv[3]), sys.argv[4]
        spark = build_session("scaling", cores, cores)
        spark.sparkContext.setLogLevel("ERROR")
        print(json.dumps(w.w8_seconds(spark, sf, p)))
        spark.stop()
        return
    sf, only = sys.argv[1] if len(sys.argv) > 1 else "/root/testdata/sf0.01", sys.argv[2:]
    name, parts = sf.rsplit("/", 1)[-1], {}
    if only and os.path.exists("EXPERIMENTS.md"):  # the other sections stay
        with open("EXPERIMENTS.md") as f:
            parts = {x.split("\n", 1)[0]: x.split("\n", 1)[1].strip() for x in f.read().split("\n## ")[1:]}
    spark = build_session("experiments", 8, 8)
    spark.sparkContext.setLogLevel("ERROR")

    def put(title: str, make) -> None:
        if only and not any(title.startswith(o) for o in only):
            return
        began = time.time()
        title = f"{title} ({name})"
        parts[title] = make()
        print(f"{title}: {time.time() - began:.0f} s", flush=True)
        with open("EXPERIMENTS.md", "w") as f:
            f.write("# Experiments\n\nTables as each title says, local[8] but for W8. Columns that are numbers: supersteps or thresholds. Distances are to superstep 100 of `plain`.\n\n")
            f.write("\n".join(f"## {t}\n\n{x}\n" for t, x in parts.items()))

    put("W1 graphs", lambda: markdown(w.w1_graphs(spark, sf), ["graph"]))
    put("W2 successive L1 move of plain, lattice", lambda: markdown(w.w2_wobble(spark, sf).filter("superstep in (2, 10, 30, 55, 80, 99)"), ["superstep"]))
    four = w.w4_all_methods(spark, sf, 100).cache() if not only or any(o.startswith(("W3", "W4")) for o in only) else None
    put("W3, W4 distance by superstep, all methods", lambda: markdown(curves(four), ["graph", "method"]))
    put("W4 first superstep at each threshold", lambda: markdown(reached(four), ["method"]))
    five = w.w5_hub(spark, sf).cache() if not only or any(o.startswith("W5") for o in only) else None
    put("W5 hub: distance by superstep", lambda: markdown(curves(five, (1, 2, 5, 20, 40, 60)), ["scheme", "method"]))
    put("W5, W7 hub: first superstep at each threshold", lambda: markdown(reached(five), ["method"]))
    put("W6 seconds to 0.0001, seven methods, mean of 3 runs", lambda: markdown(w.w6_seconds_all_methods(spark, sf), ["graph", "method"]))
    put("W7 seconds to each threshold", lambda: markdown(w.w7_seconds_to_each_threshold(spark, sf), ["graph", "method", "delta"]))
    put("W8 seconds of seed_sized on 3, 6, 9 partitions and cores", lambda: scaling(sf))
    put("W8 supersteps of seed_sized on 3, 6, 9 partitions", lambda: markdown(w.w8_scaling(spark, sf), ["graph", "delta", "p"]))
    put("W9 seconds by phase", lambda: markdown(w.w9_phases(spark, sf), ["graph", "phase"]))
    put("W10 messages a superstep", lambda: markdown(w.w10_messages(spark, sf), ["graph"]))
    put("W11 schemes and partitions, lattice", lambda: markdown(w.w11_schemes(spark, sf), ["scheme", "p"]))
    put("W12 unit of a subgraph", lambda: markdown(w.w12_block_unit(spark, sf), ["graph", "unit"]))
    put("Graph of subgraphs, lattice", lambda: markdown(w.meta_report(graph(spark, sf, "lattice", "range", 6)), ["update"]))
    base = sf.rsplit("/", 1)[0]
    put("W13 weak scaling, lattice", lambda: markdown(w.w13_weak_scaling(spark, [f"{base}/sf0.001", f"{base}/sf0.01", f"{base}/sf0.1"]), ["vertices"]))
    spark.stop()


if __name__ == "__main__":
    main()
