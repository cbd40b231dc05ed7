"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))


def main() -> None:
    from pyspark.sql import SparkSession

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from spanforest.graph import prefix
    from spanforest.operators import graft
    from spanforest.plans import planner
    from spanforest.queries import load

    def run(df) -> None:
        df.write.format("noop").mode("overwrite").save()

    # the published comparison on the graph of 4 n random edges, then on other families; ``steal_rounds`` keeps the
    # traversal distributed where its default runs the last rounds in one task
    plan = [
        ("random_4n", ("sequential_dfs", "steal", "steal_rounds", "fast", "merge", "hcs", "sv")),
        ("order_part", ("sequential_dfs", "steal", "hcs")),
        ("torus", ("sequential_dfs", "steal", "steal_rounds", "sv", "local")),
        ("torus_random", ("sequential_dfs", "steal", "sv")),
        ("mesh2d60", ("sequential_dfs", "steal")),
        ("event_chain", ("sequential_dfs", "steal", "sv")),
    ]
    options = {"steal_rounds": {"task_edges": 16_000}}
    repeats = int(os.environ.get("BENCH_REPEATS", "1"))
    times, notes = {}, {}

    def once(g, method: str, **more) -> float:
        t = time.time()
        run(planner.spanning_tree_edges(g, "steal" if method == "steal_rounds" else method, **options.get(method, {}), **more))
        return time.time() - t

    once(load(spark, "/root/testdata/sf0.001", "order_part").staged(), "fast")  # warm-up
    for name, methods in plan:
        g = load(spark, sf_dir, name).staged()
        notes[name] = {"n": g.n(), "m": g.m(), "variation": {}}
        for m in methods:
            # the headline comparison is repeated in any case
            seconds = [once(g, m) for _ in range(max(repeats, 3 if name == "random_4n" and m in ("sequential_dfs", "steal") else 1))]
            mean = sum(seconds) / len(seconds)
            times[f"{m}_{name}"] = round(mean, 3)
            notes[name]["variation"][m] = round((max(seconds) - min(seconds)) / mean, 3)
    for name, methods in plan:
        notes[name]["speedup"] = {m: round(times[f"sequential_dfs_{name}"] / times[f"{m}_{name}"], 2) for m in methods if m != "sequential_dfs"}
    # workers and sizes, on the graph of 4 n random edges
    g = load(spark, sf_dir, "random_4n").staged()
    sweeps = {"workers": {p: round(once(g, "steal", workers=p), 3) for p in (1, 4)}, "vertices": {}}
    for k in (8, 2):
        part = prefix(g, g.n() // k).staged()
        sweeps["vertices"][part.n()] = {m: round(once(part, m), 3) for m in ("sequential_dfs", "steal")}
    rounds = {}
    for name in ("event_chain", "event_chain_random"):
        g = load(spark, "/root/testdata/sf0.001", name).staged()
        rounds[name] = {"sv": graft.sv_forest(g).rounds, "hcs": graft.hcs_forest(g).rounds}
    print(json.dumps({"metric": "total_seconds", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": sf_dir.rsplit("sf", 1)[-1], "graphs": notes, "sweeps": sweeps, "rounds": rounds}))


if __name__ == "__main__":
    main()
