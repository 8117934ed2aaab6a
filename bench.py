"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

`queries` and `value` are the engine's phases on two graphs, as in earlier rounds.  `baselines` holds the serial methods and
local searches that the phases are compared with, `ratios` baseline over ours, and `cores` our phases on fewer cores
(BENCH_CORES, default 1 and 2), each run in a session of its own.
"""

from __future__ import annotations

import json
import os
import subprocess
import sys
import time

os.environ.setdefault("PYSPARK_PYTHON", sys.executable)

from pyspark.sql import SparkSession  # noqa: E402

from coreforest import workloads  # noqa: E402
from coreforest.operators import baselines, coreness, cost, densest, forest, profile, search  # noqa: E402
from coreforest.plans.durable import stored  # noqa: E402

GRAPHS = ("part_copurchase", "geo_hierarchy_w1")


def run(sf_dir: str, cpus: str, graphs: tuple[str, ...], compare: bool) -> dict:
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.driver.memory", "4g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    times: dict[str, float] = {}
    serial: dict[str, float] = {}
    ratios: dict[str, float] = {}
    rate: dict[str, float] = {}

    def timed(name, make, into=times):
        began = time.perf_counter()
        out = make()
        into[name] = round(time.perf_counter() - began, 3)
        return out

    # workers are up before anything is timed, for our methods and the serial ones alike
    spark.range(0, 1000, 1, int(cpus)).mapInArrow(lambda batches: batches, "id long").count()
    for g in graphs:
        edges = timed(f"edges__{g}", lambda g=g: stored(workloads.edges(spark, sf_dir, g), "edges"))
        m = edges.count()
        cores = timed(f"coreness__{g}", lambda edges=edges: stored(coreness.coreness(edges), "cores"))

        def build(method, edges=edges, cores=cores):
            nodes, membership = method(edges, cores)
            return stored(nodes, "nodes"), stored(membership, "membership")

        nodes, membership = timed(f"forest__{g}", lambda: build(forest.build))
        timed(f"forest_priority_search__{g}", lambda: build(baselines.priority_search_forest))
        timed(f"union_floor__{g}", lambda edges=edges: baselines.union_floor(edges).count())
        near = timed(f"profile__{g}", lambda edges=edges, cores=cores: stored(profile.compute(edges, cores), "profile"))
        for metric in ("average_degree", "conductance"):
            timed(f"type_a_{metric}__{g}", lambda metric=metric: search.best_core(edges, membership, nodes, metric, near).collect())
        if g == "geo_hierarchy_w1":
            timed(f"type_b_clustering__{g}", lambda: search.best_core(edges, membership, nodes, "clustering", near).collect())
            timed(f"best_k__{g}", lambda: search.best_k(edges, membership, "average_degree", near).collect())
            timed(f"max_core__{g}", lambda: densest.max_core(edges, cores).collect())
        rate[g] = round(m / times[f"forest__{g}"])
        if compare:
            timed(f"coreness_serial__{g}", lambda: stored(baselines.serial_peel(edges), "cores"), serial)
            timed(f"coreness_hindex__{g}", lambda: stored(coreness.hindex(edges), "cores"), serial)
            timed(f"coreness_bands__{g}", lambda: stored(coreness.peel_bucketed(edges), "cores"), serial)
            timed(f"local_parents__{g}", lambda: stored(baselines.local_parents(edges, membership), "parents"), serial)
            timed(f"serial_scores__{g}", lambda: stored(baselines.descending_scores(edges, membership), "scores"), serial)
            ours = {"coreness": times[f"coreness__{g}"], "forest": times[f"forest__{g}"], "search": times[f"profile__{g}"] + times[f"type_a_average_degree__{g}"]}
            theirs = {"coreness": serial[f"coreness_serial__{g}"], "forest": times[f"forest_priority_search__{g}"], "search": serial[f"serial_scores__{g}"]}
            ratios |= {f"{phase}__{g}": round(x, 3) for phase, x in cost.speedup(theirs, ours).items()}
            ratios[f"union_floor__{g}"] = round(times[f"union_floor__{g}"] / times[f"forest__{g}"], 3)
            ratios[f"local_parents__{g}"] = round(serial[f"local_parents__{g}"] / times[f"forest__{g}"], 3)
    spark.stop()
    return {"queries": times, "edges_per_sec_forest": rate, "baselines": serial, "ratios": ratios}


def main() -> None:
    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    if "BENCH_ONLY" in os.environ:  # a run on fewer cores, for the parent
        print(json.dumps(run(sf_dir, os.environ["BENCH_CPUS"], (os.environ["BENCH_ONLY"],), False)["queries"]))
        return
    out = run(sf_dir, os.environ.get("BENCH_CPUS", "4"), GRAPHS, True)
    few = {}
    for n in os.environ.get("BENCH_CORES", "1,2").split(","):
        child = subprocess.run([sys.executable, __file__], env=os.environ | {"BENCH_CPUS": n, "BENCH_ONLY": "geo_hierarchy_w1"}, capture_output=True, text=True, timeout=600, check=False)
        few[n] = json.loads(child.stdout.strip().splitlines()[-1]) if child.returncode == 0 and child.stdout.strip() else {"failed": child.returncode}
    print(json.dumps({"metric": "core hierarchy: graph, coreness, forest, search", "value": round(sum(out["queries"].values()), 3), "unit": "sec", **out, "cores": few, "sf": os.path.basename(sf_dir.rstrip("/")).removeprefix("sf")}))


if __name__ == "__main__":
    main()
