"""Cost and accuracy measures: phase times, speedups, work counts, graph statistics."""

from __future__ import annotations

import time
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coreforest.operators import graph, primary


class PhaseTimer:
    """with timer("forest"): ...; an action must run inside for the time to mean anything."""

    def __init__(self) -> None:
        self.seconds: dict[str, float] = {}

    @contextmanager
    def __call__(self, phase: str) -> Iterator[None]:
        began = time.perf_counter()
        try:
            yield
        finally:
            self.seconds[phase] = self.seconds.get(phase, 0.0) + time.perf_counter() - began

    def share(self) -> dict[str, float]:
        whole = sum(self.seconds.values()) or 1.0
        return {k: v / whole for k, v in self.seconds.items()}


def speedup(baseline: dict[str, float], ours: dict[str, float], phases: list[str] | None = None) -> dict[str, float]:
    """Baseline over ours for each phase in both, and for their total."""
    both = [k for k in (phases or baseline) if k in baseline and k in ours]
    out = {k: baseline[k] / max(ours[k], 1e-9) for k in both}
    out["total"] = sum(baseline[k] for k in both) / max(sum(ours[k] for k in both), 1e-9)
    return out


def graph_stats(edges: DataFrame, cores: DataFrame, nodes: DataFrame) -> DataFrame:
    """(n, m, d_avg, d_max, k_max, nodes, roots)."""
    deg = graph.degrees(edges)
    n = cores.agg(F.count(F.lit(1)).alias("n"), F.max("c").cast("int").alias("k_max"))
    m = edges.agg(F.count(F.lit(1)).alias("m"))
    d = deg.agg(F.max("deg").alias("d_max"))
    t = nodes.agg(F.count(F.lit(1)).alias("nodes"), F.count_if(F.col("parent").isNull()).alias("roots"))
    row = n.crossJoin(m).crossJoin(d).crossJoin(t)  # one row each
    return row.select("n", "m", F.round(F.try_divide(2.0 * F.col("m"), F.col("n")), 6).alias("d_avg"), "d_max", "k_max", "nodes", "roots")


def work(edges: DataFrame, cores: DataFrame) -> DataFrame:
    """(triangle_steps, triplet_steps): what motif counting looks at."""
    triplet = edges.agg((2 * F.count(F.lit(1)) + 0).alias("scans")).crossJoin(cores.agg(F.sum("c").alias("levels")))
    return primary.triangle_work(edges).crossJoin(triplet).select(F.col("work").alias("triangle_steps"), (F.col("scans") + F.coalesce("levels", F.lit(0))).alias("triplet_steps"))


def degree_quantiles(edges: DataFrame, probabilities: list[float]) -> DataFrame:
    """(probability, degree): approximate, with bounded memory."""
    found = graph.degrees(edges).agg(F.percentile_approx("deg", F.array(*[F.lit(p) for p in probabilities]), F.lit(10000)).alias("q"))
    return found.select(F.posexplode("q").alias("i", "degree")).select(F.element_at(F.array(*[F.lit(p) for p in probabilities]), F.col("i") + 1).alias("probability"), "degree")
