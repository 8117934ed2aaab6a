"""Graph partitioners for the divide-and-conquer baseline; each gives (v, part)."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coreforest.operators import graph, onetask
from coreforest.plans.durable import stored


def by_hash(edges: DataFrame, vertices: DataFrame, parts: int) -> DataFrame:
    """Parts by a multiplicative hash, the same on every engine."""
    return vertices.select("v", F.expr(f"cast(pmod(pmod(v, 2147483648L) * 2654435761L, 4294967296L) div 65536L % {parts} AS int)").alias("part"))


def by_range(edges: DataFrame, vertices: DataFrame, parts: int) -> DataFrame:
    row = vertices.agg(F.min("v"), F.max("v")).first()
    low, high = row if row[0] is not None else (0, 0)
    return vertices.select("v", F.expr(f"cast((v - {low}L) div {(high - low) // parts + 1}L as int)").alias("part"))


def label_propagation(edges: DataFrame, vertices: DataFrame, parts: int, rounds: int = 5, slack: float = 1.1) -> DataFrame:
    """Vertices follow their neighbours' commonest part, less a penalty for parts near their capacity; half of them may move in a round."""
    arcs = stored(graph.arcs(edges), "arcs")
    now = stored(by_hash(edges, vertices, parts), "labels")
    n = vertices.count()
    capacity = slack * max(1, n) / parts
    for k in range(rounds):
        load = now.groupBy("part").agg((F.count(F.lit(1)) / F.lit(capacity)).alias("load"))  # one row a part
        votes = arcs.join(now.select(F.col("v").alias("dst"), "part"), "dst").groupBy(F.col("src").alias("v"), "part").agg(F.count(F.lit(1)).alias("n"))
        total = Window.partitionBy("v")
        votes = votes.withColumn("share", F.col("n") / F.sum("n").over(total)).join(F.broadcast(load), "part").withColumn("score", F.col("share") - F.col("load"))
        best = votes.groupBy("v").agg(F.max_by("part", F.struct("score", -F.col("part"))).alias("want"))
        may = F.pmod(F.xxhash64("v", F.lit(k)), F.lit(2)) == 0
        now = stored(now.join(best, "v", "left").select("v", F.when(may, F.coalesce("want", "part")).otherwise(F.col("part")).alias("part")), "labels")
    return now


def multilevel(edges: DataFrame, vertices: DataFrame, parts: int) -> DataFrame:
    """Heavy-edge matching, coarsening, greedy placement, refinement; for graphs that fit a task."""

    def solve(g: onetask.Graph) -> dict[str, np.ndarray]:
        n = len(g)
        maps, size = [], np.ones(n, np.int64)
        a, b, w = g.a, g.b, np.ones(len(g.a), np.int64)
        while n > max(64, 8 * parts):
            mate = np.full(n, -1)
            for i in np.argsort(-w, kind="stable").tolist():
                x, y = a[i], b[i]
                if mate[x] < 0 and mate[y] < 0:
                    mate[x], mate[y] = y, x
            lead = np.where(mate < 0, np.arange(n), np.minimum(mate, np.arange(n)))
            ids, to = np.unique(lead, return_inverse=True)
            if len(ids) > 0.95 * n:
                break
            maps.append(to)
            size = np.bincount(to, weights=size).astype(np.int64)
            p, q = np.minimum(to[a], to[b]), np.maximum(to[a], to[b])
            key, back = np.unique(p * np.int64(len(ids)) + q, return_inverse=True)
            w = np.bincount(back, weights=w).astype(np.int64)
            a, b, n = key // len(ids), key % len(ids), len(ids)
            inner = a != b
            a, b, w = a[inner], b[inner], w[inner]
        part = _place(n, a, b, w, size, parts)
        for to in reversed(maps):
            part = part[to]
        return {"v": g.ids, "part": part.astype(np.int32)}

    return onetask.run(edges, vertices.withColumn("c", F.lit(0)), solve, "v long, part int")


def _place(n: int, a: np.ndarray, b: np.ndarray, w: np.ndarray, size: np.ndarray, parts: int) -> np.ndarray:
    near: list[list[tuple[int, int]]] = [[] for _ in range(n)]
    for x, y, z in zip(a.tolist(), b.tolist(), w.tolist(), strict=True):
        near[x].append((y, z))
        near[y].append((x, z))
    part, load, most = np.full(n, -1), np.zeros(parts), 1.1 * size.sum() / parts
    for sweep in range(3):
        for v in np.argsort(-size, kind="stable").tolist():
            pull = np.zeros(parts)
            for x, z in near[v]:
                if part[x] >= 0:
                    pull[part[x]] += z
            if part[v] >= 0:
                load[part[v]] -= size[v]
            pull[load + size[v] > most] = -1
            best = int(np.lexsort((load, -pull))[0])
            part[v] = best
            load[best] += size[v]
    return part


def cut_size(edges: DataFrame, part: DataFrame) -> DataFrame:
    """(cut, edges): edges between parts, and all edges."""
    rows = edges.join(part.select(F.col("v").alias("u"), F.col("part").alias("pu")), "u").join(part, "v")
    return rows.agg(F.count_if(F.col("pu") != F.col("part")).alias("cut"), F.count(F.lit(1)).alias("edges"))


PARTITIONERS = {"hash": by_hash, "range": by_range, "label_propagation": label_propagation, "multilevel": multilevel}
