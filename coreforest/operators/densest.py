"""Densest subgraph: the best k-core by average degree (at least half the optimum) and what it is compared with."""

from __future__ import annotations

from collections import deque

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coreforest.operators import baselines, graph, onetask, search
from coreforest.plans.durable import remove, stored


def best_average_degree(edges: DataFrame, membership: DataFrame, nodes: DataFrame, profile: DataFrame | None = None) -> DataFrame:
    return search.best_core(edges, membership, nodes, "average_degree", profile)


def best_average_degree_serial(edges: DataFrame, membership: DataFrame, nodes: DataFrame) -> DataFrame:
    """The same core from the serial descending scorer."""
    scores = baselines.descending_scores(edges, membership).join(nodes.select("pivot", "k", "parent"), "pivot")
    return search.best(scores.withColumn("average_degree", F.col("m2") / F.col("n")), "average_degree")


def max_core(edges: DataFrame, cores: DataFrame) -> DataFrame:
    """(pivot, k, n, m2, average_degree): the densest connected piece of the k_max-core, a half-approximation."""
    from coreforest.operators.cores import k_cores

    top = cores.agg(F.max("c")).first()[0]
    if top is None:
        return cores.select(F.col("v").alias("pivot"), F.col("c").alias("k"), F.lit(0).alias("n"), F.lit(0).alias("m2"), F.lit(0.0).alias("average_degree")).limit(0)
    found = stored(k_cores(edges, cores, top), "maxcore")
    pair = edges.join(found.select(F.col("v").alias("u"), "pivot"), "u").join(found.select("v", F.col("pivot").alias("other")), "v").where("pivot = other")
    m = pair.groupBy("pivot").agg((2 * F.count(F.lit(1))).alias("m2"))
    n = found.groupBy("pivot").agg(F.count(F.lit(1)).alias("n"))
    rows = n.join(m, "pivot", "left").select("pivot", F.lit(top).cast("int").alias("k"), "n", F.coalesce("m2", F.lit(0)).alias("m2"))
    rows = rows.withColumn("average_degree", F.col("m2") / F.col("n"))
    return rows.orderBy(F.round("average_degree", 9).desc(), "pivot").limit(1)


def batch_peel(edges: DataFrame, eps: float = 0.1) -> DataFrame:
    """(n, m, average_degree): the best of the graphs met while removing all vertices of degree at most (1 + eps) times
    the average; O(log n / eps) rounds, within 2 (1 + eps) of the optimum density."""
    now, best = stored(edges, "peel"), None
    while True:
        deg = graph.degrees(now)
        row = deg.agg(F.count(F.lit(1)), F.sum("deg")).first()
        if not row[0]:
            break
        average = row[1] / row[0]
        if best is None or average > best[2]:
            best = (row[0], row[1] // 2, average)
        stay = stored(deg.where(F.col("deg") > (1 + eps) * average).select("v"), "stay")
        new = stored(now.join(stay.withColumnRenamed("v", "u"), "u", "left_semi").join(stay, "v", "left_semi").select("u", "v"), "peel")
        remove(now)
        now = new
    return edges.sparkSession.createDataFrame([best] if best else [], "n long, m long, average_degree double")


def _greedy(g: onetask.Graph) -> dict[str, np.ndarray]:
    import heapq

    deg = np.diff(g.off).tolist()
    heap = [(d, v) for v, d in enumerate(deg)]
    heapq.heapify(heap)
    gone, n, m, best = [False] * len(g), len(g), len(g.a), (0.0, 0, 0)
    while heap:
        d, v = heapq.heappop(heap)
        if gone[v] or d != deg[v]:
            continue
        best = max(best, (2 * m / n, n, m))
        gone[v] = True
        n, m = n - 1, m - d
        for w in g.nbrs(v):
            if not gone[w]:
                deg[w] -= 1
                heapq.heappush(heap, (deg[w], w))
    return {"n": np.array([best[1]]), "m": np.array([best[2]]), "average_degree": np.array([best[0]])}


def greedy(edges: DataFrame) -> DataFrame:
    """(n, m, average_degree): one vertex of least degree at a time, serially; a half-approximation."""
    return onetask.run(edges, None, _greedy, "n long, m long, average_degree double")


def _flow(n: int, arcs: list[tuple[int, int, float]], s: int, t: int) -> set[int]:
    """The source side of a minimum cut, by blocking flows."""
    to, cap, head = [], [], [[] for _ in range(n)]
    for a, b, c in arcs:
        head[a].append(len(to))
        to.append(b)
        cap.append(c)
        head[b].append(len(to))
        to.append(a)
        cap.append(0.0)
    while True:
        level = [-1] * n
        level[s] = 0
        todo = deque([s])
        while todo:
            x = todo.popleft()
            for e in head[x]:
                if cap[e] > 1e-9 and level[to[e]] < 0:
                    level[to[e]] = level[x] + 1
                    todo.append(to[e])
        if level[t] < 0:
            return {x for x in range(n) if level[x] >= 0}
        at = [0] * n
        path: list[int] = []
        x = s
        while True:
            if x == t:
                push = min(cap[e] for e in path)
                for e in path:
                    cap[e] -= push
                    cap[e ^ 1] += push
                cut = next(i for i, e in enumerate(path) if cap[e] <= 1e-9)
                x = to[path[cut] ^ 1]
                del path[cut:]
                continue
            while at[x] < len(head[x]):
                e = head[x][at[x]]
                if cap[e] > 1e-9 and level[to[e]] == level[x] + 1:
                    break
                at[x] += 1
            if at[x] < len(head[x]):
                path.append(head[x][at[x]])
                x = to[path[-1]]
            elif path:
                x = to[path.pop() ^ 1]
                at[x] += 1
            else:
                break


def exact_flow(edges: DataFrame) -> DataFrame:
    """(n, m, average_degree) of a densest subgraph by parametric minimum cuts in one task; for small graphs."""

    def solve(g: onetask.Graph) -> dict[str, np.ndarray]:
        n, m = len(g), len(g.a)
        best, density = set(range(n)), m / max(1, n)
        while True:  # edges are nodes n .. n + m - 1, then source and target
            s, t = n + m, n + m + 1
            arcs = [(s, n + i, 1.0) for i in range(m)] + [(n + i, int(x), float("inf")) for i in range(m) for x in (g.a[i], g.b[i])] + [(x, t, density) for x in range(n)]
            side = {x for x in _flow(n + m + 2, arcs, s, t) if x < n}
            inside = sum(1 for a, b in zip(g.a.tolist(), g.b.tolist(), strict=True) if a in side and b in side)
            if not side or inside / len(side) <= density + 1e-9:
                break
            best, density = side, inside / len(side)
        return {"n": np.array([len(best)]), "m": np.array([round(density * len(best))]), "average_degree": np.array([2 * density])}

    return onetask.run(edges, None, solve, "n long, m long, average_degree double", limit=200_000)


def quality(edges: DataFrame, cores: DataFrame, membership: DataFrame, nodes: DataFrame) -> DataFrame:
    """(method, average_degree, n): the ways side by side."""
    rows = [
        ("best_core", best_average_degree(edges, membership, nodes).select("average_degree", "n")),
        ("max_core", max_core(edges, cores).select("average_degree", "n")),
        ("greedy", greedy(edges).select("average_degree", "n")),
        ("batch_peel", batch_peel(edges).select("average_degree", "n")),
    ]
    out = None
    for name, df in rows:
        df = df.select(F.lit(name).alias("method"), F.round("average_degree", 6).alias("average_degree"), F.col("n").cast("long").alias("n"))
        out = df if out is None else out.unionByName(df)
    return out
