"""The serial and divide-and-conquer methods that the engine is compared with."""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coreforest.operators import forest, graph, onetask, partitioners, unionfind
from coreforest.operators.forest import Forest, _nodes
from coreforest.plans.durable import stored


# --- coreness --------------------------------------------------------------------------------------------------------


def _bins(g: onetask.Graph) -> np.ndarray:
    """Smallest-degree removal with vertices sorted in bins; a removed vertex's neighbours move down one bin."""
    n = len(g)
    deg = np.diff(g.off).tolist()
    order = np.argsort(deg, kind="stable").tolist()
    where = [0] * n
    for i, v in enumerate(order):
        where[v] = i
    first = np.searchsorted(np.array(deg)[order], np.arange(max(deg, default=0) + 2)).tolist()
    for i in range(n):
        v = order[i]
        for w in g.nbrs(v):
            if deg[w] > deg[v]:
                d, at = deg[w], where[w]
                front = max(first[d], i + 1)
                other = order[front]
                order[at], order[front] = other, w
                where[other], where[w] = at, front
                first[d] = front + 1
                deg[w] -= 1
    return np.array(deg)


def serial_peel(edges: DataFrame) -> DataFrame:
    """(v, c) in O(m) in one task."""
    return onetask.run(edges, None, lambda g: {"v": g.ids, "c": _bins(g).astype(np.int32)}, "v long, c int")


# --- construction ----------------------------------------------------------------------------------------------------


def search_forest(g: onetask.Graph) -> tuple[list[int], dict[int, int | None]]:
    """(node of each vertex, parent of each node), nodes as numbers: priority search from a vertex of each component.

    The unvisited neighbour with the strongest link (smaller coreness of its ends) comes next.  Open nodes form a chain;
    a weaker link closes the deeper ones, and a denser vertex opens a node of its own.
    """
    c = g.c.tolist()
    node_of, level, parent = [-1] * len(g), [], {}

    def opened(k: int) -> int:
        level.append(k)
        parent[len(level) - 1] = None
        return len(level) - 1

    for start in range(len(g)):
        if node_of[start] >= 0:
            continue
        chain: list[int] = []
        heap = [(-c[start], start)]
        while heap:
            link, v = heapq.heappop(heap)
            if node_of[v] >= 0:
                continue
            while chain and level[chain[-1]] > -link:
                closed = chain.pop()
                if not chain or level[chain[-1]] < -link:
                    chain.append(opened(-link))
                parent[closed] = chain[-1]
            if not chain or c[v] > level[chain[-1]]:
                chain.append(opened(c[v]))
            node_of[v] = chain[-1]
            for w in g.nbrs(v):
                if node_of[w] < 0:
                    heapq.heappush(heap, (-min(c[v], c[w]), w))
        for low, high in zip(chain, chain[1:], strict=False):
            parent[high] = low
    return node_of, parent


def _pivoted(g: onetask.Graph, node_of: list[int], parent: dict[int, int | None]) -> dict[str, np.ndarray]:
    pivot: dict[int, int] = {}
    for v in range(len(g)):
        pivot.setdefault(node_of[v], v)  # ids ascend, and a node's own vertices share one coreness
    up = [parent[node_of[v]] for v in range(len(g))]
    ids = g.ids
    return {"v": ids, "c": g.c.astype(np.int32), "pivot": ids[[pivot[x] for x in node_of]], "parent": pa.array([None if p is None else int(ids[pivot[p]]) for p in up], pa.int64())}


FOREST = "v long, c int, pivot long, parent long"


def _split(solved: DataFrame) -> Forest:
    solved = stored(solved, "forest")
    return _nodes(solved.select("v", "c", "pivot"), solved.where("v = pivot").select("pivot", "parent")), solved.select("v", "c", "pivot")


def priority_search_forest(edges: DataFrame, cores: DataFrame) -> Forest:
    """The serial O(m) builder, in one task."""
    return _split(onetask.run(edges, cores, lambda g: _pivoted(g, *search_forest(g)), FOREST))


def union_floor(edges: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    """Components of all edges, by the builder's own reduction without levels and pivots: the least that it has to do."""

    def last(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [b for b in batches if b.num_rows]
        if parts:
            u, v = (np.concatenate([p.column(c).to_numpy() for p in parts]) for c in ("u", "v"))
            ids, comp = unionfind.components(u, v)
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(comp)], names=["v", "comp"])

    found = forest.reduced(edges.select("u", "v", F.lit(0).alias("w"))).mapInArrow(last, "v long, comp long")
    if vertices is None:
        return found
    return vertices.select("v").join(found, "v", "left").select("v", F.coalesce("comp", "v").alias("comp"))


def local_core(edges: DataFrame, cores: DataFrame, v: int) -> DataFrame:
    """(v): the k-core of a vertex at its own coreness, by a frontier of joins."""
    row = cores.where(F.col("v") == v).select("c").first()
    if row is None:
        return cores.select("v").limit(0)
    inside = cores.where(F.col("c") >= row[0]).select("v")
    arcs = graph.arcs(edges)
    arcs = stored(arcs.join(inside.withColumnRenamed("v", "src"), "src", "left_semi").join(inside.withColumnRenamed("v", "dst"), "dst", "left_semi"), "arcs")
    seen = stored(cores.where(F.col("v") == v).select("v"), "seen")
    front = seen
    while front.limit(1).count():
        new = arcs.join(front.withColumnRenamed("v", "src"), "src", "left_semi").select(F.col("dst").alias("v")).distinct()
        front = stored(new.join(seen, "v", "left_anti"), "front")
        seen = stored(seen.unionByName(front), "seen")
    return seen


def _reach(g: onetask.Graph, v: int, k: int) -> list[int]:
    seen, todo = {v}, [v]
    while todo:
        for w in g.nbrs(todo.pop()):
            if w not in seen and g.c[w] >= k:
                seen.add(w)
                todo.append(w)
    return list(seen)


def local_parents(edges: DataFrame, membership: DataFrame) -> DataFrame:
    """(pivot, parent): every parent link by a local search from every node, densest last; the costly way."""

    def links(g: onetask.Graph) -> dict[str, np.ndarray]:
        node = np.searchsorted(g.ids, g.c)  # the value that goes along is the pivot
        core = _bins(g)
        g.c = core
        parent = {}
        for p in sorted(set(node.tolist()), key=lambda p: core[p]):
            for w in _reach(g, p, core[p]):
                if node[w] != p:
                    parent[int(node[w])] = p  # denser searches come later and overwrite
        pivots = sorted(set(node.tolist()))
        return {"pivot": g.ids[pivots], "parent": pa.array([int(g.ids[parent[p]]) if p in parent else None for p in pivots], pa.int64())}

    return onetask.run(edges, membership, links, "pivot long, parent long", value="pivot")



def partition_merge_forest(edges: DataFrame, cores: DataFrame, parts: int = 4, partitioner: str = "hash") -> Forest:
    """Divide and conquer: a forest inside each part, then merging and parents by local searches.

    Merging and parents run in one task, since every local search may cross all parts; this is why the design is slow.
    """
    part = stored(partitioners.PARTITIONERS[partitioner](edges, cores.select("v"), parts), "parts")
    inside = edges.join(part.select(F.col("v").alias("u"), F.col("part").alias("pu")), "u").join(part, "v").where("pu = part").select("part", "u", "v")
    rows = inside.select("part", F.lit(0).alias("kind"), F.col("u").alias("x"), F.col("v").alias("y"))
    rows = rows.unionByName(cores.join(part, "v").select("part", F.lit(1).alias("kind"), F.col("v").alias("x"), F.col("c").cast("long").alias("y")))

    def partial(table: pa.Table) -> pa.Table:
        kind, x, y = (table.column(c).to_numpy() for c in ("kind", "x", "y"))
        g = onetask.Graph(x[kind == 0], y[kind == 0], x[kind == 1], y[kind == 1])
        out = _pivoted(g, *search_forest(g))
        return pa.table({"v": out["v"], "partial": out["pivot"]})

    partials = stored(rows.groupBy("part").applyInArrow(partial, "v long, partial long"), "partials")

    def merge(g: onetask.Graph) -> dict[str, np.ndarray]:
        piece = np.searchsorted(g.ids, g.c)
        g.c = _bins(g)
        core, pivot, parent = g.c, {}, {}
        for p in sorted(set(piece.tolist()), key=lambda p: (core[p], p)):
            if p in pivot:
                continue
            found = _reach(g, p, core[p])
            low = min(piece[w] for w in found if core[w] == core[p])
            for w in found:
                if core[w] == core[p]:
                    pivot[int(piece[w])] = int(low)
                else:
                    parent[int(piece[w])] = int(low)
        own = [pivot[int(q)] for q in piece]
        up = [parent.get(int(q)) for q in piece]
        # partial nodes that merged share one parent
        return {"v": g.ids, "c": core.astype(np.int32), "pivot": g.ids[own], "parent": pa.array([None if q is None else int(g.ids[q]) for q in up], pa.int64())}

    return _split(onetask.run(edges, partials, merge, FOREST, value="partial"))


# --- search ----------------------------------------------------------------------------------------------------------


def descending_scores(edges: DataFrame, membership: DataFrame) -> DataFrame:
    """(pivot, n, m2, b, tri, trip) of every k-core, serially from the densest level down, reusing denser results."""

    def score(g: onetask.Graph) -> dict[str, np.ndarray]:
        node = np.searchsorted(g.ids, g.c)
        core = _bins(g)
        sets = {v: set(g.nbrs(v)) for v in range(len(g))}
        total: dict[int, list[int]] = {}
        top: dict[int, int] = {}  # the present k-core of each node that has been scored

        def find(p: int) -> int:
            while top[p] != p:
                p = top[p]
            return p

        for k in sorted(set(core.tolist()), reverse=True):
            shell = np.flatnonzero(core == k).tolist()
            for v in shell:
                p = int(node[v])
                row = total.setdefault(p, [0, 0, 0, 0, 0])
                top.setdefault(p, p)
                higher = [w for w in g.nbrs(v) if core[w] > k]
                same = [w for w in g.nbrs(v) if core[w] == k]
                row[0] += 1
                row[1] += 2 * len(higher) + len(same)
                row[2] += len(sets[v]) - 2 * len(higher) - len(same)
                up = [w for w in higher + same if core[w] > k or w > v]
                row[3] += sum(1 for i, w in enumerate(up) for x in up[i + 1 :] if x in sets[w])
                d = len(higher) + len(same)
                row[4] += d * (d - 1) // 2
                for w in higher:  # a centre above gains its pairs with the shell
                    inside = sum(1 for x in sets[w] if core[x] > k or (core[x] == k and x < v))
                    row[4] += inside
            for v in shell:
                for w in g.nbrs(v):
                    if core[w] > k:
                        child, p = find(int(node[w])), int(node[v])
                        if child != find(p):
                            top[child] = find(p)
                            total[find(p)] = [a + b for a, b in zip(total[find(p)], total[child], strict=True)] if child != p else total[p]
        pivots = sorted(total)
        columns = list(zip(*[total[p] for p in pivots], strict=True))
        return {"pivot": g.ids[pivots], **{c: np.array(x, np.int64) for c, x in zip(("n", "m2", "b", "tri", "trip"), columns, strict=True)}}

    return onetask.run(edges, membership, score, "pivot long, n long, m2 long, b long, tri long, trip long", value="pivot")


def brute_force_primary(edges: DataFrame, expanded: DataFrame) -> DataFrame:
    """(core, n, m2, b, tri, trip) by counting inside each expanded core (core, v); for tests."""
    arcs = graph.arcs(edges)
    deg = graph.degrees(edges, expanded.select("v").distinct())
    inside = expanded.join(arcs, F.col("v") == F.col("src")).join(expanded.select(F.col("core").alias("core2"), F.col("v").alias("dst2")), (F.col("core") == F.col("core2")) & (F.col("dst") == F.col("dst2")), "left")
    per = inside.groupBy("core", "v").agg(F.count("dst2").alias("d"))
    flat = expanded.join(deg, "v").join(per, ["core", "v"], "left").withColumn("d", F.coalesce("d", F.lit(0)))
    flat = flat.groupBy("core").agg(F.count(F.lit(1)).alias("n"), F.sum("d").alias("m2"), F.sum(F.col("deg") - F.col("d")).alias("b"), F.sum(F.expr("d * (d - 1) div 2")).alias("trip"))
    x, y = edges.select(F.col("u").alias("x"), F.col("v").alias("y")), edges.select(F.col("u").alias("y"), F.col("v").alias("z"))
    three = x.join(y, "y").join(edges.select(F.col("u").alias("x"), F.col("v").alias("z")), ["x", "z"])
    for c in "xyz":
        side = expanded.select(F.col("core").alias("core") if c == "x" else F.col("core").alias(f"core_{c}"), F.col("v").alias(c))
        three = three.join(side, c) if c == "x" else three.join(side, [c]).where(f"core = core_{c}").drop(f"core_{c}")
    tri = three.groupBy("core").agg(F.count(F.lit(1)).alias("tri"))
    return flat.join(tri, "core", "left").select("core", "n", "m2", "b", F.coalesce("tri", F.lit(0)).alias("tri"), "trip")
