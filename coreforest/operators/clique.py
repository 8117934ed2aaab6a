"""Maximum clique by coreness pruning, and whether a subgraph holds it."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coreforest.plans.durable import stored


def _largest(near: dict[int, set[int]], floor: int) -> list[int]:
    """A largest clique of a small graph with more than `floor` vertices, or nothing; greedy colouring bounds the branches."""
    best: list[int] = []

    def grow(chosen: list[int], todo: set[int]) -> None:
        nonlocal best
        color: dict[int, int] = {}
        for v in sorted(todo, key=lambda v: -len(near[v] & todo)):
            used = {color[w] for w in near[v] if w in color}
            color[v] = next(k for k in range(1, len(todo) + 2) if k not in used)
        for v in sorted(todo, key=lambda v: -color[v]):
            if len(chosen) + color[v] <= max(floor, len(best)):
                return
            rest = near[v] & todo
            if rest:
                grow([*chosen, v], rest)
            elif len(chosen) + 1 > max(floor, len(best)):
                best = [*chosen, v]
            todo = todo - {v}

    grow([], set(near))
    return best


def maximum(edges: DataFrame, cores: DataFrame) -> DataFrame:
    """(v): the vertices of a maximum clique.

    Every clique is searched from its lowest-ranked vertex, inside that vertex's later neighbours.  A first pass over the
    densest shell gives a bound; only vertices with coreness of at least that bound are searched.  A task holds one
    neighbourhood, at most as large as the coreness of its vertex.
    """
    c = cores.select("v", "c")
    cu, cv = c.select(F.col("v").alias("u"), F.col("c").alias("cu")), c.select("v", F.col("c").alias("cv"))
    rows = edges.join(cu, "u").join(cv, "v")
    first = (F.col("cu") < F.col("cv")) | ((F.col("cu") == F.col("cv")) & (F.col("u") < F.col("v")))
    arcs = stored(rows.select(F.when(first, F.col("u")).otherwise(F.col("v")).alias("a"), F.when(first, F.col("v")).otherwise(F.col("u")).alias("b"), F.least("cu", "cv").alias("c")), "arcs")

    def search(lowest: int | None, floor: int) -> DataFrame:
        use = arcs if lowest is None else arcs.where(F.col("c") >= lowest)
        near = use.select("a", "b").join(use.groupBy("a").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= floor), "a").select("a", "b")
        pairs = near.select("a", F.col("b").alias("x")).join(near.select("a", F.col("b").alias("y")), "a").where("x < y")
        known = edges.select(F.col("u").alias("x"), F.col("v").alias("y"))
        inner = pairs.join(known, ["x", "y"]).select("a", "x", "y")
        every = near.select("a", F.col("b").alias("x"), F.lit(None).cast("long").alias("y")).unionByName(inner)

        def one(table: pa.Table) -> pa.Table:
            near: dict[int, set[int]] = {}
            for x, y in zip(table.column("x").to_pylist(), table.column("y").to_pylist(), strict=True):
                near.setdefault(x, set())
                if y is not None:
                    near[x].add(y)
                    near.setdefault(y, set()).add(x)
            found = _largest(near, floor - 1)
            return pa.table({"size": pa.array([len(found) + 1] if found else [], pa.int32()), "members": pa.array([sorted([table.column("a")[0].as_py(), *found])] if found else [], pa.list_(pa.int64()))})

        return every.groupBy("a").applyInArrow(one, "size int, members array<long>")

    top = c.agg(F.max("c")).first()[0]
    if not top:
        return c.orderBy("v").limit(1).select("v")
    seed = stored(search(top, 1), "cliques")
    bound = seed.agg(F.max("size")).first()[0] or 2
    better = search(bound - 1, bound - 1)
    found = stored(seed.unionByName(better), "cliques")
    return found.orderBy(F.desc("size"), "members").limit(1).select(F.explode("members").alias("v"))


def contained(part: DataFrame, clique: DataFrame) -> DataFrame:
    """(clique_size, inside): whether every clique vertex lies in part (v)."""
    return clique.join(part.select("v", F.lit(1).alias("hit")), "v", "left").agg(F.count(F.lit(1)).alias("clique_size"), (F.count("hit") == F.count(F.lit(1))).alias("inside"))
