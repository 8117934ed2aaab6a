"""The core forest: one node per connected k-core, named by its pivot, holding the core's own vertices.

Three builders give the same forest: `build_by_shells` (a components job per non-empty shell), `build_by_reduction` (tasks
keep maximum spanning forests, the last one runs the pivot union-find) and `build_by_bisection` (all levels in a
logarithmic number of components jobs; nothing ever needs to fit one task).

An edge matters at level min(c(u), c(v)), which in rank order is the coreness of its lower-ranked end.  A builder returns
(nodes, membership): nodes (pivot, k, parent, own_n), membership (v, c, pivot).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coreforest.operators import components, packed, rank, unionfind
from coreforest.plans.durable import remove, stored

Forest = tuple[DataFrame, DataFrame]
Edges = tuple[np.ndarray, np.ndarray, np.ndarray]
Weigher = Callable[[pa.RecordBatch], Edges]
FOREST = "u long, v long, w int"
#: Edges that a task gathers before it cuts them to a forest, and vertices whose corenesses go to tasks as arrays (12 bytes each).
CHUNK, TOLD = 2_000_000, 2_000_000


def _nodes(membership: DataFrame, parents: DataFrame) -> DataFrame:
    """nodes from membership (v, c, pivot) and parents (pivot, parent)."""
    own = membership.groupBy("pivot").agg(F.first("c").alias("k"), F.count(F.lit(1)).alias("own_n"))
    return own.join(parents, "pivot", "left").select("pivot", "k", "parent", "own_n")


def weighted(edges: DataFrame, cores: DataFrame) -> DataFrame:
    """(u, v, w): edges with the smaller coreness of their ends."""
    cu, cv = cores.select(F.col("v").alias("u"), F.col("c").alias("cu")), cores.select("v", F.col("c").alias("cv"))
    return edges.join(cu, "u").join(cv, "v").select("u", "v", F.least("cu", "cv").alias("w"))


# --- reduction -------------------------------------------------------------------------------------------------------


def _weigher(told: Broadcast) -> Weigher:
    """Edges (u, v) and the smaller coreness of their ends, from (ids, coreness) by id; edges with an end not told of are left out."""

    def weigh(batch: pa.RecordBatch) -> Edges:
        ids, c = told.value
        u, v = (batch.column(x).to_numpy() for x in "uv")
        a, b = (np.clip(packed.number(ids, x), 0, len(ids) - 1) for x in (u, v))
        known = (ids[a] == u) & (ids[b] == v)
        return u[known], v[known], np.minimum(c[a], c[b])[known]

    return weigh


def _given(batch: pa.RecordBatch) -> Edges:
    return tuple(batch.column(c).to_numpy() for c in "uvw")


def _local_forest(weigh: Weigher = _given) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A task's edges to a maximum spanning forest of them, cut again whenever as many new ones have come."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got: list[Edges] = []
        held = new = 0

        def cut() -> Edges:
            u, v, w = (np.concatenate(x) for x in zip(*got, strict=True))
            kept = unionfind.spanning_forest(u, v, w)
            return u[kept], v[kept], w[kept]

        for batch in batches:
            if batch.num_rows:
                got.append(weigh(batch))
                new += batch.num_rows
            if new >= max(CHUNK, held):
                got = [cut()]
                held, new = len(got[0][0]), 0
        if got:
            yield from pa.table(dict(zip("uvw", cut(), strict=True))).to_batches(max_chunksize=1 << 16)

    return run


def _last(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """From rows of kind 0 (u, v) and kind 1 (v, c): each vertex with its node, and each node's parent."""
    table = pa.Table.from_batches(list(batches)) if (batches := [b for b in batches if b.num_rows]) else None
    if table is None:
        return
    kind, x, y = (table.column(c).to_numpy() for c in ("kind", "x", "y"))
    v, c = x[kind == 1], y[kind == 1]
    order = np.lexsort((v, c))
    v, c = v[order], c[order]
    by_id = np.argsort(v)
    a, b = (by_id[np.searchsorted(v[by_id], e[kind == 0])] for e in (x, y))
    own, parent, _ = unionfind.core_forest(v, c, a, b)
    up = np.where(parent >= 0, v[parent], -1)
    yield pa.RecordBatch.from_arrays([pa.array(v), pa.array(c.astype(np.int32)), pa.array(v[own]), pa.array(up, mask=parent < 0)], names=["v", "c", "pivot", "parent"])


def reduced(rows: DataFrame, fan_in: int = 8) -> DataFrame:
    """A maximum spanning forest of rows (u, v, w), in one partition: tasks keep their own, `fan_in` of them merge into one."""
    return _merged(rows.mapInArrow(_local_forest(), FOREST), fan_in)


def _merged(rows: DataFrame, fan_in: int) -> DataFrame:
    parts = max(1, rows.rdd.getNumPartitions())
    while parts > 1:
        parts = -(-parts // fan_in)
        rows = rows.repartition(parts).mapInArrow(_local_forest(), FOREST)
    return rows


def _heaviest(edges: DataFrame, cores: DataFrame, fan_in: int) -> DataFrame:
    """A maximum spanning forest by the smaller coreness; no edge is joined or dealt where all corenesses can be told to the tasks."""
    if not 0 < cores.count() <= TOLD:
        return reduced(weighted(edges, cores), fan_in)
    found = cores.selectExpr("cast(v AS bigint) AS v", "cast(c AS int) AS c").where("v is not null").toArrow()
    ids, c = (found.column(x).to_numpy() for x in "vc")
    order = np.argsort(ids)
    told = edges.sparkSession.sparkContext.broadcast((ids[order], c[order]))
    sound = edges.where("u is not null and v is not null").selectExpr("cast(u AS bigint) AS u", "cast(v AS bigint) AS v")
    return _merged(sound.mapInArrow(_local_forest(_weigher(told)), FOREST), fan_in)


def build_by_reduction(edges: DataFrame, cores: DataFrame, fan_in: int = 8) -> Forest:
    """For vertex counts whose union-find fits a task.  Each task keeps at most n - 1 of its edges; `fan_in` tasks merge into one until one is left."""
    rows = _heaviest(edges, cores, fan_in)
    every = rows.select(F.lit(0).alias("kind"), F.col("u").alias("x"), F.col("v").alias("y"))
    every = every.unionByName(cores.select(F.lit(1).alias("kind"), F.col("v").alias("x"), F.col("c").cast("long").alias("y")))
    solved = stored(every.repartition(1).mapInArrow(_last, "v long, c int, pivot long, parent long"), "forest")
    membership = solved.select("v", "c", "pivot")
    parents = solved.where("v = pivot").select("pivot", "parent")
    return _nodes(membership, parents), membership


# --- ranks as ids ----------------------------------------------------------------------------------------------------


def _ranked(edges: DataFrame, cores: DataFrame) -> tuple[DataFrame, DataFrame]:
    """ranks (v, c, r) and edges (a, b, w) in ranks, a < b, w the lower end's coreness."""
    ranks = stored(rank.dense_rank_ids(cores).withColumnRenamed("rank", "r"), "ranks")
    ru, rv = ranks.select(F.col("v").alias("u"), F.col("r").alias("ru"), F.col("c").alias("cu")), ranks.select("v", F.col("r").alias("rv"), F.col("c").alias("cv"))
    rows = edges.join(ru, "u").join(rv, "v").select(F.least("ru", "rv").alias("a"), F.greatest("ru", "rv").alias("b"), F.least("cu", "cv").alias("w"))
    return ranks, stored(rows, "ranked")


def _named(ranks: DataFrame, own: DataFrame, parents: DataFrame) -> Forest:
    """Back from ranks: own (r, p), parents (p, q) to nodes and membership."""
    name = ranks.select("r", "v")
    low = name.select(F.col("r").alias("p"), F.col("v").alias("pivot"))
    membership = stored(ranks.join(own, "r").join(low, "p").select("v", "c", "pivot"), "membership")
    up = parents.join(low, "p").join(name.select(F.col("r").alias("q"), F.col("v").alias("parent")), "q").select("pivot", "parent")
    return _nodes(membership, up), membership


# --- shells ----------------------------------------------------------------------------------------------------------


def build_by_shells(edges: DataFrame, cores: DataFrame) -> Forest:
    """Faithful to the level order: denser components are contracted, one components job per non-empty shell.

    State: root (r, p) gives each processed vertex's component as its pivot; only pivots that a shell touches move.
    """
    ranks, rows = _ranked(edges, cores)
    # a folder for each shell, so that a level reads its own vertices and edges only
    named, ranks, rows = ranks, stored(ranks.select("r", "c"), "shells", "c"), stored(rows, "shells", "w")
    levels = [x[0] for x in ranks.select("c").distinct().orderBy(F.desc("c")).collect()]  # non-empty shells, at most k_max + 1
    moves: DataFrame | None = None  # (p, q): the component with pivot p became part of the one with pivot q
    own, parents = [], []
    for k in levels:
        shell = ranks.where(F.col("c") == k).select("r")
        meet = rows.where(F.col("w") == k).select("a", "b")
        if moves is not None:
            for end in ("a", "b"):
                top = moves.select(F.col("p").alias(end), F.col("q").alias("top"))
                meet = meet.join(top, end, "left").withColumn(end, F.coalesce("top", end)).drop("top")
        meet = stored(meet.where("a != b").distinct(), "meet")
        found = stored(components.label(meet, shell.select(F.col("r").alias("v")).unionByName(meet.select(F.explode(F.array("a", "b")).alias("v"))).distinct(), u="a", v="b"), "level")
        own.append(found.join(shell, F.col("v") == F.col("r"), "left_semi").select(F.col("v").alias("r"), F.col("comp").alias("p")))
        parents.append(found.join(shell, F.col("v") == F.col("r"), "left_anti").select(F.col("v").alias("p"), F.col("comp").alias("q")))
        step = found.select(F.col("v").alias("p"), F.col("comp").alias("q"))
        if moves is not None:
            older = moves.join(step.select(F.col("p").alias("q"), F.col("q").alias("top")), "q", "left").select("p", F.coalesce("top", "q").alias("q"))
            step = older.unionByName(step.join(moves.select("p"), "p", "left_anti"))
        new = stored(step, "moves")
        if moves is not None:
            remove(moves)
        remove(meet)
        moves = new
    if not levels:
        empty = ranks.select("r", F.col("r").alias("p")).limit(0)
        return _named(named, empty, empty.select("p", F.col("p").alias("q")))
    return _named(named, _all(own), _all(parents))


def _all(parts: list[DataFrame]) -> DataFrame:
    while len(parts) > 1:
        parts = [a.unionByName(b) for a, b in zip(parts[::2], parts[1::2], strict=False)] + ([parts[-1]] if len(parts) % 2 else [])
    return parts[0]


# --- bisection -------------------------------------------------------------------------------------------------------


def build_by_bisection(edges: DataFrame, cores: DataFrame) -> Forest:
    """Levels are split in halves; all subproblems of a depth share one components job, keyed by their lowest level.

    In a problem [lo, hi) the upper half keeps supernodes and edges at levels from the middle up; the lower half sees the
    upper half's components as supernodes.  A problem of one level reads nodes, own vertices and children off its components.
    """
    ranks, rows = _ranked(edges, cores)
    shells = ranks.groupBy("c").agg(F.count(F.lit(1)).alias("n"))
    levels = shells.select("c", (F.row_number().over(Window.orderBy("c")) - 1).cast("long").alias("lev"), F.sum("n").over(Window.orderBy("c").rowsBetween(Window.unboundedPreceding, -1)).alias("first"))
    head = levels.agg(F.count(F.lit(1)), F.lit(ranks.count())).first()
    m, n = head[0], max(1, head[1])
    nodes = stored(ranks.join(levels, "c").select(F.lit(0).cast("long").alias("lo"), F.lit(m).cast("long").alias("hi"), "r", "lev"), "super")
    links = stored(rows.join(levels, F.col("w") == F.col("c")).select(F.lit(0).cast("long").alias("lo"), F.lit(m).cast("long").alias("hi"), "a", "b", "lev"), "links")
    size = m
    while size > 1:
        mid = F.floor((F.col("lo") + F.col("hi")) / 2)
        split = F.col("hi") - F.col("lo") > 1
        upper = links.where(split & (F.col("lev") >= mid))
        key = lambda x: (F.col("lo") * n + F.col(x)).alias(x)
        comp = components.label(upper.select(key("a"), key("b")), u="a", v="b")
        comp = stored(comp.select(F.expr(f"v div {n}L").alias("lo"), F.expr(f"v % {n}L").alias("x"), F.expr(f"comp % {n}L").alias("top")), "comp")
        top = lambda df, c: df.join(comp.withColumnRenamed("x", c), ["lo", c], "left").withColumn(c, F.coalesce("top", c)).drop("top")
        high_n = nodes.where(split & (F.col("lev") >= mid)).select(mid.alias("lo"), "hi", "r", "lev")
        high_e = upper.select(mid.alias("lo"), "hi", "a", "b", "lev")
        low_n = top(nodes.where(split).select("lo", mid.alias("hi"), "r"), "r").select("lo", "hi", "r").distinct()
        low_n = low_n.join(nodes.where(split).select("lo", "r", "lev"), ["lo", "r"]).select("lo", "hi", "r", "lev")
        low_e = links.where(split & (F.col("lev") < mid)).select("lo", mid.alias("hi"), "a", "b", "lev")
        low_e = top(top(low_e, "a"), "b").where("a != b").groupBy("lo", "hi", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).agg(F.max("lev").alias("lev"))
        new_n = stored(nodes.where(~split).unionByName(high_n).unionByName(low_n), "super")
        new_e = stored(links.where(~split).unionByName(high_e).unionByName(low_e), "links")
        for old in (nodes, links, comp):
            remove(old)
        nodes, links = new_n, new_e
        size = -(-size // 2)
    key = lambda x: (F.col("lo") * n + F.col(x)).alias(x)
    found = components.label(links.select(key("a"), key("b")), nodes.select((F.col("lo") * n + F.col("r")).alias("v")), u="a", v="b")
    found = found.select(F.expr(f"v div {n}L").alias("lo"), F.expr(f"v % {n}L").alias("r"), F.expr(f"comp % {n}L").alias("p")).join(nodes.select("lo", "r", "lev"), ["lo", "r"])
    low = found.groupBy("lo", "p").agg(F.min("lev").alias("least")).where("least = lo")
    found = stored(found.join(low.select("lo", "p"), ["lo", "p"], "left_semi"), "found")
    own = found.where("lev = lo").select("r", "p")
    parents = found.where("lev > lo").select(F.col("r").alias("p0"), F.col("p").alias("q"), "lo")
    # a supernode meets several single-level problems only through its own pivot; the densest level below it is its parent
    parents = parents.groupBy("p0").agg(F.max_by("q", "lo").alias("q")).select(F.col("p0").alias("p"), "q")
    return _named(ranks, own, parents)


BUILDERS = {"shells": build_by_shells, "reduction": build_by_reduction, "bisection": build_by_bisection}
#: Vertices up to which the last task of the reduction holds the union-find (about 200 bytes each).
ONE_TASK = 10_000_000


def build(edges: DataFrame, cores: DataFrame, method: str | None = None) -> Forest:
    """The forest by the named builder, else by the number of vertices."""
    if method is None:
        method = "reduction" if cores.limit(ONE_TASK + 1).count() <= ONE_TASK else "bisection"
    return BUILDERS[method](edges, cores)


def index(nodes: DataFrame, membership: DataFrame) -> DataFrame:
    """pivot, k, parent, children, own: the whole index as one row per node."""
    children = nodes.where("parent is not null").groupBy(F.col("parent").alias("pivot")).agg(F.array_sort(F.collect_list(F.col("pivot"))).alias("children"))
    own = membership.groupBy("pivot").agg(F.array_sort(F.collect_list("v")).alias("own"))
    return nodes.join(children, "pivot", "left").join(own, "pivot").select("pivot", "k", "parent", F.coalesce("children", F.array().cast("array<bigint>")).alias("children"), "own")
