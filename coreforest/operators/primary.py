"""What each node adds to the primary values: every vertex, edge, boundary edge, triangle and triplet is charged once, to
the node of its lowest-ranked vertex.
"""

from __future__ import annotations

import math

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coreforest.operators import graph
from coreforest.operators import profile as profiles


#: Edges that a task of the colour blocks holds, about.
BLOCK_EDGES = 1_000_000


def type_a(profile: DataFrame, membership: DataFrame) -> DataFrame:
    """(pivot, n, m2, b): vertices, twice the edges, and boundary edges; b is negative where a node absorbs more than it adds."""
    rows = profile.join(membership.select("v", "pivot"), "v")
    return rows.groupBy("pivot").agg(F.count(F.lit(1)).alias("n"), F.sum(2 * F.col("gt") + F.col("eq")).alias("m2"), F.sum(F.col("lt") - F.col("gt")).alias("b"))


def _credited(corners: DataFrame, membership: DataFrame) -> DataFrame:
    """(pivot, tri) from triangles whose lowest corner is `low`."""
    per = corners.groupBy("low").agg(F.count(F.lit(1)).alias("tri"))
    return per.join(membership.select(F.col("v").alias("low"), "pivot"), "low").groupBy("pivot").agg(F.sum("tri").alias("tri"))


def _ordered(edges: DataFrame, membership: DataFrame, by: str) -> DataFrame:
    """(a, ca, b, cb): edges from the end that comes first by degree or rank, with corenesses; ties go by id."""
    c = membership.select("v", "c")
    rows = edges.join(c.withColumnRenamed("v", "u").withColumnRenamed("c", "cu"), "u").join(c.withColumnRenamed("c", "cv"), "v")
    if by == "degree":
        deg = graph.degrees(edges)
        rows = rows.join(deg.select(F.col("v").alias("u"), F.col("deg").alias("ku")), "u").join(deg.select("v", F.col("deg").alias("kv")), "v")
    else:
        rows = rows.withColumn("ku", F.col("cu")).withColumn("kv", F.col("cv"))
    first = (F.col("ku") < F.col("kv")) | ((F.col("ku") == F.col("kv")) & (F.col("u") < F.col("v")))
    pick = lambda x, y, n: F.when(first, F.col(x)).otherwise(F.col(y)).alias(n)
    return rows.select(pick("u", "v", "a"), pick("cu", "cv", "ca"), pick("v", "u", "b"), pick("cv", "cu", "cb"))


def _lowest(*corners: tuple[str, str]):
    return F.least(*[F.struct(F.col(c).alias("c"), F.col(v).alias("v")) for c, v in corners])["v"].alias("low")


def triangles(edges: DataFrame, membership: DataFrame, method: str = "degree", q: int | None = None) -> DataFrame:
    """(pivot, tri) for nodes with triangles.

    `degree`: wedges at the end of smaller degree, closed by a join; work is the sum over edges of the smaller degree.
    `rank`: wedges at the lower-ranked end, whose apex is then the credited corner.
    `array`: per oriented edge the intersection of two sorted out-lists, without shuffled wedges.
    `blocks`: vertices coloured with q colours, a task for each colour triple; edges are copied about q times.  A task sees
    about 9 / q^2 of the edges, so q follows their number if it is not given.
    """
    if method in ("degree", "rank"):
        arcs = _ordered(edges, membership, method)
        x = arcs.select("a", "ca", F.col("b").alias("x"), F.col("cb").alias("cx"))
        y = arcs.select("a", F.col("b").alias("y"), F.col("cb").alias("cy"))
        wedges = x.join(y, "a").where("x < y")
        closed = wedges.join(edges.select(F.col("u").alias("x"), F.col("v").alias("y")), ["x", "y"])
        low = F.col("a").alias("low") if method == "rank" else _lowest(("ca", "a"), ("cx", "x"), ("cy", "y"))
        return _credited(closed.select(low), membership)
    if method == "array":
        arcs = _ordered(edges, membership, "degree")
        out = arcs.groupBy("a").agg(F.array_sort(F.collect_list("b")).alias("out"))
        rows = arcs.join(out, "a").join(out.select(F.col("a").alias("b"), F.col("out").alias("far")), "b")
        found = rows.select("a", "ca", "b", "cb", F.explode(F.array_intersect("out", "far")).alias("x")).join(membership.select(F.col("v").alias("x"), F.col("c").alias("cx")), "x")
        return _credited(found.select(_lowest(("ca", "a"), ("cb", "b"), ("cx", "x"))), membership)
    if method == "blocks":
        colours = q or max(2, math.ceil(3 * math.sqrt(edges.count() / BLOCK_EDGES)))
        return _credited(_blocks(_ordered(edges, membership, "rank"), colours), membership)
    raise ValueError(f"no method {method!r}")


def _blocks(arcs: DataFrame, q: int) -> DataFrame:
    """The lowest corner of every triangle; each triangle is found in the task of its corners' colours only."""
    color = lambda c: F.pmod(F.xxhash64(c), F.lit(q)).cast("int")
    rows = arcs.select("a", "b", color("a").alias("p"), color("b").alias("r"))
    third = F.explode(F.sequence(F.lit(0), F.lit(q - 1))).alias("t")
    rows = rows.select("a", "b", "p", "r", third)
    rows = rows.select("a", "b", "p", "r", F.array_sort(F.array("p", "r", "t")).alias("key")).distinct()

    def count(table: pa.Table) -> pa.Table:
        out: dict[int, set[int]] = {}
        color_of: dict[int, int] = {}
        for a, b, p, r in zip(*(table.column(c).to_pylist() for c in ("a", "b", "p", "r")), strict=True):
            out.setdefault(a, set()).add(b)
            color_of[a], color_of[b] = p, r
        want = table.column("key")[0].as_py()
        low = [a for a, bs in out.items() for b in bs for x in bs & out.get(b, set()) if sorted((color_of[a], color_of[b], color_of[x])) == want]
        return pa.table({"low": pa.array(low, pa.int64())})

    return rows.groupBy("key").applyInArrow(count, "low long")


def triangle_work(edges: DataFrame) -> DataFrame:
    """(work): the exact sum over edges of the smaller end's degree, before anything is enumerated."""
    deg = graph.degrees(edges)
    rows = edges.join(deg.select(F.col("v").alias("u"), F.col("deg").alias("du")), "u").join(deg.select("v", F.col("deg").alias("dv")), "v")
    return rows.agg(F.coalesce(F.sum(F.least("du", "dv")), F.lit(0)).alias("work"))


def sampled_triangles(edges: DataFrame, keep: float, seed: int = 1) -> DataFrame:
    """(approximate): all triangles, estimated from a deterministic sample of edges scaled by 1 / keep^3."""
    kept = edges.where(F.pmod(F.xxhash64("u", "v", F.lit(seed)), F.lit(1 << 20)) < int(keep * (1 << 20)))
    x, y = kept.select("u", F.col("v").alias("x")), kept.select("u", F.col("v").alias("y"))
    closed = x.join(y, "u").where("x < y").join(kept.select(F.col("u").alias("x"), F.col("v").alias("y")), ["x", "y"])
    return closed.agg((F.count(F.lit(1)) / F.lit(keep**3)).alias("approximate"))


def triplets(edges: DataFrame, cores: DataFrame, membership: DataFrame) -> DataFrame:
    """(pivot, trip): two-edge paths by counting, never enumerated.

    A centre's neighbours at or above its own coreness pair up in its own node; those in a lower shell j pair up among
    themselves and with everything above j in the node of any of them, since they share one.
    """
    arcs = profiles.arcs_with_cores(edges, cores)
    pivot = membership.select(F.col("v").alias("dst"), "pivot")
    rows = arcs.join(pivot, "dst").select("src", F.least("cs", "cd").alias("j"), "cs", F.when(F.col("cd") < F.col("cs"), F.col("pivot")).alias("p"))
    bars = rows.groupBy("src", "cs", "j").agg(F.count(F.lit(1)).alias("n"), F.min("p").alias("p"))
    above = F.coalesce(F.sum("n").over(Window.partitionBy("src").orderBy(F.col("j").desc()).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    bars = bars.withColumn("above", above).join(membership.select(F.col("v").alias("src"), F.col("pivot").alias("own")), "src")
    pairs = F.expr("n * (n - 1) div 2") + F.col("n") * F.col("above")
    return bars.select(F.coalesce("p", "own").alias("pivot"), pairs.alias("trip")).groupBy("pivot").agg(F.sum("trip").alias("trip"))
