"""Undirected simple graphs as DataFrames: edges (u, v) with u < v, arcs (src, dst) in both directions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def normalise(pairs: DataFrame, a: str | None = None, b: str | None = None) -> DataFrame:
    """Any pairs to canonical edges: directions, repeats, loops and pairs with a null end vanish."""
    a, b = a or pairs.columns[0], b or pairs.columns[1]
    u, v = F.col(a).cast("long"), F.col(b).cast("long")
    return pairs.where(u.isNotNull() & v.isNotNull() & (u != v)).select(F.least(u, v).alias("u"), F.greatest(u, v).alias("v")).distinct()


def arcs(edges: DataFrame) -> DataFrame:
    """Both directions of every edge in one pass over the edges."""
    both = F.explode(F.array(F.struct(F.col("u").alias("src"), F.col("v").alias("dst")), F.struct(F.col("v").alias("src"), F.col("u").alias("dst")))).alias("arc")
    return edges.select(both).select("arc.src", "arc.dst")


def vertices_of(edges: DataFrame, extra: DataFrame | None = None) -> DataFrame:
    found = edges.select(F.explode(F.array("u", "v")).alias("v"))
    return (found if extra is None else found.unionByName(extra.select(F.col("v").cast("long").alias("v")))).distinct()


def degrees(edges: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    """(v, deg); vertices without edges, if given, have degree 0."""
    found = edges.select(F.explode(F.array("u", "v")).alias("v")).groupBy("v").agg(F.count(F.lit(1)).alias("deg"))
    if vertices is None:
        return found
    return vertices.select(F.col("v").cast("long").alias("v")).distinct().join(found, "v", "left").select("v", F.coalesce("deg", F.lit(0)).alias("deg"))


def adjacency(edges: DataFrame, block: int = 1 << 16) -> DataFrame:
    """(v, salt, nbrs, deg): sorted neighbour lists; a hub's list is cut into salted blocks of about `block`."""
    degree = degrees(edges)
    rows = arcs(edges).join(degree.withColumnRenamed("v", "src"), "src")
    salt = F.pmod(F.xxhash64("dst"), F.ceil(F.col("deg") / block)).cast("int")
    return rows.groupBy(F.col("src").alias("v"), salt.alias("salt")).agg(F.array_sort(F.collect_list("dst")).alias("nbrs"), F.first("deg").alias("deg"))


def neighbour_estimate(edges: DataFrame, rsd: float = 0.02) -> DataFrame:
    """(v, about): distinct neighbours of raw pairs by a mergeable sketch, for a look before canonicalising."""
    both = edges.select(F.col("u").alias("v"), F.col("v").alias("w")).unionByName(edges.select("v", F.col("u").alias("w")))
    return both.groupBy("v").agg(F.approx_count_distinct("w", rsd).alias("about"))
