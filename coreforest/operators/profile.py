"""Neighbour profile: how many neighbours have greater, equal or lesser coreness; computed once for all metrics."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def arcs_with_cores(edges: DataFrame, cores: DataFrame) -> DataFrame:
    """(src, dst, cs, cd): arcs with both corenesses; coreness is attached to edges before they are doubled."""
    cu, cv = cores.select(F.col("v").alias("u"), F.col("c").alias("cu")), cores.select("v", F.col("c").alias("cv"))
    rows = edges.join(cu, "u").join(cv, "v")
    one = F.struct(F.col("u").alias("src"), F.col("v").alias("dst"), F.col("cu").alias("cs"), F.col("cv").alias("cd"))
    two = F.struct(F.col("v").alias("src"), F.col("u").alias("dst"), F.col("cv").alias("cs"), F.col("cu").alias("cd"))
    return rows.select(F.explode(F.array(one, two)).alias("x")).select("x.*")


def compute(edges: DataFrame, cores: DataFrame) -> DataFrame:
    """(v, c, gt, eq, lt) for every vertex of `cores`."""
    found = arcs_with_cores(edges, cores).groupBy(F.col("src").alias("v")).agg(F.count_if(F.col("cd") > F.col("cs")).alias("gt"), F.count_if(F.col("cd") == F.col("cs")).alias("eq"), F.count_if(F.col("cd") < F.col("cs")).alias("lt"))
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return cores.select("v", "c").join(found, "v", "left").select("v", "c", zero("gt"), zero("eq"), zero("lt"))
