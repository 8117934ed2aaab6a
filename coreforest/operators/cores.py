"""k-core sets, shells and connected k-cores, given coreness."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coreforest.operators import components


def core_set(cores: DataFrame, k: int) -> DataFrame:
    return cores.where(F.col("c") >= k)


def shell(cores: DataFrame, k: int) -> DataFrame:
    return cores.where(F.col("c") == k)


def shell_sizes(cores: DataFrame) -> DataFrame:
    return cores.groupBy(F.col("c").alias("k")).agg(F.count(F.lit(1)).alias("n"))


def k_cores(edges: DataFrame, cores: DataFrame, k: int) -> DataFrame:
    """(v, pivot) of the maximal connected subgraphs of vertices with coreness at least k."""
    inside = core_set(cores, k)
    kept = edges.join(inside.select(F.col("v").alias("u")), "u", "left_semi").join(inside.select("v"), "v", "left_semi")
    found = components.label(kept, inside)
    lead = found.join(inside, "v").groupBy("comp").agg(F.min(F.struct("c", "v")).alias("low"))
    return found.join(lead, "comp").select("v", F.col("low.v").alias("pivot"))
