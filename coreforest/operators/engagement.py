"""User engagement along the hierarchy: average activity by coreness and by place in the forest."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def by_coreness(cores: DataFrame, activity: DataFrame) -> DataFrame:
    """(c, users, average): activity (v, x); users without any count as 0."""
    return cores.join(activity, "v", "left").groupBy("c").agg(F.count(F.lit(1)).alias("users"), F.round(F.avg(F.coalesce(F.col("x").cast("double"), F.lit(0.0))), 6).alias("average"))


def by_node(membership: DataFrame, numbered: DataFrame, activity: DataFrame) -> DataFrame:
    """(c, depth, pivot, users, average)."""
    rows = membership.join(numbered.select("pivot", "depth"), "pivot").join(activity, "v", "left")
    return rows.groupBy("c", "depth", "pivot").agg(F.count(F.lit(1)).alias("users"), F.round(F.avg(F.coalesce(F.col("x").cast("double"), F.lit(0.0))), 6).alias("average"))


def correlation(cores: DataFrame, activity: DataFrame) -> DataFrame:
    """(pearson, spearman) of coreness and average activity over the shells."""
    rows = by_coreness(cores, activity)
    ranked = rows.withColumn("i", F.row_number().over(Window.orderBy("c"))).withColumn("j", F.row_number().over(Window.orderBy("average")))  # one row a shell
    ranked = ranked.withColumn("j", F.avg("j").over(Window.partitionBy("average")))
    return ranked.agg(F.round(F.corr("c", "average"), 6).alias("pearson"), F.round(F.corr("i", "j"), 6).alias("spearman"))
