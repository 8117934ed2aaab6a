"""Layers and a drawing of the forest."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def layers(cores: DataFrame) -> DataFrame:
    """(k, vertices): the core-periphery layering."""
    return cores.groupBy(F.col("c").alias("k")).agg(F.count(F.lit(1)).alias("vertices"))


def tree_layout(numbered: DataFrame) -> DataFrame:
    """(pivot, x, y, size): a node sits over the middle of its vertex interval, its width is the size of its core."""
    return numbered.select("pivot", ((F.col("pre_lo") + F.col("pre_hi")) / 2).alias("x"), F.col("depth").cast("double").alias("y"), (F.col("pre_hi") - F.col("pre_lo")).alias("size"))


def report(membership: DataFrame, numbered: DataFrame) -> DataFrame:
    """(root, k, vertices) with subtotals by root and in all."""
    return membership.join(numbered.select("pivot", "root", "k"), "pivot").rollup("root", "k").agg(F.count(F.lit(1)).alias("vertices"))


def graphml(edges: DataFrame, membership: DataFrame) -> DataFrame:
    """(value): GraphML element lines for vertices (with node and coreness) and edges; write with `.text`."""
    node = membership.select(F.format_string('<node id="%d"><data key="c">%d</data><data key="pivot">%d</data></node>', "v", "c", "pivot").alias("value"))
    edge = edges.select(F.format_string('<edge source="%d" target="%d"/>', "u", "v").alias("value"))
    return node.unionByName(edge)
