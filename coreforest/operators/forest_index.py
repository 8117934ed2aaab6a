"""The forest as an index: pre-order numbers make every k-core one contiguous interval of vertices."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


#: Nodes that the numbering task takes.
ONE_TASK = 5_000_000


def number(nodes: DataFrame) -> DataFrame:
    """nodes plus depth, root, node_lo, node_hi (pre-order of nodes, end exclusive); own_n, if there, gives pre_lo, pre_hi of vertices.

    Runs over the nodes, one row per k-core, in one task; vertices are never gathered, and more than ONE_TASK nodes raise.
    """
    if nodes.limit(ONE_TASK + 1).count() > ONE_TASK:
        raise ValueError(f"more than {ONE_TASK} nodes; rollup by pointer doubling needs no pre-order")
    sized = "own_n" in nodes.columns
    rows = nodes.select("pivot", "k", "parent", (F.col("own_n") if sized else F.lit(1)).cast("long").alias("own_n"))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = list(batches)
        if not parts:
            return
        table = pd.concat(parts, ignore_index=True).sort_values(["k", "pivot"], ignore_index=True)
        children: dict = {}
        for p, up in zip(table["pivot"], table["parent"], strict=True):
            children.setdefault(int(up) if pd.notna(up) else None, []).append(int(p))
        own = dict(zip(table["pivot"], table["own_n"], strict=True))
        out, seen, at = {}, 0, 0
        for root in sorted(children.get(None, ())):
            stack = [(root, 0, False)]
            while stack:
                p, depth, left = stack.pop()
                if left:
                    out[p] += (seen, at)
                    continue
                out[p] = (depth, root, seen, at)
                seen, at = seen + 1, at + own[p]
                stack.append((p, depth, True))
                stack.extend((c, depth + 1, False) for c in sorted(children.get(p, ()), reverse=True))
        yield pd.DataFrame([(p, d, r, lo, hi, a, b) for p, (d, r, lo, a, hi, b) in out.items()], columns=["pivot", "depth", "root", "node_lo", "node_hi", "pre_lo", "pre_hi"])

    found = rows.repartition(1).mapInPandas(run, "pivot long, depth int, root long, node_lo long, node_hi long, pre_lo long, pre_hi long")
    return nodes.join(found if sized else found.drop("pre_lo", "pre_hi"), "pivot")


def ordered_vertices(numbered: DataFrame, membership: DataFrame) -> DataFrame:
    """(v, c, pivot, pre): every vertex at its place in pre-order."""
    place = F.row_number().over(Window.partitionBy("pivot").orderBy("v")) - 1
    own = membership.withColumn("place", place)
    return own.join(numbered.select("pivot", "pre_lo"), "pivot").select("v", "c", "pivot", (F.col("pre_lo") + F.col("place")).alias("pre"))


def write(numbered: DataFrame, membership: DataFrame, path: str, partitions: int | None = None) -> None:
    """Node and vertex tables; vertices are range-dealt and sorted by `pre`, so a core's scan skips row groups."""
    numbered.write.mode("overwrite").parquet(f"{path}/nodes")
    vertices = ordered_vertices(numbered, membership)
    dealt = vertices.repartitionByRange(partitions, "pre") if partitions else vertices.repartitionByRange("pre")
    dealt.sortWithinPartitions("pre").write.mode("overwrite").parquet(f"{path}/vertices")


def read(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    return spark.read.parquet(f"{path}/nodes"), spark.read.parquet(f"{path}/vertices")


def core_vertices(numbered: DataFrame, vertices: DataFrame, pivot: int) -> DataFrame:
    """The vertices of a node's k-core: one interval, pushed down to the scan.  The interval comes from one node row."""
    row = numbered.where(F.col("pivot") == pivot).select("pre_lo", "pre_hi").first()
    lo, hi = row if row else (0, 0)
    return vertices.where((F.col("pre") >= lo) & (F.col("pre") < hi)).select("v", "c", "pivot")


def all_core_vertices(numbered: DataFrame, vertices: DataFrame) -> DataFrame:
    """(core, v): every k-core expanded; for small forests and tests."""
    cores = numbered.select(F.col("pivot").alias("core"), "pre_lo", "pre_hi")
    return cores.join(vertices, (F.col("pre") >= F.col("pre_lo")) & (F.col("pre") < F.col("pre_hi"))).select("core", "v")


def ancestors(numbered: DataFrame, membership: DataFrame, v: int) -> DataFrame:
    """The nodes from a vertex's own node to the root, densest first."""
    row = membership.where(F.col("v") == v).join(numbered, "pivot").select("node_lo").first()
    at = row[0] if row else -1
    return numbered.where((F.col("node_lo") <= at) & (F.col("node_hi") > at)).select("pivot", "k", "parent", "depth")


def core_of(numbered: DataFrame, membership: DataFrame, v: int, k: int) -> DataFrame:
    """The k-core that holds v: the ancestor with the smallest node level of at least k."""
    return ancestors(numbered, membership, v).where(F.col("k") >= k).orderBy("k").limit(1)
