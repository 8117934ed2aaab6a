"""Vertex rank: by coreness, then by id.  The pivot of a set is its member of lowest rank."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def key(c: Column | str = "c", v: Column | str = "v") -> Column:
    """An orderable value; the minimum over a set is its pivot."""
    c, v = (F.col(x) if isinstance(x, str) else x for x in (c, v))
    return F.struct(c.alias("c"), v.alias("v"))


def dense_rank_ids(cores: DataFrame, parts: int | None = None) -> DataFrame:
    """(v, c, rank) with ranks 0 .. n - 1, without a global window.

    Rows are counted by shell and slice of the id hash range; offsets come from a window over those few counts, and ranks
    inside a slice from a window over the slice.  Slices follow id order, so a rank depends on the rows alone.
    """
    row = cores.agg(F.min("v"), F.max("v"), F.count(F.lit(1))).first()
    if not row[2]:
        return cores.select("v", "c", F.lit(0).cast("long").alias("rank"))
    low, high = row[0], row[1]
    parts = parts or max(1, min(4096, row[2] // 100_000))
    width = (high - low) // parts + 1
    cut = F.expr(f"(v - {low}L) div {width}L").alias("part")
    rows = cores.select("v", "c", cut)
    counts = rows.groupBy("c", "part").agg(F.count(F.lit(1)).alias("n"))
    before = F.coalesce(F.sum("n").over(Window.orderBy("c", "part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    offsets = counts.select("c", "part", before.alias("before"))
    inside = F.row_number().over(Window.partitionBy("c", "part").orderBy("v")) - 1
    return rows.withColumn("inside", inside).join(offsets, ["c", "part"]).select("v", "c", (F.col("before") + F.col("inside")).cast("long").alias("rank"))
