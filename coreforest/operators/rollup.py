"""Subtree sums over the forest's nodes, in four ways.

`task` adds bottom-up in one task (nodes are a small share of vertices; the size is checked), `levels` joins once per
depth, `doubling` needs a logarithmic number of joins, `interval` takes differences of running sums in pre-order.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coreforest.operators import forest_index
from coreforest.plans.durable import stored

ONE_TASK = 5_000_000


def _task(rows: DataFrame, columns: list[str]) -> DataFrame:
    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        parts = list(batches)
        if not parts:
            return
        table = pd.concat(parts, ignore_index=True).sort_values("k", ascending=False, kind="stable", ignore_index=True)
        at = {p: i for i, p in enumerate(table["pivot"])}
        up = [at[p] if pd.notna(p) else -1 for p in table["parent"]]
        for c in columns:
            values = table[c].tolist()
            for i, j in enumerate(up):  # denser nodes first, so children are complete
                if j >= 0:
                    values[j] += values[i]
            table[c] = values
        yield table[["pivot", *columns]]

    return rows.repartition(1).mapInPandas(run, ", ".join(["pivot long", *[f"{c} long" for c in columns]]))


def _levels(rows: DataFrame, columns: list[str]) -> DataFrame:
    numbered = stored(forest_index.number(rows.select("pivot", "k", "parent")).select("pivot", "depth").join(rows, "pivot"), "rollup")
    deepest = numbered.agg(F.max("depth")).first()[0]
    done = numbered.where(F.col("depth") == deepest) if deepest is not None else numbered
    out = done
    for depth in range((deepest or 0) - 1, -1, -1):
        below = done.groupBy("parent").agg(*[F.sum(c).alias(f"_{c}") for c in columns]).withColumnRenamed("parent", "_p")
        here = numbered.where(F.col("depth") == depth).join(below, F.col("pivot") == F.col("_p"), "left").drop("_p")
        done = stored(here.select("pivot", "depth", "k", "parent", *[(F.col(c) + F.coalesce(f"_{c}", F.lit(0))).alias(c) for c in columns]), "rollup")
        out = out.select("pivot", "depth", "k", "parent", *columns).unionByName(done)
    return out.select("pivot", *columns)


def _doubling(rows: DataFrame, columns: list[str]) -> DataFrame:
    now = stored(rows.select("pivot", F.col("parent").alias("up"), *columns), "rollup")
    while now.where("up is not null").limit(1).count():
        below = now.where("up is not null").groupBy(F.col("up").alias("pivot")).agg(*[F.sum(c).alias(f"_{c}") for c in columns])
        above = now.select(F.col("pivot").alias("up"), F.col("up").alias("next"))
        summed = now.join(below, "pivot", "left").join(above, "up", "left")
        now = stored(summed.select("pivot", F.col("next").alias("up"), *[(F.col(c) + F.coalesce(f"_{c}", F.lit(0))).alias(c) for c in columns]), "rollup")
    return now.select("pivot", *columns)


def _interval(rows: DataFrame, columns: list[str]) -> DataFrame:
    order = forest_index.number(rows.select("pivot", "k", "parent")).select("pivot", "node_lo", "node_hi").join(rows, "pivot")
    upto = Window.orderBy("node_lo").rowsBetween(Window.unboundedPreceding, 0)  # one row a node
    sums = stored(order.select("pivot", "node_lo", "node_hi", *columns, *[F.sum(c).over(upto).alias(f"_{c}") for c in columns]), "rollup")
    last = sums.select((F.col("node_lo") + 1).alias("node_hi"), *[F.col(f"_{c}").alias(f"to_{c}") for c in columns])
    return sums.join(last, "node_hi").select("pivot", *[(F.col(f"to_{c}") - F.col(f"_{c}") + F.col(c)).alias(c) for c in columns])


METHODS = {"task": _task, "levels": _levels, "doubling": _doubling, "interval": _interval}


def accumulate(nodes: DataFrame, own: DataFrame, columns: list[str], method: str | None = None) -> DataFrame:
    """nodes joined with subtree sums of `columns` of `own` (pivot, columns)."""
    rows = nodes.select("pivot", "k", "parent").join(own, "pivot", "left").select("pivot", "k", "parent", *[F.coalesce(F.col(c).cast("long"), F.lit(0)).alias(c) for c in columns])
    if method is None:
        method = "task" if nodes.limit(ONE_TASK + 1).count() <= ONE_TASK else "doubling"
    return nodes.join(METHODS[method](rows, columns), "pivot")
