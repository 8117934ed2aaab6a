"""Small column expressions used around graphs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def cosine(a: Column, b: Column) -> Column:
    """Cosine of two arrays in double precision; null where undefined."""
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q.cast("double")), F.lit(0.0), lambda s, t: s + t)
    return F.try_divide(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, values: list[str]) -> DataFrame:
    """Each left row with the latest earlier-or-equal right row of its key: one union and one window, no range join."""
    names = [f"{v}_asof" for v in values]
    a = left.withColumn("_side", F.lit(1)).withColumns({n: F.lit(None).cast(right.schema[v].dataType) for n, v in zip(names, values, strict=True)})
    b = right.select(key, at, *[F.col(v).alias(n) for n, v in zip(names, values, strict=True)]).withColumn("_side", F.lit(0))
    rows = a.unionByName(b, allowMissingColumns=True)
    upto = Window.partitionBy(key).orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumns({n: F.last(n, ignorenulls=True).over(upto) for n in names}).where("_side = 1").drop("_side")


def range_join(points: DataFrame, spans: DataFrame, at: str, low: str, high: str, width: int) -> DataFrame:
    """Points with the spans [low, high) that hold them, by bins of `width` instead of a nested loop."""
    bins = F.explode(F.sequence(F.floor(F.col(low) / width), F.floor((F.col(high) - 1) / width))).alias("_bin")
    a = points.withColumn("_bin", F.floor(F.col(at) / width))
    b = spans.where(F.col(high) > F.col(low)).select("*", bins)
    return a.join(b, "_bin").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("_bin")


def wide_to_long(scores: DataFrame, names: list[str]) -> DataFrame:
    """(pivot, k, metric, score) from one column a metric."""
    return scores.select("pivot", "k", *names).unpivot(["pivot", "k"], names, "metric", "score")
