"""Community metrics as expressions over primary values; undefined scores are null.

Names in scope: n, m2 (twice the edges), b, tri, trip, and the graph's n_all and m2_all.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Rule = Callable[[], Column]


@dataclass(frozen=True)
class Metric:
    name: str
    rule: Rule
    needs_motifs: bool = False

    def column(self) -> Column:
        return self.rule().alias(self.name)


def _d(name: str) -> Column:
    return F.col(name).cast("double")


def _ratio(a: Column, b: Column) -> Column:
    return F.try_divide(a, F.nullif(b, F.lit(0.0)))


def _part() -> Column:
    return _ratio(_d("m2"), _d("m2_all")) - F.pow(_ratio(_d("m2") + _d("b"), _d("m2_all")), F.lit(2))


METRICS: dict[str, Metric] = {}


def register(name: str, rule: Rule, needs_motifs: bool = False) -> Metric:
    """Adds a metric; any expression over the names in scope will do, blends of others included."""
    METRICS[name] = Metric(name, rule, needs_motifs)
    return METRICS[name]


register("average_degree", lambda: _ratio(_d("m2"), _d("n")))
register("internal_density", lambda: _ratio(_d("m2"), _d("n") * (_d("n") - 1)))
register("cut_ratio", lambda: 1 - _ratio(_d("b"), _d("n") * (_d("n_all") - _d("n"))))
register("conductance", lambda: 1 - _ratio(_d("b"), _d("m2") + _d("b")))
register("modularity_term", _part)
register("modularity_split", lambda: 2 * _part())
register("clustering", lambda: _ratio(3 * _d("tri"), _d("trip")), True)
register("separability", lambda: _ratio(_d("m2") / 2, _d("b")))
register("expansion", lambda: -_ratio(_d("b"), _d("n")))
register("triangle_density", lambda: _ratio(6 * _d("tri"), _d("n") * (_d("n") - 1) * (_d("n") - 2)), True)

TYPE_A = ("average_degree", "internal_density", "cut_ratio", "conductance", "modularity_split")
TYPE_B = ("clustering",)


def scored(values: DataFrame, names: list[str] | tuple[str, ...], n_all: Column | int, m2_all: Column | int) -> DataFrame:
    """values plus one column a metric."""
    as_column = lambda x: x if isinstance(x, Column) else F.lit(x)
    return values.withColumn("n_all", as_column(n_all)).withColumn("m2_all", as_column(m2_all)).select(*values.columns, *[METRICS[x].column() for x in names])


def modularity_partition(edges: DataFrame, partition: DataFrame) -> DataFrame:
    """(modularity) of any partition (community, v) of the vertices."""
    side = lambda x: partition.select(F.col("v").alias(x), F.col("community").alias(f"c{x}"))
    rows = edges.join(side("u"), "u").join(side("v"), "v")
    ends = rows.select(F.explode(F.array("cu", "cv")).alias("community"), (F.col("cu") == F.col("cv")).alias("inside"))
    per = ends.groupBy("community").agg(F.count_if("inside").alias("m2"), F.count(F.lit(1)).alias("vol"))
    total = per.agg(F.sum("vol").alias("all"))
    part = _d("m2") / _d("all") - F.pow(_d("vol") / _d("all"), F.lit(2))
    return per.crossJoin(F.broadcast(total)).agg(F.sum(part).alias("modularity"))
