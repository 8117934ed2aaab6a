"""Plain SQL over a solved graph: temporary views and SQL functions for the metrics."""

from __future__ import annotations

from pyspark.sql import SparkSession

from coreforest.functions import udfs
from coreforest.operators import metrics, search
from coreforest.operators.pipeline import Solved

#: SQL bodies of the metric functions (m is the number of edges).
FUNCTIONS = {
    "avg_degree": ("n BIGINT, m BIGINT", "2.0D * m / nullif(n, 0)"),
    "internal_density": ("n BIGINT, m BIGINT", "try_divide(2.0D * m, n * (n - 1))"),
    "cut_ratio": ("n BIGINT, b BIGINT, n_all BIGINT", "1 - try_divide(cast(b AS DOUBLE), n * (n_all - n))"),
    "conductance": ("m BIGINT, b BIGINT", "1 - try_divide(cast(b AS DOUBLE), 2 * m + b)"),
    "clustering": ("tri BIGINT, trip BIGINT", "try_divide(3.0D * tri, trip)"),
}


def register(spark: SparkSession, solved: Solved, motifs: bool = False) -> None:
    """Views core_membership, core_nodes, core_scores; functions avg_degree, internal_density, cut_ratio, conductance,
    clustering and h_index."""
    solved.membership.createOrReplaceTempView("core_membership")
    solved.nodes.createOrReplaceTempView("core_nodes")
    names = (*metrics.TYPE_A, *(metrics.TYPE_B if motifs else ()))
    scores = search.score_all(solved.edges, solved.membership, solved.nodes, names, solved.profile)
    scores.selectExpr("*", "m2 div 2 AS m").createOrReplaceTempView("core_scores")
    for name, (arguments, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({arguments}) RETURNS DOUBLE RETURN {body}")
    spark.udf.register("h_index", udfs.h_index)
