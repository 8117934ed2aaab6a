"""Best k-core search: contributions by vertex, sums by node, rollup, scores, argmax."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coreforest.operators import metrics, primary, rollup
from coreforest.operators import profile as profiles
from coreforest.plans.durable import stored

ROUND = 9


def primary_values(edges: DataFrame, membership: DataFrame, nodes: DataFrame, motifs: bool = False, profile: DataFrame | None = None, method: str | None = None, triangles: str = "degree") -> DataFrame:
    """(pivot, k, parent, n, m2, b [, tri, trip]) of every node's k-core."""
    cores = membership.select("v", "c")
    if profile is None:
        profile = profiles.compute(edges, cores)
    own, columns = primary.type_a(profile, membership), ["n", "m2", "b"]
    if motifs:
        own = own.join(primary.triangles(edges, membership, triangles), "pivot", "left").join(primary.triplets(edges, cores, membership), "pivot", "left")
        columns += ["tri", "trip"]
    return rollup.accumulate(nodes.select("pivot", "k", "parent"), own, columns, method)


def score_all(edges: DataFrame, membership: DataFrame, nodes: DataFrame, names=metrics.TYPE_A, profile: DataFrame | None = None, values: DataFrame | None = None) -> DataFrame:
    """One row a node with a column for each metric, from one rollup."""
    motifs = any(metrics.METRICS[x].needs_motifs for x in names)
    if values is None:
        values = primary_values(edges, membership, nodes, motifs, profile)
    whole = values.where("parent is null").agg(F.sum("n").alias("n_all"), F.sum("m2").alias("m2_all"))  # roots are the components
    rows = values.crossJoin(F.broadcast(whole))
    return rows.select(*values.columns, *[metrics.METRICS[x].column() for x in names])


def best(scores: DataFrame, name: str, exclude_roots: bool = False) -> DataFrame:
    """The node with the highest score; ties go to the larger k, then the smaller pivot.  Roots have no boundary, so under
    cut ratio and conductance they all tie at 1 unless excluded."""
    rows = scores.where(F.col(name).isNotNull())
    if exclude_roots:
        rows = rows.where("parent is not null")
    return rows.orderBy(F.round(name, ROUND).desc(), F.col("k").desc(), "pivot").limit(1)


def best_core(edges: DataFrame, membership: DataFrame, nodes: DataFrame, metric: str, profile: DataFrame | None = None, exclude_roots: bool = False) -> DataFrame:
    return best(score_all(edges, membership, nodes, [metric], profile), metric, exclude_roots)


def core_set_values(edges: DataFrame, membership: DataFrame, motifs: bool = False, profile: DataFrame | None = None) -> DataFrame:
    """(k, n, m2, b [, tri, trip]) of every k-core set at a non-empty shell: contributions by own coreness, suffix sums over k."""
    cores = membership.select("v", "c")
    if profile is None:
        profile = profiles.compute(edges, cores)
    by_level = membership.select("v", "c", F.col("c").cast("long").alias("pivot"))
    own, columns = primary.type_a(profile, by_level), ["n", "m2", "b"]
    if motifs:
        own = own.join(primary.triangles(edges, by_level), "pivot", "left").join(primary.triplets(edges, cores, by_level), "pivot", "left")
        columns += ["tri", "trip"]
    down = Window.orderBy(F.col("pivot").desc()).rowsBetween(Window.unboundedPreceding, 0)  # at most k_max + 1 rows
    return own.select(F.col("pivot").cast("int").alias("k"), *[F.sum(F.coalesce(c, F.lit(0))).over(down).alias(c) for c in columns])


def score_levels(edges: DataFrame, membership: DataFrame, names=metrics.TYPE_A, profile: DataFrame | None = None) -> DataFrame:
    motifs = any(metrics.METRICS[x].needs_motifs for x in names)
    values = stored(core_set_values(edges, membership, motifs, profile), "levels")
    whole = values.agg(F.max("n").alias("n_all"), F.max("m2").alias("m2_all"))
    return values.crossJoin(F.broadcast(whole)).select(*values.columns, *[metrics.METRICS[x].column() for x in names])


def best_k(edges: DataFrame, membership: DataFrame, metric: str, profile: DataFrame | None = None) -> DataFrame:
    """The k whose k-core set scores highest; ties go to the larger k."""
    return score_levels(edges, membership, [metric], profile).where(F.col(metric).isNotNull()).orderBy(F.round(metric, ROUND).desc(), F.col("k").desc()).limit(1)


def size_bounded(scores: DataFrame, low: int, high: int, metric: str) -> DataFrame:
    """The best k-core whose number of vertices lies in [low, high]."""
    return best(scores.where(F.col("n").between(low, high)), metric)


def threshold(scores: DataFrame, k_min: int, metric: str, at_least: float) -> DataFrame:
    """All k-cores with degree and score guarantees."""
    return scores.where((F.col("k") >= k_min) & (F.col(metric) >= at_least))
