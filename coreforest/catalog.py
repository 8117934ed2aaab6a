"""Registered queries of the graph engine, `<method>__<graph>`, and their DuckDB counterparts by definition."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coreforest import oracles, surface, workloads
from coreforest.operators import baselines, clique, components, coreness, cores, cost, densest, engagement, extensions, forest, forest_index, graph, layout, metrics, partitioners, pipeline, primary, rank, rollup, search

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
_SOLVED: dict[tuple, pipeline.Solved] = {}

#: Branching, deep, disconnected, closed-form and star-shaped graphs for the queries of every method.
FULL = ("doc_line", "geo_hierarchy", "customer_copurchase")
SOME = ("page_link", "supplier_coorder", "nation_region", "conversation_path", "embedding_cosine")


def solved(spark: SparkSession, sf_dir: str, name: str) -> pipeline.Solved:
    """Coreness, forest and profile of a workload graph, made when a query needs them and kept in files for the session's others."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _SOLVED:
        _SOLVED[key] = pipeline.Solved(workloads.edges(spark, sf_dir, name))
    return _SOLVED[key]


def _add(name: str, query: Query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


def _on(g: str, run: Callable[[pipeline.Solved], DataFrame]) -> Query:
    return lambda spark, sf_dir: run(solved(spark, sf_dir, g))


def _nodes(found: forest.Forest) -> DataFrame:
    return found[0].select("pivot", F.col("k").cast("int").alias("k"), "parent", "own_n")


def _activity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/events.parquet").groupBy(F.col("user_id").alias("v")).agg(F.count(F.lit(1)).alias("x"))


NODES = "SELECT pivot, k, parent, own_n FROM node"
CORE = "SELECT v, c FROM core"
for g in workloads.GRAPHS:
    sql = workloads.duckdb_sql(g)
    _add(f"edges__{g}", lambda spark, sf_dir, g=g: workloads.edges(spark, sf_dir, g), sql)
    _add(f"coreness__{g}", _on(g, lambda s: s.cores), oracles.recursive(oracles.base(sql), CORE))
    _add(f"nodes__{g}", _on(g, lambda s: _nodes((s.nodes, s.membership))), oracles.recursive(oracles.labels(sql), NODES))

for g in FULL + SOME:
    sql = workloads.duckdb_sql(g)
    base = lambda text, sql=sql: oracles.recursive(oracles.base(sql), text)
    lab = lambda text, sql=sql: oracles.recursive(oracles.labels(sql), text)
    val = lambda text, motifs=False, sql=sql: oracles.recursive(oracles.values(sql, motifs), text)
    _add(
        f"stats__{g}",
        _on(g, lambda s: cost.graph_stats(s.edges, s.cores, s.nodes)),
        lab("SELECT (SELECT count(*) FROM core) AS n, (SELECT count(*) FROM g) AS m, round((SELECT 2 * count(*) FROM g) / (SELECT count(*) FROM core)::DOUBLE, 6) AS d_avg, (SELECT max(n) FROM (SELECT count(*) AS n FROM arcs GROUP BY s)) AS d_max, (SELECT max(c) FROM core) AS k_max, count(*) AS nodes, count(*) FILTER (WHERE parent IS NULL) AS roots FROM node"),
    )
    _add(f"degrees__{g}", _on(g, lambda s: graph.degrees(s.edges)), base("SELECT s AS v, count(*) AS deg FROM arcs GROUP BY s"))
    _add(f"shell_sizes__{g}", _on(g, lambda s: cores.shell_sizes(s.cores)), base("SELECT c AS k, count(*) AS n FROM core GROUP BY c"))
    _add(f"rank__{g}", _on(g, lambda s: rank.dense_rank_ids(s.cores)), base("SELECT v, c, row_number() OVER (ORDER BY c, v) - 1 AS rank FROM core"))
    _add(f"membership__{g}", _on(g, lambda s: s.membership), lab("SELECT v, c, pivot FROM member"))
    _add(f"roots__{g}", _on(g, lambda s: s.nodes.where("parent is null").select("pivot", "k")), lab("SELECT pivot, k FROM node WHERE parent IS NULL"))
    _add(f"children__{g}", _on(g, lambda s: s.nodes.where("parent is not null").groupBy(F.col("parent").alias("pivot")).agg(F.count(F.lit(1)).alias("children"))), lab("SELECT parent AS pivot, count(*) AS children FROM node WHERE parent IS NOT NULL GROUP BY parent"))
    _add(f"profile__{g}", _on(g, lambda s: s.profile.select("v", "gt", "eq", "lt")), base("SELECT s AS v, count(*) FILTER (WHERE y.c > x.c) AS gt, count(*) FILTER (WHERE y.c = x.c) AS eq, count(*) FILTER (WHERE y.c < x.c) AS lt FROM arcs JOIN core x ON x.v = s JOIN core y ON y.v = d GROUP BY s"))
    _add(f"components__{g}", _on(g, lambda s: components.label(s.edges)), f"WITH RECURSIVE g AS MATERIALIZED ({sql}), a AS (SELECT u AS s, v AS d FROM g UNION SELECT v, u FROM g), r AS (SELECT s AS v, s AS comp FROM a UNION SELECT a.d, r.comp FROM r JOIN a ON a.s = r.v WHERE r.comp < a.d) SELECT v, min(comp) AS comp FROM r GROUP BY v")
    _add(f"primary_a__{g}", _on(g, lambda s: search.primary_values(s.edges, s.membership, s.nodes, profile=s.profile).select("pivot", "n", "m2", "b")), val("SELECT pivot, n, m2, b FROM val"))
    _add(f"primary_b__{g}", _on(g, lambda s: search.primary_values(s.edges, s.membership, s.nodes, True, s.profile).select("pivot", "tri", "trip")), val("SELECT pivot, tri, trip FROM val", True))

for g in FULL:
    sql = workloads.duckdb_sql(g)
    for m in metrics.METRICS:
        _add(f"scores_{m}__{g}", _on(g, lambda s, m=m: search.score_all(s.edges, s.membership, s.nodes, [m], s.profile).select("pivot", "k", F.round(m, 6).alias("score"))), oracles.scores(sql, m))
    for m in (*metrics.TYPE_A, *metrics.TYPE_B):
        short = ["pivot", "k", "n", "m2", "b"]
        _add(f"best_core_{m}__{g}", _on(g, lambda s, m=m, short=short: search.best_core(s.edges, s.membership, s.nodes, m, s.profile).select(*short, F.round(m, 6).alias("score"))), oracles.best(sql, m))
        _add(f"best_k_{m}__{g}", _on(g, lambda s, m=m, short=short: search.best_k(s.edges, s.membership, m, s.profile).select(*short[1:], F.round(m, 6).alias("score"))), oracles.best_k(sql, m))

# --- variants and baselines against the same oracles -----------------------------------------------------------------
_core = {g: ORACLES[f"coreness__{g}"] for g in workloads.GRAPHS}
_node = {g: ORACLES[f"nodes__{g}"] for g in workloads.GRAPHS}
for g in ("page_target", "nation_region"):
    _add(f"coreness__peel__{g}", _on(g, lambda s: coreness.peel(s.edges)), _core[g])
    _add(f"coreness__bucketed__{g}", _on(g, lambda s: coreness.peel_bucketed(s.edges)), _core[g])
for g in ("doc_line", "geo_hierarchy"):
    _add(f"coreness__hindex__{g}", _on(g, lambda s: coreness.hindex(s.edges)), _core[g])
    _add(f"coreness__serial__{g}", _on(g, lambda s: baselines.serial_peel(s.edges)), _core[g])
    _add(f"nodes__reduction__{g}", _on(g, lambda s: _nodes(forest.build_by_reduction(s.edges, s.cores))), _node[g])
    _add(f"nodes__priority_search__{g}", _on(g, lambda s: _nodes(baselines.priority_search_forest(s.edges, s.cores))), _node[g])
    _add(f"nodes__partition_merge__{g}", _on(g, lambda s: _nodes(baselines.partition_merge_forest(s.edges, s.cores))), _node[g])
    _add(f"primary__descending__{g}", _on(g, lambda s: baselines.descending_scores(s.edges, s.membership)), oracles.recursive(oracles.values(workloads.duckdb_sql(g), True), "SELECT pivot, n, m2, b, tri, trip FROM val"))
    _add(f"local_parents__{g}", _on(g, lambda s: baselines.local_parents(s.edges, s.membership)), oracles.recursive(oracles.labels(workloads.duckdb_sql(g)), "SELECT pivot, parent FROM node"))
    for m in ("rank", "array", "blocks"):
        _add(f"triangles__{m}__{g}", _on(g, lambda s, m=m: rollup.accumulate(s.nodes.select("pivot", "k", "parent"), primary.triangles(s.edges, s.membership, m), ["tri"]).select("pivot", "tri")), oracles.recursive(oracles.values(workloads.duckdb_sql(g), True), "SELECT pivot, tri FROM val"))
    for m in rollup.METHODS:
        _add(f"rollup__{m}__{g}", _on(g, lambda s, m=m: search.primary_values(s.edges, s.membership, s.nodes, profile=s.profile, method=m).select("pivot", "n", "m2", "b")), ORACLES[f"primary_a__{g}"])
_add("nodes__shells__page_target", _on("page_target", lambda s: _nodes(forest.build_by_shells(s.edges, s.cores))), _node["page_target"])
_add("nodes__bisection__page_link", _on("page_link", lambda s: _nodes(forest.build_by_bisection(s.edges, s.cores))), _node["page_link"])
_add("nodes__bisection__geo_hierarchy", _on("geo_hierarchy", lambda s: _nodes(forest.build_by_bisection(s.edges, s.cores))), _node["geo_hierarchy"])
for p in ("label_propagation", "multilevel"):
    _add(f"partition_cut__{p}__page_link", _on("page_link", lambda s, p=p: partitioners.cut_size(s.edges, partitioners.PARTITIONERS[p](s.edges, s.cores.select("v"), 4))))
_add("components__hashmin__page_link", _on("page_link", lambda s: components.label(s.edges, method="hashmin")), ORACLES["components__page_link"])

# --- applications ----------------------------------------------------------------------------------------------------
for g in ("doc_line", "geo_hierarchy"):
    _add(f"densest__serial_best__{g}", _on(g, lambda s: densest.best_average_degree_serial(s.edges, s.membership, s.nodes).select("pivot", "k", "n", "m2", "b", F.round("average_degree", 6).alias("score"))), ORACLES[f"best_core_average_degree__{g}"])


def _clique_inside(s: pipeline.Solved) -> DataFrame:
    numbered = forest_index.number(s.nodes)
    best = densest.best_average_degree(s.edges, s.membership, s.nodes, s.profile).first()
    part = forest_index.core_vertices(numbered, forest_index.ordered_vertices(numbered, s.membership), best["pivot"])
    return clique.contained(part, clique.maximum(s.edges, s.cores))


_add("clique_in_best_core__doc_line", _on("doc_line", _clique_inside))
_add("size_bounded__geo_hierarchy", _on("geo_hierarchy", lambda s: search.size_bounded(search.score_all(s.edges, s.membership, s.nodes, ["average_degree"], s.profile), 60, 1000, "average_degree").select("pivot", "k", "n", F.round("average_degree", 6).alias("score"))), oracles.recursive(oracles.values(workloads.duckdb_sql("geo_hierarchy")), "SELECT pivot, k, n, round(m2 / n::DOUBLE, 6) AS score FROM val WHERE n BETWEEN 60 AND 1000 ORDER BY round(m2 / n::DOUBLE, 9) DESC, k DESC, pivot LIMIT 1"))
_add("threshold__geo_hierarchy", _on("geo_hierarchy", lambda s: search.threshold(search.score_all(s.edges, s.membership, s.nodes, ["internal_density"], s.profile), 5, "internal_density", 0.1).select("pivot", "k", F.round("internal_density", 6).alias("score"))), oracles.recursive(oracles.values(workloads.duckdb_sql("geo_hierarchy")), "SELECT pivot, k, round(m2 / (n * (n - 1))::DOUBLE, 6) AS score FROM val WHERE k >= 5 AND m2 / (n * (n - 1))::DOUBLE >= 0.1"))
_add("path_to_root__geo_hierarchy", _on("geo_hierarchy", lambda s: forest_index.ancestors(forest_index.number(s.nodes), s.membership, 1337).select("pivot", "k")), oracles.recursive(oracles.labels(workloads.duckdb_sql("geo_hierarchy")) + ",\nwalk AS (SELECT node.pivot, node.k, node.parent FROM node JOIN member ON member.pivot = node.pivot WHERE member.v = 1337 UNION SELECT node.pivot, node.k, node.parent FROM walk JOIN node ON node.pivot = walk.parent)", "SELECT pivot, k FROM walk"))
_add("core_of__geo_hierarchy", _on("geo_hierarchy", lambda s: forest_index.core_of(forest_index.number(s.nodes), s.membership, 1337, 4).select("pivot", "k")), oracles.recursive(oracles.labels(workloads.duckdb_sql("geo_hierarchy")) + ",\nwalk AS (SELECT node.pivot, node.k, node.parent FROM node JOIN member ON member.pivot = node.pivot WHERE member.v = 1337 UNION SELECT node.pivot, node.k, node.parent FROM walk JOIN node ON node.pivot = walk.parent)", "SELECT pivot, k FROM walk WHERE k >= 4 ORDER BY k LIMIT 1"))
_add("layers__doc_line", _on("doc_line", lambda s: layout.layers(s.cores)), oracles.recursive(oracles.base(workloads.duckdb_sql("doc_line")), "SELECT c AS k, count(*) AS vertices FROM core GROUP BY c"))
_ACT = "act AS (SELECT user_id AS v, count(*) AS x FROM events GROUP BY user_id)"
_add("engagement__user_cohour", lambda spark, sf_dir: engagement.by_coreness(solved(spark, sf_dir, "user_cohour").cores, _activity(spark, sf_dir)), oracles.recursive(oracles.base(workloads.duckdb_sql("user_cohour")) + ",\n" + _ACT, "SELECT c, count(*) AS users, round(avg(coalesce(x, 0)), 6) AS average FROM core LEFT JOIN act ON act.v = core.v GROUP BY c"))
_add("modularity_of_nations__customer_copurchase", lambda spark, sf_dir: metrics.modularity_partition(solved(spark, sf_dir, "customer_copurchase").edges, spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_nationkey").alias("community"), F.col("c_custkey").alias("v"))).select(F.round("modularity", 6).alias("modularity")), f"WITH g AS ({workloads.duckdb_sql('customer_copurchase')}), e AS (SELECT x.c_nationkey AS a, y.c_nationkey AS b FROM g JOIN customer x ON x.c_custkey = u JOIN customer y ON y.c_custkey = v), p AS (SELECT a AS c, a = b AS i FROM e UNION ALL SELECT b, a = b FROM e), t AS (SELECT c, count(*) FILTER (WHERE i) AS m2, count(*) AS vol FROM p GROUP BY c) SELECT round(sum(m2 / w - (vol / w) ** 2), 6) AS modularity FROM t, (SELECT sum(vol)::DOUBLE AS w FROM t)")


_add("edgeconn_forest__page_link", _on("page_link", lambda s: extensions.edgeconn_forest(s.edges)))
_add("triangle_work__doc_line", _on("doc_line", lambda s: primary.triangle_work(s.edges)), f"WITH g AS MATERIALIZED ({workloads.duckdb_sql('doc_line')}), d AS (SELECT s, count(*) AS k FROM (SELECT u AS s FROM g UNION ALL SELECT v FROM g) GROUP BY s) SELECT sum(least(x.k, y.k))::BIGINT AS work FROM g JOIN d x ON x.s = u JOIN d y ON y.s = v")
_add("full_pipeline__geo_hierarchy", lambda spark, sf_dir: pipeline.run(workloads.edges(spark, sf_dir, "geo_hierarchy")).select("pivot", "k", "n", "m2", "b", F.round("average_degree", 6).alias("score")), ORACLES["best_core_average_degree__geo_hierarchy"])


for _name, (_query, _sql) in surface.queries(_on, solved, _activity).items():
    _add(_name, _query, _sql)


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The best core by average degree of the branching workload."""
    return pipeline.run(workloads.edges(spark, sf_dir, "geo_hierarchy")).select("pivot", "k", "n", "m2", "b", F.round("average_degree", 6).alias("score"))
