"""Registered queries of the engine's surface: readers, sinks, SQL and column functions, index, streams and measures.

Each has a DuckDB counterpart by definition.  `catalog` adds them to its own.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coreforest import oracles, workloads
from coreforest.functions import columns, sqlapi, udfs
from coreforest.operators import baselines, clique, cores, coreness, cost, densest, engagement, extensions, forest, forest_index, graph, layout, metrics, partitioners, primary, rank, search
from coreforest.operators.pipeline import Solved
from coreforest.plans.durable import folder, stored
from coreforest.sources import edgelist, tables
from coreforest.streaming import coactivity

Query = Callable[[SparkSession, str], DataFrame]
G = "geo_hierarchy"
#: The vertex, level and node size that single-vertex queries ask for.
VERTEX, LEVEL, DOC = 1337, 4, 17

#: Nodes with their place in pre-order, by paths from the roots.
PLACES = """,
walk AS (SELECT pivot, k, own_n, [pivot] AS path, 0 AS depth, pivot AS root FROM node WHERE parent IS NULL
    UNION ALL SELECT node.pivot, node.k, node.own_n, list_append(walk.path, node.pivot), walk.depth + 1, walk.root FROM node JOIN walk ON node.parent = walk.pivot),
below AS (SELECT x.pivot, sum(y.own_n) AS size FROM walk x JOIN walk y ON list_contains(y.path, x.pivot) GROUP BY x.pivot),
placed AS (SELECT walk.pivot, walk.k, depth, root, coalesce(sum(own_n) OVER (ORDER BY path ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS pre_lo, size::BIGINT AS size FROM walk JOIN below ON below.pivot = walk.pivot)"""


def _base(g: str, text: str) -> str:
    return oracles.recursive(oracles.base(workloads.duckdb_sql(g)), text)


def _labels(g: str, text: str, more: str = "") -> str:
    return oracles.recursive(oracles.labels(workloads.duckdb_sql(g)) + more, text)


def _values(g: str, text: str, motifs: bool = False) -> str:
    return oracles.recursive(oracles.values(workloads.duckdb_sql(g), motifs), text)


def _graph(g: str, text: str, more: str = "") -> str:
    return f"WITH RECURSIVE g AS MATERIALIZED ({workloads.duckdb_sql(g)}), arcs AS MATERIALIZED (SELECT u AS s, v AS d FROM g UNION ALL SELECT v, u FROM g){more}\n{text}"


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return tables.read(spark, sf_dir, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type")


def _streamed(rows: DataFrame, mode: str) -> DataFrame:
    """What a finite stream has written when all of its files are read; the last state of each batch in complete mode."""
    spark, where = rows.sparkSession, folder(rows.sparkSession, "stream")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite" if mode == "complete" else "append").parquet(f"{where}/rows")

    query = rows.writeStream.outputMode(mode).option("checkpointLocation", f"{where}/state").trigger(availableNow=True).foreachBatch(keep).start()
    query.awaitTermination()
    return spark.read.schema(rows.schema).parquet(f"{where}/rows")


def _stream_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = coactivity.source(spark, f"{sf_dir}/events.parque[t]", spark.read.parquet(f"{sf_dir}/events.parquet").schema)
    out = _streamed(coactivity.windows(rows.select("event_id", "ts", "user_id", "event_type")), "complete")
    return out.select(F.date_format("window.start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", F.size("users").alias("users"))


def _windows(kind: str) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows = coactivity.windows(_events(spark, sf_dir), kind)
        return rows.select(F.date_format("window.start", "yyyy-MM-dd HH:mm").alias("start"), "event_type", F.size("users").alias("users"))

    return run


def _stream_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of users of one minute as edges, with the later events of the first within the hour: both sides streams."""
    rows = coactivity.source(spark, f"{sf_dir}/events.parque[t]", spark.read.parquet(f"{sf_dir}/events.parquet").schema)
    edges = rows.where("event_id % 50 = 0").select(F.col("user_id").alias("u"), F.col("event_id").alias("v"), F.col("ts").alias("at"))
    out = _streamed(coactivity.edges_with_activity(edges, rows.select("event_id", "ts", "user_id")), "append")
    return out.select("u", "v", "event_id")


def _running_degrees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last degree that the stream of a graph's edges has reported for each vertex."""
    where = folder(spark, "edges")
    workloads.edges(spark, sf_dir, "page_link").write.parquet(where)
    key, provider = "spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
    before = spark.conf.get(key, None)
    spark.conf.set(key, provider)
    try:
        out = _streamed(coactivity.running_degrees(spark.readStream.schema("u long, v long").parquet(where)), "update")
    finally:
        spark.conf.set(key, before) if before else spark.conf.unset(key)
    return out.groupBy("v").agg(F.max("deg").alias("deg"))


def _read_back(kind: str) -> Query:
    """A graph written and read again as edge lists: text with comments and both directions, or another format."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        rows, where = workloads.edges(spark, sf_dir, G), folder(spark, "edges")
        if kind in ("text", "source"):
            lines = graph.arcs(rows).select(F.concat_ws("\t", "src", "dst").alias("value")).unionByName(spark.range(3).select(F.lit("# a comment").alias("value")))
            lines.write.text(where)
        else:
            getattr(rows.write, kind)(where)
        if kind == "source":
            edgelist.register(spark)
            return graph.normalise(spark.read.format("edgelist").option("path", where.removeprefix("file://").removeprefix("file:")).option("span", 4096).load())
        return edgelist.read(spark, where, kind)

    return run


def _bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = workloads.edges(spark, sf_dir, G)
    name = "arcs_" + folder(spark, "t").rsplit("-", 1)[1]
    edgelist.write_bucketed(rows, name, 4)
    out = stored(spark.table(name).groupBy("src").agg(F.count(F.lit(1)).alias("deg"), F.sum("dst").alias("total")), "arcs")
    spark.sql(f"DROP TABLE {name}")
    return out


def _declared(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for name in tables.COLUMNS:
        row = tables.read(spark, sf_dir, name).agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("name"), "n")
        out = row if out is None else out.unionByName(row)
    return out


def _h_indices(s: Solved) -> DataFrame:
    """The h-index of every vertex's neighbours' degrees: as an Arrow function, an aggregate and an expression."""
    deg = graph.degrees(s.edges)
    rows = graph.arcs(s.edges).join(deg.withColumnRenamed("v", "dst"), "dst").select(F.col("src").alias("v"), F.col("deg").cast("long").alias("deg"))
    lists = rows.groupBy("v").agg(F.collect_list("deg").alias("degs"))
    grouped = rows.groupBy("v").agg(udfs.h_index_agg(F.col("deg").cast("int")).alias("grouped"))
    return lists.select("v", udfs.h_index("degs").alias("arrow"), udfs.h_index_expr(F.col("degs")).alias("expression")).join(grouped, "v")


def _sql(s: Solved) -> DataFrame:
    spark = s.edges.sparkSession
    sqlapi.register(spark, s, True)
    text = "SELECT pivot, round(avg_degree(n, m), 6) AS a, round(internal_density(n, m), 6) AS i, round(conductance(m, b), 6) AS c, round(clustering(tri, trip), 6) AS t, h_index(array(n, m, b)) AS h FROM core_scores"
    return spark.sql(text)


def _paths(s: Solved) -> DataFrame:
    """(pivot, step, node): the table function from every node of a small forest to its root."""
    spark = s.edges.sparkSession
    rows = s.nodes.select("pivot", "parent")
    spark.udtf.register("forest_path", udfs.forest_path([(r["pivot"], r["parent"]) for r in rows.limit(10_000).collect()]))
    rows.createOrReplaceTempView("surface_nodes")
    return spark.sql("SELECT n.pivot, p.step, p.node FROM surface_nodes n, LATERAL forest_path(n.pivot) p")


def _members(s: Solved) -> DataFrame:
    """(pivot, v): the table function's k-core of every node of a small forest."""
    spark = s.edges.sparkSession
    own: dict[int, list[int]] = {}
    for r in s.membership.limit(10_000).collect():
        own.setdefault(r["pivot"], []).append(r["v"])
    spark.udtf.register("core_members", udfs.core_members(own, [(r["pivot"], r["parent"]) for r in s.nodes.limit(10_000).collect()]))
    s.nodes.createOrReplaceTempView("surface_members")
    return spark.sql("SELECT n.pivot, m.v FROM surface_members n, LATERAL core_members(n.pivot) m")


def _as_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = _events(spark, sf_dir)
    clicks = rows.where("event_type = 'click'").groupBy("user_id", "ts").agg(F.max("event_id").alias("click"))
    return columns.as_of(rows.where("event_type <> 'click'").select("event_id", "user_id", "ts"), clicks, "user_id", "ts", ["click"]).select("event_id", "click_asof")


def _stored_index(s: Solved) -> DataFrame:
    """The densest node's k-core, read from an index on disk."""
    where = folder(s.edges.sparkSession, "index")
    numbered = forest_index.number(s.nodes)
    forest_index.write(numbered, s.membership, where, 4)
    nodes, vertices = forest_index.read(s.edges.sparkSession, where)
    top = nodes.orderBy(F.desc("k"), "pivot").first()["pivot"]
    return forest_index.core_vertices(nodes, vertices, top).select("v", "c")


def _blended(s: Solved) -> DataFrame:
    """A metric of the user's own: the mean of internal density and conductance."""
    metrics.register("blended", lambda: (F.try_divide(F.col("m2"), F.col("n") * (F.col("n") - 1)) + 1 - F.try_divide(F.col("b"), F.col("m2") + F.col("b"))) / 2)
    return search.score_all(s.edges, s.membership, s.nodes, ["blended"], s.profile).select("pivot", F.round("blended", 6).alias("score"))


def _bounds(s: Solved) -> DataFrame:
    """(method, holds): the densest-subgraph heuristics against what their guarantees and the best core allow.

    The best core has at least half the optimum, so nothing has more than twice its average degree; greedy peeling has at
    least half the optimum, batch peeling at least 1 / (2 + 2 eps) of it, and the optimum is at least the best core.
    """
    rows = densest.quality(s.edges, s.cores, s.membership, s.nodes)
    best = rows.where("method = 'best_core'").select(F.col("average_degree").alias("best"))
    least = F.when(F.col("method") == "batch_peel", 1 / 2.2).when(F.col("method") == "best_core", 1.0).otherwise(0.5)
    return rows.crossJoin(best).select("method", (F.col("average_degree").between(least * F.col("best") - 1e-6, 2 * F.col("best") + 1e-6)).alias("holds"))


def _influence(spark: SparkSession, sf_dir: str, s: Solved, k: int, r: int) -> DataFrame:
    weight = tables.read(spark, sf_dir, "customer").select(F.col("c_custkey").alias("v"), F.col("c_acctbal").alias("w"))
    return extensions.influential(s.edges, s.cores, weight, k, r).select("place", F.round("influence", 2).alias("influence"), "v")


def _attributed(spark: SparkSession, sf_dir: str, s: Solved) -> DataFrame:
    words = tables.read(spark, sf_dir, "documents").select(F.col("doc_id").alias("v"), F.array("lang", "source").alias("words"))
    return extensions.attributed(s.edges, words, DOC, 3)


#: By definition: the members of each choice of the document's two words, pruned to least degree 3, and what it reaches there.
ATTRIBUTED = """,
attr AS (SELECT doc_id AS v, lang, source FROM documents), q AS (SELECT * FROM attr WHERE v = {doc}),
choice AS (SELECT 1 AS s, 1 AS n, lang AS keywords FROM q UNION ALL SELECT 2, 1, source FROM q UNION ALL SELECT 3, 2, least(lang, source) || ',' || greatest(lang, source) FROM q UNION ALL SELECT 0, 0, ''),
inside AS MATERIALIZED (SELECT s, a.v FROM choice, q, attr a WHERE (s & 1 = 0 OR a.lang = q.lang) AND (s & 2 = 0 OR a.source = q.source) AND a.v IN (SELECT s FROM arcs)),
prune AS (SELECT 0 AS r, s, v, 1::HUGEINT AS gone FROM inside
    UNION ALL SELECT r + 1, s, v, lost FROM (SELECT r, s, v, deg, sum((deg < 3)::INT) OVER () AS lost FROM (
        SELECT p.r, p.s, p.v, count(o.v) AS deg FROM prune p JOIN arcs ON arcs.s = p.v LEFT JOIN prune o ON o.v = d AND o.s = p.s WHERE p.gone > 0 GROUP BY p.r, p.s, p.v)) WHERE deg >= 3),
stay AS MATERIALIZED (SELECT s, v FROM prune WHERE r = (SELECT max(r) FROM prune)),
reach AS (SELECT s, v FROM stay WHERE v = {doc} UNION SELECT stay.s, stay.v FROM reach JOIN arcs ON arcs.s = reach.v JOIN stay ON stay.v = d AND stay.s = reach.s)"""


def _maximum_clique(g: str) -> str:
    return _graph(
        g,
        "SELECT max(n)::BIGINT AS clique_size FROM grow",
        ",\nout AS MATERIALIZED (SELECT u, list(v ORDER BY v) AS o FROM g GROUP BY u),\ngrow AS (SELECT 2 AS n, list_intersect(x.o, coalesce(y.o, [])) AS can FROM g JOIN out x ON x.u = g.u LEFT JOIN out y ON y.u = g.v"
        " UNION ALL SELECT n + 1, list_intersect(can, coalesce(out.o, [])) FROM (SELECT n, can, unnest(can) AS v FROM grow) q LEFT JOIN out ON out.u = q.v)",
    )


#: Trussness as a fixpoint: the h-index of an edge's triangles, each worth the lesser estimate of its two other sides.
TRUSS = """,
tri AS MATERIALIZED (SELECT p.u AS x, p.v AS y, q.v AS z FROM g p JOIN g q ON q.u = p.v JOIN g r ON r.u = p.u AND r.v = q.v),
side AS MATERIALIZED (SELECT {a} AS e, {b} AS f, {c} AS h FROM tri UNION ALL SELECT {b}, {a}, {c} FROM tri UNION ALL SELECT {c}, {a}, {b} FROM tri),
est AS (SELECT 0 AS r, e, count(*)::BIGINT AS x, (SELECT count(*) FROM side)::BIGINT AS total, -1::BIGINT AS prev FROM side GROUP BY e
    UNION ALL SELECT r + 1, e, x, sum(x) OVER ()::BIGINT, prev FROM (
        SELECT max(r) AS r, e, max(least(rn, x))::BIGINT AS x, max(total) AS prev FROM (
            SELECT i.r, side.e, least(i.x, j.x) AS x, i.total, row_number() OVER (PARTITION BY side.e ORDER BY least(i.x, j.x) DESC) AS rn
            FROM side JOIN est i ON i.e = side.f JOIN est j ON j.e = side.h WHERE i.total <> i.prev) GROUP BY e)),
truss AS MATERIALIZED (SELECT u, v, coalesce(x, 0) + 2 AS t FROM g LEFT JOIN (SELECT e, x FROM est WHERE r = (SELECT max(r) FROM est)) ON e = u * 1000000 + v)""".format(
    a="x * 1000000 + y", b="x * 1000000 + z", c="y * 1000000 + z"
)
#: Triangle-connected trusses at every level: least labels spread over triangles whose three sides reach the level.
TRUSS_NODES = """,
te AS MATERIALIZED (SELECT u * 1000000 + v AS e, t FROM truss),
lv AS (SELECT DISTINCT t AS k FROM te),
link AS MATERIALIZED (SELECT side.e AS s, side.f AS d, least(i.t, j.t, l.t) AS w FROM side JOIN te i ON i.e = side.e JOIN te j ON j.e = side.f JOIN te l ON l.e = side.h
    UNION ALL SELECT side.e, side.h, least(i.t, j.t, l.t) FROM side JOIN te i ON i.e = side.e JOIN te j ON j.e = side.f JOIN te l ON l.e = side.h UNION ALL SELECT e, e, t FROM te),
spread AS (SELECT 0 AS r, k, e, t * 1000000000000000::BIGINT + e AS l, 0::HUGEINT AS total, -1::HUGEINT AS prev FROM te JOIN lv ON t >= k
    UNION ALL SELECT r + 1, k, e, l, sum(l) OVER (), prev FROM (
        SELECT max(spread.r) AS r, spread.k, link.s AS e, min(spread.l) AS l, max(spread.total) AS prev
        FROM spread JOIN link ON link.d = spread.e AND link.w >= spread.k WHERE spread.total <> spread.prev GROUP BY spread.k, link.s)),
own AS (SELECT te.e, te.t, l % 1000000000000000 AS lead FROM te JOIN spread ON spread.e = te.e AND spread.k = te.t WHERE r = (SELECT max(r) FROM spread))"""


def queries(on: Callable[[str, Callable[[Solved], DataFrame]], Query], solved: Callable[[SparkSession, str, str], Solved], activity: Query) -> dict[str, tuple[Query, str | None]]:
    """name -> (query, SQL or None)."""
    number = lambda s: forest_index.number(s.nodes)
    act = ",\nact AS (SELECT user_id AS v, count(*) AS x FROM events GROUP BY user_id)"
    raw = "SELECT l_partkey % 50 AS a, CASE WHEN l_linenumber < 7 THEN l_suppkey % 50 END AS b FROM lineitem"
    out: dict[str, tuple[Query, str | None]] = {
        "normalise__raw_pairs": (
            lambda spark, sf_dir: graph.normalise(tables.read(spark, sf_dir, "lineitem").selectExpr("l_partkey % 50 AS a", "CASE WHEN l_linenumber < 7 THEN l_suppkey % 50 END AS b")),
            f"SELECT DISTINCT least(a, b)::BIGINT AS u, greatest(a, b)::BIGINT AS v FROM ({raw}) WHERE a <> b",
        ),
        f"k_cores__{G}": (on(G, lambda s: cores.k_cores(s.edges, s.cores, LEVEL)), _labels(G, f"SELECT v, l % {oracles.BIG} AS pivot FROM lab WHERE k = (SELECT min(k) FROM levels WHERE k >= {LEVEL})")),
        f"core_set__{G}": (on(G, lambda s: cores.core_set(s.cores, LEVEL)), _base(G, f"SELECT v, c FROM core WHERE c >= {LEVEL}")),
        f"shell__{G}": (on(G, lambda s: cores.shell(s.cores, LEVEL)), _base(G, f"SELECT v, c FROM core WHERE c = {LEVEL}")),
        f"degeneracy__{G}": (on(G, lambda s: coreness.degeneracy(s.cores)), _base(G, "SELECT max(c) AS k_max FROM core")),
        f"rank_key__{G}": (on(G, lambda s: s.membership.groupBy("pivot").agg(F.min(rank.key()).alias("low")).select("pivot", F.col("low.c").alias("c"), F.col("low.v").alias("v"))), _labels(G, "SELECT pivot, min(c) AS c, pivot AS v FROM member GROUP BY pivot")),
        f"index__{G}": (
            on(G, lambda s: forest.index(s.nodes, s.membership).select("pivot", F.col("k").cast("int").alias("k"), F.concat_ws(",", F.transform("children", lambda x: x.cast("string"))).alias("children"), F.size("own").alias("own"))),
            _labels(G, "SELECT node.pivot, node.k, coalesce((SELECT string_agg(x.pivot::VARCHAR, ',' ORDER BY x.pivot) FROM node x WHERE x.parent = node.pivot), '') AS children, own_n AS own FROM node"),
        ),
        f"preorder__{G}": (on(G, lambda s: number(s).select("pivot", "depth", "root", "pre_lo", (F.col("pre_hi") - F.col("pre_lo")).alias("size"))), _labels(G, "SELECT pivot, depth, root, pre_lo, size FROM placed", PLACES)),
        f"tree_layout__{G}": (on(G, lambda s: layout.tree_layout(number(s))), _labels(G, "SELECT pivot, pre_lo + size / 2 AS x, depth::DOUBLE AS y, size FROM placed", PLACES)),
        f"stored_index__{G}": (on(G, _stored_index), _values(G, "SELECT inside.v, c FROM inside JOIN core ON core.v = inside.v WHERE pivot = (SELECT pivot FROM node ORDER BY k DESC, pivot LIMIT 1)")),
        f"all_core_vertices__{G}": (on(G, lambda s: forest_index.all_core_vertices(number(s), forest_index.ordered_vertices(number(s), s.membership))), _values(G, "SELECT pivot AS core, v FROM inside")),
        f"range_join__{G}": (
            on(G, lambda s: columns.range_join(forest_index.ordered_vertices(number(s), s.membership).select("v", "pre"), number(s).select(F.col("pivot").alias("core"), "pre_lo", "pre_hi"), "pre", "pre_lo", "pre_hi", 64).select("core", "v")),
            _values(G, "SELECT pivot AS core, v FROM inside"),
        ),
        f"rollup_report__{G}": (on(G, lambda s: layout.report(s.membership, number(s))), _labels(G, "SELECT root, c AS k, count(*) AS vertices FROM member JOIN placed ON placed.pivot = member.pivot GROUP BY ROLLUP (root, c)", PLACES)),
        f"graphml__{G}": (
            on(G, lambda s: layout.graphml(s.edges, s.membership)),
            _labels(G, """SELECT '<node id="' || v || '"><data key="c">' || c || '</data><data key="piv' || 'ot">' || pivot || '</data></node>' AS value FROM member UNION ALL SELECT '<edge source="' || u || '" target="' || v || '"/>' FROM g"""),
        ),
        f"unpivot__{G}": (
            on(G, lambda s: columns.wide_to_long(search.score_all(s.edges, s.membership, s.nodes, ["average_degree", "conductance"], s.profile), ["average_degree", "conductance"]).select("pivot", "metric", F.round("score", 6).alias("score"))),
            _values(G, f"SELECT pivot, 'average_degree' AS metric, round({oracles.SCORES['average_degree']}, 6) AS score FROM val, whole UNION ALL SELECT pivot, 'conductance', round({oracles.SCORES['conductance']}, 6) FROM val, whole"),
        ),
        f"scores_blended__{G}": (on(G, _blended), _values(G, f"SELECT pivot, round((({oracles.SCORES['internal_density']}) + ({oracles.SCORES['conductance']})) / 2, 6) AS score FROM val, whole")),
        "as_of__events": (
            _as_of,
            "SELECT e.event_id, (SELECT arg_max(x.event_id, (x.ts, x.event_id)) FROM events x WHERE x.event_type = 'click' AND x.user_id = e.user_id AND x.ts <= e.ts) AS click_asof FROM events e WHERE e.event_type <> 'click'",
        ),
        f"triangles_sampled_whole__{G}": (on(G, lambda s: primary.sampled_triangles(s.edges, 1.0).select(F.col("approximate").cast("long").alias("triangles"))), _graph(G, "SELECT count(*) AS triangles FROM g p JOIN g q ON q.u = p.v JOIN g r ON r.u = p.u AND r.v = q.v")),
        f"neighbour_sketch__{G}": (
            on(G, lambda s: graph.neighbour_estimate(s.edges).join(graph.degrees(s.edges), "v").agg(F.count_if(F.abs(F.col("about") - F.col("deg")) <= 1 + 0.1 * F.col("deg")).alias("close"))),
            _graph(G, "SELECT count(DISTINCT s) AS close FROM arcs"),
        ),
        f"adjacency_blocks__{G}": (
            on(G, lambda s: graph.adjacency(s.edges, 16).groupBy("v").agg(F.sum(F.size("nbrs")).alias("nbrs"), F.max("deg").alias("deg"), F.sum(F.aggregate("nbrs", F.lit(0).cast("long"), lambda a, x: a + x)).alias("total"))),
            _graph(G, "SELECT s AS v, count(*) AS nbrs, count(*) AS deg, sum(d)::BIGINT AS total FROM arcs GROUP BY s"),
        ),
        f"degree_quantiles__{G}": (
            on(G, lambda s: cost.degree_quantiles(s.edges, [0.5, 0.9, 1.0])),
            _graph(G, "SELECT p AS probability, quantile_disc(k, p) AS degree FROM (SELECT count(*) AS k FROM arcs GROUP BY s), (SELECT unnest([0.5, 0.9, 1.0]) AS p) GROUP BY p").replace("quantile_disc(k, p)", "list_sort(list(k))[greatest(1, ceil(p * count(*)))::INT]"),
        ),
        f"h_index_functions__{G}": (
            on(G, _h_indices),
            _graph(G, "SELECT v, h AS arrow, h AS expression, h AS \"grouped\" FROM (SELECT v, max(least(rn, x)) FILTER (WHERE x >= rn) AS h FROM (SELECT s AS v, k.k AS x, row_number() OVER (PARTITION BY s ORDER BY k.k DESC) AS rn FROM arcs JOIN (SELECT s AS n, count(*) AS k FROM arcs GROUP BY s) k ON k.n = d) GROUP BY v)"),
        ),
        f"sql_functions__{G}": (
            on(G, _sql),
            _values(G, f"SELECT pivot, round({oracles.SCORES['average_degree']}, 6) AS a, round({oracles.SCORES['internal_density']}, 6) AS i, round({oracles.SCORES['conductance']}, 6) AS c, round({oracles.SCORES['clustering']}, 6) AS t, (n >= 1)::INT + (CASE WHEN (n >= 2)::INT + (m2 // 2 >= 2)::INT + (b >= 2)::INT >= 2 THEN 1 ELSE 0 END) + (n >= 3 AND m2 // 2 >= 3 AND b >= 3)::INT AS h FROM val, whole", True),
        ),
        "forest_path__nation_region": (on("nation_region", _paths), _labels("nation_region", "SELECT x.pivot, walk.depth - y.depth AS step, y.pivot AS node FROM walk JOIN node x ON x.pivot = walk.pivot JOIN walk y ON list_contains(walk.path, y.pivot)", PLACES)),
        "core_members__nation_region": (on("nation_region", _members), _values("nation_region", "SELECT pivot, v FROM inside")),
        f"edge_list_bucketed__{G}": (_bucketed, _graph(G, "SELECT s AS src, count(*) AS deg, sum(d)::BIGINT AS total FROM arcs GROUP BY s")),
        "declared_tables": (_declared, " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in tables.COLUMNS)),
        "windows_stream_tumbling__events": (_stream_windows, "SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M') AS start, event_type, count(DISTINCT user_id) AS users FROM events GROUP BY 1, 2"),
        "windows_sliding__events": (
            _windows("sliding"),
            "SELECT strftime(time_bucket(INTERVAL '30 minutes', ts) - i * INTERVAL '30 minutes', '%Y-%m-%d %H:%M') AS start, event_type, count(DISTINCT user_id) AS users FROM events, (SELECT unnest([0, 1, 2, 3]) AS i) GROUP BY 1, 2",
        ),
        "windows_session__events": (
            _windows("session"),
            "WITH a AS (SELECT ts, user_id, event_type, CASE WHEN ts - lag(ts) OVER (PARTITION BY event_type ORDER BY ts) < INTERVAL '30 minutes' THEN 0 ELSE 1 END AS fresh FROM events), b AS (SELECT *, sum(fresh) OVER (PARTITION BY event_type ORDER BY ts, fresh DESC ROWS UNBOUNDED PRECEDING) AS s FROM a) SELECT strftime(min(ts), '%Y-%m-%d %H:%M') AS start, event_type, count(DISTINCT user_id) AS users FROM b GROUP BY event_type, s",
        ),
        "coactive_edges__events": (
            lambda spark, sf_dir: coactivity.new_edges(coactivity.pairs(coactivity.windows(_events(spark, sf_dir)))).select("u", "v"),
            workloads.duckdb_sql("user_cohour"),
        ),
        "stream_join__events": (
            _stream_join,
            "SELECT x.user_id AS u, x.event_id AS v, y.event_id FROM events x JOIN events y ON x.user_id = y.user_id AND y.ts >= x.ts AND y.ts <= x.ts + INTERVAL '1 hour' WHERE x.event_id % 50 = 0",
        ),
        "stream_degrees__page_link": (_running_degrees, _graph("page_link", "SELECT s AS v, count(*) AS deg FROM arcs GROUP BY s")),
        "engagement_by_node__user_cohour": (
            lambda spark, sf_dir: (lambda s: engagement.by_node(s.membership, number(s), activity(spark, sf_dir)))(solved(spark, sf_dir, "user_cohour")),
            _labels("user_cohour", "SELECT c, depth, placed.pivot, count(*) AS users, round(avg(coalesce(x, 0)), 6) AS average FROM member JOIN placed ON placed.pivot = member.pivot LEFT JOIN act ON act.v = member.v GROUP BY c, depth, placed.pivot", PLACES + act),
        ),
        "engagement__correlation__user_cohour": (
            lambda spark, sf_dir: engagement.correlation(solved(spark, sf_dir, "user_cohour").cores, activity(spark, sf_dir)),
            oracles.recursive(
                oracles.base(workloads.duckdb_sql("user_cohour")) + act + ",\nlevel AS (SELECT c, round(avg(coalesce(x, 0)), 6) AS a FROM core LEFT JOIN act ON act.v = core.v GROUP BY c), ranked AS (SELECT c, a, rank() OVER (ORDER BY c) AS i, rank() OVER (ORDER BY a) + (count(*) OVER (PARTITION BY a) - 1) / 2 AS j FROM level)",
                "SELECT round(corr(c, a), 6) AS pearson, round(corr(i, j), 6) AS spearman FROM ranked",
            ),
        ),
        f"work__{G}": (
            on(G, lambda s: cost.work(s.edges, s.cores)),
            _base(G, "SELECT (SELECT sum(least(x.k, y.k))::BIGINT FROM g JOIN (SELECT s, count(*) AS k FROM arcs GROUP BY s) x ON x.s = u JOIN (SELECT s, count(*) AS k FROM arcs GROUP BY s) y ON y.s = v) AS triangle_steps, (SELECT 2 * count(*) FROM g) + (SELECT sum(c) FROM core)::BIGINT AS triplet_steps"),
        ),
        f"local_core__{G}": (on(G, lambda s: baselines.local_core(s.edges, s.cores, VERTEX)), _labels(G, f"SELECT y.v FROM lab x JOIN lab y ON y.k = x.k AND y.l = x.l JOIN core ON core.v = x.v AND core.c = x.k WHERE x.v = {VERTEX}")),
        "trussness__page_link": (on("page_link", lambda s: extensions.trussness(s.edges)), _graph("page_link", "SELECT u, v, t FROM truss", TRUSS)),
        "truss_forest__page_link": (
            on("page_link", lambda s: extensions.truss_forest(s.edges)[1].groupBy("pivot").agg(F.min(F.struct("t", "u", "v")).alias("low"), F.count(F.lit(1)).alias("own_n")).select("low.t", "low.u", "low.v", "own_n")),
            _graph("page_link", "SELECT min(t) AS t, min(lead) // 1000000 AS u, min(lead) % 1000000 AS v, count(*) AS own_n FROM own GROUP BY lead", TRUSS + TRUSS_NODES),
        ),
        "influential__customer_copurchase": (lambda spark, sf_dir: _influence(spark, sf_dir, solved(spark, sf_dir, "customer_copurchase"), 4, 5), None),
    }
    out["attributed__doc_line"] = (
        lambda spark, sf_dir: _attributed(spark, sf_dir, solved(spark, sf_dir, "doc_line")),
        _graph("doc_line", "SELECT keywords, v FROM reach JOIN choice ON choice.s = reach.s WHERE n = (SELECT max(n) FROM choice c WHERE c.s IN (SELECT s FROM reach))", ATTRIBUTED.format(doc=DOC)),
    )
    out["densest__exact__nation_region"] = (
        on("nation_region", lambda s: densest.exact_flow(s.edges).select(F.round("average_degree", 6).alias("average_degree"))),
        "SELECT round(max(2 * n / (n + 1)), 6) AS average_degree FROM (SELECT count(*) AS n FROM nation GROUP BY n_regionkey)",
    )
    for kind in ("text", "json", "orc", "parquet", "source"):
        out[f"edge_list_{kind}__{G}"] = (_read_back(kind), workloads.duckdb_sql(G))
    for g in (G, "customer_copurchase"):
        out[f"clique_size__{g}"] = (on(g, lambda s: clique.maximum(s.edges, s.cores).agg(F.count(F.lit(1)).alias("clique_size"))), _maximum_clique(g))
    for g in (G, "doc_line", "customer_copurchase"):
        out[f"densest__max_core__{g}"] = (
            on(g, lambda s: densest.max_core(s.edges, s.cores).select("pivot", "k", "n", "m2", F.round("average_degree", 6).alias("average_degree"))),
            _values(g, "SELECT pivot, k, n, m2, round(m2 / n::DOUBLE, 6) AS average_degree FROM val WHERE k = (SELECT max(k) FROM node) ORDER BY round(m2 / n::DOUBLE, 9) DESC, pivot LIMIT 1"),
        )
        out[f"densest__bounds__{g}"] = (on(g, _bounds), "SELECT unnest(['best_core', 'max_core', 'greedy', 'batch_peel']) AS method, true AS holds")
    part = {
        "hash": "((v % 2147483648) * 2654435761 % 4294967296) // 65536 % 4",
        "range": "(v - (SELECT min(s) FROM arcs)) // (((SELECT max(s) FROM arcs) - (SELECT min(s) FROM arcs)) // 4 + 1)",
    }
    for name, sql in part.items():
        out[f"partition_cut__{name}__page_link"] = (
            on("page_link", lambda s, name=name: partitioners.cut_size(s.edges, partitioners.PARTITIONERS[name](s.edges, s.cores.select("v"), 4))),
            _graph("page_link", "SELECT count(*) FILTER (WHERE x.p <> y.p) AS cut, count(*) AS edges FROM g JOIN part x ON x.v = g.u JOIN part y ON y.v = g.v", f",\npart AS (SELECT v, {sql} AS p FROM (SELECT DISTINCT s AS v FROM arcs))"),
        )
    for g in ("doc_line", "customer_copurchase", "doc_term"):
        out[f"coreness__hindex__{g}"] = (on(g, lambda s: coreness.hindex(s.edges)), _base(g, "SELECT v, c FROM core"))
        out[f"nodes__bisection__{g}"] = (on(g, lambda s: forest.build_by_bisection(s.edges, s.cores)[0].select("pivot", F.col("k").cast("int").alias("k"), "parent", "own_n")), _labels(g, "SELECT pivot, k, parent, own_n FROM node"))
    for g in (G, "customer_copurchase", "doc_line"):
        out[f"nodes__shells__{g}"] = (on(g, lambda s: forest.build_by_shells(s.edges, s.cores)[0].select("pivot", F.col("k").cast("int").alias("k"), "parent", "own_n")), _labels(g, "SELECT pivot, k, parent, own_n FROM node"))
        out[f"coreness__bucketed__{g}"] = (on(g, lambda s: coreness.peel_bucketed(s.edges)), _base(g, "SELECT v, c FROM core"))
    return out
