"""Experiment graphs on the given tables.

Each is one query that yields canonical edges (u, v), written in the SQL that Spark and DuckDB share; `{name}` stands for a
table.  Three text-splitting sources differ by engine and are given for both.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coreforest.operators import vectorpairs
from coreforest.sources import tables

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

_CP = "SELECT DISTINCT o_custkey AS c, l_partkey AS p, c_nationkey AS nk FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey"


def _copurchase(w: int) -> str:
    return f"SELECT x.c AS u, y.c AS v FROM ({_CP}) x JOIN ({_CP}) y ON x.p = y.p AND x.nk = y.nk AND x.c < y.c GROUP BY x.c, y.c HAVING count(*) >= {w}"


def _geo(w: int) -> str:
    return (
        f"SELECT u + 1000 AS u, v + 1000 AS v FROM ({_copurchase(w)}) "
        "UNION SELECT 100 + c_nationkey, 1000 + c_custkey FROM {customer} "
        "UNION SELECT 10 + n_regionkey, 100 + n_nationkey FROM {nation} "
        "UNION SELECT 10 + x.r_regionkey, 10 + y.r_regionkey FROM {region} x JOIN {region} y ON x.r_regionkey < y.r_regionkey"
    )


def _shared(items: str, low: int, high: int) -> str:
    """Edges between owners of an item that `low` to `high` owners have."""
    kept = f"SELECT x FROM ({items}) GROUP BY x HAVING count(*) BETWEEN {low} AND {high}"
    return f"SELECT DISTINCT p.o AS u, q.o AS v FROM ({items}) p JOIN ({items}) q ON p.x = q.x AND p.o < q.o JOIN ({kept}) k ON k.x = p.x"


def _ids(pairs: str) -> str:
    """Bipartite pairs (a, b) with even ids for the first side and odd for the second."""
    return f"SELECT least(u, v) AS u, greatest(u, v) AS v FROM (SELECT DISTINCT 2 * a AS u, 2 * b + 1 AS v FROM ({pairs}))"


def _owned(items: str) -> str:
    """Owners and their items of two owners or more, whatever their number: the graph of both has no pairs of owners."""
    return f"SELECT p.o, p.x FROM ({items}) p JOIN (SELECT x FROM ({items}) GROUP BY x HAVING count(*) >= 2) k ON k.x = p.x"


_HREFS = "SELECT DISTINCT o, x FROM ({hrefs}) WHERE x <> ''"
#: name -> (Spark SQL, DuckDB SQL) of sources that split text.
SPLITS = {
    "lines": (
        r"SELECT DISTINCT doc_id AS o, trim(y) AS x FROM (SELECT doc_id, explode(split(text, '\n')) AS y FROM {documents}) WHERE length(trim(y)) >= 20",
        "SELECT DISTINCT doc_id AS o, trim(y) AS x FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS y FROM {documents}) WHERE length(trim(y)) >= 20",
    ),
    "words": (
        r"SELECT DISTINCT doc_id AS o, y AS x FROM (SELECT doc_id, explode(split(lower(text), ' ')) AS y FROM {documents}) WHERE length(y) >= 4",
        "SELECT DISTINCT doc_id AS o, y AS x FROM (SELECT doc_id, unnest(string_split(lower(text), ' ')) AS y FROM {documents}) WHERE length(y) >= 4",
    ),
    "hrefs": (
        "SELECT page_id AS o, explode(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS x FROM {pages}",
        "SELECT page_id AS o, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS x FROM {pages}",
    ),
    "number": (
        "cast(conv(substr(md5(x), 1, 12), 16, 10) AS bigint)",
        "cast('0x' || substr(md5(x), 1, 12) AS BIGINT)",
    ),
    "cosine": (
        "aggregate(zip_with(x.embedding, y.embedding, (p, q) -> cast(p AS double) * cast(q AS double)), double(0), (s, t) -> s + t)",
        "list_dot_product(x.embedding::DOUBLE[], y.embedding::DOUBLE[])",
    ),
}
_USERS = "SELECT DISTINCT user_id AS o, concat(event_type, cast(date_trunc('hour', ts) AS varchar(40))) AS x FROM {events}"
_SO = "SELECT DISTINCT l_suppkey AS o, l_orderkey AS x FROM {lineitem}"

GRAPHS: dict[str, str] = {
    "part_copurchase": "SELECT DISTINCT x.l_partkey AS u, y.l_partkey AS v FROM {lineitem} x JOIN {lineitem} y ON x.l_orderkey = y.l_orderkey AND x.l_partkey < y.l_partkey",
    "customer_copurchase": _copurchase(2),
    "geo_hierarchy": _geo(2),
    "geo_hierarchy_w1": _geo(1),
    "doc_line": _shared("{lines}", 2, 50),
    "doc_term": _shared("{words}", 3, 12),
    "customer_supplier": _ids("SELECT o_custkey AS a, l_suppkey AS b FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey"),
    "part_supplier": _ids("SELECT l_partkey AS a, l_suppkey AS b FROM {lineitem}"),
    "customer_part": _ids("SELECT o_custkey AS a, l_partkey AS b FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey"),
    "page_link": _shared(_HREFS, 2, 20),
    "page_target": _ids(f"SELECT o AS a, {{number}} AS b FROM ({_HREFS})"),
    "doc_line_target": _ids(f"SELECT o AS a, {{number}} AS b FROM ({_owned('{lines}')})"),
    "doc_term_target": _ids(f"SELECT o AS a, {{number}} AS b FROM ({_owned('{words}')})"),
    "user_cohour": f"SELECT DISTINCT p.o AS u, q.o AS v FROM ({_USERS}) p JOIN ({_USERS}) q ON p.x = q.x AND p.o < q.o",
    "embedding_cosine": "SELECT x.vec_id AS u, y.vec_id AS v FROM {embeddings} x JOIN {embeddings} y ON x.vec_id < y.vec_id WHERE {cosine} > 0.35",
    "embedding_knn8": "SELECT DISTINCT least(a, b) AS u, greatest(a, b) AS v FROM (SELECT a, b, row_number() OVER (PARTITION BY a ORDER BY s DESC, b) AS k FROM (SELECT x.vec_id AS a, y.vec_id AS b, {cosine} AS s FROM {embeddings} x JOIN {embeddings} y ON x.vec_id <> y.vec_id)) WHERE k <= 8",
    "supplier_coorder": f"SELECT p.o AS u, q.o AS v FROM ({_SO}) p JOIN ({_SO}) q ON p.x = q.x AND p.o < q.o GROUP BY p.o, q.o HAVING count(*) >= 3",
    "conversation_path": "SELECT conv_id * 1000 + turn AS u, conv_id * 1000 + turn + 1 AS v FROM {conversations} x WHERE EXISTS (SELECT 1 FROM {conversations} y WHERE y.conv_id = x.conv_id AND y.turn = x.turn + 1)",
    "nation_region": "SELECT 10 + n_regionkey AS u, 100 + n_nationkey AS v FROM {nation}",
}


#: Graphs whose SQL compares all pairs of vectors, by block products with the same result; the limits are those of the SQL.
BY_BLOCKS: dict[str, Callable[[DataFrame], DataFrame]] = {
    "embedding_cosine": lambda vectors: vectorpairs.above(vectors, 0.35),
    "embedding_knn8": lambda vectors: vectorpairs.nearest(vectors, 8),
}


#: Graphs of owners of shared items, with the items and limits of their SQL, and their owners are dealt in pairs only once common items have gone.
BY_ITEMS = {"doc_line": ("{lines}", 2, 50), "doc_term": ("{words}", 3, 12), "page_link": (_HREFS, 2, 20)}


def owners_of(items: DataFrame, low: int, high: int) -> DataFrame:
    """(u, v), u < v, of distinct (o, x) whose item `low` to `high` owners have; lists hold `high` owners at most."""
    kept = items.groupBy("x").agg(F.count(F.lit(1)).alias("n")).where(F.col("n").between(low, high)).select("x")
    lists = items.join(kept, "x", "left_semi").groupBy("x").agg(F.sort_array(F.collect_list("o")).alias("os"))
    later = F.expr("flatten(transform(os, (a, i) -> transform(slice(os, i + 2, size(os)), b -> struct(a AS u, b AS v))))")
    return lists.select(F.explode(later).alias("e")).select("e.u", "e.v").distinct()


def _filled(name: str, engine: int) -> str:
    return _engine(GRAPHS[name], engine)


def _engine(text: str, engine: int) -> str:
    for key, value in SPLITS.items():
        text = text.replace("{" + key + "}", value[engine])
    return text


def duckdb_sql(name: str) -> str:
    """The graph in DuckDB, over views named like the tables."""
    text = _filled(name, 1)
    for table in TABLES:
        text = text.replace("{" + table + "}", table)
    return f"SELECT u::BIGINT AS u, v::BIGINT AS v FROM ({text})"


def edges(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Canonical edges of a workload graph; only the columns it names are read."""
    if name in BY_BLOCKS:
        return BY_BLOCKS[name](tables.read(spark, sf_dir, "embeddings"))
    text = _engine(BY_ITEMS[name][0] if name in BY_ITEMS else GRAPHS[name], 0)
    used = {t: tables.read(spark, sf_dir, t) for t in TABLES if "{" + t + "}" in text}
    if name in BY_ITEMS:
        return owners_of(spark.sql(text, **used), *BY_ITEMS[name][1:]).select(F.col("u").cast("bigint").alias("u"), F.col("v").cast("bigint").alias("v"))
    found = spark.sql(f"SELECT cast(u AS bigint) AS u, cast(v AS bigint) AS v FROM ({text})", **used)
    return found
