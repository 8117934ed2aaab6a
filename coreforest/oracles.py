"""DuckDB counterparts that recompute results by definition, from nothing but a graph's edges.

Coreness is a recursive h-index; k-core membership at all levels at once is recursive minimum labels, a label being
coreness * 10^15 + vertex; primary values count edges, closed triples and pairs inside each expanded k-core.
"""

from __future__ import annotations

import re

BIG = 1_000_000_000_000_000


def base(graph: str) -> str:
    """CTEs g (u, v), arcs (s, d), core (v, c)."""
    return f"""g AS MATERIALIZED ({graph}),
arcs AS MATERIALIZED (SELECT u AS s, v AS d FROM g UNION ALL SELECT v, u FROM g),
est AS (SELECT 0 AS r, s AS v, count(*)::BIGINT AS e, (SELECT count(*) FROM arcs)::BIGINT AS total, -1::BIGINT AS prev FROM arcs GROUP BY s
    UNION ALL SELECT r + 1, v, e, sum(e) OVER ()::BIGINT, prev FROM (
        SELECT max(r) AS r, s AS v, max(least(rn, e))::BIGINT AS e, max(total) AS prev FROM (
            SELECT est.r, arcs.s, est.e, est.total, row_number() OVER (PARTITION BY arcs.s ORDER BY est.e DESC) AS rn
            FROM est JOIN arcs ON arcs.d = est.v WHERE est.total <> est.prev) GROUP BY s)),
core AS MATERIALIZED (SELECT v, e::INT AS c FROM est WHERE r = (SELECT max(r) FROM est))"""


def labels(graph: str) -> str:
    """base plus lab (k, v, l), member (v, c, pivot), node (pivot, k, parent, own_n)."""
    return (
        base(graph)
        + f""",
levels AS (SELECT DISTINCT c AS k FROM core),
within AS MATERIALIZED (SELECT s, d, least(x.c, y.c) AS w FROM arcs JOIN core x ON x.v = s JOIN core y ON y.v = d UNION ALL SELECT v, v, c FROM core),
spread AS (SELECT 0 AS r, k, v, c * {BIG}::BIGINT + v AS l, 0::HUGEINT AS total, -1::HUGEINT AS prev FROM core JOIN levels ON c >= k
    UNION ALL SELECT r + 1, k, v, l, sum(l) OVER (), prev FROM (
        SELECT max(spread.r) AS r, spread.k, within.s AS v, min(spread.l) AS l, max(spread.total) AS prev
        FROM spread JOIN within ON within.d = spread.v AND within.w >= spread.k WHERE spread.total <> spread.prev GROUP BY spread.k, within.s)),
lab AS MATERIALIZED (SELECT k, v, l FROM spread WHERE r = (SELECT max(r) FROM spread)),
member AS MATERIALIZED (SELECT core.v, c, l % {BIG} AS pivot FROM core JOIN lab ON lab.v = core.v AND lab.k = c),
own AS (SELECT pivot, min(c) AS k, count(*) AS own_n FROM member GROUP BY pivot),
up AS (SELECT pivot, own.k, max(lab.k) AS pk FROM own JOIN lab ON lab.v = pivot AND lab.k < own.k AND lab.l // {BIG} = lab.k GROUP BY pivot, own.k),
node AS MATERIALIZED (SELECT own.pivot, own.k, lab.l % {BIG} AS parent, own_n FROM own LEFT JOIN up ON up.pivot = own.pivot LEFT JOIN lab ON lab.v = own.pivot AND lab.k = up.pk)"""
    )


def values(graph: str, motifs: bool = False) -> str:
    """labels plus inside (pivot, v) and val (pivot, k, parent, n, m2, b [, tri, trip]), counted in the expanded k-cores."""
    text = (
        labels(graph)
        + """,
inside AS MATERIALIZED (SELECT node.pivot, node.k, y.v FROM node JOIN lab x ON x.k = node.k AND x.v = node.pivot JOIN lab y ON y.k = node.k AND y.l = x.l),
deg AS (SELECT s AS v, count(*) AS d FROM arcs GROUP BY s),
ind AS MATERIALIZED (SELECT x.pivot, x.v, count(y.v) AS d FROM inside x JOIN arcs ON s = x.v LEFT JOIN inside y ON y.pivot = x.pivot AND y.v = arcs.d GROUP BY x.pivot, x.v),
flat AS (SELECT ind.pivot, count(*)::BIGINT AS n, sum(ind.d)::BIGINT AS m2, sum(deg.d - ind.d)::BIGINT AS b, sum(ind.d * (ind.d - 1) // 2)::BIGINT AS trip FROM ind JOIN deg ON deg.v = ind.v GROUP BY ind.pivot)"""
    )
    if motifs:
        text += """,
three AS MATERIALIZED (SELECT p.u AS x, least(i.c, j.c, k.c) AS c, count(*) AS k FROM g p JOIN g q ON q.u = p.v JOIN g r ON r.u = p.u AND r.v = q.v JOIN core i ON i.v = p.u JOIN core j ON j.v = p.v JOIN core k ON k.v = q.v GROUP BY 1, 2),
tris AS (SELECT a.pivot, sum(three.k)::BIGINT AS tri FROM three JOIN inside a ON a.v = x AND a.k <= three.c GROUP BY a.pivot),
val AS MATERIALIZED (SELECT node.pivot, node.k, node.parent, n, m2, b, coalesce(tri, 0)::BIGINT AS tri, trip FROM node JOIN flat ON flat.pivot = node.pivot LEFT JOIN tris ON tris.pivot = node.pivot)"""
    else:
        text += """,
val AS MATERIALIZED (SELECT node.pivot, node.k, node.parent, n, m2, b FROM node JOIN flat ON flat.pivot = node.pivot)"""
    return text + ",\nwhole AS (SELECT (SELECT count(*) FROM core) AS n_all, (SELECT 2 * count(*) FROM g) AS m2_all)"


SCORES = {
    "average_degree": "m2 / nullif(n::DOUBLE, 0)",
    "internal_density": "m2 / nullif(n * (n - 1)::DOUBLE, 0)",
    "cut_ratio": "1 - b / nullif(n * (n_all - n)::DOUBLE, 0)",
    "conductance": "1 - b / nullif((m2 + b)::DOUBLE, 0)",
    "modularity_term": "m2 / m2_all::DOUBLE - ((m2 + b) / m2_all::DOUBLE) ** 2",
    "modularity_split": "2 * (m2 / m2_all::DOUBLE - ((m2 + b) / m2_all::DOUBLE) ** 2)",
    "clustering": "3 * tri / nullif(trip::DOUBLE, 0)",
    "separability": "m2 / 2 / nullif(b::DOUBLE, 0)",
    "expansion": "-(b / nullif(n::DOUBLE, 0))",
    "triangle_density": "6 * tri / nullif(n * (n - 1) * (n - 2)::DOUBLE, 0)",
}
MOTIFS = ("clustering", "triangle_density")


def recursive(ctes: str, final: str) -> str:
    """The statement; `pivot` is a keyword in DuckDB and must be quoted."""
    return re.sub(r"\bpivot\b", '"pivot"', f"WITH RECURSIVE {ctes}\n{final}")


def scores(graph: str, name: str) -> str:
    return recursive(values(graph, name in MOTIFS), f"SELECT pivot, k, round({SCORES[name]}, 6) AS score FROM val, whole")


def best(graph: str, name: str) -> str:
    text = f"SELECT pivot, k, n, m2, b, round({SCORES[name]}, 6) AS score FROM val, whole WHERE {SCORES[name]} IS NOT NULL ORDER BY round({SCORES[name]}, 9) DESC, k DESC, pivot LIMIT 1"
    return recursive(values(graph, name in MOTIFS), text)


def level_values(graph: str, motifs: bool = False) -> str:
    """base plus lev (k, n, m2, b [, tri, trip]) of k-core sets, by definition."""
    text = (
        base(graph)
        + """,
ks AS (SELECT DISTINCT c AS k FROM core),
ins AS MATERIALIZED (SELECT k, v FROM ks JOIN core ON c >= k),
deg AS (SELECT s AS v, count(*) AS d FROM arcs GROUP BY s),
ind AS (SELECT x.k, x.v, count(y.v) AS d FROM ins x JOIN arcs ON s = x.v LEFT JOIN ins y ON y.k = x.k AND y.v = arcs.d GROUP BY x.k, x.v),
flat AS (SELECT k, count(*)::BIGINT AS n, sum(ind.d)::BIGINT AS m2, sum(deg.d - ind.d)::BIGINT AS b, sum(ind.d * (ind.d - 1) // 2)::BIGINT AS trip FROM ind JOIN deg ON deg.v = ind.v GROUP BY k)"""
    )
    if motifs:
        text += """,
three AS MATERIALIZED (SELECT least(x.c, y.c, z.c) AS c, count(*) AS k FROM g p JOIN g q ON q.u = p.v JOIN g r ON r.u = p.u AND r.v = q.v JOIN core x ON x.v = p.u JOIN core y ON y.v = p.v JOIN core z ON z.v = q.v GROUP BY 1),
lev AS (SELECT flat.*, coalesce((SELECT sum(three.k) FROM three WHERE three.c >= flat.k), 0)::BIGINT AS tri FROM flat)"""
    else:
        text += ",\nlev AS (SELECT * FROM flat)"
    return text + ",\nwhole AS (SELECT (SELECT count(*) FROM core) AS n_all, (SELECT 2 * count(*) FROM g) AS m2_all)"


def best_k(graph: str, name: str) -> str:
    text = f"SELECT k, n, m2, b, round({SCORES[name]}, 6) AS score FROM lev, whole WHERE {SCORES[name]} IS NOT NULL ORDER BY round({SCORES[name]}, 9) DESC, k DESC LIMIT 1"
    return recursive(level_values(graph, name in MOTIFS), text)
