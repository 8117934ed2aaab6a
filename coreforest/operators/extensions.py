"""Related models on the same machinery: influential and attributed communities, truss and edge-connectivity hierarchies."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from coreforest.operators import graph, rank
from coreforest.operators.cores import k_cores
from coreforest.plans.durable import remove, stored


def influential(edges: DataFrame, cores: DataFrame, weight: DataFrame, k: int, r: int) -> DataFrame:
    """(place, influence, v): the r connected k-cores with the largest least weight (v, w), each maximal at its influence.

    Each connected k-core is peeled by weight in a task of its own: the lightest vertex goes, and with it what then falls
    below degree k; the component it leaves from is a community of its weight.
    """
    inside = stored(k_cores(edges, cores, k), "inside")
    pair = edges.join(inside.select(F.col("v").alias("u"), "pivot"), "u").join(inside.select("v"), "v", "left_semi")
    rows = pair.select("pivot", F.lit(0).alias("kind"), F.col("u").alias("x"), F.col("v").alias("y"), F.lit(0.0).alias("w"))
    rows = rows.unionByName(inside.join(weight, "v").select("pivot", F.lit(1).alias("kind"), F.col("v").alias("x"), F.col("v").alias("y"), F.col("w").cast("double").alias("w")))

    def peel(table: pa.Table) -> pa.Table:
        kind, x, y, weights = (table.column(c).to_numpy() for c in ("kind", "x", "y", "w"))
        near: dict[int, set[int]] = {}
        for a, b in zip(x[kind == 0].tolist(), y[kind == 0].tolist(), strict=True):
            near.setdefault(a, set()).add(b)
            near.setdefault(b, set()).add(a)
        w = dict(zip(x[kind == 1].tolist(), weights[kind == 1].tolist(), strict=True))
        order = sorted((v for v in near if v in w), key=lambda v: (w[v], v))
        whole = {v: set(n) for v, n in near.items()}
        leaders, gone = [], []  # vertices that lead a community, and what falls with each: one pass over the edges
        for lightest in order:
            if lightest not in near:
                continue
            fallen, going = [], [lightest]
            leaders.append(lightest)
            while going:
                v = going.pop()
                fallen.append(v)
                for q in near.pop(v, ()):
                    near[q].discard(v)
                    if len(near[q]) < k and q not in going:
                        going.append(q)
            gone.append(sorted(set(fallen)))
        # the last r leaders are the heaviest; only their communities are walked
        near, found = {}, []
        for lightest, fallen in list(zip(leaders, gone, strict=True))[::-1][:r]:
            for v in fallen:
                near[v] = set()
            for v in fallen:
                for q in whole[v]:
                    if q in near:
                        near[v].add(q)
                        near[q].add(v)
            seen, todo = {lightest}, [lightest]
            while todo:
                for q in near[todo.pop()]:
                    if q not in seen:
                        seen.add(q)
                        todo.append(q)
            found.append((w[lightest], sorted(seen)))
        top = sorted(found, key=lambda f: (-f[0], f[1]))[:r]
        return pa.table({"influence": pa.array([f[0] for f in top], pa.float64()), "members": pa.array([f[1] for f in top], pa.list_(pa.int64()))})

    found = rows.groupBy("pivot").applyInArrow(peel, "influence double, members array<long>")
    top = found.orderBy(F.desc("influence"), "members").limit(r)
    place = F.row_number().over(Window.orderBy(F.desc("influence"), "members"))  # r rows
    return top.withColumn("place", place).select("place", "influence", F.explode("members").alias("v"))


def attributed(edges: DataFrame, attributes: DataFrame, q: int, k: int) -> DataFrame:
    """(keywords, v): the connected subgraphs of least degree k around q whose members share the most of q's keywords.

    attributes (v, words).  Keyword sets of q are tried from the largest down, apriori-wise: only sets all of whose words
    have a community alone.
    """
    row = attributes.where(F.col("v") == q).select("words").first()
    words = sorted(set(row[0])) if row and row[0] else []

    def community(chosen: tuple[str, ...]) -> DataFrame | None:
        has = attributes.where(F.forall(F.array(*[F.lit(w) for w in chosen]), lambda w: F.array_contains("words", w))).select("v") if chosen else attributes.select("v")
        sub = edges.join(has.withColumnRenamed("v", "u"), "u", "left_semi").join(has, "v", "left_semi").select("u", "v")
        from coreforest.operators.coreness import coreness

        sub = stored(sub, "sub")
        found = stored(k_cores(sub, coreness(sub), k), "found")
        mine = found.where(F.col("v") == q).select("pivot").first()
        return found.where(F.col("pivot") == mine[0]).select(F.lit(",".join(chosen)).alias("keywords"), "v") if mine else None

    from itertools import combinations

    able = [w for w in words if community((w,)) is not None]
    for size in range(len(able), 0, -1):
        hits = [c for c in (community(s) for s in combinations(able, size)) if c is not None]
        if hits:
            out = hits[0]
            for h in hits[1:]:
                out = out.unionByName(h)
            return out
    plain = community(())
    return plain if plain is not None else edges.select(F.lit("").alias("keywords"), "v").limit(0)


# --- truss -----------------------------------------------------------------------------------------------------------


def _triangles(edges: DataFrame) -> DataFrame:
    """(x, y, z) with x < y < z, from the end of smaller degree."""
    deg = graph.degrees(edges)
    rows = edges.join(deg.select(F.col("v").alias("u"), F.col("deg").alias("ku")), "u").join(deg.select("v", F.col("deg").alias("kv")), "v")
    first = (F.col("ku") < F.col("kv")) | ((F.col("ku") == F.col("kv")) & (F.col("u") < F.col("v")))
    arcs = rows.select(F.when(first, F.col("u")).otherwise(F.col("v")).alias("a"), F.when(first, F.col("v")).otherwise(F.col("u")).alias("b"))
    pairs = arcs.select("a", F.col("b").alias("p")).join(arcs.select("a", F.col("b").alias("q")), "a").where("p < q")
    closed = pairs.join(edges.select(F.col("u").alias("p"), F.col("v").alias("q")), ["p", "q"])
    return closed.select(F.array_sort(F.array("a", "p", "q")).alias("t")).select(F.col("t")[0].alias("x"), F.col("t")[1].alias("y"), F.col("t")[2].alias("z"))


def trussness(edges: DataFrame) -> DataFrame:
    """(u, v, t): the largest t such that the edge lies in a subgraph whose edges all close at least t - 2 triangles in it."""
    tri = stored(_triangles(edges), "triangles")
    sides = F.explode(F.array(F.struct(F.col("x").alias("u"), F.col("y").alias("v")), F.struct(F.col("x").alias("u"), F.col("z").alias("v")), F.struct(F.col("y").alias("u"), F.col("z").alias("v")))).alias("e")
    support = lambda t: t.select(sides).groupBy("e.u", "e.v").agg(F.count(F.lit(1)).alias("s"))
    live, done, k = stored(edges, "live"), [], 2
    while live.limit(1).count():
        now = stored(live.join(support(tri), ["u", "v"], "left").select("u", "v", F.coalesce("s", F.lit(0)).alias("s")), "support")
        k = max(k, now.agg(F.min("s")).first()[0] + 2)
        weak = stored(now.where(F.col("s") <= k - 2).select("u", "v"), "weak")
        done.append(weak.withColumn("t", F.lit(k).cast("int")))
        new = stored(live.join(weak, ["u", "v"], "left_anti"), "live")
        kept = tri
        for a, b in (("x", "y"), ("x", "z"), ("y", "z")):
            kept = kept.join(weak.select(F.col("u").alias(a), F.col("v").alias(b)), [a, b], "left_anti")
        kept = stored(kept.select("x", "y", "z"), "triangles")
        remove(live)
        live, tri = new, kept
    while len(done) > 1:
        done = [a.unionByName(b) for a, b in zip(done[::2], done[1::2], strict=False)] + ([done[-1]] if len(done) % 2 else [])
    return done[0] if done else edges.withColumn("t", F.lit(2)).limit(0)


def truss_forest(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(nodes, membership) over edges: the forest of triangle-connected k-trusses, by the core forest's builder.

    Edges become vertices (up to 2^31 ends), triangles link them at the least trussness of their sides.
    """
    from coreforest.operators.forest import build

    truss = stored(trussness(edges), "truss")
    # an edge is numbered by the dense numbers of its ends, so numbers follow the order of edges without a global window
    ends = rank.dense_rank_ids(graph.vertices_of(edges).withColumn("c", F.lit(0)))
    ends = stored(ends.select("v", F.col("rank").alias("r")), "ends")
    numbered = truss.join(ends.withColumnsRenamed({"v": "u", "r": "a"}), "u").join(ends.withColumnRenamed("r", "b"), "v")
    ids = stored(numbered.select("u", "v", "t", (F.shiftleft("a", 31) + F.col("b")).alias("e")), "ids")
    tri = _triangles(edges)
    for a, b, n in (("x", "y", "e1"), ("x", "z", "e2"), ("y", "z", "e3")):
        tri = tri.join(ids.select(F.col("u").alias(a), F.col("v").alias(b), F.col("e").alias(n), F.col("t").alias(f"t{n}")), [a, b])
    low = F.least("te1", "te2", "te3")
    # within one triangle a path of two links at its level; the side of least trussness is always one of their ends
    lead = F.when(F.col("te1") == low, F.col("e1")).when(F.col("te2") == low, F.col("e2")).otherwise(F.col("e3"))
    links = tri.select(lead.alias("u"), F.explode(F.array("e1", "e2", "e3")).alias("v")).where("u != v")
    nodes, membership = build(graph.normalise(links), ids.select(F.col("e").alias("v"), F.col("t").alias("c")))
    return nodes, membership.join(ids.select(F.col("e").alias("v"), F.col("u").alias("a"), F.col("v").alias("b")), "v").select(F.col("a").alias("u"), F.col("b").alias("v"), F.col("c").alias("t"), "pivot")


# --- edge connectivity -----------------------------------------------------------------------------------------------


def _min_cut(near: dict[int, dict[int, int]]) -> tuple[int, set[int]]:
    """The least cut of a connected multigraph and one of its sides, by maximum adjacency orders and contraction."""
    near = {v: dict(n) for v, n in near.items()}
    inside = {v: {v} for v in near}
    best: tuple[int, set[int]] = (1 << 60, set())
    while len(near) > 1:
        start = next(iter(near))
        weight = dict(near[start])
        order, seen = [start], {start}
        while len(order) < len(near):
            v = max((x for x in near if x not in seen), key=lambda x: weight.get(x, 0))
            order.append(v)
            seen.add(v)
            for w, c in near[v].items():
                if w not in seen:
                    weight[w] = weight.get(w, 0) + c
        s, t = order[-2], order[-1]
        cut = sum(near[t].values())
        if cut < best[0]:
            best = (cut, set(inside[t]))
        for w, c in near.pop(t).items():
            del near[w][t]
            if w != s:
                near[s][w] = near[s].get(w, 0) + c
                near[w][s] = near[w].get(s, 0) + c
        inside[s] |= inside.pop(t)
    return best


def edgeconn_forest(edges: DataFrame, kmax: int | None = None) -> DataFrame:
    """(k, comp, parent, v): the k-edge-connected components with more than one vertex, for k up to `kmax` or until none is left.

    comp is a component's least vertex, parent the component of level k - 1 around it (null at the top).

    A k-edge-connected component lies inside a connected k-core of its parent, so each level prunes by coreness, and cuts
    each remaining component in a task of its own.
    """
    from coreforest.operators.coreness import coreness

    now, out, k = stored(edges, "edges"), [], 0
    above = edges.select("v", F.col("u").alias("parent")).limit(0)
    while kmax is None or k < kmax:
        k += 1
        inside = stored(k_cores(now, coreness(now), k), "inside")
        rows = now.join(inside.select(F.col("v").alias("u"), "pivot"), "u").join(inside.select("v", F.col("pivot").alias("p2")), "v").where("pivot = p2").select("pivot", "u", "v")

        level = k

        def split(table: pa.Table) -> pa.Table:
            near: dict[int, dict[int, int]] = {}
            for a, b in zip(table.column("u").to_pylist(), table.column("v").to_pylist(), strict=True):
                near.setdefault(a, {})[b] = 1
                near.setdefault(b, {})[a] = 1
            todo, done = [set(near)], []
            while todo:
                part = todo.pop()
                sub = {v: {w: 1 for w in near[v] if w in part} for v in part}
                start = next(iter(part))
                seen, queue = {start}, [start]
                while queue:
                    for w in sub[queue.pop()]:
                        if w not in seen:
                            seen.add(w)
                            queue.append(w)
                if len(seen) < len(part):
                    todo += [seen, part - seen]
                    continue
                if len(part) == 1:
                    continue
                cut, side = _min_cut(sub)
                if cut >= level:
                    done.append(part)
                else:
                    todo += [side, part - side]
            comp = [(min(p), v) for p in done for v in p]
            return pa.table({"comp": pa.array([c for c, _ in comp], pa.int64()), "v": pa.array([v for _, v in comp], pa.int64())})

        found = stored(rows.groupBy("pivot").applyInArrow(split, "comp long, v long"), "level")
        if not found.limit(1).count():
            break
        out.append(found.join(above, "v", "left").select(F.lit(k).alias("k"), "comp", "parent", "v"))
        above = found.select("v", F.col("comp").alias("parent"))
        now = stored(now.join(found.select(F.col("v").alias("u"), F.col("comp").alias("cu")), "u").join(found.select("v", "comp"), "v").where("cu = comp").select("u", "v"), "edges")
    result = out[0] if out else edges.select(F.lit(0).alias("k"), F.col("u").alias("comp"), F.col("u").alias("parent"), "v").limit(0)
    for part in out[1:]:
        result = result.unionByName(part)
    return result
