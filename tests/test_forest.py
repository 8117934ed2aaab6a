import random
from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest
from conftest import WORKED, rows
from pyspark.sql import functions as F

from coreforest.operators import baselines, components, coreness, cores, forest, forest_index, graph, primary, rank, rollup, search, unionfind

EXPECTED = [(0, 4, 6, 6, 24, 6, 8, 36), (6, 3, 13, 9, 40, 2, 11, 72), (9, 3, 13, 4, 12, 2, 4, 12), (13, 2, None, 15, 60, 0, 15, 98)]


@pytest.fixture(scope="module")
def solved(worked):
    c = coreness.kernel(worked).cache()
    nodes, membership = forest.build_by_reduction(worked, c)
    return worked, c, nodes.cache(), membership.cache()


def brute_cores(pairs):
    near = {}
    for a, b in pairs:
        near.setdefault(a, set()).add(b)
        near.setdefault(b, set()).add(a)
    out, k = {}, 0
    while near:
        low = [v for v in near if len(near[v]) <= k]
        if not low:
            k += 1
            continue
        for v in low:
            out[v] = k
            for w in near.pop(v):
                if w in near:
                    near[w].discard(v)
    return out


@pytest.mark.parametrize("method", [coreness.kernel, coreness.peel, coreness.peel_bucketed, coreness.hindex, baselines.serial_peel])
def test_coreness_methods(worked, method):
    assert {r.v: r.c for r in method(worked).collect()} == brute_cores(WORKED)


def test_kernels_on_random_graphs():
    import numpy as np

    from coreforest.operators import onetask

    for seed in range(30):
        r = random.Random(seed)
        n = r.randint(2, 40)
        pairs = sorted({tuple(sorted(r.sample(range(n), 2))) for _ in range(r.randint(1, 3 * n))})
        u, v = (np.array(x, np.int64) for x in zip(*pairs, strict=True))
        want = brute_cores(pairs)
        ids, c = coreness.peel_arrays(u, v)
        assert dict(zip(ids.tolist(), c.tolist(), strict=True)) == want
        g = onetask.Graph(u, v, np.zeros(0, np.int64), np.zeros(0, np.int64))
        assert dict(zip(g.ids.tolist(), baselines._bins(g).tolist(), strict=True)) == want


@pytest.mark.parametrize("builder", ["shells", "reduction", "bisection", "priority", "partition"])
def test_builders_agree(solved, builder):
    edges, c, nodes, membership = solved
    if builder == "priority":
        got = baselines.priority_search_forest(edges, c)
    elif builder == "partition":
        got = baselines.partition_merge_forest(edges, c, 3)
    else:
        got = forest.BUILDERS[builder](edges, c)
    assert rows(got[0].select("pivot", "k", "parent", "own_n")) == rows(nodes.select("pivot", "k", "parent", "own_n")) == sorted([(0, 4, 6, 6), (6, 3, 13, 3), (9, 3, 13, 4), (13, 2, None, 2)], key=str)
    assert rows(got[1].select("v", "c", "pivot")) == rows(membership.select("v", "c", "pivot"))


def test_random_forests_agree():
    import numpy as np

    from coreforest.operators import onetask, unionfind

    for seed in range(40):
        r = random.Random(seed)
        n = r.randint(2, 30)
        pairs = sorted({tuple(sorted(r.sample(range(n), 2))) for _ in range(r.randint(1, 4 * n))})
        want = brute_cores(pairs)
        u, v = (np.array(x, np.int64) for x in zip(*pairs, strict=True))
        g = onetask.Graph(u, v, np.array(list(want)), np.array(list(want.values())))
        a = baselines._pivoted(g, *baselines.search_forest(g))
        order = np.lexsort((g.ids, g.c))
        at = np.argsort(order)
        w = np.minimum(g.c[g.a], g.c[g.b])
        kept = unionfind.spanning_forest(g.a, g.b, w)
        own, parent, sets = unionfind.core_forest(g.ids[order], g.c[order], at[g.a[kept]], at[g.b[kept]])
        mine = {int(g.ids[order[i]]): int(g.ids[order[own[i]]]) for i in range(len(g))}
        assert mine == dict(zip(a["v"].tolist(), a["pivot"].tolist(), strict=True))
        up = {int(g.ids[order[i]]): int(g.ids[order[parent[i]]]) for i in range(len(g)) if parent[i] >= 0}
        theirs = {v: p for v, q, p in zip(a["v"].tolist(), a["pivot"].tolist(), a["parent"].to_pylist(), strict=True) if v == q and p is not None}
        assert up == theirs and sets.unions == len(kept)


@pytest.mark.parametrize("method", list(rollup.METHODS))
def test_primary_values(solved, method):
    edges, _, nodes, membership = solved
    got = search.primary_values(edges, membership, nodes, True, method=method)
    assert rows(got.select("pivot", "k", "parent", "n", "m2", "b", "tri", "trip")) == sorted(EXPECTED, key=str)


@pytest.mark.parametrize("method", ["degree", "rank", "array", "blocks"])
def test_triangles(solved, method):
    edges, _, _, membership = solved
    assert rows(primary.triangles(edges, membership, method)) == [(0, 8), (6, 3), (9, 4)]


def test_definition_and_serial_scores(solved):
    edges, _, nodes, membership = solved
    numbered = forest_index.number(nodes)
    expanded = forest_index.all_core_vertices(numbered, forest_index.ordered_vertices(numbered, membership)).cache()
    want = [(p, n, m2, b, tri, trip) for p, _, _, n, m2, b, tri, trip in EXPECTED]
    assert rows(baselines.brute_force_primary(edges, expanded)) == sorted(want, key=str)
    assert rows(baselines.descending_scores(edges, membership)) == sorted(want, key=str)
    assert rows(baselines.local_parents(edges, membership)) == sorted([(0, 6), (6, 13), (9, 13), (13, None)], key=str)


def test_scores_and_best(solved):
    edges, _, nodes, membership = solved
    scores = search.score_all(edges, membership, nodes, list(search.metrics.METRICS)).cache()
    row = search.best(scores, "average_degree").first()
    assert (row.pivot, round(row.average_degree, 4)) == (6, 4.4444)
    by = {r.pivot: r for r in scores.collect()}
    assert by[13].cut_ratio is None and by[13].conductance == 1.0
    assert [round(by[p].clustering, 4) for p in (0, 6, 9, 13)] == [0.6667, 0.4583, 1.0, 0.4592]
    assert [round(by[p].modularity_term, 4) for p in (0, 6, 9, 13)] == [0.15, 0.1767, 0.1456, 0.0]
    assert search.size_bounded(scores, 4, 6, "average_degree").first().pivot == 0
    assert {r.pivot for r in search.threshold(scores, 3, "average_degree", 4.0).collect()} == {0, 6}
    levels = {r.k: (r.n, r.m2, r.b, r.tri, r.trip) for r in search.core_set_values(edges, membership, True).collect()}
    assert levels == {4: (6, 24, 6, 8, 36), 3: (13, 52, 4, 15, 84), 2: (15, 60, 0, 15, 98)}


def test_index(solved, tmp_path, spark):
    _, c, nodes, membership = solved
    numbered = forest_index.number(nodes).cache()
    forest_index.write(numbered, membership, str(tmp_path / "index"))
    n, v = forest_index.read(spark, str(tmp_path / "index"))
    assert sorted(r.v for r in forest_index.core_vertices(n, v, 6).collect()) == list(range(9))
    assert [r.pivot for r in forest_index.core_of(numbered, membership, 1, 3).collect()] == [6]
    assert {r.pivot for r in forest_index.ancestors(numbered, membership, 9).collect()} == {9, 13}
    assert {r.pivot: r.children for r in forest.index(nodes, membership).collect()} == {0: [], 6: [0], 9: [], 13: [6, 9]}
    assert rows(cores.k_cores(solved[0], c, 3)) == sorted([(x, 6) for x in (0, 1, 2, 3, 4, 5, 6, 7, 8)] + [(x, 9) for x in (9, 10, 11, 12)], key=str)
    ranks = sorted(rank.dense_rank_ids(c, 3).collect(), key=lambda r: r["rank"])
    assert [r["rank"] for r in ranks] == list(range(15)) and [(r.c, r.v) for r in ranks] == sorted((r.c, r.v) for r in ranks)


def test_closed_forms(edges_of, spark):
    for pairs, want in (
        (list(combinations(range(5), 2)), [(0, 4, None, 5)]),
        ([(i, (i + 1) % 6) for i in range(6)], [(0, 2, None, 6)]),
        ([(0, i) for i in range(1, 6)], [(0, 1, None, 6)]),
        ([(1, 1), (2, 1), (1, 2)], [(1, 1, None, 2)]),
        (list(combinations(range(5), 2)) + list(combinations(range(5, 10), 2)) + [(0, 10), (10, 5)], [(0, 4, 10, 5), (10, 2, None, 1), (5, 4, 10, 5)]),
    ):
        e = edges_of(pairs)
        nodes, _ = forest.build(e, coreness.coreness(e))
        assert rows(nodes.select("pivot", "k", "parent", "own_n")) == sorted(want, key=str)
    lone = spark.createDataFrame([(7,), (8,)], "v long")
    empty = edges_of([(1, 2)]).limit(0)
    c = coreness.coreness(empty, lone)
    nodes, membership = forest.build(empty, c)
    assert rows(nodes.select("pivot", "k", "parent")) == [(7, 0, None), (8, 0, None)]
    assert search.score_all(empty, membership, nodes, ["average_degree", "internal_density", "clustering"]).where(F.col("internal_density").isNotNull()).count() == 0
    assert forest.build(empty, coreness.coreness(empty))[0].count() == 0
    assert graph.degrees(empty, lone).agg(F.sum("deg")).first()[0] == 0


def test_spanning_forest_is_the_heaviest():
    r = np.random.default_rng(2)
    for _ in range(60):
        n, m = int(r.integers(2, 40)), int(r.integers(1, 150))
        a, b, w = r.integers(0, n, m), r.integers(0, n, m), r.integers(0, 6, m)
        up, want = list(range(n)), []

        def top(k, up=up):
            while up[k] != k:
                k = up[k]
            return k

        for i in np.argsort(-w, kind="stable").tolist():
            x, y = top(a[i]), top(b[i])
            if x != y:
                up[max(x, y)] = min(x, y)
                want.append(i)
        assert unionfind.spanning_forest(a, b, w).tolist() == want
        ids, comp = unionfind.components(a, b)
        assert comp.tolist() == [min(v for v in ids.tolist() if top(v) == top(i)) for i in ids.tolist()]


def test_bands_down_to_single_levels(worked, spark):
    want = rows(coreness.kernel(worked))
    for width, small in ((16, 0), (4, 0), (2, 10**6), (1, 10**6)):
        assert rows(coreness.peel_bucketed(worked, width=width, small=small)) == want
    assert rows(baselines.union_floor(worked)) == rows(components.label(worked))


def test_edges_are_cut_where_they_are(edges_of, spark, monkeypatch):
    # failed before: all edges were dealt twice to meet the corenesses of their ends
    r = random.Random(8)
    pairs = [(3 * u, 3 * v) for u, v in (r.sample(range(50), 2) for _ in range(300))] + WORKED
    edges = edges_of(pairs + [(None, 3), (6, None)])
    cores = coreness.kernel(edges).localCheckpoint()
    monkeypatch.setattr(forest, "TOLD", 0)
    want = [rows(x) for x in forest.build_by_reduction(edges, cores)]
    monkeypatch.undo()
    monkeypatch.setattr(forest, "weighted", lambda *_: pytest.fail("edges are joined"))
    assert [rows(x) for x in forest.build_by_reduction(edges.repartition(5), cores)] == want
    some = cores.where("v % 2 = 0")  # an edge with an end of no coreness counts as none
    inside = forest._heaviest(edges, some, 8)
    assert inside.where("u % 2 = 1 or v % 2 = 1 or w is null").count() == 0 and inside.count()


def test_a_task_cuts_its_edges_piece_by_piece(monkeypatch):
    # failed before: a task held all of its edges at once
    r, most = np.random.default_rng(3), []
    u, v, w = r.integers(0, 40, 900), r.integers(0, 40, 900), r.integers(0, 9, 900).astype(np.int32)
    kept = unionfind.spanning_forest
    want = kept(u, v, w)
    monkeypatch.setattr(forest, "CHUNK", 50)
    monkeypatch.setattr(unionfind, "spanning_forest", lambda u, v, w: (most.append(len(u)), kept(u, v, w))[1])
    batches = pa.table({"u": u, "v": v, "w": w}).to_batches(max_chunksize=20)
    got = pa.Table.from_batches(forest._local_forest()(iter(batches)))
    assert sorted(got["w"].to_pylist()) == sorted(w[want].tolist())
    assert max(most) <= 50 + 20 + 39
