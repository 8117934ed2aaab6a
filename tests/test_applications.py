import random
from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest
from conftest import rows
from pyspark.sql import functions as F

from coreforest.functions import columns, sqlapi, udfs
from coreforest.operators import clique, components, coreness, cost, densest, engagement, extensions, forest, metrics, partitioners, pipeline, unionfind
from coreforest.plans import lint
from coreforest.sources import edgelist


def test_components_methods(edges_of, spark):
    e = edges_of([(1, 2), (2, 3), (5, 6), (9, 6)])
    want = [(1, 1), (2, 1), (3, 1), (5, 5), (6, 5), (9, 5)]
    assert rows(components.label(e)) == rows(components.label(e, method="hashmin")) == want
    more = spark.createDataFrame([(x,) for x in (1, 2, 3, 5, 6, 9, 11)], "v long")
    assert rows(components.label(e, more)) == sorted([*want, (11, 11)], key=str)


def test_tasks_cut_their_edges_before_a_shuffle(spark, monkeypatch):
    from coreforest.plans import durable

    rng = random.Random(4)
    pairs = [(a, b) for base in (0, 100, 200) for a, b in (rng.sample(range(base, base + 40), 2) for _ in range(700))] + [(7, 7), (500, 500), (None, 3), (300, 301)]
    e = spark.createDataFrame(pairs, "u long, v long").coalesce(1).localCheckpoint()
    made = []
    monkeypatch.setattr(components, "stored", lambda df, name="step", by=None: (made.append(durable.stored(df, name, by)), made[-1])[1])
    monkeypatch.setattr(components, "remove", lambda df: None)
    assert rows(components.label(e)) == rows(components.label(e, method="hashmin").unionByName(spark.createDataFrame([(500, 500)], "v long, comp long")))
    # failed before: all of 1700 or so distinct edges were shuffled
    assert made[0].count() <= 122


@pytest.mark.parametrize(("chunk", "held"), [(1_000_000, 4_000_000), (40, 4_000_000), (40, 30)])
def test_cut_edges_reach_the_same(monkeypatch, chunk, held):
    monkeypatch.setattr(components, "CHUNK", chunk)
    monkeypatch.setattr(components, "HELD", held)
    rng = np.random.default_rng(4)
    a, b = rng.integers(0, 150, (2, 130))
    table = pa.table({"a": a, "b": b})
    left = pa.Table.from_batches(components._own(iter(table.to_batches(max_chunksize=17))), table.schema)
    assert left.num_rows < 130
    every = lambda x, y: dict(zip(*(z.tolist() for z in unionfind.components(x, y)), strict=True))
    assert every(np.append(left["a"], a[a == b]), np.append(left["b"], a[a == b])) == every(a, b)
    assert not list(components._own(iter([])))


def test_densest_and_clique(worked, edges_of):
    c = coreness.kernel(worked).cache()
    nodes, membership = forest.build(worked, c)
    best = densest.best_average_degree(worked, membership, nodes).first()
    serial = densest.best_average_degree_serial(worked, membership, nodes).first()
    assert best.pivot == serial.pivot == 6
    exact = densest.exact_flow(worked).first().average_degree
    for value in (best.average_degree, densest.max_core(worked, c).first().average_degree, densest.greedy(worked).first().average_degree):
        assert exact + 1e-9 >= value >= exact / 2 - 1e-9
    assert densest.batch_peel(worked, 0.1).first().average_degree >= exact / 2.2
    found = sorted(r.v for r in clique.maximum(worked, c).collect())
    assert found == [9, 10, 11, 12]
    k6 = edges_of(list(combinations(range(6), 2)) + [(6, 0), (6, 1)])
    kc = coreness.kernel(k6)
    assert sorted(r.v for r in clique.maximum(k6, kc).collect()) == list(range(6))
    assert clique.contained(kc.where("c >= 5").select("v"), clique.maximum(k6, kc)).first().inside


def test_extensions(edges_of, spark):
    pairs = list(combinations(range(4), 2)) + list(combinations(range(4, 9), 2)) + [(3, 4)]
    e = edges_of(pairs)
    truss = {(r.u, r.v): r.t for r in extensions.trussness(e).collect()}
    assert truss == {p: 2 if p == (3, 4) else 4 if p[1] < 4 else 5 for p in pairs}
    nodes, membership = extensions.truss_forest(e)
    assert sorted((r.k, r.own_n) for r in nodes.collect()) == [(2, 1), (4, 6), (5, 10)]
    assert membership.count() == len(pairs)
    ecc = {(r.k, r.comp): 0 for r in extensions.edgeconn_forest(e, 4).collect()}
    assert set(ecc) == {(1, 0), (2, 0), (2, 4), (3, 0), (3, 4), (4, 4)}
    c = coreness.kernel(e)
    w = spark.createDataFrame([(v, float(v)) for v in range(9)], "v long, w double")
    top = extensions.influential(e, c, w, 3, 2).collect()
    assert {(r.place, r.influence) for r in top} == {(1, 5.0), (2, 4.0)} and {r.v for r in top if r.place == 1} == {5, 6, 7, 8}
    words = spark.createDataFrame([(v, ["a", "b"] if v < 4 else ["b"]) for v in range(9)], "v long, words array<string>")
    assert rows(extensions.attributed(e, words, 1, 3)) == sorted([("a,b", v) for v in range(4)], key=str)


def test_partitioners_and_stats(worked):
    c = coreness.kernel(worked).cache()
    for name, f in partitioners.PARTITIONERS.items():
        part = f(worked, c.select("v"), 3)
        got = part.collect()
        assert len(got) == 15 and {r.part for r in got} <= {0, 1, 2}, name
        assert partitioners.cut_size(worked, part).first().edges == 30
    s = pipeline.solve(worked)
    row = cost.graph_stats(s.edges, s.cores, s.nodes).first()
    assert (row.n, row.m, row.k_max, row.nodes, row.roots) == (15, 30, 4, 4, 1)
    assert set(s.timer.seconds) == {"coreness", "forest", "profile"}
    assert cost.speedup({"a": 2.0}, {"a": 1.0}) == {"a": 2.0, "total": 2.0}
    assert cost.degree_quantiles(worked, [0.5]).count() == 1


def test_modularity_split_is_partition(worked, spark):
    core = [0, 1, 2, 3, 4, 5, 6, 7, 8]
    part = spark.createDataFrame([(int(v in core), v) for v in range(15)], "community int, v long")
    got = metrics.modularity_partition(worked, part).first().modularity
    assert abs(got - 2 * (40 / 60 - (42 / 60) ** 2)) < 1e-9


def test_engagement(worked, spark):
    c = coreness.kernel(worked)
    act = spark.createDataFrame([(v, v % 3) for v in range(15)], "v long, x int")
    assert engagement.by_coreness(c, act).agg(F.sum("users")).first()[0] == 15
    assert engagement.correlation(c, act).count() == 1


def test_sql_and_udfs(worked, spark):
    s = pipeline.solve(worked)
    sqlapi.register(spark, s)
    row = spark.sql("SELECT pivot, avg_degree(n, m) AS d FROM core_scores ORDER BY d DESC, k DESC, pivot LIMIT 1").first()
    assert row.pivot == 6 and abs(row.d - 40 / 9) < 1e-9
    df = spark.createDataFrame([([3, 0, 6, 1, 5],), ([],), ([1],)], "x array<int>")
    assert [tuple(r) for r in df.select(udfs.h_index("x"), udfs.h_index_expr(F.col("x"))).collect()] == [(3, 3), (0, 0), (1, 1)]
    long = df.select(F.size("x").alias("i"), F.explode("x").alias("y"))
    assert sorted(r.h for r in long.groupBy("i").agg(udfs.h_index_agg("y").alias("h")).collect()) == [1, 3]
    nodes = [(r.pivot, r.parent) for r in s.nodes.collect()]
    assert [r.node for r in udfs.forest_path(nodes)(F.lit(0)).orderBy("step").collect()] == [0, 6, 13]


def test_sources(spark, tmp_path):
    (tmp_path / "g.txt").write_text("# a comment\n1 2\n2\t1\n3,4\nx y\n5 5\n")
    assert rows(edgelist.read(spark, str(tmp_path / "g.txt"))) == [(1, 2), (3, 4)]
    edgelist.register(spark)
    got = spark.read.format("edgelist").option("span", "7").load(str(tmp_path / "g.txt"))
    assert rows(got) == [(1, 2), (2, 1), (3, 4), (5, 5)]


def test_columns_and_lint(spark):
    left = spark.createDataFrame([(1, 5), (1, 1), (2, 9)], "k int, t int")
    right = spark.createDataFrame([(1, 2, "a"), (1, 4, "b")], "k int, t int, s string")
    assert rows(columns.as_of(left, right, "k", "t", ["s"])) == sorted([(1, 5, "b"), (1, 1, None), (2, 9, None)], key=str)
    pts = spark.createDataFrame([(3,), (12,)], "x int")
    spans = spark.createDataFrame([(0, 4), (10, 12), (2, 30)], "a int, b int")
    got = columns.range_join(pts, spans, "x", "a", "b", 5)
    assert rows(got.select("x", "a")) == [(12, 2), (3, 0), (3, 2)]
    assert lint.problems(got) == []
    assert lint.problems(pts.crossJoin(spans))


def test_plans_of_registered_queries(spark):
    """No nested loop, row-at-a-time Python or one-partition window in the plans of a graph's queries."""
    from conftest import SF

    from coreforest import catalog
    from coreforest.plans import lint

    for name in catalog.QUERIES:
        # statistics join one-row tables, table functions are per row, and offsets of ranks are a window over counts
        if name.endswith("__nation_region") and not name.startswith(("stats__", "forest_path__", "core_members__")):
            df = catalog.QUERIES[name](spark, SF)
            assert lint.problems(df, allow_single=name.startswith("rank__")) == [], name
