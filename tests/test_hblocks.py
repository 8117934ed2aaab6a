import random

import numpy as np
import pytest
from conftest import SF, rows

from coreforest import workloads
from coreforest.operators import coreness, hblocks
from coreforest.sources import tables


def test_blocks_reach_coreness(spark, monkeypatch):
    rng = random.Random(1)
    edges = spark.createDataFrame(sorted({tuple(sorted(rng.sample(range(60), 2))) for _ in range(300)}), "u long, v long").localCheckpoint()
    want = rows(coreness.kernel(edges))
    for least, arcs in ((50_000, 2_000_000), (200, 150)):  # one block; several
        monkeypatch.setattr(hblocks, "LEAST", least)
        monkeypatch.setattr(hblocks, "ARCS", arcs)
        assert rows(coreness.hindex(edges)) == want
    high = spark.createDataFrame([(v, c + v % 3) for v, c in want], "v long, c int")
    assert rows(coreness.hindex(edges, start=high)) == want
    assert not coreness.hindex(edges.limit(0)).count()  # failed before: no schema without rows


def test_small_rounds_go_to_one_task(spark, monkeypatch):
    # a path peels from its ends, a vertex a round; failed before: over 20 rounds over several blocks
    edges = spark.createDataFrame([(7 * i, 7 * i + 7) for i in range(60)] + [(1000, 1001), (1001, 1002), (1000, 1002), (-5, 1000), (1 << 40, 1002)], "u long, v long").localCheckpoint()
    want, made = rows(coreness.kernel(edges)), []
    monkeypatch.setattr(hblocks, "LEAST", 10)
    monkeypatch.setattr(hblocks, "ARCS", 20)
    kept = hblocks.stored
    monkeypatch.setattr(hblocks, "stored", lambda df, name: (made.append(name), kept(df, name))[1])
    assert rows(coreness.hindex(edges)) == want
    assert made.count("est") <= 1 + hblocks.ROUNDS
    monkeypatch.setattr(hblocks, "TAIL", 0)
    assert rows(coreness.hindex(edges)) == want


def test_blocks_are_those_of_spark(spark):
    v = [0, 1, -1, 7, 1 << 40, -(1 << 62), 12345678901]
    for parts in (1, 14, 211):
        got = spark.createDataFrame([(x,) for x in v], "v long").selectExpr(f"pmod(xxhash64(v), {parts})").collect()
        assert hblocks.part_of(np.array(v), parts).tolist() == [x[0] for x in got]


def test_settle_in_pieces(monkeypatch):
    rng = np.random.default_rng(5)
    u, v = np.unique(np.sort(rng.integers(0, 80, (500, 2)), axis=1), axis=0).T
    u, v = u[u != v], v[u != v]
    src, dst = np.concatenate([u, v]), np.concatenate([v, u])
    ids, core = coreness.peel_arrays(u, v)
    order = np.argsort(src, kind="stable")
    a, b = np.searchsorted(ids, src[order]), np.searchsorted(ids, dst[order]).astype(np.int32)
    off = np.searchsorted(a, np.arange(len(ids) + 1))
    for piece in (2_000_000, 50, 1):
        monkeypatch.setattr(hblocks, "PIECE", piece)
        est = np.diff(off).astype(np.int32)
        hblocks.settle(off, b, est, len(ids))
        assert est.tolist() == core.tolist()


def test_settle_counts_neighbours():
    # a path of four: both inner ones fall to 1; the last is of another block and stays
    off, nbr, est = np.array([0, 1, 3, 5]), np.array([1, 0, 2, 1, 3], np.int32), np.array([1, 2, 2, 1], np.int32)
    assert hblocks.settle(off, nbr, est, 3) == 2 and est.tolist() == [1, 1, 1, 1]


@pytest.mark.parametrize("name", list(workloads.BY_ITEMS))
def test_common_items_make_no_pairs(spark, name):
    found = workloads.edges(spark, SF, name)
    used = {t: tables.read(spark, SF, t) for t in ("documents", "pages")}
    used = {t: df for t, df in used.items() if "{" + t + "}" in workloads._filled(name, 0)}
    assert rows(found) == rows(spark.sql(f"SELECT cast(u AS bigint) AS u, cast(v AS bigint) AS v FROM ({workloads._filled(name, 0)})", **used))
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Join Inner" not in plan  # failed before: owners of common items were paired and then left out
