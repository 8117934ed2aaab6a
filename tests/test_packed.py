import random

import numpy as np
import pytest
from conftest import rows

from coreforest.operators import coreness, hblocks, packed


def _edges(spark, n, m, name=lambda i: i):
    rng = random.Random(n)
    pairs = {tuple(sorted(rng.sample(range(n), 2))) for _ in range(m)} | {(i, j) for i in range(9) for j in range(i + 1, 9)}
    return spark.createDataFrame([(name(u), name(v)) for u, v in sorted(pairs)], "u long, v long").repartition(3).localCheckpoint()


@pytest.mark.parametrize("name", [lambda i: i + 7, lambda i: (i - 20) * (1 << 40)])
def test_arcs_beyond_the_tail_are_peeled_in_one_task(spark, monkeypatch, name):
    # failed before: a graph of more arcs than the tail went over blocks in every round
    edges = _edges(spark, 70, 400, name)
    want = rows(coreness.kernel(edges))
    monkeypatch.setattr(hblocks, "TAIL", 0)
    monkeypatch.setattr(hblocks, "fixpoint", lambda *_: pytest.fail("rounds over blocks"))
    assert rows(coreness.coreness(edges, small=0)) == want
    doubled = edges.unionByName(edges.limit(100)).unionByName(spark.createDataFrame([(None, 1), (2, None)], "u long, v long")).localCheckpoint()
    assert rows(coreness.coreness(doubled, small=0)) == rows(coreness.kernel(doubled.where("u is not null and v is not null")))


def test_peel_over_chunks_and_groups(monkeypatch):
    rng = np.random.default_rng(4)
    for width, piece, chunk, step in ((16, 2_000_000, 1000, 1), (4, 30, 90, 1), (3, 1, 40, 5), (2, 7, 333, 1 << 40)):
        monkeypatch.setattr(packed, "WIDTH", width)
        monkeypatch.setattr(packed, "PIECE", piece)
        u, v = np.unique(np.sort(rng.integers(0, 70, (600, 2)) - 9, axis=1), axis=0).T
        u, v = step * u[u != v], step * v[u != v]
        ids, core = coreness.peel_arrays(u, v)
        order = rng.permutation(len(u))
        chunks = [packed.counted(ids, u[at], v[at]) for at in np.split(order, range(chunk, len(u), chunk))]
        assert packed.peel(len(ids), [(packed.begun(counts), near) for counts, near in chunks]).tolist() == core.tolist()


def test_what_has_no_room_goes_over_blocks(spark, monkeypatch):
    edges = _edges(spark, 70, 400)
    want = rows(coreness.kernel(edges))
    arcs = 2 * edges.count()
    for room in (2 * arcs - 1, 2 * arcs + 40):
        monkeypatch.setattr(packed, "ROOM", room)
        assert packed.coreness(edges, arcs) is None
        monkeypatch.setattr(hblocks, "TAIL", 0)
        assert rows(coreness.coreness(edges, small=0)) == want
    assert packed.coreness(edges.limit(0), 0) is None


def test_room_holds_all_cells(monkeypatch):
    for width, room in ((16, 500_000_000), (4, 9_000), (10, 3_000_000)):
        monkeypatch.setattr(packed, "WIDTH", width)
        monkeypatch.setattr(packed, "ROOM", room)
        for arcs, chunks in ((0, 1), (room // 5, 3), (room // 3, 30), (room, 2)):
            n = packed.most(arcs, chunks)
            assert not n or 4 * chunks * n * -(-n // (1 << width)) + 2 * arcs <= room


def test_groups_of_numbers(monkeypatch):
    monkeypatch.setattr(packed, "WIDTH", 2)
    ids, u, v = np.arange(5, 14), np.array([5, 5, 6, 13]), np.array([6, 13, 12, 7])
    counts, near = packed.counted(ids, u, v)
    assert counts.reshape(9, 3).tolist()[:3] == [[1, 0, 1], [1, 1, 0], [0, 0, 1]]
    assert near.tolist() == [1, 0, 0, 3, 0, 1, 0, 2]
    assert packed.peel(9, [(packed.begun(counts), near)]).tolist() == [1, 1, 1, 0, 0, 0, 0, 1, 1]
