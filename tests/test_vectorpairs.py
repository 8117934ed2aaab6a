import random
from collections import Counter

import numpy as np
import pytest

from coreforest import catalog, workloads
from coreforest.operators import vectorpairs


def _odd(spark):
    """Vectors with copies, ties, repeated and null ids, nulls, NaN, infinity, zeros, huge parts and other lengths."""
    rng, out = random.Random(3), []
    kinds = [None, [1.0, None, 0.5, 0.0], [0.0, 1.0, float("nan"), 0.0], [float("inf"), 0.0, 1.0, -1.0], [1.0, 0.5, 0.5], [], [0.0] * 4, [3e38, -3e38, 1e38, 2e38]]
    for i in range(160):
        v = [rng.gauss(0, 1) for _ in range(4)]
        if i % 5 == 0:
            v = kinds[i // 5 % len(kinds)]
        elif i % 5 == 1:
            v = [0.5] * 4
        elif i % 5 == 2:
            v = [float(round(x)) for x in v]
        out.append((None if i % 41 == 40 else i // 2 if i % 7 == 0 else i, v, 1))
    return spark.createDataFrame(out, "vec_id long, embedding array<float>, label int").repartition(3).localCheckpoint()


def _by_sql(spark, name, vectors):
    return Counter(map(tuple, spark.sql(f"SELECT cast(u AS bigint) AS u, cast(v AS bigint) AS v FROM ({workloads._filled(name, 0)})", embeddings=vectors).collect()))


def _held(spark, monkeypatch, name):
    vectors = _odd(spark)
    want = _by_sql(spark, name, vectors)
    for least, tile, stream in ((256, 512, 64), (12, 5, 2)):  # one block; many blocks, tiles and chunks
        monkeypatch.setattr(vectorpairs, "LEAST", least)
        monkeypatch.setattr(vectorpairs, "TILE", tile)
        monkeypatch.setattr(vectorpairs, "STREAM", stream)
        assert Counter(map(tuple, workloads.BY_BLOCKS[name](vectors).collect())) == want
    few = vectors.where("vec_id < 4").localCheckpoint()
    assert Counter(map(tuple, workloads.BY_BLOCKS[name](few).collect())) == _by_sql(spark, name, few)
    assert not workloads.BY_BLOCKS[name](vectors.limit(0)).count()


def _no_pairs_by_join(spark, name):
    from conftest import SF

    plan = workloads.edges(spark, SF, name)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_nearest_equals_sql(spark, monkeypatch):
    _held(spark, monkeypatch, "embedding_knn8")


def test_above_equals_sql(spark, monkeypatch):
    _held(spark, monkeypatch, "embedding_cosine")


@pytest.mark.parametrize("name", ["embedding_knn8", "embedding_cosine"])
def test_vectors_are_not_joined_pair_by_pair(spark, name):
    _no_pairs_by_join(spark, name)


@pytest.mark.parametrize(("method", "made"), [("children", {"edges", "cores", "_forest"}), ("components", {"edges"}), ("coreness", {"edges", "cores"})])
def test_queries_make_only_what_they_read(spark, monkeypatch, method, made):
    from conftest import SF

    monkeypatch.setattr(catalog, "_SOLVED", {})
    catalog.QUERIES[f"{method}__embedding_cosine"](spark, SF).count()
    (s,) = catalog._SOLVED.values()
    assert {"edges", "cores", "_forest", "profile"} & set(vars(s)) == made


def _part(x, first=0):
    return vectorpairs.Part(np.arange(first, first + len(x)), np.ascontiguousarray(x.T), float(np.sqrt((x**2).sum(1)).max()), np.zeros(len(x), bool))


def test_only_doubtful_products_are_summed_again(monkeypatch):
    # failed before: every pair found was summed again
    rng, asked = np.random.default_rng(2), []
    x = rng.normal(size=(900, 16)) / 4
    x[600:] = x[:300]
    limit = float(sum(p * q for p, q in zip(x[3], x[5], strict=True)))  # a tie with the limit, not above it
    exact = vectorpairs._exact
    monkeypatch.setattr(vectorpairs, "_exact", lambda a, b, i, j: (asked.append(len(i)), exact(a, b, i, j))[1])
    for scale in (1.0, 1e9):  # single precision; products in double
        a, b = _part(scale * x[:500]), _part(scale * x[500:], 500)
        left, right = (vectorpairs.Block(p.ids, {16: p}, p.ids[:0]) for p in (a, b))
        whole = _part(scale * x)
        i, j = np.triu_indices(900, 1)
        want = set(zip(i[found := exact(whole, whole, i, j) > limit * scale * scale].tolist(), j[found].tolist(), strict=True))
        monkeypatch.setattr(vectorpairs, "SINGLE", 1e6)
        for tile, across in ((512, 2048), (24, 36), (8, 7)):
            monkeypatch.setattr(vectorpairs, "TILE", tile)
            monkeypatch.setattr(vectorpairs, "ACROSS", across)
            asked.clear()
            got = []
            for own, other in ((left, left), (left, right), (right, right)):
                got += [p for batch in vectorpairs.Above(own, limit * scale * scale).see(other) for p in zip(batch["u"].to_pylist(), batch["v"].to_pylist(), strict=True)]
            assert len(got) == len(set(got)) and set(got) == want
            assert 0 < sum(asked) < len(want) / 50
