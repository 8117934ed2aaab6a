import hashlib
import math

import numpy as np
from conftest import SF, rows
from pyspark.sql import functions as F

from coreforest.llm import op7_embeddings, op8_warc

VECTORS = "vec_id long, embedding array<float>, label int"


def brute(data, cosine=0.93):
    good = {}
    for i, e, label in data:
        if label is not None and e and all(x is not None and math.isfinite(x) for x in e) and any(e):
            v = np.array(e, np.float32).astype(float)
            good[i] = (label, v / np.linalg.norm(v))
    links = {i: set() for i, _, _ in data}
    for i, (a, x) in good.items():
        for j, (b, y) in good.items():
            if i != j and a == b and len(x) == len(y) and x @ y >= cosine:
                links[i].add(j)
    out = {}
    for i in links:
        seen, todo = {i}, [i]
        while todo:
            for j in links[todo.pop()] - seen:
                seen.add(j)
                todo.append(j)
        out[i] = (len(links[i]), min(seen))
    return out


def make(seed=1):
    r = np.random.default_rng(seed)
    data = []
    for c in range(12):
        center = r.normal(size=32)
        for _ in range(int(r.integers(1, 60))):
            v = center + r.normal(size=32) * r.choice([0.05, 0.2, 0.35])
            data.append((len(data), [float(x) for x in v], int(c % 3)))
    for _ in range(200):
        data.append((len(data), [float(x) for x in r.normal(size=32)], int(r.integers(3))))
    n = len(data)
    data += [(n, None, 1), (n + 1, [], 1), (n + 2, [0.0] * 32, 1), (n + 3, [float("nan")] * 32, 1), (n + 4, [1.0, None] * 16, 1), (n + 5, data[0][1], None), (n + 6, data[0][1], 0), (n + 7, [2 * x for x in data[0][1]], 0), (n + 8, [1.0, 0.0], 0)]
    return data


def test_flat_graph_against_brute_force(spark):
    data = make()
    want = brute(data)
    df = spark.createDataFrame(data, VECTORS)
    for shard in (4096, 100):  # one shard a label, then overlapping shards with hot blocks
        result = op7_embeddings.linked(df, shard=shard).cache()
        got = {r.vec_id: (r.n_links, r.component_id) for r in result.collect()}
        assert set(got) == set(want)
        assert all(got[i][0] <= want[i][0] for i in want)
        total = sum(n for n, _ in want.values())
        assert sum(n for n, _ in got.values()) >= (0.999 if shard == 4096 else 0.9) * total
        assert sum(got[i][1] == want[i][1] for i in want) >= 0.97 * len(want)
        assert op7_embeddings.audit(df, result).first().recall >= 0.9
    assert op7_embeddings.linked(df.limit(0)).count() == 0


def test_links_between_large_groups_of_near_copies(spark):
    r = np.random.default_rng(3)
    unit = lambda x: x / np.linalg.norm(x, axis=-1, keepdims=True)
    parts = [r.normal(size=(500, 64))]
    for _ in range(3):  # two groups of more than POOL near copies each, linked with each other
        a, b = unit(r.normal(size=(2, 64)))
        b = unit(b - (a @ b) * a)
        for center in (a, 0.95 * a + math.sqrt(1 - 0.95**2) * b):
            parts.append(center + r.normal(size=(200, 64)) * 0.002)
    x = np.concatenate(parts).astype(np.float32)
    e = unit(x.astype(float))
    near = e @ e.T >= 0.93
    want = near.sum(axis=1) - 1
    comp = np.arange(len(x))
    while (low := np.where(near, comp, len(x)).min(axis=1)).tolist() != comp.tolist():
        comp = low
    df = spark.createDataFrame([(i, v.tolist(), 0) for i, v in enumerate(x)], VECTORS)
    for shard in (4096, 150):
        got = {r.vec_id: (r.n_links, r.component_id) for r in op7_embeddings.linked(df, shard=shard).collect()}
        assert got == {i: (int(want[i]), int(comp[i])) for i in range(len(x))}


def test_vectors_odd_rows(spark):
    """Null and shared ids, repeated rows and clashing columns: every row stands for itself."""
    a, b = [1.0, 0.0, 0.0], [0.0, 1.0, 0.0]
    data = [(None, a, 0, 1), (5, a, 0, 1), (5, a, 0, 1), (None, b, 0, 1), (None, b, 0, 1), (8, [0.0, 0.0, 1.0], 0, 1), (8, a, 1, 1), (None, None, 0, 1), (4, a, None, 1)]
    df = spark.createDataFrame(data, "vec_id long, embedding array<float>, label int, node int")
    got = sorted((tuple(r) for r in op7_embeddings.linked(df).collect()), key=str)
    want = [(None, 2, 5, False), (5, 2, 5, True), (5, 2, 5, True), (None, 1, None, True), (None, 1, None, True), (8, 0, 8, True), (8, 0, 8, True), (None, 0, None, True), (4, 0, 4, True)]
    assert got == sorted(want, key=str)


def test_archives(spark, tmp_path):
    big = "<p>" + "é" * 700 + "\r\n\r\nend</p>"
    data = [(1, "http://a/1", big), (2, "http://a/ 2", big), (3, None, "small"), (4, "http://a/4", "small"), (5, "http://a/5", None), (6, "http://a/6", ""), (7, "u\r\nx", big), (None, "http://a/n", big), (9, "http://a/9", "x" * 1000), (9, "http://a/9", "x" * 1000)]
    pages = spark.createDataFrame(data, "page_id long, url string, html string").withColumn("payload", F.lit(1))
    path = f"file://{tmp_path}/warc"
    op8_warc.write(pages, path)
    got = op8_warc.read(spark, path).collect()
    assert len(got) == len(data)
    by = {}
    for r in got:
        by.setdefault(r.page_id, []).append(r)
    for i, _, h in data:
        raw = (h or "").encode()
        assert all((r.payload_bytes, r.payload_digest) == (len(raw), hashlib.sha1(raw).hexdigest()) for r in by[i])
    assert {i: [r.record_type for r in by[i]] for i in (1, 2, 7)} == {1: ["revisit"], 2: ["revisit"], 7: ["response"]}
    assert by[1][0].refers_to_id == "7" and by[None][0].record_type == "response"
    assert all(r.record_type == "response" for i in (3, 4, 5, 6, 9) for r in by[i])
    op8_warc.write(pages.limit(0), path)
    assert op8_warc.read(spark, path).count() == 0


def test_archive_query(spark):
    got = op8_warc.query(spark, SF)
    assert got.count() == spark.read.parquet(f"{SF}/pages.parquet").count()
    assert rows(got.select("record_type").distinct())[0] == ("response",)
