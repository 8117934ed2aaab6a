"""Connected components in rounds of joins and minima; every round's edges are written to the shared folder.

`star` alternates large-star and small-star contraction: in a large-star step each vertex points its larger neighbours at
the smallest vertex it sees, in a small-star step its smaller ones; it ends when no edge changes, after O(log^2 n) rounds
with O(m) shuffle each, once tasks have cut their own edges to a spanning set.  `hashmin` sends minima along edges and needs as many rounds as the diameter; it is the baseline.
A hub's rows are pre-aggregated before the shuffle of minima, and the join back is one that Spark can split by skew.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coreforest.operators import unionfind
from coreforest.plans.durable import remove, stored

#: Edges that a task gathers before it cuts them, and vertices it keeps on its own at most before it starts anew.
CHUNK, HELD = 1_000_000, 4_000_000


def _own(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """A task's edges (a, b) to one for each vertex at most: to the smallest vertex it reaches by them."""
    got: list[tuple[np.ndarray, np.ndarray]] = []
    held = new = 0

    def cut() -> tuple[np.ndarray, np.ndarray]:
        v, comp = unionfind.components(*(np.concatenate(x) for x in zip(*got, strict=True)))
        return v[v != comp], comp[v != comp]

    def out(v: np.ndarray, comp: np.ndarray) -> Iterator[pa.RecordBatch]:
        yield from pa.table({"a": v, "b": comp}).to_batches(max_chunksize=1 << 16)

    for batch in batches:
        got.append(tuple(batch.column(c).to_numpy() for c in "ab"))
        new += batch.num_rows
        if new >= max(CHUNK, held):
            got = [cut()]
            held, new = len(got[0][0]), 0
            if held > HELD:
                yield from out(*got.pop())
                held = 0
    if got:
        yield from out(*cut())


def _signature(edges: DataFrame) -> tuple:
    row = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
    return tuple(row)


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a > b")
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    joined = down.join(least, "a")
    return joined.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b"))).where("a > b").distinct()


def _star(edges: DataFrame) -> DataFrame:
    now = stored(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a > b").distinct(), "star")
    before = _signature(now)
    while before[0]:
        new = stored(_small_star(_large_star(now)), "star")
        remove(now)
        now, after = new, _signature(new)
        if after == before:
            break
        before = after
    return now.select(F.col("a").alias("v"), F.col("b").alias("comp"))


def _hashmin(edges: DataFrame) -> DataFrame:
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).where("a != b").distinct()
    both = stored(both, "arcs")
    label = stored(both.select(F.col("a").alias("v")).distinct().withColumn("comp", F.col("v")), "label")
    while True:
        seen = both.join(label, F.col("b") == F.col("v")).groupBy("a").agg(F.min("comp").alias("least"))
        new = label.join(seen, F.col("v") == F.col("a")).select("v", F.least("comp", "least").alias("comp"), (F.col("least") < F.col("comp")).alias("changed"))
        new = stored(new, "label")
        moved = new.where("changed").limit(1).count()
        remove(label)
        label = new.drop("changed")
        if not moved:
            remove(both)
            return label


def label(edges: DataFrame, vertices: DataFrame | None = None, method: str = "star", u: str = "u", v: str = "v") -> DataFrame:
    """(v, comp) with comp the smallest vertex of each component.

    Loops and repeated or reversed edges are harmless; edges with a null end are ignored.  Vertices without edges appear
    only if given in `vertices` (column v).
    """
    pairs = edges.select(F.col(u).cast("long").alias("a"), F.col(v).cast("long").alias("b")).where("a is not null and b is not null")
    if method == "hashmin":
        found = _hashmin(pairs)
    elif method == "star":
        found = _star(pairs.mapInArrow(_own, "a long, b long"))
        loops = pairs.where("a = b").select(F.col("a").alias("v"), F.col("b").alias("comp"))
        roots = found.select(F.col("comp").alias("v"), "comp")
        # a loop's vertex may hang below a root, so the least label wins
        found = found.unionByName(roots).unionByName(loops).groupBy("v").agg(F.min("comp").alias("comp"))
    else:
        raise ValueError(f"no method {method!r}")
    if vertices is None:
        return found
    return vertices.select("v").join(found, "v", "left").select("v", F.coalesce("comp", "v").alias("comp"))
