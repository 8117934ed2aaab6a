"""Coreness of every vertex: peeling by levels or buckets, the h-index fixpoint, and a one-task kernel for small graphs.

All distributed methods write each round to the shared folder, so plans stay constant in size and lost executors cost no
recomputation of earlier rounds.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coreforest.operators import graph, hblocks, packed
from coreforest.plans.durable import remove, stored

#: Edges up to which `coreness` uses the one-task kernel (16 bytes an edge; far below a task's memory).
SMALL = 5_000_000


def _with_isolated(found: DataFrame, vertices: DataFrame | None) -> DataFrame:
    if vertices is None:
        return found
    return vertices.select(F.col("v").cast("long").alias("v")).distinct().join(found, "v", "left").select("v", F.coalesce("c", F.lit(0)).cast("int").alias("c"))


def peel_arrays(u: np.ndarray, v: np.ndarray, fixed: np.ndarray | None = None, k: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """(ids, coreness): a whole bucket of smallest-degree vertices is removed at a time, from degree k on.

    Vertices in `fixed` are never removed and left out of the answer: the denser part around a band.
    """
    ids, flat = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = flat[: len(u)], flat[len(u) :]
    src = np.concatenate([a, b])
    order = np.argsort(src, kind="stable")
    dst = np.concatenate([b, a])[order]
    off = np.searchsorted(src[order], np.arange(len(ids) + 1))
    deg = np.diff(off)
    gone = np.isin(ids, fixed) if fixed is not None else np.zeros(len(ids), dtype=bool)
    mine = ~gone
    core, left = np.zeros(len(ids), np.int32), int(mine.sum())
    while left:
        k = max(k, int(deg[~gone].min()))
        front = np.flatnonzero(~gone & (deg <= k))
        while len(front):
            core[front] = k
            gone[front] = True
            left -= len(front)
            n = off[front + 1] - off[front]
            ends = np.cumsum(n)
            near = dst[np.repeat(off[front] - (ends - n), n) + np.arange(ends[-1])]
            near = near[~gone[near]]
            np.subtract.at(deg, near, 1)
            front = np.unique(near[deg[near] <= k])
    return ids[mine], core[mine]


def kernel(edges: DataFrame) -> DataFrame:
    """Coreness in one task; for graphs whose size has been checked."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = list(batches)
        u, v = (np.concatenate([p.column(c).to_numpy() for p in parts]) if parts else np.zeros(0, np.int64) for c in "uv")
        ids, core = peel_arrays(u, v)
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(core, pa.int32())], names=["v", "c"])

    return edges.select("u", "v").repartition(1).mapInArrow(run, "v long, c int")


def _lowered(links: DataFrame, live: DataFrame, going: DataFrame) -> DataFrame:
    """Residual degrees after `going` has left."""
    lost = links.join(going.withColumnRenamed("v", "src"), "src", "left_semi").groupBy(F.col("dst").alias("v")).agg(F.count(F.lit(1)).alias("lost"))
    return live.join(going, "v", "left_anti").join(lost, "v", "left").select("v", (F.col("deg") - F.coalesce("lost", F.lit(0))).alias("deg"))


def peel(edges: DataFrame, vertices: DataFrame | None = None) -> DataFrame:
    """Level-synchronous peeling: vertices of residual degree at most k go, their neighbours lose degree, then k rises by one.

    An empty level costs no job, since the least degree is known.
    """
    links = stored(graph.arcs(edges), "arcs")
    live = stored(links.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("deg")), "live")
    done: list[DataFrame] = []
    k = 0
    while (least := live.agg(F.min("deg")).first()[0]) is not None:
        k = max(k, least)
        going = stored(live.where(F.col("deg") <= k).select("v"), "going")
        done.append(going.select("v", F.lit(k).cast("int").alias("c")))
        new = stored(_lowered(links, live, going), "live")
        remove(live)
        live = new
    return _with_isolated(_union(done) if done else links.select(F.col("src").alias("v"), F.lit(0).alias("c")).limit(0), vertices)


def _union(parts: list[DataFrame]) -> DataFrame:
    while len(parts) > 1:  # a balanced tree keeps the plan shallow
        parts = [a.unionByName(b) for a, b in zip(parts[::2], parts[1::2], strict=False)] + ([parts[-1]] if len(parts) % 2 else [])
    return parts[0]


def _band(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    parts = list(batches)
    if parts and sum(p.num_rows for p in parts):
        u, v, high, k = (np.concatenate([p.column(c).to_numpy(zero_copy_only=False) for p in parts]) for c in ("u", "v", "high", "k"))
        ids, core = peel_arrays(u, v, v[high], int(k[0]))
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(core, pa.int32())], names=["v", "c"])


def peel_bucketed(edges: DataFrame, vertices: DataFrame | None = None, width: int = 16, small: int = SMALL) -> DataFrame:
    """Peeling by bands of `width` levels, each begun at the least degree there is.

    Distributed rounds remove what falls below the band's end, whatever its level, so a band costs its own rounds and not
    those of each level in it; then the levels inside the band are told apart on the band's edges alone, of which there is a
    fraction: in one task up to `small` edges, else band by band of a quarter of the width down to single levels.
    """
    links = stored(graph.arcs(edges), "arcs")
    degrees = links.groupBy(F.col("src").alias("v")).agg(F.count(F.lit(1)).alias("deg"))
    done: list[DataFrame] = []

    def bands(live: DataFrame, width: int, end: int | None) -> None:
        while (least := live.agg(F.min("deg")).first()[0]) is not None and (end is None or least < end):
            top = least + width if end is None else min(least + width, end)
            start, out = live, []
            while True:
                going = stored(live.where(F.col("deg") < top).select("v"), "going")
                if not going.limit(1).count():
                    break
                out.append(going)
                live = stored(_lowered(links, live, going), "live")
            band = _union(out)
            if top == least + 1:
                done.append(band.select("v", F.lit(least).cast("int").alias("c")))
                continue
            # edges of the band, each once: to a member of larger id, or to a vertex of a denser band
            inside = band.select(F.col("v").alias("dst"), F.lit(False).alias("high")).unionByName(live.select(F.col("v").alias("dst"), F.lit(True).alias("high")))
            rows = links.join(band.withColumnRenamed("v", "src"), "src", "left_semi").join(inside, "dst").where("high or src < dst")
            rows = stored(rows.select(F.col("src").alias("u"), F.col("dst").alias("v"), "high", F.lit(least).alias("k")), "band")
            if rows.limit(small + 1).count() <= small:
                done.append(stored(rows.repartition(1).mapInArrow(_band, "v long, c int"), "done"))
            else:
                bands(start, max(1, width // 4), top)

    bands(stored(degrees, "live"), width, None)
    return _with_isolated(_union(done) if done else links.select(F.col("src").alias("v"), F.lit(0).alias("c")).limit(0), vertices)


def hindex(edges: DataFrame, vertices: DataFrame | None = None, max_rounds: int | None = None, start: DataFrame | None = None) -> DataFrame:
    """The h-index fixpoint: estimates fall from degrees (or any upper bound in `start`) to coreness, block by block (`hblocks`)."""
    return _with_isolated(hblocks.fixpoint(edges, max_rounds, start), vertices)


def coreness(edges: DataFrame, vertices: DataFrame | None = None, small: int = SMALL) -> DataFrame:
    """(v, c) for every vertex: one task below `small` edges, the h-index fixpoint beyond.

    Where the fixpoint could not leave its arcs to one task, but packed to two bytes they fit one, that task peels.
    """
    if edges.limit(small + 1).count() <= small:
        return _with_isolated(kernel(edges), vertices)
    arcs = 2 * edges.count()
    if arcs > hblocks.TAIL and (found := packed.coreness(edges, arcs)) is not None:
        return _with_isolated(found, vertices)
    return hindex(edges, vertices)


def degeneracy(cores: DataFrame) -> DataFrame:
    return cores.agg(F.max("c").alias("k_max"))
