"""Coreness in one task of graphs with many arcs on few vertices, as arcs of two bytes.

Vertices are numbered by id, with gaps where ids have few; a neighbour is a group of 65536 numbers and two bytes within it.  Tasks sort chunks of edges by
vertex and group, and the last task peels over all chunks as they come: they are neither merged nor sorted again.  So it
holds two bytes an arc, and four a chunk for each pair of vertex and group.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coreforest.plans.durable import stored

#: Bytes that the last task may hold; edges of a chunk at most; arcs it looks at in a piece.
ROOM, CHUNK, PIECE = 500_000_000, 4_000_000, 1_000_000
#: Bits of a number within its group; tasks a core that sort chunks.
WIDTH, WAVES = 16, 2
#: Where the arcs of each cell (vertex, group) begin, and neighbours within their groups.
Chunk = tuple[np.ndarray, np.ndarray]


def _groups(n: int) -> int:
    return -(-n // (1 << WIDTH))


def gathered(batches: Iterator[pa.RecordBatch], size: int) -> Iterator[tuple[np.ndarray, ...]]:
    """Edges, about `size` at a time."""
    got, count = [], 0
    for batch in batches:
        if batch.num_rows:
            got.append(batch)
            count += batch.num_rows
        if count >= size:
            ends = tuple(np.concatenate([b.column(c).to_numpy() for b in got]) for c in "uv")
            got, count = [], 0
            yield ends
            del ends
    if got:
        ends = tuple(np.concatenate([b.column(c).to_numpy() for b in got]) for c in "uv")
        del got, batch
        yield ends


def number(ids: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Places among ascending ids, of those that are there."""
    return x - ids[0] if ids[-1] - ids[0] == len(ids) - 1 else np.searchsorted(ids, x)


def counted(ids: np.ndarray, u: np.ndarray, v: np.ndarray) -> Chunk:
    """The arcs of edges by cell: how many each has, and neighbours within their groups."""
    groups, low = _groups(len(ids)), (1 << WIDTH) - 1
    a, b = number(ids, u), number(ids, v)
    # few arrays of the arcs' size at a time
    key = np.empty(2 * len(u), np.int64)
    for half, x, y in ((key[: len(u)], a, b), (key[len(u) :], b, a)):
        np.multiply(x, groups, out=half)
        half += y >> WIDTH
        half <<= WIDTH
        half |= y & low
    del a, b, x, y
    key.sort()
    near = key.astype(np.uint16)
    near &= np.uint16(low)
    key >>= WIDTH
    return np.bincount(key, minlength=len(ids) * groups).astype(np.int32), near


def begun(counts: np.ndarray) -> np.ndarray:
    out = np.zeros(len(counts) + 1, np.int32)
    np.cumsum(counts, out=out[1:])
    return out


def degrees(n: int, chunks: list[Chunk]) -> np.ndarray:
    deg = np.zeros(n, np.int64)
    for off, _ in chunks:
        deg += np.diff(off[:: _groups(n)])
    return deg


def peel(n: int, chunks: list[Chunk]) -> np.ndarray:
    """Coreness by number: all vertices of the least degree left, or less, go at a time."""
    groups, gone, deg = _groups(n), 1 << 62, degrees(n, chunks)
    core, left, k = np.zeros(n, np.int32), n, 0
    while left:
        k = max(k, int(deg.min()))
        front = np.flatnonzero(deg <= k)
        core[front], deg[front] = k, gone
        left -= len(front)
        for off, near in chunks:
            ends = np.cumsum(off[(front + 1) * groups] - off[front * groups], dtype=np.int64)
            cuts = np.searchsorted(ends, np.arange(PIECE, ends[-1], PIECE))
            for piece in np.split(front, np.unique(cuts[cuts > 0])):
                cells = (piece[:, None] * groups + np.arange(groups)).ravel()
                m = off[cells + 1] - off[cells]
                stop = np.cumsum(m, dtype=np.int64)
                at = np.repeat(off[cells] - (stop - m), m) + np.arange(stop[-1])
                np.subtract.at(deg, near[at] + np.repeat((cells % groups) << WIDTH, m), 1)
    return core


def _dealt(ids: Broadcast) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for u, v in gathered(batches, CHUNK):
            row = counted(ids.value, u, v)
            del u, v
            yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in row], names=["counts", "near"])

    return run


def _peeled(ids: Broadcast) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chunks = []
        for batch in batches:
            for k in range(batch.num_rows):
                counts, near = (np.frombuffer(batch.column(c)[k].as_buffer(), kind) for c, kind in (("counts", np.int32), ("near", np.uint16)))
                chunks.append((begun(counts), near.copy()))  # else a batch is held as long as its neighbours
        if chunks:
            n = len(ids.value)
            some = degrees(n, chunks) > 0
            yield from pa.table({"v": ids.value[some], "c": peel(n, chunks)[some]}).to_batches(max_chunksize=1 << 16)

    return run


def most(arcs: int, chunks: int) -> int:
    """Vertices for which the last task has room, beside so many arcs in so many chunks."""
    cells = (ROOM - 2 * arcs) // (4 * chunks)
    return max(0, *(min(g << WIDTH, cells // g) for g in range(1, 257)))


def coreness(edges: DataFrame, arcs: int) -> DataFrame | None:
    """(v, c), stored; or none where the last task has no room for the graph."""
    context = edges.sparkSession.sparkContext
    # a task's last chunk may be a small one
    parts = WAVES * context.defaultParallelism
    bound = most(arcs, parts + arcs // (2 * CHUNK))
    if not bound:
        return None
    sound = edges.where("u is not null and v is not null").selectExpr("cast(u AS bigint) AS u", "cast(v AS bigint) AS v")
    low, high = sound.selectExpr("min(least(u, v))", "max(greatest(u, v))").first()
    if low is None:
        return None
    if high - low < bound:
        # numbers without a vertex do no harm: they have no arcs
        seen = np.arange(low, high + 1)
    else:
        seen = np.sort(sound.select(F.explode(F.array("u", "v")).alias("v")).distinct().limit(bound + 1).toArrow().column("v").to_numpy())
    if len(seen) > bound:
        return None
    ids = context.broadcast(seen)
    chunks = sound.coalesce(parts).mapInArrow(_dealt(ids), "counts binary, near binary").repartition(1)
    return stored(chunks.mapInArrow(_peeled(ids), "v long, c int"), "cores")
