"""Running a kernel over a whole, size-checked graph in a single task: the shape of all serial baselines."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Edges plus vertices that one task may hold.
LIMIT = 20_000_000


class Graph:
    """ids (ascending), coreness if given, and adjacency by position: nbrs(i) = to[off[i]:off[i + 1]]."""

    def __init__(self, u: np.ndarray, v: np.ndarray, vertex: np.ndarray, value: np.ndarray):
        self.ids = np.unique(np.concatenate([u, v, vertex]))
        n = len(self.ids)
        a, b = np.searchsorted(self.ids, u), np.searchsorted(self.ids, v)
        self.a, self.b = a, b
        src = np.concatenate([a, b])
        order = np.argsort(src, kind="stable")
        self.to = np.concatenate([b, a])[order]
        self.off = np.searchsorted(src[order], np.arange(n + 1))
        self.c = np.zeros(n, np.int64)
        self.c[np.searchsorted(self.ids, vertex)] = value

    def nbrs(self, i: int) -> list[int]:
        return self.to[self.off[i] : self.off[i + 1]].tolist()

    def __len__(self) -> int:
        return len(self.ids)


def run(edges: DataFrame, cores: DataFrame | None, kernel: Callable[[Graph], dict[str, np.ndarray]], schema: str, value: str = "c", limit: int = LIMIT) -> DataFrame:
    """`kernel` over (edges, cores) in one task.  `value` is the number that goes along with each vertex.  Raises above `limit` rows."""
    rows = edges.select(F.lit(0).alias("kind"), F.col("u").cast("long").alias("x"), F.col("v").cast("long").alias("y"))
    if cores is not None:
        rows = rows.unionByName(cores.select(F.lit(1).alias("kind"), F.col("v").cast("long").alias("x"), F.col(value).cast("long").alias("y")))
    names = [x.split()[0] for x in schema.split(", ")]

    def task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, total = [], 0
        for batch in batches:
            total += batch.num_rows
            if total > limit:
                raise ValueError(f"a serial baseline is limited to {limit} edges and vertices")
            parts.append(batch)
        if not total:
            return
        kind, x, y = (np.concatenate([p.column(c).to_numpy() for p in parts]) for c in ("kind", "x", "y"))
        e, w = kind == 0, kind == 1
        out = kernel(Graph(x[e], y[e], x[w], y[w]))
        yield from pa.table({n: out[n] for n in names}).to_batches()

    return rows.repartition(1).mapInArrow(task, schema)
