"""h-index as an Arrow UDF and as a grouped aggregate, and table functions over an index on disk."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf, pandas_udf, udtf
from pyspark.sql.types import IntegerType


def _h(values: np.ndarray) -> int:
    ordered = np.sort(values)[::-1]
    return int((ordered >= np.arange(1, len(ordered) + 1)).sum())


@arrow_udf(IntegerType())
def h_index(values: pa.Array) -> pa.Array:
    """The h-index of an array column; null for null."""
    return pa.array([None if x is None else _h(np.array([v for v in x if v is not None], dtype=np.int64)) for x in values.to_pylist()], pa.int32())


@pandas_udf(IntegerType())
def h_index_agg(values: pd.Series) -> int:
    """The h-index of a group's values."""
    return _h(values.dropna().to_numpy())


def h_index_expr(values: Column) -> Column:
    """The same with built-in functions only."""
    ordered = F.sort_array(values, asc=False)
    return F.size(F.filter(F.transform(ordered, lambda x, i: x > i), lambda ok: ok))


#: Nodes of a forest that a table function may carry along.
SMALL = 1_000_000


def _checked(nodes: list) -> None:
    if len(nodes) > SMALL:
        raise ValueError(f"a table function carries at most {SMALL} nodes; use forest_index for larger forests")


def forest_path(nodes: list[tuple[int, int | None]]):
    """A table function forest_path(pivot) -> (step, node) over a small forest given as (pivot, parent) pairs."""
    _checked(nodes)
    up = dict(nodes)

    @udtf(returnType="step: int, node: bigint")
    class Path:
        def eval(self, pivot: int) -> Iterator[tuple[int, int]]:
            step, at = 0, pivot
            while at is not None and at in up:
                yield step, at
                step, at = step + 1, up[at]

    return Path


def core_members(own: dict[int, list[int]], nodes: list[tuple[int, int | None]]):
    """A table function core_members(pivot) -> (v) over a small forest."""
    _checked(nodes)
    below: dict[int, list[int]] = {}
    for p, q in nodes:
        below.setdefault(q, []).append(p)

    @udtf(returnType="v: bigint")
    class Members:
        def eval(self, pivot: int) -> Iterator[tuple[int]]:
            todo = [pivot]
            while todo:
                p = todo.pop()
                for v in own.get(p, ()):
                    yield (v,)
                todo.extend(below.get(p, ()))

    return Members
