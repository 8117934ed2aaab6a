"""Graphs of vectors: all pairs above a dot product, and each vector's nearest ones, over every row.

Rows are dealt into blocks.  A task takes one block and streams others past it: one matrix product a tile gives dot products
up to a rounding error with a known bound (in single precision where norms allow, for pairs above a limit), and whatever lies within that bound of the limit is summed again, left to right in
double precision, as the SQL's `aggregate` does.  So results equal the SQL's to the last bit, ties included.

Nulls follow SQL: a null vector or part, or different lengths, give a null product, which is above no limit and comes last in
an order; a NaN is above every number.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Rows of a block at most (about), blocks at least (where they hold LEAST rows), rows of a tile, blocks streamed past one in a task.
BLOCK, FEW, LEAST, TILE, STREAM = 4096, 24, 256, 512, 64
#: For pairs above a limit, rows of a block at most: fewer blocks send less; blocks a core; a tile's columns, so that its products stay in a core's cache.
WIDE, WAVES, ACROSS = 32768, 2, 2048
#: Norms up to which products are made in single precision first; pairs returned in a batch, about.
SINGLE, BATCH = 1e15, 1 << 16


@dataclass
class Part:
    """Vectors of one length in a block: ids, parts by position (length x rows), largest norm, and which hold a non-finite part."""

    ids: np.ndarray
    x: np.ndarray
    norm: float
    odd: np.ndarray

    @cached_property
    def single(self) -> np.ndarray:
        """The parts in single precision; vectors that hold a non-finite part are zero."""
        with np.errstate(all="ignore"):
            return np.where(self.odd, 0.0, self.x).astype(np.float32)

    @cached_property
    def double(self) -> np.ndarray:
        return np.where(self.odd, 0.0, self.x)


@dataclass
class Block:
    ids: np.ndarray
    parts: dict[int, Part]
    void: np.ndarray


def _block(rows: pa.StructArray) -> Block:
    ids, column = rows.field("id").to_numpy(zero_copy_only=False), rows.field("e")
    sizes = column.value_lengths().fill_null(-1).to_numpy(zero_copy_only=False)
    flat = column.flatten()
    ends = np.cumsum(np.maximum(sizes, 0))
    holes = np.searchsorted(ends, np.flatnonzero(flat.is_null().to_numpy(zero_copy_only=False)), side="right")
    sizes = sizes.copy()
    starts = ends - np.maximum(sizes, 0)
    sizes[holes] = -1
    values = flat.to_numpy(zero_copy_only=False).astype(np.float64)
    parts = {}
    for n in np.unique(sizes[sizes >= 0]).tolist():
        at = np.flatnonzero(sizes == n)
        x = np.ascontiguousarray(values[starts[at] + np.arange(n)[:, None]]) if n else np.zeros((0, len(at)))
        odd = ~np.isfinite(x).all(axis=0)
        norms = np.sqrt((x[:, ~odd] ** 2).sum(axis=0))
        parts[n] = Part(ids[at], x, float(norms.max(initial=0.0)), odd)
    return Block(ids, parts, ids[sizes < 0])


def _exact(a: Part, b: Part, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Products of pairs, summed left to right."""
    s = np.zeros(len(i))
    with np.errstate(all="ignore"):
        for p, q in zip(a.x, b.x, strict=True):
            s += p[i] * q[j]
    return s


def _products(a: Part, b: Part, rows: slice) -> tuple[np.ndarray, float]:
    """Products of a tile's rows with all of `b`, and a bound on what they are off by; rows with non-finite parts are minus infinity."""
    with np.errstate(all="ignore"):
        s = a.x[:, rows].T @ b.x
    s[a.odd[rows]] = -np.inf
    s[:, b.odd] = -np.inf
    return s, 4 * (len(a.x) + 1) * 2.0**-53 * a.norm * b.norm


def _tiles(part: Part) -> Iterator[slice]:
    for at in range(0, len(part.ids), TILE):
        yield slice(at, min(at + TILE, len(part.ids)))


def _bounded(a: Part, b: Part) -> tuple[np.ndarray, np.ndarray, float]:
    """Parts to multiply, and a bound on what their products are off by: single precision where norms allow, rounding and underflow included."""
    n = len(a.x)
    if max(a.norm, b.norm) <= SINGLE:
        return a.single, b.single, 4 * (n + 4) * 2.0**-24 * a.norm * b.norm + n * 2.0**-120 * (1 + a.norm + b.norm)
    return a.double, b.double, 4 * (n + 1) * 2.0**-53 * a.norm * b.norm


def _places(few: np.ndarray) -> np.ndarray:
    """Flat places of the few that are true: eight at a time are passed over."""
    flat = few.ravel()
    if len(flat) % 8:
        return np.flatnonzero(flat)
    eights = np.flatnonzero(flat.view(np.uint64))
    near = np.flatnonzero(flat.reshape(-1, 8)[eights])
    return 8 * eights[near >> 3] + (near & 7)


class Above:
    """Pairs of different ids whose product is above `limit`, each pair of rows once.

    A product further from the limit than its bound is decided as it is; only those nearer are summed again.
    """

    def __init__(self, left: Block, limit: float):
        self.left, self.limit = left, limit

    def see(self, right: Block) -> Iterator[pa.RecordBatch]:
        for n, a in self.left.parts.items():
            if (b := right.parts.get(n)) is None:
                continue
            got, count = [], 0
            for i, j in self._found(a, b):
                got.append((i, j))
                count += len(i)
                if count >= BATCH:
                    yield self._pairs(a, b, got)
                    got, count = [], 0
            if count:
                yield self._pairs(a, b, got)

    def _pairs(self, a: Part, b: Part, got: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        u, v = a.ids[np.concatenate([i for i, _ in got])], b.ids[np.concatenate([j for _, j in got])]
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(u, v)), pa.array(np.maximum(u, v))], names=["u", "v"])

    def _found(self, a: Part, b: Part) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Places of pairs above the limit."""
        x, y, off = _bounded(a, b)
        odd = bool(a.odd.any() or b.odd.any())
        for rows in _tiles(a):
            # inside a block a pair stands at i < j
            for at in range(rows.start // ACROSS * ACROSS if a is b else 0, len(b.ids), ACROSS):
                s = x[:, rows].T @ y[:, at : at + ACROSS]
                near = _places(s > self.limit - off)
                i, j = np.divmod(near, s.shape[1])
                sure = s.ravel()[near] > self.limit + off
                yield self._sound(a, b, i + rows.start, j + at, sure, odd)
            if odd:
                i, j = np.nonzero(a.odd[rows, None] | b.odd)
                yield self._sound(a, b, i + rows.start, j, np.zeros(len(i), bool), False)

    def _sound(self, a: Part, b: Part, i: np.ndarray, j: np.ndarray, sure: np.ndarray, odd: bool) -> tuple[np.ndarray, np.ndarray]:
        """Of places, those above the limit: `sure` ones, and others whose sum is; without those that hold a non-finite part, if `odd`."""
        kept = i < j if a is b else np.ones(len(i), bool)
        kept &= a.ids[i] != b.ids[j]
        if odd:
            kept &= ~(a.odd[i] | b.odd[j])
        ask = np.flatnonzero(kept & ~sure)
        s = _exact(a, b, i[ask], j[ask])
        kept[ask] = (s > self.limit) | np.isnan(s)
        return i[kept], j[kept]

    def end(self) -> Iterator[pa.RecordBatch]:
        yield from ()


class Nearest:
    """For each row of the left block its `k` first other ids by falling product, then id; a row stands for itself also if its id repeats."""

    def __init__(self, left: Block, k: int):
        self.left, self.k = left, k
        none = np.zeros(0, np.int64)
        # row, class (NaN before numbers before nulls), product, id
        self.found = {n: (none, none, np.zeros(0), none) for n in self._groups()}
        self.least = {n: np.full(len(p.ids), -np.inf) for n, p in left.parts.items()}

    def _groups(self) -> list[int]:
        return [*self.left.parts, *([-1] if len(self.left.void) else [])]

    def _ids(self, n: int) -> np.ndarray:
        return self.left.void if n < 0 else self.left.parts[n].ids

    def _add(self, n: int, i: np.ndarray, kind: np.ndarray, s: np.ndarray, ids: np.ndarray) -> None:
        i, kind, s, ids = (np.concatenate(x) for x in zip(self.found[n], (i, kind, s, ids), strict=True))
        order = np.lexsort((ids, -s, kind, i))
        i, kind, s, ids = i[order], kind[order], s[order], ids[order]
        place = np.arange(len(i)) - np.searchsorted(i, i)
        kept = place < self.k
        self.found[n] = i[kept], kind[kept], s[kept], ids[kept]
        last = (place == self.k - 1) & (kind < 2)
        if n >= 0:
            self.least[n][i[last]] = np.where(kind[last] == 0, np.inf, s[last])

    def see(self, right: Block) -> Iterator[pa.RecordBatch]:
        for n in self._groups():
            if n >= 0 and n in right.parts:
                self._numbers(n, self.left.parts[n], right.parts[n])
            self._nulls(n, right)
        yield from ()

    def _numbers(self, n: int, a: Part, b: Part) -> None:
        order = np.argsort(b.ids, kind="stable")
        for rows in _tiles(a):
            s, off = _products(a, b, rows)
            low, high = (np.searchsorted(b.ids[order], a.ids[rows], side=x) for x in ("left", "right"))
            m = high - low
            same = np.repeat(np.arange(len(m)), m), order[np.repeat(low - (np.cumsum(m) - m), m) + np.arange(m.sum())]
            s[same] = -np.inf
            least = self.least[n][rows]
            if s.shape[1] >= self.k and np.isneginf(least).any():
                least = np.maximum(least, np.partition(s, -self.k, axis=1)[:, -self.k])
            near = s >= (least - off)[:, None]
            near[a.odd[rows]] = True
            near[:, b.odd] = True
            near[same] = False
            i, j = np.nonzero(near)
            i += rows.start
            s = _exact(a, b, i, j)
            nan = np.isnan(s)
            self._add(n, i, np.where(nan, 0, 1), np.where(nan, 0.0, s), b.ids[j])

    def _nulls(self, n: int, right: Block) -> None:
        """Null products, for rows that have too few numbers so far."""
        others = np.sort(np.concatenate([right.void, *(p.ids for m, p in right.parts.items() if n < 0 or m != n)]))
        if not len(others):
            return
        ids = self._ids(n)
        row, kind, _, _ = self.found[n]
        some = np.bincount(row[kind < 2], minlength=len(ids)) < self.k
        i, near = [], []
        for r in np.flatnonzero(some).tolist():
            low, high = np.searchsorted(others, ids[r]), np.searchsorted(others, ids[r], side="right")
            x = np.concatenate([others[: min(low, self.k)], others[high : high + self.k]])[: self.k]
            i.append(np.full(len(x), r))
            near.append(x)
        if i:
            i, near = np.concatenate(i), np.concatenate(near)
            self._add(n, i, np.full(len(i), 2), np.zeros(len(i)), near)

    def end(self) -> Iterator[pa.RecordBatch]:
        for n, (i, kind, s, ids) in self.found.items():
            values = pa.array(np.where(kind == 0, np.nan, s), mask=kind == 2)
            yield pa.RecordBatch.from_arrays([pa.array(self._ids(n)[i]), values, pa.array(ids)], names=["a", "s", "b"])


def _streamed(begin: Callable[[Block], Above | Nearest]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Over rows (owner, chunk, block, rows) in this order, the owner itself (block -1) first in each chunk."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        work = None
        for batch in batches:
            column = batch.column("rows")
            for k, own in enumerate(pc.equal(batch.column("block"), -1).to_pylist()):
                block = _block(column[k].values)
                if own:
                    if work is not None:
                        yield from work.end()
                    work = begin(block)
                    # pairs inside a block are compared in its first chunk
                    if batch.column("chunk")[k].as_py() == 0:
                        yield from work.see(block)
                else:
                    yield from work.see(block)
        if work is not None:
            yield from work.end()

    return run


def _blocks(vectors: DataFrame, schema: str, both: bool, begin: Callable[[Block], Above | Nearest], size: int, few: int) -> DataFrame:
    """Each block against the others: once in one of both orders, or in `both`; blocks of `size` rows, `few` at least."""
    count = vectors.count()
    n = max(1, -(-count // size), min(few, count // LEAST))
    rows = vectors.select(F.pmod(F.monotonically_increasing_id(), F.lit(n)).cast("int").alias("block"), F.struct(F.col("vec_id").alias("id"), F.col("embedding").alias("e")).alias("row"))
    blocks = rows.groupBy("block").agg(F.collect_list("row").alias("rows"))
    # a block meets the `ahead` that follow it in a ring; of two opposite ones the lower begins
    ahead = n - 1 if both else n // 2
    chunks = max(1, -(-ahead // STREAM))
    own = F.explode(F.sequence(F.lit(0), F.lit(chunks - 1)))
    units = blocks.select(F.col("block").alias("owner"), own.alias("chunk"), F.lit(-1).alias("block"), "rows")
    if ahead:
        step = blocks.select("block", F.explode(F.sequence(F.lit(1), F.lit(ahead))).alias("step"), "rows")
        others = step.select(F.pmod(F.col("block") - F.col("step"), F.lit(n)).cast("int").alias("owner"), ((F.col("step") - 1) / STREAM).cast("int").alias("chunk"), "block", "rows", "step")
        if not both:
            others = others.where((F.col("step") * 2 != n) | (F.col("owner") < F.col("block")))
        units = units.unionByName(others.select("owner", "chunk", "block", "rows"))
    dealt = units.repartitionById(n * chunks, (F.col("owner") * chunks + F.col("chunk")).cast("int"))
    return dealt.sortWithinPartitions("owner", "chunk", "block").mapInArrow(_streamed(begin), schema)


def above(vectors: DataFrame, limit: float) -> DataFrame:
    """(u, v), u < v, for each two rows of vectors (vec_id, embedding) whose product is above `limit`."""
    sound = vectors.where("vec_id is not null and embedding is not null").select("vec_id", "embedding")
    return _blocks(sound, "u long, v long", False, lambda block: Above(block, limit), WIDE, WAVES * vectors.sparkSession.sparkContext.defaultParallelism)


def nearest(vectors: DataFrame, k: int) -> DataFrame:
    """(u, v), u < v: each vec_id with the `k` first of the others by falling product, then vec_id; distinct."""
    found = _blocks(vectors.where("vec_id is not null").select("vec_id", "embedding"), "a long, s double, b long", True, lambda block: Nearest(block, k), BLOCK, FEW)
    place = F.row_number().over(Window.partitionBy("a").orderBy(F.col("s").desc(), F.col("b")))
    return found.withColumn("k", place).where(F.col("k") <= k).select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v")).distinct()
