"""The h-index fixpoint over blocks of whole vertices, kept as arrays.

A block holds its vertices, their neighbours by position, and how many of its vertices each other block is to hear of; as a
graph is undirected, both sides know these lists and their order without an exchange.  In a round a block looks at the
neighbours of what other blocks have lowered, lowers its estimates until nothing inside it changes, then sends those that
others need as one array a block, to blocks for which one has changed.  Arcs go to their blocks as arrays, and blocks are
written once; a round shuffles estimates only.  Most rounds change little: where all blocks fit a task, it does what is left
after the first ones.  Estimates only fall, and any order of updates ends at coreness.

A vertex's neighbours are in one block, 4 bytes each; ARCS bounds a block's arcs but for the vertices that alone have more.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from coreforest.plans.durable import bucketed, remove, stored

#: Arcs of a block, about; and the least for which a further core is worth a block.
ARCS, LEAST = 2_000_000, 50_000
#: Edges that a task gathers before it deals them, and arcs it looks at in a piece.
GATHER, PIECE = 1_000_000, 2_000_000
#: Rounds after which blocks of so many arcs in all (4 bytes each) go to one task, which has the long tail of small rounds to itself.
ROUNDS, TAIL = 3, 64_000_000
BLOCK = "p int, own binary, off binary, nbr binary, heard binary, send binary, sends binary"
STATE = "p int, q int, est binary, changed long"


def part_of(v: np.ndarray, parts: int) -> np.ndarray:
    """The block of each vertex: Spark's `pmod(xxhash64(v), parts)`."""
    one, two, three, four, five = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5))
    left = lambda x, n: (x << np.uint64(n)) | (x >> np.uint64(64 - n))
    h = (np.uint64(42 + 8) + five) ^ (left(v.astype(np.int64).view(np.uint64) * two, 31) * one)
    h = left(h, 27) * one + four
    h = (h ^ (h >> np.uint64(33))) * two
    h = (h ^ (h >> np.uint64(29))) * three
    return ((h ^ (h >> np.uint64(32))).view(np.int64) % parts).astype(np.int32)


def _dealt(parts: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """Edges (u, v) to their arcs, as arrays of ends (those of a vertex's block together, 4 bytes each where ids allow)."""

    def out(u: np.ndarray, v: np.ndarray) -> Iterator[pa.RecordBatch]:
        src, dst = np.concatenate([u, v]), np.concatenate([v, u])
        p = part_of(src, parts)
        order = np.argsort(p.astype(np.uint16) if parts < 1 << 16 else p, kind="stable")
        kind = np.int32 if min(src.min(), dst.min()) >= 0 and max(src.max(), dst.max()) < 1 << 31 else np.int64
        src, dst, ends = src[order].astype(kind), dst[order].astype(kind), np.cumsum(np.bincount(p, minlength=parts))
        for k, (begin, end) in enumerate(zip([0, *ends[:-1].tolist()], ends.tolist(), strict=True)):
            if begin < end:
                yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([kind().itemsize], pa.int32()), pa.array([src[begin:end].tobytes()], pa.binary()), pa.array([dst[begin:end].tobytes()], pa.binary())], names=["p", "bytes", "src", "dst"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got, count = [], 0
        for batch in batches:
            if batch.num_rows:
                got.append((batch.column("u").to_numpy(), batch.column("v").to_numpy()))
                count += batch.num_rows
            if count >= GATHER:
                yield from out(*(np.concatenate(x) for x in zip(*got, strict=True)))
                got, count = [], 0
        if got:
            yield from out(*(np.concatenate(x) for x in zip(*got, strict=True)))

    return run


def _cut(parts: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A partition of arcs as `_dealt` gives them to its block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ends, p = ([], []), 0
        for batch in batches:
            for k in range(batch.num_rows):
                p, kind = batch.column("p")[k].as_py(), np.int32 if batch.column("bytes")[k].as_py() == 4 else np.int64
                for got, c in zip(ends, ("src", "dst"), strict=True):
                    got.append(_read(batch, k, c, kind))
        if not ends[0]:
            return
        src, dst = (np.concatenate(x) for x in ends)
        del ends
        own, a = np.unique(src, return_inverse=True)
        del src
        order = np.argsort(a, kind="stable")
        a, dst = a[order].astype(np.int32), dst[order]
        del order
        off = np.searchsorted(a, np.arange(len(own) + 1))
        ids, b = np.unique(dst, return_inverse=True)
        del dst
        own, ids, b = own.astype(np.int64), ids.astype(np.int64), b.astype(np.int32)
        home = part_of(ids, parts)
        # own vertices come first, then those of other blocks by block and id
        place, far = np.empty(len(ids), np.int32), np.flatnonzero(home != p)
        place[home == p] = np.searchsorted(own, ids[home == p])
        far = far[np.argsort(home[far], kind="stable")]
        place[far] = len(own) + np.arange(len(far))
        heard = np.bincount(home[far], minlength=parts)
        q = home[b]
        out = q != p
        send = np.unique(q[out].astype(np.int64) * len(own) + a[out])
        del q, out, a
        sends = np.bincount(send // len(own), minlength=parts)
        row = (own, off.astype(np.int64), place[b], heard.astype(np.int64), (send % len(own)).astype(np.int32), sends.astype(np.int64))
        yield pa.RecordBatch.from_arrays([pa.array([p], pa.int32()), *(pa.array([x.tobytes()], pa.binary()) for x in row)], names=[c.split()[0] for c in BLOCK.split(", ")])

    return run


def _read(batch: pa.RecordBatch, k: int, column: str, kind: type) -> np.ndarray:
    return np.frombuffer(batch.column(column)[k].as_buffer(), kind)


def _state(batch: pa.RecordBatch, k: int, est: np.ndarray, changed: int, n: int, before: np.ndarray | None = None) -> pa.RecordBatch:
    """A block's estimates, own and heard (q -1), and what it sends to others: blocks for which its first `n` have changed since `before`."""
    p, sends, send = batch.column("p")[k].as_py(), _read(batch, k, "sends", np.int64), _read(batch, k, "send", np.int32)
    parts = np.split(est[send], np.cumsum(sends)[:-1])
    to = np.flatnonzero(sends)
    if before is not None:
        ends = np.append(0, np.cumsum(est[send] != before[send]))[np.append(0, np.cumsum(sends))]
        to = np.flatnonzero(np.diff(ends))
    to = to.tolist()
    rows = [est.tobytes(), *(parts[x].tobytes() for x in to)]
    return pa.RecordBatch.from_arrays([pa.array([p, *to], pa.int32()), pa.array([-1] + [p] * len(to), pa.int32()), pa.array(rows, pa.binary()), pa.array([changed] + [0] * len(to), pa.int64())], names=["p", "q", "est", "changed"])


def _begin(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Degrees, or the bounds given for a vertex if they are lower."""
    for batch in batches:
        for k in range(batch.num_rows):
            own, est = _read(batch, k, "own", np.int64), np.diff(_read(batch, k, "off", np.int64)).astype(np.int32)
            if batch.column("bounds")[k].is_valid:
                bounds = batch.column("bounds")[k].values
                v, c = bounds.field("v").to_numpy(), bounds.field("c").to_numpy()
                at = np.searchsorted(own, v)
                some = at < len(own)
                some[some] = own[at[some]] == v[some]
                np.minimum.at(est, at[some], c[some])
            yield _state(batch, k, est, len(est), len(est))


def _arcs(off: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of the arcs of vertices, and where each vertex's begin among them."""
    if len(v) == len(off) - 1:
        return np.arange(off[-1]), off[:-1]
    n = off[v + 1] - off[v]
    ends = np.cumsum(n)
    return np.repeat(off[v] - (ends - n), n) + np.arange(ends[-1] if len(ends) else 0), ends - n


def _beside(off: np.ndarray, nbr: np.ndarray, marked: np.ndarray) -> np.ndarray:
    """Own vertices, ascending, with a marked neighbour."""
    n = np.append(0, np.cumsum(marked[nbr], dtype=np.int32))[off]
    return np.flatnonzero(np.diff(n))


def settle(off: np.ndarray, nbr: np.ndarray, est: np.ndarray, n: int, look: np.ndarray | None = None) -> int:
    """Lowers the first `n` estimates until none of them exceeds the h-index of its neighbours'; how many changes it took.

    `look` has those that may exceed it at the start, each once and ascending.
    """
    look, changes = np.arange(n) if look is None else look, 0
    while len(look):
        marked = np.zeros(n, bool)
        # pieces of a bounded number of arcs; each sees what the pieces before it have lowered
        ends = np.cumsum(off[look + 1] - off[look])
        cuts = np.searchsorted(ends, np.arange(PIECE, ends[-1], PIECE))
        for piece in np.split(look, np.unique(cuts[cuts > 0])):
            low = _lower(off, nbr, est, piece)
            if len(low):
                at, _ = _arcs(off, low)
                near = nbr[at]
                marked[near[near < n]] = True
                changes += len(low)
        look = np.flatnonzero(marked)
    return changes


def _lower(off: np.ndarray, nbr: np.ndarray, est: np.ndarray, look: np.ndarray) -> np.ndarray:
    """Lowers the estimates that exceed the h-index of their neighbours' to it; whose they are."""
    at, begin = _arcs(off, look)
    c = est[look]
    enough = est[nbr[at]] >= np.repeat(c, np.diff(np.append(begin, len(at))))
    low = np.add.reduceat(enough.astype(np.int32), begin) < c
    look, c = look[low], c[low].astype(np.int64)
    if not len(look):
        return look
    at, begin = _arcs(off, look)
    m = np.diff(np.append(begin, len(at)))
    # a histogram a vertex, over values 0 to its estimate, summed from above
    ends = np.cumsum(c + 1)
    bars = np.bincount(np.repeat(ends - c - 1, m) + np.minimum(est[nbr[at]], np.repeat(c, m)), minlength=ends[-1])
    total = np.cumsum(bars[::-1])[::-1]
    above = total - np.repeat(np.append(total, 0)[ends], c + 1)
    value = np.arange(ends[-1]) - np.repeat(ends - c - 1, c + 1)
    est[look] = np.maximum.reduceat(np.where(above >= value, value, 0), ends - c - 1)
    return look


def _joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All blocks, with their estimates, settled as one; vertices are numbered by block and place, so no id is searched for."""
    rows = {batch.column("p")[k].as_py(): (batch, k) for batch in batches for k in range(batch.num_rows)}
    if not rows:
        return
    own = {p: _read(*x, "own", np.int64) for p, x in rows.items()}
    n = sum(map(len, own.values()))
    base = dict(zip(own, np.cumsum([0, *map(len, own.values())]).tolist(), strict=False))
    told = {p: np.split(_read(*x, "send", np.int32), np.cumsum(_read(*x, "sends", np.int64))[:-1]) for p, x in rows.items()}
    est, off, nbr, arcs = np.empty(n, np.int32), [np.zeros(1, np.int64)], [], 0
    for p, x in rows.items():
        est[base[p] : base[p] + len(own[p])] = _read(*x, "est", np.int32)[: len(own[p])]
        heard = np.flatnonzero(_read(*x, "heard", np.int64)).tolist()
        place = np.concatenate([base[p] + np.arange(len(own[p])), *(base[q] + told[q][p] for q in heard)]).astype(np.int32)
        nbr.append(place[_read(*x, "nbr", np.int32)])
        off.append(_read(*x, "off", np.int64)[1:] + arcs)
        arcs += len(nbr[-1])
    ids = np.concatenate(list(own.values()))
    del rows, own, told
    settle(np.concatenate(off), np.concatenate(nbr), est, n)
    yield from pa.table({"v": ids, "c": est}).to_batches(max_chunksize=1 << 16)


def _round(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for k in range(batch.num_rows):
            got = batch.column("got")[k].values
            said = dict(zip(got.field("q").to_pylist(), got.field("est").to_pylist(), strict=True))
            heard, off = _read(batch, k, "heard", np.int64), _read(batch, k, "off", np.int64)
            nbr, n, before = _read(batch, k, "nbr", np.int32), len(off) - 1, np.frombuffer(said[-1], np.int32)
            first = len(before) == n
            est = np.append(before, np.zeros(heard.sum(), np.int32)) if first else before.copy()
            ends = n + np.cumsum(heard)
            for q in said.keys() - {-1}:
                est[ends[q] - heard[q] : ends[q]] = np.frombuffer(said[q], np.int32)
            look = None
            if not first:
                lower = est != before
                look = _beside(off, nbr, lower) if lower.any() else np.zeros(0, np.int64)
            changed = settle(off, nbr, est, n, look)
            yield _state(batch, k, est, changed, n, before)


def _told(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for k in range(batch.num_rows):
            own = _read(batch, k, "own", np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(own), pa.array(_read(batch, k, "est", np.int32)[: len(own)])], names=["v", "c"])


def fixpoint(edges: DataFrame, max_rounds: int | None = None, start: DataFrame | None = None) -> DataFrame:
    """(v, c), stored: coreness, or upper bounds of it after `max_rounds`; `start` gives upper bounds to begin with."""
    arcs = 2 * edges.count()
    parts = max(1, -(-arcs // ARCS), min(edges.sparkSession.sparkContext.defaultParallelism, arcs // LEAST))
    of = lambda v: F.pmod(F.xxhash64(v), F.lit(parts)).cast("int")
    sound = edges.where("u is not null and v is not null").select(F.col("u").cast("long").alias("u"), F.col("v").cast("long").alias("v"))
    rows = sound.mapInArrow(_dealt(parts), "p int, bytes int, src binary, dst binary").repartitionById(parts, F.col("p"))
    blocks, drop = bucketed(rows.mapInArrow(_cut(parts), BLOCK), "p", parts)
    bounds = edges.select(F.lit(0).alias("p")).limit(0).select("p", F.expr("cast(null AS array<struct<v: bigint, c: int>>)").alias("bounds"))
    if start is not None:
        bounds = start.where("v is not null and c is not null").groupBy(of(F.col("v").cast("long")).alias("p")).agg(F.collect_list(F.struct(F.col("v").cast("long").alias("v"), F.col("c").cast("int").alias("c"))).alias("bounds"))
    now, rounds = stored(blocks.join(bounds, "p", "left").mapInArrow(_begin, STATE), "est"), 0
    while max_rounds is None or rounds < max_rounds:
        rounds += 1
        got = now.groupBy("p").agg(F.collect_list(F.struct("q", "est")).alias("got"))
        new = stored(blocks.select("p", "off", "nbr", "heard", "send", "sends").join(got, "p").mapInArrow(_round, STATE), "est")
        remove(now)
        now = new
        if not now.agg(F.sum("changed")).first()[0]:
            break
        if max_rounds is None and rounds >= ROUNDS and arcs <= TAIL:
            whole = blocks.join(now.where("q = -1").select("p", "est"), "p").repartition(1)
            found = stored(whole.mapInArrow(_joined, "v long, c int"), "cores")
            remove(now)
            drop()
            return found
    found = stored(blocks.select("p", "own").join(now.where("q = -1").select("p", "est"), "p").mapInArrow(_told, "v long, c int"), "cores")
    remove(now)
    drop()
    return found
