"""Packing of documents into sequences by best fit and swap-based local search.

A document is its token ids and a closing id 0.  Only a longer one is cut into pieces of `capacity` ids; what does not
fill a piece comes first.  Pieces (a few numbers each, never the ids) are written once to the shared folder, so texts are
tokenised once.  Blocks of about `block` pieces, dealt by hash, are packed apart:

1. best fit, longest piece first;
2. local search between underfull bins: move a document, or exchange one for one, two for one or one for two, whenever
   that raises the sum of squared fills; it ends where no exchange between any two underfull bins raises it.  Bins that
   become empty vanish.

Bins that are not full are then dealt to blocks anew, whole, and each such block is packed again from its documents and,
where that takes no fewer bins, searched on from the bins it has; so no round can add a bin.  Rounds go on until one
block holds all bins that are left, or a round saves nothing.  A hot source or long document spreads over blocks like any other.

Nulls: a null text is empty and has the closing id alone.  Repeated rows are packed each for itself; a null doc_id is
kept as it is.  Only doc_id and text are read, so further columns cannot clash.  An empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from bisect import bisect_left, insort
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coreforest.llm import shared, tokens, vec

CAPACITY = 2048
BLOCK = 4000
ROUNDS = 8
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long, uid long"


def pieces(docs: DataFrame, capacity: int = CAPACITY, folder: str = tokens.FOLDER) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 and a row number uid, for every piece of every document."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = tokens.encoder(folder)
        for batch in batches:
            for part in vec.slices(batch, "text"):
                ids, off = encoder.encode(part.column("text"))
                names, order, starts, lengths, sums = [], [], [], [], []
                for i, doc_id in enumerate(part.column("doc_id").to_pylist()):
                    own = np.append(ids[off[i] : off[i + 1]], np.uint32(0)).astype("<u4")
                    n = len(own)
                    edges = [0, *range(n % capacity or capacity, n + 1, capacity)] if n > capacity else [0, n]
                    for k, (a, b) in enumerate(zip(edges, edges[1:], strict=False)):
                        names.append(doc_id)
                        order.append(k)
                        starts.append(a)
                        lengths.append(b - a)
                        sums.append(zlib.crc32(own[a:b].tobytes()))
                out = {"doc_id": pa.array(names, pa.int64()), "piece": pa.array(order, pa.int32()), "start": pa.array(starts, pa.int64()), "length": pa.array(lengths, pa.int64()), "ids_crc32": pa.array(sums, pa.int64()), "uid": pa.nulls(len(names), pa.int64())}
                yield pa.RecordBatch.from_pydict(out)

    found = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(cut, PIECES)
    return found.withColumn("uid", F.monotonically_increasing_id())


def best_fit(lengths: list[int], capacity: int) -> list[list[int]]:
    """Bins of item numbers: longest first, each into the fullest bin that still takes it."""
    bins: list[list[int]] = []
    room: list[tuple[int, int]] = []  # free space and bin, in order
    for i in sorted(range(len(lengths)), key=lambda i: -lengths[i]):
        at = bisect_left(room, (lengths[i], -1))
        if at == len(room):
            free, b = capacity, len(bins)
            bins.append([])
        else:
            free, b = room.pop(at)
        bins[b].append(i)
        if free - lengths[i]:
            insort(room, (free - lengths[i], b))
    return bins


class _Sums:
    """For each sum that one or two documents of a bin make, the two emptiest bins that can make it."""

    def __init__(self, made: dict[int, np.ndarray], bins: np.ndarray, width: int):
        self.has = np.zeros((width, len(bins)), dtype=bool)
        for k, b in enumerate(bins):
            self.has[made[b], k] = True
        self.bins = bins
        self.first, self.second = np.full(width, -1), np.full(width, -1)

    def refresh(self, sums: np.ndarray, fill: np.ndarray) -> None:
        far = np.iinfo(np.int64).max
        for at in range(0, len(sums), 256):
            rows = sums[at : at + 256]
            near = np.where(self.has[rows], fill[self.bins], far)
            every = np.arange(len(rows))
            for out in (self.first, self.second):
                k = near.argmin(axis=1)
                out[rows] = np.where(near[every, k] < far, self.bins[k], -1)
                near[every, k] = far

    def change(self, k: int, old: np.ndarray, new: np.ndarray) -> None:
        self.has[old, k] = False
        self.has[new, k] = True

    def owners(self, but: int) -> np.ndarray:
        """The emptiest bin other than `but` for each sum, -1 for none."""
        return np.where(self.first == but, self.second, self.first)


def _sums(own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct sizes of a bin's documents, and the distinct sums of two of them."""
    one, count = np.unique(own, return_counts=True)
    i, j = np.triu_indices(len(one), 1)
    return one, np.unique(np.concatenate([one[i] + one[j], 2 * one[count > 1]]))


def _exchange(b: int, room: int, fill: np.ndarray, one: dict[int, np.ndarray], two: dict[int, np.ndarray], ones: _Sums, twos: _Sums) -> tuple[int, int, int, int, int] | None:
    """The exchange into bin b that raises squared fill most: (gain, other bin, what comes, its count, what goes)."""
    best = None
    none = np.zeros(1, np.int64)
    for sums, count, back in ((ones, 1, np.concatenate([none, one[b], two[b]])), (twos, 2, one[b])):
        owner = sums.owners(b)
        come = np.flatnonzero(owner >= 0)
        if not len(come) or not len(back):
            continue
        other = fill[owner[come]]
        lo, hi = np.searchsorted(come, back, side="right"), np.searchsorted(come, back + room, side="right")
        n = hi - lo
        ends = np.cumsum(n)
        if not ends[-1]:
            continue
        at = np.repeat(lo - (ends - n), n) + np.arange(ends[-1])
        goes = np.repeat(back, n)
        delta = come[at] - goes
        gain = 2 * delta * (fill[b] - other[at] + delta)
        k = int(gain.argmax())
        if gain[k] > 0 and (best is None or gain[k] > best[0]):
            best = (int(gain[k]), int(owner[come[at[k]]]), int(come[at[k]]), count, int(goes[k]))
    return best


def _taken(items: list[int], size: np.ndarray, total: int, count: int) -> list[int]:
    """`count` of the items that make `total`."""
    if count == 1:
        return [next(i for i in items if size[i] == total)]
    where: dict[int, int] = {}
    for i in items:
        if total - size[i] in where:
            return [where[total - size[i]], i]
        where[int(size[i])] = i
    raise AssertionError("no two items make the sum")


def local_search(bins: list[list[int]], lengths: list[int], capacity: int) -> list[list[int]]:
    """Bins after exchanges between underfull ones until none raises the sum of squared fills.

    Each step raises a bounded whole number, so it ends.  A bin that is full to the brim can neither take anything nor give
    without a loss, so it is left alone.
    """
    size = np.array(lengths, dtype=np.int64)
    bins = [list(b) for b in bins]
    fill = np.array([int(size[b].sum()) for b in bins], dtype=np.int64)
    under = np.flatnonzero(fill < capacity)
    made = {b: _sums(size[bins[b]]) for b in under.tolist()}
    one, two = {b: m[0] for b, m in made.items()}, {b: m[1] for b, m in made.items()}
    ones, twos = _Sums(one, under, capacity + 1), _Sums(two, under, 2 * capacity + 1)
    for table in (ones, twos):
        table.refresh(np.flatnonzero(table.has.any(axis=1)), fill)
    place = {b: k for k, b in enumerate(under.tolist())}
    moved = True
    while moved:
        moved = False
        open_ = under[(fill[under] > 0) & (fill[under] < capacity)]
        if int(fill[open_].sum()) > (len(open_) - 1) * capacity:
            break  # these documents need this many bins in any order
        for b in open_[np.argsort(-fill[open_], kind="stable")].tolist():
            while 0 < fill[b] < capacity and (got := _exchange(b, int(capacity - fill[b]), fill, one, two, ones, twos)):
                _, a, come, count, go = got
                out = _taken(bins[a], size, come, count)
                back = [] if go == 0 else _taken(bins[b], size, go, 1 if go in one[b] else 2)
                bins[a] = [i for i in bins[a] if i not in out] + back
                bins[b] = [i for i in bins[b] if i not in back] + out
                fill[a], fill[b] = fill[a] - come + go, fill[b] + come - go
                for table, sums, which in ((ones, one, 0), (twos, two, 1)):
                    touched = []
                    for c in (a, b):
                        # a bin that is full gives and takes nothing any more
                        new = _sums(size[bins[c]])[which] if fill[c] < capacity else np.zeros(0, np.int64)
                        table.change(place[c], sums[c], new)
                        touched += [sums[c], new]
                        sums[c] = new
                    table.refresh(np.unique(np.concatenate(touched)), fill)
                moved = True
    return [b for b in bins if b]


def pack(lengths: list[int], capacity: int = CAPACITY) -> list[list[int]]:
    return local_search(best_fit(lengths, capacity), lengths, capacity)


PLACED = "uid long, length long, block long, bin long, offset long, fill long"


def _packed(rows: DataFrame, capacity: int) -> DataFrame:
    """uid, length, block, bin, offset and the bin's fill of (uid, length, block, old); each block is packed in one task.

    `old` names the bin of an earlier round, or is null.
    """

    def one(block: pd.DataFrame) -> pd.DataFrame:
        block = block.sort_values("uid", ignore_index=True)
        lengths = block["length"].tolist()
        bins = pack(lengths, capacity)
        if block["old"].notna().all():
            old = [list(g) for g in block.groupby("old", sort=True).indices.values()]
            if len(old) <= len(bins):
                bins = local_search(old, lengths, capacity)
        order = np.array([i for b in bins for i in b], dtype=np.int64)
        n = [len(b) for b in bins]
        size = block["length"].to_numpy()[order]
        name = np.repeat(np.arange(len(bins)), n)
        fill = np.bincount(name, weights=size, minlength=len(bins)).astype(np.int64)
        ends = np.cumsum(size)
        start = np.repeat(np.cumsum(fill) - fill, n)
        return pd.DataFrame({"uid": block["uid"].to_numpy()[order], "length": size, "block": block["block"][0], "bin": name, "offset": ends - size - start, "fill": fill[name]})

    return rows.groupBy("block").applyInPandas(one, PLACED)


def packed(docs: DataFrame, capacity: int = CAPACITY, block: int = BLOCK, folder: str = tokens.FOLDER) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset for every piece."""
    all_pieces = shared.stored(pieces(docs, capacity, folder), "pieces")
    short = all_pieces.where(F.col("length") < capacity).select("uid", "length", F.lit(None).cast("long").alias("old"), F.col("uid").alias("key"))
    done, loose, n, bins = [], short, short.count(), None
    for k in range(1, ROUNDS + 1):
        blocks = max(1, -(-n // block))
        dealt = loose.withColumn("block", F.pmod(F.xxhash64("key", F.lit(k)), F.lit(blocks))).select("uid", "length", "block", "old")
        found = shared.stored(_packed(dealt, capacity), "bins")
        # numbers: full pieces 16 * uid, round k 16 * (block, bin) + k
        found = found.withColumn("sequence_id", (F.shiftleft("block", 24) + F.col("bin")) * 16 + k)
        open_ = found.where(F.col("fill") < capacity)
        size = open_.agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("length") / F.col("fill")).alias("bins")).first()
        if blocks == 1 or k == ROUNDS or not size["n"] or (bins is not None and round(size["bins"]) >= bins):
            done.append(found.select("uid", "sequence_id", "offset"))
            break
        done.append(found.where(F.col("fill") >= capacity).select("uid", "sequence_id", "offset"))
        # every open bin is dealt whole
        loose, n, bins = open_.select("uid", "length", F.col("sequence_id").alias("old"), F.col("sequence_id").alias("key")), size["n"], round(size["bins"])
    places = done[0]
    for part in done[1:]:
        places = places.unionByName(part)
    out = all_pieces.join(places, "uid", "left")
    whole = F.col("length") == capacity
    return out.select("doc_id", "piece", "start", "length", "ids_crc32", F.when(whole, F.col("uid") * 16).otherwise(F.col("sequence_id")).alias("sequence_id"), F.when(whole, F.lit(0)).otherwise(F.col("offset")).cast("long").alias("offset"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
