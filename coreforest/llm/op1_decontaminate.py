"""Benchmark decontamination by random-walk embedding and bit sampling.

Texts and items are sequences of normal words (runs of letters and digits, lower case; a byte beyond ASCII counts as a letter).  For an item of n words every window of about n words
of a document is a candidate place, and an item is present where the word edit distance to the best window that starts
there is at most floor((1 - SIMILARITY) * n).

* Embedding.  A random walk reads a window: step t emits the word under the pointer and advances the pointer or not, by
  a random bit of (t, word).  Windows at a small edit distance get emissions at a small Hamming distance.  A window of n
  words is read for about 2n - 2 sqrt(2n) steps, so that nearly all of it and seldom its end is reached.
* Bit sampling.  Each walk is sampled at DRAWS of its steps, anywhere in the window; the samples are hashed into one key,
  and a window and an item with an equal key are a candidate pair.  Sizes whose numbers of steps differ by less than LADDER
  share samples, and a walk reads on until the steps of the largest size.
* Repeats.  Each size gets as many walks as make its recall at the largest distance allowed TARGET, by simulated edits
  spread over the item, gathered at its start and gathered at its end.
* Pieces.  What the target leaves out is looked up exactly: an item within the distance e of a window keeps one of e + 1
  disjoint pieces unedited, at most e words from its place, wherever the edits lie, so every place of every piece is a
  candidate too, and no window within the distance is missed.  `find(..., exact=False)` goes without it, to measure the walks.
* A window is walked only if it holds enough of the benchmark's word pairs: an item of n words within the distance e of a
  window shares at least n - 1 - 2e of its adjacent pairs, so this loses nothing.
* Verification computes the exact word edit distance of each candidate pair; for a piece, first that of the item to any
  part of the words around it, by bit vectors for all candidates at once.

The items are broadcast in blocks of at most `block_bytes` of text, each block a pass over the documents whose result is
written before the next block is read; a benchmark that fits one block is one pass.  doc_id and item_id are only copied,
so null ones come back as null; further columns are not read by `matches` and kept by `clean`.  Items without words match nothing.  A null text has no words.  Repeated rows each get
their own matches; an empty table on either side gives an empty result.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coreforest.llm import vec
from coreforest.llm.shared import stored

SIMILARITY = 0.8
#: Recall of the walks at the largest distance, samples to a key, and how far numbers of steps may differ in one set of samples.
TARGET, DRAWS, LADDER = 0.95, 2, 1.1
BLOCK_BYTES = 16 << 20
U = np.uint64


def words_of(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all normal words and the texts' offsets in them."""
    raw, off = vec.text_bytes(pc.utf8_lower(texts.fill_null("") if texts.null_count else texts))
    starts, lengths, first = vec.spans(raw, off, vec.ALNUM)
    return vec.span_hashes(raw, starts, lengths, 41), first


def steps_of(n: int) -> int:
    return max(1, int(2 * n - 2 * np.sqrt(2 * n)))


def _advance(word: np.ndarray, salt: np.ndarray | np.uint64, t: int) -> np.ndarray:
    return (vec.mix(word ^ salt ^ U(t * 0x9E3779B97F4A7C15 & (2**64 - 1))) & U(1)).astype(np.int64)


def _edited(n: int, e: int, rng: np.random.Generator, each: int) -> np.ndarray:
    """Windows of n words at e edits from 1..n: `each` with spread edits, then at the start, then at the end."""
    out = []
    for k in range(3 * each):
        words, new = list(range(1, n + 1)), 1 << 40 | k << 20
        places = (rng.choice(n, e, replace=False), np.arange(e), np.arange(n - e, n))[k // each]
        for at in sorted(places.tolist(), reverse=True):
            new += 1
            words[at : at + 1] = ([new], [], [new, words[at]])[rng.integers(3)]
        out.append((words + list(range(new + 1, new + 2 * e + 2)))[:n])
    return np.array(out, dtype=np.uint64)


@lru_cache(maxsize=4096)
def repeats_for(n: int, e: int, target: float = TARGET, draws: int = DRAWS, each: int = 24, trials: int = 64) -> int:
    """Walks that a size of n words needs to reach `target` recall at edit distance e, by simulation."""
    if not e:
        return 2
    rng = np.random.default_rng(n)
    text = np.concatenate([np.arange(1, n + 1, dtype=np.uint64)[None, :], _edited(n, e, rng, each)])
    text = vec.mix(text)
    row = np.arange(len(text))[None, :]
    salt = rng.integers(1, 2**63, (trials, 1)).astype(np.uint64)
    at = np.zeros((trials, len(text)), np.int64)
    same = np.zeros((trials, len(text)))
    for t in range(steps_of(n)):
        word = np.where(at < n, text[row, np.minimum(at, n - 1)], U(0))
        same += (word == word[:, :1]) & (at < n)
        at += _advance(word, salt, t)
    hit = ((same[:, 1:] / steps_of(n)) ** draws).mean(axis=0).reshape(3, each)
    walks = 1
    while (1 - (1 - hit) ** walks).mean(axis=1).min() < target:
        walks += 1 + walks // 8
    return walks


def levels_of(sizes: np.ndarray, limits: np.ndarray, target: float = TARGET) -> list[tuple[int, int, list[int]]]:
    """(steps, walks, sizes) of each group of sizes that share their samples."""
    most = {int(n): int(m) for n, m in sorted(zip(sizes.tolist(), limits.tolist(), strict=True)) if n}
    out: list[tuple[int, int, list[int]]] = []
    for n, m in most.items():
        if out and steps_of(n) <= out[-1][0] * LADDER:
            steps, walks, group = out[-1]
            out[-1] = (steps, max(walks, repeats_for(n, m, target)), [*group, n])
        else:
            out.append((steps_of(n), repeats_for(n, m, target), [n]))
    return out


def walk_keys(h: np.ndarray, starts: list[np.ndarray], end: list[np.ndarray], levels: list[tuple[int, int, list[int]]], seed: int = 5) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each level the bit-sampled keys (walks x its starts) of walks over h, and which are whole: sampled before their `end`.

    A walk's salt and each level's samples depend on the walk's number only, so items and windows meet.
    """
    place, inverse = np.unique(np.concatenate(starts), return_inverse=True) if starts else (np.zeros(0, np.int64), None)
    last = np.zeros(len(place), np.int64)
    np.maximum.at(last, inverse, np.concatenate(end))
    own = np.split(inverse, np.cumsum([len(s) for s in starts])[:-1])
    keys = [np.zeros((walks, len(s)), np.uint64) for (_, walks, _), s in zip(levels, starts, strict=True)]
    whole = [np.ones((walks, len(s)), dtype=bool) for (_, walks, _), s in zip(levels, starts, strict=True)]
    for r in range(max((walks for _, walks, _ in levels), default=0)):
        rng = np.random.default_rng([seed, r])
        salt = U(rng.integers(1, 2**63))
        picks: dict[int, list[int]] = {}
        for k, (steps, walks, _) in enumerate(levels):
            share = rng.random(DRAWS)  # drawn for every level, so that levels of other blocks do not shift it
            if r < walks and len(starts[k]):
                keys[k][r] = U(r + 1)
                for t in (share * steps).astype(int).tolist():
                    picks.setdefault(t, []).append(k)
        at = place.copy()
        for t in range(max(picks, default=-1) + 1):
            inside = at < last
            word = np.where(inside, h[np.minimum(at, len(h) - 1)], U(0))
            for k in picks.get(t, ()):
                keys[k][r] = vec.mix(keys[k][r] ^ word[own[k]])
                whole[k][r] &= at[own[k]] < end[k]
            at += _advance(word, salt, t) * inside
    return list(zip(keys, whole, strict=True))


def best_prefix(a: list[int], b: list[int]) -> tuple[int, int]:
    """The least word edit distance between a and a prefix of b, and that prefix's length (the shortest), by bit vectors."""
    where: dict[int, int] = {}
    for i, w in enumerate(a):
        where[w] = where.get(w, 0) | 1 << i
    full, top = (1 << len(a)) - 1, 1 << max(len(a) - 1, 0)
    up, down, score = full, 0, len(a)
    best = (score, 0)
    for n, w in enumerate(b, 1):
        eq = where.get(w, 0)
        x = eq | down
        d0 = ((((eq & up) + up) ^ up) | x) & full
        hp, hn = down | (~(d0 | up) & full), up & d0
        score += bool(hp & top) - bool(hn & top)
        hp, hn = (hp << 1 | 1) & full, (hn << 1) & full
        up, down = hn | (~(d0 | hp) & full), hp & d0
        best = min(best, (score, n))
    return best


def run_hashes(h: np.ndarray, at: np.ndarray, size: int) -> np.ndarray:
    """Hashes of the `size` words from each place on."""
    out = np.full(len(at), U(size))
    for k in range(size):
        out = vec.mix(out ^ h[at + k]) + U(k)
    return out


def nearest(items: np.ndarray, low: np.ndarray, high: np.ndarray, h: np.ndarray, keys: np.ndarray, masks: np.ndarray, sizes: np.ndarray, anchored: bool) -> tuple[np.ndarray, np.ndarray]:
    """The least word edit distance of each item (of at most 64 words) to a part of h[low:high], and where that part ends first.

    An anchored part begins at `low`, any other anywhere.  All pairs go together, by bit vectors; `keys` are the sorted
    hashes of (item, word), `masks` the places of the word in the item.
    """
    one, n = U(1), sizes[items]
    full = np.where(n >= 64, U(2**64 - 1), (one << np.minimum(n, 63).astype(np.uint64)) - one)
    top = (n - 1).astype(np.uint64)
    salt = vec.mix(items.astype(np.uint64) + one)
    up, down, score = full.copy(), np.zeros(len(n), np.uint64), n.astype(np.int64)
    best, used = score.copy(), np.zeros(len(n), np.int64)
    carry = U(anchored)
    with np.errstate(over="ignore"):
        for t in range(int((high - low).max()) if len(n) else 0):
            word = low + t
            key = vec.mix(h[np.minimum(word, len(h) - 1)] ^ salt)
            at = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
            eq = np.where((keys[at] == key) & (word < high), masks[at], U(0))
            x = eq | down
            d0 = (((eq & up) + up) ^ up) | x
            hp, hn = down | ~(d0 | up), up & d0
            score += (hp >> top & one).astype(np.int64) - (hn >> top & one).astype(np.int64)
            hp, hn = hp << one | carry, hn << one
            up, down = (hn | ~(d0 | hp)) & full, hp & d0 & full
            less = (word < high) & (score < best)
            best, used = np.where(less, score, best), np.where(less, t + 1, used)
    return best, used


def limits_of(sizes: np.ndarray, similarity: float) -> np.ndarray:
    """The largest word edit distance at which an item of each size counts as present."""
    return np.floor((1 - similarity) * sizes + 1e-9).astype(np.int64)


class Items:
    """A block of benchmark items, ready to be looked for."""

    def __init__(self, ids: list[int], texts: list[str], similarity: float = SIMILARITY, levels: list[tuple[int, int, list[int]]] | None = None):
        h, first = words_of(pa.array(texts, pa.string()))
        sizes = np.diff(first)
        self.ids = list(ids)
        self.words = [h[a:b].tolist() for a, b in zip(first[:-1], first[1:], strict=True)]
        self.most = limits_of(sizes, similarity).tolist()
        pairs = vec.windows(h, 2, 0x3C6EF372FE94F82B)
        self.pairs = np.unique(pairs[vec.fits(first, 2, len(h))])
        full = np.flatnonzero(sizes > 0)
        self.sizes = np.unique(sizes[full])
        self.levels = levels_of(sizes, limits_of(sizes, similarity)) if levels is None else levels
        mine = [full[np.isin(sizes[full], group)] for _, _, group in self.levels]
        self.keys, self.items = [], []
        for i, (keys, whole) in zip(mine, walk_keys(h, [first[:-1][i] for i in mine], [first[1:][i] for i in mine], self.levels), strict=True):
            flat, item = keys[whole], np.broadcast_to(i, keys.shape)[whole]
            order = np.argsort(flat, kind="stable")
            self.keys.append(flat[order])
            self.items.append(item[order])
        self.lengths = sizes
        self.limits = np.array(self.most, dtype=np.int64)
        # e + 1 pieces of each item by length: sorted hashes, with the item and the piece's place in it
        cuts: dict[int, list[tuple[int, int]]] = {}
        for i in full.tolist():
            n, k = int(sizes[i]), self.most[i] + 1
            for p in range(k):
                cuts.setdefault(n * (p + 1) // k - n * p // k, []).append((i, n * p // k))
        self.pieces = {}
        for size, places in cuts.items():
            item, offset = np.array(places, dtype=np.int64).T
            hashes = run_hashes(h, first[item] + offset, size)
            by = np.argsort(hashes, kind="stable")
            self.pieces[size] = hashes[by], item[by], offset[by]
        masks: dict[tuple[int, int], int] = {}
        for i in np.flatnonzero(sizes <= 64).tolist():
            for place, w in enumerate(self.words[i]):
                masks[i, w] = masks.get((i, w), 0) | 1 << place
        where = np.array([i for i, _ in masks], dtype=np.uint64)
        marks = vec.mix(np.array([w for _, w in masks], dtype=np.uint64) ^ vec.mix(where + U(1)))
        by = np.argsort(marks, kind="stable")
        self.marks, self.masks = marks[by], np.array(list(masks.values()), dtype=np.uint64)[by]

    def around(self, h: np.ndarray, first: np.ndarray, owner: np.ndarray, total: np.ndarray) -> np.ndarray:
        """Candidates (first word * items + item): all windows near an unedited piece of an item whose words around it hold the item."""
        out: list[np.ndarray] = []
        for size, (hashes, items, offsets) in self.pieces.items():
            if len(h) < size:
                continue
            # all adjacent pairs of a piece are the benchmark's, and none of those spans two texts
            places = np.flatnonzero(total[size - 1 : len(h)] - total[: len(h) - size + 1] == size - 1)
            seen = run_hashes(h, places, size)
            lo = np.searchsorted(hashes, seen)
            some = hashes[np.minimum(lo, len(hashes) - 1)] == seen
            places, seen, lo = places[some], seen[some], lo[some]
            n = np.searchsorted(hashes, seen, side="right") - lo
            ends = np.cumsum(n)
            b = 0
            while b < len(n):  # a bounded number of candidates at a time, or all items of one place
                a = b
                b = max(a + 1, int(np.searchsorted(ends, ends[a] - n[a] + (1 << 17), side="right")))
                number = np.repeat(lo[a:b] - (ends[a:b] - n[a:b]), n[a:b]) + np.arange(ends[a] - n[a], ends[b - 1])
                at, item = np.repeat(places[a:b], n[a:b]), items[number]
                pair = np.unique(np.stack([at - offsets[number], item, owner[at]]), axis=1)
                begin, item, text = pair
                m, words = self.limits[item], self.lengths[item]
                low, high = np.maximum(begin - m, first[text]), np.minimum(begin + words + m, first[text + 1])
                rich = (total[np.maximum(high - 1, low)] - total[low] >= words - 1 - 2 * m) & (high - low >= words - m)
                begin, item, low, high, m, words = begin[rich], item[rich], low[rich], high[rich], m[rich], words[rich]
                held = words > 64
                held[~held] = nearest(item[~held], low[~held], high[~held], h, self.marks, self.masks, self.lengths, False)[0] <= m[~held]
                n_ = (np.minimum(begin + m + 1, high) - low)[held]
                ends_ = np.cumsum(n_)
                if len(n_):
                    at_ = np.repeat(low[held] - (ends_ - n_), n_) + np.arange(ends_[-1])
                    out.append(at_ * np.int64(len(self.words)) + np.repeat(item[held], n_))
        return np.unique(np.concatenate(out)) if out else np.zeros(0, np.int64)

    def verified(self, pairs: np.ndarray, h: np.ndarray, ends: np.ndarray, total: np.ndarray) -> tuple[np.ndarray, ...]:
        """Place, item, exact distance and window length of the candidates (place * items + item) within the distance."""
        at, item = pairs // len(self.words), pairs % len(self.words)
        m, n = self.limits[item], self.lengths[item]
        high = np.minimum(at + n + m, ends[at])
        rich = total[np.maximum(high - 1, at)] - total[at] >= n - 1 - 2 * m
        at, item, m, n, high = at[rich], item[rich], m[rich], n[rich], high[rich]
        d, used = np.zeros(len(at), np.int64), np.zeros(len(at), np.int64)
        short = n <= 64
        for a in range(0, len(at), 1 << 16):
            part = np.arange(a, min(a + (1 << 16), len(at)))
            part = part[short[part]]
            d[part], used[part] = nearest(item[part], at[part], high[part], h, self.marks, self.masks, self.lengths, True)
        for k in np.flatnonzero(~short).tolist():
            d[k], used[k] = best_prefix(self.words[item[k]], h[at[k] : high[k]].tolist())
        good = d <= m
        return at[good], item[good], d[good], used[good]

    def find(self, texts: pa.Array, exact: bool = True) -> list[tuple[int, int, int, int, int]]:
        """(text, item number, distance, first word, words) of the best place of each item in each text."""
        h, first = words_of(texts)
        if not len(h) or not len(self.sizes):
            return []
        hit = np.zeros(len(h), np.int64)
        if len(h) > 1:
            pairs = vec.windows(h, 2, 0x3C6EF372FE94F82B)
            at = np.minimum(np.searchsorted(self.pairs, pairs), max(0, len(self.pairs) - 1))
            hit[:-1] = (self.pairs[at] == pairs) & vec.fits(first, 2, len(h)) if len(self.pairs) else 0
        total = np.concatenate([[0], np.cumsum(hit)])
        owner = vec.owner(first, len(h))
        ends = first[1:][owner]
        # places whose longest window holds the fewest pairs that any size asks for
        most = dict(zip(self.lengths.tolist(), self.most, strict=True))
        sizes = {int(n): most[int(n)] for n in self.sizes}
        reach = max(n + m for n, m in sizes.items())
        fewest = min(n - 1 - 2 * m for n, m in sizes.items())
        places = np.arange(len(h))
        if fewest > 0:
            places = np.flatnonzero(total[np.minimum(places + reach, len(h))] - total[places] >= fewest)
        starts = []
        for _, _, group in self.levels:
            good = np.zeros(len(places), dtype=bool)
            for n in group:
                m = sizes.get(n)
                if m is not None:
                    stop = np.minimum(places + n + m, ends[places])
                    good |= (total[np.maximum(stop - 1, places)] - total[places] >= n - 1 - 2 * m) & (stop - places >= n - m)
            starts.append(places[good])
        pairs: list[np.ndarray] = []
        cuts = max(1, -(-max((len(x) for x in starts), default=0) // (1 << 15)))
        for part in range(cuts):
            some = [x[len(x) * part // cuts : len(x) * (part + 1) // cuts] for x in starts]
            if not any(map(len, some)):
                continue
            for where, sorted_, items, (keys, whole) in zip(some, self.keys, self.items, walk_keys(h, some, [ends[x] for x in some], self.levels), strict=True):
                if not len(sorted_) or not len(where):
                    continue
                lo = np.searchsorted(sorted_, keys)
                row, place = np.nonzero(whole & (sorted_[np.minimum(lo, len(sorted_) - 1)] == keys))
                lo = lo[row, place]
                n = np.searchsorted(sorted_, keys[row, place], side="right") - lo
                ends_ = np.cumsum(n)
                if not len(n):
                    continue
                item = items[np.repeat(lo - (ends_ - n), n) + np.arange(ends_[-1])]
                pairs.append(np.unique(np.repeat(where[place], n) * np.int64(len(self.words)) + item))
        if exact:
            pairs.append(self.around(h, first, owner, total))
        at, item, d, used = self.verified(np.unique(np.concatenate(pairs)) if pairs else np.zeros(0, np.int64), h, ends, total)
        text = owner[at]
        order = np.lexsort((at, d, item, text))
        text, item, d, at, used = text[order], item[order], d[order], at[order], used[order]
        new = np.ones(len(text), dtype=bool)
        new[1:] = (text[1:] != text[:-1]) | (item[1:] != item[:-1])
        return list(zip(*((x[new]).tolist() for x in (text, item, d, at - first[text], used)), strict=True))


def blocks(benchmark: DataFrame, block_bytes: int = BLOCK_BYTES) -> Iterator[tuple[list[int], list[str]]]:
    """The items in blocks of at most `block_bytes` of text, so what is broadcast has a checked size."""
    ids: list[int] = []
    texts: list[str] = []
    size = 0
    for row in benchmark.select("item_id", "text").where("text is not null").orderBy("item_id").toLocalIterator():
        if ids and size + len(row["text"]) * 4 > block_bytes:
            yield ids, texts
            ids, texts, size = [], [], 0
        ids.append(row["item_id"])
        texts.append(row["text"])
        size += len(row["text"]) * 4
    if ids:
        yield ids, texts


MATCHES = "doc_id long, item_id long, distance int, item_words int, start_word int, window_words int, similarity double"


def _shared(spark: SparkSession, ids: list[int], texts: list[str], similarity: float):
    """A block of items with its levels, as a broadcast; its size is that of the block."""
    sizes = np.diff(words_of(pa.array(texts, pa.string()))[1])
    return spark.sparkContext.broadcast((ids, texts, similarity, levels_of(sizes, limits_of(sizes, similarity))))


def _passes(docs: DataFrame, benchmark: DataFrame, similarity: float, one: Callable) -> Iterator[DataFrame]:
    """`one` of each block of items; all but the last are written, so that only one block is broadcast at a time."""
    waiting = None
    for ids, texts in blocks(benchmark):
        if waiting is not None:
            frame, shared = waiting
            yield stored(frame, "block")
            shared.unpersist()
        shared = _shared(docs.sparkSession, ids, texts, similarity)
        waiting = one(shared), shared
    if waiting is not None:
        yield waiting[0]


def matches(docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """The best place of each item in each document that holds it."""

    def one(shared) -> DataFrame:
        def look(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            items = Items(*shared.value)
            for batch in batches:
                for part in vec.slices(batch, "text"):
                    names = part.column("doc_id").to_pylist()
                    rows = [(names[t], items.ids[i], d, len(items.words[i]), at, n, 1 - d / len(items.words[i])) for t, i, d, at, n in items.find(part.column("text"))]
                    columns = list(zip(*rows, strict=True)) or [[]] * 7
                    types = [pa.int64(), pa.int64(), *[pa.int32()] * 4, pa.float64()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], names=[x.split()[0] for x in MATCHES.split(", ")])

        return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(look, MATCHES)

    out = docs.sparkSession.createDataFrame([], MATCHES)
    for k, part in enumerate(_passes(docs, benchmark, similarity, one)):
        out = out.unionByName(part) if k else part
    return out


def clean(docs: DataFrame, benchmark: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """The documents, with all columns, that hold no item; one pass over them per block of items, and no shuffle."""
    out = docs

    def one(shared) -> DataFrame:
        def keep(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            items = Items(*shared.value)
            for batch in batches:
                for part in vec.slices(batch, "text"):
                    good = np.ones(part.num_rows, dtype=bool)
                    good[[t for t, *_ in items.find(part.column("text"))]] = False
                    yield part.filter(pa.array(good))

        return out.mapInArrow(keep, docs.schema)

    for part in _passes(docs, benchmark, similarity, one):
        out = part
    return out


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return matches(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
