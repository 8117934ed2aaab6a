"""Removal of long repeated word spans by de Bruijn compaction.

Every window of `WINDOW` words holds a smallest-hash k-mer; the k-mers that are smallest in some window (about one word in
eight) are a text's *sampled* k-mers, and a text is the walk through them in order.  The graph's nodes are sampled k-mers
that repeat, its edges pairs that follow each other in a text, told apart by all words from the first to the end of the
second.  The stages, all Spark joins or grouped tasks over packed arrays:

1. repeated k-mers: each text emits its sampled k-mers, packed by bucket; a bucket keeps those seen in two different texts
   or twice in one, and whole-text copies are recognised.  A k-mer that occurs once cannot lie in a repeated window.
2. degrees: every occurrence of a node names its edge in and its edge out, or none where the neighbour does not repeat; a
   node is *plain* where all occurrences have the same edge in and the same edge out.
3. compaction: a join marks the plain nodes of each text, and a run of plain nodes with the edges at both ends is a
   nonbranching path.  Whoever meets one of its nodes walks the whole path, so all occurrences of a window whose smallest
   k-mer is on the path, and that lies within it, are occurrences of the path: paths are compared by their first node, and
   the earliest source coordinate (doc_id, start) keeps its words.
4. ends: windows that reach beyond a path, or touch a branching node, are compared one by one by two hashes of 64 bits from
   independent word hashes, packed by bucket of their k-mer.
5. A window whose own coordinate is not the earliest is repeated; runs of such windows go back to their document by a join
   and words under any of them are removed.

Hot spans: degrees are added up inside tasks before the shuffle; a slice of documents resolves what repeats inside itself
and sends one row per distinct k-mer, path or window, so a passage shared by a third of all rows reaches its bucket once per
slice, not once per document; in the join of stage 3 nodes of more than a thousandth of all occurrences are broadcast.  Copies of a
whole text are resolved by its digest.  Nothing is dropped or sampled: each window is decided by a path or by itself.

Nulls: a null text has no words, a null doc_id orders before all others.  Rows that share a doc_id are one document (same
coordinates) and get the same spans.  An empty table gives an empty result; other columns play no part.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from itertools import compress

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coreforest.llm import vec
from coreforest.llm.shared import stored

WINDOW = 20
EDGE = 6
HOT = 1000
#: Keys of a null doc_id, and of "known to repeat" in a row of a k-mer.
NONE, MANY = -(2**63), -(2**63) + 1
PACKED = "bucket int, kind int, a binary, b binary, c binary, d binary"
U = np.uint64

def _slice(part: pa.RecordBatch):
    """doc keys, and of the slice's texts: word hashes, word offsets, and other word hashes, independent of the first."""
    raw, off = vec.text_bytes(part.column("text"))
    starts, lengths, first = vec.spans(raw, off, ~vec.SPACE)
    doc = part.column("key").to_numpy(zero_copy_only=False).astype(np.int64)
    return doc, vec.span_hashes(raw, starts, lengths, 11), first, lambda: vec.span_hashes(raw, starts, lengths, 0x5DEECE66D)

def _edges(h: np.ndarray, first: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Window starts that lie in one text, their texts, the positions of their edges, and all k-mer hashes."""
    if len(h) < window:
        z = np.zeros(0, np.int64)
        return z, z, z, np.zeros(0, np.uint64)
    kmers = vec.windows(h, EDGE, 0x5851F42D4C957F2D)
    width = window - EDGE + 1
    best, at = kmers[: len(kmers) - width + 1].copy(), np.zeros(len(kmers) - width + 1, np.int64)
    for k in range(1, width):
        other = kmers[k : len(kmers) - width + 1 + k]
        less = other < best
        best[less] = other[less]
        at[less] = k
    start = np.flatnonzero(vec.fits(first, window, len(h)))
    text = np.searchsorted(first, start, side="right") - 1
    return start, text, start + at[start], kmers

def _pack(out: list, kind: int, bucket: np.ndarray, *columns: np.ndarray) -> None:
    if not len(bucket):
        return
    order = np.argsort(bucket, kind="stable")
    bucket = bucket[order]
    cuts = np.flatnonzero(np.diff(bucket, prepend=-1))
    columns = [c[order] for c in columns]
    for a, b in zip(cuts, [*cuts[1:], len(bucket)], strict=True):
        out.append((int(bucket[a]), kind, *[c[a:b].tobytes() for c in columns], *[b""] * (4 - len(columns))))

def _batch(rows: list) -> pa.RecordBatch:
    names, types = ["bucket", "kind", "a", "b", "c", "d"], [pa.int32(), pa.int32(), *[pa.binary()] * 4]
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(types)], names=names)

def _group_first(*keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """An order by the keys, and where in it the first two keys begin anew."""
    order = np.lexsort(keys[::-1])
    new = np.ones(len(order), dtype=bool)
    if len(order):
        a, b = keys[0][order], keys[1][order]
        new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    return order, new

EDGE_ROWS, TEXT_ROWS, HIT_ROWS, COPY_ROWS = range(4)

def _emit_edges(buckets: int, window: int):
    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in vec.slices(batch, "text"):
                doc, h, first, _ = _slice(part)
                start, text, edge_at, kmers = _edges(h, first, window)
                if not len(start):
                    continue
                raw, off = vec.text_bytes(part.column("text"))
                view = memoryview(np.ascontiguousarray(raw))
                digests = b"".join(hashlib.blake2b(view[a:b], digest_size=16).digest() for a, b in zip(off[:-1].tolist(), off[1:].tolist(), strict=True))
                t1, t2 = np.frombuffer(digests, np.uint64).reshape(-1, 2).T
                out: list = []
                long = np.unique(text)  # only texts with a window matter
                order, new = _group_first(t1[long], t2[long], doc[long])
                group = np.cumsum(new) - 1
                lead = long[order][new][group]  # for each text in order, the first document of its digest
                copy = np.zeros(len(doc), dtype=bool)
                copy[long[order]] = doc[long[order]] > doc[lead]
                kept = long[order][new]
                _pack(out, TEXT_ROWS, (t1[kept] % U(buckets)).astype(np.int32), t1[kept], t2[kept], doc[kept])
                lost = np.flatnonzero(copy)
                _pack(out, COPY_ROWS, (t1[lost] % U(buckets)).astype(np.int32), doc[lost])
                # one row for each (text, edge position); copies, and repeats of a row, are left out
                only = np.zeros(len(doc), dtype=bool)
                only[kept] = True
                use = only[text]
                at, where = np.unique(edge_at[use], return_index=True)
                edge, owner = kmers[at], text[use][where]
                order = np.lexsort((owner, edge))
                edge, owner = edge[order], owner[order]
                new = np.ones(len(edge), dtype=bool)
                new[1:] = edge[1:] != edge[:-1]
                group = np.cumsum(new) - 1
                many = np.bincount(group)[group] > 1  # twice in this slice: known to repeat
                _pack(out, EDGE_ROWS, (edge[new] % U(buckets)).astype(np.int32), edge[new], np.where(many, MANY, doc[owner])[new], t1[owner][new])
                _pack(out, HIT_ROWS, (edge[many] % U(buckets)).astype(np.int32), edge[many], doc[owner][many])
                yield _batch(out)

    return emit

def _columns(table: pa.Table, kind: int, types: list) -> list[np.ndarray]:
    rows = table.filter(pc.equal(table.column("kind"), kind))
    return [np.frombuffer(b"".join(rows.column(name).to_pylist()), dtype=t) for name, t in zip("abcd", types, strict=False)]

HITS = "key long, copy boolean, edge long"

def _repeated_edges(table: pa.Table) -> pa.Table:
    edge, doc, text = _columns(table, EDGE_ROWS, [np.uint64, np.int64, np.uint64])
    order = np.lexsort((text, edge))
    edge, doc, text = edge[order], doc[order], text[order]
    new = np.ones(len(edge), dtype=bool)
    new[1:] = edge[1:] != edge[:-1]
    group = np.cumsum(new) - 1
    n = int(group[-1]) + 1 if len(group) else 0
    known = np.zeros(n, dtype=bool)
    np.logical_or.at(known, group, doc == MANY)
    differs = np.zeros(len(edge), dtype=bool)
    differs[1:] = ~new[1:] & (text[1:] != text[:-1])
    np.logical_or.at(known, group, differs)
    hit = known[group] & (doc != MANY) if n else np.zeros(0, dtype=bool)
    more_edge, more_doc = _columns(table, HIT_ROWS, [np.uint64, np.int64])
    t1, t2, owner = _columns(table, TEXT_ROWS, [np.uint64, np.uint64, np.int64])
    order, new = _group_first(t1, t2, owner)
    lead = owner[order][new][np.cumsum(new) - 1] if len(order) else owner
    copies = owner[order][owner[order] > lead]
    (local,) = _columns(table, COPY_ROWS, [np.int64])
    copies = np.concatenate([copies, local])
    keys = np.concatenate([doc[hit], more_doc, copies])
    edges = np.concatenate([edge[hit], more_edge, np.zeros(len(copies), np.uint64)]).view(np.int64)
    flag = np.zeros(len(keys), dtype=bool)
    flag[len(keys) - len(copies) :] = True
    return pa.table({"key": keys, "copy": flag, "edge": edges})

NODES = "key long, th long, pos int, node long, into long, out long"


def _between(g: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """Hashes of the words from each start to its end; never 0."""
    out = (end - start).astype(np.uint64) * U(0x9E3779B97F4A7C15)
    for k in range(int((end - start).max()) if len(start) else 0):
        live = start + k < end
        out = np.where(live, vec.mix(out ^ g[np.minimum(start + k, len(g) - 1)]) + U(k), out)
    return out | U(1)


def _sampled(edge_at: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The positions of sampled k-mers, in order, and their texts."""
    at = np.unique(edge_at)
    return at, np.searchsorted(first, at, side="right") - 1


def _emit_nodes(window: int):
    """The occurrences of repeated k-mers, with the edges in and out (0 for none)."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in vec.slices(batch, "text"):
                doc, h, first, other = _slice(part)
                start, _, edge_at, kmers = _edges(h, first, window)
                if not len(start):
                    continue
                at, text = _sampled(edge_at, first)
                lists = part.column("edges")
                known = lists.flatten().to_numpy().view(np.uint64)
                owner = np.repeat(np.arange(len(lists)), np.diff(lists.offsets.to_numpy())).astype(np.uint64)
                here = np.isin(vec.mix(kmers[at] + text.astype(np.uint64) * U(0x9E3779B97F4A7C15)), vec.mix(known + owner * U(0x9E3779B97F4A7C15)))
                joined = np.flatnonzero(here[1:] & here[:-1] & (text[1:] == text[:-1]))  # edges from a place to the next
                label = _between(other(), at[joined], at[joined + 1] + EDGE)
                into, out = np.zeros(len(at), np.uint64), np.zeros(len(at), np.uint64)
                into[joined + 1], out[joined] = label, label
                at, text, into, out = at[here], text[here], into[here], out[here]
                th = part.column("th").to_numpy()
                yield pa.RecordBatch.from_arrays([pa.array(doc[text]), pa.array(th[text]), pa.array((at - first[text]).astype(np.int32)), pa.array(kmers[at].view(np.int64)), pa.array(into.view(np.int64)), pa.array(out.view(np.int64))], names=["key", "th", "pos", "node", "into", "out"])

    return emit


QUERY_ROWS, SPAN_ROWS, WHOLE_ROWS, PATH_ROWS, RUN_ROWS = range(5)
#: A run of so many windows covers any text.
ALL = 2**30


def _paths(at: np.ndarray, text: np.ndarray, plain: np.ndarray, start: np.ndarray, edge_at: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Nonbranching paths: the place of the first plain node, the first window inside, how many; and which windows are inside one.

    at, text and plain are the sampled k-mers' positions, texts and flags; a plain one has a repeated neighbour on both sides.
    """
    begin = plain.copy()
    begin[1:] &= ~plain[:-1] | (text[1:] != text[:-1])
    heads = np.flatnonzero(begin)
    run = np.cumsum(begin) - 1
    last = np.zeros(len(heads), np.int64)
    np.maximum.at(last, run[plain], np.flatnonzero(plain))
    where = np.searchsorted(at, edge_at)
    mine = np.where(plain[where], run[where], -1)
    low, high = at[heads - 1], at[np.minimum(last + 1, len(at) - 1)] + EDGE
    inside = (mine >= 0) & (start >= low[mine]) & (start + window <= high[mine]) if len(heads) else np.zeros(len(start), dtype=bool)
    n = np.bincount(mine[inside], minlength=len(heads))
    first = np.full(len(heads), np.iinfo(np.int64).max)
    np.minimum.at(first, mine[inside], start[inside])
    some = n > 0
    return heads[some], first[some], n[some], inside


def _emit_windows(buckets: int, window: int):
    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            copy = batch.column("copy").fill_null(False)
            out: list = []
            keys = batch.column("key").filter(copy).to_numpy().astype(np.int64)
            _pack(out, WHOLE_ROWS, (keys % buckets).astype(np.int32), keys)
            yield _batch(out)
            batch = batch.filter(pc.and_(batch.column("marks").is_valid(), pc.invert(copy)))
            for part in vec.slices(batch, "text"):
                doc, h, first, other = _slice(part)
                start, text, edge_at, kmers = _edges(h, first, window)
                if not len(start):
                    continue
                lists = part.column("marks")
                marks = lists.flatten()
                owner = np.repeat(np.arange(len(lists)), np.diff(lists.offsets.to_numpy()))
                ours = marks.field("th").to_numpy() == part.column("th").to_numpy()[owner]
                place = first[owner[ours]] + marks.field("pos").to_numpy()[ours]
                state = np.zeros(len(h), np.int8)
                state[place] = 1 + marks.field("plain").to_numpy(zero_copy_only=False)[ours]
                at, where = _sampled(edge_at, first)
                heads, begin, count, inside = _paths(at, where, state[at] == 2, start, edge_at, window)
                out = []
                if len(heads):
                    head, owner, begin = kmers[at[heads]], doc[where[heads]], begin - first[where[heads]]
                    order = np.lexsort((begin, owner, head))
                    new = np.ones(len(order), dtype=bool)
                    new[1:] = head[order][1:] != head[order][:-1]
                    ask, here = order[new], order[~new]
                    _pack(out, PATH_ROWS, (head[ask] % U(buckets)).astype(np.int32), head[ask], owner[ask], begin[ask].astype(np.int32), count[ask].astype(np.int32))
                    _pack(out, RUN_ROWS, (head[here] % U(buckets)).astype(np.int32), owner[here], begin[here].astype(np.int32), count[here].astype(np.int32))
                use = (state[edge_at] > 0) & ~inside
                if use.any():
                    h1, h2 = (vec.windows(x, window, base)[start[use]] for x, base in ((h, 0x2545F4914F6CDD1D), (other(), 0x27BB2EE687B0B0FD)))
                    edge, owner, begin = kmers[edge_at][use], doc[text[use]], (start - first[text])[use]
                    order = np.lexsort((begin, owner, h2, h1))
                    new = np.ones(len(order), dtype=bool)
                    a, b = h1[order], h2[order]
                    new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
                    lead_doc, lead_at = (x[order][new][np.cumsum(new) - 1] for x in (owner, begin))
                    here = order[~new & ((owner[order] != lead_doc) | (begin[order] != lead_at))]
                    _pack(out, SPAN_ROWS, (edge[here] % U(buckets)).astype(np.int32), owner[here], begin[here].astype(np.int32))
                    ask = np.sort(order[new])
                    _pack(out, QUERY_ROWS, (edge[ask] % U(buckets)).astype(np.int32), h1[ask], h2[ask], owner[ask], begin[ask].astype(np.int32))
                yield _batch(out)

    return emit


SPANS = "key long, start int, n int"


def _later_windows(table: pa.Table) -> pa.Table:
    h1, h2, doc, at = _columns(table, QUERY_ROWS, [np.uint64, np.uint64, np.int64, np.int32])
    order = np.lexsort((at, doc, h2, h1))
    new = np.ones(len(order), dtype=bool)
    a, b = h1[order], h2[order]
    new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    group = np.cumsum(new) - 1
    later = np.zeros(0, np.int64)
    if len(order):
        first_doc, first_at = doc[order][new][group], at[order][new][group]
        later = order[(doc[order] != first_doc) | (at[order] != first_at)]
    more_doc, more_at = _columns(table, SPAN_ROWS, [np.int64, np.int32])
    doc, at = np.concatenate([doc[later], more_doc]), np.concatenate([at[later], more_at])
    order = np.lexsort((at, doc))
    doc, at = doc[order], at[order]
    new = np.ones(len(doc), dtype=bool)
    new[1:] = (doc[1:] != doc[:-1]) | (at[1:] > at[:-1] + 1)
    begin = np.flatnonzero(new)  # of runs of consecutive starts
    n = at[np.append(begin[1:], len(doc)) - 1] - at[begin] + 1 if len(doc) else at
    # of a path's occurrences, all but the earliest
    head, owner, start, count = _columns(table, PATH_ROWS, [np.uint64, np.int64, np.int32, np.int32])
    order = np.lexsort((start, owner, head))
    head, owner, start, count = head[order], owner[order], start[order], count[order]
    again = np.zeros(len(head), dtype=bool)
    again[1:] = head[1:] == head[:-1]
    group = np.cumsum(~again) - 1
    if len(head):  # rows that share a doc_id may hold the very same place
        again &= (owner != owner[~again][group]) | (start != start[~again][group])
    run_doc, run_start, run_n = _columns(table, RUN_ROWS, [np.int64, np.int32, np.int32])
    (whole,) = _columns(table, WHOLE_ROWS, [np.int64])
    keys = np.concatenate([doc[begin], owner[again], run_doc, whole])
    starts = np.concatenate([at[begin], start[again], run_start, np.zeros(len(whole), np.int64)])
    return pa.table({"key": keys, "start": starts.astype(np.int32), "n": np.concatenate([n, count[again], run_n, np.full(len(whole), ALL)]).astype(np.int32)})


def cut(text: str | None, runs: list[tuple[int, int]], window: int = WINDOW) -> tuple[list[bytes], int]:
    """The kept words of a text and the number of words; a run is a window start and a count of consecutive starts."""
    words = (text or "").encode("utf-8").split()  # on the six ASCII white-space bytes
    if not runs:
        return words, len(words)
    cover = np.zeros(len(words) + 1, np.int32)
    for start, n in runs:
        if start < len(words):
            cover[start] += 1
            cover[min(start + n - 1 + window, len(words))] -= 1
    return list(compress(words, (np.cumsum(cover[:-1]) == 0).tolist())), len(words)

def with_spans(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id and text of every row of `docs`, plus runs: an array of (start, n) of its repeated windows, or null.

    All joins deal `rows` by the same key and columns, so its shuffle is written once and read again.
    """
    rows = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(NONE)).alias("key"), F.xxhash64("text").alias("th"), "text")
    buckets = max(64, 4 * rows.rdd.getNumPartitions())
    edges = rows.mapInArrow(_emit_edges(buckets, window), PACKED)
    hits = edges.groupBy("bucket").applyInArrow(_repeated_edges, HITS)
    mine = stored(hits.groupBy("key").agg(F.max("copy").alias("copy"), F.collect_list(F.when(~F.col("copy"), F.col("edge"))).alias("edges")), "kmers")
    walks = mine.where(~F.col("copy") & (F.size("edges") > 0)).select("key", "edges")
    found = rows.join(walks, "key").mapInArrow(_emit_nodes(window), NODES)
    same = lambda c: (F.min(c) == F.max(c)) & (F.min(c) != 0)
    nodes = found.groupBy("node").agg((same("into") & same("out")).alias("plain"), F.count(F.lit(1)).alias("size"))
    # a node of more than a HOT-th of all occurrences (counted once a document) is broadcast, and its occurrences are dealt by place
    hot = F.col("size") * HOT > (walks.agg(F.sum(F.size("edges"))).first()[0] or 0)
    places = found.select("key", "th", "pos", "node").join(F.broadcast(nodes.where(hot).select("node", F.col("plain").alias("known"))), "node", "left")
    places = places.withColumn("asked", F.when(F.col("known").isNull(), F.col("node")).otherwise(F.xxhash64("key", "pos")))
    rare = nodes.where(~hot).select(F.col("node").alias("asked"), "plain")
    marked = places.join(rare, "asked", "left").withColumn("plain", F.coalesce("known", "plain"))
    marks = marked.groupBy("key").agg(F.collect_list(F.struct("th", "pos", "plain")).alias("marks"))
    queries = rows.join(mine.select("key", "copy"), "key", "left").join(marks, "key", "left").mapInArrow(_emit_windows(buckets, window), PACKED)
    spans = queries.groupBy("bucket").applyInArrow(_later_windows, SPANS)
    runs = spans.groupBy("key").agg(F.collect_list(F.struct("start", "n")).alias("runs"))
    return rows.join(runs, "key", "left").select(F.when(F.col("key") != NONE, F.col("key")).alias("doc_id"), "text", "runs")


DIGESTS = "doc_id long, n_words long, n_removed long, kept_sha256 string"

def digests(spanned: DataFrame, window: int = WINDOW) -> DataFrame:
    def digest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n_words, n_removed, sums = [], [], []
            for text, runs in zip(batch.column("text"), batch.column("runs").to_pylist(), strict=True):
                kept, n = cut(text.as_py(), [(r["start"], r["n"]) for r in runs or ()], window)
                n_words.append(n)
                n_removed.append(n - len(kept))
                sums.append(hashlib.sha256(b" ".join(kept)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(sums, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])

    return spanned.mapInArrow(digest, DIGESTS)

def deduplicated(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id and text with repeated spans removed, words joined by one space; a null text stays null."""

    def rewrite(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = []
            for text, runs in zip(batch.column("text"), batch.column("runs").to_pylist(), strict=True):
                kept, _ = cut(text.as_py(), [(r["start"], r["n"]) for r in runs or ()], window)
                texts.append(None if text.as_py() is None else b" ".join(kept).decode("utf-8"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(texts, pa.string())], names=["doc_id", "text"])

    spanned = with_spans(docs, window)
    return spanned.mapInArrow(rewrite, docs.select("doc_id", "text").schema)

def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(with_spans(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")))

ORACLE = f"""
WITH w AS (SELECT doc_id, list_filter(string_split_regex(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS ws FROM documents),
g AS (SELECT doc_id, s::INT AS s, array_to_string(ws[s::INT:s::INT + {WINDOW - 1}], ' ') AS win FROM w, unnest(range(1, len(ws) - {WINDOW - 2})) AS q(s)),
r AS (SELECT doc_id, s, row_number() OVER (PARTITION BY win ORDER BY doc_id, s) AS k FROM g),

x AS (SELECT DISTINCT doc_id, unnest(range(s, s + {WINDOW})) AS i FROM r WHERE k > 1),
xs AS (SELECT doc_id, list(i) AS gone FROM x GROUP BY doc_id),
k AS (SELECT w.doc_id, len(ws)::BIGINT AS n_words, coalesce(len(gone), 0)::BIGINT AS n_removed, ws, gone FROM w LEFT JOIN xs ON w.doc_id = xs.doc_id),
p AS (SELECT k.doc_id, i, ws[i::INT] AS word FROM k, unnest(range(1, n_words + 1)) AS q(i)),
t AS (SELECT p.doc_id, string_agg(word, ' ' ORDER BY p.i) AS txt FROM p LEFT JOIN x ON p.doc_id = x.doc_id AND p.i = x.i WHERE x.i IS NULL GROUP BY p.doc_id)
SELECT k.doc_id, n_words, n_removed, sha256(coalesce(txt, '')) AS kept_sha256 FROM k LEFT JOIN t ON k.doc_id = t.doc_id"""
