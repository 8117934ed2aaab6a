"""Near-duplicate documents by SetSketch registers, banding, likelihood and exact verification.

1. Sketch.  A document's set is its distinct word shingles (A-Z lowered).  Each shingle drives a Poisson process whose
   points fall on random registers; a register keeps its earliest point x, stored as the truncated logarithm
   floor(1 - log_B(x)) with x scaled by RATE.  Registers of unions are maxima of registers, so sketches merge, and equal
   registers are as likely as the sets are similar.
2. Classes.  Documents with equal sets (128-bit digest and size) become one class with a number of its own and one row, the
   one with the smallest doc_id, that stands for its text.
3. Bands.  BANDS bands of ROWS registers each; a band value shared by several classes is a bucket.  Each class is paired
   with the bucket's first class only (a star, never all pairs).
4. Joint estimate.  Pairs whose likelihood in J, given both set sizes, peaks below `floor` are set aside; the rest are
   confirmed on their full sets: 100 * intersection >= 80 * union.
5. Components of confirmed links.  Classes that share a leader but still lie in different components are compared too,
   block by block inside tasks, on their full sets (intersections by incidence products).  A block pair returns what its
   links join, fewer rows than it has classes, so no link that banding saw is lost and no list of all pairs is ever made.

At similarity 0.8 a pair shares no band with a chance of (1 - 0.8^4)^32 < 5e-8.

Nulls and empties: a document without words has an empty set, is linked with nothing and is kept.  Rows are told apart by
doc_id and text, so rows with a null doc_id, or with one doc_id and different texts, are documents of their own; a null doc_id
is never the smallest of a component but where it has no other, and then component_id is null and the rows are kept.
Only doc_id and text are read, so further columns cannot clash.  An empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coreforest.llm import vec
from coreforest.llm.shared import hot_join, stored
from coreforest.operators import components

REGISTERS, BANDS, ROWS = 128, 32, 4
#: Base of the register scale and rate of the processes (fixed values).
B, RATE = 1.001, 20.0
FLOOR = 0.6
BLOCK = 1024
#: Parts into which the rows of a leader are dealt.
SALTS = 64
U = np.uint64


def shingles(column: pa.Array, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each text, their texts (in order), and the texts' set sizes."""
    raw, off = vec.text_bytes(column)
    raw = vec.LOWER[raw]
    starts, lengths, first = vec.spans(raw, off, ~vec.SPACE)
    h = vec.span_hashes(raw, starts, lengths, 23)
    n_words = np.diff(first)
    ok = vec.fits(first, width, len(h))
    values, owner = vec.windows(h, width, 0x6A09E667F3BCC909)[ok], vec.owner(first, len(h))[: len(ok)][ok]
    short = np.flatnonzero((n_words > 0) & (n_words < width))
    if len(short):  # the whole sequence is the one shingle
        whole = np.array([vec.mix(vec.windows(h[first[i] : first[i + 1]], n_words[i], 0xBB67AE8584CAA73B) + U(n_words[i]))[0] for i in short], dtype=np.uint64)
        values, owner = np.concatenate([values, whole]), np.concatenate([owner, short])
    order = np.lexsort((values, owner))
    values, owner = values[order], owner[order]
    new = np.ones(len(order), dtype=bool)
    new[1:] = (values[1:] != values[:-1]) | (owner[1:] != owner[:-1])
    values, owner = values[new], owner[new]
    return values, owner, np.bincount(owner, minlength=len(column))


def sketches(values: np.ndarray, owner: np.ndarray, n: int, registers: int = REGISTERS) -> np.ndarray:
    """Register values (uint16) of n sets; an empty set has zeros."""
    least = np.full(n * registers, np.inf)
    x, live, who, k = np.zeros(len(values)), values, owner, 0
    while len(live):
        k += 1
        r = vec.mix(live + U((k * 0x9E3779B97F4A7C15) & (2**64 - 1)))
        x = x - np.log1p(-(r >> U(11)).astype(np.float64) * 2.0**-53) / registers
        np.minimum.at(least, who * registers + (r & U(registers - 1)).astype(np.int64), x)
        docs = who[np.flatnonzero(np.diff(who, prepend=-1))]
        worst = np.zeros(n)
        worst[docs] = least.reshape(n, registers)[docs].max(axis=1)
        go = x < worst[who]
        x, live, who = x[go], live[go], who[go]
    with np.errstate(divide="ignore"):
        k = np.floor(1.0 - np.log(least / RATE) / np.log(B))
    return np.clip(np.where(np.isfinite(least), k, 0), 0, 65535).astype(np.uint16).reshape(n, registers)


def estimate(a: np.ndarray, b: np.ndarray, na: np.ndarray, nb: np.ndarray) -> np.ndarray:
    """The most likely similarity of each pair of sketches, from counts of larger, smaller and equal registers."""
    more, less = (a > b).sum(axis=1)[:, None], (a < b).sum(axis=1)[:, None]
    same = a.shape[1] - more - less
    u, v = (na / (na + nb))[:, None], (nb / (na + nb))[:, None]
    grid = np.linspace(0.0, 1.0, 101)[None, :]
    j = np.minimum(grid, np.minimum(u / v, v / u))
    p = lambda t: np.clip(-np.log1p(-np.clip(t, 0, 1) * (B - 1) / B) / np.log(B), 1e-12, 1.0)
    up, down = p(u - v * j), p(v - u * j)
    even = np.clip(1 - up - down, 1e-12, 1.0)
    return j[np.arange(len(a)), (more * np.log(up) + less * np.log(down) + same * np.log(even)).argmax(axis=1)]


SKETCHED = "doc_id long, th long, n long, d1 long, d2 long, sketch binary"


def identified(docs: DataFrame) -> DataFrame:
    """docs with th, a hash of the text; rows with equal doc_id (null or not) and th are one document."""
    return docs.withColumn("th", F.xxhash64("text"))


def sketched(rows: DataFrame, width: int) -> DataFrame:
    """doc_id, th, set size, digest and sketch of every row of (doc_id, th, text)."""

    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in vec.slices(batch, "text"):
                values, owner, sizes = shingles(part.column("text"), width)
                m = part.num_rows
                regs = sketches(values, owner, m)
                cuts = np.concatenate([[0], np.cumsum(sizes)])
                sums = [np.concatenate([np.zeros(1, np.uint64), np.cumsum(vec.mix(values ^ U(s)), dtype=np.uint64)]) for s in (0x1234567, 0x89ABCDEF)]
                d1, d2 = ((s[cuts[1:]] - s[cuts[:-1]]).view(np.int64) for s in sums)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("th"), pa.array(sizes.astype(np.int64)), pa.array(d1), pa.array(d2), pa.array([r.tobytes() for r in regs], pa.binary())], names=["doc_id", "th", "n", "d1", "d2", "sketch"])

    return rows.mapInArrow(sketch, SKETCHED)


def _banded(classes: DataFrame, bands: int, rows: int) -> DataFrame:
    """(band, rep): one row per class and band."""

    def band(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                regs = np.frombuffer(b"".join(batch.column("sketch").to_pylist()), np.uint16).reshape(batch.num_rows, -1)
                words = np.zeros((batch.num_rows, bands), np.uint64)
                for k in range(rows):
                    words = vec.mix(words + regs[:, k : bands * rows : rows].astype(np.uint64) + U(k + 1))
                words = vec.mix(words + np.arange(bands, dtype=np.uint64)[None, :] * U(0x9E3779B97F4A7C15))
                rep = np.repeat(batch.column("rep").to_numpy(), bands)
                yield pa.RecordBatch.from_arrays([pa.array(words.reshape(-1).view(np.int64)), pa.array(rep)], names=["band", "rep"])

    return classes.select("rep", "sketch").mapInArrow(band, "band long, rep long")


def _likely(pairs: DataFrame, classes: DataFrame, floor: float) -> DataFrame:
    """Pairs (a, b) whose joint estimate reaches the floor."""
    side = lambda x: classes.select(F.col("rep").alias(x), F.col("n").alias(f"n{x}"), F.col("sketch").alias(f"s{x}"))

    def judge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                sa, sb = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint16).reshape(batch.num_rows, -1) for c in ("sa", "sb"))
                na, nb = (batch.column(c).to_numpy().astype(float) for c in ("na", "nb"))
                good = pa.array(estimate(sa, sb, na, nb) >= floor)
                yield pa.RecordBatch.from_arrays([batch.column(c).filter(good) for c in "ab"], names=["a", "b"])

    joined = pairs.join(side("a"), "a").join(side("b"), "b")
    return joined.select("a", "b", "na", "nb", "sa", "sb").mapInArrow(judge, "a long, b long")


def _confirmed(pairs: DataFrame, texts: DataFrame, width: int, percent: int) -> DataFrame:
    """Pairs (a, b) whose full sets meet the threshold."""

    def confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in vec.slices(batch, "ta", 1 << 20):
                va, oa, na = shingles(part.column("ta"), width)
                vb, ob, nb = shingles(part.column("tb"), width)
                both = np.concatenate([vec.mix(va) ^ vec.mix(oa.astype(np.uint64) + U(1)), vec.mix(vb) ^ vec.mix(ob.astype(np.uint64) + U(1))])
                owner = np.concatenate([oa, ob])
                order = np.argsort(both, kind="stable")
                twice = np.flatnonzero(both[order][1:] == both[order][:-1])
                shared = np.bincount(owner[order][twice], minlength=part.num_rows)
                good = pa.array(100 * shared >= percent * (na + nb - shared))
                yield pa.RecordBatch.from_arrays([part.column(c).filter(good) for c in "ab"], names=["a", "b"])

    side = lambda x: texts.select(F.col("rep").alias(x), F.col("text").alias(f"t{x}"))
    return pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "ta", "tb").mapInArrow(confirm, "a long, b long").distinct()


def _sets(texts: DataFrame, reps: DataFrame, width: int) -> DataFrame:
    """(rep, set): the set of each class in `reps` as sorted shingle hashes, one after the other."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in vec.slices(batch, "text"):
                values, owner, sizes = shingles(part.column("text"), width)
                ends = np.cumsum(sizes)
                yield pa.RecordBatch.from_arrays([part.column("rep"), pa.array([values[e - n : e].tobytes() for e, n in zip(ends, sizes, strict=True)], pa.binary())], names=["rep", "set"])

    return texts.join(reps, "rep").select("rep", "text").mapInArrow(pack, "rep long, set binary")


def _links(table: pa.Table, percent: int) -> np.ndarray:
    """Which rows of one block pair (down) link with which of a larger component (across), by the full sets."""
    comp, own = (table.column(c).to_numpy() for c in ("comp", "own"))
    i, j = table.column("i")[0].as_py(), table.column("j")[0].as_py()
    parts = [np.frombuffer(x, np.uint64) for x in table.column("set").to_pylist()]
    n = np.array([len(x) for x in parts], dtype=np.float64)
    _, column, count = np.unique(np.concatenate(parts), return_inverse=True, return_counts=True)
    row = np.repeat(np.arange(len(parts)), n.astype(np.int64))
    use = count[column] > 1
    place = np.cumsum(count > 1) - 1
    row, column = row[use], place[column[use]]
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    shared = np.zeros((len(parts), len(parts)))
    width = 8192
    for at in range(0, int(column[-1]) + 1 if len(column) else 0, width):
        lo, hi = np.searchsorted(column, [at, at + width])
        bits = np.zeros((len(parts), width), np.float32)
        bits[row[lo:hi], column[lo:hi] - at] = 1
        shared += bits @ bits.T
    good = 100 * shared >= percent * (n[:, None] + n[None, :] - shared)
    good &= comp[:, None] < comp[None, :]
    if i != j:
        good &= own[:, None] != own[None, :]
    return good


def _spanning(comp: np.ndarray, good: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (smallest, other) of the components that links join: one for each joined component but the smallest."""
    names, at = np.unique(comp, return_inverse=True)
    x, y = np.nonzero(good)
    near = np.zeros((len(names), len(names)), dtype=bool)
    near[at[x], at[y]] = True
    near |= near.T
    top, seen = np.arange(len(names)), np.zeros(len(names), dtype=bool)
    for k in np.flatnonzero(near.any(axis=1)):
        edge = np.array([] if seen[k] else [k], dtype=np.int64)
        seen[k] = True
        while len(edge):
            edge = np.flatnonzero(near[edge].any(axis=0) & ~seen)
            seen[edge], top[edge] = True, k
    moved = np.flatnonzero(top != np.arange(len(names)))
    return names[top[moved]], names[moved]


def _crossing(stars: DataFrame, comps: DataFrame, texts: DataFrame, width: int, percent: int) -> DataFrame:
    """Pairs (a, b) of components that links between classes with a common leader join; of a block pair, a spanning forest.

    Classes of one bucket share its leader.  For a leader whose classes lie in several components, those outside the
    commonest one are dealt into blocks and meet each other and the blocks of the rest; inside a component nothing is compared.
    """
    placed = stars.select(F.col("a").alias("lead"), F.col("b").alias("rep")).join(comps, F.col("rep") == F.col("v")).select("lead", "rep", "comp")
    tally = placed.groupBy("lead", "comp").agg(F.count(F.lit(1)).alias("size")).groupBy("lead")
    mixed = tally.agg(F.max_by("comp", F.struct("size", "comp")).alias("common"), F.max("size").alias("most"), F.sum("size").alias("all")).where("most < all")
    mixed = mixed.select("lead", "common", F.ceil((F.col("all") - F.col("most")) / BLOCK).alias("few"), F.ceil(F.col("most") / BLOCK).alias("many"))
    # a leader's rows are dealt into parts, so a hot one is not one task's
    mixed = mixed.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    placed = placed.withColumn("salt", F.pmod(F.xxhash64("rep"), F.lit(SALTS)).cast("int"))
    placed = stored(placed.join(mixed, ["lead", "salt"]).drop("salt"), "mixed")
    sets = stored(_sets(texts, placed.select("rep").distinct(), width), "sets")
    rare = F.col("comp") != F.col("common")
    own = F.when(rare, F.pmod(F.xxhash64("rep"), F.col("few"))).otherwise(F.col("few") + F.pmod(F.xxhash64("rep"), F.col("many")))
    last = F.when(rare, F.col("few") + F.col("many") - 1).otherwise(F.col("few") - 1)
    dealt = placed.withColumn("own", own).select("lead", "rep", "comp", "own", F.explode(F.sequence(F.lit(0).cast("long"), last)).alias("other"))
    dealt = dealt.select("lead", "rep", "comp", "own", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j")).join(sets, "rep")

    def compare(table: pa.Table) -> pa.Table:
        a, b = _spanning(table.column("comp").to_numpy(), _links(table, percent))
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return dealt.groupBy("lead", "i", "j").applyInArrow(compare, "a long, b long").distinct()


def linked(docs: DataFrame, width: int = 2, percent: int = 80, bands: int = BANDS, rows_per_band: int = ROWS, floor: float = FLOOR) -> DataFrame:
    """doc_id, th, n (set size), component_id and first_th for every row of `docs` (doc_id, text).

    component_id and first_th name the first document of the component, by doc_id (null last) and th; an empty set's is its own.
    """
    rows = identified(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"))
    base = stored(sketched(rows, width), "sketches")
    digest = ["n", "d1", "d2"]
    first = F.min(F.struct(F.col("doc_id").isNull().alias("nameless"), "doc_id", "th")).alias("first")
    classes = base.where("n > 0").groupBy(*digest).agg(first, F.first("sketch").alias("sketch"), F.count(F.lit(1)).alias("copies"))
    classes = stored(classes.withColumn("rep", F.monotonically_increasing_id()), "classes")
    banded = _banded(classes, bands, rows_per_band)
    leads = banded.groupBy("band").agg(F.min("rep").alias("lead"), F.max("rep").alias("last")).where("lead < last").drop("last")
    buckets = banded.join(leads, "band")
    stars = stored(buckets.where("lead < rep").select(F.col("lead").alias("a"), F.col("rep").alias("b")).distinct(), "stars")
    members = stars.select(F.explode(F.array("a", "b")).alias("v")).distinct()
    # the one text of each class that shares a bucket
    asked = classes.join(members, F.col("rep") == F.col("v")).select("rep", F.col("first.doc_id").alias("named"), F.col("first.th").alias("hash"))
    texts = stored(rows.join(asked, F.col("doc_id").eqNullSafe(F.col("named")) & (F.col("th") == F.col("hash"))).dropDuplicates(["rep"]).select("rep", "text"), "texts")
    links = stored(_confirmed(stored(_likely(stars, classes, floor), "likely"), texts, width, percent), "links")
    comps = stored(components.label(links, members, u="a", v="b"), "comps")
    merged = components.label(stored(_crossing(stars, comps, texts, width, percent), "links"), u="a", v="b")
    final = comps.join(merged.select(F.col("v").alias("comp"), F.col("comp").alias("top")), "comp", "left").select(F.col("v").alias("rep"), F.coalesce("top", "comp").alias("comp"))
    placed = stored(classes.join(final, "rep", "left").select(*digest, "first", "copies", F.coalesce("comp", "rep").alias("comp")), "placed")
    tops = stored(placed.groupBy("comp").agg(F.min("first").alias("top"), F.count(F.lit(1)).alias("size")), "tops")
    named = hot_join(placed, tops, ["comp"], "size", placed.count()).select(*digest, "copies", F.col("top.doc_id").alias("component_id"), F.col("top.th").alias("first_th"))
    out = hot_join(base.select("doc_id", "th", *digest), stored(named, "named"), digest, "copies", base.count(), "left")
    empty = F.col("n") == 0
    return out.select("doc_id", "th", "n", F.when(empty, F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"), F.when(empty, F.col("th")).otherwise(F.col("first_th")).alias("first_th"))


def deduplicated(docs: DataFrame, width: int = 2, percent: int = 80) -> DataFrame:
    """The rows of `docs`, with all columns, that stand first in their component; of rows with equal doc_id and text, one."""
    found = linked(docs, width, percent)
    first = found.where(F.col("doc_id").eqNullSafe(F.col("component_id")) & (F.col("th") == F.col("first_th")))
    first = first.select(F.col("doc_id").alias("__id"), F.col("th").alias("__th")).distinct()
    keyed = docs.withColumn("__hash", F.xxhash64("text"))
    return keyed.join(first, F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__hash") == F.col("__th")), "left_semi").dropDuplicates(["doc_id", "__hash"]).select(*docs.columns)


def grouped(docs: DataFrame, width: int = 2, percent: int = 80) -> DataFrame:
    return linked(docs, width, percent).select("doc_id", F.col("n").alias("n_shingles"), "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return grouped(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


ORACLE = r"""
WITH RECURSIVE w AS (SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) = 1 THEN [ws[1]] ELSE [ws[i::INT] || ' ' || ws[i::INT + 1] FOR i IN range(1, len(ws))] END) AS sh FROM w),
n AS (SELECT w.doc_id, count(sh)::BIGINT AS n FROM w LEFT JOIN s ON w.doc_id = s.doc_id GROUP BY w.doc_id),
i AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS k FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT x, y FROM i JOIN n p ON p.doc_id = x JOIN n q ON q.doc_id = y WHERE 100 * k >= 80 * (p.n + q.n - k)),
e AS (SELECT x, y FROM l UNION SELECT y, x FROM l),
r AS (SELECT doc_id, doc_id AS c FROM n UNION SELECT e.y, r.c FROM r JOIN e ON e.x = r.doc_id WHERE r.c < e.y)
SELECT n.doc_id, n.n AS n_shingles, min(c) AS component_id, n.doc_id = min(c) AS kept FROM n JOIN r ON r.doc_id = n.doc_id GROUP BY n.doc_id, n.n"""
