"""Near-duplicate vectors through a robust-pruned flat graph.

1. Rows with the same label and components are collapsed to one node with a count.
2. Shards.  A cell (at first a label) of more than SHARD nodes is split by centroids, trained on at most SAMPLE of its nodes
   (by hash; a documented bound, used for placing only).  At the first split a node joins its COPIES nearest parts, the
   nearest being its home; at further splits each copy goes to the nearest part.  So a node has at most COPIES copies
   however many there are, and a hot label only splits deeper.  A cell that centroids cannot split is dealt by hash.
   At each split a node is also listed as a visitor of the other parts whose centroid lies in its range, and below the
   first split of the second nearest part of its home.
3. Build.  Each shard links a node to its POOL nearest members, robustly pruned (a candidate goes when a chosen neighbour
   is ALPHA times nearer to it than the node is) to DEGREE, and to RING members spread evenly over the rest of its range,
   so that groups of near copies larger than the pool have edges to each other.
4. The adjacency lists of a node's shards are united.
5. Search.  Every node is a query in each of its shards: a greedy beam walk from the shard's medoid, then range expansion
   from what the walk reached and from the node itself, through everything at least `cosine - SLACK` similar; a pair is a
   link if its cosine in double precision is at least `cosine`.
6. Audit.  Each shard holds one of AUDIT of its queries against the whole shard; links that the search missed become edges
   and the shard is searched again, until the audit finds none.
7. Visits.  A link counts for a query in its neighbour's home only.  A query visits the shards that list it, and the home of
   each neighbour that it finds elsewhere, walking from the medoid and entering at the neighbour; rounds go on until nobody
   asks for a visit.  A visit is one row for a query and shard, never one for a pair.
8. Tasks return counts and a spanning forest of the links; its components name the groups.  `audit` measures recall of
   the whole against brute force.

A null label, or a vector that is null, empty, zero or holds null or non-finite parts, links with nothing and is its own
component.  Vectors of different length are never compared.  Every row stands for itself, also rows that share a vec_id;
a null vec_id comes back as null and names no component that has another.  An empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from coreforest.llm.shared import hot_join, remove, stored
from coreforest.operators import components

COSINE = 0.93
SHARD = 2048
SAMPLE = 4096
FAN, DEPTH = 64, 9
COPIES = 3
POOL, DEGREE, RING, ALPHA = 48, 20, 8, 1.2
BEAM = 8
SLACK = 0.08
AUDIT = 20
#: The rank of a row that is in a cell as a visitor only; members have their place among the nearest parts.
VISITOR = 100
CELL = ("label", "dim", "cell")
CELLS = "label long, dim int, cell long"


def _matrix(column: pa.ChunkedArray) -> np.ndarray:
    flat = pa.concat_arrays([c.flatten() for c in column.chunks]) if column.num_chunks else pa.array([], pa.float64())
    return flat.to_numpy(zero_copy_only=False).reshape(len(column), -1)


def unit_rows(vectors: DataFrame) -> DataFrame:
    """vec_id, label, unit (array<double>) for every row: direction only, in double precision; null where a row cannot link."""
    parts = F.transform("embedding", lambda x: x.cast("double"))
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label").cast("long").alias("label"), parts.alias("e"))
    sound = "label is not null and e is not null and size(e) > 0 and not exists(e, x -> x is null or isnan(x) or abs(x) = double('infinity'))"
    rows = rows.withColumn("e", F.expr(f"if({sound}, e, null)")).withColumn("top", F.expr("array_max(transform(e, x -> abs(x)))"))
    rows = rows.withColumn("e", F.expr("if(top > 0, transform(e, x -> x / top), null)"))
    rows = rows.withColumn("norm", F.sqrt(F.aggregate("e", F.lit(0.0), lambda a, x: a + x * x)))
    return rows.select("vec_id", "label", F.expr("transform(e, x -> x / norm)").alias("unit"))


def _centroids(rows: DataFrame, shard: int, sample: int, copies: int) -> DataFrame:
    """A cell's centroids: a few rounds of spherical k-means on its sample."""
    rows = rows.where(F.col("rank") < VISITOR)
    keep = F.pmod(F.xxhash64("node"), F.lit(1 << 30)) < F.least(F.lit(1.0), F.lit(0.9 * sample) / F.col("size")) * (1 << 30)
    drawn = rows.where(keep).withColumn("r", F.row_number().over(Window.partitionBy(*CELL).orderBy("node"))).where(F.col("r") <= sample)

    def train(table: pa.Table) -> pa.Table:
        order = np.argsort(table.column("node").to_numpy(), kind="stable")
        x = _matrix(table.column("unit"))[order]
        k = min(len(x), FAN, max(2, -(-3 * copies * int(table.column("size")[0].as_py()) // (2 * shard))))
        rng = np.random.default_rng(7)
        c = x[rng.choice(len(x), k, replace=False)]
        for _ in range(8):
            near = (x @ c.T).argmax(axis=1)
            sums = np.zeros_like(c)
            np.add.at(sums, near, x)
            norm = np.linalg.norm(sums, axis=1, keepdims=True)
            c = np.where(norm > 1e-9, sums / np.maximum(norm, 1e-9), c)
        return pa.table({**{c_: table.column(c_)[:1] for c_ in CELL}, "all": table.column("all")[:1], "centroids": pa.array([c.tolist()], pa.list_(pa.list_(pa.float64())))})

    return drawn.select(*CELL, "node", "unit", "size", "all").groupBy(*CELL).applyInArrow(train, f"{CELLS}, all long, centroids array<array<double>>")


PLACED = f"{CELLS}, node long, unit array<double>, rank int"


def _split(rows: DataFrame, cents: DataFrame, copies: int, cosine: float) -> DataFrame:
    """Each member in its `copies` nearest parts of its cell, and visitors; a large cell's rows are dealt over tasks."""
    parts = F.ceil(F.col("all") / 16384)
    dealt = rows.withColumn("part", F.pmod(F.xxhash64("node", F.lit(3)), parts))
    each = cents.withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), parts - 1)))

    def assign(left: pa.Table, right: pa.Table) -> pa.Table:
        x = _matrix(left.column("unit"))
        if not len(x) or not right.num_rows:
            return pa.table({"label": left["label"][:0], "dim": left["dim"][:0], "cell": left["cell"][:0], "node": left["node"][:0], "unit": left["unit"][:0], "rank": left["rank"][:0]})
        c = np.array(right.column("centroids")[0].as_py())
        old = left.column("rank").to_numpy()
        cos = x @ c.T
        near = np.argsort(-cos, axis=1, kind="stable")
        rank = np.where(cos >= cosine - SLACK, VISITOR, -1)
        every = np.arange(len(x))
        if copies == 1 and len(c) > 1:
            home = np.flatnonzero(old == 0)
            rank[home, near[home, 1]] = VISITOR
        for k in range(min(copies, len(c))):
            rank[every, near[:, k]] = k if copies > 1 else old
        row, part = np.nonzero(rank >= 0)
        kept = left.select(["label", "dim", "node", "unit"]).take(pa.array(row))
        cell = left.column("cell").to_numpy()[row] * (FAN + 1) + part + 1
        return pa.table({"label": kept["label"], "dim": kept["dim"], "cell": pa.array(cell, pa.int64()), "node": kept["node"], "unit": kept["unit"], "rank": pa.array(rank[row, part].astype(np.int32))})

    key = [*CELL, "part"]
    return dealt.select(*key, "node", "unit", "rank").groupBy(*key).cogroup(each.select(*key, "centroids").groupBy(*key)).applyInArrow(assign, PLACED)


def _members(nodes: DataFrame, shard: int, sample: int, cosine: float, copies: int = COPIES) -> tuple[DataFrame, DataFrame]:
    """The shards (label, dim, cell, node, unit, home and joined, one row for each copy of a node), and (node, cell) of visitors."""
    rows = nodes.select("label", "dim", F.lit(0).cast("long").alias("cell"), "node", "unit", F.lit(0).alias("rank"))
    small, level = [], 0
    while True:
        sizes = stored(rows.groupBy(*CELL).agg(F.count_if(F.col("rank") < VISITOR).alias("size"), F.count(F.lit(1)).alias("all")), "sizes")
        many = sizes.where(F.col("size") > shard)
        small.append(rows.join(sizes.where(F.col("size") <= shard), list(CELL), "left_semi"))
        if not many.limit(1).count():
            break
        big = rows.join(many, list(CELL))
        if level == DEPTH:  # members that no centroid tells apart
            block = F.when(F.col("rank") < VISITOR, F.array(F.pmod(F.xxhash64("node"), F.ceil(F.col("size") / shard)))).otherwise(F.sequence(F.lit(0).cast("long"), F.ceil(F.col("size") / shard) - 1))
            small.append(big.withColumn("block", F.explode(block)).select("label", "dim", F.xxhash64("cell", "block").alias("cell"), "node", "unit", "rank"))
            break
        big = stored(big, "big")
        many_copies = 1 if level else copies
        cents = stored(_centroids(big, shard, sample, many_copies), "centroids")
        rows = stored(_split(big, cents, many_copies, cosine), "cells")
        level += 1
    placed = small[0]
    for part in small[1:]:
        placed = placed.unionByName(part)
    placed = stored(placed, "placed")
    mine = placed.where(F.col("rank") < VISITOR)
    where = mine.groupBy("node").agg(F.array_sort(F.collect_list(F.struct("rank", "cell"))).alias("c")).select("node", F.expr("c.cell").alias("joined"))
    visitors = placed.where(F.col("rank") == VISITOR).select("node", "cell")
    return mine.drop("rank").join(where, "node").withColumn("home", F.col("joined")[0]), visitors


def _pruned(x: np.ndarray, rows: slice, cosine: float) -> list[np.ndarray]:
    """Neighbour numbers of the rows: robustly pruned from their nearest, and some over the rest of their range."""
    sims = x[rows] @ x.T
    n = len(sims)
    sims[np.arange(n), np.arange(rows.start, rows.start + n)] = -2
    pool = min(POOL, len(x) - 1)
    cand = np.argpartition(-sims, pool - 1, axis=1)[:, :pool]
    near = np.take_along_axis(sims, cand, axis=1)
    order = np.argsort(-near, axis=1, kind="stable")
    cand, near = np.take_along_axis(cand, order, axis=1), np.take_along_axis(near, order, axis=1)
    dist = 1 - near
    alive = np.ones_like(cand, dtype=bool)
    out = np.full((n, DEGREE + RING), -1)
    for k in range(DEGREE):
        has = alive.any(axis=1)
        if not has.any():
            break
        pick = alive.argmax(axis=1)
        chosen = cand[np.arange(n), pick]
        out[has, k] = chosen[has]
        between = 1 - np.einsum("ncd,nd->nc", x[cand], x[chosen])
        alive &= ALPHA * between > dist
        alive[np.arange(n), pick] = False
    reach = (sims >= cosine - SLACK).sum(axis=1)
    for i in np.flatnonzero(reach > pool).tolist():
        order = np.argsort(-sims[i], kind="stable")[pool : reach[i]]
        picked = order[np.unique(np.linspace(0, len(order) - 1, RING).astype(int))]
        out[i, DEGREE : DEGREE + len(picked)] = picked
    return [row[row >= 0] for row in out]


def _build(cosine: float):
    def build(table: pa.Table) -> pa.Table:
        x, node = _matrix(table.column("unit")), table.column("node").to_numpy()
        order = np.argsort(node, kind="stable")
        x, node = x[order], node[order]
        lists = [node[:0]] if len(x) == 1 else [node[row] for at in range(0, len(x), 512) for row in _pruned(x, slice(at, min(at + 512, len(x))), cosine)]
        return pa.table({"node": node, "nbrs": pa.array(lists, pa.list_(pa.int64()))})

    return build


class _Shard:
    """A shard's members and its part of the united graph, in both directions."""

    def __init__(self, table: pa.Table):
        table = table.sort_by("node")
        self.x, self.node = _matrix(table.column("unit")), table.column("node").to_numpy()
        self.home, self.copies = table.column("home").to_numpy(), table.column("copies").to_numpy()
        self.cell = table.column("cell")[0].as_py()
        self.joined = _lists(table.column("joined"))
        lists = table.column("nbrs").combine_chunks()
        src = np.repeat(np.arange(len(self.node)), pc.list_value_length(lists).fill_null(0).to_numpy(zero_copy_only=False))
        dst = lists.flatten().to_numpy()
        at = np.minimum(np.searchsorted(self.node, dst), len(self.node) - 1)
        ok = self.node[at] == dst
        self.link(src[ok], at[ok])

    def link(self, a: np.ndarray, b: np.ndarray) -> None:
        """The graph with the edges a-b and, if there is one already, its own."""
        n = len(self.node)
        if hasattr(self, "to"):
            a, b = np.concatenate([np.repeat(np.arange(n), np.diff(self.off)), a]), np.concatenate([self.to, b])
        key = np.unique(np.concatenate([a * np.int64(n) + b, b * np.int64(n) + a]))
        self.off, self.to = np.searchsorted(key // n, np.arange(n + 1)), key % n


def _lists(column: pa.ChunkedArray) -> np.ndarray:
    """Short lists as rows of a matrix, the last value repeated."""
    lists = column.combine_chunks()
    n = pc.list_value_length(lists).to_numpy(zero_copy_only=False)
    flat, first = lists.flatten().to_numpy(), np.cumsum(n) - n
    width = int(n.max()) if len(n) else 1
    return flat[first[:, None] + np.minimum(np.arange(width)[None, :], n[:, None] - 1)]


def _expand(off: np.ndarray, to: np.ndarray, q: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All (query, neighbour) of (query, node) pairs."""
    n = off[at + 1] - off[at]
    ends = np.cumsum(n)
    where = np.repeat(off[at] - (ends - n), n) + np.arange(ends[-1] if len(ends) else 0)
    return np.repeat(q, n), to[where]


def _walk(s: _Shard, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A greedy beam walk from the medoid for each row of q: the beams' nodes and their cosines."""
    medoid = int((s.x @ s.x.mean(axis=0)).argmax())
    seen = np.zeros((len(q), len(s.x)), dtype=bool)
    seen[:, medoid] = True
    beam, score = np.full((len(q), BEAM), medoid), np.full((len(q), BEAM), -2.0)
    score[:, 0] = q @ s.x[medoid]
    done = np.zeros((len(q), BEAM), dtype=bool)
    done[:, 1:] = True
    while True:  # the best unvisited node of each beam is expanded; beams only get better, so it ends
        open_ = np.where(done, -3.0, score)
        k = open_.argmax(axis=1)
        go = np.flatnonzero(open_[np.arange(len(q)), k] > -3)
        if not len(go):
            return beam, score
        done[go, k[go]] = True
        i, v = _expand(s.off, s.to, go, beam[go, k[go]])
        new = ~seen[i, v]
        i, v = i[new], v[new]
        seen[i, v] = True
        c = np.einsum("nd,nd->n", q[i], s.x[v])
        order = np.lexsort((-c, i))  # at most a beam of new nodes, the best, can stay
        i, v, c = i[order], v[order], c[order]
        rank = np.arange(len(i)) - np.searchsorted(i, i)
        for part in range(min(BEAM, int(rank.max()) + 1) if len(i) else 0):
            take = rank == part
            ii, vv, cc = i[take], v[take], c[take]
            worst = score[ii].argmin(axis=1)
            better = cc > score[ii, worst]
            ii, vv, cc, worst = ii[better], vv[better], cc[better], worst[better]
            beam[ii, worst], score[ii, worst], done[ii, worst] = vv, cc, False


def _range(s: _Shard, q: np.ndarray, front: np.ndarray, cosine: float) -> np.ndarray:
    """Range expansion from `front` (query x member): which members are at least `cosine` similar.

    A node that many queries have reached is expanded for all of them at once.
    """
    seen, within = front.copy(), np.zeros_like(front)
    new = front
    while new.any():
        i, v = np.nonzero(new)
        c = np.concatenate([np.einsum("nd,nd->n", q[i[a : a + 65536]], s.x[v[a : a + 65536]]) for a in range(0, len(i), 65536)])
        good = c >= cosine
        within[i[good], v[good]] = True
        near = c >= cosine - SLACK
        open_ = np.zeros_like(seen)
        open_[i[near], v[near]] = True
        reached = np.zeros_like(seen)
        for k in np.flatnonzero(open_.any(axis=0)).tolist():
            asking = np.flatnonzero(open_[:, k])
            reached[asking[:, None], s.to[s.off[k] : s.off[k + 1]][None, :]] = True
        new = reached & ~seen
        seen |= new
    return within


class _Found:
    """Counts, a spanning forest and asked visits of a task's queries."""

    def __init__(self, s: _Shard):
        self.s, self.count, self.asks, self.edges = s, [], [], []
        self.root: dict[int, int] = {}

    def add(self, names: np.ndarray, joined: np.ndarray, within: np.ndarray) -> None:
        s = self.s
        i, v = np.nonzero(within)
        other = s.node[v] != names[i]
        i, v = i[other], v[other]
        here = s.home[v] == s.cell
        self.count.append(np.bincount(i[here], weights=s.copies[v[here]], minlength=len(names)).astype(np.int64))
        unknown = ~here & (joined[i] != s.home[v][:, None]).all(axis=1)
        a, b = i[unknown], s.home[v[unknown]]
        order = np.lexsort((s.node[v[unknown]], b, a))
        a, b, entry = a[order], b[order], s.node[v[unknown]][order]
        first = np.ones(len(a), dtype=bool)
        first[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
        self.asks.append([[] for _ in names])
        for k, cell, e in zip(a[first].tolist(), b[first].tolist(), entry[first].tolist(), strict=True):
            self.asks[-1][k].append({"cell": cell, "entry": e})
        self.edges.append([[] for _ in names])
        for k, p, w in zip(i.tolist(), names[i].tolist(), s.node[v].tolist(), strict=True):
            rp, rw = self._top(p), self._top(w)
            if rp != rw:
                self.root[max(rp, rw)] = min(rp, rw)
                self.edges[-1][k].append(w)

    def _top(self, k: int) -> int:
        while (up := self.root.get(k, k)) != k:
            self.root[k] = k = self.root.get(up, up)
        return k

    def table(self, names: np.ndarray) -> pa.Table:
        s, none = self.s, pa.nulls
        asks = pa.array([a for part in self.asks for a in part], pa.list_(pa.struct([("cell", pa.int64()), ("entry", pa.int64())])))
        links = pa.array([a for part in self.edges for a in part], pa.list_(pa.int64()))
        return pa.table({"node": names, "found": np.concatenate([*self.count, np.zeros(0, np.int64)]), "links": links, "asks": asks}) if len(names) else pa.table({"node": none(0, pa.int64()), "found": none(0, pa.int64()), "links": links, "asks": asks})


FOUND = "node long, found long, links array<long>, asks array<struct<cell: long, entry: long>>"


def _search(cosine: float):
    def search(table: pa.Table) -> pa.Table:
        s = _Shard(table)
        n = len(s.node)
        audited = np.flatnonzero((s.node.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(32)) % np.uint64(AUDIT) == 0)

        def look(rows: np.ndarray) -> np.ndarray:
            beam, score = _walk(s, s.x[rows])
            front = np.zeros((len(rows), n), dtype=bool)
            hit = score >= cosine - SLACK
            front[np.nonzero(hit)[0], beam[hit]] = True
            front[np.arange(len(rows)), rows] = True
            return _range(s, s.x[rows], front, cosine)

        for at in range(0, len(audited), 512):  # the audit's misses become edges
            rows = audited[at : at + 512]
            true = s.x[rows] @ s.x.T >= cosine
            while len(missed := np.argwhere(true & ~look(rows))):
                s.link(rows[missed[:, 0]], missed[:, 1])
        out = _Found(s)
        for at in range(0, n, 512):
            rows = np.arange(at, min(at + 512, n))
            out.add(s.node[rows], s.joined[rows], look(rows))
        return out.table(s.node)

    return search


def _visit(cosine: float):
    def visit(shard: pa.Table, visits: pa.Table) -> pa.Table:
        if not shard.num_rows or not visits.num_rows:
            return _EMPTY
        s = _Shard(shard)
        visits = visits.sort_by("node")
        names, q, joined, entry = visits.column("node").to_numpy(), _matrix(visits.column("unit")), _lists(visits.column("joined")), visits.column("entry").to_numpy()
        out = _Found(s)
        for at in range(0, len(names), 512):
            rows = slice(at, at + 512)
            front = np.zeros((len(names[rows]), len(s.node)), dtype=bool)
            beam, score = _walk(s, q[rows])
            hit = score >= cosine - SLACK
            front[np.nonzero(hit)[0], beam[hit]] = True
            known = np.flatnonzero(entry[rows] >= 0)
            front[known, np.searchsorted(s.node, entry[rows][known])] = True
            out.add(names[rows], joined[rows], _range(s, q[rows], front, cosine))
        return out.table(names)

    return visit


_EMPTY = pa.table({"node": pa.nulls(0, pa.int64()), "found": pa.nulls(0, pa.int64()), "links": pa.nulls(0, pa.list_(pa.int64())), "asks": pa.nulls(0, pa.list_(pa.struct([("cell", pa.int64()), ("entry", pa.int64())])))})


def _visited(found: DataFrame, ready: DataFrame, listed: DataFrame, cosine: float) -> list[DataFrame]:
    """What the visits find, round by round."""
    where = ready.where("cell = home").select("node", "label", "dim", "unit", "joined")
    out, done = [found], None
    while True:
        # an entry is a member of the asked shard, as that is its home; -1 stands for none
        asks = out[-1].select("node", F.explode("asks").alias("a")).select("node", "a.cell", "a.entry")
        if done is None:
            asks = asks.unionByName(listed.withColumn("entry", F.lit(-1).cast("long")))
        asks = asks.groupBy("node", "cell").agg(F.max("entry").alias("entry"))
        if done is not None:
            asks = asks.join(done, ["node", "cell"], "left_anti")
        asks = stored(asks.join(where, "node").where(~F.array_contains("joined", F.col("cell"))), "asks")
        if not asks.limit(1).count():
            return out
        done = asks.select("node", "cell") if done is None else done.unionByName(asks.select("node", "cell"))
        parts = asks.groupBy(*CELL).agg(F.ceil(F.count(F.lit(1)) / 4096).alias("parts"))
        dealt = asks.join(parts, list(CELL)).withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")))
        shards = ready.join(parts, list(CELL)).withColumn("part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)))
        key = [*CELL, "part"]
        pair = shards.drop("parts").groupBy(*key).cogroup(dealt.drop("parts").groupBy(*key))
        out.append(stored(pair.applyInArrow(_visit(cosine), FOUND), "visits"))


def linked(vectors: DataFrame, cosine: float = COSINE, shard: int = SHARD, sample: int = SAMPLE) -> DataFrame:
    """vec_id, n_links, component_id, kept for every row of `vectors` (vec_id, embedding, label)."""
    units = stored(unit_rows(vectors), "units")
    nodes = units.where("unit is not null").groupBy("label", "unit").agg(F.min("vec_id").alias("least"), F.count(F.lit(1)).alias("copies"))
    nodes = stored(nodes.withColumn("dim", F.size("unit")).withColumn("node", F.monotonically_increasing_id()), "nodes")
    members, listed = _members(nodes, shard, sample, cosine)
    members = stored(members, "members")
    lists = members.select(*CELL, "node", "unit").groupBy(*CELL).applyInArrow(_build(cosine), "node long, nbrs array<long>")
    graph = stored(lists.groupBy("node").agg(F.array_distinct(F.flatten(F.collect_list("nbrs"))).alias("nbrs")), "graph")
    ready = stored(members.join(graph, "node").join(nodes.select("node", "copies"), "node"), "ready")
    remove(members)
    found = stored(ready.groupBy(*CELL).applyInArrow(_search(cosine), FOUND), "found")
    every = _visited(found, ready, listed, cosine)
    all_ = every[0]
    for part in every[1:]:
        all_ = all_.unionByName(part)
    totals = all_.groupBy("node").agg(F.sum("found").alias("found"))
    comps = components.label(all_.select("node", F.explode("links").alias("other")), u="node", v="other")
    named = nodes.join(totals, "node").join(comps, F.col("node") == F.col("v"), "left").select("label", "unit", "copies", "least", F.coalesce("comp", "node").alias("comp"), (F.col("found") + F.col("copies") - 1).alias("n_links"))
    named = stored(named, "named")
    tops = stored(named.groupBy("comp").agg(F.min("least").alias("component_id"), F.count(F.lit(1)).alias("size")), "tops")
    named = stored(hot_join(named, tops, ["comp"], "size", named.count()).drop("least", "comp"), "named")
    rows = hot_join(units.where("unit is not null"), named, ["label", "unit"], "copies", units.count())
    alone = units.where("unit is null").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    out = rows.select("vec_id", "n_links", "component_id").unionByName(alone)
    return out.withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


def audit(vectors: DataFrame, result: DataFrame, cosine: float = COSINE, every: int = 20) -> DataFrame:
    """Recall: links of all vectors whose vec_id is divisible by `every`, by brute force in blocks, against the result."""
    units = unit_rows(vectors).where("unit is not null")
    asked = units.where(F.col("vec_id") % every == 0).select(F.col("vec_id").alias("q"), "label", F.col("unit").alias("u"))
    dot = F.aggregate(F.zip_with("u", "unit", lambda a, b: a * b), F.lit(0.0), lambda a, x: a + x)
    true = asked.join(units, "label").where((F.col("q") != F.col("vec_id")) & (F.size("u") == F.size("unit")) & (dot >= cosine)).groupBy("q").agg(F.count(F.lit(1)).alias("true_links"))
    got = result.select(F.col("vec_id").alias("q"), "n_links")
    both = true.join(got, "q")
    return both.agg(F.count(F.lit(1)).alias("queries"), F.sum("true_links").alias("true_links"), F.sum(F.least("n_links", "true_links")).alias("found"), (F.sum(F.least("n_links", "true_links")) / F.sum("true_links")).alias("recall"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return linked(spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding", "label"))


ORACLE = """
WITH RECURSIVE v AS (SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings),
ok AS (SELECT vec_id, label, e FROM v WHERE label IS NOT NULL AND e IS NOT NULL AND len(e) > 0 AND len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND list_dot_product(e, e) > 0),
l AS (SELECT a.vec_id AS x, b.vec_id AS y FROM ok a JOIN ok b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e) WHERE list_cosine_similarity(a.e, b.e) >= 0.93),
r AS (SELECT vec_id, vec_id AS c FROM v UNION SELECT l.y, r.c FROM r JOIN l ON l.x = r.vec_id WHERE r.c < l.y),
n AS (SELECT x, count(*)::BIGINT AS k FROM l GROUP BY x)
SELECT r.vec_id, coalesce(any_value(k), 0)::BIGINT AS n_links, min(c) AS component_id, r.vec_id = min(c) AS kept FROM r LEFT JOIN n ON n.x = r.vec_id GROUP BY r.vec_id"""
