"""Embedding near-duplicates by dual traversal of cover trees: exact pairs within a distance.

Vectors are scaled to length 1; cosine similarity of at least `cosine` is a chord of at most sqrt(2 - 2 cosine). Space is
cut into cells around centres (the vectors with the least hashes, one for `block_rows` vectors, at most `most_centers`),
each with its covering radius. A vector visits a foreign cell of lower number only if its distance from the centre is
within that radius and the threshold, so no pair is lost and each is met in one cell. The residents of a large cell lie
in blocks of about `block_rows`. A task holds one block and lets all that may be near to it stream past, so its memory
doesn't grow with a cell. Cover trees of the residents and of each piece of the stream, nested levels with halving radii,
are traversed together: a pair of nodes goes as soon as the distance of their centres exceeds both covering radii and the
threshold. Leaves are compared in blocks.

Defined results: null vectors, vectors with a null, infinite or missing component, and zero vectors are near to nothing;
vectors are compared with those of their own length; equal vectors are searched once, then copies='all' gives every pair
of their members, and copies='least' stands for them with the least vec_id, so that thousands of copies stay linear;
rows that repeat vec_id and vector are one; different vectors under one vec_id are each searched; an empty table gives
an empty result; other columns are ignored, whatever their names.

near_vectors lists pairs, whose number may grow as the square of the rows; near_classes gives one row for each vec_id and
vector, with its class and its number of links."""

from __future__ import annotations

from collections.abc import Iterator
from math import ceil, sqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hyperrel.llm.common import connected_components, cut, small

COSINE = 0.5
EPS = 1e-7
BLOCK = 500_000
VISITS = 20_000
MOST_KIDS = 64
BLOCK_ROWS = 2048  # residents that a task holds at once
CHUNK, PAIRS = 512, 100_000


class CoverTree:
    """Level arrays of a cover tree over the rows of x: nodes of level i lie within `radius` / 2^i of their parent."""

    def __init__(self, x: np.ndarray, leaf: int = 16):
        self.x, self.leaf = x, leaf
        start = np.zeros(1, np.int64)
        members = [np.arange(len(x))]
        self.levels: list[tuple[np.ndarray, np.ndarray, list[np.ndarray], list[np.ndarray | None]]] = []
        centers, cover = start, np.array([float(_far(x, x[0]))]) if len(x) else np.zeros(0)
        while len(members):
            children: list[np.ndarray | None] = []
            next_centers, next_cover, next_members = [], [], []
            for c, r, m in zip(centers.tolist(), cover.tolist(), members):
                if len(m) <= leaf or r <= 0:
                    children.append(None)
                    continue
                net = _net(x, c, m, r / 2)
                if net is None:
                    children.append(None)
                    continue
                kids, owner, dist = net
                at = len(next_centers)
                children.append(np.arange(at, at + len(kids)))
                order = np.argsort(owner, kind="stable")
                parts = np.split(order, np.cumsum(np.bincount(owner, minlength=len(kids)))[:-1])
                for k, part in zip(kids, parts):
                    next_centers.append(k)
                    next_cover.append(float(dist[part].max()))
                    next_members.append(m[part])
            self.levels.append((centers, cover, members, children))
            centers, cover, members = np.array(next_centers, np.int64), np.array(next_cover), next_members


def _far(x: np.ndarray, c: np.ndarray) -> float:
    return sqrt(float(((x - c) ** 2).sum(1).max())) if len(x) else 0.0


def _net(x: np.ndarray, center: int, m: np.ndarray, radius: float) -> tuple[list[int], np.ndarray, np.ndarray] | None:
    """Nested centres (the old one first), every member within `radius` of its own. None if it takes more than MOST_KIDS:
    then the points fill space too evenly for smaller balls to prune anything, and the node stays a leaf."""
    kids, owner = [center], np.zeros(len(m), np.int64)
    best = np.sqrt(np.maximum(((x[m] - x[center]) ** 2).sum(1), 0))
    while True:
        i = int(best.argmax())
        if best[i] <= radius:
            return kids, owner, best
        if len(kids) == MOST_KIDS:
            return None
        d = np.sqrt(np.maximum(((x[m] - x[m[i]]) ** 2).sum(1), 0))
        closer = d < best
        owner[closer] = len(kids)
        best[closer] = d[closer]
        kids.append(int(m[i]))


def dual_pairs(a: CoverTree, b: CoverTree, limit: float) -> tuple[np.ndarray, np.ndarray]:
    """Rows (i of a, j of b) within `limit` of each other."""
    out_a, out_b = [], []
    todo = [(0, np.zeros(1, np.int64), 0, np.zeros(1, np.int64))] if len(a.x) and len(b.x) else []
    while todo:
        la, na, lb, nb = todo.pop()
        (ca, ra, ma, ka), (cb, rb, mb, kb) = a.levels[la], b.levels[lb]
        gap = np.sqrt(np.maximum(((a.x[ca[na]] - b.x[cb[nb]]) ** 2).sum(1), 0))
        near = gap <= ra[na] + rb[nb] + limit + EPS
        na, nb = na[near], nb[near]
        next_: dict[tuple[int, int], tuple[list, list]] = {}
        for i, j in zip(na.tolist(), nb.tolist()):
            x, y = ka[i], kb[j]
            if x is None and y is None or len(ma[i]) * len(mb[j]) <= 4096:
                p, q = ma[i], mb[j]
                step = max(1, BLOCK // len(q))
                for z in range(0, len(p), step):
                    u, v = np.nonzero(a.x[p[z : z + step]] @ b.x[q].T >= 1 - (limit + EPS) ** 2 / 2)
                    out_a.append(p[z : z + step][u])
                    out_b.append(q[v])
                continue
            # split the node with the larger radius
            if y is None or x is not None and ra[i] >= rb[j]:
                key, l, r = (la + 1, lb), x, np.full(len(x), j)
            else:
                key, l, r = (la, lb + 1), np.full(len(y), i), y
            box = next_.setdefault(key, ([], []))
            box[0].append(l)
            box[1].append(r)
        todo += [(k[0], np.concatenate(l), k[1], np.concatenate(r)) for k, (l, r) in next_.items()]
    cat = lambda z: np.concatenate(z) if z else np.zeros(0, np.int64)
    return cat(out_a), cat(out_b)


class Visits:
    """Of each visitor in a piece of the stream: the sum of its partners' weights, and its first partner (-1: none)."""

    def __init__(self, rows: int):
        self.count, self.first = np.zeros(rows, np.int64), np.full(rows, -1)


class Tally:
    """Of each resident of a block: the sum of its partners' weights, and the least resident that links join it to, its
    visitors' links included."""

    def __init__(self, weights: np.ndarray):
        self.weights, self.count, self.root = weights, np.zeros(len(weights), np.int64), np.arange(len(weights))

    def inside(self, u: np.ndarray, v: np.ndarray) -> None:
        """Links among residents, each once."""
        np.add.at(self.count, u, self.weights[v])
        np.add.at(self.count, v, self.weights[u])
        self._join(u, v)

    def visited(self, u: np.ndarray, v: np.ndarray, weights: np.ndarray, visits: Visits) -> None:
        """Links of residents u with visitors v; a visitor joins its residents."""
        np.add.at(self.count, u, weights[v])
        np.add.at(visits.count, v, self.weights[u])
        new, at = np.unique(v, return_index=True)
        fresh = visits.first[new] < 0
        visits.first[new[fresh]] = u[at[fresh]]
        self._join(u, visits.first[v])

    def _join(self, u: np.ndarray, v: np.ndarray) -> None:
        while True:
            a, b = self.root[u], self.root[v]
            apart = a != b
            if not apart.any():
                return
            u, v, a, b = u[apart], v[apart], a[apart], b[apart]
            np.minimum.at(self.root, np.maximum(a, b), np.minimum(a, b))
            while (self.root != (up := self.root[self.root])).any():
                self.root = up


def _unit(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.float64)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def _rows(column: pa.Array, width: int, kind: type) -> np.ndarray:
    return np.asarray(column.flatten().to_numpy(zero_copy_only=False), kind).reshape(-1, width)


def _packed(x: np.ndarray) -> pa.Array:
    """Vectors as binary values, as short as they came."""
    size = x.shape[1] * x.itemsize
    return pa.Array.from_buffers(pa.binary(), len(x), [None, pa.py_buffer(np.arange(0, (len(x) + 1) * size, size, dtype=np.int32)), pa.py_buffer(np.ascontiguousarray(x))])


def _unpacked(column: pa.Array, width: int, kind: type) -> np.ndarray:
    _, offs, data = column.buffers()
    at = np.frombuffer(offs, np.int32)[column.offset : column.offset + len(column) + 1]
    return np.frombuffer(data, np.uint8)[at[0] : at[-1]].view(kind).reshape(-1, width)


def _distinct(vectors: DataFrame, cosine: float) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(h, v, key, weight): a row for each distinct vector, with a key of its own (a vec_id may have several vectors) and the
    number of its members; (key, vec_id): its members; (vec_id): those that have a vector that is near to nothing."""
    if not -1 < cosine <= 1:
        raise ValueError("cosine is above -1 and at most 1")
    short = vectors.schema["embedding"].dataType.simpleString() == "array<float>"
    base = vectors.select("vec_id", F.col("embedding").cast("array<float>" if short else "array<double>").alias("v")).where("vec_id is not null")
    fine = F.forall("v", lambda z: z.isNotNull() & ~F.isnan(z) & (F.abs(z) < 1e30)) & F.exists("v", lambda z: F.abs(z) > 1e-30)
    fine = F.coalesce(fine, F.lit(False))
    good = base.where(fine)
    kind = F.struct(F.xxhash64("v").alias("x"), F.hash("v").alias("y")).alias("h")
    count = good.select("vec_id", kind).distinct().groupBy("h").agg(F.count(F.lit(1)).alias("weight"))
    reps = cut(good.select(kind, "v").dropDuplicates(["h"]).join(count, "h").withColumn("key", F.monotonically_increasing_id()))
    member = cut(good.select("vec_id", kind).distinct().join(reps.select("h", "key"), "h").select("key", "vec_id"))
    return reps, member, base.where(~fine).select("vec_id").distinct()


def _each_width(reps: DataFrame, cosine: float, most_centers: int, block_rows: int, links: bool = False) -> DataFrame | None:
    found = None
    for w in sorted(r[0] for r in reps.select(F.size("v")).distinct().collect()):
        part = _search(reps.where(F.size("v") == w).select(F.col("key").alias("vec_id"), "v", "weight"), w, cosine, most_centers, block_rows, links)
        found = part if found is None else found.union(part)
    return found


def near_classes(vectors: DataFrame, cosine: float = COSINE, most_centers: int = 4096, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """(vec_id, class_id, n_links, n_equal): a row for each vec_id and distinct vector of it. n_links: the other rows with
    cosine similarity of at least `cosine`, equal vectors included, which n_equal counts. class_id: the least vec_id of the
    rows that links join, over any number of steps. Vectors that are near to nothing give one row a vec_id, without links.

    No pair is listed: a task counts the links of its block and hands on a forest that joins what they join, so what is
    moved and returned grows with the rows, however many pairs there are."""
    reps, member, without = _distinct(vectors, cosine)
    alone = without.select("vec_id", F.col("vec_id").alias("class_id"), F.lit(0).cast("long").alias("n_links"), F.lit(0).cast("long").alias("n_equal"))
    found = _each_width(reps, cosine, most_centers, block_rows, links=True)
    if found is None:  # no vector is near to anything, not even to itself
        return alone
    found = cut(found)
    count = found.groupBy("key").agg(F.sum("n").alias("n"))
    joined = cut(connected_components(found, "key", "other").toDF("key", "root"))
    least = small(joined.join(member, "key").groupBy("root").agg(F.min("vec_id").alias("class_id")))
    named = joined.join(least, "root").select("key", "class_id")
    equal = F.col("weight") - 1
    per_key = reps.select("key", "weight").join(count, "key", "left").join(named, "key", "left")
    per_key = per_key.select("key", "class_id", (F.coalesce("n", F.lit(0)) + equal).alias("n_links"), equal.alias("n_equal"))
    # copies without another link have a class too
    copies = member.groupBy("key").agg(F.min("vec_id").alias("first"))
    rows = member.join(per_key.join(copies, "key"), "key")
    return rows.select("vec_id", F.coalesce("class_id", "first").alias("class_id"), "n_links", "n_equal").union(alone)


def near_vectors(vectors: DataFrame, cosine: float = COSINE, most_centers: int = 4096, copies: str = "least", block_rows: int = BLOCK_ROWS) -> DataFrame:
    """(vec_a, vec_b, cosine, equal_vectors): pairs vec_a < vec_b with cosine similarity of at least `cosine`.

    copies: 'all' gives every pair; with 'least' only the least vec_id of equal vectors is paired with other vectors, and
    each of the others with the least alone."""
    if copies not in ("least", "all"):
        raise ValueError("copies is least or all")
    reps, member, _ = _distinct(vectors, cosine)
    one = member if copies == "all" else member.groupBy("key").agg(F.min("vec_id").alias("vec_id"))
    found = _each_width(reps, cosine, most_centers, block_rows)
    a, b = one.toDF("key", "vec_a"), one.toDF("key", "vec_b")
    equal = a.join(member.toDF("key", "vec_b"), "key").where("vec_a < vec_b").select("vec_a", "vec_b", F.lit(1.0).alias("cosine"), F.lit(True).alias("equal_vectors")).distinct()
    if found is None:
        return equal
    near = found.join(a.toDF("key_a", "vec_a"), "key_a").join(b.toDF("key_b", "vec_b"), "key_b").where("vec_a <> vec_b")
    near = near.select(F.least("vec_a", "vec_b").alias("vec_a"), F.greatest("vec_a", "vec_b").alias("vec_b"), F.round("cosine", 6).alias("cosine"), F.lit(False).alias("equal_vectors"))
    # only a vec_id with several vectors can give the same row twice
    several = cut(one.groupBy("vec_id").agg(F.count(F.lit(1)).alias("c")).where("c > 1"))
    return (near if several.isEmpty() else near.distinct()).union(equal)


def _search(reps: DataFrame, width: int, cosine: float, most_centers: int, block_rows: int, links: bool = False) -> DataFrame:
    """(key_a, key_b, cosine) of the distinct vectors (vec_id, v, weight), all of `width` components; with `links`
    (key, other, n): the weights of a vector's partners in one block, in sum, and one it is joined to, over any steps."""
    spark, limit = reps.sparkSession, sqrt(max(0.0, 2 - 2 * cosine))
    kind = np.float32 if reps.schema["v"].dataType.elementType.simpleString() == "float" else np.float64
    m = min(most_centers, max(1, ceil(reps.count() / block_rows)))
    rows = reps.select("v").orderBy(F.xxhash64("v"), "vec_id").limit(m).collect()  # centres: bounded by most_centers
    centers = np.array([r[0] for r in rows], np.float64).reshape(-1, width)
    centers = np.unique(_unit(centers), axis=0) if len(rows) else centers
    shared = spark.sparkContext.broadcast(centers)

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raw, c = _rows(b.column("v"), width, kind), shared.value
            home, gap = np.empty(len(raw), np.int32), np.empty(len(raw))
            step = max(1, BLOCK // max(1, len(c)))
            for i in range(0, len(raw), step):
                d = np.maximum(2 - 2 * (_unit(raw[i : i + step]) @ c.T), 0)
                home[i : i + step] = d.argmin(1)
                gap[i : i + step] = np.sqrt(d[np.arange(len(d)), home[i : i + step]])
            yield pa.RecordBatch.from_arrays([b.column("vec_id"), _packed(raw), b.column("weight"), pa.array(home), pa.array(gap)], ["vec_id", "v", "weight", "home", "gap"])

    placed = cut(reps.select("vec_id", "v", "weight").mapInArrow(assign, "vec_id long, v binary, weight long, home int, gap double"))
    radius, units = np.full(max(1, len(centers)), -1.0), np.zeros(max(1, len(centers)), np.int64)
    for h, r, n in placed.groupBy("home").agg(F.max("gap"), F.count(F.lit(1))).collect():  # a row a centre
        radius[h], units[h] = r, -(-n // block_rows)
    cells = spark.sparkContext.broadcast((radius, units, np.cumsum(units) - units))

    def visit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """(unit, visitor, vec_id, v, weight): each vector in its own block of residents, and as a visitor of all blocks with
        lower numbers that it may have partners in."""
        for b in batches:
            c, (r, blocks, first) = shared.value, cells.value
            x, home = _unit(_unpacked(b.column("v"), width, kind)), b.column("home").to_numpy()
            own = b.column("vec_id").to_numpy() % np.maximum(blocks[home], 1)
            step = max(1, VISITS // max(1, int(blocks.sum())))  # a vector may visit every block: batches stay small
            for i in range(0, len(x), step):
                h, o = home[i : i + step], own[i : i + step]
                d = np.sqrt(np.maximum(2 - 2 * (x[i : i + step] @ c.T), 0))
                near = (d <= r + limit + EPS) & (r >= 0) & (np.arange(len(c)) < h[:, None])
                row, cell = np.nonzero(near)
                count = np.concatenate([o, blocks[cell]])  # blocks before the own one, and all blocks of other cells
                start = np.concatenate([first[h], first[cell]])
                at = np.repeat(np.concatenate([np.arange(len(h)), row]), count)
                unit = np.repeat(start, count) + np.arange(len(at)) - np.repeat(np.cumsum(count) - count, count)
                unit, at = np.concatenate([first[h] + o, unit]), np.concatenate([np.arange(len(h)), at])
                visitor, take = np.arange(len(at)) >= len(h), pa.array(at + i)
                yield pa.RecordBatch.from_arrays([pa.array(unit), pa.array(visitor), *(b.column(k).take(take) for k in ("vec_id", "v", "weight"))], ["unit", "visitor", "vec_id", "v", "weight"])

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come sorted by unit, residents first: one block of residents is held, visitors stream past it."""
        unit, ids, held, weights, tree, tally = None, [], [], [], None, None

        def settle() -> Iterator[pa.RecordBatch]:
            nonlocal ids, held, weights, tree, tally
            ids, held, weights = np.concatenate(ids), np.concatenate(held), np.concatenate(weights)
            tree, tally = CoverTree(held), Tally(weights) if links else None
            for k in range(0, len(held), CHUNK):
                yield from pairs(ids[k : k + CHUNK], held[k : k + CHUNK], weights[k : k + CHUNK], k)

        def pairs(i2: np.ndarray, x2: np.ndarray, w2: np.ndarray, own: int | None = None) -> Iterator[pa.RecordBatch]:
            """own: the first of the residents that x2 are, if they are residents."""
            p, q = dual_pairs(tree, CoverTree(x2), limit)
            if own is not None:
                p, q = p[ids[p] < i2[q]], q[ids[p] < i2[q]]
            visits = Visits(len(i2)) if links else None
            for k in range(0, len(p), PAIRS):
                u, v = p[k : k + PAIRS], q[k : k + PAIRS]
                sim = (held[u] * x2[v]).sum(1)
                u, v, sim = u[sim >= cosine - 1e-9], v[sim >= cosine - 1e-9], sim[sim >= cosine - 1e-9]
                if not links:
                    yield pa.RecordBatch.from_arrays([pa.array(np.minimum(ids[u], i2[v])), pa.array(np.maximum(ids[u], i2[v])), pa.array(sim)], ["key_a", "key_b", "cosine"])
                elif own is None:
                    tally.visited(u, v, w2, visits)
                else:
                    tally.inside(u, own + v)
            if links and own is None and (seen := np.flatnonzero(visits.first >= 0)).size:
                yield linked(i2[seen], ids[visits.first[seen]], visits.count[seen])

        def linked(keys: np.ndarray, others: np.ndarray, count: np.ndarray) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(keys), pa.array(others), pa.array(count)], ["key", "other", "n"])

        def close() -> Iterator[pa.RecordBatch]:
            if unit is not None and tree is None:
                yield from settle()
            if tally is not None and (some := np.flatnonzero(tally.count)).size:
                yield linked(ids[some], ids[tally.root[some]], tally.count[some])

        for b in batches:
            at, guest = b.column("unit").to_numpy(), b.column("visitor").to_numpy(zero_copy_only=False)
            own, x, w = b.column("vec_id").to_numpy(), _unit(_unpacked(b.column("v"), width, kind)), b.column("weight").to_numpy()
            edges = np.flatnonzero((at[1:] != at[:-1]) | (guest[1:] != guest[:-1])) + 1
            for lo, hi in zip([0, *edges.tolist()], [*edges.tolist(), len(at)]):
                if lo == hi:
                    continue
                if at[lo] != unit:
                    yield from close()
                    unit, ids, held, weights, tree, tally = at[lo], [], [], [], None, None
                if not guest[lo]:
                    ids.append(own[lo:hi])
                    held.append(x[lo:hi])
                    weights.append(w[lo:hi])
                    continue
                if not len(ids):  # no vector fell into this block
                    continue
                if tree is None:
                    yield from settle()
                for k in range(lo, hi, CHUNK):
                    e = min(k + CHUNK, hi)
                    yield from pairs(own[k:e], x[k:e], w[k:e])
        yield from close()

    met = placed.mapInArrow(visit, "unit long, visitor boolean, vec_id long, v binary, weight long")
    return met.repartition("unit").sortWithinPartitions("unit", "visitor").mapInArrow(meet, "key long, other long, n long" if links else "key_a long, key_b long, cosine double")
