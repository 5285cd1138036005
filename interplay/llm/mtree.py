"""Exact top-k by integer inner product, with an M-tree searched best first.

Inner product is no metric, so every vector x gets one more coordinate, sqrt(R^2 - |x|^2) with R the largest norm of its
length; a query gets 0 there.  The squared Euclidean distance is then |q|^2 + R^2 - 2 <q, x>: nearest means largest product.
The tree's pages hold routing entries (pivot, covering radius, distance to the parent's pivot, child page) or objects
(distance to the parent's pivot).  A page's entries are first held against |d(q, parent) - d(entry, parent)| - radius,
which costs no distance; only what passes is computed.  Bounds carry a slack for rounding; scores are integers.

The root is shared: at most CELLS pivots, to the nearest of which every vector goes, with the least and the largest distance of a cell's
vectors to its pivot.  Each cell is a subtree, or several of at most BLOCK_ROWS vectors.  A query first searches its nearest cell, and
with the distance of its k-th best from there only the cells that can still hold a better one.  `computed` counts distances.

Components become floor(1024 * x); vectors whose products could leave the whole numbers that doubles and 64 bits hold raise an
error.  Vectors null, empty or holding null or non-finite components take no part; a zero vector does.  Vectors of each length are
searched among themselves.  Ties go to the smaller vec_id; repeated rows are candidates of each other.  An empty table gives an empty result.
"""

from __future__ import annotations

import heapq
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.durable import dropped
from . import vectors
from .common import written

SCALE, TOP, PAGE = 1024, 10, 48
#: Pivots of the shared root, rows a cell has on the average before there are so many, and rows of a subtree.
CELLS, CELL_ROWS, BLOCK_ROWS = 1024, 512, 8192
PAGES = "block string, page int, leaf boolean, ids array<long>, firsts array<long>, coords array<double>, radius array<double>, to_parent array<double>, child array<int>"
FOUND = "qgid long, gid long, first long, score long, computed long"


def lifted(x: np.ndarray, reach: float | None = None) -> np.ndarray:
    """Integer vectors with the coordinate that makes their squared norms equal to `reach`, or to the largest."""
    sq = (x.astype(float) ** 2).sum(1)
    return np.hstack([x, np.sqrt(np.maximum((sq.max(initial=0.0) if reach is None else reach) - sq, 0))[:, None]])


def build(points: np.ndarray, capacity: int = PAGE, seed: int = 5) -> list[tuple]:
    """Pages (leaf, members, radii, distances to the parent's pivot, children); page 0 is the root, without a parent.

    Bulk loading: points gather around sampled pivots until they fit a page; where no pivot parts them, as with copies of one
    point, they are dealt out evenly.
    """
    rng = np.random.default_rng(seed)
    pages: list[tuple] = []

    def dist(a: np.ndarray, pivot: int | None) -> np.ndarray:
        return np.zeros(len(a)) if pivot is None else np.sqrt(((points[a] - points[pivot]) ** 2).sum(1))

    todo = [(np.arange(len(points)), None, -1, -1)]
    while todo:
        members, pivot, parent, slot = todo.pop()
        at = len(pages)
        if parent >= 0:
            pages[parent][4][slot] = at
        if len(members) <= capacity:
            pages.append((True, members, np.zeros(len(members)), dist(members, pivot), np.full(len(members), -1)))
            continue
        k = min(capacity, -(-len(members) // (capacity // 2)))
        pivots = rng.choice(members, k, replace=False)
        sq = (points[members] ** 2).sum(1)[:, None] - 2 * points[members] @ points[pivots].T + (points[pivots] ** 2).sum(1)
        near = sq.argmin(1)
        if np.bincount(near, minlength=k).max() > 0.9 * len(members):
            near = np.arange(len(members)) * k // len(members)
        groups = [members[near == g] for g in range(k)]
        groups = [(int(p), g) for p, g in zip(pivots, groups, strict=True) if len(g)]
        heads = np.array([p for p, _ in groups])
        pages.append((False, heads, np.array([dist(g, p).max() for p, g in groups]), dist(heads, pivot), np.full(len(groups), -1)))
        todo += [(g, p, at, i) for i, (p, g) in enumerate(groups)]
    return pages


class Tree:
    """The pages of one block, ready to be searched."""

    def __init__(self, table: pa.Table):
        order = np.argsort(table.column("page").to_numpy())
        rows = table.select(["leaf", "ids", "firsts", "coords", "radius", "to_parent", "child"]).take(pa.array(order)).to_pydict()
        self.pages = []
        for leaf, ids, firsts, coords, radius, up, child in zip(*rows.values(), strict=True):
            m = np.array(coords).reshape(len(ids), -1)
            self.pages.append((leaf, np.array(ids), np.array(firsts), m, m[:, :-1].astype(np.int64), np.array(radius), np.array(up), child))

    def nearest(self, q: np.ndarray, top: int, limit: float = np.inf) -> tuple[list[tuple[int, int, int]], int]:
        """The best (score, first, id) within `limit`, best first; how many distances it took."""
        if not self.pages:
            return [], 0
        reach = float((self.pages[0][3][0] ** 2).sum())  # R^2
        point = np.append(q.astype(float), 0.0)
        scores, firsts, ids = (np.zeros(0, np.int64) for _ in range(3))
        computed = 0
        heap: list[tuple[float, int, float]] = [(0.0, 0, np.nan)]
        while heap:
            least, at, parent = heapq.heappop(heap)
            if least > limit:
                break
            leaf, names, early, coords, whole, radius, up, child = self.pages[at]
            ask = np.arange(len(names)) if np.isnan(parent) else np.flatnonzero(np.abs(parent - up) - radius <= limit)
            computed += len(ask)
            if leaf:
                scores, firsts, ids = np.append(scores, whole[ask] @ q), np.append(firsts, early[ask]), np.append(ids, names[ask])
                if len(scores) > top:
                    keep = np.lexsort((firsts, -scores))[:top]
                    scores, firsts, ids = scores[keep], firsts[keep], ids[keep]
                if len(scores) == top:
                    limit = min(limit, within(q, reach, int(scores.min())))
            else:
                d = np.sqrt(((coords[ask] - point) ** 2).sum(1))
                for i, x, lo in zip(ask, d, np.maximum(d - radius[ask], 0), strict=True):
                    if lo <= limit:
                        heapq.heappush(heap, (float(lo), child[i], float(x)))
        if np.isfinite(limit):  # what is beyond the limit is of no use to the caller
            near = scores >= (float((q.astype(float) ** 2).sum()) + reach - limit**2) / 2 - 1
            scores, firsts, ids = scores[near], firsts[near], ids[near]
        order = np.lexsort((firsts, -scores))
        return [(int(scores[i]), int(firsts[i]), int(ids[i])) for i in order], computed


def within(q: np.ndarray, reach: float, score: int) -> float:
    """The distance of an object with that score, and a slack for rounding."""
    own = float((q.astype(float) ** 2).sum())
    far = math.sqrt(max(own + reach - 2.0 * float(score), 0.0))
    return far + 1e-6 * (1 + far) + 1e-6 * math.sqrt(own + reach)


def subtrees(rows: DataFrame, capacity: int = PAGE) -> DataFrame:
    """PAGES of each block of rows (block, gid, first, v, reach)."""

    def pages(table: pa.Table) -> pa.Table:
        table = table.sort_by([("first", "ascending"), ("gid", "ascending")])
        ids, firsts = table.column("gid").to_numpy(), table.column("first").to_numpy()
        points = lifted(vectors.matrix(table.column("v"), "int64"), table.column("reach")[0].as_py())
        made = build(points, capacity)
        cols: list[list] = [[] for _ in range(9)]
        for i, (leaf, members, radius, up, child) in enumerate(made):
            for col, x in zip(cols, (table.column("block")[0].as_py(), i, leaf, ids[members], firsts[members], points[members].ravel(), radius, up, child.astype("int32")), strict=True):
                col.append(x)
        kinds = [pa.string(), pa.int32(), pa.bool_(), pa.list_(pa.int64()), pa.list_(pa.int64()), *[pa.list_(pa.float64())] * 3, pa.list_(pa.int32())]
        return pa.table([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["block", "page", "leaf", "ids", "firsts", "coords", "radius", "to_parent", "child"])

    return rows.groupBy("block").applyInArrow(pages, PAGES)


class Root:
    """By length of vector: the squared largest norm, and the lifted pivots."""

    def __init__(self, reach: dict[int, float], pivots: dict[int, np.ndarray]):
        self.reach, self.pivots = reach, pivots

    def distances(self, x: np.ndarray, own: bool = False) -> np.ndarray:
        """From each of the vectors (lifted if they are entries, own) to each pivot of their length."""
        d = x.shape[1]
        points = lifted(x, self.reach[d]) if own else np.hstack([x, np.zeros((len(x), 1))])
        p = self.pivots[d]
        sq = (points**2).sum(1)[:, None] - 2 * points @ p.T + (p**2).sum(1)
        return np.sqrt(np.maximum(sq, 0))


def root(whole: DataFrame, cells: int = CELLS, cell_rows: int = CELL_ROWS) -> Root:
    """At most `cells` rows of each length are pivots, taken by a hash, one for cell_rows rows while there are fewer."""
    norm = F.aggregate("v", F.lit(0.0), lambda a, c: a + c.cast("double") * c.cast("double"))
    stats = whole.groupBy("dim").agg(F.count(F.lit(1)).alias("n"), F.max(norm).alias("reach"), F.max(F.aggregate("v", F.lit(0.0), lambda a, c: F.greatest(a, F.abs(c.cast("double"))))).alias("most")).collect()  # a row per length
    for r in stats:
        if r["reach"] >= 2.0**62 or r["most"] >= 2.0**52:
            raise ValueError("components are too large for exact products")
    order = Window.partitionBy("dim").orderBy(F.xxhash64("gid", F.lit(3)), "gid")
    wanted = {r["dim"]: min(cells, -(-r["n"] // cell_rows)) for r in stats}
    taken = whole.select("dim", "gid", "v").withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= cells).select("dim", "_r", "v").orderBy("dim", "_r").toArrow()
    dims, rank = taken.column("dim").to_numpy(), taken.column("_r").to_numpy()
    reach = {r["dim"]: r["reach"] for r in stats}
    return Root(reach, {d: lifted(vectors.matrix(taken.column("v").filter(pa.array((dims == d) & (rank <= n))), "int64"), reach[d]) for d, n in wanted.items()})


def celled(whole: DataFrame, made: Root) -> DataFrame:
    """gid, first, dim, v, reach, cell and far, the distance to the cell's pivot."""
    shared = whole.sparkSession.sparkContext.broadcast(made)

    def run(batches):
        for batch in batches:
            dims = batch.column(2).to_numpy()
            for d in np.unique(dims):
                some = batch.filter(pa.array(dims == d))
                far = shared.value.distances(vectors.matrix(some.column(3), "int64"), own=True)
                near = far.argmin(1)
                yield pa.RecordBatch.from_arrays([*some.columns, pa.array(np.full(len(near), shared.value.reach[int(d)])), pa.array(near.astype(np.int32)), pa.array(far[np.arange(len(near)), near])], names=["gid", "first", "dim", "v", "reach", "cell", "far"])

    return whole.select("gid", "first", "dim", "v").mapInArrow(run, "gid long, first long, dim int, v array<long>, reach double, cell int, far double")


def aimed(asked: DataFrame, made: Root, spans: dict[int, np.ndarray], first: bool) -> DataFrame:
    """gid, v, lim, dim, cell, tried: the cells that each asked entry is to search.

    first: the nearest cell, without a limit.  Otherwise all others whose least possible distance is within the entry's limit.  spans has by
    length, for each cell, the least and the largest distance to the pivot.
    """
    shared = asked.sparkSession.sparkContext.broadcast((made, spans))

    def run(batches):
        made_, spans_ = shared.value
        for batch in batches:
            dims = batch.column(1).to_numpy()
            for d in np.unique(dims):
                some = batch.filter(pa.array(dims == d))
                far, span = made_.distances(vectors.matrix(some.column(2), "int64")), spans_[int(d)]
                low = np.maximum(np.maximum(far - span[:, 1], span[:, 0] - far), 0)
                low[:, span[:, 1] < 0] = np.inf  # nothing is nearest to that pivot
                lim = some.column(3).to_numpy()
                home = np.where(np.isinf(low), np.inf, far).argmin(1)
                go = np.zeros(low.shape, bool)
                if first:
                    go[np.arange(len(home)), home] = True
                else:
                    go = ~np.isinf(low) & (low * (1 - 1e-9) <= lim[:, None])
                    go[np.arange(len(home)), home] = False
                row, cell = np.nonzero(go)
                yield pa.RecordBatch.from_arrays([some.column(0).take(pa.array(row)), some.column(2).take(pa.array(row)), pa.array(lim[row]), some.column(1).take(pa.array(row)), pa.array(cell.astype(np.int32)), pa.array(np.full(len(row), far.shape[1] if first else 0, np.int64))], names=["gid", "v", "lim", "dim", "cell", "tried"])

    return asked.select("gid", "dim", "v", "lim").mapInArrow(run, "gid long, v array<long>, lim double, dim int, cell int, tried long")


def search(vectors_: DataFrame, top: int = TOP, every: int = 100, id_: str = "vec_id", vector: str = "embedding", scale: int = SCALE, cells: int = CELLS, cell_rows: int = CELL_ROWS, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """query_id, rank, vec_id, score of each query's best rows, and computed, the number of distances that its entry took."""
    whole_number = lambda c: F.floor(c * F.lit(float(scale))).cast("long")
    rows = vectors.valid_rows(vectors_, id_, vector, whole_number, zero=True)
    whole, asked, queries = vectors.entries(rows, every, top)
    made = root(whole, cells, cell_rows)
    placed = written(celled(whole, made), "cells")
    sizes = placed.groupBy("dim", "cell").agg(F.count(F.lit(1)).alias("n"), F.min("far").alias("lo"), F.max("far").alias("hi"))
    sizes = written(sizes, "spans")
    spans = {d: np.tile([0.0, -1.0], (len(p), 1)) for d, p in made.pivots.items()}
    for r in sizes.collect():  # at most `cells` rows a length
        spans[r["dim"]][r["cell"]] = r["lo"], r["hi"]
    parts = F.broadcast(sizes.select("dim", "cell", F.ceil(F.col("n") / block_rows).cast("int").alias("blocks")))
    name = F.format_string("%d/%d/%d", "dim", "cell", "part")
    blocks = placed.join(parts, ["dim", "cell"]).withColumn("part", F.pmod(F.xxhash64("gid"), F.col("blocks")).cast("int"))
    pages = written(subtrees(blocks.select(name.alias("block"), "gid", "first", "v", "reach")), "mtree")
    dropped(placed)

    def run(table: pa.Table, ask: pa.Table) -> pa.Table:
        cols: list[list] = [[] for _ in range(5)]
        if table.num_rows and ask.num_rows:
            tree = Tree(table)
            for q, lim, tried, v in zip(*(ask.column(c).to_pylist() for c in ("gid", "lim", "tried")), vectors.matrix(ask.column("v"), "int64"), strict=True):
                found, computed = tree.nearest(v, top + 1, lim)
                for i, (score, first, gid) in enumerate(found or [(None, None, None)]):
                    for col, x in zip(cols, (q, gid, first, score, 0 if i else computed + tried), strict=True):
                        col.append(x)
        return pa.table([pa.array(c, pa.int64()) for c in cols], names=["qgid", "gid", "first", "score", "computed"])

    def met(asks: DataFrame) -> DataFrame:
        each = asks.join(parts, ["dim", "cell"]).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        return written(vectors.meet(pages, each.select(name.alias("block"), "gid", "v", "lim", "tried"), run, FOUND), "met")

    order = (F.desc("score"), F.asc("first"))
    near = met(aimed(asked.withColumn("lim", F.lit(float("inf"))), made, spans, True))
    known = vectors.best(near.where("gid is not null"), top + 1, *order).groupBy("qgid").agg(F.min("score").alias("least"), F.count(F.lit(1)).alias("k"))
    own = F.aggregate("v", F.lit(0.0), lambda a, c: a + c.cast("double") * c.cast("double"))
    reaches = F.create_map(*[F.lit(x) for d, r in made.reach.items() for x in (d, r)]) if made.reach else F.lit(None).cast("map<int,double>")
    both = own + F.try_element_at(reaches, F.col("dim"))
    far = F.sqrt(F.greatest(both - 2 * F.col("least"), F.lit(0.0)))
    lim = F.when(F.col("k") > top, far + 1e-6 * (1 + far) + 1e-6 * F.sqrt(both)).otherwise(F.lit(float("inf")))
    far_off = met(aimed(asked.join(known.withColumnRenamed("qgid", "gid"), "gid", "left").withColumn("lim", lim), made, spans, False))
    found = near.unionByName(far_off)
    taken = found.groupBy("qgid").agg(F.sum("computed").alias("about"))
    hits = vectors.best(found.where("gid is not null").drop("computed"), top + 1, *order).join(taken, "qgid")
    return vectors.answers(queries, written(hits, "hits"), whole, top, falling=True).withColumnRenamed("about", "computed")
