"""Nearest neighbours by score-aware quantisation: four-bit table scans, exact reranking, and an exact check of what the codes leave open.

The nearest x to q has the largest <q, x> - |x|^2 / 2, both taken from the mean of the sample.  The product is read from tables: each
vector is cut into short subspaces, each coded by one of 16 centers (four bits), and a query needs 16 table entries a subspace.
Centers and codes minimise a loss in which the residual's part parallel to the vector weighs ETA times the rest, since it is that
part which shifts large products; |x|^2 / 2 is kept exactly.  The RERANK best entries of a block by the tables are measured on the
original vectors in double precision.  An entry is no nearer to q than its code is, less the length of its residual, which is kept; so
all entries that this bound does not put beyond the nearest measured are measured too.  The codes decide how much work that is, not
what is found: the answer is exact on any rows.

Centers are fitted on at most SAMPLE rows of each length of vector, taken by a hash; every row is indexed, and every code is scanned by
each of the stated queries, in blocks.  Vectors null, empty, zero or holding null or non-finite components take no part; vectors of each
length are searched among themselves.  Ties go to the smaller vec_id; repeated rows are candidates of each other.  An empty
table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from . import vectors
from .common import written

CENTERS, WIDTH, SAMPLE, TOP, RERANK = 16, 2, 4096, 10, 160
#: Rows of a block at most, and components.
BLOCK_ROWS, BLOCK_SIZE = 1 << 16, 1 << 22
THRESHOLD = 0.2


def eta(dim: int, threshold: float = THRESHOLD) -> float:
    """Weight of the parallel residual for queries whose cosine with the vector is at least the threshold."""
    return max(1.0, (dim - 1) * threshold**2 / (1 - threshold**2))


class Codec:
    """Centers of each subspace, with coding and table look-up."""

    def __init__(self, dim: int, width: int = WIDTH, threshold: float = THRESHOLD):
        self.cuts = [(s, min(s + width, dim)) for s in range(0, dim, width)]
        self.eta = eta(dim, threshold)
        self.mean = np.zeros(dim)
        self.centers: list[np.ndarray] = []

    def fit(self, x: np.ndarray, rounds: int = 6, seed: int = 3) -> Codec:
        rng = np.random.default_rng(seed)
        n = len(x)
        self.centers = []
        self.mean = x.mean(0)
        x = x - self.mean
        for a, b in self.cuts:
            c = x[rng.choice(n, CENTERS, replace=n < CENTERS), a:b].copy()
            for _ in range(8):
                near = ((x[:, None, a:b] - c) ** 2).sum(2).argmin(1)
                for j in range(CENTERS):
                    if (near == j).any():
                        c[j] = x[near == j, a:b].mean(0)
            self.centers.append(c)
        unit = x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)
        place = np.cumsum([0] + [CENTERS * (b - a) for a, b in self.cuts])
        for _ in range(rounds):
            codes = self.encode(x + self.mean)
            u, count, linear = np.zeros((n, place[-1])), np.zeros(place[-1]), np.zeros(place[-1])
            for s, (a, b) in enumerate(self.cuts):  # least squares for all centers at once
                for w in range(b - a):
                    at = place[s] + codes[:, s] * (b - a) + w
                    u[np.arange(n), at] = unit[:, a + w]
                    np.add.at(count, at, 1.0)
                    np.add.at(linear, at, x[:, a + w])
            normal = (self.eta - 1) * (u.T @ u)
            normal[np.diag_indices_from(normal)] += count + 1e-6
            old = np.concatenate([c.ravel() for c in self.centers])
            new = np.linalg.solve(normal, linear + (self.eta - 1) * (u.T @ np.linalg.norm(x, axis=1)) + 1e-6 * old)
            new = np.where((count > 0) & np.isfinite(new), new, old)
            self.centers = [new[place[s] : place[s + 1]].reshape(CENTERS, b - a) for s, (a, b) in enumerate(self.cuts)]
        return self

    def encode(self, x: np.ndarray, rounds: int = 2) -> np.ndarray:
        """Codes by coordinate descent: plain nearest centers first, then subspace by subspace under the full loss."""
        x = x - self.mean
        norm = np.maximum(np.linalg.norm(x, axis=1), 1e-300)
        unit = x / norm[:, None]
        codes = np.stack([((x[:, None, a:b] - c) ** 2).sum(2).argmin(1) for (a, b), c in zip(self.cuts, self.centers, strict=True)], 1)
        if self.eta == 1:
            return codes
        dots = [unit[:, a:b] @ c.T for (a, b), c in zip(self.cuts, self.centers, strict=True)]  # what each center adds along x
        row = np.arange(len(x))
        along = norm - sum(d[row, codes[:, s]] for s, d in enumerate(dots))  # parallel residual
        for _ in range(rounds):
            for s, ((a, b), c) in enumerate(zip(self.cuts, self.centers, strict=True)):
                par = (along + dots[s][row, codes[:, s]])[:, None] - dots[s]
                pick = (((x[:, None, a:b] - c) ** 2).sum(2) + (self.eta - 1) * par**2).argmin(1)
                along = par[row, pick]
                codes[:, s] = pick
        return codes

    def decoded(self, codes: np.ndarray) -> np.ndarray:
        """The vectors that codes stand for, from the mean."""
        return np.hstack([c[codes[:, s]] for s, c in enumerate(self.centers)])

    def packed(self, codes: np.ndarray) -> np.ndarray:
        """Two codes a byte."""
        codes = codes.astype(np.uint8)
        if codes.shape[1] % 2:
            codes = np.hstack([codes, np.zeros((len(codes), 1), np.uint8)])
        return codes[:, 0::2] << 4 | codes[:, 1::2]

    def tables(self, q: np.ndarray) -> np.ndarray:
        """For each byte of a code, <q, x> of its two subspaces: a sum of two 16-entry tables."""
        q = q - self.mean
        small = [c @ q[a:b] for (a, b), c in zip(self.cuts, self.centers, strict=True)]
        if len(small) % 2:
            small.append(np.zeros(CENTERS))
        return np.stack([(h[:, None] + lo).ravel() for h, lo in zip(small[0::2], small[1::2], strict=True)])


def codecs(whole: DataFrame, sample: int = SAMPLE) -> dict[int, Codec]:
    """A codec for each length of vector."""
    order = Window.partitionBy("dim").orderBy(F.xxhash64("gid", F.lit(2)), "gid")
    taken = whole.select("dim", "gid", "v").withColumn("_r", F.row_number().over(order)).where(F.col("_r") <= sample)
    out: dict[int, Codec] = {}
    table = taken.select("dim", "v").orderBy("dim").toArrow()  # at most `sample` rows a length
    dims = table.column("dim").to_numpy()
    for d in np.unique(dims):
        x = vectors.matrix(table.column("v").filter(pa.array(dims == d)), "float64")
        out[int(d)] = Codec(int(d)).fit(x)
    return out


def index(whole: DataFrame, fitted: dict[int, Codec], block_rows: int = BLOCK_ROWS) -> DataFrame:
    """block, dim, gid, first, v, half, coded, off, code of every entry: half its square, half its code's, and the length of the residual.

    A block has entries of one length, and at most about block_rows of them.
    """
    shared = whole.sparkSession.sparkContext.broadcast(fitted)
    most = F.least(F.lit(block_rows), F.greatest(F.lit(1), F.floor(F.lit(BLOCK_SIZE) / F.col("dim"))))
    sizes = whole.groupBy("dim").agg(F.ceil(F.count(F.lit(1)) / most).cast("int").alias("blocks"))
    part = F.pmod(F.xxhash64("gid"), F.col("blocks")).cast("int")
    rows = whole.join(F.broadcast(sizes), "dim").select(F.format_string("%d/%d", "dim", part).alias("block"), "dim", "gid", "first", "v")

    def encode(batches):
        for batch in batches:
            dims = batch.column(1).to_numpy()
            for d in np.unique(dims):
                some = batch.filter(pa.array(dims == d))
                x, codec = vectors.matrix(some.column(4), "float64"), shared.value[int(d)]
                codes, x = codec.encode(x), x - codec.mean
                y = codec.decoded(codes)
                numbers = [pa.array(n) for n in ((x**2).sum(1) / 2, (y**2).sum(1) / 2, np.linalg.norm(x - y, axis=1))]
                code = pa.array([r.tobytes() for r in codec.packed(codes)], pa.binary())
                yield pa.RecordBatch.from_arrays([*some.columns, *numbers, code], names=[*batch.schema.names, "half", "coded", "off", "code"])

    return rows.mapInArrow(encode, "block string, dim int, gid long, first long, v array<double>, half double, coded double, off double, code binary")


def distances(x: np.ndarray, q: np.ndarray) -> np.ndarray:
    return np.sqrt(((x - q) ** 2).sum(1))


def scanned(table: pa.Table, asked: pa.Table, fitted: dict[int, Codec], rerank: int, keep: int) -> pa.Table:
    """qgid, gid, first, score: the `keep` entries of a block that are nearest to each query, ties to the smaller first."""
    cols: list[list[np.ndarray]] = [[np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0)]]
    if table.num_rows and asked.num_rows:
        codec = fitted[table.column("dim")[0].as_py()]
        gids, first, half, coded, off = (table.column(c).to_numpy() for c in ("gid", "first", "half", "coded", "off"))
        vectors_ = vectors.matrix(table.column("v"), "float64")
        codes = np.ascontiguousarray(np.frombuffer(b"".join(table.column("code").to_pylist()), np.uint8).reshape(len(gids), -1).T)
        shift = np.linalg.norm(codec.mean)
        for q, x in zip(asked.column("gid").to_pylist(), vectors.matrix(asked.column("v"), "float64"), strict=True):
            product = np.zeros(len(gids))
            for t, c in zip(codec.tables(x), codes, strict=True):
                product += t[c]
            score = product - half
            near = np.argpartition(-score, rerank)[:rerank] if len(score) > rerank else np.arange(len(score))
            d = distances(vectors_[near], x)
            if len(score) > rerank:
                limit = np.partition(d, keep - 1)[keep - 1] if len(d) >= keep else np.inf
                square = ((x - codec.mean) ** 2).sum()
                reach = limit + off + 1e-12 * (2 * np.linalg.norm(x) + shift + limit)  # with room for rounding
                open_ = ~(square + 2 * (coded - product) > reach**2 + 1e-12 * (square + 2 * coded))  # not a number: open, too
                open_[near] = False
                more = np.flatnonzero(open_)
                near, d = np.append(near, more), np.append(d, distances(vectors_[more], x))
            best = np.lexsort((first[near], d))[:keep]
            for col, y in zip(cols, (np.full(len(best), q), gids[near[best]], first[near[best]], d[best]), strict=True):
                col.append(y)
    return pa.table({n: np.concatenate(c) for n, c in zip(("qgid", "gid", "first", "score"), cols, strict=True)})


def search(vectors_: DataFrame, top: int = TOP, every: int = 100, rerank: int = RERANK, id_: str = "vec_id", vector: str = "embedding", block_rows: int = BLOCK_ROWS) -> DataFrame:
    """query_id, rank, vec_id, score (Euclidean distance) of each query's nearest rows."""
    rows = vectors.valid_rows(vectors_, id_, vector, lambda c: c, zero=False)
    whole, asked, queries = vectors.entries(rows, every, top)
    fitted = codecs(whole)
    coded = written(index(whole, fitted, block_rows), "codes")
    blocks = coded.select("dim", "block").distinct()
    shared = rows.sparkSession.sparkContext.broadcast(fitted)

    def run(table: pa.Table, ask: pa.Table) -> pa.Table:
        return scanned(table, ask, shared.value, rerank, top + 1)

    found = vectors.meet(coded, asked.join(F.broadcast(blocks), "dim").select("block", "gid", "v"), run, "qgid long, gid long, first long, score double")
    hits = written(vectors.best(found, top + 1, F.asc("score"), F.asc("first")).withColumn("about", F.lit(0)), "hits")
    return vectors.answers(queries, hits.drop("first"), whole, top, falling=False).drop("about")
