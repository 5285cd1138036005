"""Quality by hierarchical empirical Bayes: a document's own evidence on top of what its site leads one to expect.

A logistic model of the text, of its shape (symbols, capitals, variety of words, ...) and of its hashed words and word pairs, is fitted to
labelled documents and gives each document a calibrated chance of being good.  Grouped sums of these chances give every host and every path
of a host a posterior mean; sparse ones are shrunk, paths towards their host and hosts towards the global mean, with
prior strengths that the method of moments takes from all groups.  A document's odds are then its own evidence times
the prior odds of its path, from the path's and host's other documents only; it is kept at THRESHOLD or more.

The model is fitted on at most SAMPLE labelled rows, taken by a hash of doc_id, in one task; everything else covers all rows.
Nulls: a null text is empty, a null host or path is a site of its own, labels that are null or for unknown documents
take no part.  Empty texts have no evidence and follow their site.  Repeated rows are judged alike; of a doc_id with several texts
the model sees the one with the smallest hash.  Without labels of both kinds there is no evidence against any document, and all are kept.
"""

from __future__ import annotations

import math
import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.durable import dropped
from . import hashing
from .common import lookup, need, text_of, written

SAMPLE = 10_000
#: Bits of the tables of hashed words and word pairs.
WORD_BITS, PAIR_BITS = 15, 16
THRESHOLD = 0.5
EVIDENCE_LIMIT = 12.0
#: Classes of bytes: 1 symbol, 2 ASCII capital, 3 stop, 4 digit, 5 line feed, 6 follows in a character, 7 blank.
_CLASS = np.zeros(256, np.uint8)
for _c, _of in ((1, b"#$%&*!|@^~<>=+{}[]\\_`"), (2, bytes(range(65, 91))), (3, b".,;:?"), (4, b"0123456789"), (5, b"\n"), (6, bytes(range(128, 192))), (7, b" \t\r")):
    _CLASS[list(_of)] = _c
SHAPES = 10


def shapes(column: pa.Array, i: int, j: int) -> tuple[np.ndarray, np.ndarray]:
    """Features of texts i..j-1, each near 0..1 whatever the length, and which texts hold more than blanks."""
    ends = np.frombuffer(column.buffers()[1], np.int32 if pa.types.is_string(column.type) else np.int64)[column.offset + i : column.offset + j + 1].astype(np.int64)
    raw = np.frombuffer(column.buffers()[2], np.uint8)[ends[0] : ends[-1]] if ends[-1] > ends[0] else np.zeros(0, np.uint8)
    ends = ends - ends[0]
    kind = _CLASS[raw]
    count = np.zeros((8, len(ends) - 1))
    for c in range(1, 8):
        sums = np.concatenate(([0], np.cumsum(kind == c, dtype=np.int64)))
        count[c] = sums[ends[1:]] - sums[ends[:-1]]
    size = np.maximum(np.diff(ends) - count[6], 1)
    words, starts = hashing.words(column, i, j, _BLANKS)
    n = np.maximum(np.diff(starts), 1)
    text = np.repeat(np.arange(len(starts) - 1), np.diff(starts))
    order = np.lexsort((words, text))
    w, t = words[order], text[order]
    fresh = np.append(True, (w[1:] != w[:-1]) | (t[1:] != t[:-1])) if len(w) else np.zeros(0, bool)
    kinds = np.bincount(t[fresh], minlength=len(n)).astype(float)
    up = count[2] / size
    out = np.stack([
        np.sqrt(count[1] / size), np.sqrt(up), up, np.sqrt(count[3] / size), count[4] / size, np.sqrt(count[5] / size),
        np.log(kinds + 1) / np.log(n + 1.0),  # falls slowly with length in prose, fast in repetition
        kinds / n, np.minimum(size / n, 30) / 10, np.log(n) / 10,
    ], 1)
    return out, np.diff(ends) > count[7] + count[5]


#: Words here are what blanks part.
_BLANKS = np.arange(256, dtype=np.uint8)
_BLANKS[[0, 9, 10, 13, 32]] = 0


def _site(host: str, path: str) -> list[Column]:
    return [F.coalesce(F.col(c).cast("string"), F.lit("\0")).alias(n) for c, n in ((host, "host"), (path, "path"))]


def grams(words: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of the words, and of the pairs that they make with the words before them; a text's first word has pair 0."""
    U = np.uint64
    pair = np.zeros(len(words), np.int64)
    if len(words):
        pair[1:] = (hashing.mixed(words[:-1] * U(0x9E3779B97F4A7C15) + words[1:]) >> U(64 - PAIR_BITS)).astype(np.int64)
        pair[starts[:-1][starts[:-1] < starts[1:]]] = 0
    return (words >> U(64 - WORD_BITS)).astype(np.int64), pair


@dataclass
class Model:
    """Log odds of a text: mix . (1, by shape, by words); prior is the share of good rows it was fitted on, weights may be none."""

    weights: np.ndarray
    center: np.ndarray
    scale: np.ndarray
    bias: float
    word: np.ndarray
    pair: np.ndarray
    mix: np.ndarray
    prior: float

    def by_shape(self, f: np.ndarray) -> np.ndarray:
        return self.bias + ((f - self.center) / self.scale) @ self.weights

    def by_words(self, words: np.ndarray, starts: np.ndarray) -> np.ndarray:
        one, two = grams(words, starts)
        total = np.concatenate(([0.0], np.cumsum(self.word[one] + self.pair[two])))
        return (total[starts[1:]] - total[starts[:-1]]) / np.sqrt(np.maximum(np.diff(starts), 1))

    def evidence(self, column: pa.Array, i: int, j: int) -> np.ndarray:
        """Log odds that each of the texts i..j-1 adds to the prior; 0 without a text."""
        f, some = shapes(column, i, j)
        if not len(self.weights):
            return np.zeros(j - i)
        z = np.stack([np.ones(j - i), self.by_shape(f), self.by_words(*hashing.words(column, i, j))], 1) @ self.mix - _logit(self.prior)
        return np.where(some, np.clip(z, -EVIDENCE_LIMIT, EVIDENCE_LIMIT), 0.0)


def _logit(p: float) -> float:
    return math.log(p / (1 - p))


def _newton(x: np.ndarray, y: np.ndarray, ridge: float, rounds: int = 40, start: np.ndarray | None = None) -> np.ndarray:
    """Ridge logistic regression by Newton steps, towards `start`; the first column is 1."""
    w = np.zeros(x.shape[1]) if start is None else start.copy()
    goal, pen = w.copy(), np.r_[1e-9 if start is None else ridge, np.full(x.shape[1] - 1, ridge)]
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p) + 1e-9)[:, None]).T @ x + np.diag(pen), x.T @ (y - p) - pen * (w - goal))
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


def fit(texts: pa.Array, y: np.ndarray, ridge: float = 1.0, epochs: int = 8, rate: float = 0.1, batch: int = 256, seed: int = 5) -> Model:
    """The shape by Newton steps; words and pairs by adaptive gradients on four fifths of the rows, on top of the shape; the mix of both on the other fifth."""
    none = np.zeros(0)
    if not len(y) or y.min() == y.max():
        return Model(none, none, none, 0.0, none, none, none, 0.5 if not len(y) else min(max(float(y.mean()), 0.001), 0.999))
    parts = [(shapes(texts, i, j), hashing.words(texts, i, j)) for i, j in hashing.chunks(texts, 1 << 18)]
    f, some = (np.concatenate([p[0][k] for p in parts]) for k in (0, 1))
    words = np.concatenate([p[1][0] for p in parts])
    size = np.concatenate([np.diff(p[1][1]) for p in parts])
    starts = np.append(0, np.cumsum(size))
    held = (np.arange(len(y)) % 5 == 4) & some
    learn = np.flatnonzero(~held & some)
    if not len(learn) or y[learn].min() == y[learn].max():
        held, learn = np.zeros(len(y), bool), np.arange(len(y))
    center, scale = f[learn].mean(0), f[learn].std(0) + 1e-9
    z = np.hstack([np.ones((len(f), 1)), (f - center) / scale])
    w = _newton(z[learn], y[learn], ridge)
    offset, rng = z @ w, np.random.default_rng(seed)
    one, two = grams(words, starts)
    tables, past = [np.zeros(1 << WORD_BITS), np.zeros(1 << PAIR_BITS)], [np.full(1 << WORD_BITS, 1e-2), np.full(1 << PAIR_BITS, 1e-2)]
    for _ in range(epochs):
        order = rng.permutation(learn)
        for s in range(0, len(order), batch):
            rows = order[s : s + batch]
            own = np.repeat(np.arange(len(rows)), size[rows])
            at = np.arange(len(own)) - np.repeat(np.cumsum(size[rows]) - size[rows], size[rows]) + np.repeat(starts[rows], size[rows])
            unit = 1 / np.sqrt(np.maximum(size[rows], 1))
            score = np.bincount(own, tables[0][one[at]] + tables[1][two[at]], len(rows)) * unit + offset[rows]
            error = (y[rows] - 1 / (1 + np.exp(-np.clip(score, -30, 30)))) * unit
            for t, h, k in zip(tables, past, (one, two), strict=True):
                g = np.bincount(k[at], error[own], len(t)) - 1e-3 * t
                h += g * g
                t += rate * g / np.sqrt(h)
    model = Model(w[1:], center, scale, float(w[0]), tables[0].astype(np.float32), tables[1].astype(np.float32), np.array([0.0, 1.0, 1.0]), float(y.mean()))
    if held.any() and y[held].min() < y[held].max():
        x = np.stack([np.ones(len(y)), offset, model.by_words(words, starts)], 1)
        model.mix = _newton(x[held], y[held], ridge, start=model.mix)
    return model


def train(docs: DataFrame, labels: DataFrame, label: str = "quality", sample: int = SAMPLE) -> Model:
    """The model of a bounded sample of labelled texts, fitted in a task of an executor; the driver passes some hundred KB on."""
    known = labels.where(F.col(label).isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.min(F.col(label).cast("int")).alias("y"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    texts = docs.select("doc_id", text_of().alias("text")).join(F.broadcast(chosen), "doc_id")
    rows = texts.groupBy("doc_id", "y").agg(F.min_by("text", F.xxhash64("text")).alias("text")).select(F.xxhash64("doc_id").alias("at"), "doc_id", "text", "y")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches) if (batches := list(batches)) else None
        if table is None:
            return
        text = table.column(2).cast(pa.large_string()).combine_chunks()
        text = text.chunk(0) if isinstance(text, pa.ChunkedArray) else text
        model = fit(text, (table.column(3).to_numpy() > 0).astype(float))
        yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(model)], pa.binary())], names=["model"])

    got = rows.repartition(1).sortWithinPartitions("at", "doc_id").mapInArrow(hashing.lean(run), "model binary").collect()
    return pickle.loads(got[0]["model"]) if got else fit(pa.array([], pa.large_string()), np.zeros(0))


def weighed(rows: DataFrame, model: Model) -> DataFrame:
    """rows (the last column a text) with text_evidence in place of the text."""
    schema = T.StructType([*rows.schema.fields[:-1], T.StructField("text_evidence", T.DoubleType())])
    shared = rows.sparkSession.sparkContext.broadcast(model)  # of a fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column(batch.num_columns - 1)
            for i, j in hashing.chunks(column, 1 << 18):
                z = shared.value.evidence(column, i, j)
                yield pa.RecordBatch.from_arrays([*(c.slice(i, j - i) for c in batch.columns[:-1]), pa.array(z)], names=schema.names)

    return rows.mapInArrow(hashing.lean(run), schema)


@dataclass(frozen=True)
class Prior:
    """The global mean, and how many rows the mean above is worth to a host and to a path."""

    mean: float
    host: float
    path: float


def site_posteriors(chances: DataFrame) -> tuple[DataFrame, Prior]:
    """host, path, n, s, hn, hs (rows and sums of p of the path and of its host), and the prior, from rows with host, path and p."""
    paths = written(chances.groupBy("host", "path").agg(F.count(F.lit(1)).alias("n"), F.sum("p").alias("s")), "sites")
    hosts = written(paths.groupBy("host").agg(F.sum("n").alias("hn"), F.sum("s").alias("hs")), "hosts")
    total = hosts.agg(F.sum("hn").alias("n"), F.sum("hs").alias("s"), F.count(F.lit(1)).alias("k"), F.sum(F.col("hn") * F.col("hn") / 1.0).alias("nn"), F.sum(F.col("hs") * F.col("hs") / F.col("hn")).alias("ss")).first()
    joined = written(paths.join(hosts, "host"), "posteriors")
    if not total["n"]:
        return joined, Prior(0.5, 1.0, 1.0)
    n = total["n"]
    m = min(max(total["s"] / n, 1e-4), 1 - 1e-4)
    inner = joined.agg(F.sum(F.col("s") * F.col("s") / F.col("n") - 2 * F.col("s") * F.col("hs") / F.col("hn") + F.col("n") * F.pow(F.col("hs") / F.col("hn"), 2)).alias("ss"), F.count(F.lit(1)).alias("k"), F.sum(F.col("n") * F.col("n") / F.col("hn")).alias("nn")).first()
    dropped(paths, hosts)
    return joined, Prior(m, _strength(total["ss"] - n * m * m, total["k"] - 1, n - total["nn"] / n, m), _strength(inner["ss"], inner["k"] - total["k"], n - inner["nn"], m))


def _strength(between: float, freedom: float, spread: float, m: float) -> float:
    """Prior rows that a mean is worth: the method of moments for groups of Bernoulli rows, kept within 1 and a million."""
    var = (between - freedom * m * (1 - m)) / spread if spread > 0 else 0.0
    return min(max(m * (1 - m) / var - 1, 1.0), 1e6) if var > 0 else 1e6


def judged(rows: DataFrame, sites: DataFrame, prior: Prior, total: int, threshold: float) -> DataFrame:
    """rows, which have host, path, text_evidence and p, with site means (of all other rows), quality and keep."""
    bounded = lambda c: F.least(F.greatest(F.col(c), F.lit(1e-4)), F.lit(1 - 1e-4))
    m, a, b = F.lit(prior.mean), F.lit(prior.host), F.lit(prior.path)
    return (
        lookup(rows, sites, ["host", "path"], "n", total)
        .withColumn("global_mean", m)
        .withColumn("host_mean", F.greatest(F.col("hs") - F.col("p") + a * m, F.lit(0.0)) / (F.col("hn") - 1 + a))
        .withColumn("path_mean", F.greatest(F.col("s") - F.col("p") + b * F.col("host_mean"), F.lit(0.0)) / (F.col("n") - 1 + b))
        .withColumn("quality", 1 / (1 + F.exp(-(F.col("text_evidence") + F.log(bounded("path_mean")) - F.log(1 - bounded("path_mean"))))))
        .withColumn("keep", F.col("quality") >= threshold)
    )


def _judged(rows: DataFrame, docs: DataFrame, labels: DataFrame, threshold: float) -> DataFrame:
    """rows (with host, path and, last, a text) judged; texts are read once for the model's sample and once for the evidence."""
    need(labels, "doc_id", "quality")
    model = train(docs, labels)
    odds = F.col("text_evidence") + F.lit(_logit(model.prior))
    weighty = written(weighed(rows, model).withColumn("p", 1 / (1 + F.exp(-odds))), "evidence")
    sites, prior = site_posteriors(weighty)
    return judged(weighty, sites, prior, weighty.count(), threshold)


def classify(docs: DataFrame, labels: DataFrame, host: str = "source", path: str = "lang", threshold: float = THRESHOLD) -> DataFrame:
    """One row per document: doc_id, host, path, text_evidence, site means, quality, keep."""
    need(docs, "doc_id", "text", host, path)
    rows = docs.select("doc_id", *_site(host, path), text_of().alias("text"))
    return _judged(rows, docs, labels, threshold).select(
        "doc_id", F.nullif("host", F.lit("\0")).alias("host"), F.nullif("path", F.lit("\0")).alias("path"), "text_evidence", "global_mean", "host_mean", "path_mean", "quality", "keep"
    )


def kept(docs: DataFrame, labels: DataFrame, host: str = "source", path: str = "lang", threshold: float = THRESHOLD) -> DataFrame:
    """The documents that are kept, with the columns of docs."""
    need(docs, "doc_id", "text", host, path)
    rows = docs.select(F.struct(*docs.columns).alias("_doc"), *_site(host, path), text_of().alias("_text"))
    return _judged(rows, docs, labels, threshold).where("keep").select("_doc.*")
