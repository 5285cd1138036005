"""Language of every word by a linear-chain conditional random field, and of every text by its words.

A word's features are its letter n-grams, its affixes and its place in a lexicon of training words; neighbouring words
are tied by learned transitions, so that code-switched stretches are labelled as stretches.  Forward-backward gives each
word its chance of each language; a text's language is the one with the largest share of them, and that share is its score.

The field is trained, by gradients of the conditional likelihood, on texts of known language cut into stretches and
spliced in random order.  At most about FIT_ROWS texts of each language are taken, by a hash of doc_id; everything is
computed on whole texts.  Documents with crc32(doc_id) mod 5 = 0 are held out.

Words are runs of letters, digits and non-ASCII characters; those of digits only have no say.  Nulls: a null text, or one without
a letter, is `und` with score 0; a null lang takes no part in training.  Repeated rows are labelled alike.  Without
training rows every text is `und`.  Forward-backward runs over blocks, so that the longest text costs its length.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from . import hashing
from .common import need, text_of, unused

FIT_ROWS = 800
LEXICON = 60_000
BLOCK = 32
#: Bytes of text that are labelled at once, or one longer text.
CHUNK_BYTES = 256 << 10
UNKNOWN = "und"
_TRI, _AFFIX = 1 << 17, 1 << 16


@dataclass
class Parsed:
    """Words of some texts: begin and end in `raw`, where each text's words begin, and the features."""

    a: np.ndarray
    b: np.ndarray
    starts: np.ndarray
    two: np.ndarray
    three: np.ndarray
    affixes: list[np.ndarray]
    names: np.ndarray
    lettered: np.ndarray


def parse(column: pa.Array, i: int, j: int) -> Parsed:
    """Feature numbers of the words of texts i..j-1; n-gram numbers are by byte position, and 0 outside words."""
    ends = np.frombuffer(column.buffers()[1], np.int32 if pa.types.is_string(column.type) else np.int64)[column.offset + i : column.offset + j + 1].astype(np.int64)
    body = hashing._FOLD[np.frombuffer(column.buffers()[2], np.uint8)[ends[0] : ends[-1]]] if ends[-1] > ends[0] else np.zeros(0, np.uint8)
    ends = ends - ends[0]
    raw = np.concatenate((np.zeros(4, np.uint8), np.insert(body, ends[1:-1], 0), np.zeros(4, np.uint8)))  # texts end as words do
    limits = ends + np.concatenate((np.arange(len(ends) - 1), [len(ends) - 2])) + 4
    limits[0] = 0
    word = raw != 0
    a = np.flatnonzero(word[1:] & ~word[:-1]) + 1
    b = np.flatnonzero(word[:-1] & ~word[1:]) + 1
    r = raw.astype(np.int64)
    two, three = np.zeros(len(raw), np.int32), np.zeros(len(raw), np.int32)
    two[1:] = (r[:-1] << 8 | r[1:]) * word[1:]
    three[1:-1] = ((r[:-2] * 0x9E3779B1 + r[1:-1] * 0x85EBCA6B + r[2:] * 0xC2B2AE35 >> 7) % (_TRI - 1) + 1) * word[1:-1]
    affixes = []
    for at in ((a, a + 1, a + 2), (b - 1, b - 2, b - 3), (a, a + 1, a + 2, a + 3), (b - 1, b - 2, b - 3, b - 4)):
        h = np.zeros(len(a), np.int64)
        for x in at:
            h = h * 0x01000193 + np.where((x >= a) & (x < b), r[x], 0) + 7
        affixes.append((h & 0x7FFFFFFFFFFFFFFF) % _AFFIX)
    total = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum(raw.astype(np.uint64) * hashing._power(len(raw), hashing._P), out=total[1:])
    names = hashing.mixed((total[b] - total[a]) * hashing._power(len(raw), hashing._P_INV)[a])
    digits = np.concatenate(([0], np.cumsum((raw >= 48) & (raw <= 57))))
    return Parsed(a, b, np.searchsorted(a, limits, "left"), two, three, affixes, names, digits[b] - digits[a] < b - a)


@dataclass
class Field:
    """The trained field: weights by feature number and language, and the transition weights."""

    langs: list[str]
    two: np.ndarray
    three: np.ndarray
    affixes: list[np.ndarray]
    slots: np.ndarray  # lexicon hashes, open-addressed by their low bits
    lexicon: np.ndarray  # row 0: words that are not in it
    moves: np.ndarray

    def places(self, names: np.ndarray) -> np.ndarray:
        """Row of each word in the lexicon."""
        n = len(self.slots)
        at = (names % np.uint64(n)).astype(np.int64)
        out = np.zeros(len(names), np.int64)
        for step in range(4):
            k = (at + step) % n
            out = np.where((out == 0) & (self.slots[k] == names), k + 1, out)
        return out

    def scores(self, p: Parsed) -> np.ndarray:
        """Emission scores of each word and language."""
        total = np.zeros((len(p.two) + 1, len(self.langs)))
        np.cumsum(self.two[p.two] + self.three[p.three], axis=0, out=total[1:])
        out = (total[p.b] - total[p.a]) / np.sqrt(p.b - p.a)[:, None]
        for w, x in zip(self.affixes, p.affixes, strict=True):
            out += w[x]
        out += self.lexicon[self.places(p.names)]
        out[~p.lettered] = 0
        return out


def posteriors(scores: np.ndarray, starts: np.ndarray, moves: np.ndarray, block: int = BLOCK, pairs: bool = False):
    """Chance of each state at each position of sequences that begin at `starts` (the last number is the end).

    Blocks of positions are first folded into matrices, all at once; these carry the forward and backward vectors from
    block to block; then all blocks run inside.  With pairs, also the expected number of each transition.
    """
    n, k = scores.shape
    if not n:
        return (np.zeros((0, k)), np.zeros((k, k))) if pairs else np.zeros((0, k))
    psi = np.exp(np.clip(scores - scores.max(1, keepdims=True), -40, 0))
    step = np.exp(moves - moves.max())
    size = np.diff(starts)
    blocks = -(-size // block)
    own = np.repeat(np.arange(len(size)), blocks)
    first = np.concatenate(([0], np.cumsum(blocks)))[:-1]
    rank = np.arange(len(own)) - first[own]
    begin = starts[:-1][own] + rank * block
    length = np.minimum(block, starts[1:][own] - begin)
    at = begin[:, None] + np.arange(block)
    there = np.arange(block) < length[:, None]
    e = np.where(there[:, :, None], psi[np.minimum(at, n - 1)], 1.0)
    fold = np.broadcast_to(np.eye(k), (len(own), k, k)).copy()
    for s in range(block):
        new = (fold.reshape(-1, k) @ step).reshape(-1, k, k) * e[:, s, None, :]
        new /= new.sum((1, 2), keepdims=True)
        fold = np.where(there[:, s, None, None], new, fold)
    into, out = np.full((len(own), k), 1.0 / k), np.full((len(own), k), 1.0 / k)
    live = np.flatnonzero(blocks > 1)
    for r in range(1, int(blocks.max())):
        live = live[blocks[live] > r]
        v = np.einsum("ij,ijk->ik", into[first[live] + r - 1], fold[first[live] + r - 1])
        into[first[live] + r] = v / v.sum(1, keepdims=True)
    for r in range(int(blocks.max()) - 1, 0, -1):
        live = np.flatnonzero(blocks > r)
        v = np.einsum("ijk,ik->ij", fold[first[live] + r], out[first[live] + r])
        out[first[live] + r - 1] = v / v.sum(1, keepdims=True)
    forward = np.empty((len(own), block, k))
    v = into
    for s in range(block):
        new = (v @ step) * e[:, s]
        v = np.where(there[:, s, None], new / new.sum(1, keepdims=True), v)
        forward[:, s] = v
    both = np.empty_like(forward)
    expected = np.zeros((k, k))
    v = out
    for s in range(block - 1, -1, -1):
        g = forward[:, s] * v
        both[:, s] = g / g.sum(1, keepdims=True)
        back = e[:, s] * v
        if pairs:
            before = forward[:, s - 1] if s else into
            m = before[:, :, None] * step * back[:, None, :]
            m /= m.sum((1, 2), keepdims=True)
            expected += m[there[:, s] & ((rank > 0) | (s > 0))].sum(0)
        new = back @ step.T
        v = np.where(there[:, s, None], new / new.sum(1, keepdims=True), v)
    result = np.empty((n, k))
    result[at[there]] = both[there]
    return (result, expected) if pairs else result


def train(texts: list[str], labels: list[str], lexicon: int = LEXICON, epochs: int = 3, rate: float = 0.15, batch_bytes: int = 400_000, seed: int = 7) -> Field | None:
    langs = sorted(set(labels))
    if not langs:
        return None
    rng = np.random.default_rng(seed)
    order = rng.permutation(len(texts))
    column = pa.array([texts[i] for i in order], pa.large_string())
    y = np.array([langs.index(labels[i]) for i in order])
    k = len(langs)
    ranges = list(hashing.chunks(column, batch_bytes))
    names, n = np.unique(np.concatenate([parse(column, i, j).names for i, j in ranges]), return_counts=True)
    frequent = names[np.argsort(-n, kind="stable")][: min(lexicon, int((n >= 3).sum()))]
    slots = np.zeros(max(64, 4 * len(frequent)), np.uint64)
    for x in frequent:
        for s in range(4):
            at = (int(x) + s) % len(slots) if s == 0 else (int(x) % len(slots) + s) % len(slots)
            if not slots[at]:
                slots[at] = x
                break
    f = Field(langs, np.zeros((1 << 16, k)), np.zeros((_TRI, k)), [np.zeros((_AFFIX, k)) for _ in range(4)], slots, np.zeros((len(slots) + 1, k)), np.zeros((k, k)))
    tables = [f.two, f.three, *f.affixes, f.lexicon, f.moves]
    past = [np.full(t.shape, 1e-3) for t in tables]
    for _ in range(epochs):
        for c in rng.permutation(len(ranges)):
            p = parse(column, *ranges[c])
            if not len(p.a):
                continue
            label = np.repeat(y[ranges[c][0] : ranges[c][1]], np.diff(p.starts))
            fresh = rng.random(len(label)) < 1 / 25
            fresh[p.starts[:-1][np.diff(p.starts) > 0]] = True
            stretch = np.cumsum(fresh) - 1
            spliced = np.argsort(rng.permutation(stretch[-1] + 1)[stretch], kind="stable")
            seq = np.append(np.arange(0, len(label), 128), len(label))
            gold = label[spliced]
            post, expected = posteriors(f.scores(p)[spliced], seq, f.moves, pairs=True)
            error = np.empty((len(label), k))
            error[spliced] = np.eye(k)[gold] - post
            error[~p.lettered] = 0
            inside = np.ones(len(gold), bool)
            inside[seq[:-1]] = False
            here = np.flatnonzero(inside)
            seen = np.bincount(gold[here - 1] * k + gold[here], minlength=k * k).reshape(k, k)
            by_byte = np.zeros((len(p.two), k))
            spread = np.repeat(np.arange(len(p.a)), p.b - p.a)
            where = np.arange(len(spread)) - np.concatenate(([0], np.cumsum(p.b - p.a)))[:-1][spread] + p.a[spread]
            by_byte[where] = (error / np.sqrt(p.b - p.a)[:, None])[spread]
            indexes = [(p.two, by_byte), (p.three, by_byte), *((x, error) for x in p.affixes), (f.places(p.names), error)]
            gradients = [np.stack([np.bincount(x, g[:, l], minlength=len(t)) for l in range(k)], 1) for (x, g), t in zip(indexes, tables, strict=False)] + [seen - expected]
            for t, h, g in zip(tables, past, gradients, strict=True):
                g = g / len(label) * 100 - 1e-4 * t
                h += g * g
                t += rate * g / np.sqrt(h)
            f.two[0] = f.three[0] = 0
            f.lexicon[0] = 0
    for name in ("two", "three", "lexicon"):
        setattr(f, name, getattr(f, name).astype(np.float32))
    f.affixes = [x.astype(np.float32) for x in f.affixes]
    return f


def held_out(key: str = "doc_id") -> Column:
    return F.crc32(F.coalesce(F.col(key).cast("string"), F.lit("")).cast("binary")) % 5 == 0


def learn(docs: DataFrame, fit_rows: int = FIT_ROWS) -> Field | None:
    """A field from a bounded sample: about fit_rows whole texts of each language, at most twice as many, none of them held out.

    It is fitted in a single task of an executor; the driver only passes the few MB of weights on.
    """
    need(docs, "doc_id", "text", "lang")
    rows = docs.where(~held_out() & F.col("lang").isNotNull() & F.col("text").isNotNull())
    share = rows.groupBy("lang").agg((F.lit(float(fit_rows)) / F.count(F.lit(1))).alias("share"))
    u = F.pmod(F.xxhash64("doc_id", F.lit(11)), F.lit(1 << 30)) / float(1 << 30)
    sample = rows.join(F.broadcast(share), "lang").where(u < F.col("share")).select(F.xxhash64("doc_id", "text").alias("h"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    # a text or doc_id that is repeated without end still fills no more than as many rows again
    most = Window.partitionBy("lang").orderBy("h", "text")
    sample = sample.withColumn("_r", F.row_number().over(most)).where(F.col("_r") <= 2 * fit_rows).drop("_r")

    def fit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        texts, labels = [], []
        for batch in batches:
            texts += batch.column(1).to_pylist()
            labels += batch.column(2).to_pylist()
        if (found := train(texts, labels)) is not None:
            yield pa.RecordBatch.from_arrays([pa.array([pickle.dumps(found)], pa.binary())], names=["field"])

    got = sample.repartition(1).sortWithinPartitions("h", "text", "lang").mapInArrow(hashing.lean(fit), "field binary").collect()
    return pickle.loads(got[0]["field"]) if got else None


def _shares(column: pa.Array, i: int, j: int, field: Field) -> np.ndarray:
    """Share of each language among the words of each text."""
    p = parse(column, i, j)
    weight = p.lettered.astype(float)
    post = posteriors(field.scores(p), p.starts, field.moves) * weight[:, None]
    sums = np.concatenate((np.zeros((1, post.shape[1])), np.cumsum(post, 0)))
    n = np.concatenate(([0.0], np.cumsum(weight)))
    return (sums[p.starts[1:]] - sums[p.starts[:-1]]) / np.maximum(n[p.starts[1:]] - n[p.starts[:-1]], 1e-9)[:, None]


def predicted(rows: DataFrame, field: Field | None, text: str = "text") -> DataFrame:
    """rows with lang_pred and score, in place of columns of these names."""
    rows = rows.drop("lang_pred", "score")
    letter, body = unused(rows, "_letter", "_text")
    known = rows.withColumns({letter: F.coalesce(F.col(text).rlike(r"\p{L}"), F.lit(False)), body: text_of(text)})
    if field is None:
        return rows.withColumns({"lang_pred": F.lit(UNKNOWN), "score": F.lit(0.0)})
    schema = T.StructType([*rows.schema.fields, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])
    shared = rows.sparkSession.sparkContext.broadcast(field)  # a few MB, whatever the input

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = shared.value
        names = np.array(f.langs, object)
        for batch in batches:
            column, letters = batch.column(batch.num_columns - 1), batch.column(batch.num_columns - 2)
            for i, j in hashing.chunks(column, CHUNK_BYTES):
                share = _shares(column, i, j, f)
                some = letters.slice(i, j - i).to_numpy(zero_copy_only=False) & (share.sum(1) > 0)
                best = share.argmax(1)
                score = np.where(some, np.clip(share.max(1), 0, 1), 0.0)
                own = [batch.column(c).slice(i, j - i) for c in range(batch.num_columns - 2)]
                yield pa.RecordBatch.from_arrays([*own, pa.array(np.where(some, names[best], UNKNOWN), pa.string()), pa.array(score)], names=schema.names)

    return known.mapInArrow(hashing.lean(run), schema)


def word_labels(docs: DataFrame, field: Field) -> DataFrame:
    """doc_id, word (number from 0), begin and end (bytes within the folded text), lang, chance: the labels of code-switched text."""
    shared = docs.sparkSession.sparkContext.broadcast(field)
    schema = T.StructType([docs.schema["doc_id"], *(T.StructField(n, T.IntegerType()) for n in ("word", "begin", "end")), T.StructField("lang", T.StringType()), T.StructField("chance", T.DoubleType())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f = shared.value
        names = np.array(f.langs, object)
        for batch in batches:
            for i in range(batch.num_rows):
                p = parse(batch.column(1), i, i + 1)
                post = posteriors(f.scores(p), p.starts, f.moves)
                n = len(p.a)
                ints = [pa.array(x.astype("int32")) for x in (np.arange(n), p.a - 4, p.b - 4)]
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(np.full(n, i))), *ints, pa.array(names[post.argmax(1)] if n else [], pa.string()), pa.array(post.max(1) if n else [], pa.float64())], names=schema.names)

    return docs.select("doc_id", text_of().alias("text")).mapInArrow(hashing.lean(run), schema)


def label_documents(docs: DataFrame, fit_rows: int = FIT_ROWS) -> DataFrame:
    field = learn(docs, fit_rows)
    return predicted(docs.select("doc_id", held_out().alias("held_out"), "text"), field).drop("text")


def kept(docs: DataFrame, least: float = 0.35, fit_rows: int = FIT_ROWS) -> DataFrame:
    """The documents with a language that has a fair share of the words, with the columns of docs; code-switched ones stay."""
    field = learn(docs, fit_rows)
    rows = docs.select(F.struct(*docs.columns).alias("_doc"), F.col("text"))
    return predicted(rows, field).where((F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least)).select("_doc.*")
