"""Near duplicates by Order MinHash, verified by banded alignment.

Each text's k-mers are runs of K words, labelled with how often they have occurred before in the text.  Every one of SKETCHES
hash functions picks the PICKS labelled k-mers with the smallest hashes and keeps them in text order; two texts share such
an ordered pick, a mark, with a probability that follows their edit similarity, not just their sets.  Texts that share a mark are
candidates; candidates are aligned word by word within a band, and linked if 1 - distance / length of the longer is at least
SIMILARITY.  Classes are the connected components of the links.

Recall: with edits scattered at random a pair at word similarity s keeps some s to the power K of its k-mers, J = s^K / (2 - s^K) of both
texts', and is a candidate but for (1 - J^PICKS)^SKETCHES: at s = 0.80, 0.85 and 0.90 by calculation 86 %, 98 % and over 99.9 % are found, and more where
edits stand together.  Texts of few words lose most of their runs of K with a single edit, so those of at most FEW words are
sketched by SHORT_K-mers instead; texts a little longer, up to what can align with such a text, have both kinds of marks.

Equal texts are one node, so copies are never expanded into pairs.  A text is first aligned with the first text of a bucket with which it shares
most marks; then each class that is left in a bucket by one of its texts with the bucket's first text.  Pairs of a bucket that are still in
different classes are then aligned too; pairs within a class already need none.  A large bucket of many classes comes of a passage or a phrase in many unlike texts.  All its pairs are compared
too, block by block and without a row for each: by how many words two texts can have in common at all, and those with enough of them by alignment.

Words are runs of letters, digits and non-ASCII characters, ASCII letters folded.  Texts of fewer than K words have one
k-mer, all their words.  Nulls: a null text is empty; empty texts and those without a word are classes of equal texts.
Repeated rows share a class.  A null doc_id stays a row and names a class only if all its doc_ids are null.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..sources.durable import dropped
from . import hashing
from .common import field, lookup, need, text_of, tidied, unused, written

K, SKETCHES, PICKS, SIMILARITY = 5, 48, 2, 0.8
#: Texts of at most FEW words are sketched by runs of SHORT_K words.
FEW, SHORT_K, SHORT_SKETCHES = 50, 2, 24
#: A bucket with more open pairs than this for each of its texts is compared in blocks of about BLOCK texts, by how many words fall in each of BINS bins.
DIRECT, BLOCK, BLOCK_WORDS, BINS, PLANES = 16, 1024, 1 << 20, 512, 4
#: Number of bins by which words are told common or rare, as a power of two.
WORD_BITS = 16
#: Size of the bit table of wanted texts, as a power of two.
FILTER_BITS = 24


def labelled(words: np.ndarray, starts: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the occurrence-labelled k-mers of each text, and where each text's k-mers begin."""
    U = np.uint64
    n = np.diff(starts)
    count = np.where(n > 0, np.maximum(1, n - k + 1), 0)
    begins = np.concatenate(([0], np.cumsum(count)))
    text = np.repeat(np.arange(len(n)), count)
    at = starts[:-1][text] + np.arange(begins[-1]) - begins[:-1][text]
    end = starts[1:][text]
    out = np.zeros(len(at), U)
    for j in range(k):
        inside = at + j < end
        out = out * U(0x100000001B3) + np.where(inside, words[np.minimum(at + j, len(words) - 1)], U(0)) if len(at) else out
    out = hashing.mixed(out)
    order = np.lexsort((out, text))
    fresh = np.ones(len(order), bool)
    fresh[1:] = (out[order][1:] != out[order][:-1]) | (text[order][1:] != text[order][:-1])
    run = np.arange(len(order)) - np.maximum.accumulate(np.where(fresh, np.arange(len(order)), 0))
    seen = np.zeros(len(order), U)
    seen[order] = run.astype(U)
    return hashing.mixed(out + seen * U(0x9E3779B97F4A7C15)), begins


def sketch(words: np.ndarray, starts: np.ndarray, k: int = K, sketches: int = SKETCHES, picks: int = PICKS) -> np.ndarray:
    """One signed 64-bit number per text with words and hash function: the hash of the ordered pick."""
    return picked(*labelled(words, starts, k), sketches, picks)


def picked(mers: np.ndarray, begins: np.ndarray, sketches: int, picks: int) -> np.ndarray:
    """The marks from the k-mers of each text; 0 for a text without any."""
    U = np.uint64
    some = np.flatnonzero(np.diff(begins))
    out = np.zeros((len(begins) - 1, sketches), U)
    if not len(some):
        return out.view(np.int64)
    first, size = begins[:-1][some], np.diff(begins)[some]
    low = U((1 << len(mers).bit_length()) - 1)  # a k-mer's place stands in the low bits of its hash, so that a minimum tells both
    place, top = np.arange(len(mers), dtype=U), U(2**64 - 1)
    seeds = hashing.mixed(np.arange(1, 2 * sketches + 1, dtype=U))
    for s in range(sketches):
        v = (mers ^ seeds[2 * s]) * (seeds[2 * s + 1] | U(1))
        v ^= v >> U(32)
        v *= U(0x94D049BB133111EB)
        v &= ~low
        v |= place
        places = np.full((len(some), picks), len(mers))
        for p in range(picks):
            more = size > p
            places[more, p] = (np.minimum.reduceat(v, first) & low).astype(np.int64)[more]
            v[places[more, p]] = top
        places.sort(axis=1)
        name = np.full(len(some), U(s + 1))
        for p in range(picks):
            name = hashing.mixed(name * U(31) + np.where(places[:, p] < len(mers), mers[np.minimum(places[:, p], len(mers) - 1)], U(7)))
        out[some, s] = name
    return out.view(np.int64)


def banded_distance(a: np.ndarray, b: np.ndarray, most: int) -> int:
    """Edit distance (insert, delete, replace) of two word sequences if it is at most `most`, else most + 1.

    Only the diagonals within the band are computed; the differences along a column of the band are two bit vectors
    of a Python integer.  The band starts at what the words that only one of the two has ask for, and doubles until the distance fits in it.
    """
    a, b = np.asarray(a), np.asarray(b)
    if len(a) > len(b):
        a, b = b, a
    m, n = len(a), len(b)
    if n - m > most:
        return most + 1
    other = np.flatnonzero(a != b[:m])
    i = int(other[0]) if len(other) else m
    a, b = a[i:], b[i:]
    m, n = len(a), len(b)
    other = np.flatnonzero(a[::-1] != b[::-1][:m])
    j = int(other[0]) if len(other) else m
    a, b = a[: m - j], b[: n - j]
    m, n = len(a), len(b)
    if not m:
        return n
    both, at = np.unique(np.concatenate((a, b)), return_inverse=True)
    least = n - int(np.minimum(np.bincount(at[:m], minlength=len(both)), np.bincount(at[m:], minlength=len(both))).sum())
    if least > most:
        return most + 1
    where: dict[int, int] = {}
    for i, x in enumerate(at[:m].tolist()):
        where[x] = where.get(x, 0) | 1 << i
    rest = at[m:].tolist()
    k = min(most, max(8, n - m, least + least // 4 + 2))
    while (d := _in_band(where, m, rest, k)) > k and k < most:
        k = min(most, 2 * k)
    return min(d, most + 1)


def _in_band(where: dict[int, int], m: int, b: list[int], k: int) -> int:
    full, bottom = (1 << (2 * k + 1)) - 1, 1 << (2 * k)
    up, down = full & ~((1 << k) - 1), 0
    d = min(k, m)
    for j, x in enumerate(b, 1):
        hit = where.get(x, 0)
        hit = (hit << (k + 1 - j) if j <= k + 1 else hit >> (j - k - 1)) & full
        diagonal = (((hit & up) + up) ^ up) | hit | down
        plus = down | (full & ~(diagonal | up))
        minus = diagonal & up
        if j + k <= m:
            d += not diagonal & bottom
        else:
            row = 1 << (m - j + k) if m - j + k >= 0 else 0
            d += bool(plus & row) - bool(minus & row)
        diagonal = (diagonal & full) >> 1
        up = (minus | ~(diagonal | plus)) & full
        down = diagonal & plus
    return d


def within(longer: int, similarity: float) -> int:
    """The largest distance at that similarity."""
    return int((1 - similarity) * longer + 1e-9)


def _nodes(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.unhex(F.md5(text_of())).alias("h"), text_of().alias("text"))


def marks_of(words: np.ndarray, starts: np.ndarray, k: int = K, sketches: int = SKETCHES, picks: int = PICKS, similarity: float = SIMILARITY) -> tuple[np.ndarray, np.ndarray]:
    """All marks of the texts end to end, and where each text's begin: of k-mers for more than FEW words, of shorter ones up to a little more than FEW."""
    n = np.diff(starts)
    long, short = n > FEW, (n > 0) & (n * similarity <= FEW)
    count = long * sketches + short * SHORT_SKETCHES
    ends = np.concatenate(([0], np.cumsum(count)))
    out = np.zeros(ends[-1], np.int64)
    for kind, size, run, before in ((long, sketches, k, np.zeros(len(n), np.int64)), (short, SHORT_SKETCHES, SHORT_K, long * sketches)):
        if kind.any():
            at = np.flatnonzero(kind)
            own = np.concatenate(([0], np.cumsum(n[at])))
            flat = words[np.arange(own[-1]) + np.repeat(starts[:-1][at] - own[:-1], n[at])]
            found = picked(*labelled(flat, own, run), size, picks)
            out[((ends[:-1] + before)[at][:, None] + np.arange(size)).ravel()] = (found ^ (0x5A5A5A5A if run == SHORT_K else 0)).ravel()
    return out, ends


def sketched(docs: DataFrame, k: int = K, sketches: int = SKETCHES, picks: int = PICKS, similarity: float = SIMILARITY) -> DataFrame:
    """doc_id, h (128 bits that stand for the text), n (words), sketch (null without a word)."""
    schema = T.StructType([field(docs, "doc_id"), T.StructField("h", T.BinaryType()), T.StructField("n", T.IntegerType()), T.StructField("sketch", T.ArrayType(T.LongType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = batch.column(2)
            for i, j in hashing.chunks(text):
                words, starts = hashing.words(text, i, j)
                n = np.diff(starts)
                flat, ends = marks_of(words, starts, k, sketches, picks, similarity)
                marks = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(flat))
                marks = pa.compute.if_else(pa.array(n > 0), marks, pa.scalar(None, marks.type))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), batch.column(1).slice(i, j - i), pa.array(n.astype("int32")), marks], names=schema.names)

    return _nodes(docs).mapInArrow(hashing.lean(run), schema)


def _sequences(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """id and the words (32 bits each) of the wanted texts; wanted has id, h and rep, the document to read the text from.

    A bit table of fixed size keeps most unwanted texts from the shuffle; what it lets through besides, the join drops.
    """
    place = lambda key: F.pmod(F.xxhash64("h", key), F.lit(1 << FILTER_BITS))
    bits = wanted.select(place("rep").alias("p")).groupBy(F.shiftright("p", 6).alias("w")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), F.pmod("p", F.lit(64)).cast("int"))).alias("b")).toArrow()
    table = np.zeros(1 << (FILTER_BITS - 6), np.int64)
    table[bits.column("w").to_numpy()] = bits.column("b").to_numpy()
    shared = docs.sparkSession.sparkContext.broadcast(table)
    nodes = _nodes(docs)
    schema = T.StructType([nodes.schema["doc_id"], nodes.schema["h"], T.StructField("words", T.ArrayType(T.IntegerType()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = shared.value
        for batch in batches:
            p = batch.column(3).to_numpy()
            batch = batch.filter(pa.array((seen[p >> 6] >> (p & 63) & 1).astype(bool)))
            text = batch.column(2)
            for i, j in hashing.chunks(text):
                words, starts = hashing.words(text, i, j)
                lists = pa.ListArray.from_arrays(pa.array(starts.astype("int32")), pa.array((words >> np.uint64(32)).astype(np.uint32).view(np.int32)))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), batch.column(1).slice(i, j - i), lists], names=schema.names)

    texts = nodes.select("doc_id", "h", "text", place("doc_id").alias("p")).mapInArrow(hashing.lean(run), schema)
    read = wanted.select("id", "rep", F.col("h").alias("_h"))
    return texts.join(read.hint("merge"), (F.col("h") == F.col("_h")) & F.col("doc_id").eqNullSafe(F.col("rep"))).select("id", "words").dropDuplicates(["id"])


def _aligned(pairs: DataFrame, words: DataFrame, similarity: float) -> DataFrame:
    """The pairs (a, b) whose words align."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sides = []
            for c in (2, 3):
                ends = batch.column(c).offsets.to_numpy()
                flat = batch.column(c).values.to_numpy()
                sides.append([flat[p:q] for p, q in zip(ends[:-1], ends[1:], strict=True)])
            most = [within(max(len(x), len(y)), similarity) for x, y in zip(*sides, strict=True)]
            keep = [banded_distance(x, y, d) <= d for x, y, d in zip(*sides, most, strict=True)]
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    left = words.select(F.col("id").alias("a"), F.col("words").alias("x"))
    right = words.select(F.col("id").alias("b"), F.col("words").alias("y"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(hashing.lean(run), "a long, b long")


def _bags(words: DataFrame) -> DataFrame:
    """id, words, bag and over: a bit for each of BINS bins that has 1, 2, ... PLANES of the text's words or more, and how many words are beyond that.

    Words are labelled with how often they have occurred before, so that a common word is spread over many bins.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = batch.column(1)
            ends = column.offsets.to_numpy().astype(np.int64)
            flat = column.values.to_numpy()[ends[0] : ends[-1]].view(np.uint32).astype(np.uint64)
            mers, begins = labelled(flat, ends - ends[0], 1)
            text = np.repeat(np.arange(batch.num_rows), np.diff(begins))
            bins = np.bincount(text * BINS + (mers % np.uint64(BINS)).astype(np.int64), minlength=batch.num_rows * BINS).reshape(-1, BINS)
            bits = np.packbits(bins[:, None, :] > np.arange(PLANES)[None, :, None], axis=-1).reshape(batch.num_rows, -1)
            yield pa.RecordBatch.from_arrays([batch.column(0), column, pa.array([b.tobytes() for b in bits], pa.binary()), pa.array(np.maximum(bins - PLANES, 0).sum(1))], names=["id", "words", "bag", "over"])

    return words.select("id", "words").mapInArrow(hashing.lean(run), "id long, words array<int>, bag binary, over long")


def _dealt(members: DataFrame, similarity: float) -> DataFrame:
    """mark, id, root, n, block and withs of the members (mark, id, root, n) with a text of another root within the similarity by n in their bucket.

    withs has the blocks of the bucket, maybe the own one, that can hold such a text.
    """
    scale = 1e6
    near = int(-np.log(similarity) * scale) + 2  # rounded up, as is what follows: a text too many does no harm
    reach = Window.partitionBy("mark").orderBy(F.floor(F.log("n") * scale)).rangeBetween(-near, near)
    before = Window.partitionBy("mark").orderBy("n").rowsBetween(Window.unboundedPreceding, -1)
    lengths = members.groupBy("mark", "n").agg(F.count(F.lit(1)).alias("c"), F.min("root").alias("lo"), F.max("root").alias("hi"))
    lengths = lengths.select("mark", "n", "c", F.min("lo").over(reach).alias("lo"), F.max("hi").over(reach).alias("hi")).where("lo < hi")
    share = F.greatest(F.lit(1 / BLOCK), F.col("n") / BLOCK_WORDS)
    lengths = lengths.select("mark", "n", "c", share.alias("share"), F.coalesce(F.sum(F.col("c") * share).over(before), F.lit(0.0)).alias("start"))
    place, total = F.col("start") + F.pmod(F.xxhash64("id"), F.col("c")) * F.col("share"), members.count()
    met = lookup(members, written(lengths, "lengths"), ["mark", "n"], "c", total)
    dealt = written(met.select("mark", "id", "root", "n", F.floor(place).cast("int").alias("block")), "dealt")
    blocks = written(dealt.groupBy("mark", "block").agg(F.count(F.lit(1)).alias("c"), F.min("n").alias("lo"), F.max("n").alias("hi"), F.min("root").alias("r"), F.max("root").alias("s")), "blocks")
    other = blocks.select("mark", *[F.col(c).alias(f"{c}2") for c in ("block", "lo", "hi", "r", "s")])
    close = (F.col("hi") >= F.col("lo2") * similarity - 1e-9) & (F.col("hi2") >= F.col("lo") * similarity - 1e-9)
    withs = blocks.join(other, "mark").where(close & (F.least("r", "r2") < F.greatest("s", "s2")))
    withs = withs.groupBy("mark", "block").agg(F.first("c").alias("c"), F.collect_list("block2").alias("withs"))
    return written(lookup(dealt, written(withs, "withs"), ["mark", "block"], "c", total).drop("c"), "dealt")


def _rarest(similarity: float) -> Column:
    """How many of the n words of a text are its rarest: one more than may differ."""
    return F.floor((1 - similarity) * F.col("n") + 1e-9) + 1


def _by_words(members: DataFrame, words: DataFrame, similarity: float) -> DataFrame:
    """mark, id, root and n of the texts of members once more, in buckets of their rarest words: texts that align have one of these in common.

    Two texts at distance d have all but d of the longer's words in common, labelled with how often they have occurred before.  So in any
    one order of all words the first d + 1 of both hold a common one.  The order here is by how many of the words are in the same of
    2^WORD_BITS bins; a bucket takes several words.
    """
    texts = written(words.join(members.select("id", "root", "n").distinct(), "id").select("id", "root", "n", "words"), "texts")
    buckets = max(1, 4 * (texts.agg(F.sum(_rarest(similarity))).first()[0] or 0) // BLOCK)
    low = np.uint64((1 << WORD_BITS) - 1)

    def mers_of(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        ends = batch.column(3).offsets.to_numpy().astype(np.int64)
        return labelled(batch.column(3).values.to_numpy()[ends[0] : ends[-1]].view(np.uint32).astype(np.uint64), ends - ends[0], 1)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(1 << WORD_BITS, np.int64)
        for batch in batches:
            seen += np.bincount((mers_of(batch)[0] & low).astype(np.int64), minlength=len(seen))
        some = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(seen[some])], names=["bin", "c"])

    counts = texts.mapInArrow(hashing.lean(count), "bin long, c long").groupBy("bin").agg(F.sum("c").alias("c")).toArrow()
    table = np.zeros(1 << WORD_BITS, np.int64)
    table[counts.column("bin").to_numpy()] = counts.column("c").to_numpy()
    shared = texts.sparkSession.sparkContext.broadcast(table)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            mers, begins = mers_of(batch)
            n = np.diff(begins)
            text = np.repeat(np.arange(len(n)), n)
            mers = mers[np.lexsort((mers, shared.value[(mers & low).astype(np.int64)], text))]
            first = np.arange(len(mers)) - begins[:-1][text] <= ((1 - similarity) * n + 1e-9).astype(np.int64)[text]
            at, mark = np.unique(np.stack((text[first], (mers[first] >> np.uint64(WORD_BITS)).astype(np.int64) % buckets)), axis=1)
            own = batch.select(["id", "root", "n"]).take(pa.array(at))
            yield pa.RecordBatch.from_arrays([pa.array(mark), *own.columns], names=["mark", "id", "root", "n"])

    return written(texts.mapInArrow(hashing.lean(run), "mark long, id long, root long, n int"), "rarest")


def _blocked(members: DataFrame, words: DataFrame, similarity: float) -> DataFrame:
    """Links (a, b) that join all pairs of members (mark, id, root, n, m) of a bucket that align and are of different roots.

    Texts stand in a bucket by their number of words, and only those with a text of another root near enough in words are dealt on, to blocks
    of about BLOCK texts or BLOCK_WORDS words.  Each pair of blocks near enough in words is compared in a task of its own.  Where a bucket
    has so many blocks that this takes more rows than its texts have rarest words, the texts meet by those instead.

    Of two texts at distance d at least n - d words of the longer, n words long, are in both, and the bins' smaller counts, with the
    smaller number beyond the counted, add up to no less: no pair that would align is left out.  A pair is compared in the
    bucket of its smallest common mark only, and not if links of the task join it already.
    """
    dealt = _dealt(members, similarity)
    rows = dealt.groupBy("mark").agg(F.sum(F.size("withs")).alias("r"), F.sum(_rarest(similarity)).alias("w"))
    wide = F.broadcast(written(rows.where("r > w").select("mark"), "wide"))  # so few rows: each stands for many
    if not wide.isEmpty():
        of_words = _by_words(members.join(wide, "mark", "left_semi"), words, similarity)
        dealt = _dealt(members.select("mark", "id", "root", "n").join(wide, "mark", "left_anti").unionByName(of_words), similarity)
    info = written(_bags(words.join(dealt.select("id").distinct(), "id", "left_semi")), "bags")
    info = info.join(dealt.groupBy("id").agg(F.collect_list("mark").alias("marks")), "id")  # as many as a text has sketches or rarest words
    dealt = dealt.select("mark", "id", "root", "n", "block", F.explode("withs").alias("with"))
    dealt = dealt.select("mark", F.least("block", "with").alias("i"), F.greatest("block", "with").alias("j"), "id", "root", "n", "block").join(info, "id")

    def run(t: pa.Table) -> pa.Table:
        t = t.take(pa.array(np.argsort(t.column("n").to_numpy(), kind="stable")))
        n, ids, block, over = (t.column(c).to_numpy().astype(np.int64) for c in ("n", "id", "block", "over"))
        text = [np.asarray(x.values) for x in t.column("words")]
        bag = np.frombuffer(b"".join(t.column("bag").to_pylist()), np.uint64).reshape(len(n), -1)
        one, mark = t.column("i")[0].as_py() == t.column("j")[0].as_py(), t.column("mark")[0].as_py()
        # which smaller marks a text has, of those that several texts here have
        held = [np.asarray(x.values) for x in t.column("marks")]
        flat, own = np.concatenate(held), np.repeat(np.arange(len(n)), [len(x) for x in held])
        less = flat < mark
        some, at, count = np.unique(flat[less], return_inverse=True, return_counts=True)
        column, shared = np.cumsum(count > 1) - 1, count[at] > 1
        earlier = np.zeros((len(n), int((count > 1).sum())), bool)
        earlier[own[less][shared], column[at[shared]]] = True
        earlier = np.packbits(earlier, axis=1)
        heads = {r: i for i, r in enumerate(dict.fromkeys(t.column("root").to_pylist()))}
        up = list(range(len(heads)))
        group = np.array([heads[r] for r in t.column("root").to_pylist()])

        def top(g: int) -> int:
            while up[g] != g:
                up[g] = up[up[g]]
                g = up[g]
            return g

        least = n - ((1 - similarity) * n + 1e-9).astype(np.int64)
        a, b = [], []
        for x in range(len(n)):
            end = np.searchsorted(least, n[x], "right")  # no longer text has enough words in common
            if end <= x + 1:
                continue
            other = x + 1 + np.flatnonzero((group[x + 1 : end] != group[x]) & (one | (block[x + 1 : end] != block[x])))
            common = np.bitwise_count(bag[x] & bag[other]).sum(1, dtype=np.int64) + np.minimum(over[x], over[other])
            other = other[common >= least[other]]
            for y in other[~(earlier[x] & earlier[other]).any(1)].tolist():
                g, h = top(int(group[x])), top(int(group[y]))
                if g != h and banded_distance(text[x], text[y], int(n[y] - least[y])) <= n[y] - least[y]:
                    up[max(g, h)] = min(g, h)
                    a.append(min(ids[x], ids[y]))
                    b.append(max(ids[x], ids[y]))
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return dealt.groupBy("mark", "i", "j").applyInArrow(run, "a long, b long")


def components(links: DataFrame) -> DataFrame:
    """id and root, the smallest id of its component, for all texts with a link.

    Each round hooks every root to the smallest root across a link, then follows pointers twice; a chain of roots shrinks
    by more than half a round.  A root with many texts is looked up by broadcast, so that no task reads a class alone.
    """
    both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    both = written(both, "links")
    roots = written(both.groupBy(F.col("a").alias("id")).agg(F.min("b").alias("m")).select("id", F.least("id", "m").alias("root")), "roots")
    total = roots.count()

    def followed(roots: DataFrame, to: DataFrame) -> DataFrame:
        """roots with root replaced by the smaller of itself and what `to` (root, up) has for it."""
        size = written(roots.groupBy("root").agg(F.count(F.lit(1)).alias("size")).join(to, "root"), "targets")
        met = lookup(roots, size, ["root"], "size", total, "left")
        out = written(met.select("id", F.least("root", "up").alias("root")), "roots")
        dropped(size)
        return out

    while True:
        across = both.join(roots.select(F.col("id").alias("b"), F.col("root").alias("rb")), "b").join(roots.select(F.col("id").alias("a"), F.col("root").alias("ra")), "a").where("rb < ra")
        hooks = written(across.groupBy(F.col("ra").alias("root")).agg(F.min("rb").alias("up")), "hooks")
        done = hooks.isEmpty()
        if not done:
            before, roots = roots, followed(roots, hooks)
            dropped(before)
        before, roots = roots, followed(roots, roots.select(F.col("id").alias("root"), F.col("root").alias("up")))
        # without hooks every root is its component's smallest, once pointers lead nowhere further
        done = done and before.join(roots.withColumnRenamed("root", "now"), "id").where("root <> now").isEmpty()
        dropped(before, hooks)
        if done:
            dropped(both)
            tidied(both.sparkSession)
            return roots


def text_classes(docs: DataFrame, similarity: float = SIMILARITY, k: int = K, sketches: int = SKETCHES, picks: int = PICKS) -> DataFrame:
    """h, rep (the smallest doc_id), copies (documents) and root (the same number for all texts of a class) of every different text."""
    need(docs, "doc_id", "text")
    if not 0 < similarity <= 1:
        raise ValueError("the similarity must be over 0 and at most 1")
    base = written(sketched(docs, k, sketches, picks, similarity), "sketches")
    nodes = base.groupBy("h").agg(F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies"), F.min("n").alias("n"), F.first("sketch").alias("sketch"))
    nodes = written(nodes.select(F.monotonically_increasing_id().alias("id"), "*"), "nodes")
    marks = nodes.where("sketch is not null").select("id", "n", F.explode("sketch").alias("mark"))
    buckets = written(marks.groupBy("mark").agg(F.min("id").alias("lead"), F.min_by("n", "id").alias("lead_n"), F.count(F.lit(1)).alias("size")).where("size > 1"), "buckets")
    members = written(lookup(marks, buckets, ["mark"], "size", marks.count()), "members")
    close = lambda x, y: F.least(x, y) >= F.greatest(x, y) * F.lit(similarity) - 1e-9  # noqa: E731  else the lengths alone are too far apart
    words = written(_sequences(docs, members.select("id").distinct().join(nodes.select("id", "h", "rep"), "id")), "words")
    shared = members.where(F.col("id") != F.col("lead")).where(close("n", "lead_n")).groupBy("id", "lead").agg(F.count(F.lit(1)).alias("c"))
    first = shared.groupBy("id").agg(F.max(F.struct("c", "lead")).alias("m")).select(F.least("id", "m.lead").alias("a"), F.greatest("id", "m.lead").alias("b"))
    links = [written(_aligned(first.distinct(), words, similarity), "links")]
    roots = components(links[0])

    def placed_by(roots: DataFrame) -> tuple[DataFrame, DataFrame]:
        """members with their roots; and by mark and root the number of texts, their least and largest n, and the first text."""
        placed = written(members.select("mark", "id", "n").join(roots, "id", "left").withColumn("root", F.coalesce("root", "id")), "placed")
        by = placed.groupBy("mark", "root").agg(F.count(F.lit(1)).alias("c"), F.min("n").alias("lo"), F.max("n").alias("hi"), F.min("id").alias("id"), F.min_by("n", "id").alias("n"))
        return placed, written(by, "sizes")

    placed, sizes = placed_by(roots)
    leads = sizes.groupBy("mark").agg(F.min("id").alias("lead"), F.min_by("n", "id").alias("lead_n"), F.min_by("root", "id").alias("lead_root"), F.count(F.lit(1)).alias("k")).where("k > 1")
    stars = lookup(sizes, written(leads, "leads"), ["mark"], "k", sizes.count()).where((F.col("root") != F.col("lead_root")) & close("n", "lead_n"))
    stars = written(_aligned(stars.select(F.least("id", "lead").alias("a"), F.greatest("id", "lead").alias("b")).distinct(), words, similarity), "links")
    if not stars.isEmpty():
        links.append(stars)
        dropped(roots, placed, sizes)
        roots = components(links[0].unionByName(stars))
        placed, sizes = placed_by(roots)
    open_ = sizes.groupBy("mark").agg(F.count(F.lit(1)).alias("k"), F.sum("c").alias("m"), F.sum(F.col("c") * F.col("c")).alias("cc")).where("k > 1")
    open_ = written(open_.select("mark", "m", ((F.col("m") * F.col("m") - F.col("cc")) / 2 > F.col("m") * DIRECT).alias("large")), "open")
    few = sizes.join(open_.where("not large"), "mark", "left_semi")
    other = few.select("mark", F.col("root").alias("r2"), F.col("lo").alias("lo2"), F.col("hi").alias("hi2"))
    meet = few.join(other, "mark").where((F.col("root") < F.col("r2")) & (F.col("hi") >= F.col("lo2") * similarity - 1e-9) & (F.col("hi2") >= F.col("lo") * similarity - 1e-9))
    left = placed.select("mark", "root", F.col("id").alias("a"), F.col("n").alias("na"))
    right = placed.select("mark", F.col("root").alias("r2"), F.col("id").alias("b"), F.col("n").alias("nb"))
    rest = meet.select("mark", "root", "r2").join(left, ["mark", "root"]).join(right, ["mark", "r2"]).where(close("na", "nb")).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    large = written(placed.join(open_.where("large").select("mark", "m"), "mark"), "large")
    rest = written(rest.distinct(), "rest")
    more = written(_aligned(rest, words, similarity).unionByName(_blocked(large, words, similarity)), "links")
    if not more.isEmpty():
        dropped(roots)
        for other_links in links[1:]:
            more = more.unionByName(other_links)
        roots = components(links[0].unionByName(more))
    dropped(members, buckets, words, placed, sizes, open_, large, rest)

    classes = written(nodes.select("id", "h", "rep", "copies").join(roots, "id", "left").select("h", "rep", "copies", F.coalesce("root", "id").alias("root")), "classes")
    dropped(base, nodes, *links, stars, roots)
    tidied(docs.sparkSession)
    return classes


def _texts(docs: DataFrame) -> DataFrame:
    return docs.select("doc_id", F.unhex(F.md5(text_of())).alias("h"))


def _first(doc_id: str) -> Column:
    """What the document that stands for a class is the least of: a null doc_id stands only for others of its kind."""
    return F.struct(F.col(doc_id).isNull().alias("none"), F.col(doc_id).alias("doc_id"), "h")


def near_duplicates(docs: DataFrame, similarity: float = SIMILARITY, k: int = K, sketches: int = SKETCHES, picks: int = PICKS) -> DataFrame:
    """One row per document: doc_id, class_id (the smallest doc_id of its class), class_size (documents), keep."""
    classes = text_classes(docs, similarity, k, sketches, picks)
    sums = classes.groupBy("root").agg(F.min(_first("rep")).alias("first"), F.sum("copies").alias("class_size"), F.count(F.lit(1)).alias("texts"))
    sums = written(sums, "sums")
    named = lookup(classes, sums, ["root"], "texts", classes.count()).select("h", "copies", F.col("first.doc_id").alias("class_id"), "class_size", (F.col("h") == F.col("first.h")).alias("keep"))
    named = written(named, "named")
    dropped(classes, sums)
    return lookup(_texts(docs), named, ["h"], "copies", named.agg(F.sum("copies")).first()[0] or 0).select(
        "doc_id", "class_id", "class_size", (F.col("keep") & F.col("doc_id").eqNullSafe(F.col("class_id"))).alias("keep"), F.hex("h").alias("text_md5")
    )


def kept(docs: DataFrame, similarity: float = SIMILARITY, before: DataFrame | None = None) -> DataFrame:
    """One document of each class, the one with the smallest doc_id, with the columns of docs.

    before (doc_id, text) has the documents as they were before lines were taken from them.  All texts, earlier and present, are put in classes
    together.  Of documents whose earlier texts are of a class, of which line removal may have left little more than their differences, the
    smallest doc_id in docs stays; then the same holds of present texts among what is left.  A null doc_id, or one that before has not or
    several times, counts by its present text only.
    """
    if before is None:
        keep = near_duplicates(docs, similarity).where("keep").select("doc_id", F.unhex("text_md5").alias("h"))
    else:
        need(before, "doc_id", "text")
        kind = docs.schema["doc_id"].dataType
        both = before.select(F.col("doc_id").cast(kind).alias("doc_id"), "text")
        classes = text_classes(both.unionByName(docs.select("doc_id", "text")), similarity)
        total = classes.agg(F.sum("copies")).first()[0] or 0
        seen = lookup(_texts(both), classes, ["h"], "copies", total).where("doc_id is not null").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"), F.min("root").alias("root"))
        own = written(seen.where("n = 1").select("doc_id", "root").join(docs.select("doc_id").distinct(), "doc_id"), "own")
        first = written(own.groupBy("root").agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("n")), "first")
        gone = written(lookup(own, first, ["root"], "n", total).where("doc_id <> first").select("doc_id"), "gone")
        left = lookup(_texts(docs), classes, ["h"], "copies", total).select("doc_id", "h", "root").join(gone, "doc_id", "left_anti")
        keep = left.groupBy("root").agg(F.min(_first("doc_id")).alias("first")).select("first.doc_id", "first.h")
    keep = written(keep.distinct(), "keep")
    h, id_, kept_h, again = unused(docs, "_h", "_id", "_kh", "_again")
    keep = keep.select(F.col("doc_id").alias(id_), F.col("h").alias(kept_h))
    chosen = docs.withColumn(h, F.unhex(F.md5(text_of()))).join(keep.hint("merge"), F.col("doc_id").eqNullSafe(F.col(id_)) & (F.col(h) == F.col(kept_h)))
    same = Window.partitionBy(id_, h).orderBy(F.lit(0))  # of repeated rows, one
    return chosen.withColumn(again, F.row_number().over(same)).where(F.col(again) == 1).select(*docs.columns)


def class_documents(docs: DataFrame) -> DataFrame:
    return near_duplicates(docs).select("doc_id", "class_id", "class_size", "keep")
