"""SentencePiece encoding and decoding over a relational lattice.

All distinct words are exploded into their substrings of bounded length, these are equi-joined to the piece table, and the
matches, the edges of the word's lattice, are grouped by word again.  Folds with Spark's higher-order aggregate turn a lattice into ids:
`best`, by Viterbi, the path with the largest sum of scores; and `ids`, what the model's own kind asks for, which for unigram models is
that path, and for BPE models the best-scored adjacent merge, again and again, since BPE is not the path of the best sum.  Characters without
a piece become bytes.  Texts then look their words up and get both.

A word ends wherever no piece reaches across: between two bytes, the second of which begins a character, that are neighbours in no
piece.  So blanks begin words, as they begin pieces, and most marks are words of their own.
The HEAD_WORDS commonest words, or all where there are fewer, are broadcast as a table of numbers, by measurement some 40 bytes a word and
so some 160 MB at most; what is rarer is found by a shuffled join of the texts that have such words.

Nulls: a null text is empty and has no ids.  The mark U+2581 in a text is read as the blank that it stands for.  Repeated
rows are encoded one by one.  Words over LONG characters, and those with a piece that BPE may make out of turn (of the public model the run
of 16 blanks alone), have the same lattice, folded outside of SQL with a heap.  Decoding the ids of a text gives the text, but for that mark.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Callable, Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..sources.durable import dropped
from . import hashing
from .common import field, need, text_of, tidied, tokenizer_file, written

MODEL = "piece_bpe_32k.model"
HEAD_WORDS = 4_000_000
LONG = 60
#: Words whose lattices one task holds at once.
WORDS_AT_ONCE = 20_000
MARK = "▁"


@dataclass(frozen=True)
class Model:
    """Pieces by id: text (bytes for byte pieces), score; kind of model."""

    kind: str
    pieces: tuple[tuple[int, str, float], ...]
    bytes_: tuple[int, ...]
    longest: int
    texts: tuple[bytes, ...]
    unknown: int


def _fields(b: bytes) -> Iterator[tuple[int, int | bytes]]:
    """Numbers and values of the fields of a protocol buffer."""
    i = 0

    def number() -> int:
        nonlocal i
        out = shift = 0
        while True:
            out |= (b[i] & 127) << shift
            shift += 7
            i += 1
            if b[i - 1] < 128:
                return out

    while i < len(b):
        key = number()
        size = {0: 0, 1: 8, 5: 4}.get(key & 7)
        if size == 0:
            yield key >> 3, number()
            continue
        size = number() if size is None else size
        yield key >> 3, b[i : i + size]
        i += size


def load(path: str) -> Model:
    import sentencepiece

    with open(path, "rb") as f:
        raw = f.read()
    trainer = dict(_fields(next(v for k, v in _fields(raw) if k == 2)))
    normalizer = dict(_fields(next((v for k, v in _fields(raw) if k == 3), b"")))
    if normalizer.get(2) or normalizer.get(4, 1) or not normalizer.get(3, 1):
        raise ValueError("only models that keep the text as it is and put a blank before it are read")
    sp = sentencepiece.SentencePieceProcessor(model_proto=raw)
    n = sp.get_piece_size()
    plain = [i for i in range(n) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))]
    bytes_ = [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)] if any(sp.is_byte(i) for i in range(n)) else []
    texts = [b""] * n
    for i in plain:
        texts[i] = sp.id_to_piece(i).replace(MARK, " ").encode()
    for b, i in enumerate(bytes_):
        texts[i] = bytes([b])
    pieces = tuple((i, sp.id_to_piece(i).replace(MARK, " "), sp.get_score(i)) for i in plain)
    return Model({1: "unigram", 2: "bpe"}[trainer.get(3, 1)], pieces, tuple(bytes_), max(len(p) for _, p, _ in pieces), tuple(texts), sp.unk_id())


def piece_table(spark: SparkSession, model: Model) -> DataFrame:
    """One row per piece; as large as the vocabulary, which is fixed."""
    return spark.createDataFrame([*model.pieces], "id int, piece string, score double")


def lattice(words: DataFrame, model: Model, keys: Sequence[str] = ("word",)) -> DataFrame:
    """words (column word, and others) with edges, the pieces that match at characters s to e - 1, and merges, those of two characters or more.

    edges are structs (s, e, id, score, ends, span): bits s and e, and all bits from s to e, of words up to LONG.  A character without a piece is an
    edge without an id, worth less than any piece.  merges are structs (turn, s, ends, span), and sort into the order in which BPE takes them.
    A word's edges are made where the word is, so grouping them moves nothing if words are partitioned by the keys.
    """
    parts = words.withColumn("w", F.monotonically_increasing_id())
    n = F.length("word")
    starts = parts.withColumn("s", F.explode(F.sequence(F.lit(0), n - 1)))
    spans = starts.withColumn("e", F.explode(F.sequence(F.col("s") + 1, F.least(F.col("s") + model.longest, n))))
    spans = spans.withColumn("piece", F.substring(F.col("word"), F.col("s") + 1, F.col("e") - F.col("s")))
    found = spans.join(F.broadcast(piece_table(words.sparkSession, model)), "piece", "left").where(F.col("id").isNotNull() | (F.col("e") == F.col("s") + 1))
    low = min((s for _, _, s in model.pieces), default=0.0) - 10.0
    short = F.col("e") <= LONG
    marked = found.withColumns({
        "score": F.coalesce("score", F.lit(low)),
        "ends": F.when(short, _bit(F.col("s")).bitwiseOR(_bit(F.col("e")))).otherwise(F.lit(0).cast("long")),
        "span": F.when(short, _bit(F.col("e") + 1) - _bit(F.col("s"))).otherwise(F.lit(0).cast("long")),
    })
    merge = F.when(F.col("e") > F.col("s") + 1, F.struct((-F.col("score")).alias("turn"), "s", "ends", "span"))
    lists = [F.collect_list(F.struct("s", "e", "id", "score", "ends", "span")).alias("edges"), F.collect_list(merge).alias("merges")]
    others = [F.first(c).alias(c) for c in words.columns if c not in keys]
    return marked.groupBy("w", *keys).agg(*others, *lists).select(*words.columns, "edges", "merges")


def late_pieces(model: Model) -> list[int]:
    """Ids of the pieces that BPE makes, of their characters alone, by a merge whose turn was before that of an earlier merge.

    Inside a piece that comes about in a word the merges are those of the piece alone.  So where a word holds none of these, its merges
    follow each other in the order of their turns.
    """
    score, out = {p: s for _, p, s in model.pieces}, []
    for i, piece, _ in model.pieces:
        parts, turns = list(piece), []
        while len(parts) > 1 and (able := [(-score[q], k) for k in range(len(parts) - 1) if (q := parts[k] + parts[k + 1]) in score]):
            turn, k = min(able)
            turns.append((turn, sum(map(len, parts[:k]))))
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
        if turns != sorted(turns):
            out.append(i)
    return out


def _unknown_ids(model: Model, c: Column) -> Column:
    """Ids of a character without a piece: its bytes, or the unknown id."""
    if not model.bytes_:
        return F.array(F.lit(model.unknown))
    first = model.bytes_[0]
    code = F.hex(F.encode(c, "UTF-8"))
    at = F.sequence(F.lit(0), (F.length(code) / 2).cast("int") - 1)
    return F.transform(at, lambda i: F.conv(F.substring(code, i * 2 + 1, F.lit(2)), 16, 10).cast("int") + first)


def _let(value: Column, body) -> Column:
    """body(value), with the value computed once: inside a lambda an expression would be computed for each element."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _bit(i: Column) -> Column:
    return F.call_function("shiftleft", F.lit(1).cast("long"), i)


def merge_fold(word: Column, edges: Column, merges: Column, model: Model) -> Column:
    """Ids by BPE, for words without late_pieces(); the cuts between symbols are the bits of a number.

    A merge takes two symbols that are neighbours: it begins and ends at a cut, and has one cut inside, which goes.
    """

    def step(cuts: Column, x: Column) -> Column:
        able = (cuts.bitwiseAND(x["ends"]) == x["ends"]) & (F.bit_count(cuts.bitwiseAND(x["span"])) == 3)
        return F.when(able, cuts.bitwiseAND(F.bitwise_not(x["span"])).bitwiseOR(x["ends"])).otherwise(cuts)

    return _let(F.aggregate(F.sort_array(merges), _bit(F.length(word) + 1) - 1, step), lambda cuts: _ids(word, edges, cuts, model))


def _ids(word: Column, edges: Column, cuts: Column, model: Model) -> Column:
    """Ids of the spans between the set bits of cuts."""
    taken = F.sort_array(F.filter(edges, lambda x: cuts.bitwiseAND(x["span"]) == x["ends"]))
    return F.flatten(F.transform(taken, lambda x: F.when(x["id"].isNotNull(), F.array(x["id"])).otherwise(_unknown_ids(model, F.substring(word, x["s"] + 1, F.lit(1))))))


def viterbi_fold(word: Column, edges: Column, model: Model) -> Column:
    """Ids of the path with the largest sum of scores; of equal ones the path whose last piece is longest.

    The edges are put by their ends first, so that each is weighed once; the path is found from the best sums, from the word's end back.
    """
    n = F.length(word)
    ending = F.transform(F.sequence(F.lit(1), n), lambda i: F.filter(edges, lambda x: x["e"] == i))

    def step(best: Column, into: Column) -> Column:
        return F.array_append(best, F.array_max(F.transform(into, lambda x: F.get(best, x["s"]) + x["score"])))

    def walk(into: Column, best: Column) -> Column:
        def back(cuts: Column, e: Column) -> Column:
            ways = F.filter(F.get(into, e - 1), lambda x: F.get(best, x["s"]) + x["score"] == F.get(best, e))
            met = cuts.bitwiseAND(_bit(e)) != 0
            return F.when(met, cuts.bitwiseOR(_bit(F.array_min(F.transform(ways, lambda x: x["s"]))))).otherwise(cuts)

        return F.aggregate(F.reverse(F.sequence(F.lit(1), n)), _bit(n), back)

    def path(into: Column) -> Column:
        sums = F.aggregate(into, F.array(F.lit(0.0)), step)
        return _let(sums, lambda best: _let(walk(into, best), lambda cuts: _ids(word, edges, cuts, model)))

    return _let(ending, path)


def fold_long(word: str, edges: list[dict], model: Model, kind: str | None = None) -> list[int]:
    """The same folds for a word of any length: a heap of merges (kind bpe), or Viterbi over a list (unigram)."""
    n = len(word)
    by = {(x["s"], x["e"]): (x["score"], x["id"]) for x in edges}
    if (kind or model.kind) == "bpe":
        after, before, alive = list(range(1, n + 1)) + [n], [-1, *range(n)], [True] * (n + 1)
        heap: list[tuple[float, int, int, int]] = []

        def offer(s: int) -> None:
            if s >= 0 and after[s] < n and (s, e := after[after[s]]) in by:
                heapq.heappush(heap, (-by[s, e][0], s, after[s], e))

        for s in range(n):
            offer(s)
        while heap:
            _, s, m, e = heapq.heappop(heap)
            if alive[s] and alive[m] and after[s] == m and after[m] == e:
                alive[m], after[s], before[e] = False, e, s
                offer(before[s])
                offer(s)
        spans = [(s, after[s]) for s in range(n) if alive[s]]
    else:
        low = min(s for _, _, s in model.pieces) - 10.0
        best = [(0.0, -1)] + [(-np.inf, -1)] * n
        into: dict[int, list[tuple[int, float]]] = {}
        for (s, e), (score, _) in by.items():
            into.setdefault(e, []).append((s, score))
        for e in range(1, n + 1):
            options = into.get(e, [])
            if not any(s == e - 1 for s, _ in options):
                options = [*options, (e - 1, low)]
            total, o = max((best[s][0] + score, -s) for s, score in options)
            best[e] = (total, -o)
        spans, e = [], n
        while e > 0:
            spans.append((best[e][1], e))
            e = best[e][1]
        spans.reverse()
    out: list[int] = []
    for s, e in spans:
        if (s, e) in by:
            out.append(by[s, e][1])
        else:
            out += [model.bytes_[b] for b in word[s].encode()] if model.bytes_ else [model.unknown]
    return out


def encode_words(words: DataFrame, model: Model) -> DataFrame:
    """words (column word, blanks as blanks, and others) with ids and best, the path of the best sum; words should be distinct."""
    edges = lattice(words, model, ["name"] if "name" in words.columns else ["word"])
    late = late_pieces(model) if model.kind == "bpe" else []
    apart = F.length("word") > LONG
    if late:
        apart = apart | F.exists("edges", lambda x: x["id"].isin(late))
    # a long word is folded as an empty one here; a conditional around the fold itself makes Spark 4.1 mix up its lambda variables
    word = F.when(F.length("word") <= LONG, F.col("word")).otherwise(F.lit(""))
    coded = edges.withColumn("best", viterbi_fold(word, F.col("edges"), model))
    coded = coded.withColumn("ids", merge_fold(word, F.col("edges"), F.col("merges"), model) if model.kind == "bpe" else F.col("best"))
    coded = coded.withColumn("edges", F.when(apart, F.col("edges")))
    lists = [T.StructField(c, T.ArrayType(T.IntegerType())) for c in ("ids", "best")]
    schema = T.StructType([*words.schema.fields, *lists])
    at, kinds = words.columns.index("word"), (model.kind, "unigram")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            edges_, both = batch.column(batch.num_columns - 3), list(batch.columns[-2:])
            if edges_.null_count < batch.num_rows:
                long = np.flatnonzero(edges_.is_valid().to_numpy(zero_copy_only=False))
                for k, kind in enumerate(kinds):
                    own = both[k].to_pylist()
                    for i in long:
                        own[i] = fold_long(batch.column(at)[i].as_py(), [x for x in edges_[i].as_py() if x["id"] is not None], model, kind)
                    both[k] = pa.array(own, pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-3], *both], names=schema.names)

    return coded.select(*words.columns, "edges", "ids", "best").mapInArrow(hashing.lean(run), schema)


def joints(model: Model) -> np.ndarray:
    """For each pair of bytes, whether a word may run on across them."""
    out = np.zeros((256, 256), bool)
    out[:, 0x80:0xC0] = True  # within a character
    for _, piece, _ in model.pieces:
        raw = np.frombuffer(piece.encode(), np.uint8)
        out[raw[:-1], raw[1:]] = True
    return out


def _split(column: pa.Array, i: int, j: int, joint: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Bytes of texts i..j-1, where their words begin (and the end), the words' hashes, and where each text's words begin."""
    ends = np.frombuffer(column.buffers()[1], np.int32 if pa.types.is_string(column.type) else np.int64)[column.offset + i : column.offset + j + 1].astype(np.int64)
    if ends[-1] == ends[0]:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64), np.zeros(0, np.uint64), np.zeros(j - i + 1, np.int64)
    raw = np.frombuffer(column.buffers()[2], np.uint8)[ends[0] : ends[-1]]
    ends = ends - ends[0]
    first = np.ones(len(raw), bool)
    first[1:] = ~joint.ravel()[raw[:-1].astype(np.intp) << 8 | raw[1:]]
    first[ends[:-1][ends[:-1] < len(raw)]] = True
    a = np.append(np.flatnonzero(first), len(raw))
    total = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * hashing._power(len(raw), hashing._P), out=total[1:])
    names = hashing.mixed((total[a[1:]] - total[a[:-1]]) * hashing._power(len(raw), hashing._P_INV)[a[:-1]] + np.diff(a).astype(np.uint64))
    return raw, a, names, np.searchsorted(a[:-1], ends, "left")


def _marked(docs: DataFrame) -> DataFrame:
    """doc_id and text, with the blank that the model puts before a text."""
    t = F.replace(text_of(), F.lit(MARK), F.lit(" "))
    return docs.select("doc_id", F.when(F.length(t) > 0, F.concat(F.lit(" "), t)).otherwise(t).alias("text"))


def distinct_words(docs: DataFrame, model: Model) -> DataFrame:
    """name (hash), word, n of all words of the texts."""
    joint = joints(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j in hashing.chunks(batch.column(1)):
                raw, a, names, _ = _split(batch.column(1), i, j, joint)
                unique, at, n = np.unique(names, return_index=True, return_counts=True)
                size = a[at + 1] - a[at]
                ends = np.append(0, np.cumsum(size))
                flat = raw[np.arange(ends[-1]) - np.repeat(ends[:-1], size) + np.repeat(a[at], size)] if len(at) else np.zeros(0, np.uint8)
                word = pa.Array.from_buffers(pa.string(), len(at), [None, pa.py_buffer(ends.astype(np.int32)), pa.py_buffer(flat.tobytes())])
                yield pa.RecordBatch.from_arrays([pa.array(unique.view(np.int64)), word, pa.array(n)], names=["name", "word", "n"])

    found = _marked(docs).mapInArrow(hashing.lean(run), "name long, word string, n long")
    return found.groupBy("name").agg(F.first("word").alias("word"), F.sum("n").alias("n"))


class Table:
    """Lists of numbers by word hash: the names in order, and for each kind of list where it ends and the numbers end to end."""

    def __init__(self, names: np.ndarray, lists: list[tuple[np.ndarray, np.ndarray]]):
        self.names, self.lists = names, lists

    def find(self, names: np.ndarray) -> np.ndarray:
        """Rows of the words, -1 where there is none."""
        if not len(self.names):
            return np.full(len(names), -1)
        some, back = np.unique(names.view(np.int64), return_inverse=True)  # in order, so that the search stays near
        at = np.minimum(np.searchsorted(self.names, some), len(self.names) - 1)
        return np.where(self.names[at] == some, at, -1)[back]


def _gather(ends: np.ndarray, values: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The values of the rows end to end, and the row sizes."""
    size = ends[rows + 1] - ends[rows]
    to = np.append(0, np.cumsum(size))
    return values[np.arange(to[-1]) - np.repeat(to[:-1] - ends[rows], size)], size


#: What a caller makes of encoded rows where they are made: from doc_id, marked texts, ids and best to its own columns.
Finish = Callable[[pa.Array, pa.Array, pa.ListArray, pa.ListArray], list[pa.Array]]


def _numbers(column: pa.ChunkedArray, small: bool) -> tuple[np.ndarray, np.ndarray]:
    """Ends and values of a list column."""
    chunks = column.chunks
    size = np.concatenate([np.diff(x.offsets.to_numpy()) for x in chunks] or [np.zeros(0, np.int32)])
    flat = np.concatenate([x.flatten().to_numpy().astype(np.uint16 if small else np.uint32) for x in chunks] or [np.zeros(0, np.uint16)])
    return np.append(0, np.cumsum(size, dtype=np.int64)).astype(np.int32), flat


def encode(docs: DataFrame, model: Model | None = None, head_words: int = HEAD_WORDS, finish: Finish | None = None, out: T.StructType | None = None) -> DataFrame:
    """doc_id, text (as the model reads it, with a blank before it), ids and best of every row; or what finish makes of them, with the schema out."""
    need(docs, "doc_id", "text")
    model = model or load(tokenizer_file(MODEL))
    spark = docs.sparkSession
    words = written(distinct_words(docs, model), "words")
    known = words.count()
    parts = words.repartition(max(1, -(-known // WORDS_AT_ONCE)), "name")  # a part's lattices are sorted in memory
    coded = written(encode_words(parts, model).select("name", "n", "ids", "best"), "coded")
    dropped(words)
    head = coded if known <= head_words else coded.orderBy(F.desc("n"), "name").limit(head_words)
    got = head.select("name", "ids", "best").orderBy("name").toArrow()  # of bounded size
    small = len(model.texts) <= 65536
    shared = spark.sparkContext.broadcast(Table(got.column("name").to_numpy(), [_numbers(got.column(c), small) for c in ("ids", "best")]))
    del got
    tidied(spark)  # what came through the driver to be broadcast
    schema = out or T.StructType([field(docs, "doc_id"), T.StructField("text", T.StringType()), *(T.StructField(c, T.ArrayType(T.IntegerType())) for c in ("ids", "best"))])
    finish = finish or (lambda *columns: list(columns))
    joint = joints(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = shared.value
        for batch in batches:
            for i, j in hashing.chunks(batch.column(1)):
                _, _, names, starts = _split(batch.column(1), i, j, joint)
                row = t.find(names)
                if (row < 0).any():
                    raise ValueError("a word is not in the table")
                own = []
                for ends, flat in t.lists:
                    ids, size = _gather(ends, flat, row)
                    own.append(pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(size))[starts].astype(np.int32)), pa.array(ids.astype(np.int32))))
                yield pa.RecordBatch.from_arrays(finish(batch.column(0).slice(i, j - i), batch.column(1).slice(i, j - i), *own), names=schema.names)

    texts = _marked(docs)
    if known <= head_words:
        return texts.mapInArrow(hashing.lean(run), schema)
    return _with_tail(texts, coded, shared, schema, finish, joint)


def _with_tail(texts: DataFrame, coded: DataFrame, shared, schema: T.StructType, finish: Finish, joint: np.ndarray) -> DataFrame:
    """Ids where some words are not in the broadcast table: these are joined by name, and put between the others."""
    rows = written(texts.select(F.monotonically_increasing_id().alias("row"), "*"), "rows")

    def rare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i, j in hashing.chunks(batch.column(1)):
                _, _, names, starts = _split(batch.column(1), i, j, joint)
                at = np.flatnonzero(shared.value.find(names) < 0)
                text = np.searchsorted(starts, at, "right") - 1
                row = batch.column(0).to_numpy()[i:j][text]
                yield pa.RecordBatch.from_arrays([pa.array(row), pa.array((at - starts[text]).astype(np.int32)), pa.array(names[at].view(np.int64))], names=["row", "at", "name"])

    places = rows.select("row", "text").mapInArrow(hashing.lean(rare), "row long, at int, name long")
    found = places.join(coded.select("name", "ids", "best"), "name").groupBy("row").agg(F.array_sort(F.collect_list(F.struct("at", "ids", "best"))).alias("tail"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = shared.value
        for batch in batches:
            out: tuple[list, list] = ([], [])
            for k in range(batch.num_rows):
                _, _, names, _ = _split(batch.column(1), k, k + 1, joint)
                row = t.find(names).tolist()
                tail = {x["at"]: x for x in batch.column(2)[k].as_py() or []}
                for col, c, (ends, flat) in zip(out, ("ids", "best"), t.lists, strict=True):
                    col.append([x for w, r in enumerate(row) for x in (tail[w][c] if r < 0 else flat[ends[r] : ends[r + 1]].tolist())])
            yield pa.RecordBatch.from_arrays(finish(batch.column(0), batch.column(1), *(pa.array(c, pa.list_(pa.int32())) for c in out)), names=schema.names)

    return rows.join(found, "row", "left").select("doc_id", "text", "tail").mapInArrow(hashing.lean(run), schema)


class Decoder:
    """Texts of lists of ids; bytes that are no UTF-8 become the replacement character."""

    def __init__(self, model: Model):
        self.ends = np.append(0, np.cumsum([len(t) for t in model.texts])).astype(np.int64)
        self.flat = np.frombuffer(b"".join(model.texts), np.uint8)

    def __call__(self, lists: pa.ListArray) -> list[str]:
        n = pa.compute.fill_null(pa.compute.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        raw, size = _gather(self.ends, self.flat, lists.flatten().to_numpy().astype(np.int64))
        cuts = np.append(0, np.cumsum(size))[np.append(0, np.cumsum(n))]
        return [raw[a:b].tobytes().decode("utf-8", "replace")[1:] for a, b in zip(cuts[:-1], cuts[1:], strict=True)]


def decode(rows: DataFrame, model: Model | None = None) -> DataFrame:
    """rows (with ids) and decoded, the text of the ids."""
    need(rows, "ids")
    decoder = Decoder(model or load(tokenizer_file(MODEL)))
    schema = T.StructType([*rows.schema.fields, T.StructField("decoded", T.StringType())])
    at = rows.columns.index("ids")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(decoder(batch.column(at)), pa.string())], names=schema.names)

    return rows.mapInArrow(hashing.lean(run), schema)


def encoded_documents(docs: DataFrame) -> DataFrame:
    """doc_id, pieces, ids_crc32 (of the ids as little-endian 32-bit numbers), round_trip (the ids decode to the text), and the same of the
    path of the best sum: best_pieces, best_crc32, best_round_trip."""
    model = load(tokenizer_file(MODEL))
    decoder = Decoder(model)
    kinds = (("pieces", T.LongType()), ("ids_crc32", T.LongType()), ("round_trip", T.BooleanType()), ("best_pieces", T.LongType()), ("best_crc32", T.LongType()), ("best_round_trip", T.BooleanType()))
    schema = T.StructType([field(docs, "doc_id"), *(T.StructField(n, t) for n, t in kinds)])

    def digest(keys: pa.Array, texts: pa.Array, *both: pa.ListArray) -> list[pa.Array]:
        out, given = [keys], texts.to_pylist()
        for lists in both:
            flat, ends = lists.values.to_numpy().astype("<u4"), lists.offsets.to_numpy()
            crc = [zlib.crc32(flat[a:b].tobytes()) for a, b in zip(ends[:-1], ends[1:], strict=True)]
            same = [x == y[1:] for x, y in zip(decoder(lists), given, strict=True)]
            out += [pa.array(np.diff(ends).astype(np.int64)), pa.array(crc, pa.int64()), pa.array(same, pa.bool_())]
        return out

    return encode(docs, model, finish=digest, out=schema)
