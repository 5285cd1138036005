"""Best-fit packing of token sequences by minimum bin slack.

Documents become token ids (public vocabulary, then an end id); longer ones are cut into pieces of the capacity.  The
histogram of piece lengths, at most `capacity` rows however large the input, is all that the planner needs: for each
bin it takes the largest open length, finds by a bitset subset-sum over the available lengths the fullest
combination that holds it, and removes that.  A combination stays the fullest while its lengths last, so it is removed as
often as they do, and the plan has at most one pattern per length.  Pieces then look up their place by length and rank.

Nulls: a null text is empty, and its document is the end id alone.  Repeated rows are packed one by one.  Very long
texts are cut, never shortened.  An empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import hashing
from .common import field, need, ranked, spread, text_of, tokenizer_file, unused, written

CAPACITY = 1024
END_ID = 2
VOCABULARY = "byte_bpe_50k"

_encoders: dict[str, object] = {}


def encoder(vocabulary: str = VOCABULARY):
    """Text to ids by the rank file of the vocabulary, with the added tokens of the tokenizers file of the same name.

    The ids equal those of the tokenizers file as it is loaded, without special tokens put around the text: the string of an added
    token within a text becomes that token, and what stands between two of them is encoded by itself.
    """
    if vocabulary not in _encoders:
        import base64
        import json

        from interplay import _tokenizer_assets
        import tiktoken

        with open(tokenizer_file(f"{vocabulary}.tiktoken"), "rb") as lines:
            ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in lines if x.strip())}
        with open(tokenizer_file(f"{vocabulary}.json"), encoding="utf-8") as f:
            added = json.load(f)["added_tokens"]
        if any(t[k] for t in added for k in ("lstrip", "rstrip", "single_word")):
            raise ValueError("only added tokens that match as they stand are read")
        _encoders[vocabulary] = tiktoken.Encoding(vocabulary, pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={t["content"]: t["id"] for t in added})
    return _encoders[vocabulary]


def cut(n: int, capacity: int) -> list[tuple[int, int]]:
    """(start, length) of each piece; only the first may be shorter than the capacity."""
    first = n % capacity or capacity
    return [(0, min(first, n))] + [(s, capacity) for s in range(first, n, capacity)]


def pieces(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, vocabulary: str = VOCABULARY, with_ids: bool = True) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32 and, with_ids, the ids themselves."""
    need(docs, "doc_id", "text")
    schema = T.StructType([
        field(docs, "doc_id"),
        T.StructField("piece", T.IntegerType()), T.StructField("start", T.LongType()), T.StructField("length", T.LongType()), T.StructField("ids_crc32", T.LongType()),
        *([T.StructField("ids", T.ArrayType(T.IntegerType()))] if with_ids else []),
    ])

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(vocabulary)
        for batch in batches:
            keys, cols = [], ([], [], [], [], [])
            for i, text in enumerate(batch.column(1)):
                ids = np.array([*enc.encode(text.as_py(), allowed_special="all"), end_id], "<u4")
                for k, (start, length) in enumerate(cut(len(ids), capacity)):
                    part = ids[start : start + length]
                    keys.append(i)
                    for col, x in zip(cols, (k, start, length, zlib.crc32(part.tobytes()), part.astype("int32") if with_ids else None), strict=True):
                        col.append(x)
            out = [batch.column(0).take(pa.array(keys, pa.int64())), pa.array(cols[0], pa.int32()), *(pa.array(c, pa.int64()) for c in cols[1:4])]
            yield pa.RecordBatch.from_arrays(out + ([pa.array(cols[4], pa.list_(pa.int32()))] if with_ids else []), names=schema.names)

    return docs.select("doc_id", text_of().alias("text")).mapInArrow(hashing.lean(encode), schema)


def plan(counts: dict[int, int], capacity: int) -> list[tuple[int, dict[int, int]]]:
    """(times, {length: copies}) of each bin pattern, by minimum bin slack; counts has pieces by length."""
    left = {k: v for k, v in counts.items() if v > 0}
    if left and (min(left) < 1 or max(left) > capacity):
        raise ValueError("a length is not within the capacity")
    out = []
    while left:
        seed = max(left)
        room = capacity - seed
        mask = (1 << (room + 1)) - 1
        reach, steps = 1, []  # bit s: the sum s can be made
        for length in sorted(x for x in left if x <= room):
            n, part = min(left[length] - (length == seed), room // length), 1
            while n > 0:
                part = min(part, n)
                steps.append((length, part, reach))
                reach |= (reach << (length * part)) & mask
                n, part = n - part, part * 2
        rest, pattern = reach.bit_length() - 1, {seed: 1}
        for length, part, without in reversed(steps):  # large lengths first: small ones fill later gaps
            if rest >= length * part and without >> (rest - length * part) & 1:
                pattern[length] = pattern.get(length, 0) + part
                rest -= length * part
        times = min(left[k] // v for k, v in pattern.items())
        out.append((times, pattern))
        for k, v in pattern.items():
            left[k] -= v * times
            if not left[k]:
                del left[k]
    return out


def segments(patterns: list[tuple[int, dict[int, int]]]) -> dict[int, list[tuple[int, int, int, int, int]]]:
    """By length: (first rank, end rank, times, first sequence, first offset) of the pattern that takes these ranks."""
    taken: dict[int, int] = {}
    out: dict[int, list[tuple[int, int, int, int, int]]] = {}
    base = 0
    for times, pattern in patterns:
        offset = 0
        for length in sorted(pattern, reverse=True):
            copies, lo = pattern[length], taken.get(length, 0)
            out.setdefault(length, []).append((lo, lo + copies * times, times, base, offset))
            taken[length] = lo + copies * times
            offset += copies * length
        base += times
    return out


def place(items: DataFrame, capacity: int = CAPACITY, order: tuple[str, ...] = ("doc_id", "piece")) -> DataFrame:
    """items with sequence_id and offset, in place of columns of these names; items has a column length and must give the same rows
    each time it is read."""
    need(items, "length", *order)
    spark = items.sparkSession
    counts = {r["length"]: r["n"] for r in items.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most `capacity` rows
    found = segments(plan(counts, capacity))
    rank, segs, seg, key = unused(items, "_rank", "_segs", "_seg", "_length")
    plans = spark.createDataFrame([(k, v) for k, v in found.items()], f"{key} long, {segs} array<struct<lo: long, hi: long, times: long, base: long, off: long>>")
    rows = ranked(items, ["length"], spread(items, *order), list(order), rank)
    mine = F.filter(segs, lambda s: (F.col(rank) >= s["lo"]) & (F.col(rank) < s["hi"]))[0]
    at = F.col(rank) - F.col(f"{seg}.lo")
    return (
        rows.join(F.broadcast(plans), F.col("length") == F.col(key)).withColumn(seg, mine)
        .withColumn("sequence_id", F.col(f"{seg}.base") + at % F.col(f"{seg}.times"))
        .withColumn("offset", F.col(f"{seg}.off") + F.floor(at / F.col(f"{seg}.times")).cast("long") * F.col("length"))
        .drop(rank, seg, segs, key)
    )


def packed_documents(docs: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    stored = written(pieces(docs, capacity, with_ids=False), "pieces")
    return place(stored, capacity).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")
