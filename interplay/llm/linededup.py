"""Repeated runs of lines, found by a suffix array over line ids, built by distributed prefix doubling.

Lines get ordered ids.  In round k every place whose next 2^k lines all recur gets the rank of these lines, from the ranks
of its two halves, and drops out once its lines occur nowhere else; so the work shrinks with what still repeats.
Places of one rank are a longest-common-prefix interval of depth 2^k or more.  Each place then takes its deepest interval that has
an earlier place (by doc_id, then position), and the interval is refined by the ranks of the following lines, from the largest half
down, as long as the refined one still has an earlier place: what results is the longest run that the place shares with any
place before it, and the first copy of that run.  Runs of MIN_WORDS words or more are deleted, but for the first copy; shorter ones
(a formula, a heading, a licence line) stay.

Lines end at a line feed.  Nulls: a null text has no lines and stays null.  A document that loses all lines stays as an
empty text.  Rows with the same doc_id and text are one sequence and lose the same lines (the near-duplicate stage takes
repeated rows); a null doc_id comes first in the order, which is that of numbers for whole-number ids and of texts for others.
Runs never reach over the end of a document.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..sources.durable import dropped
from .common import lookup, need, text_of, tidied, written

#: Words that make a repeated run worth deleting.
MIN_WORDS = 50
_AT = ["d", "t", "pos"]


def _key(docs: DataFrame) -> DataFrame:
    """docs with d and t, which name a document in the order of doc_id."""
    whole = isinstance(docs.schema["doc_id"].dataType, T.IntegralType)
    d = F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))) if whole else F.coalesce(F.col("doc_id").cast("string"), F.lit(""))
    return docs.withColumns({"d": d, "t": F.xxhash64(text_of())})


def lines(docs: DataFrame) -> DataFrame:
    """d, t, pos, a, b (128 bits that stand for the line), w (words)."""
    split = _key(docs.where(F.col("text").isNotNull()).select("doc_id", "text"))
    each = split.select("d", "t", F.posexplode(F.split("text", "\n")).alias("pos", "line"))
    words = F.regexp_count("line", F.lit(r"[^ \t\r]+"))
    return each.select(*_AT, F.xxhash64("line").alias("a"), F.xxhash64(F.lit(1), "line").alias("b"), words.alias("w"))


def _place(prefix: str = "") -> Column:
    return F.struct(*[F.col(prefix + c).alias(c) for c in _AT])


def _ordered(groups: DataFrame, within: list[str], bucket: Column, order: list[str], base: Column) -> DataFrame:
    """groups (one row per key, n places each) with rank: base, plus the places of smaller keys of `within`.

    bucket must rise with the order; sums run inside a bucket, and over the buckets for what lies before.
    """
    put = groups.withColumn("_bucket", bucket)
    inside = Window.partitionBy(*within, "_bucket").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    ahead = Window.partitionBy(*within).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    before = put.groupBy(*within, "_bucket").agg(F.sum("n").alias("_n")).withColumn("_before", F.coalesce(F.sum("_n").over(ahead), F.lit(0))).drop("_n")
    summed = put.withColumn("_inside", F.coalesce(F.sum("n").over(inside), F.lit(0)))
    return summed.join(before, [*within, "_bucket"]).withColumn("rank", base + F.col("_before") + F.col("_inside")).drop("_bucket", "_before", "_inside")


def levels(rows: DataFrame) -> list[DataFrame]:
    """For k = 0, 1, ...: d, t, pos, rank, first of the places whose 2^k lines recur; level 0 also has w."""
    spark = rows.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    total = rows.count()
    groups = rows.groupBy("a", "b").agg(F.count(F.lit(1)).alias("n"), F.min(_place()).alias("first")).where("n > 1")
    bucket = F.floor((F.shiftright("a", 16) + F.lit(2**47)) * F.lit(parts) / F.lit(2**48))
    named = written(_ordered(groups, [], bucket, ["a", "b"], F.lit(0)), "line-groups")
    out = [written(lookup(rows, named, ["a", "b"], "n", total).select(*_AT, "w", "rank", "first"), "level")]
    dropped(named)
    while True:
        half = 1 << (len(out) - 1)
        now = out[-1]
        size = now.count()
        if not size:
            tidied(spark)
            return out[:-1] or out
        later = now.select("d", "t", (F.col("pos") - half).alias("pos"), F.col("rank").alias("rb"))
        pairs = written(now.select(*_AT, F.col("rank").alias("ra")).join(later, _AT), "pairs")
        groups = pairs.groupBy("ra", "rb").agg(F.count(F.lit(1)).alias("n"), F.min(_place()).alias("first")).where("n > 1")
        named = written(_ordered(groups, ["ra"], F.floor(F.col("rb") * F.lit(parts) / F.lit(total)), ["rb"], F.col("ra")), "groups")
        out.append(written(lookup(pairs, named, ["ra", "rb"], "n", size).select(*_AT, "rank", "first"), "level"))
        dropped(pairs, named)


def longest(found: list[DataFrame]) -> DataFrame:
    """d, t, pos, len, first of every place with an earlier one: their longest common prefix, and the first place that has it.

    A row is a place in an interval, which its depth and first place name.  A step refines each interval by the rank of the
    next 2^k lines: a place with an earlier one in the refined interval goes there.  The first place of a refined interval stays where it is
    for its own sake, and a copy of it goes along as a witness.  No other witness is needed, for the first of all places with
    a run of lines has never left for a deeper interval, or it would not be the first.
    """
    copies = None
    for k, level in enumerate(found):
        own = level.where(_place() != F.col("first")).select(*_AT, F.struct(F.lit(k).alias("k"), F.col("first").alias("first")).alias("deep"))
        copies = own if copies is None else copies.unionByName(own)
    deepest = copies.groupBy(*_AT).agg(F.max("deep").alias("deep")).select(*_AT, F.expr("shiftleft(1, deep.k)").alias("len"), F.col("deep.k").alias("k"), F.col("deep.first").alias("first"))
    deepest = written(deepest.withColumn("real", F.lit(True)), "copies")
    witness = deepest.select("first", "len", "k").distinct().select("first.*", "len", "k", "first", F.lit(False).alias("real"))
    now = written(deepest.unionByName(witness), "refined")
    dropped(deepest)
    key = ["first", "len", "rank"]
    for k in reversed(range(len(found) - 1)):  # an interval of depth 2^j can only be extended by less than 2^j
        rank = found[k].select("d", "t", F.col("pos").alias("_p"), "rank")
        far = now.where(F.col("k") > k).withColumn("_p", F.col("pos") + F.col("len")).join(rank, ["d", "t", "_p"], "left")
        far = written(far.select(*now.columns, "rank"), "next")
        some = far.where("rank is not null")
        groups = some.groupBy(*key).agg(F.count(F.lit(1)).alias("n"), F.min(_place()).alias("to")).where("n > 1")
        groups = written(groups, "intervals")
        met = lookup(some, groups, key, "n", far.count(), "left").withColumn("goes", F.col("to").isNotNull() & (F.col("to") != _place()))
        moved = met.select(*_AT, F.when(F.col("goes"), F.col("len") + (1 << k)).otherwise(F.col("len")).alias("len"), "k", F.when(F.col("goes"), F.col("to")).otherwise(F.col("first")).alias("first"), "real")
        along = groups.select("to.*", (F.col("len") + (1 << k)).alias("len"), F.lit(len(found)).alias("k"), F.col("to").alias("first"), F.lit(False).alias("real"))
        still = far.where("rank is null").select(*now.columns)
        after = written(moved.unionByName(still).unionByName(along).unionByName(now.where(F.col("k") <= k)), "refined")
        dropped(now, far, groups)
        now = after
    return now.where("real").select(*_AT, "len", "first")


def runs(rows: DataFrame, found: list[DataFrame] | None = None) -> DataFrame:
    """d, t, pos, len, words, first: from each place but first copies, the longest run shared with an earlier place."""
    found = found or levels(rows)
    w = Window.partitionBy("d", "t").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    sums = found[0].select(*_AT, "w", F.sum("w").over(w).alias("_sum"))
    end = sums.select("d", "t", F.col("pos").alias("_end"), F.col("_sum").alias("_to"))
    return (
        longest(found).join(sums, _AT).withColumn("_end", F.col("pos") + F.col("len") - 1).join(end, ["d", "t", "_end"])
        .select(*_AT, "len", (F.col("_to") - F.col("_sum") + F.col("w")).alias("words"), "first")
    )


def deleted(rows: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """d, t, cuts: the disjoint stretches (s, n) of lines that go, in order."""
    found = levels(rows)
    ends = runs(rows, found).where(F.col("words") >= min_words).select(*_AT, (F.col("pos") + F.col("len")).alias("end"))
    so_far = Window.partitionBy("d", "t").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    order = Window.partitionBy("d", "t").orderBy("pos")
    gone = found[0].select(*_AT).join(ends, _AT, "left").withColumn("reach", F.max("end").over(so_far)).where(F.col("reach") > F.col("pos"))
    islands = gone.withColumn("i", F.col("pos") - F.row_number().over(order)).groupBy("d", "t", "i").agg(F.min("pos").alias("s"), F.count(F.lit(1)).cast("int").alias("n"))
    cuts = written(islands.groupBy("d", "t").agg(F.array_sort(F.collect_list(F.struct("s", "n"))).alias("cuts")), "cuts")
    dropped(*found)
    tidied(rows.sparkSession)
    return cuts


def _rest(cuts: Column, all_lines: Column) -> Column:
    """The lines that no cut takes."""

    def kept(i: Column) -> Column:
        at = F.when(i == 0, F.lit(0)).otherwise(F.get(cuts, i - 1)["s"] + F.get(cuts, i - 1)["n"])
        end = F.when(i == F.size(cuts), F.size(all_lines)).otherwise(F.get(cuts, i)["s"])
        return F.slice(all_lines, at + 1, end - at)

    return F.flatten(F.transform(F.sequence(F.lit(0), F.size(cuts)), kept))


def deduplicated(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """docs, with text without the later copies, n_chars (where docs has it) of the new text, and two more columns:
    lines_seen and lines_removed (packed in the struct `dedup`)."""
    need(docs, "doc_id", "text")
    rows = written(lines(docs).dropDuplicates(_AT), "lines")
    cuts = deleted(rows, min_words)
    dropped(rows)
    keyed = _key(docs.select(F.struct(*docs.columns).alias("_doc"), "doc_id", "text"))
    split = F.split("text", "\n")
    both = keyed.join(cuts.hint("merge"), ["d", "t"], "left")  # cuts grow with the documents, so they are never broadcast
    text = F.when(F.col("cuts").isNull(), F.col("text")).otherwise(F.array_join(_rest(F.col("cuts"), split), "\n"))
    removed = F.coalesce(F.aggregate(F.transform("cuts", lambda c: c["n"]), F.lit(0), lambda x, y: x + y), F.lit(0))
    put = both.select("_doc", text.alias("_text"), F.struct(F.coalesce(F.size(split), F.lit(0)).alias("lines_seen"), removed.alias("lines_removed")).alias("dedup"))
    own = {"text": F.col("_text"), "n_chars": F.coalesce(F.length("_text"), F.lit(0)).cast("long")}
    return put.select(*[(own[c] if c in own else F.col("_doc")[c]).alias(c) for c in docs.columns], "dedup")


def clean_documents(docs: DataFrame) -> DataFrame:
    return deduplicated(docs.select("doc_id", "text")).select("doc_id", "text", "dedup.lines_seen", "dedup.lines_removed")
