"""Windowed interaction measures over event streams: counts are kept as state, measures derive from them.

presence() takes a batch or a stream and gives the bits of each (window, user); in append mode a stream emits a window
once the watermark has passed it.  code_counts() and multi_information_of() are batch steps over finished windows, which a
stream applies to each micro-batch.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _timed(events: DataFrame, time: str, watermark: str | None) -> DataFrame:
    """A stream gets its watermark, on a time with a zone, as watermarks need."""
    if not events.isStreaming:
        return events
    timed = events.withColumn(time, F.col(time).cast("timestamp"))
    return timed.withWatermark(time, watermark) if watermark else timed


def presence(events: DataFrame, kinds: Sequence[str], window: str, slide: str | None = None, watermark: str | None = "1 hour", time: str = "ts", user: str = "user_id", kind: str = "event_type") -> DataFrame:
    """w_start, w_end, user, code: bit i is set if the user has an event of kinds[i] in the window.

    Without a watermark a stream drops no late event and closes no window, as the replay of a finished table wants it."""
    bits = F.coalesce(*[F.when(F.col(kind) == k, F.lit(1 << i)) for i, k in enumerate(kinds)], F.lit(0)).cast("long")
    w = F.window(time, window, slide) if slide else F.window(time, window)
    timed = _timed(events, time, watermark)
    got = timed.groupBy(w.alias("w"), F.col(user).alias("user")).agg(F.bit_or(bits).alias("code"))
    return got.select("w", F.col("w.start").alias("w_start"), F.col("w.end").alias("w_end"), "user", "code")


def code_counts(present: DataFrame) -> DataFrame:
    """w_start, code, n of finished windows (a batch step)."""
    return present.groupBy("w_start", "code").agg(F.count(F.lit(1)).alias("n"))


def multi_information_of(counts: DataFrame, masks: Sequence[int], keys: Sequence[str] = ("w_start",)) -> DataFrame:
    """keys, mask, rows, c: the multi-information of single-bit sets, from (keys, code, n)."""
    sets = F.array(*[F.struct(F.lit(m).cast("long").alias("mask"), F.lit(s).cast("long").alias("part")) for m in masks for s in [m, *[1 << i for i in range(62) if m >> i & 1]]])
    cells = counts.select(*keys, "code", "n", F.inline(sets)).groupBy(*keys, "mask", "part", F.col("code").bitwiseAND(F.col("part")).alias("cell")).agg(F.sum("n").alias("n"))
    h = cells.groupBy(*keys, "mask", "part").agg(F.sum("n").alias("rows"), (F.log2(F.sum("n")) - F.sum(F.col("n") * F.log2("n")) / F.sum("n")).alias("h"))
    sign = F.when(F.col("part") == F.col("mask"), -F.col("h")).otherwise(F.col("h"))
    return h.groupBy(*keys, "mask").agg(F.max("rows").alias("rows"), F.greatest(F.sum(sign), F.lit(0.0)).alias("c"))


def window_multi_information(events: DataFrame, kinds: Sequence[str], masks: Sequence[int], window: str, slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """w_start, mask, rows, c of a batch of events."""
    return multi_information_of(code_counts(presence(events, kinds, window, slide, watermark)), masks)


def run_windows(stream: DataFrame, kinds: Sequence[str], masks: Sequence[int], window: str, sink: Callable[[DataFrame, int], None], checkpoint: str, slide: str | None = None, watermark: str = "1 hour"):
    """Starts a query that hands each micro-batch's finished windows, as (w_start, mask, rows, c), to sink."""
    present = presence(stream, kinds, window, slide, watermark).select("w_start", "user", "code")

    def batch(df: DataFrame, number: int) -> None:
        sink(multi_information_of(df.groupBy("w_start", "code").agg(F.count(F.lit(1)).alias("n")), masks), number)

    # a finished window's users are all emitted in one micro-batch, so that its second aggregate is a batch one
    return present.writeStream.outputMode("append").option("checkpointLocation", checkpoint).foreachBatch(batch).trigger(availableNow=True).start()


def session_presence(events: DataFrame, kinds: Sequence[str], gap: str, watermark: str = "1 hour", time: str = "ts", user: str = "user_id", kind: str = "event_type") -> DataFrame:
    """s_start, s_end, user, code, events of each user's sessions, which a pause of `gap` ends."""
    bits = F.coalesce(*[F.when(F.col(kind) == k, F.lit(1 << i)) for i, k in enumerate(kinds)], F.lit(0)).cast("long")
    timed = _timed(events, time, watermark)
    got = timed.groupBy(F.session_window(time, gap).alias("s"), F.col(user).alias("user")).agg(F.bit_or(bits).alias("code"), F.count(F.lit(1)).alias("events"))
    return got.select(F.col("s.start").alias("s_start"), F.col("s.end").alias("s_end"), "user", "code", "events")


def last_state(events: DataFrame, kinds: Sequence[str], time: str = "ts", user: str = "user_id", kind: str = "event_type", key: str = "event_id") -> DataFrame:
    """As-of state: for each event, when the user last had an event of each kind before it."""
    from pyspark.sql.window import Window

    w = Window.partitionBy(user).orderBy(time, key).rowsBetween(Window.unboundedPreceding, -1)

    def last(k: str) -> Column:
        return F.last(F.when(F.col(kind) == k, F.col(time)), ignorenulls=True).over(w)

    return events.select(key, user, time, kind, *[last(k).alias(f"last_{k}") for k in kinds])


def running_counts(stream: DataFrame) -> DataFrame:
    """w_start, code, n: the running number of rows (w_start, code) of each code, for the codes that a micro-batch changed.

    An update-mode alternative to the append-mode aggregate; the state of a window is its codes and their counts.
    """

    def add(key, frames, state):
        import pandas as pd

        codes, counts = state.get if state.exists else ([], [])
        total, fresh = dict(zip(codes, counts, strict=True)), set()
        for pdf in frames:
            for code, n in pdf["code"].value_counts().items():
                total[int(code)] = total.get(int(code), 0) + int(n)
                fresh.add(int(code))
        state.update((list(total), list(total.values())))
        out = sorted(fresh)
        yield pd.DataFrame({"w_start": [key[0]] * len(out), "code": out, "n": [total[c] for c in out]})

    return stream.groupBy("w_start").applyInPandasWithState(add, "w_start timestamp, code long, n long", "codes array<long>, counts array<long>", "update", "NoTimeout")


def replayed(stream: DataFrame, folder: str, checkpoint: str, keys: Sequence[str]) -> DataFrame:
    """What an update-mode stream comes to once it has read all that there is: of each key its last row.

    Each micro-batch is written with its number, so that a repeated one replaces itself.
    """

    def batch(df: DataFrame, number: int) -> None:
        df.withColumn("batch", F.lit(number)).write.mode("overwrite").parquet(f"{folder}/batch={number}.rows")

    stream.writeStream.outputMode("update").option("checkpointLocation", checkpoint).foreachBatch(batch).trigger(availableNow=True).start().awaitTermination()
    spark = stream.sparkSession
    rows = spark.read.schema(f"{stream.schema.simpleString()[7:-1].replace(':', ' ')}, batch int").parquet(f"{folder}/batch=*.rows")
    others = [c for c in stream.columns if c not in keys]
    return rows.groupBy(*keys).agg(*[F.max_by(c, "batch").alias(c) for c in others])
