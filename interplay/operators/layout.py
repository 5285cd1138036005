"""Data sets of packed feature codes.

A row's features are packed in one number, or in an array of them beyond 62 bits, and equal rows are merged to a weight: every
measure depends on the rows through the frequencies of their patterns only.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.durable import settled
from ..sources.encoders import FeatureSpec

WORD_BITS = 62


@dataclass(frozen=True)
class Feature:
    index: int
    name: str
    word: int
    shift: int
    width: int
    cardinality: int
    group: str | None = None
    position: float | None = None

    @property
    def mask(self) -> int:
        return ((1 << self.width) - 1) << self.shift


@dataclass(frozen=True)
class Dataset:
    """codes(code, w) with one entry per distinct row; code is a BIGINT, or an ARRAY<BIGINT> if there is more than one word."""

    codes: DataFrame
    features: tuple[Feature, ...]
    rows: int
    _cache: dict = field(default_factory=dict, compare=False, repr=False)

    @property
    def spark(self) -> SparkSession:
        return self.codes.sparkSession

    @property
    def words(self) -> int:
        return 1 + max((f.word for f in self.features), default=0)

    @property
    def binary(self) -> bool:
        return all(f.cardinality == 2 for f in self.features)

    def index(self, name: str) -> int:
        return next(f.index for f in self.features if f.name == name)

    def mask_of(self, members: Sequence[int]) -> int | list[int]:
        """The mask of a set as a number, or as one number per word."""
        parts = [sum(f.mask for f in (self.features[m] for m in members) if f.word == w) for w in range(self.words)]
        return parts[0] if self.words == 1 else parts

    def mask(self, members: Column) -> Column:
        """The mask of a column of members, of the type of the codes."""

        def of(word: int) -> Column:
            masks = F.array(*[F.lit(f.mask if f.word == word else 0).cast("long") for f in self.features])
            return F.aggregate(members, F.lit(0).cast("long"), lambda a, m: a.bitwiseOR(F.get(masks, m)))

        return of(0) if self.words == 1 else F.array(*[of(w) for w in range(self.words)])

    def common(self, a: Column, b: Column) -> Column:
        """The bits that two codes or masks have in common."""
        return a.bitwiseAND(b) if self.words == 1 else F.zip_with(a, b, lambda x, y: x.bitwiseAND(y))

    def distinct_codes(self) -> int:
        """How many different rows there are; the codes are merged, so this only counts them."""
        if "codes" not in self._cache:
            self._cache["codes"] = self.codes.count()
        return self._cache["codes"]

    def layout(self) -> str:
        """packed where codes condense (few distinct patterns), sliced otherwise."""
        return "packed" if self.words == 1 and self.distinct_codes() * 4 <= max(self.rows, 1) else "sliced"

    def catalogue(self) -> DataFrame:
        from .info import marginals

        own = marginals(self)
        rows = [(f.index, f.name, f.shift, f.width, f.cardinality, f.group, f.position, *own[f.index]) for f in self.features]
        return self.spark.createDataFrame(rows, "feature int, name string, shift int, width int, cardinality int, feature_group string, position double, ones long, h double")

    def select(self, members: Sequence[int]) -> Dataset:
        """The data set of some features, renumbered from 0 and merged again."""
        kept = pack([replace_spec(self.features[m]) for m in members])
        parts = [F.lit(0).cast("long")] * (1 + max((f.word for f in kept), default=0))
        for f, m in zip(kept, members, strict=True):
            parts[f.word] = parts[f.word].bitwiseOR(F.call_function("shiftleft", self.value(m).cast("long"), F.lit(f.shift)))
        code = parts[0] if len(parts) == 1 else F.array(*parts)
        return from_codes(self.codes.select(code.alias("code"), "w").groupBy("code").agg(F.sum("w").alias("w")), kept, self.rows)

    def value(self, m: int) -> Column:
        """The feature's value in a row of codes."""
        f = self.features[m]
        word = F.col("code") if self.words == 1 else F.get("code", F.lit(f.word))
        return F.call_function("shiftrightunsigned", word, F.lit(f.shift)).bitwiseAND(F.lit((1 << f.width) - 1))

    def wide(self) -> DataFrame:
        """One column per feature, and w."""
        return self.codes.select(*[self.value(f.index).cast("int").alias(f.name) for f in self.features], "w")

    def long(self) -> DataFrame:
        """code, w, feature, value."""
        pairs = F.array(*[F.struct(F.lit(f.index).alias("feature"), self.value(f.index).cast("int").alias("value")) for f in self.features])
        return self.codes.select("code", "w", F.inline(pairs))


def replace_spec(f: Feature) -> FeatureSpec:
    return FeatureSpec(f.name, "", f.cardinality, f.group, f.position)


def pack(specs: Sequence[FeatureSpec]) -> tuple[Feature, ...]:
    """Places for the features, none of them across two words."""
    out, word, shift = [], 0, 0
    for i, s in enumerate(specs):
        if shift + s.width > WORD_BITS:
            word, shift = word + 1, 0
        out.append(Feature(i, s.name, word, shift, s.width, s.cardinality, s.group, s.position))
        shift += s.width
    return tuple(out)


def bind(df: DataFrame, specs: Sequence[FeatureSpec], on_null: str = "error", weight: str | None = None, rows: int | None = None) -> Dataset:
    """Encode df by specs and merge equal rows.

    on_null: error (fail while running), false (0), drop_row, or own_level (a further value of the feature).
    """
    if on_null not in ("error", "false", "drop_row", "own_level"):
        raise ValueError(f"unknown null policy {on_null}")
    if on_null == "own_level":
        specs = [replace(s, cardinality=s.cardinality + 1) for s in specs]
    features = pack(specs)
    values = []
    for s in specs:
        v = F.expr(s.sql).cast("long")
        if on_null == "error":
            v = F.coalesce(v, F.raise_error(F.lit(f"feature {s.name} is null")).cast("long"))
        elif on_null != "drop_row":
            v = F.coalesce(v, F.lit(s.cardinality - 1 if on_null == "own_level" else 0).cast("long"))
        values.append(v)
    parts = [F.lit(0).cast("long")] * (1 + max((f.word for f in features), default=0))
    for f, v in zip(features, values, strict=True):
        parts[f.word] = parts[f.word].bitwiseOR(F.call_function("shiftleft", v, F.lit(f.shift)))
    code = parts[0] if len(parts) == 1 else F.array(*parts)
    coded = df.select(code.alias("code"), (F.col(weight) if weight else F.lit(1)).cast("long").alias("w"))
    if on_null == "drop_row":
        coded = coded.where(F.col("code").isNotNull() if len(parts) == 1 else ~F.exists("code", lambda c: c.isNull()))
    return from_codes(coded.groupBy("code").agg(F.sum("w").alias("w")), features, rows)


def from_codes(codes: DataFrame, features: Sequence[Feature], rows: int | None = None) -> Dataset:
    """A data set of merged codes, written to the shared folder since every pass reads them."""
    kept = settled(codes, "codes")
    total = rows if rows is not None else kept.agg(F.coalesce(F.sum("w"), F.lit(0)).alias("n")).first()["n"]
    return Dataset(kept, tuple(features), int(total))


def inline_codes(spark: SparkSession, codes: Sequence[int], names: Sequence[str]) -> Dataset:
    rows = spark.createDataFrame([(int(c),) for c in codes], "code long").groupBy("code").agg(F.count(F.lit(1)).alias("w"))
    return from_codes(rows, pack([FeatureSpec(n, "") for n in names]))


def unpack(batch: pa.RecordBatch, features: Sequence[Feature], words: int) -> tuple[np.ndarray, np.ndarray]:
    """Feature values (rows x features) and weights of a batch of codes."""
    code, w = batch.column(0), batch.column(1).to_numpy()
    flat = code.to_numpy().reshape(-1, 1) if words == 1 else code.flatten().to_numpy().reshape(-1, words)
    values = np.stack([flat[:, f.word] >> f.shift & ((1 << f.width) - 1) for f in features], 1) if features else np.zeros((len(w), 0), np.int64)
    return values, w
