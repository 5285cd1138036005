"""Encoders: SQL texts that turn source columns into bits or small fields.

An encoder is text rather than a Column so that a catalogue can be stored, shown and checked against another SQL engine.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class FeatureSpec:
    """A feature: bits shift .. shift+width-1 of a row's code.  sql gives a boolean, or a number below cardinality."""

    name: str
    sql: str
    cardinality: int = 2
    group: str | None = None
    position: float | None = None

    @property
    def width(self) -> int:
        return max(1, (self.cardinality - 1).bit_length())


def threshold(column: str, op: str, value: object) -> str:
    if op not in ("<", "<=", ">", ">=", "=", "<>"):
        raise ValueError(f"unknown comparison {op}")
    return f"({column} {op} {value})"


def _text(value: object) -> str:
    return "'" + value.replace("'", "''") + "'" if isinstance(value, str) else str(value)


def equals(column: str, value: object) -> str:
    return f"({column} = {_text(value)})"


def one_of(column: str, values: Sequence[object]) -> str:
    return f"({column} IN ({', '.join(map(_text, values))}))"


def parity(column: str) -> str:
    return f"(CAST({column} AS BIGINT) % 2 = 1)"


def has_word(column: str, word: str, matches: str = "regexp_like") -> str:
    return f"({matches}(lower({column}), '(^|[^a-z]){word}([^a-z]|$)'))"


def element_sign(column: str, d: int, item: str = "element_at({column}, {d})") -> str:
    return f"({item.format(column=column, d=d)} > 0)"


def json_flag(column: str, path: str, predicate: str) -> str:
    return f"(CAST(get_json_object({column}, '{path}') AS DOUBLE) {predicate})"


def date_after(column: str, day: str) -> str:
    return f"({column} >= TIMESTAMP '{day}')"


def xor_of(*features: str) -> str:
    """Parity of boolean texts."""
    out = features[0]
    for x in features[1:]:
        out = f"({out} <> {x})"
    return out


def bin_trait(column: str, cuts: Sequence[float]) -> str:
    """Number of cuts that the value is at or above: 0 .. len(cuts)."""
    return "(" + " + ".join(f"CASE WHEN {column} >= {c} THEN 1 ELSE 0 END" for c in cuts) + ")"


def quantile_cuts(df: DataFrame, column: str, bins: int = 5, exact: bool = False) -> list[float]:
    """Cuts that leave about as many rows in each bin; exact ones hold all different values in one task."""
    at = [i / bins for i in range(1, bins)]
    q = F.percentile(column, F.array(*map(F.lit, at))) if exact else F.percentile_approx(column, F.array(*map(F.lit, at)), F.lit(100_000))
    return [float(c) for c in df.agg(q.alias("q")).first()["q"] or []]


def equal_width_cuts(low: float, high: float, bins: int = 5) -> list[float]:
    return [low + (high - low) * i / bins for i in range(1, bins)]
