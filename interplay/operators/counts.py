"""Contingency counts of many feature sets in one scan.

packed: masks are broadcast to the merged codes and (mask, cell) counted, all in generated code.  sliced: each task turns its
codes into a bit string per feature, and the cells of a set of binary features follow from the sizes of the intersections
of its subsets, each of which is found once for all sets that have it; sets with wider features are tabulated.  Either way what is shuffled are counts, and a pass takes sets
of a bounded number of cells.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.measures import entropy_of
from .layout import Dataset, unpack

#: Cells of all sets that one pass counts, in either layout; more sets are counted in several passes.
PASS_CELLS = 1 << 22
#: Row-by-set cells, or words of bit strings, that a task holds at once.
CELLS = 1 << 21


def _passes(ds: Dataset, sets: DataFrame) -> list[DataFrame]:
    """sets in parts of at most PASS_CELLS cells, dealt by a hash of the members."""
    widths = F.array(*[F.lit(f.width) for f in ds.features])
    width = F.aggregate("members", F.lit(0), lambda a, m: a + F.get(widths, m))
    cells = sets.agg(F.sum(F.pow(F.lit(2.0), width)).alias("n")).first()["n"] or 0
    parts = max(1, -(-int(cells * 1.05) // PASS_CELLS))
    return [sets] if parts == 1 else [sets.where(F.pmod(F.xxhash64("members"), F.lit(parts)) == p) for p in range(parts)]


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def contingency(ds: Dataset, sets: DataFrame) -> DataFrame:
    """mask, cell, n for each set (members, mask) and each of its cells that occurs; a cell is what a code has in common with the mask."""

    def one(part: DataFrame) -> DataFrame:
        few = F.broadcast(part.select("mask").distinct())
        return ds.codes.crossJoin(few).groupBy("mask", ds.common(F.col("code"), F.col("mask")).alias("cell")).agg(F.sum("w").alias("n"))

    return _union([one(part) for part in _passes(ds, sets)])


def _tabulated(values: np.ndarray, w: np.ndarray, sets: np.ndarray, sizes: np.ndarray, width: int) -> np.ndarray:
    """Cells of sets with features of any width."""
    at = np.concatenate((np.zeros((len(sets), 1), int), np.cumsum(sizes[sets], 1)[:, :-1]), 1)
    total = np.zeros((len(sets), 1 << width), np.int64)
    chunk = max(1, CELLS // max(1, len(w)))
    for s in range(0, len(sets), chunk):
        part = sets[s : s + chunk]
        cell = np.zeros((len(values), len(part)), np.int64)
        for j in range(sets.shape[1]):
            cell |= values[:, part[:, j]] << at[s : s + chunk, j]
        cell += np.arange(len(part)) << width
        total[s : s + chunk] += np.rint(np.bincount(cell.ravel(), np.repeat(w, len(part)), len(part) << width)).astype(np.int64).reshape(len(part), -1)
    return total


def sliced(values: np.ndarray, w: np.ndarray) -> list[tuple[int, np.ndarray]]:
    """(weight, bits) planes: 64 rows a word for each feature, over the rows whose weight has that bit; a hot row is in few planes."""
    out = []
    for b in range(int(w.max(initial=0)).bit_length()):
        rows = np.flatnonzero(w >> b & 1)
        if len(rows):
            bits = np.packbits(values[rows].astype(np.uint8).T, axis=1)
            out.append((1 << b, np.ascontiguousarray(np.pad(bits, ((0, 0), (0, -bits.shape[1] % 8)))).view(np.uint64)))
    return out


def _intersections(planes: list[tuple[int, np.ndarray]], sets: np.ndarray) -> np.ndarray:
    """Rows that have all members, of each set."""
    total = np.zeros(len(sets), np.int64)
    for weight, bits in planes:
        chunk = max(1, CELLS // max(1, bits.shape[1]))
        for s in range(0, len(sets), chunk):
            part = sets[s : s + chunk]
            word = bits[part[:, 0]]
            for j in range(1, sets.shape[1]):
                word = word & bits[part[:, j]]
            total[s : s + chunk] += weight * np.bitwise_count(word).sum(1, dtype=np.int64)
    return total


def _shared_subsets(sets: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each choice of members by bits: the different subsets that it makes of the sets, and which one each set has."""
    n = sets.shape[1]
    out = [(np.zeros((0, 0), int), np.zeros(0, int))]
    for c in range(1, 1 << n):
        own, back = np.unique(sets[:, [j for j in range(n) if c >> j & 1]], axis=0, return_inverse=True)
        out.append((own, back.ravel()))
    return out


def _to_cells(total: np.ndarray) -> None:
    """From the sizes of the intersections of each set's subsets to its cells, in place, by inclusion and exclusion."""
    n = total.shape[1].bit_length() - 1
    for j in range(n):
        for c in range(1 << n):
            if not c >> j & 1:
                total[:, c] -= total[:, c | 1 << j]


def _gathered(batches, features, words: int, rows: int = 1 << 16):
    """Values and weights of the codes, in blocks of some ten thousand rows however small the batches are."""
    parts, n = [], 0
    for batch in batches:
        parts.append(unpack(batch, features, words))
        n += batch.num_rows
        if n >= rows:
            yield np.concatenate([v for v, _ in parts]), np.concatenate([w for _, w in parts])
            parts, n = [], 0
    if n:
        yield np.concatenate([v for v, _ in parts]), np.concatenate([w for _, w in parts])


def cell_counts(ds: Dataset, members: np.ndarray) -> DataFrame:
    """at, cell, n for equally large sets (a row of feature numbers each): the set's row, its cell with bits in the order of the members."""
    n = members.shape[1]
    features, words, binary = ds.features, ds.words, ds.binary
    sizes = np.array([f.width for f in features])
    width = int(sizes[members].sum(1).max(initial=n))
    shared = ds.spark.sparkContext.broadcast(members.astype(np.int32))  # of a bounded pass

    def run(batches):
        sets = shared.value
        total = np.zeros((len(sets), 1 << width), np.int64)
        parts = _shared_subsets(sets) if binary else []
        for values, w in _gathered(batches, features, words):
            if not binary:
                total += _tabulated(values, w, sets, sizes, width)
                continue
            planes = sliced(values, w)
            total[:, 0] += int(w.sum())
            for c in range(1, len(parts)):
                own, back = parts[c]
                total[:, c] += _intersections(planes, own)[back]
        if binary:
            _to_cells(total)
        at, cell = np.nonzero(total)
        for s in range(0, len(at), 1 << 16):
            a, c = at[s : s + (1 << 16)], cell[s : s + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(c, pa.int64()), pa.array(total[a, c])], names=["at", "cell", "n"])

    return ds.codes.select("code", "w").mapInArrow(run, "at long, cell long, n long").groupBy("at", "cell").agg(F.sum("n").alias("n"))


def set_cells(ds: Dataset, sets: DataFrame) -> DataFrame:
    """members, cell, n of sets (members) of any sizes, by the sliced layout."""
    frames = []
    for size in sorted(r["size"] for r in sets.select(F.size("members").alias("size")).distinct().collect()):
        for part in _passes(ds, sets.where(F.size("members") == size).select("members")):
            m = np.array(part.distinct().toArrow().column("members").to_pylist(), int).reshape(-1, size)
            if len(m):
                names = ds.spark.createDataFrame(pa.table({"at": np.arange(len(m)), "members": pa.array(m.tolist(), pa.list_(pa.int32()))}))
                frames.append(cell_counts(ds, m).join(F.broadcast(names), "at").select("members", "cell", "n"))
    return _union(frames) if frames else ds.spark.createDataFrame([], "members array<int>, cell long, n long")


def dense_counts(ds: Dataset, members: np.ndarray) -> np.ndarray:
    """The counts of cell_counts() as an array (sets by cells), for a bounded number of them."""
    width = int(np.array([f.width for f in ds.features])[members].sum(1).max(initial=members.shape[1]))
    if len(members) << width > PASS_CELLS:
        raise ValueError("too many cells for one array; use set_cells")
    got = cell_counts(ds, members).toArrow() if len(members) else None
    out = np.zeros((len(members), 1 << width), np.int64)
    if got is not None:
        out[got.column("at").to_numpy(), got.column("cell").to_numpy()] = got.column("n").to_numpy()
    return out


def joint_entropies(ds: Dataset, sets: DataFrame, layout: str = "auto") -> DataFrame:
    """members and h, the joint entropy, of sets (members, mask), counted in the layout that the data ask for."""
    if (ds.layout() if layout == "auto" else layout) == "packed":
        h = contingency(ds, sets).groupBy("mask").agg(entropy_of(F.col("n"), ds.rows).alias("h"))
        return sets.select("members", "mask").join(h, "mask").select("members", "h")
    return set_cells(ds, sets).groupBy("members").agg(entropy_of(F.col("n"), ds.rows).alias("h"))


def supports(ds: Dataset, members: np.ndarray) -> np.ndarray:
    """Rows that have all members of each set."""
    return dense_counts(ds, members)[:, -1]


def cells_from_supports(support: dict[frozenset[int], int], members: tuple[int, ...], rows: int) -> list[int]:
    """Cell counts of a set from the supports of its subsets, by inclusion and exclusion."""
    n = len(members)
    x = [rows if not c else support[frozenset(members[j] for j in range(n) if c >> j & 1)] for c in range(1 << n)]
    for j in range(n):
        for c in range(1 << n):
            if not c >> j & 1:
                x[c] -= x[c | 1 << j]
    return x
