"""Best-fit packing by exact-complement hashing.

A document's pieces (at most `capacity` tokens) differ for packing by their length alone, and there are at most
`capacity` lengths. So the plan is made over the histogram of lengths, which is bounded whatever the corpus: the sums of single
pieces, of pairs and of triples are indexed under their availability, and a gap is filled exactly where the index has its
length; only what no combination fills takes the best fit. Whole runs of equal sequences are planned at once. The pieces then take their places by their rank among those of equal length; ranks
come from salted counts, so that a length which a third of all pieces have is no hot group.
"""

from __future__ import annotations

import operator
import sys
import zlib
from array import array

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphagg.llm.base import binary, lean, materialise
from graphagg.llm.tokens import LEAF, remembered

CAPACITY = 4096
SALTS = 256


def _little(enc, ids: list[int]) -> bytes:
    return array("I", ids).tobytes() if sys.byteorder == "little" else np.array(ids, "<u4").tobytes()


def pieces(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, end_id: int = 1, id_col: str = "doc_id", text_col: str = "text", leaf: int = LEAF, ids: bool = False) -> DataFrame:
    """Tokens of every text and end_id after them, in pieces: id_col, piece, start, length, ids_crc32 (and the ids)."""
    kept = docs.select(id_col, text_col)
    kind = kept.schema[id_col].dataType.simpleString()

    def run(batches):
        known = remembered(tokenizer, _little, operator.add, leaf)
        get, words_of = known.__getitem__, known.split
        end = np.array([end_id], "<u4").tobytes()
        for batch in batches:
            row, piece, start, length, crc, own = [], [], [], [], [], []
            for i, value in enumerate(binary(batch.column(1))):
                got = memoryview(b"".join(map(get, words_of(value.as_py()))) + end)
                for k, at in enumerate(range(0, len(got), 4 * capacity)):
                    part = got[at : at + 4 * capacity]
                    row.append(i), piece.append(k), start.append(at // 4), length.append(len(part) // 4), crc.append(zlib.crc32(part))
                    if ids:
                        own.append(np.frombuffer(part, "<u4").astype(np.int32))
            cols = [batch.column(0).take(pa.array(row, pa.int64())), pa.array(piece, pa.int32()), *(pa.array(x, pa.int64()) for x in (start, length, crc))]
            names = [id_col, "piece", "start", "length", "ids_crc32"]
            if ids:
                cols, names = [*cols, pa.array(own, pa.list_(pa.int32()))], [*names, "ids"]
            yield pa.RecordBatch.from_arrays(cols, names)

    return kept.mapInArrow(lean(run), f"`{id_col}` {kind}, piece int, start long, length long, ids_crc32 long" + ", ids array<int>" * ids)


class Lengths:
    """Available pieces by length, with an index of the sums of one, two or three of them.

    counts[x] is the number of pieces of length x, and pairs[s] how many different pairs of available pieces have the sum s (two
    of one length count where there are two). Both follow every change. A triple of sum s is a length x and a pair of sum s - x;
    the one pair that has x itself is counted apart, since it needs another piece of that length."""

    def __init__(self, counts: np.ndarray):
        self.counts, self.pairs = np.zeros_like(counts), np.zeros(2 * len(counts), np.int64)
        for x in np.flatnonzero(counts).tolist():
            self.change(x, int(counts[x]))

    def change(self, x: int, by: int) -> None:
        before, after = int(self.counts[x]), int(self.counts[x]) + by
        self.counts[x] = 0
        if (step := (after > 0) - (before > 0)):
            self.pairs[x + np.flatnonzero(self.counts)] += step
        self.pairs[2 * x] += (after > 1) - (before > 1)
        self.counts[x] = after

    def taken(self, parts: tuple[int, ...]) -> np.ndarray:
        return np.bincount(np.array(parts, np.int64), minlength=len(self.counts))

    def possible(self, parts: tuple[int, ...]) -> bool:
        lengths, times = np.unique(np.array(parts), return_counts=True)
        return bool((self.counts[lengths] >= times).all())

    def pair(self, total: int, besides: int = 0) -> tuple[int, ...] | None:
        """The pair of a sum whose larger part is largest, one piece of length `besides` (if not 0) being taken."""
        if self.pairs[total] <= 0:
            return None
        a = np.arange(min(total - 1, len(self.counts) - 1), (total - 1) // 2, -1)
        for x in a[(self.counts[a] > 0) & (self.counts[total - a] > 0)].tolist():
            if self.possible((x, total - x, besides) if besides else (x, total - x)):
                return x, total - x
        return None

    def triple(self, total: int) -> tuple[int, ...] | None:
        """The triple of a sum whose first part is largest among those that have a pair for the rest."""
        x = np.flatnonzero(self.counts[: max(0, total - 1)])[::-1]
        rest = total - x
        again = rest - x  # the third part, if x is used twice
        third = np.where((again > 0) & (again < len(self.counts)), again, 0)
        with_itself = np.where(again == x, self.counts[x] >= 2, (third > 0) & (self.counts[third] > 0))
        needs = np.where(again == x, self.counts[x] >= 3, (third > 0) & (self.counts[x] >= 2) & (self.counts[third] > 0))
        for a in x[(self.pairs[rest] - with_itself > 0) | needs].tolist():
            if pair := self.pair(total - a, a):
                return (a, *pair)
        return None

    def exact(self, gap: int) -> tuple[int, ...] | None:
        """Available pieces, three at most, that fill a gap; the fewest."""
        if self.counts[gap] > 0:
            return (gap,)
        return self.pair(gap) or self.triple(gap)

    def best(self, gap: int) -> int:
        """The longest available length that fits, or 0."""
        at = np.flatnonzero(self.counts[: gap + 1] > 0)
        return int(at[-1]) if len(at) else 0


def plan(histogram: dict[int, int], capacity: int = CAPACITY) -> list[tuple[tuple[int, ...], int]]:
    """Sequences as (lengths, how many such), every available piece used once; longest first."""
    counts = np.zeros(capacity + 1, np.int64)
    for length, n in histogram.items():
        counts[length] = n
    stock, out = Lengths(counts), []
    while first := stock.best(capacity):
        parts, gap = (first,), capacity - first
        stock.change(first, -1)
        while gap:
            # an exact complement ends the sequence; failing that the best fit goes in, and the gap that is left is tried
            more = stock.exact(gap) or ((x,) if (x := stock.best(gap)) else ())
            if not more:
                break
            parts, gap = (*parts, *more), gap - sum(more)
            for x in more:
                stock.change(x, -1)
        need = stock.taken(parts)
        again = int((stock.counts[need > 0] // need[need > 0]).min())
        for x in np.flatnonzero(need).tolist() if again else ():
            stock.change(x, -again * int(need[x]))
        out.append((parts, 1 + again))
    return out


def places(made: list[tuple[tuple[int, ...], int]], capacity: int = CAPACITY) -> tuple[np.ndarray, ...]:
    """Per length, runs of ranks: keys (length, first rank), the first sequence of the run and the offset in each."""
    rank, base, rows = np.zeros(capacity + 1, np.int64), 0, []
    for parts, n in made:
        at = 0
        for length in parts:
            rows.append((length, rank[length], base, at))
            rank[length] += n
            at += length
        base += n
    got = np.array(sorted(rows), np.int64).reshape(-1, 4)
    return (got[:, 0] << 48) + got[:, 1], got[:, 1], got[:, 2], got[:, 3]


def pack(rows: DataFrame, capacity: int = CAPACITY, keys: tuple[str, ...] = ("doc_id", "piece", "start", "ids_crc32"), salts: int = SALTS) -> DataFrame:
    """rows (with `length` from 1 to capacity) and for each the sequence_id and its offset there.

    Equal rows are interchangeable: they get different places, in no particular order. An empty table gives an empty one.
    """
    salted = rows.withColumn("__salt", F.pmod(F.xxhash64(*keys), F.lit(salts)))
    counts = materialise(salted.groupBy("length", "__salt").agg(F.count(F.lit(1)).alias("__n")))
    by_length = Window.partitionBy("length").orderBy("__salt").rowsBetween(Window.unboundedPreceding, -1)
    before = counts.select("length", "__salt", F.coalesce(F.sum("__n").over(by_length), F.lit(0)).alias("__before"))
    histogram = {r[0]: r[1] for r in counts.groupBy("length").agg(F.sum("__n")).collect()}  # at most `capacity` rows
    key, first, base, offset = places(plan(histogram, capacity), capacity)
    own = Window.partitionBy("length", "__salt").orderBy(*keys)
    ranked = salted.withColumn("__own", F.row_number().over(own) - 1).join(before, ["length", "__salt"]).withColumn("__rank", F.col("__before") + F.col("__own"))
    names = [*rows.columns, "__rank"]

    def run(batches):
        for batch in batches:
            length, rank = (batch.column(names.index(c)).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("length", "__rank"))
            at = np.searchsorted(key, (length << 48) + rank, "right") - 1
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(base[at] + rank - first[at]), pa.array(offset[at])], [*names[:-1], "sequence_id", "offset"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema) + ", sequence_id long, offset long"
    return ranked.select(*names).mapInArrow(lean(run), schema)


def pack_documents(docs: DataFrame, tokenizer: str, capacity: int = CAPACITY, **how) -> DataFrame:
    """Pieces of all documents with their places. Null text is empty: one piece, its end id."""
    return pack(materialise(pieces(docs, tokenizer, capacity, **how)), capacity)
