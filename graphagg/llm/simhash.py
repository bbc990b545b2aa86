"""SimHash near-duplicates by multi-index hashing.

Fingerprints: a document's shingles of `shingle` words vote bit by bit with their XXH64. Equal fingerprints are one
from there on. Of two fingerprints that differ in at most 3 of 64 bits, one half differs in at most 1. So each
fingerprint goes to a table under each half as it is, and to one under each half's Hamming ball of radius 1: of two
neighbours the one with the 0 bit looks the other up, and only such pairs are compared there. Complete distances decide.

A bucket that holds more than `most` fingerprints is dealt out anew by further segments of the bits that its key
doesn't have, by the same argument, until it is small or few bits are left; what is left then has at most 2 ** 18
members. A bucket tells its links as a spanning forest, never as all pairs.

Null and empty texts have fingerprint zero and are linked like any other. Rows with equal ids are kept as they are.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphagg.algorithms.wcc import components
from graphagg.llm.base import LOWER, blocks, lean, materialise, spaced, words, xxh64

SHINGLE, DISTANCE, MOST = 3, 3, 1000
#: Fingerprints that a task deals out to the tables, at about 70 rows each: few while the session's shuffle partitions
#: suffice for that, else many.
FEW, MANY = 10_000, 1_000_000
#: The segments, as (lowest bit, bits).
SEGMENTS = ((0, 32), (32, 32))


def shingle_hashes(data: np.ndarray, offs: np.ndarray, shingle: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """XXH64 of all shingles of a block, text after text, and how many each text has."""
    start, end, first = words(data, offs)
    n = np.diff(first)
    spans = np.maximum(n - shingle + 1, (n > 0).astype(n.dtype))
    if not len(start):
        return np.zeros(0, np.uint64), spans
    line, to = spaced(LOWER[data], start, end)
    size = end - start
    row = np.repeat(np.arange(len(n)), spans)
    a = first[:-1][row] + np.arange(len(row)) - (np.cumsum(spans) - spans)[row]
    b = np.minimum(a + shingle, first[1:][row]) - 1
    return xxh64(line, to[a], to[b] + size[b]), spans


def voted(h: np.ndarray, spans: np.ndarray) -> np.ndarray:
    """The fingerprint of each text from its shingles' hashes: the bits that over half of them have."""
    out, some, ends = np.zeros(len(spans), np.uint64), np.flatnonzero(spans), np.cumsum(spans)
    if not len(some):
        return out
    bits = np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
    votes = np.add.reduceat(bits, (ends - spans)[some], axis=0, dtype=np.int32)
    out[some] = np.packbits(2 * votes > spans[some, None], axis=1, bitorder="little").view("<u8").ravel()
    return out


def block_fingerprints(data: np.ndarray, offs: np.ndarray, shingle: int = SHINGLE) -> np.ndarray:
    """A fingerprint for each text of a block."""
    return voted(*shingle_hashes(data, offs, shingle))


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """id_col and fp, the fingerprint as a (signed) long."""
    kept = docs.select(id_col, text_col)

    def run(batches):
        for batch in batches:
            got = [block_fingerprints(data, offs, shingle) for _, _, data, offs in blocks(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.concatenate([np.zeros(0, np.uint64), *got]).view(np.int64))], [id_col, "fp"])

    return kept.mapInArrow(lean(run), f"`{id_col}` {kept.schema[id_col].dataType.simpleString()}, fp long")


def _bits(low: int, n: int) -> Column:
    return F.shiftrightunsigned("fp", low).bitwiseAND(F.lit((1 << n) - 1))


def _tables(fps: DataFrame) -> DataFrame:
    """(bucket, free, errors, side, fp): the buckets of each fingerprint, which bits their key leaves free, and how many
    of these may differ. side: 0 and 1 are compared with each other only, 2 with its like."""
    entries = []
    for k, (low, n) in enumerate(SEGMENTS):
        key, ball = _bits(low, n), k + len(SEGMENTS)
        entries.append(F.struct(F.lit(k).alias("t"), key.alias("key"), F.lit(2).alias("side")))
        entries.append(F.struct(F.lit(ball).alias("t"), key.alias("key"), F.lit(0).alias("side")))
        entries += [F.when(F.getbit("fp", F.lit(low + i)) == 0, F.struct(F.lit(ball).alias("t"), key.bitwiseOR(F.lit(1 << i)).alias("key"), F.lit(1).alias("side"))) for i in range(n)]
    rows = fps.select("fp", F.explode(F.array_compact(F.array(*entries))).alias("x"))
    free = F.when(F.col("x.t") % 2 == 0, F.lit(_mask(0))).otherwise(F.lit(_mask(1)))
    return rows.select(F.xxhash64("x.t", "x.key").alias("bucket"), free.alias("free"), F.when(F.col("x.t") >= len(SEGMENTS), 2).otherwise(3).alias("errors"), F.col("x.side").alias("side"), "fp")


def _mask(k: int) -> int:
    low, n = SEGMENTS[k]
    mask = (2**64 - 1) ^ (((1 << n) - 1) << low)
    return mask - (mask >> 63 << 64)  # as a signed long


def _refine(batches):
    """Deals rows out by pieces of their free bits: with e errors left, one of e + 1 pieces is free of them."""
    for batch in batches:
        bucket, free, errors, side, fp = (c.to_numpy(zero_copy_only=False) for c in batch.columns)
        free, fp = free.view(np.uint64), fp.view(np.uint64)
        parts = []
        for mask in np.unique(free):
            for e in np.unique(errors[free == mask]):
                at = np.flatnonzero((free == mask) & (errors == e))
                bits = [i for i in range(64) if int(mask) >> i & 1]
                for k, piece in enumerate(np.array_split(bits, e + 1)):
                    use = np.uint64(sum(1 << int(i) for i in piece))
                    with np.errstate(over="ignore"):
                        key = (bucket[at].view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(k + 1)) ^ ((fp[at] & use) * np.uint64(0xBF58476D1CE4E5B9))
                        key = (key ^ (key >> np.uint64(31))) * np.uint64(0x94D049BB133111EB)
                    parts.append((key.view(np.int64), np.full(len(at), mask & ~use).view(np.int64), errors[at], side[at], fp[at].view(np.int64)))
        if parts:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*parts, strict=True)], batch.schema.names)


def _forest(fps: np.ndarray, sides: np.ndarray, distance: int) -> list[tuple[int, int]]:
    """Links of a spanning forest: each member is compared once with those that aren't reached yet."""
    fps = fps.view(np.uint64)
    left, out = np.arange(len(fps)), []
    while len(left):
        front, left = [left[0]], left[1:]
        while front and len(left):
            x = front.pop()
            near = np.bitwise_count(fps[left] ^ fps[x]) <= distance
            near &= (sides[left] == 2) | (sides[left] != sides[x]) if sides[x] != 2 else True
            got, left = left[near], left[~near]
            out += [(int(fps[x]), int(fps[y])) for y in got]
            front += got.tolist()
    return out


def links(fps: DataFrame, distance: int = DISTANCE, most: int = MOST) -> DataFrame:
    """(src, dst): links among distinct fingerprints that keep together what is within the distance."""
    if distance > 3:
        raise ValueError("the tables find distances up to 3")

    def verified(batches):
        for batch in batches:
            out = []
            for row in batch.column(0):
                got = row.values
                out += _forest(got.field("fp").to_numpy(zero_copy_only=False), got.field("side").to_numpy(zero_copy_only=False), distance)
            pairs = np.array(out, np.uint64).reshape(-1, 2).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(pairs[:, 0])), pa.array(np.ascontiguousarray(pairs[:, 1]))], ["src", "dst"])

    fps = materialise(fps)
    n = fps.count()
    # by their bytes they would be few tasks
    tasks = max(1, n // MANY, min(n // FEW, int(fps.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    rows, found = _tables(fps.repartition(tasks, "fp")), None
    for level in range(4):
        counts = rows.groupBy("bucket").agg(F.count(F.lit(1)).alias("__n")).filter("__n > 1")
        # a bucket with one side only has nothing to compare; the forest is then empty
        counted = materialise(rows.join(counts, "bucket"))
        now = counted if level == 3 else counted.filter(F.col("__n") <= most)
        got = now.groupBy("bucket").agg(F.collect_list(F.struct("fp", "side")).alias("x")).select("x").mapInArrow(lean(verified), "src long, dst long").distinct()
        found = got if found is None else found.union(got)
        if level == 3:
            break
        rows = counted.filter(F.col("__n") > most).drop("__n")
        if rows.isEmpty():
            break
        rows = materialise(rows.select("bucket", "free", "errors", "side", "fp").mapInArrow(lean(_refine), rows.schema).distinct())
    return found


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, distance: int = DISTANCE, most: int = MOST) -> DataFrame:
    """Per row of docs: id_col, fingerprint (16 hexadecimal digits) and component_id, the smallest id_col that links reach."""
    prints = materialise(fingerprints(docs, id_col, text_col, shingle))
    distinct = prints.groupBy("fp").agg(F.min(id_col).alias("least"))
    joined = components(links(distinct.select("fp"), distance, most))
    least = distinct.join(joined.withColumnRenamed("node", "fp"), "fp", "left").withColumn("component", F.coalesce("component", "fp"))
    roots = least.groupBy("component").agg(F.min("least").alias("component_id"))
    by_fp = materialise(least.join(roots, "component").select("fp", "component_id"))
    # the caller's settings hold for this join, and by_fp grows with the corpus
    return prints.join(by_fp.hint("merge"), "fp").select(id_col, F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
