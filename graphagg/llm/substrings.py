"""Removal of repeated passages by compacting a de Bruijn graph of words.

The edges of the graph are the windows of `window` consecutive words. Consecutive edges of one source that share the
same least anchor (the `anchor`-word k-mer of smallest hash in the window, leftmost of equals) are one path, and equal
windows have equal anchors, so whatever repeats meets in the bucket of its anchor. Joins on the anchor tell repeated
paths: buckets with a single path are unique text and leave at once; a bucket whose paths all read the same is one repeated
path, taken whole. Only where readings differ, a representative of each is opened at its source coordinates into single
edges, and these are counted by a digest of their words. A path then knows which of its edges repeat, as bits.

Repeated paths are joined on their neighbours: where all occurrences of a path go on with the same path, and all of that one's
come from it, the node between them has one way in and one way out. Such nonbranching runs are compacted along each source, so
that one span stands for a run. Hashes propose, the words decide: every occurrence of a run is read at its source coordinates,
and all occurrences of a run must have one digest of their words. Should some differ, two texts only hashed alike, and the
job is done again with other hashes; its results are only given out once all runs agree.

Marks depend on a text alone, so rows are recognised by SHA-256 digests of their texts and copies need no ids.

Null text has no words. Texts of fewer than `window` words have no windows and are kept whole. Rows with equal ids, or
none, are judged each on its own; a text that occurs twice is removed wholly from both rows.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphagg.lineage import discard
from graphagg.llm.base import blocks, hot_join, lean, materialise, spaced, span_hashes, words, xxh64

WINDOW, ANCHOR = 35, 8
#: How often a job is done at most until hashes tell all texts apart.
ATTEMPTS = 4


def least(values: np.ndarray, width: int) -> np.ndarray:
    """For each i, the index of the smallest of values[i : i + width], the leftmost of equals."""
    at, span = np.arange(len(values)), 1
    while span < width:
        step = min(span, width - span)
        a, b = at[:-step], at[step:]
        at = np.where(values[b] < values[a], b, a)
        span += step
    return at


class Block:
    """Word hashes of a block of texts, and its windows."""

    def __init__(self, data: np.ndarray, offs: np.ndarray, window: int, seed: int, hashed=xxh64):
        self.start, self.end, self.first = words(data, offs)
        self.word = hashed(data, self.start, self.end, seed)
        n = np.maximum(np.diff(self.first) - window + 1, 0)
        self.row = np.repeat(np.arange(len(n)), n)
        self.window = np.arange(len(self.row)) - np.repeat(np.cumsum(n) - n, n) + self.first[:-1][self.row]


def paths(block: Block, window: int, anchor: int, seed: int) -> tuple[np.ndarray, ...]:
    """Of each path: row, first window (from its row's first word), number of windows, anchor hash, path hash."""
    if not len(block.window):
        return tuple(np.zeros(0, t) for t in (np.int64, np.int64, np.int64, np.uint64, np.uint64))
    begins = np.arange(len(block.word) - anchor + 1)
    anchors = span_hashes(block.word, begins, begins + anchor, seed)
    at = least(anchors, window - anchor + 1)[block.window]
    new = np.ones(len(at), bool)
    new[1:] = (at[1:] != at[:-1]) | (block.row[1:] != block.row[:-1])
    head = np.flatnonzero(new)
    count = np.diff(np.append(head, len(at)))
    begin, row = block.window[head], block.row[head]
    return row, begin - block.first[:-1][row], count, anchors[at[head]], span_hashes(block.word, begin, begin + count - 1 + window, seed + 1)


def _digest(line: memoryview) -> tuple[int, int]:
    got = hashlib.blake2b(line, digest_size=16).digest()
    return int.from_bytes(got[:8], "little", signed=True), int.from_bytes(got[8:], "little", signed=True)


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    half = lambda at: F.conv(F.substring(F.sha2(text_col, 256), at, 16), 16, -10).cast("long")
    return docs.select(F.col(id_col).alias("id"), half(1).alias("d1"), half(17).alias("d2"), F.col(text_col).alias("text"))


def _long(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64) if x.dtype == np.uint64 else x)


def repeated_paths(keyed: DataFrame, window: int, anchor: int, seed: int, hashed=xxh64) -> DataFrame:
    """(d1, d2, spans): for each text with a repeated window, its paths with some, as (start, count, bits, t, joined): bit j of
    bits tells whether the window at word start + j is repeated, t is the path's hash if all of it is (else null), and joined
    whether its last node leads to the next path only and back. keyed: id, d1, d2, text."""
    width = window - anchor + 1
    if not 0 < width < 64:
        raise ValueError("window - anchor must be from 0 to 62")

    def found(batches):
        for batch in batches:
            for lo, _, data, offs in blocks(batch.column(2)):
                row, start, count, m, t = paths(Block(data, offs, window, seed, hashed), window, anchor, seed)
                own, near = pa.array(row + lo), row[1:] == row[:-1]
                before = pa.array(np.append(t[:1], t[:-1]).view(np.int64), mask=~np.append(np.zeros(len(t[:1]), bool), near))
                after = pa.array(np.append(t[1:], t[:1]).view(np.int64), mask=~np.append(near, np.zeros(len(t[:1]), bool)))
                yield pa.RecordBatch.from_arrays([*(batch.column(k).take(own) for k in range(2)), *map(_long, (start, count, m, t)), before, after], ["d1", "d2", "start", "count", "m", "t", "before", "after"])

    texts = keyed.select("d1", "d2", "text")
    every = texts.mapInArrow(lean(found), "d1 long, d2 long, start long, count long, m long, t long, before long, after long")
    several = every.groupBy("m").agg(F.count(F.lit(1)).alias("n"), F.min("t").alias("a"), F.max("t").alias("b")).filter("n > 1")
    several = materialise(several.select("m", "n", F.expr("a = b").alias("same")))
    met = materialise(hot_join(every, several, ["m"], "n", ["d1", "start"]), old=several)
    stats = [F.expr(f"CASE WHEN count({x}) = count(1) AND min({x}) = max({x}) THEN min({x}) END").alias(x) for x in ("before", "after")]
    readings = materialise(met.groupBy("m", "t").agg(F.first("same").alias("same"), F.count(F.lit(1)).alias("n"), F.min(F.struct("d1", "d2", "start", "count")).alias("r"), *stats))
    whole = readings.filter("n > 1")
    # nodes with one way in and one way out: the path before has this one after it only, and this one that before it only
    ins, outs = whole.filter("before IS NOT NULL").select("before", F.col("t").alias("next")), whole.filter("after IS NOT NULL").select("t", "after")
    joined = outs.join(ins, (F.col("t") == F.col("before")) & (F.col("after") == F.col("next"))).select("t").distinct()

    by_text = readings.filter("NOT same").select("r.d1", "r.d2", F.struct("r.start", "r.count", "m", "t", "n").alias("x")).groupBy("d1", "d2").agg(F.collect_list("x").alias("xs"))
    first = keyed.groupBy("d1", "d2").agg(F.min("id").alias("id"))
    by_text = materialise(by_text.join(first, ["d1", "d2"]))
    edges = materialise(_opened(keyed, by_text, window).dropDuplicates(["m", "t"]), old=by_text)
    one = edges.select("m", "t", "n", F.posexplode("edges").alias("j", "e"))
    twice = one.groupBy("m", "e").agg(F.sum("n").alias("all")).filter("all > 1").select("m", "e")
    bits = one.filter("n = 1").join(twice, ["m", "e"]).groupBy("m", "t").agg(F.expr("bit_or(shiftleft(1L, j))").alias("bits"))
    parts = bits.select("m", "t", "bits", F.lit(1).cast("long").alias("n"), F.lit(False).alias("whole"), F.lit(False).alias("joined"))
    all_of = whole.select("m", "t", F.lit(-1).cast("long").alias("bits"), "n", F.lit(True).alias("whole")).join(joined.withColumn("joined", F.lit(True)), "t", "left")
    classes = materialise(parts.unionByName(all_of.withColumn("joined", F.coalesce("joined", F.lit(False)))))
    marks = hot_join(met, classes, ["m", "t"], "n", ["d1", "start"])
    span = F.struct("start", "count", "bits", F.when(F.col("whole"), F.col("t")).alias("t"), "joined")
    out = materialise(marks.groupBy("d1", "d2").agg(F.collect_set(span).alias("spans")))
    for frame in (met, readings, edges, classes):
        discard(frame)
    return out


def _opened(keyed: DataFrame, by_text: DataFrame, window: int) -> DataFrame:
    """(m, t, n, edges): digests of the words of all windows of each representative, read at its source."""

    def run(batches):
        for batch in batches:
            xs = batch.column(1)
            where, got = np.asarray(xs.offsets), xs.values
            x = {k: got.field(k).to_numpy(zero_copy_only=False) for k in ("start", "count", "m", "t", "n")}
            for lo, hi, data, offs in blocks(batch.column(0)):
                start, end, first = words(data, offs)
                line, to = spaced(data, start, end)
                line, to = memoryview(line), to.tolist()
                own = slice(where[lo], where[hi])
                row = np.repeat(np.arange(hi - lo), np.diff(where[lo : hi + 1]))
                count = x["count"][own]
                begins = (first[:-1][row] + x["start"][own]).tolist()
                edges = [hashlib.blake2b(line[to[k] : to[k + window]], digest_size=16).digest() for b, c in zip(begins, count.tolist(), strict=True) for k in range(b, b + c)]
                lists = pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(count)), pa.int32()), pa.array(edges, pa.binary()))
                yield pa.RecordBatch.from_arrays([*(pa.array(x[k][own]) for k in ("m", "t", "n")), lists], ["m", "t", "n", "edges"])

    both = keyed.alias("k").join(by_text.alias("b"), F.expr("k.id <=> b.id AND k.d1 = b.d1 AND k.d2 = b.d2")).select("k.text", "b.xs")
    return both.mapInArrow(lean(run), "m long, t long, n long, edges array<binary>")


def compacted(start: np.ndarray, count: np.ndarray, t: list, joined: np.ndarray) -> list[tuple[int, int, int]]:
    """Of a text's paths in order those that repeat wholly, nonbranching runs as one: (path hash of the first, start, windows)."""
    out: list[tuple[int, int, int]] = []
    goes_on = False
    for s, c, head, link in zip(start.tolist(), count.tolist(), t, joined.tolist(), strict=True):
        if head is None:
            goes_on = False
            continue
        if goes_on and out[-1][1] + out[-1][2] == s:
            out[-1] = (*out[-1][:2], out[-1][2] + c)
        else:
            out.append((head, s, c))
        goes_on = link
    return out


def _removed(keyed: DataFrame, spans: DataFrame, id_col: str, kind: str, window: int, width: int, texts: bool) -> DataFrame:
    """The rows of the result, with the digests of all runs of repeated windows as read in each text."""
    both = keyed.join(spans, ["d1", "d2"], "left").select("id", "text", "spans")

    def run(batches):
        for batch in batches:
            out: tuple[list, ...] = ([], [], [], [], [])
            spans = batch.column(2)
            where, got = np.asarray(spans.offsets), spans.values
            start, count, bits, joined = (got.field(k).to_numpy(zero_copy_only=False) for k in ("start", "count", "bits", "joined"))
            t, sizes = got.field("t").to_pylist(), np.diff(where)
            for lo, hi, data, offs in blocks(batch.column(1)):
                begin, end, first = words(data, offs)
                own = slice(where[lo], where[hi])
                base = np.repeat(first[:-1], sizes[lo:hi]) + start[own]
                j = np.arange(width)
                on = (bits[own, None] >> j & 1).astype(bool) & (j < count[own, None])
                at = (base[:, None] + j)[on]
                cover = np.zeros(len(begin) + 1, np.int64)
                np.add.at(cover, at, 1)
                np.add.at(cover, at + window, -1)
                kept = np.cumsum(cover[:-1]) == 0
                line, to = spaced(data, begin, end)
                view, places = memoryview(line), to.tolist()
                for r, own_first in zip(range(lo, hi), first[:-1].tolist(), strict=True):
                    checks = []
                    if where[r] < where[r + 1]:
                        order = where[r] + np.argsort(start[where[r] : where[r + 1]])
                        for head, s, c in compacted(start[order], count[order], [t[k] for k in order.tolist()], joined[order]):
                            checks.append({"t": head, "n": c, "x": hashlib.blake2b(view[places[own_first + s] : places[own_first + s + c - 1 + window]], digest_size=16).digest()})
                    out[4].append(checks)
                line, to = spaced(data, begin[kept], end[kept])
                edge = np.append(0, np.cumsum(kept))[first]
                raw = line.tobytes()
                n = np.diff(first)
                texts_of = [raw[a : max(a, b - 1)] for a, b in zip(to[edge[:-1]].tolist(), to[edge[1:]].tolist(), strict=True)]
                out[0].extend(n.tolist()), out[1].extend((n - np.diff(edge)).tolist())
                out[2].extend(hashlib.sha256(x).hexdigest() for x in texts_of)
                if texts:
                    out[3].extend(x.decode() for x in texts_of)
            cols = [batch.column(0), pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.string())]
            check = pa.array(out[4], pa.list_(pa.struct([("t", pa.int64()), ("n", pa.int64()), ("x", pa.binary())])))
            yield pa.RecordBatch.from_arrays([*cols, *([pa.array(out[3], pa.string())] * texts), check], [id_col, "n_words", "n_removed", "kept_sha256", *(["kept"] * texts), "__runs"])

    return both.mapInArrow(lean(run), f"`{id_col}` {kind}, n_words long, n_removed long, kept_sha256 string, " + "kept string, " * texts + "__runs array<struct<t: long, n: long, x: binary>>")


def remove_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, anchor: int = ANCHOR, texts: bool = True, attempts: int = ATTEMPTS, hashed=xxh64) -> DataFrame:
    """Per row of docs: id_col, n_words, n_removed, kept_sha256 and, if texts, the kept words joined by spaces. hashed: how
    words are hashed, from (bytes, starts, ends, seed)."""
    keyed, kind = _keyed(docs, id_col, text_col), docs.schema[id_col].dataType.simpleString()
    for attempt in range(attempts):
        spans = repeated_paths(keyed, window, anchor, 2 * attempt + 1, hashed)
        out = materialise(_removed(keyed, spans, id_col, kind, window, window - anchor + 1, texts), old=spans)
        runs = out.select(F.inline("__runs")).groupBy("t").agg(F.min(F.struct("n", "x")).alias("a"), F.max(F.struct("n", "x")).alias("b"))
        if runs.filter("a <> b").isEmpty():
            return out.drop("__runs")
        discard(out)
    raise RuntimeError(f"different passages hash alike under {attempts} seeds")
