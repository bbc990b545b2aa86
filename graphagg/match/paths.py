"""Path matching under the legality flavours.

The method: all shortest satisfying paths, counted. A breadth-first search over (vertex, automaton state) sums path
counts level by level and never holds a path. Kernels with equal results: levels as joins, for graphs of any size, and, for a
traversal table below a checked number of rows, a search inside the tasks over blocks of the sources. Small tables are broadcast;
larger ones are written once, packed, and read by the task of each block, so that neither they nor fronts nor results are ever shuffled.
The baselines enumerate: non-repeated edges (trails), non-repeated vertices (simple) and all shortest paths one by one.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F
from pyspark.sql.types import StructType
from pyspark.sql.window import Window

from graphagg.graph import Graph
from graphagg.lineage import cleaned, discard, materialise
from graphagg.pathexpr.automaton import Dfa, compile_path

#: Traversals that the in-task kernel takes to every task at most (24 bytes each).
LOCAL_TRAVERSALS = 2_000_000
#: Bytes of input up to which a table is tried in the driver at once; of more, it is written, packed, before it is counted.
TRIED_BYTES = 64 << 20
#: Traversals of the streamed kernel, which each task holds (about 20 bytes each while it sorts them), and the blocks of sources that read them.
STREAMED_TRAVERSALS, SOURCE_BLOCKS = 32_000_000, 24
#: Traversals of a packed row at most.
PACKED_ROW = 1 << 20
PACKED = "sym int, n long, first long, src binary, dst binary"
#: Steps that a search makes at once for several sources; it goes on with half the sources beyond that.
STEPS_AT_ONCE = 1_000_000
#: Sources of so many steps that no more of them go together search alone.
ALONE = 256
COUNTS = "s long, t long, dist int, mu long"
#: Levels of an enumeration that are joined before they are written, while paths are few.
LAZY_ROWS = 20_000


def _delta(spark, dfa: Dfa) -> DataFrame:
    return F.broadcast(spark.createDataFrame([(q, i, r) for (q, i), r in dfa.delta.items()], "q int, sym int, q2 int"))


def count_shortest(graph: Graph, path, sources: DataFrame, max_levels: int | None = None, kernel: str = "auto", counted: bool = True, mu_type: str = "bigint", counters: list | None = None) -> DataFrame:
    """(s, t, dist, mu): shortest distance and number of shortest satisfying paths, from each `s` of sources.
    counted=False is the reachability test: mu is 1. The distance is the length of the shortest satisfying path. mu_type: what
    counts are kept in; beyond bigint and decimal(38,0) there is an error, double rounds. counters (joins only) gets (level,
    rows of the front, product edges) of each level."""
    dfa = compile_path(path, graph.schema) if isinstance(path, str) else path
    steps = graph.traversals(dfa)
    sources = sources.select(F.col("s").cast("long")).distinct()
    table, search, packed = None, None, None
    if mu_type == "bigint" and (kernel == "local" or kernel == "auto" and _input_bytes(steps) <= TRIED_BYTES):
        with cleaned(steps.sparkSession):
            limited = steps.select("src", "dst", "sym")
            table = (limited.limit(LOCAL_TRAVERSALS + 1) if kernel == "auto" else limited).toArrow()  # the bound's rows at most
        if kernel == "local" or len(table) <= LOCAL_TRAVERSALS:
            src, dst, sym = (table.column(c).to_numpy() for c in ("src", "dst", "sym"))
            search = _Search(src, sym, np.ones(len(src), np.int64), dst, dfa)
    if search is None and (kernel == "streamed" or kernel == "auto" and mu_type == "bigint"):
        packed, n = _packed(steps)
        if kernel == "auto" and n <= LOCAL_TRAVERSALS:
            search = _Search.packed([tuple(r) for r in packed.collect()], dfa)  # the bound's traversals at most
        elif kernel == "auto" and n > STREAMED_TRAVERSALS:
            discard(packed)
            packed = None
    if search is not None:
        out = _local(search, sources, max_levels)
    elif packed is not None:
        out = _streamed(packed, dfa, sources, max_levels)
    else:
        out = _joins(steps, dfa, sources, max_levels, mu_type, counted, counters)
    return out if counted else out.withColumn("mu", F.lit(1).cast("long"))


def _joins(steps: DataFrame, dfa: Dfa, sources: DataFrame, max_levels: int | None, mu_type: str = "bigint", counted: bool = True, counters: list | None = None) -> DataFrame:
    return count_product(steps.join(_delta(sources.sparkSession, dfa), "sym").select("src", "dst", "q", "q2"), dfa, sources, max_levels, mu_type, counted, counters)


def count_product(steps: DataFrame, dfa: Dfa, sources: DataFrame, max_levels: int | None = None, mu_type: str = "bigint", counted: bool = True, counters: list | None = None) -> DataFrame:
    """The kernel of joins over steps (src, dst, q, q2) of the product of graph and automaton. Not counted, parallel steps are one."""
    steps = materialise(steps if counted else steps.distinct())
    front = materialise(sources.select("s", F.col("s").alias("v"), F.lit(dfa.start).alias("q"), F.lit(0).alias("dist"), F.lit(1).cast(mu_type).alias("mu")))
    seen, level = front, 0
    while not front.isEmpty() and (max_levels is None or level < max_levels):
        level += 1
        moved = front.join(steps.withColumnRenamed("q", "q1"), (F.col("v") == F.col("src")) & (F.col("q") == F.col("q1")))
        if counters is not None:
            counters.append((level, front.count(), moved.count()))
        total = F.sum("mu").cast(mu_type) if counted else F.first("mu")
        summed = moved.groupBy("s", F.col("dst").alias("v"), F.col("q2").alias("q")).agg(total.alias("mu"))
        fresh = summed.join(seen.select("s", "v", "q"), ["s", "v", "q"], "left_anti")
        front = materialise(fresh.select("s", "v", "q", F.lit(level).alias("dist"), "mu"))
        seen = seen.union(front)
    ends = seen.filter(F.col("q").isin(sorted(dfa.accept)))
    per = ends.groupBy("s", F.col("v").alias("t"), "dist").agg(F.sum("mu").cast(mu_type).alias("mu"))
    return per.groupBy("s", "t").agg(F.min(F.struct("dist", "mu")).alias("x")).select("s", "t", "x.dist", "x.mu")


class _Search:
    """The steps of a graph as sorted rows, and the counting search over them for many sources at once."""

    def __init__(self, src: np.ndarray, sym: np.ndarray, n: np.ndarray, dst: np.ndarray, dfa: Dfa):
        """Lists of n steps from src by sym, their ends one list after the other in dst."""
        src, sym = np.repeat(src, n), np.repeat(sym, n)
        self._index(lambda: ((i, src[sym == i], dst[sym == i]) for i in np.unique(sym).tolist()), dfa)

    @classmethod
    def packed(cls, rows: list[tuple], dfa: Dfa) -> _Search:
        """The steps of packed rows, unpacked one row at a time."""
        out = cls.__new__(cls)
        out._index(lambda: ((sym, first + _unpack(src, n).cumsum(), _unpack(dst, n)) for sym, n, first, src, dst in rows), dfa)
        return out

    def _index(self, parts: Callable[[], Iterator[tuple[int, np.ndarray, np.ndarray]]], dfa: Dfa) -> None:
        """parts: (sym, src, dst) of the steps, in pieces, each time that it is called."""
        names, rows = [np.zeros(0, np.int64)], dict.fromkeys({i for _, i in dfa.delta}, 0)
        for i, src, dst in parts():
            names += [_different(src), _different(dst)]
            if sum(map(len, names)) > 1 << 23:
                names = [_different(np.concatenate(names))]
            if i in rows:
                rows[i] += len(src)
        self.names = _different(np.concatenate(names))
        self.k, self.start, self.delta, self.accept = dfa.states, dfa.start, sorted(dfa.delta.items()), np.isin(np.arange(dfa.states), sorted(dfa.accept))
        place = _places(self.names)
        steps, filled = {i: np.empty(n, np.int64) for i, n in rows.items()}, dict.fromkeys(rows, 0)
        for i, src, dst in parts():
            if i in rows:  # the vertex that a step leaves above, the one that it enters below
                at = slice(filled[i], filled[i] + len(src))
                steps[i][at] = place(src) << 32 | place(dst)
                filled[i] = at.stop
        self.steps = {}
        for i in rows:
            both = steps.pop(i)
            both.sort()
            self.steps[i] = both.astype("<i8", copy=False).view("<i4")[::2].copy(), np.searchsorted(both, np.arange(len(self.names) + 1) << 32)

    def __call__(self, sources: np.ndarray, max_levels: int | None) -> Iterator[tuple[np.ndarray, ...]]:
        """(s, t, dist, mu) of the sources, in pieces."""
        at = np.searchsorted(self.names, sources)
        known = self.names[np.minimum(at, len(self.names) - 1)] == sources if len(self.names) else np.zeros(len(sources), bool)
        if self.accept[self.start] and not known.all():
            none = sources[~known]
            yield none, none, np.zeros(len(none), np.int32), np.ones(len(none), np.int64)
        todo, size = at[known], 1024
        while len(todo):
            part = todo[:size]
            if (got := self._together(part, max_levels)) is None:
                if len(part) <= ALONE:
                    yield from self._alone(todo[: ALONE << 6], max_levels)
                    todo = todo[ALONE << 6 :]
                else:
                    size = len(part) // 2
                continue
            yield self.names[part[got[0]]], self.names[got[1]], *got[2:]
            todo, size = todo[size:], min(2 * size, 1 << 16)

    def _together(self, part: np.ndarray, max_levels: int | None):
        """(number of the source, number of the vertex, dist, mu); None if several sources are too many steps."""
        v, k = len(self.names), self.k
        front, mu, level, found = np.arange(len(part)) * (v * k) + part * k + self.start, np.ones(len(part), np.int64), 0, []
        seen = front
        while len(front):
            ok = self.accept[front % k]
            found.append((front[ok] // k, np.full(int(ok.sum()), level, np.int32), mu[ok]))
            if level == max_levels:
                break
            to, add = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            for (q, i), r in self.delta:
                b, first = self.steps[i]
                on = front % k == q
                base, x = np.divmod(front[on] // k, v)
                have = first[x + 1] - first[x]
                ends = np.cumsum(have)
                n = int(ends[-1]) if len(ends) else 0
                if sum(map(len, to)) + n > STEPS_AT_ONCE and len(part) > 1:
                    return None
                to.append((np.repeat(base * v, have) + b[np.arange(n) + np.repeat(first[x] - (ends - have), have)]) * k + r)
                add.append(np.repeat(mu[on], have))
            front, mu = _summed(np.concatenate(to), np.concatenate(add))
            at = np.searchsorted(seen, front)
            fresh = seen[np.minimum(at, len(seen) - 1)] != front
            front, mu, level = front[fresh], mu[fresh], level + 1
            seen = np.sort(np.concatenate([seen, front]), kind="stable")
            if len(seen) > STEPS_AT_ONCE and len(part) > 1:
                return None
        pair, dist, mu = (np.concatenate(x) for x in zip(*found, strict=True))
        # a vertex may be accepted in several states: those of its least distance count
        order = np.lexsort((dist, pair))
        pair, dist, mu = pair[order], dist[order], mu[order]
        head = np.flatnonzero(np.diff(pair, prepend=-1))
        best = dist == np.repeat(dist[head], np.diff(np.append(head, len(pair))))
        both, total = _summed(pair[best], mu[best])
        return both // v, both % v, dist[head], total


    def _alone(self, sources: np.ndarray, max_levels: int | None) -> Iterator[tuple[np.ndarray, ...]]:
        """(s, t, dist, mu) of sources with many steps each: nothing is sorted but the ends, as there is a place for each vertex and state."""
        v = len(self.names)
        seen, met, slot, count = np.zeros((self.k, v), bool), np.zeros(v, bool), np.empty(v, np.int32), np.zeros(v, np.int64)
        out, rows = [], 0
        for x in sources.tolist():
            fronts, level, passed, found = {self.start: (np.array([x], np.int32), np.ones(1, np.int64))}, 0, [], []
            while fronts:
                for q, (at, _) in fronts.items():
                    seen[q][at] = True
                    passed.append((q, at))
                # a vertex may be accepted in several states: those of its least distance count
                ends = [(at[new], mu[new]) for q, (at, mu) in fronts.items() if self.accept[q] for new in [~met[at]]]
                if ends:
                    at, mu = ends[0] if len(ends) == 1 else _summed(*(np.concatenate(y) for y in zip(*ends, strict=True)))
                    met[at] = True
                    found.append((at, np.full(len(at), level, np.int32), mu))
                if level == max_levels:
                    break
                moved: dict[int, list] = {}
                for (q, i), r in self.delta:
                    if q in fronts:
                        (b, first), (at, mu) = self.steps[i], fronts[q]
                        low = first[at]
                        have = first[at + 1] - low
                        past = np.cumsum(have)
                        moved.setdefault(r, []).append((b[np.arange(past[-1]) + np.repeat(low - (past - have), have)], np.repeat(mu, have)))
                fronts, level = {}, level + 1
                for r, parts in moved.items():
                    to, add = parts[0] if len(parts) == 1 else (np.concatenate(y) for y in zip(*parts, strict=True))
                    fresh = ~seen[r][to]
                    to, add = to[fresh], add[fresh]
                    if not len(to):
                        continue
                    if int(add.max()) * len(add) > 2**62:
                        fronts[r] = _summed(to, add)
                        continue
                    nth = np.arange(len(to), dtype=np.int32)
                    slot[to] = nth
                    np.add.at(count, to, add)
                    at = to[slot[to] == nth]
                    fronts[r] = at, count[at]
                    count[at] = 0
            for q, at in passed:
                seen[q][at] = False
            if not found:
                continue
            at, dist, mu = (np.concatenate(y) for y in zip(*found, strict=True))
            met[at] = False
            order = np.argsort(at)
            out.append((np.full(len(at), self.names[x]), self.names[at[order]], dist[order], mu[order]))
            rows += len(at)
            if rows >= 1 << 16:
                yield tuple(np.concatenate(y) for y in zip(*out, strict=True))
                out, rows = [], 0
        if out:
            yield tuple(np.concatenate(y) for y in zip(*out, strict=True))


def _different(x: np.ndarray) -> np.ndarray:
    x = np.sort(x)
    return x[np.diff(x, prepend=x[:1] - 1) != 0]


def _places(names: np.ndarray) -> Callable[[np.ndarray], np.ndarray]:
    """The places of some of the names: by a table, if they are close together."""
    if not len(names) or int(names[-1]) - int(names[0]) > 8 * len(names):
        return lambda x: np.searchsorted(names, x)
    table = np.zeros(int(names[-1] - names[0]) + 1, np.int64)
    table[names - names[0]] = np.arange(len(names))
    return lambda x: table[x - names[0]]


def _summed(keys: np.ndarray, mu: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The keys, each once and sorted, and the sums of their counts."""
    if not len(keys):
        return keys, mu
    order = np.argsort(keys, kind="stable")
    keys, mu = keys[order], mu[order]
    head = np.flatnonzero(np.diff(keys, prepend=keys[0] - 1))
    if np.add.reduceat(mu.astype(float), head).max() > 2**62:
        raise OverflowError("path counts leave 64 bits")
    return keys[head], np.add.reduceat(mu, head)


def _counts(s, t, dist, mu) -> Iterator[pa.RecordBatch]:
    for i in range(0, len(s), 1 << 16):
        yield pa.RecordBatch.from_arrays([pa.array(x[i : i + (1 << 16)]) for x in (s, t, dist, mu)], ["s", "t", "dist", "mu"])


def _input_bytes(df: DataFrame) -> int:
    """Of the tables that df reads, as Spark knows them."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    return sum(int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size()))


def _pack(x: np.ndarray) -> bytes:
    """Whole numbers in as few bytes as the widest needs: the least of them, the bytes of each, what they are above the least."""
    low = int(x.min())
    above = x.view(np.uint64) - np.uint64(low % 2**64)
    width = next(w for w in (1, 2, 4, 8) if w == 8 or int(above.max()) < 1 << 8 * w)
    return np.array([low, width], "<i8").tobytes() + above.astype(f"<u{width}").tobytes()


def _unpack(data: bytes, n: int) -> np.ndarray:
    low, width = np.frombuffer(data, "<i8", 2).tolist()
    return (np.frombuffer(data, f"<u{width}", n, 16).astype(np.uint64) + np.uint64(low % 2**64)).view(np.int64)


def _packed(steps: DataFrame) -> tuple[DataFrame, int]:
    """The steps as a table of few large rows, and their number. Nothing is shuffled for it."""

    def run(batches):
        held = {}
        for batch in batches:
            src, dst, sym = (batch.column(j).to_numpy() for j in range(3))
            for i in np.unique(sym).tolist():
                held.setdefault(i, []).append((src[sym == i], dst[sym == i]))
                if sum(len(s) for s, _ in held[i]) >= PACKED_ROW:
                    yield row(i, held.pop(i))
        for i, parts in held.items():
            yield row(i, parts)

    def row(i, parts):
        src, dst = (np.concatenate(x) for x in zip(*parts, strict=True))
        order = np.lexsort((dst, src))
        src = src[order]
        return pa.RecordBatch.from_arrays([pa.array([i], pa.int32()), pa.array([len(src)], pa.int64()), pa.array(src[:1]), pa.array([_pack(np.diff(src, prepend=src[0]))], pa.binary()), pa.array([_pack(dst[order])], pa.binary())], ["sym", "n", "first", "src", "dst"])

    rows = Observation()
    plain = steps.select(F.col("src").cast("long"), F.col("dst").cast("long"), "sym")
    out = materialise(plain.mapInArrow(run, PACKED).observe(rows, F.sum("n").alias("n")))
    return out, rows.get["n"] or 0


def _local(search: _Search, sources: DataFrame, max_levels: int | None) -> DataFrame:
    shared = sources.sparkSession.sparkContext.broadcast(search)

    def run(batches):
        for batch in batches:
            for part in shared.value(batch.column(0).to_numpy(), max_levels):
                yield from _counts(*part)

    return sources.mapInArrow(run, COUNTS)


def _streamed(packed: DataFrame, dfa: Dfa, sources: DataFrame, max_levels: int | None, blocks: int = SOURCE_BLOCKS) -> DataFrame:
    """Each block of sources, a row in a partition of its own, reads all packed steps from where they were written."""
    block = F.pmod(F.xxhash64("s"), F.lit(blocks)).cast("int").alias("block")
    own = sources.groupBy(block).agg(F.array_sort(F.collect_list("s")).alias("own")).repartitionByRange(blocks, "block")
    none = packed.sparkSession.range(1, numPartitions=1).select(*(F.lit(None).cast(f.dataType).alias(f.name) for f in packed.schema))
    every = packed.union(none).coalesce(1)  # one reading for each partition of blocks
    pairs = own.crossJoin(every.hint("shuffle_replicate_nl"))
    rows = pairs.select("block", F.when(F.col("n").isNull(), F.col("own")).alias("own"), *packed.columns)  # the sources stand in the row without steps

    def run(batches):
        block, held, search, own = None, [], None, None
        for batch in batches:
            for i in range(batch.num_rows):
                if (now := batch.column(0)[i].as_py()) != block:
                    if own is not None:
                        search = search or _Search.packed(held, dfa)
                        held.clear()
                        yield from found(search, own)
                    block, own = now, None
                if batch.column(1)[i].is_valid:
                    own = batch.column(1)[i].values.to_numpy()
                elif search is None:  # later blocks have the same steps
                    held.append((*(batch.column(j)[i].as_py() for j in (2, 3, 4)), *(batch.column(j)[i].as_buffer() for j in (5, 6))))
            del batch
        if own is not None:
            search = search or _Search.packed(held, dfa)
            held.clear()
            yield from found(search, own)

    def found(search, own):
        for part in search(own, max_levels):
            yield from _counts(*part)

    return rows.mapInArrow(run, COUNTS)


def walks(graph: Graph, path, sources: DataFrame, max_len: int, mu_type: str = "bigint") -> DataFrame:
    """(s, t, dist, mu): the unrestricted flavour up to a length, counted by length. mu_type as in count_shortest."""
    dfa = compile_path(path, graph.schema)
    steps = materialise(graph.traversals(dfa).join(_delta(sources.sparkSession, dfa), "sym").select("src", "dst", F.col("q").alias("q1"), "q2"))
    front = sources.select("s", F.col("s").alias("v"), F.lit(dfa.start).alias("q"), F.lit(0).alias("dist"), F.lit(1).cast(mu_type).alias("mu"))
    every = front
    for level in range(1, max_len + 1):
        moved = front.join(steps, (F.col("v") == F.col("src")) & (F.col("q") == F.col("q1")))
        front = materialise(moved.groupBy("s", F.col("dst").alias("v"), F.col("q2").alias("q")).agg(F.sum("mu").cast(mu_type).alias("mu")).select("s", "v", "q", F.lit(level).alias("dist"), "mu"))
        every = every.union(front)
    return every.filter(F.col("q").isin(sorted(dfa.accept))).groupBy("s", F.col("v").alias("t"), "dist").agg(F.sum("mu").cast(mu_type).alias("mu"))


def enumerate_paths(graph: Graph, path, sources: DataFrame, flavour: str, max_len: int, max_rows: int = 5_000_000) -> DataFrame:
    """(s, t, dist, mu) by enumeration, a row per path in between: flavour "trail", "simple" or "shortest"."""
    dfa = compile_path(path, graph.schema)
    spark = sources.sparkSession
    steps = graph.traversals(dfa).join(_delta(spark, dfa), "sym").select("src", "dst", "eid", F.col("q").alias("q1"), "q2")
    if isinstance(steps.schema["eid"].dataType, StructType):  # arrays of edges are searched at each step: a number for each
        ids = materialise(steps.select("eid").distinct().withColumn("__id", F.row_number().over(Window.partitionBy(F.pmod(F.xxhash64("eid"), F.lit(1 << 16)).alias("__part")).orderBy("eid")).cast("long") * (1 << 16) + F.pmod(F.xxhash64("eid"), F.lit(1 << 16))))
        steps = steps.join(ids, "eid").withColumn("eid", F.col("__id")).drop("__id")
    steps = materialise(steps)
    degree = steps.groupBy("src", "q1").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    marks = F.array("s") if flavour == "simple" else F.array().cast(f"array<{steps.schema['eid'].dataType.simpleString()}>")
    front = sources.select("s", F.col("s").alias("v"), F.lit(dfa.start).alias("q"), F.lit(0).alias("dist"), marks.alias("used"))
    every, bound, joined = front.drop("used"), sources.count(), 0
    for level in range(1, max_len + 1):
        moved = front.join(steps, (F.col("v") == F.col("src")) & (F.col("q") == F.col("q1")))
        mark = F.col("dst") if flavour == "simple" else F.col("eid")
        if flavour == "shortest":
            moved = moved.join(every.select("s", F.col("v").alias("dst"), F.col("q").alias("q2")).distinct(), ["s", "dst", "q2"], "left_anti")
        else:
            moved = moved.filter(~F.array_contains("used", mark))
        used = F.col("used") if flavour == "shortest" else F.concat("used", F.array(mark))
        front, bound, joined = moved.select("s", F.col("dst").alias("v"), F.col("q2").alias("q"), F.lit(level).alias("dist"), used.alias("used")), bound * degree, joined + 1
        if bound > min(LAZY_ROWS, max_rows) or joined == 4 or flavour == "shortest":
            # beyond a bound of rows, a level is written; below it a few are only planned
            rows = Observation()
            front = materialise(front.observe(rows, F.count(F.lit(1)).alias("n")))
            bound, joined = rows.get["n"], 0
            if not bound:
                break
            if bound > max_rows:
                raise RuntimeError(f"{bound} paths at length {level} exceed max_rows={max_rows}")
        every = every.union(front.drop("used"))
    per = every.filter(F.col("q").isin(sorted(dfa.accept))).groupBy("s", F.col("v").alias("t"), "dist").agg(F.count(F.lit(1)).alias("mu"))
    if flavour == "shortest":
        return per.groupBy("s", "t").agg(F.min(F.struct("dist", "mu")).alias("x")).select("s", "t", "x.dist", "x.mu")
    return per.groupBy("s", "t").agg(F.min("dist").alias("dist"), F.sum("mu").alias("mu"))


def flavours(graph: Graph, path: str, sources: DataFrame, t: int, max_len: int) -> DataFrame:
    """(flavour, mu) of one target: how many paths each flavour admits (0 if none)."""
    spark, out = sources.sparkSession, None
    frames = {"shortest": count_shortest(graph, path, sources), "reach": count_shortest(graph, path, sources, counted=False), "enumerated": enumerate_paths(graph, path, sources, "shortest", max_len), "trail": enumerate_paths(graph, path, sources, "trail", max_len), "simple": enumerate_paths(graph, path, sources, "simple", max_len)}
    for name, df in frames.items():
        one = df.filter(F.col("t") == t).agg(F.coalesce(F.sum("mu"), F.lit(0)).alias("mu")).select(F.lit(name).alias("flavour"), "mu")
        out = one if out is None else out.union(one)
    return out


def any_shortest(graph: Graph, path: str, sources: DataFrame, max_levels: int) -> DataFrame:
    """(s, t, dist, path): one shortest path per pair, the least by its vertices; one row per product node in between."""
    dfa = compile_path(path, graph.schema)
    steps = materialise(graph.traversals(dfa).join(_delta(sources.sparkSession, dfa), "sym").select("src", "dst", F.col("q").alias("q1"), "q2").distinct())
    front = sources.select("s", F.col("s").alias("v"), F.lit(dfa.start).alias("q"), F.lit(0).alias("dist"), F.array("s").alias("path"))
    every = front
    for level in range(1, max_levels + 1):
        moved = front.join(steps, (F.col("v") == F.col("src")) & (F.col("q") == F.col("q1")))
        best = moved.groupBy("s", F.col("dst").alias("v"), F.col("q2").alias("q")).agg(F.min(F.concat("path", F.array("dst"))).alias("path"))
        front = materialise(best.join(every.select("s", "v", "q"), ["s", "v", "q"], "left_anti").select("s", "v", "q", F.lit(level).alias("dist"), "path"))
        if front.isEmpty():
            break
        every = every.union(front)
    ends = every.filter(F.col("q").isin(sorted(dfa.accept)))
    return ends.groupBy("s", F.col("v").alias("t")).agg(F.min(F.struct("dist", "path")).alias("x")).select("s", "t", "x.dist", "x.path")


def bind_edge(graph: Graph, before: str, edge: DataFrame, after: str, sources: DataFrame, max_levels: int | None = None) -> DataFrame:
    """(s, eid, t, dist, mu): all shortest paths `before` . edge . `after` with the edge bound. Those through an edge are the
    shortest to its source times the shortest from its target; no path is held."""
    to = count_shortest(graph, before, sources, max_levels).select("s", F.col("t").alias("src"), F.col("dist").alias("d1"), F.col("mu").alias("m1"))
    met = materialise(to.join(edge.select("eid", "src", "dst"), "src"))
    past = count_shortest(graph, after, met.select(F.col("dst").alias("s")).distinct(), max_levels).select(F.col("s").alias("dst"), "t", F.col("dist").alias("d2"), F.col("mu").alias("m2"))
    both = met.join(past, "dst").select("s", "eid", "t", (F.col("d1") + 1 + F.col("d2")).alias("dist"), (F.col("m1") * F.col("m2")).alias("mu"))
    least = both.groupBy("s", "t").agg(F.min("dist").alias("dist"))
    return both.join(least, ["s", "t", "dist"]).select("s", "eid", "t", "dist", "mu")
