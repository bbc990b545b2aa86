"""Exact top-k search by inner product with a pivot-distance index.

Vectors of integers are lifted by one coordinate to equal length; the largest inner product is then the least distance.
Each vector is keyed by its nearest pivot and its distance to it, and a pivot's vectors form annuli, rings of distance.
By the triangle inequality a query's distance to its pivot bounds what any annulus can score. Each query has the annuli sorted
by that bound and expands them in rounds, of 1, then 4, 16 ... annuli; what a round finds raises the score that a later one must
reach, and a query stops at the first annulus whose bound is below its k-th score.

What is broadcast is bounded by parameters: `sample` vectors, `pivots` of them, and pivots x rings annuli; there are more pivots
for more vectors, up to that bound. Annuli and the queries that visit them are dealt out in blocks, so none is gathered whole.
Equal vectors are one, with their k + 1 smallest ids, and equal queries are one.

Vectors that are null or hold null or non-finite components take no part, nor do rows without id. Vectors are compared with those
of their own length, empty ones score 0. Rows that repeat an id count once for each different vector, and never answer a query of
their own id. Products are exact at any size; components or scores that no long can hold end the query with a message.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphagg.llm.base import lean, materialise

K, PIVOTS, RINGS, SAMPLE, VECTORS, QUERIES, SALTS = 5, 512, 12, 4096, 1024, 4096, 64
#: Numbers of the sample at most, annuli of the first round and the factor of the next ones, rows in a piece of a large product.
SAMPLE_NUMBERS, GROWTH, PIECE = 1 << 22, 4, 256
#: Different lengths of vectors at most: each has an index of its own.
LENGTHS = 100


def quantised(df: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", scale: int = 256) -> DataFrame:
    """(id, vec) with components floor(scale * x), of the rows that take part."""
    fine = F.forall(vec_col, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    rows = df.filter(F.col(id_col).isNotNull() & F.col(vec_col).isNotNull()).filter(fine)
    wide = F.exists(vec_col, lambda x: F.abs(x.cast("double") * scale) >= 2.0**63)
    vec = F.transform(vec_col, lambda x: F.floor(x.cast("double") * scale))
    return rows.select(F.col(id_col).cast("long").alias("id"), F.when(wide, F.raise_error(F.lit("a component does not fit a long")).cast("array<bigint>")).otherwise(vec).alias("vec"))


def _classes(rows: DataFrame, keep: int) -> DataFrame:
    """(k1, k2, vec, ids): each different vector with its smallest ids."""
    keyed = rows.withColumn("k1", F.xxhash64("vec")).withColumn("k2", F.xxhash64(F.lit(1), "vec")).withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(SALTS)))
    for keys in (["k1", "k2", "salt"], ["k1", "k2"]):
        order = Window.partitionBy(*keys).orderBy("id")
        if "salt" in keys:
            keyed = keyed.groupBy("k1", "k2", "salt", "id").agg(F.first("vec").alias("vec"))
        keyed = keyed.withColumn("n", F.row_number().over(order)).filter(F.col("n") <= keep)
    return keyed.groupBy("k1", "k2").agg(F.first("vec").alias("vec"), F.sort_array(F.collect_list("id")).alias("ids"))


def _matrix(col: pa.Array) -> np.ndarray:
    flat = col.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
    return flat.reshape(len(col), -1) if len(col) else np.zeros((0, 0), np.int64)


def _products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Exact a @ b.T: in doubles or longs where no sum can leave their integers, else in integers of any size."""
    big = max(1, a.shape[1]) * max(map(abs, (int(a.min(initial=0)), int(a.max(initial=0))))) * max(map(abs, (int(b.min(initial=0)), int(b.max(initial=0)))))
    if big < 2**52:
        return (a.astype(np.float64) @ b.astype(np.float64).T).astype(np.int64)
    if big < 2**63:
        return a @ b.T
    out = a.astype(object) @ b.astype(object).T
    if any(abs(x) >= 2**63 for x in out.flat):
        raise OverflowError("a score does not fit a long")
    return out.astype(np.int64)


class Index:
    """What every task needs to know: pivots, annuli and the sample."""

    def __init__(self, sample: np.ndarray, norm2: float, pivots: int, rings: int, k: int):
        self.sample, self.norm2, self.rings, self.k = sample, float(norm2), rings, k
        points, chosen, far = sample.astype(np.float64), [0], None
        for _ in range(min(pivots, len(sample)) - 1):
            gap = ((points - points[chosen[-1]]) ** 2).sum(axis=1)
            far = gap if far is None else np.minimum(far, gap)
            chosen.append(int(far.argmax()))
        self.pivots = points[chosen]
        d = self.distances(sample)
        near, d = d.argmin(axis=1), d.min(axis=1)
        steps = np.arange(1, rings) / rings
        # rings of about equal numbers of vectors
        self.edges = [np.quantile(own, steps) if len(own := d[near == p]) else np.zeros(rings - 1) for p in range(len(chosen))]
        self.annuli = None

    def lifted(self, x: np.ndarray) -> np.ndarray:
        return np.sqrt(np.maximum(self.norm2 - (x.astype(np.float64) ** 2).sum(axis=1), 0))

    def distances(self, x: np.ndarray) -> np.ndarray:
        """Of indexed vectors to the pivots."""
        inner = x.astype(np.float64) @ self.pivots.T + self.lifted(x)[:, None] * self.lifted(self.pivots)[None, :]
        return np.sqrt(np.maximum(2 * self.norm2 - 2 * inner, 0))

    def keys(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Of indexed vectors: annulus, and distance to its pivot."""
        p, d, ring = np.zeros(len(x), np.int64), np.zeros(len(x)), np.zeros(len(x), np.int64)
        for at in range(0, len(x), PIECE):
            every = self.distances(x[at : at + PIECE])
            p[at : at + PIECE], d[at : at + PIECE] = every.argmin(axis=1), every.min(axis=1)
        for one in np.unique(p).tolist():
            ring[p == one] = np.searchsorted(self.edges[one], d[p == one], "right")
        return p * self.rings + ring, d

    def bounds(self, q: np.ndarray) -> np.ndarray:
        """The most that each annulus can score for each query, with room for rounding."""
        own = (q.astype(np.float64) ** 2).sum(axis=1)[:, None]
        d = np.sqrt(np.maximum(own + self.norm2 - 2 * (q.astype(np.float64) @ self.pivots.T), 0))[:, self.annuli["id"] // self.rings]
        gap = np.maximum(0, np.maximum(self.annuli["low"] - d, d - self.annuli["high"]) - 1e-6 * np.sqrt(self.norm2 + own))
        return (own + self.norm2 - gap**2) / 2 + 1e-6 * (self.norm2 + own)

    def floor(self, q: np.ndarray) -> np.ndarray:
        """A score that k + 1 different vectors of the sample reach, for each query."""
        n = self.k + 1
        if len(self.sample) < n:
            return np.full(len(q), np.iinfo(np.int64).min)
        return np.concatenate([np.partition(_products(q[at : at + PIECE], self.sample), -n, axis=1)[:, -n] for at in range(0, len(q), PIECE)])


def _visits(queries: DataFrame, shared, low: int, high: int) -> DataFrame:
    """(annulus, k1, k2, vec, tau): of each query's annuli in the order of their bounds those from low to high that can reach tau."""

    def run(batches):
        index = shared.value
        for batch in batches:
            vec, tau = _matrix(batch.column(2)), batch.column(3).to_numpy(zero_copy_only=False)
            for at in range(0, len(vec), PIECE):
                ub = index.bounds(vec[at : at + PIECE])
                best = np.argsort(-ub, axis=1, kind="stable")[:, low:high]
                row, col = np.nonzero(np.take_along_axis(ub, best, axis=1) >= tau[at : at + PIECE, None])
                yield pa.RecordBatch.from_arrays([pa.array(index.annuli["id"][best[row, col]]), *(c.take(pa.array(row + at)) for c in batch.columns)], ["annulus", "k1", "k2", "vec", "tau"])

    return queries.select("k1", "k2", "vec", "tau").mapInArrow(lean(run), "annulus long, k1 long, k2 long, vec array<long>, tau long")


def _scored(visits: DataFrame, indexed: DataFrame, stats: DataFrame, k: int) -> DataFrame:
    """(k1, k2, score, id): of each block that a query meets the k + 1 best at or above its tau."""
    sizes = visits.groupBy("annulus").agg(F.count(F.lit(1)).alias("q")).join(stats.select("annulus", "n"), "annulus")
    parts = sizes.select(F.col("annulus").alias("ring"), F.ceil(F.col("n") / VECTORS).cast("int").alias("n_v"), F.ceil(F.col("q") / QUERIES).cast("int").alias("n_q"))
    parts = F.broadcast(materialise(parts))  # pivots x rings rows at most
    spread = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    own = lambda n: F.pmod("k1", F.col(n)).cast("int")
    left = indexed.join(parts, F.col("annulus") == F.col("ring")).withColumn("v", own("n_v")).withColumn("q", spread("n_q")).select("annulus", "v", "q", "vec", "ids")
    right = visits.join(parts, F.col("annulus") == F.col("ring")).withColumn("q", own("n_q")).withColumn("v", spread("n_v")).select("annulus", "v", "q", "k1", "k2", "vec", "tau")

    def block(vectors: pa.Table, queries: pa.Table) -> pa.Table:
        out: tuple[list, ...] = ([], [], [], [])
        if len(vectors) and len(queries):
            v, q = (_matrix(t.column("vec").combine_chunks()) for t in (vectors, queries))
            ids = vectors.column("ids").combine_chunks()
            where, ids = np.asarray(ids.offsets), ids.values.to_numpy(zero_copy_only=False)
            k1, k2, tau = (queries.column(c).to_numpy() for c in ("k1", "k2", "tau"))
            for piece in range(0, len(q), PIECE):
                for i, s in enumerate(_products(q[piece : piece + PIECE], v), piece):
                    low = max(int(tau[i]), int(np.partition(s, -k - 1)[-k - 1]) if len(s) > k + 1 else int(s.min()))
                    at = np.flatnonzero(s >= low)
                    if not len(at):
                        continue
                    owners = np.concatenate([ids[where[x] : where[x + 1]] for x in at])
                    score = np.repeat(s[at], where[at + 1] - where[at])
                    order = np.lexsort((owners, -score))[: k + 1]
                    for col, x in zip(out, ([k1[i]] * len(order), [k2[i]] * len(order), score[order], owners[order]), strict=True):
                        col.extend(x)
        return pa.table({c: pa.array(x, pa.int64()) for c, x in zip(("k1", "k2", "score", "id"), out, strict=True)})

    keys = ["annulus", "v", "q"]
    return left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInArrow(block, "k1 long, k2 long, score long, id long")


def _search(classes: DataFrame, asked: DataFrame, k: int, pivots: int, rings: int, sample: int) -> DataFrame:
    """(k1, k2, all) with the k + 1 best (n, id, score) among classes, vectors of one length, of each of the vectors asked."""
    first = classes.select("vec").first()[0]
    drawn = classes.select("vec", "k1").orderBy("k1").limit(min(sample, max(k + 1, SAMPLE_NUMBERS // max(1, len(first))))).collect()  # `sample` rows at most
    n, norm2 = classes.agg(F.count(F.lit(1)), F.max(F.aggregate("vec", F.lit(0.0), lambda a, x: a + x.cast("double") * x))).first()
    index = Index(np.array([r[0] for r in drawn], np.int64).reshape(len(drawn), -1), norm2, min(pivots, max(8, int(n**0.5) // 4)), rings, k)
    sc = classes.sparkSession.sparkContext
    shared = sc.broadcast(index)

    def keyed(batches):
        for batch in batches:
            annulus, d = shared.value.keys(_matrix(batch.column(2))) if len(batch) else (np.zeros(0, np.int64), np.zeros(0))
            yield pa.RecordBatch.from_arrays([pa.array(annulus), pa.array(d), *batch.columns], ["annulus", "distance", "k1", "k2", "vec", "ids"])

    indexed = materialise(classes.select("k1", "k2", "vec", "ids").mapInArrow(lean(keyed), "annulus long, distance double, k1 long, k2 long, vec array<long>, ids array<long>"))
    stats = materialise(indexed.groupBy("annulus").agg(F.min("distance").alias("low"), F.max("distance").alias("high"), F.count(F.lit(1)).alias("n")))
    rows = stats.orderBy("annulus").collect()  # pivots x rings rows at most
    index.annuli = {"id": np.array([r[0] for r in rows]), "low": np.array([r[1] for r in rows]), "high": np.array([r[2] for r in rows])}
    shared = sc.broadcast(index)

    def floors(batches):
        for batch in batches:
            if len(batch):
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(shared.value.floor(_matrix(batch.column(2))))], ["k1", "k2", "vec", "tau"])

    wanted = classes.join(asked.select("k1", "k2").distinct(), ["k1", "k2"], "left_semi").select("k1", "k2", "vec")
    state = materialise(wanted.mapInArrow(lean(floors), "k1 long, k2 long, vec array<long>, tau long"))
    nth = Window.partitionBy("k1", "k2").orderBy(F.desc("score"), "id")
    best, low, width = None, 0, 1
    while low < len(rows):
        visits = materialise(_visits(state, shared, low, low + width))
        if visits.isEmpty():
            break
        found = _scored(visits, indexed, stats, k)
        found = found if best is None else best.union(found)
        best = materialise(found.distinct().withColumn("n", F.row_number().over(nth)).filter(F.col("n") <= k + 1).select("k1", "k2", "score", "id"), old=best)
        reached = best.groupBy("k1", "k2").agg(F.count(F.lit(1)).alias("n"), F.min("score").alias("got")).filter(F.col("n") == k + 1).drop("n")
        state = materialise(state.join(reached, ["k1", "k2"], "left").withColumn("tau", F.greatest("tau", F.coalesce("got", "tau"))).drop("got"), old=state)
        low, width = low + width, width * GROWTH
    ranked = best.withColumn("n", F.row_number().over(nth))
    return materialise(ranked.groupBy("k1", "k2").agg(F.array_sort(F.collect_list(F.struct("n", "id", "score"))).alias("all")))


def top_k(rows: DataFrame, queries: DataFrame, k: int = K, pivots: int = PIVOTS, rings: int = RINGS, sample: int = SAMPLE) -> DataFrame:
    """(query_id, rank, vec_id, score): the k best of rows (id, vec) for each row of queries (id, vec)."""
    classes = materialise(_classes(rows, k + 1))
    asked = queries.select("id", F.xxhash64("vec").alias("k1"), F.xxhash64(F.lit(1), "vec").alias("k2")).distinct()
    lengths = [r[0] for r in classes.groupBy(F.size("vec").alias("n")).count().orderBy(F.desc("count"), "n").limit(LENGTHS + 1).collect()]
    if len(lengths) > LENGTHS:
        raise ValueError(f"vectors of more than {LENGTHS} lengths")
    if not lengths:
        return asked.select(F.col("id").alias("query_id"), F.lit(1).alias("rank"), F.col("id").alias("vec_id"), F.lit(0).cast("long").alias("score")).filter("false")
    lists = reduce(DataFrame.union, [_search(classes if len(lengths) == 1 else materialise(classes.filter(F.size("vec") == n)), asked, k, pivots, rings, sample) for n in lengths])
    answers = asked.join(lists, ["k1", "k2"]).withColumn("own", F.slice(F.filter("all", lambda x: x["id"] != F.col("id")), 1, k))
    return answers.select(F.col("id").alias("query_id"), F.posexplode("own").alias("at", "x")).select("query_id", (F.col("at") + 1).alias("rank"), F.col("x.id").alias("vec_id"), "x.score")
