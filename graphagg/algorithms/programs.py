"""Algorithms as accumulator programs over the graph views."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphagg.accum.block import accumulate, while_
from graphagg.accum.types import Feed, Max, Sum
from graphagg.graph import bought, follows, read
from graphagg.lineage import materialise


def money(x: Column) -> Column:
    return x.cast("decimal(18,2)")


def revenue(spark: SparkSession, sf_dir: str, category: str = "PROMO", strategy: str = "shared") -> dict[str, DataFrame]:
    """Sales revenue per customer, per part and in all, in one ACCUM pass. The price is computed once per match."""
    p = read(spark, sf_dir, "part").filter(F.col("p_type") == category).select("p_partkey", "p_name", "p_retailprice")
    b = bought(spark, sf_dir).join(p, F.col("dst") == F.col("p_partkey"))
    price = money(F.col("quantity")) * money(F.col("p_retailprice")) * (1 - money(F.col("discount")))
    feeds = [Feed("rev", Sum(), F.col("price"), ("src",)), Feed("rev_part", Sum(), F.col("price"), ("dst",)), Feed("revenue", Sum(), F.col("price"))]
    out = accumulate(b, feeds, lets={"price": price.cast("decimal(28,6)")}, strategy=strategy)
    c = read(spark, sf_dir, "customer").select("c_custkey", "c_name")
    as_double = lambda c: F.round(F.col(c).cast("double"), 4)
    return {
        "customer": out["src",].join(c, F.col("src") == F.col("c_custkey")).select("c_custkey", "c_name", as_double("rev").alias("rev")),
        "part": out["dst",].join(p, F.col("dst") == F.col("p_partkey")).select("p_partkey", "p_name", as_double("rev_part").alias("rev")),
        "total": out[()].select(as_double("revenue").alias("rev")),
    }


def likes(spark: SparkSession, sf_dir: str, category: str = "PROMO") -> DataFrame:
    p = read(spark, sf_dir, "part").filter(F.col("p_type") == category).select("p_partkey")
    return bought(spark, sf_dir).select("src", "dst").join(p, F.col("dst") == F.col("p_partkey"), "left_semi").distinct()


def recommend(spark: SparkSession, sf_dir: str, c: int = 0, k: int = 10, exclude_owned: bool = False) -> DataFrame:
    """The k parts with the highest rank, the sum of log-cosine similarity to c over the other customers who like them."""
    like = likes(spark, sf_dir)
    own = like.filter(F.col("src") == c).select("dst")
    peers = like.filter(F.col("src") != c).join(own, "dst", "left_semi")
    lc = accumulate(peers, [Feed("common", Sum(), F.lit(1), ("src",))])["src",].select("src", F.log1p("common").alias("lc"))
    met = like.join(lc, "src")
    if exclude_owned:
        met = met.join(own, "dst", "left_anti")
    ranked = accumulate(met, [Feed("rank", Sum(), F.col("lc"), ("dst",))])["dst",]
    return ranked.select(F.col("dst").alias("p_partkey"), F.round("rank", 6).alias("rank")).orderBy(F.desc("rank"), "p_partkey").limit(k)


def both_ways(edges: DataFrame) -> DataFrame:
    """(src, dst) of undirected edges, a row each way."""
    return edges.select("src", "dst").union(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


def pagerank(edges: DataFrame, max_change: float = 0.0, max_iter: int = 10, damping: float = 0.85, update: str = "sources") -> DataFrame:
    """Z3: scores start at 1; a vertex gets (1 - d) + d times what its in-neighbours pass on, score / outdegree each. No
    redistribution, no normalization. update "sources": vertices with an out-edge only; "all": sinks too."""
    degree = edges.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    if update == "all":
        vertices = edges.select(F.inline(F.array(F.struct(F.col("src").alias("vid")), F.struct(F.col("dst").alias("vid"))))).distinct()
    else:
        vertices = degree.select(F.col("src").alias("vid"))
    out = materialise(edges.select("src", "dst").join(degree, "src"))
    state = materialise(vertices.withColumn("score", F.lit(1.0)).withColumn("change", F.lit(None).cast("double")))

    def body(s: DataFrame) -> DataFrame:
        given = out.join(s.withColumnRenamed("vid", "src"), "src").groupBy(F.col("dst").alias("vid")).agg(F.sum(F.col("score") / F.col("deg")).alias("got"))
        new = F.lit(1 - damping) + damping * F.coalesce("got", F.lit(0.0))
        return s.join(given, "vid", "left").select("vid", new.alias("score"), F.abs(new - F.col("score")).alias("change"))

    def moving(s: DataFrame, n: int) -> bool:
        if not n or max_change <= 0:
            return True
        return s.agg(F.max("change")).first()[0] > max_change

    state, _ = while_(state, moving, max_iter, body)
    return state.select("vid", F.round("score", 6).alias("score"))


def sssp(edges: DataFrame, source: int, weight: Column | None = None, max_rounds: int = 10_000) -> DataFrame:
    """(vid, dist), by relaxation from the vertices whose distance fell in the last round."""
    steps = materialise(edges.select("src", "dst", (F.lit(1) if weight is None else weight).cast("double").alias("w")).groupBy("src", "dst").agg(F.min("w").alias("w")))
    spark = edges.sparkSession
    best = spark.range(1).select(F.lit(source).cast("long").alias("vid"), F.lit(0.0).alias("dist"))
    front = best
    for _ in range(max_rounds):
        got = front.join(steps, F.col("vid") == F.col("src")).groupBy(F.col("dst").alias("v")).agg(F.min(F.col("dist") + F.col("w")).alias("d"))
        front = materialise(got.join(best, F.col("v") == F.col("vid"), "left").filter("dist IS NULL OR d < dist").select(F.col("v").alias("vid"), F.col("d").alias("dist")))
        if front.isEmpty():
            break
        best = materialise(best.union(front).groupBy("vid").agg(F.min("dist").alias("dist")), old=best)
    else:
        raise RuntimeError(f"distances still fall after {max_rounds} rounds")
    return best


def outside_connections(spark: SparkSession, sf_dir: str, segment: str = "BUILDING", since: str = "1998-01-01") -> DataFrame:
    """Employees (a relational table) joined with the graph: their connections outside the company since a date."""
    people = read(spark, sf_dir, "customer").select("c_custkey", "c_name", "c_mktsegment")
    f = follows(spark, sf_dir).filter(F.col("since") >= F.lit(since).cast("timestamp_ntz"))
    both = f.select("src", "dst").union(f.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    staff = people.filter(F.col("c_mktsegment") == segment).select(F.col("c_custkey").alias("src"), "c_name")
    others = people.filter(~F.col("c_mktsegment").like(f"{segment}%")).select(F.col("c_custkey").alias("dst"))
    met = both.join(staff, "src").join(others, "dst")
    return accumulate(met, [Feed("n", Sum(), F.lit(1).cast("long"), ("c_name",))])["c_name",]


def max_per_vertex(spark: SparkSession, sf_dir: str) -> DataFrame:
    return accumulate(bought(spark, sf_dir), [Feed("v", Max(), F.col("quantity"), ("src",))])["src",]


def client_loop(edges: DataFrame, passes: int, damping: float = 0.85, most: int = 1_000_000, log: list | None = None) -> DataFrame:
    """G12, a baseline: PageRank whose state leaves the engine after each pass. Refuses more than `most` vertices. log gets
    the rows (sent, received) of each pass."""
    spark = edges.sparkSession
    degree = edges.groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    state = [(r[0], 1.0) for r in degree.select("src").limit(most + 1).collect()]
    if len(state) > most:
        raise ValueError(f"more than {most} vertices for a client loop")
    for _ in range(passes):
        s = spark.createDataFrame(state, "src long, score double")
        got = edges.join(s, "src").join(degree, "src").groupBy(F.col("dst").alias("src")).agg(F.sum(F.col("score") / F.col("deg")).alias("got"))
        sent = len(state)
        state = [(r[0], 1 - damping + damping * (r[1] or 0.0)) for r in s.select("src").join(got, "src", "left").collect()]
        if log is not None:
            log.append((sent, len(state)))
    return spark.createDataFrame(state, "vid long, score double").select("vid", F.round("score", 6).alias("score"))
