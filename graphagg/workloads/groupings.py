"""Grouping sets, CUBE and ROLLUP against accumulators with a set of aggregates of their own for each grouping."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphagg.accum.block import accumulate
from graphagg.accum.types import Avg, Feed, Heap, Sum
from graphagg.graph import read

KEYS = ("k1", "k2", "k3")


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = read(spark, sf_dir, "lineitem").select("l_returnflag", "l_linestatus", "l_shipdate", "l_extendedprice", "l_discount", "l_quantity")
    return li.select(F.col("l_returnflag").alias("k1"), F.col("l_linestatus").alias("k2"), F.month("l_shipdate").alias("k3"), F.col("l_extendedprice").cast("decimal(18,2)").alias("price"), F.col("l_discount").alias("discount"), F.col("l_quantity").cast("decimal(18,2)").alias("quantity"))


def aggregates() -> list:
    return [F.round(F.sum("price").cast("double"), 2).alias("sum_price"), F.min("discount").alias("min_discount"), F.round((F.sum("quantity").cast("double") / F.count("quantity")), 6).alias("avg_quantity")]


def feeds(df: DataFrame, sets: list[tuple[str, ...]], dedicated: dict | None = None) -> DataFrame:
    """Grouping sets as one feed per set (G4): absent keys are null, and gset tells sets apart whatever the data's nulls."""
    out = None
    for s in sets:
        aggs = aggregates() if dedicated is None else dedicated[s]
        part = df.groupBy(*s).agg(*aggs).select(*((F.col(k) if k in s else F.lit(None).cast(df.schema[k].dataType)).alias(k) for k in KEYS), F.lit(sum((k not in s) << (len(KEYS) - 1 - i) for i, k in enumerate(KEYS))).cast("long").alias("gset"), "sum_price", "min_discount", "avg_quantity")
        out = part if out is None else out.unionByName(part)
    return out


def cube_sets() -> list[tuple[str, ...]]:
    return [s for n in range(len(KEYS), -1, -1) for s in combinations(KEYS, n)]


def rollup_sets() -> list[tuple[str, ...]]:
    return [KEYS[:n] for n in range(len(KEYS), -1, -1)]


def wasteful(df: DataFrame, sets: list[tuple[str, ...]]) -> DataFrame:
    """Every aggregate for every set, by SQL grouping sets."""
    return df.groupingSets([[F.col(k) for k in s] for s in sets], *KEYS).agg(F.grouping_id().cast("long").alias("gset"), *aggregates())


def browsing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W3's bindings: line items of three years with their author's attributes."""
    li = read(spark, sf_dir, "lineitem").filter(F.year("l_shipdate").between(1996, 1998)).select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_returnflag", "l_shipdate")
    o = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    c = read(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", "c_mktsegment", "c_acctbal")
    return li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).select(F.year("l_shipdate").alias("year"), F.month("l_shipdate").alias("month"), "l_shipdate", F.col("l_quantity").alias("length"), F.col("l_returnflag").alias("browser"), F.col("c_mktsegment").alias("gender"), F.col("c_nationkey").alias("city"), F.col("c_acctbal").alias("age"), "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")


TIES = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "length")
#: The six heaps per year: capacity and order (descending where True).
HEAPS = {
    "latest20": (20, (("l_shipdate", True), ("length", True))),
    "earliest20": (20, (("l_shipdate", False), ("length", True))),
    "longest20": (20, (("length", True), ("l_shipdate", True))),
    "shortest20": (20, (("length", False), ("l_shipdate", True))),
    "oldest10": (10, (("age", True), ("length", True))),
    "youngest10": (10, (("age", False), ("length", True))),
}


def _ordered(name: str) -> Column:
    """A heap's input: its order first (negated where it descends), then what tells rows apart."""
    plain = lambda c: F.unix_micros(F.col(c).cast("timestamp")) if c == "l_shipdate" else F.col(c).cast("double")
    fields = [(-plain(c) if down else plain(c)).alias(f"o{i}") for i, (c, down) in enumerate(HEAPS[name][1])]
    return F.struct(*fields, *(plain(c).alias(c) if c == "l_shipdate" else F.col(c) for c in TIES), "age")


def heap_feed(name: str) -> Feed:
    return Feed(name, Heap(HEAPS[name][0]), _ordered(name), ("year",))


SET_II, SET_III = ("city", "browser", "year", "month", "length"), ("city", "gender", "browser", "year", "month")


def count_feed() -> Feed:
    return Feed("n", Sum(), F.lit(1).cast("long"), SET_II)


def average_feed() -> Feed:
    return Feed("avg_length", Avg(), F.col("len"), SET_III)


def dedicated(df: DataFrame, feeds: list[Feed] | None = None) -> dict[tuple[str, ...], DataFrame]:
    """Q_acc: eight accumulators, each for its own grouping, in one pass over the bindings."""
    return accumulate(df.withColumn("len", F.col("length")), [*map(heap_feed, HEAPS), count_feed(), average_feed()] if feeds is None else feeds)


def listed(states: DataFrame, name: str) -> DataFrame:
    """A heap of each year as rows."""
    rows = states.select("year", F.posexplode(name).alias("at", "x"))
    return rows.select("year", (F.col("at") + 1).alias("n"), "x.l_orderkey", "x.l_linenumber", "x.l_partkey", "x.l_suppkey", "x.length", F.round("x.age", 2).alias("age"))


def heap(df: DataFrame, name: str) -> DataFrame:
    return listed(dedicated(df, [heap_feed(name)])["year",], name)


def dedicated_count(df: DataFrame) -> DataFrame:
    return dedicated(df, [count_feed()])[SET_II]


def dedicated_average(df: DataFrame) -> DataFrame:
    return dedicated(df, [average_feed()])[SET_III].withColumn("avg_length", F.round("avg_length", 6))


def wasteful_study(df: DataFrame) -> DataFrame:
    """Q_gs: all eight aggregates for all three sets in one GROUPING SETS; heaps are bounded sorted arrays of structs."""
    sets = [["year"], ["city", "browser", "year", "month", "length"], ["city", "gender", "browser", "year", "month"]]
    keys = ["year", "month", "city", "browser", "gender", "length"]
    heaps = [F.slice(F.array_sort(F.collect_list(_ordered(name))), 1, size).alias(name) for name, (size, _) in HEAPS.items()]
    d = df.withColumn("len", F.col("length"))
    return d.groupingSets([[F.col(k) for k in s] for s in sets], *keys).agg(F.grouping_id().cast("long").alias("gset"), F.count(F.lit(1)).alias("n"), F.round(F.avg("len"), 6).alias("avg_length"), *heaps)
