"""Five social reads over friends within h hops, under counting (reach) or trail enumeration."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphagg.graph import Graph, knows, read
from graphagg.match.paths import count_shortest, enumerate_paths

#: Fixed parameters: person, nations, dates, brand and year.
PERSON, NATIONS, FROM, UNTIL, JOINED, BRAND, BEFORE_YEAR = 0, (15, 20), "1998-01-01", "1998-04-01", "2000-01-01", "Brand#5", 1998


def day(x: str):
    return F.lit(x).cast("timestamp_ntz")


def friends(spark: SparkSession, sf_dir: str, hops: int, flavour: str = "reach") -> DataFrame:
    g = Graph({"Knows": knows(spark, sf_dir)}, {"Knows": False})
    start = spark.range(1).select(F.lit(PERSON).cast("long").alias("s"))
    path = f"Knows*1..{hops}"
    found = count_shortest(g, path, start, counted=False) if flavour == "reach" else enumerate_paths(g, path, start, "trail", hops)
    return found.filter(F.col("t") != PERSON).select(F.col("t").alias("f")).distinct()


def _orders(spark, sf_dir, f):
    return read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate").join(f, F.col("o_custkey") == F.col("f"), "left_semi")


def two_countries(spark, sf_dir, hops, flavour="reach"):
    o = _orders(spark, sf_dir, friends(spark, sf_dir, hops, flavour)).filter((F.col("o_orderdate") >= day(FROM)) & (F.col("o_orderdate") < day(UNTIL)))
    s = read(spark, sf_dir, "supplier").filter(F.col("s_nationkey").isin(*NATIONS)).select("s_suppkey", "s_nationkey")
    li = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey").join(F.broadcast(s) if s.count() < 100_000 else s, F.col("l_suppkey") == F.col("s_suppkey"))
    met = li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).select("o_custkey", "o_orderkey", "s_nationkey").distinct()
    x, y = (F.count(F.when(F.col("s_nationkey") == n, 1)) for n in NATIONS)
    out = met.groupBy(F.col("o_custkey").alias("c_custkey")).agg(x.alias("x_cnt"), y.alias("y_cnt")).filter("x_cnt > 0 AND y_cnt > 0")
    return out.withColumn("total", F.col("x_cnt") + F.col("y_cnt")).orderBy(F.desc("total"), "c_custkey").limit(20)


def groups(spark, sf_dir, hops, flavour="reach"):
    o = _orders(spark, sf_dir, friends(spark, sf_dir, hops, flavour)).select("o_orderkey", "o_custkey")
    li = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_shipdate").join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    joined = li.groupBy("o_custkey", "l_suppkey").agg(F.min("l_shipdate").alias("joined"), F.count_distinct("l_orderkey").alias("n")).filter(F.col("joined") > day(JOINED))
    per = joined.groupBy(F.col("l_suppkey").alias("s_suppkey")).agg(F.sum("n").alias("n"))
    return per.join(read(spark, sf_dir, "supplier").select("s_suppkey", "s_name"), "s_suppkey").select("s_suppkey", "s_name", "n").orderBy(F.desc("n"), "s_suppkey").limit(20)


def tags(spark, sf_dir, hops, flavour="reach"):
    o = _orders(spark, sf_dir, friends(spark, sf_dir, hops, flavour)).select("o_orderkey")
    li = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(o, F.col("l_orderkey") == F.col("o_orderkey"), "left_semi")
    brands = li.join(read(spark, sf_dir, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", "p_brand").distinct()
    with_brand = brands.filter(F.col("p_brand") == BRAND).select("l_orderkey")
    return brands.filter(F.col("p_brand") != BRAND).join(with_brand, "l_orderkey", "left_semi").groupBy("p_brand").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "p_brand").limit(10)


def latest(spark, sf_dir, hops, flavour="reach"):
    return _orders(spark, sf_dir, friends(spark, sf_dir, hops, flavour)).filter(F.col("o_orderdate") < day(FROM)).select("o_orderkey", "o_custkey", "o_orderdate").orderBy(F.desc("o_orderdate"), "o_orderkey").limit(20)


def worked(spark, sf_dir, hops, flavour="reach"):
    o = _orders(spark, sf_dir, friends(spark, sf_dir, hops, flavour)).select("o_orderkey", "o_custkey")
    s = read(spark, sf_dir, "supplier").filter(F.col("s_nationkey") == NATIONS[0]).select("s_suppkey")
    li = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_shipdate").join(s, F.col("l_suppkey") == F.col("s_suppkey")).join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    per = li.groupBy(F.col("o_custkey").alias("c_custkey"), "s_suppkey").agg(F.year(F.min("l_shipdate")).alias("year")).filter(F.col("year") < BEFORE_YEAR)
    return per.orderBy("year", "c_custkey", "s_suppkey").limit(10)


READS = {"w2a": two_countries, "w2b": groups, "w2c": tags, "w2d": latest, "w2e": worked}
