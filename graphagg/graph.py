"""Property graphs as frames per edge type, and the graph views over the given tables."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphagg.pathexpr.automaton import Dfa


@dataclass
class Graph:
    """Edge frames (eid, src, dst, attributes) by type, and which types are directed."""

    edges: dict[str, DataFrame]
    directed: dict[str, bool] = field(default_factory=dict)

    @property
    def schema(self) -> dict[str, bool]:
        return {t: self.directed.get(t, True) for t in self.edges}

    def traversals(self, dfa: Dfa) -> DataFrame:
        """(src, dst, sym, eid): one row for each way to walk an edge, of the symbols that the automaton uses only."""
        used = {i for _, i in dfa.delta}
        parts = []
        for i, s in enumerate(dfa.alphabet):
            if i not in used:
                continue
            e = self.edges[s.type]
            there = e.select("src", "dst", F.lit(i).alias("sym"), "eid")
            back = e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(i).alias("sym"), "eid")
            parts += [there] if s.direction == "out" else [back] if s.direction == "in" else [there, back.filter("src <> dst")]
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def literal(spark: SparkSession, edges: list[tuple[int, int, str]], undirected: tuple[str, ...] = ()) -> Graph:
    """A small graph from (source, target, type)."""
    by: dict[str, list] = {}
    for eid, (s, t, kind) in enumerate(edges):
        by.setdefault(kind, []).append((eid, s, t))
    return Graph({k: spark.createDataFrame(v, "eid long, src long, dst long") for k, v in by.items()}, {k: k not in undirected for k in by})


def bought(spark, sf_dir) -> DataFrame:
    """Customer to part, one edge per line item."""
    o = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    li = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_quantity", "l_discount", "l_shipdate")
    return li.join(o, li.l_orderkey == o.o_orderkey).select(F.col("o_custkey").alias("src"), F.col("l_partkey").alias("dst"), F.col("l_suppkey").alias("suppkey"), F.col("l_quantity").alias("quantity"), F.col("l_discount").alias("discount"), F.col("l_shipdate").alias("ship_date"))


def follows(spark, sf_dir) -> DataFrame:
    """A day's consecutive orders link their customers; parallel edges stay."""
    o = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    before = F.lag("o_custkey").over(Window.partitionBy("o_orderdate").orderBy("o_orderkey"))
    return o.withColumn("src", before).filter("src <> o_custkey").select(F.col("o_orderkey").alias("eid"), "src", F.col("o_custkey").alias("dst"), F.col("o_orderdate").alias("since"))


def knows(spark, sf_dir) -> DataFrame:
    """Undirected and simple."""
    f = follows(spark, sf_dir).select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "since")
    return f.groupBy("src", "dst").agg(F.min("since").alias("since")).withColumn("eid", F.struct("src", "dst"))


def diamonds(spark, sf_dir, n: int = 30) -> Graph:
    """n diamonds in a row: customers are the hubs (3i), parts the branches (3i + 1, 3i + 2)."""
    c = read(spark, sf_dir, "customer").filter(F.col("c_custkey") < n).select(F.col("c_custkey").alias("i"))
    p = read(spark, sf_dir, "part").filter(F.col("p_partkey") < 2 * n).select(F.col("p_partkey").alias("b"))
    both = c.join(p, F.floor(F.col("b") / 2) == F.col("i")).withColumn("mid", 3 * F.col("i") + 1 + F.col("b") % 2)
    e = both.select(F.inline(F.array(F.struct((2 * F.col("b")).alias("eid"), (3 * F.col("i")).alias("src"), F.col("mid").alias("dst")), F.struct((2 * F.col("b") + 1).alias("eid"), F.col("mid").alias("src"), (3 * F.col("i") + 3).alias("dst")))))
    return Graph({"E": e})


def linked_pages(spark, sf_dir) -> DataFrame:
    """LinksTo and OnSite: pages to the words of their anchors, and pages to their site and back. Words and sites have negative ids."""
    p = read(spark, sf_dir, "pages").select(F.col("page_id").alias("src"), F.regexp_extract("url", "^[a-z]+://([^/]+)", 1).alias("host"), F.regexp_extract_all("html", F.lit('href="/([^"]*)"'), F.lit(1)).alias("words"))
    links = p.select("src", F.explode("words").alias("word")).select("src", F.concat(F.lit("w"), "word").alias("name"))
    on = p.select("src", F.concat(F.lit("h"), "host").alias("name"))
    names = links.select("name").union(on.select("name")).distinct().orderBy("name").collect()  # words and hosts, for ids in the order of names
    if len(names) > 1_000_000:
        raise ValueError("more words and hosts than the driver numbers")
    ids = spark.createDataFrame([(r[0], -2 - i) for i, r in enumerate(names)], "name string, dst long")
    links, on = (x.join(ids, "name").select("src", "dst") for x in (links, on))
    return links.union(on).union(on.select(F.col("dst").alias("src"), F.col("src").alias("dst")))


EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def steps(spark, sf_dir) -> Graph:
    """Step: from each of a user's events to the next, between types of events (numbered in the order of their names)."""
    e = read(spark, sf_dir, "events")
    if unknown := [r[0] for r in e.select("event_type").distinct().collect() if r[0] not in EVENT_TYPES]:
        raise ValueError(f"unknown types of events: {unknown}")
    number = F.array_position(F.array(*(F.lit(x) for x in EVENT_TYPES)), F.col("event_type"))
    rows = e.select("event_id", "ts", "user_id", number.alias("dst")).withColumn("src", F.lag("dst").over(Window.partitionBy("user_id").orderBy("ts", "event_id")))
    return Graph({"Step": rows.filter("src IS NOT NULL").select(F.col("event_id").alias("eid"), "src", "dst")})
