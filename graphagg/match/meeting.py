"""Counting shortest paths with targets in view: two searches that meet, and searches pruned by what reaches a target.

Both walk the product of graph and automaton, backwards too. A path has one run there, so counts of the halves multiply.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphagg.graph import Graph
from graphagg.lineage import materialise
from graphagg.match.paths import COUNTS, count_product
from graphagg.pathexpr.automaton import Dfa, compile_path

NODE = ["v", "q"]


def product_steps(graph: Graph, dfa: Dfa, spark) -> DataFrame:
    """(v, q, v2, q2): the steps of the product, a row for each parallel edge."""
    delta = F.broadcast(spark.createDataFrame([(q, i, r) for (q, i), r in dfa.delta.items()], "q int, sym int, q2 int"))
    return graph.traversals(dfa).join(delta, "sym").select(F.col("src").alias("v"), "q", F.col("dst").alias("v2"), "q2")


class _Side:
    """One search: its last level with counts, and everything seen."""

    def __init__(self, steps: DataFrame, nodes: DataFrame):
        self.steps, self.level = steps, 0
        self.front = materialise(nodes)
        self.seen, self.rows = self.front.select(*NODE), self.front.count()

    def advance(self) -> None:
        moved = self.front.join(self.steps, NODE).groupBy(F.col("v2").alias("v"), F.col("q2").alias("q")).agg(F.sum("mu").alias("mu"))
        self.front = materialise(moved.join(self.seen, NODE, "left_anti"))
        self.seen, self.level, self.rows = self.seen.union(self.front.select(*NODE)), self.level + 1, self.front.count()


def count_pair(graph: Graph, path: str, s: int, t: int, max_levels: int | None = None) -> DataFrame:
    """(s, t, dist, mu) of one pair, by searches from both ends of which the one with the smaller front advances.

    A shortest path of length a + b crosses one product node that is a steps from the source and b from the target; the
    first sum of levels at which the fronts share nodes is the distance. No row if no path satisfies the pattern.
    """
    dfa = compile_path(path, graph.schema)
    spark = next(iter(graph.edges.values())).sparkSession
    steps = materialise(product_steps(graph, dfa, spark))
    back = steps.select(F.col("v2").alias("v"), F.col("q2").alias("q"), F.col("v").alias("v2"), F.col("q").alias("q2"))
    node = "v long, q int, mu long"
    a = _Side(steps, spark.createDataFrame([(s, dfa.start, 1)], node))
    b = _Side(back, spark.createDataFrame([(t, q, 1) for q in sorted(dfa.accept)], node))
    while a.rows and b.rows:
        met = a.front.join(b.front.withColumnRenamed("mu", "mu2"), NODE).agg(F.sum(F.col("mu") * F.col("mu2")).alias("mu")).first()[0]
        if met:
            return spark.createDataFrame([(s, t, a.level + b.level, met)], COUNTS)
        if max_levels is not None and a.level + b.level >= max_levels:
            break
        min(a, b, key=lambda side: side.rows).advance()
    return spark.createDataFrame([], COUNTS)


def leads_to(steps: DataFrame, dfa: Dfa, targets: DataFrame) -> DataFrame:
    """(v, q): the product nodes from which an accepting state at a target (column t) can be reached."""
    spark = targets.sparkSession
    accept = F.broadcast(spark.createDataFrame([(q,) for q in sorted(dfa.accept)], "q int"))
    front = materialise(targets.select(F.col("t").cast("long").alias("v")).distinct().crossJoin(accept))
    seen = front
    while not front.isEmpty():
        before = steps.join(front.select(F.col("v").alias("v2"), F.col("q").alias("q2")), ["v2", "q2"]).select(*NODE).distinct()
        front = materialise(before.join(seen, NODE, "left_anti"))
        seen = seen.union(front)
    return materialise(seen)


def count_to_targets(graph: Graph, path: str, sources: DataFrame, targets: DataFrame, max_levels: int | None = None) -> DataFrame:
    """count_shortest for the targets (column t) alone: steps that lead to none of them are taken out beforehand."""
    dfa = compile_path(path, graph.schema)
    steps = materialise(product_steps(graph, dfa, sources.sparkSession))
    use = leads_to(steps, dfa, targets).select(F.col("v").alias("v2"), F.col("q").alias("q2"))
    kept = steps.join(use, ["v2", "q2"], "left_semi").select(F.col("v").alias("src"), F.col("v2").alias("dst"), "q", "q2")
    found = count_product(kept, dfa, sources.select(F.col("s").cast("long")).distinct(), max_levels)
    return found.join(targets.select(F.col("t").cast("long")).distinct(), "t", "left_semi").select("s", "t", "dist", "mu")
