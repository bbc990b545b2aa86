"""The textual front end, searches with targets, the single pass, and measures."""

import random

import pytest
from pyspark.sql import functions as F

from graphagg import measures
from graphagg.accum.block import MU, accumulate, single_pass
from graphagg.accum.types import Avg, Feed, Max, Min, Sum
from graphagg.graph import literal
from graphagg.match.meeting import count_pair, count_to_targets
from graphagg.match.paths import count_shortest
from graphagg.text import Library, QueryError, filled, parse_query

PATTERNS = ["A>*", "A>.(B>|_>)*", "(A>|<B|U)*1..3", "ANY*..2", "A>*.U.<B*"]


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.mark.parametrize("seed", range(2))
def test_meeting_and_pruned_agree_with_search(spark, seed):
    rng = random.Random(seed)
    edges = [(rng.randrange(6), rng.randrange(6), k) for k in "AABBU" for _ in range(2)]
    g = literal(spark, edges, ("U",))
    path = PATTERNS[seed % len(PATTERNS)]
    every = rows(count_shortest(g, path, spark.createDataFrame([(i,) for i in range(6)], "s long")))
    for s, t in [(0, 0), (0, 5)]:
        assert rows(count_pair(g, path, s, t)) == [x for x in every if x[:2] == (s, t)]
    got = count_to_targets(g, path, spark.createDataFrame([(i,) for i in range(6)], "s long"), spark.createDataFrame([(1,), (4,), (4,)], "t long"))
    assert rows(got) == [x for x in every if x[1] in (1, 4)]


def test_meeting_limits_levels_and_finds_nothing(spark):
    g = literal(spark, [(0, 1, "A"), (1, 2, "A"), (2, 3, "A"), (5, 5, "A")])
    assert rows(count_pair(g, "A>*", 0, 3)) == [(0, 3, 3, 1)]
    assert rows(count_pair(g, "A>*", 0, 3, max_levels=2)) == []
    assert rows(count_pair(g, "A>*", 0, 5)) == rows(count_pair(g, "A>*", 0, 99)) == []


def test_single_pass_with_few_partials(spark):
    df = spark.createDataFrame([(i % 7 if i % 5 else None, i % 11, float(i), i % 3 + 1) for i in range(3000)], f"a int, b long, x double, {MU} long")
    feeds = [Feed("total", Sum(), F.col("b"), ("a",)), Feed("low", Min(), F.col("x"), ("a",)), Feed("high", Max(), F.col("x"), ("a", "b")), Feed("n", Sum(), F.lit(1).cast("long"))]
    want, got = accumulate(df, feeds), accumulate(df, feeds, strategy="arrow")
    narrow = df.select("a", "b", F.col("b").alias("in_total"), F.col("x").alias("in_low"), F.col("x").alias("in_high"), F.lit(1).cast("long").alias("in_n"), MU)
    tight = single_pass(narrow, feeds, list(want), most=3)
    show = lambda d: sorted(map(repr, d.collect()))
    for key, df in want.items():
        assert show(df) == show(got[key].select(df.columns)) == show(tight[key].select(df.columns))
    with pytest.raises(ValueError):
        accumulate(df, [Feed("m", Avg(), F.lit(1))], strategy="arrow")
    empty = accumulate(spark.createDataFrame([], "a int, x long"), [Feed("v", Sum(), F.col("x"), ("a",)), Feed("w", Max(), F.col("x"))], strategy="arrow")
    assert empty["a",].count() == 0 and empty[()].first()[0] is None


def test_parameters_are_literals_outside_quotes():
    assert filled("a = $x and b = '$x'", {"x": "it's; -- \\"}) == "a = 'it\\'s; -- \\\\' and b = '$x'"
    assert filled("$x + $y", {"x": -1, "y": True}) == "(-1) + TRUE"
    with pytest.raises(QueryError):
        filled("$z", {})


BAD = ["", "query q( {", "query q() { }", "query q() { from a; }", "query q() { from a; match X from b.c; return x; }", "query q(a, a) { from t; return a; }",
       "query q() { from a; acc v = median(x); return v; }", "query q() { from a; return x; } more", "query q() { from a; return x limit 'two'; }", "query q() { from a; if x > 1 { let y = 2; } return x; }"]


@pytest.mark.parametrize("text", BAD)
def test_bad_queries_are_refused(text):
    with pytest.raises(QueryError):
        parse_query(text)


def test_named_query(spark):
    lib = Library()
    lib.define("""
    query by_kind(least = 2, kind) {   -- a comment; with a semicolon
      from t join names on t.k = names.id;
      where x >= $least and (name = $kind or $kind = '*');
      let y = greatest(x, 0) * 2;
      acc total = sum(y) per name;
      acc n = sum(1L);
      post name : half = total / 2;
      if n > 2 { print name, total per name order total desc, name limit 1 to top; } else { print n to few; }
      return name, total, half per name;
    }""")
    frames = {"t": spark.createDataFrame([(1, 1), (1, 2), (2, 5), (2, 7)], "k int, x int"), "names": spark.createDataFrame([(1, "a;b"), (2, "to")], "id int, name string")}
    out = lib.run("by_kind", frames, kind="*")
    assert rows(out["return"]) == [("a;b", 4, 2.0), ("to", 24, 12.0)]
    assert rows(out["top"]) == [("to", 24)] and "few" not in out
    out = lib.run("by_kind", frames, kind="a;b", least=0)
    assert rows(out["few"]) == [(2,)] and rows(out["return"]) == [("a;b", 6, 3.0)]
    for args in ({}, {"kind": "x", "other": 1}, {"kind": [1]}):
        with pytest.raises(QueryError):
            lib.run("by_kind", frames, **args)
    with pytest.raises(QueryError):
        lib.run("none", frames)
    with pytest.raises(QueryError):
        lib.define("query by_kind() { from t; return x; }")


def test_measures(spark):
    assert measures.aggregate_evaluations({("a",): 6, ("b",): 1, ("c",): 1}) == (8, 24)
    assert measures.aggregate_evaluations({("a",): 6, ("b",): 1}, {("a",): 3, ("b",): 10}) == (28, 91)
    assert measures.growth([(n, 2.0**n) for n in range(5)]) == pytest.approx(1)
    assert measures.growth([(n, 3.0) for n in range(5)]) == 0
    df = spark.range(1000).groupBy((F.col("id") % 10).alias("k")).count()
    read = spark.read.parquet("/root/testdata/sf0.001/orders.parquet")
    plan = measures.passes(read.join(read.groupBy("o_custkey").count(), "o_custkey"))
    assert plan["scans"] == 2 and plan["exchanges"] >= 2 and plan["aggregates"] == 2
    moved = measures.bytes_moved(spark, df.collect)
    assert moved.shuffle_write > 0 and moved.shuffle_read > 0
    assert measures.bytes_moved(spark, read.collect).input > 0
