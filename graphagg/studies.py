"""Queries of programs, patterns and experiment grids: name -> (query, oracle)."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphagg import sql_views as V
from graphagg.accum import types as A
from graphagg.accum.block import MU, accumulate
from graphagg.accum.types import Feed
from graphagg.algorithms import programs as Z
from graphagg.graph import Graph, bought, diamonds, follows, knows, linked_pages, literal, read, steps
from graphagg.match import pattern as P
from graphagg.match.paths import count_shortest, enumerate_paths, walks
from graphagg.program import Glob, Program, Vertex, assign, at, feed, prev

_F = f"WITH {V.FOLLOWS}"
_K = f"WITH RECURSIVE {V.FOLLOWS}, {V.KNOWS}"
one = lambda: F.lit(1).cast("long")
friends = lambda s, d: Graph({"Knows": knows(s, d)}, {"Knows": False})
every_customer = lambda s, d: read(s, d, "customer").select(F.col("c_custkey").alias("s"))


# programs

def initial_values(s, d):
    """A counter that begins at 100 is fed by two blocks; a vertex that no block reaches keeps its initial value."""
    p = Program(s).declare(Vertex("n", A.Sum(), 100))
    o = read(s, d, "orders").select(F.col("o_custkey").alias("c"))
    for _ in range(2):
        p.block(o, [feed("c", "n", one())])
    all_ = read(s, d, "customer").select(F.col("c_custkey").alias("c"))
    return p.read(all_, "c", "n").select("c", F.col("c__n").cast("long").alias("n"))


def assigned(s, d):
    """`=` in ACCUM, where every binding of a vertex has one value, then in POST, where the old value is still there."""
    p = Program(s).declare(Vertex("seg", A.Max()), Vertex("n", A.Sum(), 0))
    o = read(s, d, "orders").join(read(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select(F.col("c_custkey").alias("c"), "c_mktsegment")
    p.block(o, [assign("c", "seg", F.col("c_mktsegment")), feed("c", "n", one())], post={"c": [assign("c", "n", F.col("n") * 2 + F.length("seg"))]})
    return p.state("seg").join(p.state("n"), "vid").select(F.col("vid").alias("c"), "seg", F.col("n").cast("long").alias("n"))


def previous(s, d):
    """All of a block reads what stood before it: scores are exchanged along edges at once, twice, and POST sees both values."""
    p = Program(s).declare(Vertex("x", A.Max()), Vertex("y", A.Sum(), 0), Vertex("d", A.Max()))
    e = follows(s, d).select("src", "dst")
    p.block(e, [assign("src", "x", F.col("src") % 7)])
    p.block(e, [feed("dst", "y", F.coalesce(at("src", "x"), F.lit(0))), feed("dst", "x", F.col("src") % 5 + 10)], reads={"src": ["x"]}, post={"dst": [assign("dst", "y", F.col("y") + 1), assign("dst", "d", F.col("y") - prev("y"))]})
    return p.state("y").join(p.state("x"), "vid").join(p.state("d"), "vid").select("vid", F.col("y").cast("long").alias("y"), "x", F.col("d").cast("long").alias("d"))


def two_blocks(s, d, c: int = 0):
    """The recommender as blocks that share accumulators: a vertex set goes from one to the next."""
    p = Program(s).declare(Vertex("lc", A.Sum(), 0.0), Vertex("rank", A.Sum(), 0.0))
    like = Z.likes(s, d)
    liked = P.match(Graph({"Likes": like.withColumn("eid", F.struct("src", "dst"))}), ["c -(Likes>)- t", "o -(Likes>)- t"], seeds={"c": s.range(c, c + 1).select(F.col("id").alias("vid"))})
    with p.scope(Vertex("common", A.Sum(), 0)):
        met = p.block(liked, [feed("o", "common", one())], where="o <> c", post={"o": [assign("o", "lc", F.log1p("common"))]})
        peers = p.vertices(met, "o")
    second = like.join(peers, F.col("src") == F.col("vid"), "left_semi")
    p.block(second, [feed("dst", "rank", at("src", "lc"))], reads={"src": ["lc"]})
    return p.into("recommended", p.state("rank").select(F.col("vid").alias("p_partkey"), F.round("rank", 6).alias("rank")).orderBy(F.desc("rank"), "p_partkey").limit(10))


def spread(edges: DataFrame, program: Program, max_change: float, max_iter: int, damping: float = 0.85, log: list | None = None) -> Program:
    """PageRank as a program: score and received per vertex, the greatest change as a global accumulator that ends the loop."""
    p = program.declare(Vertex("score", A.Sum(), 1.0), Vertex("received", A.Sum(), 0.0), Glob("change", A.Max()))
    degree = edges.groupBy("src").agg(F.count(one()).alias("deg"))
    rows = Z.materialise(edges.select("src", "dst").join(degree, "src"))

    def body(p: Program) -> None:
        p.globals.pop("change", None)
        new = F.lit(1 - damping) + damping * F.coalesce("received", F.lit(0.0))
        p.block(rows, [feed("dst", "received", at("src", "score") / F.col("deg"))], reads={"src": ["score"]}, post={"src": [assign("src", "score", new), assign("src", "received", F.lit(0.0)), feed(None, "change", F.abs(F.col("score") - prev("score")))]})
        # the block's sinks take no part in POST: what they received is dropped with the next snapshot
        p.states["received"] = p.states["received"].filter("received = 0")
        if log is not None:
            log.append(p.value("change"))

    p.while_(lambda p, n: p.value("change") is None or p.value("change") > max_change, max_iter, body)
    return p


def pagerank_threshold(s, d):
    return spread(follows(s, d), Program(s), 0.05, 20).state("score").select("vid", F.round("score", 6).alias("score"))


def convergence(s, d):
    """The greatest change of each pass, over LinksTo and OnSite."""
    log: list = []
    spread(linked_pages(s, d), Program(s), 0.001, 6, log=log)
    return s.createDataFrame([(i + 1, round(x, 6)) for i, x in enumerate(log)], "pass int, change double")


def _pagerank_rounds(edges: str, vertices: str, n: int, tail: str) -> str:
    out = f"{edges}, deg AS (SELECT src, count(*) AS deg FROM e GROUP BY src), v AS ({vertices}), s0 AS (SELECT vid, 1.0::DOUBLE AS score FROM v)"
    for i in range(1, n + 1):
        out += f", s{i} AS (SELECT v.vid, 0.15 + 0.85 * coalesce(g.got, 0) AS score FROM v LEFT JOIN (SELECT e.dst AS vid, sum(p.score / deg.deg) AS got FROM e JOIN s{i - 1} p ON p.vid = e.src JOIN deg ON deg.src = e.src GROUP BY e.dst) g ON g.vid = v.vid)"
        out += f", c{i} AS (SELECT max(abs(a.score - b.score)) AS c FROM s{i} a JOIN s{i - 1} b USING (vid))"
    return out + tail


def _threshold_sql(n: int = 20, least: float = 0.05) -> str:
    # the first pass whose change is small enough is the last
    last = " ".join(f"WHEN (SELECT c FROM c{i}) <= {least} THEN {i}" for i in range(1, n + 1))
    tail = f", stop AS (SELECT CASE {last} ELSE {n} END AS n), every AS (" + " UNION ALL ".join(f"SELECT {i} AS i, * FROM s{i}" for i in range(1, n + 1)) + ") SELECT vid, round(score, 6) AS score FROM every JOIN stop ON i = n"
    return _pagerank_rounds(f"{_F}, e AS (SELECT src, dst FROM follows)", "SELECT DISTINCT src AS vid FROM e", n, tail)


_SITES = "WITH p AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, regexp_extract_all(html, 'href=\"/([^\"]*)\"', 1) AS words FROM pages), nodes AS (SELECT 'w' || x AS name FROM (SELECT unnest(words) AS x FROM p) UNION SELECT 'h' || host FROM p), ids AS (SELECT name, CAST(-1 - row_number() OVER (ORDER BY name) AS BIGINT) AS id FROM nodes), e AS (SELECT page_id AS src, id AS dst FROM (SELECT page_id, unnest(words) AS x FROM p) JOIN ids ON name = 'w' || x UNION ALL SELECT page_id, id FROM p JOIN ids ON name = 'h' || host UNION ALL SELECT id, page_id FROM p JOIN ids ON name = 'h' || host)"


def components_of_friends(s, d):
    """Z4 as a program: the least vertex that reaches a vertex, until nothing changes."""
    p = Program(s).declare(Vertex("comp", A.Min()), Glob("moved", A.Or()))
    e = Z.materialise(Z.both_ways(knows(s, d)))
    p.block(e, [feed("src", "comp", F.col("src"))])

    def body(p: Program) -> None:
        p.globals.pop("moved", None)
        p.block(e, [feed("dst", "comp", at("src", "comp"))], reads={"src": ["comp"]})
        before = p.states["comp"]
        p.block(e, [feed(None, "moved", at("src", "comp") < at("dst", "comp"))], reads={"src": ["comp"], "dst": ["comp"]})
        assert p.states["comp"] is before

    p.while_(lambda p, n: p.value("moved") is not False, 200, body)
    if p.value("moved"):
        raise RuntimeError("no fixed point")
    return p.state("comp").select(F.col("vid").alias("node"), F.col("comp").alias("component"))


def cheapest(s, d):
    """Z5, weighted: days between an order and 1995 weigh an edge."""
    e = follows(s, d).withColumn("w", (F.datediff("since", F.lit("1995-01-01").cast("date")) % 90 + 1).cast("double"))
    return Z.sssp(e, 0, F.col("w"))


def branches(s, d):
    """A parameterised program whose global decides which block runs; results as a view, and the printed row."""
    p = Program(s).declare(Glob("n", A.Sum(), 0), Glob("low", A.Min()), Glob("mean", A.Avg()))
    p.block(read(s, d, "orders").select("o_totalprice"), [feed(None, "n", one()), feed(None, "low", F.col("o_totalprice")), feed(None, "mean", F.col("o_totalprice"))])
    p.if_(lambda p: p.value("n") > 1000, lambda p: p.into("chosen_places", read(s, d, "region").select(F.col("r_name").alias("name")), view=True), lambda p: p.into("chosen_places", read(s, d, "nation").select(F.col("n_name").alias("name")), view=True))
    printed = p.print_("n", "low").withColumn("mean", F.lit(round(p.value("mean"), 4)))
    return s.table("chosen_places").crossJoin(printed)


def having(s, d):
    """Clauses after the accumulators: groups, a condition on a global one, an order and a limit."""
    p = Program(s).declare(Vertex("spent", A.Sum()), Glob("most", A.Max()))
    o = read(s, d, "orders").select(F.col("o_custkey").alias("c"), F.col("o_totalprice").cast("decimal(18,2)").alias("price"))
    p.block(o, [feed("c", "spent", F.col("price")), feed(None, "most", F.col("price"))])
    rich = p.state("spent").join(read(s, d, "customer"), F.col("vid") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(one()).alias("n"), F.max("spent").cast("double").alias("top"))
    return rich.filter(F.col("top") > F.lit(p.value("most"))).orderBy(F.desc("n"), "c_mktsegment").limit(3)


# nested accumulators

_bindings = lambda s, d: bought(s, d).select("src", "dst", "suppkey", F.col("quantity").cast("long").alias("quantity"))


def arrays(s, d):
    """Per customer, units by quarter of the part's number, at positions 0 to 3."""
    b = _bindings(s, d)
    v = accumulate(b, [Feed("v", A.ArrayOf(A.Sum(), size=4), F.struct((F.col("dst") % 4).cast("int").alias("k"), F.col("quantity").alias("v")), ("src",))])["src",]
    return v.select("src", *(F.col("v")[i].alias(f"q{i}") for i in range(4)))


def maps(s, d):
    """Per customer a map from supplier to the heap of its three largest purchases."""
    heap = A.Heap(3)
    value = F.struct(F.col("suppkey").alias("k"), F.struct((-F.col("quantity")).alias("q"), F.col("dst").alias("p")).alias("v"))
    v = accumulate(_bindings(s, d), [Feed("v", A.MapOf(heap), value, ("src",))])["src",]
    return v.select("src", F.explode("v").alias("suppkey", "h")).select("src", "suppkey", F.array_join(F.transform("h", lambda x: F.concat_ws(":", -x["q"], x["p"])), ",").alias("top"))


def groups(s, d):
    """A GroupBy accumulator with four nested ones, one of them a set, on counted bindings."""
    li = read(s, d, "lineitem").groupBy("l_returnflag", "l_linestatus", F.col("l_quantity").cast("long").alias("q"), "l_discount").agg(F.count(one()).alias(MU))
    acc = A.grouped(total=A.Sum(), low=A.Min(), mean=A.Avg(), kinds=A.SetOf(), counts=A.BagOf())
    v = F.struct(F.struct("l_returnflag", "l_linestatus").alias("k"), F.struct(F.col("q").alias("total"), F.col("l_discount").alias("low"), F.col("q").alias("mean"), F.col("q").alias("kinds"), F.col("l_discount").alias("counts")).alias("v"))
    out = accumulate(li, [Feed("v", acc, v)])[()].select(F.explode("v").alias("k", "v"))
    return out.select("k.l_returnflag", "k.l_linestatus", "v.total", "v.low", F.round("v.mean", 6).alias("mean"), F.size("v.kinds").alias("kinds"), F.array_max(F.transform("v.counts", lambda x: x["n"])).alias("most"))


def sets_by_accumulators(s, d):
    """GROUPING SETS as feeds into GroupBy accumulators with null keys, all in one pass."""
    from graphagg.workloads import groupings as G

    b = G.lines(s, d)
    sets = [("k1", "k2"), ("k1", "k3"), ("k2",)]
    acc = A.TupleOf((("sum_price", A.Sum()), ("min_discount", A.Min()), ("avg_quantity", A.Avg())))
    value = F.struct(F.col("price").alias("sum_price"), F.col("discount").alias("min_discount"), F.col("quantity").alias("avg_quantity"))
    states, out = accumulate(b, [Feed("x", acc, value, k) for k in sets]), []
    for keys, df in states.items():
        gset = sum((k not in keys) << (2 - i) for i, k in enumerate(G.KEYS))
        out.append(df.select(*((F.col(k) if k in keys else F.lit(None).cast(b.schema[k].dataType)).alias(k) for k in G.KEYS), F.lit(gset).cast("long").alias("gset"), F.round(F.col("x.sum_price").cast("double"), 2).alias("sum_price"), "x.min_discount", F.round(F.col("x.avg_quantity").cast("double"), 6).alias("avg_quantity")))
    return reduce(DataFrame.unionByName, out)


# patterns

def hr_pattern(s, d):
    """Employees of a table, joined to the graph's people by name, and their connections with a bound edge."""
    f = follows(s, d)
    c = read(s, d, "customer")
    g = Graph({"Connected": f}, {"Connected": False})
    staff = P.Table(c.filter("c_mktsegment = 'BUILDING'").select("c_custkey", "c_name"), {"p": "c_custkey"})
    others = P.Table(c.filter("c_mktsegment NOT LIKE 'BUILDING%'").select("c_custkey"), {"o": "c_custkey"})
    b = P.match(g, ["p -(Connected:e)- o"], {"emp": staff, "out": others})
    met = b.filter(F.col("e__since") >= F.lit("1998-01-01").cast("timestamp_ntz"))
    return accumulate(met, [Feed("n", A.Sum(), one(), ("emp__c_name",))])["emp__c_name",].withColumnRenamed("emp__c_name", "c_name")


def basket(s, d):
    """Two conjuncts that share a part, an edge variable each, and an anonymous supplier that only counts."""
    b = bought(s, d).withColumn("eid", F.struct("src", "dst", "suppkey", "quantity", "discount", "ship_date"))
    g = Graph({"Bought": b.select("eid", "src", "dst", "quantity"), "Supplies": b.select(F.struct("suppkey", "dst").alias("eid"), F.col("suppkey").alias("src"), "dst").distinct()})
    rows = P.match(g, ["c -(Bought>:x)- p", "p -(<Supplies)- "], keep=["c", "p", "x__quantity"])
    return rows.filter("x__quantity >= 49").select("c", "p", F.col("x__quantity").cast("long").alias("q"), F.col(MU).alias("n"))


def chain(s, d):
    """Customers who bought what another bought, as a fixed-length chain: counts without a search."""
    b = bought(s, d)
    g = Graph({"Bought": b.select(F.struct("src", "dst", "suppkey", "quantity", "discount", "ship_date").alias("eid"), "src", "dst")})
    rows = P.match(g, ["c -(Bought>.<Bought)- o"], seeds={"c": s.range(3).select(F.col("id").alias("vid"))})
    return rows.select("c", "o", F.col(MU).alias("n"))


def anonymous(s, d):
    """Paths counted between untyped ends that are not named."""
    g = Graph({"LivesIn": read(s, d, "customer").select(F.col("c_custkey").alias("eid"), (F.col("c_custkey") + 1000).alias("src"), F.col("c_nationkey").cast("long").alias("dst"))})
    return P.match(g, ["-(_>)- n"]).select("n", F.col(MU).alias("n_in"))


def fewer(s, d):
    """Max does not mind copies, so the search does not count."""
    feeds = [Feed("far", A.Max(), F.col("t"), ("s",))]
    p = P.pattern("s -(Knows*1..2)- t")
    if P.choose(p, feeds) != "reach" or P.choose(p, [Feed("n", A.Sum(), one(), ("s",))]) != "shortest":
        raise AssertionError("the plan minds what no accumulator does")
    return accumulate(P.match(friends(s, d), ["s -(Knows*1..2)- t"], feeds=feeds), feeds)["s",]


def classified(s, d):
    """What each query's text says about its class."""
    lists, sums = [Feed("v", A.MapOf(A.ListOf(order_by="x")), F.col("v"))], [Feed("v", A.Sum(), F.col("v"))]
    cases = [("counted", "s -(E>*)- t", sums), ("path variable", "p = s -(E>*)- t", sums), ("path variable, fixed", "p = s -(E>.E>)- t", sums), ("variable under a star", "s -((E>:e)*)- t", sums), ("edge variable", "s -(E>:e)- t", sums), ("list in a map", "s -(E>*)- t", lists)]
    return s.createDataFrame([(n, len(P.classify([P.pattern(t)], f))) for n, t, f in cases], "query string, reasons int")


def flavoured(s, d):
    """One query under every flavour."""
    from graphagg.registry import LOOP

    return P.compared(literal(s, LOOP), "E>*", s.createDataFrame([(1,)], "s long"), 5, 7)


def wide_counts(s, d, n: int = 70):
    """Counts beyond 64 bits, in 128."""
    found = count_shortest(diamonds(s, d, n), "E>*", s.range(1).select(F.col("id").alias("s")), mu_type="decimal(38,0)")
    return found.filter("t % 3 = 0").select((F.col("t") / 3).cast("int").alias("n"), F.col("mu").cast("string").alias("path_count"))


# grids

def all_pairs(s, d):
    return count_shortest(friends(s, d), "Knows*1..3", every_customer(s, d))


def exists(s, d):
    """Which pairs are connected, without counts."""
    return count_shortest(friends(s, d), "Knows*1..2", every_customer(s, d), counted=False).select("s", "t")


def step_walks(s, d):
    """Counts in 128 bits; at sf0.01 already, walks of length 6 are more than 64 bits hold."""
    return walks(steps(s, d), "Step>*2..6", s.range(1, 6).select(F.col("id").alias("s")), 6, "decimal(38,0)")


def influence(s, d):
    """Whom a customer's orders reach through any mix of Follows and Step, with counts."""
    g = Graph({"Follows": follows(s, d).select("eid", "src", "dst"), "Step": user_steps(s, d)})
    return count_shortest(g, "(Follows>|Step>)*1..3", s.range(3).select(F.col("id").alias("s")))


def user_steps(s, d):
    e = read(s, d, "events").select("event_id", F.col("user_id").alias("dst"), F.to_date("ts").alias("day"), "ts")
    before = F.lag("dst").over(Window.partitionBy("day").orderBy("ts", "event_id"))
    return e.withColumn("src", before).filter("src <> dst").select(F.col("event_id").alias("eid"), "src", "dst")


_USERSTEP = "us AS (SELECT * FROM (SELECT event_id AS eid, lag(user_id) OVER (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id) AS src, user_id AS dst FROM events) WHERE src <> dst)"
_TYPES = "t AS (SELECT DISTINCT event_type AS x FROM events), id AS (SELECT x, CAST(row_number() OVER (ORDER BY x) AS BIGINT) AS i FROM t), ev AS (SELECT event_type AS b, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS a FROM events), c AS (SELECT x.i AS a, y.i AS b, count(*) AS n FROM ev JOIN id x ON x.x = ev.a JOIN id y ON y.x = ev.b GROUP BY 1, 2)"


def work(s, d):
    """M3, M8: work of each level of the counting search on the chain: the front and the product edges do not grow with the paths."""
    counters: list = []
    count_shortest(diamonds(s, d, 12), "E>*", s.range(1).select(F.col("id").alias("s")), kernel="joins", counters=counters).count()
    return s.createDataFrame(counters, "level int, front long, edges long")


def chain_by(flavour: str, n: int):
    def run(s, d):
        found = enumerate_paths(diamonds(s, d, n), "E>*", s.range(1).select(F.col("id").alias("s")), flavour, 2 * n, max_rows=50_000_000)
        return found.filter("t % 3 = 0").select((F.col("t") / 3).cast("int").alias("n"), F.col("mu").alias("path_count"))

    return run


_b = lambda what, tail="": f"WITH {V.BOUGHT} SELECT {what} FROM bought {tail}"
_pow = lambda n: f"SELECT CAST(n AS INTEGER) AS n, CAST(pow(2, n) AS BIGINT) AS path_count FROM range(0, {n + 1}) AS r(n)"
_hops = lambda n, last="": f"{_K}, w(s, t, h, mu) AS (SELECT c_custkey, c_custkey, 0, CAST(1 AS BIGINT) FROM customer UNION ALL SELECT w.s, k.dst, w.h + 1, CAST(sum(w.mu) AS BIGINT) FROM w JOIN k ON k.src = w.t WHERE w.h < {n} GROUP BY w.s, k.dst, w.h), best AS (SELECT s, t, min(h) AS dist FROM w WHERE h > 0 GROUP BY s, t) {last}"

STUDIES = {
    "a16_initial": (initial_values, "SELECT c_custkey AS c, 100 + 2 * count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1"),
    "a19_assign": (assigned, "SELECT c_custkey AS c, c_mktsegment AS seg, 2 * count(*) + length(c_mktsegment) AS n FROM customer JOIN orders ON o_custkey = c_custkey GROUP BY 1, 2"),
    "a21_previous": (previous, f"{_F}, x AS (SELECT DISTINCT src AS vid, src % 7 AS x FROM follows), i AS (SELECT dst AS vid, CAST(sum(coalesce(x, 0)) AS BIGINT) AS y, max(src % 5 + 10) AS fed FROM follows JOIN x ON vid = src GROUP BY dst) SELECT i.vid, y + 1 AS y, greatest(fed, coalesce(x, fed)) AS x, CAST(1 AS BIGINT) AS d FROM i LEFT JOIN x USING (vid)"),
    "b12_two_blocks": (two_blocks, f"WITH {V.LIKES}, lc AS (SELECT src, ln(1 + count(*)) AS lc FROM likes WHERE src <> 0 AND dst IN (SELECT dst FROM likes WHERE src = 0) GROUP BY src) SELECT dst AS p_partkey, round(sum(lc), 6) AS rank FROM likes JOIN lc USING (src) GROUP BY dst ORDER BY rank DESC, p_partkey LIMIT 10"),
    "z3_threshold": (pagerank_threshold, _threshold_sql()),
    "z3_pages": (lambda s, d: Z.pagerank(linked_pages(s, d)), _pagerank_rounds(_SITES, "SELECT DISTINCT src AS vid FROM e", 10, " SELECT vid, round(score, 6) AS score FROM s10")),
    "m11_convergence": (convergence, _pagerank_rounds(_SITES, "SELECT DISTINCT src AS vid FROM e", 6, " " + " UNION ALL ".join(f"SELECT {i} AS pass, round(c, 6) AS change FROM c{i}" for i in range(1, 7)))),
    "z4_knows": (components_of_friends, f"{_K}, r(node, c) AS (SELECT DISTINCT src, src FROM k UNION SELECT k.dst, r.c FROM r JOIN k ON k.src = r.node WHERE r.c < k.dst AND r.c < 3) SELECT node, min(c) AS component FROM r GROUP BY node"),
    "z5_weighted": (cheapest, None),
    "b15_program": (branches, "SELECT name, n, low, mean FROM (SELECT count(*) AS n, min(o_totalprice) AS low, round(avg(o_totalprice), 4) AS mean FROM orders), (SELECT r_name AS name FROM region)"),
    "b11_having": (having, "WITH v AS (SELECT o_custkey, sum(CAST(o_totalprice AS DECIMAL(18,2))) AS spent FROM orders GROUP BY 1) SELECT c_mktsegment, count(*) AS n, CAST(max(spent) AS DOUBLE) AS top FROM v JOIN customer ON c_custkey = o_custkey GROUP BY 1 HAVING max(spent) > (SELECT max(o_totalprice) FROM orders) ORDER BY n DESC, c_mktsegment LIMIT 3"),
    "a11_array": (arrays, _b("src, " + ", ".join(f"CAST(sum(CAST(quantity AS BIGINT)) FILTER (dst % 4 = {i}) AS BIGINT) AS q{i}" for i in range(4)), "GROUP BY src")),
    "a12_nested": (maps, f"WITH {V.BOUGHT}, r AS (SELECT src, suppkey, dst, CAST(quantity AS BIGINT) AS q, row_number() OVER (PARTITION BY src, suppkey ORDER BY quantity DESC, dst) AS n FROM bought) SELECT src, suppkey, string_agg(q || ':' || dst, ',' ORDER BY n) AS top FROM r WHERE n <= 3 GROUP BY 1, 2"),
    "g11_groupby_acc": (groups, "WITH c AS (SELECT l_returnflag, l_linestatus, l_discount, count(*) AS n FROM lineitem GROUP BY ALL) SELECT l_returnflag, l_linestatus, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS total, min(l_discount) AS low, round(avg(CAST(l_quantity AS BIGINT)), 6) AS mean, CAST(count(DISTINCT l_quantity) AS INTEGER) AS kinds, (SELECT max(n) FROM c WHERE c.l_returnflag = l.l_returnflag AND c.l_linestatus = l.l_linestatus) AS most FROM lineitem l GROUP BY 1, 2"),
    "g4_accumulators": (sets_by_accumulators, "WITH b AS (SELECT l_returnflag AS k1, l_linestatus AS k2, CAST(month(l_shipdate) AS INTEGER) AS k3, CAST(l_extendedprice AS DECIMAL(18,2)) AS price, l_discount AS discount, l_quantity AS quantity FROM lineitem) SELECT k1, k2, k3, CAST(grouping(k1, k2, k3) AS BIGINT) AS gset, round(CAST(sum(price) AS DOUBLE), 2) AS sum_price, min(discount) AS min_discount, round(CAST(sum(CAST(quantity AS DECIMAL(18,2))) AS DOUBLE) / count(quantity), 6) AS avg_quantity FROM b GROUP BY GROUPING SETS ((k1, k2), (k1, k3), (k2))"),
    "b1_hr_pattern": (hr_pattern, f"{_F}, b AS (SELECT src, dst FROM follows WHERE since >= TIMESTAMP '1998-01-01' UNION ALL SELECT dst, src FROM follows WHERE since >= TIMESTAMP '1998-01-01') SELECT e.c_name, count(*) AS n FROM b JOIN customer e ON e.c_custkey = src JOIN customer o ON o.c_custkey = dst WHERE e.c_mktsegment = 'BUILDING' AND o.c_mktsegment NOT LIKE 'BUILDING%' GROUP BY 1"),
    "p9_edge_variable": (basket, f"WITH {V.BOUGHT}, s AS (SELECT dst, count(DISTINCT suppkey) AS n FROM bought GROUP BY dst) SELECT src AS c, dst AS p, CAST(quantity AS BIGINT) AS q, CAST(count(*) * any_value(s.n) AS BIGINT) AS n FROM bought JOIN s USING (dst) WHERE quantity >= 49 GROUP BY 1, 2, 3"),
    "p10_chain": (chain, f"WITH {V.BOUGHT} SELECT a.src AS c, b.src AS o, count(*) AS n FROM bought a JOIN bought b USING (dst) WHERE a.src < 3 GROUP BY 1, 2"),
    "p12_anonymous": (anonymous, "SELECT CAST(c_nationkey AS BIGINT) AS n, count(*) AS n_in FROM customer GROUP BY 1"),
    "t6_insensitive": (fewer, f"{_K}, w AS (SELECT src AS s, dst AS t FROM k UNION SELECT a.src, b.dst FROM k a JOIN k b ON a.dst = b.src) SELECT s, max(t) AS far FROM w GROUP BY s"),
    "t1_classes": (classified, "SELECT * FROM (VALUES ('counted', 0), ('path variable', 1), ('path variable, fixed', 0), ('variable under a star', 1), ('edge variable', 0), ('list in a map', 1)) AS t(query, reasons)"),
    "l13_flavours": (flavoured, "SELECT flavour, CAST(mu AS BIGINT) AS mu FROM (VALUES ('shortest', 2), ('reach', 1), ('any', 1), ('trail', 4), ('simple', 3), ('walk', 4)) AS t(flavour, mu)"),
    "t7_wide_counts": (wide_counts, "SELECT CAST(n AS INTEGER) AS n, CAST(CAST(1 AS HUGEINT) << n AS VARCHAR) AS path_count FROM range(0, 71) AS r(n)"),
    "w11_all_pairs": (all_pairs, None),
    "l5_all_pairs": (exists, None),
    "w12_step_walks_6": (step_walks, f"WITH RECURSIVE {_TYPES}, w(s, t, dist, mu) AS (SELECT i, i, 0, CAST(1 AS HUGEINT) FROM id UNION ALL SELECT w.s, c.b, w.dist + 1, sum(w.mu * c.n) FROM w JOIN c ON c.a = w.t WHERE w.dist < 6 GROUP BY w.s, c.b, w.dist) SELECT s, t, CAST(dist AS INTEGER) AS dist, CAST(mu AS BIGINT) AS mu FROM w WHERE dist >= 2"),
    "z8_influence": (influence, f"WITH RECURSIVE {V.FOLLOWS}, {_USERSTEP}, e AS (SELECT src, dst FROM follows UNION ALL SELECT src, dst FROM us), w(s, t, h, mu) AS (SELECT c_custkey, c_custkey, 0, CAST(1 AS BIGINT) FROM customer WHERE c_custkey < 3 UNION ALL SELECT w.s, e.dst, w.h + 1, CAST(sum(w.mu) AS BIGINT) FROM w JOIN e ON e.src = w.t WHERE w.h < 3 GROUP BY w.s, e.dst, w.h), best AS (SELECT s, t, min(h) AS dist FROM w WHERE h > 0 GROUP BY s, t) SELECT b.s, b.t, CAST(b.dist AS INTEGER) AS dist, w.mu FROM best b JOIN w ON w.s = b.s AND w.t = b.t AND w.h = b.dist"),
    "m8_work": (work, "SELECT CAST(n + 1 AS INTEGER) AS level, CAST(CASE WHEN n % 2 = 0 THEN 1 ELSE 2 END AS BIGINT) AS front, CAST(CASE WHEN n = 24 THEN 0 ELSE 2 END AS BIGINT) AS edges FROM range(25) AS r(n)"),
    **{f"w1_{f}_n{n}": (chain_by("shortest" if f == "enumerated" else f, n), _pow(n)) for f, n in (("trail", 16), ("enumerated", 14))},
}
