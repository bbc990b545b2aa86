"""All queries of the engine by name, and their oracles."""

from __future__ import annotations

from pyspark.sql import functions as F

from graphagg import sql_views as V
from graphagg.accum import types as A
from graphagg.accum.block import MU, accumulate, compress, expand, post_accumulate, while_
from graphagg.accum.types import Feed
from graphagg.algorithms import programs as Z
from graphagg.algorithms.wcc import components
from graphagg.graph import Graph, bought, diamonds, follows, knows, literal, read
from graphagg.match.meeting import count_pair, count_to_targets
from graphagg.match.paths import any_shortest, bind_edge, count_shortest, enumerate_paths, flavours, walks
from graphagg.operators.relational import OPERATORS
from graphagg.streaming.events import STREAMS
from graphagg.text import Library
from graphagg.measures import aggregate_evaluations
from graphagg.workloads import groupings as G
from graphagg.workloads import social

Q: dict = {}
O: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def put(f):
        Q[name] = f
        if oracle:
            O[name] = oracle
        return f

    return put


# Revenue three ways
_REV = {
    "customer": f"WITH {V.PROMO} SELECT src AS c_custkey, c_name, round(CAST(sum(price) AS DOUBLE), 4) AS rev FROM m JOIN customer ON src = c_custkey GROUP BY 1, 2",
    "part": f"WITH {V.PROMO} SELECT dst AS p_partkey, p_name, round(CAST(sum(price) AS DOUBLE), 4) AS rev FROM m GROUP BY 1, 2",
    "total": f"WITH {V.PROMO} SELECT round(CAST(sum(price) AS DOUBLE), 4) AS rev FROM m",
}
for _k, _sql in _REV.items():
    query(f"z1_rev_{'per_' if _k != 'total' else ''}{_k}", _sql)(lambda s, d, k=_k: Z.revenue(s, d)[k])
for _st in ("shared", "tagged", "lattice", "arrow"):
    query(f"g1_{_st}", _REV["part"])(lambda s, d, st=_st: Z.revenue(s, d, strategy=st)["part"])

query("z2_recommend", f"WITH {V.LIKES}, lc AS (SELECT src, ln(1 + count(*)) AS lc FROM likes WHERE src <> 0 AND dst IN (SELECT dst FROM likes WHERE src = 0) GROUP BY src) SELECT dst AS p_partkey, round(sum(lc), 6) AS rank FROM likes JOIN lc USING (src) GROUP BY dst ORDER BY rank DESC, p_partkey LIMIT 10")(lambda s, d: Z.recommend(s, d))


def _pagerank_sql(vertices: str, n: int = 10) -> str:
    out = f"WITH {V.FOLLOWS}, deg AS (SELECT src, count(*) AS deg FROM follows GROUP BY src), v AS ({vertices}), s0 AS (SELECT vid, 1.0::DOUBLE AS score FROM v)"
    for i in range(1, n + 1):
        out += f", s{i} AS (SELECT v.vid, 0.15 + 0.85 * coalesce(g.got, 0) AS score FROM v LEFT JOIN (SELECT f.dst AS vid, sum(p.score / deg.deg) AS got FROM follows f JOIN s{i - 1} p ON p.vid = f.src JOIN deg ON deg.src = f.src GROUP BY f.dst) g ON g.vid = v.vid)"
    return out + f" SELECT vid, round(score, 6) AS score FROM s{n}"


query("z3_pagerank_sources", _pagerank_sql("SELECT DISTINCT src AS vid FROM follows"))(lambda s, d: Z.pagerank(follows(s, d)))
query("z3_pagerank_all", _pagerank_sql("SELECT src AS vid FROM follows UNION SELECT dst FROM follows"))(lambda s, d: Z.pagerank(follows(s, d), update="all"))

_BASIC = f"WITH RECURSIVE {V.FOLLOWS}, {V.KNOWS}"


def _places(s, d):
    c = read(s, d, "customer").select((F.col("c_custkey") + 1_000_000).alias("src"), (F.col("c_nationkey") + 100).cast("long").alias("dst"))
    return c.union(read(s, d, "nation").select((F.col("n_nationkey") + 100).cast("long"), F.col("n_regionkey").cast("long")))


query("z4_wcc", "SELECT c_custkey + 1000000 AS node, CAST(n_regionkey AS BIGINT) AS component FROM customer JOIN nation ON c_nationkey = n_nationkey UNION ALL SELECT n_nationkey + 100, n_regionkey FROM nation UNION ALL SELECT DISTINCT n_regionkey, n_regionkey FROM nation")(lambda s, d: components(_places(s, d)))
query("z5_hops", f"{_BASIC}, r(vid, h) AS (SELECT CAST(0 AS BIGINT), 0 UNION SELECT follows.dst, r.h + 1 FROM r JOIN follows ON follows.src = r.vid WHERE r.h < 12) SELECT vid, CAST(min(h) AS DOUBLE) AS dist FROM r GROUP BY vid")(lambda s, d: Z.sssp(follows(s, d), 0))
query("z6_hr_join", f"WITH {V.FOLLOWS}, b AS (SELECT src, dst FROM follows WHERE since >= TIMESTAMP '1998-01-01' UNION ALL SELECT dst, src FROM follows WHERE since >= TIMESTAMP '1998-01-01') SELECT e.c_name, count(*) AS n FROM b JOIN customer e ON e.c_custkey = src JOIN customer o ON o.c_custkey = dst WHERE e.c_mktsegment = 'BUILDING' AND o.c_mktsegment NOT LIKE 'BUILDING%' GROUP BY 1")(lambda s, d: Z.outside_connections(s, d))

# diamonds
_one = lambda s: s.range(1).select(F.lit(0).cast("long").alias("s"))
_hubs = lambda df: df.filter(F.col("t") % 3 == 0).select((F.col("t") / 3).cast("int").alias("n"), F.col("mu").alias("path_count"))
_pow = lambda n: f"SELECT CAST(n AS INTEGER) AS n, CAST(pow(2, n) AS BIGINT) AS path_count FROM range(0, {n + 1}) AS r(n)"
query("w1_counting", _pow(30))(lambda s, d: _hubs(count_shortest(diamonds(s, d), "E>*", _one(s))))
query("w1_counting_joins_n8", _pow(8))(lambda s, d: _hubs(count_shortest(diamonds(s, d, 8), "E>*", _one(s), kernel="joins")))
for _f, _n in (("trail", 10), ("simple", 10), ("shortest", 10)):
    query(f"w1_{_f if _f != 'shortest' else 'enumerated'}_n{_n}", _pow(_n))(lambda s, d, f=_f, n=_n: _hubs(enumerate_paths(diamonds(s, d, n), "E>*", _one(s), f, 2 * n)))

# Flavours on toy graphs
LOOP = [(a, b, "E") for a, b in ((1, 2), (2, 3), (3, 4), (4, 5), (2, 6), (6, 4), (2, 9), (9, 10), (10, 11), (11, 12), (12, 4), (3, 7), (7, 8), (8, 3))]
REVISIT = [(1, 2, "E"), (2, 3, "E"), (3, 4, "E"), (3, 5, "E"), (5, 6, "F"), (6, 2, "E")]
CYCLE = [(1, 2, "A"), (2, 3, "B"), (3, 1, "C")]
MIXED = [(1, 2, "E"), (2, 3, "F"), (4, 3, "G"), (4, 5, "H"), (6, 5, "J")]


def _toy(edges, path, s0, t, undirected=(), max_len=12):
    return lambda s, d: flavours(literal(s, edges, undirected), path, s.createDataFrame([(s0,)], "s long"), t, max_len)


_mu = lambda simple, trail, shortest, reach: f"SELECT flavour, CAST(mu AS BIGINT) AS mu FROM (VALUES ('simple', {simple}), ('trail', {trail}), ('shortest', {shortest}), ('enumerated', {shortest}), ('reach', {reach})) AS t(flavour, mu)"
query("w8_loop", _mu(3, 4, 2, 1))(_toy(LOOP, "E>*", 1, 5))
query("w8_revisit", _mu(0, 0, 1, 1))(_toy(REVISIT, "E>*.F>.E>*", 1, 4))
query("p5_wildcards", _mu(0, 0, 1, 1))(_toy(CYCLE, "A>.(B>|_>)._>.A>", 1, 2))
query("p4_mixed_kind", _mu(1, 1, 1, 1))(_toy(MIXED, "E>.(F>|<G)*.H.<J", 1, 6, ("H",)))

# Counts on the customer graphs
_WALK = f"{_BASIC}, w(s, t, h, mu) AS (SELECT s, s, 0, CAST(1 AS BIGINT) FROM src UNION ALL SELECT w.s, k.dst, w.h + 1, CAST(sum(w.mu) AS BIGINT) FROM w JOIN k ON k.src = w.t WHERE w.h < 3 GROUP BY w.s, k.dst, w.h)"
_friend_graph = lambda s, d: Graph({"Knows": knows(s, d)}, {"Knows": False})
_sources = lambda s, d, n: read(s, d, "customer").filter(F.col("c_custkey") < n).select(F.col("c_custkey").alias("s"))


def _counts_sql(n: int, tail: str) -> str:
    return _WALK.replace("w(s,", f"src AS (SELECT c_custkey AS s FROM customer WHERE c_custkey < {n}), w(s,", 1) + f", best AS (SELECT s, t, min(h) AS dist FROM w WHERE h > 0 GROUP BY s, t) {tail}"


_ALL = "SELECT b.s, b.t, CAST(b.dist AS INTEGER) AS dist, w.mu FROM best b JOIN w ON w.s = b.s AND w.t = b.t AND w.h = b.dist"
query("w11_source", _counts_sql(1, _ALL))(lambda s, d: count_shortest(_friend_graph(s, d), "Knows*1..3", _sources(s, d, 1)))
query("w11_sources", _counts_sql(20, _ALL))(lambda s, d: count_shortest(_friend_graph(s, d), "Knows*1..3", _sources(s, d, 20)))
query("r14_meeting", _pow(30) + " WHERE n = 30")(lambda s, d: _hubs(count_pair(diamonds(s, d), "E>*", 0, 90)))
query("r14_pruned", _counts_sql(20, _ALL + " WHERE b.t = 7"))(lambda s, d: count_to_targets(_friend_graph(s, d), "Knows*1..3", _sources(s, d, 20), s.createDataFrame([(7,)], "t long")))
query("w11_source_joins", _counts_sql(1, _ALL))(lambda s, d: count_shortest(_friend_graph(s, d), "Knows*1..3", _sources(s, d, 1), kernel="joins"))
query("l2_pair", _counts_sql(1, _ALL + " WHERE b.t = 7"))(lambda s, d: count_shortest(_friend_graph(s, d), "Knows*1..3", _sources(s, d, 1)).filter("t = 7"))
query("l5_exists", _counts_sql(5, "SELECT s, t, true AS found FROM best WHERE t < 50"))(lambda s, d: count_shortest(_friend_graph(s, d), "Knows*1..3", _sources(s, d, 5), counted=False).filter("t < 50").select("s", "t", F.lit(True).alias("found")))
query("l7_reach", _counts_sql(1, "SELECT s, t, CAST(dist AS INTEGER) AS dist, CAST(1 AS BIGINT) AS mu FROM best"))(lambda s, d: count_shortest(_friend_graph(s, d), "Knows*1..3", _sources(s, d, 1), counted=False))
query("l6_walks_by_length", _counts_sql(1, "SELECT s, t, CAST(h AS INTEGER) AS dist, mu FROM w WHERE h > 0"))(lambda s, d: walks(_friend_graph(s, d), "Knows*1..3", _sources(s, d, 1), 3))
query("p10_fixed_chain", _counts_sql(1, "SELECT s, t, mu FROM w WHERE h = 3"))(lambda s, d: walks(_friend_graph(s, d), "Knows*3", _sources(s, d, 1), 3).select("s", "t", "mu"))
_types = "t AS (SELECT DISTINCT event_type AS x FROM events), id AS (SELECT x, CAST(row_number() OVER (ORDER BY x) AS BIGINT) AS i FROM t), e AS (SELECT event_type AS b, lag(event_type) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS a FROM events)"


def _steps(s, d):
    from pyspark.sql.window import Window

    names = F.array(*(F.lit(x) for x in ("click", "error", "purchase", "signup", "view")))
    e = read(s, d, "events").select("event_id", "ts", "user_id", F.array_position(names, F.col("event_type")).alias("dst"))
    return Graph({"Step": e.withColumn("src", F.lag("dst").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))).filter("src IS NOT NULL").select(F.col("event_id").alias("eid"), "src", "dst")})


query("w12_step_walks", f"WITH {_types}, c AS (SELECT x.i AS a, y.i AS b, count(*) AS n FROM e JOIN id x ON x.x = e.a JOIN id y ON y.x = e.b GROUP BY 1, 2) SELECT CAST(1 AS BIGINT) AS s, p.b AS t, 1 AS dist, p.n AS mu FROM c p WHERE p.a = 1 UNION ALL SELECT 1, q.b, 2, CAST(sum(p.n * q.n) AS BIGINT) FROM c p JOIN c q ON q.a = p.b WHERE p.a = 1 GROUP BY q.b")(lambda s, d: walks(_steps(s, d), "Step>*1..2", s.createDataFrame([(1,)], "s long"), 2))


def _turns(s, d):
    c = read(s, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("v")).distinct()
    n = c.withColumnRenamed("v", "w")
    return Graph({"Next": c.join(n, F.col("w") == F.col("v") + 1).select(F.col("v").alias("eid"), F.col("v").alias("src"), F.col("w").alias("dst"))}), c.select(F.col("v").alias("s"))


_FOREST = "WITH c AS (SELECT DISTINCT conv_id, turn FROM conversations) SELECT count(*) AS pairs, CAST(count(*) AS BIGINT) AS mu FROM c a JOIN c b ON a.conv_id = b.conv_id AND b.turn > a.turn"
_forest = lambda df: df.filter("s <> t").agg(F.count(F.lit(1)).alias("pairs"), F.sum("mu").alias("mu"))
query("w10_forest_shortest", _FOREST)(lambda s, d: _forest(count_shortest(_turns(s, d)[0], "Next>*", _turns(s, d)[1])))
query("w10_forest_trail", _FOREST)(lambda s, d: _forest(enumerate_paths(_turns(s, d)[0], "Next>*", _turns(s, d)[1], "trail", 40)))

# Social reads, counting and trails
for _h in (2, 3, 4):
    for _k, _f in social.READS.items():
        query(f"{_k}_h{_h}", V.reads(_h)[_k])(lambda s, d, f=_f, h=_h: f(s, d, h))
        if _h == 2 or _h == 3 and _k == "w2d":
            query(f"{_k}_h{_h}_trail", V.reads(_h)[_k])(lambda s, d, f=_f, h=_h: f(s, d, h, "trail"))

# Dedicated accumulators and the wasteful style
_B = "WITH b AS (SELECT CAST(year(l_shipdate) AS INTEGER) AS year, CAST(month(l_shipdate) AS INTEGER) AS month, l_shipdate, l_quantity AS length, l_returnflag AS browser, c_mktsegment AS gender, c_nationkey AS city, c_acctbal AS age, l_orderkey, l_linenumber, l_partkey, l_suppkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey WHERE year(l_shipdate) BETWEEN 1996 AND 1998)"
for _k, (_size, _order) in G.HEAPS.items():
    _by = ", ".join([f"{c} {'DESC' if x else 'ASC'}" for c, x in _order] + list(G.TIES))
    query(f"w3_acc_{_k}", f"{_B} SELECT year, n, l_orderkey, l_linenumber, l_partkey, l_suppkey, length, round(age, 2) AS age FROM (SELECT *, CAST(row_number() OVER (PARTITION BY year ORDER BY {_by}) AS INTEGER) AS n FROM b) WHERE n <= {_size}")(lambda s, d, k=_k: G.heap(G.browsing(s, d), k))
    query(f"w3_gs_{_k}", O[f"w3_acc_{_k}"])(lambda s, d, k=_k: G.listed(G.wasteful_study(G.browsing(s, d)).filter(F.col("gset") == 31).select("year", k), k))
_COUNT = f"{_B} SELECT city, browser, year, month, length, count(*) AS n FROM b GROUP BY ALL"
_AVG = f"{_B} SELECT city, gender, browser, year, month, round(avg(length), 6) AS avg_length FROM b GROUP BY ALL"
query("w3_acc_count", _COUNT)(lambda s, d: G.dedicated_count(G.browsing(s, d)))
query("w3_acc_avglen", _AVG)(lambda s, d: G.dedicated_average(G.browsing(s, d)))
query("w3_gs_count", _COUNT)(lambda s, d: G.wasteful_study(G.browsing(s, d)).filter("gset = 2").select("city", "browser", "year", "month", "length", "n"))
query("w3_gs_avglen", _AVG)(lambda s, d: G.wasteful_study(G.browsing(s, d)).filter("gset = 1").select("city", "gender", "browser", "year", "month", "avg_length"))

# GROUP BY, GROUPING SETS, CUBE, ROLLUP
_L = "WITH b AS (SELECT l_returnflag AS k1, l_linestatus AS k2, CAST(month(l_shipdate) AS INTEGER) AS k3, CAST(l_extendedprice AS DECIMAL(18,2)) AS price, l_discount AS discount, l_quantity AS quantity FROM lineitem)"
_AGG = "round(CAST(sum(price) AS DOUBLE), 2) AS sum_price, min(discount) AS min_discount, round(CAST(sum(CAST(quantity AS DECIMAL(18,2))) AS DOUBLE) / count(quantity), 6) AS avg_quantity"
_sets = lambda how: f"{_L} SELECT k1, k2, k3, CAST(grouping(k1, k2, k3) AS BIGINT) AS gset, {_AGG} FROM b GROUP BY {how}"
_SETS3 = [("k1", "k2"), ("k1", "k3"), ("k2",)]
query("w9_groupby", f"{_L} SELECT k1, k2, k3, {_AGG} FROM b GROUP BY ALL")(lambda s, d: G.lines(s, d).groupBy(*G.KEYS).agg(*G.aggregates()))
query("w9_sets_feeds", _sets("GROUPING SETS ((k1, k2), (k1, k3), (k2))"))(lambda s, d: G.feeds(G.lines(s, d), _SETS3))
query("w9_sets", _sets("GROUPING SETS ((k1, k2), (k1, k3), (k2))"))(lambda s, d: G.wasteful(G.lines(s, d), _SETS3))
query("w9_cube_feeds", _sets("CUBE (k1, k2, k3)"))(lambda s, d: G.feeds(G.lines(s, d), G.cube_sets()))
query("w9_cube", _sets("CUBE (k1, k2, k3)"))(lambda s, d: G.wasteful(G.lines(s, d), G.cube_sets()))
query("w9_rollup_feeds", _sets("ROLLUP (k1, k2, k3)"))(lambda s, d: G.feeds(G.lines(s, d), G.rollup_sets()))
query("w9_rollup", _sets("ROLLUP (k1, k2, k3)"))(lambda s, d: G.wasteful(G.lines(s, d), G.rollup_sets()))
query("w9_split", f"{_L} SELECT k1, k2, {_AGG} FROM b GROUP BY k1, k2")(lambda s, d: G.wasteful(G.lines(s, d), _SETS3).filter("gset = 1").select("k1", "k2", "sum_price", "min_discount", "avg_quantity"))

# A: one query per accumulator, over distinct (customer, part) bindings with multiplicity; T2: compressed and expanded
_acc = lambda acc, value: lambda s, d: accumulate(compress(bought(s, d).select("src", "dst", "quantity"), ["src", "dst", "quantity"]), [Feed("v", acc, value(), ("src",))])["src",]
_b = lambda what: f"WITH {V.BOUGHT} SELECT src, {what} AS v FROM bought GROUP BY src"
_qty, _part = (lambda: F.col("quantity").cast("long")), (lambda: F.col("dst"))
for _name, _a, _value, _sql in (
    ("a1_sum", A.Sum(), _qty, "CAST(sum(CAST(quantity AS BIGINT)) AS BIGINT)"), ("a3_min", A.Min(), _part, "min(dst)"), ("a4_max", A.Max(), _part, "max(dst)"),
    ("a5_avg", A.Avg(), _qty, "avg(CAST(quantity AS BIGINT))"), ("a6_or", A.Or(), lambda: F.col("quantity") > 49, "bool_or(quantity > 49)"), ("a7_and", A.And(), lambda: F.col("quantity") > 1, "bool_and(quantity > 1)"),
    ("a15_user", A.User(how=lambda v, mu: F.bit_xor(F.when(mu % 2 == 1, v))), _part, "bit_xor(dst)"),
):
    query(_name, _b(_sql))(_acc(_a, _value))
query("a8_set", _b("array_to_string(list_sort(list(DISTINCT dst)), ',')"))(lambda s, d: _acc(A.SetOf(), _part)(s, d).select("src", F.array_join("v", ",").alias("v")))
query("a9_bag", f"WITH {V.BOUGHT}, c AS (SELECT src, CAST(quantity AS BIGINT) AS q, count(*) AS n FROM bought GROUP BY ALL) SELECT src, string_agg(q || ':' || n, ',' ORDER BY q) AS v FROM c GROUP BY src")(lambda s, d: _acc(A.BagOf(), _qty)(s, d).select("src", F.array_join(F.transform("v", lambda x: F.concat_ws(":", x["value"], x["n"])), ",").alias("v")))
query("a2_concat", f"WITH {V.BOUGHT} SELECT src, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS v FROM bought GROUP BY src")(lambda s, d: accumulate(bought(s, d).select("src", "dst"), [Feed("v", A.Concat(order_by="dst", sep=","), _part(), ("src",))])["src",])
query("a10_list", f"WITH {V.BOUGHT} SELECT src, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS v FROM bought GROUP BY src")(lambda s, d: accumulate(bought(s, d).select("src", "dst"), [Feed("v", A.ListOf(order_by="dst"), _part(), ("src",))])["src",].select("src", F.array_join("v", ",").alias("v")))
query("a13_heap", f"WITH {V.BOUGHT}, r AS (SELECT src, dst, quantity, row_number() OVER (PARTITION BY src ORDER BY quantity DESC, dst) AS n FROM bought) SELECT src, string_agg(CAST(CAST(quantity AS BIGINT) AS VARCHAR) || ':' || dst, ',' ORDER BY n) AS v FROM r WHERE n <= 3 GROUP BY src")(lambda s, d: _acc(A.Heap(3), lambda: F.struct((-_qty()).alias("q"), "dst"))(s, d).select("src", F.array_join(F.transform("v", lambda x: F.concat_ws(":", -x["q"], x["dst"])), ",").alias("v")))
query("a12_map", f"WITH {V.BOUGHT} SELECT src, dst, max(quantity) AS v FROM bought GROUP BY ALL")(lambda s, d: accumulate(bought(s, d).select("src", "dst", "quantity"), [Feed("v", A.Max(), F.col("quantity"), ("src", "dst"))])["src", "dst"])
query("a17_global", f"WITH {V.BOUGHT} SELECT CAST(sum(CAST(quantity AS BIGINT)) AS BIGINT) AS total, max(dst) AS top FROM bought")(lambda s, d: accumulate(bought(s, d).select("dst", "quantity"), [Feed("total", A.Sum(), _qty()), Feed("top", A.Max(), _part())])[()])
_T2 = f"WITH {V.BOUGHT} SELECT src, dst, count(*) AS n FROM bought GROUP BY ALL"
query("t2_compressed", _T2)(lambda s, d: compress(bought(s, d).select("src", "dst"), ["src", "dst"]).withColumnRenamed(MU, "n"))
query("t4_expanded", _T2)(lambda s, d: expand(compress(bought(s, d).select("src", "dst"), ["src", "dst"])).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n")))
query("b7_post", "SELECT o_custkey AS src, count(*) AS n, ln(1 + count(*)) AS lc, CAST(count(*) * 2 AS BIGINT) AS twice FROM orders GROUP BY 1")(lambda s, d: post_accumulate(accumulate(read(s, d, "orders").select(F.col("o_custkey").alias("src")), [Feed("n", A.Sum(), F.lit(1).cast("long"), ("src",))])["src",], [("lc", F.log1p("n")), ("twice", F.col("n") + F.col("n"))]))
query("b14_while_counter", "SELECT n_nationkey, CAST(n_nationkey + 5 AS INTEGER) AS x FROM nation")(lambda s, d: while_(read(s, d, "nation").select("n_nationkey", F.col("n_nationkey").alias("x")), lambda df, n: True, 5, lambda df: df.withColumn("x", F.col("x") + 1))[0])

query("b8_desugared", "SELECT o_custkey AS src, count(*) AS n, ln(1 + count(*)) AS lc FROM orders GROUP BY 1")(lambda s, d: accumulate(accumulate(read(s, d, "orders").select(F.col("o_custkey").alias("src")), [Feed("n", A.Sum(), F.lit(1).cast("long"), ("src",))])["src",], [Feed("n", A.Max(), F.col("n"), ("src",)), Feed("lc", A.Max(), F.log1p("n"), ("src",))])["src",])


def _branch(s, d):
    """A global accumulator decides on the driver which block runs."""
    total = accumulate(read(s, d, "orders"), [Feed("n", A.Sum(), F.lit(1).cast("long"))])[()].first()[0]
    return read(s, d, "region").select("r_name") if total > 1000 else read(s, d, "nation").select(F.col("n_name").alias("r_name"))


query("b15_if", "SELECT r_name FROM region WHERE (SELECT count(*) FROM orders) > 1000 UNION ALL SELECT n_name FROM nation WHERE (SELECT count(*) FROM orders) <= 1000")(_branch)
query("g10_multipass", _sets("GROUPING SETS ((k1, k2), (k1, k3), (k2))"))(lambda s, d: G.feeds(G.lines(s, d), _SETS3[:1]).unionByName(G.feeds(G.lines(s, d), _SETS3[1:2])).unionByName(G.feeds(G.lines(s, d), _SETS3[2:])))
query("g12_client_loop", _pagerank_sql("SELECT DISTINCT src AS vid FROM follows", 3))(lambda s, d: Z.client_loop(follows(s, d), 3))
query("l8_any_path", f"WITH {V.FOLLOWS}, {V.KNOWS}, one AS (SELECT dst AS t FROM k WHERE src = 0), two AS (SELECT b.dst AS t, min(a.dst) AS mid FROM k a JOIN k b ON b.src = a.dst WHERE a.src = 0 AND b.dst NOT IN (SELECT t FROM one) GROUP BY b.dst) SELECT CAST(0 AS BIGINT) AS s, t, 1 AS dist, '0,' || t AS path FROM one UNION ALL SELECT 0, t, 2, '0,' || mid || ',' || t FROM two")(lambda s, d: any_shortest(_friend_graph(s, d), "Knows*1..2", _sources(s, d, 1), 2).withColumn("path", F.array_join("path", ",")))
_FB = "f0 AS (SELECT CAST(0 AS BIGINT) AS v, 0 AS d1, CAST(1 AS BIGINT) AS m1 UNION ALL SELECT dst, 1, count(*) FROM follows WHERE src = 0 AND dst <> 0 GROUP BY dst), n AS (SELECT src AS v, dst AS t, 1 AS d2, count(*) AS m2 FROM follows GROUP BY 1, 2 UNION ALL SELECT DISTINCT dst, dst, 0, CAST(1 AS BIGINT) FROM follows), b AS (SELECT e.eid, n.t, d1 + 1 + d2 AS dist, m1 * m2 AS mu FROM f0 JOIN follows e ON e.src = f0.v JOIN n ON n.v = e.dst)"
query("p11_bind_edge", f"WITH {V.FOLLOWS}, {_FB} SELECT CAST(0 AS BIGINT) AS s, eid, t, dist, CAST(mu AS BIGINT) AS mu FROM b QUALIFY dist = min(dist) OVER (PARTITION BY t)")(lambda s, d: bind_edge(Graph({"Follows": follows(s, d)}), "Follows>*0..1", follows(s, d), "Follows>*0..1", _sources(s, d, 1)))


def _generated(s, d):
    from graphagg.sources import Diamonds

    s.dataSource.register(Diamonds)
    return s.read.format("diamonds").option("n", 30).load()


query("s5_diamond_source", "SELECT 4 * i + 2 * side - 2 + half AS eid, 3 * i + CASE WHEN half = 0 THEN 0 ELSE side END AS src, 3 * i + CASE WHEN half = 0 THEN side ELSE 3 END AS dst FROM range(30) AS a(i), range(1, 3) AS b(side), range(2) AS c(half)")(_generated)


def _script(s, d):
    """A script doubles a bound until two orders of three, at most, cost more; each test reads the table."""
    orders = f"parquet.`{d}/orders.parquet`"
    return s.sql(f"BEGIN DECLARE n INT DEFAULT 0; DECLARE bound DOUBLE DEFAULT 1000; WHILE (SELECT count(*) FROM {orders} WHERE o_totalprice > bound) * 3 > (SELECT 2 * count(*) FROM {orders}) DO SET n = n + 1; SET bound = bound * 2; END WHILE; SELECT n AS n, bound AS bound, count(*) AS above FROM {orders} WHERE o_totalprice > bound; END")


def _recursive(s, d):
    """Orders up to each year; a step of the recursion adds the next year's."""
    return s.sql(f"WITH RECURSIVE y AS (SELECT year(o_orderdate) AS y, count(*) AS c FROM parquet.`{d}/orders.parquet` GROUP BY 1), r(n, c) AS (SELECT y, c FROM y WHERE y = (SELECT min(y) FROM y) UNION ALL SELECT r.n + 1, r.c + y.c FROM r JOIN y ON y.y = r.n + 1) SELECT n, c FROM r")


query("c1_script_while", "SELECT CAST(min(n) AS INTEGER) AS n, CAST(1000 * pow(2, min(n)) AS DOUBLE) AS bound, arg_min(above, n) AS above FROM (SELECT n, count(*) FILTER (o_totalprice > 1000 * pow(2, n)) AS above FROM range(0, 40) AS r(n), orders GROUP BY n HAVING 3 * count(*) FILTER (o_totalprice > 1000 * pow(2, n)) <= 2 * count(*))")(_script)
query("c2_recursive_cte", "SELECT CAST(n AS INTEGER) AS n, CAST(sum(c) OVER (ORDER BY n) AS BIGINT) AS c FROM (SELECT year(o_orderdate) AS n, count(*) AS c FROM orders GROUP BY 1)")(_recursive)
query("z9_sample_path", f"WITH {V.FOLLOWS}, {V.KNOWS} SELECT '0,' || min(dst) AS path FROM k WHERE src = 0")(lambda s, d: any_shortest(_friend_graph(s, d), "Knows", _sources(s, d, 1), 1).orderBy("t").limit(1).select(F.array_join("path", ",").alias("path")))

# Named queries as text
LIBRARY = Library()
LIBRARY.define("""
query top_parts(category = 'PROMO', k = 5) {
  from bought join part on dst = p_partkey;
  where p_type = $category;
  let price = cast(quantity AS decimal(18,2)) * cast(p_retailprice AS decimal(18,2)) * (1 - cast(discount AS decimal(18,2)));
  acc rev = sum(cast(price AS decimal(28,6))) per dst;
  acc matches = sum(1L);
  acc revenue = sum(cast(price AS decimal(28,6)));
  print matches, round(cast(revenue AS double), 4) AS revenue to total;
  return dst AS p_partkey, round(cast(rev AS double), 4) AS rev per dst order rev desc, dst limit 5;
}
""")
LIBRARY.define("""
query followed(hops = 1) {
  match Follows>*1..2 from seeds.s;
  where dist <= $hops and t <> s;
  acc paths = sum(1L) per t;
  post t : twice = paths * 2;
  return t, paths, twice per t;
}
""")
_text = lambda s, d, name, out="return", **args: LIBRARY.run(name, {"bought": bought(s, d), "part": read(s, d, "part"), "seeds": _sources(s, d, 1)}, Graph({"Follows": follows(s, d)}), **args)[out]
query("b16_named_total", f"WITH {V.PROMO} SELECT CAST(count(*) AS BIGINT) AS matches, round(CAST(sum(price) AS DOUBLE), 4) AS revenue FROM m")(lambda s, d: _text(s, d, "top_parts", "total"))
query("b17_text_top", f"WITH {V.PROMO} SELECT dst AS p_partkey, round(CAST(sum(price) AS DOUBLE), 4) AS rev FROM m GROUP BY 1 ORDER BY sum(price) DESC, dst LIMIT 5")(lambda s, d: _text(s, d, "top_parts"))
query("b17_text_match", f"WITH {V.FOLLOWS} SELECT dst AS t, count(*) AS paths, CAST(count(*) * 2 AS BIGINT) AS twice FROM follows WHERE src = 0 AND dst <> 0 GROUP BY dst")(lambda s, d: _text(s, d, "followed", hops=1))


def _crossed(s, d):
    """Rows that cross the client's border in a pass of the client loop."""
    log: list = []
    Z.client_loop(follows(s, d), 2, log=log)
    return s.createDataFrame([(i, *x) for i, x in enumerate(log)], "pass int, sent long, received long")


query("m10_rows_crossing", f"WITH {V.FOLLOWS}, n AS (SELECT count(DISTINCT src) AS n FROM follows) SELECT CAST(i AS INTEGER) AS pass, n AS sent, n AS received FROM n, range(2) AS r(i)")(_crossed)


def _evaluated(s, d):
    """M7: aggregates that W3's sets evaluate over their groups, with accumulators of their own and in the wasteful style."""
    wanted = {("year",): len(G.HEAPS), ("city", "browser", "year", "month", "length"): 1, ("city", "gender", "browser", "year", "month"): 1}
    groups = G.browsing(s, d).agg(*(F.count_distinct(F.struct(*key)) for key in wanted)).first()
    return s.createDataFrame([aggregate_evaluations(wanted, dict(zip(wanted, groups, strict=True)))], "wanted long, computed long")


_GROUPS = [f"(SELECT count(*) FROM (SELECT DISTINCT {k} FROM b)) AS g{i}" for i, k in enumerate(("year", "city, browser, year, month, length", "city, gender, browser, year, month"))]
query("m7_aggregate_evaluations", f"{_B} SELECT CAST(6 * g0 + g1 + g2 AS BIGINT) AS wanted, CAST(8 * (g0 + g1 + g2) AS BIGINT) AS computed FROM (SELECT {', '.join(_GROUPS)})")(_evaluated)

from graphagg.studies import STUDIES  # noqa: E402 (it takes the toy graphs above)

for _name, (_f, _sql) in {**OPERATORS, **STREAMS, **STUDIES}.items():
    query(_name, _sql)(_f)


def queries() -> dict:
    return dict(Q)


def oracle_sql() -> dict[str, str]:
    return dict(O)
