"""The relational operators around the methods, one query each: name -> (query, oracle)."""

from __future__ import annotations

import tempfile

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphagg.graph import follows, read
from graphagg.lineage import materialise, shared_dir


def t(name, *cols):
    return lambda s, d: read(s, d, name).select(*cols) if cols else read(s, d, name)


def _orders_lines(hint=None, how="inner"):
    def run(s, d):
        o = read(s, d, "orders").select("o_orderkey", "o_custkey")
        li = read(s, d, "lineitem").select("l_orderkey", "l_quantity")
        li = li.hint(hint) if hint else li
        return o.join(li, F.col("o_orderkey") == F.col("l_orderkey"), how).groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("qty"))

    return run


def _round_trip(fmt):
    def run(s, d):
        path = f"{shared_dir(s)}/{s.sparkContext.applicationId}/{fmt}-{tempfile.gettempprefix()}-{id(object())}"
        n = read(s, d, "nation")
        n.write.mode("overwrite").format(fmt).options(**({"header": "true"} if fmt == "csv" else {})).save(path)
        return s.read.format(fmt).options(**({"header": "true"} if fmt == "csv" else {})).schema(n.schema).load(path)

    return run


def _as_of(s, d):
    """Each event's last order before it, by one sort of both streams together."""
    e = read(s, d, "events").select(F.col("user_id").alias("u"), "ts", "event_id", F.lit(None).cast("long").alias("o"))
    o = read(s, d, "orders").select(F.col("o_custkey").alias("u"), F.col("o_orderdate").alias("ts"), F.lit(None).cast("long").alias("event_id"), F.col("o_orderkey").alias("o"))
    w = Window.partitionBy("u").orderBy("ts", F.col("event_id").isNotNull(), "o").rowsBetween(Window.unboundedPreceding, 0)
    return e.union(o).withColumn("last_order", F.last("o", ignorenulls=True).over(w)).filter("event_id IS NOT NULL").select("event_id", "last_order")


def _range_join(s, d):
    """Pairs of a user's events less than an hour apart, by hour bins: each event is looked up in its bin and the next."""
    e = read(s, d, "events").select("event_id", "user_id", F.unix_seconds(F.col("ts").cast("timestamp")).alias("x"))
    a = e.select(F.col("event_id").alias("a"), F.col("user_id").alias("u"), F.col("x").alias("xa"), F.explode(F.array(F.floor(F.col("x") / 3600), F.floor(F.col("x") / 3600) + 1)).alias("bin"))
    b = e.select(F.col("event_id").alias("b"), F.col("user_id").alias("u"), F.col("x").alias("xb"), F.floor(F.col("x") / 3600).alias("bin"))
    return a.join(b, ["u", "bin"]).filter("b <> a AND xb >= xa AND xb < xa + 3600").select("a", "b")


def _latest_per(s, d):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return read(s, d, "orders").select("o_custkey", "o_orderkey", "o_totalprice").withColumn("n", F.row_number().over(w)).filter("n <= 2")


def _windows(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    o = read(s, d, "orders").select("o_custkey", "o_orderdate", "o_orderkey", "o_totalprice")
    total = F.sum(F.col("o_totalprice").cast("decimal(18,2)")).over(w.rowsBetween(Window.unboundedPreceding, 0))
    return o.select("o_orderkey", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("drk"), F.ntile(4).over(w).alias("nt"), F.lag("o_orderkey").over(w).alias("prev"), F.lead("o_orderkey").over(w).alias("next"), F.first("o_orderkey").over(w).alias("first"), F.round(total.cast("double"), 2).alias("running"))


def _frames(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return read(s, d, "events").select("event_id", F.max("value").over(w).alias("top3"), F.count(F.lit(1)).over(w).alias("n"))


def _pivot(s, d):
    return read(s, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).select("o_orderpriority", *(F.coalesce(F.col(c), F.lit(0)).cast("long").alias(c.lower()) for c in "FOP"))


def _udf(s, d):
    @F.pandas_udf("double")
    def taxed(x, y):
        return x * (1 + y)

    return read(s, d, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n")).join(read(s, d, "lineitem").select("l_returnflag", F.round(taxed("l_quantity", "l_tax"), 6).alias("x")).groupBy("l_returnflag").agg(F.max("x").alias("top")), "l_returnflag")


def _udtf(s, d):
    @F.udtf(returnType="src: int, dst: int")
    class Chain:
        def eval(self, n: int):
            for i in range(n):
                yield i, i + 1

    return Chain(F.lit(5))


def _grouped_map(s, d):
    import pyarrow as pa
    import pyarrow.compute as pc

    def median(table: pa.Table) -> pa.Table:
        return pa.table({"o_orderstatus": table.column("o_orderstatus").slice(0, 1), "top": pa.array([pc.max(table.column("o_totalprice")).as_py()], pa.float64())})

    return read(s, d, "orders").select("o_orderstatus", "o_totalprice").groupBy("o_orderstatus").applyInArrow(median, "o_orderstatus string, top double")


def _bucketed(s, d):
    return materialise(follows(s, d).select("src", "dst").repartition("src").sortWithinPartitions("src")).groupBy("src").agg(F.count(F.lit(1)).alias("deg"))


def _lateral(s, d):
    """Each customer's dearest order by a correlated subquery."""
    c, o = read(s, d, "customer").select("c_custkey"), read(s, d, "orders").select("o_custkey", "o_orderkey", "o_totalprice")
    inner = o.filter(F.col("o_custkey") == F.col("c_custkey").outer()).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(1)
    return c.lateralJoin(inner.select("o_orderkey", "o_totalprice"))


def _unpivot(s, d):
    return read(s, d, "lineitem").groupBy("l_returnflag").agg(*(F.max(f"l_{c}").alias(c) for c in ("quantity", "discount", "tax"))).unpivot("l_returnflag", ["quantity", "discount", "tax"], "measure", "top")


def _maps(s, d):
    """a map per brand from part type to number of parts, and what its functions give."""
    n = read(s, d, "part").groupBy("p_brand", "p_type").agg(F.count(F.lit(1)).alias("n")).groupBy("p_brand")
    m = n.agg(F.map_from_entries(F.collect_list(F.struct("p_type", "n"))).alias("m"))
    common = F.map_filter("m", lambda _, v: v > 1)
    return m.select("p_brand", F.size("m").alias("types"), F.coalesce(F.try_element_at("m", F.lit("PROMO")), F.lit(0)).alias("promo"), F.array_join(F.array_sort(F.map_keys(common)), ",").alias("common"))


def positions(df, *order, to: str = "position"):
    """O1: each row's place in a global sort, from 1: sorted ranges, numbered on their own, after the sum of the ranges before."""
    ranges = materialise(df.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()))
    before = Window.orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    # a row per range only
    starts = ranges.groupBy("_range").agg(F.count(F.lit(1)).alias("_n")).select("_range", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    own = F.row_number().over(Window.partitionBy("_range").orderBy(*order))
    return ranges.withColumn("_own", own).join(F.broadcast(starts), "_range").withColumn(to, F.col("_start") + F.col("_own")).drop("_range", "_own", "_start")


def _global_sort(s, d):
    o = read(s, d, "orders").select("o_orderkey", F.nullif("o_orderstatus", F.lit("F")).alias("status"), "o_totalprice")
    return positions(o, F.desc_nulls_last("status"), F.asc("o_totalprice"), F.asc("o_orderkey"))


_FOLLOW = "WITH follows AS (SELECT * FROM (SELECT lag(o_custkey) OVER (PARTITION BY o_orderdate ORDER BY o_orderkey) AS src, o_custkey AS dst FROM orders) WHERE src <> dst)"
_JOIN = "SELECT o_custkey, count(*) AS n, sum(l_quantity) AS qty FROM orders {} JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_custkey"

OPERATORS = {
    "s1_scan": (lambda s, d: read(s, d, "lineitem").filter("l_quantity > 45 AND l_returnflag = 'R'").select("l_orderkey", "l_quantity"), "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_returnflag = 'R'"),
    **{f"s2_{f}": (_round_trip(f), "SELECT * FROM nation") for f in ("csv", "json", "orc", "parquet")},
    "s4_partitioned_edges": (_bucketed, f"{_FOLLOW} SELECT src, count(*) AS deg FROM follows GROUP BY src"),
    "pf1_projection": (lambda s, d: read(s, d, "lineitem").select("l_orderkey", "l_partkey", F.round(F.col("l_extendedprice") * (1 - F.col("l_discount")), 4).alias("net")), "SELECT l_orderkey, l_partkey, round(l_extendedprice * (1 - l_discount), 4) AS net FROM lineitem"),
    "pf2_filters": (lambda s, d: read(s, d, "part").filter("p_size BETWEEN 5 AND 20 AND p_type IN ('PROMO', 'SMALL') AND p_name NOT LIKE '%zz%' AND p_brand IS NOT NULL AND p_brand RLIKE '^Brand#[0-9]+$'").select("p_partkey"), "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_type IN ('PROMO', 'SMALL') AND p_name NOT LIKE '%zz%' AND p_brand IS NOT NULL AND regexp_matches(p_brand, '^Brand#[0-9]+$')"),
    "pf3_degree": (lambda s, d: follows(s, d).groupBy("src").agg(F.count(F.lit(1)).alias("deg")).filter("deg > 2"), f"{_FOLLOW} SELECT src, count(*) AS deg FROM follows GROUP BY src HAVING count(*) > 2"),
    "j1_shuffled_hash": (_orders_lines("shuffle_hash"), _JOIN.format("")),
    "j2_sort_merge": (_orders_lines("merge"), _JOIN.format("")),
    "j3_broadcast": (lambda s, d: read(s, d, "supplier").join(F.broadcast(read(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n")), "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name"),
    "j4_left": (_orders_lines(None, "left"), _JOIN.format("LEFT")),
    "j4_full": (lambda s, d: read(s, d, "customer").join(read(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "full").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n")), "SELECT c_custkey, count(o_orderkey) AS n FROM customer FULL JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey"),
    "j5_semi": (lambda s, d: read(s, d, "customer").join(read(s, d, "orders").filter("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)"),
    "j5_anti": (lambda s, d: read(s, d, "customer").join(read(s, d, "orders").filter("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey"), "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_totalprice > 300000)"),
    "j6_theta": (lambda s, d: read(s, d, "nation").alias("a").join(read(s, d, "region").alias("b"), F.expr("a.n_regionkey < b.r_regionkey")).groupBy("r_name").agg(F.count(F.lit(1)).alias("n")), "SELECT r_name, count(*) AS n FROM nation JOIN region ON n_regionkey < r_regionkey GROUP BY r_name"),
    "j7_range": (_range_join, "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND floor(epoch(b.ts)) >= floor(epoch(a.ts)) AND floor(epoch(b.ts)) < floor(epoch(a.ts)) + 3600"),
    "j8_as_of": (_as_of, "SELECT event_id, (SELECT max_by(o_orderkey, (o_orderdate, o_orderkey)) FROM orders WHERE o_custkey = user_id AND o_orderdate <= ts) AS last_order FROM events"),
    "j9_null_safe": (lambda s, d: read(s, d, "nation").select(F.nullif("n_regionkey", F.lit(0)).alias("k")).alias("a").join(read(s, d, "region").select(F.nullif("r_regionkey", F.lit(0)).alias("k")).alias("b"), F.expr("a.k <=> b.k")).groupBy("a.k").agg(F.count(F.lit(1)).alias("n")), "SELECT a.k, count(*) AS n FROM (SELECT nullif(n_regionkey, 0) AS k FROM nation) a JOIN (SELECT nullif(r_regionkey, 0) AS k FROM region) b ON a.k IS NOT DISTINCT FROM b.k GROUP BY a.k"),
    "j10_top_per_key": (_latest_per, "SELECT * FROM (SELECT o_custkey, o_orderkey, o_totalprice, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS INTEGER) AS n FROM orders) WHERE n <= 2"),
    "j4_right": (_orders_lines(None, "right"), _JOIN.format("RIGHT")),
    "j6_cross": (lambda s, d: read(s, d, "region").select("r_name").crossJoin(read(s, d, "nation").select("n_name")), "SELECT r_name, n_name FROM region CROSS JOIN nation"),
    "j10_lateral": (_lateral, "SELECT c_custkey, o_orderkey, o_totalprice FROM customer, LATERAL (SELECT o_orderkey, o_totalprice FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 1) x"),
    "k7_unpivot": (_unpivot, "SELECT l_returnflag, measure, top FROM (SELECT l_returnflag, max(l_quantity) AS quantity, max(l_discount) AS discount, max(l_tax) AS tax FROM lineitem GROUP BY 1) UNPIVOT (top FOR measure IN (quantity, discount, tax))"),
    "n1_distribution": (lambda s, d: read(s, d, "customer").select("c_custkey", *(F.round(f().over(Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")), 9).alias(n) for n, f in (("pr", F.percent_rank), ("cd", F.cume_dist)))), "SELECT c_custkey, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)"),
    "f5_maps": (_maps, "SELECT p_brand, CAST(count(*) AS INTEGER) AS types, coalesce(max(n) FILTER (p_type = 'PROMO'), 0) AS promo, coalesce(string_agg(p_type, ',' ORDER BY p_type) FILTER (n > 1), '') AS common FROM (SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY 1, 2) GROUP BY 1"),
    "f8_hashing": (lambda s, d: read(s, d, "part").select("p_partkey", F.md5("p_name").alias("m"), F.sha2("p_name", 256).alias("h")), "SELECT p_partkey, md5(p_name) AS m, sha256(p_name) AS h FROM part"),
    "k2_statistics": (lambda s, d: read(s, d, "lineitem").groupBy("l_returnflag").agg(*(F.round(f("l_quantity"), 6).alias(n) for n, f in (("avg", F.avg), ("sd", F.stddev), ("var", F.variance), ("med", F.median))), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr")), "SELECT l_returnflag, round(avg(l_quantity), 6) AS avg, round(stddev(l_quantity), 6) AS sd, round(variance(l_quantity), 6) AS var, round(median(l_quantity), 6) AS med, round(corr(l_quantity, l_extendedprice), 6) AS corr FROM lineitem GROUP BY 1"),
    "k3_distinct": (lambda s, d: read(s, d, "orders").groupBy("o_orderstatus").agg(F.count_distinct("o_custkey").alias("c"), F.count_distinct("o_orderpriority").alias("p")), "SELECT o_orderstatus, count(DISTINCT o_custkey) AS c, count(DISTINCT o_orderpriority) AS p FROM orders GROUP BY 1"),
    "k5_conditional": (lambda s, d: read(s, d, "orders").groupBy("o_orderpriority").agg(F.count_if(F.col("o_totalprice") > 100000).alias("big"), F.sum(F.when(F.col("o_orderstatus") == "O", 1).otherwise(0)).alias("open")), "SELECT o_orderpriority, count(*) FILTER (o_totalprice > 100000) AS big, CAST(sum(CASE WHEN o_orderstatus = 'O' THEN 1 ELSE 0 END) AS BIGINT) AS open FROM orders GROUP BY 1"),
    "k6_having": (lambda s, d: read(s, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).filter("n > 12"), "SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) > 12"),
    "k7_pivot": (_pivot, "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o, count(*) FILTER (o_orderstatus = 'P') AS p FROM orders GROUP BY 1"),
    "k8_approximate": (lambda s, d: read(s, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"), F.percentile_approx("value", 0.5).alias("median")), None),
    "k9_collect": (lambda s, d: read(s, d, "part").groupBy("p_type").agg(F.array_join(F.array_sort(F.collect_set("p_brand")), ",").alias("brands"), F.max_by("p_partkey", F.struct("p_retailprice", "p_partkey")).alias("dearest"), F.bit_xor("p_partkey").alias("x")), "SELECT p_type, string_agg(DISTINCT p_brand, ',' ORDER BY p_brand) AS brands, max_by(p_partkey, (p_retailprice, p_partkey)) AS dearest, bit_xor(p_partkey) AS x FROM part GROUP BY 1"),
    "n1_windows": (_windows, "SELECT o_orderkey, CAST(rank() OVER w AS INTEGER) AS rk, CAST(dense_rank() OVER w AS INTEGER) AS drk, CAST(ntile(4) OVER w AS INTEGER) AS nt, lag(o_orderkey) OVER w AS prev, lead(o_orderkey) OVER w AS next, first(o_orderkey) OVER w AS first, round(CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) OVER (w ROWS UNBOUNDED PRECEDING) AS DOUBLE), 2) AS running FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"),
    "n3_frames": (_frames, "SELECT event_id, max(value) OVER w AS top3, count(*) OVER w AS n FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)"),
    "o1_global_sort": (_global_sort, "SELECT o_orderkey, status, o_totalprice, row_number() OVER (ORDER BY status DESC NULLS LAST, o_totalprice, o_orderkey) AS position FROM (SELECT o_orderkey, nullif(o_orderstatus, 'F') AS status, o_totalprice FROM orders)"),
    "o2_top_k": (lambda s, d: read(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(10), "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5"),
    "u1_union": (lambda s, d: read(s, d, "customer").select(F.col("c_nationkey").alias("k")).union(read(s, d, "supplier").select("s_nationkey")).groupBy("k").agg(F.count(F.lit(1)).alias("n")), "SELECT k, count(*) AS n FROM (SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier) GROUP BY k"),
    "u1_intersect": (lambda s, d: read(s, d, "customer").select(F.col("c_nationkey").alias("k")).intersect(read(s, d, "supplier").select("s_nationkey")), "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier"),
    "u1_except_all": (lambda s, d: read(s, d, "customer").select(F.col("c_nationkey").alias("k")).exceptAll(read(s, d, "supplier").select("s_nationkey")), "SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier"),
    "f1_strings": (lambda s, d: read(s, d, "part").select("p_partkey", F.upper("p_name").alias("u"), F.substring("p_brand", 7, 2).alias("b"), F.regexp_replace("p_type", "[AEIOU]", "").alias("r"), F.levenshtein("p_type", F.lit("PROMO")).alias("lev")), "SELECT p_partkey, upper(p_name) AS u, substr(p_brand, 7, 2) AS b, regexp_replace(p_type, '[AEIOU]', '', 'g') AS r, CAST(levenshtein(p_type, 'PROMO') AS INTEGER) AS lev FROM part"),
    "f2_dates": (lambda s, d: read(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).alias("days")), "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days FROM orders"),
    "f3_math": (lambda s, d: read(s, d, "part").select("p_partkey", F.round(F.log1p("p_size"), 6).alias("l"), F.round(F.sqrt("p_retailprice"), 6).alias("q"), F.greatest("p_size", F.lit(10)).alias("g")), "SELECT p_partkey, round(ln(1 + p_size), 6) AS l, round(sqrt(p_retailprice), 6) AS q, greatest(p_size, 10) AS g FROM part"),
    "f4_arrays": (lambda s, d: read(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double")), F.lit(0.0), lambda a, x: a + x), 4).alias("total")), "SELECT vec_id, CAST(len(embedding) AS INTEGER) AS n, round(list_sum(CAST(embedding AS DOUBLE[])), 4) AS total FROM embeddings"),
    "f6_json": (lambda s, d: read(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("int").alias("k")), "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events"),
    "f7_nulls": (lambda s, d: read(s, d, "nation").select("n_nationkey", F.coalesce(F.nullif("n_regionkey", F.lit(2)), F.lit(-1)).alias("r")), "SELECT n_nationkey, coalesce(nullif(n_regionkey, 2), -1) AS r FROM nation"),
    "y1_pandas_udf": (_udf, "SELECT l_returnflag, count(*) AS n, max(round(l_quantity * (1 + l_tax), 6)) AS top FROM lineitem GROUP BY 1"),
    "y3_udtf": (_udtf, "SELECT CAST(i AS INTEGER) AS src, CAST(i + 1 AS INTEGER) AS dst FROM range(5) AS r(i)"),
    "y4_grouped_map": (_grouped_map, "SELECT o_orderstatus, max(o_totalprice) AS top FROM orders GROUP BY 1"),
}
