"""DuckDB fragments for the oracles: the graph views and the reads over them."""

FOLLOWS = "follows AS (SELECT * FROM (SELECT o_orderkey AS eid, lag(o_custkey) OVER (PARTITION BY o_orderdate ORDER BY o_orderkey) AS src, o_custkey AS dst, o_orderdate AS since FROM orders) WHERE src <> dst)"
KNOWS = "k AS (SELECT DISTINCT src, dst FROM (SELECT src, dst FROM follows UNION ALL SELECT dst, src FROM follows))"
BOUGHT = "bought AS (SELECT o_custkey AS src, l_partkey AS dst, l_suppkey AS suppkey, l_quantity AS quantity, l_discount AS discount, l_shipdate AS ship_date FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"
PROMO = BOUGHT + ", m AS (SELECT src, dst, p_name, CAST(CAST(quantity AS DECIMAL(18,2)) * CAST(p_retailprice AS DECIMAL(18,2)) * (1 - CAST(discount AS DECIMAL(18,2))) AS DECIMAL(28,6)) AS price FROM bought JOIN part ON dst = p_partkey WHERE p_type = 'PROMO')"
LIKES = BOUGHT + ", likes AS (SELECT DISTINCT src, dst FROM bought JOIN part ON dst = p_partkey WHERE p_type = 'PROMO')"


def friends(h: int) -> str:
    return f"WITH RECURSIVE {FOLLOWS}, {KNOWS}, r(v, h) AS (SELECT CAST(0 AS BIGINT), 0 UNION SELECT k.dst, r.h + 1 FROM r JOIN k ON k.src = r.v WHERE r.h < {h}), f AS (SELECT DISTINCT v AS f FROM r WHERE v <> 0), fo AS (SELECT o.* FROM orders o WHERE o_custkey IN (SELECT f FROM f))"


def reads(h: int) -> dict[str, str]:
    f = friends(h)
    return {
        "w2a": f + ", m AS (SELECT DISTINCT o_custkey, o_orderkey, s_nationkey FROM fo JOIN lineitem ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey WHERE o_orderdate >= TIMESTAMP '1998-01-01' AND o_orderdate < TIMESTAMP '1998-04-01') SELECT o_custkey AS c_custkey, count(*) FILTER (s_nationkey = 15) AS x_cnt, count(*) FILTER (s_nationkey = 20) AS y_cnt, count(*) FILTER (s_nationkey IN (15, 20)) AS total FROM m GROUP BY 1 HAVING x_cnt > 0 AND y_cnt > 0 ORDER BY total DESC, c_custkey LIMIT 20",
        "w2b": f + ", j AS (SELECT o_custkey, l_suppkey, min(l_shipdate) AS joined, count(DISTINCT l_orderkey) AS n FROM fo JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1, 2 HAVING joined > TIMESTAMP '2000-01-01') SELECT s_suppkey, s_name, CAST(sum(n) AS BIGINT) AS n FROM j JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2 ORDER BY n DESC, s_suppkey LIMIT 20",
        "w2c": f + ", b AS (SELECT DISTINCT l_orderkey, p_brand FROM fo JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey) SELECT p_brand, count(*) AS n FROM b WHERE p_brand <> 'Brand#5' AND l_orderkey IN (SELECT l_orderkey FROM b WHERE p_brand = 'Brand#5') GROUP BY 1 ORDER BY n DESC, p_brand LIMIT 10",
        "w2d": f + " SELECT o_orderkey, o_custkey, o_orderdate FROM fo WHERE o_orderdate < TIMESTAMP '1998-01-01' ORDER BY o_orderdate DESC, o_orderkey LIMIT 20",
        "w2e": f + " SELECT o_custkey AS c_custkey, s_suppkey, CAST(year(min(l_shipdate)) AS INTEGER) AS year FROM fo JOIN lineitem ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey WHERE s_nationkey = 15 GROUP BY 1, 2 HAVING year(min(l_shipdate)) < 1998 ORDER BY year, c_custkey, s_suppkey LIMIT 10",
    }
