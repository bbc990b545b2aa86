"""Studies without SQL against plain searches on the smallest tables."""

import collections
import datetime
import heapq

from graphagg import registry
from graphagg.graph import follows, knows, steps

SF = "/root/testdata/sf0.001"


def test_weighted_distances(spark):
    out, edges = collections.defaultdict(list), follows(spark, SF).collect()
    for r in edges:
        out[r.src].append((r.dst, (r.since.date() - datetime.date(1995, 1, 1)).days % 90 + 1))
    dist, queue = {}, [(0, 0)]
    while queue:
        d, v = heapq.heappop(queue)
        if v not in dist:
            dist[v] = float(d)
            for w, x in out[v]:
                heapq.heappush(queue, (d + x, w))
    assert {r.vid: r.dist for r in registry.queries()["z5_weighted"](spark, SF).collect()} == dist


def test_all_pairs(spark):
    near = collections.defaultdict(list)
    for r in knows(spark, SF).collect():
        near[r.src].append(r.dst)
        near[r.dst].append(r.src)
    customers = [r.c_custkey for r in spark.read.parquet(f"{SF}/customer.parquet").collect()]
    want, reach = {}, set()
    for s in customers:
        walks, seen = collections.Counter({s: 1}), {}
        for h in (1, 2, 3):
            walks = sum((collections.Counter({w: n for w in near[v]}) for v, n in walks.items()), collections.Counter())
            for t, n in walks.items():
                seen.setdefault(t, (h, n))
        want |= {(s, t): x for t, x in seen.items()}
        reach |= {(s, t) for t, (h, _) in seen.items() if h <= 2}
    got = {(r.s, r.t): (r.dist, r.mu) for r in registry.queries()["w11_all_pairs"](spark, SF).collect()}
    assert got == want
    assert {(r.s, r.t) for r in registry.queries()["l5_all_pairs"](spark, SF).collect()} == reach


def test_step_walks_beyond_64_bits(spark):
    sf = "/root/testdata/sf0.01"
    moves = collections.Counter((r.src, r.dst) for r in steps(spark, sf).edges["Step"].select("src", "dst").collect())
    want, walks = {}, collections.Counter({(s, s): 1 for s in range(1, 6)})
    for h in range(1, 7):
        longer = collections.Counter()
        for (s, v), n in walks.items():
            for t in range(1, 6):
                longer[s, t] += n * moves[v, t]
        walks = longer
        want |= {(s, t, h): n for (s, t), n in walks.items() if h > 1 and n}
    assert max(want.values()) >= 2**63
    assert {(r.s, r.t, r.dist): int(r.mu) for r in registry.queries()["w12_step_walks_6"](spark, sf).collect()} == want
