"""The near-dedup stage against brute force over all pairs."""

import collections
import random
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

import corpus_pipeline
from graphagg.llm import near
from graphagg.llm.base import materialise
from tests.llm.test_operators import SCHEMA, SF, awkward

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def groups_of(texts):
    sets = []
    for t in texts:
        w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set())
    root = list(range(len(sets)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for i, a in enumerate(sets):
        for k, b in enumerate(sets[:i]):
            if 5 * len(a & b) >= 4 * len(a | b):
                root[find(i)] = find(k)
    out = collections.defaultdict(list)
    for k in range(len(sets)):
        out[find(k)].append(k)
    return list(out.values())


def near_copies():
    """Pairs of similarities around 0.8, a chain, and a crowd of near copies, all round a passage that every text has."""
    rnd = random.Random(11)
    word = lambda: f"w{rnd.randrange(4000)}"
    passage, texts = [word() for _ in range(12)], []
    for n in (6, 30, 90, 400):
        for edits in range(12):
            base = [word() for _ in range(n)]
            other = list(base)
            for k in rnd.sample(range(n), min(n, edits * n // 200 + 1)):
                other[k] = word()
            texts += [base + passage, passage + base, other + passage]
    chain = [word() for _ in range(100)]
    for _ in range(20):
        chain = [*chain[4:], *(word() for _ in range(4))]
        texts.append(chain)
    crowd = [word() for _ in range(120)]
    for _ in range(60):
        own = list(crowd)
        for k in rnd.sample(range(120), 2):
            own[k] = word()
        texts.append(own)
    rnd.shuffle(texts)
    return [" ".join(t) for t in texts]


def test_finds_all_at_point_eight(spark):
    texts = near_copies()
    df = spark.createDataFrame([(i, t, None, None, 0, "k", 1) for i, t in enumerate(texts)], SCHEMA).repartition(4)
    want = {min(g) for g in groups_of(texts)}
    assert {r.doc_id for r in corpus_pipeline.near_dedup(spark, df, SF).collect()} == want


def test_given_documents(spark):
    rows = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").orderBy("doc_id")
    given = rows.select("doc_id", "text").collect()
    want = {min(given[k].doc_id for k in g) for g in groups_of([r.text for r in given])}
    kept = [r.doc_id for r in corpus_pipeline.near_dedup(spark, rows, SF).collect()]
    assert set(kept) == want and len(kept) == len(want)


def test_rows_without_id_and_repeated_ids(spark):
    rows = awkward()
    texts = [f"only here {k} " + " ".join(f"u{k}x{j}" for j in range(60)) for k in range(4)]
    rows += [(None, texts[0], "en", "s1", 0, "k", 1), (5, texts[1], "en", "s1", 0, "k", 1), (5, texts[2], "en", "s1", 0, "k", 1), (None, texts[3], None, None, 0, "k", 1), (None, texts[3], None, None, 0, "k", 1)]
    kept = corpus_pipeline.near_dedup(spark, spark.createDataFrame(rows, SCHEMA).repartition(3), SF).collect()
    left = collections.Counter()
    for group in groups_of([r[1] for r in rows]):
        ids = {rows[k][0] for k in group}
        own = [r for r in kept if r.text in {rows[k][1] for k in group}]
        assert len(own) == 1 and own[0].doc_id == min((i for i in ids if i is not None), default=None)
        left[own[0].text] += 1
    assert len(kept) == sum(left.values()) and all(left[t] == 1 for t in texts)


def test_a_pair_is_told_under_one_of_its_common_first_shingles():
    def told(heads, tokens):
        few = near.bitmap(np.arange(50, dtype=np.uint64), near.FEW_BITS)
        rows = [{"side": side, "node": k, "n": 50, "few": few, "heads": np.array(h, np.int64).tobytes(), "component": k} for side in (0, 1) for k, h in enumerate(heads)]
        out = pa.Table.from_batches(near._across([pa.record_batch({"token": pa.array([t]), "x": pa.array([rows])}) for t in tokens]))
        return [(r["a"], r["b"]) for r in out.to_pylist()]

    none = near.NO_HEAD
    some = near._across([pa.record_batch({"token": pa.array([7]), "x": pa.array([[{"side": side, "node": k, "n": 50, "few": near.bitmap(np.arange(k, 50 + k, dtype=np.uint64), near.FEW_BITS), "heads": np.full(4, none).tobytes(), "component": k} for side in (0, 1) for k in (0, 1, 2, 5)]])})], closest=True)
    assert sorted((r["a"], r["b"]) for r in pa.Table.from_batches(some).to_pylist()) == [(0, 1), (1, 2), (2, 5)]
    assert told([(7, 3, 9, 5), (3, 8, 7, 6)], [7, 3, 100]) == [(0, 1)]
    assert told([(1, 2, 3, 4), (5, 6, 7, 8)], [100, 200]) == [(0, 1)] * 2
    assert told([(7, none, none, none), (8, none, none, none)], [100]) == [(0, 1)]
    assert told([(-7, 3, none, none), (3, -7, none, none), (-7, 1, 3, 2)], [-7, 3]) == [(0, 1), (0, 2), (1, 2)]


def test_no_side_is_broadcast_by_an_estimate(spark):
    """Spark takes exploded rows for the rows before; the driver broadcasts what was measured when it was shuffled."""
    store = spark._jsparkSession.sharedState().statusStore()
    many = spark.range(2000).select(F.col("id").alias("k"), F.explode(F.sequence(F.lit(1), F.lit(300))).alias("x"))
    materialise(spark.range(500_000).withColumn("y", F.col("id") % 7).join(many, F.col("id") == F.col("k")))
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    done = store.executionsList()
    plan = done.apply(done.size() - 1).physicalPlanDescription()
    assert "Generate" in plan and "BroadcastExchange" not in plan
