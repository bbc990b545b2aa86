"""Cases that once went wrong or that no given table has: hash traps, lost records, wide components, indexed sums, dealt pieces."""

import collections
import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphagg.llm import fixity, language, packing, pivots, queries, substrings, tokens
from graphagg.llm.base import hot_join, xxh64
from tests.llm.test_operators import WORD, awkward, got, sha


def plain_repeats(rows):
    rows = [(i, WORD.findall(t or "")) for i, t in rows]
    seen = collections.Counter(tuple(w[k : k + 35]) for _, w in rows for k in range(len(w) - 34))
    want = collections.Counter()
    for i, w in rows:
        gone = {k + j for k in range(len(w) - 34) if seen[tuple(w[k : k + 35])] > 1 for j in range(35)}
        want[i, len(w), len(gone), sha(" ".join(x for k, x in enumerate(w) if k not in gone))] += 1
    return want


def morse(n, flip):
    return "".join("ab"[bin(i).count("1") % 2 ^ flip] for i in range(n))


def test_words_that_polynomials_confuse(spark):
    """A Thue-Morse string and its complement hash alike under any odd base modulo a power of two."""
    common = " ".join(f"c{i}" for i in range(34))
    rows = [(1, f"{common} {morse(1024, 0)}"), (2, f"{common} {morse(1024, 1)}"), (3, " ".join("pq"[bin(i).count("1") % 2] for i in range(128))), (4, " ".join("qp"[bin(i).count("1") % 2] for i in range(128)))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert got(substrings.remove_repeats(df, texts=False)) == plain_repeats(rows)
    assert {r.doc_id: r.n_removed for r in substrings.remove_repeats(df).filter("doc_id < 3").collect()} == {1: 0, 2: 0}


def test_verification_finds_false_repeats(spark):
    """Words that hash alike under the first seed: the runs' digests differ, and other hashes are taken."""
    rnd = random.Random(8)
    rows = [(i, " ".join(rnd.choice(["aa", "bb", "cc"]) for _ in range(80))) for i in range(6)] + [(9, " ".join(f"u{k}" for k in range(70)))] * 2
    df = spark.createDataFrame(rows, "doc_id long, text string")
    weak = lambda data, start, end, seed: (end - start).astype(np.uint64) if seed == 1 else xxh64(data, start, end, seed)
    assert got(substrings.remove_repeats(df, texts=False, hashed=weak)) == plain_repeats(rows)
    always = lambda data, start, end, seed: (end - start).astype(np.uint64)
    with pytest.raises(RuntimeError, match="hash alike"):
        substrings.remove_repeats(df, texts=False, hashed=always, attempts=2)


def test_repeats_that_branch(spark):
    """Passages that share parts, periodic texts, repeats within a text."""
    rnd = random.Random(9)
    parts = [" ".join(f"p{k}x{rnd.randrange(9)}" for _ in range(rnd.randint(20, 60))) for k in range(6)]
    rows = [(i, " ".join(rnd.choice(parts) for _ in range(rnd.randint(1, 9)))) for i in range(40)]
    rows += [(100, "la " * 300), (101, "do re mi " * 70), (102, "do re mi " * 20 + "x " + "do re mi " * 20), (103, None)]
    assert got(substrings.remove_repeats(spark.createDataFrame(rows, "doc_id long, text string"), texts=False)) == plain_repeats(rows)


def test_compacted_runs():
    start, count = np.array([0, 4, 9, 20]), np.array([4, 5, 3, 2])
    assert substrings.compacted(start, count, [7, 8, 9, 10], np.array([True, False, True, False])) == [(7, 0, 9), (9, 9, 3), (10, 20, 2)]
    assert substrings.compacted(start, count, [7, None, 9, 10], np.array([True, False, False, False])) == [(7, 0, 4), (9, 9, 3), (10, 20, 2)]


def test_hot_join_splits_alike(spark, monkeypatch):
    import graphagg.llm.base as base

    monkeypatch.setattr(base, "HOT_ROWS", 10)
    left = spark.createDataFrame([(None if i % 5 == 0 else i % 3, i) for i in range(200)], "k long, v long")
    right = left.groupBy("k").count().withColumnRenamed("count", "n").selectExpr("k", "n", "coalesce(k, -1) * 10 AS x").filter("k IS NULL OR k <> 1").cache()
    for how in ("inner", "left"):
        out = got(hot_join(left, right, ["k"], "n", ["v"], how).select("k", "v", "x"))
        keys = {r.k: r.x for r in right.collect()}
        want = collections.Counter((r.k, r.v, keys.get(r.k)) for r in left.collect() if how == "left" or r.k in keys)
        assert out == want


def records(n_files=40, n=30):
    rnd = random.Random(2)
    rows = []
    for f in [None, -7, *range(n_files)]:
        at = 0
        for _ in range(rnd.randint(1, n)):
            data = bytes(rnd.randrange(256) for _ in range(rnd.randint(0, 40)))
            rows.append((f, at, len(data), bytearray(data)))
            at += len(data)
    return rows


FIXED = "file long, offset long, length long, data binary"


def differences(a, b):
    def at(rows):
        out = collections.defaultdict(list)
        for f, o, _, d in rows:
            out[f, o].append(bytes(d or b""))
        return {k: sorted(v) for k, v in out.items()}

    a, b = at(a), at(b)
    return {k for k in a.keys() | b.keys() if a.get(k) != b.get(k)}


def test_fixity_places(spark):
    rnd = random.Random(6)
    rows = records()
    whole = next(r[0] for r in rows if r[0] == 5)
    far = [(11, 10_000_000, 3, bytearray(b"end"))]  # makes one replica's trees taller
    trials = {
        "none": rows,
        "middle": [r for k, r in enumerate(rows) if k not in (50, 51, 200)],
        "file": [r for r in rows if r[0] != whole],
        "null file": [r for r in rows if r[0] is not None],
        "damaged": [(f, o, n, bytearray(b"?" + d[1:]) if rnd.random() < 0.05 and d else d) for f, o, n, d in rows],
        "taller": rows + far,
        "taller, without a file": [r for r in rows if r[0] != whole] + far,
        "repeated": rows + [rows[3], rows[3], (rows[9][0], rows[9][1], 1, bytearray(b"z"))],
        "empty": [],
    }
    tree = lambda r: fixity.tree(spark.createDataFrame(r, FIXED).repartition(3), 4, 64)
    first = tree(rows)
    for name, other in trials.items():
        second = tree(other)
        for a, b, x, y in ((first, second, rows, other), (second, first, other, rows))[: 2 if name.startswith("taller") else 1]:
            found = fixity.audit(a, b, 4, 64).collect()
            assert collections.Counter((r.file, r.node) for r in found) == collections.Counter(differences(x, y)), name
            for r in found:
                missing = [not any((f, o) == (r.file, r.node) for f, o, _, _ in side) for side in (x, y)]
                assert [r.digest_a is None, r.digest_b is None] == missing, name
    one = [r for r in first.filter("part = 'files' AND level = 0").collect()]
    assert len(one) == 1 and one[0].digest == tree(rows[::-1]).filter("part = 'files' AND level = 0").first().digest


def test_fixity_looks_only_where_it_differs(spark):
    rows = records(3, 400)
    other = [(f, o, n, bytearray(b"!" * len(d)) if k == 77 else d) for k, (f, o, n, d) in enumerate(rows)]
    a, b = (fixity.tree(spark.createDataFrame(r, FIXED), 4, 64) for r in (rows, other))
    changed = a.join(b, ["part", "level", "file", "node", "digest"], "left_anti").filter("part = 'range' AND file IS NOT NULL")
    assert changed.groupBy("level").count().filter("count > 1").count() == 0


def test_fixity_plans_one_level_at_a_time(spark):
    """What looks at a level of a tree plans that level's folder only, however many there are."""
    tree = fixity.tree(spark.createDataFrame(records(3, 400), FIXED), 4, 64)
    levels = {(r.part, r.level): r["count"] for r in tree.groupBy("part", "level").count().collect()}
    assert len(levels) > 4
    for (part, level), n in levels.items():
        one = tree.filter((F.col("part") == part) & (F.col("level") == level))
        plan = one.join(one.limit(1).select("node"), "node", "left_semi")._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("Relation [") == 2 and "Union" not in plan
        assert one.count() == n
        folders = [r[0].rsplit("/", 1)[0] for r in one.select(F.input_file_name()).distinct().collect()]
        assert {f.split("/part=")[1] for f in folders} == {f"{part}/level={level}"}


def test_vectors_of_other_lengths_and_sizes(spark):
    rnd = np.random.default_rng(3)
    vecs = {i: [float(np.float32(x)) for x in rnd.normal(size=5) * 10.0 ** (i % 8)] for i in range(120)}
    vecs |= {i: [float(np.float32(x)) for x in rnd.normal(size=3)] for i in range(200, 230)}
    vecs |= {300: [], 350: [], 351: [], 400: [1.0]}
    rows = [(i, v, "x") for i, v in vecs.items()] + [(150, [None, 1.0, 1.0, 1.0, 1.0], "x"), (250, None, "x"), (500, [float("inf")] * 5, "x")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, vec string")
    q = pivots.quantised(df)
    found = collections.defaultdict(list)
    for r in pivots.top_k(q, q.filter("id % 50 = 0"), pivots=6, rings=3, sample=40).collect():
        found[r.query_id].append((r["rank"], r.vec_id, r.score))
    whole = {i: [int(np.floor(256 * x)) for x in v] for i, v in vecs.items()}
    for i in [x for x in whole if x % 50 == 0]:
        best = sorted((-sum(a * b for a, b in zip(whole[i], v)), j) for j, v in whole.items() if j != i and len(v) == len(whole[i]))[:5]
        assert sorted(found[i]) == [(n + 1, j, -s) for n, (s, j) in enumerate(best)], i
    for bad, why in (([1e17] * 5, "component"), ([1e12] * 5, "score")):
        wide = pivots.quantised(spark.createDataFrame([(1000, bad, "x"), (1001, bad, "x"), *rows[:20]], df.schema))
        with pytest.raises(Exception, match=f"{why} does not fit a long"):
            pivots.top_k(wide, wide.filter("id % 50 = 0")).collect()


def test_rounds_expand_only_what_can_still_win(spark):
    """Clustered vectors: few of all pairs of queries and annuli are visited, and answers are exact."""
    rnd = np.random.default_rng(4)
    centres = rnd.normal(size=(30, 8)) * 3
    data = (centres[rnd.integers(0, 30, 3000)] + rnd.normal(size=(3000, 8)) / 20).astype(np.float32)
    q = pivots.quantised(spark.createDataFrame([(i, [float(x) for x in v]) for i, v in enumerate(data)], "vec_id long, embedding array<float>"))
    ints = np.floor(256 * data.astype(float)).astype(np.int64)
    found = {(r.query_id, r["rank"]): (r.vec_id, r.score) for r in pivots.top_k(q, q.filter("id % 50 = 0")).collect()}
    for i in range(0, 3000, 50):
        s = ints @ ints[i]
        best = sorted((-int(x), j) for j, x in enumerate(s) if j != i)[:5]
        assert [found[i, n + 1] for n in range(5)] == [(j, -x) for x, j in best]


def test_sums_are_indexed():
    rnd = random.Random(1)
    for _ in range(400):
        cap = rnd.choice([20, 40])
        counts = np.zeros(cap + 1, np.int64)
        for _ in range(rnd.randint(0, 8)):
            counts[rnd.randint(1, cap)] += rnd.randint(1, 3)
        stock = packing.Lengths(counts)
        for x in rnd.sample(range(cap + 1), 5):
            if stock.counts[x]:
                stock.change(x, -1)
        items = [x for x in range(cap + 1) for _ in range(stock.counts[x])]
        for gap in range(1, cap + 1):
            fewest = next((k for k in (1, 2, 3) if any(sum(z) == gap for z in itertools.combinations(items, k))), None)
            found = stock.exact(gap)
            assert (found is None) == (fewest is None), (gap, items)
            assert found is None or (len(found) == fewest and sum(found) == gap and stock.possible(found))
    stock = np.zeros(101, np.int64)
    stock[[90, 40, 35, 25, 20]] = 1
    assert packing.Lengths(stock).exact(100) == (40, 35, 25)


def test_long_pieces_are_dealt_out(spark):
    from tokenizers import Tokenizer

    rnd = random.Random(3)
    tok = Tokenizer.from_file(queries.tokenizer())
    rows = [(1, "x" * 3000), (2, "aB" * 2000 + "<|endoftext|>" + "é" * 700), (3, "".join(rnd.choice("thequickbrown") for _ in range(5000)) + " and " + "日本" * 900), (4, "short"), (None, "".join(rnd.choice("ab") for _ in range(4001))), (1, "x" * 3000), (9, None)]
    want = collections.Counter()
    for i, t in rows:
        ids = tok.encode(t or "", add_special_tokens=False).ids
        want[i, len(ids), sha(" ".join(map(str, ids))), sha(tok.decode(ids, skip_special_tokens=False))] += 1
    df = spark.createDataFrame([(i, t, "k") for i, t in rows], "doc_id long, text string, key string")
    for leaf, deal in ((16, 100), (256, 512)):
        assert got(tokens.encode_texts(df, queries.tokenizer(), leaf=leaf, ids=False, deal=deal)) == want
    assert tokens.encode_texts(df.filter("false"), queries.tokenizer()).collect() == []


def test_languages_against_sets(spark):
    """Sets instead of filters: the same n-grams, counted exactly, name the same language wherever they decide clearly."""
    given = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    odd = spark.createDataFrame([(i, t, lang) for i, t, lang, *_ in awkward()[:-4]], "doc_id long, text string, lang string")
    filters = language.fit(given.filter(~language.held_out()), n_grams=3000)
    labelled = [(r.lang, r.text) for r in given.filter(~language.held_out()).collect() if r.lang is not None and r.text is not None]
    counts = collections.defaultdict(collections.Counter)
    grams = lambda t: [x[k : k + 4] for x in [b" " + bytes(c if c > 127 or 97 <= c <= 122 else 32 for c in t.lower().encode()) + b" "] for k in range(len(x) - 3)]
    for lang, t in labelled:
        counts[lang].update(grams(t))
    rates = {lang: {g: k / sum(c.values()) for g, k in c.items()} for lang, c in counts.items()}
    most = collections.Counter()
    for r in rates.values():
        for g, x in r.items():
            most[g] = max(most[g], x)
    sets = {}
    for lang, c in counts.items():
        fine = [g for g in c if rates[lang][g] >= language.SHARE * most[g]]
        sets[lang] = set(sorted(fine, key=lambda g: (-c[g], int.from_bytes(g, "little")))[:3000])
    assert filters.languages == sorted(sets)
    pairs = []
    for d in (given, odd):
        texts = {r.doc_id: r.text for r in d.collect()}
        for r in language.predict(d.select("doc_id", "text"), filters).collect():
            t = texts[r.doc_id]
            if t is None or not any(ch.isalpha() for ch in t):
                assert (r.lang_pred, r.score) == ("und", 0.0)
                continue
            exact = {lang: sum(g in own for g in grams(t)) for lang, own in sets.items()}
            n = max(1, len(grams(t)))
            # the filters' corrected count is the exact one but for false positives beyond their expected number
            assert exact[r.lang_pred] >= max(exact.values()) - 0.05 * n - 3, (r.doc_id, exact, r.lang_pred)
            pairs.append(r.lang_pred == max(sorted(exact), key=exact.get))
    assert sum(pairs) >= 0.98 * len(pairs)
    assert language.predict(given.filter("false").select("doc_id", "text"), filters).collect() == []


def test_names_of_columns_do_not_matter(spark):
    """Columns that an operator uses inside may be in its input."""
    df = spark.createDataFrame([(k, [float(k), 1.0], 1, 2, "x", 3) for k in range(60)], "vec_id long, embedding array<float>, id int, vec int, k1 string, n int")
    q = pivots.quantised(df)
    assert pivots.top_k(q, q.filter("id % 50 = 0")).count() == 10
    pages = spark.createDataFrame([(k, f"u{k}", "<p>x</p>" * k, "y", 1, 2, "z") for k in range(120)], "page_id long, url string, html string, digest string, offset int, length int, record string")
    a, b = queries.replicas(pages)
    assert fixity.audit(fixity.tree(a), fixity.tree(b)).count() == 2
