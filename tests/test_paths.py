"""Automata, path kernels and flavours against brute force, and accumulator laws."""

import itertools
import random
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from graphagg.accum import types as A
from graphagg.accum.block import MU, accumulate, check_tractable, expand
from graphagg.accum.types import Feed
from graphagg.algorithms.wcc import components
from graphagg.graph import Graph, literal
from graphagg.match import paths
from graphagg.match.paths import count_shortest, enumerate_paths, walks
from graphagg.pathexpr.automaton import Symbol, compile_path, fixed_length, parse

SCHEMA = {"A": True, "B": True, "U": False}
PATTERNS = ["A>*", "A>.(B>|_>)*", "(A>|<B|U)*1..3", "U*2", "A>.B>", "(A>|_>)", "ANY*..2", "A>*.U.<B*"]


def test_parser():
    assert parse("E>*1..3") == ("rep", ("sym", "E>"), 1, 3)
    assert parse("E*2") == ("rep", ("sym", "E"), 2, 2)
    assert parse("E*..3") == ("rep", ("sym", "E"), 0, 3)
    assert [fixed_length(parse(x)) for x in ("A>.B>", "(A>|B>.A>)", "A>*2..2", "A>*", "(A>|B>).U")] == [2, None, 2, None, 2]
    for bad in ("", "A>.", "(A>", "A>)", "|A>", "%"):
        with pytest.raises(ValueError):
            parse(bad)


def matches(ast, word):
    """Whether a word of symbols satisfies a tree, by definition."""
    kind = ast[0]
    if kind == "sym":
        if len(word) != 1:
            return False
        name, s = ast[1], word[0]
        direction = "in" if name[0] == "<" else "out" if name[-1] == ">" else "both"
        return name == "ANY" or s.direction == direction and name.strip("<>") in ("_", s.type)
    if kind == "or":
        return any(matches(x, word) for x in ast[1])
    if kind == "cat":
        first, *rest = ast[1]
        return any(matches(first, word[:i]) and (matches(("cat", rest), word[i:]) if rest else i == len(word)) for i in range(len(word) + 1))
    _, part, low, high = ast
    if not word:
        return low == 0 or matches(part, ())
    if high == 0:
        return False
    return any(matches(part, word[:i]) and matches(("rep", part, max(low - 1, 0), None if high is None else high - 1), word[i:]) for i in range(1, len(word) + 1)) or low > 1 and matches(part, ()) and matches(("rep", part, low - 1, high and high - 1), word)


@pytest.mark.parametrize("pattern", PATTERNS)
def test_automaton_accepts_what_the_pattern_says(pattern):
    dfa, ast = compile_path(pattern, SCHEMA), parse(pattern)
    for n in range(4):
        for word in itertools.product(dfa.alphabet, repeat=n):
            assert dfa.accepts(word) == matches(ast, word), (pattern, word)
    assert Symbol("U", "both") in dfa.alphabet


def brute(edges, dfa, s, flavour, most):
    """{t: {length: paths}} by walking."""
    moves = [(a, b, e, dfa.alphabet.index(Symbol(k, "out"))) for e, (a, b, k) in enumerate(edges) if k != "U"]
    moves += [(b, a, e, dfa.alphabet.index(Symbol(k, "in"))) for e, (a, b, k) in enumerate(edges) if k != "U"]
    for e, (a, b, k) in enumerate(edges):
        if k == "U":
            i = dfa.alphabet.index(Symbol("U", "both"))
            moves += [(a, b, e, i)] + ([(b, a, e, i)] if a != b else [])
    out, todo = {}, [(s, dfa.start, (), (s,))]
    while todo:
        v, q, used, seen = todo.pop()
        if q in dfa.accept:
            out.setdefault(v, {}).setdefault(len(used), []).append(used)
        if len(used) == most:
            continue
        for a, b, e, i in moves:
            r = dfa.delta.get((q, i))
            kind = (e, edges[e][2])
            if a == v and r is not None and not (flavour == "trail" and kind in used) and not (flavour == "simple" and b in seen):
                todo.append((b, r, (*used, kind), (*seen, b)))
    return out


@pytest.mark.parametrize("seed", range(3))
def test_kernels_and_flavours(spark, seed):
    rnd = random.Random(seed)
    edges = [(rnd.randint(0, 3), rnd.randint(0, 3), rnd.choice("ABU")) for _ in range(6)] + [(0, 1, "A"), (1, 2, "B"), (2, 2, "U")]
    g = literal(spark, edges, ("U",))
    sources = spark.createDataFrame([(0,), (9,)], "s long")
    for pattern in rnd.sample(PATTERNS, 2):
        dfa = compile_path(pattern, g.schema)
        found = brute(edges, dfa, 0, "walk", 5)
        want = {(t, min(d), len(d[min(d)])) for t, d in found.items()}
        for kernel in ("local", "joins", "streamed"):
            got = {(r.t, r.dist, r.mu) for r in count_shortest(g, pattern, sources, kernel=kernel, max_levels=5).collect() if r.s == 0}
            assert got == want, (pattern, kernel)
        assert {(r.t, r.dist, r.mu) for r in walks(g, pattern, sources, 3).collect() if r.s == 0} == {(t, n, len(p)) for t, d in found.items() for n, p in d.items() if n <= 3}
        for flavour in ("trail", "simple"):
            own = brute(edges, dfa, 0, flavour, 4)
            got = {(r.t, r.mu) for r in enumerate_paths(g, pattern, sources, flavour, 4).collect() if r.s == 0}
            assert got == {(t, sum(map(len, d.values()))) for t, d in own.items()}, (pattern, flavour)
    zero = {(r.s, r.t, r.dist, r.mu) for r in count_shortest(g, "A>*", sources).collect() if r.dist == 0}
    assert zero == {(0, 0, 0, 1), (9, 9, 0, 1)}


def test_components(spark):
    rnd = random.Random(2)
    edges = [(rnd.randint(0, 60), rnd.randint(0, 60)) for _ in range(45)] + [(i, i + 1) for i in range(100, 130)] + [(200, 200)]
    least = {x: x for e in edges for x in e}
    for _ in edges:
        for a, b in edges:
            least[a] = least[b] = min(least[a], least[b])
    assert {(r.node, r.component) for r in components(spark.createDataFrame(edges, "src long, dst long")).collect()} == set(least.items())
    assert components(spark.createDataFrame([], "src long, dst long")).collect() == []


@pytest.mark.parametrize("acc", [A.Sum(), A.Min(), A.Max(), A.Avg(), A.SetOf(), A.BagOf(), A.Heap(3), A.ListOf("x"), A.Concat("x", ",")], ids=lambda a: type(a).__name__)
def test_fold_is_repeated_input(spark, acc):
    rnd = random.Random(4)
    rows = [(rnd.randint(0, 3), rnd.randint(0, 5), rnd.randint(1, 5)) for _ in range(40)]
    b = spark.createDataFrame(rows, f"k long, x long, {MU} long").repartition(4)
    feed = [Feed("v", acc, F.col("x"), ("k",))]
    folded = {r.k: r.v for r in accumulate(b, feed)["k",].collect()}
    copies = expand(b)
    if isinstance(acc, A.BagOf):
        plain = {r.k: r.v for r in accumulate(copies, feed)["k",].collect()}
        assert {k: [tuple(x) for x in v] for k, v in folded.items()} == {k: [tuple(x) for x in v] for k, v in plain.items()}
    else:
        assert folded == {r.k: r.v for r in accumulate(copies, feed)["k",].collect()}


def test_tractability():
    ok = [Feed("a", A.Sum(), None), Feed("b", A.Heap(3), None)]
    assert check_tractable(ok) == []
    assert len(check_tractable([*ok, Feed("c", A.ListOf("x"), None)], True, True)) == 3
    with pytest.raises(ValueError):
        A.ListOf().fold(F.lit(1), F.lit(1))


def test_enumeration_is_never_cut_silently(spark):
    g = literal(spark, [(0, 0, "A"), (0, 0, "A")])
    with pytest.raises(RuntimeError):
        enumerate_paths(g, "A>*", spark.createDataFrame([(0,)], "s long"), "trail", 2, max_rows=1)


def test_search_for_many_sources_in_pieces(spark, monkeypatch):
    """However few steps are made at once, and where a source has more of them than that."""
    monkeypatch.setattr(paths, "STEPS_AT_ONCE", 7)
    rnd = random.Random(6)
    edges = [(rnd.randint(0, 15), rnd.randint(0, 15)) for _ in range(50)]
    src, dst = np.array(edges).T
    dfa = compile_path("A>.(A>|_>)*..3", {"A": True})
    got = {tuple(map(int, x)) for part in paths._Search(src, np.full(len(src), dfa.alphabet.index(Symbol("A", "out"))), np.ones(len(src), np.int64), dst, dfa)(np.arange(18), 4) for x in zip(*part, strict=True)}
    want = set()
    for s in range(18):
        found = brute([(a, b, "A") for a, b in edges], dfa, s, "walk", 4)
        want |= {(s, t, min(d), len(d[min(d)])) for t, d in found.items()}
    assert got == want


def test_packed_numbers():
    for x in ([7], [0, 255], [-(2**63), 2**63 - 1], [-5, 2**20], [2**40, 2**40 + 65536], [2**62, -(2**62)]):
        x = np.array(x, np.int64)
        assert paths._unpack(paths._pack(x), len(x)).tolist() == x.tolist()
    src, dst = np.array([-(2**63), 5, 2**63 - 1]), np.array([9, -9, 5])
    row = (0, 3, int(src[0]), paths._pack(np.diff(src, prepend=src[0])), paths._pack(dst))
    search = paths._Search.packed([row], compile_path("A>", {"A": True}))
    assert {(int(s), int(t)) for s, t, *_ in zip(*next(search(src, 1)), strict=True)} == set(zip(src.tolist(), dst.tolist(), strict=True))


@pytest.mark.parametrize("most", [(0, 0), (0, 10**6), (10**6, 0)], ids=["joins", "streamed", "local"])
def test_kernels_by_the_number_of_steps(spark, monkeypatch, most):
    """Of a table that is not tried in the driver; packed in several rows, sources in several blocks."""
    for k, v in zip(("LOCAL_TRAVERSALS", "STREAMED_TRAVERSALS"), most, strict=True):
        monkeypatch.setattr(paths, k, v)
    monkeypatch.setattr(paths, "TRIED_BYTES", -1)
    monkeypatch.setattr(paths, "PACKED_ROW", 5)
    rnd = random.Random(8)
    edges = [(rnd.randint(-20, 20), rnd.randint(-20, 20) * 10**12, rnd.choice("AB")) for _ in range(40)] + [(rnd.randint(-20, 20) * 10**12, rnd.randint(-20, 20), "A") for _ in range(40)]
    g = literal(spark, edges)
    sources = spark.createDataFrame([(s,) for s in {e[0] for e in edges} | {999}], "s long")
    got = {tuple(r) for r in count_shortest(g, "A>.(B>|_>)*", sources, max_levels=3).collect()}
    assert got == {tuple(r) for r in count_shortest(g, "A>.(B>|_>)*", sources, max_levels=3, kernel="joins").collect()}


def test_steps_are_not_shuffled_to_the_sources(spark):
    """The streamed kernel writes them once, whatever the number of blocks."""
    folders = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirsString()

    def shuffled():
        return sum(f.stat().st_size for d in folders for f in Path(d).rglob("shuffle_*.data"))

    n, before = 100_000, shuffled()
    edges = spark.range(n).select(F.col("id").alias("eid"), F.pmod(F.xxhash64("id"), F.lit(n)).alias("src"), F.pmod(F.hash("id"), F.lit(n)).cast("long").alias("dst"))
    found = count_shortest(Graph({"A": edges}), "A>", spark.range(64).select(F.col("id").alias("s")), kernel="streamed")
    found.write.format("noop").mode("overwrite").save()
    assert shuffled() - before < 2 * n


@pytest.mark.parametrize("pattern", PATTERNS)
def test_sources_alone_and_together(monkeypatch, pattern):
    """A source of many steps searches alone, with the results of a search for all at once."""
    rnd, dfa = random.Random(9), compile_path(pattern, SCHEMA)
    src, dst = (np.array([rnd.randint(0, 40) for _ in range(200)]) for _ in range(2))
    sym = np.array([rnd.randrange(len(dfa.alphabet)) for _ in src])
    search = paths._Search(src, sym, np.ones(len(src), np.int64), dst, dfa)

    def found():
        return sorted(tuple(map(int, x)) for part in search(np.arange(45), None) for x in zip(*part, strict=True))

    want = found()
    monkeypatch.setattr(paths, "STEPS_AT_ONCE", 7)
    assert found() == want
    monkeypatch.setattr(paths, "ALONE", 0)
    assert found() == want


def test_counts_beyond_64_bits_are_an_error_alone():
    edges = [e for i in range(70) for e in ((3 * i, 3 * i + 1), (3 * i, 3 * i + 2), (3 * i + 1, 3 * i + 3), (3 * i + 2, 3 * i + 3))]
    src, dst = np.array(edges).T
    search = paths._Search(src, np.zeros(len(src), np.int64), np.ones(len(src), np.int64), dst, compile_path("E>*", {"E": True}))
    with pytest.raises(OverflowError):
        list(search._alone(np.array([0]), None))
    assert max(int(x) for part in search._alone(np.array([0]), 120) for x in part[3]) == 2**60
