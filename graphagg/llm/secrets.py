"""Secret scans with a trigram inverted index, in DataFrame functions alone.

From each rule's regular expression a Boolean query over trigrams of the lower-cased text is derived on the driver: in
disjunctive form, every text that the rule can match contains all trigrams of some clause. The index holds postings of
just the trigrams that the rules ask for. Postings are intersected per clause, and only candidates meet the rule's
expression. Rules without mandatory trigrams scan every text.

Texts are known in the index by a 128-bit digest, since what is found depends on the text alone. Where spans lie comes
from the lengths of a text's pieces between matches and of the matches, in code points.

No rule bounds a run from above, so what is masked leaves no tail. Runs are possessive, or begin only where a run does, so that
a rule reads a long run once.

Null text is empty. Rows with equal ids or texts are each reported.
"""

from __future__ import annotations

import re._constants as sre
import re._parser
from dataclasses import dataclass
from functools import reduce
from itertools import product

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphagg.llm.base import hot_join, materialise


@dataclass(frozen=True)
class Rule:
    """A match counts if its group `group` has at least `least` characters. base: part of the contract's base spans."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1
    base: bool = False


#: The patterns of the base, then published formats of well-known credentials.
RULES = (
    Rule("assign", r"((?i:password|passwd|secret|token|api_?key))[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 2, 12, True),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 18, True),
    Rule("hex", r"[0-9a-f]{16,}", 0, 16, True),
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----(?:[A-Za-z0-9+/=\s:,-]*?-----END [A-Z ]*PRIVATE KEY-----)?"),
    Rule("github", r"gh[oprsu]_[A-Za-z0-9]{36,}"),
    Rule("slack", r"xox[abprs]-[A-Za-z0-9-]{10,}"),
    Rule("google", r"AIza[A-Za-z0-9_-]{35,}"),
    Rule("jwt", r"(?<![A-Za-z0-9_-])eyJ[A-Za-z0-9_-]{10,}+\.eyJ[A-Za-z0-9_-]{10,}+\.[A-Za-z0-9_-]{10,}"),
    Rule("urlauth", r"(?<![A-Za-z0-9+.-])[A-Za-z0-9+.-]++://[^\s/:@]++:[^\s/:@]++@"),
)
#: Alternatives of a pattern that are followed as whole strings at most; beyond that a part counts as anything.
MOST = 64
ANYTHING = frozenset([frozenset()])


def _simplified(clauses) -> frozenset:
    clauses = set(clauses)
    return frozenset(c for c in clauses if not any(d < c for d in clauses))


def _of_strings(strings: set[str]) -> frozenset:
    return _simplified(frozenset(s[i : i + 3] for i in range(len(s) - 2)) for s in strings)


def _and(a: frozenset, b: frozenset) -> frozenset:
    return _simplified(x | y for x, y in product(a, b)) if len(a) * len(b) <= MOST * MOST else a


def _chars(items) -> set[str] | None:
    out: set[str] = set()
    for op, arg in items:
        if op is sre.LITERAL:
            out.add(chr(arg).lower())
        elif op is sre.RANGE and arg[1] - arg[0] < MOST:
            out |= {chr(c).lower() for c in range(arg[0], arg[1] + 1)}
        else:
            return None
    return out if len(out) <= 8 else None


def _walk(parts) -> tuple[set[str] | None, frozenset]:
    """Of a sequence: the (lower-case) strings that it stands for, if few, and else what any match contains."""
    run, query, whole = {""}, ANYTHING, True
    for op, arg in parts:
        exact, inner = None, ANYTHING
        if op is sre.LITERAL:
            exact = {chr(arg).lower()}
        elif op is sre.IN:
            exact = _chars(arg)
        elif op is sre.SUBPATTERN:
            exact, inner = _walk(arg[-1])
        elif op is sre.BRANCH:
            ways = [_walk(x) for x in arg[1]]
            if all(e is not None for e, _ in ways):
                exact = set().union(*(e for e, _ in ways))
            else:
                inner = _simplified(c for e, q in ways for c in (q if e is None else _of_strings(e)))
        elif op in (sre.MAX_REPEAT, sre.MIN_REPEAT, sre.POSSESSIVE_REPEAT):
            low, high, what = arg
            e, q = _walk(what)
            if e is not None and high == 1:
                exact = e | ({""} if low == 0 else set())
            elif low:
                inner = q if e is None else _of_strings(e)
        elif op in (sre.AT, sre.ASSERT, sre.ASSERT_NOT):
            exact = {""}
        if exact is not None and len(run) * len(exact) <= MOST:
            run = {a + b for a in run for b in exact}
        else:
            query = _and(query, _of_strings(run))
            query, run, whole = _and(query, inner), exact or {""}, False
    return (run, ANYTHING) if whole else (None, _and(query, _of_strings(run)))


def trigram_query(pattern: str) -> frozenset | None:
    """Clauses of trigrams, one of which every matching text has in full; None if the pattern promises none."""
    exact, query = _walk(re._parser.parse(pattern))
    query = query if exact is None else _of_strings(exact)
    return None if any(not c for c in query) else query


def _key(text: Column) -> list[Column]:
    return [F.xxhash64(text).alias("k1"), F.xxhash64(F.lit(1), text).alias("k2")]


def postings(texts: DataFrame, grams: list[str]) -> DataFrame:
    """(gram, k1, k2): which texts have which of the trigrams. texts: k1, k2, text. (Searches for each trigram took half the
    CPU time of one pass of a regular expression for all of them.)"""
    low = texts.select("k1", "k2", F.lower("text").alias("low"))
    present = F.array_compact(F.array(*(F.when(F.contains("low", F.lit(g)), F.lit(g)) for g in grams)))
    return low.select(F.explode(present).alias("gram"), "k1", "k2")


def candidates(texts: DataFrame, rules: tuple[Rule, ...]) -> DataFrame:
    """(k1, k2, n, kinds): texts that may match some of the rules (all with queries), how many rows have them, and which rules."""
    clauses = [(r.kind, f"{r.kind}{i}", len(c), g) for r in rules for i, c in enumerate(sorted(map(sorted, trigram_query(r.pattern)))) for g in c]
    asked: dict[str, list] = {}
    for kind, clause, size, gram in clauses:
        asked.setdefault(gram, []).append(F.struct(F.lit(kind).alias("kind"), F.lit(clause).alias("clause"), F.lit(size).alias("size")))
    wanted = reduce(lambda rest, g: F.when(F.col("gram") == g, F.array(*asked[g])).otherwise(rest), sorted(asked), F.lit(None))
    rows = postings(texts, sorted(asked)).groupBy("k1", "k2", "gram").agg(F.count(F.lit(1)).alias("n")).select("k1", "k2", "n", F.explode(wanted).alias("x"))
    met = rows.groupBy("k1", "k2", "x.kind", "x.clause", "x.size").agg(F.count(F.lit(1)).alias("had"), F.max("n").alias("n")).filter("had = size")
    return met.groupBy("k1", "k2").agg(F.max("n").alias("n"), F.collect_set("kind").alias("kinds"))


def _found(text: str, rule: Rule) -> Column:
    """Array of (start, rank, end, kind) of the rule's matches in the column `text`."""
    pat, rank = F.lit(rule.pattern), RULES.index(rule) if rule in RULES else len(RULES)
    between, matches, groups = F.split(text, rule.pattern, -1), F.regexp_extract_all(text, pat, F.lit(0)), F.regexp_extract_all(text, pat, F.lit(rule.group))
    rows = F.arrays_zip(F.transform(F.slice(between, F.lit(1), F.size(matches)), F.length).alias("skip"), F.transform(matches, F.length).alias("own"), F.transform(groups, F.length).alias("group"))
    span = "struct<start:int,rank:int,end:int,kind:string>"
    first = F.struct(F.lit(0).alias("at"), F.array().cast(f"array<{span}>").alias("out"))

    def step(a: Column, x: Column) -> Column:
        begin, end = a["at"] + x["skip"], a["at"] + x["skip"] + x["own"]
        one = F.array(F.struct(begin.alias("start"), F.lit(rank).alias("rank"), end.alias("end"), F.lit(rule.kind).alias("kind")))
        return F.struct(end.alias("at"), F.when(x["group"] >= rule.least, F.concat(a["out"], one)).otherwise(a["out"]).alias("out"))

    return F.when(F.col(text).rlike(rule.pattern), F.aggregate(rows, first, step, lambda a: a["out"])).otherwise(F.array().cast(f"array<{span}>"))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """id_col with `found`, all spans (start, rank, end, kind) by start, then by rule."""
    return _scan(docs, [id_col], text_col, rules).withColumnRenamed("c0", id_col)


def _scan(docs: DataFrame, keep: list[str], text_col: str, rules: tuple[Rule, ...]) -> DataFrame:
    """The columns `keep` as c0, c1 ... with `found`."""
    indexed = tuple(r for r in rules if trigram_query(r.pattern) is not None)
    scanned = tuple(r for r in rules if r not in indexed)
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(*(F.col(c).alias(f"c{i}") for i, c in enumerate(keep)), *_key(text), text.alias("text"))
    found = [F.array().cast("array<struct<start:int,rank:int,end:int,kind:string>>")]
    if indexed:
        rows = _with_kinds(rows, materialise(candidates(rows.select("k1", "k2", "text"), indexed)))
        found += [F.when(F.array_contains("kinds", r.kind), _found("text", r)).otherwise(found[0]) for r in indexed]
    found += [_found("text", r) for r in scanned]
    return rows.select(*(f"c{i}" for i in range(len(keep))), F.array_sort(F.concat(*found)).alias("found"))


def _with_kinds(rows: DataFrame, found: DataFrame, most: int = 100_000) -> DataFrame:
    """rows with the kinds of their texts, null for those that are no candidates. Few candidates are broadcast; else all texts
    are known with their numbers of rows, so that the copies of one are split."""
    if found.count() <= most:
        return rows.join(F.broadcast(found.drop("n")), ["k1", "k2"], "left")
    texts = rows.groupBy("k1", "k2").agg(F.count(F.lit(1)).alias("n"))
    return hot_join(rows, materialise(texts.join(found.drop("n"), ["k1", "k2"], "left")), ["k1", "k2"], "n", ["c0"])


def listed(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")


def report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Counts of the base kinds, a digest of the base spans, and all spans."""
    base = [r.kind for r in rules if r.base]
    of = lambda *kinds: F.filter("found", lambda x: x["kind"].isin(*kinds))
    counts = [F.size(of(k)).cast("long").alias(f"n_{k}") for k in base]
    return scan(docs, id_col, text_col, rules).select(id_col, *counts, F.sha2(listed(of(*base)), 256).alias("base_sha256"), listed(F.col("found")).alias("spans"))


def masked(docs: DataFrame, text_col: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """docs with every span of its texts replaced by <kind>; of overlapping spans the first counts. Null text stays null."""
    rows = _scan(docs, docs.columns, text_col, rules)
    own = F.col(f"c{docs.columns.index(text_col)}")
    start = F.struct(F.lit(0).alias("at"), F.array().cast("array<string>").alias("out"))

    def step(a: Column, x: Column) -> Column:
        piece = F.substring(own, a["at"] + 1, x["start"] - a["at"])
        done = F.struct(x["end"].alias("at"), F.concat(a["out"], F.array(piece, F.concat(F.lit("<"), x["kind"], F.lit(">")))).alias("out"))
        return F.when(x["start"] >= a["at"], done).otherwise(a)

    last = lambda a: F.concat(F.array_join(a["out"], ""), F.substring(own, a["at"] + 1, F.length(own)))
    text = F.when(F.size("found") == 0, own).otherwise(F.aggregate("found", start, step, last))
    return rows.select(*((text if c == text_col else F.col(f"c{i}")).alias(c) for i, c in enumerate(docs.columns)))
