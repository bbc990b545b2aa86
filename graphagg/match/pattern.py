"""FROM: conjunctions of path patterns and tables, as a binding table.

    match(graph, ["c -(Bought>:b)- p", "p -(<Bought.Bought>)- q"], tables={"hr": Table(df, {"c": "emp_id"})}, keep=["c", "q"])

A pattern is `source -(path)- target`. Ends are variables; one that begins with `_`, or is empty, is anonymous and only counts.
`path:e` binds the edge of a path of one step, with its attributes as e__<attribute>. `p = s -(..)- t` asks for the paths
themselves. Conjuncts share variables, and a row's multiplicity is the product of its conjuncts'. Each conjunct has a
legality flavour of its own: all shortest paths, counted, unless told otherwise; paths of one fixed length need no search and
are a chain of joins, in which what nothing reads is summed away at once.
"""

from __future__ import annotations

import itertools
import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphagg.accum.block import MU, check_tractable
from graphagg.accum.types import Feed
from graphagg.graph import Graph
from graphagg.match.paths import any_shortest, count_shortest, enumerate_paths, walks
from graphagg.pathexpr.automaton import compile_path, fixed_length, parse

SHAPE = re.compile(r"^\s*(?:(?P<path>\w+)\s*=\s*)?(?P<src>\w*)\s*-\(\s*(?P<expr>.*?)\s*(?::(?P<edge>\w+))?\s*\)-\s*(?P<dst>\w*)\s*$")
INNER = re.compile(r":\w+")
FLAVOURS = ("shortest", "reach", "any", "trail", "simple", "walk")
_fresh = itertools.count()


@dataclass(frozen=True)
class Pattern:
    src: str
    expr: str
    dst: str
    edge: str | None = None
    path: str | None = None
    under_star: bool = False

    @property
    def tree(self):
        return parse(self.expr)

    @property
    def starred(self) -> bool:
        return fixed_length(self.tree) is None


@dataclass(frozen=True)
class Table:
    """A relational table in a conjunction: on maps variables to columns; other columns become <name>__<column>."""

    df: DataFrame
    on: dict[str, str]
    residual: str | None = None
    names: dict = field(default_factory=dict)


def pattern(text: str) -> Pattern:
    if not (m := SHAPE.match(text)):
        raise ValueError(f"no pattern: {text!r}")
    src, dst = (v or f"_{next(_fresh)}" for v in (m["src"], m["dst"]))
    expr, inner = INNER.subn("", m["expr"])  # a variable inside the expression stands under a star or beside other steps
    out = Pattern(src, expr, dst, m["edge"], m["path"], inner > 0)
    if out.edge and fixed_length(out.tree) != 1:
        raise ValueError(f"{out.edge}: an edge variable binds a path of one step; split the pattern")
    return out


def classify(patterns: list[Pattern], feeds: list[Feed] = ()) -> list[str]:
    """What keeps a query out of the class in which counts may stand for paths, read off the query; empty if nothing does."""
    return check_tractable(list(feeds), any(p.path and p.starred for p in patterns), any(p.under_star for p in patterns))


def choose(p: Pattern, feeds: list[Feed] = (), flavour: str = "shortest") -> str:
    """How a conjunct is matched: "chain" for fixed lengths; "reach" where no accumulator minds copies of its inputs."""
    if flavour == "shortest" and not p.starred:
        return "chain"
    if flavour == "shortest" and feeds and all(f.acc.mu_free for f in feeds):
        return "reach"
    return flavour


def match_fixed(graph: Graph, p: Pattern, sources: DataFrame | None = None, attributes: tuple[str, ...] = ()) -> DataFrame:
    """(src, dst[, edge attributes], MU) of a pattern whose paths have one length: a lazy join for each step, partial sums in between."""
    length = fixed_length(p.tree)
    if length is None:
        raise ValueError(f"{p.expr} has no fixed length")
    dfa = compile_path(p.expr, graph.schema)
    if p.edge:
        parts = []
        for (q, i), r in dfa.delta.items():
            if q == dfa.start and r in dfa.accept:
                s = dfa.alphabet[i]
                e = graph.edges[s.type].withColumn("__a", F.col("dst" if s.direction == "in" else "src")).withColumn("__b", F.col("src" if s.direction == "in" else "dst"))
                back = e.select(*e.columns[:-2], F.col("__b").alias("__a"), F.col("__a").alias("__b")).filter("__a <> __b")
                parts += [e, back] if s.direction == "both" else [e]
        rows = parts[0]
        for more in parts[1:]:
            rows = rows.unionByName(more)
        names = [c for c in rows.columns if c not in ("src", "dst", "__a", "__b") and (not attributes or c in attributes)]
        rows = rows.select(F.col("__a").alias(p.src), F.col("__b").alias(p.dst), *(F.col(c).alias(f"{p.edge}__{c}") for c in names), F.lit(1).cast("long").alias(MU))
        return rows if sources is None else rows.join(sources.select(F.col("s").alias(p.src)), p.src, "left_semi")
    if length == 0:
        raise ValueError("a path of length 0 needs a search")
    steps = graph.traversals(dfa)
    delta = F.broadcast(graph_spark(graph).createDataFrame([(q, i, r) for (q, i), r in dfa.delta.items()], "q int, sym int, q2 int"))
    steps = steps.join(delta, "sym").groupBy("src", "dst", "q", "q2").agg(F.count(F.lit(1)).alias("m"))
    front = steps.filter(F.col("q") == dfa.start)
    front = front if sources is None else front.join(sources.select(F.col("s").alias("src")), "src", "left_semi")
    front = front.select(F.col("src").alias("s"), F.col("dst").alias("v"), F.col("q2").alias("at"), F.col("m").alias(MU))
    for _ in range(length - 1):
        moved = front.join(steps, (F.col("v") == F.col("src")) & (F.col("at") == F.col("q")))
        front = moved.groupBy("s", F.col("dst").alias("v"), F.col("q2").alias("at")).agg(F.sum(F.col(MU) * F.col("m")).alias(MU))
    return front.filter(F.col("at").isin(sorted(dfa.accept))).groupBy(F.col("s").alias(p.src), F.col("v").alias(p.dst)).agg(F.sum(MU).alias(MU))


def graph_spark(graph: Graph):
    return next(iter(graph.edges.values())).sparkSession


def vertices(graph: Graph, p: Pattern) -> DataFrame:
    """(s): where a path of the pattern can begin."""
    steps = graph.traversals(compile_path(p.expr, graph.schema))
    return steps.select(F.inline(F.array(F.struct(F.col("src").alias("s")), F.struct(F.col("dst").alias("s"))))).distinct()


def conjunct(graph: Graph, p: Pattern, how: str, sources: DataFrame | None, max_len: int | None, max_rows: int) -> DataFrame:
    """(src, dst, ..., MU) of one pattern under one flavour."""
    if how == "chain":
        return match_fixed(graph, p, sources)
    start = vertices(graph, p) if sources is None else sources
    if how in ("shortest", "reach"):
        found = count_shortest(graph, p.expr, start, max_levels=max_len, counted=how == "shortest")
    elif max_len is None:
        raise ValueError(f"{how} needs max_len on {p.expr}")
    elif how == "any":
        found = any_shortest(graph, p.expr, start, max_len).withColumn("mu", F.lit(1).cast("long"))
    elif how == "walk":
        found = walks(graph, p.expr, start, max_len).groupBy("s", "t").agg(F.sum("mu").alias("mu"))
    else:
        found = enumerate_paths(graph, p.expr, start, how, max_len, max_rows)
    paths = [F.col("path").alias(p.path)] if p.path and "path" in found.columns else []
    return found.select(F.col("s").alias(p.src), F.col("t").alias(p.dst), *paths, F.col("mu").alias(MU))


def match(graph: Graph, patterns: list[str], tables: dict[str, Table] | None = None, seeds: dict[str, DataFrame] | None = None, keep: list[str] | None = None, feeds: list[Feed] = (), flavour: str = "shortest", max_len: int | None = None, enumerate_rows: int | None = None) -> DataFrame:
    """The binding table of a conjunction: one column per variable (and edge attribute), MU, compressed to `keep`.

    seeds: vertex sets (vid) to which variables are confined. A query outside the tractable class is refused, unless
    enumerate_rows allows an enumeration of so many paths a level (then max_len bounds their length).
    """
    if flavour not in FLAVOURS:
        raise ValueError(f"flavour must be one of {FLAVOURS}")
    parts = [pattern(x) for x in patterns]
    if (reasons := classify(parts, feeds)) and flavour in ("shortest", "reach", "walk"):
        if enumerate_rows is None:
            raise ValueError("; ".join(reasons))
        flavour = "any" if any(p.path for p in parts) else "trail"
    seeds, rows = seeds or {}, None
    left = [("pattern", p) for p in parts] + [("table", (n, x)) for n, x in (tables or {}).items()]
    while left:
        # what is joined next shares a variable with what is bound already, if anything does
        bound = set(rows.columns) if rows is not None else set()
        k = next((i for i, (kind, x) in enumerate(left) if bound & (set(x[1].on) if kind == "table" else {x.src, x.dst})), 0)
        kind, x = left.pop(k)
        if kind == "table":
            name, table = x
            own = table.df.select(*(F.col(c).alias(v) for v, c in table.on.items()), *(F.col(c).alias(f"{name}__{c}") for c in table.df.columns))
            rows = own.withColumn(MU, F.lit(1).cast("long")) if rows is None else rows.join(own, list(table.on))
            rows = rows.filter(table.residual) if table.residual else rows
            continue
        sources = seeds[x.src].select(F.col("vid").alias("s")) if x.src in seeds else None
        if sources is None and rows is not None and x.src in rows.columns and x.starred:
            sources = rows.select(F.col(x.src).alias("s")).distinct()
        own = conjunct(graph, x, choose(x, feeds, flavour), sources, max_len, enumerate_rows or 5_000_000)
        if x.dst in seeds:
            own = own.join(seeds[x.dst].select(F.col("vid").alias(x.dst)), x.dst, "left_semi")
        if x.src == x.dst:
            own = own.filter(F.col(own.columns[0]) == F.col(own.columns[1]))
        dead = [c for c in own.columns if c.startswith("_") and c != MU]
        if dead:
            live = [c for c in own.columns if c not in dead and c != MU]
            own = own.groupBy(*live).agg(F.sum(MU).alias(MU))
        if rows is None:
            rows = own
        else:
            own = own.withColumnRenamed(MU, "__m")
            shared = [c for c in own.columns if c in rows.columns]
            rows = (rows.join(own, shared) if shared else rows.crossJoin(own)).withColumn(MU, F.col(MU) * F.col("__m")).drop("__m")
    return rows if keep is None else rows.groupBy(*keep).agg(F.sum(MU).alias(MU))


def compared(graph: Graph, expr: str, sources: DataFrame, t: int, max_len: int) -> DataFrame:
    """(flavour, mu) of one target under all flavours: how many paths each admits (0 if none)."""
    out = None
    for how in FLAVOURS:
        own = conjunct(graph, Pattern("s", expr, "t"), how, sources, None if how in ("shortest", "reach") else max_len, 5_000_000)
        one = own.filter(F.col("t") == t).agg(F.coalesce(F.sum(MU), F.lit(0)).alias("mu")).select(F.lit(how).alias("flavour"), "mu")
        out = one if out is None else out.union(one)
    return out
