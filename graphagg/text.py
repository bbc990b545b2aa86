"""Named, parameterised queries as text (B16, B17): a small grammar of our own over bindings and accumulators.

    query NAME ( p = DEFAULT, q, ... ) {
      from TABLE [join TABLE on EXPR] ... ;                  bindings from frames by name
      match PATH from TABLE.COLUMN [to TABLE.COLUMN] ;       or from counted shortest paths: s, t, dist and their multiplicity
      where EXPR ;
      let NAME = EXPR ;
      acc NAME = sum | min | max | avg | or | and | set | bag ( EXPR ) [per KEY, ...] ;
      post KEY, ... : NAME = EXPR ;
      if EXPR { print ... ; } [else { ... }]                 over global accumulators
      print COLUMNS [per KEY, ...] [order EXPR, ...] [limit N] to NAME ;
      return COLUMNS [per KEY, ...] [order EXPR, ...] [limit N] ;
    }

EXPR is a Spark SQL expression; $p stands for a parameter, given as a literal wherever it isn't within quotes. print names
as many outputs as are wanted, return names one RETURN. Everything is a plan; only an `if` runs a job, of one row.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphagg.accum import types as A
from graphagg.accum.block import MU, accumulate, post_accumulate
from graphagg.graph import Graph
from graphagg.match.meeting import count_to_targets
from graphagg.match.paths import count_shortest

TOKEN = re.compile(r"\s+|--[^\n]*|(?P<str>'(?:[^'\\]|\\.)*'|\"(?:[^\"\\]|\\.)*\"|`[^`]*`)|(?P<num>\d+(?:\.\d+)?(?:[eE][+-]?\d+)?)|(?P<word>\$?[A-Za-z_]\w*)|(?P<mark>.)", re.DOTALL)
ACCUMULATORS = {"sum": A.Sum, "min": A.Min, "max": A.Max, "avg": A.Avg, "or": A.Or, "and": A.And, "set": A.SetOf, "bag": A.BagOf}


class QueryError(ValueError):
    """What is wrong with a query's text, or with its call."""


@dataclass(frozen=True)
class Token:
    kind: str
    text: str
    at: int
    end: int


@dataclass
class Output:
    columns: str
    keys: tuple[str, ...]
    order: list[str]
    limit: int | None
    name: str | None


@dataclass
class Branch:
    cond: str
    then: list
    other: list


@dataclass
class Query:
    """A parsed query; call it with a graph, frames by name and arguments to get its outputs by name."""

    name: str
    params: dict[str, object]
    needed: set[str]
    tables: list[tuple[str, str | None]] = field(default_factory=list)
    match: tuple[str, tuple[str, str], tuple[str, str] | None] | None = None
    where: list[str] = field(default_factory=list)
    lets: dict[str, str] = field(default_factory=dict)
    accs: list[tuple[str, str, str, tuple[str, ...]]] = field(default_factory=list)
    posts: list[tuple[tuple[str, ...], str, str]] = field(default_factory=list)
    outputs: list = field(default_factory=list)

    def __call__(self, tables: dict[str, DataFrame], graph: Graph | None = None, **given) -> dict[str, DataFrame]:
        if unknown := given.keys() - self.params.keys():
            raise QueryError(f"{self.name}: no parameter {', '.join(sorted(unknown))}")
        if missing := self.needed - given.keys():
            raise QueryError(f"{self.name}: no argument for {', '.join(sorted(missing))}")
        args = self.params | given
        expr = lambda text: F.expr(filled(text, args))

        def table(name: str) -> DataFrame:
            if name not in tables:
                raise QueryError(f"{self.name}: no table {name}")
            return tables[name].alias(name)

        if self.match:
            path, (source, column), target = self.match
            if graph is None:
                raise QueryError(f"{self.name}: a match needs a graph")
            sources = table(source).select(F.col(column).alias("s"))
            found = count_to_targets(graph, path, sources, table(target[0]).select(F.col(target[1]).alias("t"))) if target else count_shortest(graph, path, sources)
            rows = found.withColumnRenamed("mu", MU)
        else:
            rows = table(self.tables[0][0])
        for name, on in self.tables[0 if self.match else 1 :]:
            rows = rows.join(table(name), expr(on))
        for cond in self.where:
            rows = rows.filter(expr(cond))
        for name, text in self.lets.items():
            rows = rows.withColumn(name, expr(text))
        states = accumulate(rows, [A.Feed(name, ACCUMULATORS[kind](), expr(text), key) for name, kind, text, key in self.accs]) if self.accs else {}
        for key, name, text in self.posts:
            if key not in states:
                raise QueryError(f"{self.name}: no accumulators per {key}")
            states[key] = post_accumulate(states[key], [(name, expr(text))])
        out: dict[str, DataFrame] = {}

        def emit(items) -> None:
            for item in items:
                if isinstance(item, Branch):
                    if () not in states:
                        raise QueryError(f"{self.name}: an if needs a global accumulator")
                    emit(item.then if states[()].select(expr(item.cond)).first()[0] else item.other)
                    continue
                if item.keys not in states and (self.accs or item.keys):
                    raise QueryError(f"{self.name}: no accumulators per {item.keys}")
                df = states.get(item.keys, rows)
                if item.order:
                    df = df.orderBy(*(_ordered(filled(o, args)) for o in item.order))
                if item.limit is not None:
                    df = df.limit(item.limit)
                out[item.name or "return"] = df.selectExpr(*split_commas(filled(item.columns, args)))

        emit(self.outputs)
        return out


def _ordered(text: str):
    if m := re.fullmatch(r"(.*?)\s+(asc|desc)", text.strip(), re.IGNORECASE | re.DOTALL):
        return F.expr(m[1]).desc() if m[2].lower() == "desc" else F.expr(m[1]).asc()
    return F.expr(text)


def literal(value) -> str:
    """A value as a SQL literal; text can't leave its quotes."""
    if value is None or isinstance(value, bool):
        return {None: "NULL", True: "TRUE", False: "FALSE"}[value]
    if isinstance(value, int):
        return f"({value})"
    if isinstance(value, float):
        return f"CAST('{value!r}' AS DOUBLE)" if not math.isfinite(value) else f"({value!r}D)"
    if isinstance(value, str):
        return "'" + value.replace("\\", "\\\\").replace("'", "\\'") + "'"
    raise QueryError(f"no literal for a parameter of type {type(value).__name__}")


def scan(text: str) -> list[Token]:
    return [Token(m.lastgroup, m[0], m.start(), m.end()) for m in TOKEN.finditer(text) if m.lastgroup]


def filled(text: str, args: dict[str, object]) -> str:
    """text with its parameters as literals."""
    out, at = [], 0
    for t in scan(text):
        if t.kind == "word" and t.text[0] == "$":
            if t.text[1:] not in args:
                raise QueryError(f"no parameter {t.text}")
            out += [text[at : t.at], literal(args[t.text[1:]])]
            at = t.end
    return "".join([*out, text[at:]])


def split_commas(text: str) -> list[str]:
    """The parts of a list; commas within parentheses don't count."""
    out, depth, at = [], 0, 0
    for t in scan(text):
        depth += (t.text in "([") - (t.text in ")]") if t.kind == "mark" else 0
        if t.text == "," and not depth:
            out.append(text[at : t.at])
            at = t.end
    return [x.strip() for x in [*out, text[at:]]]


class Parser:
    def __init__(self, text: str):
        self.text, self.tokens, self.i = text, scan(text), 0

    def fail(self, what: str):
        t = self.peek()
        line = self.text.count("\n", 0, t.at if t else len(self.text)) + 1
        raise QueryError(f"line {line}: {what}, not {t.text if t else 'the end'!r}")

    def peek(self) -> Token | None:
        return self.tokens[self.i] if self.i < len(self.tokens) else None

    def take(self, *texts: str) -> str | None:
        if (t := self.peek()) and t.kind != "str" and t.text.lower() in texts:
            self.i += 1
            return t.text.lower()
        return None

    def need(self, *texts: str) -> str:
        return self.take(*texts) or self.fail(f"expected {' or '.join(texts)}")

    def name(self) -> str:
        if (t := self.peek()) and t.kind == "word" and t.text[0] != "$":
            self.i += 1
            return t.text
        self.fail("expected a name")

    def names(self) -> tuple[str, ...]:
        out = [self.name()]
        while self.take(","):
            out.append(self.name())
        return tuple(out)

    def until(self, *stops: str) -> str:
        """Raw text up to one of the stops outside parentheses, which is left."""
        first, depth = self.peek(), 0
        while (t := self.peek()) and (depth or t.kind == "str" or t.text.lower() not in stops):
            depth += (t.text in "([") - (t.text in ")]") if t.kind == "mark" else 0
            self.i += 1
        if t is None or first is t:
            self.fail(f"expected an expression and then {' or '.join(stops)}")
        return self.text[first.at : self.tokens[self.i - 1].end]

    def value(self):
        sign = -1 if self.take("-") else 1
        t = self.peek()
        self.i += 1
        if t and t.kind == "num":
            return sign * (int(t.text) if t.text.isdigit() else float(t.text))
        if t and t.kind == "str" and t.text[0] != "`":
            return re.sub(r"\\(.)", r"\1", t.text[1:-1])
        if t and t.text.lower() in ("true", "false", "null"):
            return {"true": True, "false": False, "null": None}[t.text.lower()]
        self.i -= 1
        self.fail("expected a literal")

    def query(self) -> Query:
        self.need("query")
        name, params, needed = self.name(), {}, set()
        self.need("(")
        while not self.take(")"):
            p = self.name()
            if p in params:
                self.fail(f"parameter {p} is given twice")
            params[p] = self.value() if self.take("=") else needed.add(p)
            if not self.take(","):
                self.need(")")
                break
        q = Query(name, params, needed)
        self.need("{")
        while not self.take("}"):
            self.statement(q, q.outputs)
        if not q.tables and not q.match:
            self.fail("expected a from or a match")
        if not q.outputs:
            self.fail("expected an output")
        return q

    def statement(self, q: Query, outputs: list) -> None:
        word = self.need("from", "match", "where", "let", "acc", "post", "if", "print", "return")
        if outputs is not q.outputs and word not in ("if", "print", "return"):
            self.fail(f"{word} can't stand under an if; expected print or return")
        if word == "if":
            cond = self.until("{")
            q_then = self.block(q)
            outputs.append(Branch(cond, q_then, self.block(q) if self.take("else") else []))
            return
        getattr(self, f"on_{word}")(q, *([outputs] if word in ("print", "return") else []))
        self.need(";")

    def block(self, q: Query) -> list:
        out: list = []
        self.need("{")
        while not self.take("}"):
            self.statement(q, out)
        return out

    def on_from(self, q: Query) -> None:
        q.tables.append((self.name(), None))
        if len(q.tables) > 1:
            self.fail("expected one from")
        self.joins(q)

    def joins(self, q: Query) -> None:
        while self.take("join"):
            name = self.name()
            self.need("on")
            q.tables.append((name, self.until("join", ";")))

    def on_match(self, q: Query) -> None:
        if q.tables:
            self.fail("expected a from or a match, not both")
        path, ends = self.until("from"), []
        self.need("from")
        ends.append(self.place())
        if self.take("to"):
            ends.append(self.place())
        q.match = (path, ends[0], ends[1] if len(ends) > 1 else None)
        self.joins(q)

    def place(self) -> tuple[str, str]:
        table = self.name()
        self.need(".")
        return table, self.name()

    def on_where(self, q: Query) -> None:
        q.where.append(self.until(";"))

    def on_let(self, q: Query) -> None:
        name = self.name()
        self.need("=")
        q.lets[name] = self.until(";")

    def on_acc(self, q: Query) -> None:
        name = self.name()
        self.need("=")
        kind = self.need(*ACCUMULATORS)
        self.need("(")
        value = self.until(")")
        self.need(")")
        q.accs.append((name, kind, value, self.names() if self.take("per") else ()))

    def on_post(self, q: Query) -> None:
        key = self.names() if not self.take(":") else ()
        if key:
            self.need(":")
        name = self.name()
        self.need("=")
        q.posts.append((key, name, self.until(";")))

    def on_print(self, q: Query, outputs: list) -> None:
        self.output(outputs, named=True)

    def on_return(self, q: Query, outputs: list) -> None:
        self.output(outputs, named=False)

    def output(self, outputs: list, named: bool) -> None:
        stops = ("per", "order", "limit", ";") if not named else ("per", "order", "limit", "to")
        columns = self.until(*stops)
        keys = self.names() if self.take("per") else ()
        order = split_commas(self.until("limit", "to", ";")) if self.take("order") else []
        limit = self.value() if self.take("limit") else None
        if limit is not None and (not isinstance(limit, int) or limit < 0):
            self.fail("expected a limit of rows")
        if named:
            self.need("to")
        outputs.append(Output(columns, keys, order, limit, self.name() if named else None))


def parse_query(text: str) -> Query:
    p = Parser(text)
    q = p.query()
    if p.peek():
        p.fail("expected the end")
    return q


class Library:
    """Queries by name."""

    def __init__(self):
        self.known: dict[str, Query] = {}

    def define(self, text: str) -> Query:
        q = parse_query(text)
        if q.name in self.known:
            raise QueryError(f"{q.name} is defined already")
        self.known[q.name] = q
        return q

    def run(self, name: str, tables: dict[str, DataFrame], graph: Graph | None = None, **args) -> dict[str, DataFrame]:
        if name not in self.known:
            raise QueryError(f"no query {name}")
        return self.known[name](tables, graph, **args)
