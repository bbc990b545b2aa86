"""Programs of blocks that share accumulators.

A program declares vertex accumulators (one value per vertex) and global ones (one value per query), with their types and
initial values, and runs blocks over binding tables. A block reads the state that stands when it begins, and only that; what it
feeds or assigns is in the next state (snapshot semantics). Inputs enter the state that is there by the accumulator's own
merge. Vertices without a state have the initial value. State frames are written to shared storage at the end of each block,
and nothing but global values comes to the driver.
"""

from __future__ import annotations

import contextlib
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, NumericType

from graphagg.accum.block import MU, accumulate
from graphagg.accum.types import Acc, And, Avg, Feed, Or, Sum
from graphagg.lineage import materialise


@dataclass(frozen=True)
class Vertex:
    """A declaration: every vertex has an accumulator of this name; init is its value before any input."""

    name: str
    acc: Acc
    init: object = None


@dataclass(frozen=True)
class Glob:
    """A declaration: the query has one accumulator of this name."""

    name: str
    acc: Acc
    init: object = None


@dataclass(frozen=True)
class Into:
    """`+=`: the accumulator `name` of the vertex in column `var` (a global one: var None) gets value, once per binding."""

    var: str | None
    name: str
    value: Column


@dataclass(frozen=True)
class Let:
    """`=`: the accumulator's state becomes value. Bindings that assign one vertex different values are an error."""

    var: str | None
    name: str
    value: Column


def feed(var: str | None, name: str, value: Column) -> Into:
    return Into(var, name, value)


def assign(var: str | None, name: str, value: Column) -> Let:
    return Let(var, name, value)


def at(var: str, name: str) -> Column:
    """What the accumulator of the vertex in `var` shows; the block must read it."""
    return F.col(f"{var}__{name}")


def prev(name: str) -> Column:
    """In POST statements: what the accumulator had when the block began."""
    return F.col(f"{name}__prev")


def _literal(value) -> Column:
    """A state on the driver as a column: structs and arrays of them, too."""
    if isinstance(value, Row):
        return F.struct(*(_literal(v).alias(k) for k, v in value.asDict().items()))
    if isinstance(value, list) and any(isinstance(v, (Row, list)) for v in value):
        return F.array(*map(_literal, value))
    return F.lit(value)


@dataclass
class Program:
    spark: SparkSession
    declared: dict[str, Vertex | Glob] = field(default_factory=dict)
    states: dict[str, DataFrame] = field(default_factory=dict)  # of a vertex accumulator: (vid, name)
    globals: dict[str, object] = field(default_factory=dict)  # states, as Python values
    outputs: dict[str, DataFrame] = field(default_factory=dict)

    def declare(self, *what: Vertex | Glob) -> "Program":
        for d in what:
            if d.name in self.declared:
                raise ValueError(f"{d.name} is declared twice")
            if not isinstance(d.acc, Acc):
                raise TypeError(f"{d.name}: {d.acc!r} is no accumulator")
            self.declared[d.name] = d
        return self

    @contextlib.contextmanager
    def scope(self, *what: Vertex | Glob):
        """Accumulators of some blocks only: they are gone at the end."""
        self.declare(*what)
        try:
            yield self
        finally:
            for d in what:
                for held in (self.declared, self.states, self.globals):
                    held.pop(d.name, None)

    def value(self, name: str):
        """What a global accumulator shows: its initial value, or None, before any input."""
        d = self._known(name, Glob)
        if name not in self.globals:
            return d.init
        row = self._one({name: self.globals[name]})
        return row.select(d.acc.finish(F.col(name)).alias("x")).first()[0] if type(d.acc).finish is not Acc.finish else self.globals[name]

    def state(self, name: str) -> DataFrame:
        """(vid, name) with what a vertex accumulator shows, of the vertices that have a state."""
        d = self._known(name, Vertex)
        if name not in self.states:
            raise KeyError(f"no vertex has a state of {name}")
        return self.states[name].select("vid", d.acc.finish(F.col(name)).alias(name))

    def read(self, bindings: DataFrame, var: str, *names: str) -> DataFrame:
        """bindings with what the accumulators of the vertices in `var` show, as <var>__<name>."""
        for name in names:
            d, shown = self._known(name, Vertex), f"{var}__{name}"
            if name in self.states:
                own = self.state(name).select(F.col("vid").alias("__vid"), F.col(name).alias(shown))
                bindings = bindings.join(own, F.col(var) == F.col("__vid"), "left").drop("__vid")
                if d.init is not None:
                    bindings = bindings.withColumn(shown, F.coalesce(shown, F.lit(d.init)))
            else:
                bindings = bindings.withColumn(shown, F.lit(d.init))
        return bindings

    def block(self, bindings: DataFrame, accum: list[Into | Let], lets: dict[str, Column] | None = None, where: Column | str | None = None, reads: dict[str, list[str]] | None = None, post: dict[str, list[Into | Let]] | None = None, ordered: bool = False) -> DataFrame:
        """Runs a block, and returns its bindings with what they read. ACCUM statements run once per binding, POST statements of a
        variable once per vertex that it is bound to, in order, after them. ordered=True admits accumulators that depend on the order of inputs."""
        for var, names in (reads or {}).items():
            bindings = self.read(bindings, var, *names)
        rows = bindings.filter(where) if where is not None else bindings
        for name, value in (lets or {}).items():
            rows = rows.withColumn(name, value)
        ordered = ordered and MU not in rows.columns  # where counts stand for paths there is no order of inputs
        self._accum(rows, accum, ordered)
        for var, statements in (post or {}).items():
            self._post(rows, var, statements, ordered)
        return rows

    def vertices(self, bindings: DataFrame, var: str) -> DataFrame:
        """A vertex set, (vid): what `var` is bound to. It serves as the source of another block's pattern."""
        return materialise(bindings.select(F.col(var).alias("vid")).distinct())

    def while_(self, cond: Callable[["Program", int], bool], limit: int, body: Callable[["Program"], object]) -> int:
        """Repeats body while cond holds on global values, `limit` times at most. Returns how often it ran."""
        n = 0
        while n < limit and cond(self, n):
            body(self)
            n += 1
        return n

    def if_(self, cond: Callable[["Program"], bool], then: Callable[["Program"], object], otherwise: Callable[["Program"], object] | None = None):
        return then(self) if cond(self) else otherwise(self) if otherwise else None

    def into(self, name: str, out: DataFrame, view: bool = False) -> DataFrame:
        """An output table, also as a view of the session if asked."""
        self.outputs[name] = out
        if view:
            out.createOrReplaceTempView(name)
        return out

    def print_(self, *names: str) -> DataFrame:
        """What global accumulators show, as one row."""
        return self._one({n: self.value(n) for n in names})

    def _known(self, name: str, kind: type) -> Vertex | Glob:
        if not isinstance(d := self.declared.get(name), kind):
            raise KeyError(f"{name} is not declared as {'a vertex' if kind is Vertex else 'a global'} accumulator")
        return d

    def _one(self, values: dict) -> DataFrame:
        return self.spark.range(1).select(*(_literal(v).alias(k) for k, v in values.items()))

    def _checked(self, rows: DataFrame, s: Into | Let) -> Acc:
        acc = self._known(s.name, Vertex if s.var else Glob).acc
        if isinstance(s, Into):
            kind = rows.select(s.value.alias("x")).schema["x"].dataType
            if isinstance(acc, (Sum, Avg)) and not isinstance(kind, NumericType) or isinstance(acc, (Or, And)) and not isinstance(kind, BooleanType):
                raise TypeError(f"{s.name}: {type(acc).__name__} takes no {kind.simpleString()}")
        return acc

    def _accum(self, rows: DataFrame, statements: list[Into | Let], ordered: bool) -> None:
        accs = [self._checked(rows, s) for s in statements]
        inputs = [Feed(f"f{i}", a, s.value, (s.var,) if s.var else ()) for i, (s, a) in enumerate(zip(statements, accs, strict=True)) if isinstance(s, Into)]
        new = accumulate(rows, inputs, finished=False, ordered=ordered) if inputs else {}
        # all states are computed from what stood before, then all are exchanged at once
        later, values = dict(self.states), dict(self.globals)
        for i, (s, acc) in enumerate(zip(statements, accs, strict=True)):
            if isinstance(s, Into):
                own = new[(s.var,) if s.var else ()]
                if s.var:
                    got = own.select(F.col(s.var).alias("vid"), F.col(f"f{i}").alias(s.name)).filter("vid IS NOT NULL")
                    later[s.name] = self._merged(s.name, acc, later.get(s.name), got)
                else:
                    values[s.name] = self._folded(s.name, acc, values, own.select(F.col(f"f{i}").alias(s.name)))
            else:
                key = [F.col(s.var).alias("vid")] if s.var else []
                got = rows.select(*key, s.value.alias("x")).groupBy(*(["vid"] if s.var else [])).agg(F.min("x").alias(s.name), F.max("x").alias("__most"))
                got = materialise(got)
                if not got.filter(~F.col(s.name).eqNullSafe(F.col("__most"))).isEmpty():
                    raise ValueError(f"bindings assign {s.name} different values")
                if s.var:
                    later[s.name] = self._replaced(s.name, later.get(s.name), got.select("vid", s.name))
                else:
                    values[s.name] = got.first()[0]
        self.states, self.globals = {n: df if df is self.states.get(n) else materialise(df) for n, df in later.items()}, values

    def _post(self, rows: DataFrame, var: str, statements: list[Into | Let], ordered: bool) -> None:
        named = [n for n, d in self.declared.items() if isinstance(d, Vertex)]
        domain = self.read(rows.select(F.col(var).alias("vid")).filter("vid IS NOT NULL").distinct(), "vid", *named)
        for n in named:
            domain = domain.withColumnRenamed(f"vid__{n}", n).withColumn(f"{n}__prev", F.col(n))
        changed, globs = [], []
        for s in statements:
            if s.var:
                acc = self._known(s.name, Vertex).acc
                if isinstance(s, Into):
                    old = F.col(s.name)
                    domain = domain.withColumn(s.name, F.when(old.isNull(), s.value).otherwise(acc.merge(old, s.value)))
                else:
                    domain = domain.withColumn(s.name, s.value)
                changed.append(s.name)
            else:
                name = f"__g{len(globs)}"
                domain = domain.withColumn(name, s.value)  # as it stands at this statement
                globs.append((s, name))
        domain = materialise(domain)
        inputs = [Feed(name, self._checked(domain, s), F.col(name)) for s, name in globs if isinstance(s, Into)]
        if inputs:
            states = accumulate(domain, inputs, finished=False, ordered=ordered)[()]
            for s, name in globs:
                self.globals[s.name] = self._folded(s.name, self._known(s.name, Glob).acc, self.globals, states.select(F.col(name).alias(s.name)))
        for n in dict.fromkeys(changed):
            self.states[n] = materialise(self._replaced(n, self.states.get(n), domain.select("vid", n)))

    def _merged(self, name: str, acc: Acc, old: DataFrame | None, got: DataFrame) -> DataFrame:
        init = self.declared[name].init
        if old is None:
            return got if init is None else got.select("vid", F.when(F.col(name).isNull(), F.lit(init)).otherwise(acc.merge(F.lit(init), F.col(name))).alias(name))
        new = got.select(F.col("vid").alias("__vid"), F.col(name).alias("__new"))
        before = F.col(name) if init is None else F.coalesce(F.col(name), F.lit(init))
        both = old.join(new, F.col("vid") == F.col("__vid"), "full")
        return both.select(F.coalesce("vid", "__vid").alias("vid"), F.when(F.col("__new").isNull(), before).when(before.isNull(), F.col("__new")).otherwise(acc.merge(before, F.col("__new"))).alias(name))

    @staticmethod
    def _replaced(name: str, old: DataFrame | None, got: DataFrame) -> DataFrame:
        if old is None:
            return got
        return old.join(got.select("vid"), "vid", "left_anti").unionByName(got)

    def _folded(self, name: str, acc: Acc, values: dict, got: DataFrame):
        before = values.get(name, self.declared[name].init)
        if before is None:
            return got.first()[0]
        return got.select(F.when(F.col(name).isNull(), _literal(before)).otherwise(acc.merge(_literal(before), F.col(name)))).first()[0]

    def count(self, bindings: DataFrame) -> DataFrame:
        """How many matches a binding table stands for, one row."""
        return bindings.agg((F.sum(MU) if MU in bindings.columns else F.count(F.lit(1))).alias("n"))
