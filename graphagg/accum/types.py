"""Accumulators: typed containers that fold inputs, each with the rule by which mu equal inputs enter at once.

An accumulator says how a column of inputs and a column of multiplicities become one state, so that a compressed binding
table is never expanded; how two states become one, so that inputs enter a state that is there already; and how a state is
shown. Flags: order_free (the combiner is commutative and associative), mu_free (copies of an input change nothing),
tractable (allowed where counts stand for paths).

Most states are one partial aggregate. Bags, heaps and what is nested in maps, arrays and tuples need more than one level of
grouping (`levels`): inputs are grouped by their value, cut to the capacity, or grouped by their key before anything is
gathered, so that a state never holds more than it shows.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

VALUE, MULT, SALTS = "__value", "__mult", 64


@dataclass(frozen=True)
class Acc:
    order_free = True
    mu_free = False
    levels = False

    @property
    def tractable(self) -> bool:
        return self.order_free

    def state(self, value: Column, mu: Column) -> Column:
        """The state of a group, as an aggregate."""
        raise NotImplementedError

    def merge(self, a: Column, b: Column) -> Column:
        """One state of two, neither null."""
        raise NotImplementedError

    def finish(self, state: Column) -> Column:
        return state

    def fold(self, value: Column, mu: Column) -> Column:
        return self.finish(self.state(value, mu))

    def evaluate(self, rows: DataFrame, keys: list[str]) -> DataFrame:
        """keys and VALUE, the state, from rows (keys, VALUE, MULT)."""
        return rows.groupBy(*keys).agg(self.state(F.col(VALUE), F.col(MULT)).alias(VALUE))


class Sum(Acc):
    def state(self, value, mu):
        return F.sum(value * mu)

    def merge(self, a, b):
        return a + b


class Avg(Acc):
    """The state is (sum, number of inputs): averages are never averaged."""

    def state(self, value, mu):
        return F.struct(F.sum(value * mu).alias("sum"), F.sum(F.when(value.isNotNull(), mu)).alias("n"))

    def merge(self, a, b):
        both = lambda k: F.when(a[k].isNull(), b[k]).when(b[k].isNull(), a[k]).otherwise(a[k] + b[k]).alias(k)
        return F.struct(both("sum"), both("n"))

    def finish(self, state):
        return state["sum"] / state["n"]


class Min(Acc):
    mu_free = True

    def state(self, value, mu):
        return F.min(value)

    def merge(self, a, b):
        return F.least(a, b)


class Max(Acc):
    mu_free = True

    def state(self, value, mu):
        return F.max(value)

    def merge(self, a, b):
        return F.greatest(a, b)


class Or(Acc):
    mu_free = True

    def state(self, value, mu):
        return F.coalesce(F.bool_or(value), F.lit(False))

    def merge(self, a, b):
        return a | b


class And(Acc):
    mu_free = True

    def state(self, value, mu):
        return F.coalesce(F.bool_and(value), F.lit(True))

    def merge(self, a, b):
        return a & b


class SetOf(Acc):
    mu_free = True

    def state(self, value, mu):
        return F.array_sort(F.collect_set(value))

    def merge(self, a, b):
        return F.array_sort(F.array_union(a, b))


class BagOf(Acc):
    """Sorted (value, n) entries: inputs are counted by value before they are gathered."""

    levels = True

    def evaluate(self, rows, keys):
        counted = rows.filter(F.col(VALUE).isNotNull()).groupBy(*keys, VALUE).agg(F.sum(MULT).alias("n"))
        return counted.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct(F.col(VALUE).alias("value"), "n"))).alias(VALUE))

    def merge(self, a, b):
        both = F.map_zip_with(F.map_from_entries(a), F.map_from_entries(b), lambda k, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))
        return F.array_sort(F.transform(F.map_entries(both), lambda e: F.struct(e["key"].alias("value"), e["value"].alias("n"))))


@dataclass(frozen=True)
class ListOf(Acc):
    """Inputs in the order of a given column, without which a list would depend on how rows are dealt."""

    order_by: str = ""
    order_free = False

    def state(self, value, mu):
        if not self.order_by:
            raise ValueError("a list needs order_by")
        return F.array_sort(F.collect_list(F.struct(F.col(self.order_by).alias("k"), value.alias("v"), mu.alias("n"))))

    def merge(self, a, b):
        return F.array_sort(F.concat(a, b))

    def finish(self, state):
        return F.flatten(F.transform(state, lambda x: F.array_repeat(x["v"], x["n"].cast("int"))))


@dataclass(frozen=True)
class Concat(ListOf):
    sep: str = ""

    def state(self, value, mu):
        return ListOf.state(self, value.cast("string"), mu)

    def finish(self, state):
        return F.array_join(ListOf.finish(self, state), self.sep)


@dataclass(frozen=True)
class Heap(Acc):
    """The `capacity` first structs by their fields; order them by negating what should descend. A task keeps no more than
    that of a key, and a key's inputs are first cut in SALTS parts, so that one of many inputs (or none) is no task's own."""

    capacity: int = 10
    levels = True

    def evaluate(self, rows, keys):
        copies = F.least(F.col(MULT), F.lit(self.capacity)).cast("int")
        rows = rows.filter(F.col(VALUE).isNotNull()).withColumn("__salt", F.pmod(F.xxhash64(VALUE), F.lit(SALTS)))
        for part in ([*keys, "__salt"], keys):
            order = Window.partitionBy(*part).orderBy(VALUE)
            rows = rows.withColumn("__n", F.row_number().over(order)).filter(F.col("__n") <= self.capacity).drop("__n")
        return rows.groupBy(*keys).agg(F.slice(F.array_sort(F.flatten(F.collect_list(F.array_repeat(VALUE, copies)))), 1, self.capacity).alias(VALUE))

    def merge(self, a, b):
        return F.slice(F.array_sort(F.concat(a, b)), 1, self.capacity)


@dataclass(frozen=True)
class MapOf(Acc):
    """A map whose inputs are structs (k, v): v goes to the inner accumulator of key k. Inner maps nest."""

    inner: Acc = field(default_factory=Max)
    levels = True

    @property
    def order_free(self):
        return self.inner.order_free

    @property
    def mu_free(self):
        return self.inner.mu_free

    def evaluate(self, rows, keys):
        key = f"__k{len(keys)}"
        inner = self.inner.evaluate(rows.select(*keys, F.col(f"{VALUE}.k").alias(key), F.col(f"{VALUE}.v").alias(VALUE), MULT), [*keys, key])
        inner = inner.filter(F.col(key).isNotNull())
        return inner.groupBy(*keys).agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct(F.col(key).alias("k"), F.col(VALUE).alias("v"))))).alias(VALUE))

    def merge(self, a, b):
        return F.map_zip_with(a, b, lambda k, x, y: F.when(x.isNull(), y).when(y.isNull(), x).otherwise(self.inner.merge(x, y)))

    def finish(self, state):
        return F.transform_values(state, lambda k, v: self.inner.finish(v))


@dataclass(frozen=True)
class ArrayOf(MapOf):
    """Positions 0 to size - 1, each with an inner accumulator; inputs are structs (k, v) with the position k."""

    size: int = 1

    def finish(self, state):
        return F.transform(F.sequence(F.lit(0), F.lit(self.size - 1)), lambda i: self.inner.finish(F.try_element_at(state, i)))


@dataclass(frozen=True)
class TupleOf(Acc):
    """Several accumulators side by side; inputs are structs with a field for each."""

    parts: tuple[tuple[str, Acc], ...] = ()
    levels = True

    @property
    def order_free(self):
        return all(a.order_free for _, a in self.parts)

    @property
    def mu_free(self):
        return all(a.mu_free for _, a in self.parts)

    def evaluate(self, rows, keys):
        plain = [F.struct(*(a.state(F.col(f"{VALUE}.{n}"), F.col(MULT)).alias(n) for n, a in self.parts if not a.levels)).alias("__plain")]
        if not any(a.levels for _, a in self.parts):
            return rows.groupBy(*keys).agg(plain[0].alias(VALUE))
        out = rows.groupBy(*keys).agg(*plain) if any(not a.levels for _, a in self.parts) else rows.select(*keys).distinct()
        for n, a in self.parts:
            if a.levels:
                own = a.evaluate(rows.select(*keys, F.col(f"{VALUE}.{n}").alias(VALUE), MULT), keys)
                out = joined(out, own.withColumnRenamed(VALUE, f"__{n}"), keys)
        return out.select(*keys, F.struct(*(F.col(f"__{n}" if a.levels else f"__plain.{n}").alias(n) for n, a in self.parts)).alias(VALUE))

    def merge(self, a, b):
        one = lambda n, acc: F.when(a[n].isNull(), b[n]).when(b[n].isNull(), a[n]).otherwise(acc.merge(a[n], b[n]))
        return F.struct(*(one(n, acc).alias(n) for n, acc in self.parts))

    def finish(self, state):
        return F.struct(*(a.finish(state[n]).alias(n) for n, a in self.parts))


def grouped(**parts: Acc) -> MapOf:
    """A GroupBy accumulator: a map from group keys (a struct) to a tuple of nested accumulators."""
    return MapOf(TupleOf(tuple(parts.items())))


@dataclass(frozen=True)
class User(Acc):
    """An accumulator of one's own: how inputs and multiplicities are aggregated, how states merge, what is shown, and its flags."""

    how: object = None
    both: object = None
    shown: object = None
    commutative: bool = True

    @property
    def tractable(self):
        return self.commutative

    def state(self, value, mu):
        return self.how(value, mu)

    def merge(self, a, b):
        if self.both is None:
            raise ValueError("this accumulator has no rule to merge states")
        return self.both(a, b)

    def finish(self, state):
        return self.shown(state) if self.shown else state


def joined(a: DataFrame, b: DataFrame, keys: list[str], how: str = "left") -> DataFrame:
    """a with the columns of b, one row per key in each, null keys equal."""
    if not keys:
        return a.crossJoin(b)  # a single row each
    names = {k: f"__j{i}" for i, k in enumerate(keys)}
    b = b.withColumnsRenamed(names)
    same = [F.col(k).eqNullSafe(F.col(n)) for k, n in names.items()]
    return a.join(b, same, how).drop(*names.values())


@dataclass(frozen=True)
class Feed:
    """acc `name` of each vertex in `key` (a column name, several for GroupBy, none for a global one) gets `value`."""

    name: str
    acc: Acc
    value: Column
    key: tuple[str, ...] = field(default_factory=tuple)
