"""Query blocks: bindings, filter, one ACCUM pass into many accumulators, POST_ACCUM per vertex.

Snapshot semantics come for free: an ACCUM pass reads frames that it never changes and makes new ones.
"""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type
from pyspark.sql.types import IntegerType, StructField, StructType

from graphagg.accum.types import MULT, VALUE, Feed, Max, Min, Sum, joined
from graphagg.lineage import materialise

MU = "__mu"
#: Partial states that a task of the single pass holds at most before it hands them on.
PARTIALS = 200_000


def compress(bindings: DataFrame, names: list[str]) -> DataFrame:
    """Distinct bindings of `names` with their multiplicity: what no clause reads is folded into it."""
    mu = F.sum(MU) if MU in bindings.columns else F.count(F.lit(1))
    return bindings.groupBy(*names).agg(mu.alias(MU))


def expand(bindings: DataFrame) -> DataFrame:
    """The naive reading: mu copies of each binding."""
    return bindings.withColumn("__copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col(MU)))).drop("__copy", MU)


def check_tractable(feeds: list[Feed], starred_path_variable: bool = False, variable_under_star: bool = False) -> list[str]:
    """What keeps a block out of the class in which counts may stand for paths; empty if nothing does."""
    out = [f"{f.name}: the result depends on the order of inputs" for f in feeds if not f.acc.tractable]
    return out + ["a path variable on a starred pattern"] * starred_path_variable + ["a variable under a star"] * variable_under_star


#: How multiplicities are counted: exactly in 64 or 128 bits (both end with an error beyond), or as doubles.
MU_TYPES = ("bigint", "decimal(38,0)", "double")


def accumulate(bindings: DataFrame, feeds: list[Feed], lets: dict[str, Column] | None = None, where: str | None = None, strategy: str = "shared", mu_type: str = "bigint", finished: bool = True, ordered: bool = True) -> dict[tuple[str, ...], DataFrame]:
    """One pass: a state frame per key, with a column for each accumulator that is fed by that key.

    shared: the narrow projection of the bindings is written once and aggregated per key. lattice: sums are first taken over
    all keys together, which every state is then rolled up from. tagged: each binding becomes a row per key, and a single
    aggregate by (tag, key) makes all states (sums only). arrow: one pass over the bindings in which each task keeps partial
    states of all accumulators (sums, minima, maxima). ordered=False refuses accumulators that depend on the order of inputs, as
    programs and patterns do wherever counts stand for paths. finished=False gives states, not what they show.
    """
    if not ordered and (reasons := check_tractable(feeds)):
        raise ValueError("; ".join(reasons))
    if mu_type not in MU_TYPES:
        raise ValueError(f"mu_type must be one of {MU_TYPES}")
    rows = bindings.filter(where) if where else bindings
    for name, value in (lets or {}).items():
        rows = rows.withColumn(name, value)
    mu = F.col(MU).cast(mu_type) if MU in bindings.columns else F.lit(1).cast("long")
    keys = list(dict.fromkeys(f.key for f in feeds))
    values = {f.name: f.value for f in feeds}
    narrow = rows.select(*sorted({k for key in keys for k in key}), *(v.alias(f"in_{n}") for n, v in values.items()), mu.alias(MU), *(f.acc.order_by for f in feeds if getattr(f.acc, "order_by", "")))
    if strategy == "arrow":
        return single_pass(narrow, feeds, keys)
    if strategy != "shared" and not all(isinstance(f.acc, Sum) for f in feeds):
        raise ValueError(f"strategy {strategy} takes sums only")
    if strategy == "tagged":
        one = [F.struct(F.lit(i).alias("tag"), F.to_json(F.struct(*key)).alias("key") if key else F.lit("{}").alias("key"), *(F.when(F.lit(f.key == key), F.col(f"in_{f.name}") * F.col(MU)).alias(f.name) for f in feeds)) for i, key in enumerate(keys)]
        every = materialise(narrow.select(F.inline(F.array(*one))).groupBy("tag", "key").agg(*(F.sum(f.name).alias(f.name) for f in feeds)))
        out = {}
        for i, key in enumerate(keys):
            schema = ", ".join(f"`{k}` {narrow.schema[k].dataType.simpleString()}" for k in key)
            own = every.filter(F.col("tag") == i).select(*([F.from_json("key", schema).alias("k")] if key else []), *(f.name for f in feeds if f.key == key))
            out[key] = own.select(*(F.col(f"k.{k}").alias(k) for k in key), *(f.name for f in feeds if f.key == key))
        return out
    if strategy == "lattice":
        finest = sorted({k for key in keys for k in key})
        base = narrow.groupBy(*finest).agg(*(F.sum(F.col(f"in_{n}") * F.col(MU)).alias(f"in_{n}") for n in values)).withColumn(MU, F.lit(1).cast("long"))
    else:
        base = narrow
    base = materialise(base) if len(keys) > 1 else base
    show = lambda f, x: (f.acc.finish(x) if finished else x).alias(f.name)
    out = {}
    for key in keys:
        plain, levels = ([f for f in feeds if f.key == key and f.acc.levels is x] for x in (False, True))
        states = base.groupBy(*key).agg(*(show(f, f.acc.state(F.col(f"in_{f.name}"), F.col(MU))) for f in plain)) if plain else base.select(*key).distinct() if key else None
        for f in levels:
            own = f.acc.evaluate(base.select(*key, F.col(f"in_{f.name}").alias(VALUE), F.col(MU).alias(MULT)), list(key)).select(*key, show(f, F.col(VALUE)))
            states = own if states is None else joined(states, own, list(key))
        out[key] = states
    return out


def single_pass(narrow: DataFrame, feeds: list[Feed], keys: list[tuple[str, ...]], most: int = PARTIALS) -> dict[tuple[str, ...], DataFrame]:
    """The states of all keys from one pass: partial states per task, handed on whenever more than `most` are held, then
    merged by key. Partial states of keys with many distinct values are as many as the rows, like those of any partial aggregate."""
    merge = {Sum: ("sum", F.sum), Min: ("min", F.min), Max: ("max", F.max)}
    if unknown := [f.name for f in feeds if type(f.acc) not in merge]:
        raise ValueError(f"the single pass takes sums, minima and maxima only, not {unknown}")
    rows = narrow.select(*(c for c in narrow.columns if not c.startswith("in_") and c != MU), *((F.col(f"in_{f.name}") * F.col(MU) if isinstance(f.acc, Sum) else F.col(f"in_{f.name}")).alias(f"in_{f.name}") for f in feeds))
    finest = sorted({k for key in keys for k in key})
    # a sum has the type that Spark gives it; a task's partial sum is one, too
    types = rows.agg(*(merge[type(f.acc)][1](f"in_{f.name}").alias(f.name) for f in feeds)).schema
    fields = [StructField("__tag", IntegerType()), *(StructField(k, rows.schema[k].dataType) for k in finest), *(StructField(f.name, types[f.name].dataType) for f in feeds)]
    schema = StructType(fields)
    target = pa.schema([pa.field(f.name, to_arrow_type(f.dataType)) for f in fields])
    how = {f.name: merge[type(f.acc)][0] for f in feeds}
    own = {key: [f.name for f in feeds if f.key == key] for key in keys}

    def folded(table: pa.Table, key: tuple[str, ...], given: str) -> pa.Table:
        got = table.group_by(list(key)).aggregate([(given + n, how[n]) for n in own[key]])
        names = [*key, *own[key]]
        return got.select([*key, *(f"{given}{n}_{how[n]}" for n in own[key])]).rename_columns(names)

    def run(batches):
        held = {key: [] for key in keys}

        def handed_on(i: int, key: tuple[str, ...]):
            for batch in pa.concat_tables(held[key], promote_options="permissive").combine_chunks().to_batches():
                have = {n: batch.column(n) for n in batch.schema.names}
                yield pa.RecordBatch.from_arrays([pa.array([i] * len(batch), pa.int32()) if f.name == "__tag" else have[f.name].cast(f.type) if f.name in have else pa.nulls(len(batch), f.type) for f in target], schema=target)
            held[key] = []

        for batch in batches:
            table = pa.Table.from_batches([batch])
            for i, key in enumerate(keys):
                held[key].append(folded(table, key, "in_"))
                if sum(map(len, held[key])) > most:
                    held[key] = [folded(pa.concat_tables(held[key], promote_options="permissive"), key, "")]
                    if 2 * len(held[key][0]) > most:
                        yield from handed_on(i, key)
        for i, key in enumerate(keys):
            if held[key]:
                yield from handed_on(i, key)

    parts = materialise(rows.mapInArrow(run, schema))
    return {key: parts.filter(F.col("__tag") == i).groupBy(*key).agg(*(merge[type(f.acc)][1](f.name).alias(f.name) for f in feeds if f.key == key)) for i, key in enumerate(keys)}


def post_accumulate(state: DataFrame, assign: list[tuple[str, Column]]) -> DataFrame:
    """Statements in order over one row per vertex; a later one sees earlier assignments, and `<name>__prev` the old values."""
    for name, _ in assign:
        if name in state.columns:
            state = state.withColumn(f"{name}__prev", F.col(name))
    for name, value in assign:
        state = state.withColumn(name, value)
    return state


def while_(state: DataFrame, cond: Callable[[DataFrame, int], bool], limit: int, body: Callable[[DataFrame], DataFrame]) -> tuple[DataFrame, int]:
    """Repeats body while cond holds, `limit` times at most; each pass is written before its test."""
    n = 0
    while n < limit and cond(state, n):
        state, n = materialise(body(state)), n + 1
    return state, n
