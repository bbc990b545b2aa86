"""Merkle fixity audit of WARC files.

A replica is a frame of records (file, offset, length and data, or its digest). Records are hashed at the scan, so that only
digests move. Ordered ranges of offsets are the nodes above them: a node of level 1 has the records that begin in `span` bytes,
and one of level n + 1 those of `fanout` nodes of level n, up to a root per file that has all its offsets; a node whose only child is its first has that child's digest, so that a root does not depend on how high
the tree is. Files' roots are gathered by prefixes of their names' hashes, up to one root for the replica. Nodes stand for places,
not for counts: a record that is lost or damaged changes its own ranges only, and trees of different heights can be compared.

Two replicas agree if their roots do. If not, the audit goes down level by level and looks only at children of nodes that
differ, to the records themselves.

A record that one replica lacks, be it in the middle of a file or with its whole file, shows as a null digest. Null data is
hashed as empty. A null file is a file of its own; records without offset stand at -1. Equal rows at a place are one record that
counts them, different rows there are each a record. Empty replicas have no root and agree.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from graphagg import lineage
from graphagg.llm.base import materialise

FANOUT, SPAN = 16, 1 << 16
#: Four bits of a file's hash are a level of the tree above files.
BITS, MOST_BITS = 4, 60
NODE = ("file", "node", "first", "past", "digest")


def warc_record(url: Column, record_id: Column, body: Column) -> Column:
    """A WARC/1.0 resource record as binary. Null parts are empty."""
    text = F.coalesce(body, F.lit(""))
    head = F.concat(F.lit("WARC/1.0\r\nWARC-Type: resource\r\nWARC-Target-URI: "), F.coalesce(url, F.lit("")), F.lit("\r\nWARC-Record-ID: <urn:record:"), F.coalesce(record_id.cast("string"), F.lit("")), F.lit(">\r\nContent-Type: text/html\r\nContent-Length: "))
    return F.concat(head, F.octet_length(text).cast("string"), F.lit("\r\n\r\n"), text, F.lit("\r\n\r\n")).cast("binary")


def measured(data: Column) -> tuple[Column, Column]:
    """length and digest of records' data."""
    return F.coalesce(F.octet_length(data), F.lit(0)).cast("long").alias("length"), F.sha2(F.coalesce(data, F.lit(b"")), 256).alias("digest")


def laid_out(rows: DataFrame, file: str, order: list[str], length: str = "length") -> DataFrame:
    """rows (narrow ones: no data) with the offset that their records have when each file's follow one another in order.
    Files are of bounded size, so the places of a file's records fit into a task."""
    before = Window.partitionBy(file).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    return rows.withColumn("offset", F.coalesce(F.sum(length).over(before), F.lit(0)))


def _folded(below: str, name: str) -> Column:
    """The digest of a node from its children's."""
    joined = F.array_join(F.transform(below, lambda x: F.concat_ws(":", x[name], x["digest"])), " ")
    return F.when((F.size(below) == 1) & (F.col(below)[0][name] == 0), F.col(below)[0]["digest"]).otherwise(F.sha2(joined, 256))


def tree(records: DataFrame, fanout: int = FANOUT, span: int = SPAN) -> DataFrame:
    """All nodes as (part, level, file, node, first, past, digest). Part "range": records are level 0, their node is the offset,
    and ranges of offsets the levels from 1 to that of the files' roots. Part "files": level n has the files whose hashes
    have the same first n x BITS bits, which are the node; level 0 is the root.
    records: file, offset, and length and digest or else data.
    The tree is one table, with a folder for each level: a union of levels would be planned, and joined, branch by branch
    by whatever looks at one of them."""
    at = lineage.new_path(records.sparkSession)

    def written(nodes: DataFrame, part: str, n: int) -> DataFrame:
        return materialise(nodes.select(*NODE), path=f"{at}/part={part}/level={n}")

    if "digest" not in records.columns:
        records = records.select("file", "offset", *measured(F.col("data")))
    place = F.coalesce("offset", F.lit(-1)).cast("long").alias("node")
    rows = records.groupBy("file", place, F.coalesce("length", F.lit(0)).alias("length"), "digest").agg(F.count(F.lit(1)).alias("n"))
    digest = F.when(F.col("n") > 1, F.concat_ws("*", "n", "digest")).otherwise(F.col("digest"))
    several = rows.select("file", "node", (F.col("node") + F.col("length")).alias("past"), digest.alias("digest"))
    leaf = several.groupBy("file", "node").agg(F.max("past").alias("past"), F.array_join(F.array_sort(F.collect_list("digest")), " ").alias("digest"))
    level = written(leaf.withColumn("first", F.col("node")), "range", 0)
    schema = T.StructType([T.StructField("part", T.StringType()), T.StructField("level", T.IntegerType()), *level.schema.fields])
    every = lambda: records.sparkSession.read.schema(schema).parquet(at).select("part", "level", *NODE)
    far, n, size = level.agg(F.max("node")).first()[0], 0, span
    if far is None:
        return every()
    while True:
        n += 1
        up = level.groupBy("file", F.floor(F.greatest("node", F.lit(0)) / (span if n == 1 else fanout)).alias("up")).agg(F.min("first").alias("first"), F.max("past").alias("past"), F.array_sort(F.collect_list(F.struct("node", "digest"))).alias("below"))
        level = written(up.select("file", F.col("up").alias("node"), "first", "past", _folded("below", "node").alias("digest")), "range", n)
        if far < size:
            break
        size *= fanout
    files, depth = level.count(), 0
    while (1 << BITS * depth) < files and BITS * depth < MOST_BITS:
        depth += 1
    none = F.lit(None).cast("long")
    level = level.select(_prefix(depth).alias("node"), F.struct(F.xxhash64("file").alias("name"), F.coalesce(F.col("file").cast("string"), F.lit("")).alias("file"), "digest").alias("x"))
    for d in range(depth, -1, -1):
        up = level.groupBy("node").agg(F.array_sort(F.collect_list("x")).alias("below"))
        whole = F.sha2(F.array_join(F.transform("below", lambda x: F.concat_ws(":", x["file"], x["digest"])), " "), 256)
        made = written(up.select(none.cast(records.schema["file"].dataType).alias("file"), "node", none.alias("first"), none.alias("past"), whole.alias("digest")), "files", d)
        level = made.select(F.shiftrightunsigned("node", BITS).alias("node"), F.struct(F.lit(0).cast("long").alias("name"), F.col("node").cast("string").alias("file"), "digest").alias("x"))
    return every()


def _prefix(depth: int) -> Column:
    return F.shiftrightunsigned(F.xxhash64("file"), 64 - BITS * depth) if depth else F.lit(0).cast("long")


def _differing(a: DataFrame, b: DataFrame) -> DataFrame:
    key = F.expr("a.file <=> b.file AND a.node = b.node")
    both = a.select(*NODE).alias("a").join(b.select(*NODE).alias("b"), key, "full").filter("NOT (a.digest <=> b.digest)")
    at = [F.when(F.col("a.node").isNotNull(), F.col(f"a.{c}")).otherwise(F.col(f"b.{c}")).alias(c) for c in NODE[:-1]]
    return both.select(*at, F.col("a.digest").alias("digest_a"), F.col("b.digest").alias("digest_b"))


def audit(a: DataFrame, b: DataFrame, fanout: int = FANOUT, span: int = SPAN) -> DataFrame:
    """(file, node, first, past, digest_a, digest_b) of the records that differ. a and b: trees of the same fanout and span."""
    heights = [{r[0]: r[1] for r in t.groupBy("part").agg(F.max("level")).collect()} for t in (a, b)]
    of = lambda t, part, n: t.filter((F.col("part") == part) & (F.col("level") == n))
    roots = [of(t, "range", h.get("range", 0)) for t, h in zip((a, b), heights, strict=True)]
    depth = min(h.get("files", -1) for h in heights)
    bad = None
    for d in range(depth + 1):  # down to the level that both have
        sides = [of(t, "files", d) for t in (a, b)]
        if bad is not None:
            sides = [t.withColumn("up", F.shiftrightunsigned("node", BITS)).join(bad.select(F.col("node").alias("up")), "up", "left_semi") for t in sides]
        bad = materialise(_differing(*sides))
        if bad.isEmpty():
            return bad
    if bad is not None:
        roots = [t.withColumn("up", _prefix(depth)).join(bad.select(F.col("node").alias("up")), "up", "left_semi") for t in roots]
    top = max(h.get("range", 0) for h in heights)
    if top == 0:
        return _differing(*roots)
    bad = materialise(_differing(*roots))
    for n in range(top, -1, -1):
        # above a tree's own height, its files' roots stand for themselves
        sides = [of(t, "range", n) if n <= h.get("range", 0) else r for t, r, h in zip((a, b), roots, heights, strict=True)]
        up = F.lit(0).cast("long") if n == top else F.floor(F.greatest("node", F.lit(0)) / (fanout if n else span))
        same = F.col("c.file").eqNullSafe(F.col("p.file")) & (F.col("c.up") == F.col("p.node"))
        below = [t.withColumn("up", up).alias("c").join(bad.select("file", "node").alias("p"), same, "left_semi").drop("up") for t in sides]
        bad = materialise(_differing(*below), old=bad)
    return bad
