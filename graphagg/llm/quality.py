"""Host-level quality rules, in DataFrame functions alone.

Each text gets its counts and rule failures. Failures are added up by host, and hosts' failure rates are shrunk by a
beta prior that is fitted to all hosts by moments (what chance alone does to the rates taken off), so that a host of few documents isn't judged by them alone. A host
whose shrunk rate is above `limit` is bad. A document is dropped if it fails a base rule, or if it fails one of the
softer rules and its host is bad, or if it fails one by so much that the excess (the measure over the bound) times its host's
rate over the prior's mean is above `GROSS`: what a document of a good host does mildly is taken for style, a worse host
has less room, and gross junk is junk on any host of a usual rate. A clean document stays, whatever its host.

Null text has no words and fails. Null hosts count as one host. Repeated rows count and are judged each on its own.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphagg.llm.base import SPACES, hot_join, materialise

LEAST_WORDS, REPEATED_PERCENT = 50, 50
#: Soft rules: symbols a word, duplicate lines a line, and the range of the mean word length.
SYMBOLS, DUPLICATES, SHORT, LONG = 0.1, 0.3, 2.0, 12.0
LIMIT = 0.3
#: The most documents that the prior counts for, and how many hosts are broadcast at most.
MOST_WEIGHT, FEW_HOSTS = 1000.0, 100_000
#: How far beyond a soft bound a document of a host of the mean rate may be: twice.
GROSS = 2.0


def counts(docs: DataFrame, *keys, text_col: str = "text") -> DataFrame:
    """keys with n_words, word_chars, n_symbols, n_dup_lines, n_lines, n_repeat_words."""
    names = [f"k{i}" for i in range(len(keys))]
    text = F.coalesce(F.col(text_col), F.lit(""))
    a = docs.select(*(k.alias(n) for k, n in zip(keys, names, strict=True)), text.alias("text"))
    lines = F.filter(F.split("text", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    b = a.select(
        *names,
        F.filter(F.split("text", SPACES), lambda w: w != "").alias("words"),
        F.length(F.translate("text", " \t\n\x0b\x0c\r", "")).cast("long").alias("word_chars"),
        (F.length("text") - F.length(F.translate("text", "#*$%&|<>", ""))).cast("long").alias("n_symbols"),
        lines.alias("lines"),
    )
    # 3-word windows as (hash, position), sorted, so that equal windows are neighbours
    windows = F.expr("array_sort(transform(sequence(0, size(words) - 3), i -> struct(xxhash64(words[i], words[i + 1], words[i + 2]) AS h, i AS i)))")
    c = b.select(
        *names, "word_chars", "n_symbols",
        F.size("words").cast("long").alias("n_words"),
        F.size("lines").cast("long").alias("n_lines"),
        (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"),
        F.when(F.size("words") > 3, windows).alias("w"),
    )
    met = F.expr("sort_array(transform(filter(w, (x, k) -> x.h = get(w, k - 1).h OR x.h = get(w, k + 1).h), x -> x.i))")
    d = c.select(*names, "word_chars", "n_symbols", "n_words", "n_lines", "n_dup_lines", met.alias("at"))
    covered = F.expr("CASE WHEN size(at) > 0 THEN 3 + aggregate(transform(slice(at, 2, size(at)), (x, k) -> least(3, x - get(at, k))), 0, (s, x) -> s + x) ELSE 0 END")
    e = d.select(*names, "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_lines", covered.cast("long").alias("n_repeat_words"))
    base = (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > REPEATED_PERCENT * F.col("n_words"))
    mean = F.col("word_chars") / F.col("n_words")
    soft = (F.col("n_symbols") > SYMBOLS * F.col("n_words")) | (F.col("n_dup_lines") > DUPLICATES * F.col("n_lines")) | ~mean.between(SHORT, LONG)
    e = e.withColumn("excess", F.when(F.col("n_words") > 0, F.greatest(F.col("n_symbols") / (SYMBOLS * F.col("n_words")), F.col("n_dup_lines") / (DUPLICATES * F.greatest(F.col("n_lines"), F.lit(1))), F.lit(SHORT) / mean, mean / LONG)))
    return e.withColumn("base_failed", base).withColumn("soft_failed", F.when(F.col("n_words") > 0, soft).otherwise(F.lit(True)))


def hosts(judged: DataFrame, limit: float = LIMIT) -> DataFrame:
    """(host, n, failed, rate, bad, most): rate is shrunk by the beta prior of all hosts' rates; most is the excess that the
    host's documents may have."""
    fails = F.sum((F.col("base_failed") | F.col("soft_failed")).cast("long"))
    by_host = judged.groupBy("host").agg(F.count(F.lit(1)).alias("n"), fails.alias("failed"))
    # moments of a beta-binomial, hosts weighted by their documents: what the rates differ beyond chance is the prior's variance
    sums = by_host.agg(F.count(F.lit(1)).alias("h"), F.sum("n").alias("s"), F.sum("failed").alias("f"), F.sum(F.col("n").cast("double") * F.col("n")).alias("s2"), F.sum(F.col("failed").cast("double") * F.col("failed") / F.col("n")).alias("q"))
    sums = sums.withColumn("m", F.col("f") / F.col("s"))
    within = F.col("m") * (1 - F.col("m"))
    between = F.when(F.col("h") > 1, (F.col("q") - F.col("f") * F.col("m") - within * (F.col("h") - 1)) / (F.col("s") - F.col("s2") / F.col("s")))
    # without a spread among hosts the prior is strong, and it is never weaker than one document
    weight = F.when(between > 0, F.greatest(F.lit(1.0), F.least(F.lit(MOST_WEIGHT), within / between - 1))).otherwise(F.lit(MOST_WEIGHT))
    prior = sums.select("m", weight.alias("weight"))
    shrunk = (F.col("failed") + F.col("m") * F.col("weight")) / (F.col("n") + F.col("weight"))
    return by_host.crossJoin(F.broadcast(prior)).select("host", "n", "failed", shrunk.alias("rate"), (shrunk > limit).alias("bad"), F.when(shrunk > limit, 0.0).when(shrunk > 0, GROSS * F.col("m") / shrunk).alias("most"))


def _with_host(rows: DataFrame, known: DataFrame, salt: list[str]) -> DataFrame:
    """rows with the columns of their hosts' verdict. Few hosts are broadcast; else those of many documents are split."""
    known = materialise(known)
    if known.count() <= FEW_HOSTS:
        return rows.join(F.broadcast(known.drop("n").withColumnRenamed("host", "h")), F.col("host").eqNullSafe(F.col("h"))).drop("h")
    return hot_join(rows, known, ["host"], "n", salt)


def judge(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", host_col: str = "source", limit: float = LIMIT) -> DataFrame:
    """Per row of docs: id_col, the counts, base_failed, soft_failed, host_rate and kept."""
    judged = materialise(counts(docs, F.col(id_col), F.col(host_col), text_col=text_col).withColumnsRenamed({"k0": "id", "k1": "host"}))
    both = _with_host(judged, hosts(judged, limit).select("host", "n", F.round("rate", 9).alias("host_rate"), "most"), ["id"])
    return both.withColumn("kept", ~F.col("base_failed") & ~(F.col("soft_failed") & (F.col("excess") > F.col("most")))).select(F.col("id").alias(id_col), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "soft_failed", "host_rate", "kept")


def good(docs: DataFrame, text_col: str = "text", host_col: str = "source", limit: float = LIMIT) -> DataFrame:
    """The rows of docs that are kept, all columns. They are written once beside their flags (without the texts of base
    failures), from which hosts are counted, and read again to meet their host's verdict: no text of a clean document is shuffled."""
    names = {c: f"k{i}" for i, c in enumerate(docs.columns)}
    rows = counts(docs, *(F.col(c) for c in docs.columns), text_col=text_col)
    text = F.when(~F.col("base_failed"), F.col(names[text_col])).alias(names[text_col])
    flagged = materialise(rows.select(*(text if c == text_col else n for c, n in names.items()), "base_failed", "soft_failed", "excess"))
    known = hosts(flagged.withColumnRenamed(names[host_col], "host"), limit).select("host", "n", "most")
    left = flagged.filter("NOT base_failed")
    soft = _with_host(left.filter("soft_failed").withColumn("host", F.col(names[host_col])), known, [names[text_col]]).filter("NOT excess > most")
    left = left.filter("NOT soft_failed").union(soft.select(*left.columns))
    return left.select(*(F.col(n).alias(c) for c, n in names.items()))
