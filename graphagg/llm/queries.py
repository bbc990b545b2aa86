"""The corpus operators with production parameters over whole tables, as registered queries."""

from __future__ import annotations

from graphagg import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphagg.llm import fixity, language, lines, packing, pivots, quality, secrets, simhash, substrings, tokens
from graphagg.llm.base import materialise

RECORDS_PER_FILE = 500


def tokenizer() -> str:
    return _tokenizer_assets.path("word_bpe_49k.json")


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def op1_language_filters(spark, sf_dir):
    docs = _docs(spark, sf_dir)
    filters = language.fit(docs.select("doc_id", "text", "lang").filter(~language.held_out()))
    return language.predict(docs.select("doc_id", language.held_out().alias("held_out"), "text"), filters)


def op2_de_bruijn_repeats(spark, sf_dir):
    return substrings.remove_repeats(_docs(spark, sf_dir), texts=False)


def replicas(pages: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Two copies of an archive of the pages, as measured records (file, offset, length, digest; record is its number in the file).
    In the second, in one record of 97, one byte of the page's markup is another."""
    flipped = F.when(F.col("page_id") % 97 == 13, F.concat(F.lit("?"), F.substring("html", 2, 1 << 30))).otherwise(F.col("html"))
    sides = [fixity.measured(fixity.warc_record(F.col("url"), F.col("page_id"), body)) for body in (F.col("html"), flipped)]
    file = F.floor(F.col("page_id") / RECORDS_PER_FILE).alias("file")
    rows = pages.select("page_id", file, "url", *sides[0], sides[1][1].alias("digest_b"))
    placed = fixity.laid_out(rows, "file", ["page_id", "url", "digest"])
    placed = materialise(placed.withColumn("record", F.row_number().over(Window.partitionBy("file").orderBy("page_id", "url", "digest")).cast("long") - 1).drop("url"))
    return placed.drop("digest_b"), placed.drop("digest").withColumnRenamed("digest_b", "digest")


def op3_merkle_fixity(spark, sf_dir):
    a, b = replicas(spark.read.parquet(f"{sf_dir}/pages.parquet"))
    found = fixity.audit(*(fixity.tree(x.select("file", "offset", "length", "digest")) for x in (a, b)))
    numbered = found.join(a.select(F.col("file").alias("f"), "offset", "record"), F.col("file").eqNullSafe(F.col("f")) & (F.col("first") == F.col("offset")))
    return numbered.select("file", "record", F.col("first").alias("start_offset"), F.col("past").alias("end_offset"), "digest_a", "digest_b")


def op4_pivot_distance(spark, sf_dir):
    rows = materialise(pivots.quantised(spark.read.parquet(f"{sf_dir}/embeddings.parquet")))
    return pivots.top_k(rows, rows.filter("id % 50 = 0"))


def op5_simhash(spark, sf_dir):
    return simhash.near_duplicates(_docs(spark, sf_dir))


def op6_site_lines(spark, sf_dir):
    kept = lines.without_boilerplate(_docs(spark, sf_dir).select("doc_id", "source", "text"), counts=True)
    return kept.select("doc_id", "n_lines", "n_dropped", F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def op7_trigram_secrets(spark, sf_dir):
    return secrets.report(_docs(spark, sf_dir))


def op8_complement_packing(spark, sf_dir):
    return packing.pack_documents(_docs(spark, sf_dir), tokenizer())


def op9_host_quality(spark, sf_dir):
    return quality.judge(_docs(spark, sf_dir))


def op10_tree_bpe(spark, sf_dir):
    return tokens.encode_texts(_docs(spark, sf_dir), tokenizer(), ids=False)


QUERIES = {f.__name__: f for f in (op1_language_filters, op2_de_bruijn_repeats, op3_merkle_fixity, op4_pivot_distance, op5_simhash, op6_site_lines, op7_trigram_secrets, op8_complement_packing, op9_host_quality, op10_tree_bpe)}
