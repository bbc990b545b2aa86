"""Lineage cuts that survive lost executors: tables in the folder that spark.checkpoint.dir names."""

from __future__ import annotations

import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: A runtime setting: what a statement shuffled is removed when it ends, not when the driver's garbage is collected.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: Which sides of joins the driver broadcasts: by an estimate of their bytes, and by their bytes as they were shuffled.
ESTIMATED, SHUFFLED = "spark.sql.autoBroadcastJoinThreshold", "spark.sql.adaptive.autoBroadcastJoinThreshold"
#: Shuffled bytes of such a side at most, where estimates are not trusted: an estimate takes exploded rows for the rows before.
MOST_BROADCAST = 4 << 20


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share. Only where everything is one machine, as in tests, is there one of our own."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if not where:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        where = "file://" + tempfile.mkdtemp(prefix="graphagg-")
        spark.conf.set("spark.checkpoint.dir", where)
    return where


@contextlib.contextmanager
def _with_conf(spark: SparkSession, conf: dict[str, str]):
    before = {k: spark.conf.get(k, None) for k in conf}
    for k, v in conf.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


def measured_joins(spark: SparkSession) -> dict[str, str]:
    """Settings under which only sides that were measured, or marked for it, are broadcast."""
    own = spark._jsparkSession.sessionState().conf().autoBroadcastJoinThreshold()
    return {ESTIMATED: "-1", SHUFFLED: str(min(own, MOST_BROADCAST))}


def cleaned(spark: SparkSession):
    """What frames that are made in this context shuffle is removed when their statements end."""
    return _with_conf(spark, {CLEANUP: "true"})


def new_path(spark: SparkSession) -> str:
    """A path in the shared folder that nothing has used."""
    return f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/{uuid.uuid4().hex}"


def materialise(df: DataFrame, old: DataFrame | None = None, measured: bool = False, path: str | None = None) -> DataFrame:
    """Writes df to the shared folder and reads it back; what was shuffled for it is removed. old: an earlier
    materialised frame that nothing needs from then on. measured: the driver broadcasts nothing by an estimate.
    path: where to write it there, else a new one."""
    spark = df.sparkSession
    path = path or new_path(spark)
    with _with_conf(spark, {CLEANUP: "true"} | (measured_joins(spark) if measured else {})):
        df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._materialised_at = path
    if old is not None:
        discard(old)
    return out


def discard(df: DataFrame) -> None:
    """Removes a materialised frame's files; other frames are left alone."""
    if path := getattr(df, "_materialised_at", None):
        jvm, spark = df.sparkSession.sparkContext._jvm, df.sparkSession
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(where, True)
        df._materialised_at = None
