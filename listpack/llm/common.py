"""What the operators share: where intermediate tables go, text expressions and size checks."""

from __future__ import annotations

import gc
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: Words between ASCII white space.
SPACED_WORD = r"[^\x20\x09-\x0D]+"
#: Runs of anything but ASCII punctuation, symbols, spaces and controls.
PLAIN_WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: A table whose rows are counted first is broadcast up to this many rows.
BROADCAST_ROWS = 200_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only where it is unset, on
    one machine, a temporary folder takes its place."""
    sc = spark.sparkContext
    where = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not where:
        if not sc.master.startswith("local[") and sc.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        where = tempfile.mkdtemp(prefix="listpack-")
        sc.setCheckpointDir(where)
    return where.rstrip("/")


def stored(df: DataFrame, what: str) -> DataFrame:
    """Writes df to a table of its own in the shared folder and reads it back, which cuts the lineage:
    a lost executor costs a re-read, not a recomputation."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/listpack-{what}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._listpack_path = path
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes stored tables that nothing will read again, and lets Spark delete the shuffle files of plans that nothing refers to: it does so after its driver collects garbage."""
    for t in tables:
        spark, path = t.sparkSession, t._listpack_path
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    gc.collect()
    tables[0].sparkSession._jvm.System.gc()


def lower_ascii(text: Column) -> Column:
    """A-Z to a-z, nothing else; null as empty."""
    t = F.coalesce(text, F.lit(""))
    return F.when(F.octet_length(t) == F.char_length(t), F.lower(t)).otherwise(F.translate(t, UPPER, UPPER.lower()))


def row_key(*columns: Column) -> Column:
    """A 64-bit key of a row's contents: equal rows share it. Nulls are marked, so that a null and what stands beside it cannot change places."""
    return F.xxhash64(*(x for c in columns for x in (c.isNull(), c)))


def shuffled(df: DataFrame) -> DataFrame:
    """df with the hint to meet others by a shuffle. Without it Spark builds a table on the driver that looks small: it goes by bytes as they are compressed
    in files and shuffles, and tables of hashes and links are many times as large once they are unpacked and hashed, several of them at a time."""
    return df.hint("merge")


def few_or_shuffled(df: DataFrame) -> DataFrame:
    """A stored table of numbers, with the broadcast hint if it has at most BROADCAST_ROWS rows; Spark shuffles larger ones."""
    return F.broadcast(df) if df.count() <= BROADCAST_ROWS else shuffled(df)


def small_or_shuffled(df: DataFrame, items: str) -> DataFrame:
    """A stored table with an array column, with the broadcast hint if it has at most BROADCAST_ROWS rows and five times as many items; Spark shuffles larger ones."""
    n = df.agg(F.count("*").alias("rows"), F.coalesce(F.sum(F.size(items)), F.lit(0)).alias("items")).first()
    return F.broadcast(df) if n["rows"] <= BROADCAST_ROWS and n["items"] <= 5 * BROADCAST_ROWS else shuffled(df)
