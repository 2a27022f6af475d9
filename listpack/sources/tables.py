"""Tables in and out: the given parquet files, lists in common formats, encoded lists, and intermediate tables."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

LIST_SCHEMA = "key string, id long"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir, which driver and executors share; unset, a temporary folder, on one machine only."""
    sc = spark.sparkContext
    where = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not where:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        where = tempfile.mkdtemp(prefix="listpack-")
        sc.setCheckpointDir(where)
    return where.rstrip("/")


def stored(df: DataFrame, what: str) -> DataFrame:
    """df written to a table in the shared folder and read back: the lineage ends there."""
    path = f"{shared_dir(df.sparkSession)}/listpack-{what}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def read_lists(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = LIST_SCHEMA) -> DataFrame:
    """(key, id) rows from parquet, orc, json, csv or text (key and id apart by a tab), with a given schema."""
    if fmt == "text":
        parts = F.split("value", "\t")
        return spark.read.text(path).select(parts[0].alias("key"), parts[1].cast("long").alias("id"))
    return spark.read.format(fmt).schema(schema).load(path)


def write_encoded(df: DataFrame, path: str, mode: str = "overwrite") -> None:
    """Encoded lists by codec, sorted by key and first id, so that both prune row groups."""
    df.repartitionByRange("key", "first_id").sortWithinPartitions("codec", "key", "first_id").write.mode(mode).partitionBy("codec").parquet(path)


def read_encoded(spark: SparkSession, path: str, key=None, lo: int | None = None, hi: int | None = None) -> DataFrame:
    """Encoded segments; key and id range are pushed down to the scan."""
    df = spark.read.parquet(path)
    if key is not None:
        df = df.where(F.col("key") == F.lit(key))
    if lo is not None:
        df = df.where(F.col("last_id") >= lo)
    return df if hi is None else df.where(F.col("first_id") <= hi)


def to_arrow(df: DataFrame, most: int = 1_000_000):
    """A small result as an Arrow table; raises for more than `most` rows, which are counted first."""
    n = df.count()
    if n > most:
        raise ValueError(f"{n} rows are more than {most}")
    return df.toArrow()


def from_arrow(spark: SparkSession, rows) -> DataFrame:
    """A DataFrame of an Arrow table."""
    return spark.createDataFrame(rows)


def drain(df: DataFrame) -> None:
    """Computes df and keeps nothing."""
    df.write.format("noop").mode("overwrite").save()


def synthetic(places: DataFrame, kind: str, seed: int = 1) -> DataFrame:
    """(key, pos, gap): places (key, pos) of any lists with gaps drawn for them, a power law, runs of ones between jumps, or uniform; the same for the same arguments."""
    h = F.xxhash64(F.lit(seed), "key", "pos")
    u = (F.shiftrightunsigned(h, 11) + F.lit(0.5)) / F.lit(float(2**53))
    gap = {
        "power": F.least(F.floor(F.pow(u, F.lit(-1.25))), F.lit(1 << 24)),
        "runs": F.when(F.pmod(h, F.lit(32)) == 0, F.lit(1000) + F.pmod(h, F.lit(977))).otherwise(F.lit(1)),
        "uniform": F.lit(1) + F.pmod(h, F.lit(100)),
    }[kind]
    return places.select("key", "pos", gap.cast("long").alias("gap"))
