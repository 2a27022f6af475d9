"""Ids by sort order, without a sort in one task."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import stored


def dealt(df: DataFrame, *order: str, keep: list[str] | None = None) -> DataFrame:
    """df, or some of its columns, in a table with __task and __at: a range sort deals rows out over tasks, so that a key with many rows is split, and each task numbers its own."""
    rows = df.repartitionByRange(*order).sortWithinPartitions(*order)
    own = rows.withColumn("__task", F.spark_partition_id()).withColumn("__at", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1))
    return stored(own.select(*(keep or df.columns), "__task", "__at"), "ranked")


def ranked(df: DataFrame, *order: str, name: str = "rank", keep: list[str] | None = None) -> DataFrame:
    """df, or some of its columns, with `name`, 1 for the first row in the order given. A range sort deals rows out, each task numbers its own, and the counts
    of the tasks (one number each) are the offsets."""
    rows = dealt(df, *order, keep=keep)
    sizes, offsets, total = {r["__task"]: r["n"] for r in rows.groupBy("__task").agg(F.count("*").alias("n")).collect()}, [], 0
    for task in sorted(sizes):
        offsets.append((task, total))
        total += sizes[task]
    starts = df.sparkSession.createDataFrame(offsets, "__task int, __start long")
    return rows.join(F.broadcast(starts), "__task").withColumn(name, F.col("__start") + F.col("__at") + 1).drop("__task", "__at", "__start")  # a row for each task


def by_key(df: DataFrame, id_column: str, *order: str) -> DataFrame:
    """(id, new_id): ids given anew in the order of some columns, such as a URI; ties by the old id."""
    wanted = df.select(F.col(id_column).alias("id"), *(F.col(c).alias(f"o{i}") for i, c in enumerate(order)))
    return ranked(wanted, *(f"o{i}" for i in range(len(order))), "id", name="new_id", keep=["id"]).select("id", "new_id")


def inverse(mapping: DataFrame) -> DataFrame:
    """(id, old_id), to give original ids back."""
    return mapping.select(F.col("new_id").alias("id"), F.col("id").alias("old_id"))


def apply(postings: DataFrame, mapping: DataFrame) -> DataFrame:
    """Postings under the new ids; Spark broadcasts the map only while it is small."""
    return postings.join(mapping, "id").select("key", F.col("new_id").alias("id"))


def canonical_url(url: str = "url") -> F.Column:
    """The URL from its language segment on, then the whole: scheme and host prefixes no longer sort first."""
    bare = F.regexp_replace(F.col(url), r"^[a-z]+://(m\.|www\.|blog\.)?", "")
    return F.concat(F.regexp_extract(bare, r"/([a-z]{2})/", 1), F.lit(" "), bare)
