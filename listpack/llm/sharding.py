"""Sharding by a keyed permutation of global row numbers.

A balanced Feistel network permutes the integers below 2^(2h); walking its cycles until the value is
below N makes it a permutation of 0..N-1. Row number i goes to place p = perm(i), shard p mod n and slot
p div n, so anyone with (seed, N, n) can compute where a row is, and shards differ by one row at most.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import stored, table

ROUNDS = 6
#: Odd 64-bit multipliers of the round function (splitmix64's finaliser).
MIX_1, MIX_2, GOLDEN = 0xBF58476D1CE4E5B9, 0x94D049BB133111EB, 0x9E3779B97F4A7C15


def _round(half: np.ndarray, key: int) -> np.ndarray:
    x = half + np.uint64(key)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(MIX_1)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(MIX_2)
    return x ^ (x >> np.uint64(31))


def _keys(seed: int) -> list[int]:
    return [(seed * GOLDEN + (r + 1) * MIX_1) % 2**64 for r in range(ROUNDS)]


def permute(index: np.ndarray, n: int, seed: int) -> np.ndarray:
    """Places of row numbers in 0..n-1; a bijection of that range for each seed."""
    bits = max(1, ((max(n, 2) - 1).bit_length() + 1) // 2)
    mask, shift = np.uint64(2**bits - 1), np.uint64(bits)

    def once(x: np.ndarray) -> np.ndarray:
        left, right = x >> shift, x & mask
        for key in _keys(seed):
            left, right = right, left ^ (_round(right, key) & mask)
        return left << shift | right

    x = index.astype(np.uint64)
    with np.errstate(over="ignore"):
        x = once(x)
        while (out := x >= np.uint64(n)).any():
            x[out] = once(x[out])
    return x.astype(np.int64)


def unpermute(place: np.ndarray, n: int, seed: int) -> np.ndarray:
    """The row number that lies at a place: the rounds backwards."""
    bits = max(1, ((max(n, 2) - 1).bit_length() + 1) // 2)
    mask, shift = np.uint64(2**bits - 1), np.uint64(bits)

    def once(x: np.ndarray) -> np.ndarray:
        left, right = x >> shift, x & mask
        for key in reversed(_keys(seed)):
            left, right = right ^ (_round(left, key) & mask), left
        return left << shift | right

    x = place.astype(np.uint64)
    with np.errstate(over="ignore"):
        x = once(x)
        while (out := x >= np.uint64(n)).any():
            x[out] = once(x[out])
    return x.astype(np.int64)


def numbered(df: DataFrame, order: list[str]) -> tuple[DataFrame, list[int], int]:
    """Global row numbers without a single-task sort: a range sort deals the rows out, each task counts
    its own rows as it writes them, and the counts of the tasks (one number each) give the offsets.
    Returns the stored rows with __part and __at, the offsets by part, and the number of rows."""
    dealt = df.repartitionByRange(*order).sortWithinPartitions(*order)
    schema = T.StructType([*df.schema.fields, T.StructField("__part", T.IntegerType()), T.StructField("__at", T.LongType())])

    def count(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        import pyarrow as pa

        part, done = TaskContext.get().partitionId(), 0
        for batch in parts:
            n = batch.num_rows
            arrays = [*batch.columns, pa.array(np.full(n, part, dtype=np.int32)), pa.array(np.arange(done, done + n))]
            yield pa.RecordBatch.from_arrays(arrays, names=[*batch.schema.names, "__part", "__at"])
            done += n

    rows = stored(dealt.mapInArrow(count, schema), "numbered")
    sizes = {r["__part"]: r["count"] for r in rows.groupBy("__part").count().collect()}
    offsets, total = [], 0
    for part in range(max(sizes, default=-1) + 1):
        offsets.append(total)
        total += sizes.get(part, 0)
    return rows, offsets, total


def shard(docs: DataFrame, n_shards: int = 8, seed: int = 7) -> DataFrame:
    """docs with `shard` (int, 0 to n_shards - 1) and `slot` (long, gapless from 0 in each shard).

    Row numbers follow (doc_id, a hash of the text, a hash of the whole row), nulls first, so that input order and partitioning do not
    matter; only rows equal in all columns are exchangeable. Null or repeated doc_ids and null texts are rows like any others; an empty
    table gives an empty one; columns already called shard or slot are replaced, any others come through as they were.
    """
    names = [c for c in docs.columns if c not in ("shard", "slot")]
    whole = F.struct(*(F.col(f"`{c}`") for c in names))
    wide = docs.select(F.col("doc_id").alias("d"), F.xxhash64("text").alias("t"), F.xxhash64(F.to_json(whole, {"ignoreNullFields": "false"})).alias("w"), whole.alias("row"))
    rows, offsets, total = numbered(wide, ["d", "t", "w"])
    starts = np.array(offsets or [0], dtype=np.int64)
    schema = T.StructType([wide.schema["row"], T.StructField("shard", T.IntegerType()), T.StructField("slot", T.LongType())])

    def place(parts: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in parts:
            at = starts[batch.column("__part").to_numpy()] + batch.column("__at").to_numpy()
            p = permute(at, total, seed)
            yield pa.RecordBatch.from_arrays([batch.column("row"), pa.array((p % n_shards).astype(np.int32)), pa.array(p // n_shards)], names=["row", "shard", "slot"])

    return rows.select("row", "__part", "__at").mapInArrow(place, schema).select("row.*", "shard", "slot")


def narrow(docs: DataFrame) -> DataFrame:
    """What sharding needs of a document, without its text: two copies of a text have the same digest."""
    return docs.select(
        "doc_id",
        (F.coalesce(F.octet_length("text"), F.lit(0)) + 1).cast("long").alias("size"),
        F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary")).alias("text_crc32"),
        F.sha2(F.coalesce(F.col("text"), F.lit("")), 256).alias("text"),
    )


def op10_feistel_shards(spark, sf_dir: str) -> DataFrame:
    placed = shard(narrow(table(spark, sf_dir, "documents")))
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
