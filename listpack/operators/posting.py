"""Queries over lists: lookups, skips, ranges, boolean and as-of."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def lookup(postings: DataFrame, *keys) -> DataFrame:
    return postings.where(F.col("key").isin(*keys))


def between(postings: DataFrame, lo: int, hi: int) -> DataFrame:
    return postings.where(F.col("id").between(lo, hi))


def skip_to(encoded: DataFrame, at: int) -> DataFrame:
    """Segments that may hold the first id of at least `at` of each list: earlier ones are pruned by their last id."""
    return encoded.where(F.col("last_id") >= at)


def all_of(postings: DataFrame, *keys) -> DataFrame:
    """Ids in every list: counted, so no list is held."""
    return postings.where(F.col("key").isin(*keys)).groupBy("id").agg(F.count_distinct("key").alias("k")).where(F.col("k") == len(keys)).select("id")


def at_least(postings: DataFrame, k: int) -> DataFrame:
    return postings.groupBy("id").agg(F.count_distinct("key").alias("k")).where(F.col("k") >= k)


def any_of(postings: DataFrame, *keys) -> DataFrame:
    return lookup(postings, *keys).select("id").distinct()


def one_not_other(postings: DataFrame, one, other) -> DataFrame:
    return lookup(postings, one).select("id").join(lookup(postings, other).select("id"), "id", "left_anti")


def positions(postings: DataFrame, *at: int) -> DataFrame:
    """(key, pos, id) of the n-th ids of each list."""
    w = Window.partitionBy("key").orderBy("id")
    return postings.withColumn("pos", F.row_number().over(w)).where(F.col("pos").isin(*at)).select("key", "pos", "id")


def as_of(postings: DataFrame, probes: DataFrame) -> DataFrame:
    """(key, probe, prev, next): for each probe of a key the last id not after it and the first not before it; one sort of both, no join."""
    both = postings.select("key", F.col("id").alias("at"), F.col("id")).unionByName(probes.select("key", F.col("probe").alias("at"), F.lit(None).cast("long").alias("id")))
    w = Window.partitionBy("key").orderBy("at", F.col("id").asc_nulls_last())
    back, ahead = w.rowsBetween(Window.unboundedPreceding, 0), w.rowsBetween(0, Window.unboundedFollowing)
    seen = both.withColumns({"prev": F.last("id", True).over(back), "next": F.first("id", True).over(ahead)})
    out = seen.where(F.col("id").isNull()).select("key", F.col("at").alias("probe"), "prev", F.when(F.col("prev") == F.col("at"), F.col("prev")).otherwise(F.col("next")).alias("next"))
    return out


def in_intervals(postings: DataFrame, intervals: DataFrame, bin_bits: int = 16) -> DataFrame:
    """(name, key, id): ids inside intervals (name, lo, hi). Intervals are split over bins of ids, so the join is by equality."""
    cut = lambda c: F.call_function("shiftright", c, F.lit(bin_bits))
    bins = intervals.select("name", "lo", "hi", F.explode(F.sequence(cut(F.col("lo")), cut(F.col("hi")))).alias("bin"))
    return postings.withColumn("bin", cut(F.col("id"))).join(bins, "bin").where(F.col("id").between(F.col("lo"), F.col("hi"))).select("name", "key", "id")


def neighbours(postings: DataFrame, reach: int) -> DataFrame:
    """(key, id, near): how many ids of the list lie within reach."""
    w = Window.partitionBy("key").orderBy("id").rangeBetween(-reach, reach)
    return postings.select("key", "id", F.count("*").over(w).alias("near"))


def together(postings: DataFrame, most: int | None = None, block: int = 1024) -> DataFrame:
    """(a, b, n): keys of lists that share n ids; with `most`, of lists of up to `most` ids only.

    The keys of an id in more than `block` lists are dealt into blocks, and each pair of blocks meets under a key of its own,
    so an id that most lists have is not one task. Every pair of keys meets once for each id they share.
    """
    p = postings.select("key", "id")
    if most is not None:
        p = p.join(p.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") <= most).select("key"), "key", "left_semi")
    heavy = p.groupBy("id").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks")).where("blocks > 1")
    dealt = p.join(heavy, "id", "left").select("key", "id", F.coalesce("blocks", F.lit(1)).alias("blocks")).withColumn("own", F.pmod(F.xxhash64("key"), F.col("blocks")).cast("int"))
    every = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))
    a = dealt.select(F.col("key").alias("a"), "id", F.col("own").alias("i"), every.alias("j"))
    b = dealt.select(F.col("key").alias("b"), "id", every.alias("i"), F.col("own").alias("j"))
    return a.join(b, ["id", "i", "j"]).where("a < b").groupBy("a", "b").agg(F.count("*").alias("n"))


def width_class(gap: Column) -> Column:
    return F.when(gap == 1, "one").when(gap <= 16, "small").when(gap <= 256, "medium").otherwise("large")
