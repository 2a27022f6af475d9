"""Lists of integers: gaps, ids back from gaps, filters, and segments that fit in a task."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .reorder import dealt, ranked

#: Gaps of a segment at most; a longer list is several segments.
SEGMENT = 65_536
#: Ids of a list that one task sorts at most; longer lists are split over tasks.
LONG = 4_000_000


def clean(postings: DataFrame, id_base: int = 0) -> DataFrame:
    """(key, id) with ids from 1, without nulls and repeats. Raises for ids below the base when rows are read."""
    shifted = F.col("id").cast("long") + (1 - id_base)
    checked = F.when(shifted < 1, F.raise_error(F.lit("an id is below its base"))).otherwise(shifted)
    return postings.where(F.col("key").isNotNull() & F.col("id").isNotNull()).select("key", checked.alias("id")).distinct()


def dropped(postings: DataFrame) -> DataFrame:
    """One row: how many rows have a null key, a null id, and how many repeat another."""
    kept = postings.where(F.col("key").isNotNull() & F.col("id").isNotNull())
    counts = postings.agg(F.count_if(F.col("key").isNull()).alias("null_keys"), F.count_if(F.col("key").isNotNull() & F.col("id").isNull()).alias("null_ids"))
    repeats = kept.groupBy("key", "id").count().agg(F.coalesce(F.sum(F.col("count") - 1), F.lit(0)).alias("repeats"))
    return counts.crossJoin(repeats)  # one row each


def _long(postings: DataFrame, most: int) -> DataFrame | None:
    """Keys of more than `most` rows, None if there are none."""
    keys = postings.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > most).select("key")
    return keys if keys.limit(1).count() else None


def to_gaps(postings: DataFrame, most: int = LONG) -> DataFrame:
    """(key, pos, id, gap): the first gap is the first id. postings: clean (key, id), a table that is cheap to read twice. Lists of more than `most` ids are split over tasks by a range sort,
    and what stands before a task's part (how many ids, and the last of them) comes from a table of a row for each task and key."""
    w = Window.partitionBy("key").orderBy("id")
    plain = lambda p: p.select("key", F.row_number().over(w).cast("long").alias("pos"), "id", (F.col("id") - F.lag("id", 1, 0).over(w)).alias("gap"))
    if (long := _long(postings, most)) is None:
        return plain(postings)
    rows = dealt(postings.join(long, "key", "left_semi"), "key", "id")
    before = Window.partitionBy("key").orderBy("__task")
    parts = rows.groupBy("key", "__task").agg(F.count("*").alias("n"), F.max("id").alias("last"))
    parts = parts.select("key", "__task", (F.sum("n").over(before) - F.col("n")).alias("n"), F.lag("last", 1, 0).over(before).alias("last"))
    own = Window.partitionBy("__task", "key").orderBy("id")
    found = rows.withColumns({"pos": F.row_number().over(own).cast("long"), "prev": F.lag("id").over(own)}).join(parts, ["__task", "key"])
    cut = found.select("key", (F.col("pos") + F.col("n")).alias("pos"), "id", (F.col("id") - F.coalesce("prev", "last")).alias("gap"))
    return plain(postings.join(long, "key", "left_anti")).unionByName(cut)


def from_gaps(gaps: DataFrame, most: int = LONG) -> DataFrame:
    """(key, pos, id) by running sums; lists of more than `most` gaps are split over tasks as in to_gaps()."""
    w = Window.partitionBy("key").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    plain = lambda g: g.select("key", "pos", F.sum("gap").over(w).alias("id"))
    if (long := _long(gaps, most)) is None:
        return plain(gaps)
    rows = dealt(gaps.select("key", "pos", "gap").join(long, "key", "left_semi"), "key", "pos")
    before = Window.partitionBy("key").orderBy("__task")
    parts = rows.groupBy("key", "__task").agg(F.sum("gap").alias("s")).select("key", "__task", (F.sum("s").over(before) - F.col("s")).alias("s"))
    own = Window.partitionBy("__task", "key").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    found = rows.withColumn("id", F.sum("gap").over(own)).join(parts, ["__task", "key"])
    return plain(gaps.join(long, "key", "left_anti")).unionByName(found.select("key", "pos", (F.col("id") + F.col("s")).alias("id")))


def min_len(postings: DataFrame, more_than: int = 16) -> DataFrame:
    """Only lists of more than so many ids; the lengths are aggregated before they meet the ids again."""
    long = postings.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > more_than).select("key")
    return postings.join(long, "key", "left_semi")


def segments(postings: DataFrame, size: int = SEGMENT, more_than: int = 0) -> DataFrame:
    """(key, seg_no, n, first_id, last_id, prev_id, gaps) of lists of more than `more_than` ids. Lists of up to `size` ids are one segment each; longer ones are ranked by a range
    sort, which splits them over tasks, and cut at every `size` ids. prev_id is the last id of the segment before, or 0: the id at the last place of that segment, so no
    segment is carried to another."""
    if size <= more_than:
        raise ValueError("segments have to be longer than the lists that are left out")
    long = _long(postings, size)
    placed, prev = postings.withColumn("seg_no", F.lit(0).cast("long")), F.lit(0).cast("long")
    if long is not None:
        at = ranked(postings.join(long, "key", "left_semi"), "key", "id", name="at")
        first = at.groupBy("key").agg(F.min("at").alias("first"))
        cut = at.join(first, "key").withColumn("at", F.col("at") - F.col("first"))
        ends = cut.where(F.col("at") % size == size - 1).select("key", (F.floor(F.col("at") / size) + 1).cast("long").alias("seg_no"), F.col("id").alias("prev_id"))
        placed = placed.join(long, "key", "left_anti").unionByName(cut.select("key", "id", F.floor(F.col("at") / size).cast("long").alias("seg_no")))
        prev = F.coalesce("prev_id", prev)
    ids = placed.groupBy("key", "seg_no").agg(F.sort_array(F.collect_list("id")).alias("ids"))  # at most `size` ids
    if long is not None:
        ids = ids.join(ends, ["key", "seg_no"], "left")  # a row for each segment of the long lists
    whole = ids.select("key", "seg_no", F.size("ids").alias("n"), F.col("ids")[0].alias("first_id"), F.element_at("ids", -1).alias("last_id"), prev.alias("prev_id"), "ids")
    if more_than:
        whole = whole.where((F.col("n") > more_than) | (F.col("seg_no") > 0))
    before = F.concat(F.array("prev_id"), F.slice("ids", 1, F.col("n") - 1))
    return whole.withColumn("gaps", F.zip_with("ids", before, lambda a, b: a - b)).drop("ids")


def unsegmented(segs: DataFrame) -> DataFrame:
    """(key, id) of segments with gaps, by running sums within each array."""
    parts = segs.select("key", "prev_id", F.posexplode("gaps").alias("i", "gap"), "seg_no")
    w = Window.partitionBy("key", "seg_no").orderBy("i").rowsBetween(Window.unboundedPreceding, 0)
    return parts.select("key", (F.col("prev_id") + F.sum("gap").over(w)).alias("id"))
