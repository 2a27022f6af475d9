"""Mixing sources to target weights by Pareto order sampling.

Each source wants `target` words of its `source_size`. The whole part of target / source_size is certain: so many copies of every
document. What is then missing, the gap, is a sample of one more copy: a sample of fixed size, counted in words, with unequal
inclusion odds. A document's inclusion odds are proportional to its size, lambda = min(1, c * size), with c such that the expected
words are the gap; where c * size reaches 1 the copy is certain, and a document larger than the gap cannot be part of it. Each other
document draws u, uniform by a hash of the row, and ranks at odds(u) / odds(lambda); the lowest ranks are in. The cut lies between
the two ranks where the words come nearest to the gap; no rank is skipped.

All of it is aggregates and joins by source: sizes are counted by value to find c, ranks fall into buckets whose words are summed, and
only the bucket of the cut is put in order. Nothing is collected but totals, so sources may be hosts and one may hold most rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import BROADCAST_ROWS, SPACED_WORD, discard, row_key, stored, table
from .sharding import numbered

#: Documents in the bucket of the cut, about, and buckets of a source at most.
BUCKET_ROWS, FAN = 512, 1 << 20
WEIGHTS, MOST = (1, 2, 3), 3


def sources(rows: DataFrame, weights=WEIGHTS, most: float = MOST) -> DataFrame:
    """(source, source_size, n_rows, target): words wanted of each source, 100 % of all sizes by weight, at most `most` times a source's own size,
    what is above going to the others by weight until none is above. Sources weigh by place in code point order, null last."""
    sums = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_rows"))
    ranked, offsets, _ = numbered(sums.withColumn("last", F.col("source").isNull()), ["last", "source"])
    starts = ranked.sparkSession.createDataFrame(list(enumerate(offsets or [0])), "__part int, __start long")
    place = F.pmod(F.col("__start") + F.col("__at"), F.lit(len(weights))) + 1
    own = ranked.join(F.broadcast(starts), "__part").withColumn("weight", F.element_at(F.array(*(F.lit(w) for w in weights)), place.cast("int")))  # a row for each task
    own = stored(own.select("source", "source_size", "n_rows", "weight"), "sources")
    # A source is at its bound once the words for each unit of weight pass most * size / weight; that share only rises, so one number is the state.
    share, bound = -1.0, F.lit(most) * F.col("source_size")
    while True:
        full = F.lit(share) * F.col("weight") > bound
        t = own.agg(F.sum("source_size").alias("all"), F.sum(F.when(full, bound)).alias("full"), F.sum(F.when(~full, F.col("weight"))).alias("free")).first()
        fresh = ((t["all"] or 0) - (t["full"] or 0)) / t["free"] if t["free"] else share
        if fresh <= share:
            break
        share = fresh
    target = F.least(F.lit(share) * F.col("weight"), bound).cast("double")
    return stored(own.select("source", "source_size", "n_rows", target.alias("target")), "targets")


def sized(docs: DataFrame, seed: int) -> DataFrame:
    """doc_id, source, __key, __u and size for each row of docs. Rows alike in doc_id, text and source share __key, and so u, uniform in (0, 1)."""
    size = F.coalesce(F.regexp_count("text", F.lit(SPACED_WORD)), F.lit(0)).cast("long")
    key = row_key(F.lit(seed), *(F.col(c) for c in ("doc_id", "text", "source")))
    u = (F.shiftrightunsigned("__key", 11) + F.lit(0.5)) / F.lit(float(2**53))
    return docs.withColumns({"__key": key, "size": size}).withColumn("__u", u)


def _odds(p: Column) -> Column:
    return F.try_divide(p, 1 - p)


class Mix:
    """The decisions for a table of documents; `apply` adds `copies` to rows of sized()."""

    def __init__(self, docs: DataFrame, weights=WEIGHTS, most: float = MOST, seed: int = 11):
        self.seed = seed
        self.rows = stored(sized(docs.select("doc_id", "source", "text"), seed).select("doc_id", "source", "__key", "__u", "size"), "mix")
        plan = sources(self.rows, weights, most)
        self.few = plan.count() <= BROADCAST_ROWS
        rate = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0)
        plan = plan.withColumn("whole", F.least(F.floor(rate), F.lit(int(most))).cast("int"))
        plan = stored(plan.withColumn("gap", F.greatest(F.lit(0.0), F.col("target") - F.col("whole") * F.col("source_size"))), "plan")
        self.plan = stored(self._with_cuts(self._with_scales(plan)), "cuts")

    def _beside(self, rows: DataFrame, plan: DataFrame, *columns: str) -> DataFrame:
        """rows with columns of the plan of their source; a plan of few sources is broadcast."""
        side = plan.select(F.col("source").alias("__s"), *columns)
        return rows.join(self._hint(side), F.col("source").eqNullSafe(F.col("__s"))).drop("__s")

    def _hint(self, by_source: DataFrame) -> DataFrame:
        """Tables of a row a source are broadcast if there are few sources."""
        return F.broadcast(by_source) if self.few else by_source

    def _with_scales(self, plan: DataFrame) -> DataFrame:
        """plan with scale (c; null if all that fits is certain), sure (sizes from here to the gap are certain), left (words of the gap that remain for
        the others) and lone (the least size above the gap)."""
        sizes = self._beside(self.rows.where("size > 0"), plan, "gap").groupBy("source", "size").agg(F.count("*").alias("n"), F.first("gap").alias("gap"))
        up, words = Window.partitionBy("source").orderBy("size"), F.when(F.col("size") <= F.col("gap"), F.col("n") * F.col("size")).otherwise(0)
        fits = sizes.withColumns({"words": words, "upto": F.sum(words).over(up), "squares": F.sum(words * F.col("size").cast("double")).over(up)})
        fits = fits.withColumn("left", F.col("gap") - F.sum("words").over(Window.partitionBy("source")) + F.col("upto"))  # of the gap, once all larger ones are in
        fits = fits.withColumn("scale", F.when(F.col("size") <= F.col("gap"), F.try_divide(F.col("left"), F.col("squares"))))
        # From the largest size down a size is certain while scale * size is 1 or more.
        found = fits.groupBy(F.col("source").alias("__s")).agg(
            F.max_by(F.struct("scale", "size", "left"), F.when(F.col("scale") * F.col("size") < 1, F.col("size"))).alias("x"),
            F.sum("words").alias("fit"), F.min(F.when((F.col("size") > F.col("gap")) & (F.col("gap") > 0), F.col("size"))).alias("lone"),
        )
        out = plan.join(self._hint(found), plan["source"].eqNullSafe(F.col("__s")), "left")
        left = F.coalesce(F.col("x.left"), F.greatest(F.lit(0.0), F.col("gap") - F.coalesce("fit", F.lit(0))))
        return out.select(*plan.columns, F.col("x.scale").alias("scale"), F.coalesce(F.col("x.size"), F.lit(0)).alias("sure"), left.alias("left"), F.when(F.col("x.scale").isNull(), F.col("lone")).alias("lone"))

    def _ranks(self, rows: DataFrame) -> DataFrame:
        """Of rows beside gap, scale and sure: those that are drawn, with their ranks."""
        drawn = rows.where((F.col("size") > 0) & (F.col("size") <= F.col("sure")) & F.col("scale").isNotNull() & (F.col("scale") > 0))
        return drawn.withColumn("rank", F.try_divide(_odds(F.col("__u")), _odds(F.col("scale") * F.col("size"))))

    def _with_cuts(self, plan: DataFrame) -> DataFrame:
        """plan with cut (rank and key of the last document taken) and lone_key (that of a document above the gap that comes nearer than none)."""
        plan = stored(plan, "scaled")
        fan = F.least(F.lit(FAN), F.greatest(F.lit(1), F.expr(f"n_rows div {BUCKET_ROWS}")))
        ranked = self._ranks(self._beside(self.rows, plan.withColumn("fan", fan), "gap", "scale", "sure", "left", "fan"))
        ranked = ranked.withColumn("bucket", F.least(F.floor(F.col("rank") / (F.col("rank") + 1) * F.col("fan")), F.col("fan") - 1))
        sums = ranked.groupBy("source", "bucket").agg(F.sum("size").alias("words"), F.first("left").alias("left"))
        up = Window.partitionBy("source").orderBy("bucket")
        sums = sums.withColumn("before", F.sum("words").over(up) - F.col("words"))
        at = sums.where("before <= left").groupBy("source").agg(F.max_by(F.struct("bucket", "before"), "bucket").alias("x"))
        at = stored(at.select(F.col("source").alias("__s"), "x.bucket", "x.before"), "bucket")
        near = ranked.withColumnRenamed("bucket", "own").join(self._hint(at), F.col("source").eqNullSafe(F.col("__s")) & (F.col("own") == F.col("bucket")))
        units = near.groupBy("source", "rank", "__key").agg(F.sum("size").alias("size"), F.first("left").alias("left"), F.first("before").alias("before"))
        line = Window.partitionBy("source").orderBy("rank", "__key")
        units = units.withColumn("upto", F.col("before") + F.sum("size").over(line))
        # The first that does not fit is in if that comes nearer.
        taken = (F.col("upto") <= F.col("left")) | ((F.col("upto") - F.col("size") <= F.col("left")) & (F.col("upto") - F.col("left") < F.col("left") - F.col("upto") + F.col("size")))
        last = units.where(taken).groupBy(F.col("source").alias("__t")).agg(F.max(F.struct("rank", "__key")).alias("cut"))
        cuts = at.join(self._hint(last), F.col("__s").eqNullSafe(F.col("__t")), "left").select("__s", "cut", "bucket")
        alone = self._beside(self.rows, plan, "lone", "left").where("size = lone and size < 2 * left").groupBy("source").agg(F.min("__key").alias("lone_key"))
        out = plan.withColumn("fan", fan).join(self._hint(cuts), plan["source"].eqNullSafe(F.col("__s")), "left").drop("__s")
        alone = alone.select(F.col("source").alias("__t"), "lone_key")
        return out.join(self._hint(alone), out["source"].eqNullSafe(F.col("__t")), "left").drop("__t")

    def apply(self, rows: DataFrame) -> DataFrame:
        """rows with source_size, target and copies. rows: as sized() gives them."""
        out = self._beside(rows, self.plan, *(c for c in self.plan.columns if c != "source"))
        chance = F.col("scale") * F.col("size")
        drawn = (F.col("size") > 0) & (F.col("size") <= F.col("sure")) & (chance > 0)
        rank = F.try_divide(_odds(F.col("__u")), _odds(chance))
        bucket = F.least(F.floor(rank / (rank + 1) * F.col("fan")), F.col("fan") - 1)
        below = (F.col("bucket") > bucket) | ((F.col("bucket") == bucket) & (F.struct(rank.alias("rank"), "__key") <= F.col("cut")))
        sure = (F.col("size") > F.col("sure")) & (F.col("size") <= F.col("gap"))
        more = sure | (drawn & below) | ((F.col("size") == F.col("lone")) & (F.col("__key") == F.col("lone_key")))
        return out.withColumn("copies", F.col("whole") + F.coalesce(more, F.lit(False)).cast("int")).drop(*(c for c in self.plan.columns if c not in ("source", "source_size", "target")))


def mix(docs: DataFrame, weights=WEIGHTS, most: float = MOST, seed: int = 11) -> DataFrame:
    """docs, each row as many times as the mix takes it, with the columns of docs.

    A null source is a source of its own, the last one; a null or empty text has size 0 and goes with the
    certain copies. Rows alike in doc_id, text and source are taken or left together. An empty table
    gives an empty one. Columns of docs called copies, source_size or target come through as they were.
    """
    names = docs.columns
    kept = docs.select(*(F.col(f"`{c}`").alias(c) for c in ("doc_id", "source", "text")), F.struct(*(F.col(f"`{c}`") for c in names)).alias("__row"))
    m = Mix(docs, weights, most, seed)
    out = m.apply(sized(kept, seed))
    return out.where("copies > 0").withColumn("__i", F.explode(F.sequence(F.lit(1), "copies"))).select("__row.*")


def op8_pareto_mix(spark, sf_dir: str) -> DataFrame:
    m = Mix(table(spark, sf_dir, "documents"))
    return m.apply(m.rows).select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"))
