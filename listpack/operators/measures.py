"""Measures of codecs and statistics of lists; long sums inside, one division at the end."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import bits as B
from ..functions import kernels as K


def bpi(priced: DataFrame, *by: str) -> DataFrame:
    """ints, bits and bits per integer of (n, bits) rows."""
    sums = priced.groupBy(*by).agg(F.sum("n").cast("long").alias("ints"), F.sum("bits").cast("long").alias("bits"))
    return sums.withColumn("bpi", F.round(F.col("bits") / F.col("ints"), 6))


def loss(report: DataFrame) -> DataFrame:
    """Per cent above the best codec of the collection; an entropy row counts for no best."""
    best = F.min(F.when(F.col("codec") != "entropy", F.col("bpi"))).over(Window.partitionBy("collection"))
    return report.withColumn("loss_pct", F.round((F.col("bpi") / best - 1) * 100, 3))


def gain(report: DataFrame, base: str) -> DataFrame:
    """How many times smaller than in the base order."""
    b = report.where(F.col("ordering") == base).select("collection", "codec", F.col("bpi").alias("base_bpi"))
    return report.join(b, ["collection", "codec"]).withColumn("gain", F.round(F.col("base_bpi") / F.col("bpi"), 4)).drop("base_bpi")


def entropy(gaps: DataFrame) -> DataFrame:
    """ints and h0, the zeroth-order entropy of pooled gaps; gaps are counted before they meet."""
    counts = gaps.groupBy("gap").agg(F.count("*").alias("c"))
    s = counts.agg(F.sum("c").alias("ints"), F.sum(F.col("c") * F.log2("c")).alias("x"))
    return s.select("ints", F.round(F.log2("ints") - F.col("x") / F.col("ints"), 6).alias("h0"))


def entropy_by_list(gaps: DataFrame) -> DataFrame:
    """The entropy of each list, weighted by its length."""
    counts = gaps.groupBy("key", "gap").agg(F.count("*").alias("c"))
    lists = counts.groupBy("key").agg(F.sum("c").alias("n"), F.sum(F.col("c") * F.log2("c")).alias("x"))
    return lists.agg(F.sum("n").alias("ints"), F.round(F.sum(F.col("n") * F.log2("n") - F.col("x")) / F.sum("n"), 6).alias("h0"))


def code_bits(gaps: DataFrame, code: str) -> DataFrame:
    """(key, n, bits) of a code whose length is a column; no Python."""
    return gaps.groupBy("key").agg(F.count("*").alias("n"), F.sum(B.CODES[code](F.col("gap"))).cast("long").alias("bits"))


def golomb_bits(gaps: DataFrame, rice: bool = False) -> DataFrame:
    """(key, n, bits) with the parameter from each list's mean gap."""
    sums = gaps.groupBy("key").agg(F.count("*").alias("n"), F.sum("gap").alias("s"))
    m = F.greatest(F.lit(1), F.floor(F.col("s") * 69 / (F.col("n") * 100) + 0.5)).cast("long")
    param = sums.select("key", (B.blen(m) - 1 if rice else m).alias("m"))
    cost = (B.rice_bits if rice else B.golomb_bits)(F.col("gap"), F.col("m"))
    return gaps.join(param, "key").groupBy("key").agg(F.count("*").alias("n"), F.sum(cost).cast("long").alias("bits"))


def huffman(gaps: DataFrame, symbols: int = 1 << 16) -> DataFrame:
    """ints and bits of one static code for all gaps: at most `symbols` gaps have codewords, the others follow an escape in the delta code.
    Only the counts of those symbols reach the driver."""
    counts = gaps.groupBy("gap").agg(F.count("*").alias("c"))
    kept = counts.orderBy(F.desc("c"), "gap").limit(symbols)
    own = {r["gap"]: r["c"] for r in kept.collect()}
    total = counts.agg(F.sum("c").alias("n"), F.count("*").alias("kinds")).first()
    rest = (total["n"] or 0) - sum(own.values())
    lengths = K.huffman_lengths({**own, **({0: rest} if rest else {})}) if own else {}
    code = gaps.sparkSession.createDataFrame([(int(g), int(b)) for g, b in lengths.items()], "gap long, len long")
    escape = int(lengths.get(0, 0))
    cost = F.coalesce(F.col("len"), F.lit(escape) + B.delta_bits(F.col("gap")))
    return counts.join(code, "gap", "left").agg(F.sum("c").alias("ints"), F.sum(F.col("c") * cost).cast("long").alias("bits"))


def table_hits(gaps: DataFrame, code: str, width: int = 16) -> DataFrame:
    """Share of codewords that one lookup of `width` bits decodes."""
    return gaps.agg(F.count("*").alias("ints"), F.count_if(B.CODES[code](F.col("gap")) <= width).alias("hits")).withColumn("share", F.round(F.col("hits") / F.col("ints"), 6))


def collection_stats(postings: DataFrame) -> DataFrame:
    """lists, ints, the longest list, the mean length, documents and the bytes of plain 32-bit ids."""
    lists = postings.groupBy("key").agg(F.count("*").alias("n"))
    a = lists.agg(F.count("*").alias("lists"), F.sum("n").alias("ints"), F.max("n").alias("longest"), F.round(F.sum("n") / F.count("*"), 6).alias("mean_len"))
    b = postings.agg(F.count_distinct("id").alias("docs"))
    return a.crossJoin(b).withColumn("plain_bytes", F.col("ints") * 4)  # one row each


def gap_head(gaps: DataFrame, top: int = 10) -> DataFrame:
    """The per cent of gaps that are 1, 2, ... top."""
    n = gaps.groupBy("gap").agg(F.count("*").alias("c"))
    total = n.agg(F.sum("c").alias("t"))
    return n.where(F.col("gap") <= top).crossJoin(F.broadcast(total)).select("gap", "c", F.round(100 * F.col("c") / F.col("t"), 6).alias("pct"))  # total: one row


def gap_shape(gaps: DataFrame) -> DataFrame:
    """Skewness of the gaps, the slope of log count over log gap (a power law's exponent), and the share of ones."""
    n = gaps.groupBy("gap").agg(F.count("*").alias("c"))
    x = F.col("gap").cast("double")
    s = n.agg(F.sum("c").alias("n"), F.sum(x * F.col("c")).alias("s1"), F.sum(x * x * F.col("c")).alias("s2"), F.sum(x * x * x * F.col("c")).alias("s3"), F.sum(F.when(F.col("gap") == 1, F.col("c"))).alias("ones"), F.regr_slope(F.log2("c"), F.log2("gap")).alias("slope"))
    m, v = F.col("s1") / F.col("n"), F.col("s2") / F.col("n") - (F.col("s1") / F.col("n")) ** 2
    skew = (F.col("s3") / F.col("n") - 3 * m * v - m**3) / v**1.5
    return s.select("n", F.round(skew, 4).alias("skewness"), F.round("slope", 4).alias("slope"), F.round(F.coalesce("ones", F.lit(0)) / F.col("n"), 6).alias("ones_share"))


def blocks_of(parts: DataFrame) -> DataFrame:
    """(key, seg_no, block, k, b) of partitions with blocks and widths."""
    zipped = F.arrays_zip("blocks", "widths")
    return parts.select("key", "seg_no", F.posexplode(zipped).alias("block", "x")).select("key", "seg_no", "block", F.col("x.blocks").alias("k"), F.col("x.widths").alias("b"))


def histogram(blocks: DataFrame, column: str) -> DataFrame:
    """How many blocks have each length (k) or width (b), and their per cent."""
    n = blocks.groupBy(column).agg(F.count("*").alias("blocks"))
    total = n.agg(F.sum("blocks").alias("t"))
    return n.crossJoin(F.broadcast(total)).select(column, "blocks", F.round(100 * F.col("blocks") / F.col("t"), 6).alias("pct"))  # total: one row


def block_shares(blocks: DataFrame) -> DataFrame:
    """Blocks, and those of width 0, wider than 8, and of length 8 or 16."""
    return blocks.agg(F.count("*").alias("blocks"), F.count_if(F.col("b") == 0).alias("zero_bit"), F.count_if(F.col("b") > 8).alias("wide"), F.count_if(F.col("k").isin(8, 16)).alias("k8_16"))


def waste(segs: DataFrame, parts: DataFrame) -> DataFrame:
    """(key, n, plain, plain_ceil, resid): bits above each value's own length when all of a block have its width; above what each value takes when stored less one (plain_ceil); for the bit-length encoder the width of the block of lengths less that of the length (resid), on the same blocks."""
    sliced = F.transform(F.sequence(F.lit(1), F.size("blocks")), lambda j: F.slice("gaps", F.aggregate(F.slice("blocks", 1, j - 1), F.lit(1).cast("long"), lambda a, b: a + b).cast("int"), F.element_at("blocks", j.cast("int")).cast("int")))
    each = segs.select("key", "seg_no", "gaps").join(parts.select("key", "seg_no", "blocks"), ["key", "seg_no"]).select("key", "seg_no", F.posexplode(sliced).alias("j", "v"))
    v = each.select("key", "seg_no", "j", F.explode("v").alias("x"), F.array_max("v").alias("m"))
    plain = B.clog(F.col("m")) - B.blen(F.col("x"))
    resid = B.clog(B.blen(F.col("m"))) - B.clog(B.blen(F.col("x")))
    return v.groupBy("key").agg(F.count("*").alias("n"), F.sum(plain).cast("long").alias("plain"), F.sum(B.clog(F.col("m")) - B.clog(F.col("x"))).cast("long").alias("plain_ceil"), F.sum(resid).cast("long").alias("resid"))


def overhead(encoded: DataFrame) -> DataFrame:
    """Sums of each part of the bits, with padding and side information, which the price leaves out."""
    return encoded.agg(*(F.sum(f"bits.{p}").alias(p) for p in ("m1", "m2", "body", "resid", "pad", "side")))


def tradeoff(points: DataFrame) -> DataFrame:
    """bpi and speed of each codec brought to -1..1."""
    w = Window.partitionBy("collection")
    scaled = lambda c: F.round(2 * (F.col(c) - F.min(c).over(w)) / (F.max(c).over(w) - F.min(c).over(w)) - 1, 6)
    return points.select("collection", "codec", scaled("bpi").alias("size"), scaled("speed").alias("speed"))


def pareto(points: DataFrame, size: str = "bits", speed: str = "speed") -> DataFrame:
    """The codecs that no other beats in size or speed without losing in the other: small and fast is good. points: a row for each codec."""
    a, b = points.alias("a"), points.alias("b")
    better = (F.col(f"b.{size}") <= F.col(f"a.{size}")) & (F.col(f"b.{speed}") >= F.col(f"a.{speed}")) & ((F.col(f"b.{size}") < F.col(f"a.{size}")) | (F.col(f"b.{speed}") > F.col(f"a.{speed}")))
    return a.join(b, (F.col("a.collection") == F.col("b.collection")) & better, "left_anti")


def choose(priced: DataFrame, frequency: DataFrame, weight: float, cost: dict[str, float]) -> DataFrame:
    """(key, codec): for each list the codec with the least bits + weight * reads * decoding cost. priced: (key, codec, n, bits)."""
    price = F.create_map(*(x for k, v in cost.items() for x in (F.lit(k), F.lit(v))))
    total = F.col("bits") + F.lit(weight) * F.coalesce("reads", F.lit(0)) * F.col("n") * price[F.col("codec")]
    return priced.join(frequency, "key", "left").groupBy("key").agg(F.min_by("codec", F.struct(total, "codec")).alias("codec"))
