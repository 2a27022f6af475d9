"""Benchmark decontamination by a prefix-filtered set join, in DataFrame operations only.

An item's windows are its runs of WINDOW words. A window's set is its shingles of up to SHINGLE words, each with its place. One pass over
the documents finds where shingles of the benchmark occur; their counts over all documents order them by rarity. A window is
contained in a document only if all its shingles are, so one token, its rarest shingle, is the necessary prefix; only occurrences of
prefixes make candidates. The shingle's place in the window fixes where the window would lie (positional bound), which must be inside the
document (length bound); then every other shingle must occur at its own place, which is exact containment of the words.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import BROADCAST_ROWS, lower_ascii, row_key, stored, table

WINDOW, SHINGLE = 10, 5
#: A counted benchmark of up to BROADCAST_ROWS shingles and so many bytes is broadcast; a larger one is shuffled.
BROADCAST_BYTES = 32 << 20
#: Fixed value: the ASCII characters that are no part of a word, as a pattern and as a list.
BETWEEN = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
BETWEEN_CHARS = "".join(chr(i) for r in (range(0x30), range(0x3A, 0x61), range(0x7B, 0x80)) for i in r)
#: Stands before the first word of a document and brings one row of each through the join.
HEAD = 0


def words(text: Column) -> Column:
    inner = F.btrim(lower_ascii(text), F.lit(BETWEEN_CHARS))
    return F.when(inner == "", F.array().cast("array<string>")).otherwise(F.split(inner, BETWEEN))


def item_windows(items: DataFrame, window: int = WINDOW) -> DataFrame:
    """(item_id, win, win_id): the distinct windows of each item. Items without words have none."""
    w = items.select("item_id", words(F.col("text")).alias("w")).where(F.size("w") > 0)
    width = F.least(F.lit(window), F.size("w"))
    starts = F.sequence(F.lit(1), F.size("w") - width + 1)
    wins = w.select("item_id", F.explode(F.transform(starts, lambda i: F.slice("w", i, width))).alias("win")).distinct()
    return wins.withColumn("win_id", F.sha1(F.array_join("win", " ").cast("binary")))


class Benchmark:
    """The windows of the items and their shingles, as stored tables."""

    def __init__(self, items: DataFrame, window: int = WINDOW, shingle: int = SHINGLE):
        self.of_items = stored(item_windows(items, window), "windows")
        k = F.least(F.lit(shingle), F.size("win"))
        cut = F.transform(F.sequence(F.lit(1), F.size("win") - k + 1), lambda i: F.slice("win", i, k))
        wins = self.of_items.select("win_id", "win").distinct()
        places = wins.select("win_id", F.size("win").alias("len"), k.alias("k"), F.size(cut).alias("tokens"), F.posexplode(cut).alias("at", "token"))
        self.tokens = stored(places.withColumn("h", F.xxhash64("token")), "tokens")
        shapes = self.tokens.groupBy("k").agg(F.count("*").alias("n"), F.sum(F.octet_length(F.array_join("token", " "))).alias("bytes")).collect()  # one row per width
        self.widths = sorted(r["k"] for r in shapes)
        self.small = sum(r["n"] for r in shapes) <= BROADCAST_ROWS and sum(r["bytes"] for r in shapes) <= BROADCAST_BYTES
        self.vocabulary = self.tokens.select("h", "k", "token").distinct()

    def hint(self, df: DataFrame) -> DataFrame:
        return F.broadcast(df) if self.small else df

    def occurrences(self, docs: DataFrame) -> DataFrame:
        """(doc_id, __key, pos, h, token, n_words): the places of the benchmark's shingles, from 1, and a row with pos 0 for each row of docs (doc_id, text)."""
        w = docs.select("doc_id", row_key(F.col("doc_id"), F.col("text")).alias("__key"), F.array_prepend(words(F.col("text")), "").alias("w"))
        # The outer form of the generator: the inner one makes the optimizer tokenise again to filter out empty arrays.
        at = w.select("doc_id", "__key", "w", F.posexplode_outer("w").alias("pos", "word"))
        n_words, parts = (F.size("w") - 1).cast("long"), []
        for i, width in enumerate(self.widths or [SHINGLE]):
            piece = F.slice("w", F.col("pos") + 1, width)
            h = F.when(F.col("pos") == 0, F.lit(HEAD).cast("long")).otherwise(F.xxhash64(piece))
            inside = (F.col("pos") + width <= F.size("w")) & (F.col("pos") > 0)
            own = at.where(inside | (F.col("pos") == 0) if i == 0 else inside).select("doc_id", "__key", "pos", h.alias("h"), "w", n_words.alias("n_words"))
            known = self.vocabulary.where(F.col("k") == width).select("h", "token")
            head = docs.sparkSession.range(1).select(F.lit(HEAD).cast("long").alias("h"), F.lit(None).cast("array<string>").alias("token"))
            same = (F.col("pos") == 0) & F.col("token").isNull() | (F.slice("w", F.col("pos") + 1, width) == F.col("token"))
            if self.small:
                found = own.join(F.broadcast(known.unionByName(head)), "h").where(same)
            else:  # the words stay behind; equal hashes are compared word by word for the rows that have them
                lean = own.where("pos > 0").select("doc_id", "__key", "pos", "h", "n_words").join(known, "h")
                texts = w.join(lean.select("__key").distinct(), "__key", "left_semi").select("__key", "w").dropDuplicates(["__key"])
                found = lean.join(texts, "__key").where(F.slice("w", F.col("pos") + 1, width) == F.col("token"))
                if i == 0:
                    found = found.unionByName(own.where("pos = 0").withColumn("token", F.lit(None).cast("array<string>")))
            parts.append(found.select("doc_id", "__key", "pos", "h", "token", "n_words"))
        return stored(reduce(DataFrame.unionByName, parts), "occurrences")

    def hits(self, occurrences: DataFrame) -> DataFrame:
        """(__key, start, len, win_id) for each place where a window lies."""
        seen = occurrences.where("pos > 0").select("__key", "pos", "h", "token", "n_words").distinct()
        counted = seen.groupBy("h", "token").agg(F.count("*").alias("seen"))
        rarest = F.min(F.struct(F.coalesce("seen", F.lit(0)).alias("seen"), "h", "at", "token")).alias("x")
        prefix = stored(self.tokens.join(self.hint(counted) if self.small else counted, ["h", "token"], "left").groupBy("win_id", "len", "tokens").agg(rarest), "prefixes")
        prefix = prefix.where("x.seen > 0").select("x.h", "x.token", "x.at", "win_id", "len", "tokens")
        maybe = seen.join(self.hint(prefix), ["h", "token"]).withColumn("start", F.col("pos") - F.col("at"))
        maybe = maybe.where((F.col("start") >= 1) & (F.col("start") + F.col("len") - 1 <= F.col("n_words"))).select("__key", "start", "len", "tokens", "win_id")
        # A window of one shingle is its own proof; the others need all their shingles in place.
        long = maybe.where("tokens > 1").join(self.hint(self.tokens.select("win_id", "at", "h", "token")), "win_id").withColumn("pos", F.col("start") + F.col("at"))
        proven = long.join(seen.select("__key", "pos", "h", "token"), ["__key", "pos", "h", "token"])
        whole = proven.groupBy("__key", "start", "len", "tokens", "win_id").agg(F.count("*").alias("n")).where("n = tokens")
        return maybe.where("tokens = 1").select("__key", "start", "len", "win_id").unionByName(whole.select("__key", "start", "len", "win_id"))


def contamination(docs: DataFrame, items: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, __key, n_words, n_hit, n_items, items (sorted as strings), items_sha256, contaminated: a row for each row of docs.

    Null texts have no words; so have texts of white space and ASCII punctuation alone. Rows alike in doc_id and text have equal
    results; a null doc_id is a value like others. Items that repeat, or share an item_id, count once each by
    item_id; a null item_id is not named among the items but its windows count. An empty benchmark contaminates nothing.
    """
    b = Benchmark(items, window)
    places = b.occurrences(docs)
    found = stored(b.hits(places), "hits")
    spans = found.groupBy("__key", "start").agg(F.max("len").alias("len"))
    before = Window.partitionBy("__key").orderBy("start").rowsBetween(Window.unboundedPreceding, -1)
    end = F.col("start") + F.col("len")
    spans = spans.withColumn("covered", F.coalesce(F.max(end).over(before), F.lit(0)))
    n_hit = spans.groupBy("__key").agg(F.sum(F.greatest(F.lit(0), end - F.greatest("covered", "start"))).cast("long").alias("n_hit"))
    of_items = b.of_items.where("item_id is not null").select("win_id", F.col("item_id").cast("string").alias("item_id"))
    named = found.select("__key", "win_id").distinct().join(b.hint(of_items), "win_id").select("__key", "item_id").distinct()
    named = named.groupBy("__key").agg(F.sort_array(F.collect_list("item_id")).alias("items"))
    base = places.where("pos = 0").select("doc_id", "__key", "n_words")
    out = base.join(n_hit.join(named, "__key", "left"), "__key", "left")
    ids = F.coalesce("items", F.array().cast("array<string>"))
    return out.select(
        "doc_id", "__key", "n_words", F.coalesce("n_hit", F.lit(0)).alias("n_hit"), F.size(ids).cast("long").alias("n_items"), ids.alias("items"),
        F.sha2(F.array_join(ids, ","), 256).alias("items_sha256"), (F.coalesce("n_hit", F.lit(0)) > 0).alias("contaminated"),
    )


def clean(docs: DataFrame, items: DataFrame, window: int = WINDOW) -> DataFrame:
    """docs without the rows in which a benchmark window occurs; columns as they were."""
    b = Benchmark(items, window)
    dirty = stored(b.hits(b.occurrences(docs.select("doc_id", "text"))).select("__key").distinct(), "dirty")
    whole = docs.select(row_key(F.col("doc_id"), F.col("text")).alias("__key"), F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("__row"))
    return whole.join(dirty, "__key", "left_anti").select("__row.*")


def op1_decontaminate(spark, sf_dir: str) -> DataFrame:
    found = contamination(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


#: The same result in DuckDB.
OP1_SQL = r"""
WITH d AS MATERIALIZED (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
wins AS MATERIALIZED (
  SELECT DISTINCT item_id, array_to_string(w[i : i + least(10, len(w)) - 1], ' ') AS win, least(10, len(w)) AS n
  FROM b, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS t(i) WHERE len(w) > 0),
lens AS (SELECT DISTINCT n FROM wins),
found AS MATERIALIZED (
  SELECT s.doc_id, s.i, s.n, wins.item_id
  FROM (SELECT doc_id, i, n, array_to_string(w[i : i + n - 1], ' ') AS win FROM d, lens, unnest(range(1, len(w) - n + 2)) AS t(i) WHERE len(w) >= n) AS s
  JOIN wins ON wins.win = s.win AND wins.n = s.n),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM found, unnest(range(i, i + n)) AS t(p) GROUP BY doc_id),
ids AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS items
  FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item_id FROM found) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN ids USING (doc_id)
"""
