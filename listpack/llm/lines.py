"""Line dedup by an exact set-similarity join.

A line's set is its distinct words. Words are ordered by rarity: counts over all documents, by hash bucket, so the table of counts has a fixed
size and any tie is broken by the hash. Two sets of Jaccard similarity 0.8 share a word among the first |s| - ceil(0.8 |s|) + 1 of each
(prefix filter); 64 parities of each set (sets that differ in d words differ in at most d parities), length and position bounds discard pairs
before the words themselves are fetched and compared. A line goes if an earlier line, in the order of (doc_id, line), is as similar, whether that one stays or not.

Equal sets are one row. Each set first meets only the earliest set of each of its prefix words' lists, which settles groups of
near copies without their pairs; what is left meets the rest.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytehash import Spans, buffers, chunks, mix
from .common import discard, few_or_shuffled, row_key, small_or_shuffled, stored, table
from .sharding import numbered

#: Similarity as a fraction, buckets of the counts, and bytes tokenised at once.
NUMERATOR, DENOMINATOR, BUCKETS, PIECE = 4, 5, 1 << 16, 1 << 18
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def words(column) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(row, line, hash) of the words of a text column in their order, a few rows at a time."""
    data, offsets = buffers(column)
    for first, last in chunks(offsets, PIECE):
        lo, at = int(offsets[first]), offsets[first : last + 1] - offsets[first]
        b = _LOWER[data[lo : lo + int(at[-1])]]
        if not len(b):
            continue
        word = ~_SPACE[b]
        edge = np.diff(word.astype(np.int8), prepend=0, append=0)
        begin, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        inner = at[1:-1]
        inner = inner[(inner > 0) & (inner < len(b))]
        inner = np.unique(inner[word[inner] & word[inner - 1]])  # rows that meet without a space between them
        if len(inner):
            begin, end = np.sort(np.append(begin, inner)), np.sort(np.append(end, inner))
        if not len(begin):
            continue
        row = np.searchsorted(at, begin, side="right") - 1
        breaks = np.flatnonzero(b == 10)
        line = np.searchsorted(breaks, begin) - np.searchsorted(breaks, at[row])
        yield row + first, line, Spans(b).hash(begin, end)


def tokens(column, ranks: np.ndarray | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """(row, line, hash, head) of the distinct words of each line, rarest first where the ranks of the buckets are given; head: where lines begin."""
    for row, line, h in words(column):
        fresh = np.concatenate([[True], (row[1:] != row[:-1]) | (line[1:] != line[:-1])])
        own = (np.cumsum(fresh) - 1).astype(np.uint64)
        bucket = (h >> np.uint64(48)).astype(np.int64)
        # One key a word: its line, its rarity, and hash bits, of which bucket and rest make 44.
        rank = ranks[bucket] if ranks is not None else bucket
        if own[-1] >= 1 << 20:  # one text of a million lines
            order = np.lexsort((h, rank, own))
        else:
            order = np.argsort(own << np.uint64(44) | rank.astype(np.uint64) << np.uint64(28) | h & np.uint64(2**28 - 1))
        row, line, h, own = row[order], line[order], h[order], own[order]
        keep = np.concatenate([[True], (h[1:] != h[:-1]) | (own[1:] != own[:-1])])
        row, line, h, own = row[keep], line[keep], h[keep], own[keep]
        yield row, line, h, np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))


def word_ranks(docs: DataFrame) -> np.ndarray:
    """The order of the buckets by how many words of all documents fall into them; BUCKETS numbers, whatever the corpus."""
    import pyarrow as pa

    def run(batches: Iterator) -> Iterator:
        total = np.zeros(BUCKETS, dtype=np.int64)
        for batch in batches:
            for _, _, h in words(batch.column("text")):
                total += np.bincount((h >> np.uint64(48)).astype(np.int64), minlength=BUCKETS)
        some = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(total[some])], names=["bucket", "n"])

    counts = np.zeros(BUCKETS, dtype=np.int64)
    for r in docs.select("text").mapInArrow(run, "bucket int, n long").groupBy("bucket").agg(F.sum("n").alias("n")).collect():
        counts[r["bucket"]] = r["n"]
    ranks = np.empty(BUCKETS, dtype=np.int64)
    ranks[np.argsort(counts, kind="stable")] = np.arange(BUCKETS)
    return ranks


def prefix_length(n: np.ndarray) -> np.ndarray:
    return n - -(-n * NUMERATOR // DENOMINATOR) + 1


def line_sets(docs: DataFrame, ranks: np.ndarray) -> DataFrame:
    """(doc_id, __key, line, s1, s2, n, sig, prefix) of the lines with words; s1 and s2 name the set."""
    import pyarrow as pa

    sent = docs.sparkSession.sparkContext.broadcast(ranks)  # BUCKETS numbers

    def run(batches: Iterator) -> Iterator:
        for batch in batches:
            keys, ids = batch.column("__key").to_numpy(zero_copy_only=False), batch.column("doc_id")
            for row, line, h, head in tokens(batch.column("text"), sent.value):
                n = np.diff(np.append(head, len(h)))
                s1, s2 = (np.add.reduceat(mix(h + np.uint64(salt)), head) for salt in (1, 2))
                sig = np.bitwise_xor.reduceat(np.uint64(1) << (h & np.uint64(63)), head)
                sized = prefix_length(n)
                taken = np.arange(len(h)) - np.repeat(head, n) < np.repeat(sized, n)
                prefix = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sized)]).astype(np.int32)), pa.array(h[taken].view(np.int64)))
                arrays = [ids.take(pa.array(row[head])), pa.array(keys[row[head]]), pa.array(line[head].astype(np.int32)), pa.array(s1.view(np.int64)), pa.array(s2.view(np.int64)), pa.array(n.astype(np.int32)), pa.array(sig.view(np.int64)), prefix]
                yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "__key", "line", "s1", "s2", "n", "sig", "prefix"])

    schema = docs.select("doc_id", "__key", *(F.lit(0).cast(t).alias(c) for c, t in (("line", "int"), ("s1", "long"), ("s2", "long"), ("n", "int"), ("sig", "long"))), F.array(F.lit(0).cast("long")).alias("prefix")).schema
    return docs.select("doc_id", "__key", "text").mapInArrow(run, schema)


def few_apart(apart, nx, ny):
    """What similar sets of nx and ny members keep that differ in `apart` members, or in a lower bound of them."""
    return apart * (NUMERATOR + DENOMINATOR) <= (nx + ny) * (DENOMINATOR - NUMERATOR)


def close_enough(nx, ny, px, py):
    """Bounds that every similar pair keeps at its first common prefix word, whole numbers only, as this runs for every pair of a word's list."""
    room = F.least(nx - px, ny - py)
    return (room * (NUMERATOR + DENOMINATOR) >= (nx + ny) * NUMERATOR) & (F.least(nx, ny) * DENOMINATOR >= F.greatest(nx, ny) * NUMERATOR)


def verified(pairs: DataFrame, sets: DataFrame, docs: DataFrame) -> DataFrame:
    """The x of the pairs (x, y) of set numbers whose words are similar enough; the words are read from the documents that have the sets first."""
    import pyarrow as pa

    wanted = pairs.select(F.col("x").alias("sid")).unionByName(pairs.select(F.col("y").alias("sid"))).distinct()
    asked = stored(sets.select("sid", "__key", "line").join(wanted, "sid").groupBy("__key").agg(F.collect_list(F.struct("line", "sid")).alias("ask")), "asked")
    texts = docs.select("__key", "text")

    def read(batches: Iterator) -> Iterator:
        for batch in batches:
            asks = [{q["line"]: q["sid"] for q in ask} for ask in batch.column("ask").to_pylist()]
            for row, line, h, head in tokens(batch.column("text")):
                ends = np.append(head[1:], len(h))
                place = h >> np.uint64(8) & np.uint64(255)
                bit = np.uint64(1) << (place & np.uint64(63))
                lanes = [np.bitwise_xor.reduceat(np.where(place >> np.uint64(6) == lane, bit, 0).astype(np.uint64), head).view(np.int64) for lane in range(4)]
                found = [(asks[r].get(i), j, a, b) for j, (r, i, a, b) in enumerate(zip(row[head].tolist(), line[head].tolist(), head.tolist(), ends.tolist())) if i in asks[r]]
                if found:
                    at = [f[1] for f in found]
                    arrays = [pa.array([f[0] for f in found]), *(pa.array(x[at]) for x in lanes), pa.array([h[a:b].view(np.int64) for *_, a, b in found], pa.list_(pa.int64()))]
                    yield pa.RecordBatch.from_arrays(arrays, names=["sid", "b0", "b1", "b2", "b3", "words"])

    found = stored(texts.join(small_or_shuffled(asked, "ask"), "__key").mapInArrow(read, "sid long, b0 long, b1 long, b2 long, b3 long, words array<long>"), "words")
    c, bits = F.col, ("b0", "b1", "b2", "b3")
    # 256 parities of each set first: most pairs that are not similar end here, and only the others fetch words.
    brief = found.select("sid", F.size("words").alias("n"), *bits).dropDuplicates(["sid"])
    side = lambda name: brief.select(c("sid").alias(name), c("n").alias(f"n{name}"), *(c(b).alias(f"{b}{name}") for b in bits))
    apart = sum((F.bit_count(c(f"{b}x").bitwiseXOR(c(f"{b}y"))) for b in bits), F.lit(0))
    likely = pairs.join(side("x"), "x").join(side("y"), "y").where(few_apart(apart, c("nx"), c("ny"))).select("x", "y")
    words = found.select("sid", "words").dropDuplicates(["sid"])
    both = likely.join(words.select(c("sid").alias("x"), c("words").alias("wx")), "x").join(words.select(c("sid").alias("y"), c("words").alias("wy")), "y")
    common = F.size(F.array_intersect("wx", "wy"))
    out = stored(both.where(common * (NUMERATOR + DENOMINATOR) >= (F.size("wx") + F.size("wy")) * NUMERATOR).select("x").distinct(), "similar")
    discard(pairs, asked, found)
    return out


def later_lines(docs: DataFrame) -> DataFrame:
    """(__key, line): the lines that go. docs: doc_id, __key and text. Lines are numbered from 0."""
    lines = stored(line_sets(docs, word_ranks(docs)), "lines")
    order = F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "__key", "line")
    sets = lines.groupBy("s1", "s2").agg(F.min(order).alias("o")).select("s1", "s2", "o.z", "o.doc_id", "o.__key", "o.line")
    ranked, _, _ = numbered(sets, ["z", "doc_id", "__key", "line"])
    sid = F.call_function("shiftleft", F.col("__part").cast("long"), F.lit(40)).bitwiseOR(F.col("__at"))  # rises with the order
    sets = ranked.select(sid.alias("sid"), "s1", "s2", "__key", "line")
    own = lines.select("__key", "line", "n", "sig", "prefix").join(sets.select("sid", "__key", "line"), ["__key", "line"])
    # A set's size and the place of a prefix word in it share a number.
    entries = own.select("sid", "n", "sig", F.posexplode("prefix").alias("pos", "word"))
    entries = entries.select("word", "sid", "sig", (F.col("n") * F.lit(1 << 32) + F.col("pos")).alias("np")).repartition("word")
    lists = entries.groupBy("word").agg(F.count("*").alias("many"), F.min(F.struct("sid", "np", "sig")).alias("first")).where("many > 1")
    met = stored(entries.join(lists, "word"), "entries")
    wide, lines = lines, stored(lines.select("__key", "line", "s1", "s2"), "places")
    del own, entries, lists
    discard(wide)
    c = F.col
    n, pos = lambda x: F.shiftright(x, 32), lambda x: x.bitwiseAND(0xFFFFFFFF)
    # The parities come first: they refute nearly all pairs of a list.
    close = lambda p, q, s, t: few_apart(F.bit_count(s.bitwiseXOR(t)), n(p), n(q)) & close_enough(n(p), n(q), pos(p), pos(q))
    early = met.where(c("sid") > c("first.sid")).where(close(c("np"), c("first.np"), c("sig"), c("first.sig")))
    settled = verified(stored(early.select(c("sid").alias("x"), c("first.sid").alias("y")).distinct(), "pairs"), sets, docs)
    done = settled.select(c("x").alias("sid"), F.lit(1).alias("settled"))
    rest = met.where("many > 2").join(few_or_shuffled(done), "sid", "left").select("word", "sid", "np", "sig", (c("sid") == c("first.sid")).cast("int").alias("leads"), F.coalesce("settled", F.lit(0)).alias("settled"))
    rest = rest.repartition("word")
    x, y = rest.alias("x"), rest.alias("y")
    # What is asked of one side alone is asked of both at once, so that both sides stay one exchange.
    meet = (c("x.word") == c("y.word")) & (c("y.sid") < c("x.sid")) & (c("x.settled") + c("y.leads") == 0)
    late = x.join(y, meet & close(c("x.np"), c("y.np"), c("x.sig"), c("y.sig")))
    more = verified(stored(late.select(c("x.sid").alias("x"), c("y.sid").alias("y")).distinct(), "pairs"), sets, docs)
    gone = settled.unionByName(more).distinct().select(c("x").alias("sid"), F.lit(True).alias("gone"))
    fate = stored(sets.join(gone, "sid", "left").select("s1", "s2", c("__key").alias("k0"), c("line").alias("l0"), F.coalesce("gone", F.lit(False)).alias("gone")), "fate")
    discard(met, ranked)
    return lines.join(fate, ["s1", "s2"]).where(c("gone") | (c("__key") != c("k0")) | (c("line") != c("l0"))).select("__key", "line")


def without_later_lines(docs: DataFrame, keep: list[str]) -> DataFrame:
    """The columns `keep`, n_lines, n_removed and kept, the text of the lines that stay.

    Lines are what line feeds separate; A-Z count as a-z, words lie between ASCII white space. Lines without words always stay. A null text has
    no lines and stays null. Rows alike in doc_id and text are one document and fare alike; null doc_ids come last in the order.
    """
    import pyarrow as pa

    keyed = docs.select(*keep, row_key(F.col("doc_id"), F.col("text")).alias("__key"), "text")
    source = docs.select("doc_id", row_key(F.col("doc_id"), F.col("text")).alias("__key"), "text")
    gone = stored(later_lines(source).groupBy("__key").agg(F.collect_set("line").alias("gone")), "gone")
    joined = keyed.join(small_or_shuffled(gone, "gone"), "__key", "left").select(*keep, "text", "gone")

    def run(batches: Iterator) -> Iterator:
        for batch in batches:
            out = []
            for text, gone in zip(batch.column("text"), batch.column("gone").to_pylist()):
                t, drop = text.as_py(), set(gone or ())
                parts = t.split("\n") if t is not None else []
                out.append((len(parts), len(drop), None if t is None else "\n".join(p for i, p in enumerate(parts) if i not in drop)))
            columns = [pa.array([x[i] for x in out], k) for i, k in enumerate((pa.int64(), pa.int64(), pa.string()))]
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in keep), *columns], names=[*keep, "n_lines", "n_removed", "kept"])

    fresh = joined.select(*keep, F.lit(0).cast("long").alias("n_lines"), F.lit(0).cast("long").alias("n_removed"), F.lit(None).cast("string").alias("kept"))
    return joined.mapInArrow(run, fresh.schema)


def op7_lines(spark, sf_dir: str) -> DataFrame:
    """doc_id, n_lines, n_removed and the SHA-256 of the lines that stay, joined by line feeds."""
    found = without_later_lines(table(spark, sf_dir, "documents").select("doc_id", "text"), ["doc_id"])
    return found.select("doc_id", "n_lines", "n_removed", F.sha2(F.coalesce("kept", F.lit("")), 256).alias("kept_sha256"))
