"""The near-duplicate stage: SimHash with multi-index hashing, verified, and completed by an exact set-similarity join.

A document's set is its distinct shingles of five words (all words, if it has fewer), by 64-bit hashes. Equal sets are one node. Fingerprints of the sets are
linked by multi-index hashing as in simhash.links, and what they link is verified: Jaccard similarity of 0.8 or more, shingle by shingle. Fingerprints alone
cannot give all such pairs: at 0.8 they lie about ten bits apart, not two. So the sets that are not connected yet meet once more by their rarest shingles.

Shingles are ordered by rarity, counted by 2^22 hash buckets, ties by the hash. Two sets of Jaccard similarity 0.8 share one of the first |s| - ceil(0.8 |s|) + 1
of each, so a join of these finds every pair; length and position bounds and a sketch of 256 parities (sets that differ in d members differ in at most d parities)
refute most of the rest, and what is left is compared shingle by shingle. Nothing is sampled. Each set first meets the least set of each of its shingles' lists,
then, in long lists, those of a part dealt at random, anew for some turns; last all of a list meet. What the links found so far connect is not compared again, so a group of near copies costs
its members, not its pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytehash import mix
from .common import discard, few_or_shuffled, row_key, shuffled, small_or_shuffled, stored
from .lines import DENOMINATOR, NUMERATOR, close_enough, few_apart, prefix_length, words
from .simhash import BITS, components
from .simhash import links as near_fingerprints

#: Words in a shingle and bits of a bucket of the counts.
WIDTH, BUCKET_BITS = 5, 22
#: Buckets in a row of counts, and shingles that a task holds before it counts them.
_STRETCH, _COUNTED = 1 << 16, 1 << 20
_LANES = ("b0", "b1", "b2", "b3")
#: Sets of a longer list are dealt into parts of about so many, so many times, before all of the list meet all.
DEALT, TURNS = 64, 2
#: Shingles whose bits are counted at once.
_SLICE = 1 << 15


def _bucket(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(64 - BUCKET_BITS)).astype(np.int64)


def shingles(column) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row, hash) of the shingles of a text column in their order, a few rows at a time."""
    for row, _, h in words(column):
        start = np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))
        count = np.diff(np.append(start, len(row)))
        width = np.minimum(count, WIDTH)
        made = count - width + 1
        at = np.repeat(start, made) + np.arange(made.sum()) - np.repeat(np.cumsum(made) - made, made)
        out, width = np.zeros(len(at), dtype=np.uint64), np.repeat(width, made)
        for j in range(WIDTH):
            some = slice(None) if (width > j).all() else width > j
            out[some] = mix(out[some] * np.uint64(31) + h[at[some] + j])
        yield row[at], out


def sets(column, ranks: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(row, hash, head) of the distinct shingles of each row, rarest first; head: where rows begin."""
    for row, h in shingles(column):
        order = np.lexsort((h, ranks[_bucket(h)], row))
        row, h = row[order], h[order]
        keep = np.concatenate([[True], (h[1:] != h[:-1]) | (row[1:] != row[:-1])])
        row, h = row[keep], h[keep]
        yield row, h, np.flatnonzero(np.concatenate([[True], row[1:] != row[:-1]]))


def shingle_ranks(docs: DataFrame) -> np.ndarray:
    """For each bucket a number from 0 to 255 that does not fall as more shingles fall into it: their count up to 128, from there 16 steps for each doubling.

    A task counts up to 255 of a bucket and hands on its counts as bytes, in stretches of buckets, so that there are as many buckets as it takes to tell shingles of a few
    documents from those of many, and the driver gets a byte for each."""
    import pyarrow as pa

    def run(batches: Iterator) -> Iterator:
        total, held, n = np.zeros(1 << BUCKET_BITS, dtype=np.uint8), [], 0

        def count() -> None:
            some, times = np.unique(np.concatenate(held), return_counts=True)
            total[some] = np.minimum(total[some] + times, 255)
            held.clear()

        for batch in batches:
            for _, h in shingles(batch.column("text")):
                held.append(_bucket(h).astype(np.int32))
                n += len(h)
                if n >= _COUNTED:
                    count()
                    n = 0
        if held:
            count()
        parts = total.reshape(-1, _STRETCH)
        some = np.flatnonzero(parts.any(1))
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array([parts[i].tobytes() for i in some], pa.binary())], names=["part", "counts"])

    def total(part: Iterator) -> Iterator:
        sums: dict[int, np.ndarray] = {}
        for batch in part:
            for i, counts in zip(batch.column("part").to_pylist(), batch.column("counts")):
                sums[i] = sums.get(i, 0) + np.frombuffer(counts.as_buffer(), dtype=np.uint8).astype(np.int64)
        steps = [np.where(n < 128, n, np.minimum(255, 128 + 16 * np.log2(np.maximum(n, 128) / 128))).astype(np.uint8).tobytes() for n in sums.values()]
        yield pa.RecordBatch.from_arrays([pa.array(list(sums), pa.int32()), pa.array(steps, pa.binary())], names=["part", "ranks"])

    counted = docs.select("text").mapInArrow(run, "part int, counts binary")
    found = counted.repartition("part").mapInArrow(total, "part int, ranks binary").toArrow()
    ranks = np.zeros(1 << BUCKET_BITS, dtype=np.uint8).reshape(-1, _STRETCH)
    for i, x in zip(found.column("part").to_pylist(), found.column("ranks").to_pylist()):
        ranks[i] = np.frombuffer(x, dtype=np.uint8)
    return ranks.ravel()


def _names(h: np.ndarray, head: np.ndarray) -> np.ndarray:
    return np.add.reduceat(mix(h + np.uint64(1)), head).view(np.int64)


def fingerprints(h: np.ndarray, head: np.ndarray) -> np.ndarray:
    """The SimHash of each row's shingle hashes: a bit is 1 if it is set in over half of them. head: where rows begin."""
    n = np.diff(np.append(head, len(h)))
    ones, row = np.zeros((len(head), BITS), dtype=np.int64), np.repeat(np.arange(len(head)), n)
    for at in range(0, len(h), _SLICE):
        bits = np.unpackbits(h[at : at + _SLICE].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        own = row[at : at + _SLICE]
        starts = np.flatnonzero(np.diff(own, prepend=-1))
        ones[own[starts]] += np.add.reduceat(bits, starts, axis=0, dtype=np.int32)
    return np.packbits(ones * 2 > n[:, None], axis=1, bitorder="little").view("<u8").ravel()


def nodes(docs: DataFrame, sent) -> DataFrame:
    """(doc_id, __key, sid, n, fp, b0 to b3, prefix), a row for each of docs (doc_id, __key, text): sid names the set, 0 the empty one; n is its size, fp its
    SimHash, b0 to b3 its parities, prefix its rarest shingles."""
    import pyarrow as pa

    def run(batches: Iterator) -> Iterator:
        for batch in batches:
            ids, keys = batch.column("doc_id"), batch.column("__key")
            bare = np.ones(batch.num_rows, dtype=bool)
            for row, h, head in sets(batch.column("text"), sent.value):
                n = np.diff(np.append(head, len(h)))
                bit = np.uint64(1) << (h & np.uint64(63))
                lane = h >> np.uint64(6) & np.uint64(3)
                parities = [np.bitwise_xor.reduceat(np.where(lane == k, bit, np.uint64(0)), head).view(np.int64) for k in range(4)]
                sized = prefix_length(n)
                taken = np.arange(len(h)) - np.repeat(head, n) < np.repeat(sized, n)
                prefix = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sized)]).astype(np.int32)), pa.array(h[taken].view(np.int64)))
                at = pa.array(row[head])
                bare[row[head]] = False
                yield pa.RecordBatch.from_arrays([ids.take(at), keys.take(at), pa.array(_names(h, head)), pa.array(n.astype(np.int32)), pa.array(fingerprints(h, head).view(np.int64)), *map(pa.array, parities), prefix], names=names)
            at = pa.array(np.flatnonzero(bare))
            none = [pa.array(np.zeros(len(at), dtype=t)) for t in (np.int64, np.int32, *(np.int64,) * 5)]
            yield pa.RecordBatch.from_arrays([ids.take(at), keys.take(at), *none, pa.array([[]] * len(at), pa.list_(pa.int64()))], names=names)

    columns = {"sid": "long", "n": "int", "fp": "long", **dict.fromkeys(_LANES, "long")}
    wanted = docs.select("doc_id", "__key", "text")
    schema = wanted.select("doc_id", "__key", *(F.lit(0).cast(t).alias(c) for c, t in columns.items()), F.array(F.lit(0).cast("long")).alias("prefix")).schema
    names = schema.names
    return wanted.mapInArrow(run, schema)


def _size(x):
    return F.shiftright(x, 32)


def _close(p, q):
    """Bounds that every similar pair keeps at its first common prefix shingle; p and q hold a size and a place."""
    return close_enough(_size(p), _size(q), p.bitwiseAND(0xFFFFFFFF), q.bitwiseAND(0xFFFFFFFF))


def _apart(p: str, q: str, r: str, t: str):
    """How many of 256 parities differ: those of the columns p + lane + q and r + lane + t."""
    return sum((F.bit_count(F.col(f"{p}{b}{q}").bitwiseXOR(F.col(f"{r}{b}{t}"))) for b in _LANES), F.lit(0))


def verified(pairs: DataFrame, brief: DataFrame, docs: DataFrame, sent) -> DataFrame:
    """The pairs (a, b) of sets that are similar enough, by the parities and then by the shingles, read from one document of each set."""
    import pyarrow as pa

    c = F.col
    side = lambda x: shuffled(brief.select(c("sid").alias(x), c("__key").alias(f"k{x}"), c("n").alias(f"n{x}"), *(c(b).alias(f"{b}{x}") for b in _LANES)))
    likely = pairs.join(side("a"), "a").join(side("b"), "b").where(few_apart(_apart("", "a", "", "b"), c("na"), c("nb")))
    likely = stored(likely.select("a", "b", "ka", "kb"), "likely")
    asked = stored(likely.select(c("ka").alias("__key"), c("a").alias("sid")).unionByName(likely.select(c("kb").alias("__key"), c("b").alias("sid"))).groupBy("__key").agg(F.collect_set("sid").alias("ask")), "asked")

    def read(batches: Iterator) -> Iterator:
        for batch in batches:
            asks = batch.column("ask").to_pylist()
            for row, h, head in sets(batch.column("text"), sent.value):
                ends = np.append(head, len(h))
                at = np.flatnonzero([s in asks[r] for r, s in zip(row[head].tolist(), _names(h, head).tolist())])
                if len(at):
                    lists = pa.array([h[ends[j] : ends[j + 1]].view(np.int64) for j in at], pa.list_(pa.int64()))
                    yield pa.RecordBatch.from_arrays([pa.array(_names(h, head)[at]), lists], names=["sid", "members"])

    texts = docs.select("__key", "text").join(small_or_shuffled(asked, "ask"), "__key")
    found = stored(texts.mapInArrow(read, "sid long, members array<long>"), "members").dropDuplicates(["sid"])
    both = likely.select("a", "b").join(shuffled(found.select(c("sid").alias("a"), c("members").alias("x"))), "a").join(shuffled(found.select(c("sid").alias("b"), c("members").alias("y"))), "b")
    common = F.size(F.array_intersect("x", "y")).cast("long")
    out = stored(both.where(common * (NUMERATOR + DENOMINATOR) >= (F.size("x") + F.size("y")) * NUMERATOR).select("a", "b"), "similar")
    discard(likely, asked)
    return out


def by_fingerprint(brief: DataFrame) -> DataFrame:
    """Pairs (a, b) of sets whose fingerprints are equal or connected by links of few bits: each set with the least of its fingerprint, and these with one another."""
    c = F.col
    least = stored(brief.where("n > 0").groupBy("fp").agg(F.min("sid").alias("low"), F.count("*").alias("many")), "fingerprints")
    same = brief.join(shuffled(least.where("many > 1").select("fp", "low")), "fp").where("sid > low").select(c("low").alias("a"), c("sid").alias("b"))
    side = lambda x: shuffled(least.select(c("fp").alias(x), c("low").alias(f"s{x}")))
    near = near_fingerprints(least.select("fp")).join(side("a"), "a").join(side("b"), "b")
    return stored(same.unionByName(near.select(F.least("sa", "sb").alias("a"), F.greatest("sa", "sb").alias("b"))), "pairs")


def links(rows: DataFrame, brief: DataFrame, docs: DataFrame, sent) -> DataFrame:
    """Pairs (a, b), a < b, of names of similar sets that connect all that are similar."""
    c = F.col
    near = verified(by_fingerprint(brief), brief, docs, sent)

    def rooted(links: DataFrame) -> DataFrame:
        return few_or_shuffled(stored(components(links).select(c("node").alias("sid"), "root"), "roots"))

    roots = rooted(near)
    own = rows.select("__key", "sid", "n", "prefix").join(few_or_shuffled(stored(brief.select("__key", "sid"), "firsts")), ["__key", "sid"]).join(roots, "sid", "left")
    entries = own.select("sid", "n", F.coalesce("root", "sid").alias("root"), F.posexplode("prefix").alias("pos", "word"))
    entries = entries.select("word", "sid", "root", (c("n") * F.lit(1 << 32) + c("pos")).alias("np")).repartition("word")
    lists = entries.groupBy("word").agg(F.count("*").alias("many"), F.min(F.struct("sid", "root", "np")).alias("first"), F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo < hi").drop("lo", "hi")
    met = stored(entries.join(shuffled(lists), "word"), "entries")
    early = met.where((c("root") != c("first.root")) & _close(c("np"), c("first.np"))).select(c("first.sid").alias("a"), c("sid").alias("b")).distinct()
    near = near.unionByName(verified(early, brief, docs, sent))
    # The parities come along, so that the join itself refutes most pairs of a group of copies that are not similar.
    entries = met.where((c("many") > 2) & (c("sid") > c("first.sid"))).select("word", "sid", "np").join(shuffled(brief.select("sid", *_LANES)), "sid")

    def unlinked(entries: DataFrame, near: DataFrame) -> DataFrame:
        """Entries with their lists' lengths and their sets' roots. Of a list whose sets are connected already nothing is left to compare."""
        own = entries.join(rooted(near), "sid", "left").select("word", "sid", "np", *_LANES, F.coalesce("root", "sid").alias("root"))
        open_ = own.groupBy("word").agg(F.count("*").alias("many"), F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo < hi").select("word", "many")
        return stored(own.join(shuffled(open_), "word"), "rest")

    rest = unlinked(entries, near)
    discard(met)
    for turn in range(TURNS + 1):
        parts = F.ceil(c("many") / DEALT) if turn < TURNS else F.lit(1)
        dealt = rest.withColumn("part", F.pmod(F.xxhash64("word", "sid", F.lit(turn)), parts.cast("long")))
        x, y = dealt.alias("x"), dealt.alias("y")
        meet = (c("x.word") == c("y.word")) & (c("x.part") == c("y.part")) & (c("x.sid") < c("y.sid")) & (c("x.root") != c("y.root"))
        few = few_apart(_apart("x.", "", "y.", ""), _size(c("x.np")), _size(c("y.np")))
        late = shuffled(x).join(y, meet & few & _close(c("x.np"), c("y.np"))).select(c("x.sid").alias("a"), c("y.sid").alias("b")).distinct()
        near = near.unionByName(verified(late, brief, docs, sent))
        long = rest.where(c("many") > DEALT)
        if turn == TURNS or not long.limit(1).count():
            break
        met, rest = rest, unlinked(long.select("word", "sid", "np", *_LANES), near)
        discard(met)
        if not rest.limit(1).count():
            break
    discard(rest)
    return near


def one_of_each(docs: DataFrame) -> DataFrame:
    """docs without near-duplicates: of the documents that links of Jaccard similarity 0.8 or more connect the row with the smallest doc_id stays
    (null doc_ids come last; of rows with equal doc_ids one stays). Columns as they were.

    Words lie between ASCII white space, A-Z count as a-z. Texts without words, null or not, are alike.
    """
    names = docs.columns
    keyed = docs.select("doc_id", row_key(F.col("doc_id"), F.col("text")).alias("__key"), "text")
    sent = docs.sparkSession.sparkContext.broadcast(shingle_ranks(keyed))  # a number for each bucket
    rows = stored(nodes(keyed, sent), "nodes")
    first = F.min(F.struct(F.col("doc_id").isNull().alias("z"), "doc_id", "__key")).alias("x")
    brief = stored(rows.groupBy("sid").agg(first, *(F.first(b).alias(b) for b in ("n", "fp", *_LANES))).select("sid", "x", F.col("x.__key").alias("__key"), "n", "fp", *_LANES), "brief")
    roots = components(links(rows, brief, keyed, sent)).select(F.col("node").alias("sid"), "root")
    stays = stored(brief.join(shuffled(roots), "sid", "left").groupBy(F.coalesce("root", "sid").alias("root")).agg(F.min("x").alias("x")).select(F.col("x.__key").alias("__key")), "stays")
    discard(rows)
    whole = docs.select(row_key(F.col("doc_id"), F.col("text")).alias("__key"), F.struct(*(F.col(f"`{c}`") for c in names)).alias("__row"))
    return whole.join(few_or_shuffled(stays), "__key", "left_semi").dropDuplicates(["__key"]).select("__row.*")
