"""Exact top-k inner products by MaxScore.

A query's terms are the dimensions, with its components as weights; a shard keeps the vectors dimension by dimension (postings). With lo and hi
of a dimension in the shard, a term adds at least its floor and at most |weight| * (hi - lo) more. Terms whose bounds together cannot
lift a vector from the floors to the k-th best score so far are non-essential. Essential postings are traversed whole; the others are probed
only for vectors that can still compete, in order of falling bounds, by the smaller of the terms' bounds and the norms'
bound of what is left. Queries come in blocks of a fixed size, shards are the tasks, and their k best are merged.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stored, table

#: Queries in memory at once, vectors of a shard scored at once, vectors that give the first thresholds, and terms probed at once.
QUERY_BLOCK, SHARD_ROWS, PILOT, PROBE = 20_000, 8_192, 4_096, 8
K, SCALE, EVERY = 5, 256, 50


def whole_numbers(vectors: DataFrame) -> DataFrame:
    """(vec_id, v): floor(256 * x) of the vectors that take part, as doubles; null ids, null vectors and those with null or non-finite components do not."""
    x = F.col("embedding")
    fine = F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c.cast("double")) & (F.abs(c.cast("double")) < float("inf")))
    kept = vectors.where(F.col("vec_id").isNotNull() & x.isNotNull() & F.coalesce(fine, F.lit(False)))
    return kept.select("vec_id", F.transform(x, lambda c: F.floor(c.cast("double") * SCALE).cast("double")).alias("v"))


def _matrix(column, width: int) -> np.ndarray:
    """Rows of doubles, padded with zeros to the same width."""
    flat, ends = column.flatten().to_numpy(zero_copy_only=False), np.diff(column.offsets.to_numpy())
    longest = max(width, int(ends.max(initial=0)))
    if len(ends) and (ends == longest).all():
        return flat.reshape(len(ends), longest)
    out = np.zeros((len(ends), longest))
    out[np.repeat(np.arange(len(ends)), ends), np.concatenate([np.arange(n) for n in ends]) if len(ends) else []] = flat
    return out


class Shard:
    """Some vectors, by dimension, with their bounds."""

    def __init__(self, ids: np.ndarray, own: np.ndarray, rows: np.ndarray):
        self.ids, self.own, self.posts = ids, own, np.ascontiguousarray(rows.T)
        self.lo, self.hi = self.posts.min(1), self.posts.max(1)
        self.squares = self.posts**2
        self.norm2 = self.squares.sum(0)

    def best(self, own: int, q: np.ndarray, k: int, bar: float) -> tuple[np.ndarray, np.ndarray]:
        """Ids and scores of the k best vectors but the query's own that reach the bar, ties to smaller ids."""
        d = len(self.lo)
        q = q[:d] if len(q) >= d else np.pad(q, (0, d - len(q)))
        floors, bounds = np.minimum(q * self.lo, q * self.hi), np.abs(q) * (self.hi - self.lo)
        order = np.argsort(-bounds, kind="stable")
        left = np.append(np.cumsum(bounds[order][::-1])[::-1], 0.0)  # what the terms from here on can add
        e = int(np.argmax(left + floors.sum() < bar)) if (left + floors.sum() < bar).any() else d
        if e == 0:
            return np.empty(0, dtype=np.int64), np.empty(0)
        rest = np.append(np.cumsum(floors[order][::-1])[::-1], 0.0)  # the floors of those terms
        q_rest = np.append(np.cumsum((q[order] ** 2)[::-1])[::-1], 0.0)
        score = q[order[:e]] @ self.posts[order[:e]]
        live, seen2 = np.arange(len(self.ids)), self.squares[order[:e]].sum(0) if e < d else None
        while True:
            most = np.full(len(live), left[e] + rest[e])
            if e < d:
                most = np.minimum(most, np.sqrt(q_rest[e] * np.maximum(self.norm2[live] - seen2, 0)) * (1 + 1e-9) + 1e-6)
            stay = score + most >= bar
            live, score = live[stay], score[stay]
            if e >= d or not len(live):
                break
            seen2, part = seen2[stay], order[e : e + PROBE]
            score = score + q[part] @ self.posts[np.ix_(part, live)]
            seen2 = seen2 + self.squares[np.ix_(part, live)].sum(0)
            e = min(d, e + PROBE)
        other = self.own[live] != own
        return top(self.ids[live][other], score[other], k)


def top(ids: np.ndarray, scores: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((ids, -scores))[:k]
    return ids[order], scores[order]


def _shard(batch, width: int = 0) -> Shard:
    return Shard(batch.column("vec_id").to_numpy(), batch.column("own").to_numpy(), _matrix(batch.column("v"), width))


def search(vectors: DataFrame, queries: DataFrame, k: int = K) -> DataFrame:
    """query_id, rank, vec_id, score: for each row of queries (vec_id, v) its k best among vectors (vec_id, v), without itself.

    Itself is the row with its number where both tables have a column `row`, else every vector that bears its id. Vectors of unequal lengths count as padded with
    zeros; repeated candidates all count, queries alike in all of these columns once. Scores are exact while every partial sum stays below 2^53. No queries or no candidates give no rows.
    """
    spark = vectors.sparkSession
    own = F.col("row" if "row" in vectors.columns and "row" in queries.columns else "vec_id").alias("own")
    vectors = vectors.select("vec_id", own, "v")
    vectors = stored(vectors.repartition(max(1, -(-vectors.count() // (SHARD_ROWS * 4)))), "vectors")
    pilot = vectors.orderBy(F.xxhash64("vec_id"), "vec_id").limit(PILOT).toArrow().combine_chunks()
    few = spark.sparkContext.broadcast(pilot)  # PILOT vectors at most

    def bars(batches: Iterator) -> Iterator:
        import pyarrow as pa

        found = few.value.to_batches()
        first = _shard(found[0]) if found else None
        for batch in batches:
            out = np.full(batch.num_rows, -np.inf)
            for i, (me, v) in enumerate(zip(batch.column("own").to_numpy(), batch.column("v"))):
                best = first.best(me, np.array(v.as_py()), k, -np.inf)[1] if first else ()
                out[i] = best[-1] if len(best) == k else -np.inf
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out)], names=[*batch.schema.names, "bar"])

    out, block = None, []

    def answer(block: list) -> DataFrame:
        width = max(len(v) for *_, v, _ in block)
        ids, own, q = np.array([r[0] for r in block], dtype=np.int64), np.array([r[1] for r in block], dtype=np.int64), np.zeros((len(block), width))
        for i, (*_, v, _) in enumerate(block):
            q[i, : len(v)] = v
        sent = spark.sparkContext.broadcast((ids, own, q, np.array([r[3] for r in block])))  # QUERY_BLOCK rows at most

        def run(batches: Iterator) -> Iterator:
            import pyarrow as pa

            asked, own, q, bars = sent.value
            found = [(np.empty(0, dtype=np.int64), np.empty(0)) for _ in own]
            bars = bars.copy()

            def scan(parts: list) -> None:
                whole = pa.Table.from_batches(parts).combine_chunks()
                for at in range(0, whole.num_rows, SHARD_ROWS):
                    piece = pa.RecordBatch.from_arrays([c.chunk(0) for c in whole.slice(at, SHARD_ROWS).combine_chunks().columns], names=whole.column_names)
                    shard = _shard(piece, q.shape[1])
                    for i in range(len(own)):
                        ids, scores = shard.best(own[i], q[i], k, bars[i])
                        if len(ids):
                            found[i] = top(np.append(found[i][0], ids), np.append(found[i][1], scores), k)
                            if len(found[i][0]) == k:
                                bars[i] = max(bars[i], found[i][1][-1])

            parts, rows = [], 0
            for batch in batches:
                parts.append(batch)
                rows += batch.num_rows
                if rows >= SHARD_ROWS:
                    scan(parts)
                    parts, rows = [], 0
            if rows:
                scan(parts)
            n = [len(ids) for ids, _ in found]
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.arange(len(own)), n)), pa.array(np.repeat(asked, n)), pa.array(np.concatenate([f[0] for f in found])), pa.array(np.concatenate([f[1] for f in found]).astype(np.int64))], names=["q", "query_id", "vec_id", "score"])

        return vectors.mapInArrow(run, "q long, query_id long, vec_id long, score long")

    # The first thresholds come from the pilot, query by query in tasks.
    wanted = queries.select("vec_id", own, "v").distinct()
    distinct = stored(wanted.mapInArrow(bars, wanted.withColumn("bar", F.lit(0.0)).schema).sort("vec_id", "own"), "queries")
    blocks = 0
    for r in distinct.toLocalIterator(prefetchPartitions=False):
        block.append((r["vec_id"], r["own"], np.array(r["v"]), r["bar"]))
        if len(block) == QUERY_BLOCK:
            part = stored(answer(block).withColumn("block", F.lit(blocks)), "answers")
            out, block, blocks = part if out is None else out.unionByName(part), [], blocks + 1
    if block or out is None:
        none = spark.createDataFrame([], "q long, query_id long, vec_id long, score long")
        part = (answer(block) if block else none).withColumn("block", F.lit(blocks))
        out = part if out is None else out.unionByName(part)
    order = Window.partitionBy("block", "q").orderBy(F.col("score").desc(), "vec_id")
    return out.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op3_maxscore_topk(spark, sf_dir: str) -> DataFrame:
    vectors = stored(whole_numbers(table(spark, sf_dir, "embeddings")).withColumn("row", F.monotonically_increasing_id()), "numbers")
    return search(vectors, vectors.where(F.col("vec_id") % EVERY == 0))


OP3_SQL = """
WITH v AS MATERIALIZED (SELECT row_number() OVER () AS r, vec_id, list_transform(embedding, lambda x: CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT)) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT a.r, a.vec_id AS query_id, b.vec_id, CAST(list_sum(list_transform(list_zip(a.v, b.v), lambda p: p[1] * p[2])) AS BIGINT) AS score
  FROM v AS a JOIN v AS b ON a.r <> b.r WHERE a.vec_id % 50 = 0),
k AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY r ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s)
SELECT * FROM k WHERE rank <= 5
"""
