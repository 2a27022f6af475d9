"""SimHash near-duplicates by multi-index hashing.

A fingerprint is cut into two 32-bit segments. Two fingerprints that differ in 2 bits or fewer differ in
one bit or none in some segment, so each fingerprint is filed under both segments and looked up under each
segment's Hamming ball of radius 1; matches are verified over all 64 bits. Of two segments one bit apart,
one is the other with a set bit cleared, so clearing set bits is half the ball and finds every pair once.

Copies share a fingerprint and are one node. A segment that more than CROWD fingerprints share is not
joined: its fingerprints are filed under all 65 centres at distance 0 or 1 instead. A centre has at most 65
members, any two of them are within 2 bits, and any two fingerprints within 2 bits share a centre, so
the links found that way are exact and never as many as the pairs of a group.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import few_or_shuffled, shuffled, stored, table

SEED, BITS, NEAR, WIDTH, CROWD = 42, 64, 2, 3, 48
_CHUNK = 1 << 16


def fingerprint(text: str | None, width: int = WIDTH) -> int:
    """The SimHash of a text's word shingles; words are split at ASCII white space, A-Z lower-cased."""
    import xxhash

    words = (text or "").encode("utf-8", "replace").lower().split()
    if not words:
        return 0
    whole, digest = b" ".join(words), xxhash.xxh64_intdigest
    ends = np.cumsum(np.fromiter(map(len, words), dtype=np.int64, count=len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[:-1] + 1))
    k = min(width, len(words))
    starts, ends = starts[: len(words) - k + 1].tolist(), ends[k - 1 :].tolist()
    ones = np.zeros(BITS, dtype=np.int64)
    for i in range(0, len(starts), _CHUNK):
        h = np.fromiter((digest(whole[a:b], SEED) for a, b in zip(starts[i : i + _CHUNK], ends[i : i + _CHUNK])), dtype=np.uint64)
        ones += np.unpackbits(h.astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(ones * 2 > len(starts), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, keep: list[str], width: int = WIDTH) -> DataFrame:
    """The columns `keep` and fp (the fingerprint as a signed long)."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            fp = np.fromiter((fingerprint(t.as_py(), width) for t in batch.column("text")), dtype=np.uint64, count=batch.num_rows)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), pa.array(fp.view(np.int64))], names=[*keep, "fp"])

    wanted = docs.select(*keep, "text")
    return wanted.mapInArrow(run, wanted.select(*keep, F.lit(0).cast("long").alias("fp")).schema)


def _bit(i: int) -> int:
    return 1 << i if i < 63 else -(1 << 63)


def links(fps: DataFrame) -> DataFrame:
    """Pairs (a, b), a < b, of distinct fingerprints (column fp) that connect all that differ in 2 bits or fewer: every such
    pair outside crowds, and inside them each centre's members to its smallest."""
    halves = F.array(*(F.struct(F.lit(s).alias("seg"), (F.shiftrightunsigned("fp", 32 * s).bitwiseAND(0xFFFFFFFF)).alias("v")) for s in (0, 1)))
    filed = fps.select("fp", F.explode(halves).alias("x")).select("fp", "x.seg", "x.v")
    crowds = few_or_shuffled(stored(filed.groupBy("seg", "v").count().where(F.col("count") > CROWD).select("seg", "v"), "crowds"))
    bits = F.array(*(F.lit(1 << i).cast("long") for i in range(32)))
    ball = F.concat(F.array(F.col("v")), F.transform(F.filter(bits, lambda m: F.col("v").bitwiseAND(m) != 0), lambda m: F.col("v") - m))
    probes = filed.select("fp", "seg", F.posexplode(ball).alias("turn", "v"))
    # The few crowded keys drop out of the filed side; a key with no filed fingerprint then matches nothing.
    quiet = filed.join(crowds, ["seg", "v"], "left_anti")
    far = F.bit_count(F.col("l.fp").bitwiseXOR(F.col("r.fp")))
    met = shuffled(quiet.alias("l")).join(probes.alias("r"), ["seg", "v"]).where((far <= NEAR) & ((F.col("r.turn") > 0) | (F.col("l.fp") < F.col("r.fp"))))
    pairs = met.select(F.least("l.fp", "r.fp").alias("a"), F.greatest("l.fp", "r.fp").alias("b"))
    inside = probes.join(crowds, ["seg", "v"], "left_semi").select("fp").distinct()
    flips = F.array(F.lit(0).cast("long"), *(F.lit(_bit(i)).cast("long") for i in range(BITS)))
    centres = inside.select("fp", F.explode(flips).alias("m")).select("fp", F.col("fp").bitwiseXOR(F.col("m")).alias("centre"))
    members = centres.groupBy("centre").agg(F.collect_set("fp").alias("fps")).where(F.size("fps") > 1)
    star = members.select(F.array_min("fps").alias("a"), F.explode("fps").alias("b")).where("a < b")
    return pairs.unionByName(star).distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, root): the smallest node that each node of the edges (a, b) can reach. Labels fall to the least
    of the neighbours' and then to their label's label, until none changes; each round is a stored table."""
    e = stored(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))), "edges")
    labels = stored(e.groupBy(F.col("a").alias("node")).agg(F.least(F.first("a"), F.min("b")).alias("root"), F.lit(True).alias("moved")), "labels")
    while labels.where("moved").limit(1).count():
        seen = labels.select(F.col("node").alias("b"), "root")
        heard = e.join(shuffled(seen), "b").groupBy(F.col("a").alias("node")).agg(F.min("root").alias("heard"))
        fell = labels.join(shuffled(heard), "node").select("node", F.col("root").alias("was"), F.least("root", "heard").alias("root"))
        above = labels.select(F.col("node").alias("root"), F.col("root").alias("above"))
        jumped = fell.join(shuffled(above), "root").select("node", F.least("root", "above").alias("root"), (F.least("root", "above") < F.col("was")).alias("moved"))
        labels = stored(jumped, "labels")
    return labels.select("node", "root")


def groups(rows: DataFrame) -> DataFrame:
    """(fp, root, component_id) for the fingerprints of rows (doc_id, fp): the least fingerprint and the least doc_id of the component."""
    nodes = stored(rows.groupBy("fp").agg(F.min("doc_id").alias("low")), "nodes")
    roots = components(links(nodes.select("fp")))
    named = nodes.join(shuffled(roots.withColumnRenamed("node", "fp")), "fp", "left").select("fp", F.coalesce("root", "fp").alias("root"), "low")
    least = named.groupBy("root").agg(F.min("low").alias("component_id"))
    return stored(named.join(shuffled(least), "root").select("fp", "root", "component_id"), "groups")


def near_duplicates(docs: DataFrame, keep: list[str], width: int = WIDTH) -> DataFrame:
    """The columns `keep`, fp and component_id, the smallest doc_id reachable over links of 2 bits or fewer.

    One row for each row of docs. A null or empty text has fingerprint 0, linked like any other; a row
    with a null doc_id links its fingerprint but never names the component, which is null if all are. An empty table gives an
    empty one. Other columns are not read.
    """
    keep = list(dict.fromkeys(["doc_id", *keep]))
    rows = stored(fingerprints(docs, keep, width), "fingerprints")
    return rows.join(shuffled(groups(rows).select("fp", "component_id")), "fp").select(*keep, "fp", "component_id")


def op2_simhash_components(spark, sf_dir: str) -> DataFrame:
    found = near_duplicates(table(spark, sf_dir, "documents").select("doc_id", "text"), [])
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
