"""Exact repeats of SPAN bytes across a corpus, by enhanced suffix arrays over shared anchors.

Winnowing: of the GRAM-byte strings inside each SPAN-byte window, the one with the least hash is its anchor, so equal
windows have equal anchors at the same offset. Only suffixes that begin at anchors seen twice are sorted: one suffix array a bucket
of equal anchors, its members cut to the bytes that a window around the anchor can reach. Members whose whole reach is equal are one
(their number is kept), so a passage copied a million times is one row. In a bucket, the sorted suffixes and
their common prefixes are scanned with a stack; each interval is a set of members that agree to the right; sorting it by what stands to
the left shows whether the left extensions differ, and yields maximal repeats with all their occurrences.

A bucket with more than CROWD different members is not one task's: windows are dealt out by hashes of what they share, first in
BANDS ranges of offsets, then, for ranges that two members share, offset by offset.

Passages of more than PASSAGE_WORDS words that stand in another document too are often shorter than SPAN bytes. They are found by the same
arrays over windows of PASSAGE_BYTES and reported, not removed.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bytehash import Spans, buffers, chunks, mix
from .common import discard, row_key, stored, table

SPAN, GRAM, CROWD, BANDS = 400, 64, 128, 16
#: A passage has more words than this, and its bytes are at least so many; the strings whose least hash is its anchor.
PASSAGE_WORDS, PASSAGE_BYTES, PASSAGE_GRAM = 50, 240, 48
#: Bytes hashed at once; a longer text is read in overlapping pieces of this size.
PIECE = 1 << 20


class Windows:
    """The numbers that follow from the length of a repeat."""

    def __init__(self, span: int = SPAN, gram: int = GRAM):
        self.span, self.gram = span, min(gram, span)
        self.reach = self.span - self.gram  # a window begins at most so far before its anchor
        edges = np.unique(np.linspace(0, self.reach + 1, BANDS + 1).astype(int))
        self.bands = list(zip(edges[:-1].tolist(), (edges[1:] - 1).tolist()))


def _pieces(data: np.ndarray, offsets: np.ndarray, w: Windows) -> Iterator[tuple]:
    """(bytes, first place, rows, their bounds in the bytes, the last place where a window may begin by row)."""
    for first, last in chunks(offsets, PIECE):
        lo, hi = int(offsets[first]), int(offsets[last])
        if hi - lo <= 2 * PIECE:
            yield data[lo:hi], lo, np.arange(first, last), offsets[first:last] - lo, offsets[first + 1 : last + 1] - lo, None
            continue
        for at in range(lo, hi, PIECE):
            a, b = max(lo, at - w.reach), min(hi, at + PIECE + w.reach + w.span)
            yield data[a:b], a, np.array([first]), np.array([0]), np.array([b - a]), (at - a, at + PIECE - a)


def anchors(data: np.ndarray, offsets: np.ndarray, w: Windows) -> tuple[np.ndarray, ...]:
    """row, place in the row, anchor hash, hash of the reach, bytes of the reach left and right. The reach of an anchor is what the windows that it is the anchor of cover."""
    out = []
    for part, base, rows, lows, highs, limit in _pieces(data, offsets, w):
        n = len(part) - w.span + 1
        if n <= 0:
            continue
        spans = Spans(part)
        width, grams = w.reach + 1, spans.grams(w.gram)
        ranked = grams & ~np.uint64(2**24 - 1) | np.arange(len(grams), dtype=np.uint64)
        padded = np.full(-(-len(ranked) // width) * width, 2**64 - 1, dtype=np.uint64)
        padded[: len(ranked)] = ranked
        blocks = padded.reshape(-1, width)
        ahead, behind = np.minimum.accumulate(blocks, 1).ravel(), np.minimum.accumulate(blocks[:, ::-1], 1)[:, ::-1].ravel()
        least = np.minimum(behind[:n], ahead[width - 1 : width - 1 + n])
        owner = np.repeat(np.arange(len(rows)), highs - lows)
        start = np.arange(n)
        inside = start + w.span <= highs[owner[:n]]
        if limit:
            inside &= (start >= limit[0]) & (start < limit[1])
        start = np.flatnonzero(inside)
        if not len(start):
            continue
        place = (least[start] & np.uint64(2**24 - 1)).astype(np.int64)
        head = np.flatnonzero(np.diff(place, prepend=-1))  # an anchor's windows are one run
        tail = np.append(head[1:], len(place)) - 1
        place, own = place[head], owner[place[head]]
        left, right = place - start[head], start[tail] + w.span - place
        whole = mix(spans.hash(place - left, place + right) + (left * 1000 + right).astype(np.uint64))
        out.append((rows[own], base + place - offsets[rows[own]], grams[place], whole, left, right))
    if not out:
        return tuple(np.empty(0, dtype=t) for t in (np.int64, np.int64, np.uint64, np.uint64, np.int64, np.int64))
    return tuple(np.concatenate(c) for c in zip(*out))


def common(a: bytes, b: bytes) -> int:
    """Length of the common prefix."""
    lo, hi = 0, min(len(a), len(b))
    if a[:hi] == b[:hi]:
        return hi
    while hi - lo > 1:
        mid = (lo + hi) // 2
        if a[lo:mid] == b[lo:mid]:
            lo = mid
        else:
            hi = mid
    return lo


def intervals(heights: list[int]) -> Iterator[tuple[int, int, int]]:
    """(height, first, last) of the common-prefix intervals of a sorted list: heights[i] is what members i and i + 1 share."""
    stack: list[tuple[int, int]] = []
    for i, h in enumerate([*heights, -1]):
        first = i
        while stack and stack[-1][0] > h:
            height, first = stack.pop()
            yield height, first, i
        if h >= 0 and (not stack or stack[-1][0] < h):
            stack.append((h, first))


def maximal_repeats(members: list[tuple[bytes, bytes]], span: int) -> Iterator[tuple[int, int, list[int]]]:
    """(left, right, members): sets that agree on so many bytes left of the anchor and right of it, span in all at least. members: reversed left bytes and right bytes."""
    order = sorted(range(len(members)), key=lambda i: members[i][1])
    heights = [common(members[a][1], members[b][1]) for a, b in zip(order, order[1:])]
    for right, first, last in intervals(heights):
        inside = sorted(order[first : last + 1], key=lambda i: members[i][0])
        lefts = [common(members[a][0], members[b][0]) for a, b in zip(inside, inside[1:])]
        for left, a, b in intervals(lefts):
            if left + right >= span:
                yield left, right, inside[a : b + 1]


def _bucket(rows: list[tuple], span: int) -> Iterator[tuple[int, int, int, bool]]:
    """rows of one anchor: (key, place, left, right, far). Yields (key, from, to, far) of what repeats."""
    if len(rows) == 2:
        (k1, p1, l1, r1, f1), (k2, p2, l2, r2, f2) = rows
        left, right = common(l1, l2), common(r1, r2)
        if left + right >= span:
            far = k1 != k2 or f1 or f2
            yield k1, p1 - left, p1 + right, far
            yield k2, p2 - left, p2 + right, far
        return
    for left, right, who in maximal_repeats([(r[2], r[3]) for r in rows], span):
        far = len({rows[i][0] for i in who}) > 1 or any(rows[i][4] for i in who)
        for i in who:
            yield rows[i][0], rows[i][1] - left, rows[i][1] + right, far


def repeated_spans(docs: DataFrame, span: int, gram: int) -> DataFrame:
    """(__key, a, b, far): byte ranges of the texts (column text, with __key) whose union is all that repeats; far: in another document too."""
    import pyarrow as pa

    w = Windows(span, gram)
    signed = lambda x: pa.array(x.view(np.int64))

    def find(batches: Iterator) -> Iterator:
        for batch in batches:
            keys = batch.column("__key").to_numpy(zero_copy_only=False)
            row, place, h, whole, left, right = anchors(*buffers(batch.column("text")), w)
            for i in range(0, len(row), 100_000):
                s = slice(i, i + 100_000)
                yield pa.RecordBatch.from_arrays([signed(h[s]), signed(whole[s]), pa.array(keys[row[s]]), pa.array(place[s]), pa.array(left[s].astype(np.int32)), pa.array(right[s].astype(np.int32))], names=["h", "whole", "__key", "place", "l", "r"])

    found = stored(docs.select("__key", "text").where(F.octet_length("text") >= span).mapInArrow(find, "h long, whole long, __key long, place long, l int, r int"), "anchors")
    far = (F.min("__key") != F.max("__key")).alias("far")
    kinds = found.groupBy("h", "whole").agg(F.count("*").alias("n"), F.min(F.struct("__key", "place", "l", "r")).alias("x"), far)
    kinds = stored(kinds, "kinds")
    shared = stored(kinds.groupBy("h").agg(F.count("*").alias("m"), F.sum("n").alias("all")).where("all > 1").select("h", "m"), "shared")
    known = stored(kinds.join(shared, "h"), "known")
    # Members whose whole reach is met elsewhere: all their windows repeat.
    copies = found.join(known.where("n > 1").select("h", "whole", "far"), ["h", "whole"])
    spans = copies.select("__key", (F.col("place") - F.col("l")).alias("a"), (F.col("place") + F.col("r")).alias("b"), "far")
    asked = known.where("m > 1").select("x.__key", "x.place", "x.l", "x.r", "h", (F.col("m") > CROWD).alias("crowd"), "far")
    asked = asked.groupBy("__key").agg(F.collect_list(F.struct("place", "l", "r", "h", "crowd", "far")).alias("ask"))
    texts = docs.select("__key", "text").join(asked, "__key")

    def reach(batches: Iterator) -> Iterator:
        def batch_of(out: list[tuple]):
            columns = [[x[c] for x in out] for c in range(10)]
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.binary(), pa.bool_()]
            fines = [x[10] for x in out]
            ends = np.cumsum([0, *map(len, fines)]).astype(np.int32)
            flat = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(fines)))
            return pa.RecordBatch.from_arrays([*(pa.array(c, t) for c, t in zip(columns, kinds)), flat], names=["h", "band", "ck", "uk", "__key", "place", "step", "before", "after", "far", "fines"])

        none, size = np.zeros(0, dtype=np.int64), 2_000
        for batch in batches:
            data, offsets = buffers(batch.column("text"))
            out: list[tuple] = []
            for i, key in enumerate(batch.column("__key").to_pylist()):
                lo = int(offsets[i])
                for q in batch.column("ask")[i].as_py():
                    at, left, right = lo + q["place"], q["l"], q["r"]
                    part = data[at - left : at + right]
                    if not q["crowd"]:
                        out.append((q["h"], -1, 0, 0, key, q["place"], 0, part[:left][::-1].tobytes(), part[left:].tobytes(), q["far"], none))
                        continue
                    near = Spans(part)
                    for band, (first, last) in enumerate(w.bands):
                        lo_step, hi_step = max(first, span - right), min(last, left)
                        if lo_step > hi_step:
                            continue
                        steps = np.arange(lo_step, hi_step + 1)
                        core, union = near.hash(np.array([left - first, left - hi_step]), np.array([left + span - last, left + span - lo_step])).view(np.int64).tolist()
                        out.append((q["h"], band, core, union ^ (lo_step << 16 | hi_step), key, q["place"], lo_step, None, None, q["far"], near.hash(left - steps, left - steps + span).view(np.int64)))
                if len(out) >= size:
                    yield batch_of(out)
                    out = []
            if out:
                yield batch_of(out)

    reached = stored(texts.mapInArrow(reach, "h long, band int, ck long, uk long, __key long, place long, step int, before binary, after binary, far boolean, fines array<long>"), "reach")

    def scan(batches: Iterator) -> Iterator:
        def flush(rows: list[tuple]) -> list[tuple]:
            seen: dict[tuple, tuple] = {(r[2], r[3]): r for r in rows}
            return list(_bucket(list(seen.values()), span)) if len(seen) > 1 else []

        def batch_of(out: list[tuple]):
            return pa.RecordBatch.from_arrays([*(pa.array([x[c] for x in out], pa.int64()) for c in range(3)), pa.array([x[3] for x in out], pa.bool_())], names=["__key", "a", "b", "far"])

        last, rows, out = None, [], []
        for batch in batches:
            columns = [batch.column(c).to_pylist() for c in ("h", "__key", "place", "before", "after", "far")]
            for h, *row in zip(*columns):
                if h != last:
                    out += flush(rows)
                    last, rows = h, []
                rows.append(tuple(row))
            if out:
                yield batch_of(out)
                out = []
        if out := flush(rows):
            yield batch_of(out)

    calm = reached.where("band < 0").select("h", "__key", "place", "before", "after", "far").repartition("h").sortWithinPartitions("h")
    spans = spans.unionByName(calm.mapInArrow(scan, "__key long, a long, b long, far boolean"))
    far = ((F.min("__key") != F.max("__key")) | F.bool_or("far")).alias("far")
    crowd = reached.where("band >= 0").select("h", "band", "ck", "uk", "__key", "place", "step", "far", F.size("fines").alias("steps"))
    unions = stored(crowd.groupBy("h", "band", "ck", "uk").agg(F.count("*").alias("n"), F.min(F.struct("__key", "place")).alias("x"), far), "unions")
    # Members that agree on all that a band's windows cover: those windows repeat at one stroke.
    alike = crowd.drop("far").join(unions.where("n > 1").select("h", "band", "ck", "uk", "far"), ["h", "band", "ck", "uk"])
    spans = spans.unionByName(alike.select("__key", (F.col("place") - F.col("step") - F.col("steps") + 1).alias("a"), (F.col("place") - F.col("step") + span).alias("b"), "far"))
    # One member for each different union goes on, window by window, where others share the core.
    mixed = stored(unions.groupBy("h", "band", "ck").count().where("count > 1").select("h", "band", "ck"), "mixed")
    ahead = unions.join(mixed, ["h", "band", "ck"]).select("h", "band", "x.__key", "x.place", "far")
    fine = reached.where("band >= 0").select("h", "band", "__key", "place", "step", "fines").join(ahead, ["h", "band", "__key", "place"])
    steps = stored(fine.select("h", "__key", "place", "step", "far", F.posexplode("fines").alias("i", "fine")).select("h", "__key", "place", (F.col("step") + F.col("i")).alias("step"), "fine", "far"), "steps")
    again = stored(steps.groupBy("h", "step", "fine").agg(F.count("*").alias("n"), far).where("n > 1").select("h", "step", "fine", "far"), "again")
    met = steps.drop("far").join(again, ["h", "step", "fine"])
    spans = stored(spans.unionByName(met.select("__key", (F.col("place") - F.col("step")).alias("a"), (F.col("place") - F.col("step") + span).alias("b"), "far")), "spans")
    discard(found, kinds, shared, known, reached, unions, mixed, steps, again)
    return spans


def cut(data: bytes, spans: list[tuple[int, int]]) -> tuple[bytes, int, int]:
    """What is left, the bytes removed and the maximal runs they form."""
    kept, at, removed, runs, last = [], 0, 0, 0, -1
    for a, b in sorted(spans):
        if a > last:
            runs += 1
            kept.append(data[at:a])
            at = a
        if b > at:
            removed += b - at
            at = b
        last = max(last, b)
    kept.append(data[at:])
    return b"".join(kept), removed, runs


def passages(data: bytes, spans: list[tuple[int, int]], span: int, words: int = PASSAGE_WORDS) -> int:
    """How many runs of windows of `span` bytes, each of which repeats, have more than so many whole words."""
    found, runs = 0, []
    for a, b in sorted(spans):
        if runs and a <= runs[-1][1] - span + 1:
            runs[-1][1] = max(runs[-1][1], b)
        else:
            runs.append([a, b])
    for a, b in runs:
        own = data[a:b].split()
        halved = sum(0 < at < len(data) and len(data[at - 1 : at + 1].split()) == 1 and len(data[at - 1 : at + 1].strip()) == 2 for at in (a, b))  # words cut by an end of the run
        found += len(own) - halved > words
    return found


def remove_repeats(docs: DataFrame, keep: list[str], span: int = SPAN, words: int | None = None) -> DataFrame:
    """The columns `keep`, n_bytes, n_removed, n_spans and `kept`, the bytes that stay (they may begin or end inside a character); with `words` also
    n_passages, the runs of more than so many words (and PASSAGE_BYTES) that stand in another document too.

    One row for each row of docs. A null text is empty; texts under `span` bytes stay whole; repeated rows are places
    of their own, so both lose what they share. Bytes are judged on the input, not on what is left.
    """
    keyed = docs.select(*keep, row_key(F.col("doc_id"), F.col("text")).alias("__key"), "text")
    spans = repeated_spans(keyed, span, GRAM).select("__key", F.struct("a", "b").alias("span"), F.lit(None).cast("struct<a:long,b:long>").alias("wide"))
    if words is not None:
        wide = repeated_spans(keyed, PASSAGE_BYTES, PASSAGE_GRAM).where("far")
        spans = spans.unionByName(wide.select("__key", F.lit(None).cast("struct<a:long,b:long>").alias("span"), F.struct("a", "b").alias("wide")))
    spans = spans.groupBy("__key").agg(F.collect_set("span").alias("spans"), F.collect_set("wide").alias("wides"))
    joined = keyed.join(spans, "__key", "left").select(*keep, "text", "spans", "wides")

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            out = []
            for text, spans, wides in zip(batch.column("text"), batch.column("spans").to_pylist(), batch.column("wides").to_pylist()):
                data = (text.as_py() or "").encode()
                more = passages(data, [(s["a"], s["b"]) for s in wides or []], PASSAGE_BYTES, words) if words is not None else 0
                out.append((len(data), *cut(data, [(s["a"], s["b"]) for s in spans or []]), more))
            columns = [pa.array([x[c] for x in out], t) for c, t in ((0, pa.int64()), (2, pa.int64()), (3, pa.int64()), (4, pa.int64()), (1, pa.binary()))]
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keep), *columns], names=[*keep, *numbers, "kept"])

    numbers = ("n_bytes", "n_removed", "n_spans", "n_passages")
    fresh = joined.select(*keep, *(F.lit(0).cast("long").alias(c) for c in numbers), F.lit(b"").alias("kept"))
    out = joined.mapInArrow(run, fresh.schema)
    return out if words is not None else out.drop("n_passages")


def op5_repeats(spark, sf_dir: str) -> DataFrame:
    found = remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"), ["doc_id"], words=PASSAGE_WORDS)
    return found.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"), "n_passages")
