"""Encoding, decoding and pricing of segments, in Arrow batches."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import kernels as K
from ..functions.bits import PLAIN_LENS, RESID_LENS, SIMPLE9, SIMPLE16
from ..sources.tables import stored

PREFIX = {"unary": ("unary", 0), "gamma": ("gamma", 0), "delta": ("delta", 0), "zeta2": ("zeta", 2), "zeta3": ("zeta", 3), "zeta4": ("zeta", 4)}
CODECS = ("obp_plain", "obp_resid", "obp", "midpoint", "p4d", "opt_p4d", "simple9", "simple16", "vbyte", *PREFIX, "golomb", "rice", "raw32", "raw64")
PARTS = ("m1", "m2", "body", "resid", "pad", "side")


@dataclass
class Codec:
    """A codec's name and options: layout and word (OBP), lens and m1_scope (obp_plain, obp_resid), m1, m2 and max_k (obp), block, fit and exceptions (patched), binary (midpoint).

    m1_scope: the width fields of a segment allow for the largest value of the "segment" or of the whole "list"."""

    name: str
    layout: str = "grouped"
    word: int = 32
    lens: tuple | None = None
    block: int = 128
    fit: float = 0.9
    exceptions: str = "fixed"
    binary: str = "minimal"
    m1_scope: str = "segment"
    m1: str = "gamma"
    m2: str = "gamma"
    max_k: int | None = 64
    opts: dict = field(default_factory=dict)

    def __post_init__(self):
        if self.name not in CODECS:
            raise ValueError(f"no such codec: {self.name}")


def coder(name: str) -> tuple[str, int]:
    """A coder of widths or lengths by name; fixedW has W bits for any value up to 2^W."""
    return ("fixed", int(name[5:])) if name.startswith("fixed") else PREFIX[name]


def topped(segs: DataFrame) -> DataFrame:
    """segs with top, the largest gap of the whole list; only (key, top) is aggregated and comes back."""
    return segs.join(segs.groupBy("key").agg(F.max(F.array_max("gaps")).alias("top")), "key")


def golomb_parameter(gaps: np.ndarray) -> int:
    """0.69 of the mean gap, in whole numbers."""
    return max(1, int(69 * int(gaps.sum()) / (100 * len(gaps)) + 0.5)) if len(gaps) else 1


def _given(v: np.ndarray, blocks: np.ndarray, c: Codec) -> tuple:
    """A list in given blocks, as a row of _encode."""
    e = K.encode_given(v, blocks, coder(c.m1), coder(c.m2), c.layout, c.word)
    return (e["header"], e["payload"], b"", 0, e["blocks"], e["m1"], e["m2"], e["body"], 0, e["pad"], 32)


def _encode(values: list[np.ndarray], ids: list[np.ndarray], universe: list[int], c: Codec, tops: list[int] | None = None) -> list[tuple]:
    """(header, payload, residual, m1_width, parameter, m1, m2, body, resid, pad, side) of each list."""
    out = []
    if c.name in ("obp_plain", "obp_resid"):
        for e in K.obp_encode(values, c.name, c.layout, c.word, c.lens, tops):
            out.append((e["header"], e["payload"], e["residual"], e["field"], 0, e["m1"], e["m2"], e["body"], e["resid"], e["pad"], 6))
        return out
    if c.name == "obp":
        most = max([1, *map(len, values)])
        k = min(c.max_k or most, most)
        _, blocks = K.dp_free([K.clog(v) for v in values], _tables(c.m1, 65), _tables(c.m2, k), k)
        return [_given(v, ks, c) for v, ks in zip(values, blocks)]
    for v, i, u in zip(values, ids, universe):
        arg, side = 0, 0
        if c.name == "midpoint":
            data, bits = K.midpoint_encode(i, u, c.binary)
            arg, side = u, 64
        elif c.name in ("p4d", "opt_p4d"):
            data, bits = K.patched_encode(v, c.block, c.name == "opt_p4d", c.fit, c.exceptions)
        elif c.name in ("simple9", "simple16"):
            data = K.words_encode(v, SIMPLE9 if c.name == "simple9" else SIMPLE16).astype("<u4").tobytes()
            bits = 8 * len(data)
        elif c.name == "vbyte":
            data = K.vbyte_encode(v) if len(v) else b""
            bits = 8 * len(data)
        elif c.name in ("raw32", "raw64"):
            data = v.astype("<u4" if c.name == "raw32" else "<i8").tobytes()
            bits = 8 * len(data)
        elif c.name in ("golomb", "rice"):
            m = golomb_parameter(v)
            arg, side = (m, 32) if c.name == "golomb" else (1 << (m.bit_length() - 1), 6)
            data, bits = K.code_encode(v, "golomb", arg)
        else:
            data, bits = K.code_encode(v, *PREFIX[c.name])
        out.append((b"", data, b"", 0, arg, 0, 0, bits, 0, len(data) * 8 - bits, side))
    return out


def _decode(name: str, c: Codec, n: int, header: bytes, payload: bytes, residual: bytes, m1_width: int, arg: int, prev: int) -> np.ndarray:
    """The gaps of one segment."""
    if not n:
        return np.zeros(0, dtype=np.int64)
    if name in ("obp_plain", "obp_resid"):
        return K.obp_decode(n, name, m1_width, header, payload, residual, c.layout, c.word, c.lens)
    if name == "obp":
        return K.decode_given(n, arg, header, payload, coder(c.m1), coder(c.m2), c.layout, c.word)
    if name == "midpoint":
        return np.diff(K.midpoint_decode(payload, n, arg, c.binary), prepend=0)
    if name in ("p4d", "opt_p4d"):
        return K.patched_decode(payload, n, c.block, c.exceptions)
    if name in ("simple9", "simple16"):
        return K.words_decode(np.frombuffer(payload, "<u4"), SIMPLE9 if name == "simple9" else SIMPLE16)
    if name == "vbyte":
        return K.vbyte_decode(payload)
    if name in ("raw32", "raw64"):
        return np.frombuffer(payload, "<u4" if name == "raw32" else "<i8").astype(np.int64)
    return K.code_decode(payload, n, "golomb", arg) if name in ("golomb", "rice") else K.code_decode(payload, n, *PREFIX[name])


def _decode_many(name: str, c: Codec, rows: list[tuple]) -> np.ndarray:
    """The gaps of some segments of one codec, one after the other. rows: (n, header, payload, residual, m1_width, parameter, prev_id)."""
    n, headers, payloads, residuals, fields, args, _ = (list(x) for x in zip(*rows))
    sizes = np.array(n, dtype=np.int64)
    if name in ("obp_plain", "obp_resid") and c.layout == "grouped":
        return K.obp_decode_many(sizes, name, np.array(fields, dtype=np.int64), headers, payloads, residuals, c.word, c.lens)
    if name == "midpoint":
        ids = K.midpoint_decode_many(sizes, payloads, np.array(args, dtype=np.int64), c.binary)
        gaps = np.diff(ids, prepend=0)
        first = (np.cumsum(sizes) - sizes)[sizes > 0]
        gaps[first] = ids[first]
        return gaps
    if name in ("p4d", "opt_p4d") and c.exceptions == "fixed":
        return K.patched_decode_many(sizes, payloads, c.block)
    if name in ("simple9", "simple16"):
        return K.words_decode(np.frombuffer(b"".join(payloads), "<u4"), SIMPLE9 if name == "simple9" else SIMPLE16)
    if name == "vbyte":
        return K.vbyte_decode(b"".join(payloads))
    if name in ("raw32", "raw64"):
        return np.frombuffer(b"".join(payloads), "<u4" if name == "raw32" else "<i8").astype(np.int64)
    if name in PREFIX:
        return K.code_decode_many(sizes, payloads, *PREFIX[name])
    found = [_decode(name, c, *r) for r in rows]
    return np.concatenate(found) if found else np.zeros(0, dtype=np.int64)


def _decoded(batch, opts: dict) -> tuple[np.ndarray, np.ndarray]:
    """The gaps of all rows of a batch in their order, and how many each row has."""
    rows = list(zip(*(_numbers(batch, x) for x in ("codec", "n", "header", "payload", "residual", "m1_width", "parameter", "prev_id"))))
    sizes, names = np.array([r[1] for r in rows], dtype=np.int64), [r[0] for r in rows]
    if len(set(names)) <= 1:
        return _decode_many(names[0], Codec(names[0], **opts), [r[1:] for r in rows]) if rows else np.zeros(0, dtype=np.int64), sizes
    out = np.empty(int(sizes.sum()), dtype=np.int64)
    of = np.repeat(np.array(names), sizes)
    for name in sorted(set(names)):
        out[of == name] = _decode_many(name, Codec(name, **opts), [r[1:] for r in rows if r[0] == name])
    return out, sizes


#: Integers of lists that a task has in work at once; a longer list is alone.
INTS = 1 << 19


def pieces(batches: Iterator, sizes) -> Iterator:
    """The batches cut between rows into pieces of about INTS integers; sizes(batch) says how many each row has."""
    for batch in batches:
        n = np.asarray(sizes(batch), dtype=np.int64)
        ends, at = np.cumsum(n), 0
        while at < len(n):
            to = max(at + 1, int(np.searchsorted(ends, ends[at] - n[at] + INTS, side="right")))
            yield batch.slice(at, to - at)
            at = to


#: Integers of lists that a task partitions at once, a byte each; the longest list says how many steps that takes, however many there are.
WIDTHS = 1 << 23


def together(batches: Iterator, widths) -> Iterator:
    """Batches of rows with key, seg_no, n and gaps put together until they have about WIDTHS integers: the first three columns, widths(batch) one after the other, and how many each row has."""
    import pyarrow as pa

    held, have = [], 0
    for batch in batches:
        held.append((batch.columns[:3], widths(batch), _lengths(batch).astype(np.int64)))
        have += len(held[-1][1])
        if have >= WIDTHS:
            yield [pa.concat_arrays(c) for c in zip(*(h[0] for h in held))], np.concatenate([h[1] for h in held]), np.concatenate([h[2] for h in held])
            held, have = [], 0
    if held:
        yield [pa.concat_arrays(c) for c in zip(*(h[0] for h in held))], np.concatenate([h[1] for h in held]), np.concatenate([h[2] for h in held])


def _lengths(batch) -> np.ndarray:
    return np.diff(batch.column("gaps").offsets.to_numpy())


def _counts(batch) -> np.ndarray:
    return batch.column("n").to_numpy()


def lists_of(column) -> list[np.ndarray]:
    """An Arrow list column as views of its values."""
    flat, at = column.values.to_numpy(zero_copy_only=False), column.offsets.to_numpy()
    return [flat[a:b] for a, b in zip(at, at[1:])]


def _numbers(batch, name: str) -> list:
    return batch.column(name).to_pylist()


def encode(segs: DataFrame, codec: str | Codec, universe: int | None = None, **opts) -> DataFrame:
    """(key, seg_no, n, first_id, last_id, prev_id, codec, m1_width, parameter, header, payload, residual, bits). Ids of a segment lie in prev_id + 1 .. universe, or
    .. last_id if no universe is given (only the midpoint coder looks)."""
    c = codec if isinstance(codec, Codec) else Codec(codec, **opts)
    if c.m1_scope == "list":
        segs = topped(segs)

    def rows(batch) -> list[tuple]:
        values = lists_of(batch.column("gaps"))
        ends, prevs = _numbers(batch, "last_id"), _numbers(batch, "prev_id")
        tops = _numbers(batch, "top") if c.m1_scope == "list" else None
        return _encode(values, [np.cumsum(v) for v in values], [(universe or e) - p for e, p in zip(ends, prevs)], c, tops)

    return _encoded(segs, c, rows, ["top"] if c.m1_scope == "list" else [])


def encode_given(segs: DataFrame, parts: DataFrame, m1: str = "gamma", m2: str = "unary", **opts) -> DataFrame:
    """What encode() gives, for blocks that are given: parts has (key, seg_no, blocks), the block lengths of each segment. Any coders of widths (m1) and lengths (m2)."""
    c = Codec("obp", m1=m1, m2=m2, **opts)
    both = segs.join(parts.select("key", "seg_no", "blocks"), ["key", "seg_no"])
    return _encoded(both, c, lambda batch: [_given(v, np.asarray(b, dtype=np.int64), c) for v, b in zip(lists_of(batch.column("gaps")), lists_of(batch.column("blocks")))], ["blocks"])


def _encoded(segs: DataFrame, c: Codec, rows, more: list[str]) -> DataFrame:
    wanted = segs.select("key", "seg_no", "n", "first_id", "last_id", "prev_id", "gaps", *more)
    bits = T.StructType([T.StructField(p, T.LongType()) for p in PARTS])
    tail = [("codec", T.StringType()), ("m1_width", T.IntegerType()), ("parameter", T.LongType()), ("header", T.BinaryType()), ("payload", T.BinaryType()), ("residual", T.BinaryType()), ("bits", bits)]
    schema = T.StructType([*wanted.schema.fields[:6], *(T.StructField(n, t) for n, t in tail)])

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in pieces(batches, _lengths):
            found = rows(batch)
            col = lambda i, t: pa.array([r[i] for r in found], t)
            parts = pa.StructArray.from_arrays([col(i, pa.int64()) for i in range(5, 11)], names=list(PARTS))
            arrays = [*(batch.column(i) for i in range(6)), pa.array([c.name] * len(found), pa.string()), col(3, pa.int32()), col(4, pa.int64()), col(0, pa.binary()), col(1, pa.binary()), col(2, pa.binary()), parts]
            yield pa.RecordBatch.from_arrays(arrays, names=schema.names)

    return wanted.mapInArrow(run, schema)


def decode(encoded: DataFrame, **opts) -> DataFrame:
    """Segments with their gaps, from encoded ones; the same options as in encode()."""
    wanted = encoded.select("key", "seg_no", "n", "first_id", "last_id", "prev_id", "codec", "m1_width", "parameter", "header", "payload", "residual")
    schema = T.StructType([*wanted.schema.fields[:6], T.StructField("gaps", T.ArrayType(T.LongType(), False))])

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in pieces(batches, _counts):
            gaps, sizes = _decoded(batch, opts)
            flat = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)), pa.array(gaps))
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(6)), flat], names=schema.names)

    return wanted.mapInArrow(run, schema)


def rows_of(batch, opts: dict) -> tuple:
    """Keys and ids, one row an id, of a batch of encoded segments."""
    import pyarrow as pa

    gaps, sizes = _decoded(batch, opts)
    keys = batch.column("key").take(pa.array(np.repeat(np.arange(len(sizes)), sizes)))
    return keys, pa.array(K.within(gaps, sizes) + gaps + np.repeat(np.array(_numbers(batch, "prev_id"), dtype=np.int64), sizes))


def decode_ids(encoded: DataFrame, **opts) -> DataFrame:
    """(key, id), long form; sums run inside the task that decodes."""
    wanted = encoded.select("key", "seg_no", "n", "first_id", "last_id", "prev_id", "codec", "m1_width", "parameter", "header", "payload", "residual")
    schema = T.StructType([wanted.schema["key"], T.StructField("id", T.LongType())])

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in pieces(batches, _counts):
            yield pa.RecordBatch.from_arrays(list(rows_of(batch, opts)), names=schema.names)

    return wanted.mapInArrow(run, schema)


def decode_seconds(encoded: DataFrame, runs: int = 3, **opts) -> DataFrame:
    """(codec, run, n, seconds): decoding alone, timed inside the tasks for each batch of encoded segments; the sums give integers a second and core."""
    wanted = encoded.select("codec", "n", "header", "payload", "residual", "m1_width", "parameter", "prev_id")

    def run(batches: Iterator) -> Iterator:
        import time

        import pyarrow as pa

        for batch in pieces(batches, _counts):
            rows, out = list(zip(*(batch.column(i).to_pylist() for i in range(8)))), []
            for codec in sorted({r[0] for r in rows}):
                own, c = [r for r in rows if r[0] == codec], Codec(codec, **opts)
                for turn in range(-1, runs):  # the first turn fills tables and counts for nothing
                    t = time.perf_counter()
                    _decode_many(codec, c, [r[1:] for r in own])
                    if turn >= 0:
                        out.append((codec, turn, sum(r[1] for r in own), time.perf_counter() - t))
            yield pa.RecordBatch.from_arrays([pa.array(x) for x in zip(*out)] if out else [pa.array([], t) for t in (pa.string(), pa.int64(), pa.int64(), pa.float64())], names=["codec", "run", "n", "seconds"])

    return wanted.mapInArrow(run, "codec string, run long, n long, seconds double")


def _with(segs: DataFrame, fields: list[tuple[str, T.DataType]], work) -> DataFrame:
    """key, seg_no, n and what `work(values, batch)` gives for each segment as lists of columns."""
    wanted = segs.select("key", "seg_no", "n", "last_id", "prev_id", "gaps", *(c for c in segs.columns if c == "top"))
    schema = T.StructType([*wanted.schema.fields[:3], *(T.StructField(n, t) for n, t in fields)])

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa
        from pyspark.sql.pandas.types import to_arrow_type

        for batch in pieces(batches, _lengths):
            columns = work(lists_of(batch.column("gaps")), batch)
            arrays = [pa.array([x.tolist() if isinstance(x, np.ndarray) else x for x in col], to_arrow_type(t)) for col, (_, t) in zip(columns, fields)]
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(3)), *arrays], names=schema.names)

    return wanted.mapInArrow(run, schema)


def price(segs: DataFrame, codec: str | Codec, universe: int | None = None, **opts) -> DataFrame:
    """(key, seg_no, n, bits): the bits of each segment, without writing them where that is cheaper."""
    c = codec if isinstance(codec, Codec) else Codec(codec, **opts)
    if c.m1_scope == "list":
        segs = topped(segs)

    def work(values, batch):
        if c.name == "obp":
            return [[r[5] + r[6] + r[7] for r in _encode(values, values, [], c)]]
        if c.name in ("obp_plain", "obp_resid"):
            coded = [K.blen(v) for v in values] if c.name == "obp_resid" else values
            head = np.array(K.fields_of(coded, c.name == "obp_resid", _numbers(batch, "top") if c.m1_scope == "list" else None)) + 3
            total, _ = K.dp_set([K.clog(v) for v in coded], c.lens or (RESID_LENS if c.name == "obp_resid" else PLAIN_LENS), head)
            extra = [int((v - 1).sum()) for v in coded] if c.name == "obp_resid" else [0] * len(values)
            return [[int(t) + e for t, e in zip(total, extra)]]
        if c.name == "midpoint":
            ends, prevs = _numbers(batch, "last_id"), _numbers(batch, "prev_id")
            return [[int(K.midpoint_fields(np.cumsum(v), (universe or e) - p, c.binary)[1].sum()) for v, e, p in zip(values, ends, prevs)]]
        if c.name in ("p4d", "opt_p4d"):
            return [[sum(b[3] for b in K.patched_blocks(v, c.block, c.name == "opt_p4d", c.fit, c.exceptions)) for v in values]]
        if c.name in ("simple9", "simple16"):
            return [[32 * len(K.words_pick(v, SIMPLE9 if c.name == "simple9" else SIMPLE16)[0]) for v in values]]
        if c.name in ("golomb", "rice"):
            ms = [golomb_parameter(v) for v in values]
            return [[int(K.code_bits(v, "golomb", m if c.name == "golomb" else 1 << (m.bit_length() - 1)).sum()) for v, m in zip(values, ms)]]
        if c.name in PREFIX:
            return [[int(K.code_bits(v, *PREFIX[c.name]).sum()) for v in values]]
        if c.name == "vbyte":
            return [[int(8 * np.maximum(1, -(-K.clog(v) // 7)).sum()) for v in values]]
        return [[len(v) * (32 if c.name == "raw32" else 64) for v in values]]

    return _with(segs, [("bits", T.LongType())], work)


def _tables(code: str, top: int) -> np.ndarray:
    """Code lengths of 0..top by a coder of widths or lengths; a fixed one has its width for any value."""
    kind, arg = coder(code)
    if kind == "fixed":
        return np.full(top + 1, arg)
    out = np.zeros(top + 1, dtype=np.int64)
    out[1:] = K.code_bits(np.arange(1, top + 1), kind, arg)
    return out


def partition(segs: DataFrame, m1: str = "gamma", m2: str = "unary", max_k: int | None = 64, method: str = "scan", eps: float = 0.05, on: str = "values") -> DataFrame:
    """(key, seg_no, n, bits, blocks): optimal partitions with any coders of widths and lengths. method: scan, layered or approx (these two give no blocks). on:
    values, or lengths (bit lengths of the values; their residual bits are not counted). max_k None: any length."""

    wanted = segs.select("key", "seg_no", "n", "gaps")
    schema = T.StructType([*wanted.schema.fields[:3], T.StructField("bits", T.LongType()), T.StructField("blocks", T.ArrayType(T.LongType()))])

    def widths(batch) -> np.ndarray:
        column = batch.column("gaps")
        at = column.offsets.to_numpy()
        v = column.values.to_numpy(zero_copy_only=False)[at[0] : at[-1]]
        return K.clog_bytes(K.blen(v) if on == "lengths" else v)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for heads, w, sizes in together(pieces(batches, _lengths), widths):
            most = max(1, int(sizes.max(initial=0)))
            k = min(max_k or most, most)
            a, b, blocks = _tables(m1, 65), _tables(m2, k), pa.nulls(len(sizes), pa.list_(pa.int64()))
            if method == "scan":
                total, found, counts = K.dp_free_flat(w, sizes, a, b, k)
                blocks = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(counts)]).astype(np.int32)), pa.array(found))
            elif method == "layered":
                total = K.dp_layered_flat(w, sizes, a, b, k)
            else:
                total = K.dp_approx(np.split(w, np.cumsum(sizes)[:-1]), a, b, k, eps)
            yield pa.RecordBatch.from_arrays([*heads, pa.array(total), blocks], names=schema.names)

    return wanted.mapInArrow(run, schema)


def partition_set(segs: DataFrame, codec: str = "obp_plain", lens=None, how: str = "optimal", forced: int | None = None) -> DataFrame:
    """(key, seg_no, n, field, bits, blocks, widths): partitions into allowed lengths. how: optimal, greedy, or a number for blocks of that length.
    forced: a block begins at every so many values, where a reader may enter. Residual bits are not counted."""
    lens = tuple(lens or (RESID_LENS if codec == "obp_resid" else PLAIN_LENS))

    def work(values, batch):
        coded = [K.blen(v) if codec == "obp_resid" else v for v in values]
        field_bits = [K.field_width(int(v.max(initial=1))) for v in coded]
        widths = [K.clog(v) for v in coded]
        if how == "optimal" and forced:
            pieces = [w[i : i + forced] for w in widths for i in range(0, len(w), forced)]
            owner = [j for j, w in enumerate(widths) for _ in range(0, len(w), forced)]
            total, cut = K.dp_set(pieces, lens, np.array([field_bits[j] + 3 for j in owner]))
            blocks = [np.concatenate([c for c, o in zip(cut, owner) if o == j] or [np.zeros(0, dtype=np.int64)]) for j in range(len(widths))]
            bits = [int(sum(t for t, o in zip(total, owner) if o == j)) for j in range(len(widths))]
        elif how == "optimal":
            total, blocks = K.dp_set(widths, lens, np.array(field_bits) + 3)
            bits = [int(t) for t in total]
        else:
            blocks = [K.greedy_blocks(w, lens, f + 3) if how == "greedy" else K.fixed_blocks(len(w), int(how)) for w, f in zip(widths, field_bits)]
            bits = [len(b) * (f + 3) + int((b * K.block_widths(w, b)).sum()) for w, b, f in zip(widths, blocks, field_bits)]
        return [field_bits, bits, blocks, [K.block_widths(w, b) for w, b in zip(widths, blocks)]]

    return _with(segs, [("field", T.IntegerType()), ("bits", T.LongType()), ("blocks", T.ArrayType(T.LongType())), ("widths", T.ArrayType(T.LongType()))], work)


def spliced(segs: DataFrame, piece: int = 1024, lens=PLAIN_LENS) -> DataFrame:
    """(key, seg_no, n, bits): the optimum computed from pieces of the list as chained matrices."""

    def work(values, batch):
        return [[K.dp_spliced(K.clog(v), tuple(lens), K.field_width(int(v.max(initial=1))) + 3, piece) for v in values]]

    return _with(segs, [("bits", T.LongType())], work)


#: Matrices of neighbouring segments that one task joins into one.
FOLD = 32


def exact_bits(segs: DataFrame, codec: str = "obp_plain", lens=None) -> DataFrame:
    """(key, n, bits): the optimum over whole lists, however long. Each segment becomes a small matrix in its own task, from its gaps and the few before them, which a narrow
    table (key, seg_no, halo) brings; neighbouring matrices are joined, FOLD at a time, until a list has one, so no task holds a list. Segments but the last have to be at
    least as long as the longest block."""
    import pandas as pd

    lens = tuple(lens or (RESID_LENS if codec == "obp_resid" else PLAIN_LENS))
    reach = max(lens)
    tail = F.slice("gaps", F.greatest(F.lit(1), F.size("gaps") - reach + 2), F.lit(reach - 1))
    halos = segs.select("key", (F.col("seg_no") + 1).alias("seg_no"), tail.alias("halo"))
    wide = topped(segs.select("key", "seg_no", "n", "gaps").join(halos, ["key", "seg_no"], "left"))
    schema = T.StructType([wide.schema["key"], T.StructField("seg_no", T.LongType()), T.StructField("n", T.LongType()), T.StructField("extra", T.LongType()), T.StructField("matrix", T.BinaryType())])

    def build(batches: Iterator) -> Iterator:
        import pyarrow as pa

        coded = (lambda x: K.blen(x)) if codec == "obp_resid" else (lambda x: x)
        for batch in pieces(batches, _lengths):
            out, extra = [], []
            for gaps, halo, top in zip(_numbers(batch, "gaps"), _numbers(batch, "halo"), _numbers(batch, "top")):
                v, h = (np.array(x or [], dtype=np.int64) for x in (gaps, halo))
                head = K.field_width(int(coded(np.array([top]))[0])) + 3
                out.append(K.piece_matrix(K.clog(coded(h)), K.clog(coded(v)), lens, head).tobytes())
                extra.append(int((K.blen(v) - 1).sum()) if codec == "obp_resid" else 0)
            yield pa.RecordBatch.from_arrays([batch.column("key"), batch.column("seg_no").cast(pa.int64()), batch.column("n").cast(pa.int64()), pa.array(extra, pa.int64()), pa.array(out, pa.binary())], names=schema.names)

    def fold(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("seg_no")
        whole = K.join_matrices([np.frombuffer(m, np.int64).reshape(reach, reach) for m in rows["matrix"]])
        return pd.DataFrame({"key": rows["key"].iloc[:1].to_numpy(), "seg_no": [int(rows["seg_no"].iloc[0]) // FOLD], "n": [int(rows["n"].sum())], "extra": [int(rows["extra"].sum())], "matrix": [whole.tobytes()]})

    def total(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for rows in parts:
            bits = [K.chain([np.frombuffer(m, np.int64).reshape(reach, reach)]) for m in rows["matrix"]]
            yield pd.DataFrame({"key": rows["key"], "n": rows["n"], "bits": rows["extra"] + pd.Series(bits, index=rows.index, dtype="int64")})

    parts, most = stored(wide.mapInArrow(build, schema), "matrices"), segs.agg(F.max("seg_no")).first()[0] or 0
    while most:
        parts, most = stored(parts.groupBy("key", F.floor(F.col("seg_no") / FOLD)).applyInPandas(fold, schema), "matrices"), most // FOLD
    return parts.mapInPandas(total, T.StructType([schema["key"], T.StructField("n", T.LongType()), T.StructField("bits", T.LongType())]))


def split_bits(gaps: str, splits: str, m1, m2) -> F.Column:
    """Bits of a given partition as a column: splits are the 1-based starts of the blocks and n + 1; m1 and m2 map columns to bits."""
    from ..functions.bits import clog

    starts, ends = F.slice(splits, 1, F.size(splits) - 1), F.slice(splits, 2, F.size(splits) - 1)
    block = lambda a, b: m1(clog(F.array_max(F.slice(gaps, a, b - a))) + 1) + m2(b - a) + (b - a) * clog(F.array_max(F.slice(gaps, a, b - a)))
    return F.aggregate(F.zip_with(starts, ends, block), F.lit(0).cast("long"), lambda x, y: x + y.cast("long"))
