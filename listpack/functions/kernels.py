"""Encoders and decoders over numpy arrays; what a task does with the lists of an Arrow batch.

Values are integers of 1 or more; word, byte and block coders store them less one. Bits run from the most significant.
"""

from __future__ import annotations

import functools
from collections.abc import Callable, Iterable

import numpy as np

from .bits import PLAIN_LENS, RESID_LENS, SIMPLE9, SIMPLE16

U1 = np.uint64(1)
FAR = np.int64(1) << 60


def blen(x: np.ndarray) -> np.ndarray:
    """Bit lengths, 0 for 0."""
    x = np.asarray(x, dtype=np.int64)
    high = x >> 32
    # Halves below 2^32 are exact as doubles, so the exponent is the bit length.
    return np.where(high > 0, np.frexp(high.astype(np.float64))[1] + 32, np.frexp((x & 0xFFFFFFFF).astype(np.float64))[1]).astype(np.int64)


def clog(x: np.ndarray) -> np.ndarray:
    return blen(np.asarray(x, dtype=np.int64) - 1)


def clog_bytes(x: np.ndarray) -> np.ndarray:
    """clog() of integers of 1 or more, a byte each."""
    less = np.asarray(x, dtype=np.int64) - 1
    if int(less.max(initial=0)) >> 53:
        return blen(less).astype(np.uint8)
    high = less.astype(np.float64).view(np.int64) >> 52  # the exponent, and 0 for 0
    return np.maximum(high - 1022, 0).astype(np.uint8)


def field_width(most: int) -> int:
    """Bits of the field for block widths in a list whose largest value is `most`."""
    return int(most - 1).bit_length().bit_length() if most > 1 else 0


# --- bits ------------------------------------------------------------------------------------------------------------


def pack(values: np.ndarray, widths: np.ndarray) -> bytes:
    """Fields of any widths one after the other, padded to a byte."""
    values, widths = np.asarray(values, dtype=np.uint64), np.asarray(widths, dtype=np.int64)
    total = int(widths.sum())
    if not total:
        return b""
    ends = np.cumsum(widths)
    back = np.repeat(ends, widths) - 1 - np.arange(total)
    return np.packbits((np.repeat(values, widths) >> back.astype(np.uint64) & U1).astype(np.uint8)).tobytes()


def pack_even(values: np.ndarray, width: int) -> bytes:
    """Fields of one width, padded to a byte."""
    if not width or not len(values):
        return b""
    shifts = np.arange(width - 1, -1, -1, dtype=np.uint64)
    return np.packbits((values.astype(np.uint64)[:, None] >> shifts & U1).astype(np.uint8).ravel()).tobytes()


def unpack(data: bytes, width: int, n: int) -> np.ndarray:
    """n fields of one width: 32 fields are `width` words, and each of the 32 places has one shift for all rows of words; no branch for a value."""
    if not width or not n:
        return np.zeros(n, dtype=np.int64)
    raw = np.frombuffer(data, np.uint8)
    if width in (8, 16, 32):
        return raw[: n * width // 8].view({8: ">u1", 16: ">u2", 32: ">u4"}[width]).astype(np.int64)
    if width > 32:
        return Reader(data).field(np.arange(n) * width, np.full(n, width))
    rows = -(-n // 32)
    need = rows * width * 4
    raw = raw[:need] if len(raw) >= need else np.concatenate([raw, np.zeros(need - len(raw), np.uint8)])
    words = raw.view(">u4").reshape(rows, width).astype(np.uint64)
    wide = words << np.uint64(32)
    wide[:, :-1] |= words[:, 1:]
    starts = np.arange(32) * width
    shifts = (64 - starts % 32 - width).astype(np.uint64)
    out = wide[:, starts >> 5] >> shifts & np.uint64(2**width - 1)
    return out.ravel()[:n].view(np.int64)


class Reader:
    """Fields at any bit of some bytes, many at once."""

    def __init__(self, data: bytes):
        raw = np.frombuffer(data, np.uint8)
        self.bits = np.unpackbits(raw)
        self.bytes = np.concatenate([raw, np.zeros(16, np.uint8)]).astype(np.uint64)

    def field(self, at: np.ndarray, width: np.ndarray) -> np.ndarray:
        """Unsigned fields of up to 63 bits."""
        at, width = np.asarray(at, dtype=np.int64), np.asarray(width, dtype=np.int64)
        byte, turn = np.minimum(at >> 3, len(self.bytes) - 9), (at & 7).astype(np.uint64)
        word = np.zeros(len(at), dtype=np.uint64)
        for i in range(8):
            word = word << np.uint64(8) | self.bytes[byte + i]
        word = word << turn | self.bytes[byte + 8] >> (np.uint64(8) - turn)
        return np.where(width > 0, word >> (64 - np.maximum(width, 1)).astype(np.uint64), 0).astype(np.int64)

    def zeros(self) -> np.ndarray:
        """For each bit the place of the next zero at or after it."""
        n = len(self.bits)
        at = np.where(self.bits == 0, np.arange(n), n)
        return np.minimum.accumulate(at[::-1])[::-1]


# --- prefix codes ----------------------------------------------------------------------------------------------------


def minbin(v: np.ndarray, r: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Truncated binary of v in 0..r-1 as (field, width)."""
    k = blen(r) - 1
    short = (np.int64(1) << (k + 1)) - r
    low = v < short
    return np.where(low, v, v + short), np.where(low, k, k + 1)


def _ones(n: np.ndarray) -> np.ndarray:
    """n - 1 ones and a zero as a field of n bits."""
    return (np.int64(1) << n) - 2


def code_fields(x: np.ndarray, code: str, arg: int = 0) -> list[tuple[np.ndarray, np.ndarray]]:
    """The fields of each value's codeword: unary, gamma, delta, zeta (arg k), golomb (arg m) or fixed (arg bits, for 1 to 2^arg)."""
    x = np.asarray(x, dtype=np.int64)
    if code == "fixed":
        if len(x) and int(x.max()) > 1 << arg:
            raise ValueError(f"{int(x.max())} does not fit {arg} bits")
        return [(x - 1, np.full(len(x), arg, dtype=np.int64))]
    one = lambda n: [(_ones(np.minimum(n, 62)), n)]
    if code == "unary":
        return one(x)
    n = blen(x)
    if code == "gamma":
        return [*one(n), (x & ((np.int64(1) << (n - 1)) - 1), n - 1)]
    if code == "delta":
        return [*code_fields(n, "gamma"), (x & ((np.int64(1) << (n - 1)) - 1), n - 1)]
    if code == "zeta":
        h = (n - 1) // arg
        low = np.int64(1) << (h * arg)
        return [*one(h + 1), minbin(x - low, low * (2**arg - 1))]
    if code == "golomb":
        q = (x - 1) // arg
        return [*one(q + 1), minbin(x - 1 - q * arg, np.full(len(x), arg, dtype=np.int64))]
    raise ValueError(f"no such code: {code}")


def code_bits(x: np.ndarray, code: str, arg: int = 0) -> np.ndarray:
    return sum(w for _, w in code_fields(x, code, arg))


def code_encode(x: np.ndarray, code: str, arg: int = 0) -> tuple[bytes, int]:
    if not len(x):
        return b"", 0
    fields = code_fields(x, code, arg)
    widths = np.stack([w for _, w in fields], 1).ravel()
    values = np.stack([v for v, _ in fields], 1).ravel()
    long = widths > 62
    if long.any():  # only runs of ones are so long: cut them
        parts_v, parts_w = [], []
        for v, w in zip(values.tolist(), widths.tolist()):
            while w > 62:
                parts_v.append(2**62 - 1)
                parts_w.append(62)
                w -= 62
                v = 2**w - 2
            parts_v.append(v)
            parts_w.append(w)
        values, widths = np.array(parts_v, dtype=np.int64), np.array(parts_w, dtype=np.int64)
    return pack(values, widths), int(widths.sum())


def codewords(data: bytes, code: str, arg: int = 0, places: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """The value and the length of the codeword that would begin at each bit, or at some of them."""
    r = Reader(data)
    n = len(r.bits)
    at = np.arange(n) if places is None else places
    first = np.minimum(r.zeros()[at] - at + 1, 2 * n + 1)
    if code == "unary":
        return first, first

    def tail(start: np.ndarray, width: np.ndarray) -> np.ndarray:
        return r.field(np.minimum(start, n), np.clip(width, 0, 63))

    if code == "gamma":
        k = np.clip(first, 1, 63)
        return (np.int64(1) << (k - 1)) | tail(at + first, k - 1), 2 * first - 1
    if code == "delta":
        k = np.clip(first, 1, 7)
        size = np.clip((np.int64(1) << (k - 1)) | tail(at + first, k - 1), 1, 63)
        return (np.int64(1) << (size - 1)) | tail(at + 2 * first - 1, size - 1), 2 * first - 1 + size - 1
    if code == "zeta":
        h = np.clip(first - 1, 0, 62 // arg)
        low = np.int64(1) << (h * arg)
        size = low * (2**arg - 1)
        v, w = _read_minbin(tail, at + first, size)
        return low + v, first + w
    if code == "golomb":
        v, w = _read_minbin(tail, at + first, np.full(len(at), arg, dtype=np.int64))
        return (first - 1) * arg + v + 1, first + w
    raise ValueError(f"no such code: {code}")


def _read_minbin(tail: Callable, start: np.ndarray, r: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    k = blen(r) - 1
    short = (np.int64(1) << (k + 1)) - r
    v, w = tail(start, k), tail(start, k + 1)
    low = v < short
    return np.where(low, v, w - short), np.where(low, k, k + 1)


def chase(follow: np.ndarray, n: int, first: int = 0) -> np.ndarray:
    """The first n places of the walk first, follow[first], follow[follow[first]], ...: the walk of every 2^LEAP-th place is made step by step, the
    places between by doubling. The last place of `follow` has to lead to itself, and the walk may end there early."""
    leaps, stop = [follow], len(follow) - 1
    while len(leaps) <= LEAP and 1 << len(leaps) <= n:
        leaps.append(leaps[-1][leaps[-1]])
    far, top, at, p = leaps[-1], len(leaps) - 1, [first], first
    while len(at) << top < n and (p := int(far[p])) != stop:
        at.append(p)
    out = np.array(at, dtype=follow.dtype)
    for k in range(top - 1, -1, -1):
        out = np.stack([out, leaps[k][out]], 1).ravel()
    return out[:n]


#: Doublings of a walk over codewords, and the bits that one look into a table decodes.
LEAP, TABLE_BITS = 6, 16
#: Bytes of a stream that are looked at together, so that what is known of each bit stays in a core's cache, and bytes read beyond them.
WINDOW, BEYOND = 8192, 32


def code_decode(data: bytes, n: int, code: str, arg: int = 0) -> np.ndarray:
    """Values from codewords: a table of 2^16 heads gives value and length of every codeword that ends within 16 bits; only longer ones are read field by field."""
    if not n:
        return np.zeros(0, dtype=np.int64)
    if code == "fixed":
        return Reader(data).field(np.arange(n) * arg, np.full(n, arg)) + 1
    out, bit, beyond, left = [], 0, BEYOND, n
    while left:
        lo = bit >> 3
        at, values = _starts(data[lo : lo + WINDOW + beyond], left, code, arg, first=bit & 7)
        if lo + WINDOW + beyond < len(data):
            whole = int(np.searchsorted(at, 8 * WINDOW))
            if whole == len(at) and whole < left:  # a codeword reaches past what was read
                beyond *= 4
                continue
            bit, at, values = (8 * lo + int(at[whole]) if whole < len(at) else 0), at[:whole], values[:whole]
        elif len(at) < left:
            raise ValueError("the stream ends before the list")
        out.append(values)
        left -= len(values)
    return np.concatenate(out)


def _starts(data: bytes, most: int, code: str, arg: int, lists: np.ndarray | None = None, first: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """The bits where the codewords of a walk from the bit `first` begin, `most` of them at most, and their values. lists: bits that no codeword reaches across, the last is the end."""
    values, lengths = prefix_table(code, arg)
    raw = np.concatenate([np.frombuffer(data, np.uint8), np.zeros(2, np.uint8)]).astype(np.uint32)
    three = raw[:-2] << np.uint32(16) | raw[1:-1] << np.uint32(8) | raw[2:]
    heads = (three[:, None] >> np.arange(8, 0, -1, dtype=np.uint32)).ravel() & np.uint32(0xFFFF)
    bits = len(heads)
    size = lengths[heads]
    long = np.flatnonzero(size == 0)
    own, sizes = codewords(data, code, arg, long) if len(long) else (values[:0], lengths[:0])
    size[long] = np.minimum(sizes, bits)
    follow = np.empty(bits + 1, dtype=np.int32 if bits < 1 << 30 else np.int64)
    follow[-1] = bits
    np.minimum(np.arange(bits) + size, bits if lists is None else np.repeat(lists[1:], np.diff(lists)), out=follow[:-1], casting="unsafe")
    at = chase(follow, most, first)
    at = at[at < bits]
    out = values[heads[at]]
    if len(long):
        spot = np.minimum(np.searchsorted(long, at), len(long) - 1)
        out = np.where(long[spot] == at, own[spot], out)
    return at, out


@functools.lru_cache(maxsize=16)
def prefix_table(code: str, arg: int = 0, width: int = TABLE_BITS) -> tuple[np.ndarray, np.ndarray]:
    """Value and length of the codeword at the head of every `width`-bit word; length 0 where it does not end in the word."""
    words = np.arange(1 << width, dtype=np.uint32) << np.uint32(32 - width)
    data = np.zeros((1 << width, 24), np.uint8)
    data[:, :4] = words.astype(">u4").view(np.uint8).reshape(-1, 4)
    v, n = codewords(data.tobytes(), code, arg, np.arange(1 << width) * 192)
    return np.where(n <= width, v, 0), np.where(n <= width, n, 0)


# --- optimal partitions ----------------------------------------------------------------------------------------------


def moving_max(w: np.ndarray, k: int) -> np.ndarray:
    """Along axis 0, the largest of the k values that end at each place (fewer at the head); by doubling."""
    out, have = w.copy(), 1
    while have < k:
        step = min(have, k - have)
        out[step:] = np.maximum(out[step:], out[:-step])
        have += step
    return out


def _matrix(lists: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Widths by position and list, longest list first; the order; the lengths in that order."""
    n = np.array([len(x) for x in lists])
    order = np.argsort(-n, kind="stable")
    out = np.zeros((int(n.max(initial=0)), len(lists)), dtype=np.int32)
    for j, i in enumerate(order):
        out[: n[i], j] = lists[i]
    return out, order, n[order]


#: Cells of a matrix of lists in step, by place and list: a long list beside many short ones does not make a column for each of them.
CELLS = 1 << 19


def _alike(lists: list[np.ndarray]) -> list[np.ndarray]:
    """Places of the lists, longest first, cut so that the lists of a part fill a matrix of at most CELLS cells (a list alone may be longer)."""
    n = np.array([len(x) for x in lists], dtype=np.int64)
    order, parts, at = np.argsort(-n, kind="stable"), [], 0
    while at < len(order):
        take = max(1, CELLS // max(1, int(n[order[at]])))
        parts.append(order[at : at + take])
        at += take
    return parts


def _in_parts(widths: list[np.ndarray], work: Callable) -> tuple[np.ndarray, list[np.ndarray]]:
    """What work(lists, their places) gives, costs and blocks, a part of _alike() at a time."""
    totals, blocks = np.zeros(len(widths), dtype=np.int64), [np.zeros(0, dtype=np.int64)] * len(widths)
    for own in _alike(widths):
        totals[own], found = work([widths[i] for i in own], own)
        for i, b in zip(own, found):
            blocks[i] = b
    return totals, blocks


def dp_set(widths: list[np.ndarray], lens: tuple[int, ...], head: np.ndarray) -> tuple[np.ndarray, list[np.ndarray]]:
    """Optimal partitions into blocks of allowed lengths, many lists in step: a block costs head[list] + k * its largest width.
    Returns the costs and the block lengths of each list. Of equal costs the shortest last block wins."""
    return _in_parts(widths, lambda own, at: _dp_set(own, lens, np.asarray(head)[at]))


def _dp_set(widths, lens, head) -> tuple[np.ndarray, list[np.ndarray]]:
    w, order, n = _matrix(widths)
    most, lists = w.shape
    lens = tuple(sorted(lens))
    body = [moving_max(w, k) * np.int32(k) for k in lens]
    h = np.asarray(head, dtype=np.int64)[order]
    cost, back = np.zeros((most + 1, lists), dtype=np.int64), np.zeros((most + 1, lists), dtype=np.uint8)
    live = np.searchsorted(-n, -np.arange(1, most + 1), side="right")
    for i in range(1, most + 1):
        m = live[i - 1]
        best, pick = cost[i - 1, :m] + body[0][i - 1, :m], np.zeros(m, dtype=np.uint8)
        for j in range(1, len(lens)):
            if lens[j] > i:
                break
            c = cost[i - lens[j], :m] + body[j][i - 1, :m]
            less = c < best
            best[less] = c[less]
            pick[less] = j
        cost[i, :m], back[i, :m] = best + h[:m], pick
    return _walk(cost, back, n, order, np.array(lens))


def _walk(cost, back, n, order, lens) -> tuple[np.ndarray, list[np.ndarray]]:
    totals, blocks = np.zeros(len(n), dtype=np.int64), [np.zeros(0, dtype=np.int64)] * len(n)
    for j, (i, size) in enumerate(zip(order, n)):
        totals[i] = cost[size, j]
        column, p, out = back[: size + 1, j].tolist(), int(size), []
        while p:
            out.append(int(lens[column[p]]))
            p -= out[-1]
        blocks[i] = np.array(out[::-1], dtype=np.int64)
    return totals, blocks


#: Cells that a place of lists in step works on at most, by list and block length or width: as many as stay in a core's cache. One list alone may have more.
ROW_FREE, ROW_LAYERED = 1 << 15, 1 << 13
#: Places whose widths are whole numbers of the work's size at once; the others are bytes.
SPAN = 256


def _in_step(sizes: np.ndarray, row: int, cells: Callable[[int], int]) -> tuple[list[tuple[np.ndarray, np.ndarray, int]], np.ndarray, Callable]:
    """Lists in groups, longest first, that go in step: cells(longest) is what a list of a group takes at a place, and a group has at most `row` of them.
    Values are held by place, then list, without a cell for what a list does not have. Returns the groups (their lists, how many are left at each place, the first of
    their values), where each value of the lists one after the other is held, and a function of lists and places that says the same."""
    order = np.argsort(-sizes, kind="stable")
    order = order[: int((sizes > 0).sum())]
    groups, starts, rank, head, at, held, steps = [], [], np.zeros(len(sizes), dtype=np.int64), np.zeros(len(sizes), dtype=np.int64), 0, 0, 0
    while at < len(order):
        own = order[at : at + max(1, row // cells(int(sizes[order[at]])))]
        n = sizes[own]
        live = np.searchsorted(-n, -np.arange(1, int(n[0]) + 1), side="right")
        groups.append((own, live, held))
        starts.append(held + np.cumsum(live) - live)
        rank[own], head[own] = np.arange(len(own)), steps
        at, held, steps = at + len(own), held + int(n.sum()), steps + len(live)
    starts = np.concatenate([np.zeros(0, dtype=np.int64), *starts]).astype(np.int32 if held < 1 << 31 else np.int64)
    inside = np.arange(held, dtype=starts.dtype)
    inside += np.repeat((head - np.cumsum(sizes) + sizes).astype(starts.dtype), sizes)
    place = starts[inside]
    place += np.repeat(rank.astype(starts.dtype), sizes)
    return groups, place, lambda lists, p: starts[head[lists] + p] + rank[lists]


def _flat(lists: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Values of lists one after the other, and the lengths of the lists."""
    return np.concatenate([np.zeros(0, dtype=np.int64), *lists]).astype(np.int64), np.array([len(x) for x in lists], dtype=np.int64)


def dp_free(widths: list[np.ndarray], m1: np.ndarray, m2: np.ndarray, max_k: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """Optimal partitions into blocks of 1 to max_k values: a block costs m1[b + 1] + m2[k] + k * b, for tables of code lengths. Returns the costs and the block lengths of each list."""
    totals, blocks, counts = dp_free_flat(*_flat(widths), m1, m2, max_k)
    return totals, np.split(blocks, np.cumsum(counts)[:-1]) if len(widths) else []


def dp_free_flat(w: np.ndarray, sizes: np.ndarray, m1: np.ndarray, m2: np.ndarray, max_k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """dp_free() of lists that stand one after the other: costs, block lengths one after the other, and how many blocks each list has. Of equal costs the shortest last block wins."""
    max_k = max(1, min(max_k, int(sizes.max(initial=0))))
    groups, place, held = _in_step(sizes, ROW_FREE, lambda longest: min(max_k, longest))
    totals, back, end = np.zeros(len(sizes), dtype=np.int64), np.zeros(len(w), dtype=np.uint8 if max_k <= 256 else np.int32), np.zeros(len(w), dtype=bool)
    by_place = np.empty_like(w)
    by_place[place] = w
    for own, live, at in groups:
        part = slice(at, at + int(live.sum()))
        totals[own] = _dp_free(by_place[part], live, np.asarray(m1, dtype=np.int64), np.asarray(m2, dtype=np.int64), max_k, back[part])
    lists = np.flatnonzero(sizes)
    p = sizes[lists] - 1
    while len(p):  # the last places of blocks, a block of every list at a time
        at = held(lists, p)
        end[at] = True
        p = p - back[at] - 1
        if p.min() < 0:
            lists, p = lists[p >= 0], p[p >= 0]
    own = end[place]
    counts = np.zeros(len(sizes), dtype=np.int64)
    full = sizes > 0
    if full.any():
        counts[full] = np.add.reduceat(own, (np.cumsum(sizes) - sizes)[full], dtype=np.int64)
    return totals, back[place[own]].astype(np.int64) + 1, counts


def _dp_free(w: np.ndarray, live: np.ndarray, m1: np.ndarray, m2: np.ndarray, max_k: int, back: np.ndarray) -> np.ndarray:
    """Costs of lists in step; back gets the length, less one, of the last block at each place. The largest width of the last k values and its code length are kept up to date for all k
    at once. Rows go from the last start to earlier ones and move towards the head of a buffer; costs are in units, below which stands k - 1, so that one minimum says cost and length."""
    most, lists = len(live), int(live[0])
    max_k = min(max_k, most)
    unit, top = 1 << (max_k - 1).bit_length(), int(w.max(initial=0))
    heads, tails = m1[1 : top + 2], m2[1 : max_k + 1]
    bound = unit * (most * (int(heads.max()) + int(m2[1]) + top) + int(heads.max()) + int(tails.max()) + max_k * top + 1)
    kind = np.int32 if bound < 1 << 31 else np.int64
    rising = bool((np.diff(heads) >= 0).all())
    k = np.arange(max_k)
    lengths, tails, heads = ((k + 1) * unit).astype(kind)[:, None], (tails * unit + k).astype(kind)[:, None], (heads * unit).astype(kind)
    rows = 4 * max_k + 60
    cost, tops = np.empty((rows, lists), dtype=kind), np.empty((2, rows, lists), dtype=kind)  # tops: the largest width since a start, and its code length
    work, low, totals, now = np.empty((max_k, lists), dtype=kind), rows, np.zeros(lists, dtype=np.int64), np.zeros(lists, dtype=kind)
    held, live, at, mask = np.cumsum(live), [*live.tolist(), 0], 0, kind(unit - 1)
    for i in range(most):
        m = live[i]
        if not i % SPAN:
            wide = w[at : held[min(i + SPAN, most) - 1]]
            wide, base = np.stack([wide, heads[wide]], dtype=kind, casting="same_kind")[:, None], at
        if not low:
            low = rows - max_k
            kept, most_kept = cost[:max_k, :m].copy(), tops[:, :max_k, :m].copy()
            if m < cost.shape[1]:
                cost, tops, work = np.empty((rows, m), dtype=kind), np.empty((2, rows, m), dtype=kind), np.empty((max_k, m), dtype=kind)
            cost[low:], tops[:, low:] = kept, most_kept
        if i < max_k:
            each, tail = lengths[: i + 1], tails[: i + 1]
        low -= 1
        end = low + len(each)
        cost[low, :m] = now
        tops[:, low, :m] = 0
        both, total = tops[:, low:end, :m], work[: len(each), :m]
        np.maximum(both, wide[:, :, at - base : at - base + m], out=both)
        np.multiply(both[0], each, out=total)
        total += both[1] if rising else heads[both[0]]
        total += cost[low:end, :m]
        total += tail
        now = np.minimum.reduce(total, 0)
        last = now & mask
        back[at : at + m] = last
        now -= last
        at, left = at + m, live[i + 1]
        if left < m:
            totals[left:m] = now[left:] // unit
            now = now[:left]
    return totals


def dp_layered(w: np.ndarray, m1: np.ndarray, m2: np.ndarray, max_k: int) -> int:
    """The same optimum, width by width: for each width b and each stretch of lengths with one m2, the best start is a sliding minimum of cost - start * b."""
    return int(dp_layered_flat(*_flat([w]), m1, m2, max_k)[0])


def dp_layered_flat(w: np.ndarray, sizes: np.ndarray, m1: np.ndarray, m2: np.ndarray, max_k: int) -> np.ndarray:
    """dp_layered() of lists that stand one after the other, in step."""
    top = int(w.max(initial=0))
    groups, place, _ = _in_step(sizes, ROW_LAYERED, lambda longest: top + 1)
    totals, by_place = np.zeros(len(sizes), dtype=np.int64), np.empty_like(w)
    by_place[place] = w
    for own, live, at in groups:
        totals[own] = _dp_layered(by_place[at : at + int(live.sum())], live, np.asarray(m1, dtype=np.int64), np.asarray(m2, dtype=np.int64), max_k)
    return totals


def _dp_layered(w: np.ndarray, live: np.ndarray, m1: np.ndarray, m2: np.ndarray, max_k: int) -> np.ndarray:
    """Costs of lists in step. Minima of cost - start * b over the 2^p last starts come from two of 2^(p-1), and a stretch is covered by one or two of them. A value above b ends all blocks
    of width b that run: it lowers what later starts have by more than blocks differ, so a minimum takes a start since then if there is one, and others are too dear to win."""
    most, lists, top = len(live), int(live[0]), int(w.max(initial=0))
    max_k = max(1, min(max_k, most))
    cuts = [1, *(k for k in range(2, max_k + 1) if m2[k] != m2[k - 1]), max_k + 1]
    reads = []  # (p, how far back, m2)
    for k0, k1 in zip(cuts, cuts[1:]):
        p = (k1 - k0).bit_length() - 1
        reads += [(p, back, int(m2[k0])) for back in dict.fromkeys((k0, k1 - (1 << p)))]
    reads.sort(key=lambda r: r[1])
    levels, ring = max(p for p, *_ in reads) + 1, max_k + 1
    heads = m1[1 : top + 2]
    single = int(heads.max()) + int(m2[1]) + top
    dear = max_k * single + 1
    kind = np.int32 if (most + max_k + 1) * (dear + top + single) + int(heads.max()) + int(m2[1 : max_k + 1].max()) < 1 << 30 else np.int64
    b = np.arange(top + 1, dtype=kind)[:, None]
    add = np.array([[[m + int(h)] for h in heads] for _, _, m in reads], dtype=kind)
    places = [np.array([p * ring + (i - back) % ring for p, back, _ in reads]) for i in range(ring)]
    reach = np.array([back for _, back, _ in reads])
    sign, dear = kind(8 * np.dtype(kind).itemsize - 1), kind(dear)
    minima, lead = np.empty((levels * ring, top + 1, lists), dtype=kind), np.zeros((top + 1, lists), dtype=kind)
    work, step = np.empty((len(reads), top + 1, lists), dtype=kind), np.empty((top + 1, lists), dtype=kind)
    totals, now, held, live, at, seen = np.zeros(lists, dtype=np.int64), np.zeros(lists, dtype=kind), np.cumsum(live), [*live.tolist(), 0], 0, 0
    for i in range(1, most + 1):
        m, slot = live[i - 1], (i - 1) % ring
        if i % SPAN == 1:
            wide, base = w[at : held[min(i + SPAN - 1, most) - 1]].astype(kind), at
        if 4 * m < 3 * minima.shape[2]:
            minima, lead, work, step = minima[:, :, :m].copy(), lead[:, :m].copy(), work[:, :, :m].copy(), step[:, :m].copy()
        own, d = lead[:, :m], step[:, :m]
        np.subtract(now, own, out=minima[slot, :, :m])  # the start after i - 1 values
        for p in range(1, levels):
            half, to, one = 1 << (p - 1), p * ring, (p - 1) * ring
            if i - 1 < half:
                minima[to + slot, :, :m] = minima[one + slot, :, :m]
            else:
                np.minimum(minima[one + slot, :, :m], minima[one + (i - 1 - half) % ring, :, :m], out=minima[to + slot, :, :m])
        np.subtract(b, wide[at - base : at - base + m], out=d)
        d >>= sign
        d &= dear
        d += b
        own += d
        while seen < len(reach) and reach[seen] <= i:
            seen += 1
        found = np.take(minima, places[i % ring][:seen], axis=0, out=work[:seen], mode="clip")[:, :, :m]
        found += add[:seen]
        best = found.min(0)
        best += own
        now = best.min(0)
        at, left = at + m, live[i]
        if left < m:
            totals[left:m] = now[left:]
            now = now[:left]
    return totals


def dp_approx(widths: list[np.ndarray], m1: np.ndarray, m2: np.ndarray, max_k: int, eps: float = 0.05) -> np.ndarray:
    """Costs of partitions that are at most 1 + eps times the optimum, for code lengths that never fall; many lists in step.

    Block costs are put into classes whose bounds grow by 1 + eps. Costs of prefixes never fall, so of the blocks of a class that end at a place
    the longest is as good as any, up to 1 + eps. Its start only moves right as the end does, so each class keeps one start for each list, and a place costs
    as many steps as there are classes, whatever max_k is. The largest width of a block comes from maxima of two overlapping stretches of 2^p values."""
    out = np.zeros(len(widths), dtype=np.int64)
    for own in _alike(widths):
        out[own] = _dp_approx([widths[i] for i in own], m1, m2, max_k, eps)
    return out


def _dp_approx(widths, m1, m2, max_k, eps) -> np.ndarray:
    w, order, n = _matrix(widths)
    most, lists = w.shape
    max_k = max(1, min(max_k, most))
    m1, m2 = np.asarray(m1, dtype=np.int64), np.asarray(m2, dtype=np.int64)
    top = int(w.max(initial=0))
    first, last = float(m1[1] + m2[1]), float(m1[top + 1] + m2[max_k] + max_k * top)
    bounds = [first]
    while bounds[-1] < last:
        bounds.append(max(bounds[-1] + 1, bounds[-1] * (1 + eps)))
    limit = np.floor(np.array(bounds)).astype(np.int64)[:, None]
    maxima = [w]
    while 2 << (len(maxima) - 1) <= max_k:
        half = 1 << (len(maxima) - 1)
        wide = maxima[-1].copy()
        wide[half:] = np.maximum(wide[half:], maxima[-1][:-half])
        maxima.append(wide)  # the largest of the 2^p values that end here
    maxima, power = np.stack(maxima), np.array([0, *((k.bit_length() - 1) for k in range(1, max_k + 1))])
    cost, start, each = np.zeros((most + 1, lists), dtype=np.int64), np.zeros((len(bounds), lists), dtype=np.int64), np.arange(lists)[None, :]
    live = np.searchsorted(-n, -np.arange(1, most + 1), side="right")
    for i in range(1, most + 1):
        m = live[i - 1]
        j = np.maximum(start[:, :m], i - max_k)
        while True:
            k = i - j
            p = power[k]
            b = np.maximum(maxima[p, i - 1, each[:, :m]], maxima[p, j + (1 << p) - 1, each[:, :m]])
            c = m1[b + 1] + m2[k] + k * b
            over = (c > limit) & (k > 1)
            if not over.any():
                break
            j = j + over
        start[:, :m] = j
        cost[i, :m] = np.where(c <= limit, cost[j, each[:, :m]] + c, FAR).min(0)
    out = np.zeros(lists, dtype=np.int64)
    out[order] = cost[n, np.arange(lists)]
    return out


def piece_matrix(halo: np.ndarray, w: np.ndarray, lens: tuple[int, ...], head: int) -> np.ndarray:
    """What a piece of a list does to the costs of its last max(lens) places, as a (min, +) matrix; halo: the widths just before the piece, max(lens) - 1 of them or all there are."""
    reach, before = max(lens), len(halo)
    own = np.concatenate([halo, w])
    cells = np.full((reach, len(w) + reach), FAR)
    cells[np.arange(reach), np.arange(reach)] = 0
    tops = {k: moving_max(own, k) for k in lens}
    for i in range(len(w)):
        row = np.full(reach, FAR)
        for k in lens:
            if k <= before + i + 1:
                np.minimum(row, cells[:, i + reach - k] + (head + k * int(tops[k][before + i])), out=row)
        cells[:, i + reach] = row
    return cells[:, -reach:]


def join_matrices(matrices: list[np.ndarray]) -> np.ndarray:
    """The (min, +) product of the matrices of neighbouring pieces, in order: the matrix of the pieces together."""
    out = matrices[0]
    for m in matrices[1:]:
        out = np.minimum(np.stack([(row[:, None] + m).min(0) for row in out]), FAR)
    return out


def chain(matrices: Iterable[np.ndarray]) -> int:
    """The cost of a list from the matrices of its pieces in order."""
    state = None
    for m in matrices:
        if state is None:
            state = np.full(len(m), FAR)
            state[-1] = 0
        state = np.minimum((state[:, None] + m).min(0), FAR)
    return 0 if state is None else int(state[-1])


def dp_spliced(w: np.ndarray, lens: tuple[int, ...], head: int, segment: int) -> int:
    """The exact optimum of a list that is cut into pieces, which different tasks could have built."""
    reach = max(lens)
    return chain(piece_matrix(w[max(0, lo - reach + 1) : lo], w[lo : lo + segment], lens, head) for lo in range(0, len(w), segment))


def fixed_blocks(n: int, k: int) -> np.ndarray:
    return np.array([k] * (n // k) + ([n % k] if n % k else []), dtype=np.int64)


def greedy_blocks(w: np.ndarray, lens: tuple[int, ...], head: int) -> np.ndarray:
    """At each place the block that is cheapest by the value."""
    out, i = [], 0
    while i < len(w):
        fits = [k for k in lens if k <= len(w) - i]
        out.append(min(fits, key=lambda k: ((head + k * int(w[i : i + k].max())) / k, -k)))
        i += out[-1]
    return np.array(out, dtype=np.int64)


def block_widths(w: np.ndarray, blocks: np.ndarray) -> np.ndarray:
    if not len(blocks):
        return np.zeros(0, dtype=np.int64)
    return np.maximum.reduceat(w, np.concatenate([[0], np.cumsum(blocks)[:-1]])).astype(np.int64)


# --- layouts of optimally partitioned lists --------------------------------------------------------------------------


def grouped(values: np.ndarray, widths: np.ndarray, word: int = 32) -> tuple[bytes, int]:
    """Values regrouped by width, each group padded to whole words; the bytes and the bits of padding."""
    out, pad = [], 0
    for b in np.unique(widths):
        if b:
            own = values[widths == b]
            bits = len(own) * int(b)
            data = pack_even(own, int(b))
            whole = -(-bits // word) * word // 8
            out.append(data + bytes(whole - len(data)))
            pad += whole * 8 - bits
    return b"".join(out), pad


def ungrouped(data: bytes, widths: np.ndarray, word: int = 32) -> np.ndarray:
    """Values in list order, from the widths alone: a stable sort of the widths says where each value of the groups stands, and the place of
    every field follows from the groups' sizes, so all are read in one sweep of shifts."""
    small = widths.astype(np.uint8)
    counts = np.bincount(small, minlength=1)
    each = np.arange(len(counts))
    sizes = -(-counts * each // word) * word
    size = np.repeat(each, counts)
    at = np.repeat(np.cumsum(sizes) - sizes - (np.cumsum(counts) - counts) * each, counts) + np.arange(len(widths)) * size
    if len(counts) <= 33:
        words = np.frombuffer(data + bytes(12 - len(data) % 4), ">u4").astype(np.uint64)
        wide = words[:-1] << np.uint64(32) | words[1:]
        masks = (np.uint64(1) << each.astype(np.uint64)) - np.uint64(1)
        values = (wide[at >> 5] >> (64 - (at & 31) - size).astype(np.uint64) & masks[size]).view(np.int64)
    else:
        values = Reader(data).field(at, size)
    out = np.empty(len(widths), dtype=np.int64)
    out[np.argsort(small, kind="stable")] = values
    return out


def fields_of(coded: list[np.ndarray], resid: bool, tops=None) -> list[int]:
    """The width of each list's block width fields: from its own values as coded, or from a given largest value."""
    if tops is None:
        return [field_width(int(c.max(initial=1))) for c in coded]
    return [field_width(int(t).bit_length() if resid else int(t)) for t in tops]


def obp_encode(values: list[np.ndarray], codec: str, layout: str = "grouped", word: int = 32, lens=None, tops=None) -> list[dict]:
    """`obp_plain` packs values less one; `obp_resid` packs bit lengths less one and appends each value without its top bit. tops: the
    values that the width fields have to allow for, where pieces of a longer list share its largest value."""
    resid = codec == "obp_resid"
    lens = tuple(lens or (RESID_LENS if resid else PLAIN_LENS))
    coded = [blen(v) if resid else v for v in values]
    field = fields_of(coded, resid, tops)
    widths = [clog(c) for c in coded]
    totals, blocks = dp_set(widths, lens, np.array(field) + 3)
    out, index = [], {k: i for i, k in enumerate(sorted(lens))}
    for v, c, f, w, total, ks in zip(values, coded, field, widths, totals, blocks):
        b = block_widths(w, ks)
        pick = np.array([index[k] for k in ks.tolist()], dtype=np.int64)
        per_value, pad = np.repeat(b, ks), 0
        if layout == "grouped":
            header = pack(np.stack([b, pick], 1).ravel(), np.tile([f, 3], len(ks)))
            payload, pad = grouped(c - 1, per_value, word)
        else:
            header, m = b"", len(ks)
            heads = 2 * np.arange(m) + np.cumsum(ks) - ks
            own = np.arange(len(c)) + 2 * (np.repeat(np.arange(m), ks) + 1)
            fields, sizes = np.zeros(2 * m + len(c), dtype=np.int64), np.zeros(2 * m + len(c), dtype=np.int64)
            fields[heads], sizes[heads], fields[heads + 1], sizes[heads + 1] = b, f, pick, 3
            fields[own], sizes[own] = c - 1, per_value
            payload = pack(fields, sizes)
        rest, rpad = b"", 0
        if resid:
            low, size = v & ((np.int64(1) << (c - 1)) - 1), c - 1
            rest, rpad = grouped(low, size, word) if layout == "grouped" else (pack(low, size), 0)
        out.append({"field": f, "header": header, "payload": payload, "residual": rest, "blocks": ks, "widths": b, "m1": f * len(ks), "m2": 3 * len(ks), "body": int((ks * b).sum()), "resid": int((c - 1).sum()) if resid else 0, "pad": pad + rpad, "cost": int(total)})
    return out


def obp_header(header: bytes, field: int, n: int, lens: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
    """(k, b) of the blocks of a grouped list of n values."""
    if not n:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    both = unpack(header, field + 3, len(header) * 8 // (field + 3))
    k = np.array(sorted(lens))[both & 7]
    blocks = int(np.searchsorted(np.cumsum(k), n)) + 1
    return k[:blocks], both[:blocks] >> 3


def obp_decode(n: int, codec: str, field: int, header: bytes, payload: bytes, residual: bytes, layout: str = "grouped", word: int = 32, lens=None) -> np.ndarray:
    resid = codec == "obp_resid"
    lens = tuple(lens or (RESID_LENS if resid else PLAIN_LENS))
    if layout == "grouped":
        k, b = obp_header(header, field, n, lens)
        c = ungrouped(payload, np.repeat(b, k), word) + 1
    else:
        c, at, i, r, allowed = np.zeros(n, dtype=np.int64), 0, 0, Reader(payload), sorted(lens)
        while i < n:
            b = int(r.field(np.array([at]), np.array([field]))[0])
            k = allowed[int(r.field(np.array([at + field]), np.array([3]))[0])]
            at += field + 3
            c[i : i + k] = r.field(at + np.arange(k) * b, np.full(k, b)) + 1
            at += k * b
            i += k
    if not resid:
        return c
    low = ungrouped(residual, c - 1, word) if layout == "grouped" else Reader(residual).field(np.cumsum(c - 1) - (c - 1), c - 1) if len(residual) else np.zeros(n, dtype=np.int64)
    return np.int64(1) << (c - 1) | low


def encode_given(x: np.ndarray, blocks: np.ndarray, m1: tuple[str, int], m2: tuple[str, int], layout: str = "grouped", word: int = 32) -> dict:
    """A list in given blocks, with any coders of widths (m1, for b + 1) and of lengths (m2). grouped: the header is all widths, padded to a byte, then all lengths;
    interleaved: width, length and values of one block after the other, with no header."""
    b = block_widths(clog(x), blocks)
    per_value, pad = np.repeat(b, blocks), 0
    widths, lengths = code_fields(b + 1, *m1), code_fields(blocks, *m2)
    bits1, bits2 = (int(sum(w.sum() for _, w in f)) if len(b) else 0 for f in (widths, lengths))
    if layout == "grouped":
        header = code_encode(b + 1, *m1)[0] + code_encode(blocks, *m2)[0]
        payload, pad = grouped(x - 1, per_value, word)
    else:
        header, of = b"", np.repeat(np.arange(len(b)), blocks)
        heads = [*widths, *lengths]
        place = np.concatenate([np.arange(len(b)) * (len(heads) + 1) + i for i in range(len(heads))] + [of * (len(heads) + 1) + len(heads)])
        order = np.argsort(place, kind="stable")
        values, sizes = (np.concatenate([*(f[i] for f in heads), last])[order] for i, last in ((0, x - 1), (1, per_value)))
        if len(sizes) and int(sizes.max()) > 62:
            raise ValueError("a code of more than 62 bits stands in no header")
        payload = pack(values, sizes)
    return {"header": header, "payload": payload, "blocks": len(b), "m1": bits1, "m2": bits2, "body": int((b * blocks).sum()), "pad": pad}


def decode_given(n: int, blocks: int, header: bytes, payload: bytes, m1: tuple[str, int], m2: tuple[str, int], layout: str = "grouped", word: int = 32) -> np.ndarray:
    """The list of n values in so many blocks, back from encode_given."""
    if not n:
        return np.zeros(0, dtype=np.int64)
    if layout == "grouped":
        b = code_decode(header, blocks, *m1) - 1
        cut = -(-int(code_bits(b + 1, *m1).sum()) // 8)
        k = code_decode(header[cut:], blocks, *m2)
        return ungrouped(payload, np.repeat(b, k), word) + 1
    r, out, i, at = Reader(payload), np.zeros(n, dtype=np.int64), 0, 0
    both = []
    for code in (m1, m2):
        both.append((lambda p, c=code: (r.field(p, np.full(len(p), c[1])) + 1, np.full(len(p), c[1]))) if code[0] == "fixed" else (lambda p, c=code: codewords(payload, *c, p)))
    while i < n:
        b, w = both[0](np.array([at]))
        at += int(w[0])
        k, w = both[1](np.array([at]))
        at += int(w[0])
        size, width = int(k[0]), int(b[0]) - 1
        out[i : i + size] = r.field(at + np.arange(size) * width, np.full(size, width)) + 1
        at, i = at + size * width, i + size
    return out


# --- word-aligned, byte-aligned and patched coders -------------------------------------------------------------------


def _slots(layout: tuple) -> np.ndarray:
    return np.repeat([b for _, b in layout], [c for c, _ in layout])


def words_pick(x: np.ndarray, table=SIMPLE9) -> tuple[np.ndarray, np.ndarray]:
    """Start and layout of each word: the first layout that fits and is filled."""
    w, n = clog(x), len(x)
    if n and int(w.max()) > 28:
        raise ValueError("a value of more than 28 bits does not fit in a word")
    pick = np.full(n, len(table) - 1)
    for s in range(len(table) - 2, -1, -1):
        slots = _slots(table[s])
        if len(slots) > n:
            continue
        m, ok = n - len(slots) + 1, np.ones(n - len(slots) + 1, dtype=bool)
        at = 0
        for count, bits in table[s]:
            ok &= moving_max(w, count)[at + count - 1 : at + count - 1 + m] <= bits
            at += count
        pick[:m][ok] = s
    counts, starts, p = [len(_slots(t)) for t in table], [], 0
    layout = pick.tolist()
    while p < n:
        starts.append(p)
        p += counts[layout[p]]
    starts = np.array(starts, dtype=np.int64)
    return starts, pick[starts]


def words_encode(x: np.ndarray, table=SIMPLE9) -> np.ndarray:
    """32-bit words: a 4-bit selector and 28 bits of values less one."""
    starts, pick = words_pick(x, table)
    out = pick.astype(np.uint64) << np.uint64(28)
    for s in np.unique(pick):
        own, slots = np.flatnonzero(pick == s), _slots(table[s])
        shift = int(slots.sum())
        for i, b in enumerate(slots):
            shift -= int(b)
            out[own] |= (x[starts[own] + i] - 1).astype(np.uint64) << np.uint64(shift)
    return out.astype(np.uint32)


def words_decode(words: np.ndarray, table=SIMPLE9) -> np.ndarray:
    pick = (words >> np.uint32(28)).astype(np.int64)
    counts = np.array([len(_slots(t)) for t in table])[pick]
    starts = np.cumsum(counts) - counts
    out = np.zeros(int(counts.sum()), dtype=np.int64)
    for s in np.unique(pick):
        own, slots = np.flatnonzero(pick == s), _slots(table[s])
        shift = int(slots.sum())
        for i, b in enumerate(slots):
            shift -= int(b)
            out[starts[own] + i] = (words[own] >> np.uint32(shift) & np.uint32(2 ** int(b) - 1)).astype(np.int64) + 1
    return out


def vbyte_encode(x: np.ndarray) -> bytes:
    """Seven bits a byte, low ones first; the last byte has its top bit set."""
    v = x - 1
    size = np.maximum(1, -(-blen(v) // 7))
    ends = np.cumsum(size)
    step = np.arange(int(size.sum())) - np.repeat(ends - size, size)
    out = (np.repeat(v, size) >> (7 * step) & 127).astype(np.uint8)
    out[ends - 1] |= 128
    return out.tobytes()


def vbyte_decode(data: bytes) -> np.ndarray:
    raw = np.frombuffer(data, np.uint8)
    if not len(raw):
        return np.zeros(0, dtype=np.int64)
    ends = np.flatnonzero(raw & 128)
    starts = np.concatenate([[0], ends[:-1] + 1])
    step = np.arange(len(raw)) - np.repeat(starts, ends - starts + 1)
    return np.add.reduceat((raw & 127).astype(np.int64) << (7 * step), starts) + 1


#: Bits of a patched block's head: its width, its exceptions' width and their number.
PATCH_HEAD = 24


def patched_blocks(x: np.ndarray, block: int = 128, best: bool = True, fit: float = 0.9, exceptions: str = "fixed") -> list[tuple[int, int, int, int]]:
    """(b, largest width, exceptions, bits) of each block; b is the cheapest, or the least that fits a share of the block."""
    w, out, place = clog(x), [], max(1, (block - 1).bit_length())
    for lo in range(0, len(w), block):
        own = np.sort(w[lo : lo + block])
        n, top = len(own), int(own[-1])
        over = n - np.searchsorted(own, np.arange(top + 1), side="right")
        if exceptions == "fixed":
            b_all = np.arange(top + 1)
            bits = PATCH_HEAD + n * b_all + over * (place + top - b_all)
        else:
            bits = np.array([PATCH_HEAD + n * b + _patch_words(x[lo : lo + block], w[lo : lo + block], b) for b in range(top + 1)]) if best else None
        b = int(bits.argmin()) if best else int(own[max(0, int(np.ceil(fit * n)) - 1)])
        size = int(bits[b]) if bits is not None else PATCH_HEAD + n * b + _patch_words(x[lo : lo + block], w[lo : lo + block], b)
        out.append((b, top, int(over[b]), size))
    return out


def _patch_parts(x: np.ndarray, w: np.ndarray, b: int) -> np.ndarray:
    at = np.flatnonzero(w > b)
    return np.concatenate([np.diff(at, prepend=-1), ((x[at] - 1) >> b) + 1]) if len(at) else np.zeros(0, dtype=np.int64)


def _patch_words(x: np.ndarray, w: np.ndarray, b: int) -> int:
    parts = _patch_parts(x, w, b)
    return 1 << 40 if len(parts) and int(clog(parts).max()) > 28 else 32 * len(words_pick(parts, SIMPLE16)[0])


def patched_encode(x: np.ndarray, block: int = 128, best: bool = True, fit: float = 0.9, exceptions: str = "fixed") -> tuple[bytes, int]:
    """All heads, then the slots of all blocks, then the positions and high parts of exceptions: where each block lies follows from the heads. exceptions: "fixed"
    fields, or "simple16" words of the steps between positions and of the high parts, block by block from the next byte on."""
    if not len(x):
        return b"", 0
    blocks, w, v = np.array([q[:3] for q in patched_blocks(x, block, best, fit, exceptions)]), clog(x), x - 1
    own, place = np.arange(len(x)) // block, max(1, (block - 1).bit_length())
    b, top = blocks[own, 0], blocks[own, 1]
    extra = np.flatnonzero(w > b)
    fields, widths = [blocks.ravel(), v & ((np.int64(1) << b) - 1)], [np.tile([7, 7, PATCH_HEAD - 14], len(blocks)), b]
    if exceptions == "simple16":
        parts = [words_encode(p, SIMPLE16) for i, lo in enumerate(range(0, len(x), block)) if len(p := _patch_parts(x[lo : lo + block], w[lo : lo + block], int(blocks[i, 0])))]
        words = np.concatenate(parts) if parts else np.zeros(0, dtype=np.uint32)
        sizes = np.concatenate(widths)
        return pack(np.concatenate(fields), sizes) + words.astype("<u4").tobytes(), int(sizes.sum()) + 32 * len(words)
    fields.append(np.stack([extra % block, v[extra] >> b[extra]], 1).ravel())
    widths.append(np.stack([np.full(len(extra), place), (top - b)[extra]], 1).ravel())
    sizes = np.concatenate(widths)
    return pack(np.concatenate(fields), sizes), int(sizes.sum())


def patched_decode(data: bytes, n: int, block: int = 128, exceptions: str = "fixed") -> np.ndarray:
    if not n:
        return np.zeros(0, dtype=np.int64)
    blocks, place, r = -(-n // block), max(1, (block - 1).bit_length()), Reader(data)
    heads = unpack(data[: blocks * PATCH_HEAD // 8], PATCH_HEAD, blocks)
    b, top, over = heads >> (PATCH_HEAD - 7), heads >> (PATCH_HEAD - 14) & 127, heads & (2 ** (PATCH_HEAD - 14) - 1)
    own = np.arange(n) // block
    width = b[own]
    ends = np.cumsum(width)
    out = r.field(blocks * PATCH_HEAD + ends - width, width)
    extra = np.repeat(np.arange(blocks), over)
    if exceptions == "simple16":
        parts = words_decode(np.frombuffer(data[-(-(blocks * PATCH_HEAD + int(ends[-1])) // 8) :], "<u4"), SIMPLE16)
        inner = np.arange(len(extra)) - np.repeat(np.cumsum(over) - over, over)
        at = 2 * np.repeat(np.cumsum(over) - over, over) + inner
        steps = np.cumsum(parts[at]) if len(at) else at
        before = np.repeat(np.concatenate([[0], steps])[np.cumsum(over) - over], over)
        where = extra * block + steps - before - 1
        out[where] |= (parts[at + over[extra]] - 1) << b[extra]
        return out + 1
    size = (place + top - b)[extra]
    at = blocks * PATCH_HEAD + int(ends[-1]) + np.cumsum(size) - size
    where = extra * block + r.field(at, np.full(len(extra), place))
    out[where] |= r.field(at + place, size - place) << b[extra]
    return out + 1


# --- recursive midpoint coder ----------------------------------------------------------------------------------------


def _levels(n: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """(first, last) of the ranges of each level; they depend on n alone."""
    out, a, b = [], np.array([0]), np.array([n - 1])
    while len(a):
        out.append((a, b))
        m = a + (b - a + 1) // 2
        lo, hi = np.stack([a, m + 1], 1).ravel(), np.stack([m - 1, b], 1).ravel()
        keep = lo <= hi
        a, b = lo[keep], hi[keep]
    return out if n else []


def midpoint_fields(ids: np.ndarray, universe: int, binary: str = "minimal") -> tuple[np.ndarray, np.ndarray]:
    """Fields and widths, level by level: each middle value in the range that its bounds and the values beside it leave. In minimal binary the codewords of a level
    are cut in two: what all have, whose widths follow from the ranges, and then the last bits of the longer ones, so that a level is read at once."""
    fields, widths = [], []
    padded = np.concatenate([[0], ids, [universe + 1]])
    for a, b in _levels(len(ids)):
        m = a + (b - a + 1) // 2
        low, high = padded[a] + 1 + (m - a), padded[b + 2] - 1 - (b - m)
        r, v = high - low + 1, ids[m] - low
        if binary == "minimal":
            f, w = minbin(v, r)
            k = blen(r) - 1
            long = w > k
            fields += [np.where(long, f >> 1, f), f[long] & 1]
            widths += [k, np.ones(int(long.sum()), dtype=np.int64)]
        else:
            fields.append(v)
            widths.append(clog(r))
    return (np.concatenate(fields), np.concatenate(widths)) if fields else (np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64))


def midpoint_encode(ids: np.ndarray, universe: int, binary: str = "minimal") -> tuple[bytes, int]:
    f, w = midpoint_fields(ids, universe, binary)
    return pack(f, w), int(w.sum())


def midpoint_decode(data: bytes, n: int, universe: int, binary: str = "minimal") -> np.ndarray:
    """The whole list at once, a level at a time: its ranges are known from the levels above."""
    padded, at, r = np.zeros(n + 2, dtype=np.int64), 0, Reader(data)
    padded[n + 1] = universe + 1
    for a, b in _levels(n):
        m = a + (b - a + 1) // 2
        low, high = padded[a] + 1 + (m - a), padded[b + 2] - 1 - (b - m)
        k = blen(high - low + 1) - 1 if binary == "minimal" else clog(high - low + 1)
        ends = np.cumsum(k)
        v = r.field(at + ends - k, k)
        at += int(ends[-1])
        if binary == "minimal":
            short = (np.int64(1) << (k + 1)) - (high - low + 1)
            long = np.flatnonzero(v >= short)
            v[long] = 2 * v[long] + r.field(at + np.arange(len(long)), np.ones(len(long), dtype=np.int64)) - short[long]
            at += len(long)
        padded[m + 1] = low + v
    return padded[1:-1]


# --- many lists at once: what a task does with a batch, however short its lists are --------------------------------------


def joined(parts: list[bytes]) -> tuple[bytes, np.ndarray]:
    """The parts in one piece and the bit at which each begins; the last number is the end."""
    return b"".join(parts), 8 * np.concatenate([[0], np.cumsum([len(p) for p in parts], dtype=np.int64)])


def ragged(counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For rows of so many cells each, the row of every cell and its place in the row."""
    counts = np.asarray(counts, dtype=np.int64)
    return np.repeat(np.arange(len(counts)), counts), np.arange(int(counts.sum())) - np.repeat(np.cumsum(counts) - counts, counts)


def within(sizes: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Sums of what stands before each cell in its own row."""
    ends = np.cumsum(sizes)
    before = ends - sizes
    first = np.cumsum(counts) - counts
    base = np.zeros(len(counts), dtype=np.int64)
    some = counts > 0
    base[some] = before[first[some]]
    return before - np.repeat(base, counts)


def read_fields(data: bytes, at: np.ndarray, width: np.ndarray) -> np.ndarray:
    """Fields at any bits; up to 32 bits wide they lie in two neighbouring words."""
    if not len(at):
        return np.zeros(0, dtype=np.int64)
    if int(width.max()) > 32:
        return Reader(data).field(at, width)
    words = np.frombuffer(data + bytes(12 - len(data) % 4), ">u4").astype(np.uint64)
    wide = words[:-1] << np.uint64(32) | words[1:]
    masks = (np.uint64(1) << np.arange(33, dtype=np.uint64)) - np.uint64(1)
    return (wide[at >> 5] >> (64 - (at & 31) - width).astype(np.uint64) & masks[width]).view(np.int64)


def ungrouped_many(data: bytes, starts: np.ndarray, counts: np.ndarray, widths: np.ndarray, word: int = 32) -> np.ndarray:
    """As ungrouped(), for lists of so many values whose groups begin at the bits `starts`."""
    small, lists = widths.astype(np.uint8), len(counts)
    each = np.bincount(np.repeat(np.arange(lists) * 64, counts) + widths, minlength=64 * lists).reshape(-1, 64)
    sizes = -(-each * np.arange(64) // word) * word
    at = (starts[:, None] + np.cumsum(sizes, 1) - sizes).T.ravel()
    order, each = np.argsort(small, kind="stable"), each.T.ravel()  # by width, then list by list
    filled = np.flatnonzero(each)
    _, rank = ragged(each[filled])
    size = widths[order]
    out = np.empty(len(widths), dtype=np.int64)
    out[order] = read_fields(data, np.repeat(at[filled], each[filled]) + rank * size, size)
    return out


def obp_decode_many(n: np.ndarray, codec: str, fields: np.ndarray, headers: list[bytes], payloads: list[bytes], residuals: list[bytes], word: int = 32, lens=None) -> np.ndarray:
    """The values of grouped lists, one list after the other."""
    resid = codec == "obp_resid"
    lens = np.array(sorted(lens or (RESID_LENS if resid else PLAIN_LENS)))
    data, starts = joined(headers)
    size = fields + 3
    own, i = ragged(np.diff(starts) // size)
    both = read_fields(data, starts[own] + i * size[own], size[own])
    k = lens[np.minimum(both & 7, len(lens) - 1)]
    live = within(k, np.bincount(own, minlength=len(n))) < n[own]  # padding may look like blocks
    widths = np.repeat(both[live] >> 3, k[live])
    data, starts = joined(payloads)
    c = ungrouped_many(data, starts[:-1], n, widths, word) + 1
    if not resid:
        return c
    data, starts = joined(residuals)
    return np.int64(1) << (c - 1) | ungrouped_many(data, starts[:-1], n, c - 1, word)


def code_decode_many(n: np.ndarray, payloads: list[bytes], code: str, arg: int = 0) -> np.ndarray:
    """The values of lists in a prefix code, one list after the other. Short lists are looked at together, a window at a time: the walk over codewords goes from the end
    of a list to the byte where the next one begins, and what it meets in the bits between is left out."""
    out, lo = [np.zeros(0, dtype=np.int64)], 0
    ends = np.cumsum([len(p) for p in payloads])
    while lo < len(n):
        hi = max(lo + 1, int(np.searchsorted(ends, (ends[lo - 1] if lo else 0) + WINDOW, side="right")))
        if hi == lo + 1:
            out.append(code_decode(payloads[lo], int(n[lo]), code, arg))
        else:
            data, starts = joined(payloads[lo:hi])
            own = n[lo:hi]
            at, values = _starts(data, int(own.sum()) + 8 * len(own), code, arg, starts)
            list_of = np.searchsorted(starts, at, side="right") - 1
            _, place = ragged(np.bincount(list_of, minlength=len(own))[: len(own)])
            out.append(values[place < own[list_of]])
        lo = hi
    return np.concatenate(out)


def patched_decode_many(n: np.ndarray, payloads: list[bytes], block: int = 128) -> np.ndarray:
    """The values of lists in patched blocks with fixed exceptions, one list after the other."""
    data, starts = joined(payloads)
    blocks, place = -(-n // block), max(1, (block - 1).bit_length())
    own, i = ragged(blocks)
    head = read_fields(data, starts[own] + i * PATCH_HEAD, np.full(len(own), PATCH_HEAD))
    b, top, over = head >> (PATCH_HEAD - 7), head >> (PATCH_HEAD - 14) & 127, head & (2 ** (PATCH_HEAD - 14) - 1)
    list_of, at = ragged(n)
    of = (np.cumsum(blocks) - blocks)[list_of] + at // block
    width = b[of]
    slots = starts[:-1] + blocks * PATCH_HEAD
    out = read_fields(data, slots[list_of] + within(width, n), width)
    after = slots + np.bincount(list_of, width, minlength=len(n)).astype(np.int64)
    extra = np.repeat(np.arange(len(own)), over)
    size = (place + top - b)[extra]
    mine = own[extra]
    bit = after[mine] + within(size, np.bincount(mine, minlength=len(n)))
    where = (np.cumsum(n) - n)[mine] + i[extra] * block + read_fields(data, bit, np.full(len(extra), place))
    out[where] |= read_fields(data, bit + place, size - place) << b[extra]
    return out + 1


def midpoint_decode_many(n: np.ndarray, payloads: list[bytes], universe: np.ndarray, binary: str = "minimal") -> np.ndarray:
    """The ids of lists, one list after the other; a level of all lists at a time."""
    data, starts = joined(payloads)
    at, base = starts[:-1].copy(), np.cumsum(n + 2) - (n + 2)
    ids = np.zeros(int((n + 2).sum()), dtype=np.int64)
    ids[base + n + 1] = universe + 1
    own = np.flatnonzero(n)
    a, b = np.zeros(len(own), dtype=np.int64), n[own] - 1
    while len(own):
        m = a + (b - a + 1) // 2
        low, high = ids[base[own] + a] + 1 + (m - a), ids[base[own] + b + 2] - 1 - (b - m)
        k = blen(high - low + 1) - 1 if binary == "minimal" else clog(high - low + 1)
        v = read_fields(data, at[own] + within(k, np.bincount(own, minlength=len(n))), k)
        at += np.bincount(own, k, minlength=len(n)).astype(np.int64)
        if binary == "minimal":
            short = (np.int64(1) << (k + 1)) - (high - low + 1)
            long = np.flatnonzero(v >= short)
            mine = own[long]
            one = np.ones(len(long), dtype=np.int64)
            counts = np.bincount(mine, minlength=len(n))
            v[long] = 2 * v[long] + read_fields(data, at[mine] + within(one, counts), one) - short[long]
            at += counts
        ids[base[own] + m + 1] = low + v
        own, a, b = np.repeat(own, 2), np.stack([a, m + 1], 1).ravel(), np.stack([m - 1, b], 1).ravel()
        keep = a <= b
        own, a, b = own[keep], a[keep], b[keep]
    edge = np.ones(len(ids), dtype=bool)
    edge[base] = edge[base + n + 1] = False
    return ids[edge]


def huffman_lengths(counts: dict[int, int]) -> dict[int, int]:
    """Codeword lengths of an optimal prefix code for some symbols."""
    import heapq

    heap = [(n, i, (s,)) for i, (s, n) in enumerate(sorted(counts.items()))]
    out = dict.fromkeys(counts, 0 if len(counts) > 1 else 1)
    heapq.heapify(heap)
    i = len(heap)
    while len(heap) > 1:
        (n1, _, s1), (n2, _, s2) = heapq.heappop(heap), heapq.heappop(heap)
        for s in s1 + s2:
            out[s] += 1
        heapq.heappush(heap, (n1 + n2, i, s1 + s2))
        i += 1
    return out
