"""Coders and partitions against brute force, worked examples and each other."""

import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from listpack.functions import kernels as K
from listpack.functions.bits import PLAIN_LENS, RESID_LENS, SIMPLE9, SIMPLE16

GAMMA = np.array([0] + [2 * i.bit_length() - 1 for i in range(1, 300)])
UNARY = np.arange(300)
GAMMA_LONG = np.array([0] + [2 * i.bit_length() - 1 for i in range(1, 1000)])
SIZES = (0, 1, 16, 17, 31, 32, 33, 63, 64, 65, 127, 128, 129)


def samples():
    rng = np.random.default_rng(5)
    for n in SIZES:
        outlier = np.ones(n, dtype=np.int64)
        outlier[n // 2 : n // 2 + 1] = 1 << 20
        yield from (np.ones(n, dtype=np.int64), rng.integers(1, 9, n), (1 << rng.integers(0, 27, n)).astype(np.int64), outlier)


def brute(w, m1, m2, lens=None, max_k=99):
    best = 1 << 60
    for cuts in itertools.product((0, 1), repeat=max(0, len(w) - 1)):
        total, start = 0, 0
        for i in range(len(w)):
            if i == len(w) - 1 or cuts[i]:
                k, b = i - start + 1, max(w[start : i + 1])
                total += 1 << 60 if k > max_k or lens and k not in lens else m1[b + 1] + m2[k] + k * b
                start = i + 1
        best = min(best, total)
    return best


@pytest.mark.parametrize("code,arg", [("unary", 0), ("gamma", 0), ("delta", 0), ("zeta", 2), ("zeta", 3), ("golomb", 1), ("golomb", 5)])
def test_prefix_codes(code, arg):
    for x in samples():
        if code in ("unary", "golomb") and x.max(initial=1) > 5000:
            continue
        data, bits = K.code_encode(x, code, arg)
        assert (K.code_decode(data, len(x), code, arg) == x).all()
        assert bits == (int(K.code_bits(x, code, arg).sum()) if len(x) else 0)


@pytest.mark.parametrize("table", [SIMPLE9, SIMPLE16])
def test_words(table):
    for x in samples():
        assert (K.words_decode(K.words_encode(x, table), table) == x).all()
    assert len(K.words_encode(np.ones(28, dtype=np.int64), table)) == 1
    assert len(K.words_encode(np.ones(29, dtype=np.int64), table)) == 2
    with pytest.raises(ValueError):
        K.words_encode(np.array([2**28 + 1]), table)


def test_simple_layouts_fill_28_bits():
    assert len(SIMPLE9) == 9 and len(SIMPLE16) == 16
    assert all(sum(c * b for c, b in t) <= 28 for t in SIMPLE9 + SIMPLE16)


def test_bytes_and_patches():
    for x in samples():
        assert (K.vbyte_decode(K.vbyte_encode(x)) == x).all()
        for block, best in ((32, True), (128, True), (128, False), (256, True)):
            data, bits = K.patched_encode(x, block, best)
            assert (K.patched_decode(data, len(x), block) == x).all()
            assert bits == sum(b[3] for b in K.patched_blocks(x, block, best))
        assert sum(b[3] for b in K.patched_blocks(x)) <= sum(b[3] for b in K.patched_blocks(x, best=False))


def test_midpoint():
    for x in samples():
        ids = np.cumsum(x)
        for binary in ("minimal", "ceil"):
            data, _ = K.midpoint_encode(ids, int(ids[-1]) + 3 if len(ids) else 3, binary)
            assert (K.midpoint_decode(data, len(ids), int(ids[-1]) + 3 if len(ids) else 3, binary) == ids).all()
    assert K.midpoint_encode(np.arange(1, 65), 64)[1] == 0  # all ids present: nothing to say


@pytest.mark.parametrize("codec", ["obp_plain", "obp_resid"])
@pytest.mark.parametrize("layout,word", [("grouped", 32), ("grouped", 64), ("interleaved", 32)])
def test_block_layouts(codec, layout, word):
    big = np.array([2**h + d for h in range(2, 62) for d in (-1, 0, 1)], dtype=np.int64)
    for x in [*samples(), big]:
        e = K.obp_encode([x], codec, layout, word)[0]
        assert e["cost"] == e["m1"] + e["m2"] + e["body"]
        assert (K.obp_decode(len(x), codec, e["field"], e["header"], e["payload"], e["residual"], layout, word) == x).all()
        if layout == "grouped":
            assert len(e["payload"]) % (word // 8) == 0
            k, b = K.obp_header(e["header"], e["field"], len(x), RESID_LENS if codec == "obp_resid" else PLAIN_LENS)
            assert k.sum() == len(x) and (b == e["widths"]).all()


def test_groups_by_width():
    values, blocks = np.array([2, 8, 3, 2, 3, 8, 2]), np.array([2, 3, 2])
    w = K.clog(values)
    assert K.block_widths(w, blocks).tolist() == [3, 2, 3]
    data, pad = K.grouped(values - 1, np.repeat([3, 2, 3], blocks))
    assert K.unpack(data[:4], 2, 3).tolist() == [2, 1, 2] and K.unpack(data[4:], 3, 4).tolist() == [1, 7, 7, 1]
    assert pad == 64 - 6 - 12


def test_eight_bit_groups_are_bytes_in_order():
    assert K.pack_even(np.array([1, 2, 3, 4]), 8) == bytes([1, 2, 3, 4])


def test_field_widths():
    assert [K.field_width(m) for m in (1, 2, 3, 4, 8, 9, 16, 17, 1 << 20)] == [0, 1, 2, 2, 2, 3, 3, 3, 5]


def test_bit_lengths_are_exact():
    big = np.array([2**h + d for h in range(1, 62) for d in (-1, 0, 1)], dtype=np.int64)
    assert K.blen(big).tolist() == [int(v).bit_length() for v in big]


def test_worked_lists():
    assert K.dp_free([K.clog(np.array([8, 1, 1, 8, 1, 1]))], GAMMA, UNARY, 6)[0][0] == 24
    assert K.dp_free([K.clog(np.array([4, 1, 1, 4, 1, 1]))], GAMMA, UNARY, 6)[0][0] == 18


def test_partitions_equal_brute_force():
    rng = np.random.default_rng(3)
    for _ in range(60):
        w = rng.integers(0, 8, rng.integers(1, 11))
        top = int(rng.integers(1, 12))
        best = brute(w, GAMMA, UNARY, max_k=top)
        assert K.dp_free([w], GAMMA, UNARY, top)[0][0] == best == K.dp_layered(w, GAMMA, UNARY, top)
        assert K.dp_layered(w, GAMMA, GAMMA, top) == brute(w, GAMMA, GAMMA, max_k=top)
        for eps in (0.05, 0.5):
            assert best <= K.dp_approx([w], GAMMA, UNARY, top, eps)[0] <= (1 + eps) * best
        for lens in (PLAIN_LENS, RESID_LENS):
            whole = K.dp_set([w], lens, np.array([7]))[0][0]
            assert whole == brute(w, np.full(300, 4), np.full(300, 3), lens)
            assert all(K.dp_spliced(w, lens, 7, size) == whole for size in (1, 3, 8))


def test_approximation_in_step():
    rng = np.random.default_rng(21)
    lists = [rng.integers(0, 14, n) for n in (300, 1, 0, 77, 640)]
    for top in (1, 16, 64, 640):
        exact, near = K.dp_free(lists, np.arange(1000), GAMMA_LONG, top)[0], K.dp_approx(lists, np.arange(1000), GAMMA_LONG, top, 0.1)
        assert (exact <= near).all() and (near <= 1.1 * exact + 1e-9).all()


def test_matrices_of_pieces_join_in_any_grouping():
    rng = np.random.default_rng(4)
    w = rng.integers(0, 9, 150)
    pieces = [K.piece_matrix(w[max(0, lo - 31) : lo], w[lo : lo + 40], PLAIN_LENS, 7) for lo in range(0, 150, 40)]
    want = K.dp_set([w], PLAIN_LENS, np.array([7]))[0][0]
    assert K.chain(pieces) == want == K.chain([K.join_matrices(pieces[:2]), K.join_matrices(pieces[2:])]) == K.chain([K.join_matrices(pieces)])


@pytest.mark.parametrize("m1,m2", [(("gamma", 0), ("unary", 0)), (("delta", 0), ("gamma", 0)), (("fixed", 6), ("zeta", 3)), (("unary", 0), ("fixed", 6)), (("golomb", 3), ("delta", 0))])
@pytest.mark.parametrize("layout", ["grouped", "interleaved"])
def test_any_blocks_with_any_coders_come_back(m1, m2, layout):
    rng = np.random.default_rng(17)
    for x in samples():
        cuts, left = [], len(x)
        while left:
            cuts.append(min(left, int(rng.integers(1, 41))))
            left -= cuts[-1]
        e = K.encode_given(x, np.array(cuts, dtype=np.int64), m1, m2, layout)
        assert (K.decode_given(len(x), e["blocks"], e["header"], e["payload"], m1, m2, layout) == x).all()
        b = K.block_widths(K.clog(x), np.array(cuts, dtype=np.int64))
        assert len(x) == 0 or e["m1"] == K.code_bits(b + 1, *m1).sum() and e["m2"] == K.code_bits(np.array(cuts), *m2).sum()
    with pytest.raises(ValueError):
        K.code_encode(np.array([65]), "fixed", 6)


def test_fields_may_allow_for_a_longer_list():
    x = np.array([1, 2, 3, 9, 1])
    for codec in ("obp_plain", "obp_resid"):
        e = K.obp_encode([x], codec, tops=[1 << 20])[0]
        assert e["field"] == K.field_width((1 << 20) if codec == "obp_plain" else 21) > K.obp_encode([x], codec)[0]["field"]
        assert (K.obp_decode(5, codec, e["field"], e["header"], e["payload"], e["residual"]) == x).all()


def test_exceptions_in_words():
    for x in samples():
        for block, best in ((32, True), (128, True), (128, False)):
            data, bits = K.patched_encode(x, block, best, exceptions="simple16")
            assert (K.patched_decode(data, len(x), block, "simple16") == x).all()
            assert bits == sum(b[3] for b in K.patched_blocks(x, block, best, exceptions="simple16"))


def test_many_lists_at_once():
    lists = [x for x in samples() if x.max(initial=1) <= 1 << 27]
    lists += [np.array([1 << 50, 1, 3]), np.array([1]), np.array([], dtype=np.int64)]
    n, flat = np.array([len(x) for x in lists]), np.concatenate(lists)
    for codec in ("obp_plain", "obp_resid"):
        for word in (32, 64):
            e = K.obp_encode(lists, codec, word=word)
            got = K.obp_decode_many(n, codec, np.array([x["field"] for x in e]), [x["header"] for x in e], [x["payload"] for x in e], [x["residual"] for x in e], word)
            assert (got == flat).all()
    for code, arg in (("gamma", 0), ("delta", 0), ("zeta", 2), ("zeta", 3), ("golomb", 4000)):
        own = [x for x in lists if code != "golomb" or x.max(initial=1) < 1 << 20]
        assert (K.code_decode_many(np.array([len(x) for x in own]), [K.code_encode(x, code, arg)[0] for x in own], code, arg) == np.concatenate(own)).all()
    for block in (32, 128):
        assert (K.patched_decode_many(n, [K.patched_encode(x, block)[0] for x in lists], block) == flat).all()
    ids = [np.cumsum(x) for x in lists]
    top = np.array([int(i[-1]) + 5 if len(i) else 5 for i in ids])
    for binary in ("minimal", "ceil"):
        assert (K.midpoint_decode_many(n, [K.midpoint_encode(i, int(u), binary)[0] for i, u in zip(ids, top)], top, binary) == np.concatenate(ids)).all()
    none = np.zeros(0, dtype=np.int64)
    assert len(K.obp_decode_many(none, "obp_plain", none, [], [], [])) == len(K.midpoint_decode_many(none, [], none)) == len(K.patched_decode_many(none, [])) == len(K.code_decode_many(none, [], "gamma")) == 0


def test_long_codewords_among_short_ones():
    rng = np.random.default_rng(8)
    x = np.where(rng.random(5000) < 0.9, rng.integers(1, 40, 5000), 1 << rng.integers(0, 61, 5000)).astype(np.int64)
    for code, arg in (("gamma", 0), ("delta", 0), ("zeta", 2), ("zeta", 3)):
        assert (K.code_decode(K.code_encode(x, code, arg)[0], len(x), code, arg) == x).all()


def test_heuristics_never_win_and_longer_blocks_never_hurt():
    rng = np.random.default_rng(9)
    for _ in range(20):
        w = rng.integers(0, 12, 150)
        best = K.dp_set([w], PLAIN_LENS, np.array([8]))[0][0]
        for blocks in (K.greedy_blocks(w, PLAIN_LENS, 8), *(K.fixed_blocks(150, k) for k in (1, 2, 4, 6, 8))):
            assert best <= len(blocks) * 8 + int((blocks * K.block_widths(w, blocks)).sum())
        costs = [K.dp_free([w], GAMMA, GAMMA, k)[0][0] for k in (4, 16, 64, 150)]
        assert costs == sorted(costs, reverse=True)


def test_lists_of_many_lengths_in_step():
    rng = np.random.default_rng(2)
    lists = [rng.integers(0, 10, n) for n in (5, 0, 70, 33, 1)]
    total, blocks = K.dp_set(lists, PLAIN_LENS, np.array([5, 6, 7, 8, 9]))
    for w, h, t, b in zip(lists, (5, 6, 7, 8, 9), total, blocks):
        assert t == K.dp_set([w], PLAIN_LENS, np.array([h]))[0][0] and b.sum() == len(w)


def test_equal_costs_take_the_shortest_last_block():
    assert K.dp_set([np.array([0, 0, 0])], (1, 2), np.array([1]))[1][0].tolist() == [2, 1]


def test_lookup_table_agrees_with_decoding():
    for code, arg in (("gamma", 0), ("delta", 0), ("zeta", 3)):
        values, lengths = K.prefix_table(code, arg)
        for x in (1, 2, 3, 7, 20, 100):
            data, bits = K.code_encode(np.array([x]), code, arg)
            word = int.from_bytes((data + bytes(4))[:2], "big")
            assert bits > 16 or (values[word], lengths[word]) == (x, bits)


def test_huffman_lengths():
    assert K.huffman_lengths({1: 5, 2: 3, 3: 1}) == {1: 1, 2: 2, 3: 2}
    assert K.huffman_lengths({4: 9}) == {4: 1}


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 2**40), max_size=80))
def test_any_list_comes_back(values):
    x = np.array(values, dtype=np.int64)
    for codec in ("obp_plain", "obp_resid"):
        e = K.obp_encode([x], codec)[0]
        assert (K.obp_decode(len(x), codec, e["field"], e["header"], e["payload"], e["residual"]) == x).all()
    assert (K.vbyte_decode(K.vbyte_encode(x)) == x).all() if len(x) else True


def test_published_losses_follow_from_published_sizes():
    sizes = {"midpoint": (3.227, 6.301, 5.630), "obp_resid": (3.321, 6.289, 5.738), "obp_plain": (3.626, 6.758, 6.007), "opt_p4d": (4.232, 7.373, 6.314), "vbyte": (8.665, 9.817, 9.331)}
    losses = {"midpoint": (0.0, 0.196, 0.0), "obp_resid": (2.912, 0.0, 1.922), "obp_plain": (12.360, 7.457, 6.696), "opt_p4d": (31.143, 17.220, 12.149), "vbyte": (168.473, 56.106, 65.722)}
    best = [min(s[i] for s in sizes.values()) for i in range(3)]
    for codec, s in sizes.items():
        for i in range(3):
            assert abs((s[i] / best[i] - 1) * 100 - losses[codec][i]) < 0.06


def test_one_long_list_does_not_widen_the_others():
    """A list of 4,000 among 4,000 short ones: a matrix of all of them would have 16 million cells."""
    import tracemalloc

    rng = np.random.default_rng(2)
    widths = [rng.integers(0, 9, n) for n in (4000, *(1 + i % 5 for i in range(4000)))]
    head, m1, m2 = np.full(len(widths), 7), GAMMA_LONG[:67], GAMMA_LONG[:66]
    tracemalloc.start()
    total, blocks = K.dp_set(widths, PLAIN_LENS, head)
    free, free_blocks = K.dp_free(widths, m1, m2, 64)
    near = K.dp_approx(widths, m1, m2, 64)
    assert tracemalloc.get_traced_memory()[1] < 100e6
    tracemalloc.stop()
    for i in (0, 1, 2, 3, 777, 3999):
        (alone,), (own,) = K.dp_set([widths[i]], PLAIN_LENS, head[:1])
        assert total[i] == alone and blocks[i].tolist() == own.tolist()
        (alone,), (own,) = K.dp_free([widths[i]], m1, m2, 64)
        assert free[i] == alone and free_blocks[i].tolist() == own.tolist() and alone <= near[i] <= 1.05 * alone


def test_batches_are_cut_between_rows(monkeypatch):
    import pyarrow as pa

    from listpack.operators import codec as C

    monkeypatch.setattr(C, "INTS", 10)
    rows = [[1] * n for n in (3, 4, 0, 5, 25, 1, 9, 1)]
    batch = pa.RecordBatch.from_arrays([pa.array(rows), pa.array([len(r) for r in rows])], names=["gaps", "n"])
    cut = list(C.pieces(iter([batch, batch.slice(2, 3), batch.slice(0, 0)]), C._lengths))
    assert [p.num_rows for p in cut] == [3, 1, 1, 2, 1, 2, 1]
    assert [v.tolist() for p in cut for v in C.lists_of(p.column("gaps"))] == rows + rows[2:5]
    assert [p.num_rows for p in C.pieces(iter([batch]), C._counts)] == [3, 1, 1, 2, 1]


def test_layered_goes_in_step():
    """64 lists of 3,000 values: value by value in Python they took over ten seconds."""
    import time

    rng = np.random.default_rng(31)
    lists = [np.maximum(rng.integers(0, 18, n) - 6, 0) for n in (*([3000] * 64), *rng.integers(0, 40, 500))]
    flat, sizes = np.concatenate(lists).astype(np.uint8), np.array([len(w) for w in lists])
    m1, m2 = GAMMA_LONG[:67], GAMMA_LONG[:66]
    begun = time.perf_counter()
    got = K.dp_layered_flat(flat, sizes, m1, m2, 64)
    assert time.perf_counter() - begun < 5
    assert got.tolist() == K.dp_free(lists, m1, m2, 64)[0].tolist()
    assert got[0] == K.dp_layered(lists[0], m1, m2, 64)


def test_layered_with_any_coders():
    rng = np.random.default_rng(32)
    lists = [rng.integers(0, top, n) for n in (0, 1, 2, 5, 9, 10, 10) for top in (1, 3, 9, 62)]
    flat, sizes = K._flat(lists)
    step = np.array([0, 1, 1, 4, 4, 4, 4, 4, 6, 6, 6, 7])
    for m2 in (GAMMA_LONG, UNARY, step, np.full(70, 6)):
        for top in (1, 2, 3, 7, 8, 11):
            assert K.dp_layered_flat(flat, sizes, GAMMA_LONG, m2, top).tolist() == [brute(w, GAMMA_LONG, m2, max_k=top) if len(w) else 0 for w in lists]


def test_lists_of_any_length_take_the_steps_of_the_longest(monkeypatch):
    """A million integers of 32 long lists and 3,000 short ones: cut into matrices, the long lists alone took their steps three times."""
    rng = np.random.default_rng(33)
    sizes = np.array([*([40_000 - i for i in range(32)]), *rng.integers(0, 9, 3000)])
    flat, m1, m2 = rng.integers(0, 9, int(sizes.sum())).astype(np.uint8), GAMMA_LONG[:67], GAMMA_LONG[:130]
    steps, real = [], K._dp_free
    monkeypatch.setattr(K, "_dp_free", lambda w, live, *rest: steps.append(len(live)) or real(w, live, *rest))
    total, blocks, counts = K.dp_free_flat(flat, sizes, m1, m2, 128)
    assert sum(steps) < 40_000 + 200
    ends, at = np.cumsum(counts), np.cumsum(sizes)
    for i in (0, 31, *rng.integers(32, 3032, 20)):
        w, own = flat[at[i] - sizes[i] : at[i]].astype(np.int64), blocks[ends[i] - counts[i] : ends[i]]
        assert own.sum() == sizes[i] and own.max(initial=1) <= 128
        assert total[i] == int((m1[K.block_widths(w, own) + 1] + m2[own] + own * K.block_widths(w, own)).sum()) if sizes[i] else total[i] == 0
    assert total[0] == K.dp_layered_flat(flat[: sizes[0]], sizes[:1], m1, m2, 128)[0]


def test_free_partitions_with_any_tables():
    rng = np.random.default_rng(34)
    for _ in range(30):
        lists = [rng.integers(0, 12, n) for n in (0, 1, 3, 9, 10)]
        m1, m2, top = rng.integers(0, 9, 20), rng.integers(0, 9, 20), int(rng.integers(1, 12))
        total, blocks = K.dp_free(lists, m1, m2, top)
        for w, t, ks in zip(lists, total, blocks):
            assert ks.sum() == len(w)
            assert t == (brute(w, m1, m2, max_k=top) if len(w) else 0) == sum(int(m1[b + 1] + m2[k] + k * b) for b, k in zip(K.block_widths(w, ks), ks))
    wide = [rng.integers(0, 63, 50)]
    dear = np.full(70, 1 << 40)  # totals beyond 32 bits
    assert K.dp_free(wide, dear, GAMMA_LONG, 8)[0][0] == K.dp_free(wide, np.zeros(70, dtype=np.int64), GAMMA_LONG + (1 << 40), 8)[0][0]


def test_widths_in_bytes():
    x = np.array([1, 2, 3, *(2**h + d for h in range(2, 62) for d in (-1, 0, 1))], dtype=np.int64)
    assert K.clog_bytes(x).tolist() == K.clog_bytes(x[::-1])[::-1].tolist() == K.clog(x).tolist()
    small = x[x < 1 << 40]
    assert K.clog_bytes(small).tolist() == K.clog(small).tolist() and len(K.clog_bytes(x[:0])) == 0
