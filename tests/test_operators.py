"""Lists, codecs and plans on Spark: edge cases and shapes of plans."""

import pytest
from pyspark.sql import functions as F

from listpack.operators import codec as C
from listpack.operators import lists as L
from listpack.operators import measures as M
from listpack.operators import posting as P
from listpack.operators import reorder as R
from listpack.plans.queries import QUERIES, _report
from listpack.sources import tables as T
from listpack.sources.collections import COLLECTIONS

from .conftest import SF


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_gaps_of_a_small_list(spark):
    p = spark.createDataFrame([("a", i) for i in (12, 1, 32, 2, 30)], "key string, id long")
    assert [r["gap"] for r in L.to_gaps(p).orderBy("pos").collect()] == [1, 1, 10, 18, 2]
    assert rows(L.from_gaps(L.to_gaps(p)).select("key", "id")) == rows(p)


def test_nulls_and_repeats_are_dropped_and_counted(spark):
    p = spark.createDataFrame([("a", 0), ("a", 0), ("a", 3), (None, 1), ("b", None)], "key string, id long")
    assert rows(L.clean(p)) == [("a", 1), ("a", 4)]
    assert tuple(L.dropped(p).first()) == (1, 1, 1)
    with pytest.raises(Exception, match="below its base"):
        L.clean(p.unionByName(spark.createDataFrame([("a", -3)], "key string, id long"))).collect()


def test_empty_table(spark):
    p = spark.createDataFrame([], "key string, id long")
    s = L.segments(p)
    assert s.count() == 0 and C.decode_ids(C.encode(s, "obp_plain")).count() == 0 and C.price(s, "midpoint").count() == 0


@pytest.mark.parametrize("size", [1, 3, 7, 1000])
def test_long_lists_are_cut_and_come_back(spark, size):
    p = spark.range(1, 60).select(F.when(F.col("id") % 5 == 0, "a").otherwise("b").alias("key"), (F.col("id") * F.col("id")).alias("id"))
    s = L.segments(p, size)
    assert s.agg(F.max("n")).first()[0] <= size
    assert rows(L.unsegmented(s)) == rows(p)
    for name in ("obp_resid", "midpoint", "opt_p4d", "simple16", "golomb"):
        assert rows(C.decode_ids(C.encode(s, name))) == rows(p)


def test_lists_split_over_tasks_equal_whole_ones(spark):
    p = spark.range(1, 400).select(F.when(F.col("id") % 7 == 0, "a").otherwise("b").alias("key"), (F.col("id") * F.col("id")).alias("id")).repartition(5)
    g = L.to_gaps(p)
    assert rows(L.to_gaps(p, 40)) == rows(g) and rows(L.to_gaps(p, 100)) == rows(g)
    assert rows(L.from_gaps(g, 40)) == rows(L.from_gaps(g)) == rows(g.select("key", "pos", "id"))


def test_no_window_carries_arrays_and_no_task_a_list(spark):
    p = COLLECTIONS["flag_row"].build(spark, SF)
    for df in (L.segments(p, 256), C.exact_bits(L.segments(p, 1024)), C.price(L.segments(p, 256), "obp_plain", m1_scope="list")):
        plan = df._jdf.queryExecution().optimizedPlan().toString()
        assert "Window" not in plan
    whole = {r["key"]: r["bits"] for r in C.price(L.segments(p), "obp_plain").collect()}
    for size in (64, 100):  # two rounds of joined matrices
        assert {r["key"]: r["bits"] for r in C.exact_bits(L.segments(p, size)).collect()} == whole


def test_short_lists_are_left_out_of_segments(spark):
    p = COLLECTIONS["docs_doc_id"].build(spark, SF)
    assert rows(L.unsegmented(L.segments(p, 20, 16))) == rows(L.min_len(p, 16))
    with pytest.raises(ValueError):
        L.segments(p, 16, 16)


def test_sort_keys_are_not_stored(spark):
    d = R.dealt(spark.range(50).select("id", F.lit("long text").alias("text")), "text", "id", keep=["id"])
    assert set(d.columns) == {"id", "__task", "__at"}


def test_pareto_prefers_fast_codecs(spark):
    t = spark.createDataFrame([("c", "small", 1.0, 1.0), ("c", "fast", 2.0, 9.0), ("c", "bad", 2.5, 0.5)], "collection string, codec string, bits double, speed double")
    assert {r["codec"] for r in M.pareto(t).collect()} == {"small", "fast"}


def test_bad_codec():
    with pytest.raises(ValueError):
        C.Codec("nothing")


def test_ranks_do_not_depend_on_partitions(spark):
    d = spark.range(200).select(F.xxhash64("id").alias("v"), "id")
    one, many = (rows(R.ranked(x, "v").select("id", "rank")) for x in (d.coalesce(1), d.repartition(13)))
    assert one == many and sorted(r[1] for r in one) == list(range(1, 201))


def test_pushdown_and_no_collected_lists(spark, tmp_path):
    p = COLLECTIONS["supp_order"].build(spark, SF)
    T.write_encoded(C.encode(L.segments(p, 64), "obp_plain"), str(tmp_path / "e"))
    plan = T.read_encoded(spark, str(tmp_path / "e"), key=3, lo=100)._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(last_id), IsNotNull(key)" in plan.replace("IsNotNull(key), IsNotNull(last_id)", "IsNotNull(last_id), IsNotNull(key)") and "GreaterThanOrEqual(last_id,100)" in plan
    assert rows(C.decode_ids(P.skip_to(T.read_encoded(spark, str(tmp_path / "e"), key=3), 500)).where("id >= 500")) == rows(p.where("key = 3 and id >= 500"))
    shapes = M.bpi(M.code_bits(L.to_gaps(p), "gamma"))._jdf.queryExecution().toString()
    assert "SinglePartition" not in shapes.split("== Physical Plan ==")[0] and "Python" not in shapes


def test_report_ranks_codecs(spark):
    found = {(r["collection"], r["codec"]): r["bpi"] for r in _report(spark, "/root/testdata/sf0.01", ("docs_lang_text_doc_id",)).collect()}
    c = "docs_lang_text_doc_id"
    order = ["midpoint", "obp_resid", "obp_plain", "opt_p4d", "simple9", "vbyte"]
    sizes = [found[c, x] for x in order]
    assert sizes == sorted(sizes)
    assert found[c, "simple16"] < found[c, "simple9"]


def test_reordering_pays(spark):
    before, after = (M.bpi(C.price(L.segments(L.min_len(COLLECTIONS[c].build(spark, "/root/testdata/sf0.01"))), "obp_resid")).first()["bpi"] for c in ("docs_doc_id", "docs_lang_text_doc_id"))
    assert before / after > 1.2


def test_prefix_code_is_not_below_entropy(spark):
    g = L.to_gaps(COLLECTIONS["supp_order"].build(spark, SF))
    h = M.entropy(g).first()
    for code in ("gamma", "delta", "zeta3", "vbyte"):
        assert M.bpi(M.code_bits(g, code)).first()["bpi"] >= h["h0"]


def test_smaller_patched_blocks_and_segments(spark):
    s = L.segments(COLLECTIONS["flag_run"].build(spark, SF), 512)
    whole = L.segments(COLLECTIONS["flag_run"].build(spark, SF))
    cut, full = (C.price(x, "obp_plain").agg(F.sum("bits")).first()[0] for x in (s, whole))
    pieces = s.count() - whole.count()
    assert full <= cut <= full + pieces * 5 * 8


@pytest.mark.parametrize("block", [1024, 7])
def test_lists_of_any_length_meet(spark, block):
    lists = {k: {1} | {k + i * 3 for i in range(5 if k % 4 else 150)} for k in range(40)}
    p = spark.createDataFrame([(k, i) for k, ids in lists.items() for i in ids], "key long, id long")
    want = lambda keys: sorted((a, b, len(lists[a] & lists[b])) for a in keys for b in keys if a < b)
    assert rows(P.together(p, block=block)) == want(lists)
    assert rows(P.together(p, 80, block)) == want([k for k in lists if len(lists[k]) <= 80])


def test_experiments_run_on_real_collections(spark):
    real = {"docs_lang_text_doc_id", "pages_canonical", "flag_row", "date_run"}
    for name, settings in (("w10_longest_block", 12), ("w15_coder_grid", 16), ("w17_segment_and_approximation", 3)):
        got = QUERIES[name](spark, SF).collect()
        ints = {c: COLLECTIONS[c].build(spark, SF).count() for c in real}
        assert len(got) == 4 * settings and {(r["collection"], r["ints"]) for r in got} == set(ints.items())
    for c in real:
        for name in ("m15_obp_gamma_unary_16", "m09_unbounded_length", "m12_layered_equals_scan", "m11_approximation_bound", "m08_spliced_equals_optimum", "b05_p4d_simple16_exceptions"):
            assert f"{name}_{c}" in QUERIES


def test_batches_are_partitioned_together(spark, monkeypatch):
    import numpy as np
    import pyarrow as pa

    gaps = [[1 + (7 * i * j) % 11 for j in range(1 + i % 9)] for i in range(40)]
    batches = [pa.RecordBatch.from_arrays([pa.array([str(i)]), pa.array([0]), pa.array([len(g)]), pa.array([g])], names=["key", "seg_no", "n", "gaps"]) for i, g in enumerate(gaps)]
    widths = lambda b: b.column("gaps").values.to_numpy().astype(np.uint8)
    assert len(list(C.together(iter(batches), widths))) == 1 and not list(C.together(iter([]), widths))
    monkeypatch.setattr(C, "WIDTHS", 25)
    cut = list(C.together(iter(batches), widths))
    assert [k for heads, _, _ in cut for k in heads[0].to_pylist()] == [str(i) for i in range(40)]
    assert [x for _, w, _ in cut for x in w.tolist()] == sum(gaps, []) and all(25 <= s.sum() < 34 for _, _, s in cut[:-1])
    segs = spark.createDataFrame([(str(i), 0, len(g), g) for i, g in enumerate(gaps)], "key string, seg_no long, n int, gaps array<long>").coalesce(1)
    whole = rows(C.partition(segs, "gamma", "gamma", 4).select("key", "bits", "blocks"))
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "3")
    try:
        assert rows(C.partition(segs, "gamma", "gamma", 4).select("key", "bits", "blocks")) == whole
        assert rows(C.partition(segs, "gamma", "gamma", 4, "layered").select("key", "bits")) == [(k, b) for k, b, _ in whole]
        assert all(x is None for (x,) in C.partition(segs, "gamma", "gamma", 4, "layered").select("blocks").collect())
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert all(sum(b) == len(gaps[int(k)]) for k, _, b in whole)
