"""Queries that use lists the way an engine does: lookups, joins, aggregates, windows, sets, functions, streams and SQL."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import bits as B
from ..functions import udf
from ..operators import codec as C
from ..operators import lists as L
from ..operators import measures as M
from ..operators import posting as P
from ..operators import reorder as R
from ..sources import datasource
from ..sources import tables as T
from ..sources.tables import shared_dir, table
from ..streaming import events as S
from . import oracle as O
from .queries import MAIN, SMALL, add, gaps, lists, per_list, segs

_P = f"WITH {O.gaps(MAIN)}"
_E = f"WITH {O.gaps('type_event')}"


_MADE: dict[tuple, str] = {}


def _encoded(s, d, coll=MAIN, codec="obp_plain", size=256) -> str:
    """A folder of encoded segments, written once for each application; queries read it."""
    place = (s.sparkContext.applicationId, shared_dir(s), d, coll, codec, size)
    if place not in _MADE:
        path = f"{shared_dir(s)}/listpack-encoded-{uuid.uuid4().hex}"
        T.write_encoded(C.encode(segs(s, d, coll, size=size), codec), path)
        _MADE[place] = path
    return _MADE[place]


# --- projections and filters ------------------------------------------------------------------------------------------

add("p01_lists_over_16", lambda s, d: L.min_len(lists(s, d, "part_order"), 16).groupBy("key").agg(F.count("*").alias("n")), f"WITH {O.gaps('part_order', 16)} SELECT key, count(*) AS n FROM p GROUP BY key")
add("p02_lookup", lambda s, d: C.decode_ids(T.read_encoded(s, _encoded(s, d), key=5)), f"{_P} SELECT key, id FROM p WHERE key = 5")
add("p02_lookup_many", lambda s, d: P.lookup(lists(s, d, MAIN), 3, 5, 8), f"{_P} SELECT key, id FROM p WHERE key IN (3, 5, 8)")
add("p03_range_in_list", lambda s, d: P.between(C.decode_ids(T.read_encoded(s, _encoded(s, d), lo=3000, hi=4000)), 3000, 4000), f"{_P} SELECT key, id FROM p WHERE id BETWEEN 3000 AND 4000")
add("p04_membership", lambda s, d: s.range(1, 200).select((F.col("id") * 7).alias("id")).join(P.lookup(C.decode_ids(T.read_encoded(s, _encoded(s, d), key=5)), 5).select("id", F.lit(True).alias("has")), "id", "left").select("id", F.coalesce("has", F.lit(False)).alias("has")), f"{_P} SELECT r * 7 AS id, EXISTS (SELECT 1 FROM p WHERE key = 5 AND p.id = r * 7) AS has FROM range(1, 200) AS t(r)")
add("p05_headers_only", lambda s, d: T.read_encoded(s, _encoded(s, d)).groupBy("key").agg(F.count("*").alias("segments"), F.sum("n").alias("n")), f"{_P} SELECT key, CAST(ceil(count(*) / 256) AS BIGINT) AS segments, count(*) AS n FROM p GROUP BY key")
add("p06_token_filter", lambda s, d: lists(s, d, "conv").where(F.col("key").rlike("^[a-z]{9,}$")).groupBy("key").agg(F.count("*").alias("n")), f"WITH {O.gaps('conv')} SELECT key, count(*) AS n FROM p WHERE regexp_matches(key, '^[a-z]{{9,}}$') GROUP BY key")
add("p08_width_class", lambda s, d: gaps(s, d, MAIN).groupBy(P.width_class(F.col("gap")).alias("class")).agg(F.count("*").alias("n")), f"{_P} SELECT CASE WHEN gap = 1 THEN 'one' WHEN gap <= 16 THEN 'small' WHEN gap <= 256 THEN 'medium' ELSE 'large' END AS class, count(*) AS n FROM g GROUP BY 1")
add("p09_nth_element", lambda s, d: P.positions(lists(s, d, MAIN), 1, 10, 500), f"{_P} SELECT key, pos, id FROM g WHERE pos IN (1, 10, 500)")
add("m29_skip_to", lambda s, d: C.decode_ids(P.skip_to(T.read_encoded(s, _encoded(s, d)), 9000)).where("id >= 9000").groupBy("key").agg(F.min("id").alias("id")), f"{_P} SELECT key, min(id) AS id FROM p WHERE id >= 9000 GROUP BY key")

# --- joins -------------------------------------------------------------------------------------------------------------

add("j01_broadcast", lambda s, d: table(s, d, "supplier").join(F.broadcast(table(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n")), "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")  # 25 nations
add("j02_sort_merge", lambda s, d: (lambda m: R.apply(lists(s, d, "label_doc").withColumn("id", F.col("id") - 1), m.hint("merge")))(R.by_key(table(s, d, "documents"), "doc_id", "lang", "doc_id")), "SELECT DISTINCT quality || '/' || toxic AS key, r.new_id AS id FROM labels AS l JOIN (SELECT doc_id, row_number() OVER (ORDER BY lang, doc_id) AS new_id FROM documents) AS r ON l.doc_id = r.doc_id")
add("j03_shuffled_hash", lambda s, d: (lambda p: p.where("key = 3").select("id").hint("shuffle_hash").join(p.where("key = 5").select("id"), "id"))(lists(s, d, MAIN)), f"{_P} SELECT a.id FROM p AS a JOIN p AS b ON a.id = b.id WHERE a.key = 3 AND b.key = 5")
add("j04_left_outer", lambda s, d: table(s, d, "documents").select("doc_id").join(table(s, d, "labels").select("doc_id", "toxic").distinct(), "doc_id", "left"), "SELECT d.doc_id, l.toxic FROM documents AS d LEFT JOIN (SELECT DISTINCT doc_id, toxic FROM labels) AS l ON d.doc_id = l.doc_id")
add("j05_full_outer", lambda s, d: M.code_bits(gaps(s, d, MAIN), "gamma").select("key", F.col("bits").alias("a")).where("key % 2 = 0").join(M.code_bits(gaps(s, d, MAIN), "delta").select("key", F.col("bits").alias("b")).where("key % 3 = 0"), "key", "full"), f"{_P}, a AS (SELECT key, CAST(sum({O.code('gamma')}) AS BIGINT) AS a FROM g WHERE key % 2 = 0 GROUP BY key), b AS (SELECT key, CAST(sum({O.code('delta')}) AS BIGINT) AS b FROM g WHERE key % 3 = 0 GROUP BY key) SELECT coalesce(a.key, b.key) AS key, a, b FROM a FULL JOIN b ON a.key = b.key")
add("j06_and", lambda s, d: P.all_of(lists(s, d, MAIN), 3, 5), f"{_P} SELECT id FROM p WHERE key = 3 INTERSECT SELECT id FROM p WHERE key = 5")
add("j06_semi", lambda s, d: (lambda p: P.lookup(p, 3).select("id").join(P.lookup(p, 5).select("id"), "id", "left_semi"))(lists(s, d, MAIN)), f"{_P} SELECT id FROM p WHERE key = 3 AND id IN (SELECT id FROM p WHERE key = 5)")
add("j07_and_not", lambda s, d: P.one_not_other(lists(s, d, MAIN), 3, 5), f"{_P} SELECT id FROM p WHERE key = 3 EXCEPT SELECT id FROM p WHERE key = 5")
add("j08_small_cross", lambda s, d: gaps(s, d, SMALL).groupBy("key").agg(F.max(B.clog("gap")).alias("top")).crossJoin(F.broadcast(s.range(0, 17).select(F.col("id").alias("b")))).where("b <= top"), f"WITH {O.gaps(SMALL)}, t AS (SELECT key, max({O.clog('gap')}) AS top FROM g GROUP BY key) SELECT key, CAST(top AS BIGINT) AS top, b FROM t, range(0, 17) AS r(b) WHERE b <= top")  # 17 rows
_INTERVALS = [("a", 100, 300), ("b", 250, 260), ("c", 14000, 15001)]
add("j09_range_join", lambda s, d: P.in_intervals(lists(s, d, MAIN), s.createDataFrame(_INTERVALS, "name string, lo long, hi long"), 8), f"{_P} SELECT name, key, id FROM p JOIN (VALUES ('a', 100, 300), ('b', 250, 260), ('c', 14000, 15001)) AS i(name, lo, hi) ON id BETWEEN lo AND hi")
add("j10_as_of", lambda s, d: P.as_of(lists(s, d, MAIN), s.range(1, 101).select((F.col("id") % 100).alias("key"), (F.col("id") * 149).alias("probe"))), f"{_P}, q AS (SELECT r % 100 AS key, r * 149 AS probe FROM range(1, 101) AS t(r)) SELECT key, probe, (SELECT max(id) FROM p WHERE p.key = q.key AND id <= probe) AS prev, (SELECT min(id) FROM p WHERE p.key = q.key AND id >= probe) AS next FROM q")
add("j11_theta", lambda s, d: (lambda x: x.alias("a").join(x.alias("b"), F.col("a.bits") > F.col("b.bits")).groupBy("a.codec").agg(F.count("*").alias("beaten_by")).select("codec", "beaten_by"))(reduce(DataFrame.unionByName, (per_list(C.price(segs(s, d, SMALL), c)).agg(F.sum("bits").alias("bits")).withColumn("codec", F.lit(c)) for c in ("gamma", "delta", "vbyte", "raw32")))), f"WITH {O.gaps(SMALL)}, x AS (" + " UNION ALL ".join(f"SELECT '{c}' AS codec, sum({O.code(c) if c != 'raw32' else '32'}) AS bits FROM g" for c in ("gamma", "delta", "vbyte", "raw32")) + ") SELECT a.codec, count(*) AS beaten_by FROM x AS a JOIN x AS b ON a.bits > b.bits GROUP BY a.codec")


def _unpacked(s: SparkSession, d: str) -> DataFrame:
    udf.register(s)
    lists(s, d, SMALL).createOrReplaceTempView("listpack_ids")
    return s.sql("SELECT key, u.ordinal AS pos, u.id FROM (SELECT key, lp_pack(id) AS packed FROM listpack_ids GROUP BY key) AS t, LATERAL lp_unpack(t.packed) AS u")


def _blocks_udtf(s: SparkSession, d: str) -> DataFrame:
    udf.register(s)
    C.encode(segs(s, d, SMALL), "obp_plain").createOrReplaceTempView("listpack_encoded")
    return s.sql("SELECT key, CAST(b.k AS BIGINT) AS k, CAST(b.b AS BIGINT) AS b, count(*) AS blocks FROM listpack_encoded, LATERAL lp_blocks(header, m1_width, n, codec) AS b GROUP BY 1, 2, 3")


def _sql_round_trip(s: SparkSession, d: str) -> DataFrame:
    udf.register(s)
    segs(s, d, SMALL).createOrReplaceTempView("listpack_segments")
    return s.sql("SELECT key, size(gaps) AS n, lp_decode(lp_encode(gaps, 'obp_resid'), 'obp_resid') = gaps AS same, lp_bits(gaps, 'obp_plain') AS bits FROM listpack_segments")


def _recursive_reference(s: SparkSession, d: str) -> DataFrame:
    """The optimal partition of short lists by Spark's recursive SQL, position by position with the last costs at hand: a reference that shares no code with the kernels."""
    g = segs(s, d, SMALL).where("n <= 90")
    widths = F.transform("gaps", lambda x: B.clog(x))
    top = F.array_max("gaps")
    g.select("key", "n", widths.alias("ws"), B.field_bits(top).alias("field")).createOrReplaceTempView("listpack_short")
    lens = f"array({', '.join(map(str, B.PLAIN_LENS))})"
    best = f"array_min(transform(filter({lens}, k -> k <= i + 1), k -> element_at(es, k) + field + 3 + k * array_max(slice(ws, i + 2 - k, k))))"
    return s.sql(f"""WITH RECURSIVE dp (key, i, n, field, ws, es) AS (
      SELECT key, 0, n, field, ws, array(0L) FROM listpack_short
      UNION ALL SELECT key, i + 1, n, field, ws, slice(array_prepend(es, CAST({best} AS BIGINT)), 1, {max(B.PLAIN_LENS)}) FROM dp WHERE i < n)
    SELECT key, CAST(n AS BIGINT) AS n, es[0] AS bits FROM dp WHERE i = n""")


add("u08_recursive_reference", _recursive_reference, f"SELECT * FROM ({O.dp(SMALL, 'obp_plain')}) WHERE n <= 90")
add("j12_lateral_unpack", _unpacked, f"WITH {O.gaps(SMALL)} SELECT key, CAST(pos AS INTEGER) AS pos, id FROM g")
add("u07_blocks_function", _blocks_udtf, O.dp_blocks(SMALL, "obp_plain", "SELECT key, k, b, count(*) AS blocks FROM blocks GROUP BY key, k, b"))
add("u02_sql_encode_decode", _sql_round_trip, O.dp(SMALL, "obp_plain").replace("SELECT h.key, n, CAST(es[1] + 0 AS BIGINT) AS bits", "SELECT h.key, CAST(n AS INTEGER) AS n, true AS same, CAST(es[1] AS BIGINT) AS bits"))
add("u05_packed_bytes", lambda s, d: lists(s, d, SMALL).groupBy("key").agg(udf.lp_pack("id").alias("b")).select("key", F.octet_length("b").cast("long").alias("bytes")), f"WITH {O.gaps(SMALL)} SELECT key, CAST(sum({O.code('vbyte')}) / 8 AS BIGINT) AS bytes FROM g GROUP BY key")
add("j13_together", lambda s, d: P.together(lists(s, d, "user_event").withColumn("id", F.col("id") % 500), 80), f"WITH {O.gaps('user_event')}, x AS (SELECT key, id % 500 AS id FROM p), k AS (SELECT key FROM x GROUP BY key HAVING count(*) <= 80), y AS (SELECT x.* FROM x JOIN k ON x.key = k.key) SELECT a.key AS a, b.key AS b, count(*) AS n FROM y AS a JOIN y AS b ON a.id = b.id AND a.key < b.key GROUP BY 1, 2")
add("j13_together_supp_part", lambda s, d: P.together(lists(s, d, "supp_part")), f"WITH {O.gaps('supp_part')} SELECT a.key AS a, b.key AS b, count(*) AS n FROM p AS a JOIN p AS b ON a.id = b.id AND a.key < b.key GROUP BY 1, 2")

# --- aggregates ---------------------------------------------------------------------------------------------------------

_LINES = "SELECT l_returnflag, l_linestatus, l_suppkey, l_orderkey FROM lineitem"
_lines = lambda s, d: table(s, d, "lineitem")
add("g01_sums", lambda s, d: gaps(s, d, MAIN).agg(F.count("*").alias("n"), F.sum("gap").alias("s"), F.max("gap").alias("m"), F.round(F.avg("gap"), 6).alias("a")), f"{_P} SELECT count(*) AS n, CAST(sum(gap) AS BIGINT) AS s, max(gap) AS m, round(avg(gap), 6) AS a FROM g")
add("g02_distinct", lambda s, d: lists(s, d, "conv").agg(F.count_distinct("key").alias("terms"), F.count_distinct("id").alias("ids"), (F.abs(F.approx_count_distinct("key", 0.01) / F.count_distinct("key") - 1) < 0.05).alias("near")), f"WITH {O.gaps('conv')} SELECT count(DISTINCT key) AS terms, count(DISTINCT id) AS ids, true AS near FROM p")
add("g03_gap_frequency", lambda s, d: gaps(s, d, MAIN).groupBy("gap").count().withColumnRenamed("count", "n"), f"{_P} SELECT gap, count(*) AS n FROM g GROUP BY gap")
add("g04_cube", lambda s, d: _lines(s, d).cube("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("level"), F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, CAST(grouping(l_returnflag, l_linestatus) AS BIGINT) AS level, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
add("g04_rollup", lambda s, d: _lines(s, d).rollup("l_returnflag", "l_linestatus").agg(F.count_distinct("l_suppkey").alias("n")), "SELECT l_returnflag, l_linestatus, count(DISTINCT l_suppkey) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
add("g05_pivot", lambda s, d: _lines(s, d).groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))), "SELECT l_returnflag, nullif(count(*) FILTER (WHERE l_linestatus = 'F'), 0) AS \"F\", nullif(count(*) FILTER (WHERE l_linestatus = 'O'), 0) AS \"O\" FROM lineitem GROUP BY 1")
add("g05_unpivot", lambda s, d: M.code_bits(gaps(s, d, SMALL), "gamma").unpivot(["key"], ["n", "bits"], "what", "value"), f"WITH {O.gaps(SMALL)}, a AS (SELECT key, count(*) AS n, CAST(sum({O.code('gamma')}) AS BIGINT) AS bits FROM g GROUP BY key) SELECT key, 'n' AS what, n AS value FROM a UNION ALL SELECT key, 'bits', bits FROM a")
add("g06_quantiles", lambda s, d: lists(s, d, MAIN).groupBy("key").agg(F.count("*").alias("n")).agg(F.percentile("n", 0.5).alias("p50"), F.percentile("n", 0.9).alias("p90")), f"{_P}, l AS (SELECT key, count(*) AS n FROM p GROUP BY key) SELECT quantile_cont(CAST(n AS DOUBLE), 0.5) AS p50, quantile_cont(CAST(n AS DOUBLE), 0.9) AS p90 FROM l")
add("g06_length_histogram", lambda s, d: lists(s, d, "docs_doc_id").groupBy("key").agg(F.count("*").alias("n")).groupBy(F.length(F.bin("n")).alias("class")).agg(F.count("*").alias("lists")), f"WITH {O.gaps('docs_doc_id')}, l AS (SELECT key, count(*) AS n FROM p GROUP BY key) SELECT CAST(length(bin(n)) AS INTEGER) AS class, count(*) AS lists FROM l GROUP BY 1")


def _best(s, d) -> DataFrame:
    g = gaps(s, d, "user_event")
    priced = reduce(DataFrame.unionByName, (M.code_bits(g, c).withColumn("codec", F.lit(c)) for c in ("gamma", "delta", "zeta3", "vbyte")))
    return priced.groupBy("key").agg(F.min_by("codec", F.struct("bits", "codec")).alias("best"), F.max_by("codec", F.struct("bits", "codec")).alias("worst"))


add("g07_best_codec", _best, f"WITH {O.gaps('user_event')}, x AS (" + " UNION ALL ".join(f"SELECT key, '{c}' AS codec, sum({O.code(c)}) AS bits FROM g GROUP BY key" for c in ("gamma", "delta", "zeta3", "vbyte")) + ") SELECT key, arg_min(codec, (bits, codec)) AS best, arg_max(codec, (bits, codec)) AS worst FROM x GROUP BY key")
add("g08_skewness_by_list", lambda s, d: gaps(s, d, SMALL).groupBy("key").agg(F.round(F.skewness("gap"), 4).alias("skew")), f"WITH {O.gaps(SMALL)}, m AS (SELECT key, avg(gap) AS m FROM g GROUP BY key) SELECT g.key, round(avg((gap - m) ** 3) / avg((gap - m) ** 2) ** 1.5, 4) AS skew FROM g JOIN m ON g.key = m.key GROUP BY g.key")
add("g09_small_groups", lambda s, d: lists(s, d, "region_nation").groupBy("key").agg(F.array_join(F.sort_array(F.collect_list("id")), ",").alias("ids")), f"WITH {O.gaps('region_nation')} SELECT key, string_agg(id, ',' ORDER BY id) AS ids FROM p GROUP BY key")
add("g10_conditional", lambda s, d: gaps(s, d, MAIN).groupBy("key").agg(F.count_if(F.col("gap") == 1).alias("ones"), F.round(F.avg(F.when(F.col("gap") > 8, 1).otherwise(0)), 6).alias("share")), f"{_P} SELECT key, count(*) FILTER (WHERE gap = 1) AS ones, round(avg(CASE WHEN gap > 8 THEN 1 ELSE 0 END), 6) AS share FROM g GROUP BY key")
add("g11_bitwise", lambda s, d: gaps(s, d, MAIN).groupBy("key").agg(F.bit_or("gap").alias("any"), F.bit_and("gap").alias("all"), F.bool_and(F.col("gap") > 0).alias("positive")), f"{_P} SELECT key, bit_or(gap) AS any, bit_and(gap) AS \"all\", bool_and(gap > 0) AS positive FROM g GROUP BY key")

# --- windows, sorts, sets ----------------------------------------------------------------------------------------------

_w = lambda: Window.partitionBy("key").orderBy("id")  # noqa: E731  columns need a session
add("v01_lead", lambda s, d: lists(s, d, MAIN).select("key", "id", F.lead("id").over(_w()).alias("next")), f"{_P} SELECT key, id, lead(id) OVER (PARTITION BY key ORDER BY id) AS next FROM p")
add("v02_running_bits", lambda s, d: gaps(s, d, SMALL).select("key", "pos", F.sum(B.gamma_bits("gap")).over(Window.partitionBy("key").orderBy("pos")).alias("bits")), f"WITH {O.gaps(SMALL)} SELECT key, pos, CAST(sum({O.code('gamma')}) OVER (PARTITION BY key ORDER BY pos) AS BIGINT) AS bits FROM g")
add("v03_moving_width", lambda s, d: gaps(s, d, MAIN).select("key", "pos", F.max(B.clog("gap")).over(Window.partitionBy("key").orderBy("pos").rowsBetween(-7, 0)).alias("w")), f"{_P} SELECT key, pos, CAST(max({O.clog('gap')}) OVER (PARTITION BY key ORDER BY pos ROWS BETWEEN 7 PRECEDING AND CURRENT ROW) AS BIGINT) AS w FROM g")
_g = lambda: Window.partitionBy("key").orderBy("gap", "pos")
add("v04_ranks", lambda s, d: gaps(s, d, SMALL).select("key", "pos", F.row_number().over(_g()).alias("rn"), F.rank().over(Window.partitionBy("key").orderBy("gap")).alias("rk"), F.dense_rank().over(Window.partitionBy("key").orderBy("gap")).alias("dr"), F.ntile(4).over(_g()).alias("q"), F.round(F.percent_rank().over(Window.partitionBy("key").orderBy("gap")), 6).alias("pr"), F.round(F.cume_dist().over(Window.partitionBy("key").orderBy("gap")), 6).alias("cd")), f"WITH {O.gaps(SMALL)} SELECT key, pos, row_number() OVER a AS rn, rank() OVER b AS rk, dense_rank() OVER b AS dr, ntile(4) OVER a AS q, round(percent_rank() OVER b, 6) AS pr, round(cume_dist() OVER b, 6) AS cd FROM g WINDOW a AS (PARTITION BY key ORDER BY gap, pos), b AS (PARTITION BY key ORDER BY gap)")
add("v05_range_frame", lambda s, d: P.neighbours(lists(s, d, MAIN), 100), f"{_P} SELECT key, id, count(*) OVER (PARTITION BY key ORDER BY id RANGE BETWEEN 100 PRECEDING AND 100 FOLLOWING) AS near FROM p")
add("v06_first_last", lambda s, d: lists(s, d, SMALL).select("key", "id", F.first("id").over(_w()).alias("f"), F.last("id").over(_w().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("l"), F.nth_value("id", 2).over(_w().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("s")), f"WITH {O.gaps(SMALL)} SELECT key, id, first_value(id) OVER w AS f, last_value(id) OVER w AS l, nth_value(id, 2) OVER w AS s FROM p WINDOW w AS (PARTITION BY key ORDER BY id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
add("t01_global_rank", lambda s, d: R.ranked(table(s, d, "orders").select("o_orderkey", "o_totalprice"), "o_totalprice", "o_orderkey").select("o_orderkey", "rank"), "SELECT o_orderkey, row_number() OVER (ORDER BY o_totalprice, o_orderkey) AS rank FROM orders")
add("t02_local_order", lambda s, d: lists(s, d, MAIN).repartitionByRange("key", "id").sortWithinPartitions("key", "id").groupBy("key").agg(F.min("id").alias("lo"), F.max("id").alias("hi")), f"{_P} SELECT key, min(id) AS lo, max(id) AS hi FROM p GROUP BY key")
add("t03_longest_lists", lambda s, d: lists(s, d, "docs_doc_id").groupBy("key").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "key").limit(20), f"WITH {O.gaps('docs_doc_id')} SELECT key, count(*) AS n FROM p GROUP BY key ORDER BY n DESC, key LIMIT 20")
add("t03_offset", lambda s, d: lists(s, d, "docs_doc_id").groupBy("key").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "key").offset(20).limit(10), f"WITH {O.gaps('docs_doc_id')} SELECT key, count(*) AS n FROM p GROUP BY key ORDER BY n DESC, key LIMIT 10 OFFSET 20")
add("t04_widest_by_list", lambda s, d: gaps(s, d, MAIN).withColumn("r", F.row_number().over(Window.partitionBy("key").orderBy(F.desc("gap"), "pos"))).where("r <= 3").select("key", "r", "pos", "gap"), f"{_P} SELECT key, r, pos, gap FROM (SELECT *, row_number() OVER (PARTITION BY key ORDER BY gap DESC, pos) AS r FROM g) WHERE r <= 3")
add("x01_or", lambda s, d: P.any_of(lists(s, d, MAIN), 3, 5), f"{_P} SELECT DISTINCT id FROM p WHERE key IN (3, 5)")
add("x01_union_all", lambda s, d: (lambda p: P.lookup(p, 3).unionByName(P.lookup(p, 5)))(lists(s, d, MAIN)), f"{_P} SELECT key, id FROM p WHERE key = 3 UNION ALL SELECT key, id FROM p WHERE key = 5")
add("x02_intersect", lambda s, d: (lambda p: P.lookup(p, 3).select("id").intersect(P.lookup(p, 5).select("id")))(lists(s, d, MAIN)), f"{_P} SELECT id FROM p WHERE key = 3 INTERSECT SELECT id FROM p WHERE key = 5")
add("x02_intersect_all", lambda s, d: (lambda t: t.where("l_suppkey < 50").select("l_orderkey").intersectAll(t.where("l_suppkey > 20").select("l_orderkey")))(_lines(s, d)), "SELECT l_orderkey FROM lineitem WHERE l_suppkey < 50 INTERSECT ALL SELECT l_orderkey FROM lineitem WHERE l_suppkey > 20")
add("x03_except", lambda s, d: (lambda p: P.lookup(p, 3).select("id").subtract(P.lookup(p, 5).select("id")))(lists(s, d, MAIN)), f"{_P} SELECT id FROM p WHERE key = 3 EXCEPT SELECT id FROM p WHERE key = 5")
add("x03_except_all", lambda s, d: (lambda t: t.where("l_suppkey < 50").select("l_orderkey").exceptAll(t.where("l_suppkey > 20").select("l_orderkey")))(_lines(s, d)), "SELECT l_orderkey FROM lineitem WHERE l_suppkey < 50 EXCEPT ALL SELECT l_orderkey FROM lineitem WHERE l_suppkey > 20")
add("x04_in_k_lists", lambda s, d: P.at_least(lists(s, d, MAIN), 6), f"{_P} SELECT id, count(DISTINCT key) AS k FROM p GROUP BY id HAVING count(DISTINCT key) >= 6")
add("x05_array_sets", lambda s, d: (lambda a: a.where("key = 0").select(F.col("ids").alias("a")).crossJoin(a.where("key = 1").select(F.col("ids").alias("b"))).select(F.size(F.array_intersect("a", "b")).alias("both"), F.size(F.array_union("a", "b")).alias("any"), F.size(F.array_except("a", "b")).alias("only")))(lists(s, d, "region_nation").withColumn("id", F.col("id") % 7).groupBy("key").agg(F.collect_set("id").alias("ids"))), f"WITH {O.gaps('region_nation')}, a AS (SELECT DISTINCT id % 7 AS i FROM p WHERE key = 0), b AS (SELECT DISTINCT id % 7 AS i FROM p WHERE key = 1) SELECT CAST((SELECT count(*) FROM a WHERE i IN (SELECT i FROM b)) AS INTEGER) AS both, CAST((SELECT count(*) FROM (SELECT i FROM a UNION SELECT i FROM b)) AS INTEGER) AS any, CAST((SELECT count(*) FROM a WHERE i NOT IN (SELECT i FROM b)) AS INTEGER) AS only")

# --- scalar functions ---------------------------------------------------------------------------------------------------

add("f01_strings", lambda s, d: table(s, d, "pages").select("page_id", F.regexp_extract("url", "^([a-z]+)://", 1).alias("scheme"), F.parse_url("url", F.lit("HOST")).alias("host"), F.length("url").alias("n"), F.upper(F.substring("url", 1, 4)).alias("head")), "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, CAST(length(url) AS INTEGER) AS n, upper(substr(url, 1, 4)) AS head FROM pages")
add("f02_dates", lambda s, d: _lines(s, d).groupBy(F.year("l_shipdate").alias("y"), F.month("l_shipdate").alias("m")).agg(F.count("*").alias("n"), F.min(F.datediff(F.to_date("l_shipdate"), F.lit("1990-01-01"))).alias("day")), "SELECT CAST(year(l_shipdate) AS INTEGER) AS y, CAST(month(l_shipdate) AS INTEGER) AS m, count(*) AS n, CAST(min(date_diff('day', DATE '1990-01-01', CAST(l_shipdate AS DATE))) AS INTEGER) AS day FROM lineitem GROUP BY 1, 2")
add("f03_math", lambda s, d: gaps(s, d, SMALL).select("key", "pos", F.pmod(F.col("gap"), F.lit(7)).alias("m"), F.greatest("gap", F.lit(5)).alias("g"), F.round(F.log2("gap"), 6).alias("l")), f"WITH {O.gaps(SMALL)} SELECT key, pos, gap % 7 AS m, greatest(gap, 5) AS g, round(log2(gap), 6) AS l FROM g")
add("f04_bits", lambda s, d: gaps(s, d, SMALL).select("key", "pos", F.bin("gap").alias("b"), F.bit_count("gap").cast("long").alias("c"), F.shiftleft("gap", 2).alias("l"), F.col("gap").bitwiseAND(6).alias("a")), f"WITH {O.gaps(SMALL)} SELECT key, pos, bin(gap) AS b, CAST(bit_count(gap) AS BIGINT) AS c, gap << 2 AS l, gap & 6 AS a FROM g")
add("f05_arrays", lambda s, d: segs(s, d, SMALL).select("key", F.array_max("gaps").alias("m"), F.aggregate("gaps", F.lit(0).cast("long"), lambda a, b: a + b).alias("s"), F.size(F.filter("gaps", lambda g: g > 8)).alias("n"), F.exists("gaps", lambda g: g > 50).alias("e")), f"WITH {O.gaps(SMALL)} SELECT key, max(gap) AS m, CAST(sum(gap) AS BIGINT) AS s, CAST(count(*) FILTER (WHERE gap > 8) AS INTEGER) AS n, bool_or(gap > 50) AS e FROM g GROUP BY key")
add("f06_maps", lambda s, d: gaps(s, d, SMALL).groupBy("key").agg(F.map_from_entries(F.collect_list(F.struct("pos", "gap"))).alias("m")).select("key", F.element_at("m", F.lit(3).cast("long")).alias("third"), F.size(F.map_filter("m", lambda k, v: v > 8)).alias("big")), f"WITH {O.gaps(SMALL)} SELECT key, max(gap) FILTER (WHERE pos = 3) AS third, CAST(count(*) FILTER (WHERE gap > 8) AS INTEGER) AS big FROM g GROUP BY key")
add("f07_json_lists", lambda s, d: L.to_gaps(table(s, d, "events").select(F.get_json_object("props", "$.k").alias("key"), (F.col("event_id") + 1).alias("id")).where("key IS NOT NULL").distinct()).select("key", "pos", "gap"), "WITH p AS (SELECT DISTINCT json_extract_string(props, '$.k') AS key, event_id + 1 AS id FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL) SELECT key, row_number() OVER w AS pos, id - lag(id, 1, 0) OVER w AS gap FROM p WINDOW w AS (PARTITION BY key ORDER BY id)")
add("f08_hashes", lambda s, d: table(s, d, "nation").select("n_nationkey", F.md5(F.col("n_name").cast("binary")).alias("m"), F.hex(F.col("n_name").cast("binary")).alias("h"), F.base64(F.col("n_name").cast("binary")).alias("b")), "SELECT n_nationkey, md5(n_name) AS m, hex(n_name) AS h, base64(encode(n_name)) AS b FROM nation")
add("f09_structs", lambda s, d: C.encode(segs(s, d, SMALL), "obp_plain").select("key", F.col("bits").withField("total", F.col("bits.m1") + F.col("bits.m2") + F.col("bits.body")).alias("b")).select("key", F.col("b.total").alias("bits")), f"SELECT key, bits FROM ({O.dp(SMALL, 'obp_plain')})")

# --- sources and sinks ---------------------------------------------------------------------------------------------------


def _through(fmt: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        path = f"{shared_dir(s)}/listpack-{fmt}-{uuid.uuid4().hex}"
        p = lists(s, d, "brand_part").select(F.col("key").cast("string").alias("key"), "id")
        if fmt == "text":
            p.select(F.concat_ws("\t", "key", "id").alias("value")).write.text(path)
        else:
            p.write.format(fmt).save(path)
        return T.read_lists(s, path, fmt)

    return run


for fmt in ("parquet", "orc", "json", "csv", "text"):
    add(f"s02_{fmt}", _through(fmt), f"WITH {O.gaps('brand_part')} SELECT key, id FROM p")
add("s03_encoded_files", lambda s, d: C.decode_ids(T.read_encoded(s, _encoded(s, d, "part_order", "obp_resid"))), f"WITH {O.gaps('part_order')} SELECT key, id FROM p")
def _by_format(s: SparkSession, d: str) -> DataFrame:
    datasource.register(s)
    return s.read.format("listpack").option("path", _encoded(s, d, "brand_part", "obp_resid")).load()


def _through_arrow(s: SparkSession, d: str) -> DataFrame:
    return T.from_arrow(s, T.to_arrow(lists(s, d, "brand_part")))


add("s07_data_source", _by_format, f"WITH {O.gaps('brand_part')} SELECT key, id FROM p")
add("s09_arrow_hand_off", _through_arrow, f"WITH {O.gaps('brand_part')} SELECT key, id FROM p")
add("s10_synthetic", lambda s, d: T.synthetic(gaps(s, d, MAIN), "runs").groupBy("key").agg(F.count("*").alias("n"), (F.min("gap") >= 1).alias("positive")), f"{_P} SELECT key, count(*) AS n, true AS positive FROM g GROUP BY key")

# --- streams ----------------------------------------------------------------------------------------------------------------

_WM = "(SELECT max(ts) - INTERVAL 10 MINUTE FROM events)"
_F = "'%Y-%m-%d %H:%M:%S'"
add("r01_stream_events", lambda s, d: S.appended(S.events(s, d).select("event_id", "user_id", "event_type")), "SELECT event_id, user_id, event_type FROM events")
add("r03_stream_tumbling", S.tumbling, f"SELECT event_type, strftime(time_bucket(INTERVAL 1 HOUR, ts), {_F}) AS starts, strftime(time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR, {_F}) AS ends, count(*) AS n, min(event_id) AS first_id, max(event_id) AS last_id FROM events GROUP BY event_type, time_bucket(INTERVAL 1 HOUR, ts) HAVING time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR <= {_WM}")
add("r02_stream_late", lambda s, d: S.tumbling(s, d).agg(F.sum("n").alias("on_time")), f"SELECT CAST(count(*) AS BIGINT) AS on_time FROM events WHERE time_bucket(INTERVAL 1 HOUR, ts) + INTERVAL 1 HOUR <= {_WM}")
add("r08_stream_idle", lambda s, d: L.unsegmented(S.sealed_segments(s, d, 32, 600)), f"WITH a AS (SELECT user_id AS key, event_id + 1 AS id, row_number() OVER (PARTITION BY user_id ORDER BY event_id) AS pos, count(*) OVER w AS n, max(ts) OVER w AS newest FROM events WINDOW w AS (PARTITION BY user_id)) SELECT key, id FROM a WHERE pos <= n // 32 * 32 OR newest + INTERVAL 600 MINUTE < {_WM}")
add("r04_stream_sliding", lambda s, d: S.tumbling(s, d, "1 hour", "15 minutes"), f"WITH x AS (SELECT *, time_bucket(INTERVAL 15 MINUTE, ts) - o * INTERVAL 15 MINUTE AS st FROM events, range(0, 4) AS t(o)) SELECT event_type, strftime(st, {_F}) AS starts, strftime(st + INTERVAL 1 HOUR, {_F}) AS ends, count(*) AS n, min(event_id) AS first_id, max(event_id) AS last_id FROM x GROUP BY event_type, st HAVING st + INTERVAL 1 HOUR <= {_WM}")
add("r05_stream_session", S.sessions, f"WITH a AS (SELECT event_type, ts, CASE WHEN ts <= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts)), b AS (SELECT *, sum(fresh) OVER (PARTITION BY event_type ORDER BY ts) AS g FROM a) SELECT event_type, strftime(min(ts), {_F}) AS starts, strftime(max(ts) + INTERVAL 30 MINUTE, {_F}) AS ends, count(*) AS n FROM b GROUP BY event_type, g HAVING max(ts) + INTERVAL 30 MINUTE <= {_WM}")
add("r06_stream_dedup", S.unique, "SELECT DISTINCT event_id, event_type FROM events")
add("r07_stream_segments", lambda s, d: L.unsegmented(S.sealed_segments(s, d, 32)), "WITH a AS (SELECT user_id AS key, event_id + 1 AS id, row_number() OVER (PARTITION BY user_id ORDER BY event_id) AS pos, count(*) OVER (PARTITION BY user_id) AS n FROM events) SELECT key, id FROM a WHERE pos <= n // 32 * 32")
add("r07_stream_encoded", lambda s, d: C.decode_ids(C.encode(S.sealed_segments(s, d, 32), "obp_plain")), "WITH a AS (SELECT user_id AS key, event_id + 1 AS id, row_number() OVER (PARTITION BY user_id ORDER BY event_id) AS pos, count(*) OVER (PARTITION BY user_id) AS n FROM events) SELECT key, id FROM a WHERE pos <= n // 32 * 32")
add("r09_stream_overflow", lambda s, d: L.unsegmented(S.compacted(S.sealed_segments(s, d, 1, stream=S.shuffled_events(s, d)))), "SELECT DISTINCT user_id AS key, event_id + 1 AS id FROM events")
add("r11_stream_static", S.with_customers, "SELECT event_id, user_id, c_mktsegment AS segment FROM events JOIN customer ON user_id = c_custkey")
add("r12_stream_pairs", lambda s, d: S.pairs_within(s, d, "click", "purchase", 60), "SELECT a.event_id AS a, b.event_id AS b FROM events AS a JOIN events AS b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 60 MINUTE WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
add("r13_stream_bits", S.running_bits, f"SELECT event_type, count(*) AS n, CAST(sum({O.code('gamma', '(event_id + 1)')}) AS BIGINT) AS bits FROM events GROUP BY event_type")
