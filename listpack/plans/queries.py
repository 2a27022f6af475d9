"""The registered queries: methods, variants, baselines, measures, operators and workloads, with their SQL where there is one."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import bits as B
from ..operators import codec as C
from ..operators import lists as L
from ..operators import measures as M
from ..operators import reorder as R
from ..sources.collections import COLLECTIONS, URL_KEY, canonical_url
from ..sources.tables import stored, table
from . import oracle as O
from .speeds import SPEEDS

QUERIES: dict = {}
SQL: dict[str, str] = {}
MAIN, SMALL = "supp_order", "label_vec"
#: Collections of the compression reports, ids sorted where the order matters.
REPORT = ("docs_lang_text_doc_id", "pages_canonical", "supp_order", "part_order", "flag_row", "date_run")
#: Clustered, skewed and long lists: words of documents and of pages, flags and months of rows.
REAL = ("docs_lang_text_doc_id", "pages_canonical", "flag_row", "date_run")
REPORT_CODECS = ("midpoint", "obp_resid", "obp_plain", "opt_p4d", "delta", "zeta3", "gamma", "simple9", "simple16", "vbyte")


def add(name: str, run, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql:
        SQL[name] = sql


def lists(spark: SparkSession, d: str, name: str, more_than: int = 0) -> DataFrame:
    p = COLLECTIONS[name].postings(spark, d)
    return L.min_len(p, more_than) if more_than else p


def gaps(spark, d, name, more_than=0):
    return L.to_gaps(lists(spark, d, name, more_than))


def segs(spark, d, name, more_than=0, size=L.SEGMENT):
    return L.segments(lists(spark, d, name), size, more_than)


def per_list(priced: DataFrame) -> DataFrame:
    return priced.groupBy("key").agg(F.sum("n").cast("long").alias("n"), F.sum("bits").cast("long").alias("bits"))


# --- gaps, ids, filters ----------------------------------------------------------------------------------------------

for c in ("supp_order", "docs_doc_id", "flag_run", "type_event"):
    add(f"m01_gaps_{c}", lambda s, d, c=c: gaps(s, d, c).select("key", "pos", "gap"), f"WITH {O.gaps(c)} SELECT key, pos, gap FROM g")
add("m02_ids_from_gaps", lambda s, d: L.from_gaps(gaps(s, d, MAIN)).select("key", "id"), f"WITH {O.gaps(MAIN)} SELECT key, id FROM p")
add("m03_bit_length", lambda s, d: gaps(s, d, MAIN).groupBy(B.blen("gap").alias("len")).agg(F.count("*").alias("n")), f"WITH {O.gaps(MAIN)} SELECT length(bin(gap)) AS len, count(*) AS n FROM g GROUP BY 1")
add("m04_ceil_log", lambda s, d: gaps(s, d, MAIN).groupBy(B.clog("gap").alias("len")).agg(F.count("*").alias("n")), f"WITH {O.gaps(MAIN)} SELECT {O.clog('gap')} AS len, count(*) AS n FROM g GROUP BY 1")
add("m26_lists_over_16", lambda s, d: L.min_len(lists(s, d, "docs_doc_id"), 16).groupBy("key").agg(F.count("*").alias("n")), f"WITH {O.gaps('docs_doc_id', 16)} SELECT key, count(*) AS n FROM p GROUP BY key")
add("m01_segments", lambda s, d: segs(s, d, "flag_row", size=1000).select("key", "seg_no", "n", "first_id", "last_id", "prev_id"), f"""WITH {O.gaps('flag_row')}, x AS (SELECT key, (pos - 1) // 1000 AS seg_no, count(*) AS n, min(id) AS first_id, max(id) AS last_id FROM g GROUP BY 1, 2)
SELECT *, coalesce(lag(last_id) OVER (PARTITION BY key ORDER BY seg_no), 0) AS prev_id FROM x""")
add("p07_null_policy", lambda s, d: L.dropped(table(s, d, "lineitem").select(F.when(F.col("l_suppkey") % 7 != 0, F.col("l_suppkey")).alias("key"), F.when(F.col("l_orderkey") % 5 != 0, F.col("l_orderkey")).alias("id"))), """WITH t AS (SELECT CASE WHEN l_suppkey % 7 <> 0 THEN l_suppkey END AS key, CASE WHEN l_orderkey % 5 <> 0 THEN l_orderkey END AS id FROM lineitem)
SELECT count(*) FILTER (WHERE key IS NULL) AS null_keys, count(*) FILTER (WHERE key IS NOT NULL AND id IS NULL) AS null_ids, count(*) FILTER (WHERE key IS NOT NULL AND id IS NOT NULL) - (SELECT count(*) FROM (SELECT DISTINCT key, id FROM t WHERE key IS NOT NULL AND id IS NOT NULL)) AS repeats FROM t""")
add("m01_clean_ids", lambda s, d: L.clean(table(s, d, "lineitem").select(F.when(F.col("l_suppkey") % 7 != 0, F.col("l_suppkey")).alias("key"), F.col("l_orderkey").alias("id"))), "SELECT DISTINCT l_suppkey AS key, l_orderkey + 1 AS id FROM lineitem WHERE l_suppkey % 7 <> 0")

# --- sizes of codes --------------------------------------------------------------------------------------------------

for c in ("unary", "gamma", "delta", "zeta3", "vbyte"):
    add(f"c_{c}_bits", lambda s, d, c=c: M.code_bits(gaps(s, d, MAIN), c), O.bits_by_list(MAIN, O.code(c)))
add("c07_zeta2_bits", lambda s, d: per_list(C.price(segs(s, d, MAIN), "zeta2")), O.bits_by_list(MAIN, O.code("zeta2")))
add("c07_zeta4_bits", lambda s, d: per_list(C.price(segs(s, d, MAIN), "zeta4")), O.bits_by_list(MAIN, O.code("zeta4")))
_M = "greatest(1, CAST(floor(s * 69 / (n * 100.0) + 0.5) AS BIGINT))"
_GOLOMB = "WITH {g}, a AS (SELECT key, count(*) AS n, sum(gap) AS s FROM g GROUP BY key), m AS (SELECT key, {m} AS m FROM a) SELECT g.key, count(*) AS n, CAST(sum({x}) AS BIGINT) AS bits FROM g JOIN m ON g.key = m.key GROUP BY g.key"
add("c08_golomb_bits", lambda s, d: M.golomb_bits(gaps(s, d, MAIN)), _GOLOMB.format(g=O.gaps(MAIN), m=_M, x=O.golomb("gap", "m")))
_R = f"(length(bin({_M})) - 1)"
add("c09_rice_bits", lambda s, d: M.golomb_bits(gaps(s, d, MAIN), rice=True), _GOLOMB.format(g=O.gaps(MAIN), m=_R, x="((gap - 1) >> m) + 1 + m"))
add("c01_fixed_bits", lambda s, d: gaps(s, d, MAIN).groupBy("key").agg(F.count("*").alias("n"), F.sum(B.fixed_bits("gap", 32)).alias("bits")), O.bits_by_list(MAIN, "32"))
add("c02_fixed_set_bits", lambda s, d: gaps(s, d, MAIN).groupBy(F.col("gap").alias("k")).agg(F.count("*").alias("n")).withColumn("bits", B.fixed_set_bits("k")), f"WITH {O.gaps(MAIN)} SELECT gap AS k, count(*) AS n, CASE WHEN gap IN (1, 2, 4, 6, 8, 12, 16, 32) THEN 3::BIGINT END AS bits FROM g GROUP BY gap")
add("c11_minimal_binary", lambda s, d: gaps(s, d, MAIN).select(F.col("gap").alias("r"), (F.col("id") % F.col("gap")).alias("v")).groupBy("r", "v").agg(F.count("*").alias("n")).withColumn("bits", B.minbin_bits("v", "r")), f"WITH {O.gaps(MAIN)} SELECT r, v, count(*) AS n, CAST({O.minbin('v', 'r')} AS BIGINT) AS bits FROM (SELECT gap AS r, id % gap AS v FROM g) GROUP BY r, v")
add("c12_huffman_bounds", lambda s, d: M.huffman(gaps(s, d, MAIN)).crossJoin(M.entropy(gaps(s, d, MAIN)).select("h0")).select("ints", (F.col("bits") >= F.floor(F.col("h0") * F.col("ints"))).alias("not_below_entropy"), (F.col("bits") < F.ceil((F.col("h0") + 1) * F.col("ints"))).alias("below_entropy_plus_1")), f"WITH {O.gaps(MAIN)} SELECT count(*) AS ints, true AS not_below_entropy, true AS below_entropy_plus_1 FROM g")
_H0 = "SELECT CAST(sum(c) AS BIGINT) AS ints, round(log2(sum(c)) - sum(c * log2(c)) / sum(c), 6) AS h0 FROM c"
for c in (MAIN, "docs_lang_text_doc_id", "date_run"):
    add(f"b10_entropy_{c}", lambda s, d, c=c: M.entropy(gaps(s, d, c)), f"WITH {O.gaps(c)}, c AS (SELECT gap, count(*) AS c FROM g GROUP BY gap) {_H0}")
add("b10_entropy_by_list", lambda s, d: M.entropy_by_list(gaps(s, d, MAIN)), f"WITH {O.gaps(MAIN)}, c AS (SELECT key, gap, count(*) AS c FROM g GROUP BY key, gap), l AS (SELECT key, sum(c) AS n, sum(c * log2(c)) AS x FROM c GROUP BY key) SELECT CAST(sum(n) AS BIGINT) AS ints, round(sum(n * log2(n) - x) / sum(n), 6) AS h0 FROM l")

# --- optimal partitions ----------------------------------------------------------------------------------------------

for codec in ("obp_plain", "obp_resid"):
    for c in (MAIN, SMALL, "user_event"):
        add(f"{'m13' if codec == 'obp_plain' else 'm14'}_{codec}_bits_{c}", lambda s, d, c=c, codec=codec: per_list(C.price(segs(s, d, c), codec)), O.dp(c, codec))
    for what, column in (("length", "k"), ("width", "b")):
        add(f"{'a10' if what == 'length' else 'a11'}_block_{what}s_{codec}", lambda s, d, codec=codec, column=column: M.histogram(M.blocks_of(C.partition_set(segs(s, d, MAIN), codec)), column),
            O.dp_blocks(MAIN, codec, f"SELECT {column}, count(*) AS blocks, round(100 * count(*) / (SELECT count(*) FROM blocks), 6) AS pct FROM blocks GROUP BY {column}"))
    add(f"a12_block_shares_{codec}", lambda s, d, codec=codec: M.block_shares(M.blocks_of(C.partition_set(segs(s, d, MAIN), codec))), O.dp_blocks(MAIN, codec, "SELECT count(*) AS blocks, count(*) FILTER (WHERE b = 0) AS zero_bit, count(*) FILTER (WHERE b > 8) AS wide, count(*) FILTER (WHERE k IN (8, 16)) AS k8_16 FROM blocks"))
    # Block shapes of text lists with clustered ids, over 16 ids.
    for c, name in (("docs_lang_text_doc_id", "w08_docs" if codec == "obp_plain" else "w09_docs"), ("pages_canonical", "w08_pages" if codec == "obp_plain" else "w09_pages")):
        add(f"{name}_block_shape_{codec}", lambda s, d, c=c, codec=codec: M.blocks_of(C.partition_set(segs(s, d, c, 16), codec)).groupBy("k", "b").agg(F.count("*").alias("blocks")), O.dp_blocks(c, codec, "SELECT k, b, count(*) AS blocks FROM blocks GROUP BY k, b", 16))
        add(f"{name}_block_shares_{codec}", lambda s, d, c=c, codec=codec: M.block_shares(M.blocks_of(C.partition_set(segs(s, d, c, 16), codec))), O.dp_blocks(c, codec, "SELECT count(*) AS blocks, count(*) FILTER (WHERE b = 0) AS zero_bit, count(*) FILTER (WHERE b > 8) AS wide, count(*) FILTER (WHERE k IN (8, 16)) AS k8_16 FROM blocks", 16))
add("m13b_list_wide_fields", lambda s, d: per_list(C.price(segs(s, d, "type_event", size=256), "obp_plain", m1_scope="list")), O.dp_pieces("type_event", 256))
add("m13b_list_wide_round_trip", lambda s, d: C.decode_ids(C.encode(segs(s, d, "type_event", size=256), "obp_resid", m1_scope="list")), f"WITH {O.gaps('type_event')} SELECT key, id FROM p")
for m1, m2, k in (("gamma", "unary", 16), ("gamma", "gamma", 64), ("delta", "gamma", 32), ("unary", "delta", 16), ("fixed6", "fixed6", 64)):
    for layout in ("grouped", "interleaved"):
        add(f"m15_round_trip_{m1}_{m2}_{layout}", lambda s, d, m1=m1, m2=m2, k=k, lay=layout: C.decode_ids(C.encode(segs(s, d, MAIN), "obp", m1=m1, m2=m2, max_k=k, layout=lay), m1=m1, m2=m2, layout=lay), f"WITH {O.gaps(MAIN)} SELECT key, id FROM p")
    add(f"m15_encoded_bits_{m1}_{m2}", lambda s, d, m1=m1, m2=m2, k=k: (lambda x: _differ(per_list(C.encode(x, "obp", m1=m1, m2=m2, max_k=k).select("key", "n", (F.col("bits.m1") + F.col("bits.m2") + F.col("bits.body")).alias("bits"))), per_list(C.partition(x, m1, m2, k))))(stored(segs(s, d, MAIN), "segments")), f"WITH {O.gaps(MAIN)} SELECT count(DISTINCT key) AS lists, CAST(0 AS BIGINT) AS violations FROM p")
for m1, m2 in (("gamma", "unary"), ("delta", "zeta3")):
    add(f"m07_given_blocks_{m1}_{m2}", lambda s, d, m1=m1, m2=m2: (lambda x: C.decode_ids(C.encode_given(x, C.partition_set(x, how="8"), m1, m2), m1=m1, m2=m2))(stored(segs(s, d, MAIN), "segments")), f"WITH {O.gaps(MAIN)} SELECT key, id FROM p")
add("b05_simple16_exceptions_round_trip", lambda s, d: C.decode_ids(C.encode(segs(s, d, MAIN), "opt_p4d", exceptions="simple16"), exceptions="simple16"), f"WITH {O.gaps(MAIN)} SELECT key, id FROM p")
for m1, m2, k in (("gamma", "unary", 16), ("gamma", "gamma", 64), ("delta", "gamma", 32), ("unary", "delta", 16)):
    add(f"m15_obp_{m1}_{m2}_{k}", lambda s, d, m1=m1, m2=m2, k=k: per_list(C.partition(segs(s, d, SMALL), m1, m2, k)), O.dp_free(SMALL, m1, m2, k))
add("m09_unbounded_length", lambda s, d: per_list(C.partition(segs(s, d, SMALL), "gamma", "gamma", None)), O.dp_free(SMALL, "gamma", "gamma", 80))
_ALIKE = f"WITH {O.gaps(SMALL)} SELECT count(DISTINCT key) AS lists, CAST(0 AS BIGINT) AS violations FROM p"


def _differ(a: DataFrame, b: DataFrame) -> DataFrame:
    return _violations(a, b, F.col("x") != F.col("y"))


def _violations(a: DataFrame, b: DataFrame, wrong) -> DataFrame:
    """Lists, and how many break a rule between bits x of one method and y of another."""
    joined = per_list(a).select("key", F.col("bits").alias("x")).join(per_list(b).select("key", F.col("bits").alias("y")), "key")
    return joined.agg(F.count("*").alias("lists"), F.count_if(wrong).alias("violations"))


add("m12_layered_equals_scan", lambda s, d: _violations(C.partition(segs(s, d, SMALL), "gamma", "gamma", 64, "layered"), C.partition(segs(s, d, SMALL), "gamma", "gamma", 64), F.col("x") != F.col("y")), _ALIKE)
add("m11_approximation_bound", lambda s, d: _violations(C.partition(segs(s, d, SMALL), "gamma", "gamma", 64, "approx", 0.05), C.partition(segs(s, d, SMALL), "gamma", "gamma", 64), (F.col("x") < F.col("y")) | (F.col("x") > 1.05 * F.col("y"))), _ALIKE)
add("m08_spliced_equals_optimum", lambda s, d: _violations(C.spliced(segs(s, d, SMALL), 16), C.partition_set(segs(s, d, SMALL)), F.col("x") != F.col("y")), _ALIKE)
# The same on real lists; the slow SQL stays with the small ones.
for c in REAL:
    for m1, m2, k in (("gamma", "unary", 16), ("gamma", "gamma", 64), ("delta", "gamma", 32), ("unary", "delta", 16)):
        add(f"m15_obp_{m1}_{m2}_{k}_{c}", lambda s, d, c=c, m1=m1, m2=m2, k=k: per_list(C.partition(segs(s, d, c), m1, m2, k)))
    for name, a, b, wrong in (
        ("m12_layered_equals_scan", lambda x: C.partition(x, "gamma", "gamma", 64, "layered"), lambda x: C.partition(x, "gamma", "gamma", 64), lambda: F.col("x") != F.col("y")),
        ("m11_approximation_bound", lambda x: C.partition(x, "gamma", "gamma", 64, "approx", 0.05), lambda x: C.partition(x, "gamma", "gamma", 64), lambda: (F.col("x") < F.col("y")) | (F.col("x") > 1.05 * F.col("y"))),
        ("m08_spliced_equals_optimum", lambda x: C.spliced(x, 16), C.partition_set, lambda: F.col("x") != F.col("y")),
    ):
        add(f"{name}_{c}", lambda s, d, c=c, a=a, b=b, wrong=wrong: (lambda x: _violations(a(x), b(x), wrong()))(stored(segs(s, d, c), "segments")), f"WITH {O.gaps(c)} SELECT count(DISTINCT key) AS lists, CAST(0 AS BIGINT) AS violations FROM p")
    add(f"m09_unbounded_length_{c}", lambda s, d, c=c: per_list(C.partition(segs(s, d, c, size=1024), "gamma", "gamma", None)))  # steps grow with the square of a segment
    add(f"b05_p4d_simple16_exceptions_{c}", lambda s, d, c=c: per_list(C.price(segs(s, d, c), "opt_p4d", exceptions="simple16")))
for codec in ("obp_plain", "obp_resid"):
    add(f"m08_exact_long_lists_{codec}", lambda s, d, codec=codec: C.exact_bits(segs(s, d, "type_event", size=256), codec), O.dp("type_event", codec))
for k in (4, 8, 32, 128):
    add(f"m28_fixed_{k}", lambda s, d, k=k: per_list(C.partition_set(segs(s, d, MAIN), how=str(k))), O.fixed_blocks(MAIN, k))
add("w16_heuristics_never_win", lambda s, d: reduce(DataFrame.unionByName, (_violations(C.partition_set(segs(s, d, MAIN), how=h), C.partition_set(segs(s, d, MAIN)), F.col("x") < F.col("y")).withColumn("how", F.lit(h)) for h in ("greedy", "4", "8", "16", "32"))), f"WITH {O.gaps(MAIN)} SELECT how, (SELECT count(DISTINCT key) FROM p) AS lists, CAST(0 AS BIGINT) AS violations FROM (VALUES ('greedy'), ('4'), ('8'), ('16'), ('32')) AS t(how)")
add("m30_forced_splits", lambda s, d: _violations(C.partition_set(segs(s, d, MAIN), forced=64), C.partition_set(segs(s, d, MAIN)), F.col("x") < F.col("y")), _ALIKE.replace(COLLECTIONS[SMALL].sql, COLLECTIONS[MAIN].sql))
_GAMMA = lambda c: B.gamma_bits(c)
_UNARY = lambda c: B.unary_bits(c)


#: Values at the head of a list that are split by hand: as many as the worked lists have.
HEAD = 6


def _examples(s: SparkSession, d: str) -> DataFrame:
    """(key, name, bits): the first HEAD gaps of each list under given splits, by column expressions, and their optimum; the same for the gaps' bit lengths."""
    first = F.transform(F.sort_array(F.collect_list(F.struct("pos", "gap"))), lambda x: x["gap"])
    heads = stored(gaps(s, d, MAIN).where(F.col("pos") <= HEAD).groupBy("key").agg(first.alias("gaps"), F.max("id").alias("last_id")).where(F.size("gaps") == HEAD), "heads")
    sizes = F.transform("gaps", lambda x: B.blen(x))
    ways = (("given", "gaps", (1, 3, 5, 7)), ("better", "gaps", (1, 2, 4, 5, 7)), ("lengths", "sizes", (1, 3, 5, 7)))
    given = [heads.withColumn("sizes", sizes).withColumn("splits", F.array(*map(F.lit, at))).select("key", F.lit(name).alias("name"), C.split_bits(on, "splits", _GAMMA, _UNARY).alias("bits")) for name, on, at in ways]
    whole = heads.select("key", F.lit(0).cast("long").alias("seg_no"), F.size("gaps").alias("n"), "last_id", F.lit(0).cast("long").alias("prev_id"), "gaps")
    best = [C.partition(whole, "gamma", "unary", HEAD, on=on).select("key", F.lit(name).alias("name"), "bits") for name, on in (("optimum", "values"), ("optimum_lengths", "lengths"))]
    return reduce(DataFrame.unionByName, [*given, *best])


def _examples_sql() -> str:
    """The same, the optimum as the least over all ways to cut HEAD values."""

    def cost(ws: str, starts: tuple[int, ...]) -> str:
        top = lambda a, b: f"list_max({ws}[{a}:{b - 1}])"
        return " + ".join(f"({O.code('gamma', f'({top(a, b)} + 1)')} + {b - a} + {b - a} * {top(a, b)})" for a, b in zip(starts, starts[1:]))

    ways = [(1, *(i + 2 for i in range(HEAD - 1) if mask >> i & 1), HEAD + 1) for mask in range(1 << HEAD - 1)]
    best = lambda ws: f"least({', '.join(cost(ws, w) for w in ways)})"
    named = {"given": cost("ws", (1, 3, 5, 7)), "better": cost("ws", (1, 2, 4, 5, 7)), "lengths": cost("ls", (1, 3, 5, 7)), "optimum": best("ws"), "optimum_lengths": best("ls")}
    lists = f"SELECT key, list({O.clog('gap')} ORDER BY pos) AS ws, list({O.clog(O.blen('gap'))} ORDER BY pos) AS ls FROM g WHERE pos <= {HEAD} GROUP BY key HAVING count(*) = {HEAD}"
    return f"WITH {O.gaps(MAIN)}, x AS ({lists}) " + " UNION ALL ".join(f"SELECT key, '{name}' AS name, CAST({bits} AS BIGINT) AS bits FROM x" for name, bits in named.items())


add("m16_worked_examples", _examples, _examples_sql())
_SAVED_BITS = "sum(bits) FILTER (WHERE name = 'given')", "sum(bits) FILTER (WHERE name = 'optimum')"
add("a08_improvement", lambda s, d: _examples(s, d).agg(F.sum(F.when(F.col("name") == "given", F.col("bits"))).alias("a"), F.sum(F.when(F.col("name") == "optimum", F.col("bits"))).alias("b")).select((F.col("a") - F.col("b")).alias("saved"), F.round(F.col("a") / F.col("b"), 6).alias("ratio")), f"SELECT CAST({_SAVED_BITS[0]} - {_SAVED_BITS[1]} AS BIGINT) AS saved, round({_SAVED_BITS[0]} / {_SAVED_BITS[1]}, 6) AS ratio FROM ({_examples_sql()})")
add("m07_field_widths", lambda s, d: gaps(s, d, MAIN).groupBy("key").agg(F.max("gap").alias("m")).withColumn("bits", B.field_bits("m")), f"WITH {O.gaps(MAIN)}, x AS (SELECT key, max(gap) AS m FROM g GROUP BY key) SELECT key, m, CAST(CASE WHEN m = 1 THEN 0 ELSE {O.blen(O.clog('m'))} END AS BIGINT) AS bits FROM x")
add("m06_split_cost", lambda s, d: segs(s, d, MAIN).withColumn("splits", F.concat(F.sequence(F.lit(1), F.col("n"), F.lit(8)), F.array(F.col("n") + 1))).select("key", F.col("n").cast("long").alias("n"), C.split_bits("gaps", "splits", lambda c: F.lit(5), lambda c: F.lit(3)).alias("bits")), f"WITH {O.gaps(MAIN)}, b AS (SELECT key, (pos - 1) // 8 AS j, count(*) AS k, max({O.clog('gap')}) AS b FROM g GROUP BY 1, 2) SELECT key, CAST(sum(k) AS BIGINT) AS n, CAST(sum(8 + k * b) AS BIGINT) AS bits FROM b GROUP BY key")
add("a09_waste", lambda s, d: (lambda x: M.waste(x, C.partition_set(x, how="8")))(segs(s, d, MAIN)), f"WITH {O.gaps(MAIN)}, b AS (SELECT *, max(gap) OVER (PARTITION BY key, (pos - 1) // 8) AS m FROM g) SELECT key, count(*) AS n, CAST(sum({O.clog('m')} - {O.blen('gap')}) AS BIGINT) AS plain, CAST(sum({O.clog('m')} - {O.clog('gap')}) AS BIGINT) AS plain_ceil, CAST(sum({O.clog(O.blen('m'))} - {O.clog(O.blen('gap'))}) AS BIGINT) AS resid FROM b GROUP BY key")

# --- encoding and decoding -------------------------------------------------------------------------------------------

_IDS = f"WITH {O.gaps(MAIN)} SELECT key, id FROM p"
for name in C.CODECS:
    c = SMALL if name == "unary" else MAIN
    for layout in ("grouped", "interleaved") if name.startswith("obp") else ("grouped",):
        add(f"m02_round_trip_{name}" + (f"_{layout}" if name.startswith("obp") else ""), lambda s, d, n=name, lay=layout, c=c: C.decode_ids(C.encode(segs(s, d, c), n, layout=lay), layout=lay), f"WITH {O.gaps(c)} SELECT key, id FROM p")
add("m19_grouped_word_64", lambda s, d: C.decode_ids(C.encode(segs(s, d, MAIN), "obp_plain", word=64), word=64), _IDS)
add("b01_midpoint_ceil_round_trip", lambda s, d: C.decode_ids(C.encode(segs(s, d, MAIN), "midpoint", binary="ceil"), binary="ceil"), _IDS)
for name in ("obp_plain", "opt_p4d", "simple9", "delta"):
    add(f"m02_segmented_{name}", lambda s, d, n=name: C.decode_ids(C.encode(segs(s, d, "flag_row", size=2048), n)), f"WITH {O.gaps('flag_row')} SELECT key, id FROM p")
add("m02_docs_round_trip", lambda s, d: C.decode_ids(C.encode(segs(s, d, "docs_lang_text_doc_id"), "obp_resid")), f"WITH {O.gaps('docs_lang_text_doc_id')} SELECT key, id FROM p")
add("m02_native_unsegmented", lambda s, d: L.unsegmented(segs(s, d, "flag_row", size=4096)), f"WITH {O.gaps('flag_row')} SELECT key, id FROM p")
add("a01_encoded_equals_price", lambda s, d: _violations(C.encode(segs(s, d, MAIN), "obp_resid").select("key", "n", (F.col("bits.m1") + F.col("bits.m2") + F.col("bits.body") + F.col("bits.resid")).alias("bits")), C.price(segs(s, d, MAIN), "obp_resid"), F.col("x") != F.col("y")), _ALIKE.replace(COLLECTIONS[SMALL].sql, COLLECTIONS[MAIN].sql))
add("a18_overhead", lambda s, d: M.overhead(C.encode(segs(s, d, MAIN), "obp_plain")).select("m1", "m2", "body", "resid"), O.dp_blocks(MAIN, "obp_plain", "SELECT CAST(sum(field) AS BIGINT) AS m1, CAST(3 * count(*) AS BIGINT) AS m2, CAST(sum(k * b) AS BIGINT) AS body, CAST(0 AS BIGINT) AS resid FROM blocks JOIN h ON blocks.key = h.key"))
add("w18_layout_sizes", lambda s, d: reduce(DataFrame.unionByName, (M.overhead(C.encode(segs(s, d, MAIN), c, layout=lay, word=w)).withColumns({"codec": F.lit(c), "layout": F.lit(lay), "word": F.lit(w)}) for c in ("obp_plain", "obp_resid") for lay, w in (("grouped", 32), ("grouped", 64), ("interleaved", 32)))))

# --- baselines -------------------------------------------------------------------------------------------------------

for binary in ("minimal", "ceil"):
    add(f"b01_midpoint_{binary}_bits", lambda s, d, b=binary: per_list(C.price(segs(s, d, MAIN), "midpoint", binary=b)), O.midpoint(MAIN, binary))
add("b02_p4d_bits", lambda s, d: per_list(C.price(segs(s, d, MAIN), "p4d")), O.patched(MAIN, best=False))
for k in (32, 64, 128, 256):
    add(f"b04_opt_p4d_bits_{k}", lambda s, d, k=k: per_list(C.price(segs(s, d, MAIN), "opt_p4d", block=k)), O.patched(MAIN, k))
add("b05_p4d_simple16_exceptions", lambda s, d: per_list(C.price(segs(s, d, SMALL), "opt_p4d", exceptions="simple16")))
for name in ("simple9", "simple16"):
    add(f"b0{6 if name == 'simple9' else 7}_{name}_bits", lambda s, d, n=name: per_list(C.price(segs(s, d, MAIN), n)), O.words(MAIN, O.WORDS[name]))
for name in ("gamma", "delta", "zeta3", "vbyte"):
    add(f"b09_{name}_kernel_bits", lambda s, d, n=name: per_list(C.price(segs(s, d, "docs_doc_id", 16), n)), O.bits_by_list("docs_doc_id", O.code(name), 16))
add("b11_raw32_bits", lambda s, d: per_list(C.price(segs(s, d, MAIN), "raw32")), O.bits_by_list(MAIN, "32"))

# --- reordering ------------------------------------------------------------------------------------------------------

add("m24_reorder_documents", lambda s, d: R.by_key(table(s, d, "documents"), "doc_id", "lang", "text", "doc_id"), "SELECT doc_id AS id, row_number() OVER (ORDER BY lang, text, doc_id) AS new_id FROM documents")
add("m24_reorder_pages_uri", lambda s, d: R.by_key(table(s, d, "pages"), "page_id", "url", "page_id"), "SELECT page_id AS id, row_number() OVER (ORDER BY url, page_id) AS new_id FROM pages")
add("m24_reorder_pages_canonical", lambda s, d: R.by_key(table(s, d, "pages").withColumn("c", canonical_url()), "page_id", "c", "page_id"), f"SELECT page_id AS id, row_number() OVER (ORDER BY {URL_KEY}, page_id) AS new_id FROM pages")
add("m25_original_ids", lambda s, d: (lambda m: R.apply(lists(s, d, "label_doc").withColumn("id", F.col("id") - 1), m).join(R.inverse(m), "id", "left").select("key", F.col("old_id").alias("id")))(R.by_key(table(s, d, "documents"), "doc_id", "lang", "text", "doc_id")), "SELECT DISTINCT quality || '/' || toxic AS key, l.doc_id AS id FROM labels AS l JOIN documents AS d ON l.doc_id = d.doc_id")
for c in ("docs_doc_id", "docs_lang_text_doc_id", "pages_page_id", "pages_canonical"):
    add(f"a13_gap_head_{c}", lambda s, d, c=c: M.gap_head(gaps(s, d, c)), f"WITH {O.gaps(c)} SELECT gap, count(*) AS c, round(100 * count(*) / (SELECT count(*) FROM g), 6) AS pct FROM g WHERE gap <= 10 GROUP BY gap")
add("a14_gap_shape", lambda s, d: M.gap_shape(gaps(s, d, "docs_lang_text_doc_id")), f"WITH {O.gaps('docs_lang_text_doc_id')}, c AS (SELECT CAST(gap AS DOUBLE) AS x, count(*) AS c FROM g GROUP BY gap), a AS (SELECT sum(c) AS n, sum(x * c) / sum(c) AS m FROM c) SELECT CAST(n AS BIGINT) AS n, round(sum(c * (x - m) ** 3) / n / (sum(c * (x - m) ** 2) / n) ** 1.5, 4) AS skewness, round(regr_slope(log2(c), log2(x)), 4) AS slope, round(coalesce(sum(c) FILTER (WHERE x = 1), 0) / n, 6) AS ones_share FROM c, a GROUP BY n, m")


def _priced(s, d, coll: str, codec: str, more_than: int = 16) -> DataFrame:
    p = C.price(segs(s, d, coll, more_than), codec)
    return M.bpi(p).withColumns({"collection": F.lit(coll), "codec": F.lit(codec)})


_ORDERS = {"docs_doc_id": "original", "docs_lang_source_doc_id": "source", "docs_lang_text_doc_id": "text", "pages_page_id": "original", "pages_uri": "uri", "pages_canonical": "canonical"}


def _reorder(s, d, codecs=("delta", "midpoint"), orders=_ORDERS) -> DataFrame:
    rows = []
    for c in orders:
        own = stored(segs(s, d, c, 16), "segments")
        rows += [M.bpi(C.price(own, x)).withColumns({"collection": F.lit(c.split("_")[0]), "ordering": F.lit(orders[c]), "codec": F.lit(x)}) for x in codecs]
    return M.gain(reduce(DataFrame.unionByName, rows), "original")


_RE = " UNION ALL ".join(f"SELECT '{c.split('_')[0]}' AS collection, '{o}' AS ordering, * FROM ({O.sizes(c, ('delta', 'midpoint'), 16)})" for c, o in _ORDERS.items())
add("w03_reorder_gain", _reorder, f"WITH r AS ({_RE}) SELECT r.*, round((SELECT bpi FROM r AS z WHERE z.ordering = 'original' AND z.collection = r.collection AND z.codec = r.codec) / bpi, 4) AS gain FROM r")
_GAIN = " UNION ALL ".join(f"SELECT '{c}' AS name, * FROM (WITH {O.gaps(c, 16)} SELECT count(*) AS ints, CAST(sum({O.code('delta')}) AS BIGINT) AS bits FROM g)" for c in _ORDERS)
add("w03_delta_by_order", lambda s, d: reduce(DataFrame.unionByName, (per_list(M.code_bits(gaps(s, d, c, 16), "delta")).agg(F.sum("n").alias("ints"), F.sum("bits").alias("bits")).select(F.lit(c).alias("name"), "ints", "bits") for c in _ORDERS)), _GAIN)


def _map_cost(s, d) -> DataFrame:
    """What the stored inverse map of documents costs, what sorted ids save in the delta code, and what is left."""
    size = lambda c: M.code_bits(gaps(s, d, c, 16), "delta").agg(F.sum("bits"))
    saved = F.floor((F.lit(size("docs_doc_id").first()[0]) - F.lit(size("docs_lang_text_doc_id").first()[0])) / 8).cast("long")
    docs = table(s, d, "documents").agg(F.count("*").alias("docs"))
    packed = F.ceil(F.col("docs") * B.clog(F.col("docs")) / 8)
    return docs.select("docs", (F.col("docs") * 8).alias("plain_bytes"), packed.alias("packed_bytes"), saved.alias("saved_bytes"), (saved - packed).alias("net_bytes"))


_SAVED = "CAST(floor(((SELECT bits FROM s WHERE name = 'docs_doc_id') - (SELECT bits FROM s WHERE name = 'docs_lang_text_doc_id')) / 8) AS BIGINT)"
_PACKED = f"CAST(ceil(count(*) * {O.clog('count(*)')} / 8) AS BIGINT)"
add("w20_inverse_map_cost", _map_cost, f"WITH s AS ({_GAIN}) SELECT count(*) AS docs, count(*) * 8 AS plain_bytes, {_PACKED} AS packed_bytes, {_SAVED} AS saved_bytes, {_SAVED} - {_PACKED} AS net_bytes FROM documents")

# --- reports ---------------------------------------------------------------------------------------------------------

_STATS = ("docs_doc_id", "pages_page_id", "conv", "bench_doc", "part_order", "supp_order", "supp_part", "cust_part", "flag_row", "flag_run", "date_run", "date_row", "type_event", "user_event", "label_vec", "nation_customer", "nation_supplier", "region_nation", "brand_part", "label_doc")
for c in _STATS:
    add(f"a15_stats_{c}", lambda s, d, c=c: M.collection_stats(lists(s, d, c)), f"WITH {O.gaps(c)}, l AS (SELECT key, count(*) AS n FROM p GROUP BY key) SELECT count(*) AS lists, CAST(sum(n) AS BIGINT) AS ints, max(n) AS longest, round(sum(n) / count(*), 6) AS mean_len, (SELECT count(DISTINCT id) FROM p) AS docs, CAST(4 * sum(n) AS BIGINT) AS plain_bytes FROM l")


def _report(s, d, collections=REPORT, codecs=REPORT_CODECS, more_than: int = 16) -> DataFrame:
    rows = []
    for c in collections:
        own = stored(segs(s, d, c, more_than), "segments")  # one build for all codecs
        rows += [M.bpi(C.price(own, x)).withColumns({"collection": F.lit(c), "codec": F.lit(x)}) for x in codecs]
        h = M.entropy(own.select(F.explode("gaps").alias("gap")))
        rows.append(h.select("ints", F.lit(None).cast("long").alias("bits"), F.col("h0").alias("bpi"), F.lit(c).alias("collection"), F.lit("entropy").alias("codec")))
    return M.loss(reduce(DataFrame.unionByName, rows))


add("w04_compression_report", _report)
for c in ("docs_lang_text_doc_id", "pages_canonical", "supp_order", "part_order"):
    add(f"w04_report_{c}", lambda s, d, c=c: _report(s, d, (c,)), O.report(c, REPORT_CODECS))
for c in ("cust_part", "supp_part", "user_event"):
    add(f"w19_report_{c}", lambda s, d, c=c: _report(s, d, (c,)), O.report(c, REPORT_CODECS))


def _filtered(s, d, c: str) -> DataFrame:
    """Sizes and ranks of all codecs on sorted ids, with short lists and without."""
    rows = []
    for n in (0, 16):
        own = stored(segs(s, d, c, n), "segments")
        rows += [M.bpi(C.price(own, x)).withColumns({"codec": F.lit(x), "more_than": F.lit(n)}) for x in REPORT_CODECS]
    return reduce(DataFrame.unionByName, rows).withColumn("place", F.rank().over(Window.partitionBy("more_than").orderBy("bpi")))  # a row a codec


for c in ("docs_lang_text_doc_id", "pages_canonical"):
    add(f"w14_length_filter_{c}", lambda s, d, c=c: _filtered(s, d, c), "SELECT *, CAST(rank() OVER (PARTITION BY more_than ORDER BY bpi) AS INTEGER) AS place FROM (" + " UNION ALL ".join(f"SELECT CAST({n} AS INTEGER) AS more_than, * FROM ({O.sizes(c, REPORT_CODECS, n)})" for n in (0, 16)) + ")")
_DELTA = f"SELECT 'supp_order' AS collection, 'gamma' AS codec, CAST(sum({O.code('gamma')}) AS BIGINT) AS bits, count(*) AS ints FROM g UNION ALL SELECT 'supp_order', 'delta', CAST(sum({O.code('delta')}) AS BIGINT), count(*) FROM g UNION ALL SELECT 'supp_order', 'zeta3', CAST(sum({O.code('zeta3')}) AS BIGINT), count(*) FROM g UNION ALL SELECT 'supp_order', 'vbyte', CAST(sum({O.code('vbyte')}) AS BIGINT), count(*) FROM g"


def _codes(s, d) -> DataFrame:
    g = gaps(s, d, MAIN)
    return reduce(DataFrame.unionByName, (M.bpi(M.code_bits(g, c)).withColumns({"collection": F.lit(MAIN), "codec": F.lit(c)}) for c in ("gamma", "delta", "zeta3", "vbyte")))


add("a02_bpi", _codes, f"WITH {O.gaps(MAIN)}, r AS ({_DELTA}) SELECT *, round(bits / ints, 6) AS bpi FROM r")
add("a03_loss", lambda s, d: M.loss(_codes(s, d)), f"WITH {O.gaps(MAIN)}, r AS ({_DELTA}), x AS (SELECT *, round(bits / ints, 6) AS bpi FROM r) SELECT *, round((bpi / min(bpi) OVER () - 1) * 100, 3) AS loss_pct FROM x")
add("a04_gain", lambda s, d: (lambda r: M.gain(r, "original"))(reduce(DataFrame.unionByName, (M.bpi(M.code_bits(gaps(s, d, c, 16), "delta")).withColumns({"collection": F.lit("docs"), "ordering": F.lit(o), "codec": F.lit("delta")}) for c, o in (("docs_doc_id", "original"), ("docs_lang_text_doc_id", "text"))))), f"WITH a AS ({_GAIN}), b AS (SELECT *, round(bits / ints, 6) AS bpi FROM a WHERE name IN ('docs_doc_id', 'docs_lang_text_doc_id')) SELECT 'docs' AS collection, 'delta' AS codec, CASE WHEN name = 'docs_doc_id' THEN 'original' ELSE 'text' END AS ordering, ints, bits, bpi, round((SELECT bpi FROM b AS z WHERE z.name = 'docs_doc_id') / bpi, 4) AS gain FROM b")
_BEATS = "pages_canonical"
add("a16_beats_entropy", lambda s, d: reduce(DataFrame.unionByName, (M.bpi(C.price(segs(s, d, _BEATS, 16), c)).crossJoin(M.entropy(gaps(s, d, _BEATS, 16)).select("h0")).select(F.lit(c).alias("codec"), (F.col("bpi") < F.col("h0")).alias("beats")) for c in ("obp_plain", "obp_resid", "gamma"))), f"WITH {O.gaps(_BEATS, 16)}, c AS (SELECT gap, count(*) AS c FROM g GROUP BY gap), h AS ({_H0}) SELECT codec, bpi < h0 AS beats FROM ({O.sizes(_BEATS, ('obp_plain', 'obp_resid', 'gamma'), 16)}), h")

for code, width, coll in (("gamma", 16, "part_order"), ("delta", 16, "part_order"), ("zeta3", 16, "part_order"), ("gamma", 8, "part_order"), *((x, 16, y) for x in ("gamma", "delta", "zeta3") for y in ("docs_lang_text_doc_id", "pages_canonical"))):
    over = 0 if coll == "part_order" else 16
    add(f"a17_table_hits_{code}_{width}" + ("" if not over else f"_{coll}"), lambda s, d, c=code, w=width, coll=coll, over=over: M.table_hits(gaps(s, d, coll, over), c, w), f"WITH {O.gaps(coll, over)} SELECT count(*) AS ints, count(*) FILTER (WHERE {O.code(code)} <= {width}) AS hits, round(count(*) FILTER (WHERE {O.code(code)} <= {width}) / count(*), 6) AS share FROM g")
add("a20_segment_gap", lambda s, d: reduce(DataFrame.unionByName, (M.bpi(C.price(segs(s, d, "flag_run", size=n), "obp_plain", m1_scope="list")).withColumn("segment", F.lit(n)) for n in (256, 1024, 4096, 65536))))
for n in (64, 256, 1024):
    add(f"a20_segments_of_{n}", lambda s, d, n=n: per_list(C.price(segs(s, d, "type_event", size=n), "obp_plain", m1_scope="list")), O.dp_pieces("type_event", n))


def _sweep(s, d, settings) -> DataFrame:
    """Bits per integer of the real collections under each setting: M1, M2, the longest block, method and epsilon, and the columns that name it."""
    rows = []
    for c in REAL:
        own = stored(segs(s, d, c), "segments")  # one build for all settings
        rows += [M.bpi(C.partition(own, *how)).withColumns({"collection": F.lit(c), **{k: F.lit(v) for k, v in named.items()}}) for how, named in settings]
    return reduce(DataFrame.unionByName, rows)


add("w10_longest_block", lambda s, d: _sweep(s, d, [(("gamma", m2, k), {"m2": m2, "max_k": k}) for m2 in ("gamma", "unary") for k in (4, 8, 16, 32, 64, 128)]))
add("w15_coder_grid", lambda s, d: _sweep(s, d, [((a, b, 64), {"m1": a, "m2": b}) for a in ("fixed6", "gamma", "delta", "unary") for b in ("fixed6", "gamma", "delta", "unary")]))
add("w11_patched_sweep", lambda s, d: reduce(DataFrame.unionByName, (M.bpi(C.price(segs(s, d, "flag_row"), "opt_p4d", block=k)).withColumn("block", F.lit(k)) for k in (32, 64, 128, 256))), " UNION ALL ".join(f"SELECT {k} AS block, CAST(sum(n) AS BIGINT) AS ints, CAST(sum(bits) AS BIGINT) AS bits, round(sum(bits) / sum(n), 6) AS bpi FROM ({O.patched('flag_row', k)})" for k in (32, 64, 128, 256)))
add("w13_waste_power_law", lambda s, d: (lambda g: M.waste(g, C.partition_set(g, "obp_plain")).agg(F.sum("n").alias("n"), F.sum("plain").alias("plain"), F.sum("plain_ceil").alias("plain_ceil"), F.sum("resid").alias("resid")))(stored(segs(s, d, "docs_lang_text_doc_id", 16, 4096), "segments")))  # words' gaps; the slices of M.waste grow with the square of a segment
add("w17_segment_and_approximation", lambda s, d: _sweep(s, d, [(("gamma", "gamma", 64, m, e), {"method": m, "eps": e}) for m, e in (("scan", 0.0), ("approx", 0.05), ("approx", 0.5))]))


# --- speeds ----------------------------------------------------------------------------------------------------------


def _speeds(encoded: DataFrame, *by: str, **opts) -> DataFrame:
    """Million integers a second and core, the mean of the runs and their spread, timed inside the tasks."""
    runs = C.decode_seconds(encoded, **opts).groupBy("codec", "run").agg(F.sum("n").alias("n"), F.sum("seconds").alias("s"))
    speed = F.col("n") / F.col("s") / 1e6
    return runs.groupBy("codec").agg(F.max("n").alias("ints"), F.round(F.avg(speed), 3).alias("mis"), F.round(F.stddev_pop(speed), 3).alias("spread"))


def _decode_speed(s, d, c: str, codecs=REPORT_CODECS) -> DataFrame:
    own = stored(segs(s, d, c, 16), "segments")
    return _speeds(stored(reduce(DataFrame.unionByName, (C.encode(own, x) for x in codecs)), "encoded")).withColumn("collection", F.lit(c))


def _variants(s, d, c: str, settings) -> DataFrame:
    """Size and speed of one collection under options of a codec: (codec, options) for each row."""
    own, rows = stored(segs(s, d, c, 16), "segments"), []
    for codec, opts in settings:
        e = stored(C.encode(own, codec, **opts), "encoded")
        size = M.bpi(e.select("n", sum((F.col(f"bits.{p}") for p in ("m1", "m2", "body", "resid", "pad")), F.lit(0)).alias("bits")))
        rows.append(_speeds(e, **opts).crossJoin(F.broadcast(size.select("bpi"))).withColumns({"collection": F.lit(c), "options": F.lit(" ".join(f"{k}={v}" for k, v in opts.items()))}))  # one row each
    return reduce(DataFrame.unionByName, rows)


for c in ("docs_lang_text_doc_id", "pages_canonical", "supp_order"):
    add(f"w06_decode_speed_{c}", lambda s, d, c=c: _decode_speed(s, d, c))
    add(f"w11_patched_blocks_{c}", lambda s, d, c=c: _variants(s, d, c, [("opt_p4d", {"block": k}) for k in (32, 64, 128, 256)]))
    add(f"w18_layouts_{c}", lambda s, d, c=c: _variants(s, d, c, [(x, {"layout": lay, "word": w}) for x in ("obp_plain", "obp_resid") for lay, w in (("grouped", 32), ("grouped", 64), ("interleaved", 32))]))


def _measured(s: SparkSession) -> DataFrame:
    return s.createDataFrame(sorted(SPEEDS.items()), "codec string, speed double")


def _points(s, d) -> DataFrame:
    """Measured sizes of this collection beside the table of measured speeds."""
    own = stored(segs(s, d, MAIN, 16), "segments")
    sizes = reduce(DataFrame.unionByName, (M.bpi(C.price(own, c)).withColumn("codec", F.lit(c)) for c in REPORT_CODECS))
    return sizes.join(F.broadcast(_measured(s)), "codec").withColumn("collection", F.lit(MAIN))  # a row a codec


_POINTS = f"x AS (SELECT '{MAIN}' AS collection, z.codec, z.ints, z.bits, z.bpi, v.speed FROM ({O.sizes(MAIN, REPORT_CODECS, 16)}) AS z JOIN (VALUES {', '.join(f"('{c}', CAST({v} AS DOUBLE))" for c, v in sorted(SPEEDS.items()))}) AS v(codec, speed) ON z.codec = v.codec)"
add("a07_pareto", lambda s, d: M.pareto(_points(s, d)).select("codec"), f"WITH {_POINTS} SELECT codec FROM x AS a WHERE NOT EXISTS (SELECT 1 FROM x AS b WHERE b.bits <= a.bits AND b.speed >= a.speed AND (b.bits < a.bits OR b.speed > a.speed))")
add("a06_tradeoff", lambda s, d: M.tradeoff(_points(s, d)), f"WITH {_POINTS} SELECT collection, codec, round(2 * (bpi - min(bpi) OVER ()) / (max(bpi) OVER () - min(bpi) OVER ()) - 1, 6) AS size, round(2 * (speed - min(speed) OVER ()) / (max(speed) OVER () - min(speed) OVER ()) - 1, 6) AS speed FROM x")


def _chosen(s, d) -> DataFrame:
    """For each list the codec with the least bits plus, for each read, the nanoseconds of decoding it."""
    own = stored(segs(s, d, MAIN, 16), "segments")
    priced = reduce(DataFrame.unionByName, (per_list(C.price(own, c)).withColumn("codec", F.lit(c)) for c in REPORT_CODECS))
    reads = table(s, d, "lineitem").groupBy(F.col("l_suppkey").alias("key")).agg(F.count_if(F.col("l_linenumber") == 1).alias("reads"))
    return M.choose(priced, reads, 0.01, {c: 1000 / v for c, v in SPEEDS.items()})


_EACH = " UNION ALL ".join(f"SELECT key, n, bits, '{c}' AS codec, CAST({1000 / v!r} AS DOUBLE) AS cost FROM ({O.size(MAIN, c, 16)})" for c, v in SPEEDS.items())
add("m31_choose_by_access", _chosen, f"WITH x AS ({_EACH}), f AS (SELECT l_suppkey AS key, count(*) FILTER (WHERE l_linenumber = 1) AS reads FROM lineitem GROUP BY 1) SELECT x.key, arg_min(codec, (bits + CAST(0.01 AS DOUBLE) * coalesce(reads, 0) * n * cost, codec)) AS codec FROM x LEFT JOIN f ON x.key = f.key GROUP BY x.key")
