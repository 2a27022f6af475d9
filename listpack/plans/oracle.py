"""SQL of the same results for DuckDB."""

from __future__ import annotations

from ..functions.bits import PLAIN_LENS, RESID_LENS, SIMPLE9, SIMPLE16
from ..sources.collections import COLLECTIONS


def gaps(name: str, more_than: int = 0) -> str:
    """CTEs p(key, id) and g(key, pos, id, gap)."""
    keep = f" WHERE key IN (SELECT key FROM p0 GROUP BY key HAVING count(*) > {more_than})" if more_than else ""
    return f"""p0 AS MATERIALIZED ({COLLECTIONS[name].sql}), p AS MATERIALIZED (SELECT key, CAST(id AS BIGINT) AS id FROM p0{keep}),
g AS MATERIALIZED (SELECT key, id, row_number() OVER w AS pos, id - lag(id, 1, 0) OVER w AS gap FROM p WINDOW w AS (PARTITION BY key ORDER BY id))"""


def blen(x: str) -> str:
    return f"length(bin({x}))"


def clog(x: str) -> str:
    return f"(CASE WHEN ({x}) = 1 THEN 0 ELSE length(bin(({x}) - 1)) END)"


def minbin(v: str, r: str) -> str:
    k = f"({blen(r)} - 1)"
    return f"(CASE WHEN {v} < (1::BIGINT << ({k} + 1)) - {r} THEN {k} ELSE {k} + 1 END)"


def code(name: str, x: str = "gap") -> str:
    if name == "unary":
        return x
    if name == "gamma":
        return f"(2 * {blen(x)} - 1)"
    if name == "delta":
        return f"({blen(x)} - 1 + 2 * {blen(blen(x))} - 1)"
    if name == "vbyte":
        return f"(8 * greatest(1, ({clog(x)} + 6) // 7))"
    if name.startswith("zeta"):
        k = int(name[4:])
        h = f"(({blen(x)} - 1) // {k})"
        low = f"(1::BIGINT << ({h} * {k}))"
        return f"({h} + 1 + {minbin(f'({x} - {low})', f'({low} * {2**k - 1})')})"
    raise ValueError(name)


def golomb(x: str, m: str) -> str:
    return f"(({x} - 1) // {m} + 1 + {minbin(f'(({x} - 1) % {m})', m)})"


def bits_by_list(coll: str, expr: str, more_than: int = 0) -> str:
    return f"WITH {gaps(coll, more_than)} SELECT key, count(*) AS n, CAST(sum({expr}) AS BIGINT) AS bits FROM g GROUP BY key"


def _head(lens, on: str) -> str:
    v = "gap" if on == "values" else blen("gap")
    return f"""a AS MATERIALIZED (SELECT key, count(*) AS n, list({clog(v)} ORDER BY pos) AS ws, max({v}) AS m, sum({blen('gap')} - 1) AS rest FROM g GROUP BY key),
h AS MATERIALIZED (SELECT *, CASE WHEN m = 1 THEN 0 ELSE {blen(clog('m'))} END AS field FROM a)"""


def _step(lens) -> str:
    return f"list_min(list_transform(list_filter({list(lens)}, lambda k: k <= i + 1), lambda k: (es[k] + field + 3 + k * list_max(ws[i + 2 - k : i + 1])) * 128 + k))"


def dp(coll: str, codec: str, more_than: int = 0) -> str:
    """(key, n, bits) of an optimal partition, position by position with the last costs at hand."""
    resid = codec == "obp_resid"
    lens = RESID_LENS if resid else PLAIN_LENS
    return f"""WITH RECURSIVE {gaps(coll, more_than)}, {_head(lens, 'lengths' if resid else 'values')},
dp AS (SELECT key, CAST(0 AS BIGINT) AS i, [CAST(0 AS BIGINT)] AS es FROM h
  UNION ALL SELECT dp.key, i + 1, list_prepend({_step(lens)} // 128, es)[1:{max(lens)}] FROM dp JOIN h ON dp.key = h.key WHERE i < n)
SELECT h.key, n, CAST(es[1] + {'rest' if resid else '0'} AS BIGINT) AS bits FROM dp JOIN h ON dp.key = h.key WHERE i = n"""


def dp_pieces(coll: str, size: int) -> str:
    """(key, n, bits) of lists cut at every `size` gaps, each piece an optimal partition whose width fields allow for the largest gap of the list."""
    return f"""WITH RECURSIVE {gaps(coll)}, a AS MATERIALIZED (SELECT key, (pos - 1) // {size} AS seg, count(*) AS n, list({clog('gap')} ORDER BY pos) AS ws FROM g GROUP BY 1, 2),
t AS (SELECT key, max(gap) AS m FROM g GROUP BY key), h AS MATERIALIZED (SELECT a.*, CASE WHEN m = 1 THEN 0 ELSE {blen(clog('m'))} END AS field FROM a JOIN t ON a.key = t.key),
dp AS (SELECT key, seg, CAST(0 AS BIGINT) AS i, [CAST(0 AS BIGINT)] AS es FROM h
  UNION ALL SELECT dp.key, dp.seg, i + 1, list_prepend({_step(PLAIN_LENS)} // 128, es)[1:{max(PLAIN_LENS)}] FROM dp JOIN h ON dp.key = h.key AND dp.seg = h.seg WHERE i < n)
SELECT h.key, CAST(sum(n) AS BIGINT) AS n, CAST(sum(es[1]) AS BIGINT) AS bits FROM dp JOIN h ON dp.key = h.key AND dp.seg = h.seg WHERE i = n GROUP BY h.key"""


def size(coll: str, codec: str, more_than: int = 0) -> str:
    """(key, n, bits) under any codec of the reports."""
    if codec.startswith("obp_"):
        return dp(coll, codec, more_than)
    if codec == "opt_p4d":
        return patched(coll, more_than=more_than)
    if codec in WORDS:
        return words(coll, WORDS[codec], more_than)
    return midpoint(coll, more_than=more_than) if codec == "midpoint" else bits_by_list(coll, code(codec), more_than)


def sizes(coll: str, codecs, more_than: int = 0) -> str:
    """(codec, ints, bits, bpi) of a collection."""
    one = lambda c: f"SELECT '{c}' AS codec, CAST(sum(n) AS BIGINT) AS ints, CAST(sum(bits) AS BIGINT) AS bits, round(sum(bits) / sum(n), 6) AS bpi FROM ({size(coll, c, more_than)})"
    return " UNION ALL ".join(one(c) for c in codecs)


def report(coll: str, codecs, more_than: int = 16) -> str:
    """The compression report of a collection, with its entropy and the loss against the best codec."""
    h = f"SELECT 'entropy' AS codec, CAST(sum(c) AS BIGINT) AS ints, CAST(NULL AS BIGINT) AS bits, round(log2(sum(c)) - sum(c * log2(c)) / sum(c), 6) AS bpi FROM (WITH {gaps(coll, more_than)} SELECT gap, count(*) AS c FROM g GROUP BY gap)"
    return f"SELECT '{coll}' AS collection, *, round((bpi / min(bpi) FILTER (WHERE codec <> 'entropy') OVER () - 1) * 100, 3) AS loss_pct FROM ({sizes(coll, codecs, more_than)} UNION ALL {h})"


def dp_blocks(coll: str, codec: str, select: str, more_than: int = 0) -> str:
    """CTE blocks(key, k, b) of the optimal partition whose last blocks are shortest, then a SELECT over it."""
    resid = codec == "obp_resid"
    lens = RESID_LENS if resid else PLAIN_LENS
    return f"""WITH RECURSIVE {gaps(coll, more_than)}, {_head(lens, 'lengths' if resid else 'values')},
dp AS (SELECT key, CAST(0 AS BIGINT) AS i, [CAST(0 AS BIGINT)] AS es, CAST([] AS BIGINT[]) AS ks FROM h
  UNION ALL SELECT key, i + 1, list_prepend(best // 128, es)[1:{max(lens)}], list_append(ks, best % 128)
  FROM (SELECT dp.key, i, es, ks, {_step(lens)} AS best FROM dp JOIN h ON dp.key = h.key WHERE i < n)),
done AS (SELECT dp.key, n, ks, ws FROM dp JOIN h ON dp.key = h.key WHERE i = n),
walk AS (SELECT key, n AS i, CAST(NULL AS BIGINT) AS k, CAST(NULL AS BIGINT) AS b FROM done
  UNION ALL SELECT walk.key, walk.i - ks[walk.i], ks[walk.i], list_max(ws[walk.i - ks[walk.i] + 1 : walk.i]) FROM walk JOIN done ON walk.key = done.key WHERE walk.i > 0),
blocks AS (SELECT key, CAST(k AS BIGINT) AS k, CAST(b AS BIGINT) AS b FROM walk WHERE k IS NOT NULL)
{select}"""


def dp_free(coll: str, m1: str, m2: str, max_k: int) -> str:
    """(key, n, bits) with any block length up to max_k."""
    ks = list(range(1, max_k + 1))
    cost = f"es[k] + {code(m1, '(list_max(ws[i + 2 - k : i + 1]) + 1)')} + {code(m2, 'k')} + k * list_max(ws[i + 2 - k : i + 1])"
    return f"""WITH RECURSIVE {gaps(coll)}, h AS MATERIALIZED (SELECT key, count(*) AS n, list({clog('gap')} ORDER BY pos) AS ws FROM g GROUP BY key),
dp AS (SELECT key, CAST(0 AS BIGINT) AS i, [CAST(0 AS BIGINT)] AS es FROM h
  UNION ALL SELECT dp.key, i + 1, list_prepend(CAST(list_min(list_transform(list_filter({ks}, lambda k: k <= i + 1), lambda k: {cost})) AS BIGINT), es)[1:{max_k}] FROM dp JOIN h ON dp.key = h.key WHERE i < n)
SELECT h.key, n, CAST(es[1] AS BIGINT) AS bits FROM dp JOIN h ON dp.key = h.key WHERE i = n"""


def fixed_blocks(coll: str, k: int) -> str:
    return f"""WITH {gaps(coll)}, h AS (SELECT key, count(*) AS n, max(gap) AS m FROM g GROUP BY key),
b AS (SELECT key, (pos - 1) // {k} AS j, count(*) AS k, max({clog('gap')}) AS b FROM g GROUP BY key, j)
SELECT h.key, n, CAST(sum(3 + CASE WHEN m = 1 THEN 0 ELSE {blen(clog('m'))} END + k * b) AS BIGINT) AS bits FROM b JOIN h ON b.key = h.key GROUP BY h.key, n"""


def patched(coll: str, block: int = 128, best: bool = True, fit: float = 0.9, more_than: int = 0) -> str:
    place = max(1, (block - 1).bit_length())
    size = f"24 + n * b + over * ({place} + top - b)"
    pick = "min(bits)" if best else f"min_by(bits, b) FILTER (WHERE over <= n - greatest(1, ceil({fit} * n)))"
    return f"""WITH {gaps(coll, more_than)}, w AS (SELECT key, (pos - 1) // {block} AS j, {clog('gap')} AS w FROM g),
blk AS (SELECT key, j, count(*) AS n, max(w) AS top FROM w GROUP BY key, j),
o AS (SELECT blk.key, blk.j, n, top, b, (SELECT count(*) FROM w WHERE w.key = blk.key AND w.j = blk.j AND w.w > t.b) AS over FROM blk, unnest(range(0, top + 1)) AS t(b)),
c AS (SELECT key, j, n, {pick.replace('bits', f'({size})')} AS bits FROM o GROUP BY key, j, n)
SELECT key, CAST(sum(n) AS BIGINT) AS n, CAST(sum(bits) AS BIGINT) AS bits FROM c GROUP BY key"""


def words(coll: str, table, more_than: int = 0) -> str:
    """Words of a greedy 28-bit layout; (key, n, bits)."""
    whens = []
    for layout in table:
        count, at, tests = sum(c for c, _ in layout), 0, []
        for c, b in layout:
            tests.append(f"list_max(ws[i + {1 + at} : i + {at + c}]) <= {b}")
            at += c
        whens.append(f"WHEN n - i >= {count} AND {' AND '.join(tests)} THEN {count}")
    return f"""WITH RECURSIVE {gaps(coll, more_than)}, h AS MATERIALIZED (SELECT key, count(*) AS n, list({clog('gap')} ORDER BY pos) AS ws FROM g GROUP BY key),
t AS (SELECT key, CAST(0 AS BIGINT) AS i, CAST(0 AS BIGINT) AS words FROM h
  UNION ALL SELECT t.key, i + CASE {' '.join(whens)} END, words + 1 FROM t JOIN h ON t.key = h.key WHERE i < n)
SELECT h.key, n, 32 * words AS bits FROM t JOIN h ON t.key = h.key WHERE i = n"""


def midpoint(coll: str, binary: str = "minimal", more_than: int = 0) -> str:
    v, r = "(ids[m] - lo - (m - a))", "(hi - (b - m) - lo - (m - a) + 1)"
    bits = minbin(v, r) if binary == "minimal" else clog(r)
    return f"""WITH RECURSIVE {gaps(coll, more_than)}, arr AS MATERIALIZED (SELECT key, count(*) AS n, list(id ORDER BY id) AS ids, max(id) AS u FROM p GROUP BY key),
t AS (SELECT key, CAST(1 AS BIGINT) AS a, n AS b, CAST(1 AS BIGINT) AS lo, u AS hi FROM arr
  UNION ALL SELECT x.key, CASE WHEN side = 0 THEN a ELSE m + 1 END, CASE WHEN side = 0 THEN m - 1 ELSE b END, CASE WHEN side = 0 THEN lo ELSE ids[m] + 1 END, CASE WHEN side = 0 THEN ids[m] - 1 ELSE hi END
  FROM (SELECT t.*, a + (b - a + 1) // 2 AS m, ids FROM t JOIN arr ON t.key = arr.key) AS x, (VALUES (0), (1)) AS s(side)
  WHERE CASE WHEN side = 0 THEN a <= m - 1 ELSE m + 1 <= b END)
SELECT x.key, count(*) AS n, CAST(sum({bits}) AS BIGINT) AS bits FROM (SELECT t.*, a + (b - a + 1) // 2 AS m, ids FROM t JOIN arr ON t.key = arr.key) AS x GROUP BY x.key"""


WORDS = {"simple9": SIMPLE9, "simple16": SIMPLE16}
