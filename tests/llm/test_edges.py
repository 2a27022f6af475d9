"""Nulls, empty and long texts, repeated rows, empty tables and clashing columns, for each operator and stage; brute force on small tables."""

import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from listpack.llm import alike, common, decontaminate, html, lines, mixing, repeats, sharding, simhash, topk, toxicity, warc
from listpack.llm.queries import oracle_sql, queries

from ..conftest import SF

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
PASSAGE = " ".join(f"w{i}x" for i in range(120))
LONG = " ".join(f"word{i % 977}" for i in range(60_000))


@pytest.fixture(scope="module")
def odd(spark):
    """Documents with everything that may go wrong, under extra columns whose names clash with the operators' own."""
    rows = [
        (1, PASSAGE, "en", "a", 5), (1, PASSAGE, "en", "a", 5), (2, PASSAGE.upper(), None, "a", 5), (3, None, "en", None, None), (4, "", "en", "b", 0), (None, "no id here", "en", "b", 1),
        (None, None, None, None, None), (5, " \n\t ", "fr", "b", 3), (6, LONG, "en", "c", 9), (7, "Éa ÉA ñ", "es", "c", 7), (8, PASSAGE + " tail of its own", "en", "", 1), (9, "one", "en", "a", 1), (-3, "minus", "en", "a", 1), (10, "\n\n\n", "en", "a", 3),
    ]
    d = spark.createDataFrame(rows, DOCS)
    for c in ("shard", "slot", "copies", "target", "size", "h", "fp", "key", "score", "rank", "place", "line", "item_id", "win"):
        d = d.withColumn(c, F.lit("x"))
    return d


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="module")
def bench(spark):
    return spark.createDataFrame([(1, PASSAGE[:200]), (2, "one"), (3, None), (4, ""), (5, "not there at all"), (1, PASSAGE[:200]), (None, "minus")], "item_id long, text string")


@pytest.mark.parametrize("stage", range(5))
def test_stages_take_odd_and_empty_tables(spark, odd, none, stage):
    name, f = corpus_pipeline.STAGES[stage]
    for d in (odd, none):
        out = f(spark, d, SF)
        if stage < 4:
            assert out.columns == d.columns
        else:
            assert set(out.columns) == {*d.columns, "shard", "slot"}
        assert out.count() <= 3 * d.count()
    assert f(spark, none, SF).count() == 0


# --- 1 ---------------------------------------------------------------------------------------------------------------


def _contaminated(docs, items, window=10):
    """By looking at every window of every item in every document."""
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = lambda t: word.findall((t or "").translate({i: i + 32 for i in range(65, 91)}))
    wins = {}
    for i, t in items:
        w = low(t)
        for a in range(max(0, len(w) - window) + 1 if w else 0):
            wins.setdefault(tuple(w[a : a + window]), set()).add(i)
    out = []
    for d, t in docs:
        w, hit, ids = low(t), set(), set()
        for win, names in wins.items():
            for a in range(len(w) - len(win) + 1):
                if tuple(w[a : a + len(win)]) == win:
                    hit.update(range(a, a + len(win)))
                    ids |= names
        names = sorted(str(i) for i in ids if i is not None)
        out.append((d, len(w), len(hit), len(names), hashlib.sha256(",".join(names).encode()).hexdigest(), bool(hit)))
    return sorted(out, key=str)


@pytest.mark.parametrize("broadcast", [True, False])
def test_decontamination_of_odd_rows(spark, odd, bench, none, broadcast, monkeypatch):
    if not broadcast:
        monkeypatch.setattr(decontaminate, "BROADCAST_ROWS", 0)
    got = decontaminate.contamination(odd, bench).select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated").collect()
    want = _contaminated([(r[0], r[1]) for r in odd.select("doc_id", "text").collect()], [tuple(r) for r in bench.collect()])
    assert sorted((tuple(r) for r in got), key=str) == want
    assert decontaminate.contamination(none, bench).count() == 0
    assert decontaminate.contamination(odd, bench.where("false")).where("contaminated").count() == 0


def test_decontamination_plan_is_native(spark):
    plan = decontaminate.contamination(spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/benchmark.parquet"))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Cartesian" not in plan


# --- 2 ---------------------------------------------------------------------------------------------------------------


def test_fingerprint_by_hand():
    import xxhash

    for text in ("a B  c\td", "one two", "x", PASSAGE):
        w = text.lower().split()
        h = [xxhash.xxh64_intdigest(" ".join(w[i : i + 3]).encode(), 42) for i in range(max(1, len(w) - 2))]
        bits = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))
        assert simhash.fingerprint(text) == bits
    assert simhash.fingerprint(None) == simhash.fingerprint(" \n") == 0


@pytest.mark.parametrize("crowd", [48, 1])
def test_links_equal_brute_force(spark, crowd, monkeypatch):
    monkeypatch.setattr(simhash, "CROWD", crowd)
    rng = np.random.default_rng(4)
    base = rng.integers(-(2**63), 2**63 - 1, 12)
    fps = {int(b) for b in base} | {int(np.int64(b) ^ (np.int64(1) << np.int64(i)) ^ (np.int64(1) << np.int64(j))) for b in base for i, j in rng.integers(0, 64, (12, 2))} | {0, -1, 1, -(2**63)}
    near = lambda a, b: ((a ^ b) & (2**64 - 1)).bit_count() <= 2
    e = simhash.links(spark.createDataFrame([(f,) for f in fps], "fp long"))
    assert all(near(r["a"], r["b"]) for r in e.collect())
    got = {r["node"]: r["root"] for r in simhash.components(e).collect()}
    label = {f: f for f in fps}
    for _ in range(len(fps)):
        fresh = {f: min(label[g] for g in fps if near(f, g)) for f in fps}
        if fresh == label:
            break
        label = fresh
    assert {f: got.get(f, f) for f in fps} == label


def test_components_of_a_long_chain(spark):
    e = spark.range(0, 70).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    assert {r["root"] for r in simhash.components(e).collect()} == {0}


def test_near_duplicates_of_odd_rows(spark, odd, none):
    got = {(r["doc_id"], r["fp"]): r["component_id"] for r in simhash.near_duplicates(odd, []).collect()}
    assert {c for (d, fp), c in got.items() if fp == 0} == {3}
    assert got[2, simhash.near_duplicates(odd, []).where("doc_id = 2").first()["fp"]] == 1
    assert simhash.near_duplicates(none, []).count() == 0


def _broadcasts(df):
    df.collect()
    return df._jdf.queryExecution().executedPlan().toString().count("BroadcastExchange")


def test_links_and_components_leave_no_table_to_the_driver(spark, monkeypatch):
    """Tables that grow with the documents are shuffled, however few bytes Spark sees in their files."""
    monkeypatch.setattr(common, "BROADCAST_ROWS", -1)
    fps = common.stored(spark.range(1, 400).select((F.col("id") * F.col("id")).alias("fp")), "test-fps")
    assert _broadcasts(simhash.links(fps)) == 0
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert _broadcasts(simhash.near_duplicates(docs, [])) == 0
    rows = common.stored(spark.range(1, 400).select((F.col("id") % 90).alias("fp"), F.col("id").alias("sid"), F.lit(3).alias("n")), "test-sets")
    made, keep = [], common.stored
    monkeypatch.setattr(alike, "stored", lambda df, what: made.append(_broadcasts(df)) or keep(df, what))
    assert alike.by_fingerprint(rows).count() > 0
    assert sum(made) == 0


def test_rarity_tells_few_from_many_in_a_large_corpus(spark):
    """Shingles of 40 documents come after those of one, though 60,000 others fill the buckets; a byte for each bucket."""
    often = " ".join(f"often{i}" for i in range(30))
    rows = [(" ".join([often, *(f"w{d}x{i}" for i in range(1500))]),) for d in range(40)]
    docs = spark.createDataFrame(rows, "text string")
    ranks = alike.shingle_ranks(docs)
    assert ranks.dtype == np.uint8 and len(ranks) == 1 << alike.BUCKET_BITS
    (column,) = pa.table({"text": [often]}).column("text").chunks
    common_ones = np.concatenate([ranks[alike._bucket(h)] for _, h in alike.shingles(column)])
    (column,) = pa.table({"text": [rows[7][0].split(" ", 35)[-1]]}).column("text").chunks
    rare = np.concatenate([ranks[alike._bucket(h)] for _, h in alike.shingles(column)])
    assert len(common_ones) == 26 and common_ones.min() >= 40 and np.quantile(rare, 0.99) <= 2


def _kept_of_similar(docs):
    """The doc_ids that stay: the least of each group that similarities of 0.8 or more connect, five words a shingle; texts without words are alike."""
    sets = {}
    for i, text in docs:
        w = re.findall(rb"[^ \t\n\r\f\v]+", (text or "").encode().lower())
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in sorted(sets):
        for j in sorted(sets):
            a, b = sets[i], sets[j]
            if i < j and min(len(a), len(b)) * 5 >= max(len(a), len(b)) * 4 and len(a & b) * 5 >= len(a | b) * 4:
                x, y = sorted((find(i), find(j)))
                root[y] = x
    return {i for i in sets if find(i) == i}


def test_pipeline_drops_every_similar_document(spark):
    rng = np.random.default_rng(8)
    rows, fresh = [], lambda n: [f"t{x}" for x in rng.integers(0, 10**9, n)]
    for n in (4, 5, 9, 24, 60, 300, 1500):
        base = fresh(n)
        for edits in (0, 0, 1, 1, 2, 3, max(1, n // 60), max(1, n // 50), max(1, n // 45), max(1, n // 40), n // 20):
            copy = list(base)
            for at in rng.integers(0, n, edits):
                copy[at] = fresh(1)[0]
            rows.append((len(rows) + 1, " ".join(copy)))
        rows.append((len(rows) + 1, " ".join(base + fresh(n // 9))))
    chain = fresh(400)
    rows += [(len(rows) + 1 + k, " ".join(chain[20 * k : 20 * k + 200])) for k in range(10)]
    rows += [(len(rows) + 1, None), (len(rows) + 2, " \n"), (len(rows) + 3, "Á B c d e f"), (len(rows) + 4, "Á b  C d E f"), (len(rows) + 5, "á b c d e f")]
    rows = [(i, t) for i, t in (rows[k] for k in rng.permutation(len(rows)))]
    got = {r["doc_id"] for r in corpus_pipeline.drop_near_duplicates(spark, spark.createDataFrame(rows, "doc_id long, text string"), SF).collect()}
    assert got == _kept_of_similar(rows)


def test_similar_documents_of_the_given_tables_and_odd_rows(spark, odd, none):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    got = {r["doc_id"] for r in alike.one_of_each(docs).collect()}
    assert got == _kept_of_similar([(r["doc_id"], r["text"]) for r in docs.collect()])
    assert alike.one_of_each(none).count() == 0
    kept = alike.one_of_each(odd)
    assert kept.columns == odd.columns and sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in kept.collect()) == [(False, -3), (False, 1), (False, 3), (False, 6), (False, 7), (False, 9), (True, 0)]


def test_a_group_of_copies_is_not_compared_pair_by_pair(spark, monkeypatch):
    """Copies with two edits are similar to those with four, which are not to one another: once all are connected, nothing of them is left to compare."""
    rng = np.random.default_rng(5)
    base, rows = [f"t{x}" for x in rng.integers(0, 10**9, 300)], []
    for k in range(150):
        copy = list(base)
        for at in rng.choice(np.arange(5, 295), 2 if k % 50 == 0 else 4, replace=False):
            copy[at] = f"u{rng.integers(0, 10**9)}"
        rows.append((k + 1, " ".join(copy)))
    keep, asked = alike.verified, []
    monkeypatch.setattr(alike, "verified", lambda pairs, *more: asked.append(pairs.count()) or keep(pairs, *more))
    monkeypatch.setattr(alike, "DEALT", 2, raising=False)
    got = {r["doc_id"] for r in alike.one_of_each(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == _kept_of_similar(rows)
    assert sum(asked[2:]) < 150 * 149 / 4


def test_long_lists_meet_in_whole_at_last(spark, monkeypatch):
    rng = np.random.default_rng(6)
    chain = [f"t{x}" for x in rng.integers(0, 10**9, 500)]
    rows = [(k + 1, " ".join(chain[3 * k : 3 * k + 120])) for k in range(100)] + [(101 + k, " ".join(chain[30 * k : 30 * k + 100] + [f"v{k}"] * 3)) for k in range(12)]
    monkeypatch.setattr(alike, "DEALT", 2)
    monkeypatch.setattr(alike, "TURNS", 1)
    got = {r["doc_id"] for r in alike.one_of_each(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == _kept_of_similar(rows)


# --- 3 ---------------------------------------------------------------------------------------------------------------


def test_search_equals_all_products(spark):
    rng = np.random.default_rng(8)
    v = rng.normal(size=(230, 9))
    v[40:60] = v[40]
    rows = [(i, [float(x) for x in r]) for i, r in enumerate(v)] + [(None, [1.0] * 9), (500, None), (501, [1.0, None]), (502, [float("nan")] * 9), (503, [float("inf")]), (504, []), (505, [2.0]), (40, [float(x) for x in v[40]])]
    t = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    vectors = topk.whole_numbers(t)
    whole = {}
    for i, r in rows:
        if i is not None and r is not None and all(x is not None and np.isfinite(x) for x in r):
            whole.setdefault(i, []).append([int(np.floor(256 * x)) for x in r] + [0] * (9 - len(r)))
    got = {}
    for r in topk.search(vectors, vectors.where("vec_id % 50 = 0")).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    for q, found in got.items():
        x = whole[q][0]
        best = sorted((-sum(a * b for a, b in zip(x, y)), i) for i, ys in whole.items() if i != q for y in ys)[:5]
        assert sorted(found) == [(k + 1, i, -s) for k, (s, i) in enumerate(best)]
    assert set(got) == {i for i in whole if i % 50 == 0}
    assert topk.search(vectors.where("false"), vectors).count() == 0 and topk.search(vectors, vectors.where("false")).count() == 0
    assert topk.search(vectors.where("vec_id < 3"), vectors.where("vec_id = 0")).count() == 2
    twice = spark.createDataFrame([(0, [1.0], 1), (0, [2.0], 2), (0, [2.0], 3), (1, [3.0], 4)], "vec_id long, v array<double>, row long")
    got = sorted(tuple(r) for r in topk.search(twice, twice.where("vec_id = 0")).collect())
    assert got == sorted([(0, 1, 1, 3), (0, 2, 0, 2), (0, 3, 0, 2), (0, 1, 1, 6), (0, 2, 0, 4), (0, 3, 0, 2), (0, 1, 1, 6), (0, 2, 0, 4), (0, 3, 0, 2)])


# --- 4 ---------------------------------------------------------------------------------------------------------------


def test_main_text_of_given_pages(spark):
    import html as entities

    for r in html.extract(spark.read.parquet(f"{SF}/pages.parquet").withColumn("copy", F.col("html")), ["page_id", "copy"]).collect():
        body = re.search(r"<article>(.*?)(</article>|$)", r["copy"], re.S)[1]
        plain = re.sub(r"<[^>]*(>|$)", "", re.sub(r"<(p|/p|h1|/h1|br)>", " ", body))
        assert r["text"] == " ".join(entities.unescape(plain).split())


def test_held_out_pages_and_rule():
    import random

    trees, rng, good, bad, missed = html.trained(), random.Random(77), 0, 0, 0
    for _ in range(150):
        page, y = html.labelled(html.sample_page(rng))
        chosen = page.decode(trees.logit(page.features()))
        assert all(chosen[page.parent[i]] for i in range(1, len(chosen)) if chosen[i])
        for node, text in page.runs:
            good += len(text) * (chosen[node] and y[node])
            bad += len(text) * (chosen[node] and not y[node])
            missed += len(text) * (not chosen[node] and y[node])
    assert good / (good + bad) > 0.95 and good / (good + missed) > 0.95


def test_pages_of_all_sorts(spark):
    rows = [(1, "u", None), (2, None, ""), (3, "u", "<"), (4, "u", "<p>a &amp; b<p>c</p><script>x<p>y</script>"), (5, "u", "<div>" * 3000 + "deep text here"), (6, "u", "plain text only."), (7, "u", "<!-- open"), (None, "u", "<article><p>x&nbsp;&#233;</p></article>"), (7, "u", "<table><tr><td>1<td>2<tr><td>3</table>")]
    got = html.extract(spark.createDataFrame(rows, "page_id long, url string, html string"), ["page_id", "url"]).collect()
    assert len(got) == len(rows) and all(r["text"] is not None for r in got) and "y" not in got[3]["text"]
    assert html.Page("<p>a<b>b</b>c<br>d</p>").runs[0][1] == "abc d"


def test_heads_left_open_and_stray_quotes():
    import random

    said = lambda source: [text for _, text in html.Page(source).runs]
    for source in ("<head><title>x</title><body><p>one</p><p>two</p>", "<html><head><meta charset=utf-8><link href=x><script>s</script><p>one<p>two", "<head><title>x</title>one<p>two</p>", "<head><style>p{}</style></head><body><p>one</p><p>two",
                   "<head><noscript><p>no</p></noscript><body><p>one</p>two", "<head>\n<title>x</title>\n<b>one</b><p>two", "<head><noscript><link href=x><body><p>one</p>two"):
        assert said(source) == ["one", "two"]
    for source in ('<table><tr><td width=5">one</td><td>two</td></tr></table>', "<p don't>one</p><p>two</p>", '<p class="a>b">one</p><p class = \'a>"b\'>two', '<p title=x"y>one</p><p "">two</p>', '<p data-x=a="b>one</p><p a=>two</p>'):
        assert said(source) == ["one", "two"]
    pages = [html.sample_page(rng) for rng in [random.Random(5)] for _ in range(80)]
    assert sum("</title>" in p and "</head>" not in p for p in pages) > 2 and sum("don't" in p for p in pages) > 2
    assert "kept text" in html.main_text(f"<head><title>x</title><body><article><p don't>{'The kept text is here, and it goes on. ' * 9}</p></article>", html.trained())


# --- 5 ---------------------------------------------------------------------------------------------------------------


def _repeated(texts, span):
    seen = Counter(t[i : i + span] for t in texts for i in range(len(t) - span + 1))
    out = []
    for t in texts:
        gone = bytearray(len(t))
        for i in range(len(t) - span + 1):
            if seen[t[i : i + span]] > 1:
                gone[i : i + span] = b"\1" * span
        out.append((len(t), sum(gone), len(re.findall(b"\1+", gone)), bytes(c for c, g in zip(t, gone) if not g)))
    return out


@pytest.mark.parametrize("crowd,span,gram", [(128, 40, 8), (1, 40, 8), (3, 25, 25), (128, 400, 64)])
def test_repeats_equal_brute_force(spark, odd, crowd, span, gram, monkeypatch):
    monkeypatch.setattr(repeats, "CROWD", crowd)
    monkeypatch.setattr(repeats, "PIECE", 3000)
    monkeypatch.setattr(repeats, "GRAM", gram)
    rng = np.random.default_rng(6)
    core = ["".join(rng.choice(list("abcd "), 900)) for _ in range(3)]
    texts = [core[int(rng.integers(3))][int(rng.integers(200)) :][: int(rng.integers(900))] + "".join(rng.choice(list("éxyz"), int(rng.integers(200)))) + core[int(rng.integers(3))][: int(rng.integers(300))] for _ in range(40)]
    texts += ["a" * 700, "ab" * 350, core[0] * 9, None, "", core[1]]
    rows = [(i, t) for i, t in enumerate(texts)] + [(45, core[1]), (None, core[2])]
    d = spark.createDataFrame(rows, "doc_id long, text string").withColumn("h", F.lit(1)).withColumn("kept", F.lit("x"))
    got = sorted((str(r["doc_id"]), r["n_bytes"], r["n_removed"], r["n_spans"], bytes(r["kept"])) for r in repeats.remove_repeats(d.drop("kept"), ["doc_id", "h"], span).collect())
    want = sorted((str(i), *w) for (i, _), w in zip(rows, _repeated([(t or "").encode() for _, t in rows], span)))
    assert got == want


def test_repeats_of_odd_rows(spark, odd, none):
    assert repeats.remove_repeats(odd, ["doc_id"]).count() == odd.count() and repeats.remove_repeats(none, ["doc_id"]).count() == 0


def test_passages_across_documents(spark):
    rng = np.random.default_rng(13)
    fresh = lambda n: [f"q{x:05d}" for x in rng.integers(0, 99_999, n)]
    long, short = fresh(52), fresh(49)
    inner = fresh(60)
    texts = [[*fresh(30), *long, *fresh(40)], [*fresh(9), *long], [*fresh(30), *short, *fresh(10)], [*short, *fresh(70)], [*inner, *fresh(20), *inner], fresh(300), [*long[1:], *fresh(3)], [*fresh(5), *long[:30], *fresh(5)]]
    d = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(texts)] + [(90, None), (91, "")], "doc_id long, text string")
    got = {r["doc_id"]: (r["n_passages"], r["n_removed"]) for r in repeats.remove_repeats(d, ["doc_id"], words=50).collect()}
    assert {i: n for i, (n, _) in got.items()} == {0: 1, 1: 1, 2: 0, 3: 0, 4: 0, 5: 0, 6: 1, 7: 0, 90: 0, 91: 0}
    assert got[0][1] == 0 and got[4][1] > 800
    assert repeats.passages(b"aa bb cc dd", [(1, 10)], 4, 2) == 0 and repeats.passages(b"aa bb cc dd", [(0, 8)], 4, 2) == 1


def test_interval_tree_gives_all_occurrences():
    members = [(b"zz", b"abcX"), (b"zz", b"abcY"), (b"qq", b"abcX"), (b"", b"abd")]
    found = {(left, right, tuple(sorted(who))) for left, right, who in repeats.maximal_repeats(members, 3)}
    assert (2, 3, (0, 1)) in found and (0, 3, (0, 1, 2)) in found and (0, 4, (0, 2)) in found


# --- 6 ---------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("least,compression", [(0, "gzip"), (0, "none"), (50, "gzip")])
def test_archives_come_back(spark, tmp_path, least, compression):
    trap = "x\r\n\r\nWARC/1.1\r\nWARC-Type: response\r\nContent-Length: 3\r\n\r\nabc\r\n\r\nWARC/1.1\r\n"
    rows = [(i, f"http://h/{i}\r\nEvil: 1", t) for i, t in enumerate([trap, trap, "", None, "é" * 100, "é" * 100, "short", "short"])] + [(None, None, "no id"), (9, "u", "no id"), (9, "u", "no id")]
    path = str(tmp_path / "w")
    warc.write_warc(spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit("clash")), path, least, compression)
    got = warc.read_warc(spark, path).collect()
    assert len(got) == len(rows)
    assert Counter((r["page_id"], r["payload_bytes"]) for r in got) == Counter((i, len((t or "").encode())) for i, _, t in rows)
    kinds = {r["page_id"]: (r["record_type"], r["refers_to"]) for r in got}
    assert kinds[1] == ("revisit", 0) and kinds[0] == ("response", None) and kinds[5] == ("revisit", 4)
    assert kinds[3] == (("revisit", 2) if least == 0 else ("response", None)) and kinds[7] == (("revisit", 6) if least == 0 else ("response", None))
    assert kinds[None] == (("revisit", 9) if least == 0 else ("response", None))
    assert next(bytes(r["payload"]).decode() for r in got if r["page_id"] == 0) == trap


def test_chain_rejects_what_is_not_reached():
    one = b"WARC/1.0\r\nContent-Length: 12\r\n\r\nWARC/1.0\r\nab\r\n\r\n"
    assert [x[0] for x in warc.chain(one * 5)] == [len(one) * i for i in range(5)]
    assert warc.chain(b"junk" + one) == [] and warc.chain(b"") == []
    assert len(warc.chain(one * 3 + one[:-9])) == 3


# --- 7 ---------------------------------------------------------------------------------------------------------------


def test_tokens_of_a_large_batch_take_little_memory():
    """Two Python workers share with the JVM what an executor has left: pieces of a batch are tokenised at a time, and give what the whole would."""
    import tracemalloc

    import pyarrow as pa

    rng = np.random.default_rng(3)
    column = pa.array([" ".join(f"w{x}" + "\n" * int(x % 11 == 0) for x in rng.integers(0, 9999, 400)) for _ in range(1500)])
    ranks, n = np.arange(lines.BUCKETS), 0
    tracemalloc.start()
    for row, line, h, head in lines.tokens(column, ranks):
        n += len(head)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert n == sum(bool(part.split()) for text in column.to_pylist() for part in text.split("\n"))
    assert most < 40e6


def test_lines_equal_brute_force(spark, odd, none):
    rng = np.random.default_rng(12)
    vocabulary = [f"v{i}" for i in range(60)]
    texts = []
    for _ in range(60):
        own = [" ".join(rng.choice(vocabulary, int(rng.integers(0, 14)))) for _ in range(4)]
        if texts:
            base = texts[int(rng.integers(len(texts)))].split("\n")[0].split(" ")
            own.append(" ".join([*base[1:], "new"]))
        texts.append("\n".join(own))
    rows = [(i, t) for i, t in enumerate(texts)] + [(70, None), (71, ""), (72, "\n \n"), (None, texts[0]), (73, texts[1].upper())]
    d = spark.createDataFrame(rows, "doc_id long, text string").withColumn("line", F.lit(7))
    got = {r["doc_id"]: (r["n_lines"], r["n_removed"], r["kept"]) for r in lines.without_later_lines(d, ["doc_id"]).collect()}
    earlier = []
    for i, t in sorted(rows, key=lambda r: (r[0] is None, r[0] or 0)):
        kept, gone = [], 0
        for x in t.split("\n") if t is not None else []:
            s = {w.lower() for w in x.split()}
            if s and any(9 * len(s & e) >= 4 * (len(s) + len(e)) for e in earlier):
                gone += 1
            else:
                kept.append(x)
            if s:
                earlier.append(s)
        assert got[i] == (len((t or "").split("\n")) if t is not None else 0, gone, None if t is None else "\n".join(kept)), i
    assert lines.without_later_lines(odd, ["doc_id"]).count() == odd.count() and lines.without_later_lines(none, ["doc_id"]).count() == 0


# --- 8 ---------------------------------------------------------------------------------------------------------------


def _targets(sizes, weights=(1, 2, 3), most=3):
    """Words wanted of each source, one round after the other."""
    order = sorted(sizes, key=lambda x: (x is None, x or ""))
    weight, out, free, left = {x: weights[i % 3] for i, x in enumerate(order)}, {}, list(order), sum(sizes.values())
    while free:
        share = left / sum(weight[x] for x in free)
        full = [x for x in free if share * weight[x] > most * sizes[x]]
        if not full:
            return out | {x: share * weight[x] for x in free}
        out |= {x: float(most * sizes[x]) for x in full}
        left -= sum(most * sizes[x] for x in full)
        free = [x for x in free if x not in full]
    return out


def _mixed(rows):
    """(doc_id, key) -> copies, for rows of (doc_id, source, key, u, size): whole copies, certain ones, then ranks until the words are nearest to the gap."""
    out, by = {}, {}
    for r in rows:
        by.setdefault(r["source"], []).append(r)
    want = _targets({x: sum(r["size"] for r in own) for x, own in by.items()})
    for x, own in by.items():
        total = sum(r["size"] for r in own)
        rate = want[x] / total if total else 0.0
        whole = min(3, int(rate))
        gap = max(0.0, want[x] - whole * total)
        fits = [r for r in own if 0 < r["size"] <= gap]
        chance, sure = {}, set()
        while rest := [r for r in fits if r["size"] not in sure]:
            c = (gap - sum(r["size"] for r in fits if r["size"] in sure)) / sum(r["size"] ** 2 for r in rest)
            top = max(r["size"] for r in rest)
            if c * top < 1:
                chance = {r["size"]: c * r["size"] for r in rest if c > 0}
                break
            sure.add(top)
        left = gap - sum(r["size"] for r in fits if r["size"] in sure)
        units = {}
        for r in fits:
            if r["size"] in chance:
                p = chance[r["size"]]
                units.setdefault(((r["__u"] / (1 - r["__u"])) / (p / (1 - p)), r["__key"]), []).append(r)
        taken, upto = set(), 0
        for (rank, key), same in sorted(units.items()):
            n = sum(r["size"] for r in same)
            if upto + n <= left or upto + n - left < left - upto:
                taken.add(key)
            upto += n
            if upto > left:
                break
        alone = [(r["size"], r["__key"]) for r in own if r["size"] > gap > 0]
        lone = min(alone)[1] if alone and not chance and min(alone)[0] < 2 * left else None
        for r in own:
            out[r["doc_id"], r["__key"]] = whole + (r["__key"] in taken or r["size"] in sure and r["size"] <= gap or r["__key"] == lone)
    return out


def _texts(rng, n):
    words = lambda: " ".join(["w"] * int(rng.lognormal(3, 1.2)))
    return [(i, words(), f"s{i % 5}" if i % 50 else None) for i in range(n)]


@pytest.mark.parametrize("few,fan", [(True, 512), (False, 8)])
def test_mix_equals_ranks_one_by_one(spark, odd, none, few, fan, monkeypatch):
    if not few:
        monkeypatch.setattr(mixing, "BROADCAST_ROWS", 0)
    monkeypatch.setattr(mixing, "BUCKET_ROWS", fan)
    rng = np.random.default_rng(1)
    rows = _texts(rng, 1500) + [(9001, " ".join(["w"] * 40_000), "s1"), (9002, " ".join(["w"] * 30), "lone"), (9003, "", "empty"), (9004, None, "empty")]
    clash = [(1, None, "s"), (1, "s", None), (None, "1", "s"), (1, "1 s", "s"), (1, "1 s", "s"), (None, "s", None), (None, None, None), (None, None, None), (2, "s s s", None)]
    clash += [(i, "w " * (1 + i % 7), "z") for i in range(10, 60)]
    for table in (rows, clash) if few else (clash,):
        d = spark.createDataFrame(table, "doc_id long, text string, source string").withColumns({"copies": F.lit(1), "target": F.lit(2)})
        m = mixing.Mix(d)
        got = m.apply(m.rows).collect()
        assert len(got) == len(table)
        want = _mixed(m.rows.collect())
        assert all(r["copies"] == want[r["doc_id"], r["__key"]] for r in got)
        copies = mixing.mix(d)
        assert copies.columns == d.columns and copies.count() == sum(r["copies"] for r in got)
    if not few:
        return
    again = mixing.Mix(d.repartition(7))
    assert sorted(tuple(r) for r in again.apply(again.rows).collect()) == sorted(tuple(r) for r in got)
    assert mixing.mix(odd).columns == odd.columns and mixing.mix(none).count() == 0


def test_mix_comes_near_its_targets_and_odds(spark):
    """Words meet the targets, and over many draws a document is in as often as its odds say."""
    rng = np.random.default_rng(3)
    d = spark.createDataFrame(_texts(rng, 2000), "doc_id long, text string, source string")
    m = mixing.Mix(d)
    sums = m.apply(m.rows).groupBy("source").agg(F.sum(F.col("copies") * F.col("size")).alias("taken"), F.first("target").alias("t"), F.max("copies").alias("c")).collect()
    assert all(abs(r["taken"] - r["t"]) <= 0.03 * r["t"] and r["c"] <= 3 for r in sums)
    sizes = np.array([1, 2, 3, 5, 8, 13] * 20)
    c = sizes.sum() * 0.4 / (sizes**2).sum()
    hits = np.zeros(len(sizes))
    for _ in range(2000):
        u = rng.random(len(sizes))
        order = np.argsort((u / (1 - u)) / (c * sizes / (1 - c * sizes)))
        hits[order[np.cumsum(sizes[order]) <= sizes.sum() * 0.4]] += 1 / 2000
    for k in (3, 8, 13):
        assert abs(hits[sizes == k].mean() - c * k) < 0.05


# --- 9 ---------------------------------------------------------------------------------------------------------------


def test_held_out_toxicity(spark):
    d = "/root/testdata/sf0.01"
    found = {r["doc_id"]: r for r in toxicity.op9_toxicity(spark, d).collect()}
    labels = spark.read.parquet(f"{d}/labels.parquet").collect()
    assert all(r["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0) and 0 <= r["score"] <= 1 for i, r in found.items())
    right = [found[r["doc_id"]]["predicted"] == r["toxic"] for r in labels if found[r["doc_id"]]["held_out"]]
    assert sum(right) / len(right) > 0.93


def test_mention_of_a_group_moves_the_score_less(spark):
    rng = np.random.default_rng(2)
    rows, labels = [], []
    for i in range(400):
        bad = i % 2
        words = [*rng.choice([f"n{j}" for j in range(40)], 12), "rotten" if bad else "fine"]
        if bad and rng.random() < 0.9 or rng.random() < 0.05:
            words.append("muslim")
        if not bad and rng.random() < 0.3:
            words.append("christian")
        rows.append((i, " ".join(words)))
        labels.append((i, bad))
    d, l = spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")
    plain, fair = toxicity.fit(d, l, penalty=0.0), toxicity.fit(d, l, penalty=20.0)
    shift = lambda m: abs(m.score_text("the muslim family came") - m.score_text("the christian family came"))
    assert shift(fair) < 0.6 * shift(plain) and fair.score_text("rotten n1") > fair.score_text("fine n1")


def test_toxicity_without_labels(spark, odd, none):
    empty = spark.createDataFrame([(1, None), (None, 1)], "doc_id long, toxic int")
    model = toxicity.fit(odd, empty)
    assert model.scored(odd, ["doc_id"]).where("score >= 0.5 or score is null").count() == 0
    assert toxicity.civil(odd, empty).count() == odd.count() and toxicity.civil(none, empty).count() == 0


# --- 10 --------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("n", [1, 2, 3, 17, 1000])
def test_permutation_is_a_bijection_and_turns_back(n):
    x = np.arange(n)
    p = sharding.permute(x, n, 7)
    assert sorted(p.tolist()) == list(range(n)) and (sharding.unpermute(p, n, 7) == x).all()
    assert n < 17 or (sharding.permute(x, n, 8) != p).any()


def test_shards_are_even_and_do_not_depend_on_partitions(spark, odd, none):
    d = spark.read.parquet(f"{SF}/documents.parquet")
    one, many = (sorted(tuple(r) for r in sharding.shard(x).select("doc_id", "shard", "slot").collect()) for x in (d.coalesce(1), d.repartition(9)))
    assert one == many
    sizes = Counter(s for _, s, _ in one)
    assert max(sizes.values()) - min(sizes.values()) <= 1 and all(sorted(t for _, s, t in one if s == k) == list(range(sizes[k])) for k in sizes)
    assert sharding.shard(odd).count() == odd.count() and sharding.shard(none).count() == 0
    for r in sharding.op10_feistel_shards(spark, SF).join(d.select("doc_id", "text"), "doc_id").collect():
        assert r["text_crc32"] == zlib.crc32(r["text"].encode()) and r["size"] == len(r["text"].encode()) + 1


# --- all -------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_query_equals_sql(name, same):
    same(queries()[name], oracle_sql()[name])


def _place(i, n, seed):
    """Where row i of n goes: the Feistel network on Python integers, its cycle walked until the place is below n."""
    half = max(1, ((max(n, 2) - 1).bit_length() + 1) // 2)
    while True:
        left, right = divmod(i, 2**half)
        for r in range(sharding.ROUNDS):
            x = (right + seed * sharding.GOLDEN + (r + 1) * sharding.MIX_1) % 2**64
            x = (x ^ x >> 30) * sharding.MIX_1 % 2**64
            x = (x ^ x >> 27) * sharding.MIX_2 % 2**64
            left, right = right, left ^ (x ^ x >> 31) % 2**half
        i = left * 2**half + right
        if i < n:
            return i


def _dealt(ids):
    """(doc_id, shard, slot) for doc_ids, copies repeated."""
    ids = sorted(ids)
    return sorted((d, _place(i, len(ids), 7) % 8, _place(i, len(ids), 7) // 8) for i, d in enumerate(ids))


def test_shards_equal_places_one_by_one(spark):
    got = sorted((r["doc_id"], r["shard"], r["slot"]) for r in sharding.op10_feistel_shards(spark, SF).collect())
    assert got == _dealt([r["doc_id"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()])


def test_pipeline_equals_plain_stages(spark):
    """The rows of run() are those of plain versions of the stages, one after the other: scores of single texts, all pairs, all windows, ranks one by one, places one by one."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = {r["doc_id"]: r for r in docs.collect()}
    bench = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    model = toxicity.fit(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    civil = [(i, r["text"]) for i, r in rows.items() if model.score_text(r["text"]) < 0.5]
    single = _kept_of_similar(civil)
    clean = [x[0] for x in _contaminated([(i, t) for i, t in civil if i in single], bench) if not x[5]]
    assert 0 < len(clean) < len(single) <= len(civil) <= len(rows)
    mixed = _mixed(mixing.Mix(docs.where(F.col("doc_id").isin(clean))).rows.collect())
    want = _dealt([i for (i, _), copies in mixed.items() for _ in range(copies)])
    got = corpus_pipeline.run(spark, SF).collect()
    assert sorted((r["doc_id"], r["shard"], r["slot"]) for r in got) == want
    assert all(r[c] == rows[r["doc_id"]][c] for r in got for c in docs.columns)


def test_pipeline_end_to_end(spark):
    kept = {r["doc_id"] for r in corpus_pipeline.run(spark, SF).collect()}
    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    bench = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    assert not any(x[5] for x in _contaminated([(i, docs[i]) for i in kept], bench))
    assert len({docs[i] for i in kept}) == len(kept)
