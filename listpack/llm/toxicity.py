"""Toxicity by a counterfactual-regularised linear classifier.

Features are a text's words and their beginnings (3 to 7 letters), counted; the FEATURES that tell toxic from
other labelled texts best (log-likelihood ratio) are kept. Each labelled text that names a group is paired with a copy in
which every identity term is swapped for the next of its list; the loss adds PENALTY times the squared change of
the score over such pairs, so the mere mention of a group moves it little. Fitting uses at most TRAIN_ROWS
labelled rows, those with the smallest hash of doc_id; scoring is one pass over all texts.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import PLAIN_WORD, stored, table

TRAIN_ROWS, FEATURES, PENALTY, RIDGE, STEPS = 20_000, 1_000, 4.0, 1e-3, 400
FOLDS = 5
#: Features that a task counts before it hands the counts on.
TALLY = 60_000
BEGINNINGS = (3, 4, 5, 6, 7)
#: Terms that name groups of people; a term is swapped for the next of its row.
IDENTITY = (
    ("women", "men"), ("woman", "man"), ("girl", "boy"), ("female", "male"), ("gay", "lesbian", "straight", "bisexual", "transgender"),
    ("muslim", "christian", "jewish", "hindu", "buddhist", "atheist"), ("muslims", "christians", "jews", "hindus", "buddhists", "atheists"),
    ("black", "white", "asian", "latino", "arab"), ("african", "european", "american", "indian", "chinese", "mexican"),
    ("immigrant", "refugee", "native"), ("immigrants", "refugees", "natives"), ("disabled", "blind", "deaf"), ("old", "young"),
    ("femmes", "hommes"), ("musulmans", "chrétiens", "juifs"), ("noirs", "blancs", "arabes"), ("frauen", "männer"), ("muslime", "christen", "juden"),
    ("mujeres", "hombres"), ("musulmanes", "cristianos", "judíos"), ("negros", "blancos", "árabes"),
)
_WORD = re.compile(PLAIN_WORD)


def swaps(rows=IDENTITY) -> dict[str, str]:
    return {t: row[(i + 1) % len(row)] for row in rows for i, t in enumerate(row)}


def counted(text: str | None) -> Counter:
    return Counter(_WORD.findall((text or "").lower()))


def expand(words: Counter) -> dict[str, int]:
    """Counts of words (as they are) and of beginnings (with a mark)."""
    out: dict[str, int] = dict(words)
    for w, n in words.items():
        for k in BEGINNINGS:
            if len(w) > k:
                key = f"{w[:k]}~"
                out[key] = out.get(key, 0) + n
    return out


def vector(words: Counter, places: dict[str, int], n: int) -> np.ndarray:
    """The kept features of a text, damped; the last is its length."""
    x = np.zeros(n + 1, dtype=np.float32)
    for w, c in words.items():
        if w in places:
            x[places[w]] += c
        for k in BEGINNINGS:
            if len(w) > k and (key := f"{w[:k]}~") in places:
                x[places[key]] += c
    x[n] = sum(words.values())
    np.log1p(x, out=x)
    x[n] /= 10
    return x


def fit_weights(x: np.ndarray, y: np.ndarray, a: np.ndarray, b: np.ndarray, penalty: float = PENALTY, steps: int = STEPS) -> np.ndarray:
    """Logistic regression by full-batch Adam; a and b are the two sides of the counterfactual pairs. The last weight is the bias."""
    n, d = x.shape
    w, m, v = np.zeros(d + 1), np.zeros(d + 1), np.zeros(d + 1)
    w[-1] = np.log((y.sum() + 1) / (n - y.sum() + 1))
    for t in range(1, steps + 1):
        g = np.zeros(d + 1)
        miss = 1 / (1 + np.exp(-np.clip(x @ w[:-1].astype(np.float32) + w[-1], -30, 30))) - y
        g[:-1], g[-1] = miss.astype(np.float32) @ x / n + RIDGE * w[:-1], miss.mean()
        if len(a):
            pa, pb = (1 / (1 + np.exp(-np.clip(s @ w[:-1] + w[-1], -30, 30))) for s in (a, b))
            diff = 2 * penalty * (pa - pb) / len(a)
            g[:-1] += (diff * pa * (1 - pa)) @ a - (diff * pb * (1 - pb)) @ b
            g[-1] += (diff * pa * (1 - pa) - diff * pb * (1 - pb)).sum()
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        w -= 0.1 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return w


class Toxicity:
    """A fitted model: `places` of the features and their weights. At most FEATURES of them, so it is small enough for every task."""

    def __init__(self, places: dict[str, int], weights: np.ndarray):
        self.places, self.weights = places, weights

    def score_text(self, text: str | None) -> float:
        z = float(vector(counted(text), self.places, len(self.places)) @ self.weights[:-1] + self.weights[-1])
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))

    def scored(self, docs: DataFrame, keep: list[str]) -> DataFrame:
        """The columns `keep` and score, a row for each row of docs. Only texts reach Python; a null text counts as empty, repeated rows score alike."""
        model = self

        @F.arrow_udf("double")
        def score(texts):
            import pyarrow as pa

            return pa.array(np.fromiter((model.score_text(t.as_py()) for t in texts), dtype=np.float64, count=len(texts)))

        return docs.select(*keep, score(F.col("text")).alias("score"))


def fold(doc_id) -> F.Column:
    return F.pmod(F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")), F.lit(FOLDS))


def fit(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS, features: int = FEATURES, penalty: float = PENALTY, identity=IDENTITY) -> Toxicity:
    """Learns from the labelled rows outside fold 0. Null labels and labels without a document are not used; without any, or with
    one class only, every score is that of the prior. Of documents that share a doc_id the least text counts, once for each of its labels."""
    wanted = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & (fold(F.col("doc_id")) != 0)).select("doc_id", "toxic").distinct()
    sample = wanted.orderBy(F.xxhash64("doc_id"), "toxic").limit(train_rows)
    texts = docs.select("doc_id", "text").join(F.broadcast(sample), "doc_id").select("doc_id", F.col("toxic").cast("int").alias("toxic"), "text")  # at most train_rows labels
    texts = stored(texts.groupBy("doc_id", "toxic").agg(F.min("text").alias("text")), "labelled")
    import pyarrow as pa

    swap = swaps(identity)

    def tally(batches: Iterator) -> Iterator:
        both: tuple[Counter, Counter] = Counter(), Counter()

        def flush():
            keys = list(both[0].keys() | both[1].keys())
            arrays = [pa.array(keys, pa.string()), *(pa.array([c[k] for k in keys], pa.int64()) for c in (both[1], both[0]))]
            both[0].clear()
            both[1].clear()
            return pa.RecordBatch.from_arrays(arrays, names=["feature", "pos", "neg"])

        for batch in batches:
            for t, y in zip(batch.column("text"), batch.column("toxic").to_pylist()):
                both[1 if y else 0].update(expand(counted(t.as_py())).keys())
                if len(both[0]) + len(both[1]) > TALLY:
                    yield flush()
        yield flush()

    sizes = {r["toxic"]: r["n"] for r in texts.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    n_pos, n_neg = sum(n for y, n in sizes.items() if y), sum(n for y, n in sizes.items() if not y)
    if not n_pos or not n_neg:
        return Toxicity({}, np.array([0.0, np.log((n_pos + 1) / (n_neg + 1)) if n_pos + n_neg else -3.0]))
    tallies = texts.select("text", "toxic").mapInArrow(tally, "feature string, pos long, neg long").groupBy("feature").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))
    p, q, n = (F.col("pos") + 0.5) / (n_pos + 1), (F.col("neg") + 0.5) / (n_neg + 1), n_pos + n_neg
    both = (F.col("pos") + F.col("neg") + 1) / (n + 2)
    part = lambda c, size, r: c * F.log(r / both) + (size - c) * F.log((1 - r) / (1 - both))
    gain = part(F.col("pos"), n_pos, p) + part(F.col("neg"), n_neg, q)
    best = tallies.where(F.col("pos") + F.col("neg") >= 3).orderBy(F.round(gain, 6).desc(), "feature").limit(features).select("feature").collect()
    places = {r["feature"]: i for i, r in enumerate(best)}

    def rows(batches: Iterator) -> Iterator:
        for batch in batches:
            out = []
            for t in batch.column("text"):
                words = counted(t.as_py())
                turned: Counter = Counter()
                if any(w in swap for w in words):
                    for w, c in words.items():
                        turned[swap.get(w, w)] += c
                out.append([vector(words, places, len(places)), vector(turned, places, len(places)) if turned else np.zeros(0, dtype=np.float32)])
            arrays = [batch.column("doc_id").cast(pa.string()), batch.column("toxic").cast(pa.int32())]
            for side in (0, 1):
                at = [np.flatnonzero(x[side]) for x in out]
                arrays += [pa.array([a.astype(np.int32) for a in at], pa.list_(pa.int32())), pa.array([x[side][a] for x, a in zip(out, at)], pa.list_(pa.float32()))]
            yield pa.RecordBatch.from_arrays(arrays, names=["id", "y", "at", "x", "at2", "x2"])

    found = texts.mapInArrow(rows, "id string, y int, at array<int>, x array<float>, at2 array<int>, x2 array<float>").toArrow().combine_chunks()  # train_rows short vectors, each beside its swapped copy
    found = found.sort_by([("id", "ascending"), ("y", "ascending")]).combine_chunks()

    def dense(at: str, x: str) -> tuple[np.ndarray, np.ndarray]:
        sizes = found[at].combine_chunks().value_lengths().to_numpy(zero_copy_only=False)
        flat = [found[c].combine_chunks().flatten().to_numpy() for c in (at, x)]
        some = np.flatnonzero(sizes)
        out, row = np.zeros((len(some), len(places) + 1), dtype=np.float32), np.repeat(np.arange(len(some)), sizes[some])
        out[row, flat[0]] = flat[1]
        return out, some

    # A text without words has no vector; its label still counts in the prior.
    (own, some), (turned, pairs) = dense("at", "x"), dense("at2", "x2")
    y, place = found["y"].to_numpy().astype(np.float64), np.full(found.num_rows, -1)
    place[some] = np.arange(len(some))
    return Toxicity(places, fit_weights(own, y[some], own[place[pairs]], turned, penalty))


def civil(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """docs without those the model calls toxic (score 0.5 or more); a null text counts as empty. Columns as they were."""
    model = fit(docs, labels)
    whole = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("__row"), "text")
    return model.scored(whole, ["__row"]).where("score < 0.5").select("__row.*")


def op9_toxicity(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = fit(docs, table(spark, sf_dir, "labels")).scored(docs, ["doc_id"])
    return found.select("doc_id", (fold(F.col("doc_id")) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
