"""Toxicity by cumulative-link ordinal regression on sparse word features.

Features are whole words and, marked by ``^``, word beginnings of 3 to 5 letters. One weight a feature serves all thresholds: P(grade <= g) = sigmoid(theta_g - w.x). Labels say only toxic or not, so
toxic examples are graded 1 to GRADES - 1 by how many words of theirs the learned lexicon knows. A feature's evidence
is the number of different words that stand before it in toxic and in other examples, so that copies of one text
count once. The lexicon, the features and the fit use a bounded sample of labelled rows (``examples`` a class, the
smallest hashes of their ids); every document is scored whole.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestpath.plans.scratch import ship_package

EXAMPLES, LEXICON, GRADES, REJECT_AT = 4000, 2048, 4, 0.5
LEAST_CONTEXTS, LEAST_GAIN = 5, 20.0
GRADE_HITS = (2, 5)  # hits from which a toxic example is graded 2 and 3
WORD = re.compile(r"[^\W\d_]+")
BEGINNINGS = (3, 4, 5)
RATE_PER, RATE_FLOOR = 1000, 200


def features(text: str, known: dict) -> tuple[dict, int]:
    """(value of each known feature, words that have one). Words count by occurrence, beginnings by their rate."""
    words = WORD.findall(text.lower())
    seen, hits = Counter(), 0
    for w, n in Counter(words).items():
        own = [f for f in (w, *("^" + w[:k] for k in BEGINNINGS if len(w) > k)) if f in known]
        hits += n * bool(own)
        for f in own:
            seen[f] += n
    rate = RATE_PER / (len(words) + RATE_FLOOR)
    return {f: math.log1p(n * rate if f[0] == "^" else n) for f, n in seen.items()}, hits


@dataclass(frozen=True)
class Severity:
    """Weights by word and ascending thresholds."""

    weights: dict[str, float]
    thresholds: tuple[float, ...]

    def raw(self, text: str | None) -> float:
        if not text:
            return 0.0
        return sum(self.weights[f] * x for f, x in features(text, self.weights)[0].items())

    def above(self, text: str | None) -> list[float]:
        """P(grade > g) for g = 0, 1, ..."""
        x = self.raw(text)
        return [1 / (1 + math.exp(min(700.0, t - x))) for t in self.thresholds]


def sampled(docs: DataFrame, labels: DataFrame, examples: int) -> DataFrame:
    """(doc_id, text, toxic): at most ``examples`` labelled documents of each class, one row a document id."""
    picked = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    of = lambda c: picked.where(F.col("toxic") == c).orderBy(F.xxhash64("doc_id"), "doc_id").limit(examples)
    ids = F.broadcast(of(0).unionAll(of(1)))  # at most 2 * examples rows
    return docs.where(F.col("text").isNotNull()).select(F.col("doc_id").cast("long"), "text").join(ids, "doc_id")


def _lexicon(examples: DataFrame, size: int) -> list[tuple[str, float]]:
    words = F.transform(F.regexp_extract_all(F.lower("text"), F.lit(r"(?U)[^\W\d_]+"), 0), lambda w: w)
    pairs = examples.select("toxic", words.alias("ws")).select("toxic", F.explode(F.arrays_zip(F.concat(F.array(F.lit("")), "ws").alias("before"), F.col("ws").alias("word"))).alias("p"))
    begin = [F.when(F.length("p.word") > k, F.concat(F.lit("^"), F.substring("p.word", 1, k))) for k in BEGINNINGS]
    pairs = pairs.where("p.word is not null").select("toxic", F.col("p.before").alias("before"), F.explode(F.array_compact(F.array("p.word", *begin))).alias("word")).distinct()
    counts = pairs.groupBy("word").agg(F.sum("toxic").cast("double").alias("a"), F.sum(1 - F.col("toxic")).cast("double").alias("b"))
    totals = counts.agg(F.sum("a").alias("ta"), F.sum("b").alias("tb"))
    share = F.col("ta") / (F.col("ta") + F.col("tb"))
    n = F.col("a") + F.col("b")
    term = lambda seen, expected: F.when(seen > 0, seen * F.log(seen / expected)).otherwise(0.0)
    gain = 2 * (term(F.col("a"), n * share) + term(F.col("b"), n * (1 - share)))
    scored = counts.join(F.broadcast(totals)).select("word", "a", "b", gain.alias("gain"), (F.col("a") > n * share).alias("toxic"))
    kept = scored.where((F.col("gain") >= LEAST_GAIN) & F.col("toxic") & (F.col("a") >= LEAST_CONTEXTS))
    return [(r["word"], r["gain"]) for r in kept.orderBy(F.desc("gain"), "word").limit(size).collect()]


def fit(docs: DataFrame, labels: DataFrame, examples: int = EXAMPLES, size: int = LEXICON, rounds: int = 400) -> Severity:
    """Learn from labelled documents. Without any toxic label nothing is ever called toxic."""
    ship_package(docs.sparkSession)
    few = sampled(docs, labels, examples)
    words = [w for w, _ in _lexicon(few, size)]
    index = {w: i for i, w in enumerate(words)}

    def run(batches):
        for batch in batches:
            rows = [features(t, index) for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays(
                [batch.column(1), pa.array([n for _, n in rows], pa.int32()), pa.array([[index[f] for f in r] for r, _ in rows], pa.list_(pa.int32())), pa.array([list(r.values()) for r, _ in rows], pa.list_(pa.float64()))],
                names=["toxic", "hits", "at", "x"],
            )

    rows = few.select("text", F.col("toxic").cast("int")).mapInArrow(run, "toxic int, hits int, at array<int>, x array<double>").collect()  # at most 2 * examples short rows
    y = np.array([0 if not r["toxic"] else 1 + sum(r["hits"] >= h for h in GRADE_HITS) for r in rows], dtype=int)
    x = np.zeros((len(rows), len(words)))
    for i, r in enumerate(rows):
        x[i, r["at"]] = r["x"]
    weights, thresholds = fit_ordinal(x, y, np.ones(len(y)), GRADES, rounds)
    return Severity(dict(zip(words, weights.tolist(), strict=True)), tuple(thresholds.tolist()))


def fit_ordinal(x: np.ndarray, y: np.ndarray, times: np.ndarray, grades: int, rounds: int, ridge: float = 1e-3, rate: float = 0.1) -> tuple[np.ndarray, np.ndarray]:
    """Proportional-odds weights and ascending thresholds by adaptive gradient steps on the penalised likelihood.

    Thresholds are a first value and positive gaps, so they stay in order.
    """
    if not len(y) or not y.any():
        return np.zeros(x.shape[1]), np.full(grades - 1, 50.0)
    p = np.concatenate([np.zeros(x.shape[1]), [1.0], np.zeros(grades - 2)])
    m, v, total = np.zeros_like(p), np.zeros_like(p), times.sum()
    d = x.shape[1]
    sig = lambda z: 1 / (1 + np.exp(-np.clip(z, -40, 40)))
    for step in range(1, rounds + 1):
        w, gaps = p[:d], np.exp(p[d + 1 :])
        theta = p[d] + np.concatenate([[0.0], np.cumsum(gaps)])
        z = x @ w
        edge = np.concatenate([[-np.inf], theta, [np.inf]])
        hi, lo = sig(edge[y + 1] - z), sig(edge[y] - z)
        hi, lo = np.where(y == grades - 1, 1.0, hi), np.where(y == 0, 0.0, lo)
        like = np.maximum(hi - lo, 1e-12)
        up, down = times * hi * (1 - hi) / like, times * lo * (1 - lo) / like
        g_theta = np.array([-(up[y == k].sum()) + down[y == k + 1].sum() for k in range(grades - 1)])
        g = np.concatenate([x.T @ (up - down) / total + ridge * w, [g_theta.sum() / total], gaps * np.cumsum(g_theta[::-1])[::-1][1:] / total])
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        p = p - rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-9)
    return p[:d], p[d] + np.concatenate([[0.0], np.cumsum(np.exp(p[d + 1 :]))])


def score(docs: DataFrame, model: Severity, reject_at: float = REJECT_AT) -> DataFrame:
    """docs with expected_severity, grade (the most probable) and rejected after its own columns.

    Null and empty texts score as texts without any word of the lexicon. Columns of docs with one of these names
    are replaced.
    """
    ship_package(docs.sparkSession)

    @F.pandas_udf("expected_severity double, grade int")
    def rate(texts):
        import pandas as pd

        above = np.array([model.above(t) for t in texts]).reshape(len(texts), len(model.thresholds))
        share = -np.diff(np.concatenate([np.ones((len(above), 1)), above, np.zeros((len(above), 1))], axis=1), axis=1)
        return pd.DataFrame({"expected_severity": above.sum(axis=1).round(9), "grade": share.argmax(axis=1).astype("int32")})

    out = docs.drop("expected_severity", "grade", "rejected").withColumn("__rated", rate("text"))
    return out.select("*", "__rated.*", (F.col("__rated.expected_severity") >= reject_at).alias("rejected")).drop("__rated")


def rated(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    return score(docs, fit(docs, labels, **options))
