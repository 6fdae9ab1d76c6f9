"""Toxic passages by maximum-scoring segments.

Token log-odds under Dirichlet priors come from labelled rows; one linear scan
per text finds all maximal scoring segments; their extreme-value E-values are
summed and mapped to a probability. Null and empty texts have no segments and
get the intercept's probability. Rows without doc_id are scored and not held out;
repeated rows are scored alike. An empty table gives none. Columns named like a
result (evidence, n_segments, segments, score, held_out, predicted) are refused
by name; others pass through.
"""

from __future__ import annotations

import json
import math
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stowage.llm.checks import refuse
from stowage.plans.durable import written

TOKEN = re.compile(r"[^\W\d_]+")
PREFIXES = (6, 5, 4)
#: Bound of the fit: labelled rows, sampled by hash. It bounds the features too, as each needs MIN_TOXIC_DOCS of them.
MAX_LABELLED = 30_000
#: A feature scores only with a large effect: common words of longer texts are significant without being toxic.
PRIOR_SHARE, MIN_Z, MIN_DELTA, MIN_TOXIC_DOCS, DRIFT = 0.01, 4.0, 2.0, 8, 0.25
BIN = 0.5


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string")) % 5 == 0


def features_of(word: str) -> list[str]:
    """A word, and its longer prefixes, which carry inflected forms never seen in training."""
    return [word, *(f"{word[:k]}*" for k in PREFIXES if len(word) > k)]


#: Odd multipliers of the four minima by which near copies among labelled rows are thinned.
MULTIPLIERS = np.array([0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D, 0x27D4EB2F], np.uint64)


def _minima(texts: pd.Series) -> pd.Series:
    """The smallest word-triple hash under four multipliers: near copies agree on most."""
    out = []
    for t in texts:
        words = TOKEN.findall((t or "").lower())
        h = np.fromiter((zlib.crc32(" ".join(words[i : i + 3]).encode()) for i in range(max(1, len(words) - 2))), np.uint64)
        out.append(((h[:, None] * MULTIPLIERS) & np.uint64(0xFFFFFFFF)).min(axis=0).astype(np.int64))
    return pd.Series(out)


def _count_features(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for pdf in batches:
        counts: dict[tuple[str, int], int] = {}
        for text, toxic in zip(pdf["text"], pdf["toxic"]):
            seen = {f for w in set(TOKEN.findall((text or "").lower())) for f in features_of(w)}
            for f in seen:
                counts[f, toxic] = counts.get((f, toxic), 0) + 1
        yield pd.DataFrame([(f, c, n) for (f, c), n in counts.items()], columns=["feature", "toxic", "n"])


class _Scores(dict):
    """Word to score, filled as words are met and emptied when large."""

    def __init__(self, table: dict[str, float], drift: float):
        super().__init__()
        self.table, self.drift = table, drift

    def __missing__(self, word: str) -> float:
        if len(self) > 500_000:
            self.clear()
        found = next((self.table[f] for f in features_of(word) if f in self.table), 0.0)
        self[word] = found - self.drift
        return self[word]


def maximal_segments(scores: np.ndarray) -> list[tuple[int, int, float]]:
    """All maximal scoring segments (start, end, score), in one scan over the positive positions."""
    total = np.concatenate(([0.0], np.cumsum(scores)))
    found: list[list[float]] = []  # start, end, cumulative before, cumulative after
    for i in np.flatnonzero(scores > 0):
        part = [int(i), int(i) + 1, total[i], total[i + 1]]
        while True:
            j = len(found) - 1
            while j >= 0 and found[j][2] >= part[2]:
                j -= 1
            if j < 0 or found[j][3] >= part[3]:
                found.append(part)
                break
            part = [found[j][0], part[1], found[j][2], part[3]]
            del found[j:]
    return [(s, e, float(after - before)) for s, e, before, after in found]


def evidence(text: str | None, scores: _Scores, lam: float, k: float) -> tuple[float, int, list[tuple[int, int, float]]]:
    """Sum over significant segments of -ln E, with E = k n exp(-lam S); and those segments."""
    words = TOKEN.findall((text or "").lower())
    if not words:
        return 0.0, 0, []
    s = np.fromiter(map(scores.__getitem__, words), float, len(words))
    for i in np.flatnonzero(s > 0):  # a stuttered word counts once
        if i and words[i] == words[i - 1]:
            s[i] = -scores.drift
    if s.max() <= 0:
        return 0.0, len(words), []
    free = math.log(k * len(words))
    kept = [(a, b, lam * v - free) for a, b, v in maximal_segments(s) if lam * v > free]
    return sum(x[2] for x in kept), len(words), kept


def _decay(values: list[tuple[float, float]]) -> float:
    """The positive root of sum p exp(lam s) = 1 for scores of negative mean."""
    low, high = 1e-6, 1.0
    f = lambda lam: sum(p * math.exp(min(700, lam * s)) for s, p in values) - 1
    while f(high) < 0 and high < 64:
        high *= 2
    for _ in range(80):
        mid = (low + high) / 2
        low, high = (mid, high) if f(mid) < 0 else (low, mid)
    return high


def fit(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> dict:
    """Fits on labelled rows outside the held-out fold, at most about ``max_labelled`` of them.

    Rows with null labels, and repeated ids, count once or not at all. With no
    labelled rows, or one class only, every score is the share of label 1 (0 without rows).
    """
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    n = known.count()
    if n > max_labelled:
        known = known.where(F.pmod(F.xxhash64("doc_id"), F.lit(n)) < max_labelled)
    train = written(docs.select("doc_id", "text").join(F.broadcast(known), "doc_id").repartition(48).withColumn("minima", F.pandas_udf(_minima, "array<long>")("text")), "toxicity-train")
    # A group of copies with one label would make all its words look telling: one row of each stays.
    single = train.select("doc_id", "toxic", "minima")
    for i in range(len(MULTIPLIERS)):
        single = single.groupBy("toxic", F.col("minima")[i]).agg(F.min_by(F.struct("doc_id", "minima"), "doc_id").alias("one")).select("one.doc_id", "toxic", "one.minima")
    train = train.join(F.broadcast(single.select("doc_id")), "doc_id", "left_semi")
    sizes = {r["toxic"]: r["n"] for r in train.groupBy("toxic").agg(F.count("*").alias("n")).collect()}
    n1, n0 = sizes.get(1, 0), sizes.get(0, 0)
    model = {"table": {}, "drift": DRIFT, "lam": 1.0, "k": 0.1, "a": 0.0, "b": 0.0, "share": n1 / max(1, n1 + n0)}
    if not n1 or not n0:
        return model
    counts = train.select("text", "toxic").mapInPandas(_count_features, "feature string, toxic int, n long").groupBy("feature").agg(
        F.sum(F.when(F.col("toxic") == 1, F.col("n")).otherwise(0)).alias("y1"), F.sum(F.when(F.col("toxic") == 0, F.col("n")).otherwise(0)).alias("y0")
    )
    alpha0 = PRIOR_SHARE * (n1 + n0)
    alpha = F.lit(alpha0) * (F.col("y1") + F.col("y0")) / (n1 + n0)
    odds = lambda y, m: F.log((y + alpha) / (F.lit(m + alpha0 + 1.0) - y - alpha))
    delta = odds(F.col("y1"), n1) - odds(F.col("y0"), n0)
    z = delta / F.sqrt(1 / (F.col("y1") + alpha) + 1 / (F.col("y0") + alpha))
    best = (
        counts.where(F.col("y1") >= MIN_TOXIC_DOCS).select("feature", delta.alias("delta"), z.alias("z"), "y1", "y0")
        .where((F.col("z") >= MIN_Z) & (F.col("delta") >= MIN_DELTA)).collect()
    )
    model["table"] = {r["feature"]: r["delta"] for r in best}
    # Background: scoring features at their smoothed share of clean documents' words, the rest at the drift.
    mean_words = train.select(F.avg(F.length("text") / 6)).first()[0] or 1.0
    scored = [(r["delta"] - DRIFT, (r["y0"] + 0.5) / (n0 * max(1.0, mean_words))) for r in best if r["delta"] > DRIFT and "*" not in r["feature"]]
    if scored:
        mass = sum(p for _, p in scored)
        model["lam"] = _decay([*scored, (-DRIFT, max(0.0, 1 - mass))])
        model["k"] = max(1e-9, mass)
    rows = _evidence(train, model).groupBy("toxic", (F.floor(F.col("evidence") / BIN)).alias("bin")).agg(F.count("*").alias("n"), F.avg("evidence").alias("x")).collect()
    model["a"], model["b"] = _logistic([(r["x"], r["toxic"], r["n"]) for r in rows])
    return model


def _logistic(rows: list[tuple[float, int, int]]) -> tuple[float, float]:
    """Newton steps with a small ridge, over (evidence, label, count)."""
    x, y, n = (np.array(v, float) for v in zip(*rows))
    w, design = np.zeros(2), np.stack([np.ones_like(x), x])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(w @ design, -30, 30)))
        grad = design @ (n * (y - p)) - 1e-2 * w
        hess = (design * (n * p * (1 - p))) @ design.T + 1e-2 * np.eye(2)
        w = w + np.clip(np.linalg.solve(hess, grad), -2, 2)
    return float(w[0]), float(max(0.0, w[1]))


def _evidence(docs: DataFrame, model: dict) -> DataFrame:
    """Adds evidence, n_segments and the segments as JSON of [first word, end, -ln E]."""

    @F.pandas_udf("evidence double, n_segments int, segments string")
    def scan(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        scores = _Scores(model["table"], model["drift"])
        for texts in parts:
            out = [evidence(t, scores, model["lam"], model["k"]) for t in texts]
            yield pd.DataFrame({"evidence": [x[0] for x in out], "n_segments": [len(x[2]) for x in out], "segments": [json.dumps([[a, b, round(e, 3)] for a, b, e in x[2]]) for x in out]})

    return docs.withColumn("_s", scan("text")).select("*", "_s.evidence", "_s.n_segments", "_s.segments").drop("_s")


def score(docs: DataFrame, labels: DataFrame, max_labelled: int = MAX_LABELLED) -> DataFrame:
    """Every row of ``docs`` (doc_id, text and any others) with held_out, score, predicted and its segments."""
    refuse(docs, "evidence", "n_segments", "segments", "score", "held_out", "predicted", "_s")
    model = fit(docs, labels, max_labelled)
    if model["table"]:
        p = 1 / (1 + F.exp(-(F.lit(model["a"]) + F.lit(model["b"]) * F.col("evidence"))))
    else:
        p = F.lit(float(model["share"]))
    out = _evidence(docs, model).withColumn("score", p).withColumn("held_out", F.coalesce(held_out(F.col("doc_id")), F.lit(False)))
    return out.withColumn("predicted", (F.col("score") >= 0.5).cast("int")).drop("evidence")
