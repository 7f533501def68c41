"""Quality classifier: Bradley-Terry ranking on preference pairs, thresholded at a quantile of the scores.

A pair (good, bad) of labelled documents says that the good one is preferred. Weights w minimise the logistic loss
log(1 + exp(-w.(x_good - x_bad))) plus a ridge; the shift of a score comes from the quantile of labelled scores at the share
of bad documents, and maps that quantile to the decision limit. Null text counts as empty; an empty text is scored by its
(all-zero) features; ties and repeated rows get equal scores; a very long text is scored whole, one at a time; without labels of both
kinds all scores are 0.5; an empty table gives no rows. A column of the table named like the score is replaced in ``score``; the stage keeps it.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticespark.llm.common import fold, labelled_sample, table

FIT_ROWS = 5000
PAIRS_PER_DOC = 8
LIMIT = 0.3
N_FEATURES = 18


def features(text: str) -> list[float]:
    """Dense shape features of one whole text: shares of character classes, repetition, word and line shape."""
    n = len(text)
    if not n:
        return [0.0] * N_FEATURES
    words = text.split()
    w = max(len(words), 1)
    marks = len(re.findall(r"[^\w\s.,]", text))
    caps = sum(map(text.count, "ABCDEFGHIJKLMNOPQRSTUVWXYZ"))
    digits = sum(map(text.count, "0123456789"))
    distinct = set(words)
    ends = [x[-1] for x in words]
    odd_end = sum(not (c.isalnum() or c in ".,") for c in ends)
    twice = sum(x == y for x, y in zip(words, words[1:]))
    upper = sum(x.isupper() and len(x) > 1 for x in words)
    lines = text.split("\n")
    bigrams = len(set(zip(words, words[1:])))
    short = sum(len(x) <= 4 for x in words)
    return [
        marks / n, caps / n, digits / n, text.count("|") / w, text.count("!") / w, (text.count("&") + text.count("%") + text.count("$") + text.count("#") + text.count("*")) / w,
        len(distinct) / w, odd_end / w, twice / w, upper / w, len(set(lines)) / len(lines), bigrams / w, short / w,
        math.log1p(w), min(n / w, 50) / 10, text.count(".") / w, sum(map(text.count, "{}[]<>=;/\\")) / w, text.count("�") / w,
    ]


def fit(rows: list, pairs_per_doc: int = PAIRS_PER_DOC) -> dict:
    """Bradley-Terry weights of (id, text, label) rows; see the module text."""
    y = np.array([r[2] for r in rows])
    if not rows or y.min() == y.max():
        return {"mean": np.zeros(N_FEATURES), "scale": np.ones(N_FEATURES), "w": np.zeros(N_FEATURES), "shift": 0.0}
    x = np.array([features(r[1]) for r in rows])
    mean, scale = x.mean(0), x.std(0) + 1e-6
    z = np.clip((x - mean) / scale, -6, 6)
    rng = np.random.default_rng(11)
    good, bad = np.flatnonzero(y == 1), np.flatnonzero(y == 0)
    take = pairs_per_doc * max(len(good), len(bad))
    d = z[rng.choice(good, take)] - z[rng.choice(bad, take)]
    w = np.zeros(N_FEATURES)
    for _ in range(40):  # Newton steps on a convex loss
        p = 1 / (1 + np.exp(np.clip(d @ w, -30, 30)))
        grad = -(d * p[:, None]).mean(0) + 2e-3 * w
        hess = (d * (p * (1 - p))[:, None]).T @ d / len(d) + 2e-3 * np.eye(N_FEATURES)
        step = np.linalg.solve(hess, grad)
        w -= step
        if np.abs(step).max() < 1e-7:
            break
    s = np.sort(z @ w)
    cut = float(np.quantile(s, (y == 0).mean()))
    near_bad, near_good = s[s <= cut].max(), s[s > cut].min(initial=cut + 1e-9)
    return {"mean": mean, "scale": scale, "w": w, "shift": (near_bad + near_good) / 2 + math.log(1 / LIMIT - 1)}


def rating(model: dict):
    """The score of a text column, as a vectorised function of the whole text."""
    mean, scale, w, shift = model["mean"], model["scale"], model["w"], model["shift"]

    @F.pandas_udf("double")
    def rate(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for part in texts:
            x = np.array([features(t or "") for t in part]).reshape(-1, N_FEATURES)
            s = np.clip((x - mean) / scale, -6, 6) @ w - shift
            yield pd.Series(1 / (1 + np.exp(-np.clip(s, -30, 30))))

    return rate


def score(docs: DataFrame, model: dict, name: str = "score") -> DataFrame:
    """All columns of ``docs`` and the score of every row."""
    return docs.withColumn(name, rating(model)("text"))


def trained(spark: SparkSession, sf_dir: str, docs: DataFrame) -> dict:
    return fit(labelled_sample(docs, table(spark, sf_dir, "labels"), "quality", fold("doc_id", 5) != 0, FIT_ROWS))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out = score(docs, trained(spark, sf_dir, docs))
    return out.select("doc_id", (fold("doc_id", 5) == 0).alias("held_out"), "score", (F.col("score") >= LIMIT).cast("int").alias("predicted"))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose score reaches the limit; the model is fitted on the labelled rows of the whole table."""
    model = trained(spark, sf_dir, docs)
    return docs.where(rating(model)("text") >= LIMIT)
