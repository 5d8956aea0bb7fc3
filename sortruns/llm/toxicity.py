"""Toxicity by non-negative positive-unlabelled learning.

Confirmed toxic documents are the positives; other text, of any label or none, is the unlabelled sample.
A linear model on word presence minimises pi * R_p(+) + max(0, R_u(-) - pi * R_p(-)), the risk corrected by
the class prior pi, with logistic loss. When the bracket turns negative, its gradient is followed
upwards instead, which keeps the model from learning the positives by heart.

Defined results: null or empty text scores as a text without any known word. With no confirmed toxic
row every score is 0. Several labels for one document: toxic if any says so.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LOWER, held_out, slices, utf8, words

#: Bounds of the sample that the model is fitted on, in documents.
POSITIVES, UNLABELLED = 1500, 4500
#: Words that the model weighs: those that tell the positives most from the unlabelled.
VOCABULARY = 256
THRESHOLD = 0.3
#: ASCII bytes other than letters and digits separate words.
SEPARATOR = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])


def presence(text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Distinct word hashes of each text as (row, hash) pairs, sorted."""
    data, off = utf8(text)
    h, at = words(data, off, SEPARATOR, LOWER)
    row = np.repeat(np.arange(len(text)), np.diff(at))
    order = np.lexsort((h, row))
    h, row = h[order], row[order]
    first = np.r_[True, (h[1:] != h[:-1]) | (row[1:] != row[:-1])] if len(h) else np.empty(0, bool)
    return row[first], h[first]


def fit(positive: list[np.ndarray], unlabelled: list[np.ndarray], prior: float, size: int = VOCABULARY, rounds: int = 400, rate: float = 0.05, decay: float = 1e-4) -> dict:
    """Model from the distinct word hashes of each sampled document: vocabulary, weights, bias."""
    n, m = len(positive), len(unlabelled)
    if not n or not m:
        return {"words": np.empty(0, np.uint64), "weights": np.empty(0), "bias": -50.0}
    known, which = np.unique(np.concatenate([*positive, *unlabelled]), return_inverse=True)
    doc = np.repeat(np.arange(n + m), [len(x) for x in [*positive, *unlabelled]])
    p = np.bincount(which[doc < n], minlength=len(known)) / n
    u = np.bincount(which[doc >= n], minlength=len(known)) / m
    gain = np.where(p > u, (p - u) ** 2 / (p * (1 - p) / n + u * (1 - u) / m + 1 / n / m), 0)
    best = np.argsort(-gain, kind="stable")[:size]
    best = np.sort(best[gain[best] > 9])
    x = np.zeros((n + m, len(best)), np.float32)
    at = np.searchsorted(best, which)
    hit = (at < len(best)) & (best[np.minimum(at, len(best) - 1)] == which) if len(best) else np.zeros(len(which), bool)
    x[doc[hit], at[hit]] = 1
    xp, xu = x[:n], x[n:]
    w, b = np.zeros(len(best), np.float32), np.float32(np.log(prior / (1 - prior)))
    first, second = np.zeros(len(best) + 1, np.float32), np.zeros(len(best) + 1, np.float32)
    sigmoid = lambda z: 1 / (1 + np.exp(-np.clip(z, -50, 50)))
    for t in range(1, rounds + 1):
        zp, zu = xp @ w + b, xu @ w + b
        bracket = np.logaddexp(0, zu).mean() - prior * np.logaddexp(0, zp).mean()
        gu, gp = sigmoid(zu) / m, sigmoid(zp) / n  # slopes of the loss of being taken for negative
        if bracket >= 0:
            dp, du = prior * (gp - 1 / n) - prior * gp, gu
        else:
            dp, du = prior * gp, -gu
        dp, du = dp.astype(np.float32), du.astype(np.float32)
        g = np.r_[xp.T @ dp + xu.T @ du + decay * w, dp.sum() + du.sum()]
        first, second = 0.9 * first + 0.1 * g, 0.999 * second + 0.001 * g * g
        step = rate * (first / (1 - 0.9**t)) / (np.sqrt(second / (1 - 0.999**t)) + 1e-8)
        w, b = (w - step[:-1]).astype(np.float32), np.float32(b - step[-1])
    return {"words": known[best], "weights": w.astype(float), "bias": float(b)}


def hashes_of(text: Column | str) -> Column:
    """Distinct word hashes of a text as 64-bit integers."""

    @F.arrow_udf("array<long>")
    def distinct(text: pa.Array) -> pa.Array:
        out = []
        for a, b in slices(text):
            row, h = presence(text[a:b])
            at = np.searchsorted(row, np.arange(b - a + 1)).astype(np.int32)
            out.append(pa.ListArray.from_arrays(pa.array(at), pa.array(h.view(np.int64))))
        return pa.concat_arrays(out) if out else pa.array([], pa.list_(pa.int64()))

    return distinct(text)


def sampled(rows: DataFrame, most: int) -> DataFrame:
    """About `most` rows, those with the least hash of their doc_id."""
    n = rows.count()
    return rows.where(F.pmod(F.xxhash64("doc_id"), F.lit(1 << 40)) < int(min(1.0, most / max(n, 1)) * (1 << 40)))


def learn(docs: DataFrame, labels: DataFrame, prior: float | None = None) -> dict:
    """Fit on at most about POSITIVES + UNLABELLED whole texts that aren't held out."""
    learnt = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & ~held_out("doc_id")).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    sizes = learnt.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.col("toxic")), F.lit(0)).alias("toxic")).first()
    if not sizes["toxic"]:
        return {"words": np.empty(0, np.uint64), "weights": np.empty(0), "bias": -50.0}
    pi = prior or min(0.9, sizes["toxic"] / sizes["n"])
    texts = docs.select("doc_id", "text").where(F.col("doc_id").isNotNull() & ~held_out("doc_id"))
    ids = sampled(learnt.where("toxic = 1").select("doc_id"), POSITIVES)  # bounded, hence broadcast
    confirmed = texts.join(F.broadcast(ids), "doc_id", "left_semi")

    def read(df: DataFrame) -> list[np.ndarray]:
        table = df.orderBy("doc_id").select(hashes_of("text").alias("h")).toArrow()["h"].combine_chunks()
        return np.split(table.values.to_numpy().view(np.uint64), table.offsets.to_numpy()[1:-1]) if len(table) else []

    return fit(read(confirmed), read(sampled(texts, UNLABELLED)), pi)


def toxicity(text: Column | str, model: dict) -> Column:
    """Probability that each text is toxic."""
    vocabulary, weights, bias = model["words"], model["weights"], model["bias"]

    @F.arrow_udf("double")
    def score(text: pa.Array) -> pa.Array:
        out = [np.empty(0)]
        for a, b in slices(text):
            row, h = presence(text[a:b])
            at = np.minimum(np.searchsorted(vocabulary, h), max(len(vocabulary) - 1, 0))
            hit = vocabulary[at] == h if len(vocabulary) else np.zeros(len(h), bool)
            z = bias + np.bincount(row[hit], weights[at[hit]] if len(vocabulary) else None, b - a)
            out.append(1 / (1 + np.exp(-np.clip(z, -50, 50))))
        return pa.array(np.concatenate(out))

    return score(text)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = learn(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    out = docs.select("doc_id", held_out("doc_id").alias("held_out"), toxicity("text", model).alias("score"))
    return out.withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))
