"""Toxicity by non-negative positive-unlabelled learning over hashed words."""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WordHash, words_of

#: Hash buckets; most confirmed toxic and most unlabelled training texts; most buckets that carry a weight, lengths of
#: word beginnings.
DIMS, POSITIVES, UNLABELLED, KEPT, STEMS = 1 << 20, 4000, 8000, 1024, (4, 5)


def buckets(text: str | None, cache: WordHash) -> np.ndarray:
    """The distinct buckets of a whole text's words, lower-cased, without marks at their ends, and of their first letters.

    Beginnings of STEMS letters stand for all words formed on one stem, also those never seen in training.
    """
    words = {w.decode("utf-8", "surrogatepass").lower().strip(".,;:!?*$%&#|()\"'") for w in set(words_of(text))} - {""}
    for k in STEMS:
        words |= {f"{k}\n{w[:k]}" for w in words if len(w) > k and "\n" not in w}
    return np.unique(cache.array([w.encode("utf-8", "surrogatepass") for w in words]) % np.uint64(DIMS)).astype(np.int64)


def choose(pos: list[np.ndarray], unl: list[np.ndarray]) -> np.ndarray:
    """Buckets that occur more often in positives than chance explains (signed chi-square above 16), strongest first.

    A bucket has to occur in three positives and in one of 500, so that copies of one text do not choose its words.
    """
    p = np.bincount(np.concatenate([*pos, np.zeros(0, np.int64)]), minlength=DIMS)
    u = np.bincount(np.concatenate([*unl, np.zeros(0, np.int64)]), minlength=DIMS)
    n, m = max(len(pos), 1), max(len(unl), 1)
    share = (p + u) / (n + m)
    with np.errstate(all="ignore"):
        z = (p / n - u / m) / np.sqrt(share * (1 - share) * (1 / n + 1 / m))
    z = np.nan_to_num(z, nan=0.0, posinf=0.0, neginf=0.0)
    best = np.argsort(-z, kind="stable")[:KEPT]
    return best[(z[best] > 4) & (p[best] >= max(3, n / 500))]


def fit_weights(p: np.ndarray, u: np.ndarray, prior: float, steps: int = 400, rate: float = 0.1, shrink: float = 1e-4) -> np.ndarray:
    """Weights (last: bias) that minimise the non-negative risk for logistic loss.

    risk = prior * R_p(+) + max(0, R_u(-) - prior * R_p(-)). When the second part, the estimate of the risk on
    negatives, goes below zero, the step ascends on it instead, which keeps the fit from memorising positives.
    """
    p, u = (np.hstack([m, np.ones((len(m), 1), np.float32)]) for m in (p, u))
    w = np.zeros(p.shape[1], np.float32)
    w[-1] = np.log(prior / (1 - prior))
    m1, m2 = np.zeros_like(w), np.zeros_like(w)
    sig = lambda z: 1 / (1 + np.exp(-np.clip(z, -30, 30)))
    for k in range(1, steps + 1):
        sp, su = sig(p @ w), sig(u @ w)
        toward = -(p.T @ (1 - sp)) / len(p)
        against = u.T @ su / len(u) - prior * (p.T @ sp) / len(p)
        rest = -np.log(np.maximum(1 - su, 1e-12)).mean() + prior * np.log(np.maximum(1 - sp, 1e-12)).mean()
        g = (prior * toward + against if rest >= 0 else -against) + shrink * np.append(w[:-1], 0)
        m1, m2 = 0.9 * m1 + 0.1 * g, 0.999 * m2 + 0.001 * g * g
        w = w - rate * (m1 / (1 - 0.9**k)) / (np.sqrt(m2 / (1 - 0.999**k)) + 1e-8)
    return w


class ToxicityModel:
    def __init__(self, pos: list[np.ndarray], unl: list[np.ndarray], prior: float):
        self.where = np.full(DIMS, -1, np.int32)
        chosen = choose(pos, unl) if pos and unl else np.zeros(0, np.int64)
        self.where[chosen] = np.arange(len(chosen))
        prior = float(np.clip(prior, 1e-4, 0.5))
        rows = lambda docs: np.stack([self.dense(b, len(chosen)) for b in docs])
        self.weights = fit_weights(rows(pos), rows(unl), prior) if len(chosen) else np.array([np.log(prior / (1 - prior))], np.float32)

    def dense(self, found: np.ndarray, n: int) -> np.ndarray:
        x = np.zeros(n, np.float32)
        at = self.where[found]
        x[at[at >= 0]] = 1
        return x

    def score(self, text: str | None, cache: WordHash) -> float:
        at = self.where[buckets(text, cache)]
        z = float(self.weights[-1] + self.weights[at[at >= 0]].sum())
        return float(1 / (1 + np.exp(-np.clip(z, -30, 30))))


def fit(docs: DataFrame, labels: DataFrame, positives: int = POSITIVES, unlabelled: int = UNLABELLED) -> ToxicityModel:
    """Fit on at most `positives` confirmed toxic texts and `unlabelled` texts of any kind, chosen by hash of id.

    docs: doc_id, text. labels: doc_id, toxic; a document with several labels is toxic if one says so. The
    class prior is the toxic share of the labelled rows. Labels of 0 are used for the prior alone. Sampled
    texts are used whole; the driver gets their bucket numbers. Without positives every score is the prior.
    """
    per = labels.where("toxic IS NOT NULL AND doc_id IS NOT NULL").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    n, hits = per.agg(F.count("*"), F.sum((F.col("toxic") == 1).cast("int"))).first()
    order = F.xxhash64(F.col("doc_id"), F.lit(11))
    some = per.where("toxic = 1").select("doc_id").orderBy(order, "doc_id").limit(positives).withColumn("__p", F.lit(1))
    rest = docs.where("doc_id IS NOT NULL").select("doc_id").orderBy(F.xxhash64(F.col("doc_id"), F.lit(13)), "doc_id").limit(unlabelled).distinct().withColumn("__p", F.lit(0))
    picked = F.broadcast(some.unionAll(rest).select(F.col("doc_id").alias("__id"), "__p"))

    def found(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cache = WordHash()
        for b in batches:
            yield pd.DataFrame({"p": b["__p"], "x": [buckets(t, cache).astype(np.int32).tobytes() for t in b["text"]]})

    got = docs.select("doc_id", "text").join(picked, F.col("doc_id") == F.col("__id")).select("__p", "text").mapInPandas(found, "p int, x binary").toPandas().sort_values(["p", "x"])
    got = got.drop_duplicates()  # copies teach nothing new
    take = lambda k: [np.frombuffer(x, np.int32).astype(np.int64) for x in got["x"][got["p"] == k]]
    return ToxicityModel(take(1), take(0), (hits or 0) / n if n else 0.0)


def score(docs: DataFrame, model: ToxicityModel) -> DataFrame:
    """(doc_id, score) for each row, from its whole text; a null or empty text gets the score of no evidence."""
    held = docs.sparkSession.sparkContext.broadcast(cloudpickle.dumps(model))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        cache, fitted = WordHash(), pickle.loads(held.value)
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"].astype("Int64"), "score": [fitted.score(t, cache) for t in b["text"]]})

    return docs.select("doc_id", "text").mapInPandas(run, "doc_id long, score double")
