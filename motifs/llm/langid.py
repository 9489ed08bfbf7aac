"""Language identification in two steps: family first, then one-versus-one linear SVMs inside the family."""

from __future__ import annotations

import pickle
import re
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import unit

#: Hash buckets of byte n-grams; most training texts of a language; most languages; bytes hashed at once.
DIMS, PER_LANG, MOST_LANGS, CHUNK = 4096, 500, 200, 1 << 20
_LETTER = re.compile(r"[^\W\d_]")


def features(text: str) -> np.ndarray:
    """Unit vector of hashed byte 1-, 2- and 3-gram frequencies (square roots) of the whole lower-cased text."""
    counts = np.zeros(DIMS, np.int64)
    data = np.frombuffer(re.sub(r"[\W\d_]+", " ", text.lower()).encode("utf-8", "surrogatepass"), np.uint8)
    for at in range(0, max(len(data), 1), CHUNK):
        a = data[at : at + CHUNK + 2].astype(np.uint32)
        n = min(CHUNK, len(data) - at)
        two = a[:-1] * np.uint32(257) + a[1:] if len(a) > 1 else a[:0]
        three = two[:-1] * np.uint32(263) + a[2:] * np.uint32(7919) if len(a) > 2 else a[:0]
        for k, grams in ((1, a[:n]), (2, two[:n]), (3, three[:n])):
            h = (grams + np.uint32(k * 0x1BD1E995)) * np.uint32(0x9E3779B1)
            counts += np.bincount(h >> np.uint32(20), minlength=DIMS)
    x = np.sqrt(counts.astype(np.float32))
    return x / max(float(np.sqrt((x * x).sum())), 1e-9)


def linear_svm(x: np.ndarray, y: np.ndarray, c: float = 20.0, steps: int = 120) -> np.ndarray:
    """Weights (last: bias) of a squared-hinge linear SVM for labels -1/+1, classes weighed alike, by accelerated gradient."""
    x = np.hstack([x, np.ones((len(x), 1), x.dtype)])
    weigh = np.where(y > 0, 0.5 / max((y > 0).sum(), 1), 0.5 / max((y < 0).sum(), 1)).astype(np.float32)
    w = np.zeros(x.shape[1], np.float32)
    ahead, rate = w.copy(), 1.0 / (1.0 + 4 * c)
    for k in range(steps):
        slack = np.maximum(0, 1 - y * (x @ ahead))
        new = ahead - rate * (ahead / c - 2 * c * (x.T @ (weigh * y * slack))) / 1.0
        ahead, w = new + k / (k + 3.0) * (new - w), new
    return w


def families(centroids: np.ndarray) -> list[int]:
    """Family of each language: average-link merging of centroids while the closest pair is nearer than the mean pair."""
    groups = [[i] for i in range(len(centroids))]
    if len(groups) > 2:
        near = centroids @ centroids.T
        mean = near[np.triu_indices(len(near), 1)].mean()
        while len(groups) > 2:
            link = {(i, j): near[np.ix_(groups[i], groups[j])].mean() for i in range(len(groups)) for j in range(i)}
            i, j = max(link, key=link.get)
            if link[i, j] < mean:
                break
            groups[j] += groups.pop(i)
    return [next(k for k, g in enumerate(groups) if i in g) for i in range(len(centroids))]


class LanguageModel:
    """Fitted hierarchy: one-versus-rest SVMs over families, one-versus-one SVMs within each."""

    def __init__(self, langs: list[str], x: np.ndarray, y: np.ndarray):
        self.langs = langs
        centroids = np.stack([x[y == i].mean(0) for i in range(len(langs))]) if langs else np.zeros((0, DIMS))
        centroids = centroids - centroids.mean(0) if len(langs) > 2 else centroids
        centroids /= np.maximum(np.linalg.norm(centroids, axis=1, keepdims=True), 1e-9)
        self.family = families(centroids)
        of = np.array(self.family)[y] if langs else y
        sign = lambda hit: np.where(hit, 1, -1).astype(np.float32)
        self.roots = np.stack([linear_svm(x, sign(of == k)) for k in sorted(set(self.family))]) if len(set(self.family)) > 1 else None
        self.pairs = []
        for i in range(len(langs)):
            for j in range(i):
                if self.family[i] == self.family[j]:
                    rows = (y == i) | (y == j)
                    self.pairs.append((i, j, linear_svm(x[rows], sign(y[rows] == i))))

    def predict(self, text: str | None) -> tuple[str, float]:
        if not text or not self.langs or not _LETTER.search(text):
            return "und", 0.0 if self.langs or not text else 0.0
        x = np.append(features(text), np.float32(1))
        share = np.ones(1)
        if self.roots is not None:
            e = 4.0 * (self.roots @ x)
            share = np.exp(e - e.max())
            share /= share.sum()
        best = int(share.argmax())
        members = [i for i, k in enumerate(self.family) if k == best]
        votes = {i: 1e-9 for i in members}
        for i, j, w in self.pairs:
            if self.family[i] == best:
                p = 1 / (1 + np.exp(-4.0 * float(w @ x)))
                votes[i] += p
                votes[j] += 1 - p
        total = sum(votes.values())
        top = max(votes, key=lambda i: (votes[i], -i))
        inner = votes[top] / (len(members) - 1) if len(members) > 1 else 1.0
        return self.langs[top], float(min(1.0, max(0.0, share[best] * inner))) if total else 0.0


def fit(docs: DataFrame, per_lang: int = PER_LANG, seed: int = 5) -> LanguageModel:
    """Fit on a sample of labelled rows: about `per_lang` texts of each of at most MOST_LANGS languages, by hash of id.

    docs: doc_id, text, lang; rows with null text or lang teach nothing. Sampled texts are used whole; what
    reaches the driver is one vector of DIMS numbers per sampled text, so its size has a fixed bound.
    """
    known = docs.where("text IS NOT NULL AND lang IS NOT NULL").select("doc_id", "text", "lang")
    counts = known.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(MOST_LANGS)
    shares = counts.select(F.col("lang").alias("__lang"), (F.lit(1.0 * per_lang) / F.col("count")).alias("__share"))
    picked = known.join(F.broadcast(shares), F.col("lang") == F.col("__lang")).where(unit("doc_id", seed=seed) < F.col("__share")).select("text", "lang")

    def vectors(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            keep = [bool(_LETTER.search(t)) for t in b["text"]]
            b = b[keep]
            yield pd.DataFrame({"lang": b["lang"], "x": [features(t).astype(np.float16).tobytes() for t in b["text"]]})

    got = picked.mapInPandas(vectors, "lang string, x binary").limit(int(1.5 * per_lang * MOST_LANGS)).toPandas().sort_values(["lang", "x"])
    langs = sorted(set(got["lang"]))
    x = np.stack([np.frombuffer(v, np.float16) for v in got["x"]]).astype(np.float32) if len(got) else np.zeros((0, DIMS), np.float32)
    return LanguageModel(langs, x, np.array([langs.index(v) for v in got["lang"]], int))


def identify(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """(doc_id, lang_pred, score) for each row; whole texts, one at a time. `und` with score 0 for a null text or one without letters."""
    held = docs.sparkSession.sparkContext.broadcast(cloudpickle.dumps(model))

    def predict(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        fitted = pickle.loads(held.value)
        for b in batches:
            out = [fitted.predict(t) for t in b["text"]]
            yield pd.DataFrame({"doc_id": b["doc_id"].astype("Int64"), "lang_pred": [p for p, _ in out], "score": [float(s) for _, s in out]})

    return docs.select("doc_id", "text").mapInPandas(predict, "doc_id long, lang_pred string, score double")
