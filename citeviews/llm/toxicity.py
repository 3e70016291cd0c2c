"""Toxicity by multiple-instance learning.

A document is toxic as soon as one of its sentences is: the probability that
none is, is the product over sentences (noisy-or).  Sentence scores are linear
in hashed words and their first letters, trained from document labels alone by
proximal gradient steps, and so also say which sentences offend.

The fit takes a sample of about ``per_label`` documents of each label, a
documented bound.  Features carry weight if ``LEAST`` toxic documents hold them
(all of them, if there are fewer) and ``MORE`` times the share of toxic than of
clean documents does.

Rows: null and empty texts get the score of no sentence (0); repeated rows are
scored each and learnt once; rows that share an id are learnt each with the
id's label; of labels that share an id, toxic wins; a null id has no label;
the sample is put in order before it is learnt, so the model doesn't depend on
how rows lie; a very long text is one row, its sentences are scored one by one;
with no labelled training rows every score is 0; an empty table gives an empty
result; other columns are not read, by ``score`` kept (``score`` and
``predicted`` are replaced).
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, fold, labelled_sample

#: Parameters: bits of a feature's hash; toxic documents that must hold a feature, and how much commoner it is there.
BITS, LEAST, MORE = 20, 3, 2.0
SENTENCE = re.compile(r"[.!?\n]+")
WORDS = re.compile(r"[^\W_]+")


def word_features(word: str) -> list[int]:
    """Hashed features of a lower-case word: itself and its first four to six letters."""
    names = [f"w:{word}", *(f"{k}:{word[:k]}" for k in (4, 5, 6) if len(word) >= k)]
    return [zlib.crc32(n.encode("utf-8", "surrogatepass")) & ((1 << BITS) - 1) for n in names]


def sentences(text: str) -> list[str]:
    return [s for s in SENTENCE.split(text) if s.strip()]


class _Weights(dict):
    def __init__(self, model: "Model"):
        super().__init__()
        self.model = model

    def __missing__(self, word: str) -> float:
        if len(self) > 400_000:
            self.clear()
        w = float(self.model.weights[word_features(word)].sum())
        if len(word) < 100:
            self[word] = w
        return w


@dataclass
class Model:
    weights: np.ndarray
    bias: float
    words: dict = field(default=None, repr=False)

    def __getstate__(self):
        return {"weights": self.weights, "bias": self.bias, "words": None}

    def sentence_scores(self, text: str | None) -> np.ndarray:
        """Probability of each sentence of a text to be toxic."""
        if self.words is None:
            self.words = _Weights(self)
        get, find = self.words.__getitem__, WORDS.findall
        sums = [sum(map(get, find(s))) for s in SENTENCE.split((text or "").lower()) if s.strip()]
        x = np.array(sums, dtype=np.float64) + self.bias
        return 1.0 / (1.0 + np.exp(-np.clip(x, -60, 60)))

    def score(self, text: str | None) -> float:
        p = self.sentence_scores(text)
        return float(-np.expm1(np.log1p(-np.minimum(p, 1 - 1e-12)).sum())) if len(p) else 0.0


def train(texts: list[str], labels: np.ndarray, weight: np.ndarray, steps: int = 500, rate: float = 1.5, l1: float = 1e-4) -> Model:
    """Proximal gradient with per-coordinate rates on the noisy-or log loss."""
    sent, feat, doc_of = [], [], []
    cache: dict[str, list[int]] = {}
    for d, text in enumerate(texts):
        for s in sentences(text.lower()):
            k = len(doc_of)
            doc_of.append(d)
            for w in set(WORDS.findall(s)):
                f = cache.get(w)
                if f is None:
                    f = cache[w] = word_features(w)
                feat.extend(f)
                sent.extend([k] * len(f))
    if not doc_of or not labels.any():
        return Model(np.zeros(1 << BITS), -40.0 if not labels.any() else 0.0)
    sent, feat, doc_of = np.array(sent, np.int32), np.array(feat, np.int32), np.array(doc_of, np.int32)
    # Only features that some toxic documents hold can carry weight.
    pairs = np.unique(feat.astype(np.int64) * len(texts) + doc_of[sent])
    held, at = pairs // len(texts), pairs % len(texts)
    toxic = np.bincount(held, labels[at], 1 << BITS)
    clean = np.bincount(held, 1.0 - labels[at], 1 << BITS)
    rate_toxic, rate_clean = (toxic + 0.5) / (labels.sum() + 1), (clean + 0.5) / ((1 - labels).sum() + 1)
    useful = (toxic >= min(LEAST, labels.sum())) & (rate_toxic > MORE * rate_clean)
    keep = useful[feat]
    sent, feat = sent[keep], feat[keep]
    names, feat = np.unique(feat, return_inverse=True)
    w, b = np.zeros(len(names)), -6.0
    sq, sq_b = np.full(len(names), 1e-8), 1e-8
    weight = weight / weight.sum()
    for _ in range(steps):
        x = np.bincount(sent, w[feat], len(doc_of)) + b
        p = 1.0 / (1.0 + np.exp(-np.clip(x, -60, 60)))
        none = np.bincount(doc_of, np.log1p(-np.minimum(p, 1 - 1e-9)), len(texts))
        pull = np.where(labels == 1, -np.exp(none) / np.maximum(-np.expm1(none), 1e-9), 1.0) * weight
        g = pull[doc_of] * p
        gw, gb = np.bincount(feat, g[sent], len(names)), g.sum()
        sq, sq_b = sq + gw * gw, sq_b + gb * gb
        step = rate / np.sqrt(sq)
        w = w - step * gw
        w = np.sign(w) * np.maximum(np.abs(w) - np.minimum(step, 50.0) * l1 * 0.01, 0.0)
        b -= rate / np.sqrt(sq_b) * gb
    out = np.zeros(1 << BITS)
    out[names] = w
    return Model(out, float(b))


def fit(docs: DataFrame, labels: DataFrame, text: str = "text", key: str = "doc_id", label: str = "toxic", per_label: int = 2500) -> Model:
    """Learn from the labelled documents among those given."""
    marked = labels.select(F.col(key).alias("_key"), F.col(label).cast("int").alias("_y")).where("_y in (0, 1)").groupBy("_key").agg(F.max("_y").alias("_y"))
    counts = {r["_y"]: r["count"] for r in marked.groupBy("_y").count().collect()}
    sample = labelled_sample(marked, "_y", "_key", per_label)
    rows = docs.select(F.col(key).alias("_key"), F.col(text).alias("_text")).where("_text is not null")
    got = rows.join(F.broadcast(sample), "_key").toArrow().to_pandas().drop_duplicates(["_key", "_text"]).sort_values(["_key", "_text"])
    if not len(got):
        return Model(np.zeros(1 << BITS), -40.0)
    y = got["_y"].to_numpy(np.float64)
    size = {v: max(1, int((y == v).sum())) for v in (0, 1)}
    weight = np.where(y == 1, counts.get(1, 0) / size[1], counts.get(0, 0) / size[0])
    return train(got["_text"].tolist(), y, weight)


def score(docs: DataFrame, model: Model, text: str = "text", threshold: float = 0.7) -> DataFrame:
    """Adds ``score`` and ``predicted``."""
    shared = bounded_batches(docs).sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def of(texts: pd.Series) -> pd.Series:
        return pd.Series([shared.value.score(t) for t in texts], dtype="float64")

    return docs.withColumn("score", of(F.col(text))).withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def offending(docs: DataFrame, model: Model, text: str = "text", key: str = "doc_id", threshold: float = 0.5) -> DataFrame:
    """(key, sentence_no, sentence, score) of the sentences that offend."""
    shared = bounded_batches(docs).sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("array<struct<sentence_no:int,sentence:string,score:double>>")
    def of(texts: pd.Series) -> pd.Series:
        found = []
        for t in texts:
            p = shared.value.sentence_scores(t)
            found.append([{"sentence_no": k, "sentence": s.strip(), "score": float(x)} for k, (s, x) in enumerate(zip(sentences(t or ""), p)) if x >= threshold])
        return pd.Series(found)

    return docs.select(F.col(key), F.explode(of(F.col(text))).alias("_s")).select(key, "_s.*")


def classify(docs: DataFrame, labels: DataFrame, text: str = "text", key: str = "doc_id", folds: int = 3, held: int = 1, threshold: float = 0.7, per_label: int = 2500) -> DataFrame:
    """(key, held_out, score, predicted) of every document."""
    rows = docs.select(F.col(key), F.col(text), F.coalesce(fold(F.col(key), folds) == held, F.lit(False)).alias("held_out"))
    model = fit(rows, labels.where(F.coalesce(fold(F.col(key), folds) != held, F.lit(False))), text, key, per_label=per_label)
    return score(rows, model, text, threshold).select(key, "held_out", "score", "predicted")
