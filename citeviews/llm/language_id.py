"""Language ID: sparse multinomial logistic regression on TF-IDF n-grams.

Character n-grams of one to three code points are hashed to ``1 << BITS``
features.  Document frequencies come from all training documents; weights are
fitted by follow-the-regularised-leader with an elastic net on a sample of
about ``per_label`` documents of each language and ``most`` in all, a documented bound;
a part of that sample sets the temperature of the probabilities.

Rows: a null text, or one without letters, is ``und`` with score 0; repeated
rows are predicted each, and learnt from each; a null id has no remainder, such
rows are learnt from; equal probabilities go to the language that comes first by
name; the sample is put in order before it is learnt, so results don't depend on
how rows lie; a very long text is read once, its n-grams are counted in a
vector of fixed size; with no labelled training rows all are ``und``; an empty
table gives an empty result; other columns are not read, and ``predict`` keeps
them whatever their names (those named as its own results are replaced).
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, fold, labelled_sample, packed

BITS = 15
LETTER = regex.compile(r"\p{L}")
_MIX = (np.uint32(0x9E3779B1), np.uint32(0x85EBCA77), np.uint32(0xC2B2AE3D))


def features(text: str) -> np.ndarray:
    """Count of each hashed n-gram of the whole text."""
    a = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    out = np.zeros(1 << BITS, np.int64)
    h = np.zeros(len(a), np.uint32)
    for n in range(min(3, len(a))):
        h = (h[: len(a) - n] + a[n:] + np.uint32(1)) * _MIX[n]
        out += np.bincount(((h ^ (h >> np.uint32(15))) * _MIX[2]) >> np.uint32(32 - BITS), minlength=1 << BITS)
    return out


def document_frequencies(texts: DataFrame) -> tuple[np.ndarray, int]:
    """In how many texts of the column ``_text`` each feature occurs, and their number."""

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        seen, n = np.zeros(1 << BITS, np.int64), 0
        for batch in batches:
            for t in batch["_text"]:
                seen += features(t) > 0
                n += 1
        at = np.flatnonzero(seen)
        yield pd.DataFrame({"bin": np.append(at, -1), "n": np.append(seen[at], n)})

    rows = texts.mapInPandas(count, "bin int, n long").groupBy("bin").agg(F.sum("n").alias("n")).toArrow().to_pandas()
    df = np.zeros(1 << BITS)
    bins, ns = rows["bin"].to_numpy(), rows["n"].to_numpy()
    df[bins[bins >= 0]] = ns[bins >= 0]
    return df, int(ns[bins < 0].sum())


@dataclass
class Model:
    labels: list[str]
    idf: np.ndarray
    weights: np.ndarray
    bias: np.ndarray
    temperature: float = 1.0

    def vector(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        counts = features(text)
        at = np.flatnonzero(counts)
        x = np.log1p(counts[at]) * self.idf[at]
        return at, x / max(1e-12, float(np.sqrt(x @ x)))

    def logits(self, text: str) -> np.ndarray:
        at, x = self.vector(text)
        return x @ self.weights[at] + self.bias

    def predict(self, text: str | None) -> tuple[str, float]:
        if not text or not self.labels or not LETTER.search(text):
            return "und", 0.0
        p = _softmax(self.logits(text) / self.temperature)
        k = int(np.argmax(p))
        return self.labels[k], float(p[k])


def _softmax(x: np.ndarray) -> np.ndarray:
    e = np.exp(x - x.max(axis=-1, keepdims=True))
    return e / e.sum(axis=-1, keepdims=True)


def ftrl(rows: list[tuple[np.ndarray, np.ndarray, int]], width: int, classes: int, alpha: float = 1.0, beta: float = 1.0, l1: float = 0.02, l2: float = 0.1, passes: int = 3) -> tuple[np.ndarray, np.ndarray]:
    """Weights and biases by follow-the-regularised-leader, row by row."""
    z, n = np.zeros((width + 1, classes)), np.zeros((width + 1, classes))

    def weights(at):
        w = -(z[at] - np.sign(z[at]) * l1) / ((beta + np.sqrt(n[at])) / alpha + l2)
        return np.where(np.abs(z[at]) > l1, w, 0.0)

    for _ in range(passes):
        for at, x, y in rows:
            at, x = np.append(at, width), np.append(x, 1.0)
            w = weights(at)
            g = _softmax(x @ w)
            g[y] -= 1.0
            g = x[:, None] * g[None, :]
            step = (np.sqrt(n[at] + g * g) - np.sqrt(n[at])) / alpha
            z[at] += g - step * w
            n[at] += g * g
    w = weights(np.arange(width + 1))
    return w[:-1], w[-1]


def best_temperature(logits: np.ndarray, y: np.ndarray) -> float:
    """The temperature with the least log loss, on a fixed grid."""
    if not len(y):
        return 1.0
    grid = np.exp(np.linspace(np.log(0.05), np.log(5.0), 47))
    loss = [-np.log(np.maximum(_softmax(logits / t)[np.arange(len(y)), y], 1e-12)).mean() for t in grid]
    return float(grid[int(np.argmin(loss))])


def fit(train: DataFrame, text: str = "text", lang: str = "lang", key: str = "doc_id", per_label: int = 1200, most: int = 24_000) -> Model:
    """Learn from the rows given, all of them for frequencies."""
    rows = bounded_batches(train).where(F.col(text).isNotNull()).select(F.col(key).alias("_key"), F.col(text).alias("_text"), F.col(lang).alias("_lang"))
    df, total = document_frequencies(rows.select("_text"))
    idf = np.log((1.0 + total) / (1.0 + df)) + 1.0
    sample = labelled_sample(rows.where(F.col("_lang").isNotNull()), "_lang", "_key", per_label, most).toArrow().to_pandas()
    sample["order"] = pd.util.hash_pandas_object(sample["_key"].astype(str), index=False).to_numpy()
    sample = sample.sort_values(["order", "_text"], kind="stable")
    labels = sorted(set(sample["_lang"]))
    model = Model(labels, idf, np.zeros((1 << BITS, len(labels))), np.zeros(len(labels)))
    if not labels:
        return model
    of = {x: k for k, x in enumerate(labels)}
    data = [(*model.vector(t), of[y]) for t, y in zip(sample["_text"], sample["_lang"]) if LETTER.search(t)]
    model.weights, model.bias = ftrl([r for k, r in enumerate(data) if k % 5], 1 << BITS, len(labels))
    aside = data[::5]
    if aside:
        model.temperature = best_temperature(np.array([x @ model.weights[at] + model.bias for at, x, _ in aside]), np.array([y for *_, y in aside]))
    return model


def predict(docs: DataFrame, model: Model, text: str = "text", out: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """Adds the predicted language and its probability; keeps all other columns."""
    shared = bounded_batches(docs).sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("lang string, score double")
    def guess(texts: pd.Series) -> pd.DataFrame:
        m = shared.value
        return pd.DataFrame([m.predict(t) for t in texts], columns=["lang", "score"])

    kept = [F.col("_row").getField(c).alias(c) for c in docs.columns if c not in out]
    return packed(docs, _guess=guess(F.col(text))).select(*kept, F.col("_guess.lang").alias(out[0]), F.col("_guess.score").alias(out[1]))


def identify(docs: DataFrame, text: str = "text", lang: str = "lang", key: str = "doc_id", folds: int = 3, held: int = 1, per_label: int = 1200) -> DataFrame:
    """(key, held_out, lang_pred, score) of every document."""
    rows = docs.select(F.col(key), F.col(text), F.col(lang), F.coalesce(fold(F.col(key), folds) == held, F.lit(False)).alias("held_out"))
    model = fit(rows.where(~F.col("held_out") & F.col(lang).isNotNull()), text, lang, key, per_label)
    return predict(rows.select(key, "held_out", text), model, text).select(key, "held_out", "lang_pred", "score")
