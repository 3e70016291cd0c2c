"""Near-duplicate operators on planted cases: hot groups, shared means, any id type."""

import itertools
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from citeviews.llm import embedding_dedup as E
from citeviews.llm import minhash


def least_of(pairs, n):
    up = list(range(n))

    def find(x):
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for a, b in pairs:
        a, b = find(int(a)), find(int(b))
        up[max(a, b)] = min(a, b)
    return [find(x) for x in range(n)]


def planted(n, d, mean, seed=4):
    """Random vectors about a mean; pairs just above and below 0.95, exact copies, a hot cluster."""
    rng = np.random.default_rng(seed)
    x = rng.standard_normal((n, d)) + mean * np.sqrt(d) * np.eye(d)[0]
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    at = 0
    for cosine in (0.952, 0.96, 0.97, 0.99, 0.948, 0.94):
        for _ in range(n // 40):
            a = x[at]
            b = rng.standard_normal(d)
            b -= (b @ a) * a
            x[at + 1] = cosine * a + np.sqrt(1 - cosine**2) * b / np.linalg.norm(b)
            at += 2
    x[at : at + n // 20] = x[at]
    at += n // 20
    hot = x[at] + 0.15 * rng.standard_normal((n // 10, d)) / np.sqrt(d)
    x[at : at + n // 10] = hot / np.linalg.norm(hot, axis=1, keepdims=True)
    return (x * rng.uniform(0.5, 2.0, (n, 1))).astype(np.float32)[rng.permutation(n)]


@pytest.mark.parametrize("mean", [0.0, 1.0])
def test_planted_vectors(spark, mean, monkeypatch):
    monkeypatch.setattr(E, "TILE", 256)
    n = 4000
    x = planted(n, 48, mean)
    df = spark.createDataFrame([(i, [float(v) for v in r]) for i, r in enumerate(x)], "vec_id long, embedding array<float>").withColumn("rep", F.lit("x")).withColumn("_v", F.lit(1))
    got = {r["vec_id"]: r for r in E.link(df.repartition(7)).collect()}
    y = x.astype(np.float64)
    y /= np.linalg.norm(y, axis=1, keepdims=True)
    near = y @ y.T >= 0.95
    np.fill_diagonal(near, False)
    want, links = least_of(zip(*np.nonzero(near)), n), near.sum(axis=1)
    found = np.array([got[i]["n_links"] for i in range(n)])
    assert (found <= links).all(), "no link below the threshold"
    recall = found.sum() / links.sum()
    sparse = links <= 3  # planted pairs, apart from the hot groups
    assert recall >= 0.97 and found[sparse].sum() >= 0.97 * links[sparse].sum(), recall
    assert np.mean([got[i]["component_id"] == want[i] for i in range(n)]) >= 0.98
    assert all(r["kept"] == (r["vec_id"] == r["component_id"]) for r in got.values())


def test_distance_apart(spark):
    x = planted(600, 32, 1.0)
    df = spark.createDataFrame([([float(v) for v in r],) for r in x], "_v array<float>")
    y = x / np.linalg.norm(x, axis=1, keepdims=True)
    assert abs(E.distance_apart(df, 32) - np.sqrt(np.mean((y[:, None] - y[None]) ** 2) * 32)) < 1e-3
    a, b = E.plan(100_000, 0.95, 0.99), E.plan(100_000, 0.95, 0.99, 1.0)
    assert b[0] > a[0] and b[1] > a[1]


def test_ids_of_any_type(spark):
    rows = [("b", [1.0, 0.0]), ("a", [2.0, 0.01]), ("c", [0.0, 1.0]), (None, [1.0, 0.0]), ("d", None), ("b", [1.0, 0.0]), ("e", [1.0, 0.0, 0.0]), ("f", [-0.0, 3.0])]
    df = spark.createDataFrame(rows, "vec_id string, embedding array<double>").withColumn("_key", F.lit(1)).withColumn("root", F.lit(1))
    got = sorted((str(r["vec_id"]), r["n_links"], str(r["component_id"]), r["kept"]) for r in E.link(df).collect())
    assert got == [("None", 0, "None", True), ("a", 2, "a", True), ("b", 2, "a", False), ("b", 2, "a", False), ("c", 1, "c", True), ("d", 0, "d", True), ("e", 0, "e", True), ("f", 1, "c", False)]
    texts = [("z", "one two three four"), ("y", "One  two three four"), ("x", "five six"), (None, "one two three four"), ("w", None), ("z", "other words here now")]
    df = spark.createDataFrame(texts, "doc_id string, text string").withColumn("rep", F.lit(1)).withColumn("_set", F.lit(1))
    got = {(r["doc_id"], r["n_shingles"], r["component_id"]) for r in minhash.link(df, 3).collect()}
    assert got == {("z", 2, "y"), ("y", 2, "y"), ("x", 1, "x"), (None, 2, None), ("w", 0, "w")}


def test_sets_that_equal_in_another_order_are_verified(spark):
    # The same shingles in other sequences, and one text of another set.
    texts = ["a b a b a", "b a b a b", "a b a b a b a", "a b c a b"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in minhash.link(df, 3, Fraction(85, 100)).collect()}
    assert got == {0: 0, 1: 0, 2: 0, 3: 3}


def test_groups_of_thousands(spark):
    rng = np.random.default_rng(2)
    words = [f"w{k}" for k in range(400)]
    base = list(rng.choice(words, 120))
    texts = []
    for k in range(1500):
        t = list(base)
        for j in rng.integers(0, 120, int(k % 4)):
            t[j] = f"x{k}"
        texts.append(" ".join(t))
    texts += [" ".join(base)] * 1500 + [" ".join(rng.choice(words, 80)) for _ in range(300)] + ["long " * 50_000]
    sets = [minhash.shingles(t, 5) for t in texts]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(9)
    got = {r["doc_id"]: r["component_id"] for r in minhash.link(df).collect()}
    distinct = {}
    for i, t in enumerate(texts):
        distinct.setdefault(t, i)
    reps = sorted(distinct.values())
    near = [(a, b) for a, b in itertools.combinations(reps[:1700], 2) if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b])] if len(reps) <= 2200 else []
    want = least_of([*near, *((distinct[t], i) for i, t in enumerate(texts))], len(texts))
    assert [got[i] for i in range(len(texts))] == want
