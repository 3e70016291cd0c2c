"""Context-tree weighting against its definition: ratios of weighted probabilities."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from citeviews.llm import lm_score
from citeviews.llm.common import words_of
from citeviews.llm.context_tree import Model, counted, stream

TEXTS = [b"abracadabra", b"the cat sat on the mat", b"", b"abba aab"]


def weighted(seen, d, depth):
    """Probability of a node's bits, mixed over all trees below it."""
    zero = sum(b == 0 for _, b in seen)
    one = len(seen) - zero
    kt = math.exp(math.lgamma(zero + 0.5) + math.lgamma(one + 0.5) - math.lgamma(zero + one + 1)) / math.pi
    if d == depth:
        return kt
    below = 1.0
    for last in {c[-1 - d] for c, _ in seen}:
        below *= weighted([x for x in seen if x[0][-1 - d] == last], d + 1, depth)
    return (kt + below) / 2


def places(text, depth):
    padded = b"\n" * depth + text + b"\n"
    return [(padded[i - depth : i], padded[i]) for i in range(depth, len(padded))]


def by_definition(train, text, depth):
    met = [x for t in train for x in places(t, depth)]
    total = 0.0
    for context, byte in places(text, depth):
        for j in range(8):
            bit = byte >> (7 - j) & 1
            seen = [(c, s >> (7 - j) & 1) for c, s in met if s >> (8 - j) == byte >> (8 - j)]
            total += math.log10(weighted([*seen, (context, bit)], 0, depth) / weighted(seen, 0, depth))
    return total


@pytest.mark.parametrize("depth", [0, 1, 2, 3])
def test_scores_are_the_definition(depth):
    model = Model(*counted(stream(TEXTS, depth)[0]), depth)
    for text in (b"abracadabra", b"abraxas", b"zzz", b"", b"the zebra sat", b"q\xc3\xa9"):
        ours = model.score(stream([text], depth)[0]).sum()
        assert math.isclose(ours, by_definition(TEXTS, text, depth), rel_tol=1e-5), (depth, text)


def test_scores_of_documents_are_the_definition(spark):
    texts = ["abra cadabra", "The cat sat", "a cat", "", "zzé x", "the abra", None, "unmet words here"] * 2
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("score", F.lit("x")).withColumn("_key", F.lit(0))
    got = {r["doc_id"]: r for r in lm_score.score(df, depth=3).collect()}
    bodies = [b" ".join(words_of(t)) for t in texts]
    train = [b for i, b in enumerate(bodies) if not got[i]["held_out"]]
    assert 0 < len(train) < len(texts)
    for i, b in enumerate(bodies):
        want = by_definition(train, b, 3)
        assert math.isclose(got[i]["score"], want, rel_tol=1e-5)
        assert got[i]["n_coded"] == len(b) + 1
        assert math.isclose(got[i]["bits_per_byte"], -want * math.log2(10) / (len(b) + 1), rel_tol=1e-5)


def test_repeated_null_and_long_rows(spark):
    long = "word " * 60_000 + "x" * 50_000
    df = spark.createDataFrame([(1, "a b"), (1, "a b"), (None, "a b"), (2, long), (3, None)], "doc_id long, text string")
    got = lm_score.score(df).collect()
    assert len(got) == 5 and len({(r["score"], r["base_score"]) for r in got if r["n_tokens"] == 3}) == 1
    assert {r["n_tokens"] for r in got} == {3, 60_002, 1}


def test_counts_merge():
    parts = [(np.array([1, 3], np.uint64), np.array([2, 5], np.int32)), (np.array([0, 3], np.uint64), np.array([1, 1], np.int32))]
    keys, ns = lm_score._merged(parts)
    assert keys.tolist() == [0, 1, 3] and ns.tolist() == [1, 2, 6] and not parts
