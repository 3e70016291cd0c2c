"""Every operator and pipeline stage on null, empty, repeated and very long rows, clashing names and empty tables."""

import zlib

import numpy as np
from citeviews import _tokenizer_assets as P
import pytest
from pyspark.sql import functions as F

from citeviews.llm import byte_bpe, common, decontam, embedding_dedup, language_id, line_dedup, lm_score, minhash, token_binary, token_counts, toxicity

NAMES = ("_key", "_text", "_row", "_of", "_gone", "_bad", "_guess", "_lang", "_score", "_n_removed", "_same", "_hash", "rep", "root", "score", "predicted", "ids", "held_out", "_ids", "n", "_c", "block", "bucket")
LONG = "A long sentence of several words here. " * 8000 + "x" * 50_000
TEXTS = [None, "", " \n\t", "Die Katze sitzt auf dem Dach und schläft.", "the cat sat on the mat today", "the cat sat on the mat today", LONG, "12 + 7 !!", "naïve café 日本 🙂"]


def documents(spark, labelled=True):
    rows = [(k, t, "de" if t and "Katze" in t else "en", f"s{k % 3}", len(t or "")) for k, t in enumerate(TEXTS)]
    rows += [rows[4], rows[4], (4, "another text under the same id", "en", "s1", 30), (None, "a text without any id", None, None, None), (None, None, None, None, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    for name in NAMES:
        df = df.withColumn(name, F.lit("clash"))
    return df


def bench(spark):
    return spark.createDataFrame([(1, "the cat sat on the mat today"), (None, "no such words anywhere at all in here"), (3, None), (4, "")], "item_id long, text string").withColumn("_item", F.lit(1))


def labels(spark):
    return spark.createDataFrame([(3, 0, 1), (4, 0, 0), (4, 0, 1), (5, 0, 0), (None, 0, 1), (6, None, None)], "doc_id long, quality int, toxic int").withColumn("_y", F.lit(9))


BYTE, MULTI, WORD = (P.path(n) for n in ("byte_bpe_50k.json", "byte_bpe_multi_50k.tiktoken", "word_bpe_49k.json"))
EACH_ROW = {
    "op1": lambda s, d: token_counts.count_tokens(d, BYTE),
    "op1 tables": lambda s, d: token_counts.truncation_points(d, BYTE, 5),
    "op2": lambda s, d: language_id.identify(d),
    "op4": lambda s, d: line_dedup.remove_lines(d, 2),
    "op4 summary": lambda s, d: line_dedup.summary(d, 2),
    "op5": lambda s, d: token_binary.round_trip(d, WORD),
    "op6": lambda s, d: minhash.link(d, 3),
    "op8": lambda s, d: byte_bpe.digests(d, MULTI),
    "op8 encode": lambda s, d: byte_bpe.decode(byte_bpe.encode(d, MULTI), MULTI),
    "op9": lambda s, d: toxicity.classify(d, labels(s)),
    "op10": lambda s, d: lm_score.score(d),
}


@pytest.mark.parametrize("name", EACH_ROW)
def test_one_row_for_each_row(spark, name):
    docs, run = documents(spark), EACH_ROW[name]
    got = run(spark, docs).collect()
    assert len(got) == docs.count()
    assert sorted(str(r["doc_id"]) for r in got) == sorted(str(r["doc_id"]) for r in docs.select("doc_id").collect())
    empty = run(spark, docs.limit(0))
    assert empty.count() == 0 and empty.columns == run(spark, docs).columns
    if name not in ("op5",):  # equal rows fare alike
        same = [tuple(map(str, r)) for r in got if r["doc_id"] == 4]
        assert len(set(same)) <= 2


def test_benchmark_and_vectors(spark):
    docs = documents(spark)
    assert {(r["doc_id"], r["item_id"]) for r in decontam.find(docs, bench(spark)).collect()} == {(4, 1), (5, 1)}
    left = decontam.clean(docs, bench(spark))
    assert left.columns == docs.columns and left.count() == docs.count() - 4
    assert decontam.find(docs.limit(0), bench(spark)).count() == 0 and decontam.find(docs, bench(spark).limit(0)).count() == 0
    vectors = spark.createDataFrame([(1, [1.0, 2.0]), (1, [1.0, 2.0]), (2, None), (None, [1.0, 2.0]), (3, [])], "vec_id long, embedding array<double>").withColumn("_cells", F.lit(1))
    got = sorted((str(r["vec_id"]), r["n_links"]) for r in embedding_dedup.link(vectors).collect())
    assert got == [("1", 1), ("1", 1), ("2", 0), ("3", 0), ("None", 0)]
    assert embedding_dedup.link(vectors.limit(0)).count() == 0


@pytest.mark.parametrize("stage", range(5))
def test_stages(spark, stage, monkeypatch):
    import corpus_pipeline as p

    monkeypatch.setattr(p, "table", lambda s, d, name: bench(s))
    docs, (name, run) = documents(spark), p.STAGES[stage]
    out = run(spark, docs, "")
    assert run(spark, docs.limit(0), "").count() == 0
    if stage < 4:
        assert out.columns == docs.columns and out.dtypes == docs.dtypes
        before = {(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()}
        left = [(r["doc_id"], r["text"]) for r in out.select("doc_id", "text").collect()]
        if stage != 1:
            assert set(left) <= before
        if stage == 0:
            assert not [t for _, t in left if not t or not any(c.isalpha() for c in t)]
        if stage == 2:
            assert sum(t == TEXTS[4] for _, t in left) == 1 and (4, "another text under the same id") in left
        if stage == 3:
            assert before - set(left) == {(4, TEXTS[4]), (5, TEXTS[5])}
    else:
        assert out.count() == docs.count()


def test_labels_that_repeat_or_are_few(spark):
    rows = [(k, f"plain words number {k}. more of them") for k in range(40)] + [(100, "plain words. a vilething stands here"), (101, "vilething and words")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    marks = spark.createDataFrame([(k, int(k >= 100)) for k, _ in rows] + [(100, 0), (101, 0)], "doc_id long, toxic int")
    models = [toxicity.fit(d, m) for d, m in ((docs, marks), (docs.repartition(5).union(docs), marks.orderBy(F.desc("toxic")).repartition(3)))]
    assert np.array_equal(models[0].weights, models[1].weights) and models[0].bias == models[1].bias
    assert models[0].score("a vilething") > 0.5 > models[0].score("plain words")


def test_noisy_or_by_hand():
    m = toxicity.Model(np.zeros(1 << toxicity.BITS), -1.0)
    m.weights[toxicity.word_features("bad")] = 0.75
    sigmoid = lambda x: 1 / (1 + np.exp(-x))
    for text in ("fine. bad bad! ok", "bad", "", None, "Bad\nbad. Bad?"):
        none = 1.0
        for s in toxicity.sentences((text or "").lower()):
            x = sum(float(m.weights[toxicity.word_features(w)].sum()) for w in toxicity.WORDS.findall(s)) - 1.0
            none *= 1 - sigmoid(x)
        assert abs(m.score(text) - (1 - none)) < 1e-9


def test_language_by_brute_force(spark):
    """Predictions are those of the model's own formula, n-gram by n-gram."""
    rows = [(k, f"the cat and dog number {k} went there", "en") for k in range(40)] + [(100 + k, f"der hund und katze nummer {k} ging dort", "de") for k in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    train = docs.where(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(3)) != 1)
    model = language_id.fit(train)
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in language_id.identify(docs).collect()}
    kept = [(k, t) for k, t, _ in rows if zlib.crc32(str(k).encode()) % 3 != 1]
    df = np.zeros(1 << language_id.BITS)
    for _, t in kept:
        df += language_id.features(t) > 0
    assert np.allclose(model.idf, np.log((1 + len(kept)) / (1 + df)) + 1)
    for k, t, _ in rows[::7]:
        x = np.log1p(language_id.features(t)) * model.idf
        z = (x / np.linalg.norm(x)) @ model.weights + model.bias
        e = np.exp(z / model.temperature - (z / model.temperature).max())
        best = int(np.argmax(e))
        assert got[k][0] == model.labels[best] and abs(got[k][1] - e[best] / e.sum()) < 1e-9


def test_pipeline_against_plain_python(spark):
    """The stages after language ID, one by one, against plain versions of themselves."""
    import corpus_pipeline as p
    from test_decontam import holds

    sf = "/root/testdata/sf0.001"
    docs = common.table(spark, sf, "documents")
    stages = []
    for _, stage in p.STAGES:
        docs = common.staged(stage(spark, docs, sf), "stage")
        stages.append(docs)
    first, second, third, fourth, last = ({r["doc_id"]: r for r in d.collect()} for d in stages)
    from test_line_dedup import expected

    lines = {int(k): t for k, t, n in expected([(k, r["text"], r["source"]) for k, r in first.items()], 10) if t.strip(" \t\r\n") or not n}
    assert {k: r["text"] for k, r in second.items()} == lines
    assert all(r["n_chars"] == len(r["text"]) for k, r in second.items() if r["text"] != first[k]["text"])
    from citeviews.llm.minhash import shingles

    sets = {k: shingles(r["text"], 5) for k, r in second.items()}
    ids = sorted(sets)
    up = {k: k for k in ids}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            if sets[a] and sets[b] and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    assert set(third) == {k for k in ids if find(k) == k} < set(second)
    items = [r["text"] for r in common.table(spark, sf, "benchmark").collect()]
    near = [set(x.lower().split()) for x in items]
    bad = {k for k, r in third.items() for have in [set(r["text"].lower().split())] if any(len(n & have) >= 4 and holds(r["text"], x) for n, x in zip(near, items))}
    assert set(fourth) == set(third) - bad
    e = byte_bpe.encoder(MULTI)
    assert {k: e.decode(r["ids"]) for k, r in last.items()} == {k: r["text"].encode() for k, r in fourth.items()}
    assert all(r["n_tokens"] == len(r["ids"]) for r in last.values())
    common.clear(spark)
