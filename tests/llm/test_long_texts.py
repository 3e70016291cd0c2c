"""Very long words, thousands of special strings, long texts in chunks."""

import time

import numpy as np
from citeviews import _tokenizer_assets as P
import pytest
from pyspark.sql import functions as F

from citeviews.llm import byte_bpe, lm_score, token_counts

BYTE, MULTI = P.path("byte_bpe_50k.json"), P.path("byte_bpe_multi_50k.tiktoken")


@pytest.fixture(scope="module")
def hf():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(BYTE)


def letters(n, seed=1):
    return "".join(np.random.default_rng(seed).choice(list("etaoinshrdlu"), n))


def test_one_word_of_a_million_letters(hf):
    word = letters(1_000_000)
    c, began = token_counts.counter(BYTE), time.time()
    assert c.count(word) == len(hf.encode(word, add_special_tokens=False).ids)
    t = token_counts.PrefixTable(c, word)
    assert t.count() == c.count(word)
    keep = t.truncate(1000)
    assert t.count(keep) <= 1000 and t.count(keep) == len(hf.encode(word[:keep], add_special_tokens=False).ids)
    assert all(t.count(k) > 1000 for k in range(keep + 1, keep + 50))
    assert time.time() - began < 60


def test_thousands_of_special_strings(hf):
    text = "".join(f"a{k}  <|endoftext|>" for k in range(5000)) + "<|endof"
    c = token_counts.counter(BYTE)
    assert c.count(text) == len(hf.encode(text, add_special_tokens=False).ids)
    t = token_counts.PrefixTable(c, text)
    for k in [*range(60), len(text) - 1, len(text)]:
        assert t.count(k) == len(hf.encode(text[:k], add_special_tokens=False).ids), k


def test_every_prefix(hf):
    for text in ("it's we'll they're  I've\t\tx \n\n y!!'ll 'l", "naïve  日本 🙂x", "  <|endoftext|> <|x <|endoftext|>'s", "　a \x85b", "12 345,6.7"):
        t = token_counts.PrefixTable(token_counts.counter(BYTE), text)
        assert [t.count(k) for k in range(len(text) + 1)] == [len(hf.encode(text[:k], add_special_tokens=False).ids) for k in range(len(text) + 1)], text


def test_budgets_from_a_stored_table(spark, hf, tmp_path):
    texts = ["one two three four five", None, "", letters(5000), "a <|endoftext|> b"]
    docs = spark.createDataFrame([*enumerate(texts), (0, texts[0]), (None, "x y")], "doc_id long, text string").withColumn("counts", F.lit(1)).withColumn("_c", F.lit(2))
    token_counts.prefix_tables(docs, BYTE).write.parquet(str(tmp_path / "t"))
    stored = spark.read.parquet(str(tmp_path / "t"))
    for budget in (0, 1, 3, 100):
        for r in token_counts.truncation_of(stored, budget).collect():
            text = "x y" if r["doc_id"] is None else texts[r["doc_id"]] or ""
            counts = [len(hf.encode(text[:k], add_special_tokens=False).ids) for k in range(min(len(text), 400) + 1)]
            assert r["n_tokens"] <= budget and (r["keep_chars"] > 399 or r["keep_chars"] == max(k for k, n in enumerate(counts) if n <= budget))
    assert token_counts.prefix_tables(docs.limit(0), BYTE).count() == 0


def tik():
    import base64

    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(MULTI, "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_chunks_are_encoded_where_they_lie(spark):
    e = tik()
    texts = ["word and  word\n" * 40, "x" * 700 + " tail of it", " " * 300 + "end", "aé日🙂 " * 120, "y" * 64 + " " + "z" * 200 + " " + "w " * 90, "short", None, ""]
    rows = [(i, t) for i, t in enumerate(texts)] + [(0, texts[1]), (None, texts[0]), (None, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("_row", F.lit(1)).withColumn("_k", F.lit(1)).withColumn("ids", F.lit(1))
    got = sorted(((str(r["doc_id"]), tuple(r["ids"])) for r in byte_bpe.encode(df, MULTI, chunk=64, overlap=16).collect()))
    assert got == sorted((str(i), tuple(e.encode_ordinary(t or ""))) for i, t in rows)


def test_a_text_of_many_chunks(spark):
    text = "The quick brown fox, jumped over 12 dogs.\n" * 60_000 + letters(150_000) + " end" * 1000
    df = spark.createDataFrame([(1, text), (2, text[:-5])], "doc_id long, text string")
    e = tik()
    got = {r["doc_id"]: list(r["ids"]) for r in byte_bpe.encode(df, MULTI).collect()}
    # The library recurses on very long words, so those are encoded piece by piece here.
    own = byte_bpe.encoder(MULTI)
    for k, t in ((1, text), (2, text[:-5])):
        assert got[k] == own.ids(byte_bpe.bpe.UNIT.findall(t)).tolist()
    head = "The quick brown fox, jumped over 12 dogs.\n" * 3000
    assert own.encode(head) == e.encode_ordinary(head)


def test_scores_do_not_depend_on_buckets_or_shares(spark, monkeypatch):
    rng = np.random.default_rng(3)
    docs = spark.createDataFrame([(k, "".join(rng.choice(list("abcde "), 3000))) for k in range(30)], "doc_id long, text string")
    want = {r["doc_id"]: r["score"] for r in lm_score.score(docs).collect()}
    monkeypatch.setattr(lm_score, "BLOCK", 10_000)
    monkeypatch.setattr(lm_score, "TOGETHER", 2)
    monkeypatch.setattr(lm_score, "SIZE", 20_000)
    assert lm_score.buckets_of(90_000) == 384
    got = {r["doc_id"]: r["score"] for r in lm_score.score(docs).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) <= 1e-5 * abs(want[k]) for k in want)
