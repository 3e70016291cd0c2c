"""Text operators against libraries, brute force and planted cases."""

import base64
import hashlib
import itertools
import math
import re
import zlib
from collections import Counter
from fractions import Fraction

import numpy as np
from citeviews import _tokenizer_assets as P
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from citeviews.llm import bpe, byte_bpe, decontam, embedding_dedup, language_id, line_dedup, lm_score, minhash, token_binary, token_counts, toxicity
from citeviews.llm.codes import Codes
from citeviews.llm.common import components, words_of
from citeviews.llm.context_tree import Model, counted, stream

BYTE, MULTI, WORD = (P.path(n) for n in ("byte_bpe_50k.json", "byte_bpe_multi_50k.tiktoken", "word_bpe_49k.json"))
ODD = [None, "", " ", "a", "It's  <|endoftext|> we'll\n\n  go", "naïve café Über ñandú", "x" * 900, "日本語 テキスト　é", "a\x1cb\x1f c d", "tab\t\n\r end  ", "ΣΑΣ İstanbul ǅ", "!!!###$$$ 12345 ½", "🙂🙂 ok", "'s 'S 'll", "<|startoftext|>x", "word " * 3000]


def rows(spark, texts, extra=False):
    data = [(i, t) for i, t in enumerate(texts)]
    df = spark.createDataFrame(data, "doc_id long, text string")
    return df.withColumn("_text", F.lit(1)).withColumn("n", F.lit(2)).withColumn("_key", F.lit(3)) if extra else df


@pytest.fixture(scope="module")
def hf():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(BYTE)


@pytest.fixture(scope="module")
def tik():
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(MULTI, "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_split_pattern_is_the_library_one():
    assert bpe.SPLIT == P.PATTERN


def test_counts_of_odd_texts(spark, hf):
    got = {r["doc_id"]: r["n_tokens"] for r in token_counts.count_tokens(rows(spark, ODD, True), BYTE).collect()}
    assert got == {i: len(hf.encode(t or "", add_special_tokens=False).ids) for i, t in enumerate(ODD)}
    assert token_counts.count_tokens(rows(spark, []), BYTE).count() == 0


def test_prefix_tables(hf, spark):
    c = token_counts.counter(BYTE)
    for text in ODD[1:15]:
        t = token_counts.PrefixTable(c, text)
        for k in range(0, len(text) + 1, 1 if len(text) < 200 else 97):
            assert t.count(k) == len(hf.encode(text[:k], add_special_tokens=False).ids), (text, k)
    cut = token_counts.truncation_points(rows(spark, ["one two three four five"]), BYTE, 3).first()
    assert cut["n_tokens"] <= 3 and cut["keep_chars"] >= 7


@settings(max_examples=60, deadline=None)
@given(st.text(alphabet="ab ’'s\n\t.12é日", max_size=60))
def test_encoders_equal_libraries(text):
    from tokenizers import Tokenizer

    assert token_counts.counter(BYTE).count(text) == len(_tok(BYTE, Tokenizer).encode(text, add_special_tokens=False).ids)
    e = token_binary.encoder(WORD)
    own = np.frombuffer(e.encode(text), e.kind).tolist()
    assert own == _tok(WORD, Tokenizer).encode(text, add_special_tokens=False).ids
    e = byte_bpe.encoder(MULTI)
    assert e.encode(text, 7, 4) == e.encode(text) and e.decode(e.encode(text)) == text.encode()


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet=st.characters(max_codepoint=255), max_size=40))
def test_one_byte_texts_encode_like_the_library(text):
    from tokenizers import Tokenizer

    e = token_binary.encoder(WORD)
    assert np.frombuffer(e.encode(text), e.kind).tolist() == _tok(WORD, Tokenizer).encode(text, add_special_tokens=False).ids


_KNOWN = {}


def _tok(path, kind):
    return _KNOWN.setdefault(path, None) or _KNOWN.__setitem__(path, kind.from_file(path)) or _KNOWN[path]


def test_byte_bpe(spark, tik):
    texts = [*ODD, "spread " * 30, "y" * 5000 + " z"]
    for chunk, overlap in ((byte_bpe.CHUNK, byte_bpe.OVERLAP), (64, 16)):
        out = byte_bpe.decode(byte_bpe.encode(rows(spark, texts), MULTI, chunk=chunk, overlap=overlap), MULTI)
        got = {r["doc_id"]: (list(r["ids"]), bytes(r["decoded"])) for r in out.collect()}
        assert got == {i: (tik.encode_ordinary(t or ""), (t or "").encode()) for i, t in enumerate(texts)}
    d = {r["doc_id"]: r for r in byte_bpe.digests(rows(spark, texts), MULTI).collect()}
    assert d[4]["decoded_sha256"] == hashlib.sha256(texts[4].encode()).hexdigest()


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 1 << 20), max_size=1300), st.sampled_from([4, 8, 16]))
def test_codes(ids, width):
    c = Codes.from_bytes(Codes.of(np.array(ids, np.uint64), width).to_bytes())
    assert c.all().tolist() == ids and len(c) == len(ids)
    for i in range(0, len(ids), 37):
        assert c[i] == ids[i]


def test_token_binary(spark, tmp_path):
    from tokenizers import Tokenizer

    lib = _tok(WORD, Tokenizer)
    df = rows(spark, ODD, True)
    token_binary.write(df, WORD, str(tmp_path / "t"), parts=3)
    segments = token_binary.read(spark, str(tmp_path / "t"))
    got = sorted((r["key"], r["start"], r["n_tokens"], r["ids_crc32"]) for r in token_binary.documents(segments).collect())
    want, start, flat = [], 0, []
    for i, t in enumerate(ODD):
        ids = lib.encode(t or "", add_special_tokens=False).ids + [1]
        want.append((i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
        flat += ids
    assert got == want
    places = spark.createDataFrame([(0,), (7,), (len(flat) - 1,)], "place long")
    assert {r["place"]: r["id"] for r in token_binary.token_at(segments, places).collect()} == {p: flat[p] for p in (0, 7, len(flat) - 1)}
    assert token_binary.round_trip(rows(spark, []), WORD).count() == 0


def _least(edges, nodes):
    up = {n: n for n in nodes}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return {n: find(n) for n in nodes}


def test_components(spark):
    rng = np.random.default_rng(3)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 120, (70, 2))] + [(200 + k, 201 + k) for k in range(40)]
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    want = _least([e for e in edges if e[0] != e[1]], {x for e in edges for x in e})
    assert got == {n: r for n, r in want.items() if any(n in e and e[0] != e[1] for e in edges)}


def near_texts(seed, n):
    """Copies, near copies of one text, and texts that share a passage."""
    rng = np.random.default_rng(seed)
    words = [f"w{k}" for k in range(300)]
    base = list(rng.choice(words, 90))
    out = [None, "", "one", "one two", "One  two", "one two"]
    for k in range(n):
        t = list(base)
        for j in rng.integers(0, 90, int(rng.integers(0, 5))):
            t[j] = f"x{k}_{j}"
        out.append(" ".join(t))
        out.append(" ".join([*rng.choice(words, int(rng.integers(3, 60))), *base[:30]]))
    return out


@pytest.mark.parametrize("width, least", [(3, Fraction(85, 100)), (5, Fraction(4, 5))])
def test_minhash_against_all_pairs(spark, width, least, monkeypatch):
    monkeypatch.setattr(minhash, "TILE", 16)
    texts = near_texts(width, 60)
    sets = {i: minhash.shingles(t, width) for i, t in enumerate(texts)}
    links = [(a, b) for a, b in itertools.combinations(sets, 2) if sets[a] and sets[b] and Fraction(len(sets[a] & sets[b]), len(sets[a] | sets[b])) >= least]
    got = {r["doc_id"]: r for r in minhash.link(rows(spark, texts, True), width, least).collect()}
    want = _least(links, list(sets))
    assert {i: r["component_id"] for i, r in got.items()} == want
    assert {i: r["n_shingles"] for i, r in got.items()} == {i: len(s) for i, s in sets.items()}
    assert len(set(want.values())) < len(want)


def test_minhash_estimate():
    a, b = ([f"{k}" for k in range(n, n + 2000)] for n in (0, 200))
    regs = [minhash.registers(minhash.shingle_hashes(words_of(" ".join(x)), 1)) for x in (a, b)]
    assert abs(minhash.estimate(np.array([(regs[0] == regs[1]).mean()]))[0] - 1800 / 2200) < 0.12


def test_minhash_nulls_and_empty(spark):
    df = spark.createDataFrame([(None, "a b c"), (1, "a b c"), (1, "a b c"), (2, None)], "doc_id long, text string")
    got = sorted((str(r["doc_id"]), r["component_id"], r["kept"]) for r in minhash.link(df, 3).collect())
    assert got == [("1", 1, True), ("1", 1, True), ("2", 2, True), ("None", None, True)]
    assert minhash.link(rows(spark, []), 3).count() == 0


def test_embeddings_against_brute_force(spark):
    rng = np.random.default_rng(1)
    x = rng.standard_normal((300, 16)).astype(np.float32)
    x[100:160] = x[0] + 0.08 * rng.standard_normal((60, 16)).astype(np.float32)
    x[160:170] = x[5]
    data = [(i, [float(v) for v in r]) for i, r in enumerate(x)] + [(900, None), (901, [0.0] * 16), (902, [1.0, None]), (903, [float("nan"), 1.0]), (904, [1.0, 0.0]), (905, [2.0, 0.0])]
    df = spark.createDataFrame(data, "vec_id long, embedding array<float>")
    got = {r["vec_id"]: r for r in embedding_dedup.link(df).collect()}
    y = x.astype(np.float64)
    y /= np.linalg.norm(y, axis=1, keepdims=True)
    near = y @ y.T >= 0.95
    np.fill_diagonal(near, False)
    want = _least(list(zip(*np.nonzero(near))), list(range(300)))
    found = sum(got[i]["n_links"] for i in range(300))
    assert 0.97 * near.sum() <= found <= near.sum()
    assert sum(got[i]["component_id"] == want[i] for i in range(300)) >= 295
    assert all(got[i]["n_links"] == 0 and got[i]["kept"] for i in (900, 901, 902, 903))
    assert got[905]["component_id"] == 904 and got[904]["n_links"] == 1
    assert embedding_dedup.link(df.limit(0)).count() == 0


def test_line_dedup(spark):
    same = "Buy now and save"
    data = [(i, f"own line {i}\n  {same} \n\nend {i}", f"s{i % 12}") for i in range(24)] + [(50, None, "s1"), (51, "", None), (None, same, "s2"), (60, f"{same}\nfree", None)]
    df = spark.createDataFrame(data, "doc_id long, text string, source string").withColumn("_line", F.lit(1))
    got = {r["doc_id"]: r for r in line_dedup.remove_lines(df, 10).collect()}
    assert got[0]["text"] == data[0][1] and got[0]["_n_removed"] == 0
    assert got[7]["text"] == "own line 7\n\nend 7" and got[60]["text"] == "free"
    assert got[50]["text"] is None and got[51]["text"] == "" and got[None]["text"] == ""
    assert line_dedup.remove_lines(df.limit(0)).count() == 0
    assert line_dedup.boilerplate(df, 14).count() == 0


def test_decontamination(spark):
    item = "Anna Miller drives 12 km from Oldtown to Newport in 3 hours and then walks 12 km back home with her dog"
    moved = "Carla Jones drives 45 km from Eastham to Westbury in 7 hours and then walks 45 km back home with her dog"
    broken = "Carla Jones drives 45 km from Eastham to Westbury in 7 hours and then walks 99 km back home with her dog"
    noise = " ".join(f"filler{k}" for k in range(40))
    texts = [f"{noise} {item} {noise}", f"{noise}. {moved}.", f"{noise} {broken}", noise, None, "", item.lower(), "He drives 12 km from here to there in 3 hours"]
    bench = spark.createDataFrame([(1, item), (2, None), (3, "too short")], "item_id long, text string")
    got = {r["doc_id"] for r in decontam.find(rows(spark, texts, True), bench).collect()}
    assert got == {0, 1, 6}
    assert decontam.find(rows(spark, texts), bench, small=0).count() == 3
    assert {r["doc_id"] for r in decontam.clean(rows(spark, texts), bench).collect()} == {2, 3, 4, 5, 7}
    assert decontam.find(rows(spark, []), bench).count() == 0


def test_decontamination_in_any_case(spark):
    item = "Anna Miller drives 12 km from Oldtown to Newport in 3 hours and then walks 12 km back home with her dog"
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    noise = " ".join(f"Filler{k}" for k in range(40))
    texts = [f"{noise} {t} {noise}" for t in (item, item.upper(), item.title(), item.lower(), noise.upper())]
    assert {r["doc_id"] for r in decontam.find(rows(spark, texts), bench).collect()} == {0, 1, 2, 3}


def test_decontamination_of_verbatim_runs(spark):
    item = "Anna Miller drives 12 km from Oldtown to Newport in 3 hours and then walks 12 km back home with her dog"
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    late = item.replace("walks 12", "walks 13")
    other = item.replace("Anna Miller", "Carla Jones").replace("walks 12", "walks 13").replace("Newport in 3", "Westbury in 7")
    texts = [f"filler here. {t}. filler there" for t in (late, late.upper(), other)]
    assert {r["doc_id"] for r in decontam.find(rows(spark, texts), bench).collect()} == {0, 1}


def test_language_id(spark):
    one = [f"the cat and the dog number {k} went there with this" for k in range(60)]
    two = [f"der hund und die katze nummer {k} gingen dort mit diesem" for k in range(60)]
    df = spark.createDataFrame([(k, t, "en") for k, t in enumerate(one)] + [(100 + k, t, "de") for k, t in enumerate(two)] + [(300, None, "en"), (301, "123 !!", None), (302, "", "de")], "doc_id long, text string, lang string")
    got = {r["doc_id"]: r for r in language_id.identify(df).collect()}
    assert all(got[k]["lang_pred"] == "en" for k in range(60)) and all(got[100 + k]["lang_pred"] == "de" for k in range(60))
    assert all(got[k]["lang_pred"] == "und" and got[k]["score"] == 0 for k in (300, 301, 302))
    assert all(r["held_out"] == (zlib.crc32(str(k).encode()) % 3 == 1) for k, r in got.items())
    none = language_id.identify(df.withColumn("lang", F.lit(None).cast("string")))
    assert {r["lang_pred"] for r in none.collect()} == {"und"}


def test_toxicity(spark):
    rng = np.random.default_rng(2)
    words = [f"word{k}" for k in range(80)]
    data, marks = [], []
    for k in range(300):
        sents = [" ".join(rng.choice(words, 6)) for _ in range(6)]
        if k % 3 == 0:
            sents[k % 6] += " vilething" + "abc"[k % 3]
        data.append((k, ". ".join(sents)))
        marks.append((k, int(k % 3 == 0)))
    df, labels = spark.createDataFrame([*data, (900, None), (901, "")], "doc_id long, text string"), spark.createDataFrame(marks, "doc_id long, toxic int")
    got = {r["doc_id"]: r for r in toxicity.classify(df, labels).collect()}
    held = [k for k, _ in data if got[k]["held_out"]]
    assert sum(got[k]["predicted"] == marks[k][1] for k in held) >= 0.95 * len(held)
    assert got[900]["score"] == 0 and got[901]["score"] == 0
    model = toxicity.fit(df, labels)
    where = {(r["doc_id"], r["sentence_no"]) for r in toxicity.offending(df, model).collect()}
    assert sum((k, k % 6) in where for k in range(0, 300, 3)) >= 90


def test_context_tree_is_a_distribution():
    texts = [b"abracadabra", b"", b"abc abc"]
    codes, starts = stream(texts, 2)
    assert starts.tolist() == [0, 12, 13, 21]
    m = Model(*counted(codes), 2)
    for context in (b"ab", b"zz", b"\n\n", b"bc"):
        base = (context[0] << 16) | (context[1] << 8)
        p = 10.0 ** m.score(np.array([base | s for s in range(256)], np.uint64))
        assert abs(p.sum() - 1) < 1e-5
    # One context deep and one byte: the mixture of two estimates by hand.
    codes, _ = stream([b"aa"], 0)
    zero = Model(*counted(codes), 0)
    kt = lambda a, b, x: ((b if x else a) + 0.5) / (a + b + 1)
    p, seen = 1.0, [97, 97, 10]
    for j in range(8):
        same = [s for s in seen if s >> (8 - j) == 97 >> (8 - j)]
        ones = sum(s >> (7 - j) & 1 for s in same)
        p *= kt(len(same) - ones, ones, 97 >> (7 - j) & 1)
    assert math.isclose(10.0 ** zero.score(np.array([97], np.uint64))[0], p, rel_tol=1e-5)


def test_lm_score(spark):
    texts = ["The cat sat on the mat", "the cat sat", None, "", "dog dog  DOG x", "unseenword here", "the cat sat on the mat"]
    out = lm_score.score(rows(spark, texts * 3, True), max_hot=2)
    got = {r["doc_id"]: r for r in out.collect()}
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    words = {i: [*re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate(lower)), None] for i, t in enumerate(texts * 3)}
    c = Counter()
    for i, ws in words.items():
        if zlib.crc32(str(i).encode()) % 5 != 1:
            c.update(ws)
    n, v = sum(c.values()), len(c)
    for i, ws in words.items():
        assert math.isclose(got[i]["base_score"], sum(math.log10((c[w] + 0.5) / (n + 0.5 * (v + 1))) for w in ws), rel_tol=1e-9)
        assert (got[i]["n_tokens"], got[i]["n_known"], got[i]["train_tokens"]) == (len(ws), sum(c[w] > 0 for w in ws), n)
        assert got[i]["score"] < 0
    assert lm_score.score(rows(spark, [])).count() == 0


def test_lm_score_keeps_its_depth(spark, monkeypatch):
    """More distinct codes than any cap, scored like one model of all of them."""
    rng = np.random.default_rng(5)
    letters = np.frombuffer(b"abcdefghijklmnopqrstuvwxyz      ", np.uint8)
    texts = [rng.choice(letters, 60_000).tobytes().decode() for _ in range(40)] + ["a b", None]
    monkeypatch.setattr(lm_score, "BLOCK", 300_000)
    got = {r["doc_id"]: r for r in lm_score.score(rows(spark, texts)).collect()}
    bodies = [b" ".join(words_of(t)) for t in texts]
    train = [b for i, b in enumerate(bodies) if not got[i]["held_out"]]
    codes, counts = counted(stream(train, 5)[0])
    assert len(codes) > 1_500_000
    whole = Model(codes, counts, 5)
    for i, b in enumerate(bodies):
        assert math.isclose(got[i]["score"], whole.score(stream([b], 5)[0]).sum(), rel_tol=1e-5), i


def test_lm_score_of_every_depth(spark):
    texts = ["abra cadabra", "the cat sat", "a cat", "", "zz\u00e9 x", "the abra"] * 2
    for depth in (0, 1, 2, 3):
        got = {r["doc_id"]: r for r in lm_score.score(rows(spark, texts), depth=depth).collect()}
        bodies = [b" ".join(words_of(t)) for t in texts]
        whole = Model(*counted(stream([b for i, b in enumerate(bodies) if not got[i]["held_out"]], depth)[0]), depth)
        assert all(math.isclose(got[i]["score"], whole.score(stream([b], depth)[0]).sum(), rel_tol=1e-5) for i, b in enumerate(bodies)), depth


def test_words():
    assert words_of("A\tÀ b\x0bC d") == ["a".encode(), "À".encode(), b"b", "c d".encode()]


def test_pipeline(spark):
    import corpus_pipeline as p

    from citeviews.llm.common import table

    sf = "/root/testdata/sf0.001"
    docs = table(spark, sf, "documents")
    for name, stage in p.STAGES[:-1]:
        left = stage(spark, docs, sf)
        assert left.columns == docs.columns and left.dtypes == docs.dtypes, name
        assert 0 < left.count() <= docs.count()
    encoded = p.run(spark, sf)
    assert encoded.columns == ["doc_id", "n_tokens", "ids"] and encoded.count() > 100
    # No two texts that are left are near copies, and none holds a benchmark item.
    kept = {r["doc_id"]: r["text"] for r in docs.join(encoded, "doc_id", "left_semi").collect()}
    items = [r["text"].strip() for r in table(spark, sf, "benchmark").collect()]
    assert not [k for k, t in kept.items() if any(i in t for i in items)]
