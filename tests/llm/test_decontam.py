"""Decontamination against a plain version that looks at every document and item."""

from collections import defaultdict
from functools import lru_cache

import pytest
import regex
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from citeviews.llm import decontam as D
from citeviews.llm.common import table

L = r"[\p{L}\p{M}]"
NUM = r"\p{N}+(?:[.,]\p{N}+)*+"
NAMES = rf"(?<!{L})\p{{Lu}}{L}*+(?:[ \t\n\r\f\x0b-]++\p{{Lu}}{L}*+)*+"
UNIT_WORDS = set(D.UNITS.split("|"))


@lru_cache(maxsize=4000)
def words(text, named):
    """(template word, raw word) of a text."""
    text = text if named else text.lower()
    raw = regex.findall(rf"({NAMES + '|' if named else ''}{NUM}|{L}+)", text)
    kind = lambda r: "N" if regex.match(r"\p{N}", r) else "A" if named and regex.match(r"\p{Lu}", r) else "U" if r.lower() in UNIT_WORDS else r.lower()
    return [(kind(r), r.lower()) for r in raw]


def holds(text, item, width=8, run=13, drift=4):
    """Every window of the item against every window of the text, in both forms."""
    by_form = {}
    for named in (False, True):
        a, b = words(text, named), words(item, named)
        n = len(b)
        if not n or n < width and named:
            continue
        w = min(n, width)
        places = defaultdict(list)
        for i in range(len(a) - w + 1):
            places[tuple(x for x, _ in a[i : i + w])].append(i)
        at = defaultdict(set)
        for j in range(n - w + 1):
            for i in places.get(tuple(x for x, _ in b[j : j + w]), ()):
                at[i - j].add(j)
        step = max(1, 2 * drift)
        cells = defaultdict(list)
        for o in at:
            cells[0, o // step].append(o)
            cells[1, (o + drift) // step].append(o)
        for offsets in cells.values():
            met = set().union(*(at[o] for o in offsets))
            if len(met) < max(1, min(run, n) - w + 1):
                continue
            first, last = min(met), max(met)
            pairs = set()
            for o in offsets:
                lo = max(0, -o) if min(at[o]) == first else min(at[o])
                hi = n if max(at[o]) == last else max(at[o]) + w
                lined = list(zip(b[lo:hi], a[o + lo : o + hi]))
                if "1" * min(run, n) in "".join("1" if x[1] == y[1] else "0" for x, y in lined):
                    return True
                pairs |= {(x, y) for x, y in lined if x[0] == y[0] and x[0] in ("N", "A", "U")}
            consistent = len({x for x, _ in pairs}) == len(pairs) == len({y for _, y in pairs})
            by_form.setdefault(named, []).append(consistent and (n > w or sum(x not in ("N", "A", "U") for x, _ in b) >= 3))
    return any(by_form.get(True, by_form.get(False, [])))


def found(spark, texts, items, **more):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    bench = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    return {(r["doc_id"], r["item_id"]) for r in D.find(docs, bench, **more).collect()}


def plain(texts, items):
    return {(i, j) for i, t in enumerate(texts) for j, x in enumerate(items) if t and x and holds(t, x)}


ITEM = "Anna Miller drives 12.5 km from Oldtown to Newport in 3 hours and then walks 12.5 km back home with her dog"
NOISE = " ".join(f"filler word{'abcdefghij'[k % 10]}" for k in range(30))


def test_values_of_other_lengths(spark):
    moved = "Bo drives 9 km from New York City to St Ives in 1,200 hours and then walks 9 km back home with her dog"
    broken = moved.replace("walks 9", "walks 8")
    longer = ITEM.replace("and then walks", "and only then he walks")
    texts = [f"{NOISE} {t}. {NOISE}" for t in (ITEM, ITEM.replace("12.5", "9"), moved, broken, longer, ITEM.upper(), ITEM.title(), NOISE)]
    items = [ITEM, None, ""]
    got = found(spark, texts, items)
    assert got == plain(texts, items) == {(k, 0) for k in (0, 1, 2, 4, 5, 6)}
    assert found(spark, texts, items, small=0) == got


def test_short_items_are_found_anywhere(spark):
    items = ["the quick fox jumps over sleeping cats", "What is 12 plus 7", "why", "12 + 7", "Paris"]
    texts = [f"{NOISE} {items[0].upper()} {NOISE}", f"{NOISE}. what is 30 plus 45?", f"{NOISE} what is 30 plus", "30 + 45", "so 12 + 7 it is", "they went to Paris. Why?", NOISE, items[0][:-1], ""]
    assert found(spark, texts, items) == plain(texts, items) == {(0, 0), (1, 1), (4, 3), (5, 2), (5, 4)}


def test_ids_that_are_null_or_shared(spark):
    docs = spark.createDataFrame([(None, f"{NOISE} {ITEM}"), (None, NOISE), (1, ITEM), (1, NOISE), (1, ITEM), (2, None), (3, "")], "doc_id long, text string")
    bench = spark.createDataFrame([(7, ITEM), (8, ITEM), (None, ITEM), (9, None)], "item_id long, text string")
    assert {(r["doc_id"], r["item_id"]) for r in D.find(docs, bench).collect()} == {(a, b) for a in (None, 1) for b in (7, 8, None)}
    for name in ("_bad", "_key", "_same", "_row", "_text", "_bk", "item_id", "_hash"):
        docs = docs.withColumn(name, F.lit(1))
    left = D.clean(docs, bench)
    assert left.columns == docs.columns
    assert sorted((str(r["doc_id"]), r["text"]) for r in left.collect()) == sorted([("None", NOISE), ("1", NOISE), ("2", None), ("3", "")], key=str) or {(r["doc_id"], r["text"]) for r in left.collect()} == {(None, NOISE), (1, NOISE), (2, None), (3, "")}
    assert D.clean(docs.limit(0), bench).count() == 0 and D.clean(docs, bench.limit(0)).count() == 7


def test_long_texts(spark):
    shout = "LOUD " * 30_000 + "12,5,5," * 5_000 + "Å" * 20_000
    assert found(spark, [shout, f"{shout} {ITEM}", "x" * 200_000], [ITEM]) == {(1, 0)}


def test_windows_cost_no_pattern_for_units_and_no_slice_each(spark):
    docs = spark.createDataFrame([(0, ITEM)], "i long, t string")
    plan = D.windows(docs, ["i"], "t")._jdf.queryExecution().optimizedPlan().toString()
    # Numbers in both forms and names in one; slices before the windows' lambdas alone.
    assert plan.count("regexp_replace(") == 3
    assert not [p for p in plan.split("lambdafunction(")[1:] if p.startswith("xxhash64(8, slice(")]


@pytest.mark.parametrize("sf", ["sf0.001"])
def test_given_tables(spark, sf):
    docs, bench = table(spark, f"/root/testdata/{sf}", "documents"), table(spark, f"/root/testdata/{sf}", "benchmark")
    texts, items = {r["doc_id"]: r["text"] for r in docs.collect()}, {r["item_id"]: r["text"] for r in bench.collect()}
    near = {j: set(x.lower().split()) for j, x in items.items()}
    # A match has eight words in a row, so most of them stand in both.
    want = {(i, j) for i, t in texts.items() for have in [set(t.lower().split())] for j, x in items.items() if len(near[j] & have) >= 4 and holds(t, x)}
    assert want
    assert {(r["doc_id"], r["item_id"]) for r in D.find(docs, bench).collect()} == want


@settings(max_examples=15, deadline=None)
@given(st.lists(st.text(alphabet="aAbBÉé 12,.-\n'ǅ kmß日\ue001\ue002", max_size=40), min_size=5, max_size=20))
def test_both_ways_to_split_agree(spark, texts):
    df = spark.createDataFrame(list(enumerate(texts)), "i long, t string")
    for named in (True, False):
        got = df.select("i", D._trimmed(D.template_words(F.col("t"), named)).alias("a"), F.transform(D.raw_words(F.col("t"), named), lambda x: D.typed(x, named)).alias("b")).collect()
        assert all(r["a"] == r["b"] for r in got), [(texts[r["i"]], r["a"], r["b"]) for r in got if r["a"] != r["b"]]
