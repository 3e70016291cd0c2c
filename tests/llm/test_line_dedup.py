"""Line dedup by rows: repeated ids, null ids, clashing names, exact counts only near the threshold."""

from collections import defaultdict

import pytest
from pyspark.sql import functions as F

from citeviews.llm import line_dedup
from citeviews.llm.common import table


def expected(rows, min_sites):
    """(id, text) left of every row, by plain counting."""
    sites, first = defaultdict(set), {}
    lines = lambda t: (t or "").split("\n")
    for key, text, site in rows:
        for x in lines(text):
            x = x.strip(" \t\r")
            if x:
                sites[x].add(site)
                if key is not None:
                    first[x] = min(first.get(x, key), key)
    out = []
    for key, text, site in rows:
        gone = [i for i, x in enumerate(lines(text)) if len(sites[x.strip(" \t\r")]) >= min_sites and first.get(x.strip(" \t\r")) not in (None, key)]
        left = None if text is None else "\n".join(x for i, x in enumerate(lines(text)) if i not in gone)
        out.append((str(key), left, len(gone)))
    return sorted(out, key=str)


def test_rows_that_share_an_id_keep_their_own_lines(spark):
    rows = [(k, f"hot\nown {k}", f"s{k}") for k in range(12)]
    rows += [(50, "precious A\nhot", "s1"), (50, "precious B\nkeep B", "s2"), (50, "hot\nprecious C", None), (50, "hot\nprecious C", None)]
    rows += [(None, "precious D\nhot\nx", "s3"), (None, "hot\nprecious E", "s4"), (60, None, "s1"), (61, "", "s1"), (62, "\n \n", None)]
    rows += [(70 + k, f"cold {k % 2}\nhot", f"s{k % 3}") for k in range(9)]
    rows += [(99, "\n".join(["hot", *(f"long {k}" for k in range(20_000))]), "s5")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    for name in ("_of", "_gone", "_key", "_same", "_hash", "_pos", "_n_removed", "_row", "_like"):
        df = df.withColumn(name, F.lit(7))
    out = line_dedup.remove_lines(df, 10)
    assert out.columns == [c for c in df.columns if c != "_n_removed"] + ["_n_removed"]
    got = sorted(((str(r["doc_id"]), r["text"], r["_n_removed"]) for r in out.collect()), key=str)
    assert got == expected(rows, 10)
    assert line_dedup.remove_lines(df.limit(0), 10).count() == 0


def test_only_lines_near_the_threshold_are_counted_exactly(spark):
    rows = [(i * 100 + k, line, f"s{k}") for i, (line, n) in enumerate([("far above", 60), ("near", 10), ("below", 9), ("far below", 4), ("often at one site", 1)]) for k in range(n)]
    rows += [(900 + k, "often at one site", "s0") for k in range(30)] + [(1000 + k, "few sites", f"s{k % 3}") for k in range(30)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = sorted((r["estimate"], r["exact"]) for r in line_dedup.spreads(df, 10).collect())
    assert got == [(3, None), (10, 10), (60, None)]
    assert line_dedup.boilerplate(df, 10).count() == 2


@pytest.mark.parametrize("sites", [2, 10])
def test_given_tables(spark, sites):
    docs = table(spark, "/root/testdata/sf0.001", "documents")
    rows = [(r["doc_id"], r["text"], r["source"]) for r in docs.collect()]
    got = sorted(((str(r["doc_id"]), r["text"], r["_n_removed"]) for r in line_dedup.remove_lines(docs, sites).collect()), key=str)
    assert got == expected(rows, sites)
