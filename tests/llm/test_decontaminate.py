import hashlib

import numpy as np
import pytest

from worldjoin.llm.decontaminate import Segment, build_segments, contamination, proximity, words_of


def brute(docs, bench, width):
    queries = {}
    for i, t in bench:
        w = words_of(t)
        for s in range(max(1, len(w) - width + 1) if w else 0):
            queries.setdefault(tuple(w[s : s + width]), set()).add(i if i is None else str(i))
    sizes = {len(q) for q in queries}
    out = []
    for i, t in docs:
        w, hit, items = words_of(t), set(), set()
        for n in sizes:
            for s in range(len(w) - n + 1):
                if (q := tuple(w[s : s + n])) in queries:
                    hit |= set(range(s, s + n))
                    items |= queries[q]
        names = ",".join([*sorted(x for x in items if x is not None), *[""] * (None in items)])
        out.append((i, len(w), len(hit), len(items), hashlib.sha256(names.encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)))
    return sorted(out, key=str)


DOCS = [(1, "One two three FOUR five, six"), (2, None), (3, ""), (4, "--"), (5, "x one_two-three four"), (5, "x one_two-three four"), (None, "é É one two"), (6, "one two " * 50), (7, "tail one"), (8, "two three four")]
BENCH = [(1, "one two three four"), (2, "four five"), (3, None), (None, "é"), (4, "..."), (10, "one two three"), (1, "tail")]
NAMED = [("null", "one two"), (None, "two three"), (None, "one"), ("", "three four"), ("é", "one"), ("z", "one")]


@pytest.mark.parametrize("width, most", [(3, 1 << 20), (3, 4), (2, 1 << 20), (13, 1 << 20)])
def test_edges(spark, width, most):
    d = spark.createDataFrame(DOCS, "doc_id long, text string").selectExpr("*", "1 AS key", "2 AS n_words").repartition(3)
    b = spark.createDataFrame(BENCH, "item_id long, text string").selectExpr("*", "1 AS item")
    assert sorted([tuple(r) for r in contamination(d, b, width=width, query_bytes=most).collect()], key=str) == brute(DOCS, BENCH, width)


@pytest.mark.parametrize("most", [1 << 20, 4])
def test_items_without_an_id(spark, most):
    """They are one item, apart from one named 'null'; a word hit by items of several blocks counts once."""
    d = spark.createDataFrame(DOCS, "doc_id long, text string")
    b = spark.createDataFrame(NAMED, "item_id string, text string")
    assert sorted([tuple(r) for r in contamination(d, b, query_bytes=most).collect()], key=str) == brute(DOCS, NAMED, 13)


def test_whole_tables(spark, sf):
    d, b = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/benchmark.parquet")
    want = brute([(r.doc_id, r.text) for r in d.collect()], [(r.item_id, r.text) for r in b.collect()], 13)
    assert any(x[-1] for x in want)
    assert sorted([tuple(r) for r in contamination(d, b).collect()], key=str) == want


def test_empty(spark):
    d, b = spark.createDataFrame([], "doc_id long, text string"), spark.createDataFrame([], "item_id long, text string")
    assert contamination(d, b).count() == 0
    assert [r.n_hit for r in contamination(spark.createDataFrame([(1, "a b")], "doc_id long, text string"), b).collect()] == [0]


def test_lists_hold_their_places(spark):
    row = build_segments(spark.createDataFrame([(1, "a b a"), (2, None), (3, "b")], "doc_id long, text string").coalesce(1)).first().asDict()
    s = Segment(row)
    every = [(t, p) for t in range(len(s.terms)) for p in range(4)]
    held = {(t, p) for t in range(len(s.terms)) for p in s.places[s.begins[t] : s.begins[t + 1]].tolist()}
    assert len(held) == 4 and [bool(x) for x in s.holds(*np.array(every).T)] == [x in held for x in every]


def test_proximity_without_documents_or_terms(spark):
    s = build_segments(spark.createDataFrame([(None, None), (1, ""), (1, "a"), (1, "a")], "doc_id long, text string"))
    assert proximity(s, ["a", "b"], 5).count() == 0 and proximity(s, [], 5).count() == 0
    assert [r.place for r in proximity(s, ["a"], 1).collect()] == [0, 0]
    assert proximity(build_segments(spark.createDataFrame([], "doc_id long, text string")), ["a"], 5).count() == 0


def test_proximity(spark):
    s = build_segments(spark.createDataFrame([(1, "a x x b c"), (2, "a b x x x x c"), (3, "c b a"), (4, "a b")], "doc_id long, text string"))
    assert sorted(r.key for r in proximity(s, ["a", "b", "c"], 5).select("key").distinct().collect()) == [1, 3]
    assert sorted(r.key for r in proximity(s, ["a", "b", "c"], 3).select("key").distinct().collect()) == [3]
