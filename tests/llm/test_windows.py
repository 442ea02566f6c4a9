import hashlib

import numpy as np
import pytest

from worldjoin.llm.windows import FingerprintIndex, FingerprintRuns, dedup_windows


def brute(rows, width):
    owner = {}
    split = [(i, (t or "").encode().split()) for i, t in rows]
    rank = lambda i: 2**63 - 1 if i is None else i
    for i, w in split:
        for s in range(len(w) - width + 1):
            k = tuple(w[s : s + width])
            owner[k] = min(owner.get(k, 2**63 - 1), rank(i))
    out = []
    for i, w in split:
        gone = set()
        for s in range(len(w) - width + 1):
            if owner[tuple(w[s : s + width])] < rank(i):
                gone |= set(range(s, s + width))
        kept = b" ".join(x for j, x in enumerate(w) if j not in gone)
        out.append((i, len(w), len(gone), hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


EDGES = [(1, "a b c d e f"), (2, "x a b c d e y"), (2, "x a b c d e y"), (3, None), (4, ""), (5, "  \n\t "), (6, "a b c d " * 30), (7, "é ü a b c d é ü"), (None, "x a b c d e y"), (8, "a b c"), (0, "q a b c d")]


@pytest.mark.parametrize("width", [1, 4])
def test_edges_against_brute_force(spark, width):
    df = spark.createDataFrame(EDGES, "doc_id long, text string").selectExpr("*", "1 AS key", "2 AS bits", "3 AS mark").repartition(3)
    got = sorted([tuple(r) for r in dedup_windows(df, width=width).collect()], key=str)
    assert got == brute(EDGES, width)


def test_empty_table(spark):
    assert dedup_windows(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_whole_table_against_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    got = sorted([tuple(r) for r in dedup_windows(docs.repartition(7)).collect()], key=str)
    assert got == brute(rows, 13)


def test_stored_index_over_two_batches(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    rows = [(r.doc_id, r.text.encode().split()) for r in docs.collect()]
    owner = {}
    for i, w in rows:
        for s in range(len(w) - 12):
            owner.setdefault(tuple(w[s : s + 13]), i)
    want = {(i, s, owner[tuple(w[s : s + 13])]) for i, w in rows for s in range(len(w) - 12) if owner[tuple(w[s : s + 13])] < i}
    index = FingerprintIndex(spark, f"file://{tmp_path}/index", parts=3)
    got = set()
    for cond in ("doc_id < 90", "doc_id >= 90"):
        got |= {tuple(r) for r in index.append(docs.where(cond)).collect()}
    assert got == want


def owners(rows, width):
    """The smallest id of each window of (id, words), a missing id after all others."""
    out = {}
    for i, w in rows:
        for s in range(len(w) - width + 1):
            k = tuple(w[s : s + width])
            out[k] = min(out.get(k, 2**63 - 1), 2**63 - 1 if i is None else i)
    return out


def test_stored_index_reopened_with_ids_in_any_order(spark, tmp_path):
    path = f"file://{tmp_path}/index"
    empty = FingerprintIndex(spark, path, parts=2, width=2).append(spark.createDataFrame([], "doc_id long, text string"))
    assert empty.count() == 0
    batches = [[(5, "a b c"), (None, "q r"), (None, "q r")], [(3, "a b"), (9, "b c")], [(4, "a b x"), (4, "a b x"), (8, None)], [(7, "q r a b c"), (2, "")]]
    seen, kept = [], []
    for batch in batches:  # a fresh object each time goes on from what is stored
        told = FingerprintIndex(spark, path, parts=2, width=2).append(spark.createDataFrame(batch, "doc_id long, text string"))
        kept.append(told)
        rows = [(i, (t or "").split()) for i, t in batch]
        seen += rows
        least = owners(seen, 2)
        want = sorted((i, s, least[tuple(w[s : s + 2])]) for i, w in rows for s in range(len(w) - 1) if least[tuple(w[s : s + 2])] < (2**63 - 1 if i is None else i))
        assert sorted(tuple(r) for r in told.collect()) == want
    assert [g for g in FingerprintIndex(spark, path)._generations()] == [5]
    assert kept[1].count() == 1  # answers outlive their generation


def test_runs_keep_the_smallest_document():
    index = FingerprintRuns()
    one = lambda d: int(index.add(np.array([7], np.uint64), np.array([1], np.uint16), np.array([d], np.int64))[0])
    assert [one(d) for d in (5, 3, 4, 2**63 - 1, 1, 9)] == [5, 3, 3, 3, 1, 1]
    assert sum(len(r[0]) for r in index.runs) <= 2


def test_runs_against_a_dictionary():
    rng, index, known = np.random.default_rng(3), FingerprintRuns(), {}
    for _ in range(12):
        n = int(rng.integers(0, 400))
        k, c, d = rng.integers(0, 60, n).astype(np.uint64), rng.integers(0, 3, n).astype(np.uint16), rng.integers(0, 1000, n)
        for x in zip(k.tolist(), c.tolist(), d.tolist()):
            known[x[:2]] = min(known.get(x[:2], 10**9), x[2])
        assert index.add(k, c, d).tolist() == [known[x] for x in zip(k.tolist(), c.tolist())]
