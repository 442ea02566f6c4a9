import hashlib
import random

import pytest

from worldjoin.llm import suffix
from worldjoin.llm.suffix import dedup_bytes, without_repeats


def brute(rows, depth):
    rank = lambda i: 2**63 - 1 if i is None else i
    owner, out = {}, []
    raw = [(i, (t or "").encode()) for i, t in rows]
    for i, b in raw:
        for s in range(len(b) - depth + 1):
            k = b[s : s + depth]
            owner[k] = min(owner.get(k, 2**63 - 1), rank(i))
    for i, b in raw:
        gone = bytearray(len(b))
        for s in range(len(b) - depth + 1):
            if owner[b[s : s + depth]] < rank(i):
                gone[s : s + depth] = b"\1" * depth
        runs = sum(1 for j in range(len(b)) if gone[j] and not (j and gone[j - 1]))
        kept = bytes(x for x, g in zip(b, gone) if not g)
        out.append((i, len(b), sum(gone), runs, hashlib.sha256(kept).hexdigest()))
    return sorted(out, key=str)


def random_rows(seed, n=60):
    rng = random.Random(seed)
    pool = ["".join(rng.choice("abé ") for _ in range(rng.randrange(5, 60))) for _ in range(12)]
    rows = [(i, "".join(rng.choice(pool) for _ in range(rng.randrange(0, 9)))) for i in range(n)]
    rows += [(n, None), (n + 1, ""), (None, rows[3][1]), (None, "q" + rows[4][1]), (5, rows[5][1]), (7, rows[8][1] + "x"), (n + 2, "ab" * 3000), (n + 3, "ba" * 2500), (n + 4, "\x00" * 100)]
    rng.shuffle(rows)
    return rows


@pytest.mark.parametrize("depth, gram, hot, index_bytes", [(50, 28, 256, 1 << 20), (12, 5, 256, 1 << 20), (12, 7, 1, 1 << 20), (12, 7, 256, 150)])
def test_against_brute_force(spark, monkeypatch, depth, gram, hot, index_bytes):
    for k, v in (("HOT", hot), ("INDEX_BYTES", index_bytes), ("BLOCK", 600)):
        monkeypatch.setattr(suffix, k, v)
    monkeypatch.setattr("worldjoin.llm.exchange.BLOCK", 600)
    monkeypatch.setattr("worldjoin.llm.bytesops.CHUNK", 300)
    rows = random_rows(depth + gram)
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 AS key", "2 AS mark", "3 AS spans").repartition(3)
    got = sorted([tuple(r) for r in dedup_bytes(df, depth=depth, gram=gram).collect()], key=str)
    assert got == brute(rows, depth)


def test_whole_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = sorted([tuple(r) for r in dedup_bytes(docs.repartition(5)).collect()], key=str)
    assert got == brute([(r.doc_id, r.text) for r in docs.collect()], 50)


def test_kept_text_is_whole_characters(spark):
    rows = [(1, "é" * 60 + "a"), (2, "bé" + "ü" + "é" * 60), (3, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "4 AS key", "5 AS spans")
    got = {r.doc_id: (r.text, r.key, r.spans) for r in without_repeats(df).collect()}
    assert got == {1: (rows[0][1], 4, 5), 2: ("béü", 4, 5), 3: (None, 4, 5)}


def test_empty(spark):
    assert dedup_bytes(spark.createDataFrame([], "doc_id long, text string")).count() == 0
