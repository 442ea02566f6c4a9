import random
import re

import pytest

from worldjoin.llm import jaccard
from worldjoin.llm.jaccard import jaccard_components


def brute(rows, width, least):
    sets = []
    for _, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets.append({tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set()))
    up = list(range(len(rows)))

    def find(i):
        while up[i] != i:
            i = up[i]
        return i

    n_links = 0
    for i, a in enumerate(sets):
        for j in range(i):
            b = sets[j]
            if a and b and min(len(a), len(b)) * 100 >= least * max(len(a), len(b)):
                k = len(a & b)
                if 100 * k >= least * (len(a) + len(b) - k):
                    n_links += 1
                    up[find(i)] = find(j)
    rank = lambda x: 2**63 - 1 if x is None else x
    low = {}
    for i, (d, _) in enumerate(rows):
        r = find(i)
        low[r] = min(low.get(r, d), d, key=rank)
    return sorted([(d, len(sets[i]), low[find(i)]) for i, (d, _) in enumerate(rows)], key=str), n_links


def near_copies(rng, groups, copies, edits, words):
    rows = []
    for g in range(groups):
        base = [f"w{rng.randrange(400)}" for _ in range(rng.choice(words))]
        for _ in range(copies):
            w = base[:]
            for _ in range(rng.randrange(edits + 1)):
                w[rng.randrange(len(w))] = f"e{rng.randrange(10**6)}"
            rows.append((len(rows), " ".join(w)))
    rng.shuffle(rows)
    return rows


EDGES = [(1, None), (2, ""), (3, " \n"), (4, "A b"), (5, "a B"), (6, "a b c d e f g"), (7, "a b c d e f g h"), (8, "a b c d e f g h"), (8, "a b c d e f g h"), (9, "x " * 30000), (10, "x " * 29999), (None, "lonely text here now")]


@pytest.mark.parametrize("width, least", [(4, 85), (5, 80), (2, 60)])
def test_against_all_pairs(spark, width, least):
    rows = near_copies(random.Random(width), 25, 7, 4, (3, 5, 9, 20, 60, 200)) + [(1000 + (i or 0), t) if i is not None else (None, t) for i, t in EDGES]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 AS key", "2 AS component", "3 AS n").repartition(3)
    got = sorted([tuple(r) for r in jaccard_components(df, width=width, least=least).collect()], key=str)
    want, n = brute(rows, width, least)
    assert n > 60 and got == want


def test_large_group_in_blocks(spark, monkeypatch):
    monkeypatch.setattr(jaccard, "GROUP", 20)
    monkeypatch.setattr(jaccard, "PROBE", 0.5)
    rows = near_copies(random.Random(9), 2, 90, 2, (40, 60))
    got = sorted([tuple(r) for r in jaccard_components(spark.createDataFrame(rows, "doc_id long, text string"), width=4, least=85).collect()], key=str)
    assert got == brute(rows, 4, 85)[0]


def test_whole_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = sorted([tuple(r) for r in jaccard_components(docs, width=4, least=85).collect()], key=str)
    assert got == brute([(r.doc_id, r.text) for r in docs.collect()], 4, 85)[0]


def test_empty(spark):
    assert jaccard_components(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_large_group_of_many_sizes(spark, monkeypatch):
    monkeypatch.setattr(jaccard, "GROUP", 10)
    words = [f"w{i}" for i in range(400)]
    rows = [(i, " ".join(words[: 24 + 3 * i])) for i in range(100)]
    rows += [(200 + i, " ".join([f"e{i}", *words[1:60]])) for i in range(40)]
    random.Random(3).shuffle(rows)
    got = sorted([tuple(r) for r in jaccard_components(spark.createDataFrame(rows, "doc_id long, text string"), width=4, least=85).collect()], key=str)
    assert got == brute(rows, 4, 85)[0]


def test_blocks_meet_only_like_sizes(spark, monkeypatch):
    monkeypatch.setattr(jaccard, "GROUP", 10)
    n = {i: 20 + 2 * (i // 3) for i in range(300)} | {1000 + i: 50 for i in range(35)}
    sets = spark.createDataFrame([(5, i, bytes(8 * k)) for i, k in n.items()], "component long, rep long, items binary")
    rows = jaccard._block_pairs(sets, 85).collect()
    places = {}
    for r in rows:
        places.setdefault(r.rep, set()).add((r.lo, r.hi))
    assert set(places) == set(n) and len(rows) == sum(map(len, places.values()))
    for i in n:
        for j in n:
            if 100 * min(n[i], n[j]) >= 85 * max(n[i], n[j]):
                assert places[i] & places[j]
    assert len(rows) < 0.5 * len(n) * (len(n) // 10)  # block against every block would send each set to all 33


def test_waves_of_signatures(spark, monkeypatch):
    monkeypatch.setattr(jaccard, "WAVED", 1)
    rows = near_copies(random.Random(4), 25, 7, 4, (3, 5, 9, 20, 60, 200)) + [(1000 + i, t) for i, t in EDGES if i is not None]
    sent, whole = [], jaccard._coarse
    monkeypatch.setattr(jaccard, "_coarse", lambda *a: sent.append(a[-2:]) or whole(*a))
    got = sorted([tuple(r) for r in jaccard_components(spark.createDataFrame(rows, "doc_id long, text string"), width=4, least=85).collect()], key=str)
    assert got == brute(rows, 4, 85)[0] and sent == [(0, 3), (1, 3), (2, 3)]


def test_blocks_are_sent_in_waves(spark, monkeypatch):
    """What a large group sends grows with its square: it comes in waves of bounded bytes, which together hold each pair of blocks once. Before, all was sent at once."""
    monkeypatch.setattr(jaccard, "GROUP", 10)
    sets = spark.createDataFrame([(c, 1000 * c + i, bytes(400 + 8 * (i % 3))) for c in (5, 6) for i in range(200)], "component long, rep long, items binary")
    whole = sorted(map(tuple, jaccard._block_pairs(sets, 85).collect()))
    room = 100_000
    waves = [x.collect() for x in jaccard._block_waves(sets, 85, room)]
    assert len(waves) > 10 and sorted(tuple(r) for w in waves for r in w) == whole
    assert max(sum(len(r["items"]) for r in w) for w in waves) < 2 * room < sum(len(r[-1]) for r in whole) / 10
    monkeypatch.setattr(jaccard, "SENT", 1)
    rows = near_copies(random.Random(9), 2, 90, 2, (40, 60))
    searched, made = [], jaccard.table
    monkeypatch.setattr(jaccard, "table", lambda df, name="t", *a: searched.append(name) or made(df, name, *a))
    got = sorted([tuple(r) for r in jaccard_components(spark.createDataFrame(rows, "doc_id long, text string"), width=4, least=85).collect()], key=str)
    assert got == brute(rows, 4, 85)[0] and searched.count("links") > 1
