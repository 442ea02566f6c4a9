"""Edges found where rows meet equal those of all candidates; no candidate table is stored for them."""

import random

import numpy as np

from worldjoin.functions.similarity import CLIENT_SIM
from worldjoin.operators import blocking, near
from worldjoin.plans import resolve


def test_edit_distances(spark):
    rng = random.Random(2)
    words = ["".join(rng.choice("abç") for _ in range(rng.randrange(7))) for _ in range(120)]
    a, b = zip(*[(rng.choice(words), rng.choice(words)) for _ in range(200)])
    x, y = near._Edited(list(a), 1.0), near._Edited(list(b), 1.0)
    got = near.edit_distances(x.chars, y.chars, x.size, y.size)
    want = [r[0] for r in spark.createDataFrame(list(zip(a, b)), "a string, b string").selectExpr("levenshtein(a, b)").collect()]
    assert np.array_equal(got, want)


def test_keyed_edges_equal_those_of_candidates(spark, monkeypatch):
    monkeypatch.setattr(near, "TOGETHER", 50)
    rng = random.Random(1)
    name = lambda n: rng.choice([None, "", "p", "".join(rng.choice("abce") for _ in range(n)), "".join(rng.choice("abce") for _ in range(n)) + " jr"])
    rows = [(i, name(6), name(8), rng.choice([None, "A", "B"]), rng.choice([None, "NATI", "NATION_1", "NATION_2"])) for i in range(250)]
    df = spark.createDataFrame(rows, "instance_id long, given string, family string, segment string, country string")
    keys = blocking.gram_keys(df)
    for t2 in (0.65, 0.4):
        want = {tuple(r) for r in blocking.edges(df, blocking.key_pairs(keys), CLIENT_SIM, t2).collect()}
        got = near.keyed_edges(df, keys, CLIENT_SIM, t2).collect()
        assert len(want) > 100 and len(got) == len(want) and {tuple(r) for r in got} == want


def test_offline_step_stores_no_candidates(spark, sf, tmp_path):
    written = []
    resolve_table = resolve.table
    try:
        resolve.table = lambda df, name="t", *a: written.append(name) or resolve_table(df, name, *a)
        rd = resolve.clients(spark, sf, seed=12345)
    finally:
        resolve.table = resolve_table
    assert "instances" in written and "candidates" not in written
    want = blocking.edges(rd.instances, rd.candidates, CLIENT_SIM, rd.t2)
    assert sorted(map(tuple, rd.edges.collect())) == sorted(map(tuple, want.collect()))


def test_bounds_hold_and_leave_few_pairs_to_compare(monkeypatch):
    rng = random.Random(4)
    name = lambda n: rng.choice([None, "", "p", "Łé" * 9] + ["".join(rng.choice("bdfgklmnaeiou") for _ in range(n)) for _ in range(30)])
    columns = [[name(6) for _ in range(400)], [name(8) for _ in range(400)], [rng.choice([None, *"ABCDE"]) for _ in range(400)]]
    kinds = ((near._Edited, 0.4), (near._Edited, 0.4), (near._Matched, 0.2))
    attributes = [kind(v, w) for (kind, w), v in zip(kinds, columns)]
    i, j = (x.ravel() for x in np.meshgrid(np.arange(400), np.arange(400)))
    above = sum((a.there[i] & a.there[j]) * a.weight * ((1 - (a.exactly(i, j) if isinstance(a, near._Edited) else a.lost(i, j))) - 0.65) for a in attributes)
    for most in (48, 3):  # numbers of their own for all characters, and shared ones
        monkeypatch.setattr(near, "NUMBERS", most)
        head, tail = near.bounds(attributes, 0.65)
        assert ((head @ tail.T)[i, j] >= above - near.SLACK).all()
    compared, exactly = [], near._Edited.exactly
    monkeypatch.setattr(near._Edited, "exactly", lambda a, i, j: compared.append(len(i)) or exactly(a, i, j))
    monkeypatch.setattr(near, "NUMBERS", 48)
    got = near.near_pairs(["k"] * 400, np.zeros(400, np.int64), np.arange(400), attributes, 0.65)
    want = {(x, y) for x, y, v in zip(i.tolist(), j.tolist(), above.tolist()) if x < y and v > 1e-6}
    assert want <= set(map(tuple, got.tolist())) and 0 < len(want) and max(compared) < 400 * 399 / 2 / 5
