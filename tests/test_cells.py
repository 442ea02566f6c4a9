"""Pairs of large sets are met in cells of blocks, with the rows that one join of all pairs gives."""

import random

from worldjoin.operators import canonical, cells, factors


def rows_of(spark, n=90):
    rng = random.Random(12)
    word = lambda k: "".join(rng.choice("abcé") for _ in range(rng.randint(0, k)))
    rows = [(f"s{i % 3}", i, word(4), rng.choice([None, word(6)]), rng.choice("AB"), rng.choice([None, "N_1", "N_22"]), rng.choice([None, 0.0, 1.5, 2.5]), rng.randint(0, 5)) for i in range(n)]
    return spark.createDataFrame([*rows, ("t", n, "x", None, "A", "N_1", 1.0, 1)], "set_id string, instance_id long, given string, family string, segment string, country string, balance double, added long")


def test_large_sets_as_small_ones(spark, monkeypatch):
    rows = rows_of(spark)
    vecs = factors.vectors(rows.drop("set_id"), "instance_id")
    members = rows.select("set_id", "instance_id")
    made = lambda: (sorted(map(str, canonical.generic(rows).collect())), sorted(map(str, factors.affinity_features(members, vecs).collect())))
    whole = made()
    monkeypatch.setattr(cells, "LARGE", 8)
    monkeypatch.setattr(cells, "BLOCK", 5)
    monkeypatch.setattr(cells, "AT_ONCE", 3)
    sent, dealt = [], cells.cells
    monkeypatch.setattr(cells, "cells", lambda df, *a: sent.append(dealt(df, *a)) or sent[-1])
    assert made() == whole
    assert len(sent) == 3  # given, family, features
    assert max(r["count"] for x in sent for r in x.groupBy("set_id", "lo", "hi").count().collect()) < 30 == rows.where("set_id = 's0'").count()
