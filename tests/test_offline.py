"""The offline step makes only the tables that a query needs, settles small graphs in one task, and cuts large keys."""

import random

from worldjoin.functions.similarity import CLIENT_SIM
from worldjoin.operators import blocking, canopy, near
from worldjoin.plans import resolve


def test_tables_are_made_when_read(spark, sf, monkeypatch):
    written, made = [], resolve.table
    monkeypatch.setattr(resolve, "table", lambda df, name="t", *a: written.append(name) or made(df, name, *a))
    rd = resolve.clients(spark, sf, seed=4321)
    assert written == ["instances"]
    rd.canopies.count()
    assert rd.canopies is rd.canopies and written == ["instances", "canopies"]
    assert rd.literals.count() > 0 and {"members", "areas", "groups", "literals"} <= set(written)


def test_stricter_thresholds_choose_from_the_edges(spark, sf):
    wide = resolve.clients(spark, sf, t1=0.75, t2=0.55)
    for t1, t2 in ((0.85, 0.65), (0.95, 0.75)):
        one, other = wide.stricter(t1, t2), resolve.clients(spark, sf, t1=t1, t2=t2)
        for name in ("edges", "members", "literals"):
            a, b = (sorted(map(str, getattr(x, name).collect())) for x in (one, other))
            assert a == b and a


def test_drawn_in_one_task_as_in_rounds(spark):
    rng = random.Random(5)
    instances = spark.range(300).withColumnRenamed("id", "instance_id")
    pairs = {tuple(sorted(rng.sample(range(280), 2))) for _ in range(500)}
    edges = spark.createDataFrame([(x, y, s) for a, b in pairs for s in [rng.random()] for x, y in ((a, b), (b, a))], "src long, dst long, sim double")
    for pool in ("unclaimed", "remaining"):
        one, rounds = (sorted(map(str, canopy.elect(instances, edges, 0.6, pool, held=h).collect())) for h in (10_000, 0))
        assert one == rounds and 50 < len(one) < 300


def test_large_keys_are_cut(spark, monkeypatch):
    monkeypatch.setattr(near, "BLOCK", 30)
    rng = random.Random(8)
    name = lambda n: "".join(rng.choice("ab") for _ in range(n))
    df = spark.createDataFrame([(i, name(5), name(6), rng.choice("AB"), "X") for i in range(200)], "instance_id long, given string, family string, segment string, country string")
    keys = blocking.gram_keys(df)
    cut = near.blocks(keys, keys.groupBy("key").count().withColumnRenamed("count", "n").where("n > 30"))
    assert cut.groupBy("key").count().agg({"count": "max"}).first()[0] < 120  # of up to 200
    want = blocking.edges(df, blocking.key_pairs(keys), CLIENT_SIM, 0.65).collect()
    got = near.keyed_edges(df, keys, CLIENT_SIM, 0.65).collect()
    assert len(got) == len(want) and set(map(tuple, got)) == set(map(tuple, want))
