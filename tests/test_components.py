import random

from worldjoin.operators.components import connected
from worldjoin.runtime import HELD


def test_components_match_union_find(spark):
    rng = random.Random(3)
    pairs = [(rng.randrange(120), rng.randrange(120)) for _ in range(90)] + [(i, i + 1) for i in range(200, 260)] + [(None, 3), (7, 7)]
    parent = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for x, y in pairs:
        if x is not None and x != y:
            p, q = find(x), find(y)
            parent[max(p, q)] = min(p, q)
    want = {x: find(x) for x in parent}
    got = {r.node: r.component for r in connected(spark.createDataFrame(pairs, "src long, dst long")).collect()}
    assert got == want
    got = {r.node: r.component for r in connected(spark.createDataFrame(pairs, "src long, dst long"), held=HELD).collect()}
    assert got == want
    assert not connected(spark.createDataFrame([], "src long, dst long"), held=HELD).collect()
