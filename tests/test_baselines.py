"""Baselines, training, workload and model against plain Python on small inputs."""

import itertools
import math
import random
import time

import pytest
from pyspark.sql import functions as F

from worldjoin.operators import baselines, factors, training
from worldjoin.plans import workload
from worldjoin.plans.resolve import ResolutionQuery, clients

SF = "/root/testdata/sf0.001"


def clusters(rows):
    out = {}
    for i, c in rows:
        out.setdefault(c, set()).add(i)
    return sorted(map(sorted, out.values()))


@pytest.mark.parametrize("linkage", ["average", "single", "complete"])
def test_agglomeration(spark, linkage):
    rng = random.Random(5)
    ids = list(range(1, 9))
    sims = {(a, b): round(rng.random(), 3) for a, b in itertools.combinations(ids, 2) if rng.random() < 0.8}
    edges = spark.createDataFrame([(a, b, s) for (a, b), s in sims.items()], "src long, dst long, sim double")
    groups = spark.createDataFrame([(i, 1, f"O:{i}", "area") for i in ids], "instance_id long, partition_id long, group_id string, kind string")
    found = [{i} for i in ids]

    def close(x, y):
        every = [sims.get((min(a, b), max(a, b))) for a in x for b in y]
        met = [s for s in every if s is not None]
        if not met:
            return None
        return max(met) if linkage == "single" else (min(met) if len(met) == len(every) else 0.0) if linkage == "complete" else sum(met) / len(every)

    while True:
        pairs = [(close(x, y), -min(min(x), min(y)), -max(min(x), min(y)), x, y) for x, y in itertools.combinations(found, 2) if close(x, y) is not None]
        if not pairs or (best := max(pairs, key=lambda p: (round(p[0], 9), p[1], p[2])))[0] <= 0.5:
            break
        found = [c for c in found if c not in best[3:]] + [best[3] | best[4]]
    got = baselines.agglomerative(edges, groups, 0.5, linkage).collect()
    assert clusters((r.instance_id, r.cluster) for r in got) == sorted(map(sorted, found))


def test_bayes_odds(spark):
    rng = random.Random(2)
    rows = [(a, b, *(round(rng.random(), 2) for _ in factors.PAIR)) for a, b in itertools.combinations(range(6), 2)]
    labels = {(a, b): float((a + b) % 3 == 0) for a, b, *_ in rows[:11]}
    feats = spark.createDataFrame(rows, "a long, b long, " + ", ".join(f"{f} double" for f in factors.PAIR))
    got = {(r.a, r.b): r.log_odds for r in baselines.bayes_odds(feats, spark.createDataFrame([(*k, v) for k, v in labels.items()], "a long, b long, label double")).collect()}
    bin_ = lambda x: min(int(x * 5), 4)
    p, n = sum(labels.values()), sum(1 - v for v in labels.values())
    for a, b, *xs in rows:
        s = math.log((p + 1) / (n + 1))
        for k, x in enumerate(xs):
            seen = [labels[r[:2]] for r in rows if r[:2] in labels and bin_(r[2 + k]) == bin_(x)]
            if seen:
                s += math.log(((sum(seen) + 1) / (p + 5)) / ((len(seen) - sum(seen) + 1) / (n + 5)))
        assert abs(got[a, b] - s) < 1e-5


def test_collective(spark):
    odds = {(1, 2): 2.0, (2, 3): 1.5, (1, 3): -0.3, (3, 4): -1.0, (1, 4): -2.0, (5, 6): 0.4}
    own, now = dict(odds), dict(odds)
    for _ in range(3):
        p = {k: 1 / (1 + math.exp(-v)) for k, v in now.items()}
        get = lambda x, y: p.get((min(x, y), max(x, y)))
        heard = {}
        for a, b in now:
            mids = [m for m in range(1, 7) if m not in (a, b) and get(a, m) is not None and get(m, b) is not None]
            heard[a, b] = sum((2 * get(a, m) - 1) * (2 * get(m, b) - 1) * max(get(a, m), get(m, b)) for m in mids)
        now = {k: own[k] + 0.5 * heard[k] for k in now}
    up = {i: {i} for i in range(1, 7)}
    for (a, b), v in now.items():
        if v > 0:
            both = up[a] | up[b]
            for i in both:
                up[i] = both
    got = baselines.collective(spark.range(1, 7).withColumnRenamed("id", "instance_id"), spark.createDataFrame([(*k, v) for k, v in odds.items()], "a long, b long, log_odds double")).collect()
    assert clusters((r.instance_id, r.cluster) for r in got) == sorted(map(list, {tuple(sorted(s)) for s in up.values()}))


def test_sample_is_of_instances(spark):
    n = 3000
    edges = spark.range(n).selectExpr("id AS src", "id + 10000 AS dst")
    truth = spark.range(n).selectExpr("id AS instance_id", "id AS truth_id").union(spark.range(n).selectExpr("id + 10000", "id"))
    rows = training.sample_pairs(edges, truth, 0.05)
    assert 0.07 * n < rows.count() < 0.13 * n  # one of two instances in a twentieth
    assert rows.where("label <> 1").count() == 0
    assert rows.collect() == training.sample_pairs(edges, truth, 0.05).collect()


def test_weights_tell_matches(spark):
    rd = clients(spark, "/root/testdata/sf0.01")  # the smallest tables have no unlike candidates
    found = training.fit(training.sample_pairs(rd.edges, rd.instances, 1.0), factors.vectors(rd.instances, "instance_id"))
    assert set(found) == {f"{k}:{f}_mean" for k in "ar" for f in factors.PAIR} | {"a:bias"} and found["a:cos_family_mean"] > 0


def test_title_loop(spark):
    """Rounds leave disjoint clusters; every cluster is an entity, or an instance that got no answer."""
    rd = clients(spark, SF)
    rows = workload.title_loop(ResolutionQuery(rd)).collect()
    assert sorted(r.instance_id for r in rows) == sorted(r.instance_id for r in rd.instances.select("instance_id").collect())
    ents = {r.set_id: r for r in ResolutionQuery(rd).select("set_id", "members", "family", "prob").plan().collect()}
    names = {r.instance_id: r.family for r in rd.instances.collect()}
    held = {}
    for r in rows:
        held.setdefault(r.cluster, []).append(r.instance_id)
    for c, ids in held.items():
        if c.startswith("alone:"):
            assert len(ids) == 1
        else:
            assert sorted(ids) == sorted(ents[c].members)
    gone = {i for c, ids in held.items() if not c.startswith("alone:") for i in ids}
    for c, ids in held.items():  # who is left would get no answer any more
        if c.startswith("alone:"):
            assert not any(e.family == names[ids[0]] and not gone & set(e.members) for e in ents.values())


def test_answers_of_many_queries(spark):
    q = ResolutionQuery(clients(spark, SF))
    queries = workload.random_queries(q.rd.instances, 40)
    found = workload.answers(q, queries)
    got = {(r.kind, r.n, r.set_id) for r in found.collect()}
    ents = q.plan().collect()
    raw = {r.instance_id: r for r in q.rd.instances.collect()}
    want = set()
    for c in queries.collect():
        for e in ents:
            tight = e[c.attr] == c.value
            loose = any(raw[i][c.attr] == c.value for i in e.members)
            want |= {(k, c.n, e.set_id) for k, ok in (("tight", tight), ("loose", loose), ("both", tight and loose)) if ok}
    assert got == want
    cuts = workload.cut(found).groupBy("cut", "value").agg(F.count("*").alias("n")).collect()
    n = {(r.cut, r.value): r.n for r in cuts}
    assert n["p", 0.5] >= n["p", 0.7] >= n["p", 0.9] and n["k", 2.0] <= n["k", 3.0] <= n["k", 4.0]


def test_agglomerative_of_a_large_part(spark):
    """One part of 3,000 instances and 12,000 edges; looking at all links for each joining took their product. Parts without edges stay."""
    rng = random.Random(4)
    edges = [(min(a, b), max(a, b), round(rng.uniform(0.5, 1), 6)) for a, b in (rng.sample(range(3000), 2) for _ in range(12_000))]
    edges = spark.createDataFrame([(*k, s) for k, s in {(a, b): s for a, b, s in edges}.items()], "src long, dst long, sim double")
    groups = spark.createDataFrame([(f"O:{i}", "area", i, 0) for i in range(3000)] + [("C:9000", "core", 9001, 1), ("C:9000", "core", 9000, 1)], "group_id string, kind string, instance_id long, partition_id long")
    began = time.time()
    got = {r.instance_id: r.cluster for r in baselines.agglomerative(edges, groups, 0.6, "single").collect()}
    assert time.time() - began < 60
    linked = baselines.clusters_of(groups.select("instance_id"), edges.where("sim > 0.6"))
    assert got == {r.instance_id: r.cluster for r in linked.collect()} | {9000: 9000, 9001: 9000}


def test_agglomeration_takes_parts_one_after_the_other(spark, monkeypatch):
    rng = random.Random(9)
    rows = [(10 * p + i, p) for p in range(40) for i in range(6)]
    edges = [(10 * p + a, 10 * p + b, round(rng.random(), 3)) for p in range(40) for a, b in itertools.combinations(range(6), 2)]
    groups = spark.createDataFrame([(i, p, f"O:{i}", "area") for i, p in rows], "instance_id long, partition_id long, group_id string, kind string")
    monkeypatch.setattr(baselines, "TOGETHER", 15, raising=False)
    whole = baselines.agglomerative(spark.createDataFrame(edges, "src long, dst long, sim double"), groups, 0.5)
    assert "InPandas" not in whole._jdf.queryExecution().toString()  # no call for each part
    got = clusters((r.instance_id, r.cluster) for r in whole.collect())
    assert sorted(i for c in got for i in c) == sorted(i for i, _ in rows) and all(len({i // 10 for i in c}) == 1 for c in got)
    for p in (0, 17, 39):
        one = baselines.agglomerative(spark.createDataFrame([e for e in edges if e[0] // 10 == p], "src long, dst long, sim double"), groups.where(f"partition_id = {p}"), 0.5)
        assert clusters((r.instance_id, r.cluster) for r in one.collect()) == [c for c in got if c[0] // 10 == p]


@pytest.mark.parametrize("name", ["base_bayes", "base_collective"])
def test_features_are_made_once(spark, monkeypatch, name):
    from worldjoin.resolution_queries import Q

    written, made = [], baselines.table
    monkeypatch.setattr(baselines, "table", lambda df, name="t", *a: written.append((name, df.columns)) or made(df, name, *a))
    assert Q[name](spark, SF).count() == clients(spark, SF).instances.count()
    assert [c for n, c in written if n == "features"] == [["a", "b", *factors.PAIR]]


def test_vectors_of_missing_names(spark):
    rows = spark.createDataFrame([(1, "bab", None, "N"), (2, "ba", "x", None), (3, None, None, None)], "instance_id long, given string, family string, country string")
    rows = rows.selectExpr("*", "'A' AS segment", "1.0D AS balance", "1L AS added")
    got = {r.id: r for r in factors.vectors(rows, "instance_id").collect()}
    assert set(got[1].v_given) == {"ba", "ab"} and got[1].v_family is None and got[3].v_given is None
    w = math.log(3 / 2), math.log(3)
    assert abs(got[1].v_given["ba"] - w[0] / math.hypot(*w)) < 1e-12 and got[2].v_family == {"x": 1.0}


def test_sequential_makes_entities(spark):
    """Clusters become entities, of which alone the query is asked; before, no entity was made."""
    rows = [(1, "ann", "fox", "A", "N", 1.0, 5), (2, "anna", "fox", "B", "N", 2.0, 9), (3, "bob", "ray", "B", "N", 3.0, 1)]
    instances = spark.createDataFrame(rows, "instance_id long, given string, family string, segment string, country string, balance double, added long")
    edges = spark.createDataFrame([(1, 2, 0.9), (2, 1, 0.9), (2, 3, 0.4), (3, 2, 0.4)], "src long, dst long, sim double")
    got = {r.set_id: (r.members, r.given, r.segment) for r in baselines.sequential(instances, edges, 0.8).collect()}
    assert got == {"1": ([1, 2], "anna", "B"), "3": ([3], "bob", "B")}
    assert baselines.sequential(instances, edges, 0.8, "segment = 'A'").count() == 0  # the instance with it is gone for good


def test_collective_over_the_joined_relation(spark):
    """Pairs whose rows share neighbours hear each other; before, the joined relation had no part in it."""
    odds = spark.createDataFrame([(1, 2, 6.0), (3, 4, -0.2), (5, 6, -0.2), (7, 8, -6.0)], "a long, b long, log_odds double")
    shared = [(1, "x"), (2, "x"), (3, "x"), (4, "x"), (4, "x"), (5, "y"), (6, "y"), (7, "y"), (8, "y"), (1, None), (6, "z")]
    relations = spark.createDataFrame(shared, "instance_id long, neighbour string")
    ids = spark.range(1, 9).withColumnRenamed("id", "instance_id")
    found = lambda *r: clusters((r.instance_id, r.cluster) for r in baselines.collective(ids, odds, *r).collect())
    assert found() == [[1, 2], [3], [4], [5], [6], [7], [8]]
    assert found(relations) == [[1, 2], [3, 4], [5], [6], [7], [8]]


@pytest.mark.parametrize("linkage", ["average", "single", "complete"])
def test_agglomeration_deals_a_part_by_its_near_components(spark, monkeypatch, linkage):
    """One part that only edges at or below tau hold together: its two halves are tasks of their own, and join as they do alone."""
    rng = random.Random(3)
    half = lambda p: [(100 * p + a, 100 * p + b, round(rng.uniform(0.4, 1), 3)) for a, b in itertools.combinations(range(9), 2)]
    halves, across = [half(0), half(1)], [(a, 100 + b, 0.5) for a in range(9) for b in range(9)]
    made = lambda rows: spark.createDataFrame(rows, "src long, dst long, sim double")
    groups = spark.createDataFrame([(f"O:{i}", "area", i, 0) for p in (0, 100) for i in range(p, p + 9)], "group_id string, kind string, instance_id long, partition_id long")
    dealt = []
    spread_ = baselines.spread
    monkeypatch.setattr(baselines, "spread", lambda df, *k: dealt.append((df, k)) or spread_(df, *k))
    got = clusters((r.instance_id, r.cluster) for r in baselines.agglomerative(made([*halves[0], *halves[1], *across]), groups, 0.5, linkage).collect())
    rows, keys = dealt[0]
    assert rows.select(*keys).distinct().count() > 1 and rows.where("start IS NULL AND src < 100 AND dst >= 100").count() == 0
    alone = [clusters((r.instance_id, r.cluster) for r in baselines.agglomerative(made(h), groups.where(w), 0.5, linkage).collect()) for h, w in zip(halves, ("instance_id < 100", "instance_id >= 100"))]
    assert got == sorted([*alone[0], *alone[1]])
