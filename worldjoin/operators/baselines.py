"""The methods compared with: agglomeration over canopies, independent Bayes pairs, collective inference, plain pipelines."""

from __future__ import annotations

import heapq
from itertools import groupby
from operator import itemgetter

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from worldjoin.operators import canonical
from worldjoin.operators.components import connected
from worldjoin.operators.factors import PAIR
from worldjoin.operators.kbest import spread
from worldjoin.runtime import HELD, table

#: Rows of clusters that leave a task at a time.
TOGETHER = 50_000


def clusters_of(instances: DataFrame, links: DataFrame) -> DataFrame:
    """(instance_id, cluster): components of the links; an unlinked instance alone."""
    comp = connected(links, held=HELD)
    ids = instances.select("instance_id")
    return ids.join(comp, ids.instance_id == comp.node, "left").select("instance_id", F.coalesce("component", "instance_id").alias("cluster"))


def agglomerative(edges: DataFrame, groups_: DataFrame, tau: float = 0.8, linkage: str = "average") -> DataFrame:
    """(instance_id, cluster): within each part the two closest clusters join until none are closer than tau.

    Pairs never compared count as similarity 0. A core starts as one cluster. Under each linkage two clusters are no closer than the most alike two of their instances, so nothing joins
    across components of the starting clusters over edges above tau: a task takes such components one after the other, with all the edges inside them. Clusters without such an edge stay as they
    start and enter no kernel.
    """
    name = F.when(F.col("kind") == "core", F.col("group_id")).otherwise(F.col("instance_id").cast("string"))
    home = groups_.select("instance_id", "partition_id", F.min("instance_id").over(Window.partitionBy("partition_id", name)).alias("start"))
    home = table(home, "home")
    inner = edges.where("src < dst").join(home.select(F.col("instance_id").alias("src"), "partition_id", F.col("start").alias("own")), "src").join(home.select(F.col("instance_id").alias("dst"), F.col("partition_id").alias("other"), F.col("start").alias("to")), "dst")
    inner = table(inner.where("partition_id = other AND own <> to").select("own", "to", "src", "dst", "sim"), "linked")
    comp = table(connected(inner.where(F.col("sim") > tau), "own", "to", held=HELD), "near")
    inner = inner.join(comp.select(F.col("node").alias("own"), "component"), "own").join(comp.select(F.col("node").alias("to"), F.col("component").alias("with")), "to").where("component = with")
    apart = home.join(comp, home.start == comp.node, "left_anti").select("instance_id", F.col("start").alias("cluster"))
    ends = home.join(comp, home.start == comp.node).select("component", F.col("instance_id").alias("src"), F.col("instance_id").alias("dst"), F.lit(0.0).alias("sim"), "start")
    rows = inner.select("component", "src", "dst", "sim", F.lit(None).cast("long").alias("start")).unionByName(ends)

    def joined_up(rows: list[tuple]) -> list[tuple[int, int]]:
        clusters: dict[int, list[int]] = {}
        for i, name in sorted((src, start) for _, src, _, _, start in rows if start is not None):
            clusters.setdefault(name, []).append(i)
        clusters = {ids[0]: ids for ids in clusters.values()}
        at = {i: c for c, ids in clusters.items() for i in ids}
        # total, number, least and greatest of the compared similarities between clusters, under both
        link: dict[int, dict[int, tuple]] = {c: {} for c in clusters}
        joined = lambda p, q: p and (p[0] + q[0], p[1] + q[1], min(p[2], q[2]), max(p[3], q[3])) or q

        def put(x, y, v):
            link[x][y] = link[y][x] = joined(link[x].get(y), v)

        for _, a, b, s, start in rows:
            if start is None:
                put(at[a], at[b], (s, 1, s, s))

        def closeness(x, y):
            total, n, least, greatest = link[x][y]
            full = len(clusters[x]) * len(clusters[y])
            return greatest if linkage == "single" else total / full if linkage == "average" else least if n == full else 0.0

        entry = lambda x, y: (-round(closeness(x, y), 9), min(x, y), max(x, y))
        heap = [entry(x, y) for x in link for y in link[x] if x < y]
        heapq.heapify(heap)
        while heap:
            top = heapq.heappop(heap)
            _, x, y = top
            if x not in clusters or y not in link[x] or top != entry(x, y):  # joined, or another closeness, since
                continue
            if closeness(x, y) <= tau:
                break
            del link[x][y], link[y][x]
            clusters[x] += clusters.pop(y)
            for other, v in link.pop(y).items():
                del link[other][y]
                put(x, other, v)
            for other in link[x]:
                heapq.heappush(heap, entry(x, other))
        return [(i, c) for c, ids in clusters.items() for i in ids]

    def kernel(batches):
        """Components one after the other, as they come sorted: of a task only one is held."""
        out = []
        for _, part in groupby((r for x in batches for r in zip(*(c.to_pylist() for c in x.columns), strict=True)), itemgetter(0)):
            out += joined_up(list(part))
            if len(out) > TOGETHER:
                yield pa.record_batch([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], ["instance_id", "cluster"])
                out = []
        if out:
            yield pa.record_batch([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], ["instance_id", "cluster"])

    found = spread(table(rows, "linked"), "component").sortWithinPartitions("component").mapInArrow(kernel, "instance_id long, cluster long")
    return apart.unionByName(found)


def bayes_odds(features: DataFrame, labelled: DataFrame, bins: int = 5) -> DataFrame:
    """(a, b, log_odds): each pair feature, in equal bins, adds its own smoothed log-odds; the bin counts come from labelled pairs (a, b, label).

    Features and labels are made once and stored; the odds of all bins, a few numbers, go to every pair as one row."""
    features, labelled = table(features.select("a", "b", *PAIR), "features"), table(labelled, "labelled")
    bin_of = lambda f: F.least(F.floor(F.col(f) * bins), F.lit(bins - 1)).cast("int")
    long = features.join(labelled, ["a", "b"]).select("label", F.explode(F.array(*[F.struct(F.lit(f).alias("f"), bin_of(f).alias("v")) for f in PAIR])).alias("x"))
    prior = labelled.agg(F.sum("label").alias("all_p"), F.sum(1 - F.col("label")).alias("all_n"))
    odds = long.groupBy("x.f", "x.v").agg(F.sum("label").alias("p"), F.sum(1 - F.col("label")).alias("n")).crossJoin(F.broadcast(prior))
    odds = odds.select("f", "v", F.ln(((F.col("p") + 1) / (F.col("all_p") + bins)) / ((F.col("n") + 1) / (F.col("all_n") + bins))).alias("w"))
    base = prior.select(F.ln((F.col("all_p") + 1) / (F.col("all_n") + 1)).alias("base"))
    each = lambda f: F.map_from_entries(F.collect_list(F.when(F.col("f") == f, F.struct("v", "w")))).alias(f"w_{f}")
    one = table(base.crossJoin(odds.agg(*map(each, PAIR))), "odds")  # bins * features numbers
    total = sum((F.coalesce(F.try_element_at(f"w_{f}", bin_of(f)), F.lit(0.0)) for f in PAIR), F.lit(0.0))
    return features.crossJoin(F.broadcast(one)).select("a", "b", F.round(total + F.col("base"), 6).alias("log_odds"))


def independent_bayes(instances: DataFrame, odds: DataFrame) -> DataFrame:
    """Clusters of the pairs with positive odds, closed transitively."""
    return clusters_of(instances, odds.where("log_odds > 0").select(F.col("a").alias("src"), F.col("b").alias("dst")))


def collective(instances: DataFrame, odds: DataFrame, relations: DataFrame | None = None, rounds: int = 3, damping: float = 0.5) -> DataFrame:
    """Clusters after evidence has travelled along relationships of candidate pairs, all decided together.

    Pairs that share an instance: for a triangle of pairs, two likely sides make the third likelier, one likely and one unlikely side make it less likely.
    Pairs whose rows share neighbours in the joined relation, relations (instance_id, neighbour): for each neighbour that both instances of a pair have, the pair hears the mean belief
    of the other pairs with that neighbour on both sides.
    """
    now = table(odds.select("a", "b", F.col("log_odds").alias("o"), F.col("log_odds").alias("own")), "odds")
    shared = None
    if relations is not None:
        near = relations.where("instance_id IS NOT NULL AND neighbour IS NOT NULL").groupBy("instance_id").agg(F.collect_set("neighbour").alias("all"))
        left, right = near.select(F.col("instance_id").alias("a"), F.col("all").alias("x")), near.select(F.col("instance_id").alias("b"), F.col("all").alias("y"))
        both = now.select("a", "b").join(left, "a").join(right, "b").select("a", "b", F.explode(F.array_intersect("x", "y")).alias("neighbour"))
        shared = table(both, "shared")
    for _ in range(rounds):
        p = 1 / (1 + F.exp(-F.col("o")))
        both = now.select("a", "b", p.alias("p")).unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b"), p.alias("p")))
        x, y = both.select("a", F.col("b").alias("mid"), F.col("p").alias("p1")), both.select(F.col("a").alias("mid"), "b", F.col("p").alias("p2"))
        message = (2 * F.col("p1") - 1) * (2 * F.col("p2") - 1) * F.greatest("p1", "p2")
        heard = x.join(y, "mid").where("a < b").join(now.select("a", "b"), ["a", "b"]).groupBy("a", "b").agg(F.sum(message).alias("m"))
        if shared is not None:
            said = shared.join(now.select("a", "b", (2 * p - 1).alias("v")), ["a", "b"])
            every = said.groupBy("neighbour").agg(F.sum("v").alias("total"), F.count("*").alias("n")).where("n > 1")
            along = said.join(every, "neighbour").groupBy("a", "b").agg(F.sum((F.col("total") - F.col("v")) / (F.col("n") - 1)).alias("m"))
            heard = heard.unionByName(along).groupBy("a", "b").agg(F.sum("m").alias("m"))
        now = table(now.join(heard, ["a", "b"], "left").select("a", "b", (F.col("own") + damping * F.coalesce("m", F.lit(0.0))).alias("o"), "own"), "odds")
    return clusters_of(instances, now.where("o > 0").select(F.col("a").alias("src"), F.col("b").alias("dst")))


def sequential(instances: DataFrame, edges: DataFrame, t: float, asked: Column | str | None = None) -> DataFrame:
    """(set_id, members, size, attributes) of the entities that answer a plain query (`asked`; all without one): a threshold merge makes clusters, one of a cluster's instances becomes
    its entity, and the stored entities replace the instances for good: the query sees nothing else."""
    one = clusters_of(instances, edges.where((F.col("sim") > t) & (F.col("src") < F.col("dst"))).select("src", "dst"))
    rows = one.select(F.col("cluster").cast("string").alias("set_id"), "instance_id").join(instances, "instance_id")
    entities = table(canonical.basic(rows), "entities")
    return entities if asked is None else entities.where(asked)


def raw(instances: DataFrame, ri: DataFrame, rd_where: str, ri_where: str) -> DataFrame:
    """The query over instances as they are: no resolution."""
    return instances.where(rd_where).join(ri.where(ri_where), "instance_id")
