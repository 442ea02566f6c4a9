"""Factor model over groupings: affinity of a set, repulsion between two entities, world probabilities."""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from worldjoin.functions.similarity import mean6, qgrams
from worldjoin.operators import cells

TEXT = ("given", "family", "country")
MATCH = ("given", "family", "segment", "country", "balance", "added", "initial")
SHARE = 0.5
#: Decimals of log values: more than any product of a weight of one decimal and a feature has.
DECIMALS = 9
TEXT_AGGS = ("mean", "max", "min", "share")
MATCH_AGGS = ("mean", "majority", "minority")
PAIR = tuple(f"cos_{a}" for a in TEXT) + tuple(f"same_{a}" for a in MATCH)
FEATURES = tuple(f"cos_{a}_{g}" for a in TEXT for g in TEXT_AGGS) + tuple(f"same_{a}_{g}" for a in MATCH for g in MATCH_AGGS)

#: Weights where none are trained, by factor type and feature; a pair of mean cosine of about two thirds is neutral.
DEFAULT_WEIGHTS: dict[str, float] = {f"a:cos_{a}_mean": w for a, w in zip(TEXT, (1.0, 1.5, 0.4), strict=True)} | {"a:same_segment_mean": 0.4, "a:same_initial_mean": 0.3, "a:bias": -1.6} | {f"r:cos_{a}_mean": w for a, w in zip(TEXT, (1.0, 1.5, 0.4), strict=True)} | {"r:same_segment_mean": 0.4}


def vectors(rows: DataFrame, id_col: str, corpus: DataFrame | None = None) -> DataFrame:
    """(id, MATCH columns, v_<text>): unit TF-IDF maps of character pairs of each text attribute; idf from `corpus` (default rows)."""
    corpus = rows if corpus is None else corpus
    named = lambda a: F.coalesce(F.transform(qgrams(F.col(a)), lambda t: F.struct(F.lit(a).alias("a"), t.alias("t"))), F.array().cast("array<struct<a:string,t:string>>"))
    pieces = lambda df, *own: df.select(*own, F.explode(F.concat(*map(named, TEXT))).alias("x")).select("*", "x.a", "x.t")
    total = corpus.agg(F.count("*").alias("N"))
    idf = pieces(corpus).groupBy("a", "t").agg(F.count("*").alias("df")).crossJoin(F.broadcast(total)).select("a", "t", F.ln(F.col("N") / F.col("df")).alias("w"))
    tok = pieces(rows, F.col(id_col).alias("id")).join(idf, ["a", "t"], "left").select("id", "a", "t", F.coalesce("w", F.lit(0.0)).alias("w"))
    of = lambda a, c: F.when(F.col("a") == a, c)
    one = tok.groupBy("id").agg(*[x for a in TEXT for x in (F.map_from_entries(F.collect_list(of(a, F.struct("t", "w")))).alias(f"m_{a}"), F.sqrt(F.sum(of(a, F.col("w") * F.col("w")))).alias(f"n_{a}"))])
    unit = lambda a: F.transform_values(f"m_{a}", lambda _, w: F.coalesce(F.try_divide(w, F.col(f"n_{a}")), F.lit(0.0)))
    out = rows.select(F.col(id_col).alias("id"), *[c for c in MATCH if c != "initial"], F.substring("given", 1, 1).alias("initial"))
    return out.join(one.select("id", *[F.when(F.size(f"m_{a}") > 0, unit(a)).alias(f"v_{a}") for a in TEXT]), "id", "left")


def _cos(a: Column, b: Column) -> Column:
    return F.round(F.coalesce(F.aggregate(F.map_keys(a), F.lit(0.0), lambda s, k: s + F.element_at(a, k) * F.coalesce(F.try_element_at(b, k), F.lit(0.0))), F.lit(0.0)), 6)


def pair_features(pairs: DataFrame, vecs: DataFrame, keep: tuple[str, ...] = ()) -> DataFrame:
    """pairs (a, b, keep...) with the ten pair features."""
    met = pairs.join(vecs.alias("l"), F.col("a") == F.col("l.id")).join(vecs.alias("r"), F.col("b") == F.col("r.id"))
    same = lambda c: F.coalesce((F.col(f"l.{c}") == F.col(f"r.{c}")).cast("double"), F.lit(0.0))
    return met.select(*keep, "a", "b", *[_cos(F.col(f"l.v_{c}"), F.col(f"r.v_{c}")).alias(f"cos_{c}") for c in TEXT], *[same(c).alias(f"same_{c}") for c in MATCH])


def aggregates(prefix: str = "") -> list[Column]:
    cols = []
    for a in TEXT:
        c = F.col(f"cos_{a}")
        cols += [mean6(c), F.max(c), F.min(c), mean6((c > SHARE).cast("double"))]
    for a in MATCH:
        m = F.avg(F.col(f"same_{a}"))
        cols += [mean6(F.col(f"same_{a}")), (m >= 0.5).cast("double"), ((m > 0) & (m < 0.5)).cast("double")]
    return [c.alias(f) for c, f in zip(cols, FEATURES, strict=True)]


def _of_sums() -> list[Column]:
    """The 33 features from what cells.pair_sums gives."""
    mean = lambda total: F.floor((2 * total + F.col("n")) / (2 * F.col("n"))) / 1_000_000
    cols = []
    for a in TEXT:
        cols += [mean(F.col(f"t_{a}")), F.col(f"high_{a}"), F.col(f"low_{a}"), mean(F.col(f"over_{a}") * 1_000_000)]
    for a in MATCH:
        m = F.col(f"same_{a}") / F.col("n")
        cols += [mean(F.col(f"same_{a}") * 1_000_000), (m >= 0.5).cast("double"), ((m > 0) & (m < 0.5)).cast("double")]
    return [c.alias(f) for c, f in zip(cols, FEATURES, strict=True)]


def affinity_features(members: DataFrame, vecs: DataFrame) -> DataFrame:
    """(set_id, size, 33 features) of each set; zeros for sets of one. The pairs of a large set are met in cells of two blocks."""
    large = cells.large_sets(members)
    some = members.join(F.broadcast(large), "set_id", "left_anti")
    a, b = some.select("set_id", F.col("instance_id").alias("a")), some.select("set_id", F.col("instance_id").alias("b"))
    pairs = a.join(b, "set_id").where("a < b")
    feats = pair_features(pairs, vecs, ("set_id",)).groupBy("set_id").agg(*aggregates())
    if large.limit(1).count():
        feats = feats.unionByName(cells.pair_sums(members, vecs, large, TEXT, MATCH, SHARE).select("set_id", *_of_sums()))
    size = members.groupBy("set_id").agg(F.count("*").alias("size"))
    return size.join(feats, "set_id", "left").na.fill(0.0, list(FEATURES))


def linked_pairs(worlds_: DataFrame, literals: DataFrame, scope: str = "linked") -> DataFrame:
    """(partition_id, clause_id, world_rank, a, b): pairs of sets of one world that a literal names and that are apart; scope 'all': every pair."""
    w = worlds_.select("partition_id", "clause_id", "world_rank", "set_id", "group_ids")
    key = ["partition_id", "clause_id", "world_rank"]
    if scope == "all":
        return w.select(*key, F.col("set_id").alias("a")).join(w.select(*key, F.col("set_id").alias("b")), key).where("a < b")
    g = w.select(*key, "set_id", F.explode("group_ids").alias("g"))
    lits = literals.select("partition_id", "left_group", "right_group")
    left = lits.join(g.withColumnRenamed("g", "left_group").withColumnRenamed("set_id", "x"), ["partition_id", "left_group"])
    both = left.join(g.withColumnRenamed("g", "right_group").withColumnRenamed("set_id", "y"), [*key, "right_group"]).where("x <> y")
    return both.select(*key, F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def repulsion_features(pairs: DataFrame, vecs: DataFrame) -> DataFrame:
    """(a, b, 33 features) of distinct pairs of entities; vecs over entities' canonical values."""
    return pair_features(pairs.select("a", "b").distinct(), vecs).groupBy("a", "b").agg(*aggregates())


def log_value(weights: dict[str, float], kind: str) -> Column:
    """Sum of weight times feature; a repulsion feature enters as its complement. The factor is the exponential of this."""
    value = lambda f: F.col(f) if kind == "a" else 1 - F.col(f)
    return F.round(sum((F.lit(w) * value(k[2:]) for k, w in weights.items() if k.startswith(kind + ":") and k[2:] in FEATURES), F.lit(0.0)), DECIMALS)


def factor_table(worlds_: DataFrame, literals: DataFrame, affinity: DataFrame, repulsion: DataFrame, weights: dict[str, float] = DEFAULT_WEIGHTS, scope: str = "linked") -> DataFrame:
    """(partition_id, clause_id, world_rank, kind, left_set, right_set, log_value): every factor of every kept world."""
    bias = F.lit(weights.get("a:bias", 0.0)) * (F.col("size") > 1).cast("double")
    own = affinity.select("set_id", F.round(log_value(weights, "a") + bias, DECIMALS).alias("log_value"))
    key = ("partition_id", "clause_id", "world_rank")
    a = worlds_.select(*key, "set_id").join(own, "set_id").select(*key, F.lit("affinity").alias("kind"), F.col("set_id").alias("left_set"), F.lit(None).cast("string").alias("right_set"), "log_value")
    r = linked_pairs(worlds_, literals, scope).join(repulsion.select("a", "b", log_value(weights, "r").alias("log_value")), ["a", "b"])
    return a.unionByName(r.select(*key, F.lit("repulsion").alias("kind"), F.col("a").alias("left_set"), F.col("b").alias("right_set"), "log_value"))


def world_values(factors: DataFrame) -> DataFrame:
    return factors.groupBy("partition_id", "clause_id", "world_rank").agg(F.round(F.sum("log_value"), DECIMALS).alias("log_value"))


def exact_small(sims: dict[tuple[int, int], float], ids: list[int], value) -> pd.DataFrame:
    """Exact distribution over all groupings of at most nine instances; value(sets) is a log value."""
    if len(ids) > 9:
        raise ValueError("exact enumeration is for at most nine instances")
    found: list[list[list[int]]] = [[]]
    for i in ids:
        found = [[*p[:j], [*p[j], i], *p[j + 1 :]] for p in found for j in range(len(p))] + [[*p, [i]] for p in found]
    logs = [value(p) for p in found]
    top = max(logs)
    z = sum(math.exp(v - top) for v in logs)
    return pd.DataFrame({"sets": found, "log_value": logs, "prob": [math.exp(v - top) / z for v in logs]})
