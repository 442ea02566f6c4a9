"""Candidate pairs: all, by shared character pieces, by rare-token prefix, by MinHash."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from worldjoin.functions.similarity import InstanceSim, qgrams


def all_pairs(df: DataFrame, id_col: str = "instance_id") -> DataFrame:
    """Every pair once: the worst case, for small inputs only."""
    a, b = df.select(F.col(id_col).alias("src")), df.select(F.col(id_col).alias("dst"))
    return a.join(b, F.col("src") < F.col("dst"))


def key_pairs(keys: DataFrame) -> DataFrame:
    """(src, dst) of ids sharing a key; keys (id, key). The equi-join on the key lets adaptive execution split a hot key."""
    a, b = keys.select(F.col("id").alias("src"), "key"), keys.select(F.col("id").alias("dst"), "key")
    return a.join(b, "key").where("src < dst").select("src", "dst").distinct()


def gram_keys(df: DataFrame, attributes: tuple[str, ...] = ("given", "family"), n: int = 3, id_col: str = "instance_id") -> DataFrame:
    """(id, key): each n-gram of each attribute."""
    named = lambda a: F.transform(qgrams(F.col(a), n), lambda g: F.concat(F.lit(a + ":"), g))
    per = [named(a) for a in attributes]
    every = F.array_distinct(F.flatten(F.array(*[F.coalesce(x, F.array().cast("array<string>")) for x in per])))
    return df.select(F.col(id_col).alias("id"), F.explode(every).alias("key"))


def prefix_filter(df: DataFrame, tokens: Column, threshold: float, id_col: str = "instance_id") -> DataFrame:
    """(src, dst, sim): all pairs with token Jaccard of at least `threshold`, exactly.

    Two such sets of sizes n share one of their n - ceil(threshold * n) + 1 rarest tokens, so only those are joined.
    """
    sets = df.select(F.col(id_col).alias("id"), F.array_distinct(tokens).alias("ts")).where(F.size("ts") > 0)
    every = sets.select("id", F.explode("ts").alias("t"), F.size("ts").alias("n"))
    rarity = every.groupBy("t").agg(F.count("*").alias("df"))
    ranked = every.join(rarity, "t").groupBy("id", "n").agg(F.array_sort(F.collect_list(F.struct("df", "t"))).alias("order"))
    keep = F.slice("order", F.lit(1), (F.col("n") - F.ceil(F.lit(threshold) * F.col("n") - 1e-9) + 1).cast("int"))
    keys = ranked.select("id", F.explode(keep).alias("x")).select("id", F.col("x.t").alias("key"))
    pairs = key_pairs(keys)
    left, right = sets.select(F.col("id").alias("src"), F.col("ts").alias("a")), sets.select(F.col("id").alias("dst"), F.col("ts").alias("b"))
    sim = F.size(F.array_intersect("a", "b")) / F.size(F.array_union("a", "b"))
    return pairs.join(left, "src").join(right, "dst").select("src", "dst", F.round(sim, 6).alias("sim")).where(F.col("sim") >= threshold)


def minhash(df: DataFrame, tokens: Column, bands: int = 16, rows: int = 4, id_col: str = "instance_id") -> DataFrame:
    """(src, dst) of ids that agree in all rows of some band of MinHash values; hashes are seeded, so the result repeats."""
    one = df.select(F.col(id_col).alias("id"), F.array_distinct(tokens).alias("ts")).where(F.size("ts") > 0)
    low = lambda seed: F.array_min(F.transform("ts", lambda t: F.xxhash64(F.lit(seed), t)))
    band = lambda k: F.concat(F.lit(f"{k}:"), F.xxhash64(*[low(k * rows + i) for i in range(rows)]).cast("string"))
    return key_pairs(one.select("id", F.explode(F.array(*[band(k) for k in range(bands)])).alias("key")))


def edges(df: DataFrame, pairs: DataFrame, sim: InstanceSim, t2: float, id_col: str = "instance_id") -> DataFrame:
    """(src, dst, sim) in both directions of candidate pairs above t2; only the compared attributes travel."""
    slim = df.select(F.col(id_col).alias("id"), *sim.attributes)
    met = pairs.join(slim.alias("l"), F.col("src") == F.col("l.id")).join(slim.alias("r"), F.col("dst") == F.col("r.id"))
    one = met.select("src", "dst", sim.expr("l", "r").alias("sim")).where(F.col("sim") > t2)
    return one.unionByName(one.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "sim"))
