"""Attribute and instance similarities as column expressions."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ROUND = 6


def mean6(c: Column) -> Column:
    """Mean of values of at most six decimals, rounded half up to six: in whole millionths, so that the order of rows says nothing."""
    total, n = F.sum(F.round(c * 1_000_000).cast("long")), F.count(c)
    return F.floor((2 * total + n) / (2 * n)) / 1_000_000


def mean6_sql(c: str) -> str:
    return f"(floor((2 * sum(CAST(round({c} * 1000000) AS BIGINT)) + count({c})) / CAST(2 * count({c}) AS DOUBLE)) / 1000000)"


def edit_ratio(a: Column, b: Column) -> Column:
    """1 - edit distance over the longer length; 1 for two empty strings."""
    longest = F.greatest(F.char_length(a), F.char_length(b))
    return F.when(longest == 0, F.lit(1.0)).otherwise(1 - F.levenshtein(a, b) / longest)


def qgrams(a: Column, n: int = 2) -> Column:
    """Distinct n-grams; a shorter string is its own only one."""
    size = F.char_length(a)
    return F.when(size < n, F.array(a)).otherwise(F.array_distinct(F.transform(F.sequence(F.lit(1), size - n + 1), lambda i: F.substring(a, i, F.lit(n)))))


def set_jaccard(x: Column, y: Column) -> Column:
    return F.coalesce(F.try_divide(F.size(F.array_intersect(x, y)), F.size(F.array_union(x, y))), F.lit(0.0))


def jaccard_qgram(n: int = 2) -> Callable[[Column, Column], Column]:
    return lambda a, b: set_jaccard(qgrams(a, n), qgrams(b, n))


def token_jaccard(a: Column, b: Column) -> Column:
    words = lambda c: F.array_distinct(F.filter(F.split(F.lower(c), r"[^\p{L}\p{N}]+"), lambda w: w != ""))
    return set_jaccard(words(a), words(b))


def exact_match(a: Column, b: Column) -> Column:
    """1 if both are there and equal, else 0."""
    return (a.isNotNull() & b.isNotNull() & a.eqNullSafe(b)).cast("double")


def cosine_vec(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, v: s + v)
    return F.coalesce(F.try_divide(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b))), F.lit(0.0))


def numeric_closeness(scale: float) -> Callable[[Column, Column], Column]:
    return lambda a, b: F.greatest(F.lit(0.0), 1 - F.abs(a - b) / scale)


@dataclass(frozen=True)
class InstanceSim:
    """Weighted mean of attribute similarities over the attributes that both sides have, rounded before any threshold."""

    parts: tuple[tuple[str, Callable[[Column, Column], Column], float], ...]

    @property
    def attributes(self) -> list[str]:
        return [a for a, _, _ in self.parts]

    def expr(self, left: str, right: str) -> Column:
        col = lambda side, a: F.col(f"{side}.{a}")
        both = lambda a: col(left, a).isNotNull() & col(right, a).isNotNull()
        total = sum((F.when(both(a), f(col(left, a), col(right, a)) * w).otherwise(0.0) for a, f, w in self.parts), F.lit(0.0))
        weight = sum((F.when(both(a), F.lit(w)).otherwise(0.0) for a, _, w in self.parts), F.lit(0.0))
        return F.round(F.coalesce(F.try_divide(total, weight), F.lit(0.0)), ROUND)


CLIENT_SIM = InstanceSim((("given", edit_ratio, 0.35), ("family", edit_ratio, 0.4), ("segment", exact_match, 0.15), ("country", edit_ratio, 0.1)))
CLIENT_T1, CLIENT_T2 = 0.85, 0.65


def band(sim: Column, t1: float, t2: float) -> Column:
    return F.when(sim > t1, "match").when(sim > t2, "unsure").otherwise("no match")


def tfidf_cosine(df: DataFrame, id_col: str, tokens: Column) -> DataFrame:
    """(id_a, id_b, cosine) of pairs that share a token; weight = tf * ln(N / df). A token's list meets itself on the token."""
    words = df.select(F.col(id_col).alias("id"), F.explode(tokens).alias("token")).where(F.col("token").isNotNull())
    tf = words.groupBy("id", "token").agg(F.count("*").alias("tf"))
    idf = tf.groupBy("token").agg(F.count("*").alias("df"))
    total = df.agg(F.count("*").alias("n"))
    weighted = tf.join(idf, "token").crossJoin(F.broadcast(total)).select("id", "token", (F.col("tf") * F.ln(F.col("n") / F.col("df"))).alias("w")).where("w > 0")
    norm = weighted.groupBy("id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    unit = weighted.join(norm, "id").select("id", "token", (F.col("w") / F.col("norm")).alias("u"))
    a, b = unit.select(F.col("id").alias("id_a"), "token", F.col("u").alias("ua")), unit.select(F.col("id").alias("id_b"), "token", F.col("u").alias("ub"))
    return a.join(b, "token").where("id_a < id_b").groupBy("id_a", "id_b").agg(F.round(F.sum(F.col("ua") * F.col("ub")), ROUND).alias("cosine"))


# the same in SQL text, for oracles: names of the two sides are l and r

def edit_ratio_sql(a: str, b: str) -> str:
    return f"(CASE WHEN greatest(length({a}), length({b})) = 0 THEN 1.0 ELSE 1 - levenshtein({a}, {b}) / CAST(greatest(length({a}), length({b})) AS DOUBLE) END)"


def client_sim_sql(left: str = "l", right: str = "r") -> str:
    parts = [("given", 0.35, True), ("family", 0.4, True), ("segment", 0.15, False), ("country", 0.1, True)]
    total, weight = [], []
    for a, w, edit in parts:
        x, y = f"{left}.{a}", f"{right}.{a}"
        value = edit_ratio_sql(x, y) if edit else f"CAST({x} = {y} AS INT)"
        total.append(f"CASE WHEN {x} IS NOT NULL AND {y} IS NOT NULL THEN {value} * CAST({w} AS DOUBLE) ELSE 0 END")
        weight.append(f"CASE WHEN {x} IS NOT NULL AND {y} IS NOT NULL THEN CAST({w} AS DOUBLE) ELSE 0 END")
    return f"round(coalesce(({' + '.join(total)}) / nullif({' + '.join(weight)}, 0), 0), {ROUND})"
