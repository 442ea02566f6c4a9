"""World and entity probabilities."""

from __future__ import annotations

import heapq
import math

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def world_prob(scored: DataFrame, by: tuple[str, ...] = ("partition_id",)) -> DataFrame:
    """scored (partition_id, clause_id, world_rank, log_value) with prob: softmax within a part, stable by the part's maximum."""
    part = Window.partitionBy(*by)
    shifted = F.exp(F.col("log_value") - F.max("log_value").over(part))
    return scored.withColumn("w", shifted).withColumn("prob", F.col("w") / F.sum("w").over(part)).drop("w")


def search_prob(worlds_: DataFrame) -> DataFrame:
    """Probabilities from the search scores over the kept worlds of each part."""
    one = worlds_.select("partition_id", "clause_id", "world_rank", F.col("log_score").alias("log_value")).distinct()
    return world_prob(one)


def entity_prob(worlds_: DataFrame, probs: DataFrame, mode: str = "marginal") -> DataFrame:
    """(partition_id, set_id, prob). marginal: total of the worlds that hold the very set; world: the best of them."""
    rows = worlds_.select("partition_id", "clause_id", "world_rank", "set_id").join(probs.select("partition_id", "clause_id", "world_rank", "prob"), ["partition_id", "clause_id", "world_rank"])
    return rows.groupBy("partition_id", "set_id").agg(F.round((F.sum if mode == "marginal" else F.max)("prob"), 9).alias("prob"))


def _merge(a: list[tuple[float, list]], b: list[tuple[float, list]], k: int) -> list[tuple[float, list]]:
    """k best sums of one entry of each list, both best first."""
    heap, seen, out = [(-(a[0][0] + b[0][0]), 0, 0)], {(0, 0)}, []
    while heap and len(out) < k:
        s, i, j = heapq.heappop(heap)
        out.append((-s, a[i][1] + b[j][1]))
        for x, y in ((i + 1, j), (i, j + 1)):
            if x < len(a) and y < len(b) and (x, y) not in seen:
                seen.add((x, y))
                heapq.heappush(heap, (-(a[x][0] + b[y][0]), x, y))
    return out


def global_topk(probs: DataFrame, k: int, buckets: int = 16) -> DataFrame:
    """(global_rank, log_prob, choices): k best combinations over all parts. choices lists 'partition:rank' where a part does not take its best world.

    Parts merge pairwise within buckets, then the buckets' k best merge; a part with one world adds nothing to a merge but its value.
    """
    single = Window.partitionBy("partition_id")
    rows = probs.withColumn("n", F.count("*").over(single))
    fixed = rows.where("n = 1").agg(F.coalesce(F.sum(F.ln("prob")), F.lit(0.0)).alias("base"))
    open_ = rows.where("n > 1").select("partition_id", "world_rank", F.ln("prob").alias("lp"))
    kind = "lp double, choices array<string>"

    def fold(lists):
        total = [(0.0, [])]
        for x in lists:
            total = _merge(total, x, k)
        return pd.DataFrame([(s, c) for s, c in total], columns=["lp", "choices"])

    def parts(pdf: pd.DataFrame) -> pd.DataFrame:
        lists = []
        for p, g in pdf.sort_values(["partition_id", "world_rank"]).groupby("partition_id"):
            g = g.sort_values(["lp", "world_rank"], ascending=[False, True])
            best = int(g.world_rank.iloc[0])
            lists.append([(lp, [] if int(r) == best else [f"{p}:{r}"]) for lp, r in zip(g.lp, g.world_rank, strict=True)])
        return fold(lists)

    def across(pdf: pd.DataFrame) -> pd.DataFrame:
        lists = []
        for _, g in pdf.groupby("bucket"):
            g = g.sort_values("lp", ascending=False, kind="stable")
            lists.append([(lp, list(c)) for lp, c in zip(g.lp, g.choices, strict=True)])
        out = fold(lists)
        return out.assign(global_rank=range(1, len(out) + 1))

    bucketed = open_.withColumn("bucket", F.pmod(F.xxhash64("partition_id"), F.lit(buckets)))
    one = bucketed.groupBy("bucket").applyInPandas(lambda key, pdf: parts(pdf).assign(bucket=key[0]), kind + ", bucket long")
    top = one.groupBy(F.lit(0).alias("all")).applyInPandas(lambda pdf: across(pdf), kind + ", global_rank int")  # buckets * k rows
    return top.crossJoin(F.broadcast(fixed)).select("global_rank", F.round(F.col("lp") + F.col("base"), 6).alias("log_prob"), "choices")


def safe_log(x: float) -> float:
    return math.log(max(x, 1e-300))
