"""Many small queries at once: random attribute-value conditions, their answers for every cut, and the loop that removes what it has answered."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from worldjoin.plans.resolve import ResolutionQuery
from worldjoin.runtime import table

ATTRIBUTES = ("family", "country", "segment")
KINDS = ("loose", "tight", "both")


def random_queries(instances: DataFrame, n: int = 500, seed: int = 5, attributes: tuple[str, ...] = ATTRIBUTES) -> DataFrame:
    """(n, attr, value): conditions that some instance meets, in order of a seeded hash."""
    pairs = None
    for a in attributes:
        one = instances.where(F.col(a).isNotNull()).select(F.lit(a).alias("attr"), F.col(a).alias("value")).distinct()
        pairs = one if pairs is None else pairs.unionByName(one)
    order = (F.md5(F.concat(F.lit(f"{seed}:"), "attr", F.lit("="), "value")), "attr", "value")
    return pairs.orderBy(*order).limit(n).withColumn("n", F.row_number().over(Window.orderBy(*order)).cast("long"))


def _unpivoted(rows: DataFrame, attributes: tuple[str, ...]) -> DataFrame:
    """(set_id, attr, value) of each non-null attribute."""
    return rows.select("set_id", F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).alias("value")) for a in attributes])).alias("x")).select("set_id", "x.attr", "x.value").where("value IS NOT NULL")


def answers(q: ResolutionQuery, queries: DataFrame, attributes: tuple[str, ...] = ATTRIBUTES) -> DataFrame:
    """(kind, n, set_id, prob, place): for every query the entities whose canonical value is the wanted one (tight), that have such a member
    (loose), or both; place: by probability, then name. One join answers all queries: their conditions are rows, not plans."""
    ents = table(q.plan(), "answers").drop("joined")
    tight = _unpivoted(ents, attributes).join(F.broadcast(queries), ["attr", "value"]).select("n", "set_id")  # a stated number of queries
    raw = ents.select("set_id", F.explode("members").alias("instance_id")).join(q.rd.instances, "instance_id")
    loose = _unpivoted(raw, attributes).join(F.broadcast(queries), ["attr", "value"]).select("n", "set_id").distinct()
    found = {"loose": loose, "tight": tight, "both": tight.join(loose, ["n", "set_id"], "left_semi")}
    out = None
    for kind in KINDS:
        one = found[kind].select(F.lit(kind).alias("kind"), "n", "set_id")
        out = one if out is None else out.unionByName(one)
    rank = F.row_number().over(Window.partitionBy("kind", "n").orderBy(F.desc("prob"), "set_id"))
    return out.join(ents.select("set_id", "prob"), "set_id").withColumn("place", rank).select("kind", "n", "set_id", "prob", "place")


def cut(found: DataFrame, thresholds: tuple[float, ...] = (0.5, 0.7, 0.9), ranks: tuple[int, ...] = (2, 3, 4)) -> DataFrame:
    """(kind, cut, value, n, set_id): the answers over each probability, and the k best of each query."""
    cuts = F.array(*[F.struct(F.lit("p").alias("cut"), F.lit(float(p)).alias("value"), (F.col("prob") > p).alias("ok")) for p in thresholds], *[F.struct(F.lit("k").alias("cut"), F.lit(float(k)).alias("value"), (F.col("place") <= k).alias("ok")) for k in ranks])
    return found.select("kind", "n", "set_id", F.explode(cuts).alias("x")).where("x.ok").select("kind", "x.cut", "x.value", "n", "set_id")


def title_loop(q: ResolutionQuery, title: str = "family", rounds: int = 20) -> DataFrame:
    """(instance_id, cluster): what repeated queries for the best entity with an instance's own title leave when answered instances go.

    In each round every instance that is left asks for the most probable entity whose canonical title is its own and none of whose
    members are gone; where answers share members, the one that the smallest instance asked for stands, and its members go. An instance that gets no answer
    asks no more. Rounds end when nobody asks; instances without an answer are clusters of their own. Ties go by the set's name.
    """
    ents = table(q.plan().select("set_id", "members", F.col(title).alias("title"), "prob"), "entities")
    members = table(ents.select("set_id", F.explode("members").alias("instance_id")), "members")
    left = table(q.rd.instances.select("instance_id", F.col(title).alias("title")), "left")
    asking, done = left.where("title IS NOT NULL"), None
    for _ in range(rounds):
        held = members.join(left.select("instance_id"), "instance_id", "left_anti").select("set_id").distinct()
        free = ents.join(held, "set_id", "left_anti")
        best = free.groupBy("title").agg(F.max_by("set_id", F.struct("prob", "set_id")).alias("set_id"))
        asked = table(asking.join(best, "title").groupBy("set_id").agg(F.min("instance_id").alias("asker")), "asked")
        if not asked.limit(1).count():
            break
        claims = members.join(asked, "set_id")
        lost = claims.withColumn("first", F.min("asker").over(Window.partitionBy("instance_id"))).where("asker > first").select("set_id").distinct()
        won = table(claims.join(lost, "set_id", "left_anti").select("instance_id", F.col("set_id").alias("cluster")), "won")
        answered = asking.join(best, "title", "left_semi")
        left = table(left.join(won, "instance_id", "left_anti"), "left")
        asking = table(answered.join(won, "instance_id", "left_anti"), "asking")
        done = won if done is None else done.unionByName(won)
    alone = left.select("instance_id", F.concat(F.lit("alone:"), F.col("instance_id").cast("string")).alias("cluster"))
    return alone if done is None else done.unionByName(alone)
