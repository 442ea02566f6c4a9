"""Absorb and detach literals, their normal form, and what their signs mean."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from worldjoin.functions.similarity import InstanceSim, mean6

CLIP = 1e-6


def absorb(members: DataFrame, areas_: DataFrame) -> DataFrame:
    """(kind, left_group, right_group, score): core of each canopy of an area, with the mean similarity of centroid and area members, as measured for the canopies."""
    loose = members.where("role = 'loose'").select("instance_id", "canopy_id", "sim")
    met = loose.join(areas_.select("instance_id", "area_id"), "instance_id")
    one = met.groupBy("canopy_id", "area_id").agg(mean6(F.col("sim")).alias("score"))
    return one.select(F.lit("absorb").alias("kind"), F.concat(F.lit("C:"), F.col("canopy_id").cast("string")).alias("left_group"), F.col("area_id").alias("right_group"), "score")


def detach(areas_: DataFrame, instances: DataFrame, sim: InstanceSim | None = None, known: DataFrame | None = None) -> DataFrame:
    """One literal for each two cores sharing an area: 1 - similarity of their centroids, computed where blocking never compared them.

    known: (src, dst, sim) of compared pairs instead of a similarity function (hand-made inputs).
    """
    sets = areas_.select("area_id", "canopy_ids").distinct().where(F.size("canopy_ids") > 1)
    a = sets.select("area_id", F.explode("canopy_ids").alias("a"), "canopy_ids")
    pairs = a.select("a", F.explode("canopy_ids").alias("b")).where("a < b").distinct()
    if known is not None:
        met = pairs.join(known.select(F.col("src").alias("a"), F.col("dst").alias("b"), "sim"), ["a", "b"], "left").select("a", "b", F.coalesce("sim", F.lit(0.0)).alias("sim"))
    else:
        slim = instances.select(F.col("instance_id").alias("id"), *sim.attributes)
        met = pairs.join(slim.alias("l"), F.col("a") == F.col("l.id")).join(slim.alias("r"), F.col("b") == F.col("r.id")).select("a", "b", sim.expr("l", "r").alias("sim"))
    name = lambda c: F.concat(F.lit("C:"), F.col(c).cast("string"))
    return met.select(F.lit("detach").alias("kind"), F.least(name("a"), name("b")).alias("left_group"), F.greatest(name("a"), name("b")).alias("right_group"), F.round(1 - F.col("sim"), 6).alias("score"))


def normalise(literals: DataFrame, groups_: DataFrame) -> DataFrame:
    """(partition_id, lit_id, kind, left_group, right_group, score, negated, cost, together): a score under half is
    negated to its complement; lit_id numbers a part's literals by flip cost. `together`: the kept sign puts both groups in one set."""
    part = groups_.select(F.col("group_id").alias("left_group"), "partition_id").distinct()
    p = F.least(F.greatest(F.when(F.col("score") < 0.5, 1 - F.col("score")).otherwise(F.col("score")), F.lit(0.5)), F.lit(1 - CLIP))
    rows = literals.join(part, "left_group").select("partition_id", "kind", "left_group", "right_group", F.round(p, 6).alias("score"), (F.col("score") < 0.5).alias("negated"))
    rows = rows.withColumn("cost", F.ln(F.col("score") / (1 - F.col("score"))))
    rows = rows.withColumn("together", (F.col("kind") == "absorb") != F.col("negated"))
    return rows.withColumn("lit_id", F.row_number().over(Window.partitionBy("partition_id").orderBy("score", "kind", "left_group", "right_group")) - 1)


def effects() -> list[tuple[str, bool, str]]:
    """Meaning of the four signed literals."""
    return [("absorb", True, "together"), ("absorb", False, "apart"), ("detach", True, "apart"), ("detach", False, "together")]
