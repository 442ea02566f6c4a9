"""Canonical entities: one representative row for each coreferent set."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from worldjoin.functions.similarity import edit_ratio
from worldjoin.operators import cells
from worldjoin.runtime import table

#: Similarity used for each attribute type when the choice is generic.
ATTRIBUTES = ("given", "family", "segment", "country", "balance")


def members(world_sets: DataFrame, groups_: DataFrame) -> DataFrame:
    """(set_id, instance_id) of every distinct set: a set of several worlds is resolved once."""
    one = world_sets.select("set_id", "group_ids").dropDuplicates(["set_id"]).select("set_id", F.explode("group_ids").alias("group_id"))
    return one.join(groups_.select("group_id", "instance_id"), "group_id").select("set_id", "instance_id")


def basic(rows: DataFrame, by: str = "recent", attributes: tuple[str, ...] = ATTRIBUTES) -> DataFrame:
    """One instance stands for the set. rows: set_id, instance_id, attributes and `added`. by: 'recent' (latest added), 'centroid' (smallest
    id), 'longest' (most characters); ties by smallest id."""
    key = {"recent": F.struct(F.col("added"), -F.col("instance_id")), "centroid": F.struct(-F.col("instance_id")), "longest": F.struct(F.char_length(F.concat_ws("", *[F.col(a).cast("string") for a in attributes])), -F.col("instance_id"))}[by]
    whole = F.struct("instance_id", *attributes)
    return rows.groupBy("set_id").agg(F.max_by(whole, key).alias("e"), F.array_sort(F.collect_list("instance_id")).alias("members")).select("set_id", "members", F.size("members").alias("size"), *[f"e.{a}" for a in attributes])


def generic(rows: DataFrame, attributes: tuple[str, ...] = ATTRIBUTES, must: dict[str, Callable[[Column], Column]] | None = None, pinned: dict[str, object] | None = None) -> DataFrame:
    """Each attribute's value with the highest mean similarity to the others' values (divided by the set's size).

    Ties go to the more frequent, then the smaller value; a null is taken only if there is nothing else. must: per attribute
    a condition; a value that meets it is preferred, which is how a query's conditions enter the choice. pinned: values fixed
    by a query's conditions; their self-join is skipped. Each distinct value is compared once with the set's distinct
    values, weighted by how often they occur, so a large set of few values stays small; a set of many values is compared in cells of two blocks.
    """
    types = dict(rows.dtypes)
    sizes = rows.groupBy("set_id").agg(F.array_sort(F.collect_list("instance_id")).alias("members")).withColumn("size", F.size("members"))
    out = sizes
    for a in attributes:
        if pinned and a in pinned:
            out = out.withColumn(a, F.lit(pinned[a]).cast(types[a]))
            continue
        values = rows.where(F.col(a).isNotNull()).groupBy("set_id", F.col(a).alias("v")).agg(F.count("*").alias("n"))
        if types[a] == "string":
            values = table(values, "values")
            large = cells.large_sets(values)
            some = values.join(F.broadcast(large), "set_id", "left_anti")
            l, r = some.alias("l"), some.alias("r")
            weight = F.col("r.n") - F.when(F.col("l.v") == F.col("r.v"), 1).otherwise(0)  # the others only
            met = l.join(r, F.col("l.set_id") == F.col("r.set_id")).groupBy("l.set_id", "l.v", "l.n").agg(F.sum(edit_ratio(F.col("l.v"), F.col("r.v")) * weight).alias("s"))
            if large.limit(1).count():
                met = met.unionByName(cells.likeness(values, large).join(values, ["set_id", "v"]))
        else:  # distinct values match none but themselves
            met = values.withColumn("s", (F.col("n") - 1).cast("double"))
        met = met.join(sizes.select("set_id", "size"), "set_id").withColumn("mean", F.round(F.col("s") / F.col("size"), 6))
        wanted = must[a](F.col("v")) if must and a in must else F.lit(True)
        rank = F.row_number().over(Window.partitionBy("set_id").orderBy(F.when(wanted, 0).otherwise(1), F.desc("mean"), F.desc("n"), "v"))
        best = met.withColumn("rank", rank).where("rank = 1").select("set_id", F.col("v").alias(a))
        out = out.join(best, "set_id", "left")
    return out.select("set_id", "members", "size", *attributes)


def union_of_values(rows: DataFrame, attributes: tuple[str, ...] = ATTRIBUTES) -> DataFrame:
    """All values of each attribute, as in systems that do not choose."""
    return rows.groupBy("set_id").agg(*[F.array_sort(F.collect_set(a)).alias(a) for a in attributes])
