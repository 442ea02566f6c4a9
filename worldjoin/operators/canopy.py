"""Canopies by parallel election, roles, overlap areas, groups."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from worldjoin.operators.components import connected
from worldjoin.runtime import HELD, drop, table


def draw_key(order: str = "md5", seed: int = 7, id_col: str = "instance_id") -> Column:
    """Sort key of the random draw: a seeded hash, or 'column:<name>' for an explicit order; ties by id."""
    if order.startswith("column:"):
        return F.struct(F.col(order[7:]).alias("k"), F.col(id_col).alias("i"))
    return F.struct(F.md5(F.concat(F.lit(f"{seed}:"), F.col(id_col).cast("string"))).alias("k"), F.col(id_col).alias("i"))


def draw_all(open_: pa.Table, claims: pa.Table) -> pa.Table:
    """Rows of open_ (id, k, i) that are drawn when all are, in order of k and i; claims (src, dst) among them, both ways."""
    open_ = open_.take(pc.sort_indices(open_, [("k", "ascending"), ("i", "ascending")], null_placement="at_start"))
    ident = open_.column("id").to_numpy()
    by_id = np.argsort(ident)
    src, dst = (by_id[np.searchsorted(ident, claims.column(c).to_numpy(), sorter=by_id)] for c in ("src", "dst"))
    grouped = np.argsort(src, kind="stable")
    dst, start = dst[grouped], np.searchsorted(src[grouped], np.arange(len(ident) + 1))
    gone, drawn = np.zeros(len(ident), bool), np.zeros(len(ident), bool)
    for n in range(len(ident)):
        if not gone[n]:
            drawn[n] = True
            gone[dst[start[n] : start[n + 1]]] = True
    return open_.filter(pa.array(drawn))


def elect(instances: DataFrame, edges: DataFrame, t1: float, pool: str = "unclaimed", order: str = "md5", seed: int = 7, max_rounds: int = 200, held: int = HELD) -> DataFrame:
    """(canopy_id, draw): centroids of the sequential draw with their sort keys, found in rounds.

    Drawing in a fixed order is the lexicographically first independent set of the graph of claims (sim > t2, or > t1 for
    pool='remaining'): in a round every undecided instance that comes before all its undecided neighbours is drawn,
    and its neighbours are claimed. Instances without claims are drawn at once and never enter a round. Up to `held` claims
    (both ways) are drawn from in one task, in order, instead of in rounds.
    """
    claims = edges if pool == "unclaimed" else edges.where(F.col("sim") > t1)
    keys = instances.select(F.col("instance_id").alias("id"), draw_key(order, seed).alias("key"))
    claims = table(claims.select("src", "dst"), "claims")
    lonely = keys.join(claims, keys.id == claims.src, "left_anti")
    open_ = table(keys.join(claims, keys.id == claims.src, "left_semi"), "open")
    kind = open_.schema["key"].dataType["k"].dataType
    if claims.count() <= held and isinstance(kind, (T.StringType, T.IntegralType)):
        one = open_.select("id", "key.k", "key.i").groupBy(F.lit(True)).cogroup(claims.groupBy(F.lit(True)))
        drawn = one.applyInArrow(draw_all, T.StructType([T.StructField("id", T.LongType()), T.StructField("k", kind), T.StructField("i", T.LongType())]))
        return lonely.unionByName(drawn.select("id", F.struct("k", "i").alias("key"))).select(F.col("id").alias("canopy_id"), F.col("key").alias("draw"))
    chosen = None
    for _ in range(max_rounds):
        if not open_.limit(1).count():
            out = lonely if chosen is None else lonely.unionByName(chosen)
            return out.select(F.col("id").alias("canopy_id"), F.col("key").alias("draw"))
        a, b = open_.select(F.col("id").alias("src"), F.col("key").alias("own")), open_.select(F.col("id").alias("dst"), F.col("key").alias("other"))
        rivals = claims.join(a, "src").join(b, "dst").groupBy("src").agg(F.min("other").alias("best"))
        drawn = open_.join(rivals, open_.id == rivals.src, "left").where("best IS NULL OR key < best").select("id", "key")
        drawn = table(drawn if chosen is None else drawn.unionByName(chosen), "drawn")
        gone = drawn.select("id").unionByName(claims.join(drawn, claims.src == drawn.id, "left_semi").select(F.col("dst").alias("id"))).distinct()
        after = table(open_.join(gone, "id", "left_anti"), "open")
        drop(open_)
        open_, chosen = after, drawn
    raise RuntimeError(f"election not settled after {max_rounds} rounds")


def membership(centroids: DataFrame, edges: DataFrame, t1: float) -> DataFrame:
    """(instance_id, canopy_id, role, sim): a centroid is core of its own; sim > t1 makes a core of the first such
    canopy in draw order, and a core is nowhere loose; else loose in every canopy."""
    near = edges.join(centroids, edges.dst == centroids.canopy_id).select(F.col("src").alias("instance_id"), "canopy_id", "draw", "sim")
    near = near.join(centroids.select(F.col("canopy_id").alias("instance_id")), "instance_id", "left_anti")
    first = F.min(F.when(F.col("sim") > t1, F.col("draw"))).over(Window.partitionBy("instance_id"))
    roles = near.select("*", first.alias("home")).where("home IS NULL OR draw = home").select("instance_id", "canopy_id", F.when(F.col("home").isNull(), "loose").otherwise("core").alias("role"), "sim")
    own = centroids.select(F.col("canopy_id").alias("instance_id"), "canopy_id", F.lit("core").alias("role"), F.lit(1.0).alias("sim"))
    return own.unionByName(roles)


def area_id(canopies: Column) -> Column:
    return F.concat(F.lit("O:"), F.md5(F.array_join(F.transform(F.array_sort(canopies), lambda c: c.cast("string")), ",")))


def areas(members: DataFrame) -> DataFrame:
    """(area_id, canopy_ids, instance_id): loose instances under the set of all their canopies (the largest intersection)."""
    loose = members.where("role = 'loose'").groupBy("instance_id").agg(F.array_sort(F.collect_set("canopy_id")).alias("canopy_ids"))
    return loose.select(area_id(F.col("canopy_ids")).alias("area_id"), "canopy_ids", "instance_id")


def groups(members: DataFrame, areas_: DataFrame) -> DataFrame:
    """(group_id, kind, instance_id, partition_id): cores and areas, and the independent part each belongs to.

    A part is a component of the graph of canopies and areas; only canopies with areas enter the search for components.
    """
    cores = members.where("role = 'core'").select(F.concat(F.lit("C:"), F.col("canopy_id").cast("string")).alias("group_id"), F.lit("core").alias("kind"), "instance_id", "canopy_id")
    links = areas_.select(F.explode("canopy_ids").alias("dst"), F.array_min("canopy_ids").alias("src"))
    comp = table(connected(links, held=HELD), "parts").select(F.col("node").alias("canopy_id"), "component")
    cores = cores.join(comp, "canopy_id", "left").select("group_id", "kind", "instance_id", F.coalesce("component", "canopy_id").alias("partition_id"))
    rest = areas_.select(F.col("area_id").alias("group_id"), F.lit("area").alias("kind"), "instance_id", F.array_min("canopy_ids").alias("canopy_id"))
    rest = rest.join(comp, "canopy_id", "left").select("group_id", "kind", "instance_id", F.coalesce("component", "canopy_id").alias("partition_id"))
    return cores.unionByName(rest)
