"""Connected components by folding edges onto smaller ends and jumping to the parent's parent."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldjoin.runtime import drop, table


def smallest_reachable(ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, smallest node reachable) of edges (pairs of nodes): roots are hung under smaller ones, then all paths are shortened, until no edge joins two roots."""
    nodes, at = np.unique(ends, return_inverse=True)
    a, b = at.reshape(-1, 2).T
    top = np.arange(len(nodes))
    while (open_ := top[a] != top[b]).any():
        a, b = a[open_], b[open_]
        np.minimum.at(top, np.maximum(top[a], top[b]), np.minimum(top[a], top[b]))
        while (up := top[top]).tobytes() != top.tobytes():
            top = up
    return nodes, nodes[top]


def connected(edges: DataFrame, a: str = "src", b: str = "dst", max_rounds: int = 60, held: int = 0) -> DataFrame:
    """(node, component) of every node of an edge; component is the smallest node reachable.

    Each edge points from its larger to its smaller end. A round keeps each node's smallest
    parent, hands the other parents on to it, and replaces a parent by its own parent. Hubs are
    parents, never grouping keys, so a hub with a third of all edges needs no large group; the jump
    is an inner/left join of two plain tables, whose hot keys adaptive execution splits.
    Up to `held` edges are closed in one task instead, which takes no rounds; nodes are longs there.
    Null ends and self loops are ignored; repeated edges count once. Raises if it has not ended
    after max_rounds (each round at least halves the depth of the forest).
    """
    up = F.greatest(F.col(a), F.col(b)).alias("node"), F.least(F.col(a), F.col(b)).alias("parent")
    now = table(edges.where(F.col(a).isNotNull() & F.col(b).isNotNull() & (F.col(a) != F.col(b))).select(*up).distinct(), "edges")
    if held and now.count() <= held:

        def close(batches):
            every = [np.stack([x.column(0).to_numpy(), x.column(1).to_numpy()], 1) for x in batches]
            if every:
                yield pa.record_batch(list(smallest_reachable(np.concatenate(every))), ["node", "component"])

        return now.coalesce(1).mapInArrow(close, "node long, component long")
    for _ in range(max_rounds):
        low = table(now.groupBy("node").agg(F.min("parent").alias("least"), F.count("*").alias("degree")), "low")
        # parents other than the smallest are linked to it
        others = (
            now.join(low.where("degree > 1").select("node", "least"), "node")
            .where(F.col("parent") != F.col("least"))
            .select(F.col("parent").alias("node"), F.col("least").alias("parent"))
        )
        kept = low.select(F.col("node").alias("child"), F.col("least").alias("mid"))
        step = low.select(F.col("node").alias("mid"), F.col("least").alias("top"))
        jumped = kept.join(step, "mid", "left").select(F.col("child").alias("node"), F.coalesce("top", "mid").alias("parent"), F.col("top").isNotNull().alias("moved"))
        jumped = table(jumped, "jumped")
        after = table(jumped.select("node", "parent").unionByName(others).distinct(), "edges")
        open_ends = jumped.where("moved").limit(1).count() or low.where("degree > 1").limit(1).count()
        drop(now, low, jumped)
        now = after
        if not open_ends:
            roots = now.select(F.col("parent").alias("node"), F.col("parent").alias("component")).distinct()
            return now.select("node", F.col("parent").alias("component")).unionByName(roots)
    raise RuntimeError(f"components not settled after {max_rounds} rounds")
