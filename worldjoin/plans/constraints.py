"""Query conditions as constraints on worlds: partial entities, instance sets, required cores, forced literals."""

from __future__ import annotations

import heapq
import math
from collections.abc import Iterable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldjoin.plans.predicates import And, Cond, to_dnf


def combined(loose, tight) -> list[frozenset[Cond]]:
    """Clauses that an answer's members must meet: each clause of the loose conditions with each of the tight ones, whose values some member must carry."""
    both = [p for p in (loose, tight) if p is not None]
    return to_dnf(both[0] if len(both) == 1 else And(tuple(both))) if both else []


def entity_constraints(clauses: list[frozenset[Cond]], attributes: Iterable[str]) -> list[dict[str, tuple[Cond, ...]]]:
    """One partial entity for each clause: attribute to its conditions; attributes without any are unspecified."""
    return [{a: tuple(sorted((c for c in clause if c.attr == a), key=repr)) for a in attributes if any(c.attr == a for c in clause)} for clause in clauses]


def pinned_values(clause: frozenset[Cond]) -> dict[str, object]:
    return {c.attr: c.value for c in clause if c.op == "="}


def instance_matches(instances: DataFrame, clauses: list[frozenset[Cond]], keep: tuple[str, ...] = ()) -> DataFrame:
    """(clause_id, cond, instance_id): instances that meet each condition of each clause; conditions push down to the scan."""
    out = None
    for i, clause in enumerate(clauses):
        for j, c in enumerate(sorted(clause, key=repr)):
            one = instances.where(c.column()).select(F.lit(i).alias("clause_id"), F.lit(j).alias("cond"), "instance_id", *keep)
            out = one if out is None else out.unionByName(one)
    return out


def instance_combos(matches: dict[int, set[int]]) -> list[frozenset[int]]:
    """All combinations of one instance for each condition, supersets absorbed."""
    from worldjoin.plans.predicates import absorb

    out = [frozenset()]
    for ids in matches.values():
        out = absorb([c | {i} for c in out for i in ids])
    return out


def sets_meeting(members: DataFrame, instances: DataFrame, clauses: list[frozenset[Cond]]) -> DataFrame:
    """set_ids where some clause has, for each of its conditions, a member that meets it: linear in the members, no combinations."""
    rows = members.join(instances, "instance_id")
    flags, names = [], []
    for i, clause in enumerate(clauses):
        own = []
        for j, c in enumerate(sorted(clause, key=repr)):
            flags.append(F.coalesce(F.bool_or(c.column()), F.lit(False)).alias(f"c{i}_{j}"))
            own.append(f"c{i}_{j}")
        names.append("(" + " AND ".join(own or ["true"]) + ")")
    return rows.groupBy("set_id").agg(*flags).where(" OR ".join(names)).select("set_id")


def filter_worlds(worlds_: DataFrame, admitted: DataFrame) -> DataFrame:
    """(partition_id, clause_id, world_rank) of the worlds that hold an admitted set; admitted: set_id."""
    return worlds_.join(admitted, "set_id", "left_semi").select("partition_id", "clause_id", "world_rank").distinct()


def required_cores(matches: DataFrame, groups_: DataFrame, literals: DataFrame) -> DataFrame:
    """(clause_id, cond, partition_id, core): cores that can carry each condition: an instance's own core, or, for an area, every core that can absorb it."""
    at = matches.join(groups_.select("instance_id", "group_id", "kind", "partition_id"), "instance_id").select("clause_id", "cond", "partition_id", "group_id", "kind").distinct()
    own = at.where("kind = 'core'").select("clause_id", "cond", "partition_id", F.col("group_id").alias("core"))
    absorbers = literals.where("kind = 'absorb'").select(F.col("right_group").alias("group_id"), F.col("left_group").alias("core"))
    via = at.where("kind = 'area'").join(absorbers, "group_id").select("clause_id", "cond", "partition_id", "core")
    return own.unionByName(via).distinct()


def core_graph(literals: DataFrame) -> DataFrame:
    """(partition_id, a, b, area, present, absent) for each detach and its best shared area: the chance that the two cores meet
    through it, (1 - d) a_i a_j, and d (1 - a_i a_j) that they do not. Scores are as first measured, before negation."""
    score = F.when(F.col("negated"), 1 - F.col("score")).otherwise(F.col("score")).alias("s")
    d = literals.where("kind = 'detach'").select("partition_id", F.col("left_group").alias("a"), F.col("right_group").alias("b"), score.alias("d"))
    ab = literals.where("kind = 'absorb'").select(F.col("left_group").alias("core"), F.col("right_group").alias("area"), score.alias("s"))
    met = d.join(ab.select(F.col("core").alias("a"), "area", F.col("s").alias("sa")), "a").join(ab.select(F.col("core").alias("b"), "area", F.col("s").alias("sb")), ["b", "area"])
    rows = met.select("partition_id", "a", "b", "area", F.round((1 - F.col("d")) * F.col("sa") * F.col("sb"), 6).alias("present"), F.round(F.col("d") * (1 - F.col("sa") * F.col("sb")), 6).alias("absent"))
    return rows.groupBy("partition_id", "a", "b").agg(F.max_by(F.struct("area", "present", "absent"), F.struct("present", "area")).alias("m")).select("partition_id", "a", "b", "m.area", "m.present", "m.absent")


def connect(edges: list[tuple[str, str, float]], choices: list[list[str]]) -> tuple[float, list[tuple[str, str]]] | None:
    """(cost, edges) of the most probable tree that holds a core of each choice; cost: its negative log probability. None if there is none.

    For two choices the best path between any of their cores. For more the tree grows from each core of the first choice
    in turn by its best path to a choice that it does not hold yet, and the best tree counts.
    """
    graph: dict[str, list[tuple[str, float]]] = {}
    for a, b, p in edges:
        if p > 0:
            graph.setdefault(a, []).append((b, -math.log(p)))
            graph.setdefault(b, []).append((a, -math.log(p)))

    def grown(first: str) -> tuple[float, list[tuple[str, str]]] | None:
        tree, used, total = {first}, [], 0.0
        rest = [set(c) for c in choices if first not in c]
        while rest:
            wanted = set().union(*rest)
            cost, back, heap, met = {t: 0.0 for t in tree}, {}, [(0.0, t) for t in sorted(tree)], None
            heapq.heapify(heap)
            while heap:
                c, v = heapq.heappop(heap)
                if c > cost.get(v, math.inf):
                    continue
                if v in wanted:
                    met = v
                    break
                for w, e in sorted(graph.get(v, [])):
                    if c + e < cost.get(w, math.inf) - 1e-12:
                        cost[w], back[w] = c + e, v
                        heapq.heappush(heap, (c + e, w))
            if met is None:
                return None
            total += cost[met]
            v = met
            while v not in tree:
                used.append(tuple(sorted((v, back[v]))))
                tree.add(v)
                v = back[v]
            rest = [c for c in rest if not c & tree]
        return total, sorted(set(used))

    found = [x for x in map(grown, sorted(choices[0])) if x is not None]
    return min(found, key=lambda x: (round(x[0], 9), x[1])) if found else None


FORCED = "partition_id long, clause_id int, a string, b string"


def forced_paths(required: DataFrame, graph: DataFrame) -> DataFrame:
    """(partition_id, clause_id, a, b): detaches that must not hold, so that a clause's conditions can meet in one entity.

    For each part and clause whose conditions all have cores there and no core carries them all: the edges of the most probable tree
    over every choice of cores. One small kernel for each part; parts hold cores and literals only.
    """
    total = required.groupBy("clause_id").agg(F.countDistinct("cond").alias("n_cond"))
    rows = required.join(total, "clause_id").select("partition_id", "clause_id", "cond", "core", "n_cond", F.lit(None).cast("string").alias("b"), F.lit(0.0).alias("present"))
    clauses = required.select("partition_id", "clause_id").distinct()
    links = graph.join(clauses, "partition_id").select("partition_id", "clause_id", F.lit(-1).alias("cond"), F.col("a").alias("core"), F.lit(0).cast("long").alias("n_cond"), "b", "present")

    def kernel(pdf: pd.DataFrame) -> pd.DataFrame:
        own, edges = pdf[pdf.cond >= 0], pdf[pdf.cond < 0]
        none = pd.DataFrame(columns=["partition_id", "clause_id", "a", "b"])
        if own.empty or own.cond.nunique() < own.n_cond.iloc[0]:
            return none
        choices = [sorted(g.core) for _, g in own.groupby("cond")]
        common = sorted(set.intersection(*map(set, choices)))
        if common:
            return none  # one core can carry all conditions
        graph_ = list(zip(edges.core, edges.b, edges.present, strict=True))
        best = connect(graph_, choices)
        if best is None:
            return none
        p, c = int(pdf.partition_id.iloc[0]), int(pdf.clause_id.iloc[0])
        return pd.DataFrame([(p, c, a, b) for a, b in best[1]], columns=["partition_id", "clause_id", "a", "b"])

    return rows.unionByName(links).groupBy("partition_id", "clause_id").applyInPandas(kernel, FORCED)


def with_forced(literals: DataFrame, forced: DataFrame) -> DataFrame:
    """Literals of the parts with forced detaches, once for each clause, with `forced` true (together) where set."""
    clauses = forced.select("partition_id", "clause_id").distinct()
    f = forced.select("partition_id", "clause_id", F.col("a").alias("left_group"), F.col("b").alias("right_group"), F.lit(True).alias("forced"))
    return literals.join(clauses, "partition_id").join(f, ["partition_id", "clause_id", "left_group", "right_group"], "left")
