"""Resolution once, queries many times: the stored tables of one relation, and the query over them."""

from __future__ import annotations

from collections.abc import Callable
from copy import copy
from dataclasses import dataclass, field, replace
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from worldjoin.functions.similarity import CLIENT_SIM, CLIENT_T1, CLIENT_T2, InstanceSim
from worldjoin.operators import blocking, canonical, canopy, factors, literals as lit, near, synth, worlds as wl
from worldjoin.operators.kbest import Search, search, worlds
from worldjoin.plans import constraints
from worldjoin.plans.predicates import And, Cond, Or, conditions, to_dnf
from worldjoin.plans.sqlfront import Parsed, parse
from worldjoin.runtime import table


class Resolved:
    """What the offline step leaves: canopies, groups and literals; queries start from here. Each table is made and stored when it is first read,
    so a query waits only for those that it needs."""

    def __init__(self, instances: DataFrame, candidates: DataFrame, edges: Callable[[], DataFrame], sim: InstanceSim, t1: float, t2: float, pool: str, order: str, seed: int):
        self.instances, self.candidates, self.sim, self.t1, self.t2 = instances, candidates, sim, t1, t2
        self._edges, self._draw = edges, (pool, order, seed)

    @cached_property
    def edges(self) -> DataFrame:
        return self._edges()

    @cached_property
    def canopies(self) -> DataFrame:
        return table(canopy.elect(self.instances, self.edges, self.t1, *self._draw), "canopies")

    @cached_property
    def members(self) -> DataFrame:
        return table(canopy.membership(self.canopies, self.edges, self.t1), "members")

    @cached_property
    def areas(self) -> DataFrame:
        return table(canopy.areas(self.members), "areas")

    @cached_property
    def groups(self) -> DataFrame:
        return table(canopy.groups(self.members, self.areas), "groups")

    @cached_property
    def literals(self) -> DataFrame:
        made = lit.absorb(self.members, self.areas).unionByName(lit.detach(self.areas, self.instances, self.sim))
        return table(lit.normalise(made, self.groups), "literals")

    def stricter(self, t1: float, t2: float) -> Resolved:
        """The same instances under thresholds of their own, t2 no lower: edges are chosen from those found, not compared again."""
        return Resolved(self.instances, self.candidates, lambda: table(self.edges.where(F.col("sim") > t2), "edges"), self.sim, t1, t2, *self._draw)

    def of_parts(self, parts: DataFrame) -> Resolved:
        """The same with the groups and literals of some parts (partition_id) only."""
        out = copy(self)
        out.groups, out.literals = (df.join(parts, "partition_id", "left_semi") for df in (self.groups, self.literals))
        return out


def resolve(instances: DataFrame, candidates: DataFrame | None, sim: InstanceSim, t1: float, t2: float, pool: str = "unclaimed", order: str = "md5", seed: int = 7, keys: Callable[[DataFrame], DataFrame] | None = None) -> Resolved:
    """keys: makes (id, key) of the instances; equal keys make the candidates, whose pairs are then compared where they meet, and `candidates` is only made by a query
    that reads it."""
    instances = table(instances, "instances")
    if keys is None:
        candidates = table(candidates, "candidates")
        found = lambda: table(blocking.edges(instances, candidates, sim, t2), "edges")
    else:
        candidates = blocking.key_pairs(keys(instances))
        found = lambda: near.keyed_edges(instances, keys(instances), sim, t2)
    return Resolved(instances, candidates, found, sim, t1, t2, pool, order, seed)


_STORE: dict[tuple, Resolved] = {}


def clients(spark: SparkSession, sf_dir: str, profile: synth.Profile = synth.DEFAULT, t1: float = CLIENT_T1, t2: float = CLIENT_T2, seed: int = 7) -> Resolved:
    """The resolved clients of one folder; each table built once a session, as the offline step is meant to."""
    key = (spark.sparkContext.applicationId, sf_dir, profile, t1, t2, seed)
    if key not in _STORE:
        _STORE[key] = resolve(synth.duplicates(spark, sf_dir, profile), None, CLIENT_SIM, t1, t2, seed=seed, keys=blocking.gram_keys)
    return _STORE[key]


@dataclass(frozen=True)
class ResolutionQuery:
    """Conditions on raw members (loose) and canonical entities (tight), a joined relation, a cut by probability or rank."""

    rd: Resolved
    ri: DataFrame | None = None
    where_: object = None
    loose_: object = None
    tight_: object = None
    tight_how: str = "and"
    order: str | None = None
    descending: bool = False
    k: int | None = None
    p: float | None = None
    inclusive: bool = False
    columns: tuple[str, ...] = ()
    canon: str = "generic"
    search: Search = field(default_factory=Search)
    prob: str = "factors"  # or "search": the estimates that the search ranks by
    mode: str = "marginal"
    weights: tuple = ()

    def join(self, ri: DataFrame):
        return replace(self, ri=ri)

    def where(self, p):
        return replace(self, where_=p)

    def loose(self, p):
        return replace(self, loose_=p)

    def tight(self, p, how: str = "and"):
        return replace(self, tight_=p, tight_how=how)

    def order_by(self, attr: str, descending: bool = False):
        return replace(self, order=attr, descending=descending)

    def top(self, k: int):
        return replace(self, k=k)

    def min_prob(self, p: float, inclusive: bool = False):
        return replace(self, p=p, inclusive=inclusive)

    def select(self, *columns: str):
        return replace(self, columns=columns)

    def using(self, **options):
        return replace(self, **options)

    # stages of the plan

    def selected_ri(self) -> DataFrame | None:
        if self.ri is None or self.where_ is None:
            return self.ri
        return self.ri.where(self.where_.column())

    def clauses(self) -> list[frozenset[Cond]]:
        """Clauses whose conditions an answer's members must meet together; none where loose and tight are alternatives."""
        return [] if self.tight_how == "or" and self.loose_ is not None and self.tight_ is not None else constraints.combined(self.loose_, self.tight_)

    def world_rows(self, rd: Resolved, forced: bool = False) -> DataFrame:
        """Kept worlds. With `forced`, parts in which a clause's conditions lie in several cores are searched with the connecting literals
        fixed, once for each clause, instead of freely: their worlds are those that can hold an answer."""
        clauses = self.clauses() if forced else []
        if not any(len(c) > 1 for c in clauses):
            return table(worlds(rd.groups, rd.literals, self.search), "worlds")
        need = constraints.required_cores(constraints.instance_matches(rd.instances, clauses), rd.groups, rd.literals)
        paths = table(constraints.forced_paths(need, constraints.core_graph(rd.literals)), "forced")
        some = paths.select("partition_id").distinct()
        free = worlds(rd.groups.join(some, "partition_id", "left_anti"), rd.literals.join(some, "partition_id", "left_anti"), self.search)
        every = free.unionByName(search(constraints.with_forced(rd.literals, paths), self.search))
        every = table(every.withColumn("exact", F.bool_and("exact").over(Window.partitionBy("partition_id"))), "found")
        # one distribution for each part: a world that several clauses lead to counts once
        one = every.groupBy("partition_id", "clause_id", "world_rank").agg(F.md5(F.array_join(F.array_sort(F.collect_list("set_id")), ",")).alias("world"))
        first = one.groupBy("partition_id", "world").agg(F.min(F.struct("clause_id", "world_rank")).alias("m")).select("partition_id", "m.*")
        return table(every.join(first, ["partition_id", "clause_id", "world_rank"]), "worlds")

    def entities(self, rd: Resolved, members: DataFrame) -> DataFrame:
        rows = members.join(rd.instances, "instance_id")
        if self.canon == "basic":
            return canonical.basic(rows)
        if self.canon == "conditioned" and self.tight_ is not None:
            must = {}
            for c in conditions(self.tight_):
                must[c.attr] = lambda v, c=c: c.column(v)
            return canonical.generic(rows, must=must)
        return canonical.generic(rows)

    def features(self, rd: Resolved, w: DataFrame, members: DataFrame, ents: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(affinity features of every set, repulsion features of the entities that literals name and some world holds apart)."""
        vecs = table(factors.vectors(rd.instances, "instance_id"), "vectors")
        latest = members.join(rd.instances.select("instance_id", "added"), "instance_id").groupBy("set_id").agg(F.max("added").alias("added"))
        own = factors.vectors(ents.join(latest, "set_id"), "set_id", rd.instances)
        return factors.affinity_features(members, vecs), factors.repulsion_features(factors.linked_pairs(w, rd.literals), own)

    def probabilities(self, rd: Resolved, w: DataFrame, members: DataFrame, ents: DataFrame) -> DataFrame:
        if self.prob == "search":
            one = w.select("partition_id", "clause_id", "world_rank", F.col("log_score").alias("log_value")).distinct()
        else:
            aff, rep = self.features(rd, w, members, ents)
            one = factors.world_values(factors.factor_table(w, rd.literals, aff, rep, dict(self.weights) or factors.DEFAULT_WEIGHTS))
        return wl.entity_prob(w, wl.world_prob(one), self.mode)

    def matching(self, rd: Resolved, members: DataFrame, ents: DataFrame) -> DataFrame:
        """set_ids that the loose and tight blocks admit."""
        loose = constraints.sets_meeting(members, rd.instances, to_dnf(self.loose_)) if self.loose_ is not None else None
        tight = ents.where(self.tight_.column()).select("set_id") if self.tight_ is not None else None
        if loose is None or tight is None:
            found = loose if loose is not None else tight
            return found if found is not None else ents.select("set_id")
        if self.tight_how == "or":
            return loose.unionByName(tight).distinct()
        return loose.join(tight, "set_id", "left_semi")

    def plan(self, early_join: str | None = None, prune: bool = False, basic_rule: bool = False, early_topk: bool = False, overfetch: bool = True, forced: bool = False) -> DataFrame:
        """Answers: set_id, members, size, attributes, prob, exact (false where the part's search was cut by its budget), and the joined columns.
        `exact` is always among them, also if only some columns are selected.

        early_join: 'partition' keeps the parts that hold an instance with a joined row (lossless), 'instance' resolves only such
        instances, 'cost' is 'partition' where joined keys are fewer than the instances that meet the tight conditions. prune: only parts with an instance meeting each condition group. basic_rule: basic canonicalization, so conditions on the entity are conditions on its instance. early_topk: with an
        attribute order and no threshold, the k best entities are taken before any probability is computed.
        """
        q, rd, prune_ = self, self.rd, globals()["prune"]
        ri = q.selected_ri()
        if early_join == "cost":
            early_join = "partition" if ri is not None and early_join_pays(rd, ri, q.tight_) else None
        if early_join and ri is not None:
            rd = _early_join(rd, ri, early_join)
        if prune:
            rd = prune_(rd, q)
        if basic_rule:
            q = q.using(canon="basic")
        w = q.world_rows(rd, forced)
        members = table(canonical.members(w, rd.groups), "sets")
        ents = table(q.entities(rd, members), "entities")
        ok = q.matching(rd, members, ents)
        found = ents.join(ok, "set_id", "left_semi")
        if ri is not None:
            with_ri = members.join(ri.select("instance_id").distinct(), "instance_id", "left_semi").select("set_id").distinct()
            found = found.join(with_ri, "set_id", "left_semi")
        if early_topk and q.order and q.order != "prob" and q.k and q.p is None:
            found = table(_ranked(found, q.order, q.descending).limit(q.k), "top")
            w = w.join(w.join(found.select("set_id"), "set_id", "left_semi").select("partition_id").distinct(), "partition_id", "left_semi")
        probs = q.probabilities(rd, w, members, ents)
        whole = w.groupBy("partition_id").agg(F.bool_and("exact").alias("exact"))
        found = found.join(probs.join(whole, "partition_id").groupBy("set_id").agg(F.max("prob").alias("prob"), F.bool_and("exact").alias("exact")), "set_id")
        if q.p is not None:
            found = found.where(F.col("prob") >= q.p if q.inclusive else F.col("prob") > q.p)
        if q.k:
            found = _ranked(found, q.order or "prob", q.descending if q.order else True).limit(q.k)
        if ri is not None:
            found = lineage_join(found, members, ri)
        return found.select(*dict.fromkeys((*q.columns, "exact"))) if q.columns else found


def _ranked(df: DataFrame, attr: str, descending: bool) -> DataFrame:
    return df.orderBy(F.col(attr).desc_nulls_last() if descending else F.col(attr).asc_nulls_last(), "set_id")


def lineage_join(found: DataFrame, members: DataFrame, ri: DataFrame) -> DataFrame:
    """Each joined row once for each entity any of whose members it refers to."""
    pairs = members.join(found.select("set_id"), "set_id", "left_semi").join(ri, "instance_id").drop("instance_id").dropDuplicates()
    return found.join(pairs, "set_id")


def _early_join(rd: Resolved, ri: DataFrame, mode: str) -> Resolved:
    keys = ri.select("instance_id").distinct()
    if mode == "partition":
        return rd.of_parts(rd.groups.join(keys, "instance_id", "left_semi").select("partition_id").distinct())
    kept = rd.instances.join(keys, "instance_id", "left_semi")
    pairs = rd.candidates.join(keys.withColumnRenamed("instance_id", "src"), "src", "left_semi").join(keys.withColumnRenamed("instance_id", "dst"), "dst", "left_semi")
    return resolve(kept, pairs, rd.sim, rd.t1, rd.t2)


def prune(rd: Resolved, q: ResolutionQuery) -> Resolved:
    """Parts in which some clause of every block combined by 'and' has an instance for each condition on that part."""
    out = rd
    if q.tight_how == "or" and q.loose_ is not None and q.tight_ is not None:
        return out
    for p, bound in ((q.loose_, True), (q.tight_, True)):
        if p is None:
            continue
        clauses = to_dnf(p)
        at = rd.groups.select("instance_id", "partition_id").join(rd.instances, "instance_id")
        names = " OR ".join("(" + (" AND ".join(f"c{i}_{j}" for j in range(len(c))) or "true") + ")" for i, c in enumerate(clauses))
        flags = [F.coalesce(F.bool_or(x.column()), F.lit(False)).alias(f"c{i}_{j}") for i, c in enumerate(clauses) for j, x in enumerate(sorted(c, key=repr))]
        out = out.of_parts(at.groupBy("partition_id").agg(*flags).where(names).select("partition_id"))
    return out


def early_join_pays(rd: Resolved, ri: DataFrame, conditions_: object | None) -> bool:
    """Cost test: joined keys are a smaller share of the instances than those meeting the conditions. Counts are approximate by sketch."""
    n = rd.instances.count()
    keys = ri.agg(F.approx_count_distinct("instance_id")).first()[0]
    meeting = rd.instances.where(conditions_.column()).count() if conditions_ is not None else n
    return keys / max(n, 1) < meeting / max(n, 1)


def from_text(text: str, rd: Resolved, tables: dict[str, DataFrame]) -> ResolutionQuery:
    """A query from its text form; FROM names a joined relation of `tables`."""
    x: Parsed = parse(text)
    q = ResolutionQuery(rd, tables[x.ri], x.where, x.loose, x.tight, x.tight_how, x.order, x.descending, x.k, x.p)
    return q.select(*x.columns)


__all__ = ["And", "Cond", "Or", "Resolved", "ResolutionQuery", "clients", "from_text", "lineage_join", "resolve"]
