"""The k most probable groupings of an independent part: enumeration kernels and their Spark form.

A part's literals each keep or flip their sign. Keeping costs nothing, flipping costs ln(p / (1 - p)). An assignment
decodes to a grouping of the part's groups (areas and cores). Strict consistency: every literal agrees with the grouping
that the joining ones imply, so assignments and groupings correspond one to one.
"""

from __future__ import annotations

import hashlib
import heapq
import itertools
import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldjoin.runtime import parts_for

#: Nodes that the search of one part takes from its heap at most.
BUDGET = 50_000
#: Literals of one search task, about.
TASK_LITERALS = 2_000


@dataclass(frozen=True)
class Literal:
    left: str
    right: str
    p: float
    together: bool  # what the kept sign says
    absorb: bool = True

    @property
    def cost(self) -> float:
        return math.log(self.p / (1 - self.p))


@dataclass
class Part:
    """Literals in order of flip cost; `forced` maps literal numbers to the fate they must have (True: together)."""

    literals: list[Literal]
    forced: dict[int, bool] = field(default_factory=dict)

    def __post_init__(self):
        self.groups = sorted({g for x in self.literals for g in (x.left, x.right)})
        self.base = sum(math.log(x.p) for x in self.literals)

    def decode(self, flips: frozenset[int] | set[int]) -> tuple[tuple[str, ...], ...]:
        """Groups joined by the literals that say together."""
        up = {g: g for g in self.groups}

        def find(g):
            while up[g] != g:
                g = up[g]
            return g

        for i, x in enumerate(self.literals):
            if x.together != (i in flips):
                a, b = find(x.left), find(x.right)
                up[max(a, b)] = min(a, b)
        sets: dict[str, list[str]] = {}
        for g in self.groups:
            sets.setdefault(find(g), []).append(g)
        return tuple(sorted(tuple(s) for s in sets.values()))

    def consistent(self, flips, sets) -> bool:
        home = {g: k for k, s in enumerate(sets) for g in s}
        return all((x.together != (i in flips)) == (home[x.left] == home[x.right]) for i, x in enumerate(self.literals))

    def flips_of(self, sets) -> frozenset[int]:
        """The one consistent flip set of a grouping."""
        home = {g: k for k, s in enumerate(sets) for g in s}
        return frozenset(i for i, x in enumerate(self.literals) if x.together != (home[x.left] == home[x.right]))

    def meets_forced(self, flips) -> bool:
        return all((self.literals[i].together != (i in flips)) == fate for i, fate in self.forced.items())

    def valid(self, sets, mode: str = "none_alone") -> bool:
        """No stranded area: alone while the cores that could absorb it are together without it (mode says how many)."""
        home = {g: s for s in sets for g in s}
        absorbers: dict[str, list[str]] = {}
        for x in self.literals:
            if x.absorb:
                absorbers.setdefault(x.right, []).append(x.left)
        for area, cores in absorbers.items():
            if len(home[area]) > 1:
                continue
            places = [home[c] for c in cores]
            if mode == "none_alone" and all(len(s) > 1 for s in places):
                return False
            if mode == "any2" and len(set(places)) < len(places):
                return False
            if mode == "all" and len(places) > 1 and len(set(places)) == 1:
                return False
        return True

    def score(self, flips) -> float:
        """Log of the product of kept scores and complements of flipped ones."""
        return self.base - sum(self.literals[i].cost for i in flips)


@dataclass
class Effort:
    pushed: int = 0
    popped: int = 0
    rejected: int = 0
    ceiling: float = math.inf  # a propagating search ends at the first dearer node


def eager(costs: list[float], effort: Effort | None = None, pruned: bool = True) -> Iterator[frozenset[int]]:
    """All flip sets by ascending cost from a heap. Pruned: a child flips a position below its parent's lowest, so each set
    is reached once; unpruned: any further position, so a set is reached once for each order of its flips."""
    effort = effort or Effort()
    n = len(costs)
    heap: list[tuple[float, tuple[int, ...]]] = [(0.0, ())]
    effort.pushed += 1
    while heap:
        cost, path = heapq.heappop(heap)
        effort.popped += 1
        yield frozenset(path)
        further = range(min(path) if path else n) if pruned else [i for i in range(n) if i not in path]
        for i in further:
            heapq.heappush(heap, (cost + costs[i], (*path, i)))
            effort.pushed += 1


def lazy(costs: list[float], effort: Effort | None = None) -> Iterator[frozenset[int]]:
    """The same order with two pushes a node, for ascending costs: of a set whose smallest position is j, the child flips 0 too, and the
    next sibling flips j + 1 instead of j. Every set has one parent, and no edge lowers the cost."""
    effort = effort or Effort()
    n = len(costs)
    heap: list[tuple[float, tuple[int, ...]]] = [(0.0, ())]
    effort.pushed += 1
    while heap:
        cost, path = heapq.heappop(heap)  # path ascends
        effort.popped += 1
        yield frozenset(path)
        nexts = []
        if not path:
            nexts = [(0,)] if n else []
        else:
            if path[0] > 0:
                nexts.append((0, *path))
            if path[0] + 1 < (path[1] if len(path) > 1 else n):
                nexts.append((path[0] + 1, *path[1:]))
        for p in nexts:
            heapq.heappush(heap, (sum(costs[i] for i in p), p))
            effort.pushed += 1


def exhaustive(costs: list[float], effort: Effort | None = None) -> Iterator[frozenset[int]]:
    """Every flip set, then sorted: generate and test."""
    n = len(costs)
    every = [frozenset(c) for k in range(n + 1) for c in itertools.combinations(range(n), k)]
    if effort:
        effort.pushed += len(every)
        effort.popped += len(every)
    yield from sorted(every, key=lambda s: (sum(costs[i] for i in s), sorted(s)))


class _Fates:
    """Which groups are joined and which must stay apart after a path of decisions; moving to another path undoes and redoes only what differs."""

    def __init__(self, size: int):
        self.label = list(range(size))
        self.members = [[g] for g in range(size)]
        self.apart: list[set[int]] = [set() for _ in range(size)]
        self.path: list[tuple] = []
        self.trail: list[tuple | None] = []

    def settled(self, a: int, b: int) -> bool | None:
        """Together, apart, or (None) still open."""
        la, lb = self.label[a], self.label[b]
        return True if la == lb else False if lb in self.apart[la] else None

    def decide(self, a: int, b: int, fate: bool) -> None:
        la, lb = self.label[a], self.label[b]
        if la == lb or lb in self.apart[la]:
            self.trail.append(None)
        elif fate:
            keep, gone = (la, lb) if len(self.members[la]) >= len(self.members[lb]) else (lb, la)
            for g in self.members[gone]:
                self.label[g] = keep
            self.members[keep] += self.members[gone]
            more = [c for c in self.apart[gone] if c not in self.apart[keep]]
            for c in more:
                self.apart[keep].add(c)
                self.apart[c].add(keep)
            self.trail.append((True, keep, gone, more))
        else:
            self.apart[la].add(lb)
            self.apart[lb].add(la)
            self.trail.append((False, la, lb, None))

    def undo(self) -> None:
        self.path.pop()
        step = self.trail.pop()
        if step is None:
            return
        fate, a, b, more = step
        if fate:
            for g in self.members[b]:
                self.label[g] = b
            del self.members[a][-len(self.members[b]) :]
            for c in more:
                self.apart[a].discard(c)
                self.apart[c].discard(a)
        else:
            self.apart[a].discard(b)
            self.apart[b].discard(a)

    def move(self, node: tuple | None, depth: int, ends: list[tuple[int, int]]) -> None:
        """To the path that ends in `node` (its parent, fate); ends: groups of the literal decided at each depth."""
        redo = []
        while depth > len(self.path):
            redo.append(node)
            node, depth = node[0], depth - 1
        while len(self.path) > depth:
            self.undo()
        while depth and self.path[-1] is not node:
            redo.append(node)
            node, depth = node[0], depth - 1
            self.undo()
        for n in reversed(redo):
            self.decide(*ends[len(self.path)], n[1])
            self.path.append(n)


def propagating(part: Part, effort: Effort | None = None, budget: int | None = None) -> Iterator[frozenset[int] | None]:
    """Consistent flip sets by ascending cost: literals are decided the costliest first, a state that contradicts itself is never
    expanded, and a literal whose groups' fate is already settled takes it without branching. With nodes left after `budget` of them, the last yield is None."""
    effort = effort or Effort()
    order = sorted(range(len(part.literals)), key=lambda i: -part.literals[i].cost)
    number = {g: k for k, g in enumerate(part.groups)}
    ends = [(number[part.literals[i].left], number[part.literals[i].right]) for i in order]
    plan = [(part.literals[i].together, part.literals[i].cost, part.forced.get(i)) for i in order]
    now, tick = _Fates(len(part.groups)), itertools.count()
    heap: list[tuple] = [(0.0, 0, next(tick), None)]
    effort.pushed += 1
    while heap:
        if heap[0][0] > effort.ceiling:
            return
        if budget is not None and effort.popped >= budget:
            yield None
            return
        cost, depth, _, node = heapq.heappop(heap)
        effort.popped += 1
        depth = -depth
        now.move(node, depth, ends)
        if depth == len(order):
            yield frozenset(order[d] for d, n in enumerate(now.path) if n[1] != plan[d][0])
            continue
        together, price, forced = plan[depth]
        fate = now.settled(*ends[depth])
        for fate in (True, False) if fate is None else (fate,):
            if forced is not None and forced != fate:
                effort.rejected += 1
                continue
            heapq.heappush(heap, (cost + (price if fate != together else 0.0), -depth - 1, next(tick), (node, fate)))
            effort.pushed += 1


def greedy(part: Part) -> frozenset[int]:
    """One consistent flip set: the costliest literals first, each kept unless what was decided before contradicts it."""
    number = {g: k for k, g in enumerate(part.groups)}
    now, flips = _Fates(len(part.groups)), set()
    for i in sorted(range(len(part.literals)), key=lambda i: (i not in part.forced, -part.literals[i].cost)):
        x = part.literals[i]
        a, b = number[x.left], number[x.right]
        fate = now.settled(a, b)
        if fate is None:
            fate = part.forced.get(i, x.together)
            now.decide(a, b, fate)
        if fate != x.together:
            flips.add(i)
    return frozenset(flips)


def repaired(part: Part, flips: frozenset[int], mode: str) -> frozenset[int] | None:
    """flips with areas that are alone joined to absorbers, the cheapest joining first, until the grouping is valid; None if forced fates do not allow it.

    Literals name an area and a core or two cores, so what a joining costs does not change when another area joins: every one is priced once.
    Ties of nine decimals go by the area's and then the set's name.
    """
    sets = part.decode(flips)
    home = {g: k for k, s in enumerate(sets) for g in s}
    size = [len(s) for s in sets]
    areas_at: dict[str, list[str]] = {}  # core -> areas it may absorb
    cores_of: dict[str, list[str]] = {}
    price: dict[tuple[str, int], float] = {}
    broken: dict[tuple[str, int], int] = {}  # forced fates that a joining would break, less those it would meet
    amiss = 0
    for i, x in enumerate(part.literals):
        if i in part.forced and part.forced[i] != (home[x.left] == home[x.right]):
            amiss += 1
        if not x.absorb:
            continue
        cores_of.setdefault(x.right, []).append(x.left)
        areas_at.setdefault(x.left, []).append(x.right)
        if size[home[x.right]] == 1 and home[x.left] != home[x.right]:
            at = x.right, home[x.left]
            price[at] = price.get(at, 0.0) + (-x.cost if x.together else x.cost)
            if i in part.forced:
                broken[at] = broken.get(at, 0) + (-1 if part.forced[i] else 1)
    alone = {a for a in cores_of if size[home[a]] == 1}

    def stranded(area: str) -> bool:
        places = [home[c] for c in cores_of[area]]
        if mode == "none_alone":
            return all(size[k] > 1 for k in places)
        return len(set(places)) < len(places) if mode == "any2" else mode == "all" and len(places) > 1 and len(set(places)) == 1

    bad = {a for a in alone if stranded(a)}
    order = sorted(price, key=lambda at: (round(price[at], 9), at[0], sets[at[1]]))
    if amiss:  # the first joining has to mend what is forced
        order = [at for at in order if broken.get(at, 0) == -amiss][:1] + order
    for area, k in order:
        if not bad:
            break
        if area not in alone or amiss + broken.get((area, k), 0):
            continue
        amiss = 0
        alone.discard(area)
        bad.discard(area)
        single = size[k] == 1
        home[area] = k
        size[k] += 1
        if single:  # what was a core alone is none any more
            bad.update(a for a in areas_at.get(sets[k][0], []) if a in alone and stranded(a))
    if bad:
        return None
    found = frozenset(i for i, x in enumerate(part.literals) if x.together != (home[x.left] == home[x.right]))
    return found if part.meets_forced(found) else None


def signature(groups: tuple[str, ...] | list[str]) -> str:
    """Name of a set: hash of its groups in order."""
    return hashlib.md5("|".join(sorted(groups)).encode()).hexdigest()


@dataclass(frozen=True)
class Search:
    k: int = 5
    method: str = "propagating"  # eager, lazy, unpruned, exhaustive, propagating
    consistency: str = "strict"  # strict, closure
    validity: str = "none_alone"  # none_alone, any2, all, off
    budget: int = BUDGET


def run(part: Part, how: Search = Search(), effort: Effort | None = None) -> tuple[list[tuple[float, tuple]], bool]:
    """([(log score, sets)] best first, exact). Ties go by the sets' names. A spent budget gives what was found, and exact False. If that is nothing
    valid, the first flip set reached (a greedy one if none was), made valid, is the only world."""
    effort = effort or Effort()
    effort.ceiling = math.inf
    costs = [x.cost for x in part.literals]
    source = {
        "eager": lambda: eager(costs, effort), "unpruned": lambda: eager(costs, effort, False), "lazy": lambda: lazy(costs, effort),
        "exhaustive": lambda: exhaustive(costs, effort), "propagating": lambda: propagating(part, effort, how.budget),
    }[how.method]()
    found: dict[tuple, float] = {}
    first = last = None
    exact = True
    for flips in source:
        if flips is None:
            exact = False
            break
        score = part.score(flips)
        if len(found) >= how.k and last is not None and score < last - 1e-9:
            break
        sets = part.decode(flips)
        if sets in found or not part.meets_forced(flips) or (how.consistency == "strict" and not part.consistent(flips, sets)):
            effort.rejected += 1
        else:
            first = flips if first is None else first
            if how.validity != "off" and not part.valid(sets, how.validity):
                effort.rejected += 1
            else:
                found[sets] = score
                if len(found) >= how.k:
                    last = sorted(found.values(), reverse=True)[how.k - 1]
                    effort.ceiling = part.base - last + 1e-9
        if how.method != "propagating" and effort.popped > how.budget:
            exact = False
            break
    if not exact and not found:
        flips = repaired(part, greedy(part) if first is None else first, how.validity)
        if flips is not None:
            found[part.decode(flips)] = part.score(flips)
    return _ranked(found, how.k), exact


def _ranked(found: dict[tuple, float], k: int) -> list[tuple[float, tuple]]:
    name = lambda sets: hashlib.md5(",".join(sorted(map(signature, sets))).encode()).hexdigest()
    return sorted(((s, sets) for sets, s in found.items()), key=lambda x: (-round(x[0], 9), name(x[1])))[:k]


WORLDS = "partition_id long, clause_id int, world_rank int, log_score double, exact boolean, pushed long, popped long, rejected long, set_id string, group_ids array<string>"


def _part_of(rows: pd.DataFrame) -> Part:
    rows = rows.sort_values("lit_id")
    literals = [Literal(a, b, p, t, k == "absorb") for a, b, p, t, k in zip(rows.left_group, rows.right_group, rows.score, rows.together, rows.kind, strict=True)]
    forced = {i: bool(f) for i, f in enumerate(rows.forced) if f is not None and not pd.isna(f)} if "forced" in rows else {}
    return Part(literals, forced)


def spread(literals: DataFrame, *keys: str) -> DataFrame:
    """literals by hash of keys in a stated number of partitions: few bytes mean much search here, and adaptive execution, which
    goes by bytes, would put all parts of a small relation into one task."""
    return literals.repartition(parts_for(literals.sparkSession, literals.count(), TASK_LITERALS), *keys)


def search(literals: DataFrame, how: Search = Search()) -> DataFrame:
    """World rows of every part that has literals. literals may carry clause_id (one search each) and forced (boolean, null: free).

    A group of the grouped map is one part's literals: never instances. Parts are independent, so this is the only shuffle.
    """
    rows = literals
    for c, kind in (("clause_id", "int"), ("forced", "boolean")):
        if c not in rows.columns:
            rows = rows.withColumn(c, F.lit(0 if kind == "int" else None).cast(kind))

    def kernel(key, pdf: pd.DataFrame) -> pd.DataFrame:
        effort = Effort()
        found, exact = run(_part_of(pdf), how, effort)
        out = [(key[0], key[1], r + 1, s, exact, effort.pushed, effort.popped, effort.rejected, signature(g), list(g)) for r, (s, sets) in enumerate(found) for g in sets]
        return pd.DataFrame(out, columns=[c.split()[0] for c in WORLDS.split(", ")])

    slim = rows.select("partition_id", "clause_id", "lit_id", "kind", "left_group", "right_group", "score", "together", "forced")
    return spread(slim, "partition_id", "clause_id").groupBy("partition_id", "clause_id").applyInPandas(kernel, WORLDS)


def flips(worlds_: DataFrame, literals: DataFrame) -> DataFrame:
    """(partition_id, world_rank, flips): numbers of the literals that each world of a part with literals flips."""
    rows = literals.select("partition_id", "lit_id", "left_group", "right_group", "together")
    home = worlds_.select("partition_id", "world_rank", "set_id", F.explode("group_ids").alias("g"))
    left = rows.join(home.select("partition_id", "world_rank", F.col("g").alias("left_group"), F.col("set_id").alias("x")), ["partition_id", "left_group"])
    met = left.join(home.select("partition_id", "world_rank", F.col("g").alias("right_group"), F.col("set_id").alias("y")), ["partition_id", "world_rank", "right_group"])
    flipped = F.when(F.col("together") != (F.col("x") == F.col("y")), F.col("lit_id"))  # nulls are not collected
    return met.groupBy("partition_id", "world_rank").agg(F.array_sort(F.collect_list(flipped)).alias("flips"))


VALIDITY = "partition_id long, assignments long, consistent long, none_alone long, any2 long, `all` long, exact boolean"


def validity_counts(literals: DataFrame, budget: int = BUDGET) -> DataFrame:
    """By part: assignments, consistent ones, and those of them that are valid under each reading; null counts and exact false where budget forbids listing them."""

    def kernel(pdf: pd.DataFrame) -> pd.DataFrame:
        part = _part_of(pdf)
        n, counts, exact = 2 ** len(part.literals), [None] * 4, False
        if n <= budget:
            exact, counts = True, [0] * 4
            for flipped in exhaustive([0.0] * len(part.literals)):
                sets = part.decode(flipped)
                if part.consistent(flipped, sets):
                    for k, good in enumerate((True, *(part.valid(sets, m) for m in ("none_alone", "any2", "all")))):
                        counts[k] += good
        return pd.DataFrame([(int(pdf.partition_id.iloc[0]), min(n, 2**62), *counts, exact)], columns=["partition_id", "assignments", "consistent", "none_alone", "any2", "all", "exact"])

    slim = literals.select("partition_id", "lit_id", "kind", "left_group", "right_group", "score", "together")
    return spread(slim, "partition_id").groupBy("partition_id").applyInPandas(kernel, VALIDITY)


def trivial(groups_: DataFrame, literals: DataFrame) -> DataFrame:
    """World rows of parts without literals: one world, no Python."""
    one = groups_.select("partition_id", "group_id").distinct().join(literals.select("partition_id").distinct(), "partition_id", "left_anti")
    return one.select("partition_id", F.lit(0).alias("clause_id"), F.lit(1).alias("world_rank"), F.lit(0.0).alias("log_score"), F.lit(True).alias("exact"), F.lit(0).cast("long").alias("pushed"), F.lit(0).cast("long").alias("popped"), F.lit(0).cast("long").alias("rejected"), F.md5("group_id").alias("set_id"), F.array("group_id").alias("group_ids"))


def worlds(groups_: DataFrame, literals: DataFrame, how: Search = Search()) -> DataFrame:
    return trivial(groups_, literals).unionByName(search(literals, how))
