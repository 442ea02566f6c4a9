"""Predicates over attributes: a small tree, its disjunctive form, its column."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Cond:
    attr: str
    op: str  # = <> < <= > >= like in between is null
    value: object = None

    def negated(self) -> Cond:
        flip = {"=": "<>", "<>": "=", "<": ">=", ">=": "<", ">": "<=", "<=": ">"}
        if self.op in flip:
            return Cond(self.attr, flip[self.op], self.value)
        return Cond(self.attr, self.op[4:] if self.op.startswith("not ") else "not " + self.op, self.value)

    def column(self, c: Column | None = None) -> Column:
        c = F.col(self.attr) if c is None else c
        op = self.op.removeprefix("not ")
        out = {
            "=": lambda: c == self.value, "<>": lambda: c != self.value, "<": lambda: c < self.value, "<=": lambda: c <= self.value,
            ">": lambda: c > self.value, ">=": lambda: c >= self.value, "like": lambda: c.like(self.value), "in": lambda: c.isin(*self.value),
            "between": lambda: c.between(*self.value), "is null": lambda: c.isNull(),
        }[op]()
        return ~out if self.op.startswith("not ") else out


@dataclass(frozen=True)
class And:
    parts: tuple

    def column(self) -> Column:
        return reduce(lambda a, b: a & b, (p.column() for p in self.parts))


@dataclass(frozen=True)
class Or:
    parts: tuple

    def column(self) -> Column:
        return reduce(lambda a, b: a | b, (p.column() for p in self.parts))


@dataclass(frozen=True)
class Not:
    part: object

    def column(self) -> Column:
        return ~self.part.column()


def conditions(p) -> list[Cond]:
    if isinstance(p, Cond):
        return [p]
    return [c for q in ((p.part,) if isinstance(p, Not) else p.parts) for c in conditions(q)]


def to_dnf(p, max_clauses: int = 64) -> list[frozenset[Cond]]:
    """Clauses of the disjunctive form, supersets absorbed; an error beyond max_clauses, never a cut."""

    def go(p, neg: bool) -> list[frozenset[Cond]]:
        if isinstance(p, Not):
            return go(p.part, not neg)
        if isinstance(p, Cond):
            return [frozenset({p.negated() if neg else p})]
        if isinstance(p, And) == neg:  # a disjunction
            return absorb([c for q in p.parts for c in go(q, neg)])
        out = [frozenset()]
        for q in p.parts:
            out = absorb([a | b for a in out for b in go(q, neg)])
            if len(out) > max_clauses:
                raise ValueError(f"over {max_clauses} clauses")
        return out

    out = go(p, False)
    if len(out) > max_clauses:
        raise ValueError(f"over {max_clauses} clauses")
    return out


def absorb(clauses: list[frozenset]) -> list[frozenset]:
    """Drop repeated clauses and those that contain another."""
    kept: list[frozenset] = []
    for c in sorted(set(clauses), key=lambda c: (len(c), sorted(map(repr, c)))):
        if not any(k <= c for k in kept):
            kept.append(c)
    return kept


def from_dnf(clauses: list[frozenset]):
    return Or(tuple(And(tuple(sorted(c, key=repr))) for c in clauses))
