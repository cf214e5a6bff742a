"""Queries, why-not questions and refined queries as plain values."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from typing import Any

FLIP = {"<": ">", "<=": ">=", ">": "<", ">=": "<=", "=": "=", "<>": "<>"}


@dataclass(frozen=True)
class Pred:
    """attr op value; for op "in" the value is a tuple, for "between" a pair."""

    attr: str
    op: str
    value: Any

    def sql(self) -> str:
        if self.op == "in":
            return f"{self.attr} IN ({', '.join(map(literal, self.value))})"
        if self.op == "between":
            return f"{self.attr} BETWEEN {literal(self.value[0])} AND {literal(self.value[1])}"
        if self.op == "is not null":
            return f"{self.attr} IS NOT NULL"
        return f"{self.attr} {self.op} {literal(self.value)}"


@dataclass(frozen=True)
class JoinPred:
    left: str
    op: str
    right: str

    def sql(self) -> str:
        return f"{self.left} {self.op} {self.right}"

    def key(self) -> tuple:
        return min((self.left, self.op, self.right), (self.right, FLIP[self.op], self.left))


@dataclass(frozen=True)
class Agg:
    func: str  # sum, count, avg, min, max
    attr: str

    def name(self) -> str:
        return f"{self.func}_{self.attr}"


@dataclass(frozen=True)
class QuerySpec:
    relations: tuple[str, ...]
    projection: tuple[str, ...]
    selections: tuple[Pred, ...] = ()
    joins: tuple[JoinPred, ...] = ()
    aggregate: Agg | None = None  # grouped by the projection
    also: tuple[Agg, ...] = ()  # more aggregates of the same groups

    def aggregates(self) -> tuple[Agg, ...]:
        return (*([self.aggregate] if self.aggregate else []), *self.also)

    def schema(self) -> tuple:
        return frozenset(self.relations), frozenset(j.key() for j in self.joins)

    def with_selections(self, preds: tuple[Pred, ...]) -> QuerySpec:
        return replace(self, selections=tuple(preds))


@dataclass(frozen=True)
class UnionSpec:
    """Q UNION Q_s, for questions that no refinement of Q alone answers."""

    first: QuerySpec
    second: QuerySpec


class _Any:
    def __repr__(self) -> str:
        return "ANY"


ANY = _Any()  # a component whose value does not matter


@dataclass(frozen=True)
class Var:
    name: str


@dataclass(frozen=True)
class Cond:
    """Variable op constant, or variable op variable."""

    lhs: Var
    op: str
    rhs: Any


@dataclass(frozen=True)
class WhyNot:
    tuples: tuple[tuple, ...]
    conds: tuple[Cond, ...] = ()

    def constants(self, k: int) -> dict[int, Any]:
        return {i: v for i, v in enumerate(self.tuples[k]) if not isinstance(v, (Var, _Any))}

    def variables(self, k: int) -> dict[int, str]:
        return {i: v.name for i, v in enumerate(self.tuples[k]) if isinstance(v, Var)}


@dataclass
class Refinement:
    spec: QuerySpec | UnionSpec
    d: float
    i: int
    stage: str
    detail: dict = field(default_factory=dict)


def literal(v: Any) -> str:
    if isinstance(v, str):
        return "'" + v.replace("'", "''") + "'"
    if v is None:
        return "NULL"
    return repr(v) if isinstance(v, float) else str(v)
