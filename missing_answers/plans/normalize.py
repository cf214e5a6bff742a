"""Predicates as axes: every threshold test becomes `axis value <= threshold`."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Any

from pyspark.sql import Column
from pyspark.sql import functions as F

from .model import Pred, QuerySpec


@dataclass(frozen=True)
class Axis:
    attr: str
    sign: int  # 1: attr <= v, -1: -attr <= v
    value: float  # the query's own threshold on the axis
    strict: bool  # the query tests < and not <=
    extra: str | None = None  # a category to be admitted: axis value 1 for its rows, else 0

    def column(self) -> Column:
        if self.extra is not None:
            return F.when(F.col(self.attr) == self.extra, 1.0).when(F.col(self.attr).isNotNull(), 0.0)
        return F.col(self.attr) if self.sign == 1 else -F.col(self.attr)

    def sql(self) -> str:
        return self.attr if self.sign == 1 else f"-{self.attr}"

    def inside(self, c: Column) -> Column:
        return c < F.lit(self.value) if self.strict else c <= F.lit(self.value)

    def pred(self, threshold: Any, strict: bool = False) -> Pred:
        v = threshold if self.sign == 1 else -threshold
        return Pred(self.attr, {(1, False): "<=", (1, True): "<", (-1, False): ">=", (-1, True): ">"}[self.sign, strict], v)


def axes_of(spec: QuerySpec) -> list[Axis]:
    """Threshold predicates in order; an equality or BETWEEN gives two axes. `in`, <> and IS NOT NULL give none here."""
    found: list[Axis] = []
    for p in spec.selections:
        if isinstance(p.value, str):
            continue
        if p.op in ("<=", "<"):
            found.append(Axis(p.attr, 1, p.value, p.op == "<"))
        elif p.op in (">=", ">"):
            found.append(Axis(p.attr, -1, -p.value, p.op == ">"))
        elif p.op == "=":
            found += [Axis(p.attr, 1, p.value, False), Axis(p.attr, -1, -p.value, False)]
        elif p.op == "between":
            found += [Axis(p.attr, -1, -p.value[0], False), Axis(p.attr, 1, p.value[1], False)]
    return found


def fixed_preds(spec: QuerySpec) -> list[Pred]:
    """Predicates that have no threshold; they stay as they are, or grow a category list."""
    return [p for p in spec.selections if p.op in ("in", "<>", "is not null") or isinstance(p.value, str)]


def category_axes(spec: QuerySpec, seen: dict[str, list[str]]) -> list[Axis]:
    """For string = and IN, one axis per category among match rows that the query does not admit yet."""
    found = []
    for p in fixed_preds(spec):
        if p.op in ("=", "in"):
            held = set(p.value) if p.op == "in" else {p.value}
            found += [Axis(p.attr, 1, 0.0, False, c) for c in seen.get(p.attr, ()) if c not in held]
    return found


def selections_from(spec: QuerySpec, axes: list[Axis], vector: tuple, strict: tuple | None = None) -> tuple[Pred, ...]:
    """The predicates of a vector of thresholds (None: the predicate goes)."""
    strict = strict or (False,) * len(axes)
    grown: dict[str, list[str]] = {}
    out: list[Pred] = []
    for a, v, s in zip(axes, vector, strict):
        if v is None:
            continue
        if a.extra is not None:
            if v >= 1:
                grown.setdefault(a.attr, []).append(a.extra)
        else:
            out.append(a.pred(v, s))
    for p in fixed_preds(spec):
        if p.attr in grown:
            held = p.value if p.op == "in" else (p.value,)
            p = Pred(p.attr, "in", (*held, *sorted(grown[p.attr])))
        out.append(p)
    return tuple(out)
