"""Universe, answers, kept rows, floors and match sets."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.model import ANY, QuerySpec, Var, WhyNot
from ..plans.normalize import Axis, axes_of, fixed_preds
from ..sources.catalog import Catalog

OPS = {
    "=": lambda a, b: a == b,
    "<": lambda a, b: a < b,
    "<=": lambda a, b: a <= b,
    ">": lambda a, b: a > b,
    ">=": lambda a, b: a >= b,
    "<>": lambda a, b: a != b,
}


def universe(catalog: Catalog, spec: QuerySpec, columns: list[str] | None = None) -> DataFrame:
    """The join of the query's relations without its selections. With `columns`, only these are kept (and read)."""
    todo, pending = list(spec.relations), list(spec.joins)
    here = {todo[0]}
    df = catalog.tables[todo.pop(0)]
    while todo:
        for r in todo:
            conds = [j for j in pending if _joins(catalog, j, here, r)]
            if conds:
                break
        else:
            raise ValueError(f"no join predicate connects {todo} with {sorted(here)}")
        cond = reduce(lambda a, b: a & b, (OPS[j.op](F.col(j.left), F.col(j.right)) for j in conds))
        df = df.join(catalog.tables[r], cond)
        here.add(r)
        todo.remove(r)
        pending = [j for j in pending if j not in conds]
    for j in pending:  # both sides in one relation
        df = df.where(OPS[j.op](F.col(j.left), F.col(j.right)))
    return df.select(*dict.fromkeys(columns)) if columns is not None else df


def _joins(catalog: Catalog, j, here: set[str], r: str) -> bool:
    a, b = catalog.owner[j.left], catalog.owner[j.right]
    return (a in here and b == r) or (b in here and a == r)


def pred_column(p) -> Column:
    c = F.col(p.attr)
    if p.op == "in":
        return c.isin(*p.value)
    if p.op == "between":
        return c.between(*p.value)
    if p.op == "is not null":
        return c.isNotNull()
    return OPS[p.op](c, F.lit(p.value))


def selected(spec: QuerySpec) -> Column:
    return reduce(lambda a, b: a & b, map(pred_column, spec.selections), F.lit(True))


def fixed(spec: QuerySpec) -> Column:
    """Predicates without a threshold."""
    return reduce(lambda a, b: a & b, map(pred_column, fixed_preds(spec)), F.lit(True))


def kept_rows(catalog: Catalog, spec: QuerySpec, columns: list[str] | None = None) -> DataFrame:
    """Universe rows that pass the selections; the filters reach the scans."""
    need = None if columns is None else [*columns, *(p.attr for p in spec.selections)]
    df = universe(catalog, spec, need).where(selected(spec))
    return df if columns is None else df.select(*dict.fromkeys(columns))


AGGS = {
    "sum": lambda a: F.sum(F.col(a).cast("decimal(38,2)")).cast("decimal(38,2)"),
    "count": lambda a: F.count(a),
    "avg": lambda a: (F.sum(F.col(a).cast("decimal(38,2)")) / F.count(a)).cast("decimal(38,6)"),
    "min": lambda a: F.min(a),
    "max": lambda a: F.max(a),
}


def answers(catalog: Catalog, spec: QuerySpec, bag: bool = False) -> DataFrame:
    """The query's result: a set by default; grouped when it aggregates."""
    df = kept_rows(catalog, spec, [*spec.projection, *(a.attr for a in spec.aggregates())])
    if spec.aggregate:
        return df.groupBy(*spec.projection).agg(*(AGGS[a.func](a.attr).alias(a.name()) for a in spec.aggregates()))
    df = df.select(*spec.projection)
    return df if bag else df.distinct()


def result_size(catalog: Catalog, spec: QuerySpec) -> int:
    return answers(catalog, spec).count()


def floors(catalog: Catalog, spec: QuerySpec, axes: list[Axis] | None = None) -> list[float | None]:
    """Per axis, the largest value over kept rows: no threshold may fall below. One row comes to the driver."""
    axes = axes_of(spec) if axes is None else axes
    if not axes:
        return []
    row = kept_rows(catalog, spec, [a.attr for a in axes]).agg(*(F.max(a.column()).alias(f"a{i}") for i, a in enumerate(axes))).first()
    return list(row)


def axis_columns(axes: list[Axis]) -> list[Column]:
    return [a.column().alias(f"a{i}") for i, a in enumerate(axes)]


def check_question(spec: QuerySpec, q: WhyNot) -> None:
    width = len(spec.projection) + len(spec.aggregates())
    for t in q.tuples:
        if len(t) != width:
            raise ValueError(f"a why-not tuple needs {width} components")
    if not q.tuples:
        raise ValueError("a question needs a tuple")


def match_sets(
    catalog: Catalog, spec: QuerySpec, q: WhyNot, axes: list[Axis] | None = None, more: list[str] = (), use_fixed: bool = True
) -> DataFrame:
    """(tuple_id, a0.., the projection, more): universe rows that agree with a why-not tuple's constants.

    The tuples are literals of the question, so the filter on all of them together reaches the scans; the tuples'
    table is broadcast, as small as the question. Rows with a null axis can never be admitted and are left out.
    """
    axes = axes_of(spec) if axes is None else axes
    columns = list(dict.fromkeys([*spec.projection, *(a.attr for a in axes), *more, *(p.attr for p in fixed_preds(spec))]))
    u = universe(catalog, spec, columns)
    if use_fixed:
        grown = {a.attr for a in axes if a.extra is not None}
        for p in fixed_preds(spec):
            if p.attr not in grown:
                u = u.where(pred_column(p))
    patterns: dict[tuple[int, ...], list[int]] = {}
    for k in range(len(q.tuples)):
        patterns.setdefault(tuple(i for i in q.constants(k) if i < len(spec.projection)), []).append(k)
    parts = []
    for pattern, ids in patterns.items():
        names = [spec.projection[i] for i in pattern]
        out = [F.col(c) for c in dict.fromkeys([*spec.projection, *more])]
        if not pattern:
            parts += [u.select(F.lit(k).alias("tuple_id"), *axis_columns(axes), *out) for k in ids]
            continue
        rows = [(k, *(q.tuples[k][i] for i in pattern)) for k in ids]
        kinds = dict(u.dtypes)
        tw = catalog.tables[spec.relations[0]].sparkSession.createDataFrame(
            rows, "tuple_id int, " + ", ".join(f"w{i} {kinds[n]}" for i, n in zip(pattern, names))
        )
        near = u
        for i, n in zip(pattern, names):
            near = near.where(F.col(n).isin(*sorted({q.tuples[k][i] for k in ids})))
        cond = reduce(lambda a, b: a & b, (F.col(n) == F.col(f"w{i}") for i, n in zip(pattern, names)))
        parts.append(near.join(F.broadcast(tw), cond).select("tuple_id", *axis_columns(axes), *out))
    m = reduce(DataFrame.unionByName, parts)
    return m.dropna(subset=[f"a{i}" for i in range(len(axes))]) if axes else m


def unmatched(catalog: Catalog, spec: QuerySpec, q: WhyNot) -> list[int]:
    """Tuples without a match in this schema (at most as many as the question has)."""
    got = {r[0] for r in match_sets(catalog, spec, q, []).select("tuple_id").distinct().collect()}
    return [k for k in range(len(q.tuples)) if k not in got]


def agrees(names: list[str], q: WhyNot, k: int) -> Column:
    """Whether an answer has the constants of tuple k."""
    return reduce(lambda a, b: a & b, (F.col(names[i]) == F.lit(v) for i, v in q.constants(k).items() if i < len(names)), F.lit(True))


def without_match(found: DataFrame, names: list[str], q: WhyNot) -> list[int]:
    """Tuples that no row of `found` agrees with: one job for all, which reads only rows that agree with one."""
    which = [agrees(names, q, k) for k in range(len(q.tuples))]
    flags = [F.max(c.cast("int")).alias(f"m{k}") for k, c in enumerate(which)]
    row = found.where(reduce(lambda a, b: a | b, which)).agg(*flags).first()
    return [k for k in range(len(which)) if not row[k]]


def contains(catalog: Catalog, q2: QuerySpec, q1: QuerySpec) -> bool:
    """Whether every answer of q1 is one of q2."""
    return answers(catalog, q1).exceptAll(answers(catalog, q2)).limit(1).count() == 0


def is_refinement(catalog: Catalog, q2: QuerySpec, q1: QuerySpec, q: WhyNot) -> tuple[bool, str]:
    """Containment, a matching answer for each tuple, and the conditions; with the reason when not."""
    found = answers(catalog, q2)
    names = found.columns
    missing = without_match(found, names, q)
    if missing:
        return False, f"no answer matches tuple {missing[0]}"
    if q.conds and not _conditions_hold(found, names, q):
        return False, "the conditions do not hold"
    old = answers(catalog, q1)
    if q1.aggregate:
        named = [tuple(t[: len(q1.projection)]) for t in q.tuples]
        same = reduce(
            lambda a, b: a | b,
            (reduce(lambda x, y: x & y, (F.col(c) == F.lit(v) for c, v in zip(q1.projection, t) if not isinstance(v, (Var, type(ANY)))), F.lit(True)) for t in named),
        )
        old, found = old.where(~same), found.where(~same)
    if old.exceptAll(found).limit(1).count():
        return False, "an original answer is lost"
    return True, ""


def _conditions_hold(found: DataFrame, names: list[str], q: WhyNot) -> bool:
    joined: DataFrame | None = None
    for k in range(len(q.tuples)):
        here = reduce(lambda a, b: a & b, (F.col(names[i]) == F.lit(v) for i, v in q.constants(k).items()), F.lit(True))
        part = found.where(here).select(*(F.col(names[i]).alias(f"v_{v}") for i, v in q.variables(k).items()))
        joined = part if joined is None else joined.crossJoin(part)  # tuples of the question, each with few answers
    return joined.where(conditions(q)).limit(1).count() > 0


def conditions(q: WhyNot) -> Column:
    """The conditions over columns v_<variable>."""
    parts = []
    for c in q.conds:
        rhs = F.col(f"v_{c.rhs.name}") if isinstance(c.rhs, Var) else F.lit(c.rhs)
        parts.append(OPS[c.op](F.col(f"v_{c.lhs.name}"), rhs))
    return reduce(lambda a, b: a & b, parts, F.lit(True))


