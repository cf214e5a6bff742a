"""Relaxing the constants of a select-project-join query."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import reduce
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import dissimilarity
from ..plans.model import Cond, QuerySpec, Refinement, Var, WhyNot
from ..plans.normalize import Axis, axes_of, category_axes, fixed_preds, selections_from
from ..sources.catalog import Catalog
from .base import check_question, conditions, floors, match_sets
from .evaluate import batch_imprecision, each_imprecision, split
from .skyline import minimal, pareto, skyline

MAX_VECTORS = 100_000


@dataclass
class Options:
    policy: str = "both"  # tight, keep, both
    prune: str = "clamped"  # none, raw, clamped
    combine: str = "fold"  # product, fold
    evaluate: str = "batch"  # each, batch
    skyline_mode: str | None = None
    cascade: str = "free"


LITERAL = Options(policy="tight", prune="raw", combine="product")


def axes_with_categories(catalog: Catalog, spec: QuerySpec, q: WhyNot, cap: int = 12) -> list[Axis]:
    """The query's threshold axes, and one for each category of a match row that a string predicate leaves out."""
    axes = axes_of(spec)
    attrs = [p.attr for p in fixed_preds(spec) if p.op in ("=", "in")]
    if not attrs:
        return axes
    m = match_sets(catalog, spec, q, [], attrs, use_fixed=False)
    seen = {}
    for a in dict.fromkeys(attrs):
        values = [r[0] for r in m.select(a).where(F.col(a).isNotNull()).distinct().orderBy(a).limit(cap + 1).collect()]
        if len(values) > cap:
            raise ValueError(f"more than {cap} categories of {a} among match rows")
        seen[a] = values
    return axes + category_axes(spec, seen)


def clamp(m: DataFrame, low: list[float | None], n: int) -> DataFrame:
    """Thresholds that admit a row and all kept rows: the larger of floor and value, axis by axis."""
    return m.withColumns({f"a{i}": F.greatest(f"a{i}", F.lit(low[i])) for i in range(n) if low[i] is not None})


def tuple_vectors(m: DataFrame, low: list, n: int, opts: Options, extra: list[str] = ()) -> DataFrame:
    """(tuple_id, a0..) per why-not tuple. With variables under conditions (`extra`), rows are pruned on the axes only
    among those that agree on the variables, so that no feasible combination is lost."""
    names = [f"a{i}" for i in range(n)]
    keep = ["tuple_id", *names, *extra]
    if opts.prune == "none" or n == 0:
        return clamp(m.select(*keep), low, n).distinct()
    if extra:
        key = F.struct("tuple_id", *extra)
        rows = clamp(m.select(*keep), low, n) if opts.prune == "clamped" else m.select(*keep)
        sky = skyline(rows.withColumn("_key", F.to_json(key)), names, "_key", opts.skyline_mode)
        back = rows.withColumn("_key", F.to_json(key)).join(sky, ["_key", *names], "left_semi").select(*keep).distinct()
        return back if opts.prune == "clamped" else clamp(back, low, n).distinct()
    if opts.prune == "raw":
        return clamp(skyline(m, names, "tuple_id", opts.skyline_mode), low, n).distinct()
    return skyline(clamp(m, low, n), names, "tuple_id", opts.skyline_mode)


def combine(vectors: DataFrame, n: int, n_tuples: int, opts: Options) -> list[tuple]:
    """One row of each tuple's vectors, combined by componentwise maximum. The vectors are skylines; their number is
    checked before they come to the driver."""
    import numpy as np

    rows = vectors.limit(MAX_VECTORS + 1).collect()
    if len(rows) > MAX_VECTORS:
        raise ValueError(f"more than {MAX_VECTORS} skyline rows")
    by: dict[int, list[tuple]] = {k: [] for k in range(n_tuples)}
    for r in rows:
        by[r["tuple_id"]].append(tuple(r[f"a{i}"] for i in range(n)))
    if not all(by.values()) and n:
        return []
    if n == 0:
        return [()]
    if opts.combine == "product":
        if reduce(lambda a, b: a * len(b), by.values(), 1) > MAX_VECTORS * 10:
            raise ValueError("too many combinations; use combine='fold'")
        return sorted({tuple(map(max, zip(*c))) for c in product(*by.values())})
    front = set(by[0])
    for k in range(1, n_tuples):
        merged = np.array([tuple(map(max, zip(a, b))) for a in front for b in by[k]], float)
        front = {tuple(p) for p in merged[minimal(merged)].tolist()}
    return sorted(front)


def combine_with_conditions(vectors: DataFrame, q: WhyNot, spec: QuerySpec, n: int) -> list[tuple]:
    """As combine, for questions whose variables must satisfy conditions. A tuple's vectors are joined under all
    conditions whose variables are then known (range joins); tuples without a condition between them give the skylines
    of their combinations only, whose number is checked."""
    joined: DataFrame | None = None
    known: set[str] = set()
    for k in range(len(q.tuples)):
        renamed = [F.col(f"a{i}").alias(f"a{i}_{k}") for i in range(n)]
        mine = q.variables(k)
        names = [F.col(spec.projection[i]).alias(f"v_{v}") for i, v in mine.items()]
        part = vectors.where(F.col("tuple_id") == k).select(*renamed, *names)
        new = known | set(mine.values())
        ready = [c for c in q.conds if variables_of(c) <= new and not variables_of(c) <= known]
        within = conditions(replace(q, conds=tuple(ready))) if ready else F.lit(True)
        if joined is None:
            joined = part.where(within)
        else:
            bridging = any(variables_of(c) & known for c in ready)
            if not bridging and part.limit(MAX_VECTORS + 1).count() > MAX_VECTORS:
                raise ValueError(f"more than {MAX_VECTORS} vectors of tuple {k}, which no condition ties to the others")
            joined = joined.join(part, within)
        known = new
    worst = [F.greatest(*(F.col(f"a{i}_{k}") for k in range(len(q.tuples)))) if len(q.tuples) > 1 else F.col(f"a{i}_0") for i in range(n)]
    got = joined.select(*(w.alias(f"a{i}") for i, w in enumerate(worst)))
    rows = skyline(got, [f"a{i}" for i in range(n)]).limit(MAX_VECTORS + 1).collect()
    if len(rows) > MAX_VECTORS:
        raise ValueError(f"more than {MAX_VECTORS} skyline rows")
    return sorted(tuple(r) for r in rows)


def variables_of(c: Cond) -> set[str]:
    return {c.lhs.name} | ({c.rhs.name} if isinstance(c.rhs, Var) else set())


def with_policy(vectors: list[tuple], axes: list[Axis], policy: str) -> list[tuple]:
    """`tight`: as computed. `keep`: the user's own constant where it is loose enough already. `both`: every mix."""
    out: dict[tuple, None] = {}
    for v in vectors:
        options = []
        for a, x in zip(axes, v):
            loose = a.extra is None and (x < a.value or (x == a.value and not a.strict))
            own = (a.value, True) if a.strict else a.value
            options.append([x] if policy == "tight" or not loose else [own] if policy == "keep" else list(dict.fromkeys([x, own])))
        out |= dict.fromkeys(product(*options))
    return list(out)


def to_query(spec: QuerySpec, axes: list[Axis], v: tuple) -> QuerySpec:
    return spec.with_selections(selections_from(spec, axes, tuple(split(x)[0] for x in v), tuple(split(x)[1] for x in v)))


def candidate_vectors(catalog: Catalog, spec: QuerySpec, q: WhyNot, opts: Options = Options()) -> tuple[list[Axis], list[tuple]]:
    check_question(spec, q)
    axes = axes_with_categories(catalog, spec, q)
    low = floors(catalog, spec, axes)
    variables = sorted({spec.projection[i] for k in range(len(q.tuples)) for i in q.variables(k)}) if q.conds else []
    m = match_sets(catalog, spec, q, axes)
    vectors = tuple_vectors(m, low, len(axes), opts, variables)
    if variables:
        got = combine_with_conditions(vectors, q, spec, len(axes))
    else:
        got = combine(vectors, len(axes), len(q.tuples), opts)
    return axes, with_policy(got, axes, opts.policy)


def relax(catalog: Catalog, spec: QuerySpec, q: WhyNot, opts: Options = Options(), all_candidates: bool = False) -> list[Refinement]:
    """The Pareto-optimal refinements that only move constants (all of them with `all_candidates`)."""
    axes, vectors = candidate_vectors(catalog, spec, q, opts)
    if not vectors:
        return []
    specs = [to_query(spec, axes, v) for v in vectors]
    scores = batch_imprecision(catalog, spec, q, axes, vectors) if opts.evaluate == "batch" else each_imprecision(catalog, spec, specs, q)
    found = [
        Refinement(s, dissimilarity(spec, s, cascade=opts.cascade), i, "relax", {"vector": v, "axes": axes, "candidates": len(vectors)})
        for s, v, i in zip(specs, vectors, scores)
    ]
    found.sort(key=lambda r: (r.d, r.i, str(r.detail["vector"])))
    return found if all_candidates else [found[k] for k in pareto([(r.d, r.i) for r in found])]
