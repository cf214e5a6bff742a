"""Questions on grouped queries: which thresholds make the aggregates of named groups meet the conditions."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.metrics import dissimilarity
from ..plans.model import QuerySpec, Refinement, Var, WhyNot
from ..plans.normalize import Axis, axes_of
from ..sources.catalog import Catalog
from .base import AGGS, answers, check_question, conditions, fixed, floors, match_sets, selected, universe
from .evaluate import MAX_CANDIDATES, admitted, candidate_frame, counted, index_column, indexed, shapes, threshold_lists
from .relax import to_query, with_policy
from .skyline import pareto, skyline

THETA = 100_000
MAX_POOL = 1_000_000


@dataclass
class AggOptions:
    enumerator: str = "anchored"  # grid, anchored
    theta: int = THETA
    unselected: str = "cover"  # drop, cover
    canonical: bool = False  # thresholds pulled down to what they admit; saves candidates, may cost edits
    policy: str = "both"
    containment: str = "rows"  # rows, values
    cascade: str = "free"
    order: tuple[int, ...] | None = None  # the axes to take, in this order; by size of domain if none is given


@dataclass
class Enumeration:
    axes: list[Axis]
    chosen: list[int]
    vectors: list[tuple]
    raw: int
    valid: list[tuple] = field(default_factory=list)
    banned: dict[tuple, list[tuple]] = field(default_factory=dict)  # by axes, what no candidate may admit


def pool(catalog: Catalog, spec: QuerySpec, q: WhyNot, axes: list[Axis]) -> DataFrame:
    """(tuple_id, a0.., w): match rows of the named groups and their aggregated values (w1.. for further aggregates)."""
    attrs = [a.attr for a in spec.aggregates()]
    m = match_sets(catalog, spec, q, axes, list(dict.fromkeys(attrs)))
    some = reduce(lambda x, y: x | y, (F.col(a).isNotNull() for a in attrs))
    weights = [(F.lit(1) if a.func == "count" else F.col(a.attr)).cast("decimal(18,2)") for a in spec.aggregates()]
    weights = [F.when(F.col(a.attr).isNotNull(), w).alias(f"w{k}" if k else "w") for k, (a, w) in enumerate(zip(spec.aggregates(), weights))]
    return m.where(some).select("tuple_id", *(f"a{i}" for i in range(len(axes))), *weights)


def monotone(spec: QuerySpec, rows: DataFrame) -> bool:
    """Whether loosening can only raise the aggregate: COUNT, and SUM of positive values."""
    if spec.aggregate.func == "count":
        return True
    if spec.aggregate.func != "sum":
        return False
    low = rows.agg(F.min("w")).first()[0]
    return low is None or low > 0


def least_bound(q: WhyNot) -> float | None:
    """K of a basic question (one tuple whose only aggregate must exceed K)."""
    if sum(isinstance(x, Var) for t in q.tuples for x in t) == len(q.tuples) == 1 and len(q.conds) == 1 and q.conds[0].op in (">", ">=") and not isinstance(q.conds[0].rhs, Var):
        return q.conds[0].rhs
    return None


def _passes(total, q: WhyNot):
    return total >= F.lit(q.conds[0].rhs) if q.conds[0].op == ">=" else total > F.lit(q.conds[0].rhs)


def cumulative(rows: DataFrame, axis: str) -> DataFrame:
    """Running sums along an axis; rows of equal value count together."""
    per = rows.groupBy("tuple_id", axis).agg(F.sum("w").alias("w"))
    w = Window.partitionBy("tuple_id").orderBy(axis).rangeBetween(Window.unboundedPreceding, Window.currentRow)
    return per.select("tuple_id", axis, F.sum("w").over(w).alias("total"))


def lower_bounds(rows: DataFrame, q: WhyNot, n: int) -> list[float | None]:
    """Per axis the smallest match value whose cumulative aggregate passes K (one job); none for other questions."""
    if least_bound(q) is None or not n:
        return [None] * n
    one = lambda i: cumulative(rows, f"a{i}").where(_passes(F.col("total"), q)).agg(F.min(F.col(f"a{i}").cast("double")).alias("v"))
    found = reduce(DataFrame.unionAll, (one(i).select(F.lit(i).alias("axis"), "v") for i in range(n)))
    got = dict(map(tuple, found.collect()))  # one row per axis
    return [got.get(i) for i in range(n)]


def clamped(rows: DataFrame, low: list[float | None], lb: list[float | None], n: int) -> DataFrame:
    def one(i: int):
        bounds = [F.lit(x) for x in (low[i], lb[i]) if x is not None]
        return F.greatest(f"a{i}", *bounds) if bounds else F.col(f"a{i}")

    return rows.withColumns({f"c{i}": one(i) for i in range(n)})


def domains(rows: DataFrame, low, lb, n: int) -> list[list[float]]:
    """Threshold values per axis: distinct match values, none under floor or lower bound (one job, of checked size)."""
    if not n:
        return []
    pairs = F.array(*(F.struct(F.lit(i).alias("axis"), F.col(f"c{i}").cast("double").alias("v")) for i in range(n)))
    values = clamped(rows, low, lb, n).select(F.explode(pairs).alias("p")).select("p.axis", "p.v").distinct().limit(MAX_POOL + 1)
    out: list[list[float]] = [[] for _ in range(n)]
    got = values.collect()
    if len(got) > MAX_POOL:
        raise ValueError(f"threshold domains of over {MAX_POOL} values")
    for r in got:
        out[r["axis"]].append(r["v"])
    return [sorted(v) for v in out]


def choose_axes(sizes: list[int], theta: int = THETA) -> list[int]:
    """Axes in ascending order of domain size while the product of sizes stays within theta."""
    chosen, product = [], 1
    for i in sorted(range(len(sizes)), key=lambda k: (sizes[k], k)):
        if product * sizes[i] > theta:
            break
        product *= sizes[i]
        chosen.append(i)
    return chosen


def _fill(chosen: list[int], n: int, low, rows: DataFrame, how: str) -> list[float | None]:
    """Thresholds of the axes that were not chosen: gone, or wide enough for all match rows."""
    if len(chosen) == n:
        return [None] * n
    tops = rows.agg(*(F.max(f"a{i}").alias(f"a{i}") for i in range(n))).first()
    return [
        None if i in chosen or how == "drop" else max(x for x in (low[i], tops[i]) if x is not None) for i in range(n)
    ]


def enumerate_grid(rows: DataFrame, doms: list[list[float]], chosen: list[int], spark) -> DataFrame:
    """Every combination of the chosen domains."""
    df = None
    for i in chosen:
        one = spark.createDataFrame([(float(v),) for v in doms[i]], f"c{i} double")
        df = one if df is None else df.crossJoin(F.broadcast(one))  # at most theta combinations
    return df


def enumerate_anchored(rows: DataFrame, low, lb, chosen: list[int], q: WhyNot, n: int) -> tuple[DataFrame, int]:
    """Vectors whose first threshold is an anchor row's value and whose others come from rows up to the anchor, none
    under the anchor's own value. Anchors begin where the running aggregate on the first axis passes K. Rows are
    compared by their values on the chosen axes, then tuple and weight, so no numbering over all rows is needed; equal
    rows are one anchor that counts as often as it stands. Returns the distinct vectors, and how many combinations
    there were before merging."""
    first = chosen[0]
    names = [f"c{i}" for i in chosen]
    place = F.struct(*(f"a{i}" for i in chosen), "tuple_id", "w").alias("place")
    rows = clamped(rows, low, lb, n).select(place, F.col(f"a{first}").alias("at"), *names)
    anchors = rows
    if least_bound(q) is not None and lb[first] is not None:
        anchors = rows.where(F.col("at") >= F.lit(lb[first]))
    anchors = anchors.groupBy(F.col("place").alias("anchor"), *(F.col(c).alias(f"own_{c}") for c in names)).agg(F.count("*").alias("times"))
    vectors = anchors.select("anchor", "times", F.col(f"own_c{first}").alias(f"c{first}"))
    for i in chosen[1:]:
        firsts = rows.groupBy(f"c{i}").agg(F.min("place").alias("place"))  # a value is an option from its first row on
        few = firsts.limit(MAX_POOL + 1).count() <= MAX_POOL
        options = (
            anchors.join(F.broadcast(firsts) if few else firsts, F.col("place") <= F.col("anchor"))
            .select("anchor", F.greatest(f"c{i}", f"own_c{i}").alias(f"c{i}"))
            .distinct()
        )
        vectors = vectors.join(options, "anchor")
    return vectors.select(*names).distinct(), vectors.agg(F.sum("times")).first()[0] or 0


def canonical(vectors: list[tuple], rows: DataFrame, low, chosen: list[int], n: int) -> list[tuple]:
    """Each vector replaced by the largest floor or admitted match value per axis: it admits the same match rows."""
    if not vectors:
        return []
    lists = threshold_lists(vectors, len(chosen))
    cells = rows.select(*(F.col(f"a{i}").cast("double").alias(f"x{k}") for k, i in enumerate(chosen)))
    cells = cells.select("*", *(index_column(F.col(f"x{k}"), ts).alias(f"t{k}") for k, ts in enumerate(lists)))
    tops = [F.max(f"x{k}").alias(f"x{k}") for k in range(len(chosen))]
    cells = cells.groupBy(*(f"t{k}" for k in range(len(chosen)))).agg(*tops)
    best = admitted(cells, candidate_frame(rows, vectors, lists), len(chosen)).groupBy("cand_id").agg(*tops)
    tops_of = {r["cand_id"]: r[1:] for r in best.collect()}  # one row per candidate
    floor = tuple(float("-inf") if low[i] is None else float(low[i]) for i in chosen)
    return sorted({tuple(map(max, floor, tops_of.get(c, floor))) for c in range(len(vectors))})


def check_pool(rows: DataFrame, spec: QuerySpec, q: WhyNot, vectors: list[tuple], chosen: list[int]) -> list[int]:
    """Candidates under which the named groups' aggregates meet the conditions, all of them together. Only match rows
    are read: they are indexed, aggregated per (tuple, cell), and cells at or below a candidate are summed."""
    lists = threshold_lists(vectors, len(chosen))
    weights = [f"w{j}" if j else "w" for j in range(len(spec.aggregates()))]
    cells = rows.select("tuple_id", *weights, *(index_column(F.col(f"a{i}"), ts).alias(f"t{k}") for k, (i, ts) in enumerate(zip(chosen, lists))))
    parts = [f(w).alias(f"{n}_{w}") for w in weights for n, f in (("s", F.sum), ("c", F.count), ("lo", F.min), ("hi", F.max))]
    cells = cells.groupBy("tuple_id", *(f"t{k}" for k in range(len(chosen)))).agg(*parts)
    pairs = admitted(cells, candidate_frame(rows, vectors, lists), len(chosen))
    value = {
        "sum": lambda w: F.sum(f"s_{w}"),
        "count": lambda w: F.sum(f"s_{w}"),
        "avg": lambda w: (F.sum(f"s_{w}") / F.sum(f"c_{w}")).cast("decimal(38,6)"),
        "min": lambda w: F.min(f"lo_{w}"),
        "max": lambda w: F.max(f"hi_{w}"),
    }
    per = pairs.groupBy("cand_id", "tuple_id").agg(*(value[a.func](w).alias(f"v_{w}") for a, w in zip(spec.aggregates(), weights)))
    at = len(spec.projection)
    names = {(k, j): q.tuples[k][at + j].name for k in range(len(q.tuples)) for j in range(len(weights)) if isinstance(q.tuples[k][at + j], Var)}
    wide = per.groupBy("cand_id").agg(
        F.count("*").alias("n"), *(F.max(F.when(F.col("tuple_id") == k, F.col(f"v_{weights[j]}"))).alias(f"v_{v}") for (k, j), v in names.items())
    )
    good = wide.where((F.col("n") == len(q.tuples)) & conditions(q)).select("cand_id")
    return sorted(r[0] for r in good.collect())  # at most as many as there are candidates


def group_filter(spec: QuerySpec, q: WhyNot):
    """Rows of a group that the question names."""
    named = []
    for k in range(len(q.tuples)):
        same = [F.col(spec.projection[i]) == F.lit(v) for i, v in q.constants(k).items() if i < len(spec.projection)]
        named.append(reduce(lambda a, b: a & b, same, F.lit(True)))
    return reduce(lambda a, b: a | b, named)


def forbidden(catalog: Catalog, spec: QuerySpec, q: WhyNot, axes: list[Axis], chosen: list[int]) -> list[tuple]:
    """Minimal rows that would change an original group outside the question: a candidate is bad if it admits one."""
    attrs = [a.attr for a in spec.aggregates()]
    need = [*spec.projection, *(p.attr for p in spec.selections), *(a.attr for a in axes), *attrs]
    groups = answers(catalog, spec).select(*spec.projection)
    rows = universe(catalog, spec, need).where(fixed(spec)).where(~group_filter(spec, q)).where(~F.coalesce(selected(spec), F.lit(False)))
    some = reduce(lambda x, y: x | y, (F.col(a).isNotNull() for a in attrs))
    rows = rows.where(some).join(groups, list(spec.projection), "left_semi")
    names = [f"a{i}" for i in chosen]
    sky = skyline(rows.select(*(axes[i].column().alias(f"a{i}") for i in chosen)), names)
    got = sky.limit(1_000_001).collect()
    if len(got) > 1_000_000:
        raise ValueError("too many minimal rows")
    return [tuple(r) for r in got]


def keeps_groups(vectors: list[tuple], bad: list[tuple]) -> list[int]:
    import numpy as np

    if not bad:
        return list(range(len(vectors)))
    rows = np.array(bad, float)
    return [k for k, v in enumerate(vectors) if not np.all(rows <= np.array(v, float), axis=1).any()]


def keeps_values(catalog: Catalog, spec: QuerySpec, q: WhyNot, axes: list[Axis], chosen: list[int], vectors: list[tuple]) -> list[int]:
    """Candidates under which every original group outside the question keeps its aggregate. Rows may come in, as long
    as they leave the value as it was; the ban on rows is too strict for AVG, MIN and MAX."""
    if spec.also:
        raise ValueError("values are compared for one aggregate; use containment='rows' for several")
    lists = threshold_lists(vectors, len(chosen))
    a, key = spec.aggregate, list(spec.projection)
    need = [*key, *(p.attr for p in spec.selections), *(x.attr for x in axes), a.attr]
    old = answers(catalog, spec).where(~group_filter(spec, q)).withColumnRenamed(a.name(), "old")
    rows = universe(catalog, spec, need).where(fixed(spec)).where(~group_filter(spec, q)).where(F.col(a.attr).isNotNull())
    index = [index_column(axes[i].column(), ts).alias(f"t{k}") for k, (i, ts) in enumerate(zip(chosen, lists))]
    w = F.col(a.attr).cast("decimal(38,2)")
    cells = rows.select(*key, w.alias("w"), F.col(a.attr).alias("x"), *index).dropna(subset=[f"t{k}" for k in range(len(chosen))])
    cells = cells.join(old, key).groupBy(*key, "old", *(f"t{k}" for k in range(len(chosen)))).agg(
        F.sum("w").alias("s"), F.count("*").alias("c"), F.min("x").alias("lo"), F.max("x").alias("hi")
    )
    value = {
        "sum": F.sum("s").cast("decimal(38,2)"),
        "count": F.sum("c"),
        "avg": (F.sum("s").cast("decimal(38,2)") / F.sum("c")).cast("decimal(38,6)"),
        "min": F.min("lo"),
        "max": F.max("hi"),
    }[a.func]
    pairs = admitted(cells, candidate_frame(rows, vectors, lists), len(chosen))
    same = pairs.groupBy("cand_id", *key).agg(value.alias("new"), F.first("old").alias("old")).where(F.col("new") == F.col("old"))
    got = {r["cand_id"]: r["n"] for r in same.groupBy("cand_id").agg(F.count("*").alias("n")).collect()}  # one row each
    groups = old.count()
    return [c for c in range(len(vectors)) if got.get(c, 0) == groups]


def contained(catalog: Catalog, spec: QuerySpec, q: WhyNot, e: Enumeration, chosen: list[int], vectors: list[tuple], how: str) -> list[int]:
    """Candidates that keep the original groups; what no candidate may admit is found once for a set of axes."""
    if how == "values":
        return keeps_values(catalog, spec, q, e.axes, chosen, vectors)
    order = tuple(sorted(chosen))
    if order not in e.banned:
        e.banned[order] = forbidden(catalog, spec, q, e.axes, list(order))
    bad = [tuple(r[order.index(i)] for i in chosen) for r in e.banned[order]]
    plain = [tuple(x[0] if isinstance(x, tuple) else x for x in v) for v in vectors]
    return keeps_groups(plain, bad)


def enumerate_candidates(catalog: Catalog, spec: QuerySpec, q: WhyNot, opts: AggOptions = AggOptions(), validate: bool = True) -> Enumeration:
    check_question(spec, q)
    axes = axes_of(spec)
    n = len(axes)
    rows = pool(catalog, spec, q, axes).persist()
    low = floors(catalog, spec, axes)
    bounded = least_bound(q) is not None and monotone(spec, rows)
    lb = lower_bounds(rows, q, n) if bounded else [None] * n
    hopeless = bounded and None in lb  # all match rows together do not pass K: no anchors, and a grid without valid ones
    if hopeless and opts.enumerator == "anchored":
        rows.unpersist()
        return Enumeration(axes, list(range(n)) if opts.order is None else list(opts.order), [], 0)
    doms = domains(rows, low, lb, n)
    chosen = choose_axes([len(x) for x in doms], opts.theta) if opts.order is None else list(opts.order)
    if opts.order is not None and reduce(lambda a, i: a * len(doms[i]), chosen, 1) > MAX_CANDIDATES:
        raise ValueError(f"more than {MAX_CANDIDATES} combinations on the axes asked for")
    if not chosen or not all(doms):
        return Enumeration(axes, chosen, [], 0)
    if opts.enumerator == "grid":
        df = enumerate_grid(rows, doms, chosen, rows.sparkSession)
        raw = reduce(lambda a, i: a * len(doms[i]), chosen, 1)
    else:
        df, raw = enumerate_anchored(rows, low, lb, chosen, q, n)
    vectors = sorted(tuple(float(x) for x in r) for r in df.collect())  # at most theta
    found = Enumeration(axes, chosen, vectors, raw)
    if validate and vectors and not hopeless:
        good = [vectors[k] for k in check_pool(rows, spec, q, vectors, chosen)]
        found.valid = [good[k] for k in contained(catalog, spec, q, found, chosen, good, opts.containment)] if good else []
    rows.unpersist()
    return found


def group_imprecision(catalog: Catalog, spec: QuerySpec, q: WhyNot, axes: list[Axis], vectors: list[tuple]) -> list[int]:
    """Per candidate, groups that are neither original nor named by the question."""
    lists = threshold_lists(vectors, len(axes))
    need = [*spec.projection, *(a.attr for a in axes), spec.aggregate.attr, *(p.attr for p in spec.selections)]
    u = universe(catalog, spec, need).where(fixed(spec)).where(F.col(spec.aggregate.attr).isNotNull()).where(~group_filter(spec, q))
    cells = indexed(u, axes, lists, list(spec.projection))
    cells = cells.join(answers(catalog, spec).select(*spec.projection), list(spec.projection), "left_anti")
    per = counted(shapes(cells, list(spec.projection), [], len(axes)), candidate_frame(u, vectors, lists), [], len(axes))
    got = {r["cand_id"]: r["n"] for r in per.collect()}  # one row per candidate
    return [got.get(c, 0) for c in range(len(vectors))]


def explain_agg(catalog: Catalog, spec: QuerySpec, q: WhyNot, opts: AggOptions = AggOptions(), all_candidates: bool = False) -> list[Refinement]:
    """The Pareto-optimal refinements of a grouped query that only move constants."""
    e = enumerate_candidates(catalog, spec, q, opts)
    if not e.valid:
        return []
    rows = pool(catalog, spec, q, e.axes)
    low = floors(catalog, spec, e.axes)
    valid = canonical(e.valid, rows, low, e.chosen, len(e.axes)) if opts.canonical else e.valid
    fill = _fill(e.chosen, len(e.axes), low, rows, opts.unselected)
    axes = [a for i, a in enumerate(e.axes) if i in e.chosen or fill[i] is not None]
    order = [i for i in range(len(e.axes)) if i in e.chosen or fill[i] is not None]
    vectors = [tuple(v[e.chosen.index(i)] if i in e.chosen else fill[i] for i in order) for v in valid]
    tight = set(vectors)
    vectors = with_policy(vectors, axes, opts.policy)
    if opts.policy != "tight":  # a looser constant may admit more of a group
        at = [i for i in order]
        mixed = [v for v in vectors if v not in tight]  # the others have been checked
        passing = {mixed[k] for k in check_pool(rows, spec, q, mixed, at)} if mixed else set()
        good = [v for v in vectors if v in tight or v in passing]
        keep = set(contained(catalog, spec, q, e, at, good, opts.containment)) if good else set()
        vectors = [v for k, v in enumerate(good) if k in keep or v in tight]
    scores = group_imprecision(catalog, spec, q, axes, vectors)
    found = []
    for v, i in zip(vectors, scores):
        s = to_query(spec, axes, v)
        found.append(Refinement(s, dissimilarity(spec, s, cascade=opts.cascade), i, "relax", {"vector": v, "axes": axes, "candidates": len(e.vectors), "raw": e.raw}))
    found.sort(key=lambda r: (r.d, r.i, str(r.detail["vector"])))
    return found if all_candidates else [found[k] for k in pareto([(r.d, r.i) for r in found])]


def loose_tuples(spec: QuerySpec, q: WhyNot) -> list[int]:
    """Tuples of the question that do not name their group by constants."""
    return [k for k in range(len(q.tuples)) if len([i for i in q.constants(k) if i < len(spec.projection)]) < len(spec.projection)]


def expand_groups(catalog: Catalog, spec: QuerySpec, q: WhyNot, max_groups: int = 1000) -> list[WhyNot]:
    """Don't-care or variable group components: one question for each concrete group that fits."""
    questions = [q]
    for k in loose_tuples(spec, q):
        same = [F.col(spec.projection[i]) == F.lit(v) for i, v in q.constants(k).items() if i < len(spec.projection)]
        got = universe(catalog, spec, list(spec.projection)).where(reduce(lambda a, b: a & b, same, F.lit(True)))
        groups = got.distinct().orderBy(*spec.projection).limit(max_groups + 1).collect()
        if len(groups) > max_groups:
            raise ValueError(f"more than {max_groups} groups fit tuple {k}")
        questions = [
            WhyNot((*x.tuples[:k], (*tuple(g), *x.tuples[k][len(spec.projection) :]), *x.tuples[k + 1 :]), x.conds) for x in questions for g in groups
        ]
    return questions
