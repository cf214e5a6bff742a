"""The classification-based alternative: decision trees over the universe, read back as predicates.

Rows of required answers are positive. A linear tree keeps one side of every split, and a side may be kept only while
every required answer still has a row in it; a free tree keeps both sides and its positive leaves are OR-ed. Statistics
come from one grouped histogram per level (attribute, bin, label), with bin edges from approximate quantiles, and one
of the bins of the answers' extremes, which tells how many answers a split keeps. Of a grouped query only the rows of
required groups that a split keeps change a value, so the tree is read on rows and its result checked as a whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import dissimilarity
from ..plans.model import Pred, QuerySpec, Refinement, WhyNot
from ..sources.catalog import Catalog
from .base import answers, is_refinement, pred_column, selected, universe
from .evaluate import imprecision
from .schema_search import asked


@dataclass
class TreeOptions:
    leaf_ratio: float = 0.1
    shape: str = "linear"  # linear, free
    max_trees: int = 1
    max_pred_factor: int = 3
    bins: int = 32
    exclude_keys: bool = True
    max_leaves: int = 8


def labelled(catalog: Catalog, spec: QuerySpec, required: DataFrame, attrs: list[str]) -> DataFrame:
    """(projection, attrs, label): label 1 for rows of required answers.

    A grouped query must keep the values of its original groups, so of their rows only the ones it admits now are
    positive, and the others negative; a group that the question names may take any of its rows.
    """
    names = list(spec.projection)
    more = [p.attr for p in spec.selections] if spec.aggregate else []
    u = universe(catalog, spec.with_selections(()), list(dict.fromkeys([*names, *attrs, *more])))
    marks = required.select(*names).distinct().withColumn("label", F.lit(1))
    if spec.aggregate:
        old = answers(catalog, spec).select(*names).distinct().withColumn("original", F.lit(1))
        marks = marks.join(old, names, "left")
    rows = u.join(marks, names, "left")
    label = F.coalesce("label", F.lit(0))
    if spec.aggregate:
        label = F.when(F.col("original").isNotNull() & ~F.coalesce(selected(spec), F.lit(False)), 0).otherwise(label)
    return rows.withColumn("label", label).select(*names, *attrs, "label")


def _edges(rows: DataFrame, attrs: list[str], bins: int) -> dict[str, list[float]]:
    shares = [k / bins for k in range(1, bins)]
    row = rows.where("label = 1").agg(*(F.percentile_approx(a, shares, 10_000).alias(f"p_{a}") for a in attrs), *(F.min(a).alias(f"lo_{a}") for a in attrs), *(F.max(a).alias(f"hi_{a}") for a in attrs)).first()
    return {a: sorted({*(row[f"p_{a}"] or []), row[f"lo_{a}"], row[f"hi_{a}"]} - {None}) for a in attrs}


def gini(pos: int, neg: int) -> float:
    n = pos + neg
    return 0.0 if n == 0 else 2 * pos * neg / n


def _tallies(values: DataFrame, places: list[tuple[str, int, np.ndarray, str]], whole: str) -> DataFrame:
    """(name, bin, y, n): rows of `values` (a label, then numbers) by the bin of a column, and under `whole` their number.
    Tasks count their batches by bisection and send a row per name, bin and label. Nulls are in no bin, NaN is above all
    edges."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        every = np.zeros(2, np.int64)
        held = [np.zeros(2 * len(p) + 2, np.int64) for _, _, p, _ in places]
        for b in batches:
            y = b.column(0).to_numpy(zero_copy_only=False)
            every += np.bincount(y, minlength=2)
            filled = {}
            for c in {c for _, c, _, _ in places}:
                column = b.column(c)
                filled[c] = column.drop_null().to_numpy(zero_copy_only=False), y[column.is_valid().to_numpy(zero_copy_only=False)]
            for n, (_, c, p, at) in zip(held, places):
                x, label = filled[c]
                n += np.bincount(2 * np.searchsorted(p, x, at) + label, minlength=2 * len(p) + 2)
        found = [(whole, 0, v, int(n)) for v, n in enumerate(every) if n]
        found += [(name, int(i) // 2, int(i) % 2, int(n[i])) for (name, *_), n in zip(places, held) for i in np.flatnonzero(n)]
        if found:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*found), (pa.string(), pa.int32(), pa.int32(), pa.int64()))], names=["name", "bin", "y", "n"])

    return values.mapInArrow(count, "name string, bin int, y int, n long")


def _counted(rows: DataFrame, edges: dict[str, list[float]], names: list[str] | None = None) -> dict[str, dict[tuple[int, int], int]]:
    """The histogram of all rows by the edges below (lt) and not above (le) a value, and "all" for their number. With the
    names of answers also, as cover_, that of the required ones by the edges below their smallest value and not above
    their largest: both in one job."""
    attrs = sorted(edges)
    points = [np.array([float(e) for e in edges[a]]) for a in attrs]
    label, number = F.col("label").cast("int"), lambda c: F.col(c).cast("double")
    places = [(f"{side}{k}", k + 1, p, at) for k, p in enumerate(points) for side, at in (("lt", "left"), ("le", "right"))]
    tallies = _tallies(rows.select(label, *map(number, attrs)), places, "all")
    if names is not None:
        lows, highs = ([f(a).alias(f"{n}{k}") for k, a in enumerate(attrs)] for n, f in (("lo", F.min), ("hi", F.max)))
        ends = rows.where("label = 1").groupBy(*names).agg(*lows, *highs)  # bins rise with the values
        sides = [number(f"{n}{k}").alias(f"{n}{k}") for k in range(len(attrs)) for n in ("lo", "hi")]
        ends = ends.select(F.lit(1).alias("label"), *sides)
        ways = [(f"cover_{side}{k}", 2 * k + c, p, at) for k, p in enumerate(points) for c, side, at in ((1, "lt", "left"), (2, "le", "right"))]
        tallies = tallies.unionAll(_tallies(ends, ways, "cover_all"))
        places = [*places, *ways, ("cover_all", 0, None, "")]
    out: dict[str, dict[tuple[int, int], int]] = {name: {} for name, *_ in places} | {"all": {}}
    for r in tallies.groupBy("name", "bin", "y").agg(F.sum("n").alias("n")).collect():
        out[r["name"]][r["bin"], r["y"]] = r["n"]
    return out


def split_scores(rows: DataFrame, names: list[str], edges: dict[str, list[float]], required: int, linear: bool, every: bool = False) -> list[tuple[float, Pred, int, int]]:
    """(impurity decrease, predicate, positives, negatives inside) of every admissible split, from two histograms: one
    that keeps a row of each required answer (linear), or all positive rows (every), whose sums then stay whole."""
    edges = {a: e for a, e in edges.items() if e}
    if not edges:
        return []
    attrs, cover = sorted(edges), linear and not every
    inside = _counted(rows, edges, names if cover else None)
    pos, neg = inside["all"].get((0, 1), 0), inside["all"].get((0, 0), 0)

    def total(counts: dict[tuple[int, int], int], y: int, op: str, j: int) -> int:
        """Rows that pass `op` at edge j: at most j edges lie below the value, or more than j do not lie above it."""
        return sum(n for (b, label), n in counts.items() if label == y and (b <= j if op == "<=" else b > j))

    out = []
    for k, a in enumerate(attrs):
        for j, e in enumerate(edges[a]):
            for op, side in (("<=", "lt"), (">=", "le")):
                p, n = (total(inside[f"{side}{k}"], y, op, j) for y in (1, 0))
                if p == 0 or (p, n) == (pos, neg) or (every and p < pos) or (cover and total(inside[f"cover_{side}{k}"], 1, op, j) < required):
                    continue
                out.append((gini(pos, neg) - gini(p, n) - gini(pos - p, neg - n), Pred(a, op, e), p, n))
    return sorted(out, key=lambda x: (-x[0], x[1].attr, x[1].op, x[1].value))


def grow_linear(rows: DataFrame, names: list[str], attrs: list[str], limit: int, opts: TreeOptions, every: bool = False) -> list[Pred]:
    required = 0 if every else rows.where("label = 1").select(*names).distinct().count()
    stats = rows.agg(F.sum("label").alias("p"), F.count("*").alias("n")).first()
    pos = stats["p"] or 0
    neg = stats["n"] - pos
    path: list[Pred] = []
    while len(path) < limit:
        if not pos or neg / pos < opts.leaf_ratio:
            break
        scores = split_scores(rows, names, _edges(rows, attrs, opts.bins), required, True, every)
        useful = [s for s in scores if s[3] < neg]  # the kept side must lose negatives
        if not useful:
            break
        best = useful[0]
        pos, neg = best[2:]  # of the rows kept: the histogram has counted them
        path = [p for p in path if (p.attr, p.op) != (best[1].attr, best[1].op)] + [best[1]]
        rows = rows.where(pred_column(best[1]))
    return path


def grow_free(rows: DataFrame, names: list[str], attrs: list[str], limit: int, opts: TreeOptions) -> list[list[Pred]]:
    """Positive leaves as conjunctions."""
    todo, leaves = [([], rows)], []
    while todo and len(leaves) + len(todo) <= opts.max_leaves:
        path, part = todo.pop(0)
        stats = part.agg(F.sum("label").alias("p"), F.count("*").alias("n")).first()
        pos = stats["p"] or 0
        if not pos:
            continue
        scores = [] if (stats["n"] - pos) / pos < opts.leaf_ratio or len(path) >= limit else split_scores(part, names, _edges(part, attrs, opts.bins), 0, False)
        if not scores or scores[0][0] <= 0:
            leaves.append(path)
            continue
        p = scores[0][1]
        other = Pred(p.attr, ">" if p.op == "<=" else "<", p.value)
        todo += [([*path, p], part.where(pred_column(p))), ([*path, other], part.where(pred_column(other)))]
    return leaves + [p for p, _ in todo]


def _attrs(catalog: Catalog, spec: QuerySpec, opts: TreeOptions, used: set[str]) -> list[str]:
    held = {p.attr for p in spec.selections}
    skip = set(spec.projection) | ({spec.aggregate.attr} if spec.aggregate and spec.aggregate.attr not in held else set()) | used
    return sorted(a for a in catalog.numeric(spec.relations) if a not in skip and (not opts.exclude_keys or a not in catalog.keys or a in held))


def _unrelated(catalog: Catalog, refined: QuerySpec, spec: QuerySpec, q: WhyNot) -> int:
    """Imprecision by the names of answers, or of groups."""
    names = WhyNot(tuple(t[: len(spec.projection)] for t in q.tuples))
    plain = [replace(x, aggregate=None, also=()) for x in (refined, spec)]
    return imprecision(catalog, *plain, names if spec.aggregate else q)


def tree_refine(catalog: Catalog, spec: QuerySpec, q: WhyNot, opts: TreeOptions = TreeOptions()) -> list[Refinement]:
    """Refinements read from linear trees; later trees may not reuse attributes. All are validated; rejected ones are
    counted in the detail of the others."""
    limit = opts.max_pred_factor * max(1, len(spec.selections))
    used: set[str] = set()
    out, rejected = [], 0
    required = asked(catalog, spec, q)
    for _ in range(opts.max_trees):
        attrs = _attrs(catalog, spec, opts, used)
        if not attrs:
            break
        rows, path = labelled(catalog, spec, required, attrs).persist(), []
        for every in (True, False) if spec.aggregate else (False,):  # sums need all rows, averages may do with some
            path = grow_linear(rows, list(spec.projection), attrs, limit, opts, every)
            refined = spec.with_selections(tuple(path))
            if path and is_refinement(catalog, refined, spec, q)[0]:
                out.append(Refinement(refined, dissimilarity(spec, refined), _unrelated(catalog, refined, spec, q), "tree", {"rejected": rejected}))
                break
            rejected += bool(path)
        rows.unpersist()
        if not path:
            break
        used |= {p.attr for p in path}
    return out


def tree_disjunction(catalog: Catalog, spec: QuerySpec, q: WhyNot, opts: TreeOptions = TreeOptions(shape="free")) -> list[list[Pred]]:
    """The free shape: a disjunction of conjunctions whose rows hold the required answers."""
    attrs = _attrs(catalog, spec, opts, set())
    rows = labelled(catalog, spec, asked(catalog, spec, q), attrs)
    leaves = grow_free(rows, list(spec.projection), attrs, opts.max_pred_factor * max(1, len(spec.selections)), opts)
    return leaves if covers(rows, list(spec.projection), leaves) else []


def disjunction_scores(catalog: Catalog, spec: QuerySpec, q: WhyNot, leaves: list[list[Pred]]) -> tuple[float, int]:
    """Edits (a constant for each predicate of each leaf beyond the query's own) and unrelated answers of a free tree."""
    rows = universe(catalog, spec.with_selections(()), [*spec.projection, *{p.attr for leaf in leaves for p in leaf}])
    inside = reduce(lambda a, b: a | b, (reduce(lambda x, y: x & y, map(pred_column, leaf), F.lit(True)) for leaf in leaves))
    found = rows.where(inside).select(*spec.projection).distinct()
    extra = found.join(asked(catalog, spec, q).select(*spec.projection), list(spec.projection), "left_anti").count()
    d = sum(dissimilarity(spec, spec.with_selections(tuple(leaf))) for leaf in leaves)
    return float(d), extra


def tree_equivalents(catalog: Catalog, spec: QuerySpec, opts: TreeOptions = TreeOptions(max_trees=3)) -> list[QuerySpec]:
    """Other queries over the same schema with the same result."""
    used: set[str] = set()
    out = []
    limit = opts.max_pred_factor * max(1, len(spec.selections))
    old = answers(catalog, spec).select(*spec.projection).distinct()
    for _ in range(opts.max_trees):
        attrs = _attrs(catalog, spec, opts, used)
        if not attrs:
            break
        path = grow_linear(labelled(catalog, spec, old, attrs), list(spec.projection), attrs, limit, opts)
        if not path:
            break
        used |= {p.attr for p in path}
        other = spec.with_selections(tuple(path))
        new = answers(catalog, other).select(*spec.projection).distinct()
        if new.exceptAll(old).limit(1).count() == 0 and old.exceptAll(new).limit(1).count() == 0:
            out.append(other)
    return out


def disjunction_sql(leaves: list[list[Pred]]) -> str:
    return " OR ".join("(" + " AND ".join(p.sql() for p in leaf) + ")" for leaf in leaves)


def covers(rows: DataFrame, names: list[str], leaves: list[list[Pred]]) -> bool:
    """Whether every required answer has a row in some leaf."""
    inside = reduce(lambda a, b: a | b, (reduce(lambda x, y: x & y, map(pred_column, leaf), F.lit(True)) for leaf in leaves))
    need = rows.where("label = 1").select(*names).distinct()
    return need.join(rows.where(inside).select(*names).distinct(), names, "left_anti").limit(1).count() == 0
