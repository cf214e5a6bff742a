"""Imprecision of many candidates in one pass.

A universe row is reduced to its answer and, for each axis, the index of the first threshold that admits it. Rows past
the last threshold go, and an answer's rows collapse to its set of index vectors. Answers with equal sets are counted
together, so the candidates (a bounded list that the driver holds) meet distinct sets and their counts, not answers.
"""

from __future__ import annotations

import math
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.model import QuerySpec, WhyNot
from ..plans.normalize import Axis
from ..sources.catalog import Catalog
from .base import answers, fixed, universe

Vector = tuple  # thresholds, one per axis; an entry is a number, or (number, True) for a strict bound
MAX_CANDIDATES = 200_000


def split(v) -> tuple[float, bool]:
    return v if isinstance(v, tuple) else (v, False)


def threshold_lists(vectors: list[Vector], n_axes: int) -> list[list[tuple[float, bool]]]:
    """Per axis the distinct thresholds in order of what they admit (strict before non-strict)."""
    return [sorted({split(v[i]) for v in vectors}, key=lambda t: (t[0], not t[1])) for i in range(n_axes)]


def index_column(axis: Column, thresholds: list[tuple[float, bool]]) -> Column:
    """How many thresholds do not admit the value; null stays null. A binary search over one constant array: a strict
    bound is the next smaller number, so that both kinds refuse what is larger."""
    bounds = [math.nextafter(float(v), -math.inf) if strict else float(v) for v, strict in thresholds]
    values = F.split(F.lit(",".join(map(repr, bounds))), ",").cast("array<double>")  # folded to a constant
    steps = F.array(*(F.lit(1 << k) for k in range(len(bounds).bit_length() - 1, -1, -1)))
    x = axis.cast("double")
    found = F.aggregate(
        steps, F.lit(0), lambda at, p: F.when((at + p <= len(bounds)) & (F.get(values, at + p - 1) < x), at + p).otherwise(at)
    )
    return F.when(axis.isNotNull(), found)


def indexed(df: DataFrame, axes: list[Axis], lists: list[list[tuple[float, bool]]], keep: list[str]) -> DataFrame:
    """(keep, t0..): rows that some candidate may admit. The last threshold of each axis is a pushed-down filter."""
    for a, ts in zip(axes, lists):
        last, strict = ts[-1]
        df = df.where(a.column() < last if strict else a.column() <= last)
    return df.select(*keep, *(index_column(a.column(), ts).alias(f"t{i}") for i, (a, ts) in enumerate(zip(axes, lists))))


def candidate_frame(df: DataFrame, vectors: list[Vector], lists: list[list[tuple[float, bool]]]) -> DataFrame:
    if len(vectors) > MAX_CANDIDATES:
        raise ValueError(f"{len(vectors)} candidates; at most {MAX_CANDIDATES} are evaluated together")
    at = [{t: k for k, t in enumerate(ts)} for ts in lists]
    rows = [(c, *(at[i][split(x)] for i, x in enumerate(v))) for c, v in enumerate(vectors)]
    return df.sparkSession.createDataFrame(rows, "cand_id int" + "".join(f", p{i} int" for i in range(len(lists))))


def admitted(cells: DataFrame, cands: DataFrame, n_axes: int) -> DataFrame:
    """Pairs of cells and candidates that admit them. The candidates are broadcast: their number is checked."""
    cond = reduce(lambda a, b: a & b, (F.col(f"t{i}") <= F.col(f"p{i}") for i in range(n_axes)), F.lit(True))
    return cells.join(F.broadcast(cands), cond)


def shapes(cells: DataFrame, keys: list[str], also: list[str], n_axes: int) -> DataFrame:
    """(cells, also, n): the distinct sets of index vectors that answers have, and how many answers have each."""
    vector = F.struct(*(f"t{i}" for i in range(n_axes)))
    per = cells.groupBy(*keys, *also).agg(F.sort_array(F.collect_set(vector)).alias("cells"))
    return per.groupBy("cells", *also).agg(F.count("*").alias("n"))


def counted(shaped: DataFrame, cands: DataFrame, also: list[str], n_axes: int) -> DataFrame:
    """(cand_id, also, n): answers of which the candidate admits a row. The candidates are broadcast: their number is
    checked, and every task adds up its own counts first."""
    within = lambda c: reduce(lambda a, b: a & b, (c[f"t{i}"] <= F.col(f"p{i}") for i in range(n_axes)), F.lit(True))
    return shaped.join(F.broadcast(cands), F.exists("cells", within)).groupBy("cand_id", *also).agg(F.sum("n").alias("n"))


def matches_mask(spec: QuerySpec, q: WhyNot) -> Column:
    """Bit k: the answer agrees with the constants of tuple k."""
    mask = F.lit(0).cast("long")
    for k in range(len(q.tuples)):
        same = [F.col(spec.projection[i]) == F.lit(v) for i, v in q.constants(k).items() if i < len(spec.projection)]
        mask = mask + F.when(reduce(lambda a, b: a & b, same, F.lit(True)), F.lit(1 << k)).otherwise(F.lit(0)).cast("long")
    return mask


def fewest(masks: list[int], wanted: int) -> int:
    """Size of a smallest set of answers that together match all wanted tuples (exact up to 12 distinct masks)."""
    masks = sorted({m & wanted for m in masks if m & wanted}, key=lambda m: -m.bit_count())
    masks = [m for m in masks if not any(m != o and m & o == m for o in masks)]
    if len(masks) <= 12:
        for n in range(1, len(masks) + 1):
            if any(reduce(int.__or__, c) & wanted == wanted for c in combinations(masks, n)):
                return n
        return len(masks)
    n = 0
    while wanted and masks:
        top = max(masks, key=lambda m: (m & wanted).bit_count())
        if not top & wanted:
            break
        wanted &= ~top
        n += 1
    return n


def batch_imprecision(
    catalog: Catalog, spec: QuerySpec, q: WhyNot, axes: list[Axis], vectors: list[Vector], base: QuerySpec | None = None
) -> list[int]:
    """Per candidate, the answers outside Q(D) and outside a smallest set of matching answers."""
    base = base or spec
    lists = threshold_lists(vectors, len(axes))
    columns = [*spec.projection, *(a.attr for a in axes), *(p.attr for p in spec.selections)]
    u = universe(catalog, spec, columns)
    if not any(a.extra is not None for a in axes):
        u = u.where(fixed(spec))
    cells = indexed(u, axes, lists, list(spec.projection))
    old = answers(catalog, base).select(*spec.projection).distinct()
    new = cells.join(old, list(spec.projection), "left_anti").withColumn("mask", matches_mask(spec, q))
    shaped = shapes(new, list(spec.projection), ["mask"], len(axes))
    per = counted(shaped, candidate_frame(u, vectors, lists), ["mask"], len(axes))
    got: dict[int, dict[int, int]] = {}
    for r in per.collect():  # candidates times the few distinct masks of the question's tuples
        got.setdefault(r["cand_id"], {})[r["mask"]] = r["n"]
    held = _old_masks(old, spec, q)
    out = []
    for c in range(len(vectors)):
        counts = got.get(c, {})
        wanted = reduce(int.__or__, counts, 0) & ~held
        out.append(sum(counts.values()) - (fewest(list(counts), wanted) if wanted else 0))
    return out


def in_sample(names: list[str], percent: int) -> Column:
    """Whether an answer belongs to a fixed share of all answers, by a hash of its key; all its rows do or none."""
    digest = F.md5(F.concat_ws("|", *(F.col(c).cast("string") for c in names)))
    return F.pmod(F.conv(F.substring(digest, 1, 8), 16, 10).cast("long"), F.lit(100)) < percent


def sampled_imprecision(catalog: Catalog, spec: QuerySpec, q: WhyNot, axes: list[Axis], vectors: list[Vector], percent: int) -> list[float]:
    """Estimates from a share of the answers, to order candidates before the exact pass: new answers of the sample,
    scaled up. They are estimates only; what is returned to a user is always counted in full."""
    lists = threshold_lists(vectors, len(axes))
    key = list(spec.projection)
    u = universe(catalog, spec, [*key, *(a.attr for a in axes)]).where(fixed(spec)).where(in_sample(key, percent))
    cells = indexed(u, axes, lists, key).join(answers(catalog, spec).select(*key).distinct(), key, "left_anti")
    per = counted(shapes(cells, key, [], len(axes)), candidate_frame(u, vectors, lists), [], len(axes))
    got = {r["cand_id"]: r["n"] for r in per.collect()}  # one row per candidate
    return [got.get(c, 0) * 100 / percent for c in range(len(vectors))]


def _old_masks(old: DataFrame, spec: QuerySpec, q: WhyNot) -> int:
    """Tuples that an original answer matches already: with don't-cares, no new answer is needed for them."""
    if all(len(q.constants(k)) >= len(spec.projection) for k in range(len(q.tuples))):
        return 0
    r = old.agg(F.bit_or(matches_mask(spec, q)).alias("m")).first()
    return r["m"] or 0


def each_imprecision(catalog: Catalog, q1: QuerySpec, refined: list[QuerySpec], q: WhyNot) -> list[int]:
    """One query per candidate: the literal form, for comparison and tests."""
    return [imprecision(catalog, q2, q1, q) for q2 in refined]


def imprecision(catalog: Catalog, q2: QuerySpec, q1: QuerySpec, q: WhyNot) -> int:
    cols = list(q1.projection)
    names = list(q2.projection)
    old = answers(catalog, q1).select(*cols)
    new = answers(catalog, q2).select(*(F.col(n).alias(c) for n, c in zip(names, cols))).distinct()
    fresh = new.join(old, cols, "left_anti").withColumn("mask", matches_mask(q1, q)).groupBy("mask").agg(F.count("*").alias("n"))
    counts = {r["mask"]: r["n"] for r in fresh.collect()}  # at most one row for each set of the question's tuples
    wanted = reduce(int.__or__, counts, 0) & ~_old_masks(old, q1, q)
    return sum(counts.values()) - (fewest(list(counts), wanted) if wanted else 0)


