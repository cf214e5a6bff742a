"""Explanations of other kinds: the operator to blame, the rows to repair, one constant at a time."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.model import QuerySpec, WhyNot
from ..plans.normalize import axes_of
from ..sources.catalog import Catalog
from .base import floors, match_sets, pred_column


def blame(catalog: Catalog, spec: QuerySpec, q: WhyNot) -> DataFrame:
    """(tuple_id, culprit): the first selection after which no match row of a tuple is left; null (mute) when the
    joins leave none already, "none" when a match row passes all. Not applicable to grouped queries."""
    if spec.aggregate:
        raise ValueError("blame is not applicable to grouped queries")
    preds = list(spec.selections)
    m = match_sets(catalog, spec, q, [], [p.attr for p in preds], use_fixed=False)
    alive = [
        F.max(F.coalesce(reduce(lambda a, b: a & b, map(pred_column, preds[: k + 1])), F.lit(False)).cast("int")).alias(f"s{k}")
        for k in range(len(preds))
    ]
    got = m.groupBy("tuple_id").agg(F.count("*").alias("n"), *alive)
    culprit = F.lit("none")
    for k in reversed(range(len(preds))):
        culprit = F.when(F.col(f"s{k}") == 0, F.lit(preds[k].sql())).otherwise(culprit)
    ids = m.sparkSession.createDataFrame([(k,) for k in range(len(q.tuples))], "tuple_id int")
    return ids.join(got.select("tuple_id", culprit.alias("culprit")), "tuple_id", "left")


def count_repairs(catalog: Catalog, spec: QuerySpec, q: WhyNot, modifiable: str = "selections") -> DataFrame:
    """(tuple_id, ways): rows whose selection attributes could be edited so that the tuple appears ("selections"), or
    rows that agree with one constant and could get the others ("projection")."""
    ids = catalog.tables[spec.relations[0]].sparkSession.createDataFrame([(k,) for k in range(len(q.tuples))], "tuple_id int")
    if modifiable == "selections":
        m = match_sets(catalog, spec, q, [], use_fixed=False)
    else:
        from .base import universe

        u = universe(catalog, spec, list(spec.projection))
        parts = []
        for k in range(len(q.tuples)):
            same = [F.col(spec.projection[i]) == F.lit(v) for i, v in q.constants(k).items() if i < len(spec.projection)]
            hits = reduce(lambda a, b: a + b, (F.when(s, 1).otherwise(0) for s in same))
            parts.append(u.where(hits == len(same) - 1).select(F.lit(k).alias("tuple_id")))
        m = reduce(DataFrame.unionAll, parts)
    return ids.join(m.groupBy("tuple_id").agg(F.count("*").alias("ways")), "tuple_id", "left").select(
        "tuple_id", F.coalesce("ways", F.lit(0)).cast("long").alias("ways")
    )


def repair_total(per_tuple: list[int]) -> tuple[int, int]:
    """(product over tuples, sum over tuples)."""
    return reduce(lambda a, b: a * b, per_tuple, 1), sum(per_tuple)


def one_axis_relax(catalog: Catalog, spec: QuerySpec, q: WhyNot) -> DataFrame:
    """The manual practice: for each single constant, the least threshold that alone admits a tuple (null: none)."""
    axes = axes_of(spec)
    m = match_sets(catalog, spec, q, axes)
    low = floors(catalog, spec, axes)
    out = []
    for i, a in enumerate(axes):
        others = reduce(lambda x, y: x & y, (axes[j].inside(F.col(f"a{j}")) for j in range(len(axes)) if j != i), F.lit(True))
        clamp = F.greatest(f"a{i}", F.lit(low[i])) if low[i] is not None else F.col(f"a{i}")
        out.append(F.min(F.when(others, clamp * a.sign)).alias(f"{a.attr}_{i}") if a.sign == 1 else F.max(F.when(others, clamp * a.sign)).alias(f"{a.attr}_{i}"))
    return m.groupBy("tuple_id").agg(*out)
