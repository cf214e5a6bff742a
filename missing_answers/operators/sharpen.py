"""Adding predicates to cut irrelevant answers.

Candidate predicates bound each free attribute at the extremes over kept rows and the chosen match rows. Every universe
row that the refined query admits gets a bit mask of the candidate predicates it fails (several words for many
predicates); equal (answer, mask) pairs collapse. An answer goes only when all of its rows fail a chosen predicate, so
after dropping rows that a chosen predicate removes, the AND of the masks of an answer's rows tells which one more
predicate would remove it.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import dissimilarity
from ..plans.model import Pred, QuerySpec, Refinement, WhyNot
from ..sources.catalog import Catalog
from .base import answers, kept_rows, match_sets, pred_column, selected, universe
from .skyline import pareto

WORD = 60


@dataclass
class SharpenOptions:
    greedy: str = "adaptive"  # adaptive, static, exact
    directions: tuple[str, ...] = ("le", "ge")
    max_pred_factor: int = 3
    exclude_keys: bool = True
    categorical_cap: int = 0  # > 0: IN predicates over at most so many values
    cascade: str = "free"


def chosen_rows(catalog: Catalog, refined: QuerySpec, q: WhyNot, attrs: list[str], every: bool = False) -> DataFrame:
    """One admitted match row of each why-not tuple, the smallest on the attributes in order (all of them: `every`)."""
    need = list(dict.fromkeys([*attrs, *(p.attr for p in refined.selections)]))
    m = match_sets(catalog, refined.with_selections(()), q, [], need).where(selected(refined))
    rows = m.select("tuple_id", *attrs)
    if every:
        return rows
    return rows.groupBy("tuple_id").agg(F.min(F.struct(*attrs)).alias("r")).select("tuple_id", "r.*") if attrs else rows


def bounds(catalog: Catalog, spec: QuerySpec, refined: QuerySpec, q: WhyNot, opts: SharpenOptions = SharpenOptions(), every: bool = False, base_rows: DataFrame | None = None) -> list[Pred]:
    """Candidate predicates in order of attribute, `<=` before `>=`. One row of extremes comes to the driver."""
    used = {p.attr for p in refined.selections}
    held = {p.attr for p in spec.selections}
    attrs = sorted(a for a in catalog.numeric(refined.relations) if a not in used and (not opts.exclude_keys or a not in catalog.keys or a in held))
    attrs = [a for a in attrs if a not in {x.attr for x in refined.aggregates()}]
    attrs = [a for a in attrs if a not in refined.projection]
    found: list[Pred] = []
    if attrs:
        chosen = chosen_rows(catalog, refined, q, attrs, every).select(*attrs)
        rows = chosen if base_rows is None else base_rows.select(*attrs).unionByName(chosen)
        if base_rows is None and set(spec.relations) == set(refined.relations):
            rows = kept_rows(catalog, spec, attrs).unionByName(chosen)
        ext = rows.agg(*(f(a).alias(f"{n}_{a}") for a in attrs for n, f in (("hi", F.max), ("lo", F.min)))).first()
        for a in attrs:
            if "le" in opts.directions and ext[f"hi_{a}"] is not None:
                found.append(Pred(a, "<=", ext[f"hi_{a}"]))
            if "ge" in opts.directions and ext[f"lo_{a}"] is not None:
                found.append(Pred(a, ">=", ext[f"lo_{a}"]))
    if opts.categorical_cap:
        for a in sorted(c for r in refined.relations for c, k in catalog.tables[r].dtypes if k == "string" and c not in used and c not in refined.projection):
            chosen = chosen_rows(catalog, refined, q, [a], every).select(a)
            rows = kept_rows(catalog, spec, [a]).unionByName(chosen) if set(spec.relations) == set(refined.relations) else chosen
            values = [r[0] for r in rows.distinct().orderBy(a).limit(opts.categorical_cap + 1).collect()]
            if len(values) <= opts.categorical_cap and None not in values:
                found.append(Pred(a, "in", tuple(values)))
    return found


def masks(catalog: Catalog, refined: QuerySpec, preds: list[Pred]) -> DataFrame:
    """(projection, m0, m1..): distinct pairs of an answer and the predicates that one of its rows fails."""
    need = [*refined.projection, *(p.attr for p in refined.selections), *(p.attr for p in preds)]
    rows = universe(catalog, refined, need).where(selected(refined))
    words = []
    for w in range(0, len(preds), WORD):
        part = [F.when(pred_column(p), F.lit(0)).otherwise(F.lit(1 << k)).cast("long") for k, p in enumerate(preds[w : w + WORD])]
        words.append(reduce(lambda a, b: a + b, part).alias(f"m{w // WORD}"))
    return rows.select(*refined.projection, *words).distinct()


def _dead(chosen: list[int]) -> Column:
    """Whether a row fails one of the chosen predicates."""
    parts = [F.col(f"m{k // WORD}").bitwiseAND(F.lit(1 << (k % WORD))) != 0 for k in chosen]
    return reduce(lambda a, b: a | b, parts, F.lit(False))


def kill_counts(pairs: DataFrame, key: list[str], n: int, chosen: list[int]) -> tuple[list[int], int]:
    """How many of the remaining answers each further predicate removes, and how many remain. One row to the driver."""
    words = range((n + WORD - 1) // WORD)
    live = pairs.where(~_dead(chosen)).groupBy(*key).agg(*(F.expr(f"bit_and(m{w})").alias(f"m{w}") for w in words))
    per = [F.sum(F.col(f"m{k // WORD}").bitwiseAND(F.lit(1 << (k % WORD))).cast("boolean").cast("long")).alias(f"k{k}") for k in range(n)]
    row = live.agg(F.count("*").alias("n"), *per).first()
    return [row[f"k{k}"] or 0 for k in range(n)], row["n"]


def irrelevant_pairs(catalog: Catalog, spec: QuerySpec, refined: QuerySpec, q: WhyNot, preds: list[Pred]) -> DataFrame:
    """Mask pairs of answers that are neither original nor matching."""
    cols = list(refined.projection)
    old = answers(catalog, spec).select(*(F.col(a).alias(b) for a, b in zip(spec.projection, cols))).distinct()
    pairs = masks(catalog, refined, preds).join(old, cols, "left_anti")
    for k in range(len(q.tuples)):
        same = [F.col(cols[i]) == F.lit(v) for i, v in q.constants(k).items() if i < len(cols)]
        if same:
            pairs = pairs.where(~F.coalesce(reduce(lambda a, b: a & b, same), F.lit(False)))
    return pairs


def greedy_picks(pairs: DataFrame, key: list[str], n: int, limit: int, greedy: str) -> list[tuple[int, int]]:
    """(predicate, answers left after it), in the order picked."""
    chosen: list[int] = []
    path: list[tuple[int, int]] = []
    gains, left = kill_counts(pairs, key, n, [])
    if greedy == "exact":
        for size in range(1, min(limit, n) + 1):
            scored = [(kill_counts(pairs, key, n, list(c))[1], c) for c in combinations([k for k in range(n) if gains[k]], size)]
            if scored:
                low, best = min(scored)
                if low < (path[-1][1] if path else left):
                    path = [(k, kill_counts(pairs, key, n, list(best[: j + 1]))[1]) for j, k in enumerate(best)]
                if low == 0:
                    break
        return path
    order = sorted(range(n), key=lambda k: -gains[k]) if greedy == "static" else None
    while len(chosen) < limit and left:
        if order is not None:
            rest = [k for k in order if k not in chosen and gains[k]]
            if not rest:
                break
            pick = rest[0]
        else:
            now = gains if not chosen else kill_counts(pairs, key, n, chosen)[0]
            pick = max((k for k in range(n) if k not in chosen), key=lambda k: (now[k], -k), default=None)
            if pick is None or not now[pick]:
                break
        chosen.append(pick)
        left = kill_counts(pairs, key, n, chosen)[1]
        path.append((pick, left))
    return path


def sharpen(
    catalog: Catalog, spec: QuerySpec, r: Refinement, q: WhyNot, opts: SharpenOptions = SharpenOptions(), every: bool = False, base_rows: DataFrame | None = None, slots: int | None = None
) -> list[Refinement]:
    """The refinement and every greedy prefix of added predicates; each is a point of the (d, i) plane."""
    refined = r.spec
    limit = slots if slots is not None else max(0, opts.max_pred_factor * max(1, len(spec.selections)) - len(refined.selections))
    if r.i == 0 or limit == 0:
        return [r]
    preds = bounds(catalog, spec, refined, q, opts, every, base_rows)
    if not preds:
        return [r]
    pairs = irrelevant_pairs(catalog, spec, refined, q, preds).persist()
    extra = r.i - kill_counts(pairs, list(refined.projection), len(preds), [])[1]  # matching answers beyond a smallest set
    out, added = [r], []
    for k, left in greedy_picks(pairs, list(refined.projection), len(preds), limit, opts.greedy):
        added.append(preds[k])
        s = refined.with_selections((*refined.selections, *added))
        out.append(Refinement(s, dissimilarity(spec, s, cascade=opts.cascade), left + max(0, extra), "sharpen", {**r.detail, "added": list(added)}))
    pairs.unpersist()
    return out


def sharpen_all(catalog: Catalog, spec: QuerySpec, found: list[Refinement], q: WhyNot, opts: SharpenOptions = SharpenOptions(), every: bool = False) -> list[Refinement]:
    points = [p for r in found for p in sharpen(catalog, spec, r, q, opts, every)]
    return [points[k] for k in pareto([(p.d, p.i) for p in points])]
