"""Other relations and joins, when the query's own schema has no answer; and the union fallback."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace
from itertools import combinations, product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.metrics import dissimilarity
from ..plans.model import JoinPred, QuerySpec, Refinement, UnionSpec, WhyNot
from ..sources.catalog import Catalog
from .aggregate import AggOptions, explain_agg
from .base import answers, is_refinement, universe, without_match
from .evaluate import imprecision
from .sharpen import SharpenOptions, sharpen, sharpen_all
from .skyline import pareto

MOVES = ("join", "drop", "swap", "add")


class SearchLimit(ValueError):
    """Raised when a search has tried as many candidates as its options allow and found no refinement."""


@dataclass
class SchemaOptions:
    moves: tuple[str, ...] = MOVES
    max_moves: int = 3
    stop: str = "first_schema"
    max_schemas: int = 200
    cascade: str = "free"


def fixed_relations(catalog: Catalog, spec: QuerySpec) -> set[str]:
    """Relations that own projected attributes; they stay."""
    names = [*spec.projection, *(a.attr for a in spec.aggregates())]
    return {catalog.owner[c] for c in names}


def connected(catalog: Catalog, relations: set[str], joins: tuple[JoinPred, ...]) -> bool:
    here = {min(relations)}
    while True:
        more = {
            b for j in joins for a, b in ((catalog.owner[j.left], catalog.owner[j.right]), (catalog.owner[j.right], catalog.owner[j.left])) if a in here
        } - here
        if not more:
            return here == relations
        here |= more


def attachments(catalog: Catalog, relation: str, to: set[str]) -> Iterator[tuple[JoinPred, ...]]:
    """Every non-empty set of edges that connects a new relation with present ones."""
    edges = [j for r in sorted(to) for j in catalog.joins_between(relation, r)]
    for n in range(1, len(edges) + 1):
        yield from combinations(edges, n)


def _ordered(catalog: Catalog, spec: QuerySpec, relations: set[str], joins) -> QuerySpec:
    keep = [r for r in spec.relations if r in relations] + sorted(relations - set(spec.relations))
    return QuerySpec(tuple(keep), spec.projection, (), tuple(joins), spec.aggregate, spec.also)


def schemas(catalog: Catalog, spec: QuerySpec, opts: SchemaOptions = SchemaOptions()) -> Iterator[QuerySpec]:
    """Schemas (without selections) by number of relations added and removed, then by edit cost, then by name."""
    stay, base = fixed_relations(catalog, spec), set(spec.relations)
    free, others = sorted(base - stay), sorted(set(catalog.tables) - base)
    seen = {spec.schema()}
    level: dict[int, list[QuerySpec]] = {k: [] for k in range(opts.max_moves + 1)}
    if "join" in opts.moves:
        for j in spec.joins:
            rest = tuple(x for x in spec.joins if x != j)
            if connected(catalog, base, rest):
                level[0].append(_ordered(catalog, spec, base, rest))
        have = {j.key() for j in spec.joins}
        for a, b in combinations(sorted(base), 2):
            level[0] += [_ordered(catalog, spec, base, (*spec.joins, j)) for j in catalog.joins_between(a, b) if j.key() not in have]
    for n_out in range(len(free) + 1):
        for n_in in range(opts.max_moves - n_out + 1):
            if n_out + n_in == 0 or (n_in == 0 and "drop" not in opts.moves) or (n_out == 0 and "add" not in opts.moves):
                continue
            if n_in and n_out and not ("swap" in opts.moves):
                continue
            if n_in and n_out and n_in != n_out and not {"drop", "add"} & set(opts.moves):
                continue
            for gone, new in product(combinations(free, n_out), combinations(others, n_in)):
                left = base - set(gone)
                kept = tuple(j for j in spec.joins if catalog.owner[j.left] in left and catalog.owner[j.right] in left)
                for extra in _attach_all(catalog, list(new), left):
                    rels = left | set(new)
                    joins = tuple({j.key(): j for j in (*kept, *extra)}.values())
                    if connected(catalog, rels, joins):
                        level[n_out + n_in].append(_ordered(catalog, spec, rels, joins))
                if not new and not connected(catalog, left, kept):  # what is left may be connected by other edges
                    for a, b in combinations(sorted(left), 2):
                        for j in catalog.joins_between(a, b):
                            if connected(catalog, left, (*kept, j)):
                                level[n_out].append(_ordered(catalog, spec, left, (*kept, j)))
    for k in sorted(level):
        for s in sorted(level[k], key=lambda s: (dissimilarity(spec, s), s.relations, tuple(j.sql() for j in s.joins))):
            if s.schema() not in seen:
                seen.add(s.schema())
                yield s


def _attach_all(catalog: Catalog, new: list[str], to: set[str]) -> Iterator[tuple[JoinPred, ...]]:
    if not new:
        yield ()
        return
    for k, r in enumerate(new):
        rest = new[:k] + new[k + 1 :]
        for edges in attachments(catalog, r, to):
            for more in _attach_all(catalog, rest, to | {r}):
                yield (*edges, *more)


def asked(catalog: Catalog, spec: QuerySpec, q: WhyNot) -> DataFrame:
    """Q(D) and the question's tuples: what the new schema must hold, as if Q(D) were empty."""
    names = list(spec.projection)
    old = answers(catalog, spec).select(*names)
    rows = [tuple(q.constants(k).get(i) for i in range(len(names))) for k in range(len(q.tuples))]
    return old.unionByName(old.sparkSession.createDataFrame(rows, old.schema)).distinct()


def feasible(catalog: Catalog, spec: QuerySpec, schema: QuerySpec, q: WhyNot) -> bool:
    """Whether the schema holds a match for each tuple of the question (one job), and each original answer (another)."""
    names = list(spec.projection)
    u = universe(catalog, schema, names)
    if without_match(u, names, q):
        return False
    old = answers(catalog, spec).select(*names)
    return old.join(u, names, "left_anti").limit(1).count() == 0


def minimal_rows(catalog: Catalog, spec: QuerySpec, schema: QuerySpec, q: WhyNot) -> DataFrame:
    """One universe row of the new schema for each original answer: the smallest on all its numeric attributes. It is
    on the answer's skyline, and its bounds keep the answer."""
    names = list(spec.projection)
    attrs = [a for a in sorted(catalog.numeric(schema.relations)) if a not in names]
    u = universe(catalog, schema, [*names, *attrs])
    old = answers(catalog, spec).select(*names)
    rows = u.join(old, names, "left_semi")
    return rows.groupBy(*names).agg(F.min(F.struct(*attrs)).alias("r")).select(*names, "r.*") if attrs else rows.distinct()


def explain_in_schema(catalog: Catalog, spec: QuerySpec, schema: QuerySpec, q: WhyNot, sharp: SharpenOptions = SharpenOptions(), opts: SchemaOptions = SchemaOptions()) -> list[Refinement]:
    """The schema without selections, and what sharpening makes of it."""
    first = Refinement(schema, dissimilarity(spec, schema, cascade=opts.cascade), imprecision(catalog, schema, spec, q), "schema", {})
    slots = sharp.max_pred_factor * max(1, len(spec.selections))
    points = sharpen(catalog, spec, first, q, sharp, base_rows=minimal_rows(catalog, spec, schema, q), slots=slots)
    return [points[k] for k in pareto([(p.d, p.i) for p in points])]


def feasible_schemas(catalog: Catalog, spec: QuerySpec, q: WhyNot, opts: SchemaOptions) -> Iterator[QuerySpec]:
    """The schemas that hold a match for all that is asked, nearest first; an error after opts.max_schemas others."""
    plain, q2 = replace(spec, aggregate=None, also=()), replace(q, tuples=tuple(t[: len(spec.projection)] for t in q.tuples))
    for n, schema in enumerate(schemas(catalog, spec, opts)):
        if n >= opts.max_schemas:
            raise SearchLimit(f"no refinement in the {n} nearest schemas; raise max_schemas or lower max_moves")
        if feasible(catalog, plain, replace(schema, aggregate=None, also=()), q2):
            yield schema


def search(catalog: Catalog, spec: QuerySpec, q: WhyNot, opts: SchemaOptions = SchemaOptions(), sharp: SharpenOptions = SharpenOptions()) -> list[Refinement]:
    """All Pareto-optimal refinements of the first schema that has any."""
    for schema in feasible_schemas(catalog, spec, q, opts):
        return explain_in_schema(catalog, spec, schema, q, sharp, opts)
    return []


def search_grouped(
    catalog: Catalog, spec: QuerySpec, q: WhyNot, opts: SchemaOptions = SchemaOptions(), sharp: SharpenOptions = SharpenOptions(), agg: AggOptions = AggOptions()
) -> list[Refinement]:
    """The same for a grouped query. In a feasible schema the query's selections on relations that stay are kept and
    their constants moved; the schema without selections is tried too. Both must be refinements of the query, and are
    sharpened."""
    for schema in feasible_schemas(catalog, spec, q, opts):
        here = set(catalog.attributes(schema.relations))
        moved = schema.with_selections(tuple(p for p in spec.selections if p.attr in here))
        found = []
        if moved.selections:
            for r in explain_agg(catalog, moved, q, agg):
                if is_refinement(catalog, r.spec, spec, q)[0]:
                    i = imprecision(catalog, replace(r.spec, aggregate=None, also=()), replace(spec, aggregate=None, also=()), _names_only(q, spec))
                    found.append(Refinement(r.spec, dissimilarity(spec, r.spec, cascade=opts.cascade), i, "schema", r.detail))
            found = sharpen_all(catalog, spec, found, q, sharp, every=True) if found else found
        if is_refinement(catalog, schema, spec, q)[0]:
            found += explain_in_schema(catalog, spec, schema, q, sharp, opts)
        if found:
            return [found[k] for k in pareto([(r.d, r.i) for r in found])]
    return []


def _names_only(q: WhyNot, spec: QuerySpec) -> WhyNot:
    return WhyNot(tuple(t[: len(spec.projection)] for t in q.tuples))


def cover_columns(catalog: Catalog, spec: QuerySpec, q: WhyNot) -> list[list[str]]:
    """Per column of the question, the attributes whose values contain all its constants (one scan per attribute)."""
    kinds = {c: k for df in catalog.tables.values() for c, k in df.dtypes}
    out = []
    for i, name in enumerate(spec.projection):
        values = sorted({q.constants(k)[i] for k in range(len(q.tuples)) if i in q.constants(k)})
        found = []
        for rel, df in sorted(catalog.tables.items()):
            for c, kind in df.dtypes:
                if kind != kinds[name]:
                    continue
                if not values or df.where(F.col(c).isin(*values)).select(c).distinct().count() == len(values):
                    found.append(c)
        out.append(found)
    return out


def union_refine(catalog: Catalog, spec: QuerySpec, q: WhyNot, sharp: SharpenOptions = SharpenOptions(), max_tries: int = 200) -> list[Refinement]:
    """Q UNION Q_s, where Q_s accounts for the question's tuples from other attributes, sharpened. Choices of
    attributes whose relations are not connected are left out; of the others, those with the fewest relations that
    hold all tuples are answered together. An error after max_tries choices without an answer."""
    choices: dict[int, list[tuple]] = {}
    for attrs in product(*cover_columns(catalog, spec, q)):
        rels = {catalog.owner[a] for a in attrs}
        joins = tuple(j for a, b in combinations(sorted(rels), 2) for j in catalog.joins_between(a, b))
        if connected(catalog, rels, joins):
            choices.setdefault(len(rels), []).append((attrs, rels, joins))
    tried = 0
    for n in sorted(choices):
        found: list[Refinement] = []
        for attrs, rels, joins in choices[n]:
            if tried >= max_tries and not found:
                raise SearchLimit(f"no union among the first {tried} choices of attributes; raise max_tries")
            tried += 1
            second = QuerySpec(tuple(sorted(rels)), tuple(attrs), (), joins)
            u = universe(catalog, second, list(attrs))
            if without_match(u, list(attrs), q):
                continue
            first = Refinement(second, 0, imprecision(catalog, second, spec, q), "union", {})
            none = u.sparkSession.createDataFrame([], catalog_schema(catalog, second))
            points = sharpen(catalog, spec, first, q, sharp, base_rows=none, slots=sharp.max_pred_factor * max(1, len(spec.selections)))
            found += [Refinement(UnionSpec(spec, p.spec), dissimilarity(spec, UnionSpec(spec, p.spec)), p.i, "union", p.detail) for p in points]
        if found:
            return [found[k] for k in pareto([(p.d, p.i) for p in found])]
    return []


def catalog_schema(catalog: Catalog, spec: QuerySpec):
    from pyspark.sql import types as T

    return T.StructType([f for r in spec.relations for f in catalog.tables[r].schema.fields])
