"""The facade: explain a missing answer."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from .operators import aggregate, baselines, relax, schema_search, sharpen, tree
from .operators.base import answers, unmatched, without_match
from .operators.skyline import pareto
from .plans.model import QuerySpec, Refinement, UnionSpec, WhyNot
from .plans.parse import to_spec
from .plans.render import diff, render_sql
from .sources.catalog import Catalog

SCHEMA = "cand_id int, stage string, relations string, sql string, d double, i long"


@dataclass
class Explanation:
    spark: SparkSession
    catalog: Catalog
    spec: QuerySpec
    found: list[Refinement]
    stats: dict = field(default_factory=dict)

    @property
    def refinements(self) -> DataFrame:
        rows = []
        for k, r in enumerate(self.found):
            rels = r.spec.second.relations if isinstance(r.spec, UnionSpec) else r.spec.relations
            rows.append((k, r.stage, ",".join(rels), render_sql(r.spec), float(r.d), int(r.i)))
        return self.spark.createDataFrame(rows, SCHEMA)

    def best(self, k: int = 1) -> list[Refinement]:
        return sorted(self.found, key=lambda r: (r.d, r.i))[:k]

    def diff(self, cand_id: int) -> dict:
        s = self.found[cand_id].spec
        return {"union with": [render_sql(s.second)]} if isinstance(s, UnionSpec) else diff(self.spec, s)

    def answers(self, cand_id: int) -> DataFrame:
        s = self.found[cand_id].spec
        if isinstance(s, UnionSpec):
            return answers(self.catalog, s.first).union(answers(self.catalog, s.second)).distinct()
        return answers(self.catalog, s)


class MissingAnswerEngine:
    def __init__(self, spark: SparkSession, catalog: Catalog):
        self.spark, self.catalog = spark, catalog

    def explain(
        self,
        query: QuerySpec | str,
        question: WhyNot,
        stage: str = "full",  # relax: stop before adding predicates
        enumerator: str = "anchored",
        literal: bool = False,
        relax_options: relax.Options | None = None,
        sharpen_options: sharpen.SharpenOptions | None = None,
        schema_options: schema_search.SchemaOptions | None = None,
        agg_options: aggregate.AggOptions | None = None,
    ) -> Explanation:
        """Relax, then sharpen, in the query's own schema; else the nearest other schema; else a union."""
        began = time.time()
        spec = to_spec(query) if isinstance(query, str) else query
        ro = relax_options or (relax.LITERAL if literal else relax.Options())
        so = sharpen_options or sharpen.SharpenOptions(directions=("le",) if literal else ("le", "ge"))
        co = schema_options or schema_search.SchemaOptions()
        ao = agg_options or aggregate.AggOptions(enumerator=enumerator, unselected="drop" if literal else "cover")
        if not spec.aggregate:
            self._refuse_present(spec, question)
        if spec.aggregate and aggregate.loose_tuples(spec, question):
            return self._each_group(spec, question, stage, so, co, ao, began)
        found: list[Refinement] = []
        if not unmatched(self.catalog, spec, question):
            found = aggregate.explain_agg(self.catalog, spec, question, ao) if spec.aggregate else relax.relax(self.catalog, spec, question, ro)
            if found and stage == "full":
                found = sharpen.sharpen_all(self.catalog, spec, found, question, so, every=spec.aggregate is not None)
        cut: schema_search.SearchLimit | None = None
        if not found:
            try:
                search = schema_search.search_grouped if spec.aggregate else schema_search.search
                found = search(self.catalog, spec, question, co, so, *([ao] if spec.aggregate else []))
            except schema_search.SearchLimit as e:
                cut = e
        if not found and not spec.aggregate:
            found = schema_search.union_refine(self.catalog, spec, question, so)
        if cut and not found:
            raise cut
        stats = {"seconds": time.time() - began, "refined": len(found), "candidates": max([r.detail.get("candidates", 0) for r in found], default=0)}
        return Explanation(self.spark, self.catalog, spec, found, stats)

    def _each_group(self, spec: QuerySpec, question: WhyNot, stage: str, so, co, ao, began: float) -> Explanation:
        """A grouped question with don't-care or variable components: every concrete group that fits is asked about,
        and the best answers of all are kept."""
        found: list[Refinement] = []
        questions = aggregate.expand_groups(self.catalog, spec, question)
        for q in questions:
            one = aggregate.explain_agg(self.catalog, spec, q, ao)
            found += sharpen.sharpen_all(self.catalog, spec, one, q, so, every=True) if one and stage == "full" else one
        found = [found[k] for k in pareto([(r.d, r.i) for r in found])]
        stats = {"seconds": time.time() - began, "refined": len(found), "questions": len(questions)}
        return Explanation(self.spark, self.catalog, spec, found, stats)

    def _refuse_present(self, spec: QuerySpec, question: WhyNot) -> None:
        found = answers(self.catalog, spec)
        whole = [k for k in range(len(question.tuples)) if len(question.constants(k)) == len(spec.projection)]
        missing = without_match(found, found.columns, question) if whole else []
        for k in whole:
            if k not in missing:
                raise ValueError(f"tuple {k} of the question is in the answer already")

    def tree_refine(self, spec: QuerySpec, q: WhyNot, opts: tree.TreeOptions = tree.TreeOptions()) -> list[Refinement]:
        return tree.tree_refine(self.catalog, spec, q, opts)

    def blame(self, spec: QuerySpec, q: WhyNot) -> DataFrame:
        return baselines.blame(self.catalog, spec, q)

    def count_repairs(self, spec: QuerySpec, q: WhyNot, modifiable: str = "selections") -> DataFrame:
        return baselines.count_repairs(self.catalog, spec, q, modifiable)

    def compare(self, spec: QuerySpec, q: WhyNot) -> DataFrame:
        """method, d, i, seconds, refined: relax alone, the full pipeline, and the first tree."""
        rows = []
        for method in ("relax", "full", "tree"):
            began = time.time()
            found = self.tree_refine(spec, q) if method == "tree" else self.explain(spec, q, stage=method).found
            front = [found[k] for k in pareto([(r.d, r.i) for r in found])]
            best = min(front, key=lambda r: (r.i, r.d) if method == "full" else (r.d, r.i), default=None)
            rows.append((method, float(best.d) if best else None, int(best.i) if best else None, time.time() - began, len(front)))
        return self.spark.createDataFrame(rows, "method string, d double, i long, seconds double, refined int")
