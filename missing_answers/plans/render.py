"""SQL text and differences of queries."""

from __future__ import annotations

from .model import QuerySpec, UnionSpec


def render_sql(spec: QuerySpec | UnionSpec) -> str:
    if isinstance(spec, UnionSpec):
        return f"{render_sql(spec.first)} UNION {render_sql(spec.second)}"
    cols = list(spec.projection) + [f"{a.func}({a.attr}) AS {a.name()}" for a in spec.aggregates()]
    where = [j.sql() for j in spec.joins] + [p.sql() for p in spec.selections]
    text = f"SELECT {'' if spec.aggregate else 'DISTINCT '}{', '.join(cols)} FROM {', '.join(spec.relations)}"
    if where:
        text += " WHERE " + " AND ".join(where)
    if spec.aggregate and spec.projection:
        text += " GROUP BY " + ", ".join(spec.projection)
    return text


def diff(q: QuerySpec, q2: QuerySpec) -> dict[str, list[str]]:
    """What to change in q to get q2."""
    old, new = {p.sql() for p in q.selections}, {p.sql() for p in q2.selections}
    j1, j2 = {j.key(): j.sql() for j in q.joins}, {j.key(): j.sql() for j in q2.joins}
    return {
        "selections removed": sorted(old - new),
        "selections added": sorted(new - old),
        "joins removed": sorted(v for k, v in j1.items() if k not in j2),
        "joins added": sorted(v for k, v in j2.items() if k not in j1),
        "relations removed": sorted(set(q.relations) - set(q2.relations)),
        "relations added": sorted(set(q2.relations) - set(q.relations)),
    }
