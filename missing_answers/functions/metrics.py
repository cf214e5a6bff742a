"""How far a refined query is from the original one."""

from __future__ import annotations

from collections import defaultdict

from ..plans.model import QuerySpec, UnionSpec

WEIGHTS = (1, 3, 5, 7)  # move a constant, add a selection, add or remove a join, add or remove a relation


def selection_edits(q: QuerySpec, q2: QuerySpec) -> tuple[int, int]:
    """(constants moved, selections added): bounds pair by attribute, equal ones first."""
    old, new = defaultdict(list), defaultdict(list)
    for p in q.selections:
        old[p.attr].append(p)
    for p in q2.selections:
        new[p.attr].append(p)
    moved = added = 0
    for attr in {*old, *new}:
        a, b = list(old[attr]), list(new[attr])
        for p in list(a):  # unchanged ones cost nothing
            same = [r for r in b if (r.op, r.value) == (p.op, p.value)]
            if same:
                a.remove(p), b.remove(same[0])
        moved += len(a)  # moved, flipped or removed
        added += max(0, len(b) - len(a))
    return moved, added


def dissimilarity(q: QuerySpec, q2: QuerySpec | UnionSpec, w=WEIGHTS, cascade: str = "free") -> float:
    """Minimum total cost of the edits. cascade="free": joins and selections of a removed relation cost nothing;
    "charged": they do. A union is charged for everything in its second part."""
    w1, w2, w3, w4 = w
    if isinstance(q2, UnionSpec):
        s = q2.second
        return w4 * len(s.relations) + w3 * len(s.joins) + w2 * len(s.selections)
    gone = set(q.relations) - set(q2.relations)
    relations = len(gone) + len(set(q2.relations) - set(q.relations))
    j1, j2 = {j.key(): j for j in q.joins}, {j.key(): j for j in q2.joins}
    joins = [j for k, j in j1.items() if k not in j2]
    if cascade == "free" and gone:
        joins = [j for j in joins if not any(_belongs(a, gone, q) for a in (j.left, j.right))]
        q = q.with_selections(tuple(p for p in q.selections if not _belongs(p.attr, gone, q)))
    n_joins = len(joins) + sum(k not in j1 for k in j2)
    moved, added = selection_edits(q, q2)
    return w1 * moved + w2 * added + w3 * n_joins + w4 * relations


_OWNERS: dict[str, str] = {}


def register_owners(owner: dict[str, str]) -> None:
    """Tells which relation an attribute belongs to; attributes may also be written relation.attribute."""
    _OWNERS.update(owner)


def _belongs(attr: str, relations: set[str], q: QuerySpec) -> bool:
    return (attr.split(".")[0] if "." in attr else _OWNERS.get(attr)) in relations
