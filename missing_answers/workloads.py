"""The experiment workloads on the given tables."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F

from .operators.base import kept_rows
from .plans.model import Agg, Cond, JoinPred, Pred, QuerySpec, Var, WhyNot
from .sources.catalog import Catalog

X, Y, Z = Var("x"), Var("y"), Var("z")
CO = (JoinPred("o_custkey", "=", "c_custkey"),)


def _c(n: int) -> str:
    return f"Customer#{n:09d}"


def _s(n: int) -> str:
    return f"Supplier#{n:09d}"


W1 = (
    QuerySpec(("customer", "orders"), ("c_name",), (Pred("o_year", ">", 1998), Pred("o_totalprice", ">", 497000)), CO),
    WhyNot(((_c(26),), (_c(92),))),
)
W2 = (
    QuerySpec(
        ("customer", "events", "nation"),
        ("c_name", "n_name"),
        (Pred("value", ">", 400), Pred("ev_day", ">", 20)),
        (JoinPred("user_id", "=", "c_custkey"), JoinPred("c_nationkey", "=", "n_nationkey")),
    ),
    WhyNot(((_c(700), "NATION_13"),)),
)
W2B = (
    QuerySpec(
        ("customer", "orders", "lineitem", "supplier"),
        ("c_name", "s_name"),
        (Pred("c_nationkey", "<=", 0), Pred("s_nationkey", "<=", 0)),
        (*CO, JoinPred("l_orderkey", "=", "o_orderkey"), JoinPred("l_suppkey", "=", "s_suppkey")),
    ),
    WhyNot(((_c(103), _s(56)),)),
)
W2C = (
    QuerySpec(("nation", "supplier"), ("n_name",), (Pred("s_acctbal", "<=", 2000),), (JoinPred("s_nationkey", "=", "n_nationkey"),)),
    WhyNot((("NATION_0",),)),
)
W2D = (
    QuerySpec(("documents", "labels"), ("doc_id",), (Pred("n_chars", "<=", 100),), (JoinPred("lab_doc_id", "=", "doc_id"),)),
    WhyNot(((909,),)),
)
_W3 = (Pred("o_year", "<=", 1995), Pred("o_totalprice", ">", 497900))
W3 = (
    QuerySpec(("customer", "orders"), ("c_name",), _W3, CO, Agg("avg", "o_totalprice")),
    WhyNot(((_c(609), X),), (Cond(X, ">", 400000),)),
)
W3S = (
    QuerySpec(("customer", "orders"), ("c_name",), _W3, CO, Agg("sum", "o_totalprice")),
    WhyNot(((_c(609), X),), (Cond(X, ">", 700000),)),
)
W4 = (
    QuerySpec(
        ("customer", "orders"),
        ("c_name",),
        (Pred("o_year", ">", 1999), Pred("o_totalprice", ">", 499200), Pred("o_month", "<=", 6)),
        CO,
        Agg("sum", "o_totalprice"),
    ),
    WhyNot(((_c(686), X), (_c(1451), Y)), (Cond(X, "<", Y),)),
)
W5 = (
    QuerySpec(
        ("customer", "events"),
        ("c_name",),
        (Pred("value", ">", 360), Pred("ev_day", "<=", 28), Pred("k", "<=", 80)),
        (JoinPred("user_id", "=", "c_custkey"),),
        Agg("sum", "value"),
    ),
    WhyNot(((_c(42), X), (_c(51), Y), (_c(2), Z)), (Cond(X, "<", Y), Cond(Y, "<", Z))),
)
W6 = (
    QuerySpec(
        ("supplier", "nation"),
        ("s_name",),
        (Pred("s_acctbal", ">", 4000), Pred("n_regionkey", "<", 3)),
        (JoinPred("s_nationkey", "=", "n_nationkey"),),
    ),
    WhyNot(((_s(37),), (_s(11),))),
)
W7 = (
    QuerySpec(("customer", "nation"), ("c_name",), (Pred("c_acctbal", ">", 9900),), (JoinPred("c_nationkey", "=", "n_nationkey"),)),
    WhyNot(tuple((_c(n),) for n in (34, 87, 122, 163, 164, 230, 315, 334, 364, 384))),
)
W8 = (
    QuerySpec(
        ("part", "lineitem"),
        ("p_name",),
        (Pred("p_retailprice", ">", 998), Pred("l_extendedprice", ">", 100000)),
        (JoinPred("l_partkey", "=", "p_partkey"),),
    ),
    WhyNot((("blue anvil",),)),
)
W9 = (QuerySpec(("customer",), ("c_name",), (Pred("c_acctbal", ">", 9900),)), WhyNot(((_s(37),),)))

ALL = {"w1": W1, "w2": W2, "w2c": W2C, "w2b": W2B, "w2d": W2D, "w3": W3, "w3s": W3S, "w4": W4, "w5": W5, "w6": W6, "w7": W7, "w8": W8, "w9": W9}
SPJ = ("w1", "w6", "w7", "w8")
SPJA = ("w3", "w3s", "w4", "w5")


#: Per workload the selection whose constant is chosen anew on other tables, the number of answers it shall leave, and
#: for grouped questions K as a share of the constant.
FITTED = {
    "w1": ("o_totalprice", 34, None),
    "w6": ("s_acctbal", 29, None),
    "w7": ("c_acctbal", 18, None),
    "w8": ("l_extendedprice", 20, None),
    "w3": ("o_totalprice", 4, 0.8),
    "w3s": ("o_totalprice", 4, 0.9),
    "w4": ("o_totalprice", 2, None),
    "w5": ("value", 2, None),
}
#: The constants above are those of tables with so many customers.
CUSTOMERS = 1_500


def fitted(catalog: Catalog, name: str) -> tuple[QuerySpec, WhyNot]:
    """The workload as it stands on the tables that it was written for; on others, the constant of its main selection
    leaves as many answers, and the question asks for the keys that just fall short. A few ranked keys come to the
    driver."""
    spec, q = ALL[name]
    if name not in FITTED or catalog.tables["customer"].count() == CUSTOMERS:
        return spec, q
    attr, size, share = FITTED[name]
    main = next(p for p in spec.selections if p.attr == attr)
    others = spec.with_selections(tuple(p for p in spec.selections if p != main))
    rows = kept_rows(catalog, others, [*spec.projection, attr]).groupBy(*spec.projection).agg(F.max(attr).alias("best"))
    ranked = rows.orderBy(F.desc("best"), *spec.projection).limit(size + len(q.tuples)).collect()
    size = min(size, len(ranked) - len(q.tuples))
    if size < 1:  # too few keys to leave some out
        return spec, q
    missing = ranked[size:]
    constant = missing[0]["best"]
    selections = tuple(replace(p, value=constant) if p == main else p for p in spec.selections)
    if spec.aggregate:  # conditions ask for sums in ascending order
        missing = missing[::-1]
        conds = tuple(replace(c, rhs=round(share * constant, 2)) if share else c for c in q.conds)
        tuples = tuple((r[0], t[-1]) for r, t in zip(missing, q.tuples))
        return replace(spec, selections=selections), WhyNot(tuples, conds)
    return replace(spec, selections=selections), WhyNot(tuple((r[0],) for r in missing), q.conds)
