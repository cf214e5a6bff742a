"""Numbers of the workloads at sf0.01, and properties against brute force."""

import random

import pytest

from missing_answers import workloads as W
from missing_answers.operators import aggregate as A
from missing_answers.operators import relax as R
from missing_answers.operators.base import floors
from missing_answers.operators.skyline import skyline
from missing_answers.plans.model import Pred, QuerySpec, WhyNot
from missing_answers.sources.catalog import Catalog, load

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def cat(spark):
    return load(spark, SF)


@pytest.mark.parametrize("name,d,i", [("w1", 2, 26), ("w6", 2, 26), ("w7", 1, 19), ("w8", 2, 0)])
def test_relax_scores(cat, name, d, i):
    found = R.relax(cat, *W.ALL[name], R.Options(policy="tight"))
    assert (found[0].d, found[0].i) == (d, i)


@pytest.mark.parametrize("name,grid,raw,distinct,canonical", [("w3s", 66, 44, 27, 2), ("w4", 1248, 684, 370, 100)])
def test_enumerators_agree(cat, name, grid, raw, distinct, canonical):
    spec, q = W.ALL[name]
    a = A.enumerate_candidates(cat, spec, q, A.AggOptions(enumerator="grid"))
    b = A.enumerate_candidates(cat, spec, q)
    assert (a.raw, b.raw, len(b.vectors)) == (grid, raw, distinct)
    forms = [
        {tuple(v[e.chosen.index(i)] for i in range(len(e.axes))) for v in A.canonical(e.valid, A.pool(cat, spec, q, e.axes), floors(cat, spec, e.axes), e.chosen, len(e.axes))}
        for e in (a, b)
    ]
    assert forms[0] == forms[1] and len(forms[0]) == canonical


def test_skyline_modes(spark):
    rng = random.Random(3)
    for n in (1, 2, 3):
        rows = [(rng.randrange(3), *(rng.randrange(6) for _ in range(n))) for _ in range(80)]
        names = [f"a{i}" for i in range(n)]
        df = spark.createDataFrame(rows, "g int, " + ", ".join(f"{a} int" for a in names)).repartition(5)
        want = {r for r in set(rows) if not any(s[0] == r[0] and all(x <= y for x, y in zip(s[1:], r[1:])) and s[1:] != r[1:] for s in rows)}
        for mode in {1: ("min", "anti", "local_global"), 2: ("sweep", "anti", "local_global"), 3: ("anti", "local_global")}[n]:
            assert {tuple(r) for r in skyline(df, names, "g", mode).collect()} == want


def test_relax_against_every_vector(spark):
    rng = random.Random(5)
    for _ in range(3):
        rows = [(k, rng.randrange(6), rng.randrange(6), rng.choice("uvwxyz")) for k in range(10)]
        c = Catalog({"t": spark.createDataFrame(rows, "id int, x int, y int, name string")}, (), frozenset({"id"}))
        spec = QuerySpec(("t",), ("name",), (Pred("x", "<=", 1), Pred("y", "<=", 2)))
        old = {r[3] for r in rows if r[1] <= 1 and r[2] <= 2}
        missing = sorted({r[3] for r in rows} - old)
        if not missing:
            continue
        points = set()
        for vx in range(6):
            for vy in range(6):
                new = {r[3] for r in rows if r[1] <= vx and r[2] <= vy}
                low = [max([r[k] for r in rows if r[1] <= 1 and r[2] <= 2], default=-1) for k in (1, 2)]
                if missing[0] in new and vx >= low[0] and vy >= low[1]:
                    points.add(((vx != 1) + (vy != 2), len(new - old - {missing[0]})))
        front = {p for p in points if not any(q != p and q[0] <= p[0] and q[1] <= p[1] for q in points)}
        assert {(r.d, r.i) for r in R.relax(c, spec, WhyNot(((missing[0],),)))} == front


def test_plans_push_filters(cat):
    from missing_answers.operators.base import kept_rows

    text = kept_rows(cat, W.W6[0], ["s_name"])._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(s_acctbal), GreaterThan(s_acctbal" in text and "Cartesian" not in text
    assert "s_suppkey" not in text


def test_canonical_of_many_points(spark):
    rows = spark.range(120_000).selectExpr("CAST(id AS double) AS a0", "CAST(120000 - id AS double) AS a1")
    vectors = [(50.5, 119970.5), (50.25, 119970.0), (10.5, 5.0)]
    inf = float("inf")
    assert A.canonical(vectors, rows, [None, 3.0], [0, 1], 2) == [(-inf, 3.0), (50.0, 119970.0)]
    assert A.canonical(vectors[:1], rows, [60.0, None], [0, 1], 2) == [(60.0, 119970.0)]
    assert A.canonical([], rows, [None, None], [0, 1], 2) == []
