"""The running example (FIXTURES.md, section 4) and edit costs."""

import pytest

from missing_answers.engine import MissingAnswerEngine
from missing_answers.functions.metrics import dissimilarity
from missing_answers.operators import aggregate as A
from missing_answers.operators import relax as R
from missing_answers.operators import schema_search as S
from missing_answers.operators import sharpen as P
from missing_answers.operators.base import answers, floors, is_refinement
from missing_answers.operators.evaluate import batch_imprecision, each_imprecision
from missing_answers.plans.model import Agg, Cond, JoinPred, Pred, QuerySpec, Var, WhyNot
from missing_answers.plans.parse import to_spec
from missing_answers.plans.render import diff, render_sql
from missing_answers.sources.catalog import Catalog

REGULAR = [
    ("P1", "T1", 1973, 2009, 30, 150, 40),
    ("P2", "T2", 1994, 1689, 35, 200, 281),
    ("P2", "T2", 1995, 1563, 50, 240, 339),
    ("P3", "T3", 1992, 2541, 45, 220, 361),
    ("P4", "T4", 1995, 1567, 30, 162, 359),
]
POST = [
    ("P1", "T1", 1973, 2029, 40, 100, 30),
    ("P2", "T2", 1994, 3000, 65, 150, 181),
    ("P2", "T3", 1995, 2200, 50, 120, 161),
    ("P2", "T4", 1996, 2500, 70, 110, 200),
    ("P4", "T4", 1995, 2300, 70, 150, 150),
    ("P5", "T5", 2000, 1689, 35, 200, 381),
]
Q1 = QuerySpec(("athlete", "season"), ("name",), (Pred("s_blk", "<=", 30), Pred("s_stl", "<=", 150)), (JoinPred("pid", "=", "s_pid"),))
Q2 = QuerySpec(
    ("athlete", "post"), ("name",), (Pred("p_blk", "<=", 40), Pred("p_stl", "<=", 100)), (JoinPred("pid", "=", "p_pid"),), Agg("sum", "p_pts")
)
B = WhyNot((("B",),))
X = Var("x")


@pytest.fixture(scope="module")
def cat(spark):
    cols = "pid string, {0}_team string, {0}_year int, {0}_pts int, {0}_blk int, {0}_stl int, {0}_reb int"
    athlete = spark.createDataFrame([("P1", "A"), ("P2", "B"), ("P3", "C"), ("P4", "D"), ("P5", "E")], "pid string, name string")
    season = spark.createDataFrame(REGULAR, cols.format("s")).withColumnRenamed("pid", "s_pid")
    post = spark.createDataFrame(POST, cols.format("p")).withColumnRenamed("pid", "p_pid")
    edges = (("season", "s_pid", "athlete", "pid"), ("post", "p_pid", "athlete", "pid"))
    return Catalog({"athlete": athlete, "season": season, "post": post}, edges, frozenset({"pid", "s_pid", "p_pid"}))


def names(df):
    return sorted(r[0] for r in df.collect())


def test_relaxing(cat):
    assert floors(cat, Q1) == [30, 150]
    for prune in ("none", "raw", "clamped"):
        found = R.relax(cat, Q1, B, R.Options(policy="tight", prune=prune))
        assert [(r.d, r.i) for r in found] == [(2, 1)]
        assert names(answers(cat, found[0].spec)) == ["A", "B", "D"]
        assert is_refinement(cat, found[0].spec, Q1, B)[0]
    wide = Q1.with_selections((Pred("s_blk", "<=", 50), Pred("s_stl", "<=", 240)))
    assert names(answers(cat, wide)) == ["A", "B", "C", "D"]
    assert each_imprecision(cat, Q1, [wide], B) == [2]
    axes, _ = R.candidate_vectors(cat, Q1, B)
    assert batch_imprecision(cat, Q1, B, axes, [(35, 200), (50, 240)]) == [1, 2]


@pytest.mark.parametrize("greedy", ["adaptive", "static", "exact"])
def test_sharpening(cat, greedy):
    found = R.relax(cat, Q1, B, R.Options(policy="tight"))
    points = P.sharpen(cat, Q1, found[0], B, P.SharpenOptions(greedy=greedy))
    assert [(p.d, p.i) for p in points] == [(2, 1), (5, 0)]
    assert names(answers(cat, points[-1].spec)) == ["A", "B"]


def test_other_schema(cat):
    q = WhyNot((("E",),))
    swap = S.search(cat, Q1, q, S.SchemaOptions(moves=("swap",)))
    assert swap and swap[-1].i == 0 and names(answers(cat, swap[-1].spec)) == ["A", "E"]
    drop = S.search(cat, Q1, q, S.SchemaOptions(moves=("drop",)))
    assert drop[0].spec.relations == ("athlete",) and drop[0].d == 7


def test_aggregates(cat):
    q = WhyNot((("B", X),), (Cond(X, ">", 3500),))
    grid = A.enumerate_candidates(cat, Q2, q, A.AggOptions(enumerator="grid"))
    assert sorted(grid.vectors) == [(65, 120), (65, 150), (70, 120), (70, 150)]
    assert sorted(grid.valid) == [(65, 150), (70, 120), (70, 150)]
    anchored = A.enumerate_candidates(cat, Q2, q)
    assert sorted(anchored.vectors) == [(65, 150), (70, 120), (70, 150)]
    found = A.explain_agg(cat, Q2, q, A.AggOptions(policy="tight"), all_candidates=True)
    assert sorted((tuple(r.detail["vector"]), r.d, r.i) for r in found) == [((65, 150), 2, 0), ((70, 120), 2, 0), ((70, 150), 2, 1)]


def test_engine_refuses_present_answers(cat, spark):
    with pytest.raises(ValueError):
        MissingAnswerEngine(spark, cat).explain(Q1, WhyNot((("A",),)))
    assert MissingAnswerEngine(spark, cat).explain(render_sql(Q1), B).best()[0].i <= 1


def test_empty_answer_and_nulls(spark):
    t = spark.createDataFrame([(1, 5, "u"), (2, None, "v"), (3, 9, "w")], "id int, x int, name string")
    c = Catalog({"t": t}, (), frozenset({"id"}))
    spec = QuerySpec(("t",), ("name",), (Pred("x", "<", 2),))
    assert floors(c, spec) == [None]
    assert [(r.d, r.i) for r in R.relax(c, spec, WhyNot((("w",),)))] == [(1, 1)]
    assert R.relax(c, spec, WhyNot((("v",),))) == []  # a null never passes


def test_keep_beats_tight(spark):
    t = spark.createDataFrame([(1, 5, 1, "u"), (2, 7, 9, "v")], "id int, x int, y int, name string")
    c = Catalog({"t": t}, (), frozenset({"id"}))
    spec = QuerySpec(("t",), ("name",), (Pred("x", "<=", 8), Pred("y", "<=", 3)))
    q = WhyNot((("v",),))
    assert R.relax(c, spec, q, R.Options(policy="tight"))[0].d == 2
    assert R.relax(c, spec, q)[0].d == 1


def test_edit_costs():
    def spec(n_rel, sels, joins=()):
        return QuerySpec(n_rel, ("a",), sels, joins)

    q = spec(("r",), (Pred("year", ">", 2000), Pred("pts", ">", 2300)))
    assert dissimilarity(q, spec(("r",), (Pred("year", ">=", 1965), Pred("pts", ">=", 2302)))) == 2
    full = tuple(Pred(f"x{k}", "<=", k) for k in range(4))
    assert dissimilarity(q, spec(("r",), (Pred("year", ">=", 1965), Pred("pts", ">=", 2302), *full))) == 14
    assert dissimilarity(q, spec(("r",), (Pred("pts", ">", 2345), *(Pred(f"x{k}", "<=", k) for k in range(5))))) == 17
    j = lambda a, k: JoinPred(f"{a}.k{k}", "=", f"m.k{k}")
    two = spec(("m", "old", "t"), tuple(Pred(f"old.x{k}", ">", k) for k in range(3)), tuple(j("old", k) for k in range(3)))
    new = spec(("m", "new", "t"), (), tuple(j("new", k) for k in range(3)))
    assert dissimilarity(two, new, cascade="charged") == 47


def test_parser_round_trip():
    text = "SELECT DISTINCT c_name FROM customer, orders WHERE o_custkey = c_custkey AND o_year > 1998 AND c_name <> 'x''y'"
    assert render_sql(to_spec(text)) == text
    a, b = to_spec("SELECT a FROM t WHERE x <= 1"), to_spec("SELECT a FROM t WHERE x <= 2")
    assert diff(a, b)["selections added"] == ["x <= 2"]
    with pytest.raises(ValueError):
        to_spec("SELECT a FROM t ORDER BY a")
