"""Plans, searches, value containment, loose groups, streams and files."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from missing_answers import workloads as W
from missing_answers.engine import MissingAnswerEngine
from missing_answers.operators import aggregate as A
from missing_answers.operators import schema_search as S
from missing_answers.operators.base import answers, is_refinement
from missing_answers.operators.evaluate import index_column
from missing_answers.operators.skyline import minimal, pareto, skyline
from missing_answers.plans.model import ANY, Agg, Cond, JoinPred, Pred, QuerySpec, Var, WhyNot
from missing_answers.queries import ORACLES, QUERIES
from missing_answers.sources.catalog import TABLES, Catalog, load, read_table, write_explanations

D = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def cat(spark):
    return load(spark, D)


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_index_search(spark):
    """The bisection agrees with counting, at, between and beyond the thresholds, strict or not."""
    rng = np.random.default_rng(3)
    for n in (1, 2, 3, 7, 8, 9, 100):
        values = sorted(set(rng.integers(-20, 20, n).tolist()))
        ts = sorted({(float(v), bool(s)) for v in values for s in rng.integers(0, 2, 2)}, key=lambda t: (t[0], not t[1]))
        x = [-100.0, *np.arange(-21, 21, 0.5).tolist(), 100.0, None]
        got = spark.createDataFrame([(v,) for v in x], "x double").select("x", index_column(F.col("x"), ts).alias("t")).collect()
        for r in got:
            assert r.t == (None if r.x is None else sum(r.x > v or (strict and r.x == v) for v, strict in ts))


def test_minimal_against_all_pairs():
    rng = np.random.default_rng(5)
    for n, m in ((1, 2), (50, 2), (700, 3), (900, 4)):
        p = rng.integers(0, 30, (n, m)).astype(float)
        got = {tuple(x) for x in p[minimal(p, block=64)]}
        assert got == {tuple(x) for x in p if not ((p <= x).all(1) & (p < x).any(1)).any()}
    points = [(float(rng.integers(0, 9)), int(rng.integers(0, 9))) for _ in range(60)]
    beaten = lambda d, i: any(e <= d and j <= i and (e < d or j < i) for e, j in points)
    assert pareto(points) == [k for k, p in enumerate(points) if not beaten(*p)]


def test_global_skyline_prunes_in_all_tasks_first(cat):
    rows = cat.tables["lineitem"].select("l_quantity", "l_extendedprice", "l_discount").repartition(4)
    df = skyline(rows, rows.columns, mode="local_global")
    text = plan_of(df)
    assert text.count("MapInArrow") == 2 and "Exchange SinglePartition" in text.split("MapInArrow")[1]
    literal = skyline(rows.where("l_discount < 0.01 AND l_quantity < 3"), rows.columns, mode="anti")
    fast = skyline(rows.where("l_discount < 0.01 AND l_quantity < 3"), rows.columns, mode="local_global")
    assert sorted(map(tuple, fast.collect())) == sorted(map(tuple, literal.collect()))


def test_answers_read_what_they_need(cat):
    text = answers(cat, W.W1[0])._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in text and "o_orderpriority" not in text and "c_mktsegment" not in text


def tiny(spark):
    people = spark.createDataFrame([(k, f"n{k}") for k in range(6)], "pid int, pname string")
    facts = [(0, 10.0, 1), (0, 10.0, 9), (1, 4.0, 2), (1, 6.0, 8), (2, 7.0, 9), (3, 2.0, 3), (4, 9.0, 5)]
    facts = spark.createDataFrame(facts, "fid int, amount double, day int")
    return Catalog({"people": people, "facts": facts}, (("facts", "fid", "people", "pid"),), frozenset(("pid", "fid")))


SPEC = QuerySpec(("people", "facts"), ("pname",), (Pred("day", "<=", 4),), (JoinPred("fid", "=", "pid"),), Agg("avg", "amount"))


def test_values_may_stay_though_rows_come_in(spark):
    """n0 has 10 on day 1 and on day 9: its average stays when day 9 comes in, which the ban on rows forbids."""
    cat = tiny(spark)
    q = WhyNot((("n2", Var("x")),), (Cond(Var("x"), ">", 5),))
    assert A.explain_agg(cat, SPEC, q, A.AggOptions(containment="rows")) == []
    only = QuerySpec(SPEC.relations, SPEC.projection, (Pred("day", "<=", 1),), SPEC.joins, SPEC.aggregate)
    found = A.explain_agg(cat, only, q, A.AggOptions(containment="values"))
    assert found and all(is_refinement(cat, r.spec, only, q)[0] for r in found)


def test_loose_groups_are_all_asked(spark):
    cat = tiny(spark)
    count = QuerySpec(SPEC.relations, SPEC.projection, SPEC.selections, SPEC.joins, Agg("count", "amount"))
    got = MissingAnswerEngine(spark, cat).explain(count, WhyNot(((ANY, Var("x")),), (Cond(Var("x"), ">=", 1),)), stage="relax")
    assert got.stats["questions"] == 5 and got.found


def test_grouped_question_in_another_schema(spark):
    """n5 has no fact: only the schema with the other table can show it, and its constants move there."""
    cat = tiny(spark)
    more = spark.createDataFrame([(k, float(k), k) for k in range(6)], "oid int, price double, hour int")
    cat = Catalog({**cat.tables, "others": more}, (*cat.edges, ("others", "oid", "people", "pid")), frozenset(("pid", "fid", "oid")))
    spec = QuerySpec(("people", "facts"), ("pname",), (), (JoinPred("fid", "=", "pid"),), Agg("count", "pid"))
    spec = QuerySpec(spec.relations, spec.projection, (Pred("day", "<=", 0),), spec.joins, spec.aggregate)
    q = WhyNot((("n5", Var("x")),), (Cond(Var("x"), ">=", 1),))
    found = S.search_grouped(cat, spec, q, S.SchemaOptions(max_moves=2))
    assert found and all(is_refinement(cat, r.spec, spec, q)[0] for r in found)


def test_a_search_that_is_cut_says_so(cat):
    q = WhyNot((("nobody",),))
    with pytest.raises(S.SearchLimit, match="max_schemas"):
        S.search(cat, W.W1[0], q, S.SchemaOptions(max_schemas=2))


def test_fitted_constants(spark, cat):
    assert W.fitted(cat, "w1") == W.W1
    other = load(spark, "/root/testdata/sf0.001")
    for name in ("w1", "w6", "w7", "w3", "w5"):
        spec, q = W.fitted(other, name)
        held = {r[0] for r in answers(other, spec).collect()}
        assert 0 < len(held) <= W.FITTED[name][1] and not held & {t[0] for t in q.tuples}


def test_explanations_as_files(spark, cat, tmp_path):
    got = MissingAnswerEngine(spark, cat).explain(*W.W6).refinements
    write_explanations(got, f"{tmp_path}/out")
    back = read_table(spark, f"{tmp_path}/out")
    assert sorted(back.select(got.columns).collect()) == sorted(got.collect())
    got.coalesce(1).write.json(f"{tmp_path}/json")
    assert read_table(spark, f"{tmp_path}/json", "json", "cand_id int, sql string").count() == got.count()
    with pytest.raises(ValueError, match="schema"):
        read_table(spark, f"{tmp_path}/json", "json")


def same_as_sql(spark, folder, name):
    """Whether a query's rows on a folder are those of its SQL."""
    duckdb = pytest.importorskip("duckdb")
    con = duckdb.connect()
    for t in (*TABLES, "documents", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{folder}/{t}.parquet')")
    rows = lambda found: sorted(tuple(round(float(x), 6) if isinstance(x, (int, float)) else x for x in r) for r in found)
    return rows(QUERIES[name](spark, folder).collect()) == rows(con.execute(ORACLES[name]).fetchall())


@pytest.mark.parametrize("name", ["canonical_w3", "canonical_w3s", "canonical_w4", "ablation_table", "comparison_table", "cost_table"])
def test_questions_stay_on_larger_tables(spark, name):
    assert same_as_sql(spark, "/root/testdata/sf0.1", name)


@pytest.mark.parametrize("name", ["canonical_w3s", "ablation_table", "grid_w3s", "anchored_w3s"])
def test_sums_out_of_reach(spark, tmp_path, name):
    """On tables where all orders of the customer asked for come to less than K."""
    from pathlib import Path

    duckdb = pytest.importorskip("duckdb")
    base = "/root/testdata/sf0.001" if name == "ablation_table" else "/root/testdata/sf0.01"
    for f in Path(base).glob("*.parquet"):
        if f.stem not in ("orders", "customer"):
            (tmp_path / f.name).symlink_to(f)
    who = "CASE c_custkey WHEN 9 THEN 'Customer#000000609' WHEN 609 THEN 'Customer#000000009' ELSE c_name END"
    duckdb.execute(f"COPY (SELECT * REPLACE ({who} AS c_name) FROM '{base}/customer.parquet') TO '{tmp_path}/customer.parquet'")
    price = "CASE WHEN o_custkey = 9 THEN o_totalprice / 100 ELSE o_totalprice END"
    duckdb.execute(f"COPY (SELECT * REPLACE ({price} AS o_totalprice) FROM '{base}/orders.parquet') TO '{tmp_path}/orders.parquet'")
    assert same_as_sql(spark, str(tmp_path), name)


def test_sql_text_asks_for_what_the_answer_lacks(spark, tmp_path):
    """On tables where the suppliers that the workload names are in the answer already."""
    from pathlib import Path

    for f in Path("/root/testdata/sf0.1").glob("*.parquet"):
        if f.stem != "supplier":
            (tmp_path / f.name).symlink_to(f)
    rich = F.when(F.col("s_name").isin("Supplier#000000011", "Supplier#000000037"), 9000.0 + F.col("s_suppkey")).otherwise(F.col("s_acctbal"))
    rows = spark.read.parquet("/root/testdata/sf0.1/supplier.parquet").withColumn("s_acctbal", rich)
    rows.withColumn("s_nationkey", F.lit(0)).write.parquet(str(tmp_path / "supplier.parquet"))
    got = QUERIES["explain_sql_text"](spark, str(tmp_path)).collect()
    assert got and all(r["valid"] for r in got)


@pytest.mark.parametrize("sf", ["0.001", "0.01"])
def test_schemas_read_the_tables(spark, sf):
    assert same_as_sql(spark, f"/root/testdata/sf{sf}", "schemas_w2")


def test_tree_histograms_are_counted_in_tasks(spark):
    from missing_answers.operators.tree import _counted

    values = [1.0, 2.0, 2.0, 3.5, None, float("nan"), -0.0, 0.0, 7.0]
    rows = [(k % 2, x, None if k == 3 else k) for k, x in enumerate(values)]
    edges = {"x": [0.0, 2.0, 7.0], "z": [2, 5]}
    want = {f"{s}{k}": {} for k in (0, 1) for s in ("lt", "le")} | {"all": {(0, 0): 5, (0, 1): 4}}
    for label, *cells in rows:
        for k, x in enumerate(cells):
            for side, inside in (("lt", lambda e: e < x or x != x), ("le", lambda e: e <= x or x != x)):
                if x is not None:
                    at = (sum(map(inside, edges["xz"[k]])), label)
                    want[f"{side}{k}"][at] = want[f"{side}{k}"].get(at, 0) + 1
    df = spark.createDataFrame(rows, "label int, x double, z int").repartition(3)
    assert _counted(df, edges) == want
    assert _counted(df.where("false"), edges) == {n: {} for n in want}


def test_tree_levels_take_one_count(spark):
    """The answers that each edge keeps are counted along with the histogram of all rows."""
    from missing_answers.operators import tree as T

    rows = [(f"n{k % 4}", float(k % 7), None if k % 5 == 0 else k, int(k % 4 < 2)) for k in range(40)] + [("n0", float("nan"), 3, 1)]
    df = spark.createDataFrame(rows, "name string, x double, z int, label int").repartition(3)
    edges = {"x": [1.0, 4.0], "z": [2, 20, 37]}
    got = T._counted(df, edges, ["name"])
    assert {k: v for k, v in got.items() if not k.startswith("cover_")} == T._counted(df, edges)
    assert got["cover_all"] == {(0, 1): 2}
    for k, a in enumerate("xz"):
        for side, pick, inside in (("lt", min, lambda e, v: e < v or v != v), ("le", max, lambda e, v: e <= v or v != v)):
            want = {}
            for n in ("n0", "n1"):  # NaN is the largest number
                values = [r["xz".index(a) + 1] for r in rows if r[0] == n and r[3] and r["xz".index(a) + 1] is not None]
                end = pick(values, key=lambda v: (v != v, v))
                at = (sum(inside(e, end) for e in edges[a]), 1)
                want[at] = want.get(at, 0) + 1
            assert got[f"cover_{side}{k}"] == want


def test_quality_table_compares_several_workloads_at_once(spark, monkeypatch):
    from threading import Barrier

    both = Barrier(2, timeout=60)

    def compare(self, spec, q):
        both.wait()
        return self.spark.createDataFrame([("relax", 1.0, 0, 0.5, 1)], "method string, d double, i long, seconds double, refined int")

    monkeypatch.setattr(MissingAnswerEngine, "compare", compare)
    got = QUERIES["quality_table"](spark, "/root/testdata/sf0.001")
    assert [r["workload"] for r in got.collect()] == [*W.SPJ, *W.SPJA] and got.columns == ["method", "d", "i", "refined", "workload"]
