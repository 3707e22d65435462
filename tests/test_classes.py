"""A dependency's pairs counted as classes score as the pairs one by one do."""

import pytest
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from blameflow import experiments
from blameflow import workloads as w
from blameflow.operators.classes import error_scores
from blameflow.operators.detect import detect
from blameflow.operators.explain import scores_of
from blameflow.operators.repair import repair_cells
from blameflow.operators.rules import check, fd
from blameflow.operators.separate import global_split
from blameflow.plans.plan import Aggregate, Join, Project, Scan, compiled

NODE = Aggregate(
    Project(Join(Scan("o"), Scan("c"), "o_c = c_key"), {"day": "day", "kind": "concat(c_kind, o_kind)", "part": "o_key % 7", "price": "price"}),
    ("day", "kind", "part"),
    {"total": ("sum", "price")},
)
RULES = [fd("same", "day", "kind"), check("cap", "total", "<=", 12)]


@pytest.fixture(scope="module")
def tables(spark):
    """Customers under wrong and right rows of a day, three kinds, rows of several orders, and nulls on both sides."""
    o = spark.range(90).selectExpr("cast(id as string) tid", "id o_key", "id % 11 o_c", "if(id % 17 = 0, null, id div 30) day", "case when id % 13 = 3 then 'x' when id % 19 = 5 then 'y' when id % 23 = 7 then null else '' end o_kind", "id % 9 price")
    c = spark.range(11).selectExpr("cast(id as string) tid", "id c_key", "if(id = 4, 'b', 'a') c_kind")
    return {"o": o, "c": c}


def by_pairs(tables):
    report = compiled(NODE, tables)
    violations = detect(report, RULES)
    own = lambda r: violations.filter(F.col("rule") == r.name)
    errors = repair_cells(own(RULES[0]), "majority", report, RULES[0]).unionByName(repair_cells(own(RULES[1])))
    return scores_of(NODE, tables, RULES, errors, violations=violations), violations.select("vid").distinct().count()


def test_classes_score_as_pairs(spark, tables):
    (got, n), (want, m) = error_scores(NODE, tables, RULES), by_pairs(tables)
    key = ["source", "tid", "cs", "rs"]
    rows = lambda d, n: sorted((*r[:2], round(r[2], 9), *r[3:]) for r in d.groupBy(*key).agg(n.alias("n")).collect())
    assert n == m and rows(got, F.sum("n")) == rows(want, F.count(F.lit(1)))
    assert got.count() < want.count() and got.filter("n > 1").count() and got.filter("n = 1 and vid like 'same%'").count()
    for cost in (1.0, 4.0):
        picks = [sorted(map(tuple, global_split(d, cost, held).collect())) for d in (got, want) for held in (0, 1000)]
        assert picks[0] == picks[1] == picks[2] == picks[3] and picks[0]


def test_large_groups_form_no_pairs(spark):
    o = spark.range(40_000).selectExpr("cast(id as string) tid", "id o_key", "id o_c", "0 day", "if(id % 8 = 0, 'x', '') o_kind", "0 price")
    c = spark.range(40_000).selectExpr("cast(id as string) tid", "id c_key", "'a' c_kind")
    node = Aggregate(NODE.child, ("day", "kind", "part", "key"), NODE.aggs)
    node = Aggregate(Project(NODE.child.child, {**NODE.child.columns, "key": "o_key"}), node.keys, node.aggs)
    scores, n = error_scores(node, {"o": o, "c": c}, RULES[:1])
    row = scores.filter("source = 'o'").agg(F.count(F.lit(1)).alias("rows"), F.sum("n").alias("n")).first()
    assert n == row.n == 5_000 * 35_000 and row.rows == 5_000


def test_a_report_of_what_reaches_it_is_the_same(spark):
    t = w.tables(spark, "/root/testdata/sf0.001", "customer", "orders", "lineitem")
    near = experiments.reached(w.Q3, t)
    rows = lambda x: sorted(map(tuple, compiled(w.Q3, x).collect()))
    assert rows(near) == rows(t) and near["lineitem"].count() < t["lineitem"].count()
    assert sorted(r.tid for r in near["orders"].collect()) == sorted(r.tid for r in experiments._reach(w.Q3, t, "orders").collect())


def test_threads_need_no_active_session(spark, monkeypatch):
    monkeypatch.setattr(SparkSession, "getActiveSession", classmethod(lambda cls: None))
    assert experiments._each(lambda x: x + 1, [1, 2], True) == [2, 3]
