"""A dependency's violations scored by rows split as the pairs one by one do."""

import pytest
from pyspark.sql import functions as F

from blameflow import experiments
from blameflow.operators.detect import on_report
from blameflow.operators.explain import SPLITTERS, scores_of
from blameflow.operators.pairs import find, global_rows, scored, violation_scores
from blameflow.operators.rules import check, fd
from blameflow.operators.state import cut
from blameflow.plans.plan import Aggregate, Join, Project, Scan, Settled

NODE = Aggregate(
    Project(Join(Join(Scan("o"), Scan("c"), "o_c = c_key"), Scan("l"), "l_o = o_key"), {"day": "day", "kind": "kind", "part": "o_key", "price": "price"}),
    ("day", "kind", "part"),
    {"total": ("sum", "price")},
)
RULES = [fd("same", "day", "kind"), check("cap", "total", "<=", 12)]


@pytest.fixture(scope="module")
def tables(spark):
    o = spark.range(90).selectExpr("cast(id as string) tid", "id o_key", "id % 7 o_c", "if(id % 17 = 0, null, id div 30) day", "case when id % 13 = 3 then 'x' when id % 19 = 5 then 'y' when id % 23 = 7 then null else '' end kind")
    c = spark.range(7).selectExpr("cast(id as string) tid", "id c_key")
    lines = spark.range(200).selectExpr("cast(id as string) tid", "(id * 7) % 113 l_o", "id % 9 price")
    return Settled(NODE, {"o": o, "c": c, "l": lines}, cut)


def test_rows_split_as_pairs(spark, tables):
    ids = lambda d: sorted((r.source, r.tid) for r in d.select("source", "tid").distinct().collect())
    old = cut(scores_of(NODE, tables, RULES).filter("source <> 'c'"))
    found = find(NODE, tables, RULES, {"o", "l"})
    new = scored(NODE, tables, found, sources={"o", "l"})
    assert len(found.rows) == 1 and [r.name for r in found.rules] == ["cap"]
    assert new.total == on_report(NODE, tables, RULES).select("vid").distinct().count()
    for name in SPLITTERS:
        assert ids(new.split(name)) == ids(SPLITTERS[name](old, 1.0)) != []
    picked = ids(SPLITTERS["global"](old, 6.0))
    assert ids(global_rows(new, 6.0, 0)) == ids(global_rows(new, 6.0)) == picked != ids(SPLITTERS["global"](old, 1.0))


def test_tuples_under_two_rows_of_a_violation_form_pairs(spark, tables):
    assert find(NODE, tables, RULES, {"c"}).rows == []


def test_large_groups_form_no_pairs_of_violations(spark):
    o = spark.range(40_000).selectExpr("cast(id as string) tid", "0 day", "if(id % 8 = 0, 'x', '') kind")
    node = Project(Scan("o"), {"day": "day", "kind": "kind"})
    s = violation_scores(node, {"o": o}, RULES[:1])
    assert s.total == 5_000 * 35_000 and s.members.count() == 40_000
    assert s.split("global").filter("tid % 8 = 0").count() == s.split("global").count() == 5_000


def test_modes_of_repeated_names_form_no_pairs(spark, monkeypatch):
    s = experiments.case_players(spark, "/root/testdata/sf0.001")
    s.tables = {k: cut(v.withColumn("name", F.lit("one"))) for k, v in s.tables.items()}
    monkeypatch.setitem(experiments.CASES, "players", lambda *_: s)
    monkeypatch.setattr("blameflow.operators.detect._long", lambda *_: pytest.fail("pairs"))
    rows = experiments.case_precision(spark, "/root/testdata/sf0.001", "players").collect()
    assert len(rows) == 4 and all(r.queries for r in rows)
