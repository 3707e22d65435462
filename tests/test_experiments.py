"""The behaviour of the experiments on the smallest tables: who wins, and what is recovered."""

import pytest
from pyspark.sql import functions as F

from blameflow import experiments
from blameflow import workloads as w
from blameflow.catalog import QUERIES
from blameflow.operators.lineage import trace
from blameflow.operators.separate import pair_distance, separation_gain
from blameflow.plans.plan import Project, Scan, UnionAll, compiled

D = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name, rate", [("cap", 0.06), ("household", 0.1), ("both", 0.03)])
def test_global_is_the_most_precise(spark, name, rate):
    r = {x["splitter"]: x for x in experiments.run(spark, D, experiments.SCENARIOS[name], rate)}
    precision = lambda x: x["error"]["precision"] or 0
    assert precision(r["global"]) == max(map(precision, r.values()))
    assert r["all"]["error"]["recall"] == max(x["error"]["recall"] for x in r.values())
    assert r["global"]["size"] <= r["all"]["size"]


@pytest.mark.parametrize("key", ["case_hours", "case_days", "case_sensors"])
def test_the_planted_cause_alone_is_found(spark, key):
    assert [x.accepted for x in QUERIES[key](spark, D).collect()] == [True]


def test_the_classifier_baseline_names_the_same_sensor(spark):
    assert experiments.sensor_trace(spark, D).orderBy(F.col("flips").desc()).first().input == "x1"


@pytest.mark.parametrize("name", ["hours", "days"])
def test_influence_agrees_with_the_explanation(spark, name):
    best = experiments.case_influence(spark, D, name).orderBy(F.col("influence").desc(), "n_pred", "text").first().text
    assert best == experiments.explain_case(spark, D, name, "source_violations").first().text


def test_repaired_errors_explain_better_than_violations(spark):
    p = {r["mode"]: r.precision for r in QUERIES["case_quotes_precision"](spark, D).collect()}
    assert p["target_errors"] == p["source_errors"] == 1 > max(p["target_violations"], p["source_violations"])


def test_players_are_hard_in_all_modes(spark):
    p = {r["mode"]: r.precision for r in QUERIES["case_players_precision"](spark, D).collect()}
    assert max(p.values()) < 1 and p["target_errors"] >= p["target_violations"] and p["source_errors"] >= p["source_violations"]


def test_rows_of_union_branches_have_their_own_ids(spark):
    t = w.site_tables(spark, D)
    r = compiled(w.SITES, t)
    assert r.count() == r.select("tid").distinct().count() == 6 * t["site1"].count()
    one = Scan("site1")
    twice = UnionAll((Project(one, {"k": "c_custkey"}), UnionAll((Project(one, {"k": "c_custkey"}), Project(one, {"k": "c_custkey"})))))
    r = compiled(twice, t)
    assert r.count() == r.select("tid").distinct().count() == 3 * t["site1"].count()
    keys = r.filter("k = 7").select("tid")
    assert keys.count() == 3 and [x.tid for x in trace(twice, t, keys)["site1"].collect()] == ["7"]


def test_an_empty_ground_induces_outside_it_only(spark):
    from blameflow.operators.induce import choose

    t = w.site_tables(spark, D)["site1"]
    assert choose(t, [], 4, 0.5).count() == 2


def test_distances_add_up_to_the_gain(spark):
    s = spark.createDataFrame([("s", "v", f"t{i}", c) for i, c in enumerate((0.9, 0.7, 0.2))], "source string, vid string, tid string, c double")
    apart = pair_distance(s).agg(F.sum("distance")).first()[0]
    gain = separation_gain(s).agg(F.max_by("gain", "k")).first()[0]
    assert apart == pytest.approx(1.4) and gain == pytest.approx(1.8 - apart)


def test_cover_on_the_driver_equals_rounds_of_jobs(spark):
    from blameflow.operators.mine import explain_greedy

    rows = spark.range(120).selectExpr("cast(id as string) tid", "id % 3 a", "id % 5 b", "if(id % 7 = 0, null, id % 4) c")
    bad = rows.filter("(a = 1 and b = 2) or c = 3 and b = 1")
    here, there = (explain_greedy(rows, bad, ["a", "b", "c"], held=m).collect() for m in (10_000, 0))
    assert here == there and len(here) > 1


def test_the_modes_share_what_they_have_in_common(spark, monkeypatch):
    from blameflow.operators import explain as e

    calls = []
    real = e.removal_scores
    monkeypatch.setattr(e, "removal_scores", lambda *a: calls.append("removal") or real(*a))
    s = experiments.case_hours(spark, D)
    monkeypatch.setitem(experiments.CASES, "hours", lambda *_: s)
    monkeypatch.setitem(experiments.TARGETS, "hours", (["hour"], []))
    rows = {r["mode"]: r for r in experiments.case_precision(spark, D, "hours").collect()}
    assert calls == ["removal"] and len(rows) == 4 and rows["source_violations"].precision == 1
