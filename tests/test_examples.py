
import pytest
from pyspark.sql import functions as F

from blameflow.operators import contribution, mine, separate
from blameflow.operators.detect import detect, holds, holds_all
from blameflow.operators.explain import explain, scores_of
from blameflow.operators.lineage import problem_keys, trace
from blameflow.operators.removal import removal_by_rerun, removal_scores
from blameflow.operators.repair import repair_cells
from blameflow.operators.rules import DenialRule, check, inverse_predicates, validate
from blameflow.plans.plan import Aggregate, Join, Project, Scan, Select, compiled, push_rule

PLAN = Aggregate(Join(Scan("employee"), Scan("shop"), "sid"), ("sid", "size", "grd"), {"pay": ("avg", "sal"), "staff": ("count", "eid")})
PAY = DenialRule("pay", [("t1.sid", "=", "t2.sid"), ("t1.grd", "=", 2), ("t2.grd", "=", 1), ("t1.pay", "<", "t2.pay")], 2)
SIZE = DenialRule("size", [("t1.size", ">", "t2.size"), ("t1.staff", "<", "t2.staff"), ("t1.grd", "=", 1), ("t2.grd", "=", 1)], 2)


@pytest.fixture(scope="module")
def tables(spark):
    people = [
        ("t1", "e4", "S", 91.0, 1, "A", 2012), ("t2", "e5", "D", 99.0, 2, "A", 2012), ("t3", "e7", "S", 93.0, 1, "A", 2012), ("t4", "e8", "S", 116.0, 1, "A", 2012),
        ("t5", "e11", "R", 89.0, 1, "B", 2012), ("t6", "e13", "R", 94.0, 2, "B", 2012), ("t7", "e14", "E", 91.0, 1, "B", 2012), ("t8", "e18", "D", 98.0, 2, "B", 2012),
        ("t9", "e19", "R", 94.0, 2, "C", 2011), ("t10", "e20", "E", 116.0, 2, "C", 2011),
    ]
    shops = [("t11", "A", 46, "NY"), ("t12", "B", 62, "NY"), ("t13", "C", 35, "CA")]
    return {
        "employee": spark.createDataFrame(people, "tid string, eid string, dept string, sal double, grd int, sid string, joinyr int"),
        "shop": spark.createDataFrame(shops, "tid string, sid string, size int, state string"),
    }


def short(vid):
    return vid.split("#")[0]


def test_report_and_violations(tables):
    r = {(x.sid, x.grd): (x.pay, x.staff) for x in compiled(PLAN, tables).collect()}
    assert r == {("A", 2): (99, 1), ("A", 1): (100, 3), ("B", 2): (96, 2), ("B", 1): (90, 2), ("C", 2): (105, 2)}
    v = detect(compiled(PLAN, tables), [PAY, SIZE])
    assert {x.vid for x in v.collect()} == {"pay#A|46|2#A|46|1", "size#B|62|1#A|46|1"}
    assert not holds(compiled(PLAN, tables), PAY) and not holds_all(compiled(PLAN, tables), [PAY])
    assert holds(compiled(PLAN, tables), check("x", "staff", ">", 0))
    plain = {x.vid for x in detect(compiled(PLAN, tables), [SIZE], "plain").collect()}
    assert plain == {"size#B|62|1#A|46|1"}


def test_printed_form_of_the_size_rule(tables, spark):
    printed = DenialRule("size", [("t1.size", ">", "t2.size"), ("t1.staff", "<", "t2.staff")], 2)
    rows = [("a", 46, 1), ("b", 46, 3), ("c", 62, 2), ("d", 62, 2), ("e", 35, 2), ("f", 38, 2)]
    report = spark.createDataFrame(rows, "tid string, size int, staff int")
    assert {x.vid for x in detect(report, [printed]).collect()} == {"size#a#e", "size#a#f", "size#c#b", "size#d#b"}


def test_lineage(tables):
    keys = problem_keys(detect(compiled(PLAN, tables), [PAY, SIZE]))
    found = {k: {x.tid for x in d.collect()} for k, d in trace(PLAN, tables, keys).items()}
    assert found == {"employee": {"t1", "t2", "t3", "t4", "t5", "t7"}, "shop": {"t11", "t12"}}


def test_cell_scores(tables):
    cells = contribution.contribution_scores(PLAN, tables, detect(compiled(PLAN, tables), [PAY, SIZE]))
    got = {(short(x.vid), x.tid, x.att): round(x.cs, 4) for x in cells.collect()}
    for t, sal in (("t1", 91), ("t3", 93), ("t4", 116)):
        assert got["pay", t, "sid"] == got["pay", t, "grd"] == round(1 / 3, 4)
        assert got["pay", t, "sal"] == round(sal / 300, 4)
        assert got["size", t, "eid"] == got["size", t, "grd"] == round(1 / 3, 4)
    assert (got["pay", "t2", "sid"], got["pay", "t2", "grd"], got["pay", "t2", "sal"]) == (1, 1, 0)
    assert got["size", "t5", "eid"] == got["size", "t7", "grd"] == 0.5
    assert got["pay", "t11", "sid"] == 2 and got["size", "t11", "size"] == 1 and got["size", "t12", "size"] == 1


def test_tuple_removal_and_combined_scores(tables):
    s = scores_of(PLAN, tables, [PAY, SIZE]).collect()
    got = {(short(x.vid), x.tid): (round(x.cs, 4), x.rs, round(x.c, 4)) for x in s if x.source == "employee"}
    assert got == {
        ("pay", "t1"): (0.97, 0, 0.97), ("pay", "t2"): (2.0, 1, 3.0), ("pay", "t3"): (0.9767, 0, 0.9767), ("pay", "t4"): (1.0533, 1, 2.0533),
        ("size", "t1"): (0.6667, 1, 1.6667), ("size", "t3"): (0.6667, 1, 1.6667), ("size", "t4"): (0.6667, 1, 1.6667), ("size", "t5"): (1.0, 0, 1.0), ("size", "t7"): (1.0, 0, 1.0),
    }
    shop = {(short(x.vid), x.tid): x.rs for x in s if x.source == "shop"}
    assert shop == {("pay", "t11"): 1, ("size", "t11"): 1, ("size", "t12"): 1}


def test_removal_equals_running_again(tables):
    fast = {}
    for x in removal_scores(PLAN, tables, [PAY, SIZE]).filter("source = 'employee' and rs = 1").collect():
        fast.setdefault(x.tid, set()).add(x.vid)
    slow = removal_by_rerun(PLAN, tables, [PAY, SIZE], "employee", [f"t{k}" for k in range(1, 9)])
    assert fast == {t: v for t, v in slow.items() if v}


def test_splitters(tables):
    s = scores_of(PLAN, tables, [PAY, SIZE]).filter("source = 'employee'")
    ids = lambda d: {x.tid for x in d.collect()}
    assert ids(separate.local_split(s)) == {"t1", "t2", "t3", "t4"}
    assert ids(separate.global_split(s)) == {"t4"}
    assert ids(separate.split_top(s)) == {"t2", "t1", "t3", "t4"}
    gains = {x.tid: round(x.gain, 4) for x in separate.marginal_gains(s).collect()}
    assert gains == {"t4": 2.72, "t2": 2.0, "t3": 1.6433, "t1": 1.6367, "t5": 0.0, "t7": 0.0}


def test_errors_first(tables):
    v = detect(compiled(PLAN, tables), [PAY, SIZE])
    e = repair_cells(v)
    assert {(x.tid, x.att) for x in e.collect()} == {("A|46|1", "grd")}
    s = scores_of(PLAN, tables, [PAY, SIZE], e).filter("source = 'employee'")
    got = {(short(x.vid), x.tid): round(x.c, 4) for x in s.collect()}
    assert got["pay", "t4"] == got["size", "t4"] == got["size", "t1"] == 1.3333 and got["pay", "t1"] == got["pay", "t3"] == 0.3333
    assert {x.tid for x in separate.global_split(s).collect()} == {"t4"}


def test_explanations(tables):
    people = tables["employee"].select("tid", "eid", "dept", "sal", "grd", "sid", "joinyr")
    some = lambda *t: people.filter(F.col("tid").isin(*t))
    attrs = ["eid", "dept", "sal", "grd", "sid", "joinyr"]
    best = lambda e, lam, a=attrs: [(x.text, round(x.cost, 4), x.clean) for x in mine.explain_greedy(people, e, a, lam).collect()]
    assert best(some("t1", "t3", "t4"), 0.3) == [("dept=S", 0.0, 0)]
    assert best(some("t4"), 0.1) == [("eid=e8", 0.0, 0)]
    assert best(some("t1", "t3", "t4", "t7"), 0.4) == [("grd=1", 0.1, 1)]
    assert best(some("t1", "t3", "t4", "t7"), 1.0) == [("grd=1", 0.25, 1)]
    assert best(some("t1", "t2", "t3", "t4"), 0.4) == [("sid=A", 0.0, 0)]
    assert best(some(*(f"t{k}" for k in range(1, 9))), 0.5) == [("joinyr=2012", 0.0, 0)]
    assert mine.candidates(some("t1", "t3", "t4", "t7"), attrs).count() == 215
    assert mine.explain_exact(people, some("t1", "t3", "t4"), ["dept", "sal"]) == ["dept=S"]
    assert mine.explain_exact(people, some("t1", "t3", "t4", "t7"), ["grd"]) is None
    assert mine.explain_optimal(people, some("t1", "t3", "t4", "t7"), ["grd", "dept"], 0.4) == ["grd=1"]


def test_four_modes(tables):
    attrs = {"employee": ["dept", "grd", "eid"]}
    out = explain(PLAN, tables, [PAY, SIZE], "source_violations", "global", attrs)
    assert [x.text for x in out["employee"].collect()] == ["eid=e8"]
    out = explain(PLAN, tables, [PAY, SIZE], "source_errors", "global", attrs)
    assert [x.text for x in out["employee"].collect()] == ["eid=e8"]
    out = explain(PLAN, tables, [PAY, SIZE], "target_errors", attrs=["sid", "grd"])
    assert [x.text for x in out["report"].collect()] == ["grd=1 & sid=A"]
    assert explain(PLAN, tables, [PAY, SIZE], "target_violations", attrs=["sid", "grd"])["report"].count() >= 1
    with pytest.raises(ValueError):
        explain(PLAN, tables, [PAY], "other")


def test_no_single_shift_cures_the_mean(spark):
    rows = [("t1", 1, 22.0), ("t2", 1, 21.0), ("t3", 2, 30.0), ("t4", 2, 31.0), ("t5", 1, 20.0), ("t6", 1, 25.0), ("t7", 1, 27.0), ("t8", 2, 40.0), ("t9", 2, 26.0)]
    t = {"shift": spark.createDataFrame(rows, "tid string, day int, hours double")}
    plan = Aggregate(Scan("shift"), ("day",), {"mean": ("avg", "hours")})
    rule = check("mean", "mean", ">=", 25.0)
    s = scores_of(plan, t, [rule]).collect()
    assert {x.tid for x in s} == {"t1", "t2", "t5", "t6", "t7"} and all(x.rs == 0 for x in s)
    assert {x.tid: round(x.cs, 4) for x in s}["t7"] == round(1 - 27 / 115, 4)


def test_pushing_a_rule_to_its_source():
    plan = Project(Select(Scan("employee"), "sal > 0"), {"pay": "sal", "who": "eid"})
    assert push_rule(check("r", "pay", "<=", 100), plan) == ("employee", DenialRule("r", [("t1.sal", ">", 100)]), "(sal > 0)")
    assert push_rule(check("r", "pay", "<=", 100), PLAN) is None
    assert inverse_predicates(check("r", "pay", "<=", 100)) == [("t1.pay", "<=", 100)]


def test_unknown_columns_fail_early(tables):
    with pytest.raises(ValueError):
        validate(check("r", "nothing", "<", 1), tables["employee"].schema)
