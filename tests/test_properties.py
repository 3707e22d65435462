import random

import pytest

from blameflow.operators import separate
from blameflow.operators.baselines import removal_subsets_exact
from blameflow.operators.metrics import error_quality

SIX = [("s1", 0.67), ("s2", 0.54), ("s3", 0.47), ("s4", 0.08), ("s5", 0.06), ("s6", 0.05)]


def frame(spark, rows):
    return spark.createDataFrame([("s", v, t, float(c)) for v, t, c in rows], "source string, vid string, tid string, c double")


def test_prefix_gain(spark):
    rows = separate.separation_gain(frame(spark, [("v", t, c) for t, c in SIX])).orderBy("k").collect()
    assert [round(r.gain, 2) for r in rows] == [0.67, 1.08, 1.28, -0.08, -1.54, -3.06]
    assert {r.tid for r in separate.local_split(frame(spark, [("v", t, c) for t, c in SIX])).collect()} == {"s1", "s2", "s3"}


def test_facility_costs(spark):
    rows = [("v1", "s1", 0.8), ("v1", "s2", 0.1), ("v2", "s2", 0.0), ("v1", "s3", 0.1), ("v2", "s3", 0.5), ("v2", "s4", 0.5)]
    s = frame(spark, rows)
    assert separate.global_split(s, 1.0).count() == 0
    assert {r.tid for r in separate.global_split(s, 0.4).collect()} == {"s1", "s3"}


@pytest.mark.parametrize("seed", range(4))
def test_rounds_equal_one_at_a_time(spark, seed):
    rng = random.Random(seed)
    rows = [(f"v{v}", f"t{t}", round(rng.random() * 2, 3)) for v in range(5) for t in rng.sample(range(9), 4)]
    left, u, chosen = {t for _, t, _ in rows}, {}, set()
    while True:
        gain = {t: sum(max(c - u.get(v, 0), 0) for v, x, c in rows if x == t) - 1 for t in left}
        total = {t: sum(c for _, x, c in rows if x == t) for t in left}
        best = min((t for t in left if gain[t] > 1e-9), key=lambda t: (-round(gain[t], 9), -round(total[t], 9), t), default=None)
        if best is None:
            break
        chosen.add(best)
        left.discard(best)
        for v, t, c in rows:
            if t == best:
                u[v] = max(u.get(v, 0), c)
    s = frame(spark, rows)
    assert {r.tid for r in separate.global_split(s).collect()} == chosen
    exact, value = separate.global_split_exact(rows)
    got = separate.facility_objective(s, separate.global_split(s)).first()[0]
    assert got <= value + 1e-9


def test_local_prefix_is_at_most_the_best_set():
    rng = random.Random(1)
    for _ in range(50):
        s = {f"t{k}": rng.random() for k in range(6)}
        v = sorted(s.values(), reverse=True)
        gains = [sum((i + 1) * c - sum(v[:i]) for i, c in enumerate(v[:k])) for k in range(1, 7)]
        best = separate.local_split_exact(s)
        w = sorted((s[t] for t in best), reverse=True)
        assert sum((i + 1) * c - sum(w[:i]) for i, c in enumerate(w)) >= max(gains) - 1e-9


def test_subsets_that_cure():
    v = {"t1": 22, "t2": 21, "t5": 20, "t6": 25, "t7": 27}
    cures = lambda left: sum(left.values()) / len(left) >= 25 if left else True
    got = removal_subsets_exact(v, cures, 3)
    assert all(len(s) >= 3 for s in got)


def test_empty_found_has_no_precision(spark):
    none = spark.createDataFrame([], "tid string")
    r = error_quality(none, spark.createDataFrame([("a",)], "tid string")).first()
    assert r.precision is None and r.f == 0


def test_order_pairs_cover_every_supplier(spark):
    from blameflow.catalog import INEQ, QUERIES
    from blameflow.operators.detect import matches
    from blameflow.operators.rules import DenialRule
    from blameflow.sources.tables import load

    d = "/root/testdata/sf0.01"
    rows = spark.read.parquet(f"{d}/supplier.parquet").collect()
    want = {(a.s_suppkey, b.s_suppkey) for a in rows for b in rows if a.s_acctbal < b.s_acctbal and a.s_nationkey > b.s_nationkey}
    got = [(r.a, r.b) for r in QUERIES["detect_ineq_pairs"](spark, d).collect()]
    assert len(got) == len(want) and set(got) == want
    plan = matches(load(spark, d, "supplier"), INEQ)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    t = spark.createDataFrame([(str(k), k % 7, float(k * k % 11), None if k % 5 == 0 else k % 3) for k in range(40)], "tid string, x int, y double, z int")
    held = t.collect()
    for a, op, b in (("x", "<", "y"), ("x", ">=", "z"), ("z", "<=", "y"), ("y", ">", "y")):
        fits = {"<": lambda u, v: u < v, ">=": lambda u, v: u >= v, "<=": lambda u, v: u <= v, ">": lambda u, v: u > v}[op]
        rule = DenialRule("r", [(f"t1.{a}", op, f"t2.{b}")], 2)
        found = [(r[0], r[1]) for r in matches(t, rule).select("t1.tid", "t2.tid").toDF("a", "b").collect()]
        assert len(found) == len(set(found)) and set(found) == {(u.tid, v.tid) for u in held for v in held if u.tid != v.tid and u[a] is not None and v[b] is not None and fits(u[a], v[b])}


def test_exact_explanations_take_as_many_queries_as_needed(spark):
    from blameflow.operators import mine

    rows = spark.range(40).selectExpr("cast(id as string) tid", "id a")
    assert sorted(mine.explain_exact(rows, rows.filter("a < 17"), ["a"])) == sorted(f"a={k}" for k in range(17))
    assert len(mine.explain_optimal(rows, rows.filter("a < 17"), ["a"], 1.0)) == 17


def test_least_cover_equals_all_sets():
    import random
    from itertools import combinations

    from blameflow.operators.mine import least_cover

    rng = random.Random(5)
    for _ in range(200):
        n = rng.randint(1, 9)
        sets = [sorted(rng.sample(range(n), rng.randint(1, min(3, n)))) for _ in range(rng.randint(1, 8))]
        price, names = [rng.choice((0.0, 1.0, 1.0, 2.5, rng.random())) for _ in range(n)], [f"p{(k * 7) % n}_{k}" for k in range(n)]
        every = [(round(sum(price[k] for k in some), 9), m, tuple(names[k] for k in some), list(some)) for m in range(1, n + 1) for some in combinations(range(n), m) if all(set(some) & set(s) for s in sets)]
        assert least_cover(sets, price, names) == min(every)[3]


def test_explanations_use_all_conjunctions(spark, monkeypatch):
    import inspect

    from blameflow import catalog, experiments
    from blameflow.operators.mine import combinations, exploded, text_of
    from blameflow.workloads import LINE_ATTRIBUTES

    rows = spark.createDataFrame([tuple("abcdef"), (None, *"bcdef")], sorted(LINE_ATTRIBUTES))
    found = [{r.text: r.n_pred for r in exploded(combinations(rows.filter(w), LINE_ATTRIBUTES), LINE_ATTRIBUTES).select(text_of(LINE_ATTRIBUTES).alias("text"), "n_pred").collect()} for w in ("l_linenumber is not null", "l_linenumber is null")]
    assert [len(f) for f in found] == [63, 31] and max(found[0].values()) == 6
    assert all(p.count(" & ") + 1 == n for f in found for p, n in f.items()) and found[1].keys() < found[0].keys()
    odd = spark.createDataFrame([("x & b=y", None), ("x", "y")], "a string, b string")
    texts = [r[0] for r in exploded(combinations(odd, ["a", "b"]), ["a", "b"]).select(text_of(["a", "b"])).collect()]
    assert len(texts) == 4 == len(set(texts))
    seen = []
    keep = lambda *a, **b: seen.append(b.get("max_pred")) or {"lineitem": spark.createDataFrame([], experiments.mine.EXPLANATION)}
    monkeypatch.setattr(catalog, "explain", keep)
    catalog.QUERIES["explain_source_violations"](spark, "/root/testdata/sf0.001")
    assert seen == [None] and inspect.signature(experiments.run).parameters["max_pred"].default is None


def test_conditions_of_values_with_marks(spark):
    from blameflow.operators.metrics import condition

    rows = spark.createDataFrame([("AT & T = 'x'\\", 1), ("AT", 2)], "a string, b int")
    assert [r.b for r in rows.filter(condition({"a": "AT & T = 'x'\\", "b": "1"})).collect()] == [1]


def test_small_doubles_add_up_and_times_tell_groups_apart(spark):
    from datetime import datetime

    from blameflow.plans.plan import Aggregate, Project, Scan, Select, _names, compiled

    t = {"s": spark.createDataFrame([("1", "a|b", 2e-7, datetime(2020, 1, 1, 1, 1, 1)), ("2", "a|b", 3e-7, datetime(2020, 1, 1, 1, 1, 2)), ("3", "a", 1.0, datetime(2020, 1, 1, 1, 1, 2))], "tid string, k string, v double, at timestamp")}
    r = {x.k: (x.s, x.m) for x in compiled(Aggregate(Scan("s"), ("k",), {"s": ("sum", "v"), "m": ("avg", "v")}), t).collect()}
    assert abs(r["a|b"][0] - 5e-7) < 1e-15 and abs(r["a|b"][1] - 2.5e-7) < 1e-15
    by_time = compiled(Aggregate(Scan("s"), ("at",), {"n": ("count", "k")}), t)
    assert by_time.select("tid").distinct().count() == 2 == by_time.count()
    assert _names("case when v > 1 then 'k and at' end", ["v", "k", "at"]) == ["v"]
    assert compiled(Select(Project(Scan("s"), {"x": "'k'"}), "x = 'k'"), t).count() == 3


def test_code_rules_do_not_depend_on_batches(spark):
    from blameflow.operators import detect as d
    from blameflow.operators.rules import CodeRule

    def above(g):
        m = g["v"].mean()
        return [(t, t, "v") for t, v in zip(g["tid"], g["v"]) if v > m]

    rows = spark.createDataFrame([(str(k), float(k)) for k in range(20)], "tid string, v double").repartition(7)
    assert {r.tid for r in d.detect(rows, [CodeRule("above", above)]).collect()} == {str(k) for k in range(10, 20)}
    big = d.WHOLE_TABLE
    try:
        d.WHOLE_TABLE = 5
        with pytest.raises(ValueError):
            d.detect(rows, [CodeRule("above", above)])
    finally:
        d.WHOLE_TABLE = big


def test_removal_equals_a_rerun_through_levels_and_rules(spark):
    from blameflow.operators.detect import detect
    from blameflow.operators.removal import removal_by_rerun, removal_scores
    from blameflow.operators.rules import CodeRule, SqlRule, check
    from blameflow.plans.plan import Aggregate, Join, Project, Scan, Select, compiled, distinct

    rng = random.Random(0)
    rows = [(f"t{k}", rng.choice("abc"), rng.choice("xyz"), float(rng.randint(1, 9)), rng.randint(1, 3)) for k in range(9)]
    t = {"s": spark.createDataFrame(rows, "tid string, g string, h string, v double, w int"), "d": spark.createDataFrame([("d1", "x", 1), ("d2", "y", 1), ("d3", "z", 2)], "tid string, h2 string, area int")}
    inner = Aggregate(Scan("s"), ("g", "h"), {"total": ("sum", "v"), "n": ("count", "v"), "top": ("max", "v")}, "inner")
    nested = Aggregate(Join(inner, Scan("d"), "h = h2"), ("area",), {"best": ("max", "total"), "mean": ("avg", "total"), "rows": ("count", "n"), "kinds": ("count_distinct", "top")})
    over = Project(Select(inner, "n > 0"), {"g": "g", "each": "total / n", "top": "top"})
    side = lambda x: Project(Scan("s"), {f"{x}k": "tid_", f"{x}g": "g", f"{x}v": "v"})
    t["s"] = t["s"].withColumn("tid_", t["s"].tid)
    pairs = Aggregate(Join(side("a"), side("b"), "ag = bg and ak < bk"), ("ag",), {"n": ("count", "ak"), "top": ("max", "bv")})
    sql = SqlRule("sql", "select tid as vid, tid, 'mean' as att from {report} where mean > 6", ("tid",))
    code = CodeRule("code", lambda f: [(x, x, "mean") for x, m in zip(f["tid"], f["mean"]) if m > 6], row_local=True)
    cases = [
        (nested, [check("best", "best", "<=", 8.0), check("mean", "mean", "<=", 6.0), check("kinds", "kinds", "<=", 1), sql, code]),
        (over, [check("each", "each", "<=", 4.0), check("top", "top", "<=", 8.0)]),
        (pairs, [check("n", "n", "<=", 5), check("top", "top", "<=", 7.0)]),
        (distinct(Scan("s"), ("g", "w")), [check("w", "w", "<=", 2)]),
    ]
    for node, rules in cases:
        scored = removal_scores(node, t, rules).collect()
        for source in sorted({r.source for r in scored}):
            fast: dict = {}
            for r in scored:
                if r.source == source and r.rs:
                    fast.setdefault(r.tid, set()).add(r.vid)
            lineage = sorted({r.tid for r in scored if r.source == source})
            slow = removal_by_rerun(node, t, rules, source, lineage)
            assert fast == {k: v for k, v in slow.items() if v}, (node.__class__, source)
        assert {r.vid for r in scored} == {r.vid for r in detect(compiled(node, t), rules).collect()}


def test_representative_pairs_are_scored_as_detected(spark):
    from blameflow.operators.detect import detect
    from blameflow.operators.removal import removal_scores
    from blameflow.operators.rules import fd
    from blameflow.plans.plan import Project, Scan, compiled

    t = {"s": spark.createDataFrame([(str(k), "a", "x" if k < 3 else "y") for k in range(4)], "tid string, k string, v string")}
    node, rule = Project(Scan("s"), {"k": "k", "v": "v"}), fd("f", "k", "v", "representative")
    found = {r.vid for r in detect(compiled(node, t), [rule]).collect()}
    scored = removal_scores(node, t, [rule]).collect()
    assert {r.vid for r in scored} == found and len(scored) == 2 * len(found) and all(r.rs == 1 for r in scored)


def test_rules_without_a_repair_have_no_error_modes(spark):
    from blameflow.operators.explain import explain
    from blameflow.operators.rules import CodeRule
    from blameflow.plans.plan import Project, Scan

    t = {"s": spark.createDataFrame([("1", 5)], "tid string, v int")}
    rule = CodeRule("c", lambda g: [(x, x, "v") for x in g["tid"]], row_local=True)
    for mode in ("target_errors", "source_errors"):
        with pytest.raises(ValueError, match="no repair"):
            explain(Project(Scan("s"), {"v": "v"}), t, [rule], mode, attrs={"s": ["v"]})


def test_global_split_on_the_driver_equals_rounds_of_jobs(spark):
    import random

    from blameflow.operators.separate import global_split

    rng = random.Random(11)
    rows = [("s", f"v{rng.randrange(25)}", f"t{rng.randrange(18)}", rng.choice((0.2, 0.5, 0.9, 1.4, None))) for _ in range(120)]
    scores = spark.createDataFrame(rows, "source string, vid string, tid string, c double").groupBy("source", "vid", "tid").max("c").toDF("source", "vid", "tid", "c")
    picks = lambda held: sorted((r.source, r.tid) for r in global_split(scores, 1.0, held).collect())
    assert picks(0) == picks(40) == picks(10_000) != []


def test_covers_counted_together_equal_those_counted_alone(spark):
    from blameflow.operators.metrics import covered, explanation_quality
    from blameflow.operators.mine import combinations

    rows = spark.range(60).selectExpr("cast(id as string) tid", "id % 4 a", "if(id % 5 = 0, null, id % 3) b")
    found, ground = {"x": ["a = 1", "b = 2"], "none": []}, ["a = 1 and b = 0", "b = 1"]
    got = covered(combinations(rows, ["a", "b"]), found, ground)
    for name, queries in found.items():
        want = explanation_quality(rows, queries, ground).first().asDict()
        assert got[name] == {k: want[k] for k in ("n_hit", "n_found", "n_true")}


def test_order_pairs_are_dealt_over_tasks_and_not_formed_as_cells(spark):
    from blameflow.catalog import QUERIES

    plan = QUERIES["detect_ineq_pairs"](spark, "/root/testdata/sf0.01")._jdf.queryExecution().executedPlan().toString()
    assert "REPARTITION_BY_NUM" in plan and "Broadcast" not in plan and "Aggregate" not in plan


def test_the_best_sets_at_any_size_equal_all_sets():
    import random

    rng = random.Random(3)
    for _ in range(60):
        s = {f"t{k}": rng.choice((10, 20, 35, 50, 110)) for k in range(rng.randrange(1, 9))}
        gain = lambda some: sum((2 * k - len(some)) * c for k, c in enumerate(sorted((s[t] for t in some), reverse=True), 1))
        assert gain(separate.best_set(s)) == gain(separate.local_split_exact({t: float(c) for t, c in s.items()}))
        rows = [(f"v{rng.randrange(6)}", f"t{rng.randrange(8)}", rng.choice((0.2, 0.5, 1.3))) for _ in range(14)]
        pick, value = separate.best_facilities(rows, 0.6)
        assert abs(value - separate.global_split_exact(rows, 0.6)[1]) < 1e-9
    assert len(separate.best_set({f"t{k:02}": 7 for k in range(40)})) == 40


def test_the_exact_queries_read_a_given_table(spark):
    from blameflow.catalog import QUERIES

    d = "/root/testdata/sf0.001"
    for name in ("inverse_fixes", "pair_distances", "removal_subsets", "split_global_exact", "split_local_exact"):
        plan = QUERIES[name](spark, d)._jdf.queryExecution().optimizedPlan().toString()
        assert "parquet" in plan and "LocalRelation" not in plan and "LogicalRDD" not in plan, name
