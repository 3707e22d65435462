"""The paper's experiments on the stand-in workloads: accuracy over error rates and noise, time per stage, and
what the stand-ins of the real data sets give in every mode."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import partial, reduce

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads as w
from .operators import baselines, metrics, mine
from .operators.classes import error_scores
from .operators.explain import SPLITTERS, Known, explain
from .operators.induce import changed, choose
from .operators.lineage import trace
from .operators.pairs import Scored, shared, violation_scores
from .operators.rules import check, fd
from .operators.state import cut, scratch
from .plans.plan import Aggregate, Settled, block, compiled

AT_ONCE = 4  #: threads that hand out jobs of one step


@dataclass
class Part:
    """One source with induced errors: what was changed, the attributes to explain it by, the ground queries."""

    chosen: DataFrame
    attrs: list[str]
    ground: list[dict]


@dataclass
class Scenario:
    """reached: the tables cut to what reaches the report, and combos: (of these, of the tables) by source, where all
    rates share them."""

    node: object
    tables: dict[str, DataFrame]
    rules: list
    parts: dict[str, Part]
    reached: dict[str, DataFrame] | None = None
    combos: dict[str, tuple[DataFrame, DataFrame]] | None = None

    def attrs(self) -> dict[str, list[str]]:
        return {s: p.attrs for s, p in self.parts.items()}


def _each(fn: Callable, over: list, at_once: bool) -> list:
    """fn of every element, in order; at once: jobs of several elements run beside each other. Most are too short to fill the machines alone."""
    if not at_once or len(over) < 2:
        return [fn(x) for x in over]
    with ThreadPoolExecutor(AT_ONCE) as pool:
        return [f.result() for f in [pool.submit(inheritable_thread_target(SparkSession.active())(fn), x) for x in over]]


def _reach(node, tables: dict[str, DataFrame], source: str) -> DataFrame:
    """A source's tuples that reach the report, written once: all that follows reads them several times."""
    return cut(tables[source].join(trace(node, tables)[source], "tid", "left_semi"))


def reached(node, tables: dict[str, DataFrame]) -> dict[str, DataFrame]:
    """Every table's tuples that reach a report of one level, by one reading of the tables; the report over these is the same."""
    b = block(node.child if isinstance(node, Aggregate) else node, {x: d.withColumn("tid", F.struct(*d.columns)) for x, d in tables.items()})
    if any(isinstance(x, Aggregate) for x in b.leaves.values()):
        raise NotImplementedError("a report of several levels: what a selection keeps out may count below it")
    rows = cut(b.rows.select(*(F.col(f"`tid@{x}`").alias(x) for x in b.leaves)))
    own = lambda x: reduce(DataFrame.unionByName, [rows.filter(F.col(f"`{y}`").isNotNull()).select(F.col(f"`{y}`").alias("r")) for y in b.leaves if b.source(y) == x])
    return {x: cut(own(x).select("r.*").dropDuplicates(["tid"])) for x in dict.fromkeys(b.source(y) for y in b.leaves)}


def _ground(reach: DataFrame, a: str, b: str, n: int = 2) -> list[dict]:
    """The n most frequent value pairs of two attributes."""
    top = reach.groupBy(a, b).agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), a, b).limit(n).collect()
    return [{a: str(r[a]), b: str(r[b])} for r in top]


def _above(report: DataFrame, column: str) -> float:
    """A cap that the clean report keeps: its greatest value, rounded up to thousands."""
    return float(-(-(report.agg(F.max(column)).first()[0] or 0) // 1000) * 1000)


def _put(t: dict[str, DataFrame], source: str, reach: DataFrame, ground: list[dict], rate: float, changes: dict, n: float, attrs: list[str], seed: str = "", whole: dict[str, DataFrame] | None = None) -> Part:
    """Errors on a share ``rate`` of the tuples that reach the report, a share n of them inside the ground queries
    and the others on random tuples outside (the order of a hash that the seed changes). whole: tables that get them too, not written."""
    budget = max(2, round(rate * reach.count()))
    chosen = cut(choose(reach, [metrics.condition(g) for g in ground], budget, n, seed))
    t[source] = cut(changed(t[source], chosen, changes))
    if whole is not None:
        whole[source] = changed(whole[source], chosen, changes)
    return Part(chosen, attrs, ground)


def scenario_cap(spark: SparkSession, sf_dir: str, rate: float, n: float = 1.0, seed: str = "") -> Scenario:
    """Scenario 1: extended prices raised above the cap inside (a share n of) two ship queries."""
    t = w.q10_tables(spark, sf_dir)
    cap = _above(compiled(w.Q10, t), "revenue")
    reach = _reach(w.Q10, t, "lineitem")
    part = _put(t, "lineitem", reach, _ground(reach, "l_shipmode", "l_shipinstruct"), rate, {"l_extendedprice": F.lit(1.5 * cap)}, n, w.LINE_ATTRIBUTES, seed)
    return Scenario(w.Q10, t, [check("cap", "revenue", "<=", cap)], {"lineitem": part})


def scenario_phone(spark: SparkSession, sf_dir: str, rate: float, n: float = 1.0, seed: str = "") -> Scenario:
    """Scenario 2: phones of single members of a household changed; each conflicts with all other members."""
    t = w.q10_tables(spark, sf_dir, True)
    reach = _reach(w.Q10, t, "customer")
    part = _put(t, "customer", reach, _ground(reach, "c_mktsegment", "c_nationkey"), rate, {"c_phone": F.concat(F.lit("99-"), F.col("tid"))}, n, ["c_mktsegment", "c_nationkey"], seed)
    return Scenario(w.Q10, t, [fd("phone", "c_name", "c_phone")], {"customer": part})


def scenario_household(spark: SparkSession, sf_dir: str, rate: float, n: float = 1.0, seed: str = "") -> Scenario:
    """Scenario 2, names changed instead: a member takes the next household's name and conflicts with all who bear it."""
    t = w.q10_tables(spark, sf_dir, True)
    reach = _reach(w.Q10, t, "customer")
    other = F.concat(F.lit("Household#"), F.lpad((F.floor(F.col("c_custkey") / 40) + 1).cast("string"), 6, "0"))
    part = _put(t, "customer", reach, _ground(reach, "c_mktsegment", "c_nationkey"), rate, {"c_name": other}, n, ["c_mktsegment", "c_nationkey"], seed)
    return Scenario(w.Q10, t, [fd("phone", "c_name", "c_phone")], {"customer": part})


@dataclass
class Clean:
    """Scenario 3 without errors. lines, orders: what may get them; combos: as in Scenario, over attributes that no error changes."""

    tables: dict[str, DataFrame]
    reached: dict[str, DataFrame]
    cap: float
    lines: DataFrame
    orders: DataFrame
    ground: dict[str, list[dict]]
    combos: dict[str, tuple[DataFrame, DataFrame]]


ORDER_ATTRIBUTES = ["o_orderpriority", "o_orderstatus"]


def clean_both(spark: SparkSession, sf_dir: str) -> Clean:
    t = w.tables(spark, sf_dir, "customer", "orders", "lineitem")
    near = reached(w.Q3, t)
    report = cut(compiled(w.Q3, near))
    busy = report.groupBy("o_orderdate").agg(F.count(F.lit(1)).alias("n")).filter("n >= 3").select(F.col("o_orderdate").alias("day"))
    orders = cut(near["orders"].join(busy, F.date_format("o_orderdate", "yyyy-MM-dd") == F.col("day"), "left_semi"))
    ground = {"lineitem": _ground(near["lineitem"], "l_shipmode", "l_shipinstruct"), "orders": _ground(orders, "o_orderpriority", "o_orderstatus")}
    combos = {x: (cut(mine.combinations(near[x], a)), cut(mine.combinations(t[x], a))) for x, a in (("lineitem", w.LINE_ATTRIBUTES), ("orders", ORDER_ATTRIBUTES))}
    return Clean(t, near, _above(report, "revenue"), near["lineitem"], orders, ground, combos)


def scenario_both(spark: SparkSession, sf_dir: str, rate: float, n: float = 1.0, seed: str = "", clean: Clean | None = None) -> Scenario:
    """Scenario 3: a cap broken through lineitem and a dependency broken through orders, on days with three orders or
    more (of two that differ, nothing tells the wrong one). clean: clean_both(), if several scenarios share it."""
    c = clean or clean_both(spark, sf_dir)
    t, near = dict(c.tables), dict(c.reached)
    parts = {
        "lineitem": _put(near, "lineitem", c.lines, c.ground["lineitem"], rate, {"l_extendedprice": F.lit(1.5 * c.cap)}, n, w.LINE_ATTRIBUTES, seed, t),
        "orders": _put(near, "orders", c.orders, c.ground["orders"], rate, {"o_shippriority": F.lit(1)}, n, ORDER_ATTRIBUTES, seed, t),
    }
    return Scenario(w.Q3, t, [check("cap", "revenue", "<=", c.cap), w.PRIORITY_RULE], parts, near, c.combos)


SCENARIOS = {"cap": scenario_cap, "phone": scenario_phone, "household": scenario_household, "both": scenario_both}
CLEAN = {scenario_both: clean_both}  #: what a scenario's rates share


def _pooled(rows: list[dict]) -> dict:
    """Precision (None if nothing is found), recall and F over the tuples of several sources."""
    hit, found, true = (sum(r[k] for r in rows) for k in ("n_hit", "n_found", "n_true"))
    p, r = hit / found if found else None, hit / true if true else None
    return {"precision": p if p is None else round(p, 6), "recall": r if r is None else round(r, 6), "f": round(2 * p * r / (p + r), 6) if p and r else 0.0}


def run(spark: SparkSession, sf_dir: str, scenario, rate: float, n: float = 1.0, mode: str = "source_violations", scope: str = "relation", max_pred: int | None = None, seed: str = "", splitters: tuple = tuple(SPLITTERS), at_once: bool = False) -> list[dict]:
    """Error and explanation quality of every splitter over all sources with errors, and seconds per stage. rate: errors
    over the tuples of a source that reach the report. at_once: splitters and sources beside each other, whose seconds then overlap."""
    s = scenario(spark, sf_dir, rate, n, seed)
    timer, tables = metrics.StageTimer(), s.reached or s.tables
    with timer.stage("rewrite_and_score"):
        if mode == "source_errors":
            single, total = error_scores(s.node, tables, s.rules)
            scores = Scored(cut(single.filter(F.col("source").isin(list(s.parts)))), None, None, total)
        else:
            scores = violation_scores(s.node, tables, s.rules, set(s.parts))
    reach = s.reached or dict(zip(s.parts, _each(lambda x: _reach(s.node, tables, x), list(s.parts), at_once)))

    def read(x: str) -> tuple[DataFrame, DataFrame]:
        met = cut(mine.combinations(reach[x], s.parts[x].attrs))
        return met, cut(mine.combinations(s.tables[x], s.parts[x].attrs)) if scope == "relation" else met

    with timer.stage("read"):
        combos = {x: (near, whole if scope == "relation" else near) for x, (near, whole) in s.combos.items()} if s.combos else dict(zip(s.parts, _each(read, list(s.parts), at_once)))
    induced = {x: p.chosen.count() for x, p in s.parts.items()}
    lineages = scores.lineages()

    def split(name: str) -> DataFrame:
        with timer.stage(f"split_{name}"):
            return cut(scores.split(name).distinct())

    likely = dict(zip(splitters, _each(split, list(splitters), at_once)))

    def explained(pair: tuple[str, str]) -> list[dict]:
        name, x = pair
        with timer.stage(f"mine_{name}"):
            bad = reach[x].join(likely[name].filter(F.col("source") == x), "tid", "left_semi")
            return mine.greedy_rows(s.tables[x], bad, s.parts[x].attrs, lineages.get(x, 0), None, max_pred, combos=combos[x][1])

    pairs = [(name, x) for name in splitters for x in s.parts]
    found = dict(zip(pairs, _each(explained, pairs, at_once)))
    true = reduce(DataFrame.unionByName, [p.chosen.select(F.lit(x).alias("source"), "tid", F.lit(1).alias("hit")) for x, p in s.parts.items()])
    named = reduce(DataFrame.unionByName, [d.withColumn("splitter", F.lit(name)) for name, d in likely.items()])
    counts = named.join(true, ["source", "tid"], "left").groupBy("splitter", "source").agg(F.count(F.lit(1)).alias("n_found"), F.count("hit").alias("n_hit")).collect()
    error = {(r.splitter, r.source): {"n_hit": r.n_hit, "n_found": r.n_found, "n_true": induced[r.source]} for r in counts}
    none = lambda x: {"n_hit": 0, "n_found": 0, "n_true": induced[x]}
    cover = {x: metrics.covered(combos[x][0], {name: [metrics.condition(r["pattern"]) for r in found[name, x]] for name in splitters}, [metrics.condition(g) for g in part.ground]) for x, part in s.parts.items()}
    out, total = [], sum(induced.values())
    for name in splitters:
        queries = [r["text"] for x in s.parts for r in found[name, x]]
        t = timer.seconds
        out.append({"splitter": name, "n": n, "mode": mode, "rate": rate, "errors": total, "error_rate": round(total / max(1, sum(lineages.values())), 6), "violations": scores.total, "error": _pooled([error.get((name, x), none(x)) for x in s.parts]), "explanation": _pooled([cover[x][name] for x in s.parts]), "queries": queries, "size": len(queries)})
        out[-1]["seconds"] = {"rewrite_and_score": round(t["rewrite_and_score"], 2), "split": round(t[f"split_{name}"], 2), "mine": round(t[f"mine_{name}"] + t["read"], 2)}
    return out


RATES = (0.02, 0.05, 0.1)  #: errors over the tuples that reach the report


def sweep(spark: SparkSession, sf_dir: str, scenario, rates: tuple = RATES, noises: tuple = (1.0,), modes: tuple = ("source_violations",), max_pred: int | None = None, splitters: tuple = tuple(SPLITTERS), at_once: bool = False) -> list[dict]:
    """run() over error rates, shares n of errors inside the ground explanation, and modes; at_once: several runs beside each other."""
    scratch(spark)
    scenario = partial(scenario, clean=CLEAN[scenario](spark, sf_dir)) if scenario in CLEAN else scenario
    runs = [(e, n, m) for e in rates for n in noises for m in modes]
    one = lambda x: run(spark, sf_dir, scenario, *x, max_pred=max_pred, splitters=splitters, at_once=at_once)
    return [r for some in _each(one, runs, at_once) for r in some]


def mean_seconds(results: list[dict]) -> dict[str, float]:
    """Seconds per stage over all runs."""
    stages = ("rewrite_and_score", "split", "mine")
    return {k: round(sum(r["seconds"][k] for r in results) / max(1, len(results)), 3) for k in stages}


RESULT = "splitter string, mode string, n double, rate double, errors long, violations long, error_rate double, error_precision double, error_recall double, error_f double, explanation_precision double, explanation_recall double, explanation_f double, size int, queries array<string>"


def as_table(spark: SparkSession, results: list[dict]) -> DataFrame:
    """Results of run() or sweep(), a row each."""
    part = lambda r, k: tuple(None if r[k][x] is None else float(r[k][x]) for x in ("precision", "recall", "f"))
    rows = [(r["splitter"], r["mode"], float(r["n"]), float(r["rate"]), r["errors"], r["violations"], float(r["error_rate"]), *part(r, "error"), *part(r, "explanation"), r["size"], r["queries"]) for r in results]
    return spark.createDataFrame(rows, RESULT)


# the real data sets' stand-ins


def case_hours(spark: SparkSession, sf_dir: str, share: float = 0.6) -> Scenario:
    """Hourly means: a share of one user's values are far too high. Expected: that user."""
    t = w.tables(spark, sf_dir, "events")
    hours = compiled(w.HOURLY, t)
    cap = float(hours.agg(F.ceil(F.max("mean_value")).alias("m")).first()[0] + 1)
    u = t["events"].groupBy("user_id").agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), "user_id").first().user_id
    busiest = hours.agg(F.max("n")).first()[0]
    mine_ = t["events"].filter(F.col("user_id") == u)
    part = _put(t, "events", mine_, [{"user_id": str(u)}], share, {"value": F.lit(2.0 * cap * busiest)}, 1.0, ["user_id", "event_type"])
    return Scenario(w.HOURLY, t, [check("hot", "mean_value", "<=", cap)], {"events": part})


def case_days(spark: SparkSession, sf_dir: str, share: float = 0.6) -> Scenario:
    """Daily totals of orders with their customers as one source: a share of the prices of one priority and segment
    are too high."""
    t = {"campaign": w.campaign(spark, sf_dir)}
    cap = _above(compiled(w.CAMPAIGN, t), "total")
    fine = t["campaign"].filter("o_orderstatus = 'F'")
    first = _ground(fine, "o_orderpriority", "c_mktsegment", 1)
    part = _put(t, "campaign", fine.filter(metrics.condition(first[0])), first, share, {"o_totalprice": F.lit(1.5 * cap)}, 1.0, ["o_orderpriority", "c_mktsegment", "c_nationkey"])
    return Scenario(w.CAMPAIGN, t, [check("spent", "total", "<=", cap)], {"campaign": part})


def case_sensors(spark: SparkSession, sf_dir: str) -> Scenario:
    """Five classifiers over nine sensors, one of them stuck on one phone; a code rule compares with the truth. Expected:
    that sensor's stuck reading, among the readings of all nine and what is known of an observation."""
    t = {"sensors9": cut(w.sensors(spark, sf_dir))}
    chosen = t["sensors9"].filter("label < 7 and phone = 2").select("tid")
    return Scenario(w.CLASSIFIED, t, [w.TRUTH_RULE], {"sensors9": Part(chosen, w.SENSOR_ATTRIBUTES, [{"s1": "9.0"}])})


def case_quotes(spark: SparkSession, sf_dir: str) -> Scenario:
    """Master quotes against three extractors, of which the second is right. Whatever blames the master is a mistake."""
    t = {k: cut(v) for k, v in w.quote_tables(spark, sf_dir).items()}
    bad = t["quotes_extracted"].filter("extractor <> 2").select("tid")
    parts = {"quotes_extracted": Part(bad, ["extractor", "section", "desk", "weekday"], [{"extractor": "1"}, {"extractor": "3"}]), "quotes_master": Part(bad.limit(0), ["weekday"], [])}
    return Scenario(w.QUOTES, t, [w.PRICE_RULE], parts)


def case_players(spark: SparkSession, sf_dir: str) -> Scenario:
    """Six sites with birthdates that often disagree; two of them have a placeholder for some people. Expected: these sites' placeholder."""
    t = {k: cut(v) for k, v in w.player_tables(spark, sf_dir).items()}
    parts = {s: Part(d.filter("birthdate = '1900-01-01'").select("tid"), w.PLAYER_ATTRIBUTES, [{"birthdate": "1900-01-01"}] if s in ("site3", "site5") else []) for s, d in t.items()}
    return Scenario(w.PLAYER_REPORT, t, [w.BIRTH_RULE], parts)


CASES = {"hours": case_hours, "days": case_days, "sensors": case_sensors, "quotes": case_quotes, "players": case_players}
#: Attributes of the report, and the queries taken as right there, by text.
TARGETS = {
    "quotes": (["src", "extractor", "section", "desk"], ["src=extracted", "extractor=1", "extractor=3"]),
    "players": (["birthdate", "site"], ["birthdate=1900-01-01", "birthdate=1900-01-01 & site=site3", "birthdate=1900-01-01 & site=site5"]),
}
MOST_PRED = {"sensors": 2}  #: conjunctions of more are not formed: 12 attributes


def _repair(name: str) -> dict:
    return {"quotes": {"repair": "master", "trusted": F.col("src") == "master"}, "players": {"repair": "majority", "repair_rule": w.BIRTH_RULE}}.get(name, {})


def explain_case(spark: SparkSession, sf_dir: str, name: str, mode: str, splitter: str = "global", scenario: Scenario | None = None, known: Known | None = None) -> DataFrame:
    """(source, rank, text, bcover, clean, accepted) of one stand-in in one mode; accepted replaces the human judge."""
    s = scenario or CASES[name](spark, sf_dir)
    target = mode.startswith("target")
    found = explain(s.node, s.tables, s.rules, mode, splitter, TARGETS[name][0] if target else s.attrs(), scope="relation", max_pred=MOST_PRED.get(name), known=known, **_repair(name))
    right = {x: [" & ".join(f"{a}={v}" for a, v in sorted(g.items())) for g in p.ground] for x, p in s.parts.items()} | {"report": TARGETS.get(name, ([], []))[1]}
    each = [d.select(F.lit(x).alias("source"), "rank", "text", "bcover", "clean", (F.col("text").isin(right[x]) if right[x] else F.lit(False)).alias("accepted")) for x, d in found.items()]
    return reduce(DataFrame.unionByName, each) if each else spark.createDataFrame([], "source string, rank int, text string, bcover long, clean long, accepted boolean")


def case_precision(spark: SparkSession, sf_dir: str, name: str, modes: tuple = ("target_violations", "target_errors", "source_errors", "source_violations")) -> DataFrame:
    """(mode, queries, precision): accepted queries over all, per mode. Violations, errors and removal scores are computed
    once for all modes, which then run beside each other."""
    s = CASES[name](spark, sf_dir)
    s.tables = Settled(s.node, s.tables, cut)
    known = shared(s.node, s.tables, s.rules, **_repair(name))
    found = _each(lambda m: explain_case(spark, sf_dir, name, m, scenario=s, known=known), list(modes), True)
    each = [d.agg(F.lit(m).alias("mode"), F.count(F.lit(1)).alias("queries"), F.round(F.avg(F.col("accepted").cast("double")), 6).alias("precision")) for m, d in zip(modes, found)]
    return reduce(DataFrame.unionByName, each).select("mode", "queries", "precision")


def case_influence(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Patterns of the influence baseline on the dirty hours or days, (text, n_pred, influence)."""
    s = CASES[name](spark, sf_dir)
    (source, part), rule = next(iter(s.parts.items())), s.rules[0]
    group, value, fn = ("hour", "value", "avg") if name == "hours" else ("day", "o_totalprice", "sum")
    rows = s.tables[source].filter("o_orderstatus = 'F'").withColumn("day", F.date_format("o_orderdate", "yyyy-MM-dd")) if name == "days" else s.tables[source].withColumn("hour", F.date_format("ts", "yyyy-MM-dd HH"))
    flagged = compiled(s.node, s.tables).filter(~F.expr(f"{'mean_value' if name == 'hours' else 'total'} <= {rule.preds[0][2]}")).select(group)
    return baselines.aggregate_influence(rows, group, value, flagged, part.attrs, max_pred=None, fn=fn, scale=6)


def sensor_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(input, flips) of the classifier baseline over the nine sensors and five outputs of the stand-in."""
    inputs = [f"x{k}" for k in range(1, 10)]
    return baselines.classifier_trace(w.sensors(spark, sf_dir), inputs, w.CLASSIFIERS, {o: f"t{o[1:]}" for o in w.CLASSIFIERS}, {x: 0.0 for x in inputs})
