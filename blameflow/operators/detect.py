"""Violations of rules on a report, as one table (vid, rule, tid, att, val, val_num, need, bound, role)."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.plan import compiled, push_rule
from .rules import FLIPPED, CodeRule, DenialRule, FunctionalDependency, SqlRule, column_of, inverse_predicates, validate

VIOLATIONS = "vid string, rule string, tid string, att string, val string, val_num double, need string, bound double, role int"
LEVELS = 6  #: of halving: ranges in a range join are 2**LEVELS
WHOLE_TABLE = 1_000_000  #: rows up to which a code rule without groups may see the whole table at once
NUMERIC = ("double", "float", "int", "bigint", "smallint", "tinyint", "decimal")


def _side(side) -> Column:
    c = column_of(side)
    return F.col(f"t{c[0]}.{c[1]}") if c else F.lit(side)


def _holds(pred) -> Column:
    a, op, b = pred
    x, y = _side(a), _side(b)
    return {"=": x == y, "!=": x != y, "<": x < y, "<=": x <= y, ">": x > y, ">=": x >= y}[op]


def _symmetric(rule: DenialRule) -> bool:
    return rule.arity == 2 and all(op in ("=", "!=") and column_of(a) and column_of(b) and column_of(a)[1] == column_of(b)[1] for a, op, b in rule.preds)


def matches(report: DataFrame, rule: DenialRule, strategy: str = "auto") -> DataFrame:
    """Row variables t1..tk of every set of rows that breaks the rule, as aliased columns. Null never satisfies a predicate.

    Equal columns join by hash. A pair rule with order predicates alone joins by ranges of the most selective
    one's columns. Its pairs are those that satisfy that predicate, at most the square of the rows, as the
    violations themselves may be.
    """
    whole = report.alias("t1").filter(reduce(lambda a, b: a & b, [_holds(p) for p in rule.preds if _variables(p) <= {1}], F.lit(True)))
    for k in range(2, rule.arity + 1):
        other = report.alias(f"t{k}").filter(reduce(lambda a, b: a & b, [_holds(p) for p in rule.preds if _variables(p) == {k}], F.lit(True)))
        now = [_holds(p) for p in rule.preds if k in _variables(p) and max(_variables(p)) == k and len(_variables(p)) > 1]
        equal = any(p[1] == "=" for p in rule.preds if k in _variables(p) and max(_variables(p)) == k and len(_variables(p)) > 1)
        distinct = [F.col(f"t{j}.tid") != F.col(f"t{k}.tid") for j in range(1, k)]
        if k == 2 and _symmetric(rule):
            distinct = [F.col("t1.tid") < F.col("t2.tid")]
        orders = [p for p in rule.preds if p[1] not in ("=", "!=") and _variables(p) == {1, 2}]
        if k == 2 and not equal and orders and strategy != "plain":
            whole = _range_join(report, whole, other, orders, [*now, *distinct])
        else:
            whole = whole.join(other, reduce(lambda a, b: a & b, [*now, *distinct]))
    return whole


def _variables(pred) -> set[int]:
    return {c[0] for c in map(column_of, (pred[0], pred[2])) if c}


def _range_join(report: DataFrame, left: DataFrame, right: DataFrame, orders: list, rest: list[Column]) -> DataFrame:
    """Pairs for ``t1.x < t2.y`` and the like. Both columns fall into 2**LEVELS ranges between common quantiles.
    The ranges beyond a row's own make up at most LEVELS nodes of the tree of halves; a t1 row is sent to these
    and to its own range, a t2 row to the nodes above it, and the sides meet by equality, each pair once. A node
    of level k >= 3 holds many pairs: its t1 rows are dealt by hash into 2**(k - 1) parts, and its t2 rows sent to each."""
    sides = [(a, op, b) if column_of(a)[0] == 1 else (b, FLIPPED[op], a) for a, op, b in orders]
    columns = sorted({column_of(s)[1] for a, _, b in sides for s in (a, b)})
    n = 1 << LEVELS
    row = report.agg(*(F.percentile_approx(c, [i / n for i in range(1, n)]).alias(c) for c in columns)).first()
    held = {c: row[c] or [] for c in columns}

    def share(side) -> float:
        x, y = held[column_of(side[0])[1]], held[column_of(side[2])[1]]
        return sum((u < v) if side[1] in ("<", "<=") else (u > v) for u in x for v in y) / max(1, len(x) * len(y))

    a, op, b = min(sides, key=share)
    x, y = column_of(a)[1], column_of(b)[1]
    cuts = sorted({*held[x], *held[y]})
    cuts = cuts[:: -(-len(cuts) // (n - 1))] if len(cuts) >= n else cuts
    slot = lambda c: F.size(F.filter(F.array(*map(F.lit, cuts)), lambda v: c > v)) if cuts else F.lit(0)
    up = op in ("<", "<=")
    node = lambda level, at: F.lit(level * n) + at
    s = F.col("_slot")
    beyond = [F.when(F.shiftright(s, k).bitwiseAND(F.lit(1)) == (0 if up else 1), node(k, F.shiftright(s, k) + (1 if up else -1))) for k in range(LEVELS)]
    above = [node(0, s), *(F.when(F.shiftright(s, k).bitwiseAND(F.lit(1)) == (1 if up else 0), node(k, F.shiftright(s, k))) for k in range(1, LEVELS))]
    spread = lambda nodes: F.explode(F.array_compact(F.array_distinct(F.array(*nodes))))
    parts = lambda at: F.when(F.col(at) < 3 * n, 1).otherwise(F.expr(f"shiftleft(1, cast({at} div {n} as int) - 1)"))
    left = left.filter(F.col(f"t1.{x}").isNotNull()).withColumn("_slot", slot(F.col(f"t1.{x}"))).withColumn("_node", spread([node(0, s), *beyond])).drop("_slot")
    right = right.filter(F.col(f"t2.{y}").isNotNull()).withColumn("_slot", slot(F.col(f"t2.{y}"))).withColumn("_home", spread(above)).drop("_slot")
    left = left.withColumn("_part", F.pmod(F.xxhash64("t1.tid"), parts("_node")).cast("int"))
    right = right.withColumn("_copy", F.explode(F.sequence(F.lit(0), parts("_home") - 1)))
    left = left.repartition(8 * report.sparkSession.sparkContext.defaultParallelism, "_node", "_part")  # a small table's pairs too are many tasks' work
    return left.join(right.hint("merge"), reduce(lambda p, q: p & q, [F.col("_node") == F.col("_home"), F.col("_part") == F.col("_copy"), *rest]))


def _long(found: DataFrame, rule: DenialRule, kinds: dict[str, str]) -> DataFrame:
    ids = [F.col(f"t{k}.tid") for k in range(1, rule.arity + 1)]
    vid = F.concat_ws("#", F.lit(rule.name), *([F.array_join(F.array_sort(F.array(*ids)), "#")] if _symmetric(rule) else ids))
    bounds = rule.bounds()
    number = lambda side: (_side(side).cast("double") if not column_of(side) or kinds[column_of(side)[1]].split("(")[0] in NUMERIC else F.lit(None).cast("double"))
    number_of = lambda side: number(side) if column_of(side) or isinstance(side, (int, float)) else F.lit(None).cast("double")
    first = F.col("t1.tid") < F.col("t2.tid") if _symmetric(rule) else None  # in a symmetric pair the smaller id has the first part
    role = lambda v: (F.lit(v) if first is None else F.when(first, v).otherwise(3 - v)).cast("int")
    cells = [F.struct(F.col(f"t{v}.tid").alias("tid"), F.lit(c).alias("att"), F.col(f"t{v}.{c}").cast("string").alias("val"), number_of(f"t{v}.{c}").alias("val_num"), F.lit(n).alias("need"), number_of(bounds[v, c]).alias("bound"), role(v).alias("role")) for v, c, n in rule.cells()]
    return found.select(vid.alias("vid"), F.lit(rule.name).alias("rule"), F.explode(F.array(*cells)).alias("c")).select("vid", "rule", "c.*")


def violations_of_pairs(report: DataFrame, rule: FunctionalDependency, pairs: DataFrame) -> DataFrame:
    """A dependency's violations that are the given pairs (a, b) of row ids."""
    found = report.alias("t1").join(pairs.alias("p"), F.col("t1.tid") == F.col("p.a")).join(report.alias("t2"), F.col("t2.tid") == F.col("p.b"))
    return _long(found, rule.denial(), dict(report.dtypes))


def detect_one(report: DataFrame, rule, strategy: str = "auto") -> DataFrame:
    validate(rule, report.schema)
    kinds = dict(report.dtypes)
    if isinstance(rule, FunctionalDependency):
        rows = report.filter(rule.where) if rule.where else report
        d = rule.denial()
        if d.arity == 2:
            # pairs only inside groups that disagree
            rhs = F.col(rule.rhs)
            dirty = rows.groupBy(*rule.lhs).agg(F.min(rhs).alias("_lo"), F.max(rhs).alias("_hi")).filter("_lo <> _hi").select(*rule.lhs)
            rows = rows.join(dirty, rule.lhs, "left_semi")
            if rule.pairing == "representative":
                chosen = rows.groupBy(*rule.lhs, rule.rhs).agg(F.min("tid").alias("tid"))
                found = rows.alias("t1").join(chosen.alias("t2"), reduce(lambda a, b: a & b, [_holds(p) for p in d.preds]))
                return _long(found, d, kinds).distinct()
        return _long(matches(rows, d, strategy), d, kinds)
    if isinstance(rule, DenialRule):
        return _long(matches(report, rule, strategy), rule, kinds)
    if isinstance(rule, SqlRule):
        named = report.sparkSession.sql(rule.sql, report=report)
    elif isinstance(rule, CodeRule):
        named = run_code(report, rule, rule.fn, ["vid", "tid", "att"])
    else:
        raise TypeError(f"not a rule: {rule!r}")
    atts = [c for c in report.columns if c != "tid"]
    value = F.coalesce(*(F.when(F.col("att") == c, F.col(c).cast("string")) for c in atts))
    rows = named.select("vid", "tid", "att").join(report, "tid")
    return rows.select(F.concat_ws("#", F.lit(rule.name), "vid").alias("vid"), F.lit(rule.name).alias("rule"), "tid", "att", value.alias("val"), value.try_cast("double").alias("val_num"), F.lit("none").alias("need"), F.lit(None).cast("double").alias("bound"), F.lit(0).alias("role"))


def run_code(report: DataFrame, rule: CodeRule, fn, columns: list[str]) -> DataFrame:
    """A code rule's function over the report, in the portions that the rule states."""
    run = lambda g: pd.DataFrame(fn(g), columns=columns).astype(object)
    schema = ", ".join(f"{c} string" for c in columns)
    if rule.row_local:
        return report.mapInPandas(lambda batches: map(run, batches), schema)
    if rule.group_by and rule.keyed:
        many = 16 * int(report.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        dealt = report.withColumn("_deal", F.pmod(F.xxhash64(*rule.group_by), F.lit(many)))
        return dealt.groupBy("_deal").applyInPandas(lambda g: run(g.drop(columns="_deal")), schema)
    if rule.group_by:
        return report.groupBy(*rule.group_by).applyInPandas(run, schema)
    if report.limit(WHOLE_TABLE + 1).count() > WHOLE_TABLE:
        raise ValueError(f"{rule.name}: over {WHOLE_TABLE} rows for one call; state group_by, or row_local where each row is judged by itself")
    return report.groupBy().applyInPandas(run, schema)


def on_report(node, tables: dict[str, DataFrame], rules: list) -> DataFrame:
    """Violations of a report. A rule whose columns come unchanged from one table is checked there, so that no
    part of the report but that table's selection is computed; ids and columns are the report's."""
    report, out = None, []
    for rule in rules:
        own = rule.denial() if isinstance(rule, FunctionalDependency) and not rule.where else rule
        pushed = push_rule(own, node)
        if pushed is None:
            report = compiled(node, tables) if report is None else report
            out.append(detect_one(report, rule))
            continue
        table, moved, where = pushed
        rows = tables[table].filter(where) if where else tables[table]
        back = {column_of(s)[1]: column_of(t)[1] for p, q in zip(moved.preds, own.preds) for s, t in ((p[0], q[0]), (p[2], q[2])) if column_of(s)}
        if isinstance(rule, FunctionalDependency):
            moved = FunctionalDependency(rule.name, [next(k for k, v in back.items() if v == c) for c in rule.lhs], next(k for k, v in back.items() if v == rule.rhs), None, rule.constant, rule.pairing)
        found = detect_one(rows, moved)
        out.append(found.withColumn("att", F.coalesce(*(F.when(F.col("att") == k, F.lit(v)) for k, v in back.items()))))
    return reduce(DataFrame.unionByName, out)


def detect(report: DataFrame, rules: list, strategy: str = "auto") -> DataFrame:
    """All rules' violations in one table."""
    return reduce(DataFrame.unionByName, [detect_one(report, r, strategy) for r in rules])


def alternative_fixes(report: DataFrame, rule: DenialRule | FunctionalDependency) -> DataFrame:
    """(vid, fix): each violation with the conditions of which any one would cure it."""
    fixes = [F.lit(f"{a} {op} {b}") for a, op, b in inverse_predicates(rule)]
    return detect_one(report, rule).select("vid").distinct().select("vid", F.explode(F.array(*fixes)).alias("fix"))


def holds(report: DataFrame, rule) -> bool:
    return detect_one(report, rule).limit(1).isEmpty()


def holds_all(report: DataFrame, rules: list) -> bool:
    return detect(report, rules).limit(1).isEmpty()


def error_rows(violations: DataFrame) -> DataFrame:
    return violations.select("tid").distinct()
