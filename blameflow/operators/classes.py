"""Scores of errors without a row for each pair of a dependency.

In a group that disagrees, the wrong rows are those that differ from the majority's value. Every pair of a wrong row with
a right one holds the same error cell, and a source tuple scores alike in all of them unless it lies under both rows. So
they are one class of violations with its count. Pairs of two wrong rows, and pairs that share a tuple, stay single.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.plan import Aggregate, Settled, compiled, spec, traced_rows
from .detect import VIOLATIONS, on_report, violations_of_pairs
from .explain import scores_of
from .lineage import edges
from .removal import changing, removal_scores, without_tuple
from .repair import CELL, majority, repair_cells
from .rules import DenialRule, FunctionalDependency
from .state import cut

_MANY = "\x01"  #: ends the id of a class; ids of pairs name two rows


@dataclass(frozen=True)
class Grouped:
    """rows: violations' cells, of a class the wrong cell alone. classes: (vid, tid, n). total: violations, those without an error too."""

    rule: FunctionalDependency
    rows: DataFrame
    errors: DataFrame
    classes: DataFrame
    total: int


def group_pairs(node, tables: dict[str, DataFrame], report: DataFrame, rule: FunctionalDependency) -> Grouped | None:
    """A dependency's violations with their errors by majority; None where a tuple's removal may change the rule's own
    columns, or where the report has levels or the rule is no plain one: there the pairs are formed."""
    b, lhs, rhs = traced_rows(node, tables), list(rule.lhs), rule.rhs
    if rule.where or rule.constant is not None or rule.pairing != "all" or {*lhs, rhs} & set(changing(node, b)) or any(isinstance(x, Aggregate) for x in b.leaves.values()):
        return None
    rows = report.select("tid", *dict.fromkeys([*lhs, rhs])).filter(F.col(rhs).isNotNull())
    wrong = cut(rows.join(majority(report, rule).select("tid"), "tid", "left_semi"))
    right = cut(rows.join(wrong.select(*lhs).distinct(), lhs, "left_semi").join(wrong.select("tid"), "tid", "left_anti"))
    holds = {b.source(x) for x, _ in b.origin.get(rhs, [])}
    below = cut(edges(node, tables, wrong.select("tid").unionByName(right.select("tid"))).filter(F.col("child_rel").isin(list(holds))).withColumnRenamed("parent_tid", "tid"))
    key = lambda d, name: below.join(d, "tid").select("child_rel", "child_tid", *lhs, F.col("tid").alias(name))
    shared = cut(key(wrong, "t").join(key(right, "other"), ["child_rel", "child_tid", *lhs]).select("t", "other").distinct())
    two = wrong.select("tid", *lhs, rhs).alias("x").join(wrong.alias("y"), reduce(lambda p, q: p & q, [F.col(f"x.{c}") == F.col(f"y.{c}") for c in lhs], (F.col(f"x.{rhs}") != F.col(f"y.{rhs}")) & F.expr("x.tid < y.tid")))
    single = two.select(F.col("x.tid").alias("a"), F.col("y.tid").alias("b")).unionByName(shared.select(F.least("t", "other").alias("a"), F.greatest("t", "other").alias("b")))
    met = wrong.join(right.groupBy(*lhs).agg(F.count(F.lit(1)).alias("_all")), lhs).join(shared.groupBy(F.col("t").alias("tid")).agg(F.count(F.lit(1)).alias("_single")), "tid", "left")
    n = F.col("_all") - F.coalesce("_single", F.lit(0))
    met = cut(met.select(F.concat(F.lit(rule.name + "#"), "tid", F.lit(_MANY)).alias("vid"), "tid", n.alias("n"), F.col(rhs).cast("string").alias("val")).filter("n > 0"))
    need = next(x for _, c, x in rule.denial().cells() if c == rhs)
    cells = met.select("vid", F.lit(rule.name).alias("rule"), "tid", F.lit(rhs).alias("att"), "val", F.lit(None).cast("double").alias("val_num"), F.lit(need).alias("need"), F.lit(None).cast("double").alias("bound"), F.lit(1).alias("role"))
    every = cut(cells.unionByName(violations_of_pairs(report, rule, single)))
    errors = every.filter(F.col("att") == rhs).join(wrong.select("tid"), "tid", "left_semi").select(*CELL)
    return Grouped(rule, every, errors, met.select("vid", "tid", "n"), _pairs(rows, lhs, rhs))


def _pairs(rows: DataFrame, lhs: list[str], rhs: str) -> int:
    """Pairs of rows that agree on lhs and differ on rhs."""
    same = rows.dropna(subset=lhs).groupBy(*dict.fromkeys([*lhs, rhs])).agg(F.count(F.lit(1)).cast("decimal(38,0)").alias("n"))
    each = same.groupBy(*lhs).agg((F.sum("n") * F.sum("n") - F.sum(F.col("n") * F.col("n"))).alias("n"))
    return int(each.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]) // 2


def _blamed(node, tables: dict[str, DataFrame], rules: list) -> dict[str, set[str]]:
    """Of each denial or dependency, the tables that its columns come from, where the report has one level: an error
    there has cells in no other."""
    b = traced_rows(node, tables)
    if any(isinstance(x, Aggregate) for x in b.leaves.values()):
        return {}
    aggs = node.aggs if isinstance(node, Aggregate) else {}
    under = lambda c: {b.source(x) for x, _ in b.origin.get(spec(aggs[c])[1] if c in aggs else c, [])}
    plain = {r.name: r.denial() if isinstance(r, FunctionalDependency) else r for r in rules if isinstance(r, (DenialRule, FunctionalDependency))}
    found = {name: set().union(*(under(c) for _, c, _ in d.cells())) for name, d in plain.items()}
    return {name: some for name, some in found.items() if some}


def error_scores(node, tables: dict[str, DataFrame], rules: list) -> tuple[DataFrame, int]:
    """Scores (source, tid, vid, cs, rs, c, n) of errors, n the violations that a row stands for, and the number of all
    violations. Errors: dependencies by majority, other rules by a small hitting set."""
    tables = Settled(node, tables, cut)
    report = cut(compiled(node, tables))
    found = [group_pairs(node, tables, report, r) if isinstance(r, FunctionalDependency) else None for r in rules]
    grouped, rest = [g for g in found if g], [r for r, g in zip(rules, found) if not g]
    none = report.sparkSession.createDataFrame([], VIOLATIONS)
    formed = cut(on_report(node, tables, rest)) if rest else none
    own = lambda r: formed.filter(F.col("rule") == r.name)
    errors = [repair_cells(own(r), "majority", report, r) if isinstance(r, FunctionalDependency) else repair_cells(own(r)) for r in rest]
    violations = reduce(DataFrame.unionByName, [g.rows for g in grouped], formed)
    pairs = violations.filter(~F.col("vid").endswith(_MANY))
    sources = _blamed(node, tables, rules)
    removed = removal_scores(node, tables, rules, pairs, sources)
    for g in grouped:
        left = without_tuple(node, tables, g.classes.select("tid"), sources.get(g.rule.name)).join(g.classes, "tid")
        removed = removed.unionByName(left.select("source", F.col("child").alias("tid"), "vid", F.when(F.col("gone"), 1).otherwise(0).alias("rs")))
    wrong = cut(reduce(DataFrame.unionByName, [g.errors for g in grouped] + errors))
    scores = scores_of(node, tables, rules, wrong, violations=violations, removed=removed)
    times = reduce(DataFrame.unionByName, [g.classes.select("vid", "n") for g in grouped], none.select("vid", F.lit(0).cast("long").alias("n")))
    return scores.join(times, "vid", "left").withColumn("n", F.coalesce("n", F.lit(1))), formed.select("vid").distinct().count() + sum(g.total for g in grouped)
