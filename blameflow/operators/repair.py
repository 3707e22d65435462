"""Likely wrong cells of a report: what a repair would change."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .detect import run_code
from .rules import CodeRule, FunctionalDependency
from .state import cut, discard

CELL = ["vid", "rule", "tid", "att", "val"]


def hitting_set(violations: DataFrame) -> DataFrame:
    """A small set of cells that touches every violation. In each round all cells chosen that stand in more
    unresolved violations than every cell they share one with (ties: smaller tid, then attribute)."""
    todo, chosen = cut(violations.select("vid", "tid", "att").distinct()), None
    while not todo.isEmpty():
        n = todo.groupBy("tid", "att").agg(F.count(F.lit(1)).alias("n"))
        rows = todo.join(n, ["tid", "att"])
        least = rows.groupBy("vid").agg(F.min(F.struct((-F.col("n")).alias("n"), "tid", "att")).alias("w"))
        won = rows.join(least, "vid").withColumn("win", (F.col("w.tid") == F.col("tid")) & (F.col("w.att") == F.col("att")))
        picked = cut(won.groupBy("tid", "att").agg(F.min("win").alias("all")).filter("all").select("tid", "att"))
        chosen = picked if chosen is None else chosen.unionByName(picked)
        old, todo = todo, cut(todo.join(todo.join(picked, ["tid", "att"], "left_semi").select("vid").distinct(), "vid", "left_anti"))
        discard(old)
    found = violations.select(*CELL)
    return found.join(chosen, ["tid", "att"], "left_semi").select(*CELL) if chosen is not None else found.limit(0)


def majority(report: DataFrame, rule: FunctionalDependency) -> DataFrame:
    """Right-hand cells that differ from their group's most frequent value (ties: the smaller value): (tid, att, val)."""
    counts = report.groupBy(*rule.lhs, rule.rhs).agg(F.count(F.lit(1)).alias("_n"))
    best = counts.groupBy(*rule.lhs).agg(F.min(F.struct((-F.col("_n")).alias("_n"), F.col(rule.rhs).alias("_best"))).alias("_b"))
    rows = report.join(best, rule.lhs).filter(F.col(rule.rhs) != F.col("_b._best"))
    return rows.select("tid", F.lit(rule.rhs).alias("att"), F.col(rule.rhs).cast("string").alias("val"))


def repair_cells(violations: DataFrame, method: str = "hitting_set", report: DataFrame | None = None, rule=None, trusted: Column | None = None) -> DataFrame:
    """Error table (vid, rule, tid, att, val). Methods: hitting_set; majority (of a dependency); master: cells of
    rows that are not trusted; user: the rule's own repair, a function of a group that returns (tid, att)."""
    if method == "hitting_set":
        return hitting_set(violations)
    if method == "majority":
        wrong = majority(report, rule).select("tid", "att")
    elif method == "master":
        wrong = violations.select("tid", "att").distinct().join(report.filter(~trusted).select("tid"), "tid", "left_semi")
    elif method == "user":
        if not isinstance(rule, CodeRule) or rule.repair is None:
            raise ValueError("this rule has no repair; explain violations instead (modes target_violations, source_violations)")
        wrong = run_code(report, rule, rule.repair, ["tid", "att"])
    else:
        raise ValueError(f"no repair method {method!r}; tuples that are missing cannot be repaired")
    return violations.select(*CELL).join(wrong, ["tid", "att"], "left_semi")
