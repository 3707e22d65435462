"""Accuracy and cost measures."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _quality(hit: DataFrame, found: DataFrame, true: DataFrame) -> DataFrame:
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    n = one(hit, "n_hit").crossJoin(one(found, "n_found")).crossJoin(one(true, "n_true"))  # three rows of one count each
    p, r = F.col("n_hit") / F.nullif("n_found", F.lit(0)), F.col("n_hit") / F.nullif("n_true", F.lit(0))
    f = F.coalesce(2 * p * r / F.nullif(p + r, F.lit(0.0)), F.lit(0.0))
    return n.select("n_hit", "n_found", "n_true", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(f, 6).alias("f"))


def error_quality(found: DataFrame, induced: DataFrame) -> DataFrame:
    """Precision (null if nothing is found), recall and F of tuples found to be errors."""
    found, induced = found.select("tid").distinct(), induced.select("tid").distinct()
    return _quality(found.join(induced, "tid", "left_semi"), found, induced)


def explanation_quality(relation: DataFrame, found: list[str], ground: list[str]) -> DataFrame:
    """The same over the tuples that explanations cover; each query is an SQL condition."""
    cover = lambda qs: relation.filter(" or ".join(f"({q})" for q in qs) or "false").select("tid").distinct()
    return _quality(cover(found).join(cover(ground), "tid", "left_semi"), cover(found), cover(ground))


def covered(combos: DataFrame, found: dict[str, list[str]], ground: list[str]) -> dict[str, dict]:
    """n_hit, n_found and n_true of several explanations by name, as explanation_quality counts them, over a relation's distinct
    combinations of values (see mine.combinations) in one reading."""
    meets = lambda qs: F.coalesce(F.expr(" or ".join(f"({q})" for q in qs) or "false"), F.lit(False))
    marks = combos.select("n", meets(ground).alias("_g"), *(meets(qs).alias(f"_{i}") for i, qs in enumerate(found.values())))
    some = lambda c, name: F.coalesce(F.sum(F.when(c, F.col("n"))), F.lit(0)).alias(name)
    row = marks.agg(some(F.col("_g"), "true"), *(e for i in range(len(found)) for e in (some(F.col(f"_{i}"), f"found_{i}"), some(F.col(f"_{i}") & F.col("_g"), f"hit_{i}")))).first()
    return {name: {"n_hit": row[f"hit_{i}"], "n_found": row[f"found_{i}"], "n_true": row["true"]} for i, name in enumerate(found)}


def condition(pattern: dict[str, str]) -> str:
    """SQL of a pattern, attribute -> value."""
    quote = lambda v: "'" + str(v).replace("\\", "\\\\").replace("'", "\\'") + "'"
    return " and ".join(f"cast(`{a}` as string) = {quote(v)}" for a, v in sorted(pattern.items()))


def query_precision(explanation: DataFrame, accepted: list[str]) -> DataFrame:
    """Accepted queries, by their text, over all."""
    return explanation.agg(F.round(F.avg(F.col("text").isin(accepted).cast("double")), 6).alias("precision"), F.count(F.lit(1)).alias("queries"))


def total_weight(explanation: DataFrame) -> DataFrame:
    return explanation.agg(F.count(F.lit(1)).alias("size"), F.round(F.sum("weight"), 6).alias("weight"))


def induction_stats(induced: DataFrame, lineage: DataFrame, violations: DataFrame) -> DataFrame:
    """One row: errors, the share inside the ground explanation, lineage, source error rate, violations."""
    i = induced.agg(F.count(F.lit(1)).alias("errors"), F.avg(F.col("in_ground").cast("double")).alias("explanation_rate"))
    v = violations.agg(F.countDistinct("vid").alias("violations"))
    both = i.crossJoin(lineage.select("tid").distinct().agg(F.count(F.lit(1)).alias("lineage"))).crossJoin(v)  # a row each
    return both.withColumn("error_rate", F.round(F.col("errors") / F.col("lineage"), 6))


class StageTimer:
    """Wall-clock seconds per stage."""

    def __init__(self):
        self.seconds: dict[str, float] = {}

    @contextmanager
    def stage(self, name: str):
        began = time.perf_counter()
        yield
        self.seconds[name] = self.seconds.get(name, 0.0) + time.perf_counter() - began
