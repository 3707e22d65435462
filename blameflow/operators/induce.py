"""Errors put into a clean source, mostly inside a ground explanation."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def choose(lineage: DataFrame, ground: list[str], budget: int, n: float = 1.0, seed: str = "") -> DataFrame:
    """(tid, in_ground): ``budget`` tuples of the lineage, a share n of them inside the ground queries (SQL
    conditions), those of least md5: the same in every run. The limits are the induction's own size."""
    mark = F.md5(F.concat(F.lit(seed), F.col("tid")))
    inside = lineage.withColumn("in_ground", F.coalesce(F.expr(" or ".join(f"({g})" for g in ground) or "false"), F.lit(False)))
    k = round(budget * n)
    top = lambda flag, m: inside.filter(F.col("in_ground") == flag).orderBy(mark, "tid").limit(m).select("tid", "in_ground")
    return top(True, k).unionByName(top(False, budget - k))


def induce(table: DataFrame, lineage: DataFrame, ground: list[str], budget: int, changes: dict[str, Column], n: float = 1.0, seed: str = "") -> tuple[DataFrame, DataFrame]:
    """The table with changed columns on the chosen tuples, and the chosen tuples."""
    chosen = choose(lineage, ground, budget, n, seed)
    return changed(table, chosen, changes), chosen


def changed(table: DataFrame, chosen: DataFrame, changes: dict[str, Column]) -> DataFrame:
    """The table with changed columns on the chosen tuples."""
    marked = table.join(chosen.select("tid", F.lit(True).alias("_hit")), "tid", "left")
    return marked.select(*(F.when(F.col("_hit"), changes[c].cast(table.schema[c].dataType)).otherwise(F.col(c)).alias(c) if c in changes else F.col(c) for c in table.columns))
