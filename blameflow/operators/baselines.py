"""Methods to compare with: influence of predicates on aggregates, flips of classifier inputs, all removals."""

from __future__ import annotations

from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.plan import added
from .mine import exploded, text_of


def aggregate_influence(rows: DataFrame, group: str, value: str, flagged: DataFrame, attrs: list[str], c: float = 1.0, max_pred: int | None = 2, fn: str = "avg", scale: int | None = None) -> DataFrame:
    """(text, n_pred, influence): mean fall of the flagged groups' aggregate without the pattern's rows, over
    (rows removed)**c, less the largest change of a group that is not flagged. Rows are first added up by group
    and combination of values. scale: as in Aggregate."""
    bad = flagged.select(F.col(group)).distinct().withColumn("bad", F.lit(True))
    kind = dict(rows.dtypes)[value]
    names = sorted(attrs)
    summed = rows.groupBy(group, *(F.col(a).cast("string").alias(a) for a in names)).agg(F.sum(added(value, kind, scale)).alias("ps"), F.count(value).alias("n"))
    total = summed.groupBy(group).agg(F.sum("ps").cast("double").alias("s"), F.sum("n").alias("m"))
    parts = exploded(summed, names, max_pred, group, "ps").groupBy("p", "n_pred", group).agg(F.sum("ps").cast("double").alias("ps"), F.sum("n").alias("pn"))
    met = parts.join(total, group).join(bad, group, "left").withColumn("bad", F.coalesce("bad", F.lit(False)))
    left = F.col("m") - F.col("pn")
    change = F.col("ps") if fn == "sum" else F.when(left > 0, F.col("s") / F.col("m") - (F.col("s") - F.col("ps")) / left).otherwise(F.col("s") / F.col("m"))
    met = met.filter("pn > 0").withColumn("inf", change / F.pow(F.col("pn"), F.lit(c)))
    n_bad = flagged.select(group).distinct().count()
    out = met.groupBy("p", "n_pred").agg((F.coalesce(F.sum(F.when(F.col("bad"), F.col("inf"))), F.lit(0.0)) / max(1, n_bad)).alias("up"), F.coalesce(F.max(F.when(~F.col("bad"), F.abs("inf"))), F.lit(0.0)).alias("down"))
    return out.select(text_of(names).alias("text"), "n_pred", F.round(F.col("up") - F.col("down"), 6).alias("influence"))


def classifier_trace(df: DataFrame, inputs: list[str], outputs: dict[str, str], truth: dict[str, str], neutral: dict[str, float]) -> DataFrame:
    """(input, flips): wrong outputs that setting one input to its neutral value puts right. Outputs are SQL
    conditions over the inputs, truth names the columns that hold what they should be."""
    flips = []
    for c in inputs:
        right = sum((F.when((F.expr(e) != F.col(truth[o])) & (F.expr(_with(e, c, neutral[c])) == F.col(truth[o])), 1).otherwise(0) for o, e in outputs.items()), F.lit(0))
        flips.append(F.sum(right).cast("long").alias(c))
    row = df.agg(*flips)
    return row.select(F.explode(F.array(*(F.struct(F.lit(c).alias("input"), F.col(c).alias("flips")) for c in inputs))).alias("x")).select("x.*")


def _with(expression: str, column: str, value: float) -> str:
    import re

    return re.sub(rf"\b{column}\b", f"({value!r})", expression)


def removal_subsets_exact(values: dict[str, float], cures, max_size: int) -> list[set[str]]:
    """All sets of tuples up to max_size whose removal cures; as many are tried as there are such sets."""
    return [set(s) for n in range(1, max_size + 1) for s in combinations(sorted(values), n) if cures({k: v for k, v in values.items() if k not in s})]




def removal_subsets(rows: DataFrame, group: str, cap: int, max_size: int) -> DataFrame:
    """(group, size, sets): of each group of rows (group, tid, value; whole numbers), how many sets of up to max_size
    bring the group's sum to the cap or below, or leave nothing of it, when they are removed."""
    kind = dict(rows.dtypes)[group]

    def count(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        found = removal_subsets_exact(dict(zip(g["tid"], map(int, g["value"]))), lambda left: not left or sum(left.values()) <= cap, max_size)
        sizes = pd.Series([len(s) for s in found], dtype="int64").value_counts()
        return pd.DataFrame({group: [key[0]] * len(sizes), "size": sizes.index, "sets": sizes.to_numpy()})

    return rows.select(group, "tid", "value").groupBy(group).applyInPandas(count, f"{group} {kind}, size long, sets long")
