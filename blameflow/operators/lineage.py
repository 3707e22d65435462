"""Which source tuples a report tuple comes from, by running the query's row part again for the wanted keys."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.plan import Aggregate, traced_rows


def problem_keys(cells: DataFrame) -> DataFrame:
    return cells.select("tid").distinct()


def edges(node, tables: dict[str, DataFrame], keys: DataFrame | None = None) -> DataFrame:
    """(parent_tid, child_rel, child_tid) of one level: a report row and the leaf tuples under it."""
    b = traced_rows(node, tables, keys)
    pairs = F.array(*(F.struct(F.lit(b.source(x)).alias("child_rel"), F.col(f"`tid@{x}`").alias("child_tid")) for x in b.leaves))
    return b.rows.select(F.col("tid").alias("parent_tid"), F.explode(pairs).alias("e")).select("parent_tid", "e.*").filter("child_tid is not null").distinct()


def trace_tree(node, tables: dict[str, DataFrame], keys: DataFrame | None = None) -> list[DataFrame]:
    """Edges of every level, the report's first."""
    level = edges(node, tables, keys)
    out = [level]
    for name, leaf in traced_rows(node, tables).leaves.items():
        if isinstance(leaf, Aggregate):
            out += trace_tree(leaf, tables, level.filter(F.col("child_rel") == name).select(F.col("child_tid").alias("tid")))
    return out


def trace(node, tables: dict[str, DataFrame], keys: DataFrame | None = None) -> dict[str, DataFrame]:
    """Distinct source tuples (tid) of each source."""
    b = traced_rows(node, tables, keys)
    found: dict[str, list[DataFrame]] = {}
    for name, leaf in b.leaves.items():
        own = b.rows.select(F.col(f"`tid@{name}`").alias("tid")).filter("tid is not null").distinct()
        below = trace(leaf, tables, own) if isinstance(leaf, Aggregate) else {leaf.table: own}
        for k, v in below.items():
            found.setdefault(k, []).append(v)
    return {k: reduce(DataFrame.unionByName, v).distinct() if len(v) > 1 else v[0] for k, v in found.items()}
