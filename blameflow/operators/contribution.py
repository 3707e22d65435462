"""How much each source cell contributes to each violation: scores go down the plan level by level, for all violations at once."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.plan import Aggregate, added, spec, traced_rows

CELLS = ["vid", "tid", "att", "need", "bound", "cs"]


def initial(violations: DataFrame, errors: DataFrame | None = None) -> DataFrame:
    """Every problem cell starts at 1; with errors, only the error cells."""
    cells = violations.select("vid", "tid", "att", "need", "bound").dropDuplicates(["vid", "tid", "att"])
    if errors is not None:
        cells = cells.join(errors.select("vid", "tid", "att").distinct(), ["vid", "tid", "att"], "left_semi")
    return cells.withColumn("cs", F.lit(1.0))


def step(node, tables: dict[str, DataFrame], cells: DataFrame, mode: str = "share", atts: list[str] | None = None) -> DataFrame:
    """Scores of the cells one level down, as (source, vid, tid, att, need, bound, cs). atts: the cells' attributes, if known.

    Share: a sum or average asked to be smaller blames its cells by v / total, asked to be larger by
    1 - v / total; a maximum or minimum blames the cells that break the requirement alike; all else, and totals
    that are not positive or hold negative values, shares alike. Null cells have no score.
    Sensitivity: the change of the aggregate without the cell, over the number of cells; without its only cell
    an aggregate falls to nothing and the change is its value.
    """
    b = traced_rows(node, tables, cells)
    aggs = node.aggs if isinstance(node, Aggregate) else {}
    out = []
    for att in sorted(r.att for r in cells.select("att").distinct().collect()) if atts is None else atts:  # attributes of the rules
        own = cells.filter(F.col("att") == att).drop("att")
        fn, column, scale = spec(aggs[att]) if att in aggs else (None, att, None)
        ids = {x: F.col(f"`tid@{x}`") for x in b.leaves}
        rows = b.rows.select("tid", *ids.values(), F.col(column).alias("_x"))
        kind = dict(rows.dtypes)["_x"]
        numeric = kind.split("(")[0] in ("double", "float", "int", "bigint", "smallint", "tinyint", "decimal")
        per_leaf: dict[str, list[str]] = {}
        for leaf, c in b.origin.get(column, []):
            per_leaf.setdefault(leaf, []).append(c)
        n_columns = sum(map(len, per_leaf.values())) or 1
        put = lambda met, leaf, c, cs: out.append(met.filter(ids[leaf].isNotNull()).select(F.lit(b.source(leaf)).alias("source"), "vid", ids[leaf].alias("tid"), F.lit(c).alias("att"), "need", F.lit(None).cast("double").alias("bound"), cs.alias("cs")))
        if (numeric and fn in ("sum", "avg", "max", "min")) or (mode == "sensitivity" and fn in ("count", "count_distinct")):
            rows = rows.filter("_x is not null").withColumn("_v", F.col("_x").cast("double"))
            if mode == "sensitivity":
                met = own.join(_changes(rows, fn, kind, scale), "tid").withColumn("_s", F.col("cs") * F.col("_d") / F.col("_n") / n_columns)
            else:
                total = rows.groupBy("tid").agg(F.sum(added("_x", kind, scale)).cast("double").alias("_sum"), F.min("_v").alias("_least"), F.count(F.lit(1)).alias("_n"))
                met = own.join(rows.join(total, "tid"), "tid")
                alike = F.lit(1.0) / F.col("_n")
                if fn in ("sum", "avg"):
                    fine = (F.col("_least") >= 0) & (F.col("_sum") > 0)
                    part = F.col("_v") / F.col("_sum")
                    share = F.when(fine & (F.col("need") == "LE"), part).when(fine & (F.col("need") == "GE"), 1 - part).otherwise(alike)
                else:
                    breaks = F.when(F.col("need") == "LE", F.col("_v") > F.col("bound")).when(F.col("need") == "GE", F.col("_v") < F.col("bound"))
                    many = met.filter(breaks).groupBy("vid", "tid").agg(F.count(F.lit(1)).alias("_b"))
                    met = met.join(many, ["vid", "tid"], "left")
                    share = F.when(F.col("_b").isNull(), alike).when(breaks, 1 / F.col("_b")).otherwise(0.0)
                met = met.withColumn("_s", F.col("cs") * share / n_columns)
            for leaf, columns in per_leaf.items():
                for c in columns:
                    put(met, leaf, c, F.col("_s"))
        else:
            if not per_leaf:
                continue
            leaves = F.array(*(F.struct(F.lit(leaf).alias("leaf"), F.lit(b.source(leaf)).alias("source"), ids[leaf].alias("child"), F.array(*map(F.lit, columns)).alias("columns")) for leaf, columns in per_leaf.items()))
            child = rows.filter("_x is not null").select(F.col("tid").alias("_row"), F.explode(leaves).alias("_c")).filter("_c.child is not null").select("_row", "_c.*").distinct()
            n = child.groupBy("_row", "leaf").agg(F.count(F.lit(1)).alias("_n"))
            met = own.join(child.join(n, ["_row", "leaf"]), F.col("tid") == F.col("_row"))
            out.append(met.select("source", "vid", F.col("child").alias("tid"), F.explode("columns").alias("att"), "need", F.lit(None).cast("double").alias("bound"), (F.col("cs") / F.col("_n") / F.size("columns")).alias("cs")))
    return accumulate(reduce(DataFrame.unionByName, out)) if out else cells.select(F.lit("").alias("source"), *CELLS).limit(0)


def _changes(rows: DataFrame, fn: str, kind: str, scale: int | None) -> DataFrame:
    """Rows with ``_d``, by how much their report row's aggregate changes without them, and ``_n``, its cells."""
    total = rows.groupBy("tid").agg(F.sum(added("_x", kind, scale)).cast("double").alias("_sum") if fn in ("sum", "avg") else F.lit(0.0).alias("_sum"), F.count(F.lit(1)).alias("_n"))
    v, n, s = F.col("_v"), F.col("_n"), F.col("_sum")
    if fn in ("max", "min"):  # only the one best cell changes it, by the distance to the next
        order = Window.partitionBy("tid").orderBy(v.desc() if fn == "max" else v.asc())
        two = rows.withColumn("_k", F.row_number().over(order)).filter("_k <= 2").groupBy("tid").agg(F.max(F.when(F.col("_k") == 1, v)).alias("_top"), F.max(F.when(F.col("_k") == 2, v)).alias("_next"))
        change = F.when(v == F.col("_top"), F.abs(v - F.coalesce("_next", F.lit(0.0)))).otherwise(0.0)
        return rows.join(total, "tid").join(two, "tid").withColumn("_d", change)
    if fn == "count_distinct":  # values that one cell alone holds
        held = rows.groupBy("tid", "_x").agg(F.count(F.lit(1)).alias("_m"))
        return rows.join(held, ["tid", "_x"]).join(total, "tid").withColumn("_d", (F.col("_m") == 1).cast("double"))
    change = {"sum": F.abs(v), "avg": F.when(n > 1, F.abs(s / n - (s - v) / (n - 1))).otherwise(F.abs(v)), "count": F.lit(1.0)}[fn]
    return rows.join(total, "tid").withColumn("_d", change)


def accumulate(scores: DataFrame) -> DataFrame:
    """A cell under several parents has the sum of its shares."""
    return scores.groupBy("source", "vid", "tid", "att").agg(F.first("need").alias("need"), F.first("bound").alias("bound"), F.sum("cs").alias("cs"))


def contribution_scores(node, tables: dict[str, DataFrame], violations: DataFrame, errors: DataFrame | None = None, mode: str = "share") -> DataFrame:
    """(source, tid, att, vid, cs) for the cells of all sources."""
    atts = sorted(r.att for r in (violations if errors is None else errors).select("att").distinct().collect())
    return _down(node, tables, initial(violations, errors), mode, atts).select("source", "tid", "att", "vid", "cs")


def alike_contribution(node, tables: dict[str, DataFrame], keys: DataFrame, atts: list[str], sources: set[str] | None = None) -> DataFrame:
    """(source, tid, row, cs): what contribution_scores and tuple_contribution give of the report rows in keys (tid), whose
    cells of these attributes start at 1 each, by one reading. The attributes are no aggregates and not null there, and the
    report has one level. sources: only tuples of these tables."""
    b = traced_rows(node, tables, keys)
    weight: dict[str, list[int]] = {}  # by leaf: of each attribute and column below it, among how many columns it is shared
    for att in atts:
        per_leaf: dict[str, list[str]] = {}
        for leaf, c in b.origin.get(att, []):
            per_leaf.setdefault(leaf, []).append(c)
        for leaf, columns in per_leaf.items():
            weight.setdefault(leaf, []).extend([len(columns)] * len(columns))
    weight = {x: k for x, k in weight.items() if sources is None or b.source(x) in sources}
    if not weight:
        return b.rows.select(F.lit("").alias("source"), "tid", F.col("tid").alias("row"), F.lit(0.0).alias("cs")).limit(0)
    one = lambda x, n: reduce(lambda p, q: p + q, [F.lit(1.0) / n / k for k in weight[x]])
    child = lambda x: F.struct(F.lit(x).alias("leaf"), F.lit(b.source(x)).alias("source"), F.col(f"`tid@{x}`").alias("child"), one(x, F.lit(1)).alias("cs"))
    rows = b.rows.select(F.col("tid").alias("row"), F.explode(F.filter(F.array(*map(child, weight)), lambda w: w["child"].isNotNull())).alias("w")).select("row", "w.*")
    if isinstance(node, Aggregate):
        rows = rows.distinct()
        n = rows.groupBy("row", "leaf").agg(F.count(F.lit(1)).alias("_n"))
        rows = rows.join(n, ["row", "leaf"]).withColumn("cs", reduce(lambda p, x: p.when(F.col("leaf") == x, one(x, F.col("_n"))), weight, F.when(F.lit(False), 0.0)))
    elif len({b.source(x) for x in weight}) == len(weight):
        return rows.select("source", F.col("child").alias("tid"), "row", "cs")
    return rows.groupBy("source", F.col("child").alias("tid"), "row").agg(F.sum("cs").alias("cs"))


def _down(node, tables, cells, mode, atts=None) -> DataFrame:
    found = step(node, tables, cells, mode, atts)
    b = traced_rows(node, tables)
    levels = {b.source(x): leaf for x, leaf in b.leaves.items() if isinstance(leaf, Aggregate)}
    if not levels:
        return found
    done = [found.filter(~F.col("source").isin(list(levels)))]
    done += [_down(leaf, tables, found.filter(F.col("source") == name).select(*CELLS), mode) for name, leaf in levels.items()]
    return accumulate(reduce(DataFrame.unionByName, done))


def tuple_contribution(cells: DataFrame) -> DataFrame:
    return cells.groupBy("source", "tid", "vid").agg(F.sum("cs").alias("cs"))


def combined_scores(contribution: DataFrame, removal: DataFrame) -> DataFrame:
    """(source, tid, vid, cs, rs, c) with c = cs + rs."""
    both = contribution.join(removal, ["source", "tid", "vid"], "full")
    cs, rs = F.coalesce("cs", F.lit(0.0)), F.coalesce("rs", F.lit(0))
    return both.select("source", "tid", "vid", cs.alias("cs"), rs.cast("int").alias("rs"), (cs + rs).alias("c"))
