"""Does a violation vanish without one source tuple? Aggregates are corrected, level by level, by what the tuple gave them."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.plan import Aggregate, Block, Scan, added, compiled, spec, traced_rows
from .detect import detect
from .rules import CodeRule, DenialRule, FunctionalDependency, SqlRule, column_of
from .state import cut

WORLD = ["source", "child"]
_END = "\x01"


def _tables_under(node) -> set[str]:
    if isinstance(node, Scan):
        return {node.table}
    parts = (getattr(node, x) for x in ("child", "left", "right") if hasattr(node, x))
    return set().union(*map(_tables_under, [*parts, *getattr(node, "children", ())]))


def changing(node, b: Block) -> list[str]:
    """Columns of the report that may differ without a tuple: aggregates, and what is computed from aggregates below."""
    if isinstance(node, Aggregate):
        return list(node.aggs)
    return [c for c, o in b.origin.items() if any(isinstance(b.leaves[x], Aggregate) for x, _ in o)]


def without_tuple(node, tables: dict[str, DataFrame], keys: DataFrame, sources: set[str] | None = None) -> DataFrame:
    """(source, child, tid, gone, after_<column>...) of each report row and each source tuple under it: whether the
    row is gone without the tuple, and else what its columns are then. Rows that a selection over an aggregate
    kept out of the report stay out. sources: only tuples of these tables, of a report of one level."""
    b = traced_rows(node, tables, keys)
    groups: dict[str, list[str]] = {}
    for leaf, below in b.leaves.items():
        if isinstance(below, Scan):
            groups.setdefault(below.table, []).append(leaf)
    seen = set(groups)
    for below in b.leaves.values():
        if isinstance(below, Aggregate):
            if seen & (own := _tables_under(below)):
                raise NotImplementedError(f"{sorted(seen & own)} under several aggregates of one level: use removal_by_rerun")
            seen |= own
    groups = {table: leaves for table, leaves in groups.items() if sources is None or table in sources}
    best = isinstance(node, Aggregate) and any(a[0] in ("max", "min", "count_distinct") for a in node.aggs.values())
    out = [_of_table(node, b, table, leaves) for table, leaves in groups.items()] if best else [_of_tables(node, b, groups)] if groups else []
    out += [_of_level(node, tables, keys, b, leaf) for leaf, below in b.leaves.items() if isinstance(below, Aggregate)]
    return reduce(DataFrame.unionByName, out)


def _of_tables(node, b: Block, groups: dict[str, list[str]]) -> DataFrame:
    """A tuple of a table that the block scans, of all tables by one reading: its rows go."""
    every = F.array_distinct(F.array(*(F.struct(F.lit(table).alias("source"), F.col(f"`tid@{x}`").alias("child")) for table, leaves in groups.items() for x in leaves)))
    touched = b.rows.withColumn("_w", F.explode(F.filter(every, lambda w: w["child"].isNotNull()))).withColumn("source", F.col("_w.source")).withColumn("child", F.col("_w.child"))
    if isinstance(node, Aggregate):
        return _finished(node, b, _own(node, b, touched, "o"), None)
    kinds = dict(b.rows.dtypes)
    return touched.select(*WORLD, "tid", F.lit(True).alias("gone"), *(F.lit(None).cast(kinds[c]).alias(f"after_{c}") for c in changing(node, b)))


def _of_table(node, b: Block, table: str, leaves: list[str]) -> DataFrame:
    """The same of one table, under an aggregate that cannot be corrected by sums."""
    ids = F.array_compact(F.array_distinct(F.array(*(F.col(f"`tid@{x}`") for x in leaves))))
    touched = b.rows.withColumn("child", F.explode(ids)).withColumn("source", F.lit(table))
    best = {n: spec(a) for n, a in node.aggs.items() if a[0] in ("max", "min", "count_distinct")}
    if best and len(leaves) > 1:
        none = reduce(lambda x, y: x & y, [F.coalesce(F.col(f"`tid@{x}`") != F.col("child"), F.lit(True)) for x in leaves])
        rest = touched.select(*WORLD, "tid").distinct().join(b.rows, "tid").filter(none)
        return _corrected(node, b, touched, None, rest)
    each = _own(node, b, touched, "o")
    for n, (fn, c, _) in best.items():
        own = touched.filter(F.col(c).isNotNull()).groupBy("tid", "child")
        if fn == "count_distinct":  # values that no other tuple holds
            alone = touched.filter(F.col(c).isNotNull()).groupBy("tid", c).agg(F.countDistinct("child").alias("_k"), F.max("child").alias("child")).filter("_k = 1").groupBy("tid", "child").agg(F.count(F.lit(1)).alias(f"_lost_{n}"))
            every = b.rows.groupBy("tid").agg(F.countDistinct(c).alias(f"_all_{n}"))
            each = each.join(alone, ["tid", "child"], "left").join(every, "tid", "left").withColumn(f"_rest_{n}", F.col(f"_all_{n}") - F.coalesce(F.col(f"_lost_{n}"), F.lit(0)))
            continue
        # the best among the other tuples: of the two best, the one that is not its own
        top = own.agg((F.max if fn == "max" else F.min)(c).alias("_x"))
        up = F.col("_x").desc_nulls_last() if fn == "max" else F.col("_x").asc_nulls_last()
        two = top.withColumn("_k", F.row_number().over(Window.partitionBy("tid").orderBy(up, "child"))).filter("_k <= 2")
        two = two.groupBy("tid").agg(*(F.max(F.when(F.col("_k") == k, F.col(x))).alias(f"{x}_{k}") for k in (1, 2) for x in ("child", "_x")))
        two = two.select("tid", F.col("child_1").alias(f"_top_{n}"), F.col("_x_1").alias(f"_first_{n}"), F.col("_x_2").alias(f"_second_{n}"))
        each = each.join(two, "tid", "left").withColumn(f"_rest_{n}", F.when(F.col("child") == F.col(f"_top_{n}"), F.col(f"_second_{n}")).otherwise(F.col(f"_first_{n}")))
    return _finished(node, b, each, None)


def _of_level(node, tables, keys, b: Block, leaf: str) -> DataFrame:
    """A tuple under an aggregate below: the aggregate's rows it changes are read anew, with their values without it."""
    below = b.leaves[leaf]
    mark = f"tid@{leaf}"
    used = b.rows.select(F.col(f"`{mark}`").alias("tid")).filter("tid is not null").distinct()
    sub = cut(without_tuple(below, tables, used))
    touched = b.rows.join(sub.select(*WORLD, F.col("tid").alias(mark)), mark)
    changed = compiled(below, tables).join(used, "tid", "left_semi").join(sub.filter(~F.col("gone")).withColumnRenamed("source", "world@source").withColumnRenamed("child", "world@child"), "tid")
    changed = changed.select("tid", *below.keys, *(F.col(f"after_{n}").alias(n) for n in below.aggs), "world@source", "world@child")
    now = traced_rows(node, tables, keys, {below.name: changed}).rows
    now = now.filter("`world@source` is not null").withColumnRenamed("world@source", "source").withColumnRenamed("world@child", "child")
    if not isinstance(node, Aggregate):
        left = now.select(*WORLD, "tid", *(F.col(c).alias(f"after_{c}") for c in changing(node, b)), F.lit(False).alias("_there"))
        return touched.select(*WORLD, "tid").distinct().join(left, [*WORLD, "tid"], "left").select(*WORLD, "tid", F.coalesce("_there", F.lit(True)).alias("gone"), *(f"after_{c}" for c in changing(node, b)))
    rest = None
    if any(a[0] in ("max", "min", "count_distinct") for a in node.aggs.values()):
        worlds = touched.select(*WORLD, "tid").unionByName(now.select(*WORLD, "tid")).distinct()
        same = worlds.join(b.rows, "tid").join(sub.select(*WORLD, F.col("tid").alias(mark)), [*WORLD, mark], "left_anti")
        rest = same.unionByName(now.select(*same.columns), allowMissingColumns=True)
    return _corrected(node, b, touched, now, rest)


def _sums(node, b: Block, sign: str) -> list:
    kinds, out = dict(b.rows.dtypes), [F.count(F.lit(1)).alias(f"_{sign}_rows")]
    for n, a in node.aggs.items():
        fn, c, scale = spec(a)
        if fn in ("sum", "avg"):
            out.append(F.sum(added(c, kinds[c], scale)).alias(f"_{sign}s_{n}"))
        if fn in ("avg", "count", "sum"):
            out.append(F.count(c).alias(f"_{sign}n_{n}"))
    return out


def _own(node, b: Block, rows: DataFrame, sign: str) -> DataFrame:
    return rows.groupBy(*WORLD, "tid").agg(*_sums(node, b, sign))


def _corrected(node, b: Block, touched: DataFrame, now: DataFrame | None, rest: DataFrame | None) -> DataFrame:
    """rest: all rows that a changed report row has then, per tuple, for aggregates that cannot be corrected by sums."""
    each = _own(node, b, touched, "o")
    if now is not None:
        each = each.join(_own(node, b, now, "w"), [*WORLD, "tid"], "full")
    if rest is not None:
        fns = {"max": F.max, "min": F.min, "count_distinct": F.countDistinct}
        again = rest.groupBy(*WORLD, "tid").agg(*(fns[a[0]](a[1]).alias(f"_rest_{n}") for n, a in node.aggs.items() if a[0] in fns))
        each = each.join(again, [*WORLD, "tid"], "left")
    return _finished(node, b, each, now)


def _finished(node, b: Block, each: DataFrame, now: DataFrame | None) -> DataFrame:
    met = each.join(b.rows.groupBy("tid").agg(*_sums(node, b, "t")), "tid")
    zero = lambda name: F.coalesce(F.col(name), F.lit(0)) if name in met.columns else F.lit(0)
    left = lambda x: zero(f"_t{x}") - zero(f"_o{x}") + zero(f"_w{x}")
    after = []
    for n, a in node.aggs.items():
        if a[0] == "count":
            v = left(f"n_{n}")
        elif a[0] in ("sum", "avg"):
            some = left(f"n_{n}") > 0
            v = F.when(some, left(f"s_{n}").cast("double") / (left(f"n_{n}") if a[0] == "avg" else F.lit(1.0)))
        else:
            v = F.col(f"_rest_{n}")
        after.append(v.alias(f"after_{n}"))
    return met.select(*WORLD, "tid", (left("_rows") == 0).alias("gone"), *after)


def removal_scores(node, tables: dict[str, DataFrame], rules: list, violations: DataFrame | None = None, sources: dict[str, set[str]] | None = None) -> DataFrame:
    """(source, tid, vid, rs) of every tuple in a violation's lineage: 1 if the violation vanishes without it.
    Violations are those detected, or the given ones. sources: of a denial or dependency by its name, the tables whose
    tuples are asked for (without: all)."""
    report = compiled(node, tables)
    violations = cut(detect(report, rules)) if violations is None else violations
    by_rule = lambda r: violations.filter(F.col("rule") == r.name)
    return reduce(DataFrame.unionByName, [_of_denial(node, tables, report, r, by_rule(r), (sources or {}).get(r.name)) if isinstance(r, (DenialRule, FunctionalDependency)) else _of_check(node, tables, report, r, by_rule(r)) for r in rules])


def _of_denial(node, tables, report, rule, violations, sources=None) -> DataFrame:
    rule = rule.denial() if isinstance(rule, FunctionalDependency) else rule
    parts = range(1, rule.arity + 1)
    rows = violations.groupBy("vid").agg(*(F.max(F.when(F.col("role") == k, F.col("tid"))).alias(f"tid{k}") for k in parts))
    keys = violations.select("tid").distinct()
    left = cut(without_tuple(node, tables, keys, sources))
    may = [c.removeprefix("after_") for c in left.columns if c.startswith("after_")]
    used = sorted({c for p in rule.preds for c in filter(None, map(column_of, (p[0], p[2])))})
    held = cut(report.join(keys, "tid", "left_semi").select("tid", *sorted({c for _, c in used})))
    broken = rows
    for k in parts:
        broken = broken.join(held.select(F.col("tid").alias(f"tid{k}"), *(F.col(c).alias(f"v{k}_{c}") for j, c in used if j == k)), f"tid{k}")
    sides = None
    for k in parts:
        own = rows.select("vid", F.col(f"tid{k}").alias("tid")).join(left, "tid").select("vid", *WORLD, F.col("gone").alias(f"gone{k}"), *(F.col(f"after_{n}").alias(f"a{k}_{n}") for n in may))
        sides = own if sides is None else sides.join(own, ["vid", *WORLD], "full")
    sides = sides.join(broken, "vid")

    def value(side):
        c = column_of(side)
        if c is None:
            return F.lit(side)
        old = F.col(f"v{c[0]}_{c[1]}")
        return F.when(F.col(f"gone{c[0]}").isNotNull(), F.col(f"a{c[0]}_{c[1]}")).otherwise(old) if c[1] in may else old

    stands = reduce(lambda a, b: a & b, [F.coalesce(_compare(value(a), op, value(b)), F.lit(False)) for a, op, b in rule.preds])
    gone = reduce(lambda a, b: a | b, [F.coalesce(F.col(f"gone{k}"), F.lit(False)) for k in parts])
    return sides.select("source", F.col("child").alias("tid"), "vid", F.when(gone | ~stands, 1).otherwise(0).alias("rs"))


def _compare(x, op, y):
    return {"=": x == y, "!=": x != y, "<": x < y, "<=": x <= y, ">": x > y, ">=": x >= y}[op]


def _of_check(node, tables, report, rule: SqlRule | CodeRule, violations) -> DataFrame:
    """SQL and code rules judge again what is left without a tuple: of the rows that share the rule's ``by`` columns
    with a violation, those that remain, with their values then. One judgement holds many such worlds: ids carry
    the world, and so do the by columns, which the rule only compares for equality."""
    by = list(rule.by) if isinstance(rule, SqlRule) else rule.by()
    if not by:
        raise ValueError(f"{rule.name}: source modes need the columns that all rows of a violation share (by, group_by or row_local)")
    alike = lambda a, b: reduce(lambda x, y: x & y, [F.col(f"{a}.{c}").eqNullSafe(F.col(f"{b}.{c}")) for c in by])
    bad = violations.select("vid", "tid").distinct()
    dirty = report.join(bad.select("tid").distinct(), "tid", "left_semi").select(*by).distinct()
    rows = cut(report.alias("r").join(dirty.alias("d"), alike("r", "d"), "left_semi"))
    left = cut(without_tuple(node, tables, rows.select("tid")))
    lineage = left.select(*WORLD, "tid").join(bad, "tid").select(*WORLD, "vid").distinct()
    kept = left.join(lineage.select(*WORLD).distinct(), WORLD, "left_semi")  # worlds without a tuple of some violation
    worlds = kept.join(rows.select("tid", *(c for c in by if c != "tid")), "tid").select(*WORLD, *by).distinct()
    may = [c.removeprefix("after_") for c in left.columns if c.startswith("after_")]
    met = rows.alias("r").join(worlds.alias("w"), alike("r", "w")).select("w.source", "w.child", "r.*").join(kept, [*WORLD, "tid"], "left")
    met = met.filter(~F.coalesce("gone", F.lit(False)))
    now = lambda c: F.when(F.col("gone").isNotNull(), F.col(f"after_{c}")).otherwise(F.col(c)) if c in may else F.col(c)
    world = F.concat_ws("\x02", *WORLD)
    view = met.select(world.alias("_world"), *(now(c).alias(c) for c in report.columns))
    if isinstance(rule, SqlRule):
        mark = lambda c: F.struct(F.col("_world"), F.col(c).alias("value")).alias(c) if c in by else F.col(c)
        found = report.sparkSession.sql(rule.sql, report=view.select(F.concat("_world", F.lit(_END), "tid").alias("tid"), *(mark(c) for c in report.columns if c != "tid")))
        found = found.select(F.substring_index("tid", _END, 1).alias("_world"), F.col("vid").cast("string").alias("vid"))
        still = found.select("_world", F.replace("vid", F.concat("_world", F.lit(_END)), F.lit("")).alias("vid"))
    else:
        still = _code_again(view, rule, report.columns)
    still = still.distinct().withColumn("_there", F.lit(True))
    named = lineage.withColumn("_world", world).withColumn("short", F.expr(f"substring(vid, {len(rule.name) + 2})"))
    scored = named.join(still.withColumnRenamed("vid", "short"), ["_world", "short"], "left")
    return scored.select("source", F.col("child").alias("tid"), "vid", F.when(F.col("_there"), 0).otherwise(1).alias("rs"))


def _code_again(view: DataFrame, rule: CodeRule, columns: list[str]) -> DataFrame:
    """(_world, vid) that the function finds in each world."""
    run = lambda g: pd.DataFrame(rule.fn(g), columns=["vid", "tid", "att"])
    schema = "_world string, vid string"
    if not (rule.keyed or rule.row_local):  # a call for each world and group, dealt over the cluster

        def one(g: pd.DataFrame) -> pd.DataFrame:
            return run(g[columns]).assign(_world=g["_world"].iloc[0])[["_world", "vid"]]

        return view.groupBy("_world", *rule.group_by).applyInPandas(one, schema)
    by = rule.by()

    def many(g: pd.DataFrame) -> pd.DataFrame:
        code = g.groupby(["_world", *by], dropna=False, sort=False).ngroup()
        rows = g[columns].assign(tid=[f"{c}{_END}{t}" for c, t in zip(code, g["tid"])])
        if by != ["tid"]:
            rows[by[0]] = code
        found = run(rows)
        parts = [str(t).split(_END, 1)[0] for t in found["tid"]]
        worlds = {str(c): x for c, x in zip(code, g["_world"])}
        vids = [str(v).replace(p + _END, "") for v, p in zip(found["vid"], parts)]
        return pd.DataFrame([(worlds[p], v) for p, v in zip(parts, vids)], columns=["_world", "vid"])

    buckets = 16 * int(view.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return view.withColumn("_deal", F.pmod(F.xxhash64("_world", *by), F.lit(buckets))).groupBy("_deal").applyInPandas(many, schema)


def removal_by_rerun(node, tables: dict[str, DataFrame], rules: list, source: str, tids: list[str]) -> dict[str, set[str]]:
    """For tests: the whole report again without each tuple; tid -> violations that vanish."""
    before = {r.vid for r in detect(compiled(node, tables), rules).select("vid").distinct().collect()}
    out = {}
    for t in tids:
        less = {**tables, source: tables[source].filter(F.col("tid") != t)}
        out[t] = before - {r.vid for r in detect(compiled(node, less), rules).select("vid").distinct().collect()}
    return out
