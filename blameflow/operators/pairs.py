"""Scores and splits of a dependency's violations without a row for each pair.

Two rows that agree on the left side and differ on the right side are a violation, so a group's violations grow with its
square. But a source tuple scores alike in all pairs of its row unless it lies under both rows. So scores are kept by row,
and a row knows its group and its value there; what a splitter asks of all pairs follows from the group's values.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.plan import Aggregate, Project, Scan, Select, Settled, UnionAll, compiled, traced_rows
from .contribution import alike_contribution
from .detect import VIOLATIONS, on_report, validate
from .explain import SPLITTERS, Known, judged, scores_of
from .removal import changing, without_tuple
from .repair import majority
from .rules import FunctionalDependency
from .separate import marginal_gains
from .state import cut, discard

MOST_HELD = 30_000  #: open rows that the driver splits
SCORED = "source string, tid string, vid string, cs double, rs int, c double"


@dataclass(frozen=True)
class Rows:
    """One dependency. rows: (tid, g, v, n, total) of each row in a violation: group, value there, rows of the value and of
    the group. under: (source, child, tid, gone), see without_tuple. total: violations."""

    rule: FunctionalDependency
    rows: DataFrame
    under: DataFrame
    total: int


def _once(node) -> bool:
    """Whether the report's form shows that a tuple lies under one row at most: no joins, and no table read twice."""
    scans: list[str] = []

    def plain(at) -> bool:
        if isinstance(at, Scan):
            scans.append(at.table)
            return True
        if isinstance(at, UnionAll):
            return all([plain(c) for c in at.children])
        return isinstance(at, (Select, Project)) and plain(at.child)

    return plain(node.child if isinstance(node, Aggregate) else node) and len(scans) == len(set(scans))


def rows_of(node, tables: dict[str, DataFrame], report: DataFrame, rule, sources: set[str] | None = None) -> Rows | None:
    """None where pairs must be formed: the rule is no plain dependency, a tuple's removal may change its columns, the report
    has levels, or a tuple of the sources (without: all) lies under two rows of a violation."""
    b = traced_rows(node, tables)
    if not isinstance(rule, FunctionalDependency) or rule.where or rule.constant is not None or rule.pairing != "all" or {*rule.lhs, rule.rhs} & set(changing(node, b)) or any(isinstance(x, Aggregate) for x in b.leaves.values()):
        return None
    validate(rule, report.schema)
    lhs, rhs = list(rule.lhs), rule.rhs
    both = list(dict.fromkeys([*lhs, rhs]))
    held = report.select("tid", *both).dropna(subset=both)
    values = held.groupBy(*both).agg(F.min("tid").alias("v"), F.count(F.lit(1)).alias("n"))
    size = F.col("n").cast("decimal(38,0)")
    groups = values.groupBy(*lhs).agg(F.min("v").alias("g"), F.sum("n").alias("total"), F.count(F.lit(1)).alias("_k"), (F.sum(size) * F.sum(size) - F.sum(size * size)).alias("_pairs")).filter("_k > 1")
    groups = cut(groups.drop("_k"))
    total = int(groups.agg(F.coalesce(F.sum("_pairs"), F.lit(0))).first()[0]) // 2
    sized = values.join(groups.drop("_pairs"), lhs)
    name = lambda c: F.concat(F.lit(rule.name + "#"), c)
    rows = cut(held.join(sized, both).select("tid", name("g").alias("g"), "v", "n", "total", *both))
    under = cut(without_tuple(node, tables, rows.select("tid"), sources).select("source", "child", "tid", "gone"))
    if not _once(node):
        several = under.groupBy("source", "child").agg(F.count(F.lit(1)).alias("_k")).filter("_k > 1")
        met = under.join(several, ["source", "child"], "left_semi").join(rows, "tid")
        if not met.groupBy("source", "child", "g").agg(F.min("v").alias("a"), F.max("v").alias("b")).filter("a <> b").isEmpty():
            return None
    return Rows(rule, rows.select("tid", "g", "v", "n", "total"), under, total)


@dataclass(frozen=True)
class Scored:
    """Combined scores: of single violations as scores_of() has them, and members (source, tid, row, g, v, n, total, cs, rs, c)
    of all pairs of the rows; values: (g, v, n, total) of the groups. total: violations."""

    single: DataFrame
    members: DataFrame | None
    values: DataFrame | None
    total: int

    def split(self, name: str, opening_cost: float = 1.0) -> DataFrame:
        """(source, tid) of a splitter by its name."""
        if self.members is None:
            return SPLITTERS[name](self.single, opening_cost).select("source", "tid")
        if name == "global":
            return global_rows(self, opening_cost)
        own = {"all": lambda m, _: m, "top": top_rows, "local": local_rows}[name](self.members, self.values)
        return SPLITTERS[name](self.single, opening_cost).select("source", "tid").unionByName(own.select("source", "tid")).distinct()

    def lineages(self) -> dict[str, int]:
        """Tuples with a score, by source."""
        every = self.single.select("source", "tid")
        every = every if self.members is None else every.unionByName(self.members.select("source", "tid"))
        return {r.source: r.n for r in every.groupBy("source").agg(F.countDistinct("tid").alias("n")).collect()}


@dataclass(frozen=True)
class Found:
    """Violations of a report: formed ones, and the rows of dependencies whose pairs are not formed."""

    rules: list  #: whose violations are formed
    formed: DataFrame
    rows: list[Rows]

    def tids(self) -> DataFrame:
        """Report rows in violations."""
        return reduce(DataFrame.unionByName, [r.rows.select("tid") for r in self.rows], self.formed.select("tid")).distinct()


def find(node, tables: dict[str, DataFrame], rules: list, sources: set[str] | None = None) -> Found:
    report = compiled(node, tables) if any(isinstance(r, FunctionalDependency) for r in rules) else None
    if report is not None and (isinstance(node, Aggregate) or not isinstance(tables, Settled)):
        report = cut(report)
    found = [rows_of(node, tables, report, r, sources) if report is not None else None for r in rules]
    rest = [r for r, x in zip(rules, found) if x is None]
    spark = next(iter(tables.values())).sparkSession
    return Found(rest, cut(on_report(node, tables, rest)) if rest else spark.createDataFrame([], VIOLATIONS), [x for x in found if x is not None])


def wrong_rows(report: DataFrame, found: Rows) -> DataFrame:
    """(tid) of a dependency's wrong cells by majority."""
    return found.rows.select("tid").join(majority(report, found.rule).select("tid"), "tid", "left_semi")


def scored(node, tables: dict[str, DataFrame], found: Found, errors: DataFrame | None = None, removed: DataFrame | None = None, sources: set[str] | None = None) -> Scored:
    """Scores of all violations; with errors, of those cells only (of rows: the rhs cells of those tids). removed: removal scores of the formed violations."""
    kept = lambda d: d if sources is None else d.filter(F.col("source").isin(sorted(sources)))
    spark = found.formed.sparkSession
    single = kept(scores_of(node, tables, found.rules, errors, violations=found.formed, removed=removed)) if found.rules else spark.createDataFrame([], SCORED)
    n = found.formed.select("vid").distinct().count() if found.rules else 0
    if not found.rows:
        return Scored(single, None, None, n)
    parts = []
    for x in found.rows:
        bad, atts = (x.rows, [*dict.fromkeys([*x.rule.lhs, x.rule.rhs])]) if errors is None else (errors, [x.rule.rhs])
        cells = alike_contribution(node, tables, bad.select("tid"), atts, sources)
        gone = x.under.select("source", F.col("child").alias("tid"), F.col("tid").alias("row"), F.when(F.col("gone"), 1).otherwise(0).alias("rs"))
        both = cells.join(gone, ["source", "tid", "row"], "full" if errors is None else "left").join(x.rows.withColumnRenamed("tid", "row"), "row")
        cs, rs = F.coalesce("cs", F.lit(0.0)), F.coalesce("rs", F.lit(0))
        parts.append(both.select("source", "tid", F.concat(F.lit(x.rule.name + "#"), "row").alias("row"), "g", "v", "n", "total", cs.alias("cs"), rs.cast("int").alias("rs"), (cs + rs).alias("c")))
    values = reduce(DataFrame.unionByName, [x.rows.select("g", "v", "n", "total").distinct() for x in found.rows])
    members = reduce(DataFrame.unionByName, parts)
    return Scored(cut(single), cut(members), cut(values), n + sum(x.total for x in found.rows))


def violation_scores(node, tables: dict[str, DataFrame], rules: list, sources: set[str] | None = None) -> Scored:
    """Scores of the sources' tuples (without: all) in all violations of a report."""
    tables = Settled(node, tables, cut)
    return scored(node, tables, find(node, tables, rules, sources), sources=sources)


def shared(node, tables: dict[str, DataFrame], rules: list, repair: str = "auto", repair_rule=None, trusted=None) -> Known:
    """What explain()'s modes have in common. Pairs of a dependency stay unformed where its errors are found by majority."""
    found = find(node, tables, rules if repair == "majority" and rules == [repair_rule] else [])
    if not found.rows:
        violations, wrong, removed = judged(node, tables, rules, repair, repair_rule, trusted)
        found = Found(rules, violations, [])
    else:
        wrong, removed = cut(wrong_rows(compiled(node, tables), found.rows[0])), None
    each = {"source_errors": scored(node, tables, found, wrong, removed), "source_violations": scored(node, tables, found, None, removed)}
    return Known(cut(found.tids()), cut(wrong.select("tid").distinct()), each)


def _low(rows: DataFrame, of: list[str], key: str) -> DataFrame:
    """(of..., _k1, _v1, _k2): from the least key by of and v, the least of each ``of`` with its v, and the least among its other values."""
    first = rows.groupBy(*of).agg(F.min(F.struct(key, "v")).alias("_f"))
    second = rows.join(first, of).filter(F.col("v") != F.col("_f.v")).groupBy(*of).agg(F.min(key).alias("_k2"))
    return first.select(*of, F.col(f"_f.{key}").alias("_k1"), F.col("_f.v").alias("_v1")).join(second, of, "left")


def _other() -> Column:
    """The least key among rows of other values."""
    return F.when(F.col("v") == F.col("_v1"), F.col("_k2")).otherwise(F.col("_k1"))


def _bare(members: DataFrame, values: DataFrame) -> DataFrame:
    """(source, g, v): values with a row that holds no member of the source."""
    with_some = members.groupBy("source", "g", "v").agg(F.countDistinct("row").alias("_some"))
    every = members.select("source", "g").distinct().join(values, "g")
    return every.join(with_some, ["source", "g", "v"], "left").filter(F.col("n") > F.coalesce("_some", F.lit(0))).select("source", "g", "v")


def top_rows(members: DataFrame, values: DataFrame) -> DataFrame:
    """Members whose score is the highest in some pair of their row: none in the row is higher, and another value has a row
    without higher ones."""
    best = members.groupBy("source", "g", "v", "row").agg(F.max("c").alias("m"))
    low = best.select("source", "g", "v", "m").unionByName(_bare(members, values).withColumn("m", F.lit(-1.0))).groupBy("source", "g", "v").agg(F.min("m").alias("m"))
    met = members.join(best.select("source", "row", "m"), ["source", "row"]).filter(F.col("c") == F.col("m")).drop("m")
    return met.join(_low(low, ["source", "g"], "m"), ["source", "g"]).filter(_other() <= F.col("c"))


def local_rows(members: DataFrame, values: DataFrame) -> DataFrame:
    """Members that the local split takes in some pair of their row: a score, and what higher ones of the pair exceed it by
    taken off, is above 0. Rows of a group that hold the same scores are one case."""
    counted = members.groupBy("source", "g", "v", "row", "c").agg(F.count(F.lit(1)).alias("k"))
    held = counted.groupBy("source", "g", "v", "row").agg(F.array_sort(F.collect_list(F.struct("c", "k"))).alias("held"))
    cases = cut(held.groupBy("source", "g", "v", "held").agg(F.count(F.lit(1)).alias("_rows")))
    nothing = _bare(members, values).withColumn("held", F.array().cast(cases.schema["held"].dataType))
    others = cases.drop("_rows").unionByName(nothing).groupBy("source", "g", F.col("held").alias("other")).agg(F.min("v").alias("_a"), F.max("v").alias("_b"))
    above = lambda a: F.aggregate(a, F.lit(0.0), lambda s, x: s + x["k"] * F.greatest(x["c"] - F.col("c"), F.lit(0.0)))
    one = cases.select("source", "g", "v", "held", F.explode(F.array_distinct(F.transform("held", lambda x: x["c"]))).alias("c")).filter("c > 0")
    met = one.join(others, ["source", "g"]).filter("_a <> v or _b <> v")
    least = met.groupBy("source", "g", "v", "held", "c").agg(F.min(above(F.col("other"))).alias("_over"))
    taken = least.filter(F.col("c") - above(F.col("held")) > F.col("_over")).select("source", "g", "v", "held", "c")
    rows = held.join(taken, ["source", "g", "v", "held"]).select("source", "row", "c")
    return members.join(rows, ["source", "row", "c"], "left_semi")


def _key() -> list:
    return [(-F.round("gain", 9)).alias("g"), (-F.round("total", 9)).alias("t"), "tid"]


def global_rows(s: Scored, opening_cost: float = 1.0, held: int = MOST_HELD) -> DataFrame:
    """separate.global_split over single violations and pairs by rows: in the same rounds, a pair's best score so far is that
    of its better row, so a row keeps its own, and a gain sums up over how many rows of other values have which."""
    n = F.col("n") if "n" in s.single.columns else F.lit(1)
    state = cut(s.single.select("source", "vid", "tid", "c", n.cast("long").alias("n")).withColumn("u", F.lit(0.0)))
    members = cut(s.members.select("source", "tid", "row", "g", "v", "c", (F.col("total") - F.col("n")).alias("n"), F.lit(0.0).alias("u")))
    opened, chosen = cut(members.limit(0).select("source", "row", "g", "v", "u")), None
    while True:
        some = opened.groupBy("source", "g", "v", "u").agg(F.count(F.lit(1)).alias("n"))
        if state.limit(held + 1).count() + members.limit(held + 1).count() <= held:
            left = some.join(members.select("source", "g").distinct(), ["source", "g"], "left_semi").collect()
            last = s.single.sparkSession.createDataFrame(_last(state.collect(), members.collect(), left, opening_cost), "source string, tid string")
            return (last if chosen is None else chosen.unionByName(last)).distinct()
        listed = lambda d, *of: d.groupBy(*of).agg(F.collect_list(F.struct("u", "n")).alias("_l"))
        every = listed(some.groupBy("source", "g", "u").agg(F.sum("n").alias("n")), "source", "g").withColumnRenamed("_l", "_every")
        alike = listed(some, "source", "g", "v").withColumnRenamed("_l", "_alike")
        met = members.join(every, ["source", "g"], "left").join(alike, ["source", "g", "v"], "left")
        lost = lambda a: F.coalesce(F.aggregate(a, F.lit(0.0), lambda x, y: x + y["n"] * F.greatest(F.least(F.col("c"), y["u"]) - F.col("u"), F.lit(0.0))), F.lit(0.0))
        gain = F.when(F.col("c") > F.col("u"), F.col("n") * (F.col("c") - F.col("u")) - (lost("_every") - lost("_alike"))).otherwise(0.0)
        paired = met.select("source", "tid", gain.alias("gain"), (F.col("n") * F.col("c")).alias("total"))
        alone = marginal_gains(state, 0.0).select("source", "tid", "gain", "total")
        gains = paired.unionByName(alone).groupBy("source", "tid").agg((F.sum("gain") - opening_cost).alias("gain"), F.sum("total").alias("total"))
        gains = cut(gains.filter("gain > 1e-9").select("source", "tid", F.struct(*_key()).alias("key")))
        own, mine = state.join(gains, ["source", "tid"]), members.join(gains, ["source", "tid"]).select("source", "tid", "row", "g", "v", "key")
        lone = own.join(own.groupBy("source", "vid").agg(F.min("key").alias("_least")), ["source", "vid"]).select("source", "tid", (F.col("key") == F.col("_least")).alias("win"))
        inside = mine.groupBy("source", "row").agg(F.min("key").alias("_least"))
        across = _low(mine.groupBy("source", "g", "v").agg(F.min("key").alias("key")), ["source", "g"], "key")
        both = mine.join(inside, ["source", "row"]).join(across, ["source", "g"])
        pairs = both.select("source", "tid", ((F.col("key") == F.col("_least")) & F.coalesce(F.col("key") < _other(), F.lit(True))).alias("win"))
        picked = cut(lone.unionByName(pairs).groupBy("source", "tid").agg(F.min("win").alias("all")).filter("all").select("source", "tid"))
        if picked.isEmpty():
            return chosen if chosen is not None else s.single.select("source", "tid").limit(0)
        chosen = picked if chosen is None else chosen.unionByName(picked)
        kept = lambda d: d.join(gains.select("source", "tid"), ["source", "tid"], "left_semi").join(picked, ["source", "tid"], "left_anti")
        got = state.join(picked, ["source", "tid"], "left_semi").groupBy("source", "vid").agg(F.max("c").alias("best"))
        better = F.greatest("u", F.coalesce("best", F.lit(0.0))).alias("u")
        next_state = cut(kept(state).join(got, ["source", "vid"], "left").select("source", "vid", "tid", "c", "n", better))
        rise = cut(members.join(picked, ["source", "tid"], "left_semi").groupBy("source", "row", "g", "v").agg(F.max("c").alias("u")))
        next_members = cut(kept(members).join(rise.select("source", "row", F.col("u").alias("best")), ["source", "row"], "left").select("source", "tid", "row", "g", "v", "c", "n", better))
        next_opened = cut(opened.unionByName(rise).filter("u > 0").groupBy("source", "row", "g", "v").agg(F.max("u").alias("u")))
        for old in (state, members, opened, rise, gains):
            discard(old)
        state, members, opened = next_state, next_members, next_opened


def _last(single: list, members: list, opened: list, opening_cost: float) -> list[tuple[str, str]]:
    """The rounds of global_rows over single rows (source, vid, tid, c, n, u), members (source, tid, row, g, v, c, n, u) and
    counts (source, g, v, u, n) of rows that have a best score: picks as (source, tid)."""
    alone: dict[tuple, list] = {}
    paired: dict[tuple, list] = {}
    best: dict[tuple, float] = {}  # of a violation or row
    counts: dict[tuple, dict] = {}
    for source, vid, tid, c, n, u in single:
        alone.setdefault((source, tid), []).append((("vid", source, vid), c, n))
        best["vid", source, vid] = u
    for source, tid, row, g, v, c, n, u in members:
        paired.setdefault((source, tid), []).append((("row", source, row), (source, g), v, c, n))
        best["row", source, row] = u
    for source, g, v, u, n in opened:
        counts.setdefault((source, g), {})[v, u] = n
    everyone = {*alone, *paired}
    total = {t: math.fsum([n * c for _, c, n in alone.get(t, ())] + [n * c for *_, c, n in paired.get(t, ())]) for t in everyone}
    out: list[tuple[str, str]] = []

    def gain(t: tuple) -> float:
        sums = [n * max(c - best[v], 0.0) for v, c, n in alone.get(t, ())]
        for row, g, v, c, n in paired.get(t, ()):
            if c > (u := best[row]):
                sums.append(n * (c - u))
                sums += [-k * (min(c, y) - u) for (x, y), k in counts.get(g, {}).items() if x != v and y > u]
        return math.fsum(sums) - opening_cost

    while everyone:
        keys = {t: (-round(x, 9), -round(total[t], 9), t[1]) for t in everyone if (x := gain(t)) > 1e-9}
        everyone = set(keys)
        least: dict[tuple, tuple] = {}
        by: dict[tuple, dict] = {}
        for t, key in keys.items():
            for place in [x[0] for x in alone.get(t, ())] + [x[0] for x in paired.get(t, ())]:
                least[place] = min(least.get(place, key), key)
            for _, g, v, *_ in paired.get(t, ()):
                own = by.setdefault(g, {})
                own[v] = min(own.get(v, key), key)
        two = {g: sorted((key, v) for v, key in own.items())[:2] for g, own in by.items()}
        beats = lambda key, g, v: all(key < k for k, x in two[g] if x != v)
        picked = [t for t, key in keys.items() if all(least[x[0]] == key for x in alone.get(t, ())) and all(least[x[0]] == key and beats(key, x[1], x[2]) for x in paired.get(t, ()))]
        for t in picked:
            for v, c, _ in alone.get(t, ()):
                best[v] = max(best[v], c)
            for row, g, v, c, _ in paired.get(t, ()):
                if c > (u := best[row]):
                    held = counts.setdefault(g, {})
                    if u > 0:
                        held[v, u] -= 1
                    held[v, c] = held.get((v, c), 0) + 1
                    best[row] = c
        everyone -= set(picked)
        out += picked
    return out
