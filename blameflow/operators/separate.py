"""Which scored tuples are likely errors: locally per violation, or globally over all of them."""

from __future__ import annotations

import math
from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .state import cut, discard

MOST_HELD = 100_000  #: open rows of scores that the driver splits


def separation_gain(scores: DataFrame) -> DataFrame:
    """(source, vid, tid, k, gain): the gain of the k highest tuples together.

    The gain of a set is its size-weighted score less its inner distances; over the sorted prefix it grows with
    tuple k by k * c_k less the sum of the higher scores.
    """
    order = Window.partitionBy("source", "vid").orderBy(F.col("c").desc(), "tid")
    k = F.row_number().over(order)
    above = F.coalesce(F.sum("c").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
    rows = scores.withColumn("k", k).withColumn("rise", k * F.col("c") - above)
    return rows.withColumn("gain", F.sum("rise").over(order.rowsBetween(Window.unboundedPreceding, 0)))


def pair_distance(scores: DataFrame) -> DataFrame:
    """(source, vid, a, b, distance): how far the scores of two tuples of a violation lie apart, each pair once. Quadratic
    in a violation's tuples, so splitters use the sorted prefix; this is for looking into single violations."""
    a, b = scores.select("source", "vid", F.col("tid").alias("a"), F.col("c").alias("ca")), scores.select("source", "vid", F.col("tid").alias("b"), F.col("c").alias("cb"))
    return a.join(b, ["source", "vid"]).filter("a < b").select("source", "vid", "a", "b", F.abs(F.col("ca") - F.col("cb")).alias("distance"))


def local_split(scores: DataFrame) -> DataFrame:
    """(source, tid): in each violation the prefix of highest scores until the gain stops rising; all violations together."""
    return separation_gain(scores).filter("rise > 0 and c > 0").select("source", "tid").distinct()


def facility_objective(scores: DataFrame, chosen: DataFrame, opening_cost: float = 1.0) -> DataFrame:
    """One row: each violation's best score among the chosen tuples, less the cost of opening them."""
    best = scores.join(chosen.select("source", "tid").distinct(), ["source", "tid"], "left_semi").groupBy("source", "vid").agg(F.max("c").alias("c"))
    n = chosen.select("source", "tid").distinct().count()
    return best.agg((F.coalesce(F.sum("c"), F.lit(0.0)) - F.lit(opening_cost * n)).alias("objective"))


def marginal_gains(scores: DataFrame, opening_cost: float = 1.0) -> DataFrame:
    """(source, tid, gain, total) given each violation's best score so far in column ``u`` (0 without); a row stands for
    ``n`` violations alike (1 without)."""
    u = F.col("u") if "u" in scores.columns else F.lit(0.0)
    n = F.col("n") if "n" in scores.columns else F.lit(1)
    return scores.groupBy("source", "tid").agg((F.sum(n * F.greatest(F.col("c") - u, F.lit(0.0))) - opening_cost).alias("gain"), F.sum(n * F.col("c")).alias("total"))


def global_split(scores: DataFrame, opening_cost: float = 1.0, held: int = MOST_HELD) -> DataFrame:
    """(source, tid): greedy facility location. A pick changes only gains of tuples that share a violation with it,
    so a round takes every tuple that is the best in all of its violations, and the result is the sequential one.
    What is still open shrinks from round to round; once it has ``held`` rows at most, the driver goes through the same rounds.
    A row with a column ``n`` stands for so many violations alike."""
    n = F.col("n") if "n" in scores.columns else F.lit(1)
    state = cut(scores.select("source", "vid", "tid", "c", n.cast("long").alias("n")).withColumn("u", F.lit(0.0)))
    chosen = None
    while True:
        if state.limit(held + 1).count() <= held:
            last = scores.sparkSession.createDataFrame(_last_rounds(state.collect(), opening_cost), "source string, tid string")
            chosen = last if chosen is None else chosen.unionByName(last)
            break
        gains = marginal_gains(state, opening_cost).filter("gain > 1e-9")
        alive = state.join(gains, ["source", "tid"])
        best = alive.groupBy("source", "vid").agg(F.min(F.struct((-F.round("gain", 9)).alias("g"), (-F.round("total", 9)).alias("t"), "tid")).alias("w"))
        win = alive.join(best, ["source", "vid"]).withColumn("win", F.col("w.tid") == F.col("tid"))
        picked = cut(win.groupBy("source", "tid").agg(F.min("win").alias("all")).filter("all").select("source", "tid"))
        if picked.isEmpty():
            break
        chosen = picked if chosen is None else chosen.unionByName(picked)
        got = state.join(picked, ["source", "tid"], "left_semi").groupBy("source", "vid").agg(F.max("c").alias("best"))
        kept = state.join(gains.select("source", "tid"), ["source", "tid"], "left_semi").join(picked, ["source", "tid"], "left_anti")
        old, state = state, cut(kept.join(got, ["source", "vid"], "left").select("source", "vid", "tid", "c", "n", F.greatest("u", F.coalesce("best", F.lit(0.0))).alias("u")))
        discard(old)
    return chosen if chosen is not None else scores.select("source", "tid").limit(0)


def _last_rounds(rows: list, opening_cost: float) -> list[tuple[str, str]]:
    """The rounds of global_split over rows (source, vid, tid, c, n, u): picks as (source, tid)."""
    of: dict[tuple, list] = {}
    for source, vid, tid, c, n, u in rows:
        if c is not None:
            of.setdefault((source, tid), []).append(((source, vid), c, n, u))
    best = {v: u for own in of.values() for v, _, _, u in own}
    total = {}
    out: list[tuple[str, str]] = []
    while of:
        keys = {}
        for t, own in list(of.items()):
            gain = math.fsum(n * max(c - best[v], 0.0) for v, c, n, _ in own) - opening_cost
            if gain > 1e-9:
                total[t] = total[t] if t in total else math.fsum(n * c for _, c, n, _ in own)
                keys[t] = (-round(gain, 9), -round(total[t], 9), t[1])
            else:
                del of[t]
        least: dict[tuple, tuple] = {}
        for t, own in of.items():
            for v, *_ in own:
                if v not in least or keys[t] < least[v]:
                    least[v] = keys[t]
        picked = [t for t, own in of.items() if all(least[v] == keys[t] for v, *_ in own)]
        for t in picked:
            for v, c, *_ in of.pop(t):
                best[v] = max(best[v], c)
        out += picked
    return out


def split_all(scores: DataFrame) -> DataFrame:
    """Everything in the lineage."""
    return scores.select("source", "tid").distinct()


def split_top(scores: DataFrame, k: int = 1) -> DataFrame:
    """The k highest scores of each violation, ties kept."""
    return scores.withColumn("r", F.rank().over(Window.partitionBy("source", "vid").orderBy(F.col("c").desc()))).filter(F.col("r") <= k).select("source", "tid").distinct()


def local_split_exact(scores: dict[str, float]) -> set[str]:
    """The best set for one violation among all (at most 15 tuples): sum over ordered pairs as in separation_gain."""
    assert len(scores) <= 15
    names, best, pick = sorted(scores), 0.0, frozenset()
    for n in range(1, len(names) + 1):
        for some in combinations(names, n):
            v = sorted((scores[x] for x in some), reverse=True)
            g = sum((k + 1) * c - sum(v[:k]) for k, c in enumerate(v))
            if g > best + 1e-12:
                best, pick = g, frozenset(some)
    return set(pick)


def global_split_exact(scores: list[tuple[str, str, float]], opening_cost: float = 1.0) -> tuple[set[str], float]:
    """The best set over all violations (rows vid, tid, c; at most 15 tuples), and its objective."""
    names = sorted({t for _, t, _ in scores})
    assert len(names) <= 15
    best, pick = 0.0, frozenset()
    for n in range(1, len(names) + 1):
        for some in combinations(names, n):
            top: dict[str, float] = {}
            for v, t, c in scores:
                if t in some:
                    top[v] = max(top.get(v, 0.0), c)
            f = sum(top.values()) - opening_cost * n
            if f > best + 1e-12:
                best, pick = f, frozenset(some)
    return set(pick), best


def best_set(scores: dict[str, int]) -> list[str]:
    """What local_split_exact finds, for whole numbers and any count of tuples, in its third power: of a set of n, the k-th
    highest score counts 2k - n times, so the best k of the first i follow from those of the first i - 1. Ties: the set
    whose ids, as bits from the first id up, make the smaller number."""
    bit = {t: 1 << i for i, t in enumerate(sorted(scores))}
    order = sorted(scores, key=lambda t: (-scores[t], t))
    best = (0, 0)
    for n in range(1, len(order) + 1):
        top: list = [(0, 0)] + [None] * n
        for i, t in enumerate(order):
            for k in range(min(i + 1, n), 0, -1):
                if top[k - 1] is not None:
                    one = (top[k - 1][0] + (2 * k - n) * scores[t], top[k - 1][1] - bit[t])
                    top[k] = one if top[k] is None else max(top[k], one)
        if top[n][0] > 0:
            best = max(best, top[n])
    return [t for t in sorted(scores) if -best[1] & bit[t]]


def local_split_best(scores: DataFrame) -> DataFrame:
    """(source, vid, tid): the best set of each violation, scores in whole millionths."""

    def one(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        some = best_set(dict(zip(g["tid"], map(int, g["u"]))))
        return pd.DataFrame({"source": [key[0]] * len(some), "vid": [key[1]] * len(some), "tid": some})

    rows = scores.select("source", "vid", "tid", F.round(F.col("c") * 1_000_000).cast("long").alias("u"))
    return rows.groupBy("source", "vid").applyInPandas(one, "source string, vid string, tid string")


def best_facilities(scores: list[tuple[str, str, float]], opening_cost: float = 1.0) -> tuple[set[str], float]:
    """What global_split_exact finds, for any count of tuples: branch and bound. A tuple's gain only falls as others are
    opened, so a branch is worth no more than the gains of what is left to it, nor than every violation's best score there
    less one opening. Time can grow exponentially."""
    of: dict[str, dict[str, float]] = {}
    for v, t, c in scores:
        of.setdefault(t, {})[v] = max(of.get(t, {}).get(v, 0.0), c)
    best: list = [0.0, set()]

    def down(held: dict[str, float], left: list[str], value: float, chosen: list[str]) -> None:
        if value > best[0] + 1e-12:
            best[:] = [value, set(chosen)]
        gain = lambda t: sum(max(0.0, c - held.get(v, 0.0)) for v, c in of[t].items()) - opening_cost
        gains = {t: g for t in left if (g := gain(t)) > 1e-12}
        able = sorted(gains, key=lambda t: (-gains[t], t))
        for i, t in enumerate(able):
            rest = able[i:]
            top: dict[str, float] = {}
            for x in rest:
                for v, c in of[x].items():
                    top[v] = max(top.get(v, 0.0), c - held.get(v, 0.0))
            if value + min(sum(gains[x] for x in rest), sum(top.values()) - opening_cost) <= best[0] + 1e-12:
                return
            down({**held, **{v: max(c, held.get(v, 0.0)) for v, c in of[t].items()}}, able[i + 1 :], value + gains[t], [*chosen, t])

    down({}, sorted(of), 0.0, [])
    return best[1], best[0]


def global_split_best(scores: DataFrame, opening_cost: float = 1.0) -> DataFrame:
    """(part, objective, tids): the best set of each part. ``part``, a string, is the same for all violations that share
    a tuple, so that the parts' best sets together are the best of all; a tuple of two parts is an error."""
    rows = cut(scores.select("part", "source", "tid", F.to_json(F.struct("source", "vid")).alias("vid"), F.to_json(F.struct("source", "tid")).alias("id"), "c"))
    if not rows.groupBy("source", "tid").agg(F.min("part").alias("a"), F.max("part").alias("b")).filter("a <> b").isEmpty():
        raise ValueError("a tuple in two parts: their violations are linked")

    def one(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        pick, value = best_facilities(list(zip(g["vid"], g["id"], g["c"])), opening_cost)
        return pd.DataFrame({"part": [key[0]], "objective": [value], "tids": [sorted(pick)]})

    return rows.select("part", "vid", "id", "c").groupBy("part").applyInPandas(one, "part string, objective double, tids array<string>")
