"""Short conjunctive explanations of error tuples: candidates from the errors, weights over the relation, greedy cover.

Rows count by the combination of their attributes' values: a relation is read once and reduced to its distinct
combinations before any conjunction is formed. A conjunction is a struct with a field per attribute, null where
it says nothing; in results it is a map.
"""

from __future__ import annotations

import math
from dataclasses import dataclass
from itertools import combinations as subsets

from pyspark.sql import Column, DataFrame, Row
from pyspark.sql import functions as F

from .state import cut, discard

MOST_PATTERNS = 1 << 16  #: conjunctions of one combination; more attributes need max_pred
MOST_SENT = 20_000  #: candidates up to which they are sent to all machines, through the driver; more are joined by a shuffle
MOST_HELD = 100_000  #: pairs of candidate and uncovered combination that the driver picks from
MOST_VALUES = 1000  #: values of an attribute up to which the errors' are looked for in the scan itself
EXPLANATION = "rank int, pattern map<string,string>, text string, n_pred int, bcover long, clean long, weight double, cost double"


def attribute_screen(errors: DataFrame, attrs: list[str], most_distinct: int | None = None) -> list[str]:
    """Attributes that hold a value on some error, and not too many of them if a limit is given."""
    row = errors.agg(*(F.count(a).alias(f"n_{a}") for a in attrs), *(F.approx_count_distinct(a).alias(f"d_{a}") for a in attrs)).first()
    return [a for a in attrs if row[f"n_{a}"] and (most_distinct is None or row[f"d_{a}"] <= most_distinct)]


def combinations(rows: DataFrame, attrs: list[str]) -> DataFrame:
    """(attributes as text, n): distinct combinations and the rows that hold them."""
    return rows.groupBy(*(F.col(a).cast("string").alias(a) for a in sorted(attrs))).agg(F.count(F.lit(1)).alias("n"))


def exploded(combos: DataFrame, attrs: list[str], max_pred: int | None = None, *more: str) -> DataFrame:
    """(p, n_pred, n, more...): a row for every conjunction that a combination satisfies; null is no value."""
    names = sorted(attrs)
    top, total = min(len(names), max_pred or len(names)), 0
    choose = 1
    for k in range(1, top + 1):
        choose = choose * (len(names) - k + 1) // k
        total += choose
    if total > MOST_PATTERNS:
        raise ValueError(f"{total} conjunctions a row: set max_pred")
    empty = sum((F.when(F.col(a).isNull(), 1 << i).otherwise(0) for i, a in enumerate(names)), F.lit(0))
    masks = F.sequence(F.lit(1), F.lit((1 << len(names)) - 1))
    if top < len(names):
        masks = F.array(*(F.lit(sum(1 << i for i in some)) for k in range(1, top + 1) for some in subsets(range(len(names)), k)))
    able = F.filter(masks, lambda m: m.bitwiseAND(F.col("_empty")) == 0)
    rows = combos.withColumn("_empty", empty).withColumn("_m", F.explode(able))
    p = F.struct(*(F.when(F.col("_m").bitwiseAND(F.lit(1 << i)) != 0, F.col(a)).alias(a) for i, a in enumerate(names)))
    return rows.select(p.alias("p"), F.bit_count("_m").cast("int").alias("n_pred"), "n", *more)


def text_of(attrs: list[str], p: str = "p") -> Column:
    """``a=x & b=y`` of a conjunction; ``&``, ``=`` and ``\\`` in values are escaped, so no two have one text."""
    part = lambda a: F.concat(F.lit(f"{a}="), F.regexp_replace(F.col(f"{p}.{a}"), r"([\\&=])", r"\\$1"))
    return F.concat_ws(" & ", *(part(a) for a in sorted(attrs)))


def map_of(attrs: list[str], p: str = "p") -> Column:
    pairs = F.array(*(F.struct(F.lit(a).alias("key"), F.col(f"{p}.{a}").alias("value")) for a in sorted(attrs)))
    return F.map_from_entries(F.filter(pairs, lambda x: x["value"].isNotNull()))


def candidates(errors: DataFrame, attrs: list[str], max_pred: int | None = None, min_bcover: int = 1) -> DataFrame:
    """(p, text, n_pred, bcover): conjunctions that cover at least min_bcover errors."""
    return _candidates(combinations(errors.dropDuplicates(["tid"]), attrs), attrs, max_pred, min_bcover).drop("mark")


def _candidates(combos: DataFrame, attrs: list[str], max_pred: int | None, min_bcover: int = 1) -> DataFrame:
    """With ``mark``: equal where two conjunctions cover the same errors."""
    marked = combos.withColumn("_h", F.xxhash64(*sorted(attrs)).cast("decimal(38,0)"))
    found = exploded(marked, attrs, max_pred, "_h").groupBy("p", "n_pred").agg(F.sum("n").alias("bcover"), F.sum("_h").alias("mark")).filter(F.col("bcover") >= min_bcover)
    return found.select("p", text_of(attrs).alias("text"), "n_pred", "bcover", "mark")


def weigh(cands: DataFrame, relation: DataFrame, n_errors: int, attrs: list[str], lam: float, max_pred: int | None = None) -> DataFrame:
    """(..., clean, weight): errors left uncovered, and lam for each clean tuple covered. The relation's distinct
    combinations are expanded and meet the candidates before the shuffle, where these are few enough to be sent to all."""
    few = cands.limit(MOST_SENT + 1).count() <= MOST_SENT
    return _weighed(cands, combinations(relation, attrs), n_errors, attrs, lam, max_pred, few)


def _known(combos: DataFrame, values: dict[str, list], attrs: list[str]) -> DataFrame:
    """Combinations with values that no error holds blanked, and added up again: no conjunction with such a value
    is a candidate. Attributes of which errors have many values are not in ``values`` and stay as they are."""
    if not values:
        return combos
    names = sorted(attrs)
    seen = combos.select(*(F.when(F.col(a).isin(values[a]), F.col(a)).alias(a) if a in values else F.col(a) for a in names), "n")
    return seen.filter(" or ".join(f"`{a}` is not null" for a in names)).groupBy(*names).agg(F.sum("n").alias("n"))


def _weighed(cands: DataFrame, combos: DataFrame, n_errors: int, attrs: list[str], lam: float, max_pred: int | None, few: bool) -> DataFrame:
    rows = exploded(combos, attrs, max_pred).select("p", "n")
    if few:
        w = rows.join(F.broadcast(cands), "p").groupBy(*cands.columns).agg((F.sum("n") - F.col("bcover")).alias("clean"))
    else:
        w = rows.groupBy("p").agg(F.sum("n").alias("_all")).join(cands, "p").select(*cands.columns, (F.col("_all") - F.col("bcover")).alias("clean"))
    return w.withColumn("weight", (F.lit(n_errors) - F.col("bcover")) + F.lit(float(lam)) * F.col("clean"))


def prune_dominated(weighed: DataFrame, errors: DataFrame, attrs: list[str], max_pred: int | None = None) -> DataFrame:
    """Of candidates with the same errors and as many clean tuples, the one with fewest predicates (then by text)."""
    marks = _candidates(combinations(errors.dropDuplicates(["tid"]), attrs), attrs, max_pred).select("p", "mark")
    return _pruned(weighed.join(marks, "p")).drop("mark")


def _pruned(weighed: DataFrame) -> DataFrame:
    rest = [c for c in weighed.columns if c not in ("mark", "bcover", "clean")]
    best = weighed.groupBy("mark", "bcover", "clean").agg(F.min_by(F.struct(*rest), F.struct("n_pred", "text")).alias("b"))
    return best.select("b.*", "mark", "bcover", "clean").select(*weighed.columns)


def error_rate(errors: DataFrame, lineage: DataFrame) -> float:
    return errors.select("tid").distinct().count() / max(1, lineage.select("tid").distinct().count())


def first_pick(weighed: DataFrame) -> DataFrame:
    """The candidate of least weight per covered error; ties: more errors, fewer predicates, text."""
    return weighed.withColumn("cost", F.round(F.col("weight") / F.col("bcover"), 9)).orderBy("cost", F.col("bcover").desc(), "n_pred", "text").limit(1)


@dataclass
class _Errors:
    combos: DataFrame
    n: int  #: errors
    most: int  #: candidates at most
    values: dict  #: attribute -> values, where they are few


def _errors(errors: DataFrame, attrs: list[str]) -> tuple[_Errors, list[str]]:
    """The errors' combinations, and the attributes that hold a value on some error."""
    own = cut(combinations(errors.select("tid", *attrs).dropDuplicates(["tid"]), attrs))
    few = own.limit(MOST_VALUES + 1).collect()
    if len(few) <= MOST_VALUES:
        values = {a: sorted({r[a] for r in few} - {None}) for a in attrs}
        used, n, k = [a for a in attrs if values[a]], sum(r.n for r in few), len(few)
        values = {a: values[a] for a in used}
    else:
        row = own.agg(F.sum("n").alias("_n"), F.count(F.lit(1)).alias("_k"), *(F.count(a).alias(f"n_{a}") for a in attrs), *(F.approx_count_distinct(a).alias(f"d_{a}") for a in attrs)).first()
        used, n, k = [a for a in attrs if row[f"n_{a}"]], row._n, row._k
        small = [a for a in used if row[f"d_{a}"] <= MOST_VALUES]
        values = own.agg(*(F.collect_set(a).alias(a) for a in small)).first().asDict() if small else {}
    if len(used) < len(attrs):
        own = own.groupBy(*sorted(used)).agg(F.sum("n").alias("n")) if used else own
    return _Errors(own, n, k * (2 ** len(used) - 1), values), used


def _priced(relation: DataFrame | None, combos: DataFrame | None, own: _Errors, attrs: list[str], lam: float, max_pred: int | None) -> DataFrame:
    """Undominated candidates with their weights."""
    known = _known(combos if combos is not None else combinations(relation, attrs), own.values, attrs)
    return _pruned(_weighed(_candidates(own.combos, attrs, max_pred), known, own.n, attrs, lam, max_pred, own.most <= MOST_SENT))


def explain_greedy(relation: DataFrame, errors: DataFrame, attrs: list[str], lam: float | None = None, max_pred: int | None = None, lineage: DataFrame | None = None, combos: DataFrame | None = None, held: int = MOST_HELD) -> DataFrame:
    """(rank, pattern, text, n_pred, bcover, clean, weight, cost): weighted set cover, until every error that a
    pattern can cover is covered. relation and errors have ``tid`` and the attributes; combos, if given, is
    combinations(relation, attrs), for several explanations over one relation.

    A pick makes only those candidates dearer that share an error with it. So a round of jobs picks every
    candidate that is the cheapest of all that share an uncovered error with it: these are picks of the one-by-one
    cover too, and their order there is that of their costs. State is the pairs of candidate and uncovered
    combination of the errors' values. It shrinks with every round; once ``held`` pairs at most are left, the
    driver makes the same picks among them.
    """
    n_lineage = 0 if lam is not None else (lineage.select("tid").distinct() if lineage is not None else relation).count()
    names = [x.split()[0] for x in EXPLANATION.split(", ")]
    rows = greedy_rows(relation, errors, attrs, n_lineage, lam, max_pred, combos, held)
    return errors.sparkSession.createDataFrame([tuple(r[c] for c in names) for r in rows], EXPLANATION)


def greedy_rows(relation: DataFrame, errors: DataFrame, attrs: list[str], n_lineage: int, lam: float | None = None, max_pred: int | None = None, combos: DataFrame | None = None, held: int = MOST_HELD) -> list[dict]:
    """explain_greedy's rows, by rank; n_lineage: tuples of the lineage, which lam comes from if it is not given."""
    own, used = _errors(errors, attrs)
    if not own.n or not used:
        return []
    if lam is None:
        lam = own.n / max(1, n_lineage)
    cands = _priced(relation, combos, own, used, lam, max_pred)
    pairs = lambda c: exploded(own.combos.withColumn("cid", F.xxhash64(*sorted(used))), used, max_pred, "cid").select("p", "n", "cid").join(c.select("p", "text", "n_pred", "bcover", "clean", "weight"), "p")
    picks: list = []
    if own.most <= held:
        last = _held(pairs(cands))
    else:
        cands = cut(cands)
        state = cut(pairs(cands))
        while state.count() > held:
            now = state.groupBy("text").agg(F.sum("n").alias("now"), *(F.first(c).alias(c) for c in ("p", "n_pred", "bcover", "clean", "weight")))
            key = F.struct(F.round(F.col("weight") / F.col("now"), 9).alias("cost"), (-F.col("bcover")).alias("b"), "n_pred", "text")
            keyed = state.select("text", "cid").join(now.select("text", key.alias("key")), "text")
            least = keyed.groupBy("cid").agg(F.min("key").alias("least"))
            won = keyed.join(least, "cid").groupBy("text").agg(F.min(F.col("key") == F.col("least")).alias("won"), F.first("key.cost").alias("cost")).filter("won")
            picked = now.join(won.select("text", "cost"), "text").collect()  # a part of the explanation, which is small by its purpose
            picks += [(float(r.cost), r) for r in picked]
            gone = state.filter(F.col("text").isin([r.text for r in picked])).select("cid").distinct()
            old, state = state, cut(state.join(gone, "cid", "left_anti"))
            discard(old)
        last = _held(state)
    picks += _picked(last)
    picks.sort(key=lambda x: (x[0], -x[1].bcover, x[1].n_pred, x[1].text))
    pattern = lambda p: {a: v for a, v in p.asDict().items() if v is not None}
    return [{"rank": k, "pattern": pattern(r.p), "text": r.text, "n_pred": r.n_pred, "bcover": r.bcover, "clean": r.clean, "weight": float(r.weight), "cost": cost} for k, (cost, r) in enumerate(picks, 1)]


def _held(pairs: DataFrame):
    """The pairs on the driver, as an Arrow table with a row for each candidate: its text stands there once, its combinations
    are numbers."""
    return pairs.groupBy("text").agg(*(F.first(c).alias(c) for c in ("p", "n_pred", "bcover", "clean", "weight")), F.collect_list("cid").alias("cids"), F.collect_list("n").alias("ns")).toArrow()


def _picked(held) -> list[tuple]:
    """The cover one by one, over candidates with their combinations: counts of uncovered errors fall as they are covered."""
    texts, weight, bcover, n_pred = (held[c].to_pylist() for c in ("text", "weight", "bcover", "n_pred"))
    cids, ns = held["cids"].combine_chunks(), held["ns"].combine_chunks()
    of: dict[int, list] = {}
    now: dict[int, int] = {}
    for i in range(len(texts)):
        now[i] = sum(ns[i].as_py())
        for c in cids[i].as_py():
            of.setdefault(c, []).append(i)
    done, out = set(), []
    cost = lambda i: math.floor(weight[i] / now[i] * 1e9 + 0.5) / 1e9
    while now:
        i = min(now, key=lambda x: (cost(x), -bcover[x], n_pred[x], texts[x]))
        p = {a: v for a, v in held["p"][i].as_py().items() if v is not None}
        out.append((cost(i), Row(text=texts[i], n_pred=n_pred[i], bcover=bcover[i], clean=held["clean"][i].as_py(), weight=weight[i], p=Row(**p))))
        for c, n in zip(cids[i].as_py(), ns[i].as_py()):
            if c not in done:
                done.add(c)
                for x in of[c]:
                    if x in now:
                        now[x] -= n
                        if not now[x]:
                            del now[x]
    return out


def _matching(combos: DataFrame, explanation: DataFrame, attrs: list[str], max_pred: int | None) -> DataFrame:
    """Combinations that some pattern of an explanation covers, with their counts."""
    p = F.struct(*(F.element_at("pattern", F.lit(a)).alias(a) for a in sorted(attrs)))
    whole = combos.withColumn("cid", F.struct(*sorted(attrs)))
    rows = exploded(whole, attrs, max_pred, "cid").join(explanation.select(p.alias("p")).distinct(), "p", "left_semi")
    return rows.select("cid", "n").distinct()


def uncovered(errors: DataFrame, explanation: DataFrame, attrs: list[str], max_pred: int | None = None) -> DataFrame:
    """Errors (tid) that no pattern of the explanation covers."""
    rows = errors.select("tid", F.struct(*(F.col(a).cast("string").alias(a) for a in sorted(attrs))).alias("cid")).dropDuplicates(["tid"])
    return rows.join(_matching(combinations(errors, attrs), explanation, attrs, max_pred), "cid", "left_anti").select("tid")


def explain_exact(relation: DataFrame, errors: DataFrame, attrs: list[str], max_pred: int | None = None) -> list[str] | None:
    """The fewest queries (texts) that cover all errors and no clean tuple, if there are any; for small inputs."""
    return _search(relation, errors, attrs, max_pred, lambda clean: clean == 0, lambda r: 1.0)


def explain_optimal(relation: DataFrame, errors: DataFrame, attrs: list[str], lam: float, max_pred: int | None = None) -> list[str] | None:
    """The queries (texts) of least total weight that cover all errors; of these the fewest. For small inputs."""
    if lam < 0:
        raise ValueError("lam is negative")
    return _search(relation, errors, attrs, max_pred, lambda clean: True, lambda r: float(r.weight), lam)


def _search(relation, errors, attrs, max_pred, usable, price, lam=1.0):
    """Over all usable candidates, on the driver; errors that the same candidates cover count as one."""
    own, used = _errors(errors, attrs)
    if not used:
        return None
    w, n, attrs = cut(_priced(relation, None, own, used, lam, max_pred)), own.n, used
    rows = [r for r in w.orderBy("n_pred", "text").collect() if usable(r.clean)]
    names = [r.text for r in rows]
    if not names:
        return None
    known = errors.sparkSession.createDataFrame(list(zip(names, range(len(names)))), "text string, k int")
    held = exploded(own.combos.withColumn("cid", F.xxhash64(*sorted(attrs))), attrs, max_pred, "cid").join(w.select("p", "text"), "p").join(F.broadcast(known), "text")
    sets = held.groupBy("cid").agg(F.sort_array(F.collect_set("k")).alias("ks"), F.first("n").alias("n")).groupBy("ks").agg(F.sum("n").alias("n")).collect()
    if sum(r.n for r in sets) < n:
        return None
    best = least_cover([list(r.ks) for r in sets], [price(r) for r in rows], names)
    return [names[k] for k in best]


def least_cover(sets: list[list[int]], price: list[float], names: list[str]) -> list[int]:
    """Positions that hit every set, of least total price (none is negative), then fewest, then first by name: branch
    and bound. Branches are the positions of the set with fewest left; what was tried is shut for its siblings. An unhit
    set adds, to the bound, the least share that a position's price has per unhit set. Time can grow exponentially."""
    covers = [0] * len(price)
    for i, s in enumerate(sets):
        for k in s:
            covers[k] |= 1 << i
    best: tuple | None = None

    def down(left: int, chosen: list[int], spent: float, shut: set[int]) -> None:
        nonlocal best
        if not left:
            some = sorted(chosen)
            key = (round(sum(price[k] for k in some), 9), len(some), tuple(names[k] for k in some), some)
            best = min(best, key) if best else key
            return
        if best and (spent > best[0] + 1e-8 or spent > best[0] - 1e-8 and len(chosen) >= best[1]):
            return
        share: dict[int, tuple[float, int]] = {}
        bound, narrow = spent, None
        for i, s in enumerate(sets):
            if left >> i & 1:
                able = [k for k in s if k not in shut]
                if not able:
                    return
                for k in able:
                    if k not in share:
                        share[k] = (price[k] / (m := (covers[k] & left).bit_count()), m)
                bound += min(share[k][0] for k in able)
                if narrow is None or len(able) < len(narrow):
                    narrow = able
        if best and bound > best[0] + 1e-8:
            return
        shut = set(shut)
        for k in sorted(narrow, key=lambda k: (share[k][0], -share[k][1], k)):
            down(left & ~covers[k], [*chosen, k], spent + price[k], shut)
            shut.add(k)

    down((1 << len(sets)) - 1, [], 0.0, set())
    return best[3]


def explanation_profile(relation: DataFrame, errors: DataFrame, explanation: DataFrame, attrs: list[str], max_pred: int | None = None) -> DataFrame:
    """One row: errors covered, number of queries, clean tuples covered."""
    count = lambda rows, name: _matching(combinations(rows, attrs), explanation, attrs, max_pred).agg(F.coalesce(F.sum("n"), F.lit(0)).alias(name))
    both = count(errors.dropDuplicates(["tid"]), "covered").crossJoin(explanation.agg(F.count(F.lit(1)).alias("size"))).crossJoin(count(relation, "seen"))  # a row each
    return both.select("covered", "size", (F.col("seen") - F.col("covered")).alias("clean"))
