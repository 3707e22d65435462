"""The four modes, end to end: target or source, violations or errors."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.plan import compiled
from . import contribution, mine, separate
from .detect import on_report
from .lineage import problem_keys, trace
from .metrics import StageTimer
from .removal import removal_scores
from .repair import repair_cells
from .rules import CodeRule, SqlRule
from .state import cut

MODES = ("target_violations", "target_errors", "source_errors", "source_violations")
SPLITTERS = {
    "all": lambda s, cost: separate.split_all(s), "top": lambda s, cost: separate.split_top(s, 1),
    "local": lambda s, cost: separate.local_split(s), "global": separate.global_split,
}


def scores_of(node, tables: dict[str, DataFrame], rules: list, errors: DataFrame | None = None, mode: str = "share", violations: DataFrame | None = None, removed: DataFrame | None = None) -> DataFrame:
    """Combined scores (source, tid, vid, cs, rs, c) of all source tuples; with errors, of those violations and cells
    only. Violations are detected, and removal scores computed, unless they are given."""
    violations = cut(on_report(node, tables, rules)) if violations is None else violations
    cells = contribution.contribution_scores(node, tables, violations, errors, mode)
    removed = removal_scores(node, tables, rules, violations) if removed is None else removed
    if errors is not None:
        cells = cut(cells)
        removed = removed.join(cells.select("source", "tid", "vid").distinct(), ["source", "tid", "vid"], "left_semi")
    return contribution.combined_scores(contribution.tuple_contribution(cells), removed)


def errors_of(node, tables: dict[str, DataFrame], rules: list, violations: DataFrame, method: str = "auto", rule=None, trusted=None) -> DataFrame:
    """Likely wrong cells. auto: a code rule's own repair, and a small hitting set for denials and dependencies.

    SQL rules and code rules without a repair say nothing of errors: with them, only violations can be explained.
    """
    if method not in ("auto", "hitting_set"):
        return repair_cells(violations, method, compiled(node, tables), rule, trusted)
    mute = [r.name for r in rules if isinstance(r, SqlRule) or isinstance(r, CodeRule) and (r.repair is None or method == "hitting_set")]
    if mute:
        raise ValueError(f"{', '.join(mute)}: no repair; use the modes target_violations or source_violations, or name a repair")
    coded = [r for r in rules if isinstance(r, CodeRule)]
    found = [repair_cells(violations.filter(F.col("rule") == r.name), "user", compiled(node, tables), r) for r in coded]
    plain = [r.name for r in rules if r not in coded]
    if plain:
        found.append(repair_cells(violations.filter(F.col("rule").isin(plain)), "hitting_set"))
    return reduce(DataFrame.unionByName, found)


def judged(node, tables: dict[str, DataFrame], rules: list, repair: str = "auto", repair_rule=None, trusted=None) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Violations, errors and removal scores of a report."""
    violations = cut(on_report(node, tables, rules))
    errors = cut(errors_of(node, tables, rules, violations, repair, repair_rule, trusted))
    return violations, errors, cut(removal_scores(node, tables, rules, violations))


@dataclass(frozen=True)
class Known:
    """What the modes have in common, computed once: report rows in violations, wrong rows, and by mode the scores (an object
    with split(), see pairs.Scored)."""

    bad: DataFrame
    wrong: DataFrame
    scores: dict


def explain(node, tables: dict[str, DataFrame], rules: list, mode: str = "source_violations", splitter: str = "global", attrs: dict[str, list[str]] | list[str] | None = None, lam: float | None = None, scope: str = "relation", max_pred: int | None = None, opening_cost: float = 1.0, repair: str = "auto", repair_rule=None, trusted=None, drop_pinned: tuple = (), timer: StageTimer | None = None, known: Known | None = None) -> dict[str, DataFrame]:
    """Explanations per relation: {"report": ...} in the target modes, {source: ...} in the source modes, for every
    traced source with attributes; without errors there, an explanation is empty.

    attrs: attributes to use, of the report or by source. scope: the tuples that count as clean are those of
    the ``relation``, of the report's lineage (``report_lineage``) or of the violations' (``violation_lineage``).
    drop_pinned: attributes that the report's own selection fixes to one value. known: what several modes share.
    """
    if mode not in MODES:
        raise ValueError(f"mode is one of {MODES}")
    timer = timer or StageTimer()
    report = compiled(node, tables)
    errors = None
    with timer.stage("rewrite_and_score"):
        if known is None:
            violations = cut(on_report(node, tables, rules))
            if mode.endswith("errors"):
                errors = cut(errors_of(node, tables, rules, violations, repair, repair_rule, trusted))
            if mode.startswith("source"):
                scores = cut(scores_of(node, tables, rules, errors, violations=violations))
    if mode.startswith("target"):
        if known:
            bad = known.wrong if mode.endswith("errors") else known.bad
        else:
            bad = (errors if errors is not None else violations).select("tid").distinct()
        use = [a for a in attrs or report.columns if a != "tid" and a not in drop_pinned]
        with timer.stage("mine"):
            rate = mine.error_rate(bad, report) if lam is None else lam
            return {"report": mine.explain_greedy(report, report.join(bad, "tid", "left_semi"), use, rate, max_pred)}
    with timer.stage("split"):
        likely = cut(known.scores[mode].split(splitter, opening_cost) if known else SPLITTERS[splitter](scores, opening_cost))
    out = {}
    with timer.stage("mine"):
        held = trace(node, tables, known.bad if known else problem_keys(violations))
        whole = trace(node, tables) if scope == "report_lineage" else held
        for source, lineage in held.items():
            bad = likely.filter(F.col("source") == source).select("tid")
            use = [a for a in (attrs or {}).get(source, []) if a not in drop_pinned]
            if not use:
                continue
            relation = tables[source] if scope == "relation" else tables[source].join(whole[source], "tid", "left_semi")
            rate = mine.error_rate(bad, lineage) if lam is None else lam
            out[source] = mine.explain_greedy(relation, tables[source].join(bad, "tid", "left_semi"), use, rate, max_pred)
    return out
