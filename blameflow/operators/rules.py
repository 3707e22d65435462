"""Quality rules: denial rules over k report rows, functional dependencies, SQL and Python checks."""

from __future__ import annotations

import re
from collections.abc import Callable
from dataclasses import dataclass, field

OPPOSITE = {"=": "!=", "!=": "=", "<": ">=", ">=": "<", ">": "<=", "<=": ">"}
FLIPPED = {"=": "=", "!=": "!=", "<": ">", ">": "<", "<=": ">=", ">=": "<="}
#: What the requirement (the opposite of a rule's predicate) asks of its left side.
NEED = {"<": "GE", "<=": "GE", ">": "LE", ">=": "LE", "=": "NE", "!=": "EQ"}


def column_of(side) -> tuple[int, str] | None:
    """(row variable, column) of ``t1.column``; None for a constant."""
    m = re.fullmatch(r"t(\d)\.(\w+)", side) if isinstance(side, str) else None
    return (int(m[1]), m[2]) if m else None


@dataclass(frozen=True)
class DenialRule:
    """No ``arity`` rows may satisfy all predicates (left, op, right); sides are ``t1.column`` or constants."""

    name: str
    preds: list
    arity: int = 1

    def cells(self) -> list[tuple[int, str, str]]:
        """(row variable, column, need) of every cell that a violation holds; a column used in several predicates has its first."""
        out: dict[tuple[int, str], str] = {}
        for a, op, b in self.preds:
            for side, o in ((a, op), (b, FLIPPED[op])):
                if (c := column_of(side)) and c not in out:
                    out[c] = NEED[o]
        return [(v, c, n) for (v, c), n in out.items()]

    def bounds(self) -> dict[tuple[int, str], object]:
        """What each cell is compared with."""
        out: dict = {}
        for a, op, b in self.preds:
            for side, other in ((a, b), (b, a)):
                if (c := column_of(side)) and c not in out:
                    out[c] = other
        return out


def check(name: str, column: str, op: str, value) -> DenialRule:
    """The column must satisfy the condition; stated as the denial of its opposite."""
    return DenialRule(name, [(f"t1.{column}", OPPOSITE[op], value)])


@dataclass(frozen=True)
class FunctionalDependency:
    """Rows that agree on lhs agree on rhs. ``where``: only among rows that match (a conditional dependency);
    ``constant``: the rhs must be this value, which makes it a rule on single rows."""

    name: str
    lhs: list
    rhs: str
    where: str | None = None
    constant: object = None
    pairing: str = "all"

    def denial(self) -> DenialRule:
        if self.constant is not None:
            return DenialRule(self.name, [(f"t1.{self.rhs}", "!=", self.constant)])
        return DenialRule(self.name, [*((f"t1.{c}", "=", f"t2.{c}") for c in self.lhs), (f"t1.{self.rhs}", "!=", f"t2.{self.rhs}")], 2)


def fd(name: str, lhs, rhs: str, pairing: str = "all") -> FunctionalDependency:
    return FunctionalDependency(name, [lhs] if isinstance(lhs, str) else list(lhs), rhs, pairing=pairing)


def cfd(name: str, lhs, rhs: str, where: str, constant=None) -> FunctionalDependency:
    return FunctionalDependency(name, [lhs] if isinstance(lhs, str) else list(lhs), rhs, where, constant)


@dataclass(frozen=True)
class SqlRule:
    """A query over the view ``report`` that returns (vid, tid, att).

    ``by``: columns that all rows of one violation share and that the query only compares for equality or groups
    by; ("tid",) where each violation lies in one row. Source modes need it: without a source tuple, only the
    rows that share these columns with a violation are judged again. Ids of violations are made of tids.
    """

    name: str
    sql: str
    by: tuple = ()


@dataclass(frozen=True)
class CodeRule:
    """A function of rows (a pandas frame) that returns frames of (vid, tid, att).

    It gets the rows of one group at a time (``group_by``), or any batch of rows if each is judged by itself
    (``row_local``), or else the whole table. ``keyed``: the function keeps rows of different groups apart by
    itself, comparing the group_by columns for equality only, and makes vids of tids; then it gets many groups
    at once. ``repair``: a function of the same rows that returns (tid, att) of the wrong cells.
    """

    name: str
    fn: Callable
    group_by: list = field(default_factory=list)
    repair: Callable | None = None
    row_local: bool = False
    keyed: bool = False

    def by(self) -> list[str]:
        return ["tid"] if self.row_local else list(self.group_by)


def inverse_predicates(rule) -> list[tuple]:
    """The alternative fixes of a violation: any one predicate turned into its opposite."""
    rule = rule.denial() if isinstance(rule, FunctionalDependency) else rule
    return [(a, OPPOSITE[op], b) for a, op, b in rule.preds]


def validate(rule, schema) -> None:
    """Unknown columns, and order among values without one, fail before any job runs."""
    if not isinstance(rule, (DenialRule, FunctionalDependency)):
        return
    d = rule.denial() if isinstance(rule, FunctionalDependency) else rule
    kinds = {f.name: f.dataType.typeName() for f in schema}
    for a, op, b in d.preds:
        for c in filter(None, map(column_of, (a, b))):
            if c[1] not in kinds:
                raise ValueError(f"{rule.name}: no column {c[1]}")
            if op in "<=>=" and op != "=" and kinds[c[1]] in ("map", "array", "struct", "boolean"):
                raise ValueError(f"{rule.name}: {c[1]} has no order")
