"""Reports as trees of scans, selections, projections, joins, aggregates and unions.

A tree compiles to one DataFrame, so Catalyst plans it as a whole. A *block* is a part of the tree without an
aggregate: its rows carry the tuple ids of its leaves (scans, or aggregates below), which is all that lineage
needs.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Scan:
    """A source. A table that is joined with itself is scanned once a side; each side's columns are renamed above its scan."""

    table: str


@dataclass(frozen=True)
class Select:
    child: object
    where: str


@dataclass(frozen=True)
class Project:
    """Columns by SQL expression. Columns that are not named go."""

    child: object
    columns: dict


@dataclass(frozen=True)
class Join:
    left: object
    right: object
    on: str


@dataclass(frozen=True)
class Aggregate:
    """aggs: name -> (function, column) or (function, column, scale); functions sum, avg, min, max, count, count_distinct.

    Sums of integers and decimals are exact. Doubles add up as doubles; with a scale, as decimals of so many
    fractional digits, which makes the result the same in any order. Without aggs: the distinct rows of the keys.
    """

    child: object
    keys: tuple
    aggs: dict
    name: str = "report"


def distinct(child, columns, name: str = "report") -> Aggregate:
    """The distinct rows of some columns."""
    return Aggregate(child, tuple(columns), {}, name)


@dataclass(frozen=True)
class UnionAll:
    children: tuple


@dataclass
class Block:
    """Rows of an aggregate-free part: columns, a ``tid@leaf`` column per leaf, and where each column comes from.

    Below a union a ``branch@`` column tells its branches apart: equal ids of two branches are two report rows.
    """

    rows: DataFrame
    leaves: dict  #: leaf name -> Scan or Aggregate
    origin: dict = field(default_factory=dict)  #: column -> [(leaf, column)]
    branches: list = field(default_factory=list)  #: names of branch columns

    def marks(self) -> list[str]:
        return [*self.branches, *(f"tid@{x}" for x in self.leaves)]

    def source(self, leaf: str) -> str:
        """What a leaf's tuples are reported under: the table, or the aggregate's name."""
        below = self.leaves[leaf]
        return below.table if isinstance(below, Scan) else leaf


_LITERAL = re.compile(r"'(?:[^'\\]|\\.|'')*'|\"(?:[^\"\\]|\\.)*\"")


def _names(expression: str, columns: list[str]) -> list[str]:
    """Columns that an expression reads; words in string literals are none."""
    return [c for c in dict.fromkeys(re.findall(r"\w+", _LITERAL.sub(" ", expression))) if c in columns]


def _apart(a: Block, b: Block) -> Block:
    """The right side of a join, with leaf names of its own where the left side has them too."""
    names = {}
    for x in b.leaves:
        new, k = x, 2
        while new in a.leaves or new in names.values():
            new, k = f"{x}~{k}", k + 1
        names[x] = new
    if all(k == v for k, v in names.items()):
        return b
    rows = b.rows.withColumnsRenamed({f"tid@{k}": f"tid@{v}" for k, v in names.items()})
    return Block(rows, {names[k]: v for k, v in b.leaves.items()}, {c: [(names[x], n) for x, n in o] for c, o in b.origin.items()}, b.branches)


def block(node, tables: dict[str, DataFrame], instead: dict[str, DataFrame] | None = None) -> Block:
    """instead: rows to read in place of an aggregate's result, by its name; their ``world@`` columns go along."""
    if isinstance(node, Scan):
        df = tables[node.table]
        rows = df.withColumnRenamed("tid", f"tid@{node.table}")
        return Block(rows, {node.table: node}, {c: [(node.table, c)] for c in df.columns if c != "tid"})
    if isinstance(node, Aggregate):
        rows = instead[node.name] if instead and node.name in instead else compiled(node, tables)
        worlds = [c for c in rows.columns if c.startswith("world@")]
        return Block(rows.withColumnRenamed("tid", f"tid@{node.name}"), {node.name: node}, {c: [(node.name, c)] for c in [*node.keys, *node.aggs]}, worlds)
    if isinstance(node, Select):
        b = block(node.child, tables, instead)
        return Block(b.rows.filter(node.where), b.leaves, b.origin, b.branches)
    if isinstance(node, Project):
        b = block(node.child, tables, instead)
        rows = b.rows.select(*(F.col(f"`{i}`") for i in b.marks()), *(F.expr(e).alias(c) for c, e in node.columns.items()))
        return Block(rows, b.leaves, {c: [o for n in _names(e, list(b.origin)) for o in b.origin[n]] for c, e in node.columns.items()}, b.branches)
    if isinstance(node, Join):
        a = block(node.left, tables, instead)
        b = _apart(a, block(node.right, tables, instead))
        if "=" not in node.on:
            using = [c.strip() for c in node.on.split(",")]
            rows = a.rows.join(b.rows, using)
        else:
            rows = a.rows.join(b.rows, F.expr(node.on))
        origin = dict(a.origin)
        for c, o in b.origin.items():
            origin[c] = [*origin.get(c, []), *o]
        return Block(rows, a.leaves | b.leaves, origin, [*a.branches, *b.branches])
    if isinstance(node, UnionAll):
        blocks = [block(c, tables, instead) for c in node.children]
        leaves = {k: v for b in blocks for k, v in b.leaves.items()}
        worlds = sorted({x for b in blocks for x in b.branches if x.startswith("world@")})
        rows, branch = None, f"branch@{'+'.join(leaves)}"
        for k, b in enumerate(blocks, 1):
            mark = F.concat_ws(".", F.lit(str(k)), *(F.col(f"`{x}`") for x in b.branches if x not in worlds)).alias(branch)
            held = lambda x, there: F.col(f"`{x}`") if there else F.lit(None).cast("string").alias(x)
            part = b.rows.select(mark, *(held(x, x in b.branches) for x in worlds), *(held(f"tid@{x}", x in b.leaves) for x in leaves), *blocks[0].origin)
            rows = part if rows is None else rows.unionByName(part)
        return Block(rows, leaves, {c: [o for b in blocks for o in b.origin.get(c, [])] for c in blocks[0].origin}, [branch, *worlds])
    raise TypeError(f"not a plan: {node!r}")


def id_part(column: str, kind: str) -> Column:
    """A value as a part of an id: separators in it are escaped, times have all their digits, null is ``\\N``."""
    if kind.startswith("timestamp"):
        text = F.date_format(column, "yyyy-MM-dd HH:mm:ss.SSSSSS")
    else:
        text = F.col(column).cast("string")
    if kind in ("string", "binary") or kind.startswith(("struct", "array", "map")):
        text = F.regexp_replace(text, r"([\\|#])", r"\\$1")
    return F.coalesce(text, F.lit("\\N"))


def report_tid(node, b: Block) -> Column:
    """Of a report row: its grouping key, or else the union's branch and the ids of the rows that made it."""
    if isinstance(node, Aggregate):
        kinds = dict(b.rows.dtypes)
        return F.concat_ws("|", *(id_part(k, kinds[k]) for k in node.keys)) if node.keys else F.lit("all")
    ids = F.concat_ws("|", *(F.col(f"`tid@{x}`") for x in b.leaves))
    branches = [x for x in b.branches if not x.startswith("world@")]
    return F.concat_ws(":", *(F.col(f"`{x}`") for x in branches), ids) if branches else ids


def spec(agg: tuple) -> tuple[str, str, int | None]:
    return (*agg, None)[:3]


def added(column: str, kind: str, scale: int | None) -> Column:
    """What a sum adds up: exact where the type or the scale allows it."""
    c = F.col(column)
    if kind.startswith("decimal"):
        return c
    if kind in ("tinyint", "smallint", "int", "bigint"):
        return c.cast("decimal(38,0)")
    return c.cast("double") if scale is None else c.cast(f"decimal(38,{scale})")


def _agg(agg: tuple, kinds: dict[str, str]) -> Column:
    fn, column, scale = spec(agg)
    if fn == "sum":
        return F.sum(added(column, kinds[column], scale)).cast("double")
    if fn == "avg":
        return F.sum(added(column, kinds[column], scale)).cast("double") / F.nullif(F.count(column), F.lit(0))
    return {"min": F.min, "max": F.max, "count": F.count, "count_distinct": F.countDistinct}[fn](F.col(column))


class Settled(dict):
    """Tables, and the traced rows of one report over them, written once: what is asked of this report starts from these."""

    def __init__(self, node, tables: dict[str, DataFrame], write):
        super().__init__(tables)
        b = traced_rows(node, tables)
        self.node, self.held = node, Block(write(b.rows), b.leaves, b.origin, b.branches)


def _with_tid(node, tables: dict[str, DataFrame], instead: dict[str, DataFrame] | None = None) -> Block:
    if isinstance(tables, Settled) and tables.node is node and not instead:
        return tables.held
    b = block(node.child if isinstance(node, Aggregate) else node, tables, instead)
    return Block(b.rows.withColumn("tid", report_tid(node, b)), b.leaves, b.origin, b.branches)


def compiled(node, tables: dict[str, DataFrame]) -> DataFrame:
    """The report, with ``tid``."""
    if isinstance(node, Aggregate):
        rows = _with_tid(node, tables).rows
        kinds = dict(rows.dtypes)
        if not node.aggs:
            return rows.select(*node.keys, "tid").distinct()
        return rows.groupBy(*node.keys, "tid").agg(*(_agg(a, kinds).alias(n) for n, a in node.aggs.items()))
    b = _with_tid(node, tables)
    return b.rows.drop(*b.marks())


def traced_rows(node, tables: dict[str, DataFrame], keys: DataFrame | None = None, instead: dict[str, DataFrame] | None = None) -> Block:
    """Block rows under the report's top node with ``tid`` of the report row each one feeds. ``keys`` (tid):
    only rows that feed these; the semi-join stands at the top and is pushed down by the optimizer where it can be."""
    b = _with_tid(node, tables, instead)
    rows = b.rows
    if keys is not None:
        rows = rows.join(keys.select("tid").distinct(), "tid", "left_semi")
    return Block(rows, b.leaves, b.origin, b.branches)


def push_rule(rule, node):
    """The rule stated on a source, where every column it uses is passed through from one table without an
    aggregate; else None. Returns (table, rule, where): the rule holds on the report if it holds among the
    table's rows that meet the condition (None: all rows)."""
    from ..operators.rules import DenialRule

    if not isinstance(rule, DenialRule):
        return None
    used = {s.split(".", 1)[1] for p in rule.preds for s in (p[0], p[2]) if isinstance(s, str) and re.match(r"t\d\.", s)}
    at, names, where = node, {c: c for c in used}, []
    passes = lambda columns: {c: e for c, e in columns.items() if re.fullmatch(r"[A-Za-z_]\w*", e)}
    while isinstance(at, (Select, Project)):
        if isinstance(at, Select):
            where.append(at.where)
        else:
            plain = passes(at.columns)
            if not all(n in plain for n in names.values()):
                return None
            names = {c: plain[n] for c, n in names.items()}
            # conditions above are restated in the columns below; one over a computed column is not
            moved = []
            for w in where:
                own = _names(w, list(at.columns))
                if any(n not in plain for n in own):
                    return None
                moved.append(_renamed(w, plain))
            where = moved
        at = at.child
    if not isinstance(at, Scan):
        return None
    swap = lambda s: s.split(".", 1)[0] + "." + names[s.split(".", 1)[1]] if isinstance(s, str) and re.match(r"t\d\.", s) else s
    pushed = DenialRule(rule.name, [(swap(a), op, swap(b)) for a, op, b in rule.preds], rule.arity)
    return at.table, pushed, " and ".join(f"({w})" for w in where) or None


def _renamed(expression: str, names: dict[str, str]) -> str:
    """The expression with columns renamed, outside of string literals."""
    out, at = [], 0
    swap = lambda text: re.sub(r"\w+", lambda m: names.get(m.group(), m.group()), text)
    for m in _LITERAL.finditer(expression):
        out += [swap(expression[at : m.start()]), m.group()]
        at = m.end()
    return "".join([*out, swap(expression[at:])])
