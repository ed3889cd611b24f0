"""Path expressions as text: parsing, printing and resolution against a schema graph.

A path expression is a root class and a series of connector and name, e.g. `customer@>party.name`;
`~` stands for a gap of any length, e.g. `customer~name`, and may be mixed with other connectors.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from gapfill.functions.kinds import GLYPHS, PRIMARY
from gapfill.sources.schema_graph import SchemaGraph

GAP = "~"
_CONNECTORS = "|".join(re.escape(GLYPHS[k]) for k in PRIMARY if k != 5) + r"|\.|~"
_STEP = re.compile(rf"\s*({_CONNECTORS})\s*([A-Za-z_][A-Za-z0-9_]*)")
_ROOT = re.compile(r"\s*([A-Za-z_][A-Za-z0-9_]*)")


@dataclass(frozen=True)
class Expression:
    root: str
    steps: tuple[tuple[str, str], ...]

    @property
    def complete(self) -> bool:
        return all(c != GAP for c, _ in self.steps)

    @property
    def single_gap(self) -> tuple[str, str] | None:
        """(root, name) if the expression is one gap and nothing else."""
        return (self.root, self.steps[0][1]) if len(self.steps) == 1 and self.steps[0][0] == GAP else None

    def __str__(self) -> str:
        return self.root + "".join(c + n for c, n in self.steps)


@dataclass(frozen=True)
class Edge:
    edge_id: int
    src: str
    dst: str
    kind: int
    name: str


@dataclass(frozen=True)
class Resolved:
    """A complete path expression whose names are matched to relationships."""

    root: str
    edges: tuple[Edge, ...]

    @property
    def text(self) -> str:
        return self.root + "".join(GLYPHS[e.kind] + e.name for e in self.edges)


def parse(text: str) -> Expression:
    """Raises ValueError, with the place, on anything that is no path expression."""
    m = _ROOT.match(text)
    if not m:
        raise ValueError(f"no root class in {text!r}")
    at, steps = m.end(), []
    while at < len(text.rstrip()):
        s = _STEP.match(text, at)
        if not s:
            raise ValueError(f"no connector and name at {at} in {text!r}")
        steps.append((s[1], s[2]))
        at = s.end()
    return Expression(m[1], tuple(steps))


def render(root: str, steps) -> str:
    """Text of a root and (kind, name) steps."""
    return root + "".join(GLYPHS[k] + n for k, n in steps)


def render_col(root: Column, kinds: Column, names: Column) -> Column:
    """The same for array columns."""
    glyph = F.expr("map(" + ", ".join(f"{k}, '{GLYPHS[k]}'" for k in PRIMARY) + ")")
    return F.concat(root, F.array_join(F.zip_with(kinds, names, lambda k, n: F.concat(F.element_at(glyph, k.cast("int")), n)), ""))


def parse_col(text: Column) -> tuple[Column, Column, Column]:
    """Root, connectors and names of a column of path expressions."""
    step = rf"({_CONNECTORS})([A-Za-z_][A-Za-z0-9_]*)"
    return F.regexp_extract(text, r"^([A-Za-z_][A-Za-z0-9_]*)", 1), F.regexp_extract_all(text, F.lit(step), F.lit(1)), F.regexp_extract_all(text, F.lit(step), F.lit(2))


def resolve(expr: str | Expression, graph: SchemaGraph) -> list[Resolved]:
    """All ways to match a complete expression, step by step; inherited relationships need their ISA steps written out.

    Only the expression's own steps are looked up, each as a filter on the edge table.
    """
    expr = parse(expr) if isinstance(expr, str) else expr
    if not expr.complete:
        raise ValueError("an incomplete expression has to be completed first")
    codes = {GLYPHS[k]: k for k in PRIMARY}
    names = sorted({n for _, n in expr.steps})
    rows = graph.edges.filter(F.col("name").isin(names)).select("edge_id", "src", "dst", "kind", "name").collect()
    by = {}
    for r in rows:
        by.setdefault((r.src, r.kind, r.name), []).append(Edge(r.edge_id, r.src, r.dst, r.kind, r.name))
    found = [((), expr.root)]
    for c, n in expr.steps:
        found = [((*path, e), e.dst) for path, at in found for e in by.get((at, codes[c], n), ())]
    if not found:
        raise ValueError(f"{expr} does not fit the schema")
    return [Resolved(expr.root, path) for path, _ in found]


def is_consistent(path: Resolved, root: str, name: str) -> bool:
    """Whether a complete path answers `root ~ name`: same ends and no class twice."""
    classes = [path.root, *(e.dst for e in path.edges)]
    return path.root == root and bool(path.edges) and path.edges[-1].name == name and len(set(classes)) == len(classes)
