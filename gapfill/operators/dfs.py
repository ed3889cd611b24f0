"""Depth-first search for completions, one expression a group.

The traditional search keeps the best labels at every class and gives up a prefix whose label is beaten at the target or at the class it has
reached. The enhanced one keeps equal labels, carries paths, accepts E lengths and, before it gives up at a class, looks at the
caution set of the prefix's kind: better kinds whose advantage some continuation can undo. Expressions are independent, so a
batch is spread over tasks; the schema (bounded, checked) is broadcast.

Modes: `dfs` (enhanced), `alg1` (traditional: a prefix goes on only if it changes the labels at the target and at its class; one length),
`no_node_bound` (no test at the class), `exact` (tests at the target only, which monotonicity allows) and `brute` (no test but
acyclicity). `traverse_labels` is the traditional search over any algebra of labels.
"""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gapfill.functions.kinds import ISA, KindRegistry, adjust
from gapfill.operators.complete import Options
from gapfill.plans.algebra import PathAlgebra, caution_sets
from gapfill.sources.schema_graph import BROADCAST_EDGES, SchemaGraph

MODES = ("dfs", "alg1", "no_node_bound", "exact", "brute")
SCHEMA = "query_id string, root string, target string, path string, kind int, len int, steps int, edges array<int>, kinds array<int>, calls long, by_visited long, by_target long, by_node long, seconds double"


def keep(labels: set[tuple[int, int]], r: KindRegistry, e: int, use_kind: bool = True, use_length: bool = True) -> set[tuple[int, int]]:
    """AGG* of a set of labels (kind, length): no member is of a better kind, and the length is among the E lowest of those."""
    if use_kind and r.better is None:
        best = min((r.tier[k] for k, _ in labels), default=0)
        labels = {x for x in labels if r.tier[x[0]] == best}
    elif use_kind:
        kinds = {k for k, _ in labels}
        labels = {x for x in labels if not any(r.beats(k, x[0]) for k in kinds)}
    lengths = sorted({n for _, n in labels})[: e if use_length else None]
    return {x for x in labels if x[1] in lengths}


class Traversal:
    """State of one search over an adjacency {class: [(edge_id, dst, kind, name, sink)]}."""

    def __init__(self, adjacency, target: str, options: Options, mode: str, caution: dict[int, set[int]]):
        self.next, self.target, self.o, self.mode, self.caution = adjacency, target, options, mode, caution
        self.r = options.kinds()
        self.best: dict[str, set[tuple[int, int]]] = {}
        self.visited: set[str] = set()
        self.paths: list[tuple] = []
        self.calls = 0
        self.cut = {"visited": 0, "target": 0, "node": 0}
        self.e = options.e if mode != "alg1" else 1
        self.reach = {k: self.r.reach(k) for k in self.r.kinds} if self.r.better is not None else {}

    def is_target(self, edge) -> bool:
        return (edge[1] if self.o.target_node else edge[3]) == self.target

    def extended(self, label, last, edge):
        kind, length = label
        step = self.r.weight[edge[2]] + int(adjust(last, edge[2], self.r)) if self.o.length == "semantic" else 1
        return self.r.con[kind, edge[2]], length + step

    def keep(self, labels) -> set[tuple[int, int]]:
        return keep(labels, self.r, self.e, self.o.use_kind, self.o.use_length)

    def competes(self, label, at: str) -> bool:
        return label in self.keep({label} | self.best.get(at, set()))

    def improves(self, label, at: str) -> bool:
        """The traditional test: adding the label changes the set."""
        known = self.best.get(at, set())
        return self.keep({label} | known) != known

    def hopeless(self, label) -> bool:
        """Under a partial order lengths say nothing before all kinds are known: only if every kind that can follow is beaten already."""
        known = {k for k, _ in self.best.get("\0target", ())}
        return all(any(self.r.beats(k, later) for k in known) for later in self.reach[label[0]])

    def admitted(self, label, at: str) -> bool:
        if self.mode == "brute" or (self.mode == "exact" and self.o.preempt == "before"):
            return True
        if self.mode == "exact" and self.r.better is not None:
            fine = not (self.o.use_kind and self.hopeless(label))
        else:
            fine = self.improves(label, "\0target") if self.mode == "alg1" else self.competes(label, "\0target")
        if not fine:
            self.cut["target"] += 1
            return False
        if self.mode in ("exact", "no_node_bound"):
            return True
        fine = self.improves(label, at) if self.mode == "alg1" else self.competes(label, at) or any(k in self.caution[label[0]] for k, _ in self.best.get(at, ()))
        self.cut["node"] += not fine
        return fine

    def run(self, root: str) -> None:
        """An explicit stack, so that long paths need no deep recursion."""
        self.calls += 1
        self.visited.add(root)
        stack = [self.frame(root, (ISA, 0), None, (), (), root)]
        while stack:
            node, moves = stack[-1]
            move = next(moves, None)
            if move is None:
                self.visited.discard(node)
                stack.pop()
                continue
            self.calls += 1
            self.visited.add(move[0])
            stack.append(self.frame(*move))

    def frame(self, node, label, last, edges, kinds, text):
        return node, self.moves(node, label, last, edges, kinds, text)

    def moves(self, node, label, last, edges, kinds, text) -> Iterator[tuple]:
        out = self.next.get(node, ())
        for edge in out:  # the target first, so that it can block the others
            if self.is_target(edge) and edge[1] not in self.visited:
                new = self.extended(label, last, edge)
                self.best["\0target"] = self.keep(self.best.get("\0target", set()) | {new})
                self.paths.append((text + self.r.glyphs[edge[2]] + edge[3], *new, (*edges, edge[0]), (*kinds, edge[2])))
        if self.o.max_len is not None and len(edges) + 1 >= self.o.max_len:
            return
        for edge in out:
            # with names as targets a path may pass one such relationship on the way to another; the printed searches never do
            if edge[4] or (self.is_target(edge) and (self.o.target_node or self.mode not in ("exact", "brute"))):
                continue
            if edge[1] in self.visited:
                self.cut["visited"] += 1
                continue
            new = self.extended(label, last, edge)
            if not self.admitted(new, edge[1]):
                continue
            self.best[edge[1]] = self.keep(self.best.get(edge[1], set()) | {new})
            yield edge[1], new, edge[2], (*edges, edge[0]), (*kinds, edge[2]), text + self.r.glyphs[edge[2]] + edge[3]

    def answers(self) -> list[tuple]:
        paths = self.paths
        if self.mode == "brute":
            return paths
        if self.o.preempt == "before":
            paths = preempted(paths, self.o.own_overrides)
        labels = self.keep({(k, n) for _, k, n, _, _ in paths})
        paths = [p for p in paths if (p[1], p[2]) in labels]
        return preempted(paths, self.o.own_overrides) if self.o.preempt == "after" else paths


def preempted(paths: list[tuple], own_overrides: bool = True) -> list[tuple]:
    """Leaves out paths that inherit what a nearer class defines itself."""
    stems = {p[3][:-1] for p in paths if p[4][-1] != ISA and (own_overrides or (len(p[4]) > 1 and p[4][-2] == ISA))}

    def beaten(p) -> bool:
        if p[4][-1] == ISA:
            return False
        at = len(p[3]) - 1
        while at and p[4][at - 1] == ISA:
            at -= 1
            if p[3][:at] in stems:
                return True
        return False

    return [p for p in paths if not beaten(p)]


def adjacency_of(graph: SchemaGraph, registry: KindRegistry) -> dict[str, list[tuple]]:
    """Edges by source, best label first, then in the order of their ids."""
    if graph.n_edges > BROADCAST_EDGES:
        raise ValueError("the schema is too large to send to every task; search it by `complete`")
    out: dict[str, list[tuple]] = {}
    for r in graph.edges.select("edge_id", "src", "dst", "kind", "name", "sink").collect():
        out.setdefault(r.src, []).append((r.edge_id, r.dst, r.kind, r.name, r.sink))
    for rows in out.values():
        rows.sort(key=lambda x: (registry.tier[x[2]], registry.weight[x[2]], x[0]))
    return out


def traverse(exprs: DataFrame, graph: SchemaGraph, options: Options | None = None, mode: str = "dfs", suffix_kinds: str = "all", adjacency=None, every: bool = False) -> DataFrame:
    """Answers (with `every`, all paths that were found) and counters of each expression; one without any has one row with a null path."""
    if mode not in MODES:
        raise ValueError(f"no mode {mode!r}")
    options = options or Options()
    r = options.kinds()
    spark = exprs.sparkSession
    caution = caution_sets(r, suffix_kinds)
    shared = spark.sparkContext.broadcast(adjacency or adjacency_of(graph, r))

    def run(batches):
        import time

        for df in batches:
            rows = []
            for q, root, target in zip(df.query_id, df.root, df.target, strict=True):
                t = Traversal(shared.value, target, options, mode, caution)
                began = time.perf_counter()
                t.run(root)
                counters = (t.calls, t.cut["visited"], t.cut["target"], t.cut["node"], time.perf_counter() - began)
                found = (t.paths if every else t.answers()) or [(None, None, None, None, None)]
                rows.extend((q, root, target, p, k, n, len(e) if e else None, list(e) if e else None, list(ks) if ks else None, *counters) for p, k, n, e, ks in found)
            yield pd.DataFrame(rows, columns=[c.split()[0] for c in SCHEMA.split(", ")]).astype({"kind": "Int32", "len": "Int32", "steps": "Int32"})

    exprs = exprs.select("query_id", "root", "target").distinct()
    # one row is a whole search: as many tasks as there are cores, not as the few bytes suggest
    return exprs.repartition(spark.sparkContext.defaultParallelism).mapInPandas(run, SCHEMA)


def exact_grouped(exprs: DataFrame, graph: SchemaGraph, options: Options | None = None) -> DataFrame:
    """The same answers as `complete.complete`, worked out by the depth-first search alone."""
    return traverse(exprs, graph, options, "exact").filter("path is not null").select("query_id", "root", "target", "path", "kind", "len", "steps", "edges", "kinds")


def traverse_labels(out: dict, source, target, con, agg, theta) -> set:
    """The best labels of paths from source to target by the traditional search.

    `out` maps a node to (label, node) pairs, best label first; `con` joins two labels and `agg` keeps the best of a set. The
    algebra has to be monotone and to distribute, as those of shortest and most reliable paths are.
    """
    best: dict = {source: {theta}}
    visited = {source}

    def improved(node, label) -> bool:
        return agg({label} | best.get(node, set())) != best.get(node, set())

    def moves(label, children) -> Iterator[tuple]:
        for step, child in children:
            if child == target:
                best[target] = agg({con(label, step)} | best.get(target, set()))
        for step, child in children:
            new = con(label, step)
            if child != target and child not in visited and improved(target, new) and improved(child, new):
                best[child] = agg({new} | best.get(child, set()))
                yield child, new

    if source == target:
        return {theta}
    stack = [(source, moves(theta, out.get(source, ())))]
    while stack:
        node, children = stack[-1]
        move = next(children, None)
        if move is None:
            visited.discard(node)
            stack.pop()
        else:
            visited.add(move[0])
            stack.append((move[0], moves(move[1], out.get(move[0], ()))))
    return best.get(target, set())


def label_search(edges: DataFrame, pairs: DataFrame, algebra: PathAlgebra, most_edges: int = BROADCAST_EDGES) -> DataFrame:
    """(source, node, label): `traverse_labels` of each of the pairs (source, node) over edges (src, dst, label), one pair a search."""
    if edges.count() > most_edges:
        raise ValueError("the graph is too large to send to every task; solve it by `algebra.solve`")
    con, best, theta = algebra.con, algebra.best, float(algebra.theta)
    out: dict = {}
    for r in edges.select("src", "dst", "label").collect():
        out.setdefault(r.src, []).append((float(r.label), r.dst))
    for children in out.values():
        children.sort(key=lambda c: (c[0] if best((0.0, 1.0)) == 0.0 else -c[0], c[1]))
    shared = edges.sparkSession.sparkContext.broadcast(out)

    def run(batches):
        for df in batches:
            rows = [(s, n, traverse_labels(shared.value, s, n, con, lambda x: {best(x)}, theta)) for s, n in zip(df.source, df.node, strict=True)]
            yield pd.DataFrame([(s, n, next(iter(labels))) for s, n, labels in rows if labels], columns=["source", "node", "label"])

    pairs = pairs.select(F.col("source").cast("long"), F.col("node").cast("long"))
    return pairs.repartition(edges.sparkSession.sparkContext.defaultParallelism).mapInPandas(run, "source long, node long, label double")
