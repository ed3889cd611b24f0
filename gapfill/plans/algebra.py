"""Path algebras: their laws, caution sets, and the classical path problems solved by rounds.

An algebra says how the label of a path follows from those of its parts (CON), which labels of a set
are kept (AGG) and which label is neutral. Algebras whose AGG distributes over CON are solved by relaxation: labels
are extended by one edge a round, aggregated by node before they go on, and only improved ones are extended
further. The completion algebra is not one of them.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from itertools import product

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gapfill.functions.kinds import PRIMARY, KindRegistry
from gapfill.functions.labels import con_frame, path_kind
from gapfill.plans.durable import durable


@dataclass(frozen=True)
class PathAlgebra:
    """CON as a function of two columns, AGG as an aggregate of one, and whether a label is better than another."""

    name: str
    con: Callable[[Column, Column], Column]
    agg: Callable[[Column], Column]
    theta: float
    better: Callable[[Column, Column], Column] | None
    distributive: bool = True
    #: AGG over plain values, where it keeps a single one.
    best: Callable | None = None


SHORTEST = PathAlgebra("shortest", lambda a, b: a + b, F.min, 0, lambda new, old: new < old, best=min)
RELIABLE = PathAlgebra("reliable", lambda a, b: a * b, F.max, 1, lambda new, old: new > old, best=max)
#: Sums over all paths of an acyclic graph; quantities multiply along a path.
BILL_OF_MATERIALS = PathAlgebra("bill_of_materials", lambda a, b: a * b, F.sum, 1, None)


def solve(edges: DataFrame, sources: DataFrame, algebra: PathAlgebra, max_rounds: int = 10_000) -> DataFrame:
    """(source, node, label): the aggregate label of all paths from each source; edges (src, dst, label), sources (source).

    Semi-naive rounds: only labels that got better are extended. Every round aggregates before it is shuffled.
    """
    if not algebra.distributive:
        raise ValueError("this algebra does not distribute; complete paths have to be compared")
    e = edges.select("src", "dst", F.col("label").alias("step"))
    start = sources.select("source", F.col("source").alias("node"), F.lit(algebra.theta).alias("label")).distinct()
    if algebra.better is None:
        return _levels(e, start, algebra, max_rounds)
    known = delta = durable(start, "solve")
    for _ in range(max_rounds):
        made = delta.join(e, F.col("node") == F.col("src")).select("source", F.col("dst").alias("node"), algebra.con(F.col("label"), F.col("step")).alias("label"))
        made = made.groupBy("source", "node").agg(algebra.agg(F.col("label")).alias("label"))
        old = known.withColumnRenamed("label", "old")
        delta = durable(made.join(old, ["source", "node"], "left").filter(F.col("old").isNull() | algebra.better(F.col("label"), F.col("old"))).select("source", "node", "label"), "solve-delta")
        if delta.isEmpty():
            return known
        known = durable(known.unionByName(delta).groupBy("source", "node").agg(algebra.agg(F.col("label")).alias("label")), "solve")
    raise RuntimeError("no fixpoint within the rounds allowed")


def _levels(e: DataFrame, start: DataFrame, algebra: PathAlgebra, max_rounds: int) -> DataFrame:
    """Level by level: paths of one number of edges are summed by node before they go on, never listed."""
    total, level = [], durable(start, "levels")
    for _ in range(max_rounds):
        total.append(level)
        made = level.join(e, F.col("node") == F.col("src")).select("source", F.col("dst").alias("node"), algebra.con(F.col("label"), F.col("step")).alias("label"))
        level = durable(made.groupBy("source", "node").agg(algebra.agg(F.col("label")).alias("label")), "levels")
        if level.isEmpty():
            break
    else:
        raise ValueError("the graph has a cycle")
    out = total[0]
    for t in total[1:]:
        out = out.unionByName(t)
    return out.groupBy("source", "node").agg(algebra.agg(F.col("label")).alias("label"))


# --- the completion algebra: laws over the finite set of kinds ---------------------------------------------


def kind_frame(spark: SparkSession, registry: KindRegistry | None = None) -> DataFrame:
    r = registry or KindRegistry()
    return spark.createDataFrame([(k, r.tier[k]) for k in r.kinds], "kind int, tier int")


def triples(spark: SparkSession, registry: KindRegistry | None = None) -> DataFrame:
    """All triples of kinds; 14 kinds, so a bounded product."""
    k = kind_frame(spark, registry).select("kind")
    return k.toDF("a").crossJoin(F.broadcast(k.toDF("b"))).crossJoin(F.broadcast(k.toDF("c")))


def _con(df: DataFrame, con: DataFrame, x: str, y: str, out: str) -> DataFrame:
    c = F.broadcast(con.toDF(f"_{out}a", f"_{out}b", out))
    return df.join(c, (F.col(x) == F.col(f"_{out}a")) & (F.col(y) == F.col(f"_{out}b"))).drop(f"_{out}a", f"_{out}b")


def associativity_violations(spark: SparkSession, registry: KindRegistry | None = None) -> DataFrame:
    """Triples whose composition depends on where it begins (none for the standard table)."""
    con = con_frame(spark, registry)
    df = _con(_con(triples(spark, registry), con, "a", "b", "ab"), con, "b", "c", "bc")
    df = _con(_con(df, con, "ab", "c", "ab_c"), con, "a", "bc", "a_bc")
    return df.filter("ab_c <> a_bc").select("a", "b", "c", "ab_c", "a_bc")


def monotonicity_violations(spark: SparkSession, registry: KindRegistry | None = None) -> DataFrame:
    """Pairs whose composition is of a better tier than its first part."""
    r = registry or KindRegistry()
    t = F.broadcast(kind_frame(spark, r))
    df = con_frame(spark, r).join(t.toDF("a", "tier_a"), "a").join(t.toDF("c", "tier_c"), "c")
    return df.filter("tier_c < tier_a").select("a", "b", "c", "tier_a", "tier_c")


def non_distributive_triples(spark: SparkSession, registry: KindRegistry | None = None) -> DataFrame:
    """(a, b, c): a is better than b, but not any more once c follows both."""
    r = registry or KindRegistry()
    con, t = con_frame(spark, r), F.broadcast(kind_frame(spark, r))
    df = _con(_con(triples(spark, r), con, "a", "c", "ac"), con, "b", "c", "bc")
    for x in ("a", "b", "ac", "bc"):
        df = df.join(t.toDF(f"_{x}", f"t_{x}"), F.col(x) == F.col(f"_{x}"))
    return df.filter("t_a < t_b and t_ac >= t_bc").select("a", "b", "c", "ac", "bc")


def undone(spark: SparkSession, registry: KindRegistry | None = None) -> DataFrame:
    """(kind, better, c): a better kind whose advantage is gone once c follows both."""
    r = registry or KindRegistry()
    con, t = con_frame(spark, r), F.broadcast(kind_frame(spark, r))
    df = _con(_con(triples(spark, r), con, "a", "c", "ac"), con, "b", "c", "bc")
    for x in ("a", "b", "ac", "bc"):
        df = df.join(t.toDF(f"_{x}", f"t_{x}"), F.col(x) == F.col(f"_{x}"))
    return df.filter("t_a < t_b and t_ac = t_bc").select(F.col("b").alias("kind"), F.col("a").alias("better"), "c")


def caution_pairs(spark: SparkSession, registry: KindRegistry | None = None, suffix_kinds: str = "all") -> DataFrame:
    """(kind, better): better kinds that some continuation makes incomparable with `kind`."""
    df = undone(spark, registry)
    if suffix_kinds == "primary":
        df = df.filter(F.col("c").isin(*PRIMARY))
    return df.select("kind", "better").distinct()


def continuations(paths: DataFrame, suffix_kinds: str = "all", registry: KindRegistry | None = None) -> DataFrame:
    """(query_id, c): kinds of what follows the proper prefixes of paths (query_id, kinds); with "primary" those of the next step alone."""
    cut = paths.filter(F.size("kinds") > 1).select("query_id", "kinds", F.explode(F.sequence(F.lit(2), F.size("kinds"))).alias("at"))
    rest = F.slice("kinds", F.col("at"), F.lit(1) if suffix_kinds == "primary" else F.size("kinds"))
    return cut.select("query_id", path_kind(rest, registry).alias("c")).distinct()


def caution_sets(registry: KindRegistry, suffix_kinds: str = "all") -> dict[int, set[int]]:
    """The same as a table for the depth-first search, from 14 x 14 x 14 look-ups."""
    suffixes = registry.kinds if suffix_kinds == "all" else PRIMARY
    con = registry.con
    beats = registry.beats
    undone = lambda a, b: not beats(a, b) and not beats(b, a)
    return {b: {a for a in registry.kinds if beats(a, b) and any(undone(con[a, c], con[b, c]) for c in suffixes)} for b in registry.kinds}


def order_conflicts(registry: KindRegistry) -> list[tuple[int, int, int]]:
    """(a, b, c): a is better than b, c is incomparable to both, so that keeping the best depends on the sequence of comparisons once
    lengths decide among incomparable kinds; none for a weak order."""
    free = lambda x, y: not registry.beats(x, y) and not registry.beats(y, x)
    return [(a, b, c) for a, b, c in product(registry.kinds, repeat=3) if registry.beats(a, b) and free(a, c) and free(b, c)]


def safe_dominance(registry: KindRegistry) -> set[tuple[int, int]]:
    """(a, b): whatever follows, a path of kind a never ends up in a worse tier than one of kind b."""
    t, con = registry.tier, registry.con
    return {(a, b) for a, b in product(registry.kinds, registry.kinds) if t[a] <= t[b] and all(t[con[a, x]] <= t[con[b, x]] for x in registry.kinds)}


def check_properties(labels: list, con: Callable, agg: Callable[[frozenset], frozenset], theta) -> dict[str, bool]:
    """The seven laws over a finite list of labels: con of two labels, agg of a set of labels."""
    sets = [frozenset(x) for x in product(labels, repeat=2)]
    single = [frozenset([x]) for x in labels]
    of = lambda *xs: frozenset(agg(frozenset().union(*xs)))
    through = lambda xs, y: frozenset(con(x, y) for x in xs)
    return {
        "con associative": all(con(a, con(b, c)) == con(con(a, b), c) for a, b, c in product(labels, repeat=3)),
        "agg associative": all(of(a, of(b, c)) == of(of(a, b), c) for a, b, c in product(single, sets, single)),
        "agg fixes singletons": all(of(a) == a for a in single),
        "neutral label": all(con(theta, a) == a == con(a, theta) for a in labels),
        "neutral label annihilates": all(of([a], [theta]) == frozenset([theta]) for a in labels),
        "agg distributes over con": all(of(through((a, b), c)) == through(of([a], [b]), c) for a, b, c in product(labels, repeat=3)),
        "con monotone": all(of([a], [con(a, b)]) in (frozenset([a]), frozenset([a, con(a, b)])) for a, b in product(labels, repeat=2)),
    }
