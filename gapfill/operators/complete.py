"""Completion of incomplete path expressions by a frontier of partial paths.

All expressions of a batch are searched together, one edge a round: a join with the edges, label arithmetic in
columns, and a bound for each expression from the paths found so far. A prefix is given up if it can no longer become
one of the answers: its tier is worse than the best found, or equal and its length beyond the E-th lowest.
Extending a path never improves its label, so nothing is lost.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from gapfill.functions.kinds import DEFAULT_ORDER, ISA, KindRegistry
from gapfill.functions.labels import compose_kind, extend_len, tier_of
from gapfill.plans.durable import durable
from gapfill.sources.schema_graph import BROADCAST_EDGES, SchemaGraph

#: Bounds (one row for each expression) are broadcast up to so many expressions.
BROADCAST_EXPRESSIONS = 1_000_000

FOUND_COLUMNS = ("query_id", "root", "target", "path", "edges", "kinds", "kind", "len")
PATH_COLUMNS = ("query_id", "root", "target", "path", "kind", "len", "tier", "steps")


@dataclass(frozen=True)
class Options:
    """How paths are compared and which of them are kept."""

    e: int = 1
    order: str | tuple = DEFAULT_ORDER
    con: str = "standard"
    use_kind: bool = True
    use_length: bool = True
    length: str = "semantic"  # or "edges"
    target_node: bool = False
    preempt: str = "after"  # or "before", "none"
    own_overrides: bool = True
    prune: bool = True
    trim: bool = False  # leave out classes from which the target cannot be reached at all
    max_len: int | None = None
    max_rows: int | None = None  # an error if a round of the frontier makes more prefixes
    engine: str = "auto"  # "frontier", or "grouped": one depth-first search an expression, for schemas that fit a task
    registry: KindRegistry | None = None

    def kinds(self) -> KindRegistry:
        return self.registry or KindRegistry.of(self.con, self.order)


@dataclass
class Trace:
    """What a search did: one row for each round."""

    count_pruned: bool = False  # costs a job a round
    rows: list[tuple[int, int, int, int | None]] = field(default_factory=list)  # round, prefixes made, found, pruned


class TooManyPrefixes(RuntimeError):
    """A round of the search made more prefixes than the options allow; there is no answer then."""


def expressions(spark: SparkSession, rows) -> DataFrame:
    """(query_id, root, target) rows as the input of a search."""
    return spark.createDataFrame(list(rows), "query_id string, root string, target string")


def seed(exprs: DataFrame, graph: SchemaGraph) -> DataFrame:
    """The empty path at each root; a primitive class is no root."""
    roots = graph.classes.filter("not is_primitive").select(F.col("class").alias("root"), F.col("class_id").alias("node"))
    ints, none = F.array().cast("array<int>"), F.lit(None).cast("int")
    return exprs.select("query_id", "root", "target").distinct().join(roots, "root").select(
        "query_id", "root", "target", "node", F.col("root").alias("path"), ints.alias("edges"), ints.alias("kinds"),
        F.array("node").alias("visited"), F.lit(ISA).alias("kind"), F.lit(0).alias("len"), none.alias("last"),
        F.lit(False).alias("found"), F.lit(False).alias("sink"),
    )


def expand(frontier: DataFrame, graph: SchemaGraph, options: Options) -> DataFrame:
    """Every acyclic extension of the frontier by one edge."""
    r = options.kinds()
    e = graph.joinable_edges().select("edge_id", "src_id", "dst_id", "dst", F.col("kind").alias("step"), "name", F.col("sink").alias("to_sink"))
    hit = (F.col("dst") if options.target_node else F.col("name")) == F.col("target")
    joined = frontier.join(e, (F.col("node") == F.col("src_id")) & ~F.array_contains("visited", F.col("dst_id")))
    kind = compose_kind(F.col("kind"), F.col("step"), r)
    length = extend_len(F.col("len"), F.col("last"), F.col("step"), r) if options.length == "semantic" else F.col("len") + 1
    glyph = F.element_at(F.expr("map(" + ", ".join(f"{k}, '{g}'" for k, g in sorted(r.glyphs.items()) if k in r.weight) + ")"), F.col("step"))
    return joined.select(
        "query_id", "root", "target", F.col("dst_id").alias("node"), F.concat("path", glyph, "name").alias("path"),
        F.array_append("edges", F.col("edge_id")).alias("edges"), F.array_append("kinds", F.col("step")).alias("kinds"),
        F.array_append("visited", F.col("dst_id")).alias("visited"), kind.alias("kind"), length.cast("int").alias("len"),
        F.col("step").alias("last"), hit.alias("found"), F.col("to_sink").alias("sink"),
    )


def ranked(options: Options) -> tuple[Column, Column]:
    """The two criteria as columns; one that is switched off is the same for all."""
    tier = tier_of(F.col("kind"), options.kinds()) if options.use_kind else F.lit(0)
    return tier, (F.col("len") if options.use_length else F.lit(0))


def agg_star(paths: DataFrame, by: list[str], options: Options) -> DataFrame:
    """The paths of the best tier whose length is among the E lowest, within each group; adds `tier`.

    The best tier comes from a combined aggregate, so most losers never reach the ranking. Under a partial order a path
    stays if no path of its group is of a better kind.
    """
    tier, length = ranked(options)
    r = options.kinds()
    paths = paths.withColumn("tier", tier)
    if options.use_kind and r.better is not None:
        there = paths.groupBy(*by).agg(F.collect_set("kind").alias("_kinds"))  # 14 kinds at most
        n = max(r.kinds)
        beats = F.expr("array(" + ", ".join(str(r.beats(a, b)).lower() for a in range(1, n + 1) for b in range(1, n + 1)) + ")")
        beaten = F.exists("_kinds", lambda k: F.element_at(beats, ((k - 1) * n + F.col("kind")).cast("int")))
        kept = paths.join(there, by).filter(~beaten).drop("_kinds")
    else:
        best = paths.groupBy(*by).agg(F.min("tier").alias("tier"))
        kept = paths.join(best, [*by, "tier"], "left_semi")
    return kept.withColumn("_n", F.dense_rank().over(Window.partitionBy(*by).orderBy(length))).filter(F.col("_n") <= options.e).drop("_n")


def agg(paths: DataFrame, by: list[str], options: Options | None = None) -> DataFrame:
    """Optimal paths in the strict sense."""
    return agg_star(paths, by, replace(options or Options(), e=1))


def agg_star_expr(labels: Column, e: int) -> Column:
    """AGG* over an array of struct(tier, len): the same rule as an expression inside a grouped query."""
    best = F.array_min(F.transform(labels, lambda x: x["tier"]))
    top = F.filter(labels, lambda x: x["tier"] == best)
    lengths = F.slice(F.array_sort(F.array_distinct(F.transform(top, lambda x: x["len"]))), 1, e)
    return F.filter(top, lambda x: F.array_contains(lengths, x["len"]))


def preempt(paths: DataFrame, own_overrides: bool = True) -> DataFrame:
    """Without paths that inherit what a class nearer to the root defines itself.

    One path preempts another if both share all steps but the last of the first, the other goes on by
    ISA steps only, and neither ends by ISA.
    """
    plain = paths.filter(F.element_at("kinds", -1) != ISA)
    nearer = plain.select("query_id", F.slice("edges", F.lit(1), F.size("edges") - 1).alias("stem"), F.col("kinds").alias("k"))
    if not own_overrides:  # the nearer definition must itself be inherited
        nearer = nearer.filter((F.size("k") > 1) & (F.element_at("k", F.greatest(F.size("k") - 1, F.lit(1))) == ISA))
    nearer = nearer.select(F.col("query_id").alias("nq"), "stem").distinct()
    p, n = F.size("edges"), F.size("stem")
    between = F.slice("kinds", n + 1, F.greatest(p - 1 - n, F.lit(0)))
    beaten = (F.col("query_id") == F.col("nq")) & (p - 1 > n) & (F.element_at("kinds", -1) != ISA) & (F.slice("edges", F.lit(1), n) == F.col("stem")) & F.forall(between, lambda k: k == ISA)
    return paths.join(nearer, beaten, "left_anti")


def bounds(labels: DataFrame, options: Options) -> DataFrame:
    """For each expression the best tier found, its E lowest lengths, and the last of them (null if there are fewer)."""
    top = labels.groupBy("query_id").agg(F.collect_set(F.struct("tier", "length")).alias("x"))
    best = F.array_min(F.transform("x", lambda v: v["tier"]))
    lengths = F.slice(F.array_sort(F.transform(F.filter("x", lambda v: v["tier"] == best), lambda v: v["length"])), 1, options.e)
    return top.select("query_id", best.alias("best"), lengths.alias("lengths"), F.get(lengths, F.lit(options.e - 1)).alias("limit"))


def fits_a_task(graph: SchemaGraph, options: Options) -> bool:
    """Whether expressions are searched one by one in tasks that hold the schema, instead of all in one frontier."""
    if options.engine not in ("auto", "frontier", "grouped"):
        raise ValueError(f"no engine {options.engine!r}")
    return options.engine == "grouped" or (options.engine == "auto" and options.max_rows is None and graph.n_edges <= BROADCAST_EDGES)


def search(exprs: DataFrame, graph: SchemaGraph, options: Options | None = None, trace: Trace | None = None) -> DataFrame:
    """All complete paths that the bound lets through: query_id, root, target, path, edges, kinds, kind, len.

    A schema that can be sent to every task is searched there, one job for any number of expressions; a larger one, or a search
    that is traced, round by round in one frontier. Both give the same answers.
    """
    options = options or Options()
    if trace is None and fits_a_task(graph, options):
        from gapfill.operators.dfs import traverse

        found = traverse(exprs, graph, options, "exact" if options.prune else "brute", every=True)
        return found.filter("path is not null").select(*FOUND_COLUMNS)
    return frontier_search(seed(exprs, graph), graph, options, trace, exprs.count()).select(*FOUND_COLUMNS)


def frontier_search(frontier: DataFrame, graph: SchemaGraph, options: Options, trace: Trace | None = None, n_exprs: int = 1, bounded: bool = True, name: str = "round") -> DataFrame:
    """Rounds of one edge from the given partial paths to all finds, with their state columns; without `bounded` no find ends another's search.

    A partial order sets no bound: which lengths count is known only in the end.
    """
    trace, found, labels, round_ = trace if trace is not None else Trace(), [], None, 0
    prune = bounded and options.prune and options.preempt != "before" and options.kinds().better is None
    tier, length = ranked(options)
    useful = None
    if options.trim and not options.target_node:
        useful = useful_classes(graph, frontier.select("target").distinct()).withColumnRenamed("class_id", "node")
        useful = F.broadcast(useful) if useful.count() <= BROADCAST_EXPRESSIONS else useful
    while True:
        round_ += 1
        # counted while it is written, without a job of its own
        seen = Observation(f"{name}-{round_}")
        step = expand(frontier, graph, options).observe(seen, F.count(F.lit(1)).alias("made"), F.count(F.when(F.col("found"), 1)).alias("hits"))
        step = durable(step, f"{name}-{round_}")
        made, hits = seen.get["made"], seen.get["hits"]
        if not made:
            break
        if options.max_rows is not None and made > options.max_rows:
            raise TooManyPrefixes(f"round {round_} made {made} prefixes")
        if hits:
            found.append(step.filter("found"))
            if prune:  # one row an expression, and no plan that grows with the rounds
                new = found[-1].select("query_id", tier.alias("tier"), length.alias("length"))
                labels = new if labels is None else labels.select("query_id", "best", F.explode("lengths").alias("length")).select("query_id", F.col("best").alias("tier"), "length").unionByName(new)
                labels = durable(bounds(labels, options), "bounds")
        frontier = step.filter("not sink")
        if useful is not None:
            frontier = frontier.join(useful, ["target", "node"], "left_semi").select(*step.columns)
        if options.max_len is not None:
            frontier = frontier.filter(F.size("edges") < options.max_len)
        if labels is not None:
            limit = labels.drop("lengths")
            limit = F.broadcast(limit) if n_exprs <= BROADCAST_EXPRESSIONS else limit
            frontier = frontier.join(limit, "query_id", "left").filter(
                F.col("best").isNull() | (tier < F.col("best")) | ((tier == F.col("best")) & (F.col("limit").isNull() | (length <= F.col("limit"))))
            ).drop("best", "limit")
        trace.rows.append((round_, made, hits, made - frontier.count() if trace.count_pruned else None))
    if not found:
        return step.filter("found")
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return out


def finish(paths: DataFrame, options: Options) -> DataFrame:
    """AGG* and preemption over complete paths, in the order that the options ask for."""
    if options.preempt == "before":
        paths = preempt(paths, options.own_overrides)
    paths = agg_star(paths, ["query_id"], options)
    if options.preempt == "after":
        paths = preempt(paths, options.own_overrides)
    return paths.withColumn("steps", F.size("edges"))


def complete(exprs: DataFrame, graph: SchemaGraph, options: Options | None = None, trace: Trace | None = None, exclude=None) -> DataFrame:
    """The optimal complete paths of each expression: query_id, root, target, path, kind, len, tier, steps, edges, kinds."""
    options = options or Options()
    if exclude is not None:
        graph = graph.without(exclude, keep_roots=exprs)
    return finish(search(exprs, graph, options, trace), options).select(*PATH_COLUMNS, "edges", "kinds")


def enumerate_paths(exprs: DataFrame, graph: SchemaGraph, max_len: int | None = None, options: Options | None = None, trace: Trace | None = None) -> DataFrame:
    """All acyclic consistent paths, without any bound."""
    options = replace(options or Options(), prune=False, max_len=max_len)
    paths = search(exprs, graph, options, trace)
    return paths.withColumn("tier", tier_of(F.col("kind"), options.kinds())).withColumn("steps", F.size("edges")).select(*PATH_COLUMNS, "edges", "kinds")


def inherit_only(exprs: DataFrame, graph: SchemaGraph) -> DataFrame:
    """Traditional inheritance: superclass chains only, the nearest definition in each lineage."""
    up = SchemaGraph(graph.classes, graph.edges, graph.n_edges)
    options = Options(prune=False)
    frontier, found = seed(exprs, graph), []
    while True:
        step = durable(expand(frontier, up, options), "inherit")
        found.append(step.filter(F.col("found") & (F.col("last") != ISA)))
        frontier = step.filter((F.col("last") == ISA) & ~F.col("sink"))
        if frontier.isEmpty():
            break
    out = found[0]
    for f in found[1:]:
        out = out.unionByName(f)
    return preempt(out).withColumn("steps", F.size("edges")).withColumn("tier", tier_of(F.col("kind"))).select(*PATH_COLUMNS, "edges", "kinds")


def complete_segments(spark: SparkSession, query_id: str, root: str, segments: list[tuple[str, str]], graph: SchemaGraph, options: Options | None = None, scope: str = "path") -> DataFrame:
    """A path with several gaps and fixed steps: `segments` are ("~", name) or (connector, name).

    Partial paths run through the segments in one frontier; only whole paths are compared, and those found bound the rest. With scope "segment" a
    class may come back in a later segment.
    """
    options = options or Options()
    r = options.kinds()
    codes = {g: k for k, g in r.glyphs.items()}
    current = seed(expressions(spark, [(query_id, root, segments[0][1])]), graph)
    for at, (connector, name) in enumerate(segments):
        current = current.withColumn("target", F.lit(name))
        if scope == "segment":
            current = current.withColumn("visited", F.array("node"))
        if connector != "~":
            step = expand(current, graph, options)
            current = durable(step.filter(F.col("found") & (F.col("last") == codes[connector])), f"segment-{at}")
            continue
        # classes from which the segment's end cannot be reached are left out; in the last one whole paths set the bound
        current = frontier_search(current, graph, replace(options, trim=True), bounded=at == len(segments) - 1, name=f"segment-{at}")
        current = durable(current, f"segment-{at}")
    return finish(current, options).select(*PATH_COLUMNS, "edges", "kinds")


def complete_batch(log: DataFrame, graph: SchemaGraph, options: Options | None = None) -> DataFrame:
    """A log of requests (root, target, any other columns) with their completions: distinct requests are searched once."""
    key = F.concat_ws("~", "root", "target")
    exprs = log.select("root", "target").distinct().withColumn("query_id", key)
    done = complete(exprs, graph, options).select("root", "target", "path", "kind", "len")
    return log.join(done, ["root", "target"], "left")


def useful_classes(graph: SchemaGraph, targets: DataFrame | list[str]) -> DataFrame:
    """(target, class_id): classes from which an edge of that name can be reached at all, by backward closure."""
    if isinstance(targets, list):
        targets = graph.edges.sparkSession.createDataFrame([(t,) for t in targets], "target string")
    e = graph.joinable_edges().select("src_id", "dst_id", "name")
    start = targets.select("target").distinct().join(e, F.col("target") == F.col("name"))
    known = durable(start.select("target", F.col("src_id").alias("class_id")).distinct(), "useful")
    n = known.count()
    while True:
        more = known.join(e, F.col("class_id") == F.col("dst_id")).select("target", F.col("src_id").alias("class_id"))
        known = durable(known.unionByName(more).distinct(), "useful")
        m = known.count()
        if m == n:
            return known
        n = m


def recursive_sql(root: str, target: str, edges_view: str = "edges", limit: int = 100) -> str:
    """SQL text that lists all acyclic paths of one expression with a recursive common table expression."""
    root, target = (x.replace("\\", "\\\\").replace("'", "\\'") for x in (root, target))
    return f"""
    WITH RECURSIVE walk(node, path, visited, found) MAX RECURSION LEVEL {limit} AS (
      SELECT '{root}', '{root}', array('{root}'), false
      UNION ALL
      SELECT e.dst, concat(w.path, '/', e.name), array_append(w.visited, e.dst), e.name = '{target}'
      FROM walk w JOIN {edges_view} e ON e.src = w.node AND NOT array_contains(w.visited, e.dst))
    SELECT path FROM walk WHERE found"""
