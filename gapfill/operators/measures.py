"""Measures of effectiveness and cost."""

from __future__ import annotations

import time
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapfill.operators.complete import Options, Trace, agg_star, complete, enumerate_paths, preempt, search
from gapfill.operators.dfs import adjacency_of, traverse
from gapfill.plans.durable import durable
from gapfill.sources.schema_graph import SchemaGraph


def per_query(returned: DataFrame, intended: DataFrame, queries: DataFrame | None = None) -> DataFrame:
    """query_id, n_intended, n_returned, n_both, recall, precision (null if nothing is returned).

    `queries` (query_id) names all expressions; by default those with an intent.
    """
    u, s = intended.select("query_id", "path").distinct(), returned.select("query_id", "path").distinct()
    both = u.intersect(s).groupBy("query_id").agg(F.count("*").alias("n_both"))
    base = (queries if queries is not None else u).select("query_id").distinct()
    out = base.join(u.groupBy("query_id").agg(F.count("*").alias("n_intended")), "query_id", "left")
    out = out.join(s.groupBy("query_id").agg(F.count("*").alias("n_returned")), "query_id", "left").join(both, "query_id", "left").na.fill(0)
    return out.withColumn("recall", F.try_divide("n_both", "n_intended")).withColumn("precision", F.try_divide("n_both", "n_returned"))


def recall(returned: DataFrame, intended: DataFrame) -> DataFrame:
    return per_query(returned, intended).select("query_id", "recall")


def precision(returned: DataFrame, intended: DataFrame) -> DataFrame:
    return per_query(returned, intended).select("query_id", "precision")


def augmented(intended: DataFrame, returned: DataFrame, approved: DataFrame) -> DataFrame:
    """Intended paths plus those returned ones that the user approves afterwards."""
    late = returned.select("query_id", "path").join(approved.select("query_id", "path"), ["query_id", "path"], "left_semi")
    return intended.select("query_id", "path").unionByName(late).distinct()


def sliced(paths: DataFrame, options: Options, e_values) -> DataFrame:
    """The answers for several E from one search with the largest, with a column `e`."""
    e_values = sorted(e_values)
    out = None
    for e in e_values:
        o = replace(options, e=e)
        kept = preempt(paths, o.own_overrides) if o.preempt == "before" else paths
        kept = agg_star(kept, ["query_id"], o)
        if o.preempt == "after":
            kept = preempt(kept, o.own_overrides)
        kept = kept.select(F.lit(e).alias("e"), "query_id", "path", "kind", "len", F.size("edges").alias("steps"))
        out = kept if out is None else out.unionByName(kept)
    return out


def effectiveness_curve(exprs: DataFrame, graph: SchemaGraph, intended: DataFrame, e_values=(1, 2, 3, 4, 5), variants: dict[str, list[str] | None] | None = None, options: Options | None = None, by: str = "e") -> DataFrame:
    """Mean recall and precision by E and variant (excluded classes); `by="cube"` adds the totals over both.

    Each variant is searched once, with the largest E. Empty answers count zero for recall and stay out of the
    mean of precision.
    """
    options = replace(options or Options(), e=max(e_values))
    rows = None
    for name, exclude in (variants or {"none": None}).items():
        g = graph.without(exclude, keep_roots=exprs) if exclude else graph
        found = durable(search(exprs, g, options), "curve")
        answers = sliced(found, options, e_values)
        for e in e_values:
            part = per_query(answers.filter(F.col("e") == e), intended, exprs).select(F.lit(e).alias("e"), F.lit(name).alias("variant"), "*")
            rows = part if rows is None else rows.unionByName(part)
    cols = [F.count("*").alias("n_queries"), F.avg("recall").alias("recall"), F.avg("precision").alias("precision"), F.sum("n_returned").alias("n_returned"), F.sum((F.col("n_returned") == 0).cast("int")).alias("n_empty")]
    return (rows.cube("e", "variant") if by == "cube" else rows.groupBy("e", "variant")).agg(*cols)


def consistent_vs_returned(exprs: DataFrame, graph: SchemaGraph, options: Options | None = None) -> DataFrame:
    """query_id, n_consistent, n_returned."""
    every = enumerate_paths(exprs, graph).groupBy("query_id").agg(F.count("*").alias("n_consistent"))
    got = complete(exprs, graph, options).groupBy("query_id").agg(F.count("*").alias("n_returned"))
    return exprs.select("query_id").distinct().join(every, "query_id", "left").join(got, "query_id", "left").na.fill(0)


def dfs_vs_exact(exprs: DataFrame, graph: SchemaGraph, options: Options | None = None, mode: str = "dfs") -> DataFrame:
    """query_id, path, side: answers that only one of the two searches gives (`lost` or `extra` of the depth-first one)."""
    exact = complete(exprs, graph, options).select("query_id", "path")
    dfs = traverse(exprs, graph, options, mode).filter("path is not null").select("query_id", "path")
    return exact.exceptAll(dfs).withColumn("side", F.lit("lost")).unionByName(dfs.exceptAll(exact).withColumn("side", F.lit("extra")))


def search_counters(exprs: DataFrame, graph: SchemaGraph, options: Options | None = None, modes=("exact", "dfs", "alg1", "no_node_bound", "brute")) -> DataFrame:
    """mode, query_id, calls and prefixes cut by each test."""
    out, adjacency = None, adjacency_of(graph, (options or Options()).kinds())
    for mode in modes:
        df = traverse(exprs, graph, options, mode, adjacency=adjacency)
        df = df.groupBy("query_id").agg(*[F.max(c).alias(c) for c in ("calls", "by_visited", "by_target", "by_node", "seconds")], F.count("path").alias("n_paths"))
        df = df.select(F.lit(mode).alias("mode"), "*")
        out = df if out is None else out.unionByName(df)
    return out


def efficiency_profile(exprs: DataFrame, graph: SchemaGraph, mode: str = "dfs", e: int = 5, options: Options | None = None) -> DataFrame:
    """Response times in ascending order with calls and time a call, and cumulated calls."""
    options = replace(options or Options(), e=e)
    df = search_counters(exprs, graph, options, (mode,))
    up = Window.orderBy("seconds", "query_id")  # one row for each expression of the experiment
    return df.select("query_id", "calls", "seconds", (F.col("seconds") / F.col("calls") * 1000).alias("ms_per_call"), "n_paths", F.row_number().over(up).alias("place"), F.sum("calls").over(up.rowsBetween(Window.unboundedPreceding, 0)).alias("calls_so_far"))


def planted_effectiveness(spark: SparkSession, seeds=(1, 2, 3), e_values=(1, 2, 3, 4, 5), shape: dict | None = None, distance: int | None = None) -> DataFrame:
    """seed, e, variant, recall, precision, n_returned, steps on synthetic schemas whose intents are fixed before any search with hubs.

    Intents are the best paths of a schema without auxiliary classes. Then hubs that mean nothing are tied to
    others, and the same expressions are completed with and without excluding them. Schemas of all seeds are searched together.
    """
    from gapfill.sources import catalogs

    shape = shape or catalogs.PUBLISHED
    distance = catalogs.PUBLISHED_DISTANCE if distance is None else distance
    plain, tied, exprs = [], [], []
    for seed in seeds:
        mark = lambda x, seed=seed: x if x in catalogs.PRIMITIVES else f"s{seed}_{x}"
        rows = catalogs.synthetic_rows(seed, **shape)
        own = [r for r in rows if not r[0].startswith("aux")]
        move = lambda rows: [(mark(r[0]), r[1], mark(r[2]), *r[3:]) for r in rows]  # noqa: E731, B023
        plain += move(own)
        tied += move(rows)
        exprs += [(q, mark(root), target) for q, root, target in catalogs.synthetic_expressions(seed, own, distance=distance)]
    asked = spark.createDataFrame(exprs, "query_id string, root string, target string")
    build = lambda rows: SchemaGraph.from_rows(spark, rows, catalogs.PRIMITIVES)
    intended = durable(complete(asked, build(plain)).select("query_id", "path"), "planted-intents")
    reachable = asked.join(intended.select("query_id").distinct(), "query_id", "left_semi")
    with_hubs, out = build(tied), None
    excluded = [f"s{s}_aux{h}" for s in seeds for h in range(shape["hubs"])]
    for name, graph in (("none", with_hubs), ("hubs excluded", with_hubs.without(excluded))):
        found = durable(search(reachable, graph, Options(e=max(e_values))), "planted")
        answers = durable(sliced(found, Options(), e_values), "planted-answers")
        for e in e_values:
            of_e = answers.filter(F.col("e") == e)
            part = per_query(of_e, intended, reachable).join(of_e.groupBy("query_id").agg(F.avg("steps").alias("steps")), "query_id", "left")
            part = part.select(F.regexp_extract("query_id", r"S(\d+)_", 1).cast("int").alias("seed"), F.lit(e).alias("e"), F.lit(name).alias("variant"), "recall", "precision", "n_returned", "steps")
            out = part if out is None else out.unionByName(part)
    return out.groupBy("seed", "e", "variant").agg(*(F.avg(c).alias(c) for c in ("recall", "precision", "n_returned", "steps")))


def schema_scale(spark: SparkSession, sizes=(92, 1000, 10_000), e: int = 2) -> DataFrame:
    """classes, n_edges, n_paths, calls, seconds of ten expressions on growing schemas, one search job each."""
    from gapfill.sources import catalogs

    rows = []
    for n in sizes:
        rels = catalogs.synthetic_rows(n, n, 4 * n, extra=n // 12)
        graph = SchemaGraph.from_rows(spark, rels, catalogs.PRIMITIVES)
        exprs = spark.createDataFrame(catalogs.synthetic_expressions(n, rels), "query_id string, root string, target string")
        began = time.perf_counter()
        got = traverse(exprs, graph, Options(e=e), "exact").groupBy("query_id").agg(F.count("path").alias("n"), F.max("calls").alias("calls")).agg(F.sum("n"), F.sum("calls")).first()
        rows.append((n, graph.n_edges, got[0], got[1], time.perf_counter() - began))
    return spark.createDataFrame(rows, "classes int, n_edges int, n_paths long, calls long, seconds double")


def slowest(profile: DataFrame, k: int = 3) -> DataFrame:
    return profile.orderBy(F.col("seconds").desc(), "query_id").limit(k)


def frontier_trace(spark: SparkSession, exprs: DataFrame, graph: SchemaGraph, options: Options | None = None) -> DataFrame:
    """round, made, found, pruned of the frontier search, and its wall time."""
    trace = Trace(count_pruned=True)
    began = time.perf_counter()
    search(exprs, graph, options, trace)
    took = time.perf_counter() - began
    return spark.createDataFrame([(*r, took) for r in trace.rows], "round int, made long, found long, pruned long, seconds double")


def shuffle_metrics(spark: SparkSession) -> DataFrame:
    """Stages of this application with the bytes they shuffled and spilled, from the status store; whatever the session's UI setting."""
    store = spark.sparkContext._jsc.sc().statusStore()
    stages = store.stageList(None)
    rows = []
    for i in range(stages.size()):
        s = stages.apply(i)
        rows.append((s.stageId(), s.shuffleWriteBytes(), s.shuffleReadBytes(), s.memoryBytesSpilled(), s.diskBytesSpilled(), s.numTasks()))
    return spark.createDataFrame(rows, "stage int, shuffle_write long, shuffle_read long, memory_spill long, disk_spill long, tasks int")
