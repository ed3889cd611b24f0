"""Registered queries of the completion engine and their SQL."""

from __future__ import annotations


from functools import partial
from itertools import product

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapfill.functions import labels
from gapfill.functions.kinds import CON_PRESETS, ORDER_PRESETS, PARTIAL_PRESETS, PRIMARY, KindRegistry
from gapfill.operators import complete as c
from gapfill.operators import evaluate, measures, session
from gapfill.operators.complete import Options
from gapfill.operators.dfs import MODES, exact_grouped, label_search, traverse
from gapfill.plans import algebra, oracles
from gapfill.sources import catalogs
from gapfill.sources.schema_graph import fk_inclusion
from gapfill.streaming import requests

EXCLUDED = ("orders",)
SHARE_EXPRESSIONS = [("source_language", "source", "language"), ("page_embedding", "page", "embedding"), ("supplier_segment", "supplier", "mktsegment"), ("nation_acctbal", "nation", "acctbal")]
PREEMPT_EXPRESSIONS = [("Q5", "labeled_document", "text"), ("page", "page", "text"), ("turn", "turn", "text")]


def _exprs(spark: SparkSession, rows=catalogs.SAMPLE_EXPRESSIONS) -> DataFrame:
    return c.expressions(spark, rows)


def _asked(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sample expressions that the log asks for, each with the number of its requests; the log is read once."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    return algebra.durable(requests.asked(events, catalogs.SAMPLE_EXPRESSIONS, catalogs.ASKED_DIGIT), "asked")


def _with_requests(df: DataFrame, exprs: DataFrame) -> DataFrame:
    return df.join(F.broadcast(exprs.select("query_id", "n_requests")), "query_id")  # ten rows


def _intents(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(catalogs.INTENTS, "query_id string, path string")


def _plain(df: DataFrame, *more: str) -> DataFrame:
    return df.select(*more, "query_id", "path", "kind", F.col("len").alias("length"))


def completed(spark: SparkSession, sf_dir: str, rows=catalogs.SAMPLE_EXPRESSIONS, exclude=None, **options) -> DataFrame:
    return _plain(c.complete(_exprs(spark, rows), catalogs.commerce(spark), Options(**options), exclude=exclude))


def _answers(spark: SparkSession, exprs: DataFrame, **options) -> DataFrame:
    return _with_requests(_plain(c.complete(exprs, catalogs.commerce(spark), Options(**options))), exprs)


def asked_completions(spark: SparkSession, sf_dir: str, **options) -> DataFrame:
    """Completions of the expressions that the log asks for, with the number of requests; each expression is searched once."""
    return _answers(spark, _asked(spark, sf_dir), **options)


def paths_all_consistent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _plain(c.enumerate_paths(_exprs(spark), catalogs.commerce(spark)))


def paths_label_histogram(spark: SparkSession, sf_dir: str) -> DataFrame:
    return paths_all_consistent(spark, sf_dir).groupBy("kind", "length").agg(F.count("*").alias("n"))


def presets(which: str, answer) -> DataFrame:
    out = None
    for name in ORDER_PRESETS if which == "order" else CON_PRESETS:
        df = answer(**{which: name}).select(F.lit(name).alias("preset"), "*")
        out = df if out is None else out.unionByName(df)
    return out


def multi_gap(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = c.complete_segments(spark, "MG", "region", [("~", "customer"), ("~", "totalprice")], catalogs.commerce(spark))
    return _plain(df)


def inherit(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [*catalogs.SAMPLE_EXPRESSIONS, *PREEMPT_EXPRESSIONS[1:]]
    return _plain(c.inherit_only(_exprs(spark, rows), catalogs.commerce(spark)))


def curve(spark: SparkSession, sf_dir: str, variants) -> DataFrame:
    df = measures.effectiveness_curve(_exprs(spark), catalogs.commerce(spark), _intents(spark), variants=variants)
    return df.select("e", "variant", "n_queries", F.round("recall", 6).alias("recall"), F.round("precision", 6).alias("precision"), "n_returned", "n_empty")


def consistent_vs_returned(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.consistent_vs_returned(_exprs(spark), catalogs.commerce(spark))


def returned_path_length(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = c.search(_exprs(spark), catalogs.commerce(spark), Options(e=5))
    df = measures.sliced(found, Options(), range(1, 6))
    return df.groupBy("e").agg(F.count("*").alias("n"), F.round(F.avg("steps"), 6).alias("mean_steps"), F.max("steps").alias("most_steps"))


def graph_edges_closed(spark: SparkSession, sf_dir: str) -> DataFrame:
    return catalogs.commerce(spark).edges.select("src", "dst", "kind", "name")


def graph_validate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return catalogs.commerce(spark).validate()


def kind_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    words = [(list(w),) for n in range(5) for w in product(PRIMARY, repeat=n)]
    df = spark.createDataFrame(words, "kinds array<int>")
    return df.select(F.array_join("kinds", ",").alias("word"), labels.path_kind(F.col("kinds")).alias("kind"), labels.semantic_length(F.col("kinds")).alias("length"))


def evaluated(spark: SparkSession, sf_dir: str, path: str, mode: str = "targets") -> DataFrame:
    return session.evaluate_text(path, catalogs.commerce(spark), evaluate.commerce_catalog(spark, sf_dir), mode)


def answers(spark: SparkSession, sf_dir: str, text: str, approved=None) -> DataFrame:
    return session.answer(spark, text, catalogs.commerce(spark), evaluate.commerce_catalog(spark, sf_dir), approved=approved)


def nation_graph(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src, dst, n, returned: the three busiest trade relations of each supplying nation."""
    t = lambda name: spark.read.parquet(f"{sf_dir}/{name}.parquet")
    # the line items are aggregated by order and supplier key before anything is joined to them
    lines = t("lineitem").groupBy("l_orderkey", "l_suppkey").agg(F.count("*").alias("n"), F.sum((F.col("l_returnflag") == "R").cast("int")).alias("returned"))
    df = lines.join(t("orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    df = df.join(t("customer").select("c_custkey", F.col("c_nationkey").alias("dst")), F.col("o_custkey") == F.col("c_custkey"))
    df = df.join(t("supplier").select("s_suppkey", F.col("s_nationkey").alias("src")), F.col("l_suppkey") == F.col("s_suppkey")).filter("src <> dst")
    df = df.groupBy("src", "dst").agg(F.sum("n").alias("n"), F.sum("returned").alias("returned"))
    busiest = Window.partitionBy("src").orderBy(F.col("n").desc(), "dst")
    return df.withColumn("top", F.max("n").over(Window.partitionBy())).withColumn("place", F.row_number().over(busiest)).filter("place <= 3")


def nation_paths(spark: SparkSession, sf_dir: str, which: algebra.PathAlgebra) -> DataFrame:
    weight = 1 + F.col("top") - F.col("n") if which is algebra.SHORTEST else F.round(1 - F.col("returned") / F.col("n"), 6)
    edges = algebra.durable(nation_graph(spark, sf_dir).select("src", "dst", weight.alias("label")), "nation-edges")
    sources = spark.read.parquet(f"{sf_dir}/nation.parquet").select(F.col("n_nationkey").alias("source"))
    label = F.col("label").cast("long") if which is algebra.SHORTEST else F.round("label", 6)
    return algebra.solve(edges, sources, which).select("source", "node", label.alias("label"))


def nation_label_search(spark: SparkSession, sf_dir: str, which: algebra.PathAlgebra) -> DataFrame:
    """The same answers from the traditional depth-first search, one pair of nations a search."""
    weight = 1 + F.col("top") - F.col("n") if which is algebra.SHORTEST else F.round(1 - F.col("returned") / F.col("n"), 6)
    edges = algebra.durable(nation_graph(spark, sf_dir).select("src", "dst", weight.alias("label")), "nation-edges")
    nations = spark.read.parquet(f"{sf_dir}/nation.parquet").select("n_nationkey")
    pairs = nations.select(F.col("n_nationkey").alias("source")).join(edges.select(F.col("dst").alias("node")).distinct(), F.col("source") != F.col("node"))
    pairs = pairs.unionByName(nations.select(F.col("n_nationkey").alias("source"), F.col("n_nationkey").alias("node")))
    label = F.col("label").cast("long") if which is algebra.SHORTEST else F.round("label", 6)
    return label_search(edges, pairs, which).select(F.col("source").cast("int"), F.col("node").cast("int"), label.alias("label"))


def effectiveness_by_preset(spark: SparkSession, sf_dir: str, e: int = 2) -> DataFrame:
    """Mean recall and precision for each order of kinds and composition table."""
    pairs = [(order, con) for con in CON_PRESETS for order in (*ORDER_PRESETS, *PARTIAL_PRESETS) if con == "standard" or order in ORDER_PRESETS]
    out = None
    for order, con in pairs:
        found = c.complete(_exprs(spark), catalogs.commerce(spark), Options(e=e, order=order, con=con))
        df = measures.per_query(found, _intents(spark), _exprs(spark)).agg(
            F.round(F.avg("recall"), 6).alias("recall"), F.round(F.avg("precision"), 6).alias("precision"), F.sum("n_returned").alias("n_returned"))
        df = df.select(F.lit(order).alias("ordering"), F.lit(con).alias("composition"), "*")
        out = df if out is None else out.unionByName(df)
    return out


def partial_orders(spark: SparkSession, sf_dir: str, e: int = 2) -> DataFrame:
    out = None
    for name in PARTIAL_PRESETS:
        df = completed(spark, sf_dir, order=name, e=e).select(F.lit(name).alias("preset"), "*")
        out = df if out is None else out.unionByName(df)
    return out


def order_conflicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where keeping the best depends on the sequence of comparisons: none for weak orders."""
    rows = [(name, *x) for name in (*ORDER_PRESETS, *PARTIAL_PRESETS) for x in algebra.order_conflicts(KindRegistry.of(order=name))]
    return spark.createDataFrame(rows, "preset string, a int, b int, c int")


def brute_counters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Prefixes and complete paths of each sample expression of the log if nothing is given up."""
    exprs = _asked(spark, sf_dir)
    df = traverse(exprs, catalogs.commerce(spark), Options(preempt="none"), "brute")
    return _with_requests(df.groupBy("query_id").agg(F.max("calls").alias("calls"), F.count("path").alias("n_paths")), exprs)


def asked_caution_pairs(spark: SparkSession, sf_dir: str, suffix_kinds: str = "all") -> DataFrame:
    """Better kinds whose advantage is undone by what follows on a path that the log asks about, and the requests that meet such a path."""
    exprs = _asked(spark, sf_dir)
    follows = algebra.continuations(c.enumerate_paths(exprs, catalogs.commerce(spark)), suffix_kinds)
    met = algebra.undone(spark).join(follows, "c").select("kind", "better", "query_id").distinct()
    return _with_requests(met, exprs).groupBy("kind", "better").agg(F.sum("n_requests").alias("n_requests"))


def bom_region_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quantities of each part that flow into each region, summed level by level."""
    t = lambda name: spark.read.parquet(f"{sf_dir}/{name}.parquet")

    def level(df: DataFrame, a: str, src: str, b: str, dst: str, label) -> DataFrame:
        return df.select(F.concat(F.lit(a), src).alias("src"), F.concat(F.lit(b), dst).alias("dst"), label.cast("double").alias("label"))

    lines = t("lineitem").groupBy("l_orderkey", "l_partkey").agg(F.sum("l_quantity").alias("q"))
    edges = level(t("nation"), "r", "n_regionkey", "n", "n_nationkey", F.lit(1.0))
    edges = edges.unionByName(level(t("customer"), "n", "c_nationkey", "c", "c_custkey", F.lit(1.0)))
    edges = edges.unionByName(level(t("orders"), "c", "o_custkey", "o", "o_orderkey", F.lit(1.0)))
    edges = edges.unionByName(level(lines, "o", "l_orderkey", "p", "l_partkey", F.col("q")))
    sources = t("region").select(F.concat(F.lit("r"), "r_regionkey").alias("source"))
    out = algebra.solve(edges, sources, algebra.BILL_OF_MATERIALS).filter(F.startswith("node", F.lit("p")))
    number = lambda x: F.substring(x, 2, 20).cast("long")
    return out.select(number(F.col("source")).alias("region"), number(F.col("node")).alias("part"), F.col("label").alias("quantity"))


def _log(spark: SparkSession, sf_dir: str) -> DataFrame:
    by_id = {q: (q, r, t) for q, r, t in catalogs.SAMPLE_EXPRESSIONS}
    return requests.with_expression(spark.read.parquet(f"{sf_dir}/events.parquet"), {e: by_id[q] for e, q in catalogs.LOG_EXPRESSIONS.items()})


def batch_log_completions(spark: SparkSession, sf_dir: str) -> DataFrame:
    log = _log(spark, sf_dir).select("event_id", "root", "target", F.col("query_id").alias("q"))
    df = c.complete_batch(log, catalogs.commerce(spark))
    return df.groupBy(F.col("q").alias("query_id"), "path").agg(F.count("*").alias("n"))


def log_topk_windowed(spark: SparkSession, sf_dir: str) -> DataFrame:
    top = requests.topk(requests.counts(_log(spark, sf_dir)), 3)
    return top.select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "query_id", "n", "place")


def log_bursts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return requests.bursts(_log(spark, sf_dir)).groupBy("user_id").agg(F.count("*").alias("n_bursts"), F.sum("n").alias("n_requests"), F.max("n").alias("longest"))


def log_versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Requests by the schema version of their time; versions begin at thirds of the days seen."""
    log = _log(spark, sf_dir).select("event_id", F.to_date("ts").alias("ts"))
    days = log.agg(F.min("ts").alias("a"), F.max("ts").alias("b"))
    versions = days.select(F.explode(F.array(*[F.struct(F.lit(k).alias("version"), F.date_add("a", F.floor(F.datediff("b", "a") * k / 3).cast("int")).alias("since")) for k in range(3)])).alias("v")).select("v.*")
    return requests.version_at(log, versions).groupBy("version").agg(F.count("*").alias("n"))


def last_approvals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Feedback made from the log: a request's event id picks one of its candidates."""
    found = c.complete(_exprs(spark), catalogs.commerce(spark), Options(e=2)).groupBy("query_id").agg(F.array_sort(F.collect_list("path")).alias("paths"))
    log = _log(spark, sf_dir).join(F.broadcast(found), "query_id")  # ten rows
    picked = log.select("user_id", "query_id", "ts", F.get("paths", F.pmod("event_id", F.size("paths")).cast("int")).alias("path"))
    return requests.last_approvals(picked).select("user_id", "query_id", "path")


def class_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    cat = evaluate.commerce_catalog(spark, sf_dir)
    out = None
    for name in oracles.CLASS_SIZES:
        df = cat.objects[name]().agg(F.count("*").alias("size")).select(F.lit(name).alias("class"), "size")
        out = df if out is None else out.unionByName(df)
    return out


def fk_inclusion_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = lambda name: spark.read.parquet(f"{sf_dir}/{name}.parquet")
    out = None
    for child, column, parent, key in oracles.FKS:
        df = fk_inclusion(t(child).select(column), column, t(parent).select(key), key)
        df = df.select(F.lit(child).alias("child"), F.lit(column).alias("key"), "n", "missing")
        out = df if out is None else out.unionByName(df)
    return out


def _dfs(spark: SparkSession, exprs: DataFrame, mode: str, e: int) -> DataFrame:
    return _plain(traverse(exprs, catalogs.commerce(spark), Options(e=e), mode).filter("path is not null"))


def complete_dfs(spark: SparkSession, sf_dir: str, mode: str = "dfs", e: int = 1) -> DataFrame:
    return _dfs(spark, _exprs(spark), mode, e)


def asked_dfs(spark: SparkSession, sf_dir: str, mode: str = "dfs", e: int = 1) -> DataFrame:
    """The same for the expressions that the log asks for."""
    exprs = _asked(spark, sf_dir)
    return _with_requests(_dfs(spark, exprs, mode, e), exprs)


def dfs_vs_exact(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.dfs_vs_exact(_exprs(spark), catalogs.commerce(spark), Options(e=2))


def search_counters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measures.search_counters(_exprs(spark), catalogs.commerce(spark), Options(e=5)).drop("seconds")


def efficiency_profile(spark: SparkSession, sf_dir: str, e: int = 5, seed: int = 1) -> DataFrame:
    """The efficiency experiment on a synthetic schema of the published size and reach, by each of the searches."""
    rows = catalogs.synthetic_rows(seed, **catalogs.PUBLISHED)
    g = catalogs.SchemaGraph.from_rows(spark, rows, catalogs.PRIMITIVES)
    exprs, out = _exprs(spark, catalogs.synthetic_expressions(seed, rows, distance=catalogs.PUBLISHED_DISTANCE)), None
    for mode in (m for m in MODES if m != "brute"):
        df = measures.efficiency_profile(exprs, g, mode, e).select(F.lit(mode).alias("mode"), "*")
        out = df if out is None else out.unionByName(df)
    return out


def complete_grouped(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _plain(exact_grouped(_exprs(spark), catalogs.commerce(spark), Options(e=2)))


def complete_sql_function(spark: SparkSession, sf_dir: str) -> DataFrame:
    session.register_completion(spark, catalogs.commerce(spark))
    return spark.sql("SELECT path, kind, len AS length FROM complete_path('lineitem', 'name', 2)")


def useful_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = catalogs.commerce(spark)
    return c.useful_classes(g, ["name", "quality"]).join(g.classes, "class_id").select("target", "class")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best completions of the sample expressions, each with the number of objects or values it reaches."""
    g, cat = catalogs.commerce(spark), evaluate.commerce_catalog(spark, sf_dir)
    done = c.complete(_exprs(spark), g)
    out = None
    for r in done.select("query_id", "path", "kind", "len").collect():  # the completions of ten expressions
        for p in session.resolve(r.path, g):
            n = evaluate.evaluate(p, cat).agg(F.count("*").alias("n_targets"))
            n = n.select(F.lit(r.query_id).alias("query_id"), F.lit(r.path).alias("path"), F.lit(r.kind).alias("kind"), F.lit(r.len).alias("length"), "n_targets")
            out = n if out is None else out.unionByName(n)
    return out


_Q, _S = {}, {}


def _add(name: str, f, sql: str | None = None) -> None:
    _Q[name] = f
    if sql is not None:
        _S[name] = sql


o = oracles
_add("graph_edges_closed", graph_edges_closed, f"SELECT src, dst, kind::INT AS kind, name FROM ({o.values(o.edge_rows())}) e(src, dst, kind, name, sink, glyph)")
_add("graph_validate", graph_validate, f"""WITH e(src, dst, kind, name, sink, glyph) AS ({o.values(o.edge_rows())}), prim(c) AS ({o.values([(p,) for p in catalogs.PRIMITIVES])})
  SELECT 'edges out of primitive classes' AS "check", count(*) AS violations FROM e WHERE src IN (SELECT c FROM prim)
  UNION ALL SELECT 'relationships without a proper inverse', count(*) FROM e x WHERE sink = 0 AND NOT EXISTS (
    SELECT 1 FROM e y WHERE y.src = x.dst AND y.dst = x.src AND y.kind = CASE x.kind WHEN 1 THEN 2 WHEN 2 THEN 1 WHEN 3 THEN 4 WHEN 4 THEN 3 ELSE 5 END)
  UNION ALL SELECT 'relationships that repeat', count(*) FROM (SELECT 1 FROM e GROUP BY src, name, dst, kind HAVING count(*) > 1)
  UNION ALL SELECT 'ends that are no class', count(*) FROM e WHERE src IS NULL OR dst IS NULL
  UNION ALL SELECT 'classes on an ISA cycle', count(*) FROM (
    WITH RECURSIVE up AS (SELECT src, dst FROM e WHERE kind = 1 UNION SELECT up.src, e.dst FROM up JOIN e ON e.src = up.dst AND e.kind = 1)
    SELECT DISTINCT src FROM up WHERE src = dst)""")
_add("con_table_full", lambda s, d: labels.con_frame(s), f"WITH {o.con_cte()} SELECT a, b, c FROM con")
_add("con_associativity_violations", lambda s, d: algebra.associativity_violations(s), f"""WITH {o.con_cte()}
  SELECT x.a, x.b, y.b AS c, z.c AS ab_c, v.c AS a_bc FROM con x JOIN con y ON y.a = x.b JOIN con z ON z.a = x.c AND z.b = y.b
  JOIN con v ON v.a = x.a AND v.b = y.c WHERE z.c <> v.c""")
_tier = o.tier_rule
_add("order_monotonicity_violations", lambda s, d: algebra.monotonicity_violations(s), f"""WITH {o.con_cte()}, t AS (SELECT a, b, c, {_tier("a")} AS tier_a, {_tier("c")} AS tier_c FROM con)
  SELECT a, b, c, tier_a, tier_c FROM t WHERE tier_c < tier_a""")
_triples_t = f"""t AS (SELECT x.a AS a, y.a AS b, x.b AS c, x.c AS ac, y.c AS bc, {_tier("x.a")} AS ta, {_tier("y.a")} AS tb, {_tier("x.c")} AS tac, {_tier("y.c")} AS tbc
  FROM con x JOIN con y ON x.b = y.b)"""
_triples = f"WITH {o.con_cte()}, {_triples_t}"
_caution = lambda seen: f"""{o.walk_cte()}, {seen}, {_triples_t} SELECT kind, better, sum(n_requests)::BIGINT AS n_requests FROM (
  SELECT DISTINCT b AS kind, a AS better, query_id FROM t JOIN seen ON follows = c WHERE ta < tb AND tac = tbc) JOIN ({o.ASKED}) USING (query_id) GROUP BY 1, 2"""  # noqa: E731
_add("caution_pairs", asked_caution_pairs, _caution(o.CONTINUATIONS))
_add("caution_pairs_primary", partial(asked_caution_pairs, suffix_kinds="primary"), _caution(o.NEXT_STEPS))
_add("non_distributive_triples", lambda s, d: algebra.non_distributive_triples(s), f"{_triples} SELECT a, b, c, ac, bc FROM t WHERE ta < tb AND tac >= tbc")
_add("kind_words_labels", kind_words, o.LABEL_FOLD)
_add("paths_all_consistent", paths_all_consistent, f"{o.walk_cte()} {o.SELECT} FROM paths")
_add("paths_label_histogram", paths_label_histogram, f"{o.walk_cte()} SELECT kind::INT AS kind, len::INT AS length, count(*) AS n FROM paths GROUP BY 1, 2")
for _e in range(1, 6):
    _add(f"complete_e{_e}", partial(asked_completions, e=_e), o.asked(o.complete(_e)))
_node = [("node", "nation", "lineitem"), ("node2", "region", "part"), ("node3", "customer", "part")]
_add("complete_node_target", partial(completed, rows=_node, target_node=True), o.complete(exprs=_node, node=True))
_add("complete_excluded", partial(completed, exclude=list(EXCLUDED), e=2), o.complete(2, exclude=EXCLUDED))
_add("complete_preempted", partial(completed, rows=PREEMPT_EXPRESSIONS, e=2), o.complete(2, exprs=PREEMPT_EXPRESSIONS))
_add("complete_preempt_before", partial(completed, rows=PREEMPT_EXPRESSIONS, preempt="before"), o.complete(1, "before", exprs=PREEMPT_EXPRESSIONS))
_add("complete_preempt_strict", partial(completed, rows=PREEMPT_EXPRESSIONS, own_overrides=False, e=2), o.complete(2, own=False, exprs=PREEMPT_EXPRESSIONS))
_add("complete_no_preempt", partial(completed, rows=PREEMPT_EXPRESSIONS, preempt="none"), o.complete(1, "none", exprs=PREEMPT_EXPRESSIONS))
_add("complete_edge_count_length", partial(completed, length="edges"), o.complete(length="edges"))
_add("complete_kind_only", partial(completed, use_length=False), o.complete(use_length=False))
_add("complete_length_only", partial(completed, use_kind=False), o.complete(kind=False))
_add("complete_each_order_preset", lambda s, d: presets("order", partial(completed, s, d)), " UNION ALL ".join(f"SELECT '{p}' AS preset, * FROM ({o.complete(order=p)})" for p in ORDER_PRESETS))
_add("complete_each_con_preset", lambda s, d: presets("con", partial(_answers, s, _asked(s, d))), o.asked(" UNION ALL ".join(f"SELECT '{p}' AS preset, * FROM ({o.complete(con=p)})" for p in CON_PRESETS)))
_add("complete_multi_gap", multi_gap, f"""WITH RECURSIVE e(src, dst, kind, name, sink, glyph) AS ({o.values(o.edge_rows())}), {o.con_cte()},
  walk AS (SELECT 'region' AS node, 'region' AS txt, ['region'] AS visited, 1 AS kind, 0 AS len, NULL::INT AS last, 0 AS seg, 0 AS sink
    UNION ALL
    SELECT e.dst, w.txt || e.glyph || e.name, list_append(w.visited, e.dst), c.c, w.len + {o.LENGTH_STEP}, e.kind, w.seg + a.adv, e.sink
    FROM walk w JOIN e ON e.src = w.node AND w.sink = 0 AND w.seg < 2 AND NOT list_contains(w.visited, e.dst)
    JOIN con c ON c.a = w.kind AND c.b = e.kind JOIN (VALUES (0), (1)) a(adv) ON a.adv = 0 OR e.name = ['customer', 'totalprice'][w.seg + 1]),
  paths AS (SELECT 'MG' AS query_id, txt, kind, len, {_tier("kind")} AS tier FROM walk WHERE seg = 2),
  {o.best("paths", "p2")} {o.SELECT} FROM p2""")
_add("complete_share_kinds", partial(completed, rows=SHARE_EXPRESSIONS), o.complete(exprs=SHARE_EXPRESSIONS))
_add("complete_grouped", complete_grouped, o.complete(2))
_add("complete_sql_function", complete_sql_function, f"SELECT path, kind, length FROM ({o.complete(2, exprs=[('x', 'lineitem', 'name')])})")
_inh = [*catalogs.SAMPLE_EXPRESSIONS, *PREEMPT_EXPRESSIONS[1:]]
_add("inherit_only", inherit, f"{o.walk_cte(exprs=_inh)}, up AS (SELECT * FROM paths WHERE kinds[-1] <> 1 AND len(list_filter(kinds[1:len(kinds) - 1], lambda k: k <> 1)) = 0), {o.preempted('up', 'p2')} {o.SELECT} FROM p2")
_add("effectiveness_curve", partial(curve, variants={"none": None}), o.curve({"none": ()}))
_add("effectiveness_curve_excluded", partial(curve, variants={"none": None, "orders": ["orders"], "event": ["event"]}), o.curve({"none": (), "orders": ("orders",), "event": ("event",)}))
_add("consistent_vs_returned", consistent_vs_returned, f"""SELECT query_id, coalesce(a.n, 0) AS n_consistent, coalesce(b.n, 0) AS n_returned FROM ({o.values([(x[0],) for x in catalogs.SAMPLE_EXPRESSIONS])}) q(query_id)
  LEFT JOIN (SELECT query_id, count(*) AS n FROM ({o.walk_cte()} SELECT query_id FROM paths) GROUP BY 1) a USING (query_id)
  LEFT JOIN (SELECT query_id, count(*) AS n FROM ({o.complete()}) GROUP BY 1) b USING (query_id)""")
_add("returned_path_length", returned_path_length, "SELECT e::INT AS e, count(*) AS n, round(avg(steps), 6) AS mean_steps, max(steps)::INT AS most_steps FROM (" + " UNION ALL ".join(f"SELECT {e} AS e, steps FROM ({o.complete(e, select='SELECT len(steps) AS steps')})" for e in range(1, 6)) + ") GROUP BY 1")
_add("useful_classes", useful_classes, f"""WITH RECURSIVE e(src, dst, kind, name, sink, glyph) AS ({o.values(o.edge_rows())}),
  u AS (SELECT name AS target, src AS class FROM e WHERE name IN ('name', 'quality') UNION SELECT u.target, e.src FROM u JOIN e ON e.dst = u.class) SELECT target, class FROM u""")
_add("eval_customer_names", partial(evaluated, path="customer@>party.name"), "SELECT DISTINCT c_name AS target FROM customer")
_add("eval_order_nation", partial(evaluated, path="orders.customer@>party.nation"), "SELECT DISTINCT c_nationkey AS target FROM orders JOIN customer ON o_custkey = c_custkey")
_add("eval_region_parts", partial(evaluated, path="region$>nation.party<@supplier.lineitem.part"), "SELECT DISTINCT l_partkey AS target FROM nation JOIN supplier ON n_nationkey = s_nationkey JOIN lineitem ON l_suppkey = s_suppkey")
_add("eval_region_parts_pairs", partial(evaluated, path="region$>nation.party<@supplier.lineitem.part", mode="pairs"), "SELECT DISTINCT n_regionkey AS root, l_partkey AS target FROM nation JOIN supplier ON n_nationkey = s_nationkey JOIN lineitem ON l_suppkey = s_suppkey")
_add("eval_nation_lines_count", partial(evaluated, path="nation.party<@supplier.lineitem", mode="count"), "SELECT s_nationkey AS root, count(*) AS n FROM supplier JOIN lineitem ON l_suppkey = s_suppkey GROUP BY 1")
_add("eval_labeled_text", partial(evaluated, path="labeled_document@>document.text"), "SELECT DISTINCT text AS target FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
_add("eval_turn_text", partial(evaluated, path="conversation$>turn@>text_item.text"), "SELECT DISTINCT text AS target FROM conversations")
_add("eval_maybe_filter", partial(evaluated, path="customer.orders<@open_order<@urgent_open_order@>urgent_order", mode="pairs"), "SELECT DISTINCT o_custkey AS root, o_orderkey AS target FROM orders WHERE o_orderstatus = 'O' AND o_orderpriority = '1-URGENT'")
_add("eval_segment_pairs", partial(evaluated, path="nation.party<@customer.mktsegment", mode="pairs"), "SELECT DISTINCT c_nationkey AS root, c_mktsegment AS target FROM customer")
_add("eval_share_source_language", partial(evaluated, path="source$>document<$language", mode="pairs"), "SELECT DISTINCT source AS root, lang AS target FROM documents WHERE source IS NOT NULL AND lang IS NOT NULL")
_parts = "SELECT DISTINCT 'lineitem.part.name' AS path, p_name AS target FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem)"
_add("answer_gap_union", partial(answers, text="lineitem~name"), f"{_parts} UNION ALL SELECT DISTINCT 'lineitem.supplier@>party.name', s_name FROM supplier WHERE s_suppkey IN (SELECT l_suppkey FROM lineitem)")
_add("approved_answers", partial(answers, text="lineitem~name", approved=["lineitem.part.name"]), _parts)
_add("nation_shortest_paths", partial(nation_paths, which=algebra.SHORTEST), o.relaxation("1 + top - n", "0::BIGINT", "d.label + e.w", "min") + " SELECT source, node, label::BIGINT AS label FROM d WHERE k = 25")
_add("nation_reliable_paths", partial(nation_paths, which=algebra.RELIABLE), o.relaxation("round(1 - returned / n, 6)", "1::DOUBLE", "d.label * e.w", "max") + " SELECT source, node, round(label, 6) AS label FROM d WHERE k = 25")
_add("bom_region_part", bom_region_part, """SELECT n_regionkey::BIGINT AS region, l_partkey::BIGINT AS part, sum(l_quantity) AS quantity FROM nation JOIN customer ON c_nationkey = n_nationkey
  JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1, 2""")
_add("batch_log_completions", batch_log_completions, f"SELECT query_id, path, count(*) AS n FROM events JOIN ({o.LOG}) m(event_type, query_id) USING (event_type) JOIN ({o.complete()}) USING (query_id) GROUP BY 1, 2")
_add("log_topk_windowed", log_topk_windowed, f"""SELECT * FROM (SELECT strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS start, query_id, count(*) AS n,
  (row_number() OVER (PARTITION BY date_trunc('hour', ts) ORDER BY count(*) DESC, query_id))::INT AS place
  FROM events JOIN ({o.LOG}) m(event_type, query_id) USING (event_type) GROUP BY date_trunc('hour', ts), query_id) WHERE place <= 3""")
_add("log_bursts", log_bursts, f"""SELECT user_id, count(*) AS n_bursts, sum(n)::BIGINT AS n_requests, max(n) AS longest FROM (
  SELECT user_id, burst, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS burst FROM (
    SELECT user_id, ts, event_id, (ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE IS NOT TRUE)::INT AS fresh
    FROM events JOIN ({o.LOG}) m(event_type, query_id) USING (event_type))) GROUP BY 1, 2) GROUP BY 1""")
_add("log_versions", log_versions, f"""WITH l AS (SELECT ts::DATE AS d FROM events JOIN ({o.LOG}) m(event_type, query_id) USING (event_type)), r AS (SELECT min(d) AS a, max(d) AS b FROM l),
  v AS (SELECT k::INT AS version, a + floor(datediff('day', a, b) * k / 3)::INT AS since FROM r, range(3) t(k))
  SELECT version, count(*) AS n FROM (SELECT l.d, (SELECT max(version) FROM v WHERE since <= l.d) AS version FROM l) GROUP BY 1""")
_add("last_approvals", last_approvals, f"""WITH p AS (SELECT query_id, list(path ORDER BY path) AS paths FROM ({o.complete(2)}) GROUP BY 1),
  a AS (SELECT user_id, query_id, ts, paths[event_id % len(paths) + 1] AS path FROM events JOIN ({o.LOG}) m(event_type, query_id) USING (event_type) JOIN p USING (query_id))
  SELECT user_id, query_id, path FROM (SELECT *, row_number() OVER (PARTITION BY user_id, query_id ORDER BY ts DESC, path DESC) AS place FROM a) WHERE place = 1""")
_add("class_sizes", class_sizes, " UNION ALL ".join(f"SELECT '{k}' AS class, count(*) AS size FROM {v}" for k, v in o.CLASS_SIZES.items()))
_add("fk_inclusion_report", fk_inclusion_report, " UNION ALL ".join(f"SELECT '{a}' AS child, '{b}' AS key, count({b}) AS n, count(CASE WHEN {b} NOT IN (SELECT {k} FROM {p}) THEN 1 END) AS missing FROM {a}" for a, b, p, k in o.FKS))
_add("complete_dfs", asked_dfs, o.asked(o.complete()))
_add("complete_alg1", partial(asked_dfs, mode="alg1"))
_add("complete_no_node_bound", partial(complete_dfs, mode="no_node_bound", e=2), o.complete(2))
_add("complete_dfs_e5", partial(asked_dfs, e=5), o.asked(o.complete(5)))
_add("complete_frontier", partial(completed, engine="frontier", e=2), o.complete(2))
_add("dfs_vs_exact", dfs_vs_exact, "SELECT '' AS query_id, '' AS path, '' AS side WHERE false")
_add("search_counters", search_counters)
_add("brute_counters", brute_counters, o.asked(f"""{o.walk_cte()} SELECT query_id, count(*) FILTER (WHERE sink = 0) AS calls, count(*) FILTER (WHERE hit) AS n_paths FROM walk GROUP BY 1"""))
_add("complete_partial_orders", partial_orders, " UNION ALL ".join(f"SELECT '{p}' AS preset, * FROM ({o.complete_partial(p, 2)})" for p in PARTIAL_PRESETS))
_add("order_conflicts", order_conflicts, " UNION ALL ".join(f"SELECT * FROM ({o.conflicts(p)})" for p in PARTIAL_PRESETS))
_add("effectiveness_by_preset", effectiveness_by_preset, o.effectiveness_by_preset(2))
_add("nation_shortest_label_search", partial(nation_label_search, which=algebra.SHORTEST), _S["nation_shortest_paths"])
_add("nation_reliable_label_search", partial(nation_label_search, which=algebra.RELIABLE), _S["nation_reliable_paths"])
_add("efficiency_profile", efficiency_profile)
_add("effectiveness_planted", lambda s, d: measures.planted_effectiveness(s))
_add("schema_scale", lambda s, d: measures.schema_scale(s).drop("seconds"))
_add("flagship", flagship, f"""SELECT f.query_id, f.path, f.kind, f.length, n.n_targets FROM ({o.complete()}) f JOIN (
  {" UNION ALL ".join(f"SELECT '{k}' AS path, ({v}) AS n_targets" for k, v in o.TARGET_COUNTS.items())}
  UNION ALL SELECT 'nation.party<@supplier.lineitem', (SELECT count(*) FROM lineitem WHERE l_suppkey IN (SELECT s_suppkey FROM supplier))) n USING (path)""")

QUERIES = _Q
ORACLES = _S
