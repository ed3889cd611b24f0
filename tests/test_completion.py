"""Completion against brute force, worked examples and counterexamples."""

import random
from dataclasses import replace
from itertools import product

import pytest
from pyspark.sql import functions as F

from gapfill.functions.kinds import GLYPHS, PARTIAL_PRESETS, KindRegistry, tiers, word_label
from gapfill.operators import complete as c
from gapfill.operators import dfs, evaluate, expr, measures, session
from gapfill.operators.complete import Options
from gapfill.sources import catalogs
from gapfill.sources.schema_graph import SchemaGraph, introspect, propose

SF = "/root/testdata/sf0.001"


def got(df):
    return {(r.query_id, r.path) for r in df.collect()}


def brute(rels, root, target):
    """All acyclic paths by plain recursion: text, kinds."""
    out = []

    def walk(node, seen, text, kinds):
        for s, kind, d, *name in rels:
            if s == node and d not in seen:
                n = name[0] if name else d
                step = (text + GLYPHS[kind] + n, (*kinds, kind))
                if n == target:
                    out.append(step)
                walk(d, seen | {d}, *step)

    walk(root, {root}, root, ())
    return out


def best(paths, e, order):
    tier = tiers(order)
    labelled = [(p, *word_label(ks)) for p, ks in paths]
    if not labelled:
        return set()
    top = min(tier[k] for _, k, _ in labelled)
    lengths = sorted({n for _, k, n in labelled if tier[k] == top})[:e]
    return {p for p, k, n in labelled if tier[k] == top and n in lengths}


def test_random_graphs_equal_brute_force(spark, monkeypatch):
    """Many small graphs as one graph of separate parts, searched together."""
    r = random.Random(5)
    rels, exprs = [], []
    for g in range(60):
        n = r.randint(4, 7)
        drawn = {}
        for _ in range(r.randint(6, 13)):
            a, b = r.sample(range(n), 2)
            drawn[a, b] = r.randint(1, 5)
        rels += [(f"g{g}n{a}", kind, f"g{g}n{b}") for (a, b), kind in drawn.items()]
        if any(a == 0 for a, _ in drawn):
            exprs.append((f"g{g}", f"g{g}n0", f"g{g}n{n - 1}"))
    graph = SchemaGraph.from_rows(spark, rels, inverses=False)
    df = c.expressions(spark, exprs)
    every = {q: brute([x for x in rels if x[0].startswith(f"{q}n")], a, b) for q, a, b in exprs}
    assert got(c.enumerate_paths(df, graph)) == {(q, p) for q, ps in every.items() for p, _ in ps}
    for order, e in product(("tied_assoc_share", "assoc_over_part"), (1, 2)):
        want = {(q, p) for q, ps in every.items() for p in best(ps, e, order)}
        o = Options(e=e, order=order, preempt="none")
        assert got(c.complete(df, graph, o)) == want
        assert got(dfs.exact_grouped(df, graph, o)) == want
    frontier = Options(e=2, engine="frontier", preempt="none")
    want = {(q, p) for q, ps in every.items() for p in best(ps, 2, "tied_assoc_share")}
    assert got(c.complete(df, graph, frontier)) == want
    with monkeypatch.context() as m:  # a schema that no task may hold is joined by hash, round by round
        m.setattr(c, "BROADCAST_EDGES", 3)
        m.setattr("gapfill.sources.schema_graph.BROADCAST_EDGES", 3)
        m.setattr(c, "BROADCAST_EXPRESSIONS", 3)
        assert not c.fits_a_task(graph, Options())
        assert got(c.complete(df, graph, replace(frontier, engine="auto"))) == want
    for preset, e in product(PARTIAL_PRESETS, (1, 2)):
        r = KindRegistry.of(order=preset)
        want = set()
        for q, ps in every.items():
            labelled = [(p, *word_label(ks)) for p, ks in ps]
            top = [x for x in labelled if not any(r.beats(y[1], x[1]) for y in labelled)]
            lengths = sorted({n for _, _, n in top})[:e]
            want |= {(q, p) for p, _, n in top if n in lengths}
        assert got(c.complete(df, graph, Options(e=e, order=preset, preempt="none"))) == want
    assert got(c.complete(df, graph, Options(e=2, order=preset, preempt="none", engine="frontier"))) == want
    assert got(dfs.traverse(df, graph, Options(preempt="none"), "brute").filter("path is not null")) == {(q, p) for q, ps in every.items() for p, _ in ps}


def test_campus_examples(spark):
    g = catalogs.campus(spark)
    assert g.n_edges == 33 and g.classes.filter("not is_primitive").count() == 12
    assert {r.violations for r in g.validate().collect()} == {0}
    df = c.expressions(spark, [("ta", "ta", "name"), ("teach", "department", "teach"), ("ssn", "university", "ssn"), ("name", "department", "name"), ("course", "course", "ssn")])
    counts = {r.query_id: r["count"] for r in c.enumerate_paths(df, g).groupBy("query_id").count().collect()}
    assert counts["ta"] == 24 and counts["teach"] == 3 and counts["name"] == 14
    one, two = got(c.complete(df, g)), got(c.complete(df, g, Options(e=2)))
    assert {p for q, p in one if q == "ta"} == {"ta@>grad@>student@>person.name", "ta@>instructor@>teacher@>employee@>person.name"}
    assert {p for q, p in one if q == "name"} == {"department.name"}
    assert {p for q, p in two if q == "ssn"} == {"university$>department$>professor@>teacher@>employee@>person.ssn", "university$>department.student@>person.ssn"}
    assert (sum(q == "course" for q, _ in one), sum(q == "course" for q, _ in two)) == (2, 4)
    assert one <= two
    node = c.complete(c.expressions(spark, [("n", "department", "course")]), g, Options(target_node=True))
    assert got(node) == {("n", "department.student.take"), ("n", "department$>professor@>teacher.teach")}


def test_where_the_depth_first_search_loses_answers(spark):
    """Both graphs have an order of relationships in which pruning at a class goes wrong."""
    q = c.expressions(spark, [("x", "s", "T")])
    order = {}

    def adjacency(rels):
        out = {}
        for i, (a, kind, b) in enumerate(rels):
            out.setdefault(a, []).append((i + 1, b, kind, b, False))
        return out

    x1 = [("s", 4, "u"), ("s", 3, "a"), ("a", 1, "b"), ("b", 2, "u"), ("u", 3, "T")]
    x2 = [("s", 5, "m"), ("m", 5, "u"), ("s", 5, "a"), ("a", 5, "b"), ("b", 3, "u"), ("u", 3, "T")]
    for name, rels in (("x1", x1), ("x2", x2)):
        g = SchemaGraph.from_rows(spark, rels, inverses=False)
        order[name] = ([(r.path, r.kind, r.len) for r in c.complete(q, g).collect()], [(r.path, r.kind, r.len, r.calls) for r in dfs.traverse(q, g, adjacency=adjacency(rels)).collect()])
    assert order["x1"] == ([("s$>a@>b<@u$>T", 9, 3)], [("s<$u$>T", 7, 2, 4)])
    assert {p for p, _, _ in order["x2"][0]} == {"s.m.u$>T", "s.a.b$>u$>T"} and order["x2"][1] == [("s.m.u$>T", 8, 3, 5)]


def test_commerce_sizes_and_effectiveness(spark):
    g = catalogs.commerce(spark)
    assert g.n_edges == 81 and g.classes.filter("not is_primitive").count() == 28
    df = c.expressions(spark, catalogs.SAMPLE_EXPRESSIONS)
    found = c.search(df, g, Options(e=5)).persist()
    n = {r.e: r.n for r in measures.sliced(found, Options(), range(1, 6)).groupBy("e").agg(F.count("*").alias("n")).collect()}
    assert n == {1: 12, 2: 25, 3: 31, 4: 36, 5: 36}
    intents = spark.createDataFrame(catalogs.INTENTS, "query_id string, path string")
    curve = {r.e: (round(r.recall, 3), round(r.precision, 3)) for r in measures.effectiveness_curve(df, g, intents).collect()}
    assert curve == {1: (0.95, 1.0), 2: (1.0, 0.675), 3: (1.0, 0.65), 4: (1.0, 0.641), 5: (1.0, 0.641)}
    gone = {r.e: (round(r.recall, 2), round(r.precision, 4), r.n_empty) for r in measures.effectiveness_curve(df, g, intents, (1, 2, 3), {"o": ["orders"]}).collect()}
    assert gone == {1: (0.85, 1.0, 1), 2: (0.85, 0.9074, 1), 3: (0.85, 0.8889, 1)}
    late = measures.augmented(intents, found.select("query_id", "path"), spark.createDataFrame([("Q8", "part.lineitem<$orders.customer@>party.nation<$region")], "query_id string, path string"))
    assert late.count() in (len(catalogs.INTENTS), len(catalogs.INTENTS) + 1)


def test_modes_agree_on_commerce_and_brute_force_costs_most(spark):
    g = catalogs.commerce(spark)
    df = c.expressions(spark, catalogs.SAMPLE_EXPRESSIONS)
    o = Options(e=2)
    want = got(c.complete(df, g, o))
    assert got(dfs.exact_grouped(df, g, o)) == want
    assert got(dfs.traverse(df, g, o, "dfs").filter("path is not null")) <= want
    counters = measures.search_counters(df, g, o).groupBy("mode").agg(F.sum("calls").alias("n")).collect()
    calls = {r["mode"]: r.n for r in counters}
    assert got(c.complete(df, g, Options(e=2, trim=True))) == want
    assert calls["brute"] >= calls["exact"] >= calls["dfs"] >= 10 and calls["alg1"] <= calls["dfs"]


def test_traditional_search_finds_the_best_labels():
    r = random.Random(4)
    for _ in range(40):
        out = {}
        for _ in range(18):
            a, b = r.sample(range(7), 2)
            out.setdefault(a, []).append((r.randint(1, 9), b))
        out = {a: sorted(x) for a, x in out.items()}
        least = {0: 0}
        for _ in range(7):
            for a, x in out.items():
                for w, b in x:
                    if a in least:
                        least[b] = min(least.get(b, 99), least[a] + w)
        for t in range(7):
            got = dfs.traverse_labels(out, 0, t, lambda a, b: a + b, lambda s: {min(s)}, 0)
            assert got == ({least[t]} if t in least else set())


def test_the_published_shape(spark):
    rows = measures.planted_effectiveness(spark, seeds=(2,), e_values=(1, 5)).collect()
    by = {(r.e, r.variant): r for r in rows}
    assert by[1, "hubs excluded"].recall == by[5, "hubs excluded"].recall == by[5, "none"].recall == 1
    assert by[1, "hubs excluded"].precision == 1 and by[5, "hubs excluded"].precision > 0.8 > by[5, "none"].precision


def test_synthetic_schema_of_the_published_size(spark):
    rows = catalogs.synthetic_rows(1)
    g = SchemaGraph.from_rows(spark, rows, catalogs.PRIMITIVES)
    assert g.n_edges in (364, 363) and g.classes.filter("not is_primitive").count() == 92
    df = c.expressions(spark, catalogs.synthetic_expressions(1, rows))
    profile = measures.efficiency_profile(df, g, "dfs", 5).collect()
    assert len(profile) == 10 and [r.place for r in profile] == list(range(1, 11))
    hubs = catalogs.synthetic_rows(1, hubs=2)
    with_hubs = SchemaGraph.from_rows(spark, hubs, catalogs.PRIMITIVES)
    clean = with_hubs.without(["aux0", "aux1"])
    assert clean.edges.filter("src like 'aux%' or dst like 'aux%'").count() == 0 and clean.n_edges < with_hubs.n_edges


def test_parse_and_render_round_trip(spark):
    for text in ("customer@>party.name", "region$>nation.party<@supplier.lineitem.part", "page<$document$>embedding", "a~n1$>b~n2", "a"):
        assert str(expr.parse(text)) == text
    assert expr.parse(" a ~ b ").single_gap == ("a", "b")
    for bad in ("", "~a", "a@>", "a.b c", "a->b"):
        with pytest.raises(ValueError):
            expr.parse(bad)
    df = spark.createDataFrame([("customer", [1, 5], ["party", "name"])], "root string, kinds array<int>, names array<string>")
    text = df.select(expr.render_col(F.col("root"), F.col("kinds"), F.col("names")).alias("t"))
    assert text.first().t == "customer@>party.name"
    root, glyphs, names = expr.parse_col(F.col("t"))
    assert tuple(text.select(root, glyphs, names).first()) == ("customer", ["@>", "."], ["party", "name"])


def test_resolution_needs_the_steps_written_out(spark):
    g = catalogs.commerce(spark)
    path = expr.resolve("customer@>party.name", g)
    assert len(path) == 1 and expr.is_consistent(path[0], "customer", "name")
    with pytest.raises(ValueError):
        expr.resolve("customer.name", g)


def test_evaluation_modes(spark):
    g, cat = catalogs.commerce(spark), evaluate.commerce_catalog(spark, SF)
    text = "customer.orders$>lineitem"
    targets, pairs = session.evaluate_text(text, g, cat), session.evaluate_text(text, g, cat, "pairs")
    assert pairs.select("target").distinct().count() == targets.count()
    assert session.evaluate_text(text, g, cat, "count").agg(F.sum("n")).first()[0] == cat.table("lineitem").count()
    one = spark.createDataFrame([(1,)], "oid long")
    assert session.evaluate_text("customer.orders", g, cat, "pairs", one).select("root").distinct().count() <= 1
    up = session.evaluate_text("customer@>party", g, cat).count()
    assert up == cat.table("customer").count()
    assert session.evaluate_text("customer@>party<@customer", g, cat).count() == up
    assert evaluate.event_prop(cat.table("events"), "k").filter("dst is not null").count() > 0


def test_every_relationship_is_bound(spark):
    g, cat = catalogs.commerce(spark), evaluate.commerce_catalog(spark, SF)
    for r in g.edges.select("src", "dst", "kind", "name").collect():
        assert r.src in cat.objects
        if r.kind in (1, 2):
            assert (r.src, r.dst) in cat.maps or r.dst in cat.objects
        else:
            assert (r.src, r.name) in cat.pairs, r


def test_session(spark):
    g, cat = catalogs.commerce(spark), evaluate.commerce_catalog(spark, SF)
    found = session.candidates(session.user_expressions(spark, {"Q4": "lineitem ~ name"}), g)
    assert {r.path: r["rank"] for r in found.collect()} == {"lineitem.part.name": 1, "lineitem.supplier@>party.name": 2}
    choice = spark.createDataFrame([("Q4", "lineitem.part.name")], "query_id string, path string")
    assert session.approve(found, choice).count() == 1
    liking = spark.createDataFrame([(e, 5) for e in found.filter("rank = 2").first().edges], "edge_id int, n int")
    assert session.rerank(found, liking).filter("rank = 1").first().path == "lineitem.supplier@>party.name"
    assert session.complete_text(spark, "region~customer~totalprice", g) == ["region$>nation.party<@customer.orders.totalprice"]
    assert session.complete_text(spark, "region$>nation~name", g) == ["region$>nation.name"]
    session.register_completion(spark, g)
    assert spark.sql("SELECT path FROM complete_path('customer', 'name', 1)").first().path == "customer@>party.name"
    evaluate.as_view(session.answer(spark, "customer~name", g, cat), "names")
    assert spark.sql("SELECT count(*) FROM names").first()[0] == 150


def test_agg_star_as_an_expression(spark):
    df = spark.createDataFrame([([(1, 3), (1, 2), (2, 1), (1, 5), (1, 2)],)], "x array<struct<tier: int, len: int>>")
    out = df.select(c.agg_star_expr(F.col("x"), 2).alias("y")).first().y
    assert [(r.tier, r.len) for r in out] == [(1, 3), (1, 2), (1, 2)]


def test_guards_and_sql(spark):
    g = catalogs.commerce(spark)
    df = c.expressions(spark, [("a", "region", "part"), ("none", "region", "nothing"), ("prim", "C", "name")])
    trace = c.Trace(count_pruned=True)
    with pytest.raises(c.TooManyPrefixes):
        c.complete(df, g, Options(max_rows=3))
    assert c.complete(df, g, Options(max_rows=10_000), trace).count() == 1 and len(trace.rows) > 3
    with pytest.raises(ValueError):
        c.complete(df, g, Options(engine="other"))
    g.edges.createOrReplaceTempView("edges")
    for name in ("O'Brien", "back\\slash"):
        assert spark.sql(c.recursive_sql(name, name)).count() == 0
    assert c.complete(df.filter("query_id <> 'a'"), g).count() == 0
    g.edges.createOrReplaceTempView("edges")
    assert spark.sql(c.recursive_sql("region", "part")).count() == 2
    assert c.useful_classes(g, ["quality"]).count() > 3


def test_sources(spark, tmp_path):
    classes = spark.createDataFrame([("a", False), ("b", False), ("C", True)], "class string, is_primitive boolean")
    rels = spark.createDataFrame([("a", "b", 3, None, None), ("b", "C", 5, "label", None)], "src string, dst string, kind int, name string, inverse_name string")
    for fmt in ("json", "csv", "parquet"):
        writer = lambda df, name: df.write.format(fmt).option("header", "true").save(f"{tmp_path}/{fmt}/{name}")  # noqa: B023, E731
        writer(classes, "classes")
        writer(rels, "relationships")
        g = SchemaGraph.read(spark, f"{tmp_path}/{fmt}", fmt)
        assert {(r.src, r.dst, r.kind, r.name) for r in g.edges.collect()} == {("a", "b", 3, "b"), ("b", "a", 4, "a"), ("b", "C", 5, "label")}
    loop = SchemaGraph.from_rows(spark, [("a", 1, "b"), ("b", 1, "a"), ("c", 1, "a")])
    assert {r.check: r.violations for r in loop.validate().collect()}["classes on an ISA cycle"] > 0
    t = lambda n: spark.read.parquet(f"{SF}/{n}.parquet")
    found = propose(spark, {"orders": t("orders"), "customer": t("customer")}, {"customer": "c_custkey", "orders": "o_orderkey"})
    assert ("orders", "customer", "o_custkey", 0) in {(r.src, r.dst, r.column, r.missing) for r in found.collect()}
    t("nation").write.mode("overwrite").saveAsTable("nation_t")
    assert introspect(spark).filter("table = 'nation_t'").count() == 3
    spark.sql("DROP TABLE nation_t")


def test_kinds_of_other_models(spark):
    r = KindRegistry()
    code = r.register("DERIVES", "=>", 1, {}, {}, merges=True)
    g = SchemaGraph.from_rows(spark, [("a", code, "b"), ("b", code, "d"), ("a", 5, "c"), ("c", 5, "d")], inverses=False, registry=r)
    done = c.complete(c.expressions(spark, [("x", "a", "d")]), g, Options(registry=r)).collect()
    assert [(p.path, p.kind, p.len) for p in done] == [("a=>b=>d", code, 1)]
