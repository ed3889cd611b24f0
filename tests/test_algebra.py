"""Laws of kinds, labels and orders over all kinds and all short words."""

from itertools import product

import pytest
from pyspark.sql import functions as F

from gapfill.functions import kinds as k
from gapfill.functions import labels
from gapfill.plans import algebra


def test_composition_is_closed_associative_and_has_a_neutral_kind():
    con = k.con_table()
    assert set(con.values()) <= set(k.KINDS)
    for a, b, c in product(k.KINDS, repeat=3):
        assert con[con[a, b], c] == con[a, con[b, c]]
    assert all(con[k.ISA, a] == a == con[a, k.ISA] for a in k.KINDS)
    assert {a for a in k.KINDS if con[a, a] == a} == {k.ISA, k.MAYBE, k.HAS, k.PARTOF, k.INDIR, 9, 10, 14}


def test_composition_examples():
    assert k.word_label([k.HAS]) == (k.HAS, 1)
    assert k.word_label([k.HAS, k.PARTOF]) == (k.SHSUB, 2)
    assert k.word_label([k.PARTOF, k.HAS]) == (k.SHSUP, 2)
    assert k.word_label([k.ASSOC, k.ASSOC]) == (k.INDIR, 2)
    assert k.word_label([k.ASSOC, k.MAYBE]) == (k.possibly(k.ASSOC), 1)
    assert k.word_label([k.HAS, k.HAS]) == (k.HAS, 1)
    assert k.word_label([k.ASSOC, k.ASSOC, k.ASSOC, k.HAS]) == (k.INDIR, 4)
    assert k.word_label([k.ISA, k.MAYBE, k.MAYBE, k.MAYBE, k.ISA, k.ISA]) == (k.MAYBE, 2)
    assert k.word_label([]) == (k.ISA, 0)


def test_step_by_step_length_equals_restructuring():
    for n in range(7):
        for word in product(k.PRIMARY, repeat=n):
            assert k.word_label(word)[1] == k.restructured_length(word)


def test_extending_never_improves_a_label():
    for order in k.ORDER_PRESETS:
        tier, con = k.tiers(order), k.con_table()
        assert all(tier[con[a, b]] >= tier[a] and tier[con[a, b]] >= tier[b] for a, b in product(k.KINDS, repeat=2))


def test_aggregation_does_not_distribute():
    con, tier = k.con_table(), k.tiers()
    assert tier[k.HAS] < tier[k.ASSOC] and con[k.HAS, k.ASSOC] == con[k.ASSOC, k.ASSOC] == k.INDIR


def test_caution_sets():
    every = algebra.caution_sets(k.KindRegistry())
    tier = k.tiers()
    assert all(every[a] == {b for b in k.KINDS if tier[b] < tier[a]} for a in k.KINDS)
    assert sum(map(len, every.values())) == 68
    narrow = algebra.caution_sets(k.KindRegistry(), "primary")
    assert not narrow[k.ASSOC] & {k.ISA, k.MAYBE}
    assert (k.ISA, k.HAS) in algebra.safe_dominance(k.KindRegistry())


def test_orders_have_to_be_weak():
    pairs = {(a, b) for a, b in product(range(3), repeat=2) if a < b}
    assert k.check_weak_order(pairs, range(3)) == {0: 0, 1: 1, 2: 2}
    with pytest.raises(ValueError):
        k.check_weak_order({(0, 2)}, range(3))  # 1 is incomparable to both


def test_partial_orders():
    for preset in k.PARTIAL_PRESETS:
        r = k.KindRegistry.of(order=preset)
        with pytest.raises(ValueError):
            k.check_weak_order(set(r.better), k.KINDS)
        assert algebra.order_conflicts(r) and not r.beats(k.ISA, k.MAYBE)
        assert all(not r.beats(b, r.con[a, x]) or r.beats(b, a) or not r.beats(r.con[a, x], a) for a in k.KINDS for b in k.KINDS for x in k.PRIMARY)
    for preset in k.ORDER_PRESETS:
        assert algebra.order_conflicts(k.KindRegistry.of(order=preset)) == []
    with pytest.raises(ValueError):
        k.heights(frozenset({(1, 2), (2, 3)}))  # 1 is not said to be better than 3


def test_property_checker():
    numbers = list(range(4))
    least = lambda s: frozenset([min(s)])
    laws = algebra.check_properties(numbers, lambda a, b: min(3, a + b), least, 0)
    assert all(laws.values())
    tier, con = k.tiers(), k.con_table()
    best = lambda s: frozenset(x for x in s if tier[x] == min(tier[y] for y in s))
    laws = algebra.check_properties(list(k.PLAIN), lambda a, b: con[a, b], best, k.ISA)
    assert not laws["agg distributes over con"]
    assert not laws["neutral label annihilates"]  # a subclass step is incomparable with its inverse
    assert laws["con associative"] and laws["agg associative"] and laws["con monotone"]


def test_registry_takes_new_kinds():
    r = k.KindRegistry()
    code = r.register("DERIVES", "=>", tier=1, rows={k.HAS: k.HAS}, columns={}, merges=True)
    assert r.con[k.ISA, code] == code == r.con[code, code] and r.con[code, k.HAS] == k.HAS
    assert k.word_label([code, code], r) == (code, 1)


def test_columns_agree_with_the_rules(spark):
    words = [(list(w),) for n in range(5) for w in product(k.PRIMARY, repeat=n)]
    df = spark.createDataFrame(words, "kinds array<int>")
    labels.register_sql_functions(spark)
    df = df.select("kinds", labels.path_kind(F.col("kinds")).alias("kind"), labels.semantic_length(F.col("kinds")).alias("len"), labels.drop_one_per_alternation(labels.collapse_runs(F.col("kinds"))).alias("two_steps"), F.expr("semantic_length(kinds)").alias("sql"))
    for r in df.collect():
        assert (r.kind, r.len) == k.word_label(r.kinds) and r.two_steps == r.len == r.sql
    assert spark.sql("SELECT compose_kind(3, 4)").first()[0] == k.SHSUB


def test_extended_labels_compose_in_any_split(spark):
    words = [w for n in range(1, 5) for w in product(k.PRIMARY, repeat=n)]

    def label(w):
        kind, length = k.word_label(w)
        return (kind, length, w[0] if w else None, w[-1] if w else None)

    rows = [(label(w[:i]), label(w[i:]), label(w)) for w in words for i in range(len(w) + 1)]
    df = spark.createDataFrame(rows, f"a {labels.LABEL_TYPE}, b {labels.LABEL_TYPE}, want {labels.LABEL_TYPE}")
    assert df.filter(labels.compose_labels(F.col("a"), F.col("b")) != F.col("want")).count() == 0


def test_presets():
    assert k.con_table("no_share")[k.HAS, k.PARTOF] == k.INDIR
    assert k.con_table("no_possibly")[k.ASSOC, k.MAYBE] == k.ASSOC
    with pytest.raises(ValueError):
        k.con_table("other")
    assert k.comparable(k.HAS, k.ASSOC) and not k.comparable(k.HAS, k.PARTOF) and not k.comparable(k.ASSOC, k.possibly(k.ASSOC))


def test_solvers(spark):
    edges = spark.createDataFrame([(1, 2, 1.0), (2, 3, 1.0), (1, 3, 5.0), (3, 1, 1.0)], "src int, dst int, label double")
    sources = spark.createDataFrame([(1,)], "source int")
    assert {r.node: r.label for r in algebra.solve(edges, sources, algebra.SHORTEST).collect()} == {1: 0, 2: 1, 3: 2}
    p = edges.withColumn("label", F.col("label") / 10)
    got = {r.node: round(r.label, 6) for r in algebra.solve(p, sources, algebra.RELIABLE).collect()}
    assert got == {1: 1, 2: 0.1, 3: 0.5}
    dag = spark.createDataFrame([("a", "b", 2.0), ("a", "c", 3.0), ("b", "d", 5.0), ("c", "d", 7.0)], "src string, dst string, label double")
    parts = {r.node: r.label for r in algebra.solve(dag, spark.createDataFrame([("a",)], "source string"), algebra.BILL_OF_MATERIALS).collect()}
    assert parts["d"] == 2 * 5 + 3 * 7
    with pytest.raises(ValueError):
        algebra.solve(edges, sources, algebra.BILL_OF_MATERIALS, max_rounds=5)
