"""Label arithmetic as Column expressions, without UDFs.

A label is (kind, length, first, last): the kind and semantic length of a path and the kinds of its first and last edge.
The empty path has kind ISA, length 0 and no first or last edge.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gapfill.functions.kinds import ISA, KindRegistry

LABEL_TYPE = "struct<kind: tinyint, len: int, first: tinyint, last: tinyint>"


def _lookup(values: list[int], index: Column, type_: str = "int") -> Column:
    return F.element_at(F.expr(f"array({', '.join(map(str, values))})"), index.cast("int")).cast(type_)


def compose_kind(a: Column, b: Column, registry: KindRegistry | None = None) -> Column:
    """Composition by a literal array, one look-up in generated code."""
    r = registry or KindRegistry()
    n = max(r.kinds)
    table = [r.con.get((i, j), 0) for i in range(1, n + 1) for j in range(1, n + 1)]
    return _lookup(table, (a.cast("int") - 1) * n + b.cast("int"))


def tier_of(kind: Column, registry: KindRegistry | None = None) -> Column:
    r = registry or KindRegistry()
    return _lookup([r.tier.get(k, 0) for k in range(1, max(r.kinds) + 1)], kind)


def weight_of(kind: Column, registry: KindRegistry | None = None) -> Column:
    r = registry or KindRegistry()
    return _lookup([r.weight.get(k, 0) for k in range(1, max(r.kinds) + 1)], kind)


def inverse_of(kind: Column, registry: KindRegistry | None = None) -> Column:
    r = registry or KindRegistry()
    return _lookup([r.inverse.get(k, 0) for k in range(1, max(r.kinds) + 1)], kind)


def adjustment(last: Column, kind: Column, registry: KindRegistry | None = None) -> Column:
    r = registry or KindRegistry()
    turns = F.lit(False)
    for a, b in r.turning:
        turns = turns | ((last == a) & (kind == b))
    return F.coalesce(F.when(turns, 1).when((last == kind) & kind.isin(*r.merging), -1), F.lit(0))


def extend_len(length: Column, last: Column, kind: Column, registry: KindRegistry | None = None) -> Column:
    """Semantic length of a path after one more edge."""
    return length + weight_of(kind, registry) + adjustment(last, kind, registry)


def semantic_length(kinds: Column, registry: KindRegistry | None = None) -> Column:
    """Semantic length of an array of edge kinds, in one fold."""
    start = F.struct(F.lit(0).alias("len"), F.lit(None).cast("int").alias("last"))
    step = lambda acc, k: F.struct(extend_len(acc["len"], acc["last"], k.cast("int"), registry).alias("len"), k.cast("int").alias("last"))
    return F.aggregate(kinds, start, step)["len"]


def path_kind(kinds: Column, registry: KindRegistry | None = None) -> Column:
    return F.aggregate(kinds, F.lit(ISA), lambda acc, k: compose_kind(acc, k, registry))


def collapse_runs(kinds: Column) -> Column:
    """Runs of one kind, other than associations, as a single step."""
    return F.filter(kinds, lambda k, i: (i == 0) | (k == 5) | (k != F.element_at(kinds, F.greatest(i, F.lit(1)))))


def drop_one_per_alternation(flat: Column) -> Column:
    """Number of steps that count after one step of each series of ISA and MAYBE is taken away."""
    loose = lambda k: k.isin(1, 2)
    series = F.filter(flat, lambda k, i: loose(k) & ((i == 0) | ~loose(F.element_at(flat, F.greatest(i, F.lit(1))))))
    return F.size(flat) - F.size(series)


def compose_labels(a: Column, b: Column, registry: KindRegistry | None = None) -> Column:
    """Label of two paths in a row; the empty label is neutral on both sides."""
    joint = F.struct(
        compose_kind(a["kind"], b["kind"], registry).cast("tinyint").alias("kind"),
        (a["len"] + b["len"] + adjustment(a["last"], b["first"], registry)).cast("int").alias("len"),
        a["first"].alias("first"), b["last"].alias("last"),
    )
    return F.when(a["first"].isNull(), b).when(b["first"].isNull(), a).otherwise(joint)


def con_frame(spark: SparkSession, registry: KindRegistry | None = None) -> DataFrame:
    """The composition table as rows (a, b, c)."""
    r = registry or KindRegistry()
    return spark.createDataFrame(sorted((a, b, c) for (a, b), c in r.con.items()), "a int, b int, c int")


def register_sql_functions(spark: SparkSession, registry: KindRegistry | None = None) -> None:
    """compose_kind(a, b) and semantic_length(kinds) for SQL users, as SQL functions that Catalyst inlines."""
    r = registry or KindRegistry()
    n = max(r.kinds)
    con = ", ".join(str(r.con.get((i, j), 0)) for i in range(1, n + 1) for j in range(1, n + 1))
    weights = ", ".join(str(r.weight.get(k, 0)) for k in range(1, n + 1))
    turns = " OR ".join(f"(acc.last = {a} AND k = {b})" for a, b in r.turning) or "false"
    merge = ", ".join(map(str, r.merging))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION compose_kind(a INT, b INT) RETURNS INT RETURN element_at(array({con}), (a - 1) * {n} + b)")
    spark.sql(f"""CREATE OR REPLACE TEMPORARY FUNCTION semantic_length(kinds ARRAY<INT>) RETURNS INT RETURN aggregate(
        kinds, named_struct('len', 0, 'last', CAST(NULL AS INT)),
        (acc, k) -> named_struct('len', acc.len + element_at(array({weights}), k)
            + CASE WHEN {turns} THEN 1 WHEN acc.last = k AND k IN ({merge}) THEN -1 ELSE 0 END, 'last', k)).len""")
