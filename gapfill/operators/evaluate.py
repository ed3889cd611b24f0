"""Evaluation of complete path expressions as joins over the tables that classes are bound to.

A class is a set of object ids; a relationship is bound to how it leads from ids to ids: by an expression (a
superclass has the same objects), by a filter (a subclass), or by a table of id pairs (a foreign key, or a value column). Only ids
travel along a path; tables that are passed through by their foreign keys are never read.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gapfill.functions.kinds import ASSOC, HAS, ISA, MAYBE, PARTOF
from gapfill.operators.expr import Resolved


@dataclass
class Catalog:
    """Tables by name, and what classes and relationships mean over them."""

    spark: SparkSession
    tables: Callable[[str], DataFrame]
    objects: dict[str, Callable[[], DataFrame]] = field(default_factory=dict)  # class -> (oid)
    pairs: dict[tuple[str, str], Callable[[], DataFrame]] = field(default_factory=dict)  # (src, name) -> (src, dst)
    maps: dict[tuple[str, str], tuple[Callable[[Column], Column], Callable[[Column], Column] | None]] = field(default_factory=dict)
    #: Relationships by which one source has many targets.
    fan_out: set[tuple[str, str]] = field(default_factory=set)

    def table(self, name: str) -> DataFrame:
        return self.tables(name)


def commerce_catalog(spark: SparkSession, sf_dir: str) -> Catalog:
    """Bindings of the commerce graph to the given tables; nothing is materialised."""
    cat = Catalog(spark, lambda name: spark.read.parquet(f"{sf_dir}/{name}.parquet"))
    t = cat.table
    same = lambda c: c

    def lines() -> DataFrame:
        # lineitem has no key: an object is a row, known by 128 bits of hashes of all its columns; equal rows are one object
        df = t("lineitem")
        return df.select(F.concat_ws(":", F.xxhash64(*df.columns), F.xxhash64(F.lit(1), *df.columns)).alias("oid"), "*")

    def party() -> DataFrame:
        c, s = t("customer"), t("supplier")
        return c.select(F.concat(F.lit("C:"), "c_custkey").alias("oid"), F.col("c_name").alias("name"), F.col("c_acctbal").alias("acctbal"), F.col("c_nationkey").alias("nation")).unionByName(
            s.select(F.concat(F.lit("S:"), "s_suppkey").alias("oid"), F.col("s_name").alias("name"), F.col("s_acctbal").alias("acctbal"), F.col("s_nationkey").alias("nation")))

    def turns() -> DataFrame:
        return t("conversations").select(F.concat_ws(":", "conv_id", "turn").alias("oid"), "*")

    def text_items() -> DataFrame:
        parts = (("D:", t("documents"), F.col("doc_id")), ("B:", t("benchmark"), F.col("item_id")), ("T:", turns(), F.col("oid")))
        rows = [df.select(F.concat(F.lit(p), key.cast("string")).alias("oid"), "text") for p, df, key in parts]
        return rows[0].unionByName(rows[1]).unionByName(rows[2])

    labeled = lambda: t("documents").join(t("labels"), "doc_id", "left_semi")
    orders = {"open_order": "o_orderstatus = 'O'", "urgent_order": "o_orderpriority = '1-URGENT'", "urgent_open_order": "o_orderstatus = 'O' and o_orderpriority = '1-URGENT'"}
    events = {"purchase": "purchase", "click": "click", "view": "view", "signup": "signup", "error_event": "error"}
    keys = {"region": ("region", "r_regionkey"), "nation": ("nation", "n_nationkey"), "customer": ("customer", "c_custkey"), "supplier": ("supplier", "s_suppkey"), "part": ("part", "p_partkey"), "orders": ("orders", "o_orderkey"), "event": ("events", "event_id"), "document": ("documents", "doc_id"), "benchmark_item": ("benchmark", "item_id"), "page": ("pages", "page_id"), "embedding": ("embeddings", "vec_id")}
    for c, (name, key) in keys.items():
        cat.objects[c] = lambda name=name, key=key: t(name).select(F.col(key).alias("oid"))
    for c, rule in orders.items():
        cat.objects[c] = lambda rule=rule: t("orders").filter(rule).select(F.col("o_orderkey").alias("oid"))
    for c, kind in events.items():
        cat.objects[c] = lambda kind=kind: t("events").filter(F.col("event_type") == kind).select(F.col("event_id").alias("oid"))
    cat.objects |= {
        "party": lambda: party().select("oid"), "lineitem": lambda: lines().select("oid"),
        "returned_line": lambda: lines().filter("l_returnflag = 'R'").select("oid"),
        "text_item": lambda: text_items().select("oid"), "turn": lambda: turns().select("oid"),
        "labeled_document": lambda: labeled().select(F.col("doc_id").alias("oid")),
        "conversation": lambda: t("conversations").select(F.col("conv_id").alias("oid")).distinct(),
        "source": lambda: t("documents").select(F.col("source").alias("oid")).distinct(),
        "language": lambda: t("documents").select(F.col("lang").alias("oid")).distinct(),
    }

    def both(src: str, dst: str, frame: Callable[[], DataFrame], a: str, b: str, many: str = "dst", name: str | None = None) -> None:
        """A relationship and its inverse over one table of id pairs."""
        pick = lambda x, y: frame().select(F.col(x).alias("src"), F.col(y).alias("dst")).filter("src is not null and dst is not null")
        cat.pairs[src, name or dst] = lambda: pick(a, b)
        cat.pairs[dst, src] = lambda: pick(b, a)
        if many in ("dst", "both"):
            cat.fan_out.add((src, name or dst))
        if many in ("src", "both"):
            cat.fan_out.add((dst, src))

    both("region", "nation", lambda: t("nation"), "n_regionkey", "n_nationkey")
    both("nation", "party", party, "nation", "oid")
    both("customer", "orders", lambda: t("orders"), "o_custkey", "o_orderkey")
    both("orders", "lineitem", lines, "l_orderkey", "oid")
    both("lineitem", "part", lines, "oid", "l_partkey", "src")
    both("lineitem", "supplier", lines, "oid", "l_suppkey", "src")
    both("customer", "event", lambda: t("events"), "user_id", "event_id")
    both("conversation", "turn", turns, "conv_id", "oid")
    both("source", "document", lambda: t("documents"), "source", "doc_id")
    both("language", "document", lambda: t("documents"), "lang", "doc_id")
    both("document", "embedding", lambda: t("embeddings"), "vec_id", "vec_id", "none")
    both("document", "page", lambda: t("pages"), "page_id", "page_id", "none")

    def prefixed(sub: str, sup: str, mark: str, number: bool) -> None:
        """Objects of a union class are known by a mark and their own id."""
        cat.maps[sub, sup] = (lambda c: F.concat(F.lit(mark), c.cast("string")), None)
        down = lambda c: F.substring(c, 3, 1 << 30)
        cat.maps[sup, sub] = ((lambda c: down(c).cast("long")) if number else down, lambda c: F.startswith(c, F.lit(mark)))

    prefixed("customer", "party", "C:", True)
    prefixed("supplier", "party", "S:", True)
    prefixed("document", "text_item", "D:", True)
    prefixed("benchmark_item", "text_item", "B:", True)
    prefixed("turn", "text_item", "T:", False)
    for sub, sup in (*((c, "orders") for c in ("open_order", "urgent_order")), ("urgent_open_order", "open_order"), ("urgent_open_order", "urgent_order"), *((c, "event") for c in events), ("returned_line", "lineitem"), ("labeled_document", "document")):
        cat.maps[sub, sup] = (same, None)  # the way down is a semi-join with the subclass

    def value(src: str, name: str, frame: Callable[[], DataFrame], key: str, column: str) -> None:
        cat.pairs[src, name] = lambda: frame().select(F.col(key).alias("src"), F.col(column).alias("dst"))

    own = lambda name: lambda: t(name)
    for src, name, frame, key, column in (
        ("region", "name", own("region"), "r_regionkey", "r_name"), ("nation", "name", own("nation"), "n_nationkey", "n_name"),
        ("party", "name", party, "oid", "name"), ("party", "acctbal", party, "oid", "acctbal"), ("part", "name", own("part"), "p_partkey", "p_name"),
        ("part", "brand", own("part"), "p_partkey", "p_brand"), ("part", "retailprice", own("part"), "p_partkey", "p_retailprice"),
        ("part", "size", own("part"), "p_partkey", "p_size"), ("customer", "mktsegment", own("customer"), "c_custkey", "c_mktsegment"),
        ("orders", "totalprice", own("orders"), "o_orderkey", "o_totalprice"), ("orders", "orderpriority", own("orders"), "o_orderkey", "o_orderpriority"),
        ("lineitem", "quantity", lines, "oid", "l_quantity"), ("lineitem", "extendedprice", lines, "oid", "l_extendedprice"),
        ("event", "value", own("events"), "event_id", "value"), ("event", "event_type", own("events"), "event_id", "event_type"), ("event", "ts", own("events"), "event_id", "ts"),
        ("text_item", "text", text_items, "oid", "text"), ("document", "text", own("documents"), "doc_id", "text"), ("document", "lang", own("documents"), "doc_id", "lang"),
        ("labeled_document", "quality", own("labels"), "doc_id", "quality"), ("labeled_document", "toxic", own("labels"), "doc_id", "toxic"),
        ("page", "url", own("pages"), "page_id", "url"), ("page", "html", own("pages"), "page_id", "html"), ("turn", "role", turns, "oid", "role"),
        ("embedding", "label", own("embeddings"), "vec_id", "label"),
    ):
        value(src, name, frame, key, column)
    return cat


def event_prop(events: DataFrame, key: str) -> DataFrame:
    """A value relationship out of the JSON of `events.props`: (src, dst)."""
    return events.select(F.col("event_id").alias("src"), F.get_json_object("props", f"$.{key}").alias("dst"))


@dataclass(frozen=True)
class Step:
    """One physical step: a projection, a semi-join with a subclass, or a join with id pairs."""

    op: str  # "map", "filter", "join"
    src: str
    dst: str
    name: str


def fuse(path: Resolved, cat: Catalog) -> list[Step]:
    """Steps of a path: subclass steps cost no join upward, and one semi-join (or a test of the id) downward."""
    steps = []
    for e in path.edges:
        if e.kind in (ISA, MAYBE):
            steps.append(Step("map" if (e.src, e.dst) in cat.maps else "filter", e.src, e.dst, e.name))
        elif e.kind in (HAS, PARTOF, ASSOC):
            steps.append(Step("join", e.src, e.dst, e.name))
        else:
            raise ValueError(f"kind {e.kind} is no schema relationship")
    # only the narrowest of consecutive semi-joins downward is needed, as it implies the others
    return [s for i, s in enumerate(steps) if not (s.op == "filter" and i + 1 < len(steps) and steps[i + 1].op == "filter")]


def evaluate(path: Resolved, cat: Catalog, mode: str = "targets", roots: DataFrame | None = None) -> DataFrame:
    """Objects reached from the root's objects: `targets` (target), `pairs` (root, target), or `count` (root, n rows).

    `roots` (oid) restricts the root's objects. Sets are meant: duplicates are taken out early, before a
    relationship fans out again.
    """
    if mode not in ("targets", "pairs", "count"):
        raise ValueError(f"no mode {mode!r}")
    keep_root = mode != "targets"
    columns = (["root"] if keep_root else []) + ["cur"]
    steps = fuse(path, cat)
    start = roots.select("oid") if roots is not None else None
    if start is None and steps and steps[0].op == "join" and (path.root, steps[0].name) in cat.pairs and not _is_filtered(path.root):
        # the first relationship's own table lists the root's objects that lead anywhere
        pairs = cat.pairs[path.root, steps[0].name]()
        df = pairs.select(*([F.col("src").alias("root")] if keep_root else []), F.col("dst").alias("cur"))
        steps = steps[1:]
    else:
        df = (start if start is not None else cat.objects[path.root]()).select(*([F.col("oid").alias("root")] if keep_root else []), F.col("oid").alias("cur"))
    for s in steps:
        if s.op == "map":
            to, test = cat.maps[s.src, s.dst]
            df = (df.filter(test(F.col("cur"))) if test else df).withColumn("cur", to(F.col("cur")))
        elif s.op == "filter":
            df = df.join(cat.objects[s.dst]().withColumnRenamed("oid", "cur"), "cur", "left_semi").select(*columns)
        else:
            if (s.src, s.name) in cat.fan_out and mode != "count":
                df = df.distinct()
            pairs = cat.pairs[s.src, s.name]()
            df = df.join(pairs, F.col("cur") == F.col("src")).select(*columns[:-1], F.col("dst").alias("cur"))
    if mode == "count":
        return df.groupBy("root").agg(F.count("*").alias("n"))
    return df.withColumnRenamed("cur", "target").distinct()


def _is_filtered(cls: str) -> bool:
    """Classes whose objects are only some rows of a table; a relationship declared on them starts from those."""
    return cls in ("labeled_document",)


def answer_union(paths: list[Resolved], cat: Catalog) -> DataFrame:
    """Distinct targets of several paths, as text, with the path that leads to them."""
    out = None
    for p in paths:
        df = evaluate(p, cat).select(F.lit(p.text).alias("path"), F.col("target").cast("string").alias("target"))
        out = df if out is None else out.unionByName(df)
    return out


def as_view(df: DataFrame, name: str) -> DataFrame:
    df.createOrReplaceTempView(name)
    return df
