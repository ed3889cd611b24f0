"""Schema graphs: classes and directed, named relationships, as two DataFrames.

`classes(class_id int, class string, is_primitive boolean)` and
`edges(edge_id int, src string, dst string, kind int, name string, inverse_id int, src_id int, dst_id int, sink boolean)`.
A primitive class is a sink: nothing leads out of it.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapfill.functions.kinds import ASSOC, HAS, ISA, KindRegistry
from gapfill.functions.labels import inverse_of
from gapfill.plans.durable import durable

#: Graphs of up to so many edges are broadcast; larger ones are joined by hash of the source class.
BROADCAST_EDGES = 200_000


@dataclass
class SchemaGraph:
    classes: DataFrame
    edges: DataFrame
    n_edges: int

    @classmethod
    def build(cls, classes: DataFrame, rels: DataFrame, inverses: bool = True, registry: KindRegistry | None = None) -> SchemaGraph:
        """From classes(class, is_primitive) and relationships(src, dst, kind, name, inverse_name).

        A missing name is that of the target class. With `inverses`, every relationship between user classes
        gets its inverse, whose name is `inverse_name` or else that of the source class.
        """
        # one row for each class: a global rank over the catalog, never over data
        ids = classes.select("class", "is_primitive").distinct().withColumn("class_id", F.row_number().over(Window.orderBy("class")) - 1)
        rels = rels.select("src", "dst", F.col("kind").cast("int").alias("kind"), F.coalesce("name", "dst").alias("name"), F.coalesce("inverse_name", "src").alias("inverse_name"))
        primitive = ids.filter("is_primitive").select(F.col("class").alias("dst"), F.lit(True).alias("sink"))
        rels = rels.join(F.broadcast(primitive), "dst", "left").withColumn("sink", F.coalesce("sink", F.lit(False)))
        order = Window.orderBy("src", "name", "dst", "kind")
        if inverses:
            rels = rels.withColumn("pair", F.row_number().over(order))
            there = rels.select("pair", F.lit(0).alias("side"), "src", "dst", "kind", "name", "sink")
            back = rels.filter("not sink").select("pair", F.lit(1).alias("side"), F.col("dst").alias("src"), F.col("src").alias("dst"), inverse_of(F.col("kind"), registry).alias("kind"), F.col("inverse_name").alias("name"), "sink")
            edges = there.unionByName(back).withColumn("edge_id", F.row_number().over(Window.orderBy("src", "name", "dst", "kind", "pair", "side")))
            twin = F.sum("edge_id").over(Window.partitionBy("pair")) - F.col("edge_id")
            edges = edges.withColumn("inverse_id", F.nullif(twin, F.lit(0)).cast("int")).drop("pair", "side")
        else:
            edges = rels.drop("inverse_name").withColumn("edge_id", F.row_number().over(order)).withColumn("inverse_id", F.lit(None).cast("int"))
        for end in ("src", "dst"):
            edges = edges.join(F.broadcast(ids.select(F.col("class").alias(end), F.col("class_id").alias(f"{end}_id"))), end, "left")
        edges = durable(edges.select("edge_id", "src", "dst", "kind", "name", "inverse_id", "src_id", "dst_id", "sink"), "schema-edges")
        return cls.settled(durable(ids.select("class_id", "class", "is_primitive"), "schema-classes"), edges)

    @classmethod
    def settled(cls, classes: DataFrame, edges: DataFrame) -> SchemaGraph:
        """A graph whose tables are at rest; small ones become part of the plans that use them."""
        n = edges.count()
        if n <= BROADCAST_EDGES:
            classes, edges = (df.sparkSession.createDataFrame(df.toArrow()) for df in (classes, edges))
        return cls(classes, edges, n)

    @classmethod
    def from_rows(cls, spark: SparkSession, rels, primitives=(), inverses: bool = True, registry: KindRegistry | None = None) -> SchemaGraph:
        """From tuples (src, kind, dst[, name[, inverse_name]]); what is in `primitives` is a primitive class."""
        rows = [(*r, *[None] * (5 - len(r))) for r in rels]
        names = sorted({r[0] for r in rows} | {r[2] for r in rows})
        classes = spark.createDataFrame([(n, n in primitives) for n in names], "class string, is_primitive boolean")
        df = spark.createDataFrame([(s, d, k, n, i) for s, k, d, n, i in rows], "src string, dst string, kind int, name string, inverse_name string")
        return cls.build(classes, df, inverses, registry)

    @classmethod
    def read(cls, spark: SparkSession, path: str, fmt: str = "json", **options) -> SchemaGraph:
        """From `path`/classes and `path`/relationships in CSV, JSON or Parquet."""
        opts = ({"header": "true"} if fmt == "csv" else {}) | options
        load = lambda name, schema: spark.read.format(fmt).options(**opts).schema(schema).load(f"{path}/{name}")
        return cls.build(load("classes", "class string, is_primitive boolean"), load("relationships", "src string, dst string, kind int, name string, inverse_name string"))

    def without(self, excluded: DataFrame | list[str], keep_roots: DataFrame | None = None) -> SchemaGraph:
        """The graph without some classes and all their relationships; classes in `keep_roots` (root) stay."""
        spark = self.edges.sparkSession
        if isinstance(excluded, list):
            excluded = spark.createDataFrame([(c,) for c in excluded], "class string")
        excluded = excluded.select("class").distinct()
        if keep_roots is not None:
            excluded = excluded.join(keep_roots.select(F.col("root").alias("class")).distinct(), "class", "left_anti")
        edges = self.edges
        for end in ("src", "dst"):
            edges = edges.join(F.broadcast(excluded.withColumnRenamed("class", end)), end, "left_anti")
        return SchemaGraph.settled(self.classes, edges.select(*self.edges.columns))

    def joinable_edges(self) -> DataFrame:
        return F.broadcast(self.edges) if self.n_edges <= BROADCAST_EDGES else self.edges

    def validate(self) -> DataFrame:
        """(check, violations) for each rule a schema graph has to keep."""
        e = self.edges
        prim = self.classes.filter("is_primitive").select("class")
        twins = e.alias("a").join(e.alias("b"), F.col("a.inverse_id") == F.col("b.edge_id"))
        unpaired = e.filter("not sink and inverse_id is null").count() + twins.filter((F.col("a.src") != F.col("b.dst")) | (F.col("a.dst") != F.col("b.src")) | (inverse_of(F.col("a.kind")) != F.col("b.kind"))).count()
        rows = [
            ("edges out of primitive classes", e.join(prim, e["src"] == prim["class"], "left_semi").count()),
            ("relationships without a proper inverse", unpaired),
            ("relationships that repeat", e.groupBy("src", "name", "dst", "kind").count().filter("count > 1").count()),
            ("ends that are no class", e.filter("src_id is null or dst_id is null").count()),
            ("classes on an ISA cycle", self._isa_cycles()),
        ]
        return e.sparkSession.createDataFrame(rows, "check string, violations long")

    def _isa_cycles(self) -> int:
        """Peels off classes without a superclass, level by level; what cannot be peeled lies on or below a cycle."""
        left = self.edges.filter(F.col("kind") == ISA).select("src", "dst").persist()
        n = left.count()
        while n:
            nxt = left.join(left.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst").persist()
            m = nxt.count()
            left.unpersist()
            left = nxt
            if m == n:
                break
            n = m
        out = left.select("src").distinct().count() if n else 0
        left.unpersist()
        return out


def propose(spark: SparkSession, tables: dict[str, DataFrame], keys: dict[str, str]) -> DataFrame:
    """Relationships that the data would allow: (src, dst, column, kind, missing), a foreign key if nothing is missing.

    `keys` names each table's key column. Columns of the same type as a key, named like it but for their prefix, are
    candidates. Whether a key is structure or association cannot be read off the data: `kind` is only a proposal.
    """
    stem = lambda c: c.split("_", 1)[-1]
    rows = []
    for src, df in tables.items():
        for column, type_ in df.dtypes:
            for dst, key in keys.items():
                if (src, column) == (dst, key) or stem(column) != stem(key) or type_ != dict(tables[dst].dtypes)[key]:
                    continue
                values = df.select(F.col(column).alias("v")).filter(F.col(column).isNotNull())
                missing = values.join(tables[dst].select(F.col(key).alias("v")), "v", "left_anti").count()
                rows.append((src, dst, column, HAS if column == keys.get(src) else ASSOC, missing))
    return spark.createDataFrame(rows, "src string, dst string, column string, kind int, missing long")


def fk_inclusion(df: DataFrame, column: str, parent: DataFrame, key: str) -> DataFrame:
    """(n, missing): rows with a value, and those whose value is no key of the parent; one aggregate over an outer join."""
    child = df.select(F.col(column).alias("v")).filter(F.col(column).isNotNull()).groupBy("v").agg(F.count("*").alias("c"))
    keys = parent.select(F.col(key).alias("v"), F.lit(1).alias("hit")).distinct()
    return child.join(keys, "v", "left").agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.coalesce(F.sum(F.when(F.col("hit").isNull(), F.col("c"))), F.lit(0)).alias("missing"))


def introspect(spark: SparkSession, database: str = "default") -> DataFrame:
    """(table, column, type) of a Spark catalog, the raw material of `propose`."""
    rows = [(t.name, c.name, c.dataType) for t in spark.catalog.listTables(database) if not t.isTemporary for c in spark.catalog.listColumns(f"{database}.{t.name}")]
    return spark.createDataFrame(rows, "table string, column string, type string")
