"""The user's side: candidates, approval, answers, and completion from SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapfill.functions.kinds import KindRegistry, adjust
from gapfill.operators.complete import Options, complete, complete_segments, expressions
from gapfill.operators.evaluate import Catalog, answer_union, evaluate
from gapfill.operators.expr import parse, resolve
from gapfill.sources.schema_graph import BROADCAST_EDGES, SchemaGraph


def candidates(exprs: DataFrame, graph: SchemaGraph, options: Options | None = None, exclude=None) -> DataFrame:
    """Completions to choose from, each with its rank among those of its expression; ties are all shown."""
    done = complete(exprs, graph, options, exclude=exclude)
    w = Window.partitionBy("query_id").orderBy("tier", "len", "path")
    return done.withColumn("rank", F.row_number().over(w))


def approve(found: DataFrame, choices: DataFrame | None = None) -> DataFrame:
    """The approved candidates: those in `choices` (query_id, path), or all of them."""
    return found if choices is None else found.join(choices.select("query_id", "path").distinct(), ["query_id", "path"], "left_semi")


def complete_text(spark: SparkSession, text: str, graph: SchemaGraph, options: Options | None = None, exclude=None) -> list[str]:
    """The complete path expressions that a text stands for."""
    e = parse(text)
    if e.complete:
        return [p.text for p in resolve(e, graph)]
    if e.single_gap:
        df = complete(expressions(spark, [("q", *e.single_gap)]), graph, options, exclude=exclude)
    else:
        g = graph.without(exclude) if exclude is not None else graph
        df = complete_segments(spark, "q", e.root, list(e.steps), g, options)
    return sorted(r.path for r in df.select("path").distinct().collect())


def answer(spark: SparkSession, text: str, graph: SchemaGraph, cat: Catalog, options: Options | None = None, approved: list[str] | None = None, exclude=None) -> DataFrame:
    """(path, target): the objects of all (approved) completions of a path expression."""
    paths = complete_text(spark, text, graph, options, exclude)
    chosen = [p for p in paths if approved is None or p in approved]
    return answer_union([r for p in chosen for r in resolve(p, graph)], cat)


def evaluate_text(text: str, graph: SchemaGraph, cat: Catalog, mode: str = "targets", roots: DataFrame | None = None) -> DataFrame:
    """The objects that one complete path expression reaches."""
    out = None
    for r in resolve(text, graph):
        df = evaluate(r, cat, mode, roots)
        out = df if out is None else out.unionByName(df).distinct()
    return out


def register_completion(spark: SparkSession, graph: SchemaGraph, registry: KindRegistry | None = None, name: str = "complete_path") -> None:
    """SQL table function complete_path(root, name, e): rows of path, kind, length.

    The adjacency travels with the function, so the schema has to be of a checked size.
    """
    from pyspark.sql.functions import udtf

    from gapfill.operators.dfs import Traversal, adjacency_of

    if graph.n_edges > BROADCAST_EDGES:
        raise ValueError("the schema is too large for a table function")
    adjacency = adjacency_of(graph, registry or KindRegistry())

    class CompletePath:
        def eval(self, root: str, target: str, e: int):
            t = Traversal(adjacency, target, Options(e=e, registry=registry), "exact", {})
            t.run(root)
            for path, kind, length, _, _ in sorted(t.answers()):
                yield path, kind, length

    spark.udtf.register(name, udtf(CompletePath, returnType="path string, kind int, len int"))


def rerank(found: DataFrame, approvals: DataFrame | None = None, class_sizes: DataFrame | None = None) -> DataFrame:
    """Optional orderings the method's authors leave to later work: by how often users approved a path's edges, or by smaller classes first.

    `approvals` (edge_id, n), `class_sizes` (edge_id, size of the class it leads to). Candidates are only put in
    order, never dropped.
    """
    score = found.select("query_id", "path", F.explode("edges").alias("edge_id"))
    order = []
    if approvals is not None:
        score = score.join(approvals, "edge_id", "left")
        order.append(F.avg(F.coalesce("n", F.lit(0))).alias("liking"))
    if class_sizes is not None:
        score = score.join(class_sizes, "edge_id", "left")
        order.append((-F.sum(F.log1p(F.coalesce("size", F.lit(0))))).alias("focus"))
    scored = found.join(score.groupBy("query_id", "path").agg(*order), ["query_id", "path"])
    names = [n for n, on in (("liking", approvals), ("focus", class_sizes)) if on is not None]
    w = Window.partitionBy("query_id").orderBy("tier", *[F.col(n).desc() for n in names], "len", "path")
    return scored.withColumn("rank", F.row_number().over(w))


def edge_targets(graph: SchemaGraph, sizes: DataFrame) -> DataFrame:
    """(edge_id, size) from (class, size)."""
    return graph.edges.select("edge_id", F.col("dst").alias("class")).join(sizes, "class", "left").select("edge_id", "size")


def user_expressions(spark: SparkSession, texts: dict[str, str]) -> DataFrame:
    """Single-gap expressions given as text, by query id."""
    rows = []
    for q, text in texts.items():
        gap = parse(text).single_gap
        if gap is None:
            raise ValueError(f"{text!r} is not a single gap")
        rows.append((q, *gap))
    return expressions(spark, rows)
