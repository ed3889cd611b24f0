"""Mixing sources to target weights by hash-threshold histograms.

Every document has a pseudo-random place in [0, 2^32): the leading 32 bits of the MD5 of its id. A
source's share is taken by keeping the places below a threshold. The threshold comes from a
histogram (source x leading bits of the place) of word counts, whose cumulative sums tell
the one bucket in which the budget ends; only the documents of that bucket are counted again, by finer
buckets and then by place. Nothing is sorted but histograms of a few thousand rows a source at most. Thresholds are
nested: a larger budget keeps every document that a smaller one kept.

A source's target is its weight's share of `total_share` of all words, at most `max_repeat` times its
own words; what a stopped source leaves goes to the others by weight until none is above its stop.
A target above the source's own words takes every document once and those below the threshold again.

Defined results: a null text has size 0; documents with equal places (repeated rows, null ids)
stay together; of the two sets nearest to the budget the nearer is taken, ties to the smaller. Null
sources form a source of their own, ordered last. An empty table gives no rows. Columns other
than doc_id, text and source take no part in `mix` and are carried along by `mixed_documents`.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapfill.llm.common import WORD_PATTERN, fresh, staged, table

WEIGHT_CYCLE = (5.0, 2.0, 1.0)
TOTAL_SHARE = 1.5
MAX_REPEAT = 2
BUCKET_BITS = 10


def source_targets(by_source: DataFrame, weights=WEIGHT_CYCLE, total_share=TOTAL_SHARE, max_repeat=MAX_REPEAT) -> DataFrame:
    """(source, source_size) -> source, source_size, target.

    With a common level L the targets are min(max_repeat * size, L * weight); L is found from the sources in
    the order in which they stop. One row per source; the global windows run over those rows only.
    """
    ordered = Window.orderBy(F.col("source").asc_nulls_last())
    cycle = F.array(*[F.lit(float(w)) for w in weights])
    rows = by_source.withColumn("weight", F.element_at(cycle, (F.row_number().over(ordered) - 1) % len(weights) + 1))
    rows = rows.withColumn("stop", F.col("source_size") * F.lit(float(max_repeat)))
    everything = Window.partitionBy()
    rising = Window.orderBy(F.col("stop") / F.col("weight"), F.col("source").asc_nulls_last())
    before = rising.rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("total", F.sum("source_size").over(everything) * F.lit(float(total_share)))
    rows = rows.withColumn("stopped", F.coalesce(F.sum("stop").over(before), F.lit(0.0)))
    rows = rows.withColumn("open_weight", F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0)))
    # the level if exactly the sources before this one stop; right for the first whose own stop is not below it
    rows = rows.withColumn("level", (F.col("total") - F.col("stopped")) / F.col("open_weight"))
    rows = rows.withColumn("own", F.when(F.col("level") * F.col("weight") <= F.col("stop"), F.col("level")))
    rows = rows.withColumn("level", F.min(F.struct(F.col("own").isNull(), F.col("stop") / F.col("weight"), F.col("own"))).over(everything)["own"])
    target = F.when(F.col("level").isNull(), F.col("stop")).otherwise(F.least("stop", F.col("level") * F.col("weight")))
    return rows.select("source", "source_size", target.alias("target"))


def _place(doc_id: str):
    """32 pseudo-random bits of the id; a null id has the place of the empty string."""
    digest = F.md5(F.coalesce(F.col(doc_id).cast("string"), F.lit("")).cast("binary"))
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long")


def mix_sizes(sizes: DataFrame, weights=WEIGHT_CYCLE, total_share=TOTAL_SHARE, max_repeat=MAX_REPEAT, bits=BUCKET_BITS) -> DataFrame:
    """(doc_id, source, size, place) -> doc_id, source, size, source_size, target, taken, copies."""
    shift = 32 - bits
    sizes = sizes.withColumn("bucket", F.shiftright("place", shift))
    histogram = staged(sizes.groupBy("source", "bucket").agg(F.sum("size").alias("words")), "mix-histogram")
    targets = source_targets(histogram.groupBy("source").agg(F.sum("words").alias("source_size")), weights, total_share, max_repeat)
    # whole repeats of the source, and the words that the next, partial repeat may take
    targets = targets.withColumn("repeats", F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long"))
    targets = targets.withColumn("budget", F.col("target") - F.col("repeats") * F.col("source_size"))

    def boundary(words: DataFrame, start: DataFrame) -> DataFrame:
        """The bucket of each source in which its budget ends, with the words below it; a budget of zero ends before the first."""
        start = start.select(F.col("source").alias("start_source"), F.col("below").alias("start"), "budget")
        running = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
        words = words.withColumn("before", F.coalesce(F.sum("words").over(running), F.lit(0)))
        edge = words.join(start, F.col("source").eqNullSafe(F.col("start_source"))).withColumn("below", F.col("start") + F.col("before"))
        edge = edge.filter((F.col("below") <= F.col("budget")) & (F.col("budget") < F.col("below") + F.col("words")))
        return staged(edge.select("source", "bucket", "below", "words", "budget"), "mix-edges")

    edge = boundary(histogram, targets.withColumn("below", F.lit(0).cast("long")))
    while shift:  # only the documents of boundary buckets, by finer buckets, down to single places
        finer = shift // 2 if shift > bits + 2 else 0
        at = edge.select(F.col("source").alias("edge_source"), F.col("bucket").alias("edge_bucket"))
        rows = sizes.join(at, F.col("source").eqNullSafe(F.col("edge_source")) & (F.shiftright("place", shift) == F.col("edge_bucket")))
        edge = boundary(rows.groupBy("source", F.shiftright("place", finer).alias("bucket")).agg(F.sum("size").alias("words")), edge)
        shift = finer
    # the threshold excludes the place itself, or goes just beyond it
    nearer = F.col("below") + F.col("words") - F.col("budget") < F.col("budget") - F.col("below")
    thresholds = edge.select("source", F.when(nearer, F.col("bucket") + 1).otherwise(F.col("bucket")).alias("threshold"))

    plan = targets.join(thresholds.withColumnRenamed("source", "edge_source"), F.col("source").eqNullSafe(F.col("edge_source")), "left")
    plan = staged(plan.select(F.col("source").alias("plan_source"), "source_size", "target", "repeats", "threshold"), "mix-plan")
    out = sizes.join(plan, F.col("source").eqNullSafe(F.col("plan_source")))
    copies = F.col("repeats") + F.coalesce(F.col("place") < F.col("threshold"), F.lit(False)).cast("long")
    copies = F.least(copies, F.lit(max_repeat).cast("long"))
    out = out.withColumn("copies", copies)
    return out.select("doc_id", "source", "size", "source_size", "target", (F.col("size") * F.col("copies")).alias("taken"), "copies")


def sized(docs: DataFrame) -> DataFrame:
    size = F.coalesce(F.regexp_count("text", F.lit(WORD_PATTERN)), F.lit(0)).cast("long")
    return docs.select("doc_id", "source", size.alias("size"), _place("doc_id").alias("place"))


def mix(docs: DataFrame, **options) -> DataFrame:
    """Mixes `docs` (doc_id, text, source); the word counts are staged so that texts are read once."""
    return mix_sizes(staged(sized(docs), "mix-sizes"), **options)


def mixed_documents(docs: DataFrame, **options) -> DataFrame:
    """The mixture itself: every row of `docs` as often as the mix takes it, with the columns of `docs`."""
    plan = mix(docs, **options)
    # rows with one id share one place and so one number of copies in a source
    copies, source, key = fresh(docs, "copies"), fresh(docs, "mix_source"), fresh(docs, "mix_id")
    plan = plan.groupBy(F.col("doc_id").alias(key), F.col("source").alias(source)).agg(F.max("copies").alias(copies))
    joined = docs.join(plan, F.col("doc_id").eqNullSafe(F.col(key)) & F.col("source").eqNullSafe(F.col(source)))
    repeated = joined.withColumn(copies, F.explode(F.expr(f"array_repeat(0, cast(`{copies}` as int))")))
    return repeated.select(*[F.col(f"`{c}`") for c in docs.columns])


def op8_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents")).drop("source", "copies")


OP8_SQL = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         ('0x' || md5(coalesce(doc_id::VARCHAR, ''))[1:8])::BIGINT AS place
  FROM documents),
src AS (
  SELECT source, sum(size)::DOUBLE AS source_size,
         [5.0, 2.0, 1.0][((row_number() OVER (ORDER BY source NULLS LAST)) - 1) % 3 + 1]::DOUBLE AS weight
  FROM sized GROUP BY source),
asc_stop AS (
  SELECT *, 2.0 * source_size AS stop, 1.5 * sum(source_size) OVER () AS total,
         coalesce(sum(2.0 * source_size) OVER w, 0) AS stopped,
         sum(weight) OVER () - coalesce(sum(weight) OVER w, 0) AS open_weight
  FROM src WINDOW w AS (ORDER BY 2.0 * source_size / weight, source NULLS LAST
                        ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
level AS (
  SELECT arg_min((total - stopped) / open_weight, stop / weight) AS lvl FROM asc_stop
  WHERE (total - stopped) / open_weight * weight <= stop),
targets AS (
  SELECT source, source_size,
         CASE WHEN lvl IS NULL THEN stop ELSE least(stop, lvl * weight) END AS target
  FROM asc_stop CROSS JOIN level),
cut AS (
  SELECT *, CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS repeats
  FROM targets),
places AS (
  SELECT s.source, s.place, any_value(c.target - c.repeats * c.source_size) AS budget, sum(s.size) AS words
  FROM sized s JOIN cut c ON s.source IS NOT DISTINCT FROM c.source GROUP BY s.source, s.place),
run AS (SELECT *, sum(words) OVER (PARTITION BY source ORDER BY place) AS reach FROM places),
edge AS (
  SELECT source, min(CASE WHEN reach - budget < budget - (reach - words) THEN place + 1 ELSE place END) AS threshold
  FROM run WHERE reach - words <= budget AND budget < reach GROUP BY source)
SELECT s.doc_id, s.size, c.source_size::BIGINT AS source_size, c.target AS target,
       (s.size * least(c.repeats + CASE WHEN s.place < e.threshold THEN 1 ELSE 0 END, 2))::BIGINT AS taken
FROM sized s JOIN cut c ON s.source IS NOT DISTINCT FROM c.source
LEFT JOIN edge e ON s.source IS NOT DISTINCT FROM e.source
"""
