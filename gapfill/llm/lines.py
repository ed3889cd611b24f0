"""Line deduplication by site-relative frequency.

A line is boilerplate on a host if the pages of the host that contain it, divided by the host's pages,
exceed a ratio; such lines are dropped from that host's pages. Pages with equal content count once on both
sides of the division, so that copies of a page do not turn its text into boilerplate, and a line must stand on at
least `least_pages` pages. Lines are compared without the white space at their ends; empty lines stay.

Counts travel as hashes and are combined before they are shuffled, so a host or a line with a third of all rows is spread over all
tasks. A host can have at most (lines a page / ratio) boilerplate lines, which is what a
page is compared with.

Defined results: a null text has no lines and stays null; a null host is a host of its own; a
page that occurs twice counts once but is cleaned in each of its rows; an empty table gives no rows; extra columns are
carried along.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gapfill.llm.common import broadcast_if_small, fresh, staged, table

RATIO = 0.02
LEAST_PAGES = 5
EDGE_SPACE = " \t\r\f\x0b"

#: Parts of a page that are no text, tags that end a line, and all other tags.
NO_TEXT = r"(?is)<!--.*?-->|<script\b.*?</script\s*>|<style\b.*?</style\s*>"
LINE_TAGS = r"(?i)</?(?:address|article|aside|blockquote|body|br|dd|div|dl|dt|fieldset|figure|footer|form|h[1-6]|head|header|hr|html|li|main|nav|ol|p|pre|section|table|tbody|td|tfoot|th|thead|title|tr|ul)\b[^>]*>"
ANY_TAG = r"<[^>]*>"
ENTITIES = (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&"))


def html_lines(html: Column) -> Column:
    """The text lines of a page, trimmed and without empty ones."""
    text = F.regexp_replace(html, NO_TEXT, "\n")
    text = F.regexp_replace(F.regexp_replace(text, LINE_TAGS, "\n"), ANY_TAG, "")
    for name, char in ENTITIES:
        text = F.replace(text, F.lit(name), F.lit(char))
    lines = F.transform(F.split(text, "\n"), lambda x: F.btrim(x, F.lit(EDGE_SPACE)))
    return F.filter(lines, lambda x: x != "")


def host_of(url: Column) -> Column:
    """The lower-case host of a URL, without user and port; null if there is none."""
    host = F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1)
    return F.lower(F.nullif(host, F.lit("")))


def boilerplate(pages: DataFrame, host: Column, lines: Column, content: Column, ratio: float = RATIO, least_pages: int = LEAST_PAGES) -> DataFrame:
    """host, dropped: for each host that has any, the hashes of its boilerplate lines (unique by host)."""
    rows = pages.select(host.alias("host"), F.xxhash64(content).alias("page"), F.array_distinct(F.transform(lines, lambda x: F.xxhash64(x))).alias("lines"))
    rows = rows.select("host", "page", F.explode("lines").alias("line")).distinct()
    per_line = rows.groupBy("host", "line").agg(F.count("*").alias("n")).filter(F.col("n") >= least_pages)
    per_host = pages.select(host.alias("host"), F.xxhash64(content).alias("page")).distinct().groupBy("host").agg(F.count("*").alias("pages"))
    per_host = per_host.withColumnRenamed("host", "of_host")
    found = per_line.join(per_host, F.col("host").eqNullSafe(F.col("of_host"))).filter(F.col("n") > F.lit(ratio) * F.col("pages"))
    return staged(found.groupBy("host").agg(F.collect_list("line").alias("dropped")), "line-boilerplate")


def with_dropped(pages: DataFrame, host: Column, drops: DataFrame, name: str) -> DataFrame:
    """`pages` with the array `name` of the hashes to drop (null if none)."""
    key = fresh(pages, "drop_host")
    drops = drops.select(F.col("host").alias(key), F.col("dropped").alias(name))
    side = broadcast_if_small(drops, drops.count())
    return pages.join(side, host.eqNullSafe(F.col(key)), "left").drop(key)


def keep_lines(lines: Column, dropped: Column, trim: bool) -> Column:
    key = (lambda x: F.xxhash64(F.btrim(x, F.lit(EDGE_SPACE)))) if trim else F.xxhash64
    return F.when(dropped.isNull(), lines).otherwise(F.filter(lines, lambda x: ~F.array_contains(dropped, key(x))))


def dedup_lines(docs: DataFrame, host_col: str = "source", text_col: str = "text", ratio: float = RATIO, least_pages: int = LEAST_PAGES) -> DataFrame:
    """`docs` with boilerplate lines taken out of `text_col`; all rows and columns stay."""
    text, host = F.col(f"`{text_col}`"), F.col(f"`{host_col}`")
    split = F.split(text, "\n")
    keys = F.filter(F.transform(split, lambda x: F.btrim(x, F.lit(EDGE_SPACE))), lambda x: x != "")
    drops = boilerplate(docs, host, keys, text, ratio, least_pages)
    name = fresh(docs, "dropped_lines")
    marked = with_dropped(docs, host, drops, name)
    kept = F.array_join(keep_lines(split, F.col(name), trim=True), "\n")
    new = F.when(F.col(name).isNull(), text).otherwise(kept)
    return marked.select(*[new.alias(c) if c == text_col else F.col(f"`{c}`") for c in docs.columns])


def dedup_page_lines(pages: DataFrame, ratio: float = RATIO, least_pages: int = LEAST_PAGES) -> DataFrame:
    """page_id, host, n_lines, n_dropped, kept_text for pages (page_id, url, html)."""
    html = F.col("html")
    rows = staged(pages.select("page_id", host_of(F.col("url")).alias("host"), html_lines(html).alias("lines"), F.xxhash64(html).alias("content")), "page-lines")
    drops = boilerplate(rows, F.col("host"), F.col("lines"), F.col("content"), ratio, least_pages)
    out = with_dropped(rows.select("page_id", "host", "lines"), F.col("host"), drops, "dropped")
    out = out.withColumn("kept", keep_lines(F.col("lines"), F.col("dropped"), trim=False))
    n, k = (F.greatest(F.coalesce(F.size(c), F.lit(0)), F.lit(0)).cast("long") for c in ("lines", "kept"))
    return out.select("page_id", "host", n.alias("n_lines"), (n - k).alias("n_dropped"), F.array_join("kept", "\n").alias("kept_text"))


def op1_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_page_lines(table(spark, sf_dir, "pages"))


def _sql_entities(expr: str) -> str:
    for name, char in ENTITIES:
        expr = f"replace({expr}, '{name}', '{char.replace(chr(39), chr(39) * 2)}')"
    return expr


OP1_SQL = rf"""
WITH p AS (
  SELECT row_number() OVER () AS row_id, page_id, html,
         nullif(lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)', 1)), '') AS host,
         list_filter(list_transform(string_split(
           {_sql_entities(f"regexp_replace(regexp_replace(regexp_replace(html, '{NO_TEXT}', chr(10), 'g'), '{LINE_TAGS}', chr(10), 'g'), '{ANY_TAG}', '', 'g')")},
           chr(10)), lambda x: trim(x, chr(32) || chr(9) || chr(13) || chr(12) || chr(11))), lambda x: x <> '') AS lines
  FROM pages),
l AS (SELECT DISTINCT host, html, unnest(lines) AS line FROM p),
n AS (SELECT host, count(DISTINCT html) + max((html IS NULL)::INT) AS pages FROM p GROUP BY host),
d AS (
  SELECT l.host, l.line FROM l JOIN n ON l.host IS NOT DISTINCT FROM n.host
  GROUP BY l.host, l.line, n.pages HAVING count(*) >= {LEAST_PAGES} AND count(*) > {RATIO} * n.pages),
g AS (SELECT host, list(line) AS dropped FROM d GROUP BY host),
k AS (
  SELECT p.*, CASE WHEN g.dropped IS NULL THEN lines
                   ELSE list_filter(lines, lambda x: NOT list_contains(g.dropped, x)) END AS kept
  FROM p LEFT JOIN g ON p.host IS NOT DISTINCT FROM g.host)
SELECT page_id, host, coalesce(len(lines), 0)::BIGINT AS n_lines,
       (coalesce(len(lines), 0) - coalesce(len(kept), 0))::BIGINT AS n_dropped,
       CASE WHEN html IS NULL THEN NULL ELSE coalesce(array_to_string(kept, chr(10)), '') END AS kept_text
FROM k
"""
