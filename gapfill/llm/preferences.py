"""Preference pairs from conversations: one prompt, two completions with their loss masks.

The longest common prefix of turns (equal role and text) of a chosen and a rejected conversation is rendered once as the prompt; what
follows in either is its completion. A mask lists the ranges (code points of the completion) that count for the loss: what the
assistant says, with the mark that ends its turn.

The query pairs conversations that begin with the same turn, two by two; the one in which the assistant says more is chosen
(ties: the smaller id). A conversation left alone is paired with itself, its last assistant turn cut to the first
half, or, if it has none, without its last turn. Ranks within a beginning are counted in buckets, so that one beginning shared by a third
of all conversations is ranked by many tasks. A conversation becomes one string and so has to fit into a row.

Defined results: turns are ordered by number (null first), then role and text; a null text is empty, a null role `unknown`; rows
without a conv_id form one conversation; repeated rows are repeated turns; conversations that are equal throughout give empty
completions; an empty table gives no rows; extra columns take no part.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapfill.llm.common import staged, table

TURN_OPEN, TURN_TEXT, TURN_CLOSE = "<|im_start|>", "\n", "<|im_end|>\n"
ASSISTANT = "assistant"
_TURNS = "array<struct<role: string, text: string>>"


def conversations_of(rows: DataFrame) -> DataFrame:
    """conv_id, turns: one row for each conversation."""
    turn = F.struct(F.col("turn").cast("long").alias("turn"), F.coalesce(F.col("role").cast("string"), F.lit("unknown")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    out = rows.groupBy(F.col("conv_id").cast("long").alias("conv_id")).agg(F.array_sort(F.collect_list(turn)).alias("turns"))
    return out.select("conv_id", F.transform("turns", lambda t: F.struct(t["role"].alias("role"), t["text"].alias("text"))).alias("turns"))


def common_turns(a: Column, b: Column) -> Column:
    """Number of turns that both begin with."""
    same = F.zip_with(a, b, lambda x, y: F.coalesce((x["role"] == y["role"]) & (x["text"] == y["text"]), F.lit(False)))
    first = F.array_position(same, False)
    return F.when(first > 0, first - 1).otherwise(F.size(same).cast("long")).cast("int")


def render(turns: Column) -> Column:
    return F.array_join(F.transform(turns, lambda t: F.concat(F.lit(TURN_OPEN), t["role"], F.lit(TURN_TEXT), t["text"], F.lit(TURN_CLOSE))), "")


def mask(turns: Column) -> Column:
    """start:end of what counts, comma-joined."""
    fixed = len(TURN_OPEN) + len(TURN_TEXT)

    def step(acc, t):
        begin = acc["at"] + fixed + F.length(t["role"])
        end = begin + F.length(t["text"]) + len(TURN_CLOSE)
        spans = F.when(t["role"] == ASSISTANT, F.concat(acc["out"], F.array(F.concat_ws(":", begin, end)))).otherwise(acc["out"])
        return F.struct(end.alias("at"), spans.alias("out"))

    empty = F.struct(F.lit(0).alias("at"), F.expr("cast(array() as array<string>)").alias("out"))
    return F.array_join(F.aggregate(turns, empty, step)["out"], ",")


def preference_rows(pairs: DataFrame) -> DataFrame:
    """Adds n_prompt_turns, prompt, chosen, rejected, chosen_mask, rejected_mask to rows with chosen_turns and rejected_turns."""
    n = common_turns(F.col("chosen_turns"), F.col("rejected_turns"))
    rest = lambda c: F.slice(c, F.col("n_prompt_turns") + 1, F.size(c))
    out = pairs.withColumn("n_prompt_turns", n)
    out = out.withColumn("prompt", render(F.slice("chosen_turns", F.lit(1), F.col("n_prompt_turns"))))
    for side in ("chosen", "rejected"):
        tail = F.when(F.size(f"{side}_turns") > F.col("n_prompt_turns"), rest(F.col(f"{side}_turns"))).otherwise(F.expr(f"cast(array() as {_TURNS})"))
        out = out.withColumn(side, render(tail)).withColumn(f"{side}_mask", mask(tail))
    return out.drop("chosen_turns", "rejected_turns")


def weakened(turns: Column) -> Column:
    """A conversation with its last assistant turn cut to the first half, or without its last turn."""
    said = F.transform(turns, lambda t, i: F.when(t["role"] == ASSISTANT, i))
    last = F.array_max(said)
    halved = F.transform(turns, lambda t, i: F.when(i == last, F.struct(t["role"].alias("role"), F.substr(t["text"], F.lit(1), F.floor(F.length(t["text"]) / 2).cast("int")).alias("text"))).otherwise(t))
    return F.when(last.isNull(), F.slice(turns, F.lit(1), F.greatest(F.size(turns) - 1, F.lit(0)))).otherwise(halved)


def paired(convs: DataFrame) -> DataFrame:
    """chosen_id, rejected_id, natural, chosen_turns, rejected_turns: every conversation once."""
    first = F.get("turns", F.lit(0))
    digest = F.md5(F.coalesce(F.col("conv_id").cast("string"), F.lit("")).cast("binary"))
    spoken = F.aggregate("turns", F.lit(0), lambda acc, t: acc + F.when(t["role"] == ASSISTANT, F.length(t["text"])).otherwise(0))
    rows = convs.select("conv_id", "turns", F.xxhash64(first["role"], first["text"]).alias("h1"), F.xxhash64(first["text"], first["role"], F.lit(1)).alias("h2"), F.substring(digest, 1, 2).alias("bucket"), spoken.alias("spoken"))
    rows = staged(rows, "preference-conversations")
    sums = rows.groupBy("h1", "h2", "bucket").agg(F.count("*").alias("n"))
    below = Window.partitionBy("h1", "h2").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select("h1", "h2", "bucket", F.coalesce(F.sum("n").over(below), F.lit(0)).alias("base"))
    inside = Window.partitionBy("h1", "h2", "bucket").orderBy("conv_id")
    rows = rows.withColumn("place", F.row_number().over(inside) - 1).join(sums, ["h1", "h2", "bucket"])
    rows = rows.withColumn("pair", F.floor((F.col("base") + F.col("place")) / 2))
    # at most two to a pair; the better one first
    order = F.struct((-F.col("spoken")).alias("less"), F.col("conv_id").isNull().alias("unnamed"), "conv_id", "turns")
    both = rows.groupBy("h1", "h2", "pair").agg(F.array_sort(F.collect_list(order)).alias("x"))
    a, b = F.get("x", F.lit(0)), F.get("x", F.lit(1))
    natural = F.size("x") == 2
    return both.select(
        a["conv_id"].alias("chosen_id"), F.when(natural, b["conv_id"]).otherwise(a["conv_id"]).alias("rejected_id"), natural.alias("natural"),
        a["turns"].alias("chosen_turns"), F.when(natural, b["turns"]).otherwise(weakened(a["turns"])).alias("rejected_turns"),
    )


def format_preferences(rows: DataFrame) -> DataFrame:
    return preference_rows(paired(conversations_of(rows)))


def op6_preference_formatting(spark: SparkSession, sf_dir: str) -> DataFrame:
    return format_preferences(table(spark, sf_dir, "conversations"))


def _sql_render(turns: str) -> str:
    return f"coalesce(array_to_string(list_transform({turns}, lambda t: '{TURN_OPEN}' || t.role || chr(10) || t.text || '<|im_end|>' || chr(10)), ''), '')"


def _sql_mask(turns: str) -> str:
    before = f"list_sum(list_transform({turns}[1:i], lambda u: {len(TURN_OPEN) + 1 + len(TURN_CLOSE)} + length(u.role) + length(u.text)))::BIGINT"
    return f"""coalesce(array_to_string(list_filter(list_transform({turns}, lambda t, i: CASE WHEN t.role = '{ASSISTANT}'
        THEN ({before} - length(t.text) - {len(TURN_CLOSE)})::BIGINT || ':' || {before} END), lambda s: s IS NOT NULL), ','), '')"""


OP6_SQL = f"""
WITH c AS (
  SELECT conv_id, list({{'role': coalesce(role, 'unknown'), 'text': coalesce(text, '')}} ORDER BY turn NULLS FIRST, coalesce(role, 'unknown'), coalesce(text, '')) AS turns
  FROM conversations GROUP BY conv_id),
r AS (
  SELECT *, coalesce(list_sum(list_transform(turns, lambda t: CASE WHEN t.role = '{ASSISTANT}' THEN length(t.text) ELSE 0 END)), 0) AS spoken,
         (row_number() OVER (PARTITION BY turns[1].role, turns[1].text ORDER BY md5(coalesce(conv_id::VARCHAR, ''))[1:2], conv_id NULLS FIRST) - 1) // 2 AS pair
  FROM c),
o AS (
  SELECT *, row_number() OVER w AS place, count(*) OVER (PARTITION BY turns[1].role, turns[1].text, pair) AS n
  FROM r WINDOW w AS (PARTITION BY turns[1].role, turns[1].text, pair ORDER BY spoken DESC, conv_id NULLS LAST)),
p AS (
  SELECT a.conv_id AS chosen_id, CASE WHEN a.n = 2 THEN b.conv_id ELSE a.conv_id END AS rejected_id, a.n = 2 AS "natural", a.turns AS ct, b.turns AS bt,
         list_max(list_transform(a.turns, lambda t, i: CASE WHEN t.role = '{ASSISTANT}' THEN i END)) AS last
  FROM o a LEFT JOIN o b ON a.turns[1] = b.turns[1] AND a.pair = b.pair AND b.place = 2 WHERE a.place = 1),
q AS (
  SELECT chosen_id, rejected_id, "natural", ct, CASE WHEN "natural" THEN bt WHEN last IS NULL THEN ct[1:len(ct) - 1]
    ELSE list_transform(ct, lambda t, i: CASE WHEN i = last THEN {{'role': t.role, 'text': t.text[1:length(t.text) // 2]}} ELSE t END) END AS rt FROM p),
m AS (
  SELECT *, coalesce(list_min(list_transform(range(1, greatest(len(ct), len(rt)) + 1), lambda i: CASE WHEN i > len(ct) OR i > len(rt) OR ct[i] <> rt[i] THEN i END)) - 1,
                     len(ct))::INT AS n FROM q),
s AS (SELECT *, ct[n + 1:] AS ctail, rt[n + 1:] AS rtail FROM m)
SELECT chosen_id, rejected_id, "natural", n AS n_prompt_turns, {_sql_render("ct[1:n]")} AS prompt,
       {_sql_render("ctail")} AS chosen, {_sql_mask("ctail")} AS chosen_mask, {_sql_render("rtail")} AS rejected, {_sql_mask("rtail")} AS rejected_mask
FROM s
"""
