import random

import duckdb
from pyspark.sql import functions as F

from gapfill.llm import preferences as p


def rows(seed=0):
    r = random.Random(seed)
    out = []
    for c in range(40):
        n = r.randint(1, 5)
        for k in range(n):
            out.append((c, k, r.choice(["user", "assistant", "system"]) if k else "user", r.choice(["", "é" * 3, "hello there", f"x{r.randint(0, 3)}"]) if k else f"start {r.randint(0, 9)}"))
    out += [x for x in out if x[0] == 5] + [(100, 0, None, None), (101, None, "user", "q"), (101, 1, "assistant", "abcdefg" * 9000), (None, 0, "user", "nobody"), (None, 1, "assistant", "odd")]
    out += [(200 + i, k, *t) for i in range(7) for k, t in enumerate([("user", "same"), ("assistant", "answer")])]
    return out


def test_equals_the_sql(spark, tmp_path):
    df = spark.createDataFrame(rows(), "conv_id long, turn long, role string, text string").selectExpr("*", "1 as turns", "'x' as prompt")
    df.coalesce(2).write.parquet(f"{tmp_path}/conversations.parquet")
    out = p.op6_preference_formatting(spark, str(tmp_path))
    names = sorted(out.columns)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW conversations AS SELECT * FROM '{tmp_path}/conversations.parquet/*.parquet'")
    want = con.execute(f"SELECT {', '.join(f'\"{n}\"' for n in names)} FROM ({p.OP6_SQL})").fetchall()
    got = [tuple(r[n] for n in names) for r in out.collect()]
    assert sorted(got, key=str) == sorted(want, key=str)
    assert any(r.natural for r in out.collect())
    assert p.format_preferences(df.limit(0)).collect() == []


def test_masks_cover_what_the_assistant_says(spark):
    turns = "array<struct<role: string, text: string>>"
    df = spark.createDataFrame([([("user", "a"), ("user", "b"), ("assistant", "good")], [("user", "a"), ("user", "b"), ("assistant", "bad"), ("user", "c"), ("assistant", "d")])], f"chosen_turns {turns}, rejected_turns {turns}")
    r = p.preference_rows(df).first()
    assert r.n_prompt_turns == 2 and r.prompt == "<|im_start|>user\na<|im_end|>\n<|im_start|>user\nb<|im_end|>\n"
    cut = lambda text, mask: [text[int(a) : int(b)] for a, b in (s.split(":") for s in mask.split(","))]
    assert cut(r.chosen, r.chosen_mask) == ["good<|im_end|>\n"] and cut(r.rejected, r.rejected_mask) == ["bad<|im_end|>\n", "d<|im_end|>\n"]


def test_every_conversation_is_used_once(spark):
    df = spark.createDataFrame(rows(3), "conv_id long, turn long, role string, text string")
    out = p.paired(p.conversations_of(df))
    ids = out.select(F.col("chosen_id").alias("i")).unionAll(out.filter("natural").select("rejected_id"))
    assert sorted((r.i for r in ids.collect()), key=str) == sorted({x[0] for x in rows(3)}, key=str)
