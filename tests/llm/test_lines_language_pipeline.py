import random
import zlib
from collections import Counter, defaultdict

import duckdb
import pytest

import corpus_pipeline
from gapfill.llm import language, lines


def brute_lines(rows, ratio, least):
    pages, on = defaultdict(set), defaultdict(set)
    split = lambda t: [x.strip(lines.EDGE_SPACE) for x in t.split("\n")] if t is not None else []
    for _, text, host in rows:
        pages[host].add(text)
        for x in split(text):
            if x:
                on[host, x].add(text)
    bad = {k for k, v in on.items() if len(v) >= least and len(v) > ratio * len(pages[k[0]])}
    return [None if t is None else "\n".join(x for x in t.split("\n") if (h, x.strip(lines.EDGE_SPACE)) not in bad) for _, t, h in rows]


def test_document_lines_equal_brute_force(spark):
    r = random.Random(6)
    common = ["All rights reserved.", "menu", "  menu\t", "é"]
    rows = []
    for i in range(150):
        host = r.choice(["a", "a", "b", None])
        body = [f"line {r.randint(0, 400)}" for _ in range(r.randint(0, 5))] + r.sample(common, r.randint(0, 3)) + [""] * r.randint(0, 2)
        r.shuffle(body)
        rows.append((i, "\n".join(body), host))
    rows += [rows[0]] * 30 + [(500, None, "a"), (501, "", None), (None, "menu\nx", "a"), (502, "z\n" * 50_000, "b")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").selectExpr("*", "1 as host", "'q' as dropped", "2 as line")
    out = lines.dedup_lines(df, ratio=0.1, least_pages=3)
    assert out.columns == df.columns
    want = brute_lines(rows, 0.1, 3)
    assert Counter(x.text for x in out.collect()) == Counter(want)
    assert any(w != t for (_, t, _), w in zip(rows, want, strict=True))
    assert lines.dedup_lines(df.limit(0)).collect() == []


def test_page_lines_equal_the_sql(spark, tmp_path):
    r = random.Random(7)
    rows = []
    for i in range(80):
        nav = "<ul>" + "".join(f"<li><a href='/{k}'>item {k}</a></li>" for k in range(3)) + "</ul>"
        body = f"<p>text <b>{r.randint(0, 50)}</b> &amp; more<br>second &lt;{i}&gt;</p><!-- a\nb --><script>x = '<p>';</script>"
        rows.append((i, r.choice(["http://A.example.com/x", "https://u@b.org:80/y?z", "ftp://c", None, "nonsense"]), nav + body))
    rows += [(90, "http://a.example.com", None), (91, None, ""), (None, "http://a.example.com/", "<p>item 1"), rows[0]]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").selectExpr("*", "1 as host", "'x' as lines")
    df.coalesce(1).write.parquet(f"{tmp_path}/pages.parquet")
    got = lines.op1_line_dedup(spark, str(tmp_path)).collect()
    con = duckdb.connect()
    con.execute(f"CREATE VIEW pages AS SELECT * FROM '{tmp_path}/pages.parquet/*.parquet'")
    names = ["page_id", "host", "n_lines", "n_dropped", "kept_text"]
    want = con.execute(f"SELECT {', '.join(names)} FROM ({lines.OP1_SQL})").fetchall()
    assert sorted((tuple(x[n] for n in names) for x in got), key=str) == sorted(want, key=str)
    assert sum(x.n_dropped for x in got) > 100


LEXICON = {"aa": "la le ta te na".split(), "bb": "oxu uxo xoo ouu".split(), "cc": "éçà çé àé".split()}


def labelled(n, seed=0):
    r = random.Random(seed)
    return [(i, " ".join(r.choice(LEXICON[lang]) for _ in range(r.randint(5, 200))), lang, "s") for i in range(n) for lang in [r.choice(list(LEXICON))]]


def test_held_out_languages_are_told(spark):
    rows = labelled(600) + [(1000, None, "aa", "s"), (1001, "123 !?", "bb", "s"), (1002, "", "cc", "s"), (None, "la le ta", "aa", "s"), (1003, "la " * 40_000, None, "s")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").selectExpr("*", "1 as score", "'x' as held_out")
    net = language.fit(df)
    out = {x.doc_id: x for x in language.predict(df, net).collect()}
    for i, _, lang, _ in rows[:600]:
        assert out[i].held_out == (zlib.crc32(str(i).encode()) % 3 == 1)
    test = [i for i, *_ in rows[:600] if out[i].held_out]
    right = sum(out[i].lang_pred == rows[i][2] for i in test)
    assert right / len(test) > 0.97
    assert {out[i].lang_pred for i in (1000, 1001, 1002)} == {"und"} and out[1000].score == 0
    assert out[1003].lang_pred == "aa" and all(0 <= x.score <= 1 for x in out.values())
    assert out[None].held_out is False
    again = language.fit(df.repartition(5))
    assert all((a == b).all() for a, b in zip(net.taps, again.taps, strict=True))
    kept = language.identified(df, net, 0.5)
    assert kept.columns == df.columns and {x.doc_id for x in kept.collect()} >= {i for i in range(600) if out[i].score >= 0.5}
    assert language.predict(df.limit(0), net).collect() == []


def test_nothing_to_learn_from(spark):
    df = spark.createDataFrame([(0, "some text", None)], "doc_id long, text string, lang string")
    assert language.fit(df) is None
    assert [x.lang_pred for x in language.predict(df, None).collect()] == ["und"]


def test_every_label_is_learned(spark):
    rows = [(3 * i, f"text {i}", f"l{i:03d}") for i in range(400)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    learned = {x for i, _, x in rows if zlib.crc32(str(i).encode()) % 3 != 1}
    assert len(learned) > 200 and set(language.fit(df).languages) == learned


def test_windows_do_not_depend_on_the_batch():
    net = language.train([b"la le", b"oxu uxo"] * 8, ["aa", "bb"] * 8)
    s = language.Scorer(net)
    texts = ["la le na " * 90, "x", None, "uxo " * 700]
    assert s.texts(texts) == [s.texts([t])[0] for t in texts]


def test_pipeline_stages(spark, tmp_path):
    """Each stage on what its predecessor kept, against what that stage has to do."""
    r = random.Random(11)
    rows = [(i, t + f"\n{r.randint(0, 10**9)} {t[:40]}\nboilerplate", lang, r.choice("ab")) for i, t, lang, _ in labelled(160, 3)]
    rows += [(300 + k, rows[k][1], rows[k][2], rows[k][3]) for k in range(20)] + [(400, None, None, None), (401, "!!", None, "a"), (None, "la le ta ne", "aa", "a")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").selectExpr("*", "cast(length(text) as long) as n_chars")
    df.coalesce(2).write.parquet(f"{tmp_path}/documents.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    columns, seen = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, str(tmp_path))
        out.write.parquet(f"{tmp_path}/{name}")
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        seen[name] = docs.collect()
        if name != "pack":
            assert docs.columns == columns
    ids = lambda n: Counter(x.doc_id for x in seen[n])
    assert set(ids("language_id")) == {i for i, *_ in rows} - {400, 401}
    assert ids("line_dedup") == ids("language_id") and not any("boilerplate" in x.text for x in seen["line_dedup"] if x.source in "ab" and x.doc_id is not None)
    assert not set(ids("near_dedup")) & set(range(300, 320)) and set(ids("near_dedup")) <= set(ids("line_dedup"))
    assert max(ids("mix_sources").values()) <= 2
    assert {x.doc_id for x in seen["pack"]} == set(ids("mix_sources"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == len(seen["pack"])


def test_pipeline_carries_clashing_columns_nulls_and_repeated_rows(spark, tmp_path):
    r = random.Random(4)
    base = labelled(60, 5)
    rows = [(i, t, lang, r.choice(["a", "b", None])) for i, t, lang, _ in base]
    rows += [rows[3], rows[3], (500, None, None, None), (501, "", "aa", "a"), (None, "la le ta ne", None, None), (502, "la le " * 30_000, None, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    df = df.selectExpr("*", "1 as score", "'x' as place", "2 as size", "3 as copies", "4 as `_near_group`", "5 as `_mix_id`", "6 as key", "'y' as `host`", "7 as piece")
    df.write.parquet(f"{tmp_path}/documents.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, str(tmp_path))
        if name != "pack":
            assert out.columns == docs.columns
        out.write.parquet(f"{tmp_path}/{name}")
        docs = spark.read.parquet(f"{tmp_path}/{name}")
        ids = Counter(x.doc_id for x in docs.select("doc_id").collect())
        assert 502 in ids and 500 not in ids and 501 not in ids
        if name == "near_dedup":
            assert ids[3] == 1 and ids[None] == 1
        if name != "pack":
            assert {(x.score, x.place, x._near_group, x._mix_id) for x in docs.collect()} == {(1, "x", 4, 5)}


def test_pipeline_on_an_empty_table(spark, tmp_path):
    spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).collect() == []


@pytest.mark.parametrize("n", [0, 1])
def test_registered_names(n):
    from gapfill.llm.queries import QUERIES, SQL

    assert set(SQL) <= set(QUERIES) and all(k.startswith("op") for k in QUERIES)
