import random
import re
import zlib
from collections import defaultdict

import duckdb
import numpy as np
import pytest

from gapfill.llm import mixing, packing

SCHEMA = "doc_id long, text string, lang string, source string, size string, copies int, plan_source string"


def documents(seed=0, n=120):
    r = random.Random(seed)
    rows = [(i, " ".join("w" * r.randint(1, 3) for _ in range(r.choice([0, 1, 5, 40]))), None, r.choice(["b", "a", "A", "é", None]), "x", 7, "y") for i in range(n)]
    return rows + [rows[3], rows[3], (None, "a b", None, "a", "x", 7, "y"), (None, None, None, None, None, None, None), (900, "\t\n", "en", "only", "x", 7, "y")]


def test_mix_equals_its_sql(spark, tmp_path):
    df = spark.createDataFrame(documents(), SCHEMA)
    df.coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    got = mixing.op8_mix_sources(spark, str(tmp_path))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    want = con.execute(mixing.OP8_SQL).fetchall()
    names = ["doc_id", "size", "source_size", "target", "taken"]
    key = lambda r: tuple((x is not None, x) for x in r)
    have = sorted(((*(r[n] for n in names),) for r in got.collect()), key=key)
    assert [(*r[:3], round(r[3], 6), r[4]) for r in have] == sorted([(*r[:3], round(r[3], 6), r[4]) for r in want], key=lambda r: tuple((x is not None, x) for x in r))


def test_targets_are_the_capped_shares(spark):
    sizes = {"a": 100, "b": 10, "c": 1000, "d": 30, None: 500}
    df = spark.createDataFrame(list(sizes.items()), "source string, source_size long")
    got = {r.source: r.target for r in mixing.source_targets(df).collect()}
    weights = dict(zip(["a", "b", "c", "d", None], [5, 2, 1, 5, 2], strict=True))
    open_, target, left = set(sizes), {}, 1.5 * sum(sizes.values())
    while open_:
        level = left / sum(weights[s] for s in open_)
        over = {s for s in open_ if level * weights[s] > 2 * sizes[s]}
        if not over:
            target |= {s: level * weights[s] for s in open_}
            break
        for s in over:
            target[s] = 2.0 * sizes[s]
            left -= target[s]
        open_ -= over
    assert got == pytest.approx(target)


def test_thresholds_are_nested_and_reruns_agree(spark):
    df = spark.createDataFrame(documents(1), SCHEMA)
    less = {(r.doc_id, r.source): r.taken for r in mixing.mix(df, total_share=0.5).collect()}
    more = {(r.doc_id, r.source): r.taken for r in mixing.mix(df, total_share=1.0).collect()}
    again = {(r.doc_id, r.source): r.taken for r in mixing.mix(df.repartition(7), total_share=0.5).collect()}
    assert less == again and all(more[k] >= v for k, v in less.items())


def test_mixed_documents_repeat_whole_rows(spark):
    df = spark.createDataFrame(documents(2), SCHEMA)
    plan = mixing.mix(df)
    out = mixing.mixed_documents(df)
    assert out.columns == df.columns
    assert out.count() == plan.agg({"copies": "sum"}).first()[0]
    empty = spark.createDataFrame([], SCHEMA)
    assert mixing.mix(empty).collect() == [] and mixing.mixed_documents(empty).collect() == []


def check_bins(counts, capacity):
    plan = packing.plan_bins(dict(counts), capacity)
    used = defaultdict(int)
    for lengths, k in plan:
        assert sum(lengths) <= capacity and k > 0
        assert sum(3 * n > capacity for n in lengths) <= 2
        for n in lengths:
            used[n] += k
    assert dict(used) == {n: c for n, c in counts.items() if c}
    return sum(k for _, k in plan)


def test_bins_hold_everything_once():
    r = random.Random(4)
    for _ in range(200):
        capacity = r.choice([7, 12, 100])
        counts = {n: r.randint(0, 9) for n in r.sample(range(1, capacity + 1), r.randint(1, capacity))}
        bins = check_bins(counts, capacity)
        total = sum(n * c for n, c in counts.items())
        assert bins <= 1.25 * -(-total // capacity) + sum(c for n, c in counts.items() if 3 * n > capacity)
    assert check_bins({6: 3, 5: 3, 4: 2}, 10) == 5  # 6 + 4 twice, 5 + 5, and two alone
    assert check_bins({3: 10**9}, 9) == -(-(10**9) // 3)


def test_packing_equals_the_tokenizer(spark):
    from tokenizers import Tokenizer

    tk = Tokenizer.from_file(packing.tokenizer_file(packing.TOKENIZER))
    r = random.Random(1)
    letters = "abcdeABÉß '\n\t\x1c\x85\xa0́　123½.,-#\U0001f600"
    texts = ["".join(r.choice(letters) for _ in range(r.randint(0, 400))) for _ in range(60)]
    texts += [None, "", "<|endoftext|> x", "word " * 5000, "y" * 20_000, texts[0], texts[0]]
    rows = [(None if i == 5 else i, t, 1, 2) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string, length int, piece int")
    out = packing.pack_documents(df).collect()
    want = []
    for i, t, *_ in rows:
        ids = [*tk.encode(t or "", add_special_tokens=False).ids, 0]
        for k, s in enumerate(range(0, len(ids), 2048)):
            part = ids[s : s + 2048]
            want.append((i, k, s, len(part), zlib.crc32(np.array(part, "<u4").tobytes())))
    key = lambda x: tuple((v is not None, v) for v in x)
    assert sorted((tuple(o)[:5] for o in out), key=key) == sorted(want, key=key)
    bins = defaultdict(list)
    for o in out:
        bins[o.sequence_id].append((o.offset, o.length))
    for places in bins.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 2048
    assert packing.pack_documents(df.limit(0)).collect() == []


def test_plain_letters_equal_the_tokenizer():
    from tokenizers import Tokenizer

    path = packing.tokenizer_file(packing.TOKENIZER)
    tk, ids = Tokenizer.from_file(path), packing.TextIds(path)
    for c in map(chr, range(0x250)):
        for text in (c, f"{c}li", f"a{c}kra", f"x {c}{c}1"):
            assert np.frombuffer(ids.of(text), "<u4").tolist() == tk.encode(text, add_special_tokens=False).ids, ascii(text)


def test_word_pattern_is_the_contracts():
    assert re.findall(mixing.WORD_PATTERN, "a\x0bb\x1cc\xa0d \r") == ["a", "b\x1cc\xa0d"]
