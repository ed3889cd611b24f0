import hashlib
import random
import re
from collections import Counter

from gapfill.llm import repeats


def brute(texts, depth):
    seen = Counter(t[i : i + depth] for t in texts for i in range(len(t) - depth + 1))
    out = []
    for t in texts:
        gone = bytearray(len(t))
        for i in range(len(t) - depth + 1):
            if seen[t[i : i + depth]] > 1:
                gone[i : i + depth] = b"\1" * depth
        kept = bytes(c for c, g in zip(t, gone, strict=True) if not g)
        spans = sum(1 for i, g in enumerate(gone) if g and (i == 0 or not gone[i - 1]))
        out.append((len(t), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return out


def brute_words(texts, depth):
    """How many words of each text lie in a sequence of `depth` words that begins at more than one place."""
    words = [re.findall(rb"[^\x20\x09-\x0D]+", t) for t in texts]
    seen = Counter(tuple(w[i : i + depth]) for w in words for i in range(len(w) - depth + 1))
    return [len({k for i in range(len(w) - depth + 1) if seen[tuple(w[i : i + depth])] > 1 for k in range(i, i + depth)}) for w in words]


def corpus(seed, depth):
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abé ") for _ in range(r.randint(1, 9)))
    text = lambda n: "".join(word() for _ in range(n))
    passage = text(depth)
    out = [text(r.randint(0, depth // 2)) for _ in range(6)]
    for k in range(10):
        a, b = sorted((r.randint(0, len(passage)), r.randint(0, len(passage))))
        out.append(text(20) + passage[a:b] + text(20))
    out += [out[8], out[8], "ab" * depth, "x" * (3 * depth), "x" * (depth - 1), "x" * depth, "", None]
    same = [word().strip() + str(k) for k in range(9)]
    out += [" ".join(same), "\n".join(same)]
    edited = list(out[9])
    for _ in range(3):
        edited[r.randrange(len(edited))] = "Q"
    return [*out, "".join(edited)]


def test_equals_brute_force(spark, monkeypatch):
    depth, gram = 40, 20
    monkeypatch.setattr(repeats, "SEGMENT", 150)
    for seed in range(2):
        texts = corpus(seed, depth)
        df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").selectExpr("*", "'x' as t1", "1 as spans")
        got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256, r.n_passage_words) for r in repeats.remove_repeats(df, depth, gram, 7, 3).collect()}
        data = [(t or "").encode() for t in texts]
        want = [(*a, b) for a, b in zip(brute(data, depth), brute_words(data, 7), strict=True)]
        assert got == dict(enumerate(want))
        assert any(w[1] for w in want) and any(w[4] for w in want)
        assert any(w[4] and not w[1] for w in want)  # other white space, or too few bytes


def test_one_passage_in_a_third_of_all_documents(spark):
    r = random.Random(5)
    text = lambda n: " ".join("".join(r.choice("abcdefgh") for _ in range(r.randint(2, 9))) for _ in range(n))
    passage, short = text(90), text(55)
    texts = [f"{text(60)} {passage if k % 3 == 0 else short if k % 3 == 1 else text(70)} {text(30)}" for k in range(90)]
    got = {x.doc_id: x for x in repeats.remove_repeats(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    data = [t.encode() for t in texts]
    want = [(*a, b) for a, b in zip(brute(data, 400), brute_words(data, 50), strict=True)]
    assert {k: (x.n_bytes, x.n_removed, x.n_spans, x.kept_sha256, x.n_passage_words) for k, x in got.items()} == dict(enumerate(want))
    assert all((x.n_passage_words > 0) == (k % 3 < 2) and (x.n_removed > 0) == (k % 3 == 0) for k, x in got.items())


def test_words_do_not_depend_on_segments(monkeypatch):
    r, words = random.Random(2), repeats.Words()
    for _ in range(100):
        data = bytes(r.choice(b"ab  \n\xc3") for _ in range(r.randint(0, 60)))
        monkeypatch.setattr(repeats, "SEGMENT", 1000)
        whole = [x.tolist() for x in words.of(data)]
        monkeypatch.setattr(repeats, "SEGMENT", r.randint(1, 9))
        assert [x.tolist() for x in words.of(data)] == whole
        assert whole[1] == [m.end() for m in re.finditer(rb"[^\x20\x09-\x0D]+", data)]


def test_empty_table(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert repeats.remove_repeats(df).collect() == []
