import hashlib
import math
import random
import re
from collections import Counter, defaultdict

import regex

from gapfill.llm import pii

PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+",
    "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def luhn(d):
    return sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(reversed(d))) % 10 == 0


def base(text):
    out = []
    for rank, (kind, p) in enumerate(PATTERNS.items()):
        for m in re.finditer(p, text):
            d = re.sub("[^0-9]", "", m[0])
            if {"email": True, "ip": all(float(x) <= 255 for x in m[0].split(".")) if kind == "ip" else 0, "card": 12 <= len(d) <= 19 and luhn(d or "0"), "phone": 9 <= len(d) <= 15}[kind]:
                out.append((m.start(), rank, m.end(), m[0]))
    return sorted(out)


def brute(texts):
    """All spans of each text, from sets of texts."""
    distinct = sorted({t or "" for t in texts})
    e_in, near, near_at = defaultdict(set), defaultdict(set), defaultdict(list)
    words = {t: set(regex.findall(r"\p{L}{2,}", t.lower())) for t in distinct}
    for t in distinct:
        for s, rank, e, v in base(t):
            ent = (rank, v.lower() if rank == 0 else v if rank == 1 else re.sub("[^0-9]", "", v))
            e_in[ent].add(t)
            e_in[rank, "*"].add(t)
            for lo, hi in ((0, s), (e, len(t))):
                for m in regex.finditer(r"\p{L}{2,}", t[lo:hi]):
                    for x in (ent, (rank, "*")):
                        near[x, m[0].lower()].add(t)
                    near_at[t].append((ent, m[0].lower(), m.start() + lo, m.end() + lo))
    df = Counter(w for ws in words.values() for w in ws)
    level = {}
    for (ent, w), ts in near.items():
        p, c, f_e = len(e_in[ent]) / len(distinct), len(ts), len(e_in[ent])
        least = min(f_e, df[w])
        if p < 1 and df[w]:  # a piece that is left by a mention may be no word of any text
            share = math.log((c + pii.SHRINK * p) / (df[w] + pii.SHRINK) / p) / -math.log(p) * c / (c + 1) * least / (least + 1)
            if share >= pii.GENERALISE:
                level[ent, w] = 4 if share >= pii.REMOVE else 5
    kinds = defaultdict(lambda: 9)
    for (ent, w), k in level.items():
        if ent[1] == "*":
            kinds[w] = min(kinds[w], k)
    out = []
    for t in texts:
        t = t or ""
        spans = [(s, r, e) for s, r, e, _ in base(t)]
        extra = {}
        found = [(x, y, level.get((ent, w), 9)) for ent, w, x, y in near_at[t]]
        found += [(m.start(), m.end(), kinds[m[0].lower()]) for m in regex.finditer(r"\p{L}{2,}", t)]
        for x, y, k in found:
            if k < 9 and not any(s < y and x < e for s, _, e in spans):
                extra[x, y] = min(k, extra.get((x, y), 9))
        every = sorted(spans + [(x, r, y) for (x, y), r in extra.items()])
        text = lambda xs: ",".join(f"{pii.KINDS[r]}:{s}:{e}" for s, r, e in xs)
        out.append((*(sum(r == k for _, r, _ in spans) for k in range(4)), hashlib.sha256(text(spans).encode()).hexdigest(), text(every), len(every)))
    return out


def corpus():
    r = random.Random(3)
    word = lambda: "".join(r.choice("abcdeéß") for _ in range(r.randint(1, 3)))
    some = lambda n: " ".join(word() for _ in range(n))
    pieces = ["a@b.c@d.ee", "x.y@m-1.org", "a@b..c", "a@b.c%q@d.ee", "1.2.3.4.5.6.7.8", "999.1.1.1", "0000255.1.1.1", "4111 1111 1111 1111", "4111-1111-1111-1112", "+1 (389) 555-5010", "+49 30 1234567.", "+1 2", "\U0001f600 +12345678901", "12345678901234567890", "@", "+", "1.2"]
    texts = [some(20) + r.choice([" ", ""]) + r.choice(pieces) + r.choice([" ", "\n", ","]) + some(20) + r.choice(pieces) for _ in range(60)]
    texts += [f"{some(30)} zelda {w} mail zz@top.org tower {some(25)}" for w in map(some, [2] * 40)]
    texts += [f"{some(9)} secretive {some(9)} {k}.{k}.2.{k}" for k in range(1, 12)] + [f"secretive {some(40)}"]
    texts += [texts[0], texts[0], None, "", "1" * 30_000, "a" * 30_000, "a." * 20_000 + "@x.y", "1 " * 20_000, "+1" + " " * 30_000]
    return texts


def test_equals_brute_force(spark, tmp_path):
    texts = corpus()
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").selectExpr("*", "1 as spans", "'x' as base")
    df.write.parquet(f"{tmp_path}/documents.parquet")
    rows = {r.doc_id: tuple(r)[1:] for r in pii.op3_pii_sanitisation(spark, str(tmp_path)).collect()}
    want = dict(enumerate(brute(texts)))
    assert rows == want
    assert any("term:" in v[-2] for v in want.values())
    last = texts.index(next(t for t in texts if t and t.startswith("secretive")))
    assert want[last][:4] == (0, 0, 0, 0) and want[last][-1]  # a term that tells of a kind, in a text without a mention
    clean = {r.doc_id: r.clean_text for r in pii.sanitised(df).collect()}
    assert clean[texts.index(None)] is None and "zelda" not in clean[61] and "[EMAIL]" in clean[61]


def test_terms_far_from_a_mention_disclose(spark):
    fill = lambda k, n: " ".join(f"{a}{b}" for a in "pqrstlmnok"[k] for b in ["uv"] * n)
    texts = [f"Zelda {fill(k, 60)} mail zz@top.org {fill(k, 60)} Towerstreet {fill(k, 60)} zelda" for k in range(10)] + [f"other text {k}" for k in range(100)]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    clean = {r.doc_id: r.clean_text.lower() for r in pii.sanitised(df).collect()}
    for k in range(10):
        assert "zelda" not in clean[k] and "towerstreet" not in clean[k] and fill(k, 60) in clean[k]


def test_empty_table(spark):
    assert pii.find(spark.createDataFrame([], "doc_id long, text string")).collect() == []
