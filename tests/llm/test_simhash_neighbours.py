import random
import re

import numpy as np
import pytest
import xxhash

from gapfill.llm import components, neighbours, simhash


def slow_fingerprint(text):
    words = [re.sub(rb"[A-Z]", lambda m: m[0].lower(), w) for w in re.findall(rb"[^\x20\x09-\x0d]+", (text or "").encode())]
    shingles = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([b" ".join(words)] if words else [])
    hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def least(ids, near):
    label = list(range(len(ids)))
    changed = True
    while changed:
        changed = False
        for i in range(len(ids)):
            m = min(label[j] for j in np.flatnonzero(near[i]))
            if m < label[i]:
                label[i], changed = m, True
    group = {}
    for i, x in enumerate(ids):
        if x is not None:
            group[label[i]] = min(x, group.get(label[i], x))
    return [group.get(label[i]) for i in range(len(ids))]


def test_fingerprints():
    r = random.Random(2)
    for _ in range(200):
        text = "".join(r.choice("abAB \t\n\x0b\x1cÉ.") for _ in range(r.randint(0, 60)))
        assert simhash.fingerprint(text) == slow_fingerprint(text)
    assert simhash.fingerprint(None) == simhash.fingerprint(" \n") == 0
    assert simhash.fingerprint("a " * 100_000) == slow_fingerprint("a a a")


@pytest.mark.parametrize("at_once", [1_000_000, 2000])
def test_links_connect_all_pairs_within_the_radius(spark, at_once, monkeypatch):
    monkeypatch.setattr(simhash, "VARIANTS_AT_ONCE", at_once)
    monkeypatch.setattr(simhash, "ROWS_AT_ONCE", at_once)
    r = np.random.default_rng(1)
    prints = set()
    for base in r.integers(0, 2**63, 25).tolist():
        prints.add(base)
        for _ in range(14):
            x = base
            for bit in r.choice(64, int(r.integers(1, 6)), replace=False).tolist():
                x ^= 1 << bit
            prints.add(x)
    fp = np.array(sorted(prints), np.uint64)
    rows = [(int(i) if i % 17 else None, int(x)) for i, x in enumerate(fp.view(np.int64))]
    rows += [rows[4], rows[4]]
    df = spark.createDataFrame(rows, "doc_id long, fp long")
    got = sorted(((r.fp, r.doc_id, r.component_id) for r in simhash.group_fingerprints(df).collect()), key=str)
    bits = np.array([x for _, x in rows], np.int64).view(np.uint64)
    near = np.bitwise_count(bits[:, None] ^ bits[None, :]) <= 3
    want = least([i for i, _ in rows], near)
    assert got == sorted(((x, i, w) for (i, x), w in zip(rows, want, strict=True)), key=str)


def test_documents(spark, tmp_path):
    r = random.Random(8)
    text = lambda n: " ".join("".join(r.choice("abcdefgh") for _ in range(4)) for _ in range(n))
    long = text(900)
    rows = [(i, text(30)) for i in range(20)] + [(30, long), (31, long.upper()), (29, long + " tail"), (40, None), (41, ""), (42, " "), (None, long), (50, rows_text := text(9)), (50, rows_text)]
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as fp", "'x' as component_id", "2 as members")
    df.coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    out = simhash.op4_simhash_ball(spark, str(tmp_path)).collect()
    bits = [slow_fingerprint(t) for _, t in rows]
    near = np.array([[(a ^ b).bit_count() <= 3 for b in bits] for a in bits])
    want = sorted(((i, f"{b:016x}", w) for (i, _), b, w in zip(rows, bits, least([i for i, _ in rows], near), strict=True)), key=str)
    assert sorted(map(tuple, out), key=str) == want
    kept = simhash.keep_one_of_each(df)
    assert kept.columns == df.columns
    ids = sorted((x.doc_id for x in kept.collect()), key=str)
    assert ids == sorted([*range(20), 29, 40, 50, None], key=str)
    assert simhash.near_duplicates(df.limit(0)).collect() == [] and simhash.keep_one_of_each(df.limit(0)).collect() == []


def jaccard(a, b):
    sets = []
    for t in (a, b):
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    return 1.0 if not sets[0] | sets[1] else len(sets[0] & sets[1]) / len(sets[0] | sets[1])


def test_copies_go_and_others_stay(spark, monkeypatch):
    monkeypatch.setattr(simhash, "GROUP_PART", 4)
    r = random.Random(9)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(r.randint(2, 5)))
    base = [[word() for _ in range(r.randint(150, 400))] for _ in range(12)]
    rows = [(100 * k, " ".join(b)) for k, b in enumerate(base)]
    for k, b in enumerate(base):
        for v in range(1, 12):
            c = list(b)
            for _ in range(v % 4):
                c[r.randrange(len(c))] = word()
            rows.append((100 * k + v, " ".join(c)))
        half = b[: len(b) // 2] + [word() for _ in range(len(b) // 2)]
        rows.append((100 * k + 50, " ".join(half)))
    rows += [(5000, None), (5001, ""), (5002, "short one"), (5003, "Short  one"), (None, rows[0][1]), (0, rows[0][1])]
    r.shuffle(rows)
    df = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as id", "'x' as group", "2 as size")
    out = simhash.keep_distinct(df)
    assert out.columns == df.columns
    kept = sorted(((x.doc_id, x.text) for x in out.collect() if x.doc_id is not None), key=str)
    texts = dict(rows)
    family = {i: simhash.fingerprint_family(t, simhash.FAMILY) for i, t in kept}
    near = lambda a, b: any((x ^ y).bit_count() <= 3 for x, y in zip(family[a], family[b], strict=True))
    for i, (a, ta) in enumerate(kept):
        assert all(jaccard(ta, tb) < 0.8 or not near(a, b) for b, tb in kept[i + 1 :]), a
    gone = {i for i, _ in rows if i is not None} - {i for i, _ in kept}
    assert all(max(jaccard(texts[i], t) for _, t in kept) >= 0.8 for i in gone)
    assert {100 * k for k in range(12)} | {100 * k + 50 for k in range(12)} <= {i for i, _ in kept} and 26 <= len(kept) < 60
    assert sum(x.doc_id is None for x in out.collect()) == 1
    assert simhash.keep_distinct(df.limit(0)).collect() == []


def first_of_each(rows):
    """Ids that stay when texts are taken in the order of their ids."""
    kept = []
    for i, t in sorted(rows):
        if all(jaccard(t, u) < 0.8 for _, u in kept):
            kept.append((i, t))
    return [i for i, _ in kept]


@pytest.mark.parametrize("part", [3, 500])
def test_what_stays_does_not_depend_on_group_sizes(spark, monkeypatch, part):
    monkeypatch.setattr(simhash, "GROUP_PART", part)
    r = random.Random(12)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(6))
    rows = []
    for k in range(4):  # each text follows from the last one, so that links form chains
        t = [word() for _ in range(120)]
        for v in range(15):
            rows.append((100 * k + v, " ".join(t)))
            t[r.randrange(8 * (v % 15), 8 * (v % 15) + 8)] = word()
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = first_of_each(rows)
    assert 8 <= len(want) < 40
    assert sorted(x.doc_id for x in simhash.keep_distinct(df.repartition(3)).collect()) == want


def test_pairs_near_the_threshold_are_found(spark):
    r = random.Random(13)
    word = lambda: "".join(r.choice("abcdefghij") for _ in range(6))
    rows, missed = [], 0
    for k in range(120):
        a = [word() for _ in range(200)]
        b = list(a)
        for at in r.sample(range(200), 1 + k % 4):
            b[at] = word()
        rows += [(2 * k, " ".join(a)), (2 * k + 1, " ".join(b))]
        missed += not any((x ^ y).bit_count() <= 3 for x, y in zip(*(simhash.fingerprint_family(t, simhash.FAMILY) for _, t in rows[-2:]), strict=True)) and jaccard(rows[-2][1], rows[-1][1]) >= 0.8
    assert missed > 10  # pairs that no fingerprint links
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(x.doc_id for x in simhash.keep_distinct(df).collect()) == first_of_each(rows)


def test_bands_miss_hardly_any_pair():
    r = np.random.default_rng(14)
    for n in (9, 90, 900):
        for _ in range(300):
            both = r.integers(0, 2**64, 8 * n // 9, dtype=np.uint64)
            a, b = (np.r_[both, r.integers(0, 2**64, n // 9, dtype=np.uint64)] for _ in range(2))
            assert (simhash.band_keys(a) == simhash.band_keys(b)).any()


def test_components_of_long_chains_and_stars(spark, monkeypatch):
    monkeypatch.setattr(components, "FOREST_NODES", 50)
    monkeypatch.setattr(components, "MOST_HOT_NODES", 10)
    chain = [(i, i + 1) for i in range(0, 200)]
    star = [(1000, 1000 + i) for i in range(1, 150)]
    rows = chain + star + [(5000, 5001), (5001, 5000), (7, 7)]
    random.Random(0).shuffle(rows)
    got = {r.node: r.root for r in components.components(spark.createDataFrame(rows, "a long, b long").repartition(6)).collect()}
    assert got == {**{i: 0 for i in range(201)}, **{1000 + i: 1000 for i in range(150)}, 5000: 5000, 5001: 5000}


def test_nearest_equals_brute_force(spark, monkeypatch, tmp_path):
    for name, n in (("QUERY_BLOCK", 7), ("CANDIDATE_BLOCK", 90), ("SUB_QUERIES", 3), ("SUB_CANDIDATES", 20)):
        monkeypatch.setattr(neighbours, name, n)
    r = np.random.default_rng(3)
    v = r.normal(size=(400, 8)).astype(np.float32)
    v[50:90] = v[50]  # ties
    v[90] = -v[91]
    rows = [(i, x.tolist()) for i, x in enumerate(v)] + [(401, None), (402, []), (403, [0.0] * 8), (404, [1.0] * 7 + [float("nan")]), (405, [1.0] * 7 + [float("inf")]), (420, [None] * 8), (None, v[0].tolist()), (440, [1.0, 2.0]), (441, [3.0, 1.0]), (60, v[60].tolist())]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").selectExpr("*", "1 as score", "'x' as id")
    df.coalesce(2).write.parquet(f"{tmp_path}/embeddings.parquet")
    got = sorted((x.query_id, x.rank, x.vec_id, x.score) for x in neighbours.op5_block_matrix_ann(spark, str(tmp_path)).collect())
    d = v.astype(np.float64)
    want = []
    for q in range(0, 400, 20):
        best = sorted((-float(np.einsum("i,i->", d[q], d[j])), j) for j in range(400) if j != q)[:20]
        want += [(q, k, j, -s) for k, (s, j) in enumerate(best, 1)]
    want.append((440, 1, 441, 5.0))
    assert [x[:3] for x in got] == sorted(x[:3] for x in want)
    assert np.allclose([x[3] for x in got], [x[3] for x in sorted(want)], rtol=1e-14)
    assert neighbours.nearest(df.limit(0)).collect() == []
