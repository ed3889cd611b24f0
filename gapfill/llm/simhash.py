"""SimHash near-duplicates by meet-in-the-middle ball hashing.

Two 64-bit fingerprints within distance 3 have a common variant that lies within 1 of one and within 2 of the
other. Three facts keep the balls small. Fingerprints at an odd distance differ in the
parity of their bits, so only odd ones need variants with two flips. Of three differing bits two lie in the same
half, so those two flips need only be tried within a half. And all variants flipped in one half agree in the other, so they
travel as one row under that other half and are unfolded where they meet: 66 rows a
fingerprint instead of 2,081.

Where variants collide, a star of links from one fingerprint that lies within 1 of the variant joins all others
there: each such link is within the radius, and the stars connect whatever all pairs would.
Fingerprints are distinct before they are hashed, so copies add nothing; groups of any size are linked
in bounded memory.

Defined results: a null text, or one without words, has fingerprint zero; a null doc_id never names a
component that has another id; repeated rows stay separate rows; extra columns take no part.
"""

from __future__ import annotations

from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gapfill.llm.common import fresh, join_hot_safe, map_in_arrow, release, staged, table
from gapfill.llm.components import components

WORDS = 3
HASH_SEED = 42
RADIUS = 3
#: Variants that are unfolded at once, and rows that are read before groups are closed.
VARIANTS_AT_ONCE = 1_000_000
ROWS_UNFOLDED = 1000
ROWS_AT_ONCE = 100_000


def shingle_hashes(text: str | None, words: int = WORDS) -> np.ndarray:
    """XXH64 of every word shingle, repeats included."""
    import xxhash

    parts = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return np.empty(0, np.uint64)
    joined = b" ".join(parts)
    if len(parts) < words:
        return np.array([xxhash.xxh64_intdigest(joined, HASH_SEED)], np.uint64)
    ends = np.cumsum([len(p) + 1 for p in parts])
    starts = [0, *ends[: len(parts) - words].tolist()]
    digest = xxhash.xxh64_intdigest
    return np.array([digest(joined[a:b], HASH_SEED) for a, b in zip(starts, (ends[words - 1 :] - 1).tolist(), strict=True)], np.uint64)


def majority(hashes: np.ndarray) -> int:
    """The bits that are set in over half of the hashes."""
    total = np.zeros(64, np.int64)
    values = hashes.view(np.uint8).reshape(-1, 8)
    for at in range(0, len(values), 65_536):
        total += np.unpackbits(values[at : at + 65_536], axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * total > len(hashes), bitorder="little").view(np.uint64)[0]) if len(hashes) else 0


def fingerprint(text: str | None, words: int = WORDS) -> int:
    """Unsigned fingerprint of one text."""
    return majority(shingle_hashes(text, words))


def fingerprint_family(text: str | None, n: int) -> list[int]:
    """The fingerprint and n - 1 others, whose hashes follow from the first by mixing."""
    h = shingle_hashes(text)
    out = [majority(h)]
    for k in range(1, n):
        m = (h ^ np.uint64(0x9E3779B97F4A7C15 * k % 2**64)) * np.uint64(0xD6E8FEB86659FD93)
        m = (m ^ (m >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
        out.append(majority(m ^ (m >> np.uint64(29))))
    return out


def fingerprints(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, fp (the fingerprint's bits as a signed long)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            known: dict = {}
            out = np.empty(batch.num_rows, np.uint64)
            for i, text in enumerate(batch.column(1)):
                text = text.as_py()
                if text not in known:
                    known[text] = fingerprint(text, words)
                out[i] = known[text]
            yield pa.record_batch([batch.column(0), pa.array(out.view(np.int64))], names=["doc_id", "fp"])

    return map_in_arrow(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), run, "doc_id long, fp long")


def _emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each fingerprint under both of its halves, and under both with any one bit of them flipped."""
    low = np.uint64(0xFFFFFFFF)
    flips = np.concatenate([np.zeros(1, np.uint64), np.uint64(1) << np.arange(32, dtype=np.uint64)])
    for batch in batches:
        fp = batch.column(0).to_numpy().view(np.uint64)
        for at in range(0, len(fp), 8192):
            part = fp[at : at + 8192]
            keys = np.stack([((half << np.uint64(32)) | a)[:, None] ^ flips for half, a in ((np.uint64(0), part & low), (np.uint64(1), part >> np.uint64(32)))], axis=1)
            yield pa.record_batch([pa.array(keys.reshape(-1).view(np.int64)), pa.array(np.repeat(part, 66).view(np.int64))], names=["key", "fp"])


def _parity(x: np.ndarray) -> np.ndarray:
    return (np.bitwise_count(x) & 1).astype(bool)


def meet(key: np.ndarray, fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links among fingerprints that share a key (sorted); each link's distance is verified."""
    u64 = np.uint64
    edge = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
    size = np.diff(np.r_[edge, len(key)])
    many = np.repeat(size > 1, size)
    key, fp = key[many], fp[many]
    if not len(key):
        return fp, fp
    upper = key >> u64(32) == 1  # the key is the upper half; variants lie in the lower one
    anchor = np.where(upper, fp >> u64(32), fp & u64(0xFFFFFFFF))
    local = np.where(upper, fp & u64(0xFFFFFFFF), fp >> u64(32))
    home = anchor == (key & u64(0xFFFFFFFF))
    one = u64(1) << np.arange(32, dtype=u64)
    i, j = np.triu_indices(32, 1)
    two = one[i] | one[j]
    near = np.r_[u64(0), one]
    group = np.cumsum(np.r_[0, key[1:] != key[:-1]]).astype(u64)
    far = home & _parity(fp)
    links_a, links_b = [], []

    def unfold(rows: np.ndarray, part: tuple[int, int]) -> list[np.ndarray]:
        """Variants of some rows: who, variant, whether it has two flips; only those with part[0] as remainder by part[1]."""
        h, f = rows[home[rows]], rows[far[rows]]
        away = rows[~home[rows]]
        who = np.concatenate([away, np.repeat(h, 33), np.repeat(f, len(two))])
        variant = np.concatenate([local[away], (local[h][:, None] ^ near).reshape(-1), (local[f][:, None] ^ two).reshape(-1)])
        role = np.zeros(len(who), bool)
        role[len(away) + 33 * len(h) :] = True
        if part[1] > 1:
            # a multiplicative hash, as neighbouring values differ in single bits
            mine = ((variant * u64(0x9E3779B97F4A7C15)) >> u64(40)) % u64(part[1]) == u64(part[0])
            who, variant, role = who[mine], variant[mine], role[mine]
        return [who, variant, role]

    def close(rows: np.ndarray, part: tuple[int, int]) -> None:
        """Links the rows that have a variant in common; of a large group one part of the variants at a time."""
        held = [unfold(rows[at : at + ROWS_UNFOLDED], part) for at in range(0, len(rows), ROWS_UNFOLDED)]
        who, variant, role = (np.concatenate(x) for x in zip(*held, strict=True))
        place = (group[who] << u64(32)) | variant
        order = np.lexsort((fp[who], role, place))
        who, place, role = who[order], place[order], role[order]
        first = np.flatnonzero(np.r_[True, place[1:] != place[:-1]])
        of = np.repeat(first, np.diff(np.r_[first, len(place)]))
        linked = (of != np.arange(len(place))) & ~role[of]
        a, b = fp[who[of[linked]]], fp[who[linked]]
        true = (np.bitwise_count(a ^ b) <= RADIUS) & (a != b)
        pairs = np.unique(np.stack([a[true], b[true]], axis=1), axis=0)
        links_a.append(pairs[:, 0])
        links_b.append(pairs[:, 1])

    weight = np.where(home, 33, 1) + np.where(far, len(two), 0)
    starts = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
    ends = np.r_[starts[1:], len(group)]
    total = np.cumsum(weight)
    at = 0
    while at < len(starts):
        base = total[starts[at]] - weight[starts[at]]
        upto = max(at + 1, int(np.searchsorted(total[ends - 1], base + VARIANTS_AT_ONCE, side="right")))
        rows = np.arange(starts[at], ends[upto - 1])
        parts = -(-int(total[ends[upto - 1] - 1] - base) // VARIANTS_AT_ONCE)
        for k in range(parts):
            close(rows, (k, parts))
        at = upto
    return np.concatenate(links_a), np.concatenate(links_b)


def _meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    held: list[tuple[np.ndarray, np.ndarray]] = []

    def closed(key, fp):
        a, b = meet(key, fp)
        return pa.record_batch([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], names=["a", "b"])

    n = 0
    for batch in batches:
        held.append((batch.column(0).to_numpy().view(np.uint64), batch.column(1).to_numpy().view(np.uint64)))
        n += batch.num_rows
        if n >= ROWS_AT_ONCE:
            key, fp = (np.concatenate(c) for c in zip(*held, strict=True))
            cut = int(np.searchsorted(key, key[-1]))  # the last key may go on
            if cut:
                yield closed(key[:cut], fp[:cut])
            held, n = [(key[cut:], fp[cut:])], len(key) - cut
    if n:
        key, fp = (np.concatenate(c) for c in zip(*held, strict=True))
        yield closed(key, fp)


def links(distinct: DataFrame) -> DataFrame:
    """Links (a, b) that connect all distinct fingerprints `fp` within the radius."""
    balls = map_in_arrow(distinct.select("fp"), _emit, "key long, fp long")
    return map_in_arrow(balls.repartition("key").sortWithinPartitions("key"), _meet, "a long, b long")


def near_duplicates(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, fp, component_id (the least doc_id that links reach) for each row of `docs`."""
    return group_fingerprints(staged(fingerprints(docs, words), "simhash-fingerprints"))


def group_fingerprints(prints: DataFrame) -> DataFrame:
    distinct = staged(prints.groupBy("fp").agg(F.count("*").alias("members"), F.min("doc_id").alias("first_id")), "simhash-distinct")
    roots = components(links(distinct)).withColumnRenamed("node", "fp")
    roots = staged(roots, "simhash-roots")
    named = distinct.join(roots, "fp").groupBy("root").agg(F.min("first_id").alias("component_id"))
    classes = distinct.join(roots.join(named, "root"), "fp", "left")
    classes = classes.select("fp", "members", F.coalesce("component_id", "first_id").alias("component_id"))
    classes = staged(classes, "simhash-classes")
    hot = (classes.agg(F.sum("members")).first()[0] or 0) // 200 + 1
    return join_hot_safe(prints, classes, "fp", "members", hot).select("doc_id", "fp", "component_id")


def keep_one_of_each(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """The rows of `docs` whose doc_id names its component; of repeated ids one row, and rows without an id stay."""
    out = staged(near_duplicates(docs, words), "simhash-components")
    key = fresh(docs, "kept_id")
    kept = out.filter(F.col("doc_id") == F.col("component_id")).groupBy(F.col("doc_id").alias(key)).agg(F.count("*").alias("rows"))
    kept = staged(kept, "simhash-kept")
    # one and the same plan at every size: ids grow with the documents, so they are never broadcast
    found = docs.join(kept.filter("rows = 1").hint("shuffle_hash"), F.col("doc_id") == F.col(key), "left_semi")
    again = kept.filter("rows > 1")
    if not again.isEmpty():  # ids that repeat
        found = found.unionByName(docs.join(again, F.col("doc_id") == F.col(key), "left_semi").dropDuplicates(["doc_id"]))
    if not out.filter(F.col("doc_id").isNull()).isEmpty():
        found = found.unionByName(docs.filter(F.col("doc_id").isNull()))
    return found


#: Fingerprints of different hashes by which `keep_distinct` finds candidates.
FAMILY = 3
SHINGLE = 5
SIMILARITY = 0.8
#: Least hashes of the shingles join texts that agree in all `BAND` of any of `BANDS` bands: of pairs at a Jaccard similarity of 0.8
#: (1 - 0.8 ** 6) ** 50 = 2.5e-7 are missed, of more similar ones fewer, whatever their fingerprints.
BANDS = 50
BAND = 6
SHINGLES_AT_ONCE = 4096
#: Members of a candidate group that one task compares with each other; those of larger groups are taken in turns.
GROUP_PART = 500


def shingles(text: str | None, words: int = SHINGLE) -> np.ndarray:
    """Sorted distinct hashes of the word shingles of a text (of the whole sequence, if it is shorter)."""
    import xxhash

    parts = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return np.empty(0, np.uint64)
    known: dict[bytes, int] = {}
    for p in set(parts):
        known[p] = xxhash.xxh64_intdigest(p)
    h = np.array([known[p] for p in parts], np.uint64)
    n = min(words, len(h))
    out = np.zeros(len(h) - n + 1, np.uint64)
    for k in range(n):  # each place in the shingle has a multiplier of its own
        out = (out + h[k : len(h) - n + 1 + k]) * np.uint64(0x9E3779B97F4A7C15 + 2 * k)
        out ^= out >> np.uint64(31)
    return np.unique(out)


_MULTIPLIERS = np.random.default_rng(HASH_SEED).integers(0, 2**32, BANDS * BAND, dtype=np.uint32) | np.uint32(1)
_PLACES = np.random.default_rng(HASH_SEED + 1).integers(0, 2**63, (BANDS, BAND), dtype=np.uint64) | np.uint64(1)


def _mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def band_keys(hashes: np.ndarray) -> np.ndarray:
    """One key for each band of least hashes; none for an empty set, all of which are one text or have no word."""
    if not len(hashes):
        return np.empty(0, np.uint64)
    short = (hashes >> np.uint64(32)).astype(np.uint32)
    least = np.full(BANDS * BAND, 2**32 - 1, np.uint32)
    for at in range(0, len(short), SHINGLES_AT_ONCE):
        np.minimum(least, (_MULTIPLIERS[:, None] * short[at : at + SHINGLES_AT_ONCE]).min(axis=1), out=least)
    mixed = _mixed((least.reshape(BANDS, BAND) + np.uint64(1)) * _PLACES)
    return _mixed(mixed.sum(axis=1, dtype=np.uint64) + np.arange(BANDS, dtype=np.uint64))


def _spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """key, id of (id, keys). Of the texts of a batch with a key in common only the first goes under it; they meet under a key of their own."""
    for batch in batches:
        lists = batch.column(1)
        sizes = np.diff(lists.offsets.to_numpy())
        ids = np.repeat(batch.column(0).to_numpy(), sizes)
        keys = lists.flatten().to_numpy().view(np.uint64)
        order = np.lexsort((ids, keys))
        keys, ids = keys[order], ids[order]
        if not len(keys):
            continue
        first = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
        size = np.diff(np.r_[first, len(keys)])
        several = np.repeat(size > 1, size)
        leader = np.repeat(ids[first], size)
        own = _mixed(keys[several] + leader[several].view(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        yield pa.record_batch([pa.array(np.r_[keys[first], own].view(np.int64)), pa.array(np.r_[ids[first], ids[several]])], names=["key", "id"])


def _stars(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(a, b): each id of rows sorted by key with the first id of its key."""
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        key, a = batch.column(0).to_numpy(), batch.column(1).to_numpy()
        first = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
        leaders = a[first].copy()
        if last is not None and last[0] == key[0]:
            leaders[0] = last[1]
        b = np.repeat(leaders, np.diff(np.r_[first, len(key)]))
        last = key[-1], b[-1]
        linked = a != b
        yield pa.record_batch([pa.array(a[linked]), pa.array(b[linked])], names=["a", "b"])


class Kept:
    """Sets of hashes with an index by hash, so that a new set is compared with all of them by counting common hashes."""

    def __init__(self):
        self.sizes: list[int] = []
        self.having: dict[int, array] = {}

    def add(self, hashes: np.ndarray) -> None:
        for h in hashes.tolist():
            self.having.setdefault(h, array("I")).append(len(self.sizes))
        self.sizes.append(len(hashes))

    def similar(self, hashes: np.ndarray, least: float = SIMILARITY) -> bool:
        """Whether any set has a Jaccard similarity of at least `least`; two empty sets are equal."""
        if not len(hashes):
            return 0 in self.sizes
        hits = [np.frombuffer(self.having[h], np.uint32) for h in hashes.tolist() if h in self.having]
        if not hits:
            return False
        both = np.bincount(np.concatenate(hits))
        which = np.flatnonzero(both)
        both = both[which]
        return bool((both >= least * (np.array(self.sizes)[which] + len(hashes) - both)).any())


def _thin(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows sorted by group and part (last columns: text, group, part, held) those that are not similar to a row kept before in their part.

    Rows that are held come first: they stay already, are compared with, and not given out again.
    """
    group, kept = None, Kept()
    for batch in batches:
        texts, groups, parts, held = (batch.column(batch.num_columns - k) for k in (4, 3, 2, 1))
        keep = []
        for text, g, part, there in zip(texts, groups.to_pylist(), parts.to_pylist(), held.to_pylist(), strict=True):
            if (g, part) != group:
                group, kept = (g, part), Kept()
            mine = shingles(text.as_py())
            new = there or not kept.similar(mine)
            # rows after the held ones are judged by those alone, except in the part in which a turn is decided
            if new and (there or part < 0):
                kept.add(mine)
            keep.append(new and not there)
        yield batch.filter(pa.array(keep, pa.bool_()))


def candidate_groups(docs: DataFrame) -> DataFrame:
    """id, group, size: texts (by their least doc_id) that any of the fingerprints or bands links, directly or through others."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            known: dict = {}
            rows = []
            for text in batch.column(3):
                text = text.as_py()
                if text not in known:
                    known[text] = fingerprint_family(text, FAMILY), band_keys(shingles(text))
                rows.append(known[text])
            prints = np.array([r[0] for r in rows], np.uint64).reshape(-1, FAMILY).view(np.int64)
            offsets = np.cumsum([0, *(len(r[1]) for r in rows)]).astype(np.int32)
            keys = np.concatenate([np.empty(0, np.uint64), *(r[1] for r in rows)]).view(np.int64)
            columns = [*(pa.array(np.ascontiguousarray(prints[:, k])) for k in range(FAMILY)), pa.ListArray.from_arrays(pa.array(offsets), pa.array(keys))]
            yield pa.record_batch([*batch.columns[:3], *columns], names=[*batch.schema.names[:3], *names, "keys"])

    names = [f"fp{k}" for k in range(FAMILY)]
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.filter(F.col("doc_id").isNotNull()).select(F.col("doc_id").cast("long").alias("id"), F.xxhash64(text).alias("t1"), F.xxhash64(text, F.lit(1)).alias("t2"), text.alias("text"))
    prints = map_in_arrow(rows, run, "id long, t1 long, t2 long, " + ", ".join(f"{n} long" for n in names) + ", keys array<long>")
    # keys of at least this many rows are broadcast in joins: 200 at most, whatever the corpus
    texts = staged(prints.groupBy("t1", "t2").agg(F.min("id").alias("id"), *[F.first(n).alias(n) for n in [*names, "keys"]]), "near-texts")
    hot = texts.count() // 200 + 1
    spread = map_in_arrow(texts.select("id", "keys"), _spread, "key long, id long")
    edges = staged(map_in_arrow(spread.repartition("key").sortWithinPartitions("key", "id"), _stars, "a long, b long"), "near-found")
    release(docs.sparkSession)
    for n in names:
        prints_of = texts.select("id", F.col(n).alias("fp"))
        distinct = prints_of.groupBy("fp").agg(F.count("*").alias("members"), F.min("id").alias("first_id"))
        distinct = staged(distinct, "near-distinct")
        roots = staged(components(links(distinct)).withColumnRenamed("node", "fp"), "near-roots")
        named = distinct.join(roots, "fp").groupBy("root").agg(F.min("first_id").alias("leader"))
        leaders = distinct.join(roots.join(named, "root"), "fp", "left").select("fp", "members", F.coalesce("leader", "first_id").alias("leader"))
        leaders = staged(leaders, "near-leaders")
        found = join_hot_safe(prints_of, leaders, "fp", "members", hot, "inner").select(F.col("id").alias("a"), F.col("leader").alias("b")).filter("a <> b")
        found = staged(found, "near-found")
        release(docs.sparkSession)
        edges = edges.unionByName(found)
    groups = staged(components(edges), "near-groups")
    sizes = groups.groupBy("root").agg(F.count("*").alias("size"))
    grouped = join_hot_safe(groups, sizes, "root", "size", hot, "inner").select(F.col("node").alias("id"), F.col("root").alias("group"), "size")
    alone = texts.select("id").join(grouped.select("id"), "id", "left_anti").select("id", F.col("id").alias("group"), F.lit(1).cast("long").alias("size"))
    return staged(grouped.unionByName(alone), "near-candidates")


def keep_distinct(docs: DataFrame) -> DataFrame:
    """The rows of `docs` that are no copy of a kept row: SimHash and least hashes find candidates, five-word shingles at a Jaccard similarity of 0.8 decide.

    Of equal texts the least doc_id stays. In a candidate group documents are taken in the order of their ids and stay unless
    they are similar to one that stayed before, whatever the size of the group. Of a group above `GROUP_PART` the first members are decided
    in one task, all others compared with those that stayed in many, and so on with what is left. Rows without an id stay; rows
    that repeat an id with an equal text go.
    """
    groups = candidate_groups(docs)
    key, group, part, size, text, held, salt = (fresh(docs, n) for n in ("near_id", "near_group", "near_part", "near_size", "near_text", "near_held", "near_salt"))
    columns = [F.col(f"`{c}`") for c in docs.columns]
    side = groups.select(F.col("id").alias(key), F.col("group").alias(group), F.col("size").alias(size)).hint("shuffle_hash")
    named = docs.filter(F.col("doc_id").isNotNull()).join(side, F.col("doc_id") == F.col(key))
    named = staged(named.drop(key), "near-rows")
    release(docs.sparkSession)
    number = F.col("doc_id").cast("long")

    def thinned(rows: DataFrame) -> DataFrame:
        rows = rows.withColumn(text, F.coalesce(F.col("text").cast("string"), F.lit(""))).select(*columns, text, group, part, held)
        dealt = rows.repartition(group, part).sortWithinPartitions(F.col(group), F.col(part), F.col(held).desc(), number)
        return map_in_arrow(dealt, _thin, rows.schema).select(*columns, group)

    several = named.filter((F.col(size) > 1) & (F.col(size) <= GROUP_PART)).withColumn(part, F.lit(-1).cast("long")).withColumn(held, F.lit(False))
    out = named.filter(F.col(size) == 1).select(*columns).unionByName(thinned(several).select(*columns))
    left = named.filter(F.col(size) > GROUP_PART).select(*columns, group)
    while True:
        # the first of each group up to a share 0.5 ** k that makes at most about GROUP_PART rows; any border gives the same result
        shares = F.percentile_approx(number, [0.5**k for k in range(1, 31)], 100_000)
        turn = left.groupBy(group).agg(F.count("*").alias(size), F.max(number).alias(key), shares.alias(salt))
        k = F.ceil(F.log2(F.col(size) / GROUP_PART)).cast("int")
        turn = turn.withColumn(key, F.when(F.col(size) <= GROUP_PART, F.col(key)).otherwise(F.element_at(salt, F.greatest(k, F.lit(1))))).drop(salt)
        turn = staged(turn, "near-turn")  # one row for each large group
        if turn.isEmpty():
            break
        rows = left.join(F.broadcast(turn), group)
        first = staged(thinned(rows.filter(number <= F.col(key)).withColumn(part, F.lit(-1).cast("long")).withColumn(held, F.lit(False))), "near-first")
        out = out.unionByName(first.select(*columns))
        rest = rows.filter(number > F.col(key))
        parts = F.ceil(F.col(size) / GROUP_PART).cast("long")
        rest = rest.withColumn(part, F.pmod(F.xxhash64("doc_id"), parts)).withColumn(held, F.lit(False)).drop(key, size)
        stay = first.join(F.broadcast(turn.filter(F.col(size) > GROUP_PART)), group).withColumn(part, F.explode(F.sequence(F.lit(0).cast("long"), parts - 1))).withColumn(held, F.lit(True)).drop(key, size)
        left = staged(thinned(rest.unionByName(stay)), "near-left")
        release(docs.sparkSession)
    # an id that stands on several rows with one text
    twice = docs.filter(F.col("doc_id").isNotNull()).groupBy("doc_id").count().filter("count > 1").select(F.col("doc_id").alias(key))
    twice = staged(twice, "near-twice")
    if not twice.isEmpty():
        again = out.join(twice, F.col("doc_id") == F.col(key), "left_semi").dropDuplicates(["doc_id", "text"])
        out = out.join(twice, F.col("doc_id") == F.col(key), "left_anti").unionByName(again)
    return out.unionByName(docs.filter(F.col("doc_id").isNull()).select(*columns))


def op4_simhash_ball(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = near_duplicates(table(spark, sf_dir, "documents"))
    return out.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
