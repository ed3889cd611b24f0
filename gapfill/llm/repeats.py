"""Repeated windows by a depth-limited radix sort of suffixes.

Two suffixes belong together if they agree in their first `depth` tokens; order beyond that depth is of no
interest, so digits may be taken from any place in those tokens as long as equal windows take them from
the same place. Passes go from the most telling digit to the rest, and whatever is alone in its bucket after a pass is finished.

Tokens are bytes (level 0: what is removed) and, in the same passes, words (level 1: passages that repeat, which are only
reported, as words are compared whatever white space lies between them).

First digit: of all grams of `gram` tokens in a window the least by hash, its anchor. Consecutive windows mostly share their
anchor, so a run of them travels as one row with the digit and a fingerprint of all tokens that the run covers. Runs whose digit
occurs once are finished (unique); runs that occur twice as a whole are finished (repeated). Only runs that share the digit but
differ somewhere go on, with their tokens, to finer passes: the run is cut into narrower and narrower ranges of windows, the digit
is what all windows of a range have in common, and the last pass compares single windows. What is equal then is exactly the
repeated windows. Each pass is a count by key that is combined before it is shuffled, and keys that stand on many rows are broadcast
in joins, so a passage that a third of all documents share is spread over all tasks.

Fingerprints that decide are 128 bits of two polynomial hashes over random token values; a word's value follows from a 64-bit hash
of its bytes. Texts are known by 128-bit hashes; equal texts share their spans.

Defined results: a null text is empty; nothing is removed from a text shorter than the depth;
repeated rows count as further places, so they lose all windows; an empty table gives no rows; extra columns take no part. The
spans of one text are one row, at most a few bytes for each byte of the text, which is a row itself.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gapfill.llm.common import discard, join_hot_safe, map_in_arrow, staged, table, text_or_empty

DEPTH = 400
GRAM = 100
#: Words of a passage that counts as repeated, and of its digits.
WORDS = 50
WORD_GRAM = 10
#: Windows in a range at each finer pass; every size divides the one before, the last is one window.
RANGES = (40, 8, 1)
#: Tokens that are worked on at once, few enough for a processor's cache; longer texts are taken in overlapping segments.
SEGMENT = 1 << 17

RUN_SCHEMA = "level int, anchor long, whole1 long, whole2 long, t1 long, t2 long, p0 long, n int, j int"
#: A text, whose places are counted in bytes or words.
TEXT = ["t1", "t2", "level"]


class Rolling:
    """Prefix sums of value * B^i modulo 2^64: hashes of any sequence of values, independent of its place."""

    def __init__(self, seed: int):
        rng = np.random.default_rng(seed)
        self.values = rng.integers(0, 2**64, 256, dtype=np.uint64)
        self.base = int(rng.integers(0, 2**62)) * 4 + 3
        self.power = self.inverse = np.ones(1, np.uint64)
        self.salt = np.uint64(int(rng.integers(0, 2**62)) * 2 + 1)

    def of_bytes(self, data: np.ndarray) -> np.ndarray:
        return self.values[data]

    def of_words(self, words: np.ndarray) -> np.ndarray:
        """A value of this hash's own for each 64-bit word."""
        return mixed(words * self.salt)

    def prefix(self, values: np.ndarray) -> np.ndarray:
        n = len(values) + 1
        if len(self.power) < n:
            self.power, self.inverse = (np.concatenate([np.ones(1, np.uint64), np.multiply.accumulate(np.full(n, b, np.uint64))]) for b in (self.base, pow(self.base, -1, 2**64)))
        out = np.zeros(n, np.uint64)
        np.cumsum(values * self.power[: n - 1], out=out[1:])
        return out

    def of(self, prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (prefix[end] - prefix[start]) * self.inverse[start]

    def grams(self, prefix: np.ndarray, gram: int) -> np.ndarray:
        """The hash of every `gram` consecutive values."""
        n = len(prefix) - gram
        return (prefix[gram:] - prefix[:n]) * self.inverse[:n]


def mixed(h: np.ndarray, more: np.ndarray | int = 0) -> np.ndarray:
    """Spreads the bits of `h` and of small numbers that belong to the key."""
    u = np.uint64
    h = h + np.asarray(more).astype(u) * u(0x9E3779B97F4A7C15)
    h = (h ^ (h >> u(32))) * u(0xD6E8FEB86659FD93)
    h = (h ^ (h >> u(29))) * u(0xD6E8FEB86659FD93)
    return h ^ (h >> u(32))


def anchors(grams: np.ndarray, depth: int, gram: int, windows: int) -> np.ndarray:
    """Place of the least gram of each window, the leftmost among equal ones; block-wise running minima."""
    u = np.uint64
    w = depth - gram + 1
    low = u((1 << max(1, (w - 1).bit_length())) - 1)
    blocks = -(-len(grams) // w)
    v = np.full(blocks * w, u(2**64 - 1))
    v[: len(grams)] = grams & ~low
    v = v.reshape(blocks, w)
    v |= np.arange(w, dtype=u)
    ahead = np.minimum.accumulate(v, axis=1).reshape(-1)
    behind = np.minimum.accumulate(v[:, ::-1], axis=1)[:, ::-1].reshape(-1)
    first = np.arange(windows)
    last = first + w - 1
    a, b = behind[:windows], ahead[last]
    return np.where((a & ~low) <= (b & ~low), first // w * w + (a & low).astype(np.int64), last // w * w + (b & low).astype(np.int64))


class Runs:
    """Cuts sequences of tokens into runs of windows that share an anchor."""

    def __init__(self, depth: int = DEPTH, gram: int = GRAM, level: int = 0):
        self.depth, self.gram, self.level = depth, gram, level
        self.hashes = Rolling(11), Rolling(12)

    def cut(self, tokens: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, ...]:
        """Of segments laid end to end: segment, first window, number of windows, anchor's distance, digit, two fingerprints."""
        d = self.depth
        if len(tokens) < d:
            return tuple(np.empty(0, t) for t in (np.int64, np.int64, np.int64, np.int64, np.uint64, np.uint64, np.uint64))
        p1, p2 = (h.prefix(h.of_words(tokens) if self.level else h.of_bytes(tokens)) for h in self.hashes)
        grams = mixed(self.hashes[0].grams(p1, self.gram))
        n = len(tokens) - d + 1
        anchor = anchors(grams, d, self.gram, n)
        segment = np.repeat(np.arange(len(ends)), np.diff(ends, prepend=0))[:n]
        inside = np.arange(n) + d <= ends[segment]
        change = (anchor[1:] != anchor[:-1]) | (segment[1:] != segment[:-1])
        start = np.flatnonzero(inside & np.r_[True, change | ~inside[:-1]])
        stop = np.flatnonzero(inside & np.r_[change | ~inside[1:], True])
        count = stop - start + 1
        whole = [mixed(h.of(p, start, stop + d), count + (self.level << 32)) for h, p in zip(self.hashes, (p1, p2), strict=True)]
        return segment[start], start, count, anchor[start] - start, mixed(grams[anchor[start]], self.level), *whole


_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True


class Words:
    """Hashes of words, the maximal runs of anything but ASCII white space; worked out SEGMENT bytes at a time."""

    def __init__(self):
        self.hash = Rolling(13)

    def of(self, data: bytes) -> tuple[np.ndarray, np.ndarray]:
        """(hash, end) of each word of some bytes."""
        flat, h = np.frombuffer(data, np.uint8), self.hash
        out, ends = [np.empty(0, np.uint64)], [np.empty(0, np.int64)]
        carried, size = 0, 0  # of a word that goes on from the segment before
        for at in range(0, len(flat), SEGMENT):
            part = flat[at : at + SEGMENT]
            word = ~_SPACE[part]
            edge = np.flatnonzero(np.diff(np.r_[False, word, False].view(np.int8)))
            start, end = edge[::2], edge[1::2]
            if size and not (len(start) and start[0] == 0):
                out.append(np.array([carried], np.uint64))
                ends.append(np.array([at], np.int64))
                size = 0
            if not len(start):
                continue
            found = h.of(h.prefix(h.of_bytes(part)), start, end)
            if size:
                found[0] = (carried + pow(h.base, size, 2**64) * int(found[0])) % 2**64
            if end[-1] == len(part):
                # a word that began before this segment is longer by what was carried
                size = int(end[-1] - start[-1]) + (size if len(start) == 1 and start[0] == 0 else 0)
                carried = int(found[-1])
                found, end = found[:-1], end[:-1]
            else:
                size = 0
            out.append(found)
            ends.append(end + at)
        if size:
            out.append(np.array([carried], np.uint64))
            ends.append(np.array([len(flat)], np.int64))
        return mixed(np.concatenate(out)), np.concatenate(ends)

    def of_each(self, texts: list[bytes]) -> list[np.ndarray]:
        """The word hashes of each of several texts, worked out together."""
        words, ends = self.of(b" ".join(texts))
        stops = np.cumsum([len(t) + 1 for t in texts])
        return np.split(words, np.searchsorted(ends, stops)[:-1])


def segments(texts: list, depth: int) -> Iterator[list[tuple[int, int, bytes]]]:
    """Groups of (text, offset, tokens) of about SEGMENT tokens; together they hold every window once."""
    group, size = [], 0
    for i, t in enumerate(texts):
        for at in range(0, max(0, len(t) - depth + 1), SEGMENT):
            part = t[at : at + SEGMENT + depth - 1]
            if group and size + len(part) > SEGMENT:
                yield group
                group, size = [], 0
            group.append((i, at, part))
            size += len(part)
    if group:
        yield group


def with_hash(docs: DataFrame) -> DataFrame:
    text = text_or_empty()
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), text.alias("text"), F.xxhash64(text).alias("t1"), F.xxhash64(text, F.lit(1)).alias("t2"))


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.view(np.int64))


def _ints(x: np.ndarray) -> pa.Array:
    return pa.array(x.astype(np.int32))


def runs(docs: DataFrame, cuts: tuple[tuple[int, int], ...]) -> DataFrame:
    """The runs of all texts; `cuts` holds depth and gram of each level."""
    names = [c.split()[0] for c in RUN_SCHEMA.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cutters = [Runs(depth, gram, level) for level, (depth, gram) in enumerate(cuts)]
        words = Words()
        for batch in batches:
            t1, t2 = (batch.column(k).to_numpy() for k in (1, 2))
            texts = [x.as_py().encode("utf-8", "surrogatepass") for x in batch.column(0)]
            for cutter in cutters:
                for group in segments(words.of_each(texts) if cutter.level else texts, cutter.depth):
                    of, offset = (np.array([g[k] for g in group]) for k in (0, 1))
                    ends = np.cumsum([len(g[2]) for g in group])
                    tokens = np.concatenate([g[2] for g in group]) if cutter.level else np.frombuffer(b"".join(g[2] for g in group), np.uint8)
                    segment, start, count, j, digit, a, b = cutter.cut(tokens, ends)
                    if len(segment):
                        begin = np.r_[0, ends[:-1]]
                        p0 = start - begin[segment] + offset[segment]
                        rows = of[segment]
                        level = pa.array(np.full(len(rows), cutter.level, np.int32))
                        columns = [level, _signed(digit), _signed(a), _signed(b), pa.array(t1[rows]), pa.array(t2[rows]), pa.array(p0), _ints(count), _ints(j)]
                        yield pa.record_batch(columns, names=names)

    return map_in_arrow(docs.select("text", "t1", "t2"), run, RUN_SCHEMA)


def pieces(docs: DataFrame, wanted: DataFrame, depths: tuple[int, ...]) -> DataFrame:
    """The tokens that the wanted runs cover: t1, t2, level, p0, n, j, open, data (bytes, or hashes of words)."""
    lists = wanted.groupBy("t1", "t2").agg(F.collect_list(F.struct("level", "p0", "n", "j", "open")).alias("runs"))
    joined = docs.select("text", "t1", "t2").join(lists, ["t1", "t2"])
    types = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.bool_(), pa.binary())
    names = [*TEXT, "p0", "n", "j", "open", "data"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = Words()

        def made(rows: list) -> pa.RecordBatch:
            return pa.record_batch([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

        for batch in batches:
            out: list = []
            for t1, t2, text, found in zip(*(batch.column(k) for k in range(4)), strict=True):
                data, of_words = text.as_py().encode("utf-8", "surrogatepass"), None
                for r in found.as_py():
                    a, b = r["p0"], r["p0"] + r["n"] - 1 + depths[r["level"]]
                    if r["level"]:
                        of_words = words.of(data)[0] if of_words is None else of_words
                        part = of_words[a:b].tobytes()
                    else:
                        part = data[a:b]
                    out.append((t1.as_py(), t2.as_py(), r["level"], r["p0"], r["n"], r["j"], r["open"], part))
                    if len(out) == 5000:
                        yield made(out)
                        out = []
            if out:
                yield made(out)

    found = map_in_arrow(joined.select("t1", "t2", "text", "runs"), run, "t1 long, t2 long, level int, p0 long, n int, j int, open boolean, data binary")
    return found.dropDuplicates([*TEXT, "p0"])


def ranges(parts: DataFrame, size: int, depths: tuple[int, ...]) -> DataFrame:
    """Each piece's ranges of `size` windows (only those within `todo`, if given): digits common to all windows, and fingerprints of all tokens."""
    schema = "t1 long, t2 long, level int, p0 long, open boolean, q int, lo int, hi int, core1 long, core2 long, all1 long, all2 long"
    names = [c.split()[0] for c in schema.split(", ")]

    def of_level(batch: pa.RecordBatch, level: int, hashes) -> pa.RecordBatch:
        depth = depths[level]
        t1, t2, _, p0, n, j = (batch.column(k).to_numpy() for k in range(6))
        data = [x.as_py() for x in batch.column(7)]
        begin = np.r_[0, np.cumsum([len(x) // (8 if level else 1) for x in data])[:-1]]
        tokens = np.frombuffer(b"".join(data), np.uint64 if level else np.uint8)
        row, q = [], []
        for i, todo in enumerate(batch.column(8).to_pylist()):
            first, last = (j[i] - n[i] + 1) // size, j[i] // size
            if todo is None:
                mine = np.arange(first, last + 1)
            else:
                (ratio, parents) = todo["ratio"], np.array(todo["parents"])
                mine = (parents[:, None] * ratio + np.arange(ratio)).reshape(-1)
                mine = mine[(mine >= first) & (mine <= last)]
            row.append(np.full(len(mine), i))
            q.append(mine)
        row, q = np.concatenate(row), np.concatenate(q)
        # windows are known by their anchor's distance, which falls from j to j - n + 1 along the piece
        hi, lo = np.minimum(q * size + size - 1, j[row]), np.maximum(q * size, j[row] - n[row] + 1)
        anchor = begin[row] + j[row]
        prefix = [h.prefix(h.of_words(tokens) if level else h.of_bytes(tokens)) for h in hashes]
        own = level << 40
        core = [mixed(h.of(p, anchor - q * size, anchor - (q * size + size - 1) + depth), q + own) for h, p in zip(hashes, prefix, strict=True)]
        every = [mixed(h.of(p, anchor - hi, anchor - lo + depth), (hi << 16) + lo + own) for h, p in zip(hashes, prefix, strict=True)]
        keys = [pa.array(t1[row]), pa.array(t2[row]), _ints(np.full(len(row), level)), pa.array(p0[row]), batch.column(6).take(pa.array(row))]
        return pa.record_batch([*keys, *map(_ints, (q, lo, hi)), *map(_signed, core), *map(_signed, every)], names=names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Rolling(21), Rolling(22)
        for whole in batches:
            for at in range(0, whole.num_rows, 500):
                batch = whole.slice(at, 500)
                levels = batch.column(2).to_numpy()
                for level in np.unique(levels).tolist():
                    yield of_level(batch.filter(pa.array(levels == level)), level, hashes)

    return map_in_arrow(parts.select(*TEXT, "p0", "n", "j", "open", "data", "todo"), run, schema)


TODO = "struct<ratio: int, parents: array<int>>"


def finer_spans(parts: DataFrame, depths: tuple[int, ...], sizes=RANGES) -> list[DataFrame]:
    """The ranges that are left of the pieces, pass by pass; those of open pieces that occur twice (times > 1) are repeated."""
    spans = []
    parts = parts.withColumn("todo", F.lit(None).cast(TODO))
    for k, size in enumerate(sizes):
        nodes = staged(ranges(parts, size, depths), "repeats-ranges")
        # a range that occurs twice as a whole is repeated, and still someone's partner if others are left in its bucket
        kinds = nodes.groupBy("core1", "core2", "all1", "all2").agg(F.count("*").alias("times"), F.max("open").alias("any_open"))
        kinds = staged(kinds, "repeats-kinds")
        buckets = kinds.groupBy("core1", "core2").agg(F.count("*").alias("kinds"), F.sum("times").alias("c"), F.max("any_open").alias("opens"), F.max(F.col("any_open") & (F.col("times") == 1)).alias("goes_on"))
        # alone in its bucket, or only among runs that are finished: done
        buckets = staged(buckets.filter("c > 1 and opens").drop("c", "opens"), "repeats-buckets")
        status = join_hot_safe(kinds.drop("any_open"), buckets, ["core1", "core2"], "kinds", _hot(kinds), "inner")
        status = staged(status.select("all1", "all2", "times", "goes_on"), "repeats-status")
        left = join_hot_safe(nodes.drop("core1", "core2"), status, ["all1", "all2"], "times", _hot(nodes), "inner")
        left = staged(left, "repeats-left")
        discard(nodes, kinds, buckets, status)
        spans.append(left)
        if size == 1:
            break
        todo = left.filter("goes_on").groupBy(*TEXT, "p0").agg(F.collect_set("q").alias("parents"))
        todo = todo.select(*TEXT, "p0", F.struct(F.lit(size // sizes[k + 1]).alias("ratio"), F.col("parents")).cast(TODO).alias("todo"))
        parts = parts.drop("todo").join(todo, [*TEXT, "p0"])
    return spans


def _hot(rows: DataFrame) -> int:
    """Keys of at least this many rows are broadcast: 200 at most, whatever the corpus."""
    return rows.count() // 200 + 1


def repeated_spans(docs: DataFrame, depth: int = DEPTH, gram: int = GRAM, words: int = WORDS, word_gram: int = WORD_GRAM) -> DataFrame:
    """t1, t2, spans: for each text (by its hashes) the ranges of bytes and words covered by repeated windows, unmerged."""
    depths = depth, words
    found = staged(runs(docs, ((depth, gram), (words, word_gram))), "repeats-runs")
    kinds = staged(found.groupBy("anchor", "whole1", "whole2").agg(F.count("*").alias("times")), "repeats-kinds")
    digits = kinds.groupBy("anchor").agg(F.count("*").alias("kinds"), F.sum("times").alias("total"), F.min("times").alias("least")).filter("total > 1")
    digits = staged(digits.drop("total"), "repeats-digits")
    # 0: repeated; 1: repeated, and a possible partner of runs that are not; 2: open
    kind = F.when(F.col("times") == 1, 2).when(F.col("least") == 1, 1).otherwise(0)
    status = join_hot_safe(kinds, digits, "anchor", "kinds", _hot(kinds), "inner")
    status = staged(status.select("whole1", "whole2", "times", kind.alias("kind")), "repeats-status")
    places = join_hot_safe(found.drop("anchor"), status, ["whole1", "whole2"], "times", _hot(found), "inner")
    places = staged(places.drop("times").distinct(), "repeats-places")
    discard(found, kinds, digits, status)
    end = F.col("p0") + F.col("n") - 1 + F.when(F.col("level") == 0, depth).otherwise(words)
    spans = places.filter("kind < 2").select(*TEXT, F.col("p0").alias("s"), end.alias("e"))

    partners = places.filter("kind = 1").groupBy("whole1", "whole2").agg(F.min(F.struct(*TEXT, "p0", "n", "j")).alias("x"))
    opens = places.filter("kind = 2").select(*TEXT, "p0", "n", "j", F.lit(True).alias("open"))
    parts = staged(pieces(docs, partners.select("x.*", F.lit(False).alias("open")).unionByName(opens), depths), "repeats-pieces")
    # what all windows of a range have in common must not be empty
    at, finer = F.col("p0") + F.col("j"), finer_spans(parts, depths, [r for r in RANGES if r <= min(depths)])
    for found in finer:
        s = found.filter("open and times > 1").select(*TEXT, "p0", "lo", "hi").join(parts.select(*TEXT, "p0", "j"), [*TEXT, "p0"])
        end = at - F.col("lo") + F.when(F.col("level") == 0, depth).otherwise(words)
        spans = spans.unionByName(s.select(*TEXT, (at - F.col("hi")).alias("s"), end.alias("e")))
    spans = staged(spans.groupBy("t1", "t2").agg(F.collect_list(F.struct("level", "s", "e")).alias("spans")), "repeats-spans")
    discard(places, parts, *finer)
    return spans


def kept_runs(n: int, spans: list[tuple[int, int]]) -> tuple[list[tuple[int, int]], list[tuple[int, int]]]:
    """(kept, removed) maximal ranges of a text of n bytes."""
    removed: list[list[int]] = []
    for s, e in sorted(spans):
        if removed and s <= removed[-1][1]:
            removed[-1][1] = max(removed[-1][1], e)
        else:
            removed.append([s, e])
    edges = [0, *(x for r in removed for x in r), n]
    return [(a, b) for a, b in zip(edges[::2], edges[1::2], strict=True) if a < b], [tuple(r) for r in removed]


def remove_repeats(docs: DataFrame, depth: int = DEPTH, gram: int = GRAM, words: int = WORDS, word_gram: int = WORD_GRAM, texts: bool = True) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, removed (start:end, comma-joined), n_passage_words and, if asked for, kept bytes of each row of `docs`.

    Bytes are removed by `depth` alone; n_passage_words counts the words covered by a passage of `words` words that also begins elsewhere.
    """
    docs = with_hash(docs)
    spans = repeated_spans(docs, depth, gram, words, word_gram)
    joined = docs.join(spans, ["t1", "t2"], "left").select("doc_id", "text", "spans")
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, removed string, n_passage_words long" + ", kept binary" * texts
    names = [c.split()[0] for c in schema.split(", ")]
    types = (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.binary())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for doc_id, text, found in zip(*batch.columns, strict=True):
                data = text.as_py().encode("utf-8", "surrogatepass")
                ranges = [[(x["s"], x["e"]) for x in found.as_py() or () if x["level"] == level] for level in (0, 1)]
                kept, removed = kept_runs(len(data), ranges[0])
                rest = b"".join([data[a:b] for a, b in kept])
                passages = sum(b - a for a, b in kept_runs(0, ranges[1])[1])
                digest, listed = hashlib.sha256(rest).hexdigest(), ",".join(f"{a}:{b}" for a, b in removed)
                rows.append((doc_id.as_py(), len(data), len(data) - len(rest), len(removed), digest, listed, passages, rest)[: len(names)])
            columns = list(zip(*rows, strict=True)) if rows else [[]] * len(names)
            yield pa.record_batch([pa.array(c, t) for c, t in zip(columns, types, strict=False)], names=names)

    return map_in_arrow(joined, run, schema)


def op2_suffix_radix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents"), texts=False)


def _covered(places: str, depth: int, out: str) -> str:
    """CTEs: maximal runs (rid, s, e) covered by the windows of `places` (rid, i, k) whose key occurs more than once."""
    return f"""{out}_k AS (SELECT k FROM {places} GROUP BY k HAVING count(*) > 1),
  {out}_h AS (SELECT rid, i, lag(i) OVER (PARTITION BY rid ORDER BY i) AS before FROM {places} JOIN {out}_k USING (k)),
  {out}_g AS (SELECT rid, i, sum(CASE WHEN before IS NULL OR i > before + {depth} THEN 1 ELSE 0 END) OVER (PARTITION BY rid ORDER BY i) AS run FROM {out}_h),
  {out} AS (SELECT rid, min(i) AS s, max(i) + {depth} AS e FROM {out}_g GROUP BY rid, run)"""


OP2_SQL = rf"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, hex(encode(coalesce(text, ''))) AS h,
             list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words FROM documents),
  b AS (SELECT rid, i, md5(substr(h, (2 * i + 1)::BIGINT, {2 * DEPTH})) AS k FROM (SELECT rid, h, unnest(range(len(h) // 2 - {DEPTH - 1})) AS i FROM d)),
  w AS (SELECT rid, i, md5(array_to_string(words[i + 1:i + {WORDS}], ' ')) AS k FROM (SELECT rid, words, unnest(range(len(words) - {WORDS - 1})) AS i FROM d)),
  {_covered("b", DEPTH, "gone")}, {_covered("w", WORDS, "said")},
  cut AS (SELECT rid, count(*) AS n_spans, sum(e - s)::BIGINT AS n_removed, string_agg(s || ':' || e, ',' ORDER BY s) AS removed, max(e) AS last FROM gone GROUP BY rid),
  part AS (SELECT rid, s, substr(h, (2 * coalesce(lag(e) OVER (PARTITION BY rid ORDER BY s), 0) + 1)::BIGINT,
             (2 * (s - coalesce(lag(e) OVER (PARTITION BY rid ORDER BY s), 0)))::BIGINT) AS x FROM gone JOIN d USING (rid)),
  kept AS (SELECT rid, string_agg(x, '' ORDER BY s) AS x FROM part GROUP BY rid),
  passages AS (SELECT rid, sum(e - s)::BIGINT AS n FROM said GROUP BY rid)
SELECT doc_id, (len(h) // 2)::BIGINT AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans,
  sha256(unhex(coalesce(kept.x || substr(h, (2 * last + 1)::BIGINT), h))) AS kept_sha256, coalesce(removed, '') AS removed,
  coalesce(passages.n, 0) AS n_passage_words
FROM d LEFT JOIN cut USING (rid) LEFT JOIN kept USING (rid) LEFT JOIN passages USING (rid)
"""
