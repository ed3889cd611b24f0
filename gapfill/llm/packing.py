"""Best-fit packing of tokenised documents by matching large items first.

A document is its ids and one closing id 0. The vocabulary's pre-tokenizer cuts text into parts that
never cross white space and are coded one by one, so each worker keeps what it has worked out for a part. Only documents longer than the capacity
are cut, into whole capacities and a rest.

Packing looks at lengths alone, so it is planned on the histogram of piece lengths (at most one
entry for each length up to the capacity, whatever the corpus): pieces above a third of the capacity are matched, the largest
with the largest that fits, two at most in a bin; smaller lengths then go, largest first, to
the tightest remaining gap. The plan is a list of bin patterns with how often each occurs. A
piece finds its bin from its rank among the pieces of its length. Ranks are counted in hash buckets, so that one length holding
a third of all pieces is still ranked by many tasks.

Defined results: a null or empty text is the single id 0; repeated rows are packed as separate
pieces; an empty table gives no rows; extra columns take no part.
"""

from __future__ import annotations

import bisect
import re
import unicodedata
import zlib
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gapfill.llm.common import map_in_arrow, staged, table

CAPACITY = 2048
TOKENIZER = "word_bpe_49k.json"
#: Parts of words that a worker keeps with their ids; beyond it the memory starts anew, which changes no result.
PARTS_KEPT = 200_000
CHARS_AT_ONCE = 1 << 20
RANK_BUCKETS = 1024
#: White space that no vocabulary token crosses.
ASCII_WORD = re.compile(r"[^\x20\x09-\x0D]+")
ASCII_SPACE = re.compile(r"[\x20\x09-\x0D]")
PIECE_SCHEMA = "doc_id long, piece int, start long, length long, ids_crc32 long"


def byte_letters() -> list[str]:
    """How byte-level vocabularies write each byte: printable ones as themselves, the others from U+0100 on."""
    shown = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    hidden = [b for b in range(256) if b not in set(shown)]
    names = {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(hidden)}
    return [names[b] for b in range(256)]


#: Characters whose case, normal form and class have never changed, and whose lower case is one of them: a dotted capital I
#: lowers to two characters, and some capitals to letters beyond the range.
PLAIN = "".join(chr(c) for c in range(0x250) if len(chr(c).lower()) == 1 and ord(chr(c).lower()) < 0x250)


class PartIds(dict):
    """Part of a word, as the pre-tokenizer cuts it -> its ids as little-endian unsigned 32-bit integers."""

    def __init__(self, model):
        super().__init__()
        self.model, self.letters = model, byte_letters()

    def __missing__(self, part: str) -> bytes:
        coded = self.model.tokenize("".join([self.letters[b] for b in part.encode()]))
        ids = self[part] = np.array([t.id for t in coded], dtype="<u4").tobytes()
        return ids


class TextIds:
    """Ids of a text. Plain text is cut here and its parts looked up; all else goes through the whole tokenizer, word by word.

    Parts repeat much more than words, which differ in their punctuation.
    """

    def __init__(self, tokenizer_path: str):
        import json

        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(tokenizer_path)
        self.parts = PartIds(self.tokenizer.model)
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        normal, pre = (json.loads(x.__getstate__()) if x is not None else {} for x in (self.tokenizer.normalizer, self.tokenizer.pre_tokenizer))
        split = pre.get("pretokenizers", [{}])[0]
        known = [n["type"] for n in normal.get("normalizers", ())] == ["NFC", "Replace", "Lowercase"] and split.get("behavior") == "Removed" and split.get("invert")
        kind = lambda k: "".join(re.escape(c) for c in PLAIN if unicodedata.category(c)[0] == k)
        # the vocabulary's pattern with its classes written out for plain characters
        classes = {"\\p{L}": kind("L"), "\\p{N}": kind("N"), "\\s": "\t-\r \x85\xa0"}
        pattern = split["pattern"]["Regex"] if known else ""
        for name, chars in classes.items():
            pattern = pattern.replace(name, chars)
        self.pattern = re.compile(pattern) if known else None
        self.plain = re.compile(f"[{re.escape(PLAIN)}]*")

    def is_plain(self, text: str) -> bool:
        return self.pattern is not None and self.plain.fullmatch(text) is not None and not any(s in text for s in self.special)

    def of_plain(self, text: str) -> bytes:
        return b"".join(map(self.parts.__getitem__, self.pattern.findall(text.lower())))

    def of(self, text: str) -> bytes:
        out, at = [], 0
        while at < len(text):
            # long texts in pieces that end before white space
            end = ASCII_SPACE.search(text, at + CHARS_AT_ONCE)
            piece, at = text[at : end.start() if end else len(text)], end.start() if end else len(text)
            if len(self.parts) > PARTS_KEPT:
                self.parts.clear()
            if self.is_plain(piece):
                out.append(self.of_plain(piece))
            else:
                for word in ASCII_WORD.findall(piece):
                    plain = self.is_plain(word)
                    out.append(self.of_plain(word) if plain else np.asarray(self.tokenizer.encode(word, add_special_tokens=False).ids, dtype="<u4").tobytes())
        return b"".join(out)


def text_ids(tokenizer: str) -> TextIds:
    """The `TextIds` of this worker, which loads a vocabulary once for all its tasks."""
    import sys
    import types

    kept = sys.modules.setdefault("_packing_vocabularies", types.ModuleType("_packing_vocabularies")).__dict__
    if tokenizer not in kept:
        kept[tokenizer] = TextIds(tokenizer_file(tokenizer))
    return kept[tokenizer]


def tokenizer_file(tokenizer: str) -> str:
    """A path as given, or the place of a public vocabulary by name, looked up where the task runs."""
    if "/" in tokenizer:
        return tokenizer
    from gapfill import _tokenizer_assets

    return str(_tokenizer_assets.path(tokenizer))


def cut(ids: bytes, capacity: int) -> Iterator[tuple[int, int, int]]:
    """(start, length, crc32) of each piece of a document's ids, 4 bytes each."""
    n = len(ids) // 4
    for start in range(0, n, capacity):
        part = ids[4 * start : 4 * min(n, start + capacity)]
        yield start, len(part) // 4, zlib.crc32(part)


def pieces(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str = TOKENIZER) -> DataFrame:
    """One row for each piece: doc_id, piece, start, length, ids_crc32."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        known = text_ids(tokenizer)
        for batch in batches:
            rows = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = known.of(text.as_py() or "") + b"\0\0\0\0"
                rows.extend((doc_id, k, *part) for k, part in enumerate(cut(ids, capacity)))
            columns = list(zip(*rows, strict=True)) if rows else [[]] * 5
            yield pa.record_batch([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return map_in_arrow(docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string")), run, PIECE_SCHEMA)


def plan_bins(counts: dict[int, int], capacity: int = CAPACITY) -> list[tuple[tuple[int, ...], int]]:
    """(lengths in a bin, number of such bins), from the number of pieces of each length."""
    left = {n: c for n, c in counts.items() if c}
    open_bins: dict[int, list[tuple[tuple[int, ...], int]]] = defaultdict(list)  # by gap
    large = sorted(n for n in left if 3 * n > capacity)
    while large:
        a = large[-1]
        at = bisect.bisect_right(large, capacity - a) - 1
        if at < 0:
            open_bins[capacity - a].append(((a,), left[a]))
            large.pop()
            continue
        b = large[at]
        if a == b:
            pairs, odd = divmod(left[a], 2)
            if pairs:
                open_bins[capacity - 2 * a].append(((a, a), pairs))
            left[a] = odd
            if odd:  # the last one looks for the next smaller partner
                if at == 0:
                    open_bins[capacity - a].append(((a,), 1))
                    large.pop()
                else:
                    b = large[at - 1]
                    open_bins[capacity - a - b].append(((a, b), 1))
                    left[b] -= 1
                    large.pop()
                    if not left[b]:
                        large.remove(b)
            else:
                large.pop()
            continue
        pairs = min(left[a], left[b])
        open_bins[capacity - a - b].append(((a, b), pairs))
        for n in (a, b):
            left[n] -= pairs
            if not left[n]:
                large.remove(n)
    gaps = sorted(g for g in open_bins)
    for n in sorted((n for n in left if 3 * n <= capacity), reverse=True):
        todo = left[n]
        while todo:
            at = bisect.bisect_left(gaps, n)
            if at == len(gaps):  # no gap is wide enough: as many new bins as it takes
                bisect.insort(gaps, capacity)
                open_bins[capacity].append(((), -(-todo // (capacity // n))))
                continue
            gap = gaps[at]
            lengths, bins = open_bins[gap].pop()
            if not open_bins[gap]:
                del open_bins[gap]
                gaps.pop(at)
            # the tightest gap stays the tightest while it shrinks, so a bin is filled before the next
            each = gap // n
            whole, rest = divmod(todo, each)
            parts = [(each, min(bins, whole))]
            if whole < bins and rest:
                parts.append((rest, 1))
            parts.append((0, bins - sum(k for _, k in parts)))
            for fill, k in parts:
                if k:
                    now = gap - fill * n
                    if now not in open_bins:
                        bisect.insort(gaps, now)
                    open_bins[now].append((lengths + (n,) * fill, k))
                    todo -= fill * k
    return [x for g in sorted(open_bins) for x in open_bins[g]]


def slots(patterns: list[tuple[tuple[int, ...], int]], capacity: int) -> dict[int, tuple[np.ndarray, ...]]:
    """For each length: first rank of each run of slots, its first sequence, offset of its first slot, slots a bin."""
    out: dict[int, list[tuple[int, int, int, int]]] = defaultdict(list)
    used: dict[int, int] = defaultdict(int)
    first = 0
    for lengths, bins in patterns:
        offset, at = 0, 0
        while at < len(lengths):
            n = lengths[at]
            k = 1
            while at + k < len(lengths) and lengths[at + k] == n:
                k += 1
            out[n].append((used[n], first, offset, k))
            used[n] += k * bins
            offset += k * n
            at += k
        first += bins
    return {n: tuple(np.array(c, dtype=np.int64) for c in zip(*rows, strict=True)) for n, rows in out.items()}


def pack(parts: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Adds sequence_id and offset to the rows of `pieces` (staged, as they are read twice)."""
    spark = parts.sparkSession
    counts = {r[0]: r[1] for r in parts.groupBy("length").count().collect()}  # at most `capacity` rows
    where = spark.sparkContext.broadcast(slots(plan_bins(counts, capacity), capacity))

    bucket = F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.lit(RANK_BUCKETS)).cast("int")
    ranked = parts.withColumn("bucket", bucket)
    sums = ranked.groupBy("length", "bucket").count()
    below = Window.partitionBy("length").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select("length", "bucket", F.coalesce(F.sum("count").over(below), F.lit(0)).alias("base"))
    inside = Window.partitionBy("length", "bucket").orderBy("doc_id", "piece", "ids_crc32", "start")
    ranked = ranked.withColumn("place", F.row_number().over(inside) - 1).join(sums, ["length", "bucket"])
    ranked = ranked.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("base") + F.col("place")).cast("long").alias("rank"))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        plan = where.value
        for batch in batches:
            length, rank = batch.column(3).to_numpy(), batch.column(5).to_numpy()
            sequence, offset = np.zeros(len(length), np.int64), np.zeros(len(length), np.int64)
            for n in np.unique(length):
                mine = np.flatnonzero(length == n)
                starts, first, base, each = plan[int(n)]
                run = np.searchsorted(starts, rank[mine], side="right") - 1
                k = rank[mine] - starts[run]
                sequence[mine] = first[run] + k // each[run]
                offset[mine] = base[run] + k % each[run] * n
            yield pa.record_batch([*batch.columns[:5], pa.array(sequence), pa.array(offset)], names=[*batch.schema.names[:5], "sequence_id", "offset"])

    return map_in_arrow(ranked, place, PIECE_SCHEMA + ", sequence_id long, offset long")


def pack_documents(docs: DataFrame, capacity: int = CAPACITY, tokenizer: str = TOKENIZER) -> DataFrame:
    return pack(staged(pieces(docs, capacity, tokenizer), "pack-pieces"), capacity)


def op10_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))
