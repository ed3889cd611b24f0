"""Language identification by a byte convolutional network.

Filters of several widths slide over the bytes of fixed-length windows; each filter keeps its largest
response in a window (max pooling), and a softmax over those gives the window's languages. A document's
probabilities are the mean over its windows, weighted by their bytes; windows cover the whole text and
overlap by the widest filter less one byte, so that no byte sequence falls between two. Training is plain numpy on the
driver: gradients reach only the winning positions.

The training sample is bounded: about `PER_LANGUAGE` documents a language, chosen by a hash of their
ids, one window of each. Documents whose crc32(doc_id) mod 3 is 1 are held out. Nothing else is sampled.

Defined results: `und` with score 0 for a null text or one without letters, and for every text if there was
nothing to learn from; a null doc_id is neither held out nor learned from; an empty table gives no rows; extra columns
take no part. Repeated rows get equal answers.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gapfill.llm.common import fresh, map_in_arrow, table

WINDOW = 256
WIDTHS = (2, 3, 4)
FILTERS = 16
PER_LANGUAGE = 1500
EPOCHS = 6
#: Fewer rows are gone through more often, up to so many steps.
LEAST_STEPS = 400
BATCH = 64
RATE = 0.004
SEED = 7
UNDETERMINED = "und"
#: Bytes that are scored at once.
BYTES_AT_ONCE = 1 << 15
LETTER = re.compile(r"[^\W\d_]")


@dataclass
class Network:
    languages: list[str]
    taps: list[np.ndarray]  # for each width: (width, 256, filters)
    bias: np.ndarray  # (widths * filters,)
    out: np.ndarray  # (widths * filters, languages)
    out_bias: np.ndarray


def as_bytes(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-8", "replace").lower(), dtype=np.uint8)


def _softmax(z: np.ndarray) -> np.ndarray:
    z = np.exp(z - z.max(axis=1, keepdims=True))
    return z / z.sum(axis=1, keepdims=True)


def train(windows: list[bytes], labels: list[str]) -> Network | None:
    """Adam on cross-entropy; the same rows in the same order give the same network."""
    languages = sorted(set(labels))
    if not languages:
        return None
    rng = np.random.default_rng(SEED)
    x = np.zeros((len(windows), WINDOW), np.uint8)
    for i, w in enumerate(windows):
        x[i, : min(len(w), WINDOW)] = np.frombuffer(w[:WINDOW], np.uint8)
    y = np.array([languages.index(v) for v in labels])
    n_out = len(WIDTHS) * FILTERS
    p = {f"t{w}": rng.normal(0, 0.3, (w, 256, FILTERS)).astype(np.float32) for w in WIDTHS}
    p |= {"b": np.zeros(n_out, np.float32), "o": rng.normal(0, 0.1, (n_out, len(languages))).astype(np.float32), "c": np.zeros(len(languages), np.float32)}
    # every language counts alike, however often it occurs
    weight = (len(y) / len(languages) / np.bincount(y, minlength=len(languages))).astype(np.float32)
    m, v = ({k: np.zeros_like(a) for k, a in p.items()} for _ in range(2))
    step = 0
    for _ in range(max(EPOCHS, -(-LEAST_STEPS * BATCH // len(y)))):
        order = rng.permutation(len(y))
        for at in range(0, len(y), BATCH):
            rows = order[at : at + BATCH]
            b, t = x[rows], y[rows]
            pooled, where = [], []
            for w in WIDTHS:
                span = WINDOW - w + 1
                z = sum(p[f"t{w}"][j][b[:, j : j + span]] for j in range(w))
                best = z.argmax(axis=1)
                where.append(best)
                pooled.append(np.take_along_axis(z, best[:, None, :], axis=1)[:, 0])
            raw = np.concatenate(pooled, axis=1) + p["b"]
            h = np.maximum(raw, 0)
            prob = _softmax(h @ p["o"] + p["c"])
            d = prob.copy()
            d[np.arange(len(t)), t] -= 1
            d *= weight[t][:, None] / len(t)
            dh = (d @ p["o"].T) * (raw > 0)
            g = {"o": h.T @ d, "c": d.sum(0), "b": dh.sum(0)}
            for k, w in enumerate(WIDTHS):
                grad = np.zeros_like(p[f"t{w}"])
                part = dh[:, k * FILTERS : (k + 1) * FILTERS]
                col = np.broadcast_to(np.arange(FILTERS), part.shape)
                for j in range(w):
                    np.add.at(grad[j], (np.take_along_axis(b, where[k] + j, axis=1), col), part)
                g[f"t{w}"] = grad
            step += 1
            for k in p:
                m[k] = 0.9 * m[k] + 0.1 * g[k]
                v[k] = 0.99 * v[k] + 0.01 * g[k] ** 2
                p[k] = p[k] - RATE * (m[k] / (1 - 0.9**step)) / (np.sqrt(v[k] / (1 - 0.99**step)) + 1e-6)
    return Network(languages, [p[f"t{w}"].astype(np.float32) for w in WIDTHS], p["b"], p["o"], p["c"])


class Scorer:
    """A network's taps folded into tables by byte pair, so that a width costs half as many look-ups."""

    def __init__(self, net: Network):
        self.net = net
        self.tables = []
        for t in net.taps:
            pairs = [(t[j][:, None, :] + t[j + 1][None, :, :]).reshape(65_536, -1) for j in range(0, len(t) - 1, 2)]
            self.tables.append((pairs, t[-1] if len(t) % 2 else None))

    def windows(self, data: np.ndarray) -> np.ndarray:
        """Probabilities (window, language) of a whole number of windows, laid end to end."""
        n = len(data) // WINDOW
        flat = np.concatenate([data, np.zeros(max(WIDTHS), np.uint8)])
        pair = flat[:-1].astype(np.uint16) << 8 | flat[1:]
        pooled = []
        for width, (pairs, last) in zip(WIDTHS, self.tables, strict=True):
            z = pairs[0].take(pair[: len(data)], axis=0)
            for k, more in enumerate(pairs[1:], 1):
                z += more.take(pair[2 * k : 2 * k + len(data)], axis=0)
            if last is not None:
                z += last.take(flat[width - 1 : width - 1 + len(data)], axis=0)
            # positions whose filter would reach beyond the window do not count
            pooled.append(z.reshape(n, WINDOW, -1)[:, : WINDOW - width + 1].max(axis=1))
        h = np.maximum(np.concatenate(pooled, axis=1) + self.net.bias, 0)
        return _softmax(h.astype(np.float64) @ self.net.out.astype(np.float64) + self.net.out_bias)

    def texts(self, texts: list[str | None]) -> list[tuple[str, float]]:
        languages = self.net.languages
        sums = np.zeros((len(texts), len(languages)))
        lengths = np.zeros(len(texts))
        step = WINDOW - max(WIDTHS) + 1
        buffer, owner, weight, held = [], [], [], 0

        def flush():
            if owner:
                prob = self.windows(np.concatenate(buffer))
                np.add.at(sums, owner, prob * np.array(weight)[:, None])
                buffer.clear(), owner.clear(), weight.clear()

        for i, text in enumerate(texts):
            if text is None or not LETTER.search(text):
                continue
            data = as_bytes(text)
            lengths[i] = len(data)
            for at in range(0, max(1, len(data) - max(WIDTHS) + 1), step):
                part = data[at : at + WINDOW]
                used = min(step, len(data) - at)
                if len(part) < WINDOW:
                    part = np.concatenate([part, np.zeros(WINDOW - len(part), np.uint8)])
                buffer.append(part)
                owner.append(i)
                weight.append(used)
                held += WINDOW
                if held >= BYTES_AT_ONCE:
                    flush()
                    held = 0
        flush()
        out = []
        for i, n in enumerate(lengths):
            if not n:
                out.append((UNDETERMINED, 0.0))
                continue
            p = sums[i] / sums[i].sum()
            best = int(p.argmax())
            out.append((languages[best], round(float(p[best]), 6)))
        return out


def held_out() -> Column:
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 3 == 1, F.lit(False))


def fit(docs: DataFrame, per_language: int = PER_LANGUAGE) -> Network | None:
    """Learns from a sample of about `per_language` rows of each language of `docs` (doc_id, text, lang)."""
    learn = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    learn = learn.filter(F.col("doc_id").isNotNull() & ~held_out() & F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = learn.groupBy("lang").count().orderBy("lang").collect()  # one row a language
    if not counts:
        return None
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1_000_000_007))
    share = F.coalesce(*[F.when(F.col("lang") == r[0], F.lit(min(1.0, per_language / r[1]))) for r in counts])
    learn = learn.filter(place < share * 1_000_000_007)
    start = F.pmod(F.xxhash64("doc_id", F.lit(1)), F.greatest(F.lit(1), F.length("text") - WINDOW)) + 1
    rows = learn.select("doc_id", "lang", F.substring(F.col("text"), start.cast("int"), F.lit(WINDOW)).alias("part")).filter(F.col("part") != "").collect()
    rows = sorted(rows, key=lambda r: (r[0], r[1], r[2]))
    return train([r[2].encode("utf-8", "replace").lower() for r in rows], [r[1] for r in rows])


def _plain(net: Network | None) -> tuple | None:
    return net and (net.languages, net.taps, net.bias, net.out, net.out_bias)


def predict(docs: DataFrame, net: Network | None) -> DataFrame:
    """doc_id, held_out, lang_pred, score for each row of `docs` (doc_id, text)."""
    shared = docs.sparkSession.sparkContext.broadcast(_plain(net))  # a few hundred kB, whatever the corpus

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(Network(*shared.value)) if shared.value else None
        for batch in batches:
            texts = batch.column(2).to_pylist()
            answers = scorer.texts(texts) if scorer else [(UNDETERMINED, 0.0)] * len(texts)
            yield pa.record_batch([*batch.columns[:2], pa.array([a for a, _ in answers], pa.string()), pa.array([s for _, s in answers], pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out().alias("held_out"), F.col("text").cast("string").alias("text"))
    return map_in_arrow(rows, run, "doc_id long, held_out boolean, lang_pred string, score double")


def identified(docs: DataFrame, net: Network | None, least_score: float = 0.0) -> DataFrame:
    """The rows of `docs` whose language can be told with at least `least_score`, with the columns of `docs`."""
    shared = docs.sparkSession.sparkContext.broadcast(_plain(net))
    at = docs.columns.index("text")
    text = fresh(docs, "text_read")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(Network(*shared.value)) if shared.value else None
        for batch in batches:
            texts = batch.column(batch.num_columns - 1).to_pylist()
            answers = scorer.texts(texts) if scorer else [(UNDETERMINED, 0.0)] * len(texts)
            keep = pa.array([a != UNDETERMINED and s >= least_score for a, s in answers], pa.bool_())
            kept = batch.filter(keep)
            yield pa.record_batch(kept.columns[:-1], names=kept.schema.names[:-1])

    return map_in_arrow(docs.withColumn(text, F.col(f"`{docs.columns[at]}`").cast("string")), run, docs.schema)


def op9_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return predict(docs, fit(docs))
