"""Quality classifier: a factorisation machine over hashed words, structure statistics and metadata.

The score of features x is sigmoid(b + sum_i w_i x_i + 1/2 sum_f [(sum_i v_if x_i)^2 - sum_i v_if^2 x_i^2]),
linear in the number of features. Metadata are those of the text itself (its lengths in bytes, words and lines): id, language, source
and labels may not enter a score. It is fitted on a bounded sample of labelled rows
(``sample_rows``), then scores every row in one pass over the whole texts.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import slices
from .textkernel import LOWER, SPACES, U, word_bounds, word_hashes

WORD_BITS = 15
STATS = ("log_words", "mean_word_bytes", "long_words", "distinct_words", "repeat_next", "top_word", "log_lines", "words_per_line", "bars", "symbols", "digits", "uppers", "bangs", "stops", "commas", "non_ascii", "log_bytes")
N_FEATURES = (1 << WORD_BITS) + len(STATS)


def _class(chars: bytes) -> np.ndarray:
    out = np.zeros(256, bool)
    out[list(chars)] = True
    return out


_CLASSES = [_class(b"|"), _class(b"#*$%&<>"), _class(b"0123456789"), _class(bytes(range(65, 91))), _class(b"!?"), _class(b"."), _class(b",;:"), ~_class(bytes(range(128)))]


def features(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """``(word buckets, their weights, bounds of each text, statistics)`` of a slice of texts."""
    start, end, first = word_bounds(data, offs, SPACES)
    bucket = (word_hashes(LOWER[data], start, end) >> U(64 - WORD_BITS)).astype(np.int32)
    n_bytes = np.diff(offs).astype(np.float64)
    n_words = np.diff(first).astype(np.float64)
    counts = [np.diff(np.concatenate([[0], np.cumsum(c[data])])[offs]) / np.maximum(n_bytes, 1) for c in _CLASSES]
    sums = lambda x: np.diff(np.concatenate([[0.0], np.cumsum(x)])[first]) / np.maximum(n_words, 1)
    lines = np.diff(np.concatenate([[0], np.cumsum(data == 10)])[offs]) + (n_bytes > 0)
    same = np.concatenate([bucket[1:] == bucket[:-1], [False]]) if len(bucket) else np.zeros(0, bool)
    ids, weights, bounds, distinct, top = [], [], [0], np.zeros(len(n_words)), np.zeros(len(n_words))
    for k, (a, b) in enumerate(zip(first[:-1].tolist(), first[1:].tolist(), strict=True)):
        one, c = np.unique(bucket[a:b], return_counts=True)
        w = np.log1p(c)
        ids.append(one)
        weights.append(w / max(float(np.sqrt((w * w).sum())), 1e-9))
        bounds.append(bounds[-1] + len(one))
        if b > a:
            distinct[k], top[k] = len(one) / (b - a), c.max() / (b - a)
    stats = np.stack([np.log1p(n_words), sums((end - start).astype(float)), sums(end - start > 12), distinct, sums(same), top, np.log1p(lines), np.log1p(n_words / np.maximum(lines, 1)), *counts, np.log1p(n_bytes)], 1)
    cat = lambda x, t: np.concatenate(x).astype(t) if x else np.zeros(0, t)
    return cat(ids, np.int32), cat(weights, np.float32), np.asarray(bounds), stats.astype(np.float32)


@dataclass
class FactorMachine:
    bias: float
    w: np.ndarray
    v: np.ndarray
    mean: np.ndarray
    scale: np.ndarray

    def _rows(self, ids, weights, bounds, stats):
        """Features with the scaled statistics after each text's words; every text has some."""
        z = np.clip((stats - self.mean) / self.scale, -4, 4) / 2
        n, s = len(stats), stats.shape[1]
        at = np.concatenate([bounds[:-1], bounds[-1:]])
        ends = bounds + np.arange(n + 1) * s
        i = np.empty(len(ids) + n * s, np.int32)
        x = np.empty(len(i), np.float32)
        stat = np.zeros(len(i), bool)
        stat[(ends[1:, None] - s + np.arange(s)[None, :]).ravel()] = True
        i[~stat], x[~stat] = ids, weights
        i[stat], x[stat] = np.tile((1 << WORD_BITS) + np.arange(s), n), z.ravel()
        assert at[-1] == len(ids)
        return i, x, ends

    def logits(self, i, x, ends) -> tuple[np.ndarray, np.ndarray]:
        part = self.v[i] * x[:, None]
        total = np.add.reduceat(part, ends[:-1], 0)
        square = np.add.reduceat(part * part, ends[:-1], 0)
        return self.bias + np.add.reduceat(self.w[i] * x, ends[:-1]) + 0.5 * (total * total - square).sum(1), total

    def score(self, ids, weights, bounds, stats) -> np.ndarray:
        if not len(stats):
            return np.zeros(0)
        z, _ = self.logits(*self._rows(ids, weights, bounds, stats))
        return 1 / (1 + np.exp(-np.clip(z, -30, 30)))

    @classmethod
    def fit(cls, rows: list[tuple], label: np.ndarray, rank: int = 8, epochs: int = 12, rate: float = 0.05, decay: float = 2e-5, batch: int = 64, seed: int = 1) -> "FactorMachine":
        """Fit on ``rows`` of one text each (ids, weights, stats) by AdaGrad on the log loss."""
        rng = np.random.default_rng(seed)
        stats = np.stack([r[2] for r in rows]) if rows else np.zeros((1, len(STATS)), np.float32)
        fm = cls(0.0, np.zeros(N_FEATURES, np.float32), (rng.normal(0, 0.02, (N_FEATURES, rank))).astype(np.float32), stats.mean(0), stats.std(0) + 1e-3)
        if len(rows) < 2:
            return fm
        rate_ = float(np.clip(label.mean(), 1e-3, 1 - 1e-3))
        fm.bias = float(np.log(rate_ / (1 - rate_)))
        gw, gv, gb = np.full_like(fm.w, 1e-2), np.full_like(fm.v, 1e-2), 1e-2
        for _ in range(max(epochs, min(100, 800 * batch // len(rows)))):  # few rows get more passes
            order = rng.permutation(len(rows))
            for lo in range(0, len(order), batch):
                pick = order[lo : lo + batch]
                bounds = np.concatenate([[0], np.cumsum([len(rows[k][0]) for k in pick])])
                i, x, ends = fm._rows(np.concatenate([rows[k][0] for k in pick]), np.concatenate([rows[k][1] for k in pick]), bounds, stats[pick])
                z, total = fm.logits(i, x, ends)
                err = ((1 / (1 + np.exp(-np.clip(z, -30, 30))) - label[pick]) / len(pick)).astype(np.float32)
                n = np.diff(ends)
                e = np.repeat(err, n) * x
                dv = e[:, None] * (np.repeat(total, n, 0) - fm.v[i] * x[:, None])
                order_i = np.argsort(i, kind="stable")
                cut = np.flatnonzero(np.concatenate([[True], np.diff(i[order_i]) != 0]))
                u = i[order_i][cut]
                sw = np.add.reduceat(e[order_i], cut) + decay * fm.w[u]
                sv = np.add.reduceat(dv[order_i], cut, 0) + decay * fm.v[u]
                gw[u] += sw * sw
                gv[u] += sv * sv
                fm.w[u] -= rate * sw / np.sqrt(gw[u])
                fm.v[u] -= rate * sv / np.sqrt(gv[u])
                b = float(err.sum())
                gb += b * b
                fm.bias -= rate * b / gb**0.5
        return fm


def held_out():
    """Whether a row's label is kept from learning: crc32 of the id as text, modulo 5, is 0."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 == 0, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, sample_rows: int = 6000, sample_bytes: int = 128 << 20, **params) -> FactorMachine:
    """Fit on at most ``sample_rows`` labelled ids, those with the lowest hash, none held out, and at most ``sample_bytes`` of features.

    Of rows that repeat an id one is taken, so what comes to the driver is bounded whatever the tables hold.
    """
    known = labels.where("quality is not null and doc_id is not null").where(~held_out()).groupBy("doc_id").agg(F.max("quality").alias("quality"))
    known = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, data, offs in slices(batches):
            ids, weights, bounds, stats = features(data, offs)
            blob = lambda x, t: pa.array([x[a:b].astype(t).tobytes() for a, b in zip(bounds[:-1], bounds[1:], strict=True)], pa.binary())
            yield pa.RecordBatch.from_arrays([rows.column(0).cast(pa.int64()), rows.column(2).cast(pa.int32()), blob(ids, np.int32), blob(weights, np.float16), pa.array([s.tobytes() for s in stats], pa.binary())], ["doc_id", "quality", "ids", "weights", "stats"])

    chosen = docs.select("doc_id", "text").join(F.broadcast(known), "doc_id").select("doc_id", "text", "quality")
    made = chosen.mapInArrow(run, "doc_id long, quality int, ids binary, weights binary, stats binary")
    one = made.groupBy("doc_id").agg(F.min(F.struct("stats", "ids", "weights", "quality")).alias("x")).select("doc_id", "x.*")
    size = F.sum(F.octet_length("ids") + F.octet_length("weights")).over(Window.orderBy(F.xxhash64("doc_id"), "doc_id"))  # at most sample_rows rows
    got = one.withColumn("size", size).where(F.col("size") <= sample_bytes).collect()
    got.sort(key=lambda r: (r.doc_id, r.stats))
    rows = [(np.frombuffer(r.ids, np.int32), np.frombuffer(r.weights, np.float16).astype(np.float32), np.frombuffer(r.stats, np.float32)) for r in got]
    return FactorMachine.fit(rows, np.array([r.quality for r in got], np.float32), **params)


def score_rows(docs: DataFrame, model: FactorMachine, keep_from: float | None = None) -> DataFrame:
    """``(doc_id, held_out, score, predicted)`` of every row, or, with ``keep_from``, the rows of ``docs`` that reach it.

    Null and empty texts are scored on their (empty) statistics. Repeated rows get equal scores.
    Only ``text`` enters a score. An empty table gives no rows.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, data, offs in slices(batches):
            score = shared.value.score(*features(data, offs))
            if keep_from is not None:
                yield rows.filter(pa.array(score >= keep_from))
            else:
                yield pa.RecordBatch.from_arrays([rows.column(0).cast(pa.int64()), rows.column(2), pa.array(score.astype(float)), pa.array((score >= 0.3).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    if keep_from is not None:
        return docs.mapInArrow(run, docs.schema)
    return docs.select("doc_id", "text", held_out().alias("held_out")).mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def run_query(spark: SparkSession, docs: DataFrame, labels: DataFrame) -> DataFrame:
    return score_rows(docs, train(docs, labels))
