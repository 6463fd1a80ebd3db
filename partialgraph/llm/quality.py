"""Quality classifier: a generalised additive model with pairwise interactions.

Features of whole texts are binned at quantiles.  Boosting goes round the features in a cycle
and adds, for each, a shallow tree over its bins to that feature's lookup table; then the pairs
of features with the largest remaining gain get two-dimensional tables the same way.  A text is
scored by adding table entries.  Labels are learned from a sample of at most ``MAX_LABELLED``
labelled rows (the only bound here; features, scores and decisions cover every row).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, held_out, texts_of
from .shingles import batches, mix, word_hashes

MAX_LABELLED = 20_000
BINS, PAIR_BINS = 32, 8
CYCLES, PAIR_CYCLES, PAIRS = 60, 30, 8
RATE, RIDGE, LEAVES = 0.1, 1.0, 3
THRESHOLD = 0.7

FEATURES = (
    "log_chars", "log_words", "mean_word", "letters", "uppers", "digits", "marks", "pipes", "bangs",
    "stops", "commas", "newlines", "non_ascii", "short_words", "distinct_words", "top_word", "distinct_pairs", "repeat_next",
)


def _class(chars: str) -> np.ndarray:
    table = np.zeros(256, np.float32)
    table[list(chars.encode())] = 1
    return table


_LETTERS = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ"
_CLASSES = [
    _class(_LETTERS), _class(_LETTERS[26:]), _class("0123456789"), _class("#$%&*@^~<>{}[]\\=+_"), _class("|"), _class("!?"),
    _class("."), _class(",;:"), _class("\n"), np.r_[np.zeros(128), np.ones(128)].astype(np.float32),
]


def features(texts: list[bytes | None]) -> np.ndarray:
    """One row of FEATURES for each text; a null or empty text has zeros throughout."""
    texts = [t or b"" for t in texts]
    out = np.zeros((len(texts), len(FEATURES)), np.float32)
    sizes = np.array([len(t) for t in texts])
    data = np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)
    starts = np.cumsum(sizes + 1) - sizes - 1
    shares = []
    for table in _CLASSES:
        sums = np.add.reduceat(table[data], starts)
        shares.append((sums - table[10]) / np.maximum(sizes, 1))  # less the separator
    words, counts = word_hashes(texts)
    out[:, 0], out[:, 1] = np.log1p(sizes), np.log1p(counts)
    blanks = np.maximum(counts - 1, 0)
    out[:, 2] = np.maximum(sizes - blanks, 0) / np.maximum(counts, 1)
    out[:, 3:13] = np.stack(shares, 1)
    out[:, 4] = shares[1] / np.maximum(shares[0], 1e-6)
    at = 0
    for i, n in enumerate(counts.tolist()):
        if n:
            own = words[at : at + n]
            order = np.sort(own)
            runs = np.diff(np.flatnonzero(np.r_[True, order[1:] != order[:-1], True]))
            pairs = np.sort(mix(own[:-1] * np.uint64(3) + own[1:])) if n > 1 else own
            out[i, 13] = n / max(1, sizes[i])
            out[i, 14] = len(runs) / n
            out[i, 15] = runs.max() / n
            out[i, 16] = (1 + np.count_nonzero(pairs[1:] != pairs[:-1])) / len(pairs)
            out[i, 17] = np.count_nonzero(own[1:] == own[:-1]) / n
        at += n
    return out


def _steps(g: np.ndarray, h: np.ndarray, leaves: int) -> np.ndarray:
    """Newton steps of a tree of at most ``leaves`` intervals over bins with gradients and curvatures."""
    gain = lambda a, b: a * a / (b + RIDGE)
    parts = [(0, len(g))]
    while len(parts) < leaves:
        best = (1e-9, None, None)
        for part in parts:
            lo, hi = part
            left_g, left_h = np.cumsum(g[lo : hi - 1]), np.cumsum(h[lo : hi - 1])
            if len(left_g):
                all_g, all_h = g[lo:hi].sum(), h[lo:hi].sum()
                gains = gain(left_g, left_h) + gain(all_g - left_g, all_h - left_h) - gain(all_g, all_h)
                k = int(gains.argmax())
                if gains[k] > best[0]:
                    best = (gains[k], part, lo + k + 1)
        if best[1] is None:
            break
        parts.remove(best[1])
        parts += [(best[1][0], best[2]), (best[2], best[1][1])]
    out = np.empty(len(g))
    for lo, hi in parts:
        out[lo:hi] = g[lo:hi].sum() / (h[lo:hi].sum() + RIDGE)
    return out


def _pair_steps(g: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, float]:
    """Steps and gain of the best tree with one cut of the first axis and one of the second on either side."""
    gain = lambda a, b: a * a / (b + RIDGE)
    best_gain, best = -1.0, None
    for c in range(1, len(g)):
        total, steps = 0.0, np.empty_like(g)
        for side in (slice(0, c), slice(c, None)):
            sg, sh = g[side].sum(0), h[side].sum(0)
            left_g, left_h = np.cumsum(sg)[:-1], np.cumsum(sh)[:-1]
            gains = gain(left_g, left_h) + gain(sg.sum() - left_g, sh.sum() - left_h)
            k = int(gains.argmax())
            total += gains[k]
            steps[side, : k + 1] = left_g[k] / (left_h[k] + RIDGE)
            steps[side, k + 1 :] = (sg.sum() - left_g[k]) / (sh.sum() - left_h[k] + RIDGE)
        if total > best_gain:
            best_gain, best = total, steps
    return best, best_gain - gain(g.sum(), h.sum())


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class AdditiveModel:
    """Lookup tables of features and of pairs; empty training data give the constant 0.5."""

    def __init__(self, x: np.ndarray, y: np.ndarray):
        rate = (y.sum() + 1) / (len(y) + 2)
        self.base = float(np.log(rate / (1 - rate)))
        quantiles = lambda n: [np.unique(np.quantile(c, np.arange(1, n) / n)) if len(c) else np.empty(0) for c in x.T]
        self.edges, self.pair_edges = quantiles(BINS), quantiles(PAIR_BINS)
        self.tables = [np.zeros(BINS) for _ in self.edges]
        self.pairs: list[tuple[int, int]] = []
        self.pair_tables: list[np.ndarray] = []
        if len(y) and 0 < y.sum() < len(y):
            self._fit(x, y)

    def _bins(self, x: np.ndarray, edges) -> list[np.ndarray]:
        return [np.searchsorted(e, x[:, j], "right") for j, e in enumerate(edges)]

    def _fit(self, x: np.ndarray, y: np.ndarray) -> None:
        bins, coarse = self._bins(x, self.edges), self._bins(x, self.pair_edges)
        raw = np.full(len(y), self.base)

        def slopes():
            p = _sigmoid(raw)
            return y - p, p * (1 - p)

        for _ in range(CYCLES):
            for j, b in enumerate(bins):
                g, h = slopes()
                step = RATE * _steps(np.bincount(b, g, BINS), np.bincount(b, h, BINS), LEAVES)
                self.tables[j] += step
                raw += step[b]
        g, h = slopes()
        cells = {(i, j): coarse[i] * PAIR_BINS + coarse[j] for i in range(len(coarse)) for j in range(i)}
        table = lambda c, v: np.bincount(c, v, PAIR_BINS**2).reshape(PAIR_BINS, PAIR_BINS)
        gains = {p: _pair_steps(table(c, g), table(c, h))[1] for p, c in cells.items()}
        self.pairs = sorted(gains, key=lambda p: (-gains[p], p))[:PAIRS]
        self.pair_tables = [np.zeros((PAIR_BINS, PAIR_BINS)) for _ in self.pairs]
        for _ in range(PAIR_CYCLES):
            for k, p in enumerate(self.pairs):
                g, h = slopes()
                step = RATE * _pair_steps(table(cells[p], g), table(cells[p], h))[0]
                self.pair_tables[k] += step
                raw += step.ravel()[cells[p]]

    def scores(self, x: np.ndarray) -> np.ndarray:
        raw = np.full(len(x), self.base)
        for t, b in zip(self.tables, self._bins(x, self.edges), strict=True):
            raw += t[b]
        coarse = self._bins(x, self.pair_edges)
        for (i, j), t in zip(self.pairs, self.pair_tables, strict=True):
            raw += t[coarse[i], coarse[j]]
        return _sigmoid(raw)


def _measure(batch_iter):
    for batch in batch_iter:
        texts = texts_of(batch.column("text"))
        for begin, end in batches(texts):
            x = features(texts[begin:end])
            flat = pa.FixedSizeListArray.from_arrays(pa.array(x.ravel()), len(FEATURES)).cast(pa.list_(pa.float32()))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(begin, end - begin), flat], ["doc_id", "x"])


def training_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, quality, x) of labelled documents that are not held out: all, or those of MAX_LABELLED labels in order of hash.

    Only these texts are measured.  Of rows that share a doc_id the one with the least hash of its
    text stands for all, so there are never more rows than labels.
    """
    known = labels.where("quality is not null and doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality"))
    known = cut(known.where(~held_out(F.col("doc_id"))).orderBy(F.xxhash64("doc_id"), "doc_id", "quality").limit(MAX_LABELLED))
    ids = F.broadcast(known.select("doc_id").distinct())  # at most MAX_LABELLED rows
    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(ids, "doc_id", "left_semi")
    first = F.min_by("text", F.struct(F.xxhash64("text"), "text"))
    once = source.groupBy("doc_id").agg(first.alias("text"))
    return once.mapInArrow(_measure, "doc_id long, x array<float>").join(F.broadcast(known), "doc_id")


def train(docs: DataFrame, labels: DataFrame) -> AdditiveModel:
    """Fit on training_rows, in order of doc_id and label."""
    rows = training_rows(docs, labels).select("doc_id", "quality", "x").toArrow()  # at most MAX_LABELLED rows
    order = np.lexsort((rows.column("quality").to_numpy(), rows.column("doc_id").to_numpy()))
    x = rows.column("x").combine_chunks().flatten().to_numpy().reshape(-1, len(FEATURES))
    return AdditiveModel(x[order].astype(np.float64), (rows.column("quality").to_numpy() > 0).astype(float)[order])


def classify(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row of docs; labels, lang, source and doc_id are no features.

    Null and empty texts are scored like any other from features of zero; without usable labels
    of both kinds the score is a constant.  Repeated rows come back repeated, and a null doc_id
    only means that no label is known.  Other columns are ignored, whatever their names.
    """
    shared = docs.sparkSession.sparkContext.broadcast(train(docs, labels))

    def run(batch_iter):
        for batch in batch_iter:
            texts = texts_of(batch.column("text"))
            for begin, end in batches(texts):
                part = batch.slice(begin, end - begin)
                scores = shared.value.scores(features(texts[begin:end]).astype(np.float64))
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("held"), pa.array(scores), pa.array((scores >= THRESHOLD).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(docs["doc_id"]).alias("held"), "text")
    return source.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows of docs, all columns, whose texts the classifier does not reject."""
    shared = docs.sparkSession.sparkContext.broadcast(train(docs, labels))

    def run(batch_iter):
        for batch in batch_iter:
            texts = texts_of(batch.column("text"))
            good = [shared.value.scores(features(texts[b:e]).astype(np.float64)) >= THRESHOLD for b, e in batches(texts)]
            yield batch.filter(pa.array(np.concatenate(good) if good else np.empty(0, bool)))

    return docs.mapInArrow(run, docs.schema)
