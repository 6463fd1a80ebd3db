"""Language identification: multinomial naive Bayes over hashed character n-grams.

Counts of all training texts are taken in one pass: each task adds up a languages x buckets
matrix and emits its non-zero cells, which are summed by (language, bucket) with map-side
partial sums.  The matrix of log-probabilities is broadcast in slices of a bounded size
(MAX_LANGUAGES x BUCKETS); texts are scored in batches by gathering its rows, and where there are
more languages than a slice holds, the slices follow one another within the same task.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, held_out

BUCKETS = 1 << 15
ORDERS = (1, 2, 3)
MAX_LANGUAGES = 1000
BATCH_CHARS = 1 << 17
_BLANK, _FLAT = 0x20, 0x3000
_LETTER = np.array([chr(c).isalpha() for c in range(_FLAT)])
_FACTORS = np.array([0x9E3779B1, 0x85EBCA77, 0xC2B2AE3D], np.uint32)


def _letters(codes: np.ndarray) -> np.ndarray:
    known = _LETTER[np.minimum(codes, _FLAT - 1)] & (codes < _FLAT)
    high = np.flatnonzero(codes >= _FLAT)
    if len(high):
        values, back = np.unique(codes[high], return_inverse=True)
        known[high] = np.array([chr(int(v)).isalpha() for v in values])[back]
    return known


def grams(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Buckets of all n-grams, the text that each is from, and which texts hold a letter.

    Texts are lower-cased, whatever is not a letter becomes a blank, and a blank is put before
    and two after; n-grams of blanks only are left out.
    """
    joined = "".join(f" {t.lower() if t else ''}  " for t in texts)
    codes = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
    lengths = np.array([len(t.lower()) if t else 0 for t in texts], np.int64) + 3
    letters = _letters(codes)
    codes = np.where(letters, codes, np.uint32(_BLANK))
    owner = np.repeat(np.arange(len(texts)), lengths)
    lettered = np.zeros(len(texts), bool)
    lettered[owner[letters]] = True
    n = len(codes) - 2
    usable = np.ones(n, bool)
    usable[np.cumsum(lengths)[:-1] - 1] = usable[np.cumsum(lengths)[:-1] - 2] = False
    out, from_text = [], []
    hashed = np.zeros(n, np.uint32)
    some = np.zeros(n, bool)
    for order in range(1, 4):
        at = slice(order - 1, order - 1 + n)
        hashed = (hashed ^ codes[at]) * _FACTORS[order - 1]
        hashed ^= hashed >> np.uint32(13)
        some = some | letters[at]
        if order in ORDERS:
            kept = np.flatnonzero(some & usable)
            out.append(((hashed[kept] * np.uint32(0x27D4EB2F)) >> np.uint32(17)).astype(np.int32))
            from_text.append(owner[kept])
    return np.concatenate(out), np.concatenate(from_text), lettered


def _batches(texts: list[str | None]):
    begin, held = 0, 0
    for i, t in enumerate(texts):
        held += len(t or "") + 3
        if held >= BATCH_CHARS:
            yield begin, i + 1
            begin, held = i + 1, 0
    if begin < len(texts):
        yield begin, len(texts)


def _count(batch_iter):
    found: dict[str, np.ndarray] = {}
    texts_of: dict[str, int] = {}
    for batch in batch_iter:
        texts, langs = batch.column("text").to_pylist(), batch.column("lang").to_pylist()
        for begin, end in _batches(texts):
            buckets, owner, _ = grams(texts[begin:end])
            names = sorted(set(langs[begin:end]))
            number = np.array([names.index(x) for x in langs[begin:end]])
            cells = np.bincount(number[owner] * BUCKETS + buckets, minlength=len(names) * BUCKETS).reshape(-1, BUCKETS)
            for i, name in enumerate(names):
                found[name] = found.get(name, 0) + cells[i]
                texts_of[name] = texts_of.get(name, 0) + int((number == i).sum())
    for name, cells in found.items():
        held = np.flatnonzero(cells)
        buckets, n = np.append(held, -1), np.append(cells[held], texts_of[name])
        yield pa.RecordBatch.from_arrays([pa.array([name] * len(n)), pa.array(buckets, pa.int32()), pa.array(n, pa.int64())], ["lang", "bucket", "n"])


class Model:
    """Log-probabilities of buckets (rows) for each language (columns) and the log prior.

    ``all_texts`` counts the texts of every language, those of other slices included.
    """

    def __init__(self, languages: list[str], counts: np.ndarray, texts: np.ndarray, all_texts: int | None = None, smoothing: float = 0.5):
        self.languages = languages
        smooth = counts.astype(np.float64) + smoothing
        self.table = np.ascontiguousarray(np.log(smooth / smooth.sum(1, keepdims=True)).T.astype(np.float32))
        self.prior = np.log(np.maximum(texts, 1) / max(1, all_texts or texts.sum()))

    def totals(self, buckets: np.ndarray, owner: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For each of n texts: its best language, that one's log score, and the log of the sum of all."""
        total = np.empty((n, len(self.languages)))
        for k in range(len(self.languages)):
            total[:, k] = np.bincount(owner, self.table[buckets, k], n) + self.prior[k]
        most = total.max(1)
        return np.array(self.languages, object)[total.argmax(1)], most, most + np.log(np.exp(total - most[:, None]).sum(1))


def scores(models: list[Model], texts: list[str | None]) -> tuple[list[str], np.ndarray]:
    """Predicted language and its posterior probability; ``und`` and 0 without letters or languages."""
    buckets, owner, lettered = grams(texts)
    names, best, whole = np.full(len(texts), "und", object), np.full(len(texts), -np.inf), np.full(len(texts), -np.inf)
    for model in models:
        name, most, sums = model.totals(buckets, owner, len(texts))
        names, best, whole = np.where(most > best, name, names), np.maximum(most, best), np.logaddexp(whole, sums)
    if not models:
        return ["und"] * len(texts), np.zeros(len(texts))
    return [x if ok else "und" for x, ok in zip(names, lettered, strict=True)], np.where(lettered, np.minimum(1.0, np.exp(best - whole)), 0.0)


def train(docs: DataFrame) -> list[Model]:
    """Learn from text and lang of every row of docs that has both; no sample is taken.

    The languages come in order, in slices of MAX_LANGUAGES, one model for each.
    """
    used = docs.where("text is not null and lang is not null").select("text", F.col("lang").cast("string").alias("lang"))
    cells = used.mapInArrow(_count, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))
    packed = cut(cells.groupBy("lang").agg(F.collect_list("bucket").alias("buckets"), F.collect_list("n").alias("n")))  # at most BUCKETS + 1 cells each
    known = sorted(r.lang for r in packed.select("lang").collect())
    all_texts = packed.select(F.explode(F.arrays_zip("buckets", "n")).alias("c")).where("c.buckets < 0").agg(F.sum("c.n")).first()[0]
    models = []
    for at in range(0, len(known), MAX_LANGUAGES):
        languages = known[at : at + MAX_LANGUAGES]
        number = {x: k for k, x in enumerate(languages)}
        counts, texts = np.zeros((len(languages), BUCKETS), np.int64), np.zeros(len(languages), np.int64)
        for r in packed.where(F.col("lang").between(languages[0], languages[-1])).collect():
            buckets, n = np.array(r.buckets), np.array(r.n)
            counts[number[r.lang]][buckets[buckets >= 0]] = n[buckets >= 0]
            texts[number[r.lang]] = n[buckets < 0].sum()
        models.append(Model(languages, counts, texts, all_texts))
    return models


def predict(docs: DataFrame, models: list[Model]) -> DataFrame:
    """(doc_id, held_out, lang_pred, score) of every row of docs, whole texts.

    Null texts and texts without a letter get ``und`` and score 0, as all do if no language was
    learned; ties go to the language that sorts first.  Other columns are ignored.
    """
    shared = [docs.sparkSession.sparkContext.broadcast(m) for m in models]

    def run(batch_iter):
        for batch in batch_iter:
            texts = batch.column("text").to_pylist()
            for begin, end in _batches(texts):
                names, score = scores([s.value for s in shared], texts[begin:end])
                part = batch.slice(begin, end - begin)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("held"), pa.array(names, pa.string()), pa.array(score)], ["doc_id", "held_out", "lang_pred", "score"])

    source = docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(docs["doc_id"]).alias("held"), "text")
    return source.mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double")


def identify(docs: DataFrame) -> DataFrame:
    """Train on the documents that are not held out, predict all."""
    return predict(docs, train(docs.where(~held_out(docs["doc_id"]))))
