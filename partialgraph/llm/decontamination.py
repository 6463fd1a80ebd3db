"""Benchmark decontamination: q-gram lemma filter in diagonal bands, then banded alignment.

Texts and items are compared on their lower-cased letters and digits alone.  An item is cut into
overlapping windows of each size in WINDOWS, each with an edit budget k of EDIT_PERCENT of its
length n.  By the q-gram lemma an occurrence with at most k edits shares at least
n + 1 - q - k * q q-grams with the window, all on diagonals that differ by at most 2k, hence in
one of the overlapping bands of 4k + 1 diagonals.  Bands that reach the bound are verified by a
banded alignment.  A document is contaminated by an item that has a window in it: every verbatim
excerpt of 79 characters holds a whole window of 60, and a match covers 54 characters of the
text at least (or nine tenths of an item of under 60).

Windows so short that the bound for Q falls below 1 (items of under 32 characters) have an index
of their own with q-grams of SHORT_Q, for which it does not.

The index of the items is broadcast; its size is checked against MAX_ITEM_CHARS, and a larger
benchmark is processed in slices of that size, one pass over the documents for each.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, few_or_shuffled

Q, SHORT_Q = 8, 5
EDIT_PERCENT = 10
#: (size, stride): the short ones find excerpts, the long ones items with their edits close together.
WINDOWS = ((160, 80), (60, 20))
MAX_ITEM_CHARS = 8_000_000
BATCH_CHARS = 1 << 17
_FLAT = 0x3000
_NONE = np.uint32(0xFFFFFFFF)
_PLAIN = np.array([chr(c).isalnum() for c in range(_FLAT)])
_RNG = np.random.default_rng(99)
_FACTORS = _RNG.integers(0, 2**63, Q, dtype=np.uint64) | np.uint64(1)
_FILTER_BITS = 20


def normal(text: str | None) -> np.ndarray:
    """Code points of the lower-cased letters and digits of a text."""
    codes = np.frombuffer((text or "").lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    plain = _PLAIN[np.minimum(codes, _FLAT - 1)]
    high = np.flatnonzero(codes >= _FLAT)
    if len(high):
        plain[high] = [chr(c).isalnum() for c in codes[high]]
    return codes[plain]


def gram_hashes(codes: np.ndarray, q: int = Q) -> np.ndarray:
    n = max(0, len(codes) - q + 1)
    out = np.zeros(n, np.uint64)
    wide = codes.astype(np.uint64)
    for k in range(q):
        out += wide[k : k + n] * _FACTORS[k]
    out ^= out >> np.uint64(32)
    return out * np.uint64(0x9E3779B97F4A7C15)


def _bound(length, q: int):
    """Least number of q-grams that a window shares with each of its occurrences."""
    return length + 1 - q - length * EDIT_PERCENT // 100 * q


class Index:
    """Windows of the items, and which of them hold each q-gram where.

    ``short`` is the index of those windows that need shorter q-grams, or None.
    """

    def __init__(self, items: list[tuple[int, str]], q: int = Q):
        self.q, self.short = q, None
        self.windows: list[tuple[int, int, np.ndarray]] = []
        whole, owner, short = [], [], []
        for item, text in items:
            codes = normal(text)
            if len(codes) < Q:
                continue
            if _bound(len(codes), q) < 1:
                short.append((item, text))
                continue
            cuts = set()
            for size, stride in WINDOWS:
                last = max(0, len(codes) - size)
                cuts |= {(at, min(len(codes), at + size)) for at in (*range(0, last + 1, stride), last)}
            self.windows += [(item, at, codes[at:end]) for at, end in sorted(cuts)]
            owner += [len(whole)] * len(cuts)
            whole.append(codes)
        if short:
            self.short = Index(short, SHORT_Q)
        self.length = np.array([len(w) for _, _, w in self.windows], np.int64)
        self.budget = self.length * EDIT_PERCENT // 100
        self.least = _bound(self.length, q)
        # Places: the q-grams of all items in one row, and the windows that hold each of them.
        hashes = [gram_hashes(c, q) for c in whole]
        self.begin = np.cumsum([0, *map(len, hashes)])
        flat = np.concatenate(hashes) if hashes else np.empty(0, np.uint64)
        self.owner = np.repeat(np.arange(len(hashes)), np.diff(self.begin))
        self.longest = int(np.diff(self.begin).max(initial=0))
        start = np.array([self.begin[i] + at for i, (_, at, _) in zip(owner, self.windows, strict=True)], np.int64)
        grams = self.length - q + 1
        covers = np.repeat(start, grams) + np.arange(grams.sum()) - np.repeat(np.cumsum(grams) - grams, grams)
        by_place = np.argsort(covers, kind="stable")
        self.holders, self.start = np.repeat(np.arange(len(grams)), grams)[by_place], start
        self.held = np.searchsorted(covers[by_place], np.arange(len(flat) + 1))
        self.easiest = np.full(len(hashes), 1 << 40)
        np.minimum.at(self.easiest, np.array(owner, int), self.least)
        order = np.argsort(flat, kind="stable")
        self.place = order
        self.grams, self.first, self.many = np.unique(flat[order], return_index=True, return_counts=True)
        self.filter = np.zeros(1 << _FILTER_BITS, bool)
        self.filter[self.grams >> np.uint64(64 - _FILTER_BITS)] = True

    def hits(self, grams: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(text position, window, window position) of q-grams in common, without those that lie too lonely.

        A hit stays where its item has as many hits as the easiest of its windows needs, in a
        band at least as wide as any window's.
        """
        at = np.flatnonzero(self.filter[grams >> np.uint64(64 - _FILTER_BITS)])
        slot = np.minimum(np.searchsorted(self.grams, grams[at]), max(0, len(self.grams) - 1))
        same = self.grams[slot] == grams[at] if len(self.grams) else np.zeros(0, bool)
        at, slot = at[same], slot[same]
        at, place = _spread(at, self.place, self.first[slot], self.many[slot])
        if len(at):
            owner = self.owner[place]
            low = (at - place + self.begin[owner] + self.longest) // (2 * int(self.budget.max()) + 1)
            key = owner * (int(low.max()) + 2) + low
            if (most := int(key.max())) >= 1 << 22:  # too many cells to count in one array
                cells, key = np.unique(key, return_inverse=True)
                near = np.diff(cells) == 1
                count = np.bincount(key)
                left, right = np.r_[0, count[:-1] * near], np.r_[count[1:] * near, 0]
            else:
                count = np.bincount(key, minlength=most + 1)
                left, right = np.r_[0, count[:-1]], np.r_[count[1:], 0]
            stay = (count + np.maximum(left, right))[key] >= self.easiest[owner]
            at, place = at[stay], place[stay]
        again, window = _spread(np.arange(len(at)), self.holders, self.held[place], self.held[place + 1] - self.held[place])
        return at[again], window, place[again] - self.start[window]


def _spread(of: np.ndarray, values: np.ndarray, first: np.ndarray, many: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each of ``of`` beside each of its ``many`` values from ``first`` on."""
    where = np.repeat(first, many) + np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
    return np.repeat(of, many), values[where]


def band_distances(text: np.ndarray, windows: np.ndarray, diagonals: np.ndarray, half: int, budget: int) -> tuple[np.ndarray, np.ndarray]:
    """Least edits of each of the windows, of one length, against any stretch of the text on diagonals within ``half`` of its own.

    Gives edits and ends of the stretches; edits are budget + 1 where more than ``budget`` are needed.
    """
    width, n = 2 * half + 1, windows.shape[1]
    offsets = diagonals[:, None] - half + np.arange(width)
    row = np.where((offsets >= 0) & (offsets <= len(text)), 0, budget + 1)
    slots = np.arange(width)
    live = np.arange(len(windows))
    edits, ends = np.full(len(windows), budget + 1), np.full(len(windows), -1)
    # Codes that no text has stand around it.
    margin = n + 2 * width
    padded = np.concatenate([np.full(margin, _NONE), text, np.full(margin, _NONE)])
    at = np.clip(offsets, -margin, len(text) + margin - n) + margin
    inside = padded != _NONE
    for i in range(n):
        here = at + i  # the text character that a slot's diagonal pairs with character i of its window
        new = row + (padded[here] != windows[:, i, None])
        new[~inside[here]] = budget + 1
        new[:, :-1] = np.minimum(new[:, :-1], row[:, 1:] + 1)
        new = np.minimum.accumulate(new - slots, axis=1) + slots
        row = np.minimum(new, budget + 1)
        if i % 4 == 3:
            keep = row.min(axis=1) <= budget
            if not keep.all():
                row, at, offsets, windows, live = row[keep], at[keep], offsets[keep], windows[keep], live[keep]
                if not len(live):
                    return edits, ends
    best = row.argmin(axis=1)
    edits[live], ends[live] = row[np.arange(len(live)), best], offsets[np.arange(len(live)), best] + n
    return edits, ends


def occurrences(codes: np.ndarray, grams: np.ndarray, index: Index) -> list[tuple[int, int, int, int]]:
    """(item, edits, begin, end) of one verified window for each item in a normalised text."""
    at, window, place = index.hits(grams)
    if not len(at):
        return []
    diagonal = at - place
    step = 2 * index.budget[window] + 1
    low = (diagonal + (1 << 40)) // step
    found: dict[int, tuple[int, int, int]] = {}
    # Bands are twice as wide as they are apart: any 2k + 1 neighbouring diagonals are in one.
    key = np.stack([np.r_[window, window], np.r_[low, low - 1]])
    share = np.r_[place, place]
    order = np.lexsort((share, key[1], key[0]))
    key, share = key[:, order], share[order]
    new = np.r_[True, (key[:, 1:] != key[:, :-1]).any(0)]
    fresh = new | np.r_[True, share[1:] != share[:-1]]  # a place of the window counts once
    group = np.cumsum(new) - 1
    counts = np.bincount(group, fresh)
    heads = np.flatnonzero(new)
    heads = heads[counts >= index.least[key[0, heads]]]
    w = key[0, heads]
    for n in np.unique(index.length[w]):
        own = index.length[w] == n
        k = int(n) * EDIT_PERCENT // 100
        centres = (key[1, heads[own]] + 1) * (2 * k + 1) - (1 << 40)
        edits, ends = band_distances(codes, np.stack([index.windows[x][2] for x in w[own]]), centres, 2 * k + 1, k)
        for i in np.flatnonzero(edits <= k):
            item = index.windows[w[own][i]][0]
            one = (int(edits[i]), int(ends[i]) - int(n), int(ends[i]))
            found[item] = min(found.get(item, one), one)
    return sorted((item, *one) for item, one in found.items())


def _found(texts: list[str | None], index: Index):
    """(number of the text, item, edits, begin, end) of the matches in a batch of texts."""
    begin = 0
    while begin < len(texts):
        end, held = begin, 0
        while end < len(texts) and (end == begin or held < BATCH_CHARS):
            held += len(texts[end] or "")
            end += 1
        lengths = [len(t.lower()) if t else 0 for t in texts[begin:end]]
        # One normalisation and one hash pass for the batch; texts are cut apart after.
        joined = "".join(t.lower() for t in texts[begin:end] if t)
        raw = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
        plain = _PLAIN[np.minimum(raw, _FLAT - 1)]
        high = np.flatnonzero(raw >= _FLAT)
        if len(high):
            plain[high] = [chr(c).isalnum() for c in raw[high]]
        ends = np.r_[0, np.cumsum(plain)][np.cumsum([0, *lengths])]
        codes = raw[plain]
        for own in filter(None, (index, index.short)):
            grams = gram_hashes(codes, own.q)
            maybe = np.r_[0, np.cumsum(own.filter[grams >> np.uint64(64 - _FILTER_BITS)])]
            least = own.least.min() if len(own.least) else 1 << 60
            for i in range(end - begin):
                a, b = int(ends[i]), int(ends[i + 1])
                stop = max(a, b - own.q + 1)
                if stop > a and maybe[stop] - maybe[a] >= least:
                    for match in occurrences(codes[a:b], grams[a:stop], own):
                        yield begin + i, *match
        begin = end


def _scan(shared):
    def run(batch_iter):
        for batch in batch_iter:
            ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            out = [(ids[i], *match) for i, *match in _found(texts, shared.value)]
            columns = list(zip(*out, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int64()), *[pa.array(c, pa.int32()) for c in columns[2:]]], ["doc_id", "item_id", "edits", "begin", "end"])

    return run


def _clean(shared):
    def run(batch_iter):
        for batch in batch_iter:
            keep = np.ones(batch.num_rows, bool)
            keep[[i for i, *_ in _found(batch.column("text").to_pylist(), shared.value)]] = False
            yield batch.filter(pa.array(keep))

    return run


def _slices(benchmark: DataFrame):
    """Indexes of slices of the benchmark of at most MAX_ITEM_CHARS characters (or one item) each, one at a time."""
    rows = benchmark.where("item_id is not null and text is not null").select(F.col("item_id").cast("long").alias("item_id"), "text").distinct()
    total = rows.agg(F.sum(F.length("text"))).first()[0] or 0
    parts = int(-(-total // MAX_ITEM_CHARS)) or 1
    for part in range(parts):
        own = rows.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(parts)) == part).collect()
        yield Index(sorted((r.item_id, r.text) for r in own))


def contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(doc_id, item_id, edits, begin, end) for each document and item with a window in it.

    ``edits`` are those of the best window verified; begin and end count normalised characters.
    Null and empty texts hold nothing, rows without doc_id are left out, items with fewer than
    Q letters and digits match nothing.  Repeated rows are found once; other columns are ignored.
    """
    source = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    found = None
    for index in _slices(benchmark):
        shared = docs.sparkSession.sparkContext.broadcast(index)
        part = source.mapInArrow(_scan(shared), "doc_id long, item_id long, edits int, begin int, end int")
        found = part if found is None else found.union(part)
    return found.groupBy("doc_id", "item_id").agg(F.min(F.struct("edits", "begin", "end")).alias("best")).select("doc_id", "item_id", "best.edits", "best.begin", "best.end")


def remove_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of docs, all columns, whose doc_id no contaminated row bears; rows without doc_id stay.

    Rows that share a doc_id go together; keep_clean judges each row by its own text.
    """
    bad = cut(contaminated(docs, benchmark).select(F.col("doc_id").alias("__bad")).distinct())
    return docs.join(few_or_shuffled(bad), docs["doc_id"] == bad["__bad"], "left_anti")


def keep_clean(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The rows of docs, all columns, whose own texts hold no item, whatever their doc_id."""
    for index in _slices(benchmark):
        shared = docs.sparkSession.sparkContext.broadcast(index)
        docs = docs.mapInArrow(_clean(shared), docs.schema)
    return docs
