"""Word shingles of whole texts as 64-bit hashes, batch by batch in numpy.

Words are maximal runs of anything but the six ASCII blanks, with A-Z lower-cased.  A text's
set holds its distinct ``width``-word shingles; a shorter text is one shingle of all its
words, a text without words has the empty set.  Every character of every text is read.
"""

from __future__ import annotations

import numpy as np

BATCH_BYTES = 1 << 18
_SEED = np.random.default_rng(20240229)
_BYTE = _SEED.integers(1, 2**63, 256, dtype=np.uint64)
_BASE = 0x9E3779B97F4A7C15 | 1
_WEIGHT = _SEED.integers(1, 2**63, 64, dtype=np.uint64) | np.uint64(1)
_BLANK = np.zeros(256, bool)
_BLANK[[0x20, *range(0x09, 0x0E)]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash (public-domain splitmix constants)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _powers(n: int, cache: dict = {}) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of the base and of its inverse modulo 2**64."""
    if len(cache.get("up", ())) < n:
        inverse = pow(_BASE, -1, 2**64)
        for name, base in (("up", _BASE), ("down", inverse)):
            steps = np.full(n, base, np.uint64)
            steps[0] = 1
            cache[name] = np.multiply.accumulate(steps)
    return cache["up"][:n], cache["down"][:n]


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words of the texts in order, and the number of words of each text."""
    joined = b"\n".join(texts).lower()
    data = np.frombuffer(joined, np.uint8)
    if not len(data):
        return np.empty(0, np.uint64), np.zeros(len(texts), np.int64)
    blank = _BLANK[data]
    edge = np.flatnonzero(np.diff(blank, prepend=True, append=True))
    starts, ends = edge[::2], edge[1::2]
    up, down = _powers(len(data))
    total = np.empty(len(data) + 1, np.uint64)
    total[0] = 0
    np.cumsum(_BYTE[data] * up, out=total[1:])
    hashes = mix((total[ends] - total[starts]) * down[starts] + (ends - starts).astype(np.uint64))
    borders = np.cumsum([len(t) + 1 for t in texts])
    counts = np.diff(np.searchsorted(starts, borders), prepend=0)
    return hashes, counts


def shingle_sets(texts: list[bytes | None], width: int) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of each text."""
    words, counts = word_hashes([t or b"" for t in texts])
    grams = np.zeros(max(0, len(words) - width + 1), np.uint64)
    for k in range(width if len(grams) else 0):
        grams += words[k : k + len(grams)] * _WEIGHT[k]
    grams = mix(grams)
    out, at = [], 0
    for n in counts.tolist():
        if n >= width:
            own = np.sort(grams[at : at + n - width + 1])
            out.append(own[np.flatnonzero(np.diff(own, prepend=own[0] ^ np.uint64(1)))])
        elif n:
            short = sum((int(h) * int(_WEIGHT[k]) for k, h in enumerate(words[at : at + n])), n << 32) % 2**64
            out.append(mix(np.array([short], np.uint64)))
        else:
            out.append(np.empty(0, np.uint64))
        at += n
    return out


def batches(texts: list[bytes | None], limit: int = BATCH_BYTES):
    """Slices (begin, end) of the list with about ``limit`` bytes of text each."""
    begin, held = 0, 0
    for i, t in enumerate(texts):
        held += len(t or b"") + 1
        if held >= limit:
            yield begin, i + 1
            begin, held = i + 1, 0
    if begin < len(texts):
        yield begin, len(texts)
