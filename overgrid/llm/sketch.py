"""Word shingles and fast similarity sketches, vectorised over batches of texts.

A sketch has ``t`` coordinates that are filled in rounds. In round i < t every element is hashed to a random
coordinate with a value in [i, i + 1), and a coordinate keeps its least value; in round t + j everything goes to
coordinate j, so that none is ever left empty. Rounds end once all coordinates are filled, which takes about one
pass for a set of t log t elements. Two sets agree in a coordinate with probability equal to their similarity,
and the count of agreements is concentrated as if the coordinates were independent.
"""

from __future__ import annotations

import numpy as np

from .pretokens import span_hash

GOLD, MIX_A, MIX_B = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
SHINGLE = 5

_WHITE = np.zeros(256, bool)
_WHITE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[ord("A") : ord("Z") + 1] += 32


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * MIX_A
    x = (x ^ (x >> np.uint64(27))) * MIX_B
    return x ^ (x >> np.uint64(31))


def words_of(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the words of all texts (lower-cased A-Z, split at ASCII white space), and where the words of
    each text begin, with their end."""
    data = _LOWER[np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)]
    lengths = np.fromiter(map(len, texts), np.int64, len(texts)) + 1
    edge = np.diff((~_WHITE[data]).view(np.int8), prepend=np.int8(0))
    starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    first = np.searchsorted(starts, np.concatenate([[0], np.cumsum(lengths)]))
    return mix(span_hash(data, starts, ends)), first


def shingle_sets(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each text, one after the other, and the bounds of the texts."""
    n = len(texts)
    words, first = words_of(texts)
    if not len(words):
        return np.zeros(0, np.uint64), np.zeros(n + 1, np.int64)
    count = np.diff(first)
    made = np.maximum(count - SHINGLE + 1, np.minimum(count, 1))  # a text with fewer words is one shingle
    size = np.minimum(count, SHINGLE)
    bounds = np.concatenate([[0], np.cumsum(made)])
    owner = np.repeat(np.arange(n), made)
    at = first[owner] + np.arange(bounds[-1]) - bounds[owner]
    out = size[owner].astype(np.uint64)
    for k in range(SHINGLE):
        word = words[np.minimum(at + k, len(words) - 1)]
        out = np.where(k < size[owner], out * GOLD + word, out)
    out = mix(out)
    for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
        if b - a > 1:
            out[a:b].sort()
    fresh = np.ones(len(out), bool)
    fresh[1:] = out[1:] != out[:-1]
    heads = bounds[:-1][made > 0]
    fresh[heads] = True
    return out[fresh], np.concatenate([[0], np.cumsum(fresh)])[bounds]


def set_digests(sets: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits that stand for each set."""
    sums = []
    for salt in (GOLD, MIX_B):
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix(sets + salt))])
        sums.append(mix(total[bounds[1:]] - total[bounds[:-1]] + salt))
    return sums[0], sums[1]


def sketches(sets: np.ndarray, bounds: np.ndarray, t: int) -> np.ndarray:
    """One row of ``t`` values per set; the row of an empty set is meaningless."""
    n = len(bounds) - 1
    empty = np.uint64(2**64 - 1)
    out = np.full(n * t, empty, np.uint64)
    owner = np.repeat(np.arange(n), np.diff(bounds))
    items, row = sets, owner
    for i in range(2 * t):
        h = mix(items + np.uint64((i + 1) * int(GOLD) % (1 << 64)))
        spot = (h >> np.uint64(40)).astype(np.int64) % t if i < t else np.full(len(items), i - t)
        value = np.uint64(i) << np.uint64(40) | (h & np.uint64((1 << 40) - 1))
        np.minimum.at(out, row * t + spot, value)
        open_ = (out.reshape(n, t) == empty).any(1)
        go_on = open_[row]
        if not go_on.any():
            break
        items, row = items[go_on], row[go_on]
    return out.reshape(n, t)


def band_keys(sketch: np.ndarray, bands: int) -> np.ndarray:
    """One 64-bit key per band of each sketch, as signed integers."""
    n, t = sketch.shape
    rows = sketch.reshape(n, bands, t // bands)
    key = np.broadcast_to(np.arange(1, bands + 1, dtype=np.uint64) * GOLD, (n, bands)).copy()
    for k in range(t // bands):
        key = mix(key + rows[:, :, k])
    return key.view(np.int64)
