"""Vectorised pre-tokenisation: whole batches of texts are cut into pre-tokens with numpy.

The public pattern of byte-level BPE vocabularies cuts a text into contractions, runs of letters, of digits,
of other visible characters (each with one leading blank) and of white space. Here the code points of a batch
are looked up in a table of classes, and the pattern's rules become comparisons of neighbouring classes. Texts
with an apostrophe take the pattern itself, since contractions depend on where the token before ended.
Equal pre-tokens of a batch are found by two 64-bit hashes, so that each distinct one is encoded once.
"""

from __future__ import annotations

import functools
import itertools
import sys
import unicodedata
from collections.abc import Callable, Iterator

import numpy as np
import regex

from .common import pass_ranges

#: Texts are gathered up to this many characters for one numpy pass; a longer text is a pass of its own.
PASS_CHARS = 500_000
#: Passes whose new pre-tokens are encoded together.
PASSES = 12
#: Longer pre-tokens are told apart by their characters alone and are not remembered.
LONG = 256

OTHER, LETTER, DIGIT, SPACE, EDGE = 0, 1, 2, 3, 4
#: The characters that are white space for the pattern.
WHITE = [*range(9, 14), 0x20, 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]

_classes: np.ndarray | None = None


def char_classes() -> np.ndarray:
    global _classes
    if _classes is None:
        table = np.zeros(sys.maxunicode + 1, np.uint8)
        for c in range(sys.maxunicode + 1):
            kind = unicodedata.category(chr(c))[0]
            if kind == "L":
                table[c] = LETTER
            elif kind == "N":
                table[c] = DIGIT
        table[WHITE] = SPACE
        _classes = table
    return _classes


def _starts(codes: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """Places where a pre-token starts; ``bounds`` are the starts of the texts and the end."""
    n = len(codes)
    kind = char_classes()[codes]
    first = np.zeros(n + 1, bool)
    first[bounds] = True
    before = np.empty(n, np.uint8)
    before[0] = EDGE
    before[1:] = kind[:-1]
    before[first[:n]] = EDGE
    space = kind == SPACE
    blank = codes == 32
    # the last white-space character of a run that is followed by visible text of the same document
    last = np.zeros(n, bool)
    last[:-1] = space[:-1] & ~space[1:] & ~first[1:n]
    joins = np.zeros(n, bool)  # visible characters whose token began with the blank before
    joins[1:] = (last & blank)[:-1]
    start = (kind != before) & ~joins
    start |= last & (before == SPACE)  # that character leaves the run of white space
    start[first[:n]] = True
    return np.flatnonzero(start)


#: Stands for the hashes of long pre-tokens; no number comes twice.
_serial = itertools.count()
MULTIPLIERS = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)
#: Powers are kept for one block of this many symbols (a power of two) and used again in each block.
BLOCK = 1 << 16


@functools.cache
def _powers(which: int, sign: int) -> np.ndarray:
    """m^0, m^1, ... of one multiplier, or (``sign`` -1) of its inverse modulo 2^64, for one block."""
    steps = np.full(BLOCK, pow(MULTIPLIERS[which], sign, 1 << 64), np.uint64)
    steps[0] = 1
    return np.multiply.accumulate(steps)


def _by_block(values: np.ndarray, factors: np.ndarray) -> None:
    """Multiply values[i] by factors[i mod BLOCK], in place."""
    whole = len(values) // BLOCK * BLOCK
    values[:whole].reshape(-1, BLOCK)[...] *= factors
    values[whole:] *= factors[: len(values) - whole]


def _over_blocks(sums: np.ndarray, starts: np.ndarray, ends: np.ndarray, which: int) -> np.ndarray:
    """Hashes of spans that leave the block in which they start: block by block, each with its own factor."""
    inverse = _powers(which, -1)
    inside = starts & (BLOCK - 1)
    at = starts - inside + BLOCK
    out = (sums[at] - sums[starts]) * inverse[inside]
    step = np.uint64(pow(MULTIPLIERS[which], BLOCK, 1 << 64))
    factor = step * inverse[inside]
    live = np.arange(len(starts))
    while len(live):
        stop = np.minimum(ends[live], at[live] + BLOCK)
        out[live] += (sums[stop] - sums[at[live]]) * factor[live]
        factor[live] *= step
        at[live] = stop
        live = live[stop < ends[live]]
    return out


def span_hash(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, which: int = 0) -> np.ndarray:
    """A 64-bit polynomial hash of each data[start:end]; ``which`` of two. Equal spans have equal hashes wherever
    they are."""
    wide = data.astype(np.uint64)
    wide += np.uint64(1)
    _by_block(wide, _powers(which, 1))
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(wide, out=sums[1:])
    out = sums[ends] - sums[starts]
    out *= _powers(which, -1)[starts & (BLOCK - 1)]
    over = np.flatnonzero((starts | (BLOCK - 1)) < ends - 1)
    if len(over):
        out[over] = _over_blocks(sums, starts[over], ends[over], which)
    return out


def piece_hashes(data: np.ndarray, size: int) -> np.ndarray:
    """The first hash of each piece of ``size`` symbols, by its start."""
    n = len(data) - size + 1
    wide = data.astype(np.uint64)
    wide += np.uint64(1)
    _by_block(wide, _powers(0, 1))
    sums = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(wide, out=sums[1:])
    out = sums[size:] - sums[:n]
    _by_block(out, _powers(0, -1))
    if size > BLOCK:
        over = np.arange(n)
    else:
        over = (np.arange(BLOCK, n + size, BLOCK)[:, None] - np.arange(1, size)).ravel()
        over = over[over < n]
    if len(over):
        out[over] = _over_blocks(sums, over, over + size, 0)
    return out


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Both hashes of each data[start:end]."""
    return span_hash(data, starts, ends, 0), span_hash(data, starts, ends, 1)


class Pass:
    """One batch of texts, cut: distinct pre-tokens as spans of ``joined`` with two hashes each, ``which`` of
    them each pre-token is, in order, and the pre-tokens ``bounds[i]:bounds[i+1]`` of text i."""

    def __init__(self, joined: str, starts, ends, a, b, which, bounds):
        self.joined, self.starts, self.ends, self.a, self.b, self.which, self.bounds = joined, starts, ends, a, b, which, bounds

    def pieces(self, of: np.ndarray) -> list[bytes]:
        spans = zip(self.starts[of].tolist(), self.ends[of].tolist(), strict=True)
        return [self.joined[s:e].encode("utf-8", "surrogatepass") for s, e in spans]


def cut_pass(texts: list[str], pattern: str) -> Pass:
    joined = "".join(texts)
    lengths = np.fromiter(map(len, texts), np.int64, len(texts))
    bounds = np.concatenate([[0], np.cumsum(lengths)])
    if not joined:
        none, hashes = np.zeros(0, np.int64), np.zeros(0, np.uint64)
        return Pass("", none, none, hashes, hashes, none, np.zeros(len(texts) + 1, np.int64))
    codes = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
    starts = _starts(codes, bounds)
    if "'" in joined:  # contractions: the pattern decides for these texts
        parts, find = [], regex.compile(pattern).finditer
        edges = np.searchsorted(starts, bounds)
        for i, text in enumerate(texts):
            if "'" in text:
                parts.append(np.fromiter((m.start() for m in find(text)), np.int64) + bounds[i])
            else:
                parts.append(starts[edges[i] : edges[i + 1]])
        starts = np.concatenate(parts)
    ends = np.append(starts[1:], len(codes))
    a, b = span_hashes(codes, starts, ends)
    long = np.flatnonzero(ends - starts > LONG)
    for i in long.tolist():  # equal long pre-tokens need not be found
        a[i], b[i] = next(_serial), 0
    a, b, at, which = distinct(a, b)
    return Pass(joined, starts[at], ends[at], a, b, which, np.searchsorted(starts, bounds))


class Cache:
    """What pre-tokens encode to: a sorted index of their hashes into one array of ids. Past ``most`` entries it
    starts anew, so that memory stays bounded."""

    def __init__(self, encode: Callable[[list[bytes]], tuple[np.ndarray, np.ndarray]], most: int = 1_000_000):
        self.encode, self.most = encode, most
        self._clear()

    def _clear(self) -> None:
        self.a, self.b = np.zeros(0, np.uint64), np.zeros(0, np.uint64)
        self.begin, self.size = np.zeros(0, np.int64), np.zeros(0, np.int64)
        self.flat, self.used = np.zeros(1 << 16, np.int32), 0

    def find(self, cut: Pass) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Which of the distinct pre-tokens are known, and their places in ``flat``."""
        if not len(self.a):
            none = np.zeros(len(cut.a), np.int64)
            return none.astype(bool), none, none.copy()
        at = np.minimum(np.searchsorted(self.a, cut.a), len(self.a) - 1)
        known = (self.a[at] == cut.a) & (self.b[at] == cut.b) & (cut.ends - cut.starts <= LONG)
        return known, self.begin[at], self.size[at]

    def resolve(self, cuts: list[Pass]) -> list[tuple[np.ndarray, np.ndarray]]:
        """For each cut: where the ids of its distinct pre-tokens stand in ``flat``, and how many they are."""
        if len(self.a) > self.most or self.used > 16 * self.most:
            self._clear()
        places, missing = [], []
        for cut in cuts:
            known, begin, size = self.find(cut)
            places.append((begin, size))
            missing.append(np.flatnonzero(~known))
        count = np.array([len(m) for m in missing])
        if not count.sum():
            return places
        a = np.concatenate([cut.a[m] for cut, m in zip(cuts, missing, strict=True)])
        b = np.concatenate([cut.b[m] for cut, m in zip(cuts, missing, strict=True)])
        a, b, at, which = distinct(a, b)
        in_cut = np.searchsorted(np.cumsum(count), at, side="right")
        place = np.concatenate(missing)[at]
        words, short, order = [], [], np.argsort(in_cut, kind="stable")
        for k, cut in enumerate(cuts):
            of = place[order[np.searchsorted(in_cut[order], k) : np.searchsorted(in_cut[order], k, side="right")]]
            words += cut.pieces(of)
            short.append(cut.ends[of] - cut.starts[of] <= LONG)
        flat, sizes = self.encode(words)
        size_of, begin_of = np.empty(len(words), np.int64), np.empty(len(words), np.int64)
        size_of[order], begin_of[order] = sizes, self.used + np.cumsum(sizes) - sizes
        while len(self.flat) < self.used + len(flat):
            self.flat = np.concatenate([self.flat, np.zeros_like(self.flat)])
        self.flat[self.used : self.used + len(flat)] = flat
        self.used += len(flat)
        stop = 0
        for (begin, size), m in zip(places, missing, strict=True):
            of = which[stop : stop + len(m)]
            begin[m], size[m] = begin_of[of], size_of[of]
            stop += len(m)
        kept = np.empty(len(words), bool)
        kept[order] = np.concatenate(short)
        into = np.searchsorted(self.a, a[kept])
        self.a, self.b = np.insert(self.a, into, a[kept]), np.insert(self.b, into, b[kept])
        self.begin, self.size = np.insert(self.begin, into, begin_of[kept]), np.insert(self.size, into, size_of[kept])
        return places


def distinct(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The distinct pairs of two hashes in order of the first, where each was first met, and which each row is."""
    _, at, which = np.unique(a, return_index=True, return_inverse=True)
    if not np.array_equal(b[at][which], b):  # the first hash does not tell all apart
        _, at, which = np.unique(np.stack([a, b], 1), axis=0, return_index=True, return_inverse=True)
        which = which.reshape(-1)
    return a[at], b[at], at, which


def encoded(texts: list[str], cache: Cache, pattern: str) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """For each pass: its range of texts, the ids of all of them, and where each text's ids end. A few passes
    are cut before their new pre-tokens are encoded together."""
    ranges = list(pass_ranges(texts, PASS_CHARS))
    for k in range(0, len(ranges), PASSES):
        some = ranges[k : k + PASSES]
        cuts = [cut_pass(texts[a:b], pattern) for a, b in some]
        for (a, b), cut, (begin, size) in zip(some, cuts, cache.resolve(cuts), strict=True):
            lens = size[cut.which]
            ends = np.concatenate([[0], np.cumsum(lens)])
            place = np.arange(ends[-1]) + np.repeat(begin[cut.which] - ends[:-1], lens)
            yield a, b, cache.flat[place], ends[cut.bounds[1:]]
