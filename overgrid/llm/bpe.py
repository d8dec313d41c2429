"""Byte-level BPE encoding with a hierarchical-bitmap rank queue, and decoding.

All pre-tokens that are not known yet are merged together, as one byte string in which no pair crosses a
border. Each merge rank has a bucket of linked-list positions where a pair of that rank was seen; a bitmap
over the ranks, with a second bitmap over its words, yields the lowest rank with a bucket by find-first-set.
A bucket is taken as a whole: positions whose pair has changed since are stale and skipped, overlapping
pairs are taken from the left, and the merged pairs' new neighbours are put into the buckets of their ranks.
The work grows with the number of bytes and merges, not with a pre-token's length squared.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
from overgrid import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held_texts, ship, trim
from .pretokens import PASS_CHARS, PASSES, Cache, encoded

NONE = np.int32(2**31 - 1)


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


class BitmapQueue:
    """Buckets by rank; two levels of 64-bit words tell which are filled."""

    def __init__(self, ranks: int):
        self.low = [0] * (ranks // 64 + 1)
        self.high = [0] * (len(self.low) // 64 + 1)
        self.buckets: dict[int, list[np.ndarray]] = {}

    def push(self, rank: int, positions: np.ndarray) -> None:
        bucket = self.buckets.get(rank)
        if bucket is None:
            self.buckets[rank] = [positions]
            self.low[rank >> 6] |= 1 << (rank & 63)
            self.high[rank >> 12] |= 1 << (rank >> 6 & 63)
        else:
            bucket.append(positions)

    def push_all(self, ranks: np.ndarray, positions: np.ndarray) -> None:
        """Each position into the bucket of its rank; NONE has no bucket."""
        real = ranks != NONE
        if not real.any():
            return
        ranks, positions = ranks[real], positions[real]
        if len(ranks) < 8:
            for r, p in zip(ranks.tolist(), positions, strict=True):
                self.push(r, np.array([p]))
            return
        order = np.argsort(ranks, kind="stable")
        ranks, positions = ranks[order], positions[order]
        cuts = np.flatnonzero(np.diff(ranks)) + 1
        begins = np.concatenate([[0], cuts])
        for r, part in zip(ranks[begins].tolist(), np.split(positions, cuts), strict=True):
            self.push(r, part)

    def pop(self) -> tuple[int, np.ndarray] | None:
        """The lowest rank with a bucket, and the bucket."""
        for i, word in enumerate(self.high):
            if word:
                j = i << 6 | ((word & -word).bit_length() - 1)
                rank = j << 6 | ((self.low[j] & -self.low[j]).bit_length() - 1)
                self.low[j] &= self.low[j] - 1
                if not self.low[j]:
                    self.high[i] &= ~(1 << (j & 63))
                bucket = self.buckets.pop(rank)
                return rank, bucket[0] if len(bucket) == 1 else np.concatenate(bucket)
        return None


class Merger:
    """Encodes many byte strings at once by the ranks of a vocabulary."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks, self.size = ranks, max(ranks.values()) + 1
        self.tokens: list[bytes] = [b""] * self.size
        for token, rank in ranks.items():
            self.tokens[rank] = token
        self.byte_ids = np.array([ranks[bytes([b])] for b in range(256)], np.int32)
        left, right, made = [], [], []
        self.unsafe = np.zeros(self.size, bool)  # ranks whose merge can bring forth a pair of a lower rank
        for token, rank in ranks.items():
            for k in range(1, len(token)):
                a, b = ranks.get(token[:k]), ranks.get(token[k:])
                if a is not None and b is not None:
                    left.append(a), right.append(b), made.append(rank)
                    if k > 1 and a > rank:
                        self.unsafe[a] = True
                    if len(token) - k > 1 and b > rank:
                        self.unsafe[b] = True
        keys = np.array(left, np.int64) * self.size + np.array(right, np.int64)
        order = np.argsort(keys)
        self.keys, self.made = keys[order], np.array(made, np.int32)[order]

    def pair_ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        keys = a.astype(np.int64) * self.size + b
        at = np.searchsorted(self.keys, keys)
        at[at == len(self.keys)] = 0
        return np.where(self.keys[at] == keys, self.made[at], NONE)

    def encode(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all pieces, and how many each has. A piece that is a token itself is that token."""
        whole = np.array([self.ranks.get(p, -1) for p in pieces], np.int32)
        rest = np.flatnonzero(whole < 0)
        if not len(rest):
            return whole, np.ones(len(pieces), np.int64)
        ids, counts = self._merge([pieces[i] for i in rest.tolist()])
        sizes = np.ones(len(pieces), np.int64)
        sizes[rest] = counts
        out = np.repeat(whole, sizes)
        out[out < 0] = ids
        return out, sizes

    def _merge(self, pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        lengths = np.fromiter(map(len, pieces), np.int64, len(pieces))
        data = np.frombuffer(b"".join(pieces), np.uint8)
        n = len(data)
        ids = np.append(self.byte_ids[data], NONE)
        ends = np.cumsum(lengths)
        owner = np.repeat(np.arange(len(pieces)), lengths)
        after = np.arange(1, n + 2)  # linked list; n stands for the end of a piece
        before = np.arange(-1, n)
        after[ends - 1] = n
        before[ends - lengths] = n
        live = np.ones(n + 1, bool)
        live[n] = False
        pair = np.full(n + 1, NONE, np.int32)  # rank of the pair that starts here, NONE for no pair
        inner = np.flatnonzero(after[:n] != n)
        pair[inner] = self.pair_ranks(ids[inner], ids[inner + 1])
        queue = BitmapQueue(self.size)
        queue.push_all(pair[inner], inner)
        while (got := queue.pop()) is not None:
            rank, at = got
            at = at[live[at] & (pair[at] == rank)]  # the others are stale
            if not len(at):
                continue
            if len(at) > 1:
                at = np.unique(at)
                touch = after[at[:-1]] == at[1:]  # overlaps with the pair before
                if touch.any():
                    run = np.flatnonzero(np.concatenate([[True], ~touch]))
                    inside = np.arange(len(at)) - np.repeat(run, np.diff(np.append(run, len(at))))
                    skipped = at[inside % 2 == 1]
                    at = at[inside % 2 == 0]
                else:
                    skipped = at[:0]
                if self.unsafe[rank]:  # one pair of each piece, then look again
                    lead = np.concatenate([[True], np.diff(owner[at]) != 0])
                    skipped = np.concatenate([skipped, at[~lead]])
                    at = at[lead]
            else:
                skipped = at[:0]
            gone = after[at]
            behind = after[gone]
            ids[at] = rank
            live[gone] = False
            pair[gone] = NONE
            after[at] = behind
            inside = behind != n
            before[behind[inside]] = at[inside]
            pair[at] = NONE
            has = at[inside]
            pair[has] = self.pair_ranks(ids[has], ids[after[has]])
            ahead = before[at]
            ahead = ahead[ahead != n]
            pair[ahead] = self.pair_ranks(ids[ahead], ids[after[ahead]])
            queue.push_all(pair[has], has)
            queue.push_all(pair[ahead], ahead)
            if len(skipped):
                still = skipped[live[skipped] & (pair[skipped] == rank)]
                if len(still):
                    queue.push(rank, still)
        kept = np.flatnonzero(live[:n])
        return ids[kept].astype(np.int32), np.bincount(owner[kept], minlength=len(pieces))


class Codec:
    """Texts to ids and back, with the distinct pre-tokens of earlier batches at hand."""

    def __init__(self, path: str, pattern: str):
        self.pattern = pattern
        self.merger = Merger(load_ranks(path))
        self.tokens = np.array(self.merger.tokens, object)
        self.cache = Cache(self.merger.encode)

    def encode(self, texts: list[str]) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
        return encoded(texts, self.cache, self.pattern)

    def decode(self, ids: np.ndarray) -> bytes:
        return b"".join(self.tokens[ids].tolist())


_codecs: dict[tuple[str, str], Codec] = {}


def codec(name: str, pattern: str) -> Codec:
    """One codec a vocabulary in each Python worker."""
    if (name, pattern) not in _codecs:
        _codecs[name, pattern] = Codec(_tokenizer_assets.path(name), pattern)
    return _codecs[name, pattern]


def encode_decode(df: DataFrame, vocabulary: str = "byte_bpe_multi_50k.tiktoken", id_col: str = "doc_id",
                  text_col: str = "text", keep_ids: bool = False) -> DataFrame:
    """One row per input row: doc_id, n_tokens, ids_sha256, decoded_sha256 and, on request, the ids.

    A null text is empty and has no ids; ids and texts of any length are whole; rows that repeat are encoded
    alike; an empty table gives an empty result. Other columns are not read. The ids are decoded again, and
    decoded_sha256 is that of the bytes which they stand for.
    """
    ship(df.sparkSession)
    pattern = _tokenizer_assets.PATTERN

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec_ = codec(vocabulary, pattern)
        decimals = np.array([str(i) for i in range(codec_.merger.size)], object)
        for batch in batches:
            for first, texts in held_texts(batch.column(1), PASSES * PASS_CHARS):
                for begin, end, ids, ends in codec_.encode(texts):
                    sizes, one, two, each, at = [], [], [], [], 0
                    words, parts = decimals[ids].tolist(), codec_.tokens[ids].tolist()
                    for stop in ends.tolist():
                        sizes.append(stop - at)
                        one.append(hashlib.sha256(",".join(words[at:stop]).encode()).hexdigest())
                        two.append(hashlib.sha256(b"".join(parts[at:stop])).hexdigest())
                        if keep_ids:
                            each.append(ids[at:stop])
                        at = stop
                    out = {"doc_id": batch.column(0).slice(first + begin, end - begin), "n_tokens": pa.array(sizes, pa.int64()), "ids_sha256": pa.array(one, pa.string()), "decoded_sha256": pa.array(two, pa.string())}
                    yield pa.RecordBatch.from_pydict(out | ({"ids": pa.array(each, pa.list_(pa.int32()))} if keep_ids else {}))
            trim()

    kind = dict(df.dtypes)[id_col]
    schema = f"doc_id {kind}, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * keep_ids
    docs = df.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    return docs.mapInArrow(run, schema)
