"""Token ids in Simple-8b blocks: word-aligned packing, a block format with offsets, and vectorised reading.

A 64-bit word holds a selector in its top four bits and as many values as fit below it: from 60 values of
one bit to one value of 60 bits. A larger value is escaped: a word with selector 15, then the value itself.
Each document starts a new word, so that blocks are built by joining documents. A file row is one block:

    part, block   order of the blocks (ranges of ascending ids, then place within the range)
    n_ids         ids in the block
    doc_ids, n_tokens, word_at   per document: its id, its count of ids, the word where it starts
    words         the packed words, little-endian
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from overgrid import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import held_texts, shared_path, ship, trim
from .pretokens import PASS_CHARS, PASSES, Cache, encoded

#: Fixed values of the format: values a word and bits a value, for selectors 1 to 14; 15 is the escape.
PER_WORD = (60, 30, 20, 15, 12, 10, 8, 7, 6, 5, 4, 3, 2, 1)
WIDTH = (1, 2, 3, 4, 5, 6, 7, 8, 10, 12, 15, 20, 30, 60)
ESCAPE, PAD = 15, 60
#: A block is closed when it has this many ids.
BLOCK_IDS = 65_536


_small_widths = np.array([i.bit_length() for i in range(1 << 16)], np.uint8)


def widths(values: np.ndarray) -> np.ndarray:
    """Bits that each value needs."""
    if not len(values) or values.max() < 1 << 16:
        return _small_widths[values.astype(np.uint16)]
    out = np.zeros(len(values), np.uint8)
    for shift in (0, 16, 32, 48):
        part = _small_widths[(values >> np.uint64(shift)).astype(np.uint16)]
        out = np.where(part > 0, part + np.uint8(shift), out)
    return out


def pack(values: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Words of all lists, and the count of words up to each list's end; list i is values[ends[i-1]:ends[i]]."""
    n_lists = len(ends)
    starts = np.concatenate([[0], ends[:-1]]).astype(np.int64)
    lens = ends - starts
    # every list is followed by zeros, so that its last word may be partly empty
    shift = np.repeat(np.arange(n_lists) * PAD, lens)
    padded = np.zeros(len(values) + PAD * n_lists, np.uint64)
    padded[np.arange(len(values)) + shift] = values
    width = widths(padded)
    most, reach, pick = width, 1, np.full(len(padded), 14, np.uint8)
    pick[width > 60] = ESCAPE
    for s in range(13, 0, -1):
        count = PER_WORD[s - 1]
        while reach < count:  # the largest width among the next `count` values
            by = min(reach, count - reach)
            most = np.concatenate([np.maximum(most[:-by], most[by:]), most[-by:]])
            reach += by
        pick[most <= WIDTH[s - 1]] = s
    jump = bytes(np.array((0, *PER_WORD, 1), np.uint8)[pick])
    spots, counts = [], np.zeros(n_lists, np.int64)
    add = spots.append
    for i, (start, length) in enumerate(zip((starts + np.arange(n_lists) * PAD).tolist(), lens.tolist(), strict=True)):
        end, had = start + length, len(spots)
        while start < end:
            add(start)
            start += jump[start]
        counts[i] = len(spots) - had
    at = np.array(spots, np.int64)
    chosen = pick[at]
    words = np.zeros(len(at), np.uint64)
    for s in np.unique(chosen).tolist():
        of = np.flatnonzero(chosen == s)
        word = np.full(len(of), s << 60, np.uint64)
        if s != ESCAPE:
            for j in range(PER_WORD[s - 1]):
                word |= padded[at[of] + j] << np.uint64(j * WIDTH[s - 1])
        words[of] = word
    escaped = np.flatnonzero(chosen == ESCAPE)
    total = np.cumsum(counts)
    if len(escaped):
        words = np.insert(words, escaped + 1, padded[at[escaped]])
        total = total + np.searchsorted(escaped, total)
    return words, total


def unpack(words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All values (with the zeros that fill partly empty words), and how many stand before each word."""
    pick = (words >> np.uint64(60)).astype(np.int64)
    raw = np.zeros(len(words), bool)
    for i in np.flatnonzero(pick == ESCAPE).tolist():  # rare; a raw word may look like an escape itself
        if not raw[i]:
            raw[i + 1] = True
    escape = (pick == ESCAPE) & ~raw
    counts = np.array((0, *PER_WORD, 0), np.int64)[pick]
    counts[raw] = 1
    before = np.concatenate([[0], np.cumsum(counts)])
    values = np.zeros(before[-1], np.uint64)
    for s in range(1, 15):
        of = np.flatnonzero((pick == s) & ~raw)
        if len(of):
            mask = np.uint64((1 << WIDTH[s - 1]) - 1)
            for j in range(PER_WORD[s - 1]):
                values[before[of] + j] = (words[of] >> np.uint64(j * WIDTH[s - 1])) & mask
    values[before[:-1][raw]] = words[raw]
    assert not escape.any() or raw[np.flatnonzero(escape) + 1].all()
    return values, before


_caches: dict[str, Cache] = {}


def library_cache(name: str) -> Cache:
    """Distinct pre-tokens through the tokenizers library, one cache a Python worker."""
    if name not in _caches:
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(_tokenizer_assets.path(name))
        tokenizer.encode_special_tokens = True

        def encode(pieces: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
            ids, sizes = [], []
            for k in range(0, len(pieces), 256):  # a few pieces a call, as the words of one text
                words = [p.decode("utf-8", "surrogatepass") for p in pieces[k : k + 256]]
                done = tokenizer.encode(words, is_pretokenized=True, add_special_tokens=False)
                ids.append(np.array(done.ids, np.int32))
                sizes.append(np.bincount(np.array(done.word_ids, np.int64), minlength=len(words)))
            return np.concatenate(ids), np.concatenate(sizes)

        _caches[name] = Cache(encode)
    return _caches[name]


def write_tokens(df: DataFrame, path: str, vocabulary: str = "byte_bpe_50k.json", end_id: int = 0,
                 id_col: str = "doc_id", text_col: str = "text") -> None:
    """Encode every text, append ``end_id``, and write blocks in ascending id order (null ids first, rows that
    share an id in the order of their texts' hashes). Null texts are empty; an empty table writes no blocks."""
    spark = df.sparkSession
    ship(spark)
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    shares = [i / parts for i in range(1, parts)] or [0.5]
    cuts = df.agg(F.percentile_approx(id_col, shares, 10_000)).first()[0] or []
    pattern = _tokenizer_assets.PATTERN

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = library_cache(vocabulary)
        for batch in batches:
            for first, texts in held_texts(batch.column("text"), PASSES * PASS_CHARS):
                for begin, end, ids, ends in encoded(texts, cache, pattern):
                    n = end - begin
                    shift = np.repeat(np.arange(n), np.diff(ends, prepend=0))
                    full = np.full(len(ids) + n, end_id, np.uint64)
                    full[np.arange(len(ids)) + shift] = ids
                    full_ends = ends + np.arange(1, n + 1)
                    words, totals = pack(full, full_ends)
                    data, out, at = words.astype("<u8").tobytes(), [], 0
                    for stop in totals.tolist():
                        out.append(data[at * 8 : stop * 8])
                        at = stop
                    known = batch.column("doc_id").slice(first + begin, n)
                    place = np.searchsorted(np.array(cuts), known.fill_null(0).to_numpy(), side="right") if len(cuts) else np.zeros(n, np.int64)
                    place[known.is_null().to_numpy(zero_copy_only=False)] = 0
                    yield pa.RecordBatch.from_pydict({"part": pa.array(place, pa.int32()), "doc_id": known, "tie": batch.column("tie").slice(first + begin, n),
                                                      "n_tokens": pa.array(np.diff(full_ends, prepend=0), pa.int64()), "words": pa.array(out, pa.binary())})
            trim()

    def gather(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held: list[tuple] = []
        state = {"part": None, "block": 0, "ids": 0}

        def close() -> pd.DataFrame:
            sizes = np.array([len(r[2]) // 8 for r in held])
            row = {"part": state["part"], "block": state["block"], "n_ids": int(state["ids"]), "doc_ids": [r[0] for r in held],
                   "n_tokens": [int(r[1]) for r in held], "word_at": (np.cumsum(sizes) - sizes).tolist(), "words": b"".join(r[2] for r in held)}
            state["block"] += 1
            state["ids"] = 0
            held.clear()
            return pd.DataFrame([row])

        for batch in batches:
            known = batch["doc_id"].isna().to_numpy()
            for part, i, n, words, null in zip(batch["part"], batch["doc_id"], batch["n_tokens"], batch["words"], known, strict=True):
                if held and part != state["part"]:
                    yield close()
                if part != state["part"]:
                    state.update(part=part, block=0, ids=0)
                held.append((None if null else int(i), n, words))
                state["ids"] += n
                if state["ids"] >= BLOCK_IDS:
                    yield close()
        if held:
            yield close()

    docs = df.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    docs = docs.withColumn("tie", F.xxhash64("text"))
    packed = docs.mapInArrow(encode, "part int, doc_id long, tie long, n_tokens long, words binary")
    ordered = packed.repartition(parts, "part").sortWithinPartitions("part", F.col("doc_id").asc_nulls_first(), "tie")
    blocks = ordered.mapInPandas(gather, "part int, block int, n_ids long, doc_ids array<long>, n_tokens array<long>, word_at array<int>, words binary")
    blocks.write.parquet(path)


def read_tokens(spark, path: str, with_ids: bool = False) -> DataFrame:
    """One row per document of the files at ``path``: doc_id, start, n_tokens, ids_crc32 and, on request, the ids."""
    ship(spark)
    blocks = spark.read.parquet(path)
    # one row a block is summed to one row a part; the running sum is over the parts alone
    parts = blocks.groupBy("part").agg(F.sum("n_ids").alias("ids"))
    before = F.sum("ids").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    parts = parts.select("part", F.coalesce(before, F.lit(0)).alias("part_start"))
    inside = F.sum("n_ids").over(Window.partitionBy("part").orderBy("block").rowsBetween(Window.unboundedPreceding, -1))
    starts = blocks.select("part", "block", F.coalesce(inside, F.lit(0)).alias("block_start"))
    starts = starts.join(parts, "part").select("part", "block", (F.col("part_start") + F.col("block_start")).alias("start"))

    def decode(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for r in batch.itertuples(index=False):
                values, before_ = unpack(np.frombuffer(r.words, "<u8"))
                values = values.astype("<u4")
                begins = before_[np.asarray(r.word_at)]
                counts = np.asarray(r.n_tokens)
                each = [values[b : b + n] for b, n in zip(begins.tolist(), counts.tolist(), strict=True)]
                out = pd.DataFrame({"doc_id": pd.array([None if i is None or i != i else int(i) for i in r.doc_ids], dtype="Int64"), "part": r.part, "block": r.block, "inside": np.cumsum(counts) - counts,
                                    "n_tokens": counts, "ids_crc32": [zlib.crc32(v.tobytes()) for v in each]})
                if with_ids:
                    out["ids"] = [v.astype(np.int64).tolist() for v in each]
                yield out

    schema = "doc_id long, part int, block int, inside long, n_tokens long, ids_crc32 long" + ", ids array<long>" * with_ids
    docs = blocks.select("part", "block", "doc_ids", "n_tokens", "word_at", "words").mapInPandas(decode, schema)
    docs = docs.join(starts, ["part", "block"])
    more = ["ids"] if with_ids else []
    return docs.select("doc_id", (F.col("start") + F.col("inside")).alias("start"), "n_tokens", "ids_crc32", *more)


def written_and_read(df: DataFrame) -> DataFrame:
    path = shared_path(df.sparkSession, "tokens")
    write_tokens(df, path)
    return read_tokens(df.sparkSession, path)
