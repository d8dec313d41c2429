"""Removal of byte strings that occur more than once, by suffix arrays over shards of candidate text.

A string of ``length`` symbols (bytes, or words as 64-bit numbers) is repeated if it also starts somewhere else, in
the same or another document.
1. Anchors. The minimum of the hashes of all ``gram``-symbol pieces inside a string of ``length`` symbols is its
   anchor; equal strings have equal anchors. Only strings whose anchor occurs twice can be repeated, so all others
   leave here. Whole-text copies are settled by their digest and go on as one text.
2. Segments. Starts with one anchor are a run; the symbols that its strings span are a segment. Equal segments
   (by a 128-bit BLAKE2 digest) are counted (two of them: every start is repeated) and go on once.
3. Shards. Different segments with one anchor meet in a shard. Its suffix array is refined by doubling, only
   unsorted groups are sorted again (Larsson and Sadakane), and common prefixes with the neighbour follow from
   those of the position before (Kasai). Groups with ``length`` symbols in common are repeated.
4. Anchors with very many segments are dealt out over several shards. Each sends the sorted hashes (128 bits) of its
   strings, cut into ranges; a range's lists are merged by binary search, and each list gets back what it shares
   with another.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch, cut, encoded_texts, pass_ranges, ship, small, text_key, trim
from .pretokens import piece_hashes, span_hashes
from .sketch import mix, words_of

#: Bytes of a repeated string and of the pieces that anchors are taken from; the same in words.
LENGTH, GRAM = 400, 200
WORDS, WORD_GRAM = 51, 24
#: Bytes of text in one pass or shard; a longer text is a pass of its own.
PASS_BYTES = 500_000
#: Segments of one anchor in a shard, beyond which the anchor is dealt out over several shards.
SPLIT = 256


def as_bytes(texts: list[str]) -> list[np.ndarray]:
    return [np.frombuffer(t, np.uint8) for t in encoded_texts(texts)]


def as_words(texts: list[str]) -> list[np.ndarray]:
    """Each text's words (split at ASCII white space, A-Z lower-cased) as 64-bit hashes."""
    words, first = words_of(encoded_texts(texts))
    return np.split(words, first[1:-1])


def runs(texts: list[np.ndarray], length: int, gram: int) -> tuple[np.ndarray, ...]:
    """Maximal runs of starts with one anchor: text, first start and last start (in the text), anchor hash."""
    data = np.concatenate(texts)
    sizes = np.fromiter(map(len, texts), np.int64, len(texts))
    window = length - gram + 1
    n = len(data) - gram + 1
    if not (sizes >= length).any():
        none = np.zeros(0, np.int64)
        return none, none, none, none
    at = np.arange(n)
    hashes = mix(piece_hashes(data, gram))
    value = (hashes >> np.uint64(32) << np.uint64(32)) | at.astype(np.uint64)
    m = n - window + 1  # starts of whole strings
    blocks = -(-n // window)
    padded = np.full(blocks * window, np.uint64(2**64 - 1))
    padded[:n] = value
    table = padded.reshape(blocks, window)
    ahead = np.minimum.accumulate(table, axis=1).ravel()
    behind = np.minimum.accumulate(table[:, ::-1], axis=1)[:, ::-1].ravel()
    least = np.minimum(behind[:m], ahead[window - 1 : window - 1 + m])
    anchor = (least & np.uint64(0xFFFFFFFF)).astype(np.int64)
    text_begin = np.cumsum(sizes) - sizes
    owner = np.repeat(np.arange(len(texts)), sizes)[:m]
    valid = at[:m] + length <= (text_begin + sizes)[owner]
    fresh = np.ones(m, bool)
    fresh[1:] = (anchor[1:] != anchor[:-1]) | (owner[1:] != owner[:-1]) | ~valid[:-1]
    first = np.flatnonzero(fresh & valid)
    stop = np.flatnonzero(valid & np.concatenate([fresh[1:] | ~valid[1:], [True]]))
    return owner[first], first - text_begin[owner[first]], stop - text_begin[owner[first]], hashes[anchor[first]].view(np.int64)


def _packed(data: np.ndarray, more: int) -> tuple[np.ndarray, int]:
    """A 64-bit number for each place, ``more`` of them beyond the end, and how many symbols it holds: eight bytes,
    the first most significant, or one word."""
    if data.dtype != np.uint8:
        return np.concatenate([data, np.zeros(more, np.uint64)]), 1
    wide = np.zeros(len(data) + more + 8, np.uint8)
    wide[: len(data)] = data
    word = np.zeros(len(data) + more, np.uint64)
    for k in range(8):
        word |= wide[k : k + len(word)].astype(np.uint64) << np.uint64(56 - 8 * k)
    return word, 8


def suffix_groups(data: np.ndarray, depth: int, of: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes in the order of at least their first ``depth`` symbols, and each one's common prefix with the one
    before it, counted up to ``depth``. The text counts as followed by zeros. Only the suffixes that the mask
    ``of`` marks are returned; the others just help to sort them."""
    n, cap = len(data), 8
    while cap < depth:
        cap *= 2
    word, h = _packed(data, 2 * cap)
    order = np.argsort(word[:n])
    sorted_ = word[order]
    head = np.concatenate([[True], sorted_[1:] != sorted_[:-1]])
    rank = np.zeros(n + cap, np.int64)  # 0 beyond the end; a group's rank is its first place plus one
    rank[order] = np.maximum.accumulate(np.where(head, np.arange(n), 0)) + 1
    per = h
    while h < cap:
        last = np.append(head[1:], True)
        loose = np.flatnonzero(~(head & last))  # places of groups that are not single yet
        if not len(loose):
            break
        p = order[loose]
        one, two = rank[p], rank[p + h]
        by = np.argsort(one * (n + 1) + two)
        p, one, two = p[by], one[by], two[by]
        order[loose] = p
        new = np.concatenate([[True], (one[1:] != one[:-1]) | (two[1:] != two[:-1])])
        head[loose] = new
        rank[p] = np.maximum.accumulate(np.where(new, loose, 0)) + 1
        h *= 2
    of = np.ones(n, bool) if of is None else of
    order = order[of[order]]
    before = np.full(n + 1, n)  # the suffix before each suffix in order
    before[order[1:]] = order[:-1]
    common = _common_prefixes(word, before, np.append(of, False), cap, per)
    return order, np.minimum(common[order], depth)


def _common_prefixes(word: np.ndarray, before: np.ndarray, of: np.ndarray, cap: int, per: int = 8, stride: int = 64) -> np.ndarray:
    """Common prefix of each suffix ``of`` those wanted with the one ``before`` it, up to the sorted depth ``cap``.
    The value at i is at least that at i - 1 less one if the neighbour of i - 1 moves on to a wanted suffix too, so
    positions i, i + stride, ... go together and start from what the position before had. Where that one is a tie
    at ``cap``, its order says nothing about the next position, and this holds only if the two neighbours move on
    together. ``per`` symbols are in a word."""
    n = len(before) - 1
    out = np.zeros(n + 1, np.int64)
    for k in range(stride):
        i = np.arange(k, n, stride)
        i = i[of[i]]
        j = before[i]
        got = np.zeros(len(i), np.int64)
        if k:
            last, onward = out[i - 1], np.minimum(before[i - 1] + 1, n)
            got = np.where((onward == j) | of[onward] & (last < cap), np.maximum(last - 1, 0), 0)
        live = np.flatnonzero(j < n)
        while len(live):
            a, b = word[i[live] + got[live]], word[j[live] + got[live]]
            same = a == b
            differ = ~same
            if per > 1 and differ.any():
                x = a[differ] ^ b[differ]
                lead = np.zeros(len(x), np.int64)
                rest = np.ones(len(x), bool)
                for byte in range(8):  # equal bytes from the front
                    rest &= (x >> np.uint64(56 - 8 * byte)) & np.uint64(0xFF) == 0
                    lead += rest
                got[live[differ]] += lead
            live = live[same]
            got[live] += per
            live = live[got[live] < cap]
        out[i] = np.minimum(got, cap)
    return out[:n]


def repeated_starts(segments: list[np.ndarray], length: int) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """For each segment, which of its starts begin a string that is met twice among the segments; also one
    place of each different string (as segment, start)."""
    sizes = np.fromiter(map(len, segments), np.int64, len(segments))
    data = np.concatenate(segments)
    begins = np.cumsum(sizes) - sizes
    owner = np.repeat(np.arange(len(segments)), sizes)
    order, common = suffix_groups(data, length, np.arange(len(data)) + length <= (begins + sizes)[owner])
    fresh = common < length
    group = np.cumsum(fresh) - 1
    repeated = np.zeros(len(data), bool)
    repeated[order] = np.bincount(group)[group] >= 2
    places = order[fresh]
    flags = [repeated[b : b + s - length + 1] for b, s in zip(begins.tolist(), sizes.tolist(), strict=True)]
    return flags, owner[places], places - begins[owner[places]]


def _ranges(flags: np.ndarray) -> list[int]:
    """Flat list of first and last place of each stretch of true flags."""
    edge = np.diff(np.concatenate([[0], flags.astype(np.int8), [0]]))
    return np.stack([np.flatnonzero(edge == 1), np.flatnonzero(edge == -1) - 1], 1).ravel().tolist()


def _start_hashes(segments: list[np.ndarray], length: int) -> list[np.ndarray]:
    """For each segment, two 64-bit hashes (as columns) of every string of ``length`` that starts in it."""
    data = np.concatenate(segments)
    sizes = [len(s) - length + 1 for s in segments]
    begins = np.cumsum([0] + [len(s) for s in segments[:-1]])
    at = np.concatenate([b + np.arange(s) for b, s in zip(begins.tolist(), sizes, strict=True)])
    a, b = span_hashes(data, at, at + length)
    return np.split(np.stack([mix(a ^ mix(b)), b], 1), np.cumsum(sizes)[:-1])


def _sorted_pairs(pairs: np.ndarray) -> np.ndarray:
    """One row for each first hash, by first hash. Two strings with one first and different second hashes (a chance
    of 2^-64 a pair) leave one of them; nothing is ever found for a pair that is not there."""
    return pairs[np.unique(pairs[:, 0], return_index=True)[1]]


def _among(pairs: np.ndarray, sorted_: np.ndarray) -> np.ndarray:
    """Which of the pairs are rows of ``sorted_``, by binary search."""
    if not len(sorted_):
        return np.zeros(len(pairs), bool)
    at = np.minimum(np.searchsorted(sorted_[:, 0], pairs[:, 0]), len(sorted_) - 1)
    return (sorted_[at] == pairs).all(1)


def _raw(pairs: np.ndarray) -> bytes:
    return pairs.astype("<u8").tobytes()


def _pairs(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, "<u8").reshape(-1, 2)


SHARD_OUT = "da long, db long, ranges array<int>, h long, salt int, part int, hashes binary"


def _shards(length: int, symbol: str):
    def resolve(rows: list) -> pd.DataFrame:
        segments = [np.frombuffer(r.segment, symbol) for r in rows]
        flags, seg, start = repeated_starts(segments, length)
        out = [(r.da, r.db, _ranges(f), None, None, None, None) for r, f in zip(rows, flags, strict=True) if f.any() and r.times < 2]
        split = [i for i, r in enumerate(rows) if r.shards > 1]
        if split:
            hashes = _start_hashes(segments, length)
            anchor = np.array([r.h for r in rows])
            of_split = np.isin(seg, split)
            for h, salt, parts in {(rows[i].h, rows[i].salt, rows[i].shards) for i in split}:
                mine = np.flatnonzero(of_split & (anchor[seg] == h))
                values = _sorted_pairs(np.stack([hashes[s][p] for s, p in zip(seg[mine].tolist(), start[mine].tolist(), strict=True)]))
                cuts = np.searchsorted(values[:, 0], np.array([(k << 64) // parts for k in range(1, parts)], np.uint64))
                out += [(None, None, None, h, salt, k, _raw(v)) for k, v in enumerate(np.split(values, cuts)) if len(v)]
        return pd.DataFrame(out, columns=["da", "db", "ranges", "h", "salt", "part", "hashes"], dtype=object).astype({"da": "Int64", "db": "Int64", "h": "Int64", "salt": "Int32", "part": "Int32"})

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, size, last = [], 0, None
        for batch in batches:
            for r in batch.itertuples(index=False):
                if held and (r.h, r.salt) != last and (size > PASS_BYTES or r.shards > 1 or held[-1].shards > 1):
                    yield resolve(held)
                    held, size = [], 0
                held.append(r)
                size += len(r.segment)
                last = (r.h, r.salt)
        if held:
            yield resolve(held)
        trim()

    return run


def _merge_lists(group: pd.DataFrame) -> pd.DataFrame:
    """What each of the sorted lists shares with another: each is looked up in those before it by binary search."""
    lists = [_pairs(raw) for raw in group["hashes"]]
    met, found = lists[0], []
    for values in lists[1:]:
        found.append(values[_among(values, met)])
        met = _sorted_pairs(np.concatenate([met, values]))
    both = _sorted_pairs(np.concatenate(found)) if found else lists[0][:0]
    mine = [x[_among(x, both)] for x in lists]
    keep = [i for i, x in enumerate(mine) if len(x)]
    return pd.DataFrame({"h": group["h"].to_numpy()[keep], "salt": group["salt"].to_numpy()[keep], "found": pd.Series([_raw(mine[i]) for i in keep], dtype=object)})


def _send_back(length: int, symbol: str):
    def run(key, rows: pd.DataFrame, found: pd.DataFrame) -> pd.DataFrame:
        if not len(rows) or not len(found):
            return pd.DataFrame({"da": pd.Series([], dtype=np.int64), "db": pd.Series([], dtype=np.int64), "ranges": pd.Series([], dtype=object)})
        values = _sorted_pairs(np.concatenate([_pairs(x) for x in found["found"]]))
        flags = [_among(x, values) for x in _start_hashes([np.frombuffer(x, symbol) for x in rows["segment"]], length)]
        keep = [i for i, f in enumerate(flags) if f.any()]
        return pd.DataFrame({"da": rows["da"].to_numpy()[keep], "db": rows["db"].to_numpy()[keep], "ranges": pd.Series([_ranges(flags[i]) for i in keep], dtype=object)})

    return run


def repeated_spans(df: DataFrame, text_col: str = "text", length: int = LENGTH, gram: int = GRAM, words: bool = False) -> DataFrame:
    """(ka, kb, spans) for each different text with repeated strings: its key and the maximal covered spans, as flat
    first and end offsets, in bytes or ``words``. Null and short texts never have any. Runs at once: what it writes on the way
    is removed as soon as the next table stands."""
    scratch = Scratch(df.sparkSession)
    try:
        return cut(_spans(df, text_col, length, gram, words, scratch))
    finally:
        scratch.clear()


def _spans(df: DataFrame, text_col: str, length: int, gram: int, words: bool, scratch: Scratch) -> DataFrame:
    spark = df.sparkSession
    symbols, symbol = (as_words, "<u8") if words else (as_bytes, "<u1")
    ship(spark)
    text = F.coalesce(F.col(text_col), F.lit(""))
    keyed = df.select(text_key(text).alias("k"), text.alias("text")).select("k.a", "k.b", "text").withColumnsRenamed({"a": "ka", "b": "kb"})
    keyed = keyed.where(F.octet_length("text") >= (2 * length - 1 if words else length))

    def anchors(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            texts_ = batch["text"].tolist()
            for a, b in pass_ranges(texts_, PASS_BYTES):
                raw = symbols(texts_[a:b])
                owner, _, _, h = runs(raw, length, gram)
                cuts = np.searchsorted(owner, np.arange(1, b - a))
                yield pd.DataFrame({"ka": batch["ka"].iloc[a:b].array, "kb": batch["kb"].iloc[a:b].array, "n": [len(t) for t in raw], "hs": np.split(h, cuts)})
            trim()

    seen = scratch.keep(keyed.mapInPandas(anchors, "ka long, kb long, n long, hs array<long>"))
    texts = scratch.keep(seen.where(f"n >= {length}").groupBy("ka", "kb").agg(F.count("*").alias("copies"), F.first("n").alias("n"), F.first("hs").alias("hs")))
    scratch.drop(seen)
    hashes = texts.select("ka", "kb", F.explode("hs").alias("h"))
    # tables of their own, so that the joins below deal both sides out anew and Spark can split a hot anchor
    twice = scratch.keep(hashes.groupBy("h").agg(F.count("*").alias("c")).where("c > 1").select("h"))
    likely = scratch.keep(hashes.join(twice, "h").groupBy("ka", "kb").agg(F.collect_set("h").alias("hs")))
    scratch.drop(twice)
    copied = scratch.keep(texts.where("copies > 1").select("ka", "kb", F.lit(0).alias("a"), F.col("n").cast("int").alias("b")))
    scratch.drop(texts)

    # the texts of likely documents, one row for each different text
    rows = keyed.join(small(likely.select("ka", "kb")), ["ka", "kb"], "left_semi").join(likely, ["ka", "kb"])

    def segments(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        done: set[tuple[int, int]] = set()
        for batch in batches:
            keep = [i for i, k in enumerate(zip(batch["ka"], batch["kb"], strict=True)) if k not in done and not done.add(k)]
            batch = batch.iloc[keep]
            texts_ = batch["text"].tolist()
            for a, b in pass_ranges(texts_, PASS_BYTES):
                part = symbols(texts_[a:b])
                owner, first, last, h = runs(part, length, gram)
                wanted = np.zeros(len(h), bool)
                for i, hs in enumerate(batch["hs"].iloc[a:b]):
                    s, e = np.searchsorted(owner, [i, i + 1])
                    wanted[s:e] = np.isin(h[s:e], hs)
                owner, first, last, h = owner[wanted], first[wanted], last[wanted], h[wanted]
                if not len(h):
                    continue
                out: dict[tuple, list] = {}
                body: dict[tuple, bytes] = {}
                for o, s, e, z in zip(owner.tolist(), first.tolist(), last.tolist(), h.tolist(), strict=True):
                    raw = part[o][s : e + length].tobytes()
                    digest = hashlib.blake2b(raw, digest_size=16).digest()
                    x, y = int.from_bytes(digest[:8], "little", signed=True), int.from_bytes(digest[8:], "little", signed=True)
                    out.setdefault((o, x, y, z, e - s), []).append(s)
                    body[x, y] = raw
                keys = list(out)
                bodies = [body.pop((x, y), None) for _, x, y, _, _ in keys]  # equal segments of a pass go once
                ka, kb = batch["ka"].to_numpy()[a:b], batch["kb"].to_numpy()[a:b]
                of = [k[0] for k in keys]
                yield pd.DataFrame({"ka": ka[of], "kb": kb[of], "h": [k[3] for k in keys], "da": [k[1] for k in keys], "db": [k[2] for k in keys],
                                    "starts": list(out.values()), "extra": [k[4] for k in keys], "segment": bodies})
            trim()

    found = scratch.keep(rows.mapInPandas(segments, "ka long, kb long, h long, da long, db long, starts array<int>, extra int, segment binary"))
    scratch.drop(likely)
    # a text that two tasks met counts once; bytes are moved only for segments that must be compared
    mine = scratch.keep(found.groupBy("ka", "kb", "h", "da", "db").agg(F.max("starts").alias("starts"), F.max("extra").alias("extra")))
    distinct = scratch.keep(mine.groupBy("h", "da", "db").agg(F.sum(F.size("starts")).alias("times"), F.max("extra").alias("extra")))
    counts = scratch.keep(distinct.groupBy("h").agg(F.count("*").alias("c")).where("c > 1"))
    met = distinct.join(counts, "h").withColumn("shards", F.ceil(F.col("c") / SPLIT).cast("int"))
    met = scratch.keep(met.select("h", "da", "db", "times", "shards", F.pmod(F.xxhash64("da"), F.col("shards")).cast("int").alias("salt"), "extra"))
    scratch.drop(counts)
    size = met.agg(F.sum(F.col("extra") + length)).first()[0] or 0
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), size * np.dtype(symbol).itemsize // (4 * PASS_BYTES))
    bodies = found.where("segment IS NOT NULL").groupBy("h", "da", "db").agg(F.first("segment").alias("segment"))
    work = met.drop("extra").join(bodies, ["h", "da", "db"])
    dealt = work.repartition(parts, "h", "salt").sortWithinPartitions("h", "salt")
    shards = scratch.keep(dealt.mapInPandas(_shards(length, symbol), SHARD_OUT))
    flags = shards.where("da IS NOT NULL").select("da", "db", "ranges")
    lists = shards.where("h IS NOT NULL")
    if not lists.isEmpty():
        back = scratch.keep(lists.groupBy("h", "part").applyInPandas(_merge_lists, "h long, salt int, found binary"))
        more = work.where("shards > 1").groupBy("h", "salt").cogroup(back.groupBy("h", "salt")).applyInPandas(_send_back(length, symbol), "da long, db long, ranges array<int>")
        flags = flags.unionByName(more.select("da", "db", "ranges"))
    same = distinct.where("times > 1").select("da", "db", F.array(F.lit(0), F.col("extra")).alias("ranges"))
    flags = flags.unionByName(same)

    # stretches of repeated starts, back in their texts; a stretch covers length - 1 more bytes
    stretch = mine.select("ka", "kb", "da", "db", "starts").join(flags, ["da", "db"]).select("ka", "kb", F.explode("starts").alias("s"), "ranges")
    pairs = F.transform(F.expr("sequence(0L, size(ranges) div 2 - 1)"), lambda i: F.struct(
        F.element_at("ranges", (i * 2 + 1).cast("int")).alias("a"), F.element_at("ranges", (i * 2 + 2).cast("int")).alias("b")))
    stretch = stretch.select("ka", "kb", "s", F.explode(pairs).alias("p")).select("ka", "kb", (F.col("s") + F.col("p.a")).alias("a"), (F.col("s") + F.col("p.b") + length).alias("b"))
    each = stretch.unionByName(copied).groupBy("ka", "kb").agg(F.sort_array(F.collect_set(F.struct("a", "b"))).alias("all"))
    start = F.struct(F.array().cast("array<int>").alias("done"), F.lit(-1).alias("a"), F.lit(-1).alias("b"))
    merged = F.aggregate("all", start, lambda acc, x: F.when(x["a"] <= acc["b"], F.struct(acc["done"].alias("done"), acc["a"].alias("a"), F.greatest(acc["b"], x["b"]).alias("b")))
                         .otherwise(F.struct(F.when(acc["a"] < 0, acc["done"]).otherwise(F.concat(acc["done"], F.array(acc["a"], acc["b"]))).alias("done"), x["a"].alias("a"), x["b"].alias("b"))),
                         lambda acc: F.concat(acc["done"], F.array(acc["a"], acc["b"])))
    return each.select("ka", "kb", merged.alias("spans"))


def repeated_words(df: DataFrame, text_col: str = "text", length: int = WORDS, gram: int = WORD_GRAM) -> DataFrame:
    """(ka, kb, n_repeated_words) for each different text with a passage of ``length`` words that also starts
    elsewhere: how many of its words lie in such passages."""
    spans = repeated_spans(df, text_col, length, gram, words=True)
    covered = F.aggregate("spans", F.struct(F.lit(0).alias("n"), F.lit(-1).alias("sign")), lambda acc, x: F.struct((acc["n"] + acc["sign"] * x).alias("n"), (-acc["sign"]).alias("sign")))
    return spans.select("ka", "kb", covered["n"].cast("long").alias("n_repeated_words"))


def remove_repeats(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, gram: int = GRAM, words: int | None = None) -> DataFrame:
    """One row per input row: doc_id, n_bytes, n_removed, n_spans, kept_sha256, kept (the remaining bytes); with
    ``words`` also n_repeated_words, the words in passages of that many words that also start elsewhere.

    Null texts are empty; texts shorter than ``length`` keep all bytes; rows that repeat are copies of one
    another, so texts of at least ``length`` bytes that occur twice lose everything. An empty table gives an
    empty result.
    """
    spans = repeated_spans(df, text_col, length, gram)
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = df.select(F.col(id_col).alias("doc_id"), text.cast("binary").alias("raw"), text_key(text).alias("k"))
    rows = rows.select("doc_id", "raw", F.col("k.a").alias("ka"), F.col("k.b").alias("kb"))
    rows = rows.join(small(spans), ["ka", "kb"], "left")
    if words:
        rows = rows.join(small(repeated_words(df, text_col, words, min(WORD_GRAM, words))), ["ka", "kb"], "left")
    passages = [F.coalesce("n_repeated_words", F.lit(0).cast("long")).alias("n_repeated_words")] if words else []
    n = F.octet_length("raw")
    at = lambda i: F.element_at("spans", i.cast("int"))
    count = F.coalesce(F.size("spans") / 2, F.lit(0)).cast("int")
    index = F.when(count > 0, F.sequence(F.lit(1), count)).otherwise(F.array().cast("array<int>"))
    removed = F.aggregate(index, F.lit(0), lambda acc, i: acc + at(i * 2) - at(i * 2 - 1))
    start = F.struct(F.lit(b"").alias("kept"), F.lit(0).alias("end"))
    kept = F.aggregate(index, start, lambda acc, i: F.struct(
        F.concat(acc["kept"], F.substring(F.col("raw"), acc["end"] + 1, at(i * 2 - 1) - acc["end"])).alias("kept"), at(i * 2).alias("end")),
        lambda acc: F.concat(acc["kept"], F.substring(F.col("raw"), acc["end"] + 1, n - acc["end"])))
    kept = F.when(count > 0, kept).otherwise(F.col("raw"))
    out = rows.select("doc_id", n.cast("long").alias("n_bytes"), removed.cast("long").alias("n_removed"), count.cast("long").alias("n_spans"), kept.alias("kept"), *passages)
    return out.withColumn("kept_sha256", F.sha2("kept", 256))
