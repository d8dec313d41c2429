"""Near-duplicate detection: similarity sketches, banding, exact verification, connected components.

1. One pass over the texts gives each document's set size, a digest of its set, and the keys of its bands.
   Documents with equal sets form one class at once; its smallest id represents it.
2. Classes that share a band key are candidates. Each band's members are first held against the band's smallest
   member alone, on their full sets: as many pairs as band keys at most, and in a group of near copies these
   links already join nearly all.
3. Components of these links. A band all of whose members now belong together has nothing left to decide. In the
   others only pairs of different components remain: members outside the band's largest component are compared
   with all others, on full sets, through an inverted index over two blocks at a time.
4. Components of both kinds of links, by smallest neighbour and pointer jumping.

No candidate pair is left out unless its two classes are connected already. With 32 bands of four rows a pair of
similarity 0.75 shares a band but for 5 in a million.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Scratch, cut, encoded_texts, pass_ranges, ship, small, text_key, trim, without
from .sketch import band_keys, set_digests, shingle_sets, sketches

COORDINATES, BANDS = 128, 32
#: A pair is linked when 100 * intersection >= 75 * union.
SHARE, OF = 75, 100
#: Classes and shingles in a block; a unit compares one class with a block, or two blocks.
BLOCK, BLOCK_SHINGLES = 200, 1_000_000
PASS_CHARS = 1_000_000


def _sketched(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        texts = batch["text"].tolist()
        for a, b in pass_ranges(texts, PASS_CHARS):
            sets, bounds = shingle_sets(encoded_texts(texts[a:b]))
            one, two = set_digests(sets, bounds)
            keys = band_keys(sketches(sets, bounds, COORDINATES), BANDS)
            out = batch.iloc[a:b].drop(columns="text")
            yield out.assign(n_shingles=np.diff(bounds), set_a=one.view(np.int64), set_b=two.view(np.int64), bands=list(keys))
        trim()


def _sets(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        texts = batch["text"].tolist()
        for a, b in pass_ranges(texts, PASS_CHARS):
            sets, bounds = shingle_sets(encoded_texts(texts[a:b]))
            data = sets.astype("<u8").tobytes()
            parts = [data[8 * s : 8 * e] for s, e in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)]
            yield batch.iloc[a:b].drop(columns="text").assign(items=parts)
        trim()


def linked_to(hub: np.ndarray, sets: list[np.ndarray]) -> np.ndarray:
    """Which of the sets (sorted, none empty) are linked with ``hub``."""
    sizes = np.fromiter(map(len, sets), np.int64, len(sets))
    items = np.concatenate(sets)
    found = hub[np.minimum(np.searchsorted(hub, items), len(hub) - 1)] == items
    both = np.add.reduceat(found.astype(np.int64), np.cumsum(sizes) - sizes)
    return OF * both >= SHARE * (sizes + len(hub) - both)


def spanning_links(sets: list[np.ndarray], parts: np.ndarray) -> list[tuple[int, int]]:
    """Links between sets of different ``parts`` that join all parts which any link joins (a spanning forest of the
    parts). Sets of the largest part are not taken up one by one: every pair that matters has another end."""
    n = len(sets)
    sizes = np.fromiter(map(len, sets), np.int64, n)
    items, owner = np.concatenate(sets), np.repeat(np.arange(n), sizes)
    _, which = np.unique(items, return_inverse=True)
    posted = owner[np.argsort(which, kind="stable")]
    counts = np.bincount(which)
    first = np.cumsum(counts) - counts
    begins = np.cumsum(sizes) - sizes
    _, part = np.unique(parts, return_inverse=True)
    root = list(range(part.max() + 1))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    links = []
    for i in np.flatnonzero(part != np.bincount(part).argmax()).tolist():
        mine = which[begins[i] : begins[i] + sizes[i]]
        lens = counts[mine]
        at = np.arange(lens.sum()) + np.repeat(first[mine] - (np.cumsum(lens) - lens), lens)
        both = np.bincount(posted[at], minlength=n)
        for j in np.flatnonzero((OF * both >= SHARE * (sizes[i] + sizes - both)) & (part != part[i])).tolist():
            a, b = find(part[i]), find(part[j])
            if a != b:
                root[b] = a
                links.append((i, j))
    return links


def _unpacked(group: pd.DataFrame) -> list[np.ndarray]:
    return [np.frombuffer(x, "<u8") for x in group["items"]]


def _star_links(group: pd.DataFrame) -> pd.DataFrame:
    hubs = (group["node"] == group["hub"]).to_numpy()
    sets, ids = _unpacked(group), group["node"].to_numpy()
    rest = np.flatnonzero(~hubs)
    met = np.zeros(len(rest), bool)
    for h in np.flatnonzero(hubs).tolist():
        met |= linked_to(sets[h], [sets[i] for i in rest])
    return pd.DataFrame({"a": group["hub"].to_numpy()[rest[met]], "b": ids[rest[met]]}, dtype=np.int64)


def _cross_links(group: pd.DataFrame) -> pd.DataFrame:
    parts = group["part"].to_numpy()
    links = spanning_links(_unpacked(group), parts)
    return pd.DataFrame({"a": [parts[i] for i, _ in links], "b": [parts[j] for _, j in links]}, dtype=np.int64)


def components(edges: DataFrame) -> DataFrame:
    """``edges(a, b)`` of longs -> (node, label), the smallest node of each component, for nodes with an edge.

    Each step moves every node to its smallest neighbour if that is smaller, follows these moves to their end by
    doubling, and contracts the edges; edges inside a node and repeated edges go, until none is left. Each table of
    a step is written to the shared folder and goes when the next one is there.
    """
    scratch = Scratch(edges.sparkSession)
    ends = lambda df, a, b: df.select(F.least(a, b).alias("a"), F.greatest(a, b).alias("b")).where("a != b").distinct()
    links, left = scratch.table(ends(edges, "a", "b"))
    labels = None
    while left:
        both = links.select("a", "b").union(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        near, _ = scratch.table(both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("to")))
        moved = True
        while moved:
            hop = near.select(F.col("node").alias("to"), F.col("to").alias("far"))
            jumped = near.join(hop, "to").select("node", F.col("far").alias("to"), (F.col("far") != F.col("to")).alias("moved"))
            near, moved = scratch.table(jumped, "moved", instead=near)
        moves = near.select("node", F.col("to").alias("far"))
        if labels is None:
            labels, _ = scratch.table(moves.select("node", F.col("far").alias("label")))
        else:
            onward = moves.select(F.col("node").alias("label"), "far")
            labels, _ = scratch.table(labels.join(onward, "label", "left").select("node", F.coalesce("far", "label").alias("label")), instead=labels)
        here, there = moves.select(F.col("node").alias("a"), F.col("far").alias("fa")), moves.select(F.col("node").alias("b"), F.col("far").alias("fb"))
        links, left = scratch.table(ends(links.join(here, "a").join(there, "b"), "fa", "fb"), instead=links)
        scratch.drop(near)
    out = cut(edges.select(F.col("a").alias("node"), F.col("a").alias("label")).limit(0) if labels is None else labels)
    scratch.clear()
    return out


def _blocks(rows: Column, shingles: Column) -> Column:
    return F.greatest(F.ceil(rows / BLOCK), F.ceil(shingles / BLOCK_SHINGLES)).cast("int")


def _dealt(node: str, blocks: Column) -> Column:
    return F.pmod(F.xxhash64(node), blocks).cast("int")


def _joined_by_stars(keys: DataFrame, shared: DataFrame, sets: DataFrame) -> DataFrame:
    """Links of each band's members with its smallest member. ``keys(band, node, n)``, ``shared(band, least)``."""
    stars = cut(keys.join(shared, "band").where("node != least").select(F.col("least").alias("hub"), "node", "n").distinct())
    hubs = stars.groupBy("hub").agg(_blocks(F.count("*"), F.sum("n")).alias("blocks"))
    hubs = cut(hubs)
    members = stars.join(hubs, "hub").select("hub", _dealt("node", F.col("blocks")).alias("block"), "node")
    heads = hubs.select("hub", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("block"), F.col("hub").alias("node"))
    units = members.unionByName(heads).join(sets, "node")
    return units.groupBy("hub", "block").applyInPandas(_star_links, "a long, b long")


def _joined_across(keys: DataFrame, shared: DataFrame, parts: DataFrame, sets: DataFrame) -> DataFrame:
    """Links (as pairs of components) between members of a band whose components the stars left apart."""
    members = keys.join(shared, "band").join(parts, "node", "left").where("node != least").select("band", "node", "n", F.coalesce("label", "node").alias("part"))
    sums = [F.count("*").alias("size"), F.sum("n").alias("weight"), F.sum(F.xxhash64("node") % (1 << 40)).alias("one"), F.bit_xor(F.xxhash64(F.lit(5), "node")).alias("two")]
    each = members.groupBy("band", "part").agg(*sums)
    bands = each.groupBy("band").agg(F.count("*").alias("kinds"), F.max(F.struct("size", "part", "weight")).alias("big"), F.sum("size").alias("size"), F.sum("weight").alias("weight"), F.sum("one").alias("one"), F.bit_xor("two").alias("two"))
    open_ = bands.where("kinds > 1").groupBy("size", "one", "two").agg(F.min(F.struct("band", "big", "weight")).alias("x"))  # bands of equal members once
    rest, weight = F.col("size") - F.col("x.big.size"), F.col("x.weight") - F.col("x.big.weight")
    open_ = cut(open_.select("x.band", F.col("x.big.part").alias("most"), _blocks(rest, weight).alias("few"), _blocks(F.col("x.big.size"), F.col("x.big.weight")).alias("many")))
    outer = F.col("part") != F.col("most")
    placed = members.join(open_, "band").withColumn("block", F.when(outer, _dealt("node", F.col("few"))).otherwise(F.col("few") + _dealt("node", F.col("many"))))
    placed = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("few") - 1 + F.when(outer, F.col("many")).otherwise(0))))
    units = placed.select("band", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"), "node", "part")
    return units.join(sets, "node").groupBy("band", "low", "high").applyInPandas(_cross_links, "a long, b long")


def near_groups(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, n_shingles, component_id, kept, __key (of the raw text).

    A text's set holds its distinct shingles of five words (lower-cased A-Z, split at ASCII white space); a text
    with fewer words is one shingle, one without words or a null text has none and is linked with nothing.
    Components consist of documents joined by links of similarity 0.75 or more. Rows with equal ids and texts
    are one class, of rows with one id and different texts each counts; rows without an id get no component and
    are kept. Ids must be integers (they are cast to long). An empty table gives an empty result.
    """
    ship(df.sparkSession)
    docs = df.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"), text_key(F.col(text_col)).alias("key"))
    docs = docs.select("doc_id", F.col("key.a").alias("ka"), F.col("key.b").alias("kb"), "text")
    made = cut(docs.mapInPandas(_sketched, "doc_id long, ka long, kb long, n_shingles long, set_a long, set_b long, bands array<long>"))
    first = F.min(F.struct("doc_id", "ka", "kb", F.col("n_shingles").alias("n"), "bands")).alias("x")
    classes = made.where("n_shingles > 0 AND doc_id IS NOT NULL").groupBy("set_a", "set_b").agg(first, F.count("*").alias("copies"))
    classes = cut(classes.select("set_a", "set_b", "copies", F.col("x.doc_id").alias("node"), "x.ka", "x.kb", "x.n", "x.bands"))

    keys = classes.select("node", "n", F.explode("bands").alias("band"))
    shared = cut(keys.groupBy("band").agg(F.min("node").alias("least"), F.max("node").alias("most")).where("least != most").select("band", "least"))
    keys = cut(keys.join(shared.select("band"), "band", "left_semi"))
    wanted = classes.join(keys.select("node").distinct(), "node", "left_semi").select("node", "ka", "kb")
    sets = docs.join(small(cut(wanted)).withColumnRenamed("node", "doc_id"), ["doc_id", "ka", "kb"]).dropDuplicates(["doc_id", "ka", "kb"])
    sets = cut(sets.select(F.col("doc_id").alias("node"), "text").mapInPandas(_sets, "node long, items binary"))

    parts = components(_joined_by_stars(keys, shared, sets))
    later = components(_joined_across(keys, shared, parts, sets)).select(F.col("node").alias("own"), F.col("label").alias("last"))
    whole = classes.join(parts, "node", "left").withColumn("own", F.coalesce("label", "node")).join(later, "own", "left")
    whole = whole.select("set_a", "set_b", "copies", "node", F.coalesce("last", "own").alias("component")).where("copies > 1 OR component != node")
    out = made.drop("bands").join(whole.select("set_a", "set_b", "component"), ["set_a", "set_b"], "left")
    out = out.withColumn("component_id", F.when(F.col("n_shingles") > 0, F.coalesce("component", "doc_id")).otherwise(F.col("doc_id")))
    return out.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"),
                      F.struct(F.col("ka").alias("a"), F.col("kb").alias("b")).alias("__key"))


def keep_one_of_each(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``df`` with one document of each group of near copies, that with the smallest id; all columns stay. Null and
    empty texts, rows without an id and repeated rows of the smallest id stay; an empty table stays empty."""
    groups = near_groups(df, id_col, text_col)
    return without(df, groups.where(~F.col("kept")).select(F.col("doc_id").alias("__id"), "__key"), id_col, text_col)
