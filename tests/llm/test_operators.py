"""The operators against brute force, public libraries and exact round trips, with their edge cases: nulls, empty
and long texts, ties, repeated rows, empty tables, and further columns with clashing names."""

import base64
import collections
import hashlib
import random
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from overgrid.llm import bpe, decontaminate, exact_dedup, near_dedup, pretokens, quality, registry, sharding, sketch, suffix_dedup, surrogates, token_files, url_filter
from overgrid.llm.common import held_texts

SCHEMA = "doc_id long, text string, row string, kept string"  # the last two clash with names that operators use
AWKWARD = [(1, "A b c d e f g h i j k l", "x", None), (2, "a B c d e f g h i j k l", None, "y"), (3, None, "x", "y"), (4, "", "x", "y"),
           (5, "word " * 20_000, "x", "y"), (6, "ümläut É 日本 😀 don't", "x", "y"), (6, "ümläut É 日本 😀 don't", "x", "y"), (None, "a b c d e f g h i j k l", "x", "y"),
           (None, "alone", "x", "y"), (7, " \t\n ", "x", "y"), (8, "É" * 30, "x", "y"), (9, "é" * 30, "x", "y")]


@pytest.fixture(scope="module")
def awkward(spark):
    return spark.createDataFrame(AWKWARD, SCHEMA)


def low(text):
    return (text or "").translate({c: c + 32 for c in range(65, 91)})


def documents(spark, sf):
    return {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}


# exact deduplication ---------------------------------------------------------------------------------------

def test_exact_groups(spark, awkward):
    got = exact_dedup.exact_groups(awkward, share=4, items=8, counters=16).collect()
    groups = collections.defaultdict(list)
    for i, t, *_ in AWKWARD:
        groups[low(t)].append(i)
    assert len(got) == len(AWKWARD)
    kept = collections.Counter()
    for r in got:
        text = next(t for t in groups if hashlib.sha256(t.encode()).hexdigest() == r.text_sha256)
        known = [i for i in groups[text] if i is not None]
        assert r.keep_id == (max(known) if known else None) and r.group_size == len(groups[text])
        kept[text] += r.kept
    assert set(kept.values()) == {1}
    left = exact_dedup.drop_exact_duplicates(awkward).collect()
    assert len(left) == len(groups) and left[0].__fields__ == ["doc_id", "text", "row", "kept"]
    assert exact_dedup.exact_groups(awkward.limit(0)).count() == 0 and exact_dedup.drop_exact_duplicates(awkward.limit(0)).count() == 0


def test_exact_heavy_hitters(spark):
    rows = [(i, "hot" if i % 3 == 0 else f"t{i % 50}") for i in range(3_000)]
    got = {r.doc_id: r for r in exact_dedup.exact_groups(spark.createDataFrame(rows, "doc_id long, text string").repartition(5), share=20, items=64, counters=128).collect()}
    size, best = collections.Counter(t for _, t in rows), {}
    for i, t in rows:
        best[t] = max(i, best.get(t, -1))
    assert all((got[i].group_size, got[i].keep_id, got[i].kept) == (size[t], best[t], i == best[t]) for i, t in rows)


# near duplicates -------------------------------------------------------------------------------------------

def shingles(text):
    words = low(text).encode().split()
    return {tuple(words[k : k + 5]) for k in range(max(1, len(words) - 4))} if words else set()


def linked_components(texts):
    ids, sets = sorted(texts), {i: shingles(t) for i, t in texts.items()}
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for x, i in enumerate(ids):
        for j in ids[x + 1 :]:
            both = len(sets[i] & sets[j])
            if sets[i] and sets[j] and 100 * both >= 75 * (len(sets[i]) + len(sets[j]) - both):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: find(i) for i in ids}, sets


def test_near_groups(spark):
    rng = random.Random(4)
    vocabulary = [f"w{i}" for i in range(400)]
    texts, k = {}, 0
    for _ in range(25):
        base = [rng.choice(vocabulary) for _ in range(rng.randint(3, 120))]
        for _ in range(rng.randint(1, 8)):
            words = [rng.choice(vocabulary) if rng.random() < rng.choice([0, 0.01, 0.03, 0.08]) else w for w in base]
            texts[k], k = " ".join(words), k + 1
    texts |= {k: None, k + 1: "", k + 2: "one two", k + 3: "ONE\ttwo", k + 4: " "}
    expected, sets = linked_components(texts)
    old, near_dedup.BLOCK = near_dedup.BLOCK, 3  # several units in one cluster
    try:
        got = near_dedup.near_groups(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()
    finally:
        near_dedup.BLOCK = old
    assert {r.doc_id: r.component_id for r in got} == expected
    assert all(r.n_shingles == len(sets[r.doc_id]) and r.kept == (r.doc_id == r.component_id) for r in got)


def test_near_edges(spark, awkward):
    got = near_dedup.near_groups(awkward).collect()
    assert len(got) == len(AWKWARD)
    by = {r.doc_id: r for r in got}
    assert by[2].component_id == 1 and by[3].n_shingles == by[4].n_shingles == by[7].n_shingles == 0 and by[5].n_shingles == 1
    assert by[8].component_id == 8 and by[9].component_id == 9
    assert near_dedup.near_groups(awkward.limit(0)).count() == 0
    left = near_dedup.keep_one_of_each(awkward)
    assert left.columns == awkward.columns and {2} & {r.doc_id for r in left.collect()} == set()


def test_near_groups_of_a_hot_band(spark):
    rng = random.Random(12)
    frame = [f"w{k}" for k in range(400)]
    def copy():  # one large family of near copies, another with half of its words in common
        own = list(frame) if rng.random() < 0.7 else frame[:200] + [f"v{k}" for k in range(200)]
        for _ in range(rng.randint(0, 14)):
            own[rng.randrange(400)] = f"x{rng.randint(0, 10**6)}"
        return " ".join(own)
    texts = {i: copy() for i in range(250)} | {300 + i: "alone " + copy()[: 40 * i] for i in range(20)}
    expected, _ = linked_components(texts)
    rows = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in near_dedup.near_groups(rows).collect()}
    assert got == expected
    kept = near_dedup.keep_one_of_each(rows.withColumn("__key", F.lit(1)))
    assert kept.columns == ["doc_id", "text", "__key"] and {r.doc_id for r in kept.collect()} == set(expected.values())


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(40)] + [(100, 101 + i) for i in range(30)] + [(300 + i, 299) for i in range(5)] + [(7, 7)]
    got = {r.node: r.label for r in near_dedup.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**dict.fromkeys(range(41), 0), **dict.fromkeys(range(100, 131), 100), **dict.fromkeys(range(299, 305), 299)}


def test_sketches_estimate_similarity():
    rng = random.Random(1)
    texts = [" ".join(rng.choice("abcd") for _ in range(rng.randint(0, 40))).encode() for _ in range(200)]
    sets, bounds = sketch.shingle_sets(texts)
    made, errors = sketch.sketches(sets, bounds, 128), []
    full = [set(sets[bounds[i] : bounds[i + 1]].tolist()) for i in range(200)]
    assert all((made[i] != 2**64 - 1).all() for i in range(200) if full[i])
    for i, j in [rng.sample(range(200), 2) for _ in range(2_000)]:
        if full[i] and full[j]:
            errors.append((made[i] == made[j]).mean() - len(full[i] & full[j]) / len(full[i] | full[j]))
    assert abs(np.mean(errors)) < 0.01 and np.std(errors) < 0.05


# repeated strings ------------------------------------------------------------------------------------------

def covered(texts, length):
    seen = collections.Counter()
    raw = [(t or "").encode() for t in texts]
    for b in raw:
        seen.update(b[p : p + length] for p in range(len(b) - length + 1))
    out = []
    for b in raw:
        mask = np.zeros(len(b), bool)
        for p in range(len(b) - length + 1):
            if seen[b[p : p + length]] > 1:
                mask[p : p + length] = True
        edge = np.diff(np.concatenate([[0], mask.astype(int), [0]]))
        out.append((len(b), int(mask.sum()), int((edge == 1).sum()), hashlib.sha256(np.frombuffer(b, np.uint8)[~mask].tobytes()).hexdigest()))
    return out


def test_repeats(spark):
    rng = random.Random(2)
    base = "".join(rng.choice("abcde ") for _ in range(700))
    texts = []
    for _ in range(40):
        t = "".join(rng.choice("abcde ") for _ in range(rng.randint(0, 300)))
        for _ in range(rng.randint(0, 3)):
            a = rng.randint(0, 600)
            t += base[a : a + rng.randint(10, 200)] + rng.choice(["", "x", "é"])
        texts.append(t)
    texts += [None, "", "ab" * 300, texts[5], "a" * 64, "é" * 100]
    expected = covered(texts, 64)
    old, suffix_dedup.SPLIT = suffix_dedup.SPLIT, 3  # anchors over several shards
    try:
        got = suffix_dedup.remove_repeats(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), length=64, gram=20)
        rows = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got.collect()}
    finally:
        suffix_dedup.SPLIT = old
    assert [rows[i] for i in range(len(texts))] == expected


def test_repeats_edges(spark, awkward):
    got = suffix_dedup.remove_repeats(awkward, length=20, gram=8).collect()
    expected = collections.Counter(covered([t for _, t, *_ in AWKWARD if t is None or len(t) < 1_000], 20))
    assert collections.Counter((r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in got if r.n_bytes < 1_000) == expected
    assert [r.n_removed for r in got if r.n_bytes > 1_000] == [100_000]
    assert suffix_dedup.remove_repeats(awkward.limit(0)).count() == 0


@pytest.mark.parametrize("letters, n, depth", [("ab", 300, 16), ("abc", 500, 40), ("a", 90, 32)])
def test_suffix_groups(letters, n, depth):
    text = "".join(random.Random(n).choice(letters) for _ in range(n)).encode()
    order, common = suffix_dedup.suffix_groups(np.frombuffer(text, np.uint8), depth)
    padded = text + bytes(4 * depth)
    for k in range(1, n):
        a, b = (padded[order[k - 1 + j] :][:depth] for j in (0, 1))
        same = next((i for i in range(depth) if a[i] != b[i]), depth)
        assert a <= b and common[k] == same


def test_repeated_words(spark):
    rng = random.Random(8)
    base = [rng.choice("abcdefgh") * rng.randint(1, 3) for _ in range(60)]
    texts = []
    for _ in range(60):
        a, n = rng.randint(0, 50), rng.randint(0, 25)
        texts.append("  ".join([*(str(rng.random()) for _ in range(rng.randint(0, 9))), *base[a : a + n], *(str(rng.random()) for _ in range(3))]).upper() + "\n")
    texts += [None, "", "x " * 30, texts[3]]
    words = [(t or "").lower().split() for t in texts]
    seen = collections.Counter(tuple(w[p : p + 9]) for w in words for p in range(len(w) - 8))
    expected = []
    for w in words:
        hit = {p + k for p in range(len(w) - 8) if seen[tuple(w[p : p + 9])] > 1 for k in range(9)}
        expected.append(len(hit))
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for split in (suffix_dedup.SPLIT, 2):
        old, suffix_dedup.SPLIT = suffix_dedup.SPLIT, split
        try:
            got = {r.doc_id: r.n_repeated_words for r in suffix_dedup.remove_repeats(rows, words=9).collect()}
        finally:
            suffix_dedup.SPLIT = old
        assert [got[i] for i in range(len(texts))] == expected


# sharding --------------------------------------------------------------------------------------------------

def test_shards(spark, awkward):
    rows = sharding.shard_documents(awkward, 5).collect()
    assert sorted(collections.Counter(r.shard for r in rows).values()) == [2, 2, 2, 3, 3]
    for s in range(5):
        slots = sorted(r.slot for r in rows if r.shard == s)
        assert slots == list(range(len(slots)))
    sums = collections.Counter((len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for _, t, *_ in AWKWARD)
    assert collections.Counter((r.size, r.text_crc32) for r in rows) == sums
    assert sharding.shard_documents(awkward.limit(0), 5).count() == 0
    with pytest.raises(ValueError, match="shard"):
        sharding.shuffle_into_shards(awkward.withColumn("shard", F.lit(1)), 3)


def test_shuffle_is_uniform(spark):
    where = collections.Counter()
    for seed in range(40):
        for r in sharding.shuffle_into_shards(spark.range(0, 12, 1, 3), 3, seed, cell_rows=2).collect():
            where[r.id, r.shard] += 1
    assert min(where.values()) >= 3 and max(where.values()) <= 26  # 40 / 3 expected
    sent, taken = np.array([5, 0, 7]), np.array([4, 4, 4])
    matrix = np.array([sharding.matrix_row(sent, taken, p, 1) for p in range(3)])
    assert (matrix.sum(1) == sent).all() and (matrix.sum(0) == taken).all()


def test_matrix_of_many_parts_and_large_counts(monkeypatch):
    rng = np.random.default_rng(1)
    sent = rng.integers(0, 9, 37)
    taken = np.bincount(rng.integers(0, 6, sent.sum()), minlength=6)
    for large in (sharding.LARGE, 10):  # numpy's law, and the one for populations that it does not take
        monkeypatch.setattr(sharding, "LARGE", large)
        matrix = np.array([sharding.matrix_row(sent, taken, p, 4) for p in range(37)])
        assert (matrix.sum(1) == sent).all() and (matrix.sum(0) == taken).all() and (matrix >= 0).all()
    draws = np.array([sharding.hypergeometric(rng, 60, 140, 50) for _ in range(4_000)])
    assert abs(draws.mean() - 15) < 0.25 and abs(draws.var() - 50 * 0.3 * 0.7 * 150 / 199) < 0.7
    exact = np.bincount(rng.hypergeometric(60, 140, 50, 4_000), minlength=31)
    assert np.abs(np.cumsum(np.bincount(draws, minlength=31)[:31]) - np.cumsum(exact[:31])).max() < 180
    big = sharding.drawn(rng, np.array([3 * 10**10, 5 * 10**10, 2 * 10**10]), 10**10)
    assert big.sum() == 10**10 and np.abs(big - np.array([3, 5, 2]) * 10**9).max() < 10**6


def test_shards_with_clashing_columns(spark):
    rows = spark.range(30).select("id", F.lit("a").alias("__cell"), F.lit("b").alias("__from"))
    got = sharding.shuffle_into_shards(rows, 4)
    assert got.columns == ["id", "__cell", "__from", "shard", "slot"] and {(r["__cell"], r["__from"]) for r in got.collect()} == {("a", "b")}


# quality ---------------------------------------------------------------------------------------------------

def test_quality_votes_like_brute_force(spark):
    sf = "/root/testdata/sf0.001"
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    model = quality.fit(docs, labels)
    truth = {r.doc_id: r.quality for r in labels.collect()}
    rows = {r.doc_id: r.text or "" for r in docs.collect()}
    known = {t: truth[i] for i, t in sorted(rows.items(), reverse=True) if truth.get(i) is not None and zlib.crc32(str(i).encode()) % 5}
    assert len(model.labels) == len(known) and model.prior == pytest.approx(np.mean(list(known.values())))
    unit = lambda v: v / max(np.linalg.norm(v), 1e-9)
    latent = lambda t: unit(quality.term_vectors([t.encode()])[0] @ model.projection)
    space = [(latent(t), y) for t, y in known.items()]
    for i, got in ((r.doc_id, r.score) for r in quality.quality_scores(docs, labels).collect()):
        near = sorted(((float(latent(rows[i]) @ v), y) for v, y in space), reverse=True)[: quality.NEIGHBOURS]
        weights = [max(c, 0) ** quality.SHARPNESS for c, _ in near]
        vote = (sum(w * y for w, (_, y) in zip(weights, near)) + 0.01 * model.prior) / (sum(weights) + 0.01)
        assert got == pytest.approx(vote, abs=0.02)


def test_quality_collects_one_row_a_text(spark):
    docs = spark.createDataFrame([(1, "good words here")] * 50 + [(2, "bad words there")] * 50 + [(2, f"text {k}") for k in range(40)], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1), (2, 0)], "doc_id long, quality int")
    assert len(quality.fit(docs, labels).labels) == 42 and len(quality.fit(docs, labels, most=5).labels) == 5
    clash = docs.withColumn("__score", F.lit(9))
    assert quality.keep_good(clash, labels).columns == clash.columns

def test_quality_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    truth = {r.doc_id: r.quality for r in labels.collect()}
    got = quality.quality_scores(docs, labels).collect()
    assert len(got) == docs.count() and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in got)
    held = [r for r in got if r.held_out and r.doc_id in truth]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got)
    good, bad = [r for r in held if truth[r.doc_id]], [r for r in held if not truth[r.doc_id]]
    assert sum(r.predicted for r in good) / len(good) > 0.97 and sum(r.predicted for r in bad) / len(bad) < 0.2


def test_quality_edges(spark, awkward):
    labels = spark.createDataFrame([(1, 1, 0), (5, 0, 0), (None, 1, 0), (9, None, 0)], "doc_id long, quality int, toxic int")
    got = quality.quality_scores(awkward, labels).collect()
    assert len(got) == len(AWKWARD) and all(0 <= r.score <= 1 for r in got)
    none = quality.quality_scores(awkward, labels.limit(0)).collect()
    assert {r.score for r in none} == {0.5}
    assert quality.quality_scores(awkward.limit(0), labels).count() == 0
    assert quality.keep_good(awkward, labels).columns == awkward.columns


# URL filter ------------------------------------------------------------------------------------------------

def test_urls(spark):
    rows = [(1, "http://X.example.NET/en/1?q"), (2, "https://a.net/x"), (3, "http://example.com/de/"), (4, "http://b.org/fr/x#y"), (5, None), (6, "no scheme"), (7, "http://notnet/"),
            (8, "ftp://net"), (9, "http://myexample.com/de/"), (10, "http://example.com?x=/de/"), (11, ""), (11, "")]
    got = {r.page_id: r for r in url_filter.judge(spark.createDataFrame(rows, "page_id long, url string")).collect()}
    assert (got[1].host, got[1].path, got[1].rule, got[1].verdict) == ("x.example.net", "/en/1", "example.net/en/", "allow")
    assert (got[2].rule, got[2].verdict) == ("net/", "block") and (got[3].rule, got[3].verdict) == ("example.com/de/", "block")
    assert (got[4].rule, got[4].verdict) == ("org/fr/", "allow") and (got[8].host, got[8].path, got[8].rule) == ("net", "", None)
    assert all((got[i].host, got[i].path, got[i].rule) == ("", "", None) for i in (5, 6, 11)) and got[9].rule is None and got[10].path == ""
    assert got[7].rule is None and all(r.verdict in ("allow", "block") for r in got.values())
    assert url_filter.judge(spark.createDataFrame([], "page_id long, url string")).count() == 0


def test_url_models_tell_sides_apart(spark):
    rng = random.Random(3)
    good = [f"good{rng.randint(0, 99)}.site/en/{rng.randint(0, 999)}" for _ in range(400)]
    bad = [f"spam-{rng.randint(0, 99)}.shop/buy/{rng.randint(0, 999)}" for _ in range(400)]
    ratio = url_filter.fit(spark.createDataFrame([(u, True) for u in good] + [(u, False) for u in bad], "text string, good boolean"))
    scores = ratio.score(["good123.site/en/5", "spam-123.shop/buy/5"])
    assert scores[0] > ratio.threshold > scores[1]
    contexts, _, _, _ = url_filter._slots([b"ab"])
    assert contexts[0][0] == contexts[0][1] and ratio.accepted.seen[contexts[0][0]] > 0  # order 0 has one context for all


def test_url_pairs_keep_their_counts():
    rng = random.Random(4)
    texts = ["".join(rng.choices("abcdefghij/.", k=40)) for _ in range(1500)]
    _, pairs, _, _ = url_filter._slots([t.encode() for t in texts])
    got = collections.Counter()
    for made in url_filter._counted(iter([pd.DataFrame({"good": True, "text": texts})])):
        for pair, n in zip(made["pair"], made["n"], strict=True):
            got[pair] += n
    assert got == collections.Counter(pairs.ravel().tolist())


def test_url_models_count_real_contexts(spark):
    rng = random.Random(5)
    urls = [("".join(rng.choices("abcdefghijklmnop/.?é", k=60)), i % 2 == 0) for i in range(4000)]
    ratio = url_filter.fit(spark.createDataFrame(urls, "text string, good boolean"))
    n, kinds = collections.Counter(), collections.defaultdict(set)
    for text, good in urls:
        if good and zlib.crc32(text.encode()) % 5:
            raw = b"\0" * 5 + text.encode()
            for i in range(5, len(raw)):
                for k in range(6):
                    n[raw[i - k:i], raw[i]] += 1
                    kinds[raw[i - k:i]].add(raw[i])
    seen = collections.Counter()
    for (context, _), times in n.items():
        seen[context] += times
    assert len(seen) > 100_000
    for (context, char), times in rng.sample(sorted(n.items()), 3000):
        key = int.from_bytes(context[::-1], "little") + (len(context) << 40)
        model = ratio.accepted
        assert (model.seen[key], model.kinds[key], model.pairs[key << 8 | char]) == (seen[context], len(kinds[context]), times)


def test_url_scores_like_brute_force(spark):
    rng = random.Random(9)
    urls = [(f"{rng.choice(['en', 'shop'])}.{rng.choice('abc')}/{rng.randint(0, 30)}é", i % 3 > 0) for i in range(300)]
    ratio = url_filter.fit(spark.createDataFrame(urls, "text string, good boolean"))
    n = {side: collections.defaultdict(collections.Counter) for side in (True, False)}
    for text, good in urls:
        raw = b"\0" * 5 + text.encode()
        if zlib.crc32(text.encode()) % 5:
            for i in range(5, len(raw)):
                for k in range(6):
                    n[good][raw[i - k : i]][raw[i]] += 1

    def log_p(raw, i, counts):  # each order mixed with the one below by how variously its context went on
        p = 1 / 256
        for k in range(6):
            after = counts.get(raw[i - k : i])
            if after:
                p = max((after[raw[i]] + len(after) * p) / (sum(after.values()) + len(after)), 1e-9)
        return np.log(p)

    asked = ["en.a/3", "shop.b/77é", "", "zzz", "https://en.c/5?x#y"]
    for text, got in zip(asked, ratio.score(asked)):
        raw = b"\0" * 5 + text.encode()
        expected = sum(log_p(raw, i, n[True]) - log_p(raw, i, n[False]) for i in range(5, len(raw))) / max(len(raw) - 5, 1)
        assert got == pytest.approx(expected, abs=1e-9)
    pages = spark.createDataFrame([(1, "http://a.net/" + "x" * 60_000, 3), (1, "http://a.net/" + "x" * 60_000, 3), (None, "http://b.example.net/en/", 4)], "page_id long, url string, host long")
    judged = url_filter.judge(pages).collect()  # a clashing column, a very long url, repeated rows, no id
    assert [r.verdict for r in judged] == ["block", "block", "allow"] and judged[0].path == "/" + "x" * 60_000


def test_urls_by_joins_as_by_broadcast(spark):
    rng = random.Random(6)
    urls = [f"http://{rng.choice('abc')}{rng.randint(0, 30)}.{rng.choice(['example.net/en', 'x.net/de', 'b.org/fr', 'c.info/es'])}/{rng.randint(0, 99)}?q={rng.choice('aé')}" for _ in range(400)] + [None, "", "x", "x"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    held, joined = ({r.page_id: r for r in url_filter.judge(pages, most=m).collect()} for m in (1 << 21, 0))
    assert held.keys() == joined.keys() and len(held) == len(urls)
    for i, r in held.items():
        assert r.score == pytest.approx(joined[i].score, abs=1e-9) and r[:5] == joined[i][:5]
    assert joined[400].score == joined[401].score == 0 and len({r.score for r in joined.values()}) > 100


def test_urls_are_judged_whole(spark):
    rng = random.Random(7)
    urls = [f"https://{rng.randint(0, 999)}.{'example.net/en' if i % 2 else 'x.net'}/{rng.randint(0, 999)}?{'lesson' if i % 2 else 'casino'}={rng.randint(0, 9)}" for i in range(600)]
    urls += ["https://c.info/7?lesson=1", "https://c.info/7?casino=1", "https://c.info/7#lesson", "https://c.info/7#casino"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r.page_id: r for r in url_filter.judge(pages).collect()}
    assert (got[600].verdict, got[601].verdict) == ("allow", "block") and got[602].score > got[603].score
    assert all((got[i].host, got[i].path, got[i].rule) == ("c.info", "/7", None) for i in range(600, 604))


# personal data ---------------------------------------------------------------------------------------------

def test_surrogates(spark):
    texts = ["Mail a.b-9@mail7.example.com or A.B-9@MAIL7.EXAMPLE.COM. Call +1 (415) 555-0100 from 10.2.3.4!", "again a.b-9@mail7.example.com, card 4111 1111 1111 1111.",
             "Mr. Smith Jones met Frau Müller and г-жа Анна Иванова", 'token = "' + "ab12" * 10 + '"', None, "", "clean text of 2024, about 3.14 and 1.2.3"]
    got = {r.doc_id: r for r in surrogates.pseudonymise(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    first, second = got[0].text.split(), got[1].text.split()
    assert first[1] == second[1].rstrip(",") and first[1].upper() == first[3].rstrip(".") and "a.b-9@" not in got[0].text
    assert "(415) 555-0100" not in got[0].text and got[0].text.split("Call ")[1].startswith("+1 (") and "10.2.3.4" not in got[0].text
    digits = [int(c) for c in got[1].text.split("card ")[1] if c.isdigit()]
    assert len(digits) == 16 and sum(d if i % 2 else sum(divmod(2 * d, 10)) for i, d in enumerate(digits)) % 10 == 0
    words = got[2].text.split()
    assert words[0] == "Mr." and words[1] in surrogates.GIVEN["latin"]["m"] and words[4] == "Frau" and words[8 - 1] == "г-жа" and words[8] in surrogates.GIVEN["cyrillic"]["f"]
    assert got[3].text.startswith('token = "') and "ab12" * 3 not in got[3].text and got[3].n_secret == 1
    assert [got[i].text for i in (4, 5, 6)] == [None, "", texts[6]] and [got[i].n_entities for i in (0, 4, 5, 6)] == [4, 0, 0, 0]


def test_surrogates_stay_distinct(spark):
    rows = [("ip", f"10.0.{i // 250}.{i % 250}", f"10.0.{i // 250}.{i % 250}") for i in range(300)] + [("phone", f"+1 (2) {i}", f"12{i}") for i in range(30)]
    entities = spark.createDataFrame([(k, n, r) for k, r, n in rows], "kind string, normal string, raw string")
    again = surrogates.redraws(entities, "key")
    full = entities.join(again, ["kind", "normal"], "left").fillna(0, ["attempt"])
    made = full.withColumn("s", surrogates._normal(F.col("kind"), surrogates._surrogate(F.col("kind"), F.col("raw"), F.col("normal"), F.col("attempt"), "key"))).collect()
    assert len({(r.kind, r.s) for r in made}) == len(rows) and not {(r.kind, r.s) for r in made} & {(k, n) for k, _, n in rows}


def test_surrogates_of_crowded_formats(spark, monkeypatch):
    monkeypatch.setitem(surrogates.SYLLABLES, "latin", ["bar", "cor"])  # 16 family names of four syllables
    letters = "abcdefghijklmnopqrstuvwxyz"
    rows = [("email", a + "@one.com") for a in letters] + [("phone", f"+123 {i}") for i in range(20, 80)] + [("name", "Mr Smith" + a) for a in letters]
    raw = spark.createDataFrame([(k, r) for k, r in rows], "kind string, raw string")
    entities = raw.withColumn("normal", surrogates._normal(F.col("kind"), F.col("raw")))
    full = entities.join(surrogates.redraws(entities, "key"), ["kind", "normal"], "left").fillna(0, ["attempt"])
    made = full.withColumn("s", surrogates._normal(F.col("kind"), surrogates._surrogate(F.col("kind"), F.col("raw"), F.col("normal"), F.col("attempt"), "key"))).collect()
    assert len(made) == len({(r.kind, r.s) for r in made}) == len(rows) and not {(r.kind, r.s) for r in made} & {(r.kind, r.normal) for r in made}
    one = spark.createDataFrame([("ip", "10.0.0.1", surrogates.DRAWS + 4), ("card", "4111 1111 1111 1111", surrogates.DRAWS + 4), ("secret", "ab12" * 8, surrogates.DRAWS + 4)], "kind string, raw string, attempt int")
    ip, card, secret = [r[0] for r in one.select(surrogates._surrogate(F.col("kind"), F.col("raw"), F.col("raw"), F.col("attempt"), "key")).collect()]
    assert all(255 < int(x) < 1000 for x in ip.split(".")) and len(card) == 23 and len(secret) == 36


def test_surrogates_take_whole_secrets_and_names(spark):
    texts = ["key " + "0a1b" * 64 + " end", "Mr. McDonald left", "Frau Anna-Lena Maria Müller-Lüdenscheidt kam", "Mrs O'Brien's dog", "Mr. J. R. Smith Jones Brown, Mr SMITH Mr Lee", "Mr." + " Ab" * 20_000]
    got = [r.text for r in surrogates.pseudonymise(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id").collect()]
    assert got[0].startswith("key ") and got[0].endswith(" end") and len(got[0]) == len(texts[0]) and "0a1b0a1b" not in got[0]
    assert len(got[1].split()) == 3 and "Donald" not in got[1] and got[1].endswith(" left")
    assert len(got[2].split()) == 4 and "Lena" not in got[2] and "denscheidt" not in got[2] and got[2].endswith(" kam")
    assert "Brien" not in got[3] and got[3].endswith("'s dog") and len(got[5].split()) == 3
    assert not any(w in got[4] for w in ("J.", "R.", "Smith", "Jones", "Brown", "SMITH", "Lee")) and got[4].count("Mr") == 3


def test_surrogates_of_one_person(spark):
    texts = ["Mr. John Smith came", "then Mr. Smith left", "Mr. John Miller", "Mrs. Smith", "Mr. Jack Smith, Frau Anna Iwanowa", "Mr. JOHN SMITH", "г-н Иван Петров и г-н Петров"]
    got = [r.text for r in surrogates.pseudonymise(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).orderBy("doc_id").collect()]
    _, given, family, _ = got[0].split()
    assert got[1] == f"then Mr. {family} left" and got[2].split()[1] == given and got[2].split()[2] != family and got[3] == f"Mrs. {family}"
    assert got[4].split(",")[0].split()[2] == family and got[4].split()[1] != given and got[5] == f"Mr. {given.upper()} {family.upper()}"
    assert got[6].split()[2] == got[6].split()[5] and not any(w in " ".join(got) for w in ("John", "Smith", "JOHN", "Anna", "Петров"))


def test_surrogates_edges(spark, awkward):
    got = surrogates.pseudonymise(awkward)
    assert collections.Counter(r.text for r in got.collect()) == collections.Counter(t for _, t, *_ in AWKWARD)
    assert surrogates.pseudonymise(awkward.limit(0)).count() == 0


# tokens ----------------------------------------------------------------------------------------------------

def odd_texts():
    rng = random.Random(3)
    letters = "abc  'sdlmrvet \n\t\r.,!12½²é😀 　日本\x1c\x85ß"
    return ["".join(rng.choice(letters) for _ in range(rng.randint(0, 60))) for _ in range(1_500)] + ["a" * 4_000, "ab" * 2_000, " " * 100, "", "'" * 50, "thethethe" * 500, "x" * 300 + " " + "x" * 300]


def tiktoken_encoding(name):
    from overgrid import _tokenizer_assets as P
    import tiktoken

    with open(P.path(name), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("test", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_bpe_same_as_library(spark):
    texts, library = odd_texts(), tiktoken_encoding("byte_bpe_multi_50k.tiktoken")
    got = bpe.encode_decode(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), keep_ids=True).collect()
    for r in got:
        ids = library.encode_ordinary(texts[r.doc_id])
        assert r.ids == ids and r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(texts[r.doc_id].encode()).hexdigest()


def test_bpe_edges(spark, awkward):
    got = bpe.encode_decode(awkward).collect()
    assert collections.Counter(r.decoded_sha256 for r in got) == collections.Counter(hashlib.sha256((t or "").encode()).hexdigest() for _, t, *_ in AWKWARD)
    assert bpe.encode_decode(awkward.limit(0)).count() == 0


def test_rank_queue_order():
    queue, rng = bpe.BitmapQueue(50_000), random.Random(2)
    ranks = [rng.randrange(50_000) for _ in range(500)]
    for i, r in enumerate(ranks):
        queue.push(r, np.array([i]))
    out = []
    while (got := queue.pop()) is not None:
        out += [(got[0], i) for i in sorted(got[1].tolist())]
    assert out == sorted(zip(ranks, range(500), strict=True))


def test_cache_is_bounded_and_right():
    library = tiktoken_encoding("byte_bpe_multi_50k.tiktoken")
    from overgrid import _tokenizer_assets as P

    codec = bpe.Codec(P.path("byte_bpe_multi_50k.tiktoken"), P.PATTERN)
    codec.cache.most = 50
    texts = odd_texts()[:300]
    for _ in range(2):
        for k in range(0, 300, 30):
            for a, b, ids, ends in codec.encode(texts[k : k + 30]):
                begin = 0
                for text, end in zip(texts[k : k + 30][a:b], ends.tolist(), strict=True):
                    assert ids[begin:end].tolist() == library.encode_ordinary(text)
                    begin = end


def test_token_files(spark, awkward):
    from overgrid import _tokenizer_assets as P
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    texts = odd_texts()
    got = sorted(token_files.written_and_read(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)).collect(), key=lambda r: r.doc_id)
    start = 0
    for r, text in zip(got, texts, strict=True):
        ids = [*library.encode(text, add_special_tokens=False).ids, 0]
        assert (r.start, r.n_tokens, r.ids_crc32) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    edge = token_files.written_and_read(awkward).collect()
    assert len(edge) == len(AWKWARD) and sorted(r.start for r in edge)[0] == 0
    assert token_files.written_and_read(awkward.limit(0)).count() == 0


def test_simple8b_round_trip():
    rng = np.random.default_rng(1)
    lists = [rng.integers(0, 2 ** int(rng.integers(1, 64)), int(rng.integers(0, 300)), dtype=np.uint64) for _ in range(200)]
    lists += [np.zeros(0, np.uint64), np.full(3, 2**64 - 1, np.uint64), np.zeros(500, np.uint64), np.array([15 << 60, 1, 15 << 60], np.uint64)]
    words, ends = token_files.pack(np.concatenate(lists), np.cumsum([len(x) for x in lists]))
    values, before = token_files.unpack(words)
    begin = 0
    for x, end in zip(lists, ends.tolist(), strict=True):
        assert (values[before[begin] : before[begin] + len(x)] == x).all()
        begin = end


def test_span_hashes_over_blocks():
    """Long texts are hashed block by block, with powers of one block only; the hashes are those of the definition."""
    rng, m, block = np.random.default_rng(3), pretokens.MULTIPLIERS, pretokens.BLOCK
    data = rng.integers(0, 256, 3 * block + 70).astype(np.uint8)
    ends = len(data)
    spans = [(0, 0), (0, ends), (ends, ends), (block - 1, block), (block - 1, block + 1), (block, 2 * block), (5, 2 * block + 5), (block - 3, 3 * block + 1)]
    starts, stops = np.array(spans).T
    for which in (0, 1):
        want = [sum((x + 1) * y for x, y in zip(data[s:e].tolist(), np.multiply.accumulate(np.array([1] + [m[which]] * (e - s), np.uint64)).tolist())) % (1 << 64) for s, e in spans]
        assert pretokens.span_hash(data, starts, stops, which).tolist() == want
    for size in (1, 200, block, block + 9):
        at = np.arange(ends - size + 1)
        assert np.array_equal(pretokens.piece_hashes(data, size), pretokens.span_hash(data, at, at + size))


def test_held_texts():
    texts = ["é" * 3, "", "abc", "x" * 50, "", "y"]
    for most in (1, 6, 9, 1_000):
        parts = list(held_texts(pa.array(["cut off", *texts])[1:], most))
        assert [t for _, part in parts for t in part] == texts and all(texts[i] == part[0] for i, part in parts)
        assert all(len(part) == 1 or sum(len(t.encode()) for t in part) <= most for _, part in parts)
    assert list(held_texts(pa.array([], pa.string()), 5)) == []


def test_pretokens_follow_the_pattern():
    from overgrid import _tokenizer_assets as P
    import regex

    texts = odd_texts()
    cut = pretokens.cut_pass(texts, P.PATTERN)
    pieces = cut.pieces(np.arange(len(cut.starts)))
    for i, text in enumerate(texts):
        assert [pieces[k].decode() for k in cut.which[cut.bounds[i] : cut.bounds[i + 1]]] == regex.findall(P.PATTERN, text)


# contamination ---------------------------------------------------------------------------------------------

def contaminated(texts, items):
    import re

    find = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low(t))
    windows = collections.defaultdict(set)
    for i, t in items:
        words = find(t)
        for k in range(max(1, len(words) - 9) if words else 0):
            windows[tuple(words[k : k + 10])].add("" if i is None else str(i))
    out = []
    for t in texts:
        words, hit, met = find(t), set(), set()
        for length in {len(x) for x in windows}:
            for k in range(len(words) - length + 1):
                if found := windows.get(tuple(words[k : k + length])):
                    hit |= set(range(k, k + length))
                    met |= found
        out.append((len(words), len(hit), len(met), hashlib.sha256(",".join(sorted(met)).encode()).hexdigest(), bool(hit)))
    return out


def test_contamination(spark):
    rng = random.Random(6)
    words = [f"w{i}" for i in range(12)]
    items = [(i, " ".join(rng.choice(words) for _ in range(rng.randint(0, 30)))) for i in range(20)] + [(20, "Solo"), (21, None), (None, "null id"), (2, "w1 solo"), (22, "!!!")]
    texts = [" ".join(rng.choice(words) for _ in range(rng.randint(0, 40))) + rng.choice(["", " SOLO", "; " + (rng.choice(items)[1] or "")]) for _ in range(60)] + [None, "", "w1 " * 200]
    texts = [t if not isinstance(t, str) or rng.random() < 0.5 else t + " - " + (items[rng.randrange(20)][1] or "") for t in texts]
    rows = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: tuple(r)[1:6] for r in decontaminate.contamination(rows, spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert [got[i] for i in range(len(texts))] == contaminated(texts, items)


def test_contamination_edges(spark, awkward):
    bench = spark.createDataFrame([(1, "a b c d e f g h i j"), (1, "a b c d e f g h i j")], "item_id long, text string")
    got = decontaminate.contamination(awkward, bench).collect()
    assert len(got) == len(AWKWARD) and sum(r.contaminated for r in got) == 3 and all(r.n_items == 1 and r.n_hit == 10 for r in got if r.contaminated)
    assert not any(r.contaminated for r in decontaminate.contamination(awkward, bench.limit(0)).collect())
    assert decontaminate.contamination(awkward.limit(0), bench).count() == 0
    left = decontaminate.drop_contaminated(awkward, bench)
    assert left.columns == awkward.columns and left.count() == len(AWKWARD) - 3


# registered queries ----------------------------------------------------------------------------------------

@pytest.mark.parametrize("name", sorted(registry.SQL))
def test_same_as_duckdb(spark, sf, duck, name):
    got = registry.queries()[name](spark, sf)
    cols = sorted(got.columns)
    mine = sorted(tuple(r) for r in got.select(*cols).collect())
    assert mine == sorted(duck.sql("SELECT " + ", ".join(cols) + f" FROM ({registry.oracle_sql()[name]})").fetchall())


def test_pipeline_stage_by_stage(spark, sf, tmp_path):
    """Each stage on what the one before kept, against brute force."""
    import corpus_pipeline as pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    texts = {r.doc_id: r.text for r in docs.collect()}
    kept = {}
    for name, stage in pipeline.STAGES:
        out = stage(spark, docs, sf)
        out.write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        kept[name] = {r.doc_id for r in docs.collect()}
        assert name == "tokens" or docs.columns == columns
    best = {}
    for i in kept["quality"]:
        best[low(texts[i])] = max(i, best.get(low(texts[i]), -1))
    assert kept["exact"] == set(best.values())
    root, _ = linked_components({i: texts[i] for i in kept["exact"]})
    assert kept["near"] == {i for i in root if root[i] == i}
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    left = sorted(kept["near"])
    assert kept["decontaminate"] == {i for i, c in zip(left, contaminated([texts[i] for i in left], items), strict=True) if not c[4]}
    assert kept["tokens"] == kept["decontaminate"]
    assert {r.doc_id for r in pipeline.run(spark, sf).collect()} == kept["tokens"]
