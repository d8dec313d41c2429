"""URL filtering by rules and, for the rest, by the ratio of two character language models.

One model is learnt from URLs that the rules accept, one from those they reject. Each is a Markov model of
variable order with Witten-Bell smoothing: the prediction of a context is mixed with that of its suffixes by
how often and how variously the context was followed. A URL's score is the difference of its two
log-likelihoods divided by its length; the threshold is calibrated on a fifth of the rule-decided URLs that
the models did not see. Counts are kept for every real context and character, in a distributed table that grows
with the URLs; where it is small the models are broadcast, else scores are made by joins with it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import UPPER, LOWER, cut, ship

ORDERS = 6
#: Counted pairs are gathered and broadcast only after their number was found to be no more than this.
GATHERED = 1 << 21
#: A run of characters with more than one in so many of all is joined by broadcast.
FREQUENT = 8_192
#: Bins of the calibration histogram over scores from -BOUND to BOUND.
BINS, BOUND = 400, 4.0

#: The rules of the registered query, as (action, host/path).
RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))


def host_of(url: Column) -> Column:
    rest = F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1)
    return F.translate(rest, UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)



def rule_for(host: Column, path: Column, rules) -> Column:
    """Struct (rule, action) of the longest rule that fits; null if none does."""
    found = F.lit(None).cast("struct<rule:string,action:string>")
    for action, rule in sorted(rules, key=lambda r: len(r[1])):
        name, slash, rest = rule.partition("/")
        fits = ((host == name) | host.endswith("." + name)) & path.startswith(slash + rest)
        found = F.when(fits, F.struct(F.lit(rule).alias("rule"), F.lit(action).alias("action"))).otherwise(found)
    return found


def _slots(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """For every character of the texts: context and context-character pair at each order, the character, and its
    text. A context is its order and its characters in one integer, the last one lowest; a pair has the character below."""
    pad = ORDERS - 1
    data = np.frombuffer(b"".join(b"\0" * pad + t for t in texts), np.uint8)
    lengths = np.fromiter(map(len, texts), np.int64, len(texts))
    real = np.ones(len(data), bool)
    begins = np.cumsum(lengths + pad) - (lengths + pad)
    real[(begins[:, None] + np.arange(pad)).ravel()] = False
    at = np.flatnonzero(real)
    char = data[at].astype(np.int64)
    contexts = np.empty((ORDERS, len(at)), np.int64)
    context = np.zeros(len(at), np.int64)
    for k in range(ORDERS):
        if k:
            context = context | data[at - k].astype(np.int64) << 8 * (k - 1)
        contexts[k] = context + (k << 8 * pad)
    return contexts, contexts << 8 | char, char, np.repeat(np.arange(len(texts)), lengths)


class Counts:
    """Counts by integer key; 0 for a key that is not there."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.keys, self.values = keys, values  # keys ascend

    def __getitem__(self, keys):
        if not len(self.keys):
            return np.zeros(np.shape(keys))
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        return np.where(self.keys[at] == keys, self.values[at], 0.0)


class Model:
    """Counts of contexts, of the different characters after each, and of context-character pairs."""

    def __init__(self, pairs: np.ndarray, n: np.ndarray):
        order = np.argsort(pairs)
        pairs, n = pairs[order], n[order].astype(float)
        contexts, of, kinds = np.unique(pairs >> 8, return_inverse=True, return_counts=True)
        self.seen = Counts(contexts, np.bincount(of, n, len(contexts)))
        self.kinds = Counts(contexts, kinds.astype(float))
        self.pairs = Counts(pairs, n)

    def log_likelihood(self, contexts, pairs, owner, n: int) -> np.ndarray:
        p = np.full(contexts.shape[1], 1 / 256)
        for k in range(ORDERS):
            seen, kinds = self.seen[contexts[k]], self.kinds[contexts[k]]
            mixed = (self.pairs[pairs[k]] + kinds * p) / np.maximum(seen + kinds, 1)
            p = np.where(seen > 0, np.maximum(mixed, 1e-9), p)
        return np.bincount(owner, np.log(p), n)


class Ratio:
    def __init__(self, accepted: Model, rejected: Model, threshold: float = 0.0):
        self.accepted, self.rejected, self.threshold = accepted, rejected, threshold

    def score(self, texts: list[str]) -> np.ndarray:
        raw = [t.encode("utf-8", "surrogatepass") for t in texts]
        if not any(raw):
            return np.zeros(len(raw))
        contexts, pairs, _, owner = _slots(raw)
        diff = self.accepted.log_likelihood(contexts, pairs, owner, len(raw)) - self.rejected.log_likelihood(contexts, pairs, owner, len(raw))
        return diff / np.maximum([len(t) for t in raw], 1)


def _blocks(texts: list[str], most: int = 400_000) -> Iterator[list[str]]:
    held, size = [], 0
    for t in texts:
        held.append(t)
        size += len(t) + ORDERS
        if size > most:
            yield held
            held, size = [], 0
    if held:
        yield held


def _counted(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    for batch in batches:
        for good, part in batch.groupby("good"):
            for block in _blocks(part["text"].tolist()):
                pairs, counts = np.unique(_slots([t.encode("utf-8", "surrogatepass") for t in block])[1].ravel(), return_counts=True)
                yield pd.DataFrame({"good": good, "pair": pairs, "n": counts})


def _runs(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    """For every character of a row's text, the pair of the longest order."""
    for batch in batches:
        ids, begin = batch["__id"].to_numpy(), 0
        for block in _blocks(batch["text"].tolist()):
            _, pairs, _, owner = _slots([t.encode("utf-8", "surrogatepass") for t in block])
            yield pd.DataFrame({"__id": ids[begin + owner], "run": pairs[-1]})
            begin += len(block)


def _scored(texts: Iterator[pd.Series], ratio: Ratio) -> Iterator[pd.Series]:
    for batch in texts:
        yield pd.Series(np.concatenate([ratio.score(b) for b in _blocks(batch.tolist())] or [np.zeros(0)]))


def score_column(df: DataFrame, ratio: Ratio, text: Column) -> Column:
    sent = df.sparkSession.sparkContext.broadcast(ratio)

    @F.pandas_udf("double")
    def score(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        return _scored(texts, sent.value)

    return score.asNondeterministic()(text)


class Joined:
    """The same ratio with its counts left in a distributed table ``counts(good, pair, n)``."""

    def __init__(self, counts: DataFrame):
        self.threshold = 0.0
        sums = lambda good, what: F.coalesce(F.sum(F.when(F.col("good") == good, what)), F.lit(0)).cast("double")
        pairs = counts.groupBy("pair").agg(sums(True, F.col("n")).alias("n_good"), sums(False, F.col("n")).alias("n_bad"))
        context = F.shiftright("pair", 8)
        one = lambda c: F.when(F.col(c) > 0, 1.0).otherwise(0.0)
        by_char = F.map_from_entries(F.collect_list(F.struct((F.col("pair") % 256).alias("char"), F.struct("n_good", "n_bad"))))  # at most 256
        self.contexts = cut(pairs.groupBy(context.alias("context")).agg(
            F.sum("n_good").alias("seen_good"), F.sum("n_bad").alias("seen_bad"), F.sum(one("n_good")).alias("kinds_good"), F.sum(one("n_bad")).alias("kinds_bad"), by_char.alias("chars")))

    def _log_p(self, side: str) -> Column:
        def step(p, x):
            seen, kinds = x[f"seen_{side}"], x[f"kinds_{side}"]
            return F.when(seen > 0, F.greatest((x[f"n_{side}"] + kinds * p) / (seen + kinds), F.lit(1e-9))).otherwise(p)
        return F.log(F.aggregate("orders", F.lit(1 / 256), step))

    def with_scores(self, rows: DataFrame) -> DataFrame:
        """``rows`` with a score of their column text. Each different run of characters is rated once, by joins with
        the contexts of its orders; the runs of a row are then summed up. Frequent runs and the contexts of the two
        lowest orders are broadcast (at most FREQUENT and 257 rows), so that no task gets all of one."""
        rows = cut(rows.withColumn("__id", F.monotonically_increasing_id()))
        runs = cut(rows.select("__id", "text").mapInPandas(_runs, "__id long, run long"))
        counted = cut(runs.groupBy("run").agg(F.count("*").alias("times")))
        total = counted.agg(F.coalesce(F.sum("times"), F.lit(0))).first()[0]
        low = F.shiftright("run", 8).bitwiseAND((1 << 8 * (ORDERS - 1)) - 1)
        parts = F.array(*[F.struct(F.lit(k).alias("k"), (low.bitwiseAND((1 << 8 * k) - 1) + F.lit(k << 8 * (ORDERS - 1))).alias("context")) for k in range(ORDERS)])
        parts = counted.select("run", F.explode(parts).alias("x")).select("run", "x.k", "x.context", (F.col("run") % 256).alias("char"))
        short = F.col("context") < F.lit(2 << 8 * (ORDERS - 1))
        met = parts.where(short).join(F.broadcast(self.contexts.where(short)), "context").unionByName(parts.where(~short).join(self.contexts, "context"))
        of = F.try_element_at("chars", F.col("char"))
        facts = F.struct("k", *[F.col(f"{what}_{side}") for side in ("good", "bad") for what in ("seen", "kinds")],
                         *[F.coalesce(of[f"n_{side}"], F.lit(0.0)).alias(f"n_{side}") for side in ("good", "bad")])
        rated = met.groupBy("run").agg(F.sort_array(F.collect_list(facts)).alias("orders")).select("run", (self._log_p("good") - self._log_p("bad")).alias("d"))
        rated = cut(rated.join(counted, "run"))
        often = F.col("times") * FREQUENT > total
        hot = F.broadcast(rated.where(often).select("run", "d"))
        sums = runs.join(hot, "run").unionByName(runs.join(hot, "run", "left_anti").join(rated.where(~often).select("run", "d"), "run"))
        sums = sums.groupBy("__id").agg(F.sum("d").alias("d"))
        score = F.coalesce(F.col("d"), F.lit(0.0)) / F.greatest(F.octet_length("text"), F.lit(1))
        return rows.join(sums, "__id", "left").withColumn("score", score).drop("__id", "d")


def with_scores(rows: DataFrame, ratio: Ratio | Joined) -> DataFrame:
    if isinstance(ratio, Joined):
        return ratio.with_scores(rows)
    return rows.withColumn("score", score_column(rows, ratio, F.col("text")))


def fit(urls: DataFrame, most: int = GATHERED) -> Ratio | Joined:
    """``urls(text, good)`` -> calibrated ratio. Every fifth URL by checksum calibrates, the others are counted.
    With more than ``most`` counted pairs they stay distributed. If one side has no URLs the threshold is 0 and its
    model is uniform."""
    ship(urls.sparkSession)
    urls = urls.withColumn("check", F.crc32(F.col("text").cast("binary")) % 5 == 0)
    counts = urls.where(~F.col("check")).select("text", "good").mapInPandas(_counted, "good boolean, pair long, n long")
    counts = cut(counts.groupBy("good", "pair").agg(F.sum("n").alias("n")))
    if counts.count() <= most:
        held = counts.toPandas()
        models = [Model(part["pair"].to_numpy(np.int64), part["n"].to_numpy(np.int64)) for part in (held[held["good"] == True], held[held["good"] == False])]  # noqa: E712
        ratio = Ratio(*models)
    else:
        ratio = Joined(counts)
    scored = with_scores(urls.where("check"), ratio).select("good", F.col("score").alias("s"))
    bin_ = F.floor((F.greatest(F.least("s", F.lit(BOUND - 1e-6)), F.lit(-BOUND)) + BOUND) / (2 * BOUND) * BINS).cast("int")
    hist = np.zeros((2, BINS))
    for r in scored.groupBy("good", bin_.alias("bin")).count().collect():
        hist[int(r["good"]), r["bin"]] = r["count"]
    if hist.sum(1).all():
        share = hist / hist.sum(1, keepdims=True)
        kept = 1 - np.concatenate([[0], np.cumsum(share[1])[:-1]])  # accepted URLs at or above each edge
        stopped = np.concatenate([[0], np.cumsum(share[0])[:-1]])
        best = kept + stopped
        edges = np.flatnonzero(best >= best.max() - 1e-12)
        ratio.threshold = float(edges[len(edges) // 2] / BINS * 2 * BOUND - BOUND)
    return ratio


def judge(pages: DataFrame, rules=RULES, id_col: str = "page_id", url_col: str = "url", most: int = GATHERED) -> DataFrame:
    """One row per page row: page_id, host, path, rule, verdict, score. A null url, or one without ``://``, has an
    empty host and path and no rule. Rules look at host and path, the models at the whole text of the url with scheme,
    query and fragment (an empty one scores 0)."""
    url = F.col(url_col)
    rows = pages.select(F.col(id_col).alias("page_id"), host_of(url).alias("host"), path_of(url).alias("path"), F.coalesce(url, F.lit("")).alias("text"))
    rows = rows.withColumn("fit", rule_for(F.col("host"), F.col("path"), rules))
    ratio = fit(rows.where(F.col("fit").isNotNull()).select("text", (F.col("fit.action") == "allow").alias("good")), most)
    rows = with_scores(rows, ratio)
    verdict = F.coalesce(F.col("fit.action"), F.when(F.col("score") >= ratio.threshold, "allow").otherwise("block"))
    return rows.select("page_id", "host", "path", F.col("fit.rule").alias("rule"), verdict.alias("verdict"), "score")
