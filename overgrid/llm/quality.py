"""Document quality by nearest-neighbour voting among labelled latent-semantic vectors.

Terms are hashed byte trigrams and word shapes (classes of first and last character, case, length, and whether
the word repeats the one before). A truncated SVD of the labelled texts' weighted term matrix gives the latent
space. The labelled vectors are broadcast (their count is bounded by a parameter); every document's cosines
with all of them are computed in blocks of matrix products, and the labels of the nearest are averaged with
weights that grow with similarity.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BROADCAST_ROWS, encoded_texts, free_name, pass_ranges, ship, trim
from .pretokens import span_hashes

TRIGRAMS, SHAPES = 2_048, 512
#: Weight of the word shapes against the trigrams in a document's term vector.
SHAPE_WEIGHT = 2.0
#: The classifier is fitted on at most this many labelled texts.
MOST_LABELLED = 4_096
RANK, NEIGHBOURS, SHARPNESS = 48, 25, 6
PASS_CHARS, PASS_ROWS = 250_000, 500

_BYTE_CLASS = np.zeros(256, np.uint8)  # 0 symbol, 1 lower or beyond ASCII, 2 upper, 3 digit
_BYTE_CLASS[ord("a") : ord("z") + 1] = 1
_BYTE_CLASS[128:] = 1
_BYTE_CLASS[ord("A") : ord("Z") + 1] = 2
_BYTE_CLASS[ord("0") : ord("9") + 1] = 3
_WHITE = np.zeros(256, bool)
_WHITE[[9, 10, 11, 12, 13, 32]] = True


def term_vectors(texts: list[bytes]) -> np.ndarray:
    """One row of TRIGRAMS + SHAPES weights per text; each of the two families has length one before weighting."""
    n = len(texts)
    out = np.zeros((n, TRIGRAMS + SHAPES), np.float32)
    data = np.frombuffer(b"\n".join(texts) + b"\n", np.uint8)
    lengths = np.fromiter(map(len, texts), np.int64, n) + 1
    owner = np.repeat(np.arange(n), lengths)
    wide = data.astype(np.uint32)
    if len(data) > 2:
        mixed = (wide[:-2] * np.uint32(0x9E3779B1) + wide[1:-1] * np.uint32(0x85EBCA77) + wide[2:] * np.uint32(0xC2B2AE3D)) >> np.uint32(21)
        same = owner[:-2] == owner[2:]
        key = owner[:-2][same] * TRIGRAMS + mixed[same].astype(np.int64) % TRIGRAMS
        out[:, :TRIGRAMS] = np.sqrt(np.bincount(key, minlength=n * TRIGRAMS).reshape(n, TRIGRAMS))
    white = _WHITE[data]
    inside = ~white
    edge = np.diff(inside.astype(np.int8), prepend=0)
    starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    if len(starts):
        first, last = _BYTE_CLASS[data[starts]], _BYTE_CLASS[data[ends - 1]]
        upper = np.concatenate([[0], np.cumsum(_BYTE_CLASS[data] == 2)])
        lower = np.concatenate([[0], np.cumsum(_BYTE_CLASS[data] == 1)])
        shouts = (upper[ends] - upper[starts] > 1) & (lower[ends] == lower[starts])
        length = np.minimum((ends - starts) // 4, 3)
        word, _ = span_hashes(data, starts, ends)
        of = owner[starts]
        again = np.concatenate([[False], (word[1:] == word[:-1]) & (of[1:] == of[:-1])])
        shape = (((first * 4 + last) * 2 + shouts) * 4 + length) * 2 + again
        out[:, TRIGRAMS:] = np.bincount(of * SHAPES + shape.astype(np.int64) % SHAPES, minlength=n * SHAPES).reshape(n, SHAPES)
    for part, weight in ((slice(0, TRIGRAMS), 1.0), (slice(TRIGRAMS, None), SHAPE_WEIGHT)):
        norm = np.linalg.norm(out[:, part], axis=1, keepdims=True)
        out[:, part] *= weight / np.maximum(norm, 1e-9)
    return out


class Neighbours:
    """The fitted classifier: projection, labelled vectors (unit length), labels and the mean label."""

    def __init__(self, terms: np.ndarray, labels: np.ndarray, rank: int = RANK, seed: int = 5):
        self.prior = float(labels.mean()) if len(labels) else 0.5
        self.labels = labels.astype(np.float32)
        rank = max(1, min(rank, *terms.shape)) if len(labels) else 1
        rng = np.random.default_rng(seed)
        basis = rng.standard_normal((terms.shape[1], rank + 8)).astype(np.float32)
        for _ in range(4):  # subspace iteration towards the leading right singular vectors
            basis = np.linalg.qr(terms.T @ (terms @ basis) if len(labels) else basis)[0]
        small = terms @ basis
        turn = np.linalg.svd(small, full_matrices=False)[2][:rank] if len(labels) else np.eye(rank, rank + 8, dtype=np.float32)
        self.projection = (basis @ turn.T).astype(np.float32)
        self.vectors = _unit(terms @ self.projection)

    def score(self, texts: list[str]) -> np.ndarray:
        out = np.full(len(texts), self.prior)
        if not len(self.labels):
            return out
        for a, b in pass_ranges(texts, PASS_CHARS, PASS_ROWS):
            cosines = _unit(term_vectors(encoded_texts(texts[a:b])) @ self.projection) @ self.vectors.T
            k = min(NEIGHBOURS, cosines.shape[1])
            near = np.argpartition(cosines, cosines.shape[1] - k, axis=1)[:, cosines.shape[1] - k :]
            weight = np.maximum(np.take_along_axis(cosines, near, 1), 0) ** SHARPNESS
            out[a:b] = ((weight * self.labels[near]).sum(1) + 0.01 * self.prior) / (weight.sum(1) + 0.01)
        return np.clip(out, 0, 1)


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)


def held_out(id_: Column) -> Column:
    """Rows whose labels no model may see: crc32 of the id as text is a multiple of five."""
    return F.coalesce(F.crc32(id_.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, target: str = "quality", id_col: str = "doc_id", text_col: str = "text",
        most: int = MOST_LABELLED) -> Neighbours:
    """Fit on at most ``most`` different texts whose label is known and which are not held out. The rows are
    those with the smallest hash of their id; rows without id or label and repeated texts are passed over."""
    ship(docs.sparkSession)
    known = labels.select(F.col(id_col).alias("__id"), F.col(target).alias("__y")).where(F.col("__id").isNotNull() & F.col("__y").isNotNull())
    known = known.where(~held_out(F.col("__id"))).orderBy(F.xxhash64("__id"), "__y").limit(min(2 * most, BROADCAST_ROWS))
    text = docs.select(F.col(id_col).alias("__id"), F.coalesce(F.col(text_col), F.lit("")).alias("__t"))
    rows = text.join(F.broadcast(known), "__id").withColumn("__h", F.xxhash64("__t"))

    def vectors(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            texts = batch["__t"].tolist()
            for a, b in pass_ranges(texts, PASS_CHARS, PASS_ROWS):
                made = term_vectors(encoded_texts(texts[a:b])).astype("<f2")
                part = batch.iloc[a:b]
                yield pd.DataFrame({"h": part["__h"].array, "id": part["__id"].astype(str).array, "y": part["__y"].astype(float).array, "v": [v.tobytes() for v in made]})
            trim()

    made = rows.mapInPandas(vectors, "h long, id string, y double, v binary").groupBy("h").agg(F.min(F.struct("id", "y", "v")).alias("x"))
    got = made.select("h", "x.y", "x.v").orderBy("h").limit(most).toPandas()  # one row a text, ``most`` at most
    terms = np.frombuffer(b"".join(got["v"]), "<f2").reshape(len(got), -1).astype(np.float32) if len(got) else np.zeros((0, TRIGRAMS + SHAPES), np.float32)
    return Neighbours(terms, got["y"].to_numpy(np.float32))


def score_column(docs: DataFrame, model: Neighbours, text_col: str = "text") -> Column:
    """The score of each row's whole text, as a column; null texts count as empty and get the mean label."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf("double")
    def score(texts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for batch in texts:
            yield pd.Series(sent.value.score(batch.tolist()))
            trim()

    return score.asNondeterministic()(F.coalesce(F.col(text_col), F.lit("")))


def quality_scores(docs: DataFrame, labels: DataFrame, least: float = 0.3) -> DataFrame:
    """One row per document row: doc_id, held_out, score, predicted. Without any label the score is 0.5. Null and
    empty texts get the score of an empty text, rows that repeat the same score; a null id is not held out; an empty
    table gives an empty result."""
    scored = docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), score_column(docs, fit(docs, labels)).alias("score"))
    return scored.withColumn("predicted", F.when(F.col("score") >= least, 1).otherwise(0))


def keep_good(docs: DataFrame, labels: DataFrame, least: float = 0.3) -> DataFrame:
    """``docs`` without those that score below ``least``; all columns stay. Rows that repeat go or stay together; an
    empty table stays empty."""
    score = free_name(docs, "__score")
    return docs.withColumn(score, score_column(docs, fit(docs, labels))).where(F.col(score) >= least).drop(score)
