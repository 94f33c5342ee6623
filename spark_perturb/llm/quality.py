"""Text quality by nearest-neighbour voting among labelled latent-semantic vectors."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spark_perturb.llm.common import col, remainder

#: Bound of the labelled sample: the rows with the least hash of their id, per class.
GOOD_ROWS, BAD_ROWS = 3000, 3000
#: Latent dimensions; further ones that the search for them carries along, and its rounds.
DIMENSIONS, SPARE, ROUNDS = 48, 48, 12
NEIGHBOURS = 25
SHARPNESS = 12.0
THRESHOLD = 0.3
BLOCK = 512

_SHAPES, _GRAMS, _STATS = 1024, 2048, 96
FEATURES = _SHAPES + _GRAMS + _STATS


def _classes() -> np.ndarray:
    """Byte -> shape class: letters fall into lower case, capitals and non-ASCII; digits and white space into one
    each; every mark is a class of its own."""
    out = np.zeros(256, np.uint32)
    out[ord("a") : ord("z") + 1], out[ord("A") : ord("Z") + 1], out[128:], out[ord("0") : ord("9") + 1] = 1, 2, 1, 3
    out[[9, 10, 11, 12, 13]], out[32] = 4, 5
    marks = [b for b in range(33, 127) if not chr(b).isalnum()]
    out[marks] = np.arange(6, 6 + len(marks))
    return out


_CLASS = _classes()


def _bin(value: float, at: int, n: int = 12) -> list[int]:
    """Two neighbouring bins of [0, 1], so that near values share one."""
    k = int(min(max(value, 0.0), 1.0) * (n - 2))
    return [at + k, at + k + 1]


def features(text: str | None) -> np.ndarray:
    """Term counts of a whole text, damped: shapes of three characters, pairs of shapes across words, hashed byte
    triples, and binned shares (distinct words, repeated words, distinct lines, marks, capitals, word length)."""
    out = np.zeros(FEATURES, np.float32)
    raw = (text or "").encode()
    if len(raw) < 3:
        return out
    b = np.frombuffer(raw, np.uint8)
    c = _CLASS[b]
    shape = (c[:-2] * 1681 + c[1:-1] * 41 + c[2:]) * np.uint32(2654435761) >> np.uint32(22)
    low = np.where((b >= 65) & (b <= 90), b + 32, b).astype(np.uint32)
    gram = (low[:-2] * 65599 + low[1:-1] * 257 + low[2:]) * np.uint32(2654435761) >> np.uint32(21)
    n = len(b) - 2
    out[:_SHAPES] = np.sqrt(np.bincount(shape, minlength=_SHAPES) / n)
    out[_SHAPES : _SHAPES + _GRAMS] = np.sqrt(np.bincount(gram, minlength=_GRAMS) / n) * 0.5
    words, lines = raw.split(), raw.split(b"\n")
    n_words = max(1, len(words))
    repeated = sum(map(bytes.__eq__, words, words[1:])) / n_words
    counts = np.bincount(c, minlength=64) / len(b)
    at = _SHAPES + _GRAMS
    shares = (len(set(words)) / n_words, repeated, len(set(lines)) / len(lines), float(counts[6:].sum()) * 3, float(counts[2]) * 3, len(raw) / n_words / 24, np.log(len(raw)) / 14, float(counts[3]) * 3)
    for k, share in enumerate(shares):
        for f in _bin(float(share), at + 12 * k):
            out[f] = 0.45
    return out


def feature_matrix(texts) -> np.ndarray:
    """A row of :func:`features` for each text."""
    return np.stack([features(t) for t in texts]) if len(texts) else np.zeros((0, FEATURES), np.float32)


class Voter:
    """Labelled vectors in the latent space, and the vote of the nearest of them."""

    def __init__(self, x: np.ndarray, y: np.ndarray) -> None:
        self.mean = x.mean(axis=0, dtype=np.float64).astype(np.float32)
        self.axes = self._leading_axes(x)
        self.good = y.astype(np.float32)
        self.vectors = np.concatenate([self.project(x[at : at + BLOCK].astype(np.float32)) for at in range(0, len(x), BLOCK)])
        self.share = float(y.mean()) if len(y) else 0.5

    def _leading_axes(self, x: np.ndarray) -> np.ndarray:
        """The axes of the greatest variance by subspace iteration from a fixed start, in double precision over blocks
        of rows: what it holds are thin matrices, never one of all pairs of terms."""
        width = min(DIMENSIONS + SPARE, x.shape[1])
        q, _ = np.linalg.qr(np.random.default_rng(0).standard_normal((x.shape[1], width)))
        for _ in range(ROUNDS):
            z = np.zeros_like(q)
            for at in range(0, len(x), BLOCK):
                part = x[at : at + BLOCK].astype(np.float64) - self.mean
                z += part.T @ (part @ q)
            last, inner = q, q.T @ z
            q, _ = np.linalg.qr(z)
        _, v = np.linalg.eigh((inner + inner.T) / 2)
        return (last @ v[:, ::-1])[:, :DIMENSIONS].astype(np.float32)

    def project(self, x: np.ndarray) -> np.ndarray:
        z = (x - self.mean) @ self.axes
        return z / np.maximum(np.linalg.norm(z, axis=1, keepdims=True), 1e-9)

    def votes(self, texts) -> np.ndarray:
        """Similarity-weighted share of good neighbours, block by block against all labelled vectors."""
        out = np.empty(len(texts))
        k = min(NEIGHBOURS, len(self.good))
        for at in range(0, len(texts), BLOCK):
            sims = self.project(feature_matrix(texts[at : at + BLOCK])) @ self.vectors.T
            near = np.argpartition(sims, -k, axis=1)[:, -k:]
            s = np.take_along_axis(sims, near, axis=1).astype(np.float64)
            w = np.exp(SHARPNESS * (s - 1))
            out[at : at + BLOCK] = (w * self.good[near]).sum(axis=1) / w.sum(axis=1)
        return np.clip(out, 0.0, 1.0)


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", fold: int = 0, folds: int = 5) -> Voter:
    """A voter from the labelled rows outside the held-out fold, a bounded sample of each class. Their feature rows
    (6,000 at most: of documents that share an id the one with the least text counts) come to the driver, which finds
    the latent axes and keeps 48 numbers for each. Without labels there is one vector, labelled good."""
    known = labels.filter((remainder("doc_id", folds) != fold) & F.col("quality").isin(0, 1)).groupBy("doc_id").agg(F.min("quality").alias("quality"))
    parts = [known.filter(F.col("quality") == q).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n) for q, n in ((1, GOOD_ROWS), (0, BAD_ROWS))]
    side = F.broadcast(parts[0].unionByName(parts[1]).select(F.col("doc_id").alias("__label_id"), F.col("quality").cast("int").alias("quality")))
    rows = docs.select(col(id_col).alias("__id"), col(text_col).alias("text")).join(side, F.col("__id") == F.col("__label_id"))
    rows = rows.groupBy("__id").agg(F.min("quality").alias("quality"), F.min("text").alias("text"))

    def batches(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in it:
            for at in range(0, b.num_rows, BLOCK):
                part = b.slice(at, BLOCK)
                x = feature_matrix(part.column(2).to_pylist()).astype(np.float16)
                yield pa.RecordBatch.from_arrays([part.column(0).cast(pa.int64()), part.column(1), pa.array([r.tobytes() for r in x], pa.binary())], ["id", "quality", "x"])

    got = rows.mapInArrow(batches, "id long, quality int, x binary").toArrow().sort_by([("id", "ascending"), ("x", "ascending")])
    if not got.num_rows:
        return Voter(np.zeros((1, FEATURES), np.float32), np.ones(1))
    x, y = np.empty((got.num_rows, FEATURES), np.float16), got.column("quality").to_numpy()
    for k, r in enumerate(got.column("x")):
        x[k] = np.frombuffer(r.as_buffer(), np.float16)
    del got
    return Voter(x, y)


def scores(df: DataFrame, voter: Voter, text_col: str = "text", score_col: str = "score") -> DataFrame:
    """``df`` with a quality score from 0 to 1; a column of that name is an error. Null, empty and very short texts have no terms and get the vote of the
    vectors nearest to the mean text; without any labels every score is 1. Rows are independent of one another."""
    if score_col.lower() in map(str.lower, df.columns):
        raise ValueError(f"there is a column {score_col} already")
    held = df.sparkSession.sparkContext.broadcast(voter)

    @F.pandas_udf("double")
    def voted(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for texts in batches:
            yield pd.Series(held.value.votes(texts.tolist()))

    return df.withColumn(score_col, voted(col(text_col)))


def quality_report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score, predicted for every document; see :func:`fit` and :func:`scores`."""
    scored = scores(docs.select("doc_id", "text"), fit(docs, labels))
    return scored.select("doc_id", F.coalesce(remainder("doc_id", 5) == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
