"""Quality by a regularised quadratic discriminant.

Transformed statistics of a document are taken as Gaussian within each class.  The
class covariances are shrunk towards their pooled one and towards its diagonal;
the score is the posterior from the difference of Mahalanobis log densities, with
Cholesky factors computed once.  Fitting needs only counts, sums and sums of
products, so all labelled rows take part and the driver sees a fixed-size table.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import crc_bucket, materialise, text_or_empty

#: Labelled rows that a fit uses, about: a larger table of labels is thinned by a hash of the id.
MOST_LABELS = 50_000

#: Statistics of one text, all from its whole length.
FEATURES = ("log_chars", "log_words", "word_length", "upper_share", "digit_share", "symbol_share", "blank_share", "symbol_word_share", "distinct_words", "top_word", "line_repeats", "log_line_words", "end_marks", "comma_words", "byte_entropy", "bigram_repeats")
_CLASS = np.zeros(256, np.int64)
_CLASS[[*range(65, 91)]] = 1
_CLASS[[*range(48, 58)]] = 2
_CLASS[[c for c in range(33, 127) if not chr(c).isalnum()]] = 3
_CLASS[[9, 10, 11, 12, 13, 32]] = 4
#: What the last byte of a word is: 1 an odd symbol, 2 an end mark, 3 a comma.
_LAST = np.zeros(256, np.int64)
_LAST[[c for c in range(33, 127) if not chr(c).isalnum() and chr(c) not in ".,;:'\"?-()"]] = 1
_LAST[[*b".!?"]] = 2
_LAST[[*b","]] = 3


def features_of(text: bytes) -> list[float]:
    """Transformed statistics of one UTF-8 text.  An empty text gives zeros."""
    n = len(text)
    words = text.split()
    if not words:
        return [0.0] * len(FEATURES)
    raw = np.frombuffer(text, np.uint8)
    counts = np.bincount(raw, minlength=256)
    upper, digit, symbol, blank = (counts[_CLASS == k].sum() / n for k in (1, 2, 3, 4))
    p = counts[counts > 0] / n
    w = len(words)
    ids: dict[bytes, int] = {}
    give = ids.setdefault
    arr = np.fromiter((give(x, len(ids)) for x in words), np.int64, w)
    top = np.bincount(arr).max() / w
    both = np.sort(arr[:-1] * len(ids) + arr[1:])
    pairs = (1 + np.count_nonzero(both[1:] != both[:-1])) / (w - 1) if w > 1 else 1.0
    gap = _CLASS[raw] == 4
    last = np.bincount(_LAST[raw[np.flatnonzero(~gap & np.append(gap[1:], True))]], minlength=4) / w
    odd, ends, commas = last[1:4]
    lines = [x for x in text.split(b"\n") if x.strip()]
    squash = lambda x: float(np.sqrt(x))  # noqa: E731  shares are skewed; roots are nearer to Gaussian
    return [float(np.log1p(n)), float(np.log1p(w)), float(np.log(n / w)), squash(upper), squash(digit), squash(symbol), squash(blank), squash(odd), squash(len(ids) / w), squash(top), squash(1 - len(set(lines)) / len(lines)), float(np.log1p(w / len(lines))), squash(ends), squash(commas), float(-(p * np.log2(p)).sum()), squash(1 - pairs)]


def features(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: list[Column] | None = None) -> DataFrame:
    """(doc_id, x ARRAY<DOUBLE>, kept columns...) of every row."""
    keep = keep or []
    src = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), text_or_empty(text_col).alias("t"), *keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = [features_of(t.as_buffer().to_pybytes()) for t in b.column(1).cast(pa.large_binary())]
            yield pa.record_batch([b.column(0), pa.array(x, pa.list_(pa.float64())), *b.columns[2:]], names=["doc_id", "x", *b.schema.names[2:]])

    extra = "".join(f", `{f.name}` {f.dataType.simpleString()}" for f in src.schema.fields[2:])
    return src.mapInArrow(run, "doc_id bigint, x array<double>" + extra)


@dataclass(frozen=True)
class Discriminant:
    """Class means, inverse Cholesky factors, log determinants and log priors."""

    mean: np.ndarray
    whiten: np.ndarray
    logdet: np.ndarray
    prior: np.ndarray

    def score(self, x: np.ndarray) -> np.ndarray:
        """Probability of class 1 for rows of ``x``."""
        x = np.asarray(x, float).reshape(-1, self.mean.shape[1])
        log = []
        for c in (0, 1):
            z = (x - self.mean[c]) @ self.whiten[c].T
            log.append(self.prior[c] - 0.5 * (self.logdet[c] + (z * z).sum(1)))
        return 1 / (1 + np.exp(np.clip(log[0] - log[1], -700, 700)))


def discriminant(n: np.ndarray, total: np.ndarray, square: np.ndarray, pool: float = 0.2, diagonal: float = 0.1) -> Discriminant:
    """From counts (2,), sums (2, d) and sums of outer products (2, d, d).

    pool is the weight of the pooled covariance in each class's, diagonal that of the
    pooled diagonal.  A class without rows takes the pooled mean and covariance."""
    d = total.shape[1]
    whole = max(n.sum(), 1)
    centre = total.sum(0) / whole
    mean = np.array([total[c] / n[c] if n[c] else centre for c in (0, 1)])
    within = [square[c] / n[c] - np.outer(mean[c], mean[c]) if n[c] else np.zeros((d, d)) for c in (0, 1)]
    pooled = sum(n[c] * within[c] for c in (0, 1)) / whole
    base = np.diag(np.maximum(np.diag(pooled), 1e-6))
    whiten, logdet = [], []
    for c in (0, 1):
        own = within[c] if n[c] > d else pooled
        cov = (1 - pool - diagonal) * own + pool * pooled + diagonal * base
        # few rows leave directions without spread: none is let below a small share of the widest
        value, vector = np.linalg.eigh(cov)
        value = np.maximum(value, 1e-6 * max(float(value[-1]), 1e-3))
        chol = np.linalg.cholesky((vector * value) @ vector.T + 1e-12 * np.eye(d))
        whiten.append(np.linalg.inv(chol))
        logdet.append(2 * np.log(np.diag(chol)).sum())
    return Discriminant(mean, np.array(whiten), np.array(logdet), np.log((n + 1) / (whole + 2)))


def _sums(parts: Iterator[tuple[np.ndarray, np.ndarray]]) -> Iterator[pa.RecordBatch]:
    """One row a class of its count, sum and sum of outer products over (x, label) parts."""
    d = len(FEATURES)
    n, total, square = np.zeros(2), np.zeros((2, d)), np.zeros((2, d, d))
    for x, y in parts:
        for c in (0, 1):
            own = x[y == c]
            n[c] += len(own)
            total[c] += own.sum(0)
            square[c] += own.T @ own
    flat = np.concatenate([n[:, None], total, square.reshape(2, -1)], 1)
    if n.sum():
        yield pa.record_batch([pa.array([0, 1], pa.int32()), pa.array(flat.tolist(), pa.list_(pa.float64()))], names=["label", "s"])


_SUMS = "label int, s array<double>"


def _from_sums(part: DataFrame, pool: float, diagonal: float) -> Discriminant:
    d = len(FEATURES)
    rows = part.select("label", F.posexplode("s").alias("k", "v")).groupBy("label", "k").agg(F.sum("v").alias("v")).collect()
    flat = np.zeros((2, 1 + d + d * d))
    for r in rows:
        flat[r["label"], r["k"]] = r["v"]
    # sums come in any order: rounding makes a rerun's model the same to the last bit that matters
    flat = np.round(flat, 6)
    return discriminant(flat[:, 0], flat[:, 1 : 1 + d], flat[:, 1 + d :].reshape(2, d, d), pool, diagonal)


def fit(labelled: DataFrame, pool: float = 0.2, diagonal: float = 0.1) -> Discriminant:
    """Fit on columns x and label (0 or 1); rows with a null label are left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _sums((np.array(b.column(0).to_pylist(), float), b.column(1).to_numpy(zero_copy_only=False)) for b in batches if b.num_rows)

    part = labelled.filter("label in (0, 1)").select("x", F.col("label").cast("int").alias("label")).mapInArrow(run, _SUMS)
    return _from_sums(part, pool, diagonal)


def fit_texts(labelled: DataFrame, pool: float = 0.2, diagonal: float = 0.1) -> Discriminant:
    """Fit on columns text and label (0 or 1).  Features and sums are made in one step of Python: two in a row would hold two
    worker processes a task, and workers stay for later queries."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from _sums((np.array([features_of(t.as_buffer().to_pybytes()) for t in b.column(0).cast(pa.large_binary())], float), b.column(1).to_numpy(zero_copy_only=False)) for b in batches if b.num_rows)

    part = labelled.filter("label in (0, 1)").select(text_or_empty("text").alias("t"), F.col("label").cast("int").alias("label")).mapInArrow(run, _SUMS)
    return _from_sums(part, pool, diagonal)


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", held_out_mod: int | None = 5, most_labels: int = MOST_LABELS) -> Discriminant:
    """Fit on labelled documents but those whose crc32(id) mod ``held_out_mod`` is 0.

    Up to ``most_labels`` labels all take part; of more, a share of about that many, chosen by
    a hash of the id.  They are counted once chosen, so the side that is broadcast has a
    known size and texts never move: a text without a chosen label is dropped where it is read.
    A document labelled twice counts with its highest label; labels null or other than
    0 and 1 are left out.  Nothing but the text enters the statistics."""
    known = labels.select(F.col(id_col).cast("bigint").alias("_id"), F.col(label_col).cast("int").alias("label")).filter("label in (0, 1) and _id is not null")
    if held_out_mod:
        known = known.filter(crc_bucket("_id", held_out_mod) != 0)
    n = known.count()
    if n > most_labels:
        known = known.filter(F.pmod(F.xxhash64("_id", F.lit("label")), F.lit(1 << 20)) < int(most_labels / n * (1 << 20)))
    known = materialise(known.groupBy("_id").agg(F.max("label").alias("label")), "labels")
    # a hash that thins badly, as of one id repeated, leaves a table too large to broadcast: then texts move
    known = F.broadcast(known) if known.count() <= 2 * most_labels else known
    rows = docs.select(F.col(id_col).alias("_doc"), F.col(text_col).alias("text")).join(known, F.col("_doc") == F.col("_id"))
    return fit_texts(rows)


def with_score(docs: DataFrame, model: Discriminant, text_col: str = "text", score_col: str = "score") -> DataFrame:
    """``docs`` with its own columns and the score last; null text counts as empty, which has a score too."""
    kept = [f.name for f in docs.schema.fields]
    at = kept.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = [features_of(t.as_buffer().to_pybytes() if t.is_valid else b"") for t in b.column(at).cast(pa.large_binary())]
            yield pa.record_batch([*b.columns, pa.array(model.score(np.array(x, float)))], names=[*kept, score_col])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField(score_col, T.DoubleType())]))


def scored(docs: DataFrame, model: Discriminant, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, score) of every row."""
    rows = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text"))
    return with_score(rows, model).select("doc_id", "score")


def classify(docs: DataFrame, labels: DataFrame, held_out_mod: int = 5, threshold: float = 0.3) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row of ``docs``; empty tables give an empty result."""
    out = scored(docs, train(docs, labels, held_out_mod=held_out_mod))
    return out.select("doc_id", (crc_bucket("doc_id", held_out_mod) == 0).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))
