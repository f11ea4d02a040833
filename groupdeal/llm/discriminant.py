"""Quality scores by a regularised quadratic discriminant over transformed document statistics.

Statistics of the whole text are log or logit transformed; each class has a mean and a covariance that is shrunk
towards the pooled covariance and towards a multiple of the identity. A score is the logistic of the tempered
difference of the two Mahalanobis log-densities, computed with Cholesky factors that are inverted once and cached.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from groupdeal.llm.common import materialize
from groupdeal.llm.text_hash import words

#: Kinds of characters counted from UTF-8 bytes: fixed values, kind by the ASCII characters it holds.
KINDS = ("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz", "0123456789", ".,;:", "!?", "#*$%&<>@~^_=+\\", "|", "\"'()[]{}/-", " \t\r\x0b\x0c", "\n")
_TABLE = np.zeros(256, np.int64)
for _k, _chars in enumerate(KINDS, 1):
    _TABLE[[ord(c) for c in _chars]] = _k
_TABLE[0x80:0xC0], _TABLE[0xC0:] = len(KINDS) + 1, len(KINDS) + 2
FEATURES = 19


def _logit(a: float, b: float) -> float:
    """Smoothed log odds of a part of a whole."""
    return float(np.log((a + 0.5) / (max(b - a, 0) + 0.5)))


def statistics(text: str | None) -> list[float]:
    """Transformed statistics of a whole text; null counts as empty."""
    text = text or ""
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    n = np.zeros(len(KINDS) + 3)
    for lo in range(0, len(raw), 1 << 22):
        n += np.bincount(_TABLE[raw[lo : lo + (1 << 22)]], minlength=len(n))
    chars = float(len(text))
    w = words(text)
    m = len(w)
    lines = [x for x in text.split("\n") if x]
    caps = sum(map(str.isupper, w))
    stutter = sum(map(str.__eq__, w, w[1:]))
    glued = m - sum(map(str.isalpha, map(str.rstrip, w, [".,;:!?"] * m)))
    distinct = len(set(w))
    visible = chars - n[9] - n[10]
    return [
        np.log1p(m), np.log1p(chars / (m + 1)), _logit(n[1], visible), _logit(n[3], visible), _logit(n[4], visible), _logit(n[5], visible), _logit(n[6], visible), _logit(n[7], visible), _logit(n[8], visible), _logit(n[12], visible),
        _logit(caps, m), _logit(stutter, m), _logit(glued, m), _logit(distinct, m), _logit(len(lines) - len(set(lines)), len(lines)), np.log1p(m / (len(lines) + 1)), np.log1p(len(lines)),
        np.log1p(max(map(len, w), default=0)), _logit(sum(map(str.istitle, w)), m),
    ]


@dataclass(frozen=True)
class Discriminant:
    """Fitted classes: means, Cholesky factors of the shrunk covariances and their inverses, log priors, and the temperature."""

    centre: np.ndarray
    scale: np.ndarray
    means: tuple[np.ndarray, np.ndarray]
    factors: tuple[np.ndarray, np.ndarray]
    whiteners: tuple[np.ndarray, np.ndarray]
    logs: tuple[float, float]
    temperature: float

    def densities(self, x: np.ndarray) -> list[np.ndarray]:
        """Log prior and Mahalanobis log-density of every row under each class, but for a common constant."""
        z = np.clip((x - self.centre) / self.scale, -12, 12)
        out = []
        for mean, factor, whiten, log in zip(self.means, self.factors, self.whiteners, self.logs, strict=True):
            y = whiten @ (z - mean).T
            out.append(log - np.log(np.diag(factor)).sum() - 0.5 * (y * y).sum(axis=0))
        return out

    def score(self, x: np.ndarray) -> np.ndarray:
        density = self.densities(x)
        return 1 / (1 + np.exp(-np.clip((density[1] - density[0]) / self.temperature, -40, 40)))


def fit_from_moments(n: np.ndarray, s: np.ndarray, ss: np.ndarray, to_pooled: float, to_identity: float, temperature: float) -> Discriminant | None:
    """Fit from counts (2), sums (2, d) and sums of products (2, d, d); None unless both classes have rows."""
    if min(n) < 1:
        return None
    d = s.shape[1]
    centre = s.sum(0) / n.sum()
    scale = np.sqrt(np.maximum(np.diag(ss.sum(0)) / n.sum() - centre**2, 1e-6))
    means = [s[k] / n[k] for k in (0, 1)]
    covs = [(ss[k] / n[k] - np.outer(means[k], means[k])) / np.outer(scale, scale) for k in (0, 1)]
    pooled = (n[0] * covs[0] + n[1] * covs[1]) / n.sum()
    factors = []
    for k in (0, 1):
        a = to_pooled * d / (d + n[k]) + (1 - to_pooled * d / (d + n[k])) * 0.05
        c = (1 - a) * covs[k] + a * pooled
        c = (1 - to_identity) * c + to_identity * np.trace(c) / d * np.eye(d)
        factors.append(np.linalg.cholesky(c + 1e-6 * np.eye(d)))
    prior = np.log(n / n.sum())
    return Discriminant(centre, scale, tuple((m - centre) / scale for m in means), tuple(factors), tuple(np.linalg.inv(f) for f in factors), tuple(prior), temperature)


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        x = [statistics(t.as_py()) for t in batch.column(1)]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(x, pa.list_(pa.float64()))], ["doc_id", "x"])


def _moments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    m = np.zeros((2, 1 + FEATURES + FEATURES * FEATURES))
    for batch in batches:
        x = np.array(batch.column(1).to_pylist()).reshape(-1, FEATURES)
        for k in (0, 1):
            z = x[batch.column(0).to_numpy() == k]
            m[k] += np.concatenate([[len(z)], z.sum(0), (z.T @ z).ravel()])
    yield pa.RecordBatch.from_arrays([pa.array(np.arange(m.size)), pa.array(m.ravel())], ["i", "v"])


def held_out(doc_id: Column) -> Column:
    """Rows whose labels are never learnt from; a null id is not one of them."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def score_quality(docs: DataFrame, labels: DataFrame, cutoff: float = 0.3, to_pooled: float = 1.0, to_identity: float = 0.1, temperature: float = 4.0) -> DataFrame:
    """``doc_id, score, predicted`` of every row; labels of held-out ids are not read.

    All other labelled rows are learnt from, through one distributed sum of moments. Null text counts as empty and is
    scored. Rows with null doc_id are scored, never learnt from; rows that repeat a document and documents labelled
    twice count as often as they come; without labels of both classes every score is 0.5. ``temperature`` divides the
    difference of the log-densities: statistics of a text are not independent, and 4 keeps scores off 0 and 1.
    Columns of ``docs`` beside doc_id and text are not read; an empty table gives an empty result.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()
    x = materialize(docs.select("doc_id", "text").mapInArrow(_features, f"doc_id {kind}, x array<double>"), "statistics")
    known = labels.where(F.col("quality").isin(0, 1) & ~held_out(F.col("doc_id"))).select("doc_id", F.col("quality").cast("int").alias("quality"))
    sums = x.join(known, "doc_id").select("quality", "x").mapInArrow(_moments, "i long, v double").groupBy("i").agg(F.sum("v").alias("v")).collect()  # 2 * (1 + d + d * d) rows
    m = np.zeros(2 * (1 + FEATURES + FEATURES**2))
    for r in sums:
        m[r["i"]] = r["v"]
    m = m.reshape(2, -1)
    model = fit_from_moments(m[:, 0], m[:, 1 : 1 + FEATURES], m[:, 1 + FEATURES :].reshape(2, FEATURES, FEATURES), to_pooled, to_identity, temperature)

    def score(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            z = np.array(batch.column(1).to_pylist()).reshape(-1, FEATURES)
            s = model.score(z) if model and len(z) else np.full(len(z), 0.5)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(s), pa.array((s >= cutoff).astype(np.int32))], ["doc_id", "score", "predicted"])

    return x.mapInArrow(score, f"doc_id {kind}, score double, predicted int")
