"""Document quality by a regularised quadratic discriminant over transformed text statistics."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import keep_rows, materialize, row_hash, text_of

#: Statistics of a text, in order; shares are of its bytes unless said otherwise.
STATISTICS = (
    "log letters", "log words", "mean word length", "spread of word length", "distinct words a word", "distinct word pairs a pair",
    "words that repeat the one before", "capitals", "digits", "sentence marks", "other marks", "bars", "new lines", "bytes over 127",
    "entropy of bytes", "words of up to three bytes", "words that end in a mark", "words in capitals", "largest word's share", "sentence ends a word",
)
DIMS = len(STATISTICS)


def _class(codes: str) -> np.ndarray:
    out = np.zeros(256)
    out[list(codes.encode("latin-1"))] = 1
    return out


_UPPER, _DIGIT, _SENTENCE = _class("ABCDEFGHIJKLMNOPQRSTUVWXYZ"), _class("0123456789"), _class(".,;:?'\"()-")
_MARK = _class("!#$%&*+/<=>@[\\]^_`{|}~")
_KINDS = np.stack([_UPPER, _DIGIT, _SENTENCE, _MARK, _class("|"), _class("\n"), np.r_[np.zeros(128), np.ones(128)]], axis=1)
_ENDS = frozenset(b"!#$%&*+/<=>@[\\]^_`{|}~")
_STOPS = frozenset(b".?!")


def statistics(text: str) -> np.ndarray:
    """STATISTICS of one text; shares go through a variance-evening arc sine, counts through a logarithm. Empty: zeros."""
    out = np.zeros(DIMS)
    raw = text.encode()
    words = raw.split()
    if not raw:
        return out
    counts = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
    n, m = len(raw), max(len(words), 1)
    upper, digit, sentence, mark, bar, line, high = (counts @ _KINDS / n).tolist()
    p = counts[counts > 0] / n
    sizes = np.fromiter(map(len, words), np.float64, len(words)) if words else np.zeros(1)
    uses: dict[bytes, int] = {}
    for w in words:
        uses[w] = uses.get(w, 0) + 1
    after = sum(map(bytes.__eq__, words, words[1:]))
    ends = [w[-1] for w in words]
    arc = lambda share: math.asin(math.sqrt(min(1.0, max(0.0, share))))
    out[:] = (
        math.log1p(n), math.log1p(len(words)), math.log1p(sizes.mean()), math.log1p(sizes.std()), arc(len(uses) / m), arc(len(set(zip(words, words[1:], strict=False))) / max(m - 1, 1)),
        arc(after / max(m - 1, 1)), arc(upper), arc(digit), arc(sentence), arc(mark), arc(bar), arc(line), arc(high),
        float(-(p * np.log(p)).sum()), arc(float((sizes <= 3).sum()) / m), arc(sum(e in _ENDS for e in ends) / m), arc(sum(map(bytes.isupper, words)) / m), arc(max(uses.values(), default=0) / m), arc(sum(e in _STOPS for e in ends) / m),
    )
    return out


def statistics_table(docs: DataFrame) -> DataFrame:
    """doc_id, row (a hash of the text) and x, the statistics of the whole text (null: empty)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            flat = np.concatenate([np.zeros(0), *(statistics(t) for t in batch.column(1).to_pylist())])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.ListArray.from_arrays(np.arange(0, len(flat) + 1, DIMS, dtype=np.int32), flat)], names=["doc_id", "row", "x"])

    return text_of(docs).withColumn("row", row_hash()).mapInArrow(run, "doc_id long, row long, x array<double>")


@dataclass
class Discriminant:
    """Per class (0, 1): mean, inverse Cholesky factor and log constant; and how the log ratio becomes a score."""

    center: np.ndarray
    scale: np.ndarray
    means: np.ndarray
    factors: np.ndarray
    constants: np.ndarray
    slope: float = 1.0
    offset: float = 0.0

    def ratio(self, x: np.ndarray) -> np.ndarray:
        """Log density of class 1 minus that of class 0, from Mahalanobis distances."""
        z = (x - self.center) / self.scale
        density = [c - 0.5 * (((z - m) @ f.T) ** 2).sum(axis=1) for m, f, c in zip(self.means, self.factors, self.constants, strict=True)]
        return density[1] - density[0]

    def score(self, x: np.ndarray) -> np.ndarray:
        t = np.clip(self.slope * self.ratio(x) + self.offset, -35, 35)
        return 1 / (1 + np.exp(-t))


def fit_moments(n: np.ndarray, sums: np.ndarray, squares: np.ndarray, shrink: float = 0.15, own: float = 0.8) -> Discriminant:
    """A discriminant from each class's count, sum and sum of outer products.

    A class's covariance is ``own`` parts itself and the rest the pooled one, then shrunk by ``shrink`` towards a
    multiple of the identity, so that it can be factored whatever the class. A class without rows takes the pooled
    moments, which gives every text the same score.
    """
    total = max(n.sum(), 1)
    center = sums.sum(axis=0) / total
    scale = np.sqrt(np.maximum(np.diag(squares.sum(axis=0)) / total - center**2, 1e-6))
    means, covs = [], []
    for c in (0, 1):
        k = max(n[c], 1)
        mean = sums[c] / k if n[c] else center
        cov = squares[c] / k - np.outer(mean, mean) if n[c] else squares.sum(axis=0) / total - np.outer(center, center)
        means.append((mean - center) / scale)
        covs.append(cov / np.outer(scale, scale))
    pooled = (n[0] * covs[0] + n[1] * covs[1]) / total if n.sum() else np.eye(len(center))
    factors, constants = [], []
    for cov in covs:
        mixed = own * cov + (1 - own) * pooled
        mixed = (1 - shrink) * mixed + shrink * max(np.trace(mixed) / len(center), 1e-3) * np.eye(len(center))
        chol = np.linalg.cholesky(mixed)
        factors.append(np.linalg.inv(chol))
        constants.append(-np.log(np.diag(chol)).sum())
    return Discriminant(center, scale, np.array(means), np.array(factors), np.array(constants))


def held_out(doc_id) -> object:
    """Rows that are never learned from: crc32 of the id as text is a multiple of 5; or there is no id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(True))


def fit(table: DataFrame, labels: DataFrame, bins: int = 4096) -> Discriminant:
    """Fit on all labelled rows outside the held-out fifth; no sample is drawn.

    Each task sends moments of fixed size. A second pass over the (small) statistics turns log ratios into scores by
    a logistic curve, fitted to class counts in ``bins`` bins of the ratio.
    """
    known = labels.where("quality in (0, 1)").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max("quality").cast("int").alias("quality"))
    rows = table.where(~held_out(F.col("doc_id"))).join(known, "doc_id").select("quality", "x")

    def moments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, sums, squares = np.zeros(2), np.zeros((2, DIMS)), np.zeros((2, DIMS, DIMS))
        for batch in batches:
            y = batch.column(0).to_numpy()
            x = batch.column(1).flatten().to_numpy().reshape(-1, DIMS)
            for c in (0, 1):
                own = x[y == c]
                n[c] += len(own)
                sums[c] += own.sum(axis=0)
                squares[c] += own.T @ own
        flat = np.concatenate([n, sums.ravel(), squares.ravel()])
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(flat))), pa.array(flat)], names=["cell", "v"])

    cells = {r["cell"]: r["v"] for r in rows.mapInArrow(moments, "cell long, v double").groupBy("cell").agg(F.sum("v").alias("v")).collect()}
    size = 2 + 2 * DIMS + 2 * DIMS * DIMS
    flat = np.array([cells.get(i, 0.0) for i in range(size)])
    model = fit_moments(flat[:2], flat[2 : 2 + 2 * DIMS].reshape(2, DIMS), flat[2 + 2 * DIMS :].reshape(2, DIMS, DIMS))

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros((2, bins), np.int64)
        for batch in batches:
            y = batch.column(0).to_numpy()
            ratio = model.ratio(batch.column(1).flatten().to_numpy().reshape(-1, DIMS))
            place = np.clip(((np.arcsinh(ratio) + 8) / 16 * bins).astype(int), 0, bins - 1)
            np.add.at(seen, (y, place), 1)
        at = np.flatnonzero(seen.ravel())
        yield pa.RecordBatch.from_arrays([pa.array(at), pa.array(seen.ravel()[at])], names=["cell", "n"])

    seen = np.zeros(2 * bins)
    for r in rows.mapInArrow(spread, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect():
        seen[r["cell"]] = r["n"]
    middle = np.sinh((np.arange(bins) + 0.5) / bins * 16 - 8)
    model.slope, model.offset = logistic(middle, seen[:bins], seen[bins:])
    return model


def logistic(t: np.ndarray, zeros: np.ndarray, ones: np.ndarray) -> tuple[float, float]:
    """Slope (at least a little over 0) and offset of the logistic curve through counted classes, by damped Newton steps."""
    if zeros.sum() == 0 or ones.sum() == 0:
        return 1e-3, math.log((ones.sum() + 1) / (zeros.sum() + 1))
    scale = max(float(np.sqrt((t**2 * (zeros + ones)).sum() / (zeros + ones).sum())), 1e-9)
    x = np.stack([t / scale, np.ones_like(t)], axis=1)
    w = np.array([1.0, 0.0])
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -35, 35)))
        gradient = x.T @ (ones - (zeros + ones) * p) - 1e-3 * w
        hessian = (x * ((zeros + ones) * p * (1 - p))[:, None]).T @ x + 1e-3 * np.eye(2)
        step = np.linalg.solve(hessian, gradient)
        w = w + step / max(1.0, np.abs(step).max())
        if np.abs(step).max() < 1e-8:
            break
    return max(float(w[0] / scale), 1e-6), float(w[1])


def judge(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """doc_id, row, score and predicted of every row of ``docs`` (see ``classify``)."""
    table = materialize(statistics_table(docs))
    model = fit(table, labels)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = batch.column(2).flatten().to_numpy().reshape(-1, DIMS)
            score = model.score(x)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(score), pa.array((score >= threshold).astype(np.int32))], names=["doc_id", "row", "score", "predicted"])

    return table.mapInArrow(run, "doc_id long, row long, score double, predicted int")


def classify(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score and predicted (1 where score >= ``threshold``) of every document, whole texts.

    Only texts are inputs of a score. Null and empty texts have the statistics 0 and are scored like any other;
    repeated rows stay, and rows without an id too (they count as held out); of several labels of an id the highest
    holds; without labels of both classes all texts score alike. An empty table gives an empty one; other columns play
    no part.
    """
    return judge(docs, labels, threshold).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")


def accepted(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """The rows of ``docs``, with all their columns, that ``classify`` predicts 1 for."""
    return keep_rows(docs, judge(docs, labels, threshold).where("predicted = 1"))
