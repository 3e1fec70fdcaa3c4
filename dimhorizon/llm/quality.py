"""Quality classifier: a linear-chain conditional random field over the lines of a document.

Every line has features of its own and of the lines before and after it; two states, good and bad, are chained by learned transitions. Forward-backward
gives each line's probability of being good, and their mean, weighted by line length, calibrated on the training rows, is the
document's score. Training: at most `most_documents` labelled documents (least hash first), none over `most_chars` characters
- the only bounds here, which also bound what the driver holds; every document is scored over its whole text.

Nulls: a null text is the empty text, which has one empty line and so a score; a null doc_id is not held out and has no label. Labels that are null are left out; of contradicting
labels all count; of several texts of one labelled doc_id the least one counts. With no usable label the score is a constant 1, which keeps every document. Repeated rows are scored each.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from .common import table, texts

OWN = 14
_UPPER, _LOWER, _DIGIT, _SPACE, _STOP, _SYMBOL = range(6)


def _classes() -> np.ndarray:
    kind = np.full(0x10000, _LOWER, np.uint8)
    for c in range(0x3000):
        ch = chr(c)
        kind[c] = _SPACE if ch.isspace() else _DIGIT if ch.isdigit() else _UPPER if ch.isupper() else _LOWER if ch.isalpha() else _STOP if ch in ".,;:?'\"-" else _SYMBOL
    return kind


_KIND = _classes()


def line_features(docs: list[str], block: int = 1 << 18) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(features, weights) of all lines, and the number of lines of each document; documents are worked on in blocks of about so many characters."""
    if len(docs) > 1 and sum(map(len, docs)) > block:
        cut, size = [0], 0
        for i, text in enumerate(docs):
            if size > block:
                cut.append(i)
                size = 0
            size += len(text)
        parts = [line_features(docs[i:j], 1 << 62) for i, j in zip(cut, [*cut[1:], len(docs)])]
        return tuple(np.concatenate(c) for c in zip(*parts))
    lines, counts = [], np.empty(len(docs), np.int64)
    for i, text in enumerate(docs):
        own = text.split("\n")
        counts[i] = len(own)
        lines += own
    size = np.array([len(x) for x in lines], np.int64)
    code = np.frombuffer("\n".join(lines).encode("utf-32-le", "surrogatepass") + b"\n\0\0\0", np.uint32)
    kind = _KIND[np.minimum(code, 0xFFFF)]
    start = np.r_[0, np.cumsum(size + 1)[:-1]]
    share = [np.add.reduceat(kind == k, start, dtype=np.int64) for k in (_UPPER, _LOWER, _DIGIT, _STOP, _SYMBOL)]
    letters = np.maximum(1, share[0] + share[1])
    whole = np.maximum(1, size)
    inside = kind != _SPACE
    words = np.add.reduceat(inside & ~np.r_[False, inside[:-1]], start, dtype=np.int64)
    broken = np.add.reduceat((kind == _SYMBOL) & np.r_[False, kind[:-1] == _SYMBOL], start, dtype=np.int64)
    kinds = np.array([len(set(x.split())) for x in lines], np.int64)
    nonempty = np.maximum(1, words)
    end = kind[np.maximum(start, start + size - 1)]
    x = np.stack(
        [share[0] / letters, share[2] / whole, share[3] / nonempty, share[4] / whole, share[4] / nonempty, broken / nonempty, kinds / nonempty, np.sqrt(words - np.minimum(words, kinds)), (share[0] + share[1]) / nonempty / 10, np.log1p(size), np.log1p(words), size == 0, end == _STOP, end == _SYMBOL],
        axis=1,
    ).astype(np.float64)
    return x, size + 1.0, counts


def with_neighbours(x: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """Each line's features with those of the line before and after; zeros and a flag at the ends of a document."""
    first = np.r_[0, np.cumsum(counts)[:-1]]
    before, after = np.vstack([x[:1] * 0, x[:-1]]), np.vstack([x[1:], x[:1] * 0])
    before[first], after[first + counts - 1] = 0, 0
    opens, closes = np.zeros((len(x), 1)), np.zeros((len(x), 1))
    opens[first], closes[first + counts - 1] = 1, 1
    return np.hstack([x, before, after, opens, closes, np.ones((len(x), 1))])


def _pass(unary: np.ndarray, counts: np.ndarray, trans: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Log-odds of the forward and of the backward messages at each line, all documents in step."""
    order = np.argsort(-counts, kind="stable")
    first, n = np.r_[0, np.cumsum(counts)[:-1]][order], counts[order]
    alive = np.searchsorted(-n, -np.arange(n[0]), "left")  # documents with more than t lines
    a, b = unary.copy(), np.zeros_like(unary)
    (bb, bg), (gb, gg) = trans
    for t in range(1, n[0]):
        at = first[: alive[t]] + t
        p = a[at - 1]
        a[at] += np.logaddexp(p + gg, bg) - np.logaddexp(p + gb, bb)
    for t in range(n[0] - 1, 0, -1):
        at = first[: alive[t]] + t
        s = unary[at] + b[at]
        b[at - 1] = np.logaddexp(gg + s, gb) - np.logaddexp(bg + s, bb)
    return a, b


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (1 + np.tanh(0.5 * x))


@dataclass(frozen=True)
class LineField:
    """A trained field: feature scaling, weights, transitions (from, to; bad, good), calibration."""

    mean: np.ndarray
    scale: np.ndarray
    weights: np.ndarray
    trans: np.ndarray
    slope: float
    shift: float

    def raw(self, docs: list[str]) -> np.ndarray:
        x, weight, counts = line_features(docs)
        a, b = _pass(with_neighbours((x - self.mean) / self.scale, counts) @ self.weights, counts, self.trans)
        first = np.r_[0, np.cumsum(counts)[:-1]]
        return np.add.reduceat(_sigmoid(a + b) * weight, first) / np.add.reduceat(weight, first)

    def scores(self, docs: list[str]) -> np.ndarray:
        return _sigmoid(self.slope * _logit(self.raw(docs)) + self.shift)


def _logit(p: np.ndarray) -> np.ndarray:
    p = np.clip(p, 1e-4, 1 - 1e-4)
    return np.log(p / (1 - p))


def train(docs: list[str], labels: np.ndarray, steps: int = 120, ridge: float = 1e-3) -> LineField | None:
    """Maximum likelihood with every line given its document's label, by Adam; None without a label."""
    if not len(docs):
        return None
    x, weight, counts = line_features(docs)
    mean, scale = x.mean(0), x.std(0) + 1e-3
    f = with_neighbours((x - mean) / scale, counts)
    y = np.repeat(labels.astype(float), counts)
    inner = np.ones(len(y), bool)
    inner[np.cumsum(counts) - 1] = False
    now = np.flatnonzero(inner)  # lines that have a next line
    pairs = np.zeros((2, 2))
    np.add.at(pairs, (y[now].astype(int), y[now + 1].astype(int)), 1)
    theta = np.zeros(f.shape[1] + 4)
    m, v, n = np.zeros_like(theta), np.zeros_like(theta), len(y)
    for step in range(1, steps + 1):
        w, trans = theta[:-4], theta[-4:].reshape(2, 2)
        u = f @ w
        a, b = _pass(u, counts, trans)
        s = (u + b)[now + 1]
        four = np.stack([trans[0, 0] + 0 * s, trans[0, 1] + s, trans[1, 0] + a[now], trans[1, 1] + a[now] + s])
        four = np.exp(four - four.max(0, initial=-np.inf))
        expected = (four / four.sum(0)).sum(1) if len(now) else np.zeros(4)
        grad = np.r_[f.T @ (_sigmoid(a + b) - y), expected - pairs.ravel()] / n + ridge * theta
        m, v = 0.9 * m + 0.1 * grad, 0.99 * v + 0.01 * grad**2
        theta = theta - 0.1 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
    field = LineField(mean, scale, theta[:-4], theta[-4:].reshape(2, 2), 1.0, 0.0)
    z, slope, shift = _logit(field.raw(docs)), 1.0, 0.0
    for _ in range(50):  # Newton steps of a one-feature logistic regression, held back by a small prior
        p = _sigmoid(slope * z + shift)
        g = np.array([((p - labels) * z).sum() + (slope - 1), (p - labels).sum()])
        h = p * (1 - p)
        hess = np.array([[(h * z * z).sum() + 1, (h * z).sum()], [(h * z).sum(), h.sum() + 1e-3]])
        d = np.linalg.solve(hess, g)
        slope, shift = max(0.05, slope - d[0]), shift - d[1]
    return LineField(mean, scale, theta[:-4], theta[-4:].reshape(2, 2), float(slope), float(shift))


def fold(doc_id):
    """crc32 of the id as text, mod 5; rows of fold 0 are held out."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 5


def fit_quality(docs: DataFrame, labels: DataFrame, most_documents: int = 6000, most_chars: int = 20_000) -> LineField | None:
    chosen = labels.where("quality is not null and doc_id is not null").where(fold(F.col("doc_id")) != 0).select(F.col("doc_id").alias("labelled"), F.col("quality").cast("int").alias("quality"))
    chosen = chosen.orderBy(F.xxhash64("labelled"), "labelled", "quality").limit(most_documents)
    joined = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).where(F.length("text") <= most_chars).join(F.broadcast(chosen), F.col("doc_id") == F.col("labelled"))
    rows = joined.groupBy("labelled", "quality").agg(F.min("text").alias("text")).toArrow()
    got, y = texts(rows.column("text")), rows.column("quality").to_numpy()
    order = np.argsort(np.array([xxhash.xxh64_intdigest(t.encode()) for t in got], np.uint64), kind="stable")  # the same order however the rows came
    return train([got[i] for i in order], y[order]) if got else None


def with_score(docs: DataFrame, field: LineField | None, name: str) -> DataFrame:
    """docs, every column as it was, with the score under a name it doesn't have."""

    def run(batches):
        for b in batches:
            for at in range(0, b.num_rows, 512):
                part = b.slice(at, 512)
                s = field.scores(texts(part.column("text"))) if field else np.ones(part.num_rows)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(s, pa.float64())], names=[*part.schema.names, name])

    if name in docs.columns:
        raise ValueError(f"column {name} exists")
    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(name, DoubleType())]))


def op9_line_field_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    field = fit_quality(docs, table(spark, sf_dir, "labels"))
    scored = with_score(docs.select("doc_id", "text"), field, "score")
    return scored.select("doc_id", F.coalesce(fold(F.col("doc_id")) == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.3).cast("int").alias("predicted"))
