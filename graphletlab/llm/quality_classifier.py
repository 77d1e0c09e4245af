"""Quality classifier: regularised quadratic discriminant analysis over transformed document statistics.

Each class has a mean and a covariance, gathered from all labelled rows as sums (one pass, no sample); the covariance
is shrunk towards the pooled one and that towards its mean variance. A score is the logistic of the classes'
difference in log-density (Mahalanobis distances by Cholesky factors that are computed once, and log-determinants),
calibrated on the labelled rows by two parameters that are fitted to its histogram.

Null and empty texts have statistics too (no words, no signs) and are scored. Labels that are null are left out;
a document with two labels counts for both; labels of absent documents and repeated rows need no care. With no
labelled rows of one class the score is the share of class 1, or 0.5 without any. A null id is scored, not learned from
and not held out. Extra columns pass through unless a result has their name.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphletlab.llm.batches import append_columns, as_bytes
from graphletlab.llm.quality_rules import repeated_words

#: Share of the pooled covariance in a class's, and of the mean variance in the pooled one.
TOWARDS_POOLED, TOWARDS_SPHERE = 0.2, 0.02
#: Predicted 1 from this score on.
LIMIT = 0.7
FEATURES = ("log_words", "word_length", "word_spread", "symbols", "marks", "upper", "digits", "pauses", "beyond_ascii", "repeated", "same_lines", "variety", "top_word", "short_words", "line_words")
_UPPER, _DIGIT, _SYMBOL = bytes(range(65, 91)), b"0123456789", b"#*$%&|<>{}[]=^~_\\/@+"
_MARK, _PAUSE, _HIGH = b"!?", b".,;:", bytes(range(128, 256))


def _share(data: bytes, signs: bytes) -> float:
    return (len(data) - len(data.translate(None, signs))) / (len(data) + 1)


def statistics(data: bytes) -> list[float]:
    """The transformed statistics of a text; shares by square root, counts by logarithm."""
    words = data.split()
    n = len(words)
    lengths = np.fromiter(map(len, words), float, n) if n else np.zeros(1)
    seen = Counter(words)
    lines = [x for x in data.split(b"\n") if x.strip()]
    shares = [_share(data, s) for s in (_SYMBOL, _MARK, _UPPER, _DIGIT, _PAUSE, _HIGH)]
    top = seen.most_common(1)[0][1] if n else 0
    shares += [repeated_words(words) / max(n, 1), (len(lines) - len(set(lines))) / max(len(lines), 1)]
    tail = [len(seen) / max(n, 1) ** 0.9, np.sqrt(top / max(n, 1)), float((lengths <= 3).mean()) if n else 0.0, np.log1p(n / max(len(lines), 1))]
    return [np.log1p(n), np.log1p(lengths.mean()), np.log1p(lengths.std()), *np.sqrt(shares), *tail]


def document_statistics(df: DataFrame, text: str = "text", keep: list[str] | None = None) -> DataFrame:
    """Adds a double column for each of FEATURES."""

    def make():
        def work(column: pa.Array) -> list[pa.Array]:
            x = np.array([statistics(d) for d in as_bytes(column)], float)
            return [pa.array(x[:, j]) for j in range(len(FEATURES))]

        return work

    return append_columns(df, make, [text], dict.fromkeys(FEATURES, "double"), keep)


@dataclass
class Discriminant:
    means: np.ndarray
    factors: list[np.ndarray]  # inverse Cholesky factors
    constants: np.ndarray  # log prior less half of the log-determinant
    slope: float = 1.0
    shift: float = 0.0

    def difference(self, x: np.ndarray) -> np.ndarray:
        """Class 1's log-density less class 0's, with priors, drawn in by a signed logarithm."""
        d = [c - 0.5 * (((x - m) @ f.T) ** 2).sum(1) for m, f, c in zip(self.means, self.factors, self.constants)]
        z = d[1] - d[0]
        return np.sign(z) * np.log1p(np.abs(z))

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.slope * self.difference(x) + self.shift, -30, 30)))


def held_out(doc_id: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def from_sums(n: np.ndarray, sums: np.ndarray, products: np.ndarray) -> Discriminant:
    """Of both classes: numbers of rows, sums of the features, sums of their products."""
    d = sums.shape[1]
    means = sums / n[:, None]
    scatter = products - n[:, None, None] * means[:, :, None] * means[:, None, :]
    pooled = scatter.sum(0) / max(n.sum() - 2, 1)
    variances = np.diag(np.maximum(np.diag(pooled), 1e-6))
    pooled = (1 - TOWARDS_SPHERE) * pooled + TOWARDS_SPHERE * variances
    factors, constants = [], []
    for c in range(2):
        own = scatter[c] / max(n[c] - 1, 1)
        covariance = (1 - TOWARDS_POOLED) * own + TOWARDS_POOLED * pooled + 1e-9 * np.eye(d)
        lower = np.linalg.cholesky(covariance)
        factors.append(np.linalg.inv(lower))
        constants.append(np.log(n[c] / n.sum()) - np.log(np.diag(lower)).sum())
    return Discriminant(means, factors, np.array(constants))


def calibrate(model: Discriminant, histogram: list[tuple[float, int, int]]) -> None:
    """Fits slope and shift by Newton's method to rows (difference, label, count), with a weak pull to slope 1."""
    z, y, w = (np.array(c, float) for c in zip(*histogram))
    b = np.array([1.0, 0.0])
    x = np.stack([z, np.ones_like(z)], 1)
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ b, -30, 30)))
        gradient = x.T @ (w * (y - p)) - np.array([b[0] - 1, b[1]])
        hessian = (x * (w * p * (1 - p))[:, None]).T @ x + np.eye(2)
        step = np.linalg.solve(hessian, gradient)
        b = b + np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-9:
            break
    model.slope, model.shift = max(float(b[0]), 1e-3), float(b[1])


def train(stats: DataFrame, labels: DataFrame, doc_id: str = "doc_id", label: str = "quality") -> Discriminant | float:
    """From rows of statistics whose id isn't held out, and labels by id. stats is read twice: give it from a table."""
    own = labels.select(F.col(doc_id).alias("__id"), F.col(label).cast("int").alias("__y")).where(F.col("__y").isin(0, 1) & F.col("__id").isNotNull())
    rows = stats.where(~held_out(doc_id)).join(own, F.col(doc_id) == F.col("__id"))
    d = len(FEATURES)
    pairs = [(i, j) for i in range(d) for j in range(i, d)]
    sums = [F.sum(f).alias(f"s{i}") for i, f in enumerate(FEATURES)] + [F.sum(F.col(FEATURES[i]) * F.col(FEATURES[j])).alias(f"p{i}_{j}") for i, j in pairs]
    got = {r["__y"]: r for r in rows.groupBy("__y").agg(F.count("*").alias("n"), *sums).collect()}  # two rows
    if len(got) < 2:
        return 0.5 if not got else float(next(iter(got)))
    products = np.zeros((2, d, d))
    for c in range(2):
        for i, j in pairs:
            products[c, i, j] = products[c, j, i] = got[c][f"p{i}_{j}"]
    model = from_sums(np.array([got[c]["n"] for c in range(2)], float), np.array([[got[c][f"s{i}"] for i in range(d)] for c in range(2)]), products)
    bins = _with_scores(rows.select("__y", *FEATURES), model, ["__y"]).groupBy(F.round("difference", 1).alias("z"), "__y").agg(F.count("*").alias("n")).collect()  # a row a tenth and label
    calibrate(model, [(r["z"], r["__y"], r["n"]) for r in bins])
    return model


def _with_scores(stats: DataFrame, model: Discriminant, keep: list[str]) -> DataFrame:
    def make():
        def work(*columns: pa.Array) -> list[pa.Array]:
            x = np.stack([c.to_numpy(zero_copy_only=False) for c in columns], 1)
            return [pa.array(model.difference(x)), pa.array(model.score(x))]

        return work

    return append_columns(stats, make, list(FEATURES), {"difference": "double", "score": "double"}, keep)


def classify(stats: DataFrame, model: Discriminant | float, keep: list[str], limit: float = LIMIT) -> DataFrame:
    """keep's columns with score and predicted."""
    scored = stats.select(*keep).withColumn("score", F.lit(float(model))) if isinstance(model, float) else _with_scores(stats, model, keep).drop("difference")
    return scored.withColumn("predicted", (F.col("score") >= limit).cast("int"))
