"""Quality classifier: regularised quadratic discriminant analysis over transformed document statistics.

Each class has its own mean and covariance. The covariance is shrunk in two steps, towards the pooled
one and towards a multiple of the identity, which keeps it invertible for small or degenerate classes. Its
Cholesky factor and log-determinant are computed once; the log-density of a document is then one
triangular solve. The score is the logistic of the difference of log-densities plus the log prior odds.
"""

from __future__ import annotations

import re
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import id_bucket, logistic, unit_hash

CUT = 0.7

# Very frequent function words of English, German, French and Spanish.
FUNCTION_WORDS = frozenset(
    """the of and to in a is that it was for on are as with his they at be this from or by an not but have
    der die und das den von zu mit sich des auf für ist im dem nicht ein eine als auch es an werden aus
    de la le et les des en un une du que dans qui par pour sur au il ne se pas plus ce
    el los las y del se por con una su para es lo como más al o""".split()
)

FEATURES = (
    "log_words", "mean_word", "spread_word", "upper", "digit", "punctuation", "symbol", "pipe", "exclaim", "function_words",
    "distinct_words", "top_word", "repeat_next", "entropy", "distinct_lines", "log_line", "capitalised", "sentence", "long_words",
)

_KIND = np.zeros(256, np.int8)  # 0 letters and the rest, 1 upper, 2 digit, 3 sentence punctuation, 4 other symbol, 5 white space
_KIND[65:91], _KIND[48:58] = 1, 2
_KIND[[33, 44, 46, 58, 59, 63, 39, 34, 40, 41, 45]] = 3
_KIND[[x for x in range(33, 127) if not chr(x).isalnum() and _KIND[x] == 0]] = 4
_KIND[[9, 10, 11, 12, 13, 32]] = 5


def _logit(share: float, n: float) -> float:
    """Log odds of a share with half a case added on either side."""
    k = share * n
    return float(np.log((k + 0.5) / (n - k + 0.5)))


def statistics(text: str | None) -> list[float]:
    """The transformed statistics of one whole text; null counts as empty."""
    text = text or ""
    data = np.frombuffer(text.encode("utf-8", "replace"), np.uint8)
    by_byte = np.bincount(data, minlength=256)
    kinds = np.bincount(_KIND, weights=by_byte, minlength=6)
    solid = float(max(1.0, len(data) - kinds[5]))
    words = text.split()
    n = max(1, len(words))
    counts = Counter(words)
    sizes = np.fromiter(map(len, words), np.float64, len(words)) if words else np.ones(1)
    lines = [x for x in text.split("\n") if x.strip()]
    m = max(1, len(lines))
    share = by_byte[by_byte > 0] / max(1, len(data))
    common = sum(c for w, c in counts.items() if w.strip(".,;:!?").lower() in FUNCTION_WORDS)
    again = sum(map(str.__eq__, words, words[1:])) if n > 1 else 0
    capital = sum(c for w, c in counts.items() if w[:1].isupper())
    return [
        float(np.log1p(len(words))), float(np.log(sizes.mean() + 1)), float(np.log1p(sizes.std())),
        _logit(kinds[1] / solid, solid), _logit(kinds[2] / solid, solid), _logit(kinds[3] / solid, solid), _logit(kinds[4] / solid, solid),
        _logit(by_byte[124] / solid, solid), _logit(by_byte[33] / solid, solid), _logit(common / n, n),
        _logit(len(counts) / n, n), _logit(max(counts.values(), default=0) / n, n), _logit(again / n, n),
        float(-(share * np.log2(share)).sum()) if len(share) else 0.0, _logit(len(set(lines)) / m, m), float(np.log1p(n / m)),
        _logit(capital / n, n), _logit(min(1.0, len(re.findall(r"[.!?](?:\s|$)", text)) / n), n), _logit(float((sizes > 20).mean()), n),
    ]


@dataclass
class QuadraticDiscriminant:
    """Two Gaussian classes. ``centre`` and ``scale`` standardise the features first."""

    centre: np.ndarray
    scale: np.ndarray
    means: np.ndarray
    factors: np.ndarray
    log_dets: np.ndarray
    log_odds: float
    temper: float = 1.0

    @classmethod
    def fit(cls, x: np.ndarray, y: np.ndarray, to_pooled: float = 0.2, to_identity: float = 0.05) -> QuadraticDiscriminant:
        """Where one class has no rows, its mean is that of all rows and the prior alone decides."""
        if not len(y):
            p = len(FEATURES)
            return cls(np.zeros(p), np.ones(p), np.zeros((2, p)), np.stack([np.eye(p)] * 2), np.zeros(2), 0.0)
        x = np.asarray(x, np.float64).reshape(len(y), -1)
        centre, scale = x.mean(0), np.maximum(x.std(0), 1e-3)
        z, p = (x - centre) / scale, x.shape[1]
        groups = [z[y == k] if (y == k).any() else z for k in (0, 1)]
        means = np.stack([g.mean(0) for g in groups])
        own = [np.cov(g, rowvar=False, bias=True).reshape(p, p) if len(g) > 1 else np.zeros((p, p)) for g in groups]
        pooled = sum(c * len(g) for c, g in zip(own, groups)) / sum(len(g) for g in groups)
        factors, log_dets = [], []
        for c, g in zip(own, groups):
            few = p / (p + len(g))  # the fewer rows, the more weight the pooled covariance gets
            c = (1 - max(to_pooled, few)) * c + max(to_pooled, few) * pooled
            c = (1 - to_identity) * c + to_identity * max(1e-3, np.trace(c) / p) * np.eye(p)
            factors.append(np.linalg.cholesky(c))
            log_dets.append(2 * np.log(np.diag(factors[-1])).sum())
        odds = np.log(((y == 1).sum() + 0.5) / ((y == 0).sum() + 0.5))
        return cls(centre, scale, means, np.stack(factors), np.array(log_dets), float(odds))

    def log_odds_of(self, x: np.ndarray) -> np.ndarray:
        z = (np.asarray(x, np.float64).reshape(-1, len(self.centre)) - self.centre) / self.scale
        density = []
        for mean, factor, log_det in zip(self.means, self.factors, self.log_dets):
            w = np.linalg.solve(factor, (z - mean).T)
            density.append(-0.5 * ((w * w).sum(0) + log_det))
        return density[1] - density[0] + self.log_odds

    def scores(self, x: np.ndarray) -> np.ndarray:
        return np.array([logistic(v * self.temper) for v in self.log_odds_of(x)])


def _featured(rows: DataFrame, kept: list[str]) -> DataFrame:
    """``kept`` columns and an array of statistics for rows with a text column last."""

    def run(batches):
        for batch in batches:
            features = [statistics(t.as_py()) for t in batch.column(batch.num_columns - 1)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(features, pa.list_(pa.float64()))], names=[*kept, "features"])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields[:-1])
    return rows.mapInArrow(run, f"{fields}, features array<double>")


def train(documents: DataFrame, labels: DataFrame, most_rows: int = 12_000) -> QuadraticDiscriminant:
    """Fits on at most about ``most_rows`` labelled rows, chosen by a hash of the id; null labels teach nothing.

    Rows whose crc32(doc_id as text) mod 4 is 2 are held out.
    """
    usable = labels.select("doc_id", F.col("quality").cast("int").alias("y")).where((id_bucket("doc_id", 4) != 2) & F.col("y").isin(0, 1))
    n = usable.count()
    chosen = usable.where(unit_hash("doc_id") < min(1.0, most_rows / max(1, n)))
    rows = documents.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("doc_id", "y", "text")
    got = sorted((r.doc_id, r.y, tuple(r.features)) for r in _featured(rows, ["doc_id", "y"]).collect())
    return QuadraticDiscriminant.fit(np.array([r[2] for r in got]), np.array([r[1] for r in got], int))


def score(documents: DataFrame, model: QuadraticDiscriminant, cut: float = CUT, names: tuple[str, str] = ("quality_score", "quality_ok")) -> DataFrame:
    """All columns of ``documents`` plus a score and whether it reaches ``cut``, under ``names``; every row, every whole text.

    A null text scores as an empty one. Columns of these two names in the input are replaced. Equal texts score alike, so
    repeated rows do; an empty table gives an empty one.
    """
    documents = documents.drop(*names)
    at = documents.columns.index("text")

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            values = model.scores(np.array([statistics(t.as_py()) for t in batch.column(at)]))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(values), pa.array(values >= cut)], names=[*batch.schema.names, *names])

    schema = documents.schema
    return documents.mapInArrow(run, type(schema)([*schema.fields]).add(names[0], "double").add(names[1], "boolean"))


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    model = train(documents, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return score(documents, model).select(
        "doc_id", (id_bucket("doc_id", 4) == 2).alias("held_out"), F.col("quality_score").alias("score"), F.col("quality_ok").cast("int").alias("predicted")
    )
