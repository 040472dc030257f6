"""Toxicity: a convolutional text classifier over hashed word embeddings, trained in numpy.

A word's vector is the sum of two rows of one table, found by hashing the word and its first letters.
Filters of several widths run over the words of the whole text; the largest response of each filter feeds
a logistic unit. The first coordinate of the table starts from the log odds of a row in toxic documents,
estimated on one part of the sample; everything is then trained on the other part, so that rare words do not
look surer than they are. At scoring time each filter's share in each table row is computed once, and a
response is a sum of looked-up numbers.

Thresholds are calibrated by language, told by function words of the text alone: each language's best
threshold is moved to a score of 0.7. Only the classifier is fitted on a bounded sample, rich in toxic rows;
thresholds come from every usable labelled row, at the real share of the labels.
"""

from __future__ import annotations

import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import id_bucket, store, unit_hash

CUT = 0.7
STEPS, FAR = 256, 60  # thresholds are found to 1/256 of a unit of log odds, within +-60
ROWS, DIMENSIONS, WIDTHS, FILTERS, HEAD = 1 << 16, 12, (1, 2, 3), 8, 5
STRIP = ".,;:!?\"'()|[]*-"

# Function words that tell the four languages apart; a text with none of them is "other".
MARKERS = {
    "de": frozenset("der die und das den von zu mit sich ist nicht ein eine auch dem auf für".split()),
    "en": frozenset("the of and to is that it was for are with this from not have by".split()),
    "es": frozenset("el los las y del con una su es como más lo por".split()),
    "fr": frozenset("le les et des du dans qui pour sur au il une ce est".split()),
}
GROUPS = [*MARKERS, "other"]


class WordRows:
    """Table rows of words, remembered for words met again; forgets everything when it holds ``most``."""

    def __init__(self, most: int = 300_000):
        self.most, self.known = most, {}

    def __call__(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        known = self.known
        if len(known) > self.most:
            known.clear()
        out = []
        for w in words:
            pair = known.get(w)
            if pair is None:
                pair = known[w] = zlib.crc32(w.encode("utf-8", "replace")) % ROWS << 16 | zlib.crc32(b"^" + w[:HEAD].encode("utf-8", "replace")) % ROWS
            out.append(pair)
        pairs = np.array(out, np.int64)
        return pairs >> 16, pairs & 0xFFFF


def words_of(text: str | None) -> list[str]:
    return [w.strip(STRIP) for w in (text or "").lower().split()]


def group_of(words: list[str]) -> int:
    counts = [sum(map(marks.__contains__, words)) for marks in MARKERS.values()]
    best = int(np.argmax(counts))
    return best if counts[best] else len(counts)


@dataclass
class ConvolutionalClassifier:
    table: np.ndarray  # (ROWS, DIMENSIONS)
    filters: list[np.ndarray]  # by width: (width, DIMENSIONS, FILTERS)
    bias: list[np.ndarray]
    weights: np.ndarray
    constant: float
    shift: np.ndarray  # by language group: threshold on the log odds

    def prepare(self) -> None:
        parts = [w[j] for w in self.filters for j in range(len(w))]
        self.shares = (self.table @ np.concatenate(parts, 1)).astype(np.float32)

    def log_odds(self, first: np.ndarray, second: np.ndarray, step: int = 1 << 16) -> float:
        pooled = np.zeros(len(WIDTHS) * FILTERS, np.float32)
        for at in range(0, len(first), step):  # steps overlap by the widest filter
            part = slice(at, at + step + max(WIDTHS) - 1)
            shares = self.shares[first[part]] + self.shares[second[part]]
            column = 0
            for i, width in enumerate(WIDTHS):
                n = len(shares) - width + 1
                if n > 0:
                    out = shares[:n, column : column + FILTERS].copy()
                    for j in range(1, width):
                        out += shares[j : n + j, column + j * FILTERS : column + (j + 1) * FILTERS]
                    own = pooled[i * FILTERS : (i + 1) * FILTERS]
                    np.maximum(own, out.max(0) + self.bias[i], out=own)
                column += width * FILTERS
        return float(pooled @ self.weights + self.constant)


class _Adam:
    def __init__(self, value: np.ndarray, rate: float):
        self.value, self.rate, self.m, self.v, self.t = value, rate, np.zeros_like(value), np.zeros_like(value), 0

    def step(self, grad: np.ndarray, rows=slice(None)) -> None:
        self.t += 1
        self.m[rows] = 0.9 * self.m[rows] + 0.1 * grad
        self.v[rows] = 0.99 * self.v[rows] + 0.01 * grad * grad
        self.value[rows] -= self.rate * self.m[rows] / (1 - 0.9**self.t) / (np.sqrt(self.v[rows] / (1 - 0.99**self.t)) + 1e-6)


def fit(texts: list[tuple[np.ndarray, np.ndarray]], y: np.ndarray, epochs: int = 6, seed: int = 7) -> tuple[ConvolutionalClassifier, np.ndarray | None]:
    """Trains on (first rows, second rows) of each text; the model, and the texts its words' log odds came from.

    Without both labels the score is a constant near the prior, and there are no thresholds to find (None).
    """
    rng = np.random.default_rng(seed)
    table = rng.normal(0, 0.05, (ROWS, DIMENSIONS))
    filters = [rng.normal(0, 0.1, (w, DIMENSIONS, FILTERS)) for w in WIDTHS]
    bias = [np.full(FILTERS, 0.05) for _ in WIDTHS]
    weights, constant = rng.normal(0.1, 0.05, len(WIDTHS) * FILTERS), np.zeros(1)
    model = ConvolutionalClassifier(table, filters, bias, weights, 0.0, np.zeros(len(GROUPS)))
    order = rng.permutation(len(texts))
    if not len(texts) or y.min() == y.max():
        model.constant = float(np.log((y.sum() + 0.5) / (len(y) - y.sum() + 0.5)))
        model.weights[:] = 0
        model.prepare()
        return model, None
    half = len(order) * 3 // 5
    seen = np.zeros((2, ROWS))
    total = np.zeros(2)
    for i in order[:half]:
        seen[y[i], np.unique(np.concatenate(texts[i]))] += 1
        total[y[i]] += 1
    odds = np.log((seen[1] + 0.5) / (total[1] + 1)) - np.log((seen[0] + 0.5) / (total[0] + 1))
    table[:, 0] = 0.5 * odds / np.sqrt(1 / (seen[1] + 0.5) + 1 / (seen[0] + 0.5))
    for w in filters:
        w[:, 0, : FILTERS // 2] += 0.6 / len(w)
    for b in bias:
        b[: FILTERS // 2] -= 0.5
    rest = order[half:]
    learned = [_Adam(x, 0.01) for x in (*filters, *bias, weights, constant)]
    rows_adam = _Adam(table, 0.005)
    balance = np.where(y == 1, 0.5 / max(1e-9, (y[rest] == 1).mean()), 0.5 / max(1e-9, (y[rest] == 0).mean()))
    balance = np.sqrt(balance)
    for _ in range(epochs):
        rng.shuffle(rest)
        for at in range(0, len(rest), 32):
            batch = rest[at : at + 32]
            grads = [np.zeros_like(a.value) for a in learned]
            touched, slopes = [], []
            for i in batch:
                a, b = texts[i]
                x = table[a] + table[b]
                pooled, where = np.zeros(len(weights)), []
                for k, width in enumerate(WIDTHS):
                    n = len(x) - width + 1
                    if n <= 0:
                        where.append(None)
                        continue
                    out = sum(x[j : n + j] @ filters[k][j] for j in range(width)) + bias[k]
                    top = out.argmax(0)
                    pooled[k * FILTERS : (k + 1) * FILTERS] = np.maximum(0, out[top, np.arange(FILTERS)])
                    where.append(top)
                p = 1 / (1 + np.exp(-np.clip(pooled @ weights + constant[0], -60, 60)))
                slope = (p - y[i]) * balance[i] / len(batch)
                grads[-1][0] += slope
                grads[-2] += slope * pooled
                for k, width in enumerate(WIDTHS):
                    if where[k] is None:
                        continue
                    own = slice(k * FILTERS, (k + 1) * FILTERS)
                    g = slope * weights[own] * (pooled[own] > 0)
                    grads[len(WIDTHS) + k] += g
                    for j in range(width):
                        at_j = where[k] + j
                        grads[k][j] += x[at_j].T * g
                        d = (filters[k][j] * g).T
                        touched += [a[at_j], b[at_j]]
                        slopes += [d, d]
            for adam, grad in zip(learned, grads):
                adam.step(grad)
            if touched:
                rows, back = np.unique(np.concatenate(touched), return_inverse=True)
                grad = np.zeros((len(rows), DIMENSIONS))
                np.add.at(grad, back, np.concatenate(slopes))
                rows_adam.step(grad, rows)
    model.constant = float(constant[0])
    model.prepare()
    return model, order[:half]


def _best_cut(values: np.ndarray, toxic: np.ndarray, clean: np.ndarray) -> float:
    """The cut of the best F1 over different ``values`` that hold so much weight of both labels."""
    order = np.argsort(-values, kind="stable")
    v, hits, taken = values[order], np.cumsum(toxic[order]), np.cumsum((toxic + clean)[order])
    f1 = 2 * hits / (taken + max(1e-9, hits[-1]))
    k = int(np.argmax(f1))
    below = v[k + 1] if k + 1 < len(v) else v[k] - 1
    return float((v[k] + below) / 2)


def usable_labels(labels: DataFrame) -> DataFrame:
    """(doc_id, y): rows whose crc32(doc_id as text) mod 3 is 1 are held out; null labels teach nothing."""
    return labels.select("doc_id", F.col("toxic").cast("int").alias("y")).where((id_bucket("doc_id", 3) != 1) & F.col("y").isin(0, 1))


def fit_sample(documents: DataFrame, labels: DataFrame, most_rows: int = 6_000, most_bytes: int = 30_000) -> tuple[ConvolutionalClassifier, list | None]:
    """Fits on at most about ``most_rows`` labelled rows of at most ``most_bytes`` each, half of them toxic if there are as many.

    Also the ids of the rows that words' log odds came from, which thresholds must not be found on.
    """
    usable = usable_labels(labels)
    counts = {r[0]: r[1] for r in usable.groupBy("y").count().collect()}
    toxic = min(counts.get(1, 0), most_rows // 2)
    share = F.when(F.col("y") == 1, F.lit(min(1.0, toxic / max(1, counts.get(1, 0))))).otherwise(F.lit(min(1.0, (most_rows - toxic) / max(1, counts.get(0, 0)))))
    chosen = usable.where(unit_hash("doc_id") < share)
    got = (
        documents.select("doc_id", "text").where(F.octet_length("text") <= most_bytes).join(F.broadcast(chosen), "doc_id").select("doc_id", "y", "text").collect()
    )
    rows = WordRows()
    got.sort(key=lambda r: (r.doc_id, r.y, r.text))
    model, used = fit([rows(words_of(r.text)) for r in got], np.array([r.y for r in got], int))
    return model, None if used is None else [got[i].doc_id for i in used]


def calibrate(model: ConvolutionalClassifier, odds: DataFrame, labels: DataFrame, used: list | None) -> None:
    """Thresholds of the best F1 by language over all usable labelled rows but the ``used`` ones; few positives fall back to all languages.

    What is left of a label stands for all of it, so that both weigh by their real shares. Counts by steps of
    the log odds are what reaches the driver; their number has a fixed bound.
    """
    if used is None:
        return
    spark, kind = odds.sparkSession, odds.schema["doc_id"].dataType.simpleString()
    rows = odds.select("doc_id", F.floor(F.greatest(F.lit(-FAR), F.least(F.lit(FAR), F.col("odds"))) * STEPS).cast("int").alias("step"), "language")
    rows = rows.join(usable_labels(labels), "doc_id").join(F.broadcast(spark.createDataFrame([(i,) for i in set(used)], f"doc_id {kind}").withColumn("was", F.lit(1))), "doc_id", "left")
    got = rows.groupBy("language", "step").agg(*[F.sum(c.cast("long")).alias(n) for n, c in _tallies()]).collect()
    n = {name: np.array([r[name] for r in got], float) for name, _ in _tallies()}
    step, language = np.array([r.step for r in got]), np.array([r.language for r in got])
    weigh = {y: n[y].sum() / max(1.0, n[f"{y}_left"].sum()) for y in ("toxic", "clean")}

    def cut(own: np.ndarray) -> float:
        values, at = np.unique(step[own], return_inverse=True)
        toxic, clean = (np.bincount(at, n[f"{y}_left"][own] * weigh[y], len(values)) for y in ("toxic", "clean"))
        some = toxic + clean > 0
        return _best_cut((values[some] + 0.5) / STEPS, toxic[some], clean[some])

    if not n["toxic_left"].sum():
        return
    overall = cut(np.ones(len(got), bool))
    for g, name in enumerate(GROUPS):
        own = language == name
        model.shift[g] = cut(own) if n["toxic_left"][own].sum() >= 10 else overall


def _tallies():
    toxic, left = F.col("y") == 1, F.col("was").isNull()
    return [("toxic", toxic), ("clean", ~toxic), ("toxic_left", toxic & left), ("clean_left", ~toxic & left)]


def train(documents: DataFrame, labels: DataFrame, most_rows: int = 6_000, most_bytes: int = 30_000) -> ConvolutionalClassifier:
    """A model fitted on a sample, with thresholds found on all usable labelled rows."""
    model, used = fit_sample(documents, labels, most_rows, most_bytes)
    calibrate(model, log_odds(documents, model), labels, used)
    return model


def log_odds(documents: DataFrame, model: ConvolutionalClassifier) -> DataFrame:
    """doc_id, odds, language of every row and whole text; a null text counts as an empty one."""
    rows = documents.select("doc_id", "text")

    def run(batches):
        find = WordRows()
        for batch in batches:
            odds, languages = [], []
            for text in batch.column(1):
                words = words_of(text.as_py())
                odds.append(model.log_odds(*find(words)))
                languages.append(GROUPS[group_of(words)])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(odds, pa.float64()), pa.array(languages, pa.string())], names=["doc_id", "odds", "language"])

    return rows.mapInArrow(run, f"doc_id {rows.schema['doc_id'].dataType.simpleString()}, odds double, language string")


def scored(odds: DataFrame, model: ConvolutionalClassifier) -> DataFrame:
    """doc_id, score, predicted, text_language from log odds and the thresholds of the model."""
    shift = F.element_at(F.create_map(*[F.lit(x) for g, name in enumerate(GROUPS) for x in (name, float(model.shift[g]))]), F.col("language"))
    x = F.greatest(F.lit(-60.0), F.least(F.lit(60.0), F.col("odds") - shift + F.lit(float(np.log(CUT / (1 - CUT))))))
    rows = odds.select("doc_id", (1 / (1 + F.exp(-x))).alias("score"), F.col("language").alias("text_language"))
    return rows.select("doc_id", "score", (F.col("score") >= CUT).cast("int").alias("predicted"), "text_language")


def score(documents: DataFrame, model: ConvolutionalClassifier) -> DataFrame:
    """doc_id, score, predicted, text_language of every row and whole text; a null text scores as an empty one.

    Equal texts score alike, so repeated rows do; an empty table gives an empty result.
    """
    return scored(log_odds(documents, model), model)


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents, labels = spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet")
    model, used = fit_sample(documents, labels)
    odds = store(log_odds(documents, model), "toxic-odds")
    calibrate(model, odds, labels, used)
    return scored(odds, model).withColumn("held_out", id_bucket("doc_id", 3) == 1)
