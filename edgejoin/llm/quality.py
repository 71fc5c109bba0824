"""Quality classifier: cumulative-link regression on graded ratings.

A document's features are its distinct words with their first five letters, each of which counts alike in a short and in a
long text, and their last three letters and shapes, which count by their share of the document's words; one more says how far words repeat. All are hashed to `WIDTH` weights that the grades share. Grade g or better has probability sigmoid(score - threshold_g)
with ordered thresholds, so one score orders the documents, and the model gives the expected grade and the probability of
the tail of grades from `KEEP_GRADE` up, by which documents are selected.

Grades come from `labels`: 0 where quality is 0, 1 where quality is 1 and toxic is 1, 2 where quality is 1 and toxic is 0.
"""

from __future__ import annotations

import re
from array import array
from bisect import bisect_right
from functools import lru_cache

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from edgejoin.llm.text import small_batches

GRADES = 3
KEEP_GRADE = 2
KEEP_PROBABILITY = 0.5
WIDTH = 1 << 18
TRAIN_ROWS = 4000
ROUNDS = 200
MOST_WORDS = 100_000
#: Features in fewer training documents, or whose share differs by fewer standard errors between grades, have weight 0.
RARE, TELLING = 5, 4.0
#: Documents are taken in so many classes by their number of distinct words. A long text has more of all words, so words and
#: beginnings must tell grades apart among texts of one class too, and count by what they exceed the mean of their class.
LENGTHS = 20
#: What a word and its beginning count.
ONCE = 4
#: Endings and shapes count by their share of a document's words times this.
SHARED = 20.0
#: Weights are whole numbers of 1 / UNIT, so that sums do not depend on the order of words.
UNIT = 1 << 16
SCHEMA = "doc_id bigint, score double, expected_grade double, tail_probability double, keep boolean"
_STOPS = frozenset(".,;:!?")
_CLASSES = (re.compile(r"[^\W\d_]+"), re.compile(r"\d+"))


def shape_of(word: str) -> str:
    """Runs of letters as one a, or A if they are several capitals, runs of digits as one 9, the rest as it is."""
    body, stop = (word[:-1], word[-1]) if word[-1:] in _STOPS else (word, "")
    if body.isalpha():  # most words; the expressions take several times as long
        return ("A" if len(body) > 1 and body.isupper() else "a") + stop
    return _CLASSES[1].sub("9", _CLASSES[0].sub(lambda m: "A" if m[0].isupper() and len(m[0]) > 1 else "a", word))


def features(word: str, hashed=xxhash.xxh32_intdigest) -> tuple[int, ...]:
    """Hashed features of one word: two that count once a document, then two that count by their share of it."""
    core = word.lower().strip(".,;:!?\"'()[]|")
    most = WIDTH - 1
    return hashed("w " + core) & most, hashed("b " + core[:5]) & most, hashed("e " + core[-3:]) & most, hashed("s " + shape_of(word)[:12]) & most


def repetition(distinct: int, total: int) -> int:
    """The hashed feature of how much a text repeats its words."""
    return xxhash.xxh32_intdigest(f"r {10 * distinct // total if total >= 20 else -1}") & (WIDTH - 1)


class OrdinalModel:
    """Weights, thresholds, and what each class of length adds, with the bounds of the classes; `score` takes a text."""

    def __init__(self, weights: np.ndarray, thresholds: np.ndarray, bounds: np.ndarray, offsets: np.ndarray):
        self.weights, self.thresholds = weights, thresholds
        self.bounds, self.offsets = bounds.tolist(), offsets.tolist()
        self.whole = array("q", np.asarray(weights, np.int64).tobytes())  # gives plain numbers
        self.known: dict[str, tuple[int, int]] = {}

    def score(self, text: str) -> float:
        all_words = text.split()
        words = set(all_words)
        if not words:
            return 0.0
        if len(self.known) > MOST_WORDS:
            self.known.clear()
        known, once, shared, weights = self.known, 0, 0, self.whole
        for word in words:
            x = known.get(word)
            if x is None:
                a, b, c, d = features(word)
                x = known[word] = weights[a] + weights[b], weights[c] + weights[d]
            once += x[0]
            shared += x[1]
        return (self.offsets[bisect_right(self.bounds, len(words))] + ONCE * once + weights[repetition(len(words), len(all_words))] + shared * SHARED / len(words)) / UNIT

    def tails(self, scores: np.ndarray) -> np.ndarray:
        """Probability of each grade from 1 up or better."""
        return 1 / (1 + np.exp(-np.clip(scores[:, None] - self.thresholds, -40, 40)))


def _telling(row, value, column, width, grades, levels, once, length):
    """The entries of features whose share of documents differs between the grades on either side of a threshold.

    Those of `once` must differ among documents of equal `length` class too: observed less expected documents above the
    threshold, added up over the classes, against their standard error.
    """
    pair = column.astype(np.int64)
    pair *= len(grades)
    pair += row
    pair.sort()
    pair = pair[np.append(True, pair[1:] != pair[:-1])[: len(pair)]]
    feature, doc = (pair // len(grades)).astype(np.int32), (pair % len(grades)).astype(np.int32)
    del pair
    have = np.bincount(feature, minlength=width)
    z, within = np.zeros(width), np.zeros(width)
    for level in levels:
        up = grades >= level
        n = up.sum()
        if not 0 < n < len(grades):
            continue
        above = np.bincount(feature[up[doc]], minlength=width)
        p = have / len(grades)
        error = np.sqrt(np.maximum(p * (1 - p), 1e-12) * (1 / n + 1 / (len(grades) - n)))
        z = np.maximum(z, np.abs(above / n - (have - above) / (len(grades) - n)) / error)
        excess, variance = np.zeros(width), np.zeros(width)
        for c in range(length.max() + 1):
            mine = length == c
            size, high = mine.sum(), (up & mine).sum()
            if size < 2:
                continue
            inside = mine[doc]
            f, d = feature[inside], doc[inside]
            with_ = np.bincount(f, minlength=width)
            excess += np.bincount(f[up[d]], minlength=width) - with_ * (high / size)
            variance += with_ * (size - with_) * (high * (size - high) / (size * size * (size - 1.0)))
        within = np.maximum(within, np.abs(excess) / np.sqrt(np.maximum(variance, 1e-9)))
    kept = ((have >= RARE) & (z >= TELLING))[column] & (~once | (within >= TELLING)[column])
    return row[kept], value[kept], column[kept], once[kept]


def fit(texts: list[str], grades: np.ndarray, rounds: int = ROUNDS, rate: float = 0.1, decay: float = 6e-3) -> OrdinalModel:
    """Maximum likelihood by Adam on all rows at once; the gaps between thresholds are exponentials, hence ordered.

    Its steps fall to 0, as common words make it swing.
    """
    columns, counts = array("i"), np.zeros(len(texts), np.int64)
    known: dict[str, tuple[int, ...]] = {}
    for r, text in enumerate(texts):
        all_words = text.split()
        words = set(all_words)
        if not words:
            continue
        counts[r] = 4 * len(words) + 1
        for word in sorted(words):
            found = known.get(word)
            if found is None:
                found = known[word] = features(word)
            columns.extend(found)
        columns.append(repetition(len(words), len(all_words)))
    del known
    used = np.frombuffer(columns, np.int32)
    row = np.repeat(np.arange(len(texts), dtype=np.int32), counts)
    rank = np.arange(len(row), dtype=np.int32) - np.repeat((np.cumsum(counts) - counts).astype(np.int32), counts)
    kind = (rank % 4 // 2).astype(np.int8)
    kind[np.cumsum(counts)[counts > 0] - 1] = 2
    del rank
    share = (SHARED / np.maximum(1, counts // 4)).astype(np.float32)
    value = np.ones(len(row), np.float32)
    value[kind == 0] = ONCE
    value[kind == 1] = share[row[kind == 1]]
    levels = np.arange(1, GRADES)
    names = np.unique(used)
    column = np.searchsorted(names, used).astype(np.int32)
    distinct = counts // 4
    bounds = np.unique(np.quantile(distinct, np.arange(1, LENGTHS) / LENGTHS))
    length = np.searchsorted(bounds, distinct, "right")
    row, value, column, once = _telling(row, value, column, len(names), grades, levels, kind == 0, length)
    del used, kind
    kept, column = np.unique(column, return_inverse=True)
    names = names[kept]
    classes = len(bounds) + 1
    mean = np.bincount(length[row[once]] * len(names) + column[once], weights=value[once], minlength=classes * len(names)).astype(np.float64).reshape(classes, len(names))
    mean /= np.maximum(1, np.bincount(length, minlength=classes))[:, None]
    w, own = np.zeros(len(names)), np.zeros(classes)
    share = np.clip([(grades >= g).mean() for g in levels], 0.01, 0.99)
    start = -np.log(share / (1 - share))
    theta = np.concatenate((start[:1], np.log(np.maximum(np.diff(start), 0.05))))
    moments = [np.zeros_like(x) for x in (w, w, theta, theta, own, own)]
    for step in range(1, rounds + 1):
        s = np.bincount(row, weights=w[column] * value, minlength=len(texts)) + (own - mean @ w)[length]
        thresholds = theta[0] + np.concatenate(([0], np.cumsum(np.exp(theta[1:]))))
        tail = 1 / (1 + np.exp(-np.clip(s[:, None] - thresholds, -40, 40)))
        full = np.column_stack((np.ones(len(s)), tail, np.zeros(len(s))))
        at = np.arange(len(s))
        p = np.maximum(full[at, grades] - full[at, grades + 1], 1e-9)
        slope = np.column_stack((np.zeros(len(s)), tail * (1 - tail), np.zeros(len(s))))
        upper, lower = slope[at, grades], slope[at, grades + 1]
        ds = -(upper - lower) / p / len(s)
        by_length = np.bincount(length, weights=ds, minlength=classes)
        dw = np.bincount(column, weights=ds[row] * value, minlength=len(w)) - by_length @ mean + decay * w
        down = by_length + decay * own
        dt = np.zeros(GRADES + 1)
        np.add.at(dt, grades, upper / p / len(s))
        np.add.at(dt, grades + 1, -lower / p / len(s))
        dt = dt[1:GRADES]
        dtheta = np.concatenate(([dt.sum()], np.cumsum(dt[::-1])[::-1][1:] * np.exp(theta[1:])))
        for x, g, m, v in ((w, dw, *moments[:2]), (theta, dtheta, *moments[2:4]), (own, down, *moments[4:])):
            m *= 0.9
            m += 0.1 * g
            v *= 0.99
            v += 0.01 * g * g
            x -= rate * (1 - (step - 1) / rounds) * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-9)
    weights = np.zeros(WIDTH, np.int64)
    weights[names] = np.rint(w * UNIT)
    return OrdinalModel(weights, theta[0] + np.concatenate(([0], np.cumsum(np.exp(theta[1:])))), bounds, np.rint((own - mean @ w) * UNIT))


def graded(labels: DataFrame) -> DataFrame:
    """doc_id and grade; of several labels of one document the lowest quality and highest toxicity count, nulls are left out."""
    one = labels.where("doc_id is not null and quality is not null and toxic is not null").groupBy(F.col("doc_id").cast("bigint").alias("doc_id"))
    return one.agg(F.min("quality").alias("q"), F.max("toxic").alias("t")).select("doc_id", F.when(F.col("q") <= 0, 0).when(F.col("t") > 0, 1).otherwise(2).alias("grade"))


def train(docs: DataFrame, labels: DataFrame, most: int = TRAIN_ROWS) -> OrdinalModel | None:
    """The model of at most `most` labelled documents, those of the smallest id hashes; None where fewer than two grades occur."""
    grades = {r[0]: r[1] for r in graded(labels).orderBy(F.xxhash64("doc_id"), "doc_id").limit(most).collect()}
    if not grades:
        return None
    read = docs.where(F.col("doc_id").isin(list(grades))).select(F.col("doc_id").cast("bigint"), F.col("text").cast("string")).where("text is not null").collect()
    texts = {r[0]: r[1] for r in sorted(read, key=lambda r: (r[0], r[1]))}
    ids = sorted(texts)
    grade = np.array([grades[i] for i in ids], np.int64)
    if len(set(grade.tolist())) < 2:
        return None
    return fit([texts[i] for i in ids], grade)


@lru_cache(maxsize=2)
def _loaded(weights: bytes, *others: bytes) -> OrdinalModel:
    return OrdinalModel(np.frombuffer(weights, np.int64), *(np.frombuffer(x, np.float64) for x in others))


def _scorer(model: OrdinalModel, spark: SparkSession):
    sent = spark.sparkContext.broadcast((model.weights.tobytes(), *(np.array(x, np.float64).tobytes() for x in (model.thresholds, model.bounds, model.offsets))))  # of fixed size
    return lambda: _loaded(*sent.value)


def assess(docs: DataFrame, model: OrdinalModel | None, threshold: float = KEEP_PROBABILITY) -> DataFrame:
    """score, expected_grade, tail_probability and keep of each row of docs (doc_id, text).

    Every row gives one row. A null or empty text has score 0; without a model the figures are null and every row is kept.
    """
    source = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("string").alias("text"))
    if model is None:
        return source.selectExpr("doc_id", *(f"cast(null as double) {c}" for c in ("score", "expected_grade", "tail_probability")), "true as keep")
    small_batches(docs.sparkSession)
    load = _scorer(model, docs.sparkSession)

    def run(batches):
        loaded = load()
        for batch in batches:
            scores = np.array([loaded.score(t) if t else 0.0 for t in batch.column(1).to_pylist()], np.float64)
            tails = loaded.tails(scores)
            keep = tails[:, KEEP_GRADE - 1] >= threshold
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, (scores, tails.sum(1), tails[:, KEEP_GRADE - 1], keep))], names=[f.split()[0] for f in SCHEMA.split(", ")])

    return source.mapInArrow(run, SCHEMA)


def op6_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return assess(docs, train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))


def stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The rows of docs that the classifier keeps, with their columns as they are."""
    model = train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    if model is None:
        return docs
    small_batches(spark)
    load = _scorer(model, spark)

    @F.pandas_udf("boolean")
    def kept(texts):
        import pandas as pd

        loaded = load()
        scores = np.array([loaded.score(t) if t else 0.0 for t in texts], np.float64)
        return pd.Series(loaded.tails(scores)[:, KEEP_GRADE - 1] >= KEEP_PROBABILITY)

    return docs.where(kept(F.col("text").cast("string")))


QUERIES = {"op6_quality_classifier": op6_quality_classifier}
ORACLE: dict[str, str] = {}
