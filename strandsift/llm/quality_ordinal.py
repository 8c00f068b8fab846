"""Quality selection by ordinal cumulative-link regression on graded ratings.

A text is the mean of the weights of its hashed byte n-grams (1 to 3 bytes, case and
punctuation kept) and of a mark for each word that says whether it repeats a neighbour. One weight vector is shared by all grades; ordered thresholds cut its value:
P(grade <= j) = sigmoid(threshold_j - value). So each text gets an expected grade and a
tail probability P(grade >= g), and selection takes the texts whose tail is large enough.
Thresholds are kept in order by learning the logarithms of their distances.

The model is fitted on the driver in numpy from at most ``per_grade`` texts of each grade, in the
order of a hash of their id: a bound of the training set only. Scoring reads every whole text
once, as lookups in one array of weights.

Cases: a null or empty text has value 0, the same as the mean of nothing; repeated rows are
scored each; a document with several ratings has the highest; null ratings are none; with fewer
than two grades everything gets the one grade known (0 if none) and tail probability 1; extra
columns are not looked at.
"""

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandsift.llm.common import span_hashes, table, word_spans
from strandsift.llm.grams import gram_hashes
from strandsift.llm.toxicity import labelled_sample

SIZES = (1, 2, 3)


def text_grams(text: str | None, buckets: int) -> np.ndarray:
    """Buckets of all n-grams, and of a mark for each word: whether it repeats one of the two before it."""
    raw = np.frombuffer((text or "").encode("utf-8", "surrogatepass"), np.uint8)
    words = span_hashes(raw, *word_spans(raw))
    again = np.zeros(len(words), np.int64)
    again[1:] |= words[1:] == words[:-1]
    again[2:] |= words[2:] == words[:-2]
    return np.concatenate([*(gram_hashes(raw, n, buckets) for n in SIZES), buckets - 1 - again])


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class OrdinalModel:
    """``grades`` in order, ``weight`` of each bucket, ``cuts`` between neighbouring grades."""

    def __init__(self, grades: list[int], weight: np.ndarray, cuts: np.ndarray):
        self.grades, self.weight, self.cuts = grades, weight, cuts

    def tails(self, text: str | None) -> np.ndarray:
        """P(grade >= g) for each grade but the least."""
        grams = text_grams(text, len(self.weight))
        value = float(self.weight[grams].mean()) if len(grams) else 0.0
        return sigmoid(value - self.cuts)

    def expected(self, tails: np.ndarray) -> float:
        return float(self.grades[0] + (np.diff(self.grades) * tails).sum())

    @classmethod
    def fit(cls, texts: list[str], ratings: list[int], buckets: int = 1 << 15, epochs: int = 150, rate: float = 1.0, decay: float = 1e-5) -> "OrdinalModel":
        grades = sorted(set(ratings)) or [0]
        weight, k = np.zeros(buckets), len(grades) - 1
        if not k:
            return cls(grades, weight, np.zeros(0))
        y = np.searchsorted(grades, ratings)
        rows, cols, vals = [], [], []
        for i, t in enumerate(texts):
            own, n = np.unique(text_grams(t, buckets), return_counts=True)
            rows.append(np.full(len(own), i, np.int32)), cols.append(own.astype(np.int32)), vals.append((n / max(n.sum(), 1)).astype(np.float32))
        rows, cols, vals = map(np.concatenate, (rows, cols, vals))
        share = np.cumsum(np.bincount(y, minlength=k + 1) / len(y))[:-1]
        cuts = np.log(share / (1 - share))
        first, gaps = cuts[0], np.log(np.maximum(np.diff(cuts), 1e-3))
        m, v = np.zeros(buckets + k), np.zeros(buckets + k)
        for step in range(1, epochs + 1):
            cuts = first + np.concatenate(([0], np.cumsum(np.exp(gaps))))
            value = np.bincount(rows, vals * weight[cols], len(y))
            edge = np.concatenate((np.full((len(y), 1), -30.0), cuts[None] - value[:, None], np.full((len(y), 1), 30.0)), axis=1)
            below = sigmoid(edge)
            at = np.arange(len(y))
            low, high = below[at, y], below[at, y + 1]
            p = np.maximum(high - low, 1e-9)
            slope_low, slope_high = low * (1 - low), high * (1 - high)
            d_value = (slope_high - slope_low) / p / len(y)
            d_cut = np.bincount(y, -slope_high / p, k + 1)[:k] / len(y) + np.bincount(y, slope_low / p, k + 1)[1:] / len(y)
            d_gaps = np.cumsum(d_cut[::-1])[::-1][1:] * np.exp(gaps)
            grad = np.concatenate((np.bincount(cols, vals * d_value[rows], buckets) + decay * weight, [d_cut.sum()], d_gaps))
            m, v = 0.9 * m + 0.1 * grad, 0.99 * v + 0.01 * grad * grad
            move = (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
            weight = weight - rate * move[:buckets]
            first = first - 0.05 * move[buckets]
            gaps = gaps - 0.05 * move[buckets + 1 :]
        return cls(grades, weight, first + np.concatenate(([0], np.cumsum(np.exp(gaps)))))


def rate(docs: DataFrame, model: OrdinalModel, grade: int, prefix: str = "quality_") -> DataFrame:
    """All columns of ``docs`` with quality_grade (expected) and quality_tail, P(grade >= ``grade``), in place of columns so named."""
    named = [f"{prefix}grade", f"{prefix}tail"]
    docs = docs.drop(*named)
    place = int(np.searchsorted(model.grades[1:], grade))
    schema = docs.select("*", *[F.lit(0.0).alias(c) for c in named]).schema

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            tails = [model.tails(t.as_py()) for t in b["text"]]
            of = [float(t[place]) if place < len(t) else float(model.grades[-1] >= grade or not len(t)) for t in tails]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([model.expected(t) for t in tails], pa.float64()), pa.array(of, pa.float64())], [*b.schema.names, *named])

    return docs.mapInArrow(each, schema)


#: Production parameters. Ratings have three grades: 0 poor, 1 good but toxic, 2 good. A text
#: stays if it is at least grade 1 with this probability.
PER_GRADE, GRADE, LEAST = 1500, 1, 0.5


def graded(labels: DataFrame) -> DataFrame:
    """doc_id, grade from the two labels."""
    toxic = F.coalesce(F.col("toxic"), F.lit(0))
    return labels.where(F.col("quality").isNotNull()).select("doc_id", F.when(F.col("quality") > 0, F.lit(2) - (toxic > 0).cast("int")).otherwise(0).alias("grade"))


def fit_quality(docs: DataFrame, labels: DataFrame) -> OrdinalModel:
    sample = labelled_sample(docs, graded(labels), "grade", PER_GRADE)
    return OrdinalModel.fit([r["text"] for r in sample], [r["y"] for r in sample])


def op1_quality_ordinal(spark, sf_dir: str) -> DataFrame:
    """Expected grade, tail probability and decision for every document."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    out = rate(docs, fit_quality(docs, table(spark, sf_dir, "labels")), GRADE)
    return out.select("doc_id", "quality_grade", "quality_tail", (F.col("quality_tail") >= LEAST).alias("keep"))
