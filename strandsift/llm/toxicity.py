"""Toxicity by subword-bag embeddings averaged into a linear softmax.

A word is the bag of its character n-grams of 3 to 5 bytes, word ends included, each hashed to
one of ``buckets`` embeddings. So a misspelt word that was never seen shares most vectors with
the known one. A text is cut in passages of ``passage_words`` words; a passage is the mean of
its n-gram embeddings, which a linear softmax turns into a probability; the text's score is
that of its worst passage, so a few words count in a long text as in a short one. Embeddings and
softmax are trained jointly in numpy by Adam, on labelled texts; each step learns from the worst
passage of every text (multiple-instance learning). Embeddings start leaning as the log-odds of
their n-gram over the labels do, so the first worst passages are sensible ones.

The model is fitted on the driver from at most ``per_label`` texts of each label, taken in the
order of a hash of their id: a bound of the training set, not of what is scored. More than MAX_LABELS
different labels are an error. For scoring the
model is folded to one number a bucket; every whole text is scored by array lookups.

Cases: a null or empty text, or one without letters and digits, gets the score of the softmax
bias alone; repeated rows are scored each; a document with several labels is toxic if one says
so; null labels are unlabelled; with no labelled rows all scores are 0.5; a null id is never
held out; extra columns are not looked at.
"""

import re
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandsift.functions.durable import durable
from strandsift.llm.common import fold, table
from strandsift.llm.grams import gram_hashes

SIZES, MAX_LABELS = (3, 4, 5), 100


def passage_grams(text: str | None, buckets: int, passage_words: int) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all n-grams of a text, passage by passage, and how many each passage has."""
    clean = re.sub(r"[\W_]+", " ", (text or "").lower()).strip()
    if not clean:
        return np.zeros(0, np.uint32), np.zeros(0, np.int64)
    raw = np.frombuffer(f" {clean} ".encode("utf-8", "surrogatepass"), np.uint8)
    space = raw == 32
    word = np.cumsum(space) - 1
    before = np.concatenate(([0], np.cumsum(space)))
    grams, at = [], []
    for n in SIZES:
        h = gram_hashes(raw, n, buckets)
        i = np.arange(len(h))
        inside = before[i + n - 1] == before[i + 1]  # no word end but at the gram's own ends
        grams.append(h[inside].astype(np.uint32))
        at.append(word[: len(h)][inside] // passage_words)
    at = np.concatenate(at)
    n = np.bincount(at)
    return np.concatenate(grams)[np.argsort(at, kind="stable")], n[n > 0]


class SubwordBag:
    def __init__(self, weight: np.ndarray, bias: float, passage_words: int):
        self.weight, self.bias, self.passage_words = weight, bias, passage_words

    def score(self, text: str | None) -> float:
        grams, n = passage_grams(text, len(self.weight), self.passage_words)
        logit = float((np.add.reduceat(self.weight[grams], np.cumsum(n) - n) / n).max()) + self.bias if len(grams) else self.bias
        return float(1 / (1 + np.exp(-np.clip(logit, -30, 30))))

    @classmethod
    def fit(cls, texts: list[str], labels: list[int], buckets: int = 1 << 16, dim: int = 8, passage_words: int = 5, epochs: int = 30, rate: float = 0.03, decay: float = 0.02, min_texts: int = 4, start: float = 2.0, seed: int = 0) -> "SubwordBag":
        rng = np.random.default_rng(seed)
        table, out, bias = rng.normal(0, 0.1, (buckets, dim)), rng.normal(0, 0.5, (dim, 2)), np.zeros(2)
        y = np.array(labels, int)
        if not len(y):
            return cls(np.zeros(buckets), 0.0, passage_words)
        bags = [passage_grams(t, buckets, passage_words) for t in texts]
        kept = [i for i, (g, _) in enumerate(bags) if len(g)]
        # Texts of each label that hold a bucket: rare ones stay out, and their log-odds start the embeddings.
        spread = np.zeros((2, buckets))
        for i in kept:
            spread[int(labels[i] > 0), np.unique(bags[i][0])] += 1
        known = (spread.sum(0) >= min_texts)[:, None]
        odds = np.log(spread + 1) - np.log(np.bincount(y[kept] > 0, minlength=2)[:, None] + 2)
        lean = out[:, 1] - out[:, 0]
        table += start * np.outer(odds[1] - odds[0], lean / (lean @ lean))
        table *= known
        y = y[kept]
        # All passages of all texts in one run; a passage's n-grams are a slice.
        grams = np.concatenate([np.zeros(0, np.uint32), *(bags[i][0] for i in kept)])
        size = np.concatenate([np.zeros(0, np.int64), *(bags[i][1] for i in kept)])
        doc = np.repeat(np.arange(len(kept)), [len(bags[i][1]) for i in kept])
        first = np.cumsum([0, *(len(bags[i][1]) for i in kept)])
        del bags
        cut = np.cumsum(size) - size
        if not len(size):
            return cls(np.zeros(buckets), 0.0, passage_words)
        moments = [[np.zeros_like(p), np.zeros_like(p)] for p in (table, out, bias)]
        step = 0
        for _ in range(epochs):
            folded = (table @ (out[:, 1] - out[:, 0])).astype(np.float32)
            parts = np.array_split(np.arange(len(size)), len(grams) // 2_000_000 + 1)  # a few MB at a time
            logit = np.concatenate([np.add.reduceat(folded[grams[cut[p[0]] : cut[p[-1]] + size[p[-1]]]], cut[p] - cut[p[0]]) / size[p] for p in parts])
            ranked = np.lexsort((-logit, doc))
            chosen = ranked[np.arange(len(ranked)) == first[doc[ranked]]]
            for part in np.array_split(rng.permutation(chosen), max(1, len(chosen) // 256)):
                step += 1
                n = size[part]
                at = np.repeat(np.arange(len(part)), n)
                g = grams[np.repeat(cut[part], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]
                mean = np.add.reduceat(table[g], np.cumsum(n) - n, axis=0) / n[:, None]
                z = mean @ out + bias
                p = np.exp(z - z.max(1, keepdims=True))
                p /= p.sum(1, keepdims=True)
                p[np.arange(len(part)), y[doc[part]]] -= 1
                p /= len(part)
                back = (p @ out.T / n[:, None])[at]
                slots, own = np.unique(g, return_inverse=True)
                grad = np.zeros((len(slots), dim))
                for j in range(dim):
                    grad[:, j] = np.bincount(own, back[:, j], len(slots))
                grad *= known[slots]
                table[slots] *= 1 - rate * decay
                for value, grad_, where, (m, v) in ((table, grad, slots, moments[0]), (out, mean.T @ p, slice(None), moments[1]), (bias, p.sum(0), slice(None), moments[2])):
                    m[where] = 0.9 * m[where] + 0.1 * grad_
                    v[where] = 0.99 * v[where] + 0.01 * grad_ * grad_
                    value[where] -= rate * (m[where] / (1 - 0.9**step)) / (np.sqrt(v[where] / (1 - 0.99**step)) + 1e-6)
        return cls((table @ (out[:, 1] - out[:, 0])), float(bias[1] - bias[0]), passage_words)


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, per_label: int) -> list:
    """Up to ``per_label`` rows (text, y) for each value of ``label``, by a hash of the id."""
    known = labels.where(F.col(label).isNotNull()).groupBy("doc_id").agg(F.max(label).cast("int").alias("y"))
    met = durable(known.join(docs.select("doc_id"), "doc_id", "left_semi"))
    values = sorted(r["y"] for r in met.select("y").distinct().limit(MAX_LABELS + 1).collect())
    if len(values) > MAX_LABELS:
        raise ValueError(f"more than {MAX_LABELS} different labels")
    if not values:
        return []
    # Which ids is settled on the labels alone; their texts are then looked up in one scan.
    order = [F.xxhash64("doc_id"), "doc_id"]
    ids = reduce(DataFrame.unionByName, [met.where(F.col("y") == v).orderBy(*order).limit(per_label) for v in values])
    return docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").orderBy("y", *order, "text").select("text", "y").collect()


def score_toxicity(docs: DataFrame, model: SubwordBag) -> DataFrame:
    """doc_id, score for every row."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b["doc_id"], pa.array([model.score(t.as_py()) for t in b["text"]], pa.float64())], ["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(each, "doc_id long, score double")


def op3_subword_toxicity(spark, sf_dir: str) -> DataFrame:
    """Toxicity of every document, learnt from labels of the folds whose remainder isn't 1."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    labels = table(spark, sf_dir, "labels").where(fold(F.col("doc_id"), 3) != 1)
    sample = labelled_sample(docs, labels, "toxic", per_label=1500)
    model = SubwordBag.fit([r["text"] for r in sample], [r["y"] for r in sample])
    out = score_toxicity(docs, model)
    return out.select("doc_id", F.coalesce(fold(F.col("doc_id"), 3) == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))
