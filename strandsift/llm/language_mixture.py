"""Language identification by multilingual mixture inference.

Every language has a smoothed distribution over hashed byte trigrams, counted over all training
documents. A text is a mixture: each of its words (lower-cased runs of letters) comes from one
language, drawn with the document's proportions. Expectation-maximisation estimates the
proportions; the set of languages starts with the likeliest one and grows by the language that
raises the likelihood most, as long as the gain passes the penalty of one more parameter
(half the logarithm of the number of words, plus ``margin``). The language of the largest share is the answer,
its share the score.

Counting is a sum per (language, trigram bucket) with partial sums in each task; only the
summed table comes to the driver: ``buckets`` numbers a language, and at most MAX_LANGUAGES
languages, else an error. Scoring reads each text once.

Cases: a null text, an empty one or one without letters is `und` with score 0; equal shares go
to the smaller language; repeated rows are counted and scored each; with no training rows
everything is `und`; rows with a null id are scored, but neither learnt from
nor held out; extra columns are not looked at.
"""

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandsift.llm.common import fold, table
from strandsift.llm.grams import LETTER, gram_hashes, lower_words

BUCKETS, MAX_LANGUAGES = 1 << 14, 512


def count_trigrams(docs: DataFrame, buckets: int = BUCKETS) -> DataFrame:
    """lang, bucket, n over all ``docs`` (text, lang)."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for b in batches:
            for text, lang in zip(b["text"], b["lang"]):
                if text.is_valid and LETTER.search(t := text.as_py()):
                    total = sums.setdefault(lang.as_py(), np.zeros(buckets, np.int64))
                    total += np.bincount(gram_hashes(lower_words(t), 3, buckets), minlength=buckets)
            if len(sums) > MAX_LANGUAGES:
                raise ValueError(f"more than {MAX_LANGUAGES} languages")
        for lang, total in sums.items():
            at = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at), pa.string()), pa.array(at, pa.int32()), pa.array(total[at])], ["lang", "bucket", "n"])

    return docs.where("lang IS NOT NULL").select("text", "lang").mapInArrow(each, "lang string, bucket int, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n"))


class MixtureModel:
    """Languages and their log-probabilities of trigram buckets (rows: buckets)."""

    def __init__(self, counts: dict[str, np.ndarray], buckets: int = BUCKETS, smooth: float = 0.5):
        self.buckets, self.langs = buckets, sorted(counts)
        table = np.array([counts[c] for c in self.langs], float).reshape(len(self.langs), buckets) + smooth
        self.logp = np.ascontiguousarray(np.log(table / table.sum(1, keepdims=True)).T).astype(np.float32)

    @classmethod
    def fit(cls, docs: DataFrame, buckets: int = BUCKETS) -> "MixtureModel":
        summed = count_trigrams(docs, buckets).groupBy("lang").agg(F.collect_list(F.struct("bucket", "n")).alias("all"))
        counts: dict[str, np.ndarray] = {}
        for row in summed.toLocalIterator():
            counts[row["lang"]] = total = np.zeros(buckets)
            for x in row["all"]:
                total[x["bucket"]] = x["n"]
            if len(counts) > MAX_LANGUAGES:
                raise ValueError(f"more than {MAX_LANGUAGES} languages")
        return cls(counts, buckets)

    def word_loglik(self, text: str) -> np.ndarray:
        """(words, languages)"""
        raw = lower_words(text)
        score = self.logp[gram_hashes(raw, 3, self.buckets)]
        gaps = np.flatnonzero(raw == 32)[:-1]
        if not len(score):
            return np.zeros((0, len(self.langs)))
        return np.add.reduceat(score, np.minimum(gaps, len(score) - 1), axis=0, dtype=np.float64)

    def shares(self, loglik: np.ndarray, chosen: list[int], steps: int = 30) -> tuple[np.ndarray, float]:
        """EM over the proportions of ``chosen``; and the log-likelihood reached."""
        own = loglik[:, chosen]
        top = own.max(1, keepdims=True)
        like = np.exp(own - top)
        share = np.full(len(chosen), 1 / len(chosen))
        if len(chosen) > 1:
            for _ in range(steps):
                joint = like * share
                joint /= joint.sum(1, keepdims=True)
                new = joint.mean(0)
                done = np.abs(new - share).max() < 1e-4
                share = new
                if done:
                    break
        return share, float((np.log(np.maximum(like @ share, 1e-300)) + top[:, 0]).sum())

    def mixture(self, text: str | None, margin: float = 2.0) -> dict[str, float]:
        """Proportions of the languages found; empty if the text has no letter."""
        if not self.langs or text is None or not LETTER.search(text):
            return {}
        loglik = self.word_loglik(text)
        if not len(loglik):
            return {}
        penalty = 0.5 * np.log(len(loglik)) + margin
        chosen = [int(loglik.sum(0).argmax())]
        share, reached = self.shares(loglik, chosen)
        while len(chosen) < len(self.langs):
            # Candidates in the order of what they would gain at most if they took the words they fit best.
            gain = np.maximum(loglik - loglik[:, chosen].max(1, keepdims=True), 0).sum(0)
            gain[chosen] = -1
            add = int(gain.argmax())
            if gain[add] <= penalty:
                break
            new, value = self.shares(loglik, [*chosen, add])
            if value - reached <= penalty:
                break
            chosen, share, reached = [*chosen, add], new, value
        return {self.langs[c]: float(s) for c, s in zip(chosen, share)}


def predict(docs: DataFrame, model: MixtureModel) -> DataFrame:
    """doc_id, lang_pred, score, languages (the set found), shares."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = [model.mixture(t.as_py()) for t in b["text"]]
            best = [max(sorted(m), key=m.get) if m else "und" for m in found]
            yield pa.RecordBatch.from_arrays(
                [
                    b["doc_id"], pa.array(best, pa.string()), pa.array([min(1.0, m.get(c, 0.0)) for m, c in zip(found, best)], pa.float64()),
                    pa.array([sorted(m) for m in found], pa.list_(pa.string())), pa.array([[m[c] for c in sorted(m)] for m in found], pa.list_(pa.float64())),
                ],
                ["doc_id", "lang_pred", "score", "languages", "shares"],
            )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(each, "doc_id long, lang_pred string, score double, languages array<string>, shares array<double>")


def op7_language_mixture(spark, sf_dir: str) -> DataFrame:
    """The main language of every document, learnt from the folds whose remainder isn't 2."""
    docs = table(spark, sf_dir, "documents")
    model = MixtureModel.fit(docs.where(fold(F.col("doc_id"), 4) != 2).select("text", "lang"))
    out = predict(docs.select("doc_id", "text"), model)
    return out.select("doc_id", F.coalesce(fold(F.col("doc_id"), 4) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score", "languages", "shares")
