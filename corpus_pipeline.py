"""The corpus pipeline: stages that each apply one operator to all that the stage before kept.

Quality selection, near duplicates, repeated passages, benchmark passages, then the mix of
sources. Every stage but the last returns the columns of documents; the last returns them for
the documents that the mix takes, with what it takes and where its pieces go.

Rows with null texts or ids pass every stage that cannot judge them. Empty tables give no rows.
"""

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strandsift.llm import decontaminate, phrase_automata, quality_ordinal, simhash_dedup, source_mix
from strandsift.llm.common import table


def select_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are good with the probability asked for."""
    model = quality_ordinal.fit_quality(docs, table(spark, sf_dir, "labels"))
    rated = quality_ordinal.rate(docs, model, quality_ordinal.GRADE, "_stage_")
    return rated.where(F.col("_stage_tail") >= quality_ordinal.LEAST).select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates, the one of smallest id."""
    return simhash_dedup.drop_near_duplicates(docs, **simhash_dedup.STAGE)


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without windows of words that start earlier elsewhere; a text of which nothing is left goes."""
    out = phrase_automata.remove_repeats(docs, prefix="_stage_")
    cut = F.col("_stage_removed") > 0
    text = F.when(cut, F.col("_stage_kept")).otherwise(F.col("text"))
    kept = out.where((F.col("_stage_words") == 0) | (F.col("_stage_removed") < F.col("_stage_words")))
    length = {"n_chars": F.when(cut, F.length(text).cast("long")).otherwise(F.col("n_chars"))} if "n_chars" in docs.columns else {}
    return kept.withColumns({"text": text, **length}).select(*docs.columns)


def drop_benchmark_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that overlap with no benchmark item."""
    return decontaminate.drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents that the mix takes, with words taken and pieces (shard, place, from_word, to_word)."""
    return source_mix.mixed_documents(docs)


STAGES = [
    ("quality", select_quality),
    ("near_duplicates", drop_near_duplicates),
    ("repeated_passages", cut_repeats),
    ("benchmark_passages", drop_benchmark_passages),
    ("source_mix", mix_sources),
]

#: A fitted model and XXH64 fingerprints are beyond SQL; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents; each result but the last is written to the shared folder and read again.

    What a stage wrote for itself is deleted once its result is written.
    """
    from strandsift.functions.durable import durable, scope

    docs = table(spark, sf_dir, "documents")
    for n, (_, stage) in enumerate(STAGES, 1):
        if n == len(STAGES):
            return stage(spark, docs, sf_dir)
        with scope(keep=1):
            docs = durable(stage(spark, docs, sf_dir))
    return docs
