"""Sequence views of tables: one row per element in order, or one payload per sequence.

Order lives in explicit positions (1-based), never in row order.
"""

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from strandsift.functions.durable import durable

#: Keys that order lineitem, and the letters of the sequence stand-ins.
LINE_ORDER = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]
NUCLEOTIDES, RESIDUES = "ACGT", "ACDEFGHIKLMNPQRSTVWY"
#: The element that stands for characters beyond Latin-1 (the control sign for "substitute").
BEYOND = 26


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def positioned(rows: DataFrame, order: list[str]) -> DataFrame:
    """``rows`` with ``pos``, the place of each in the total order, without a one-task window.

    Rows are sorted by range and written; a place is the rows of earlier ranges plus the row's
    number in its own. Only a count per range is summed up globally.
    """
    ranged = rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("mark", F.monotonically_increasing_id())
    kept = durable(ranged)
    part = F.shiftright("mark", 33)
    counts = kept.groupBy(part.alias("part")).agg(F.count(F.lit(1)).alias("n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("ahead"))
    told = kept.withColumn("part", part).join(F.broadcast(offsets), "part")  # a row per range: bounded by the partitions
    return told.withColumn("pos", F.col("ahead") + F.col("mark").bitwiseAND((1 << 33) - 1) + 1).drop("part", "ahead", "mark")


def line_elements(spark: SparkSession, sf_dir: str, value: Column) -> DataFrame:
    """seq_id 1, pos, value over all of lineitem."""
    rows = table(spark, sf_dir, "lineitem").select(*LINE_ORDER, value.alias("value"))
    return positioned(rows, LINE_ORDER).select(F.lit(1).cast("long").alias("seq_id"), "pos", "value")


def letter(number: Column, letters: str) -> Column:
    return F.ascii(F.substring(F.lit(letters), (number % len(letters) + 1).cast("int"), F.lit(1)))


#: Views of one long sequence: the element and its bits.
LINE_VIEWS = {
    "qty": (lambda: F.col("l_quantity").cast("int"), 8),
    "nuc": (lambda: letter(F.col("l_partkey"), NUCLEOTIDES), 8),
    "prot": (lambda: letter(F.col("l_partkey"), RESIDUES), 8),
    "part": (lambda: F.pmod(F.col("l_partkey"), F.lit(1 << 16)).cast("int"), 16),
    "price_i32": (lambda: F.round(F.col("l_extendedprice") * 100).cast("int"), 32),
    "price_f64": (lambda: F.col("l_extendedprice") + F.lit(0.0), 64),
}


def line_view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return line_elements(spark, sf_dir, LINE_VIEWS[name][0]())


def text_sequences(rows: DataFrame, seq_id: str, text: str) -> DataFrame:
    """seq_id, seq_len, payload (Latin-1 bytes) per row; null ids or texts are no sequences.

    A character beyond Latin-1 is one element, BEYOND, so places are those of code points; ``text_points`` tells them apart.
    """
    kept = rows.where(F.col(seq_id).isNotNull() & F.col(text).isNotNull())
    payload = latin(F.col(text))
    return kept.select(F.col(seq_id).cast("long").alias("seq_id"), F.length(payload).cast("long").alias("seq_len"), payload.alias("payload"))


def latin(text: Column) -> Column:
    """Latin-1 bytes of a text; texts without other characters are not searched for any."""
    other = r"[^\x{0}-\x{FF}]"
    return F.encode(F.when(text.rlike(other), F.regexp_replace(text, other, chr(BEYOND))).otherwise(text), "ISO-8859-1")


def text_points(rows: DataFrame, seq_id: str, text: str) -> DataFrame:
    """seq_id, seq_len, payload ARRAY<INT> of code points: 32-bit elements, for texts of any script."""

    def each(batches):
        for b in batches:
            told = [np.frombuffer((t.as_py() or "").encode("utf-32-le", "surrogatepass"), np.int32) for t in b["text"]]
            edges = np.concatenate(([0], np.cumsum([len(t) for t in told]))).astype(np.int32)
            payload = pa.ListArray.from_arrays(pa.array(edges), pa.array(np.concatenate([np.zeros(0, np.int32), *told])))
            yield pa.RecordBatch.from_arrays([b["seq_id"], pa.array(np.diff(edges).astype(np.int64)), payload], ["seq_id", "seq_len", "payload"])

    kept = rows.where(F.col(seq_id).isNotNull() & F.col(text).isNotNull())
    return kept.select(F.col(seq_id).cast("long").alias("seq_id"), F.col(text).alias("text")).mapInArrow(each, "seq_id long, seq_len long, payload array<int>")


def doc_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return text_points(table(spark, sf_dir, "documents"), "doc_id", "text")


def doc_chars(spark: SparkSession, sf_dir: str) -> DataFrame:
    return text_sequences(table(spark, sf_dir, "documents"), "doc_id", "text")


def nuc_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents as nucleotide letters by code point."""
    docs = table(spark, sf_dir, "documents").where("text IS NOT NULL")
    mapped = F.translate(F.col("text"), *_code_point_map())
    return text_sequences(docs.select("doc_id", mapped.alias("text")), "doc_id", "text")


def _code_point_map() -> tuple[str, str]:
    signs = "".join(map(chr, range(1, 256)))
    return signs, "".join(NUCLEOTIDES[ord(c) % 4] for c in signs)


def page_chars(spark: SparkSession, sf_dir: str) -> DataFrame:
    return text_sequences(table(spark, sf_dir, "pages"), "page_id", "html")


def user_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """seq_id (user), pos, value: first letter of each event type, by time."""
    rows = table(spark, sf_dir, "events").where("user_id IS NOT NULL")
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return rows.select(F.col("user_id").cast("long").alias("seq_id"), F.row_number().over(order).cast("long").alias("pos"), F.ascii(F.substring("event_type", 1, 1)).alias("value"))


def vec_floats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """seq_id, seq_len, payload ARRAY<DOUBLE>: embeddings, -0.0 as 0.0."""
    rows = table(spark, sf_dir, "embeddings").where("embedding IS NOT NULL")
    payload = F.transform("embedding", lambda x: x.cast("double") + F.lit(0.0))
    return rows.select(F.col("vec_id").alias("seq_id"), F.size("embedding").cast("long").alias("seq_len"), payload.alias("payload"))


def header_lines(spark: SparkSession, path: str) -> DataFrame:
    """Sequences of text files in which a line ``>name`` starts each sequence: name, seq_len, payload.

    Lines are numbered within their file by the reader's order of rows, so a file is one split
    (``wholetext``); use many files at scale.
    """
    files = spark.read.text(path, wholetext=True)
    records = files.select(F.explode(F.split("value", r"(?m)^>")).alias("record")).where(F.length(F.trim("record")) > 0)
    name = F.trim(F.substring_index(F.col("record"), "\n", 1))
    body = F.regexp_replace(F.regexp_replace(F.col("record"), r"^[^\n]*\n?", ""), r"\s+", "")
    payload = latin(body)
    return records.select(name.alias("name"), F.length(payload).cast("long").alias("seq_len"), payload.alias("payload"))


def conv_chars(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversations as sequences: texts of a conversation joined by line ends, in order of turns."""
    rows = table(spark, sf_dir, "conversations").where("conv_id IS NOT NULL AND text IS NOT NULL")
    ordered = F.array_sort(F.collect_list(F.struct("turn", "text")))
    joined = rows.groupBy("conv_id").agg(F.array_join(F.transform(ordered, lambda x: x["text"]), "\n").alias("text"))
    return text_sequences(joined, "conv_id", "text")


def binary_files(spark: SparkSession, path: str) -> DataFrame:
    """Each file below ``path`` as one sequence of bytes: path, seq_len, payload."""
    files = spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(path)
    return files.select("path", F.col("length").alias("seq_len"), F.col("content").alias("payload"))


def event_numbers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """seq_id (user), pos, value: the number under key ``k`` of each event's JSON, by time; events without it are left out."""
    rows = table(spark, sf_dir, "events").where("user_id IS NOT NULL").withColumn("value", F.from_json("props", "k int")["k"]).where("value IS NOT NULL")
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return rows.select(F.col("user_id").cast("long").alias("seq_id"), F.row_number().over(order).cast("long").alias("pos"), "value")
