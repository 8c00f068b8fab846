"""Chunks: the unit of work. Each holds its own elements and a halo, the first of the next chunk.

part_id, seq_id, chunk_no, start_pos, own_len, seq_len, payload. A window belongs to the chunk
that owns its first element; with a halo of at least m - 1 elements it lies inside the chunk's row.
"""

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

CHUNK, HALO, PARTS = 65536, 256, 64
#: Columns that all chunk-shaped tables share.
KEYS = ["part_id", "seq_id", "chunk_no", "start_pos", "own_len", "seq_len"]


def part_of(seq_id: Column, chunk_no: Column) -> Column:
    """Chunks of one long sequence are spread, 64 neighbours together."""
    return F.pmod(F.xxhash64(seq_id, F.floor(chunk_no / 64)), F.lit(PARTS)).cast("int")


def chunk_sequences(sequences: DataFrame, chunk_len: int = CHUNK, halo_len: int = HALO) -> DataFrame:
    """Chunks of whole payloads (seq_id, seq_len, payload); no shuffle."""
    last = F.floor((F.col("seq_len") - 1) / chunk_len)
    cut = sequences.where("seq_len > 0").withColumn("chunk_no", F.explode(F.sequence(F.lit(0).cast("long"), last)))
    first = F.col("chunk_no") * chunk_len
    piece = F.substring if dict(sequences.dtypes)["payload"] == "binary" else F.slice
    return cut.select(
        part_of(F.col("seq_id"), F.col("chunk_no")).alias("part_id"), "seq_id", "chunk_no", (first + 1).alias("start_pos"),
        F.least(F.lit(chunk_len), F.col("seq_len") - first).cast("int").alias("own_len"), "seq_len",
        piece("payload", (first + 1).cast("int"), F.lit(chunk_len + halo_len)).alias("payload"),
    )


def bytes_of(values: Column) -> Column:
    """Array of 0..255 -> binary."""
    return F.unhex(F.array_join(F.transform(values, lambda v: F.lpad(F.hex(v), 2, "0")), ""))


def chunk_elements(elements: DataFrame, elem_bits: int, chunk_len: int = CHUNK, halo_len: int = HALO) -> DataFrame:
    """Chunks of rows seq_id, pos, value; one shuffle, by chunk. A halo element is sent to both chunks."""
    lengths = elements.groupBy("seq_id").agg(F.max("pos").alias("seq_len"))
    home = F.floor((F.col("pos") - 1) / chunk_len)
    in_halo = (F.pmod(F.col("pos") - 1, F.lit(chunk_len)) < halo_len) & (home > 0)
    back = F.least(F.lit(-(-halo_len // chunk_len)), home)  # a long halo may reach over several short chunks
    if halo_len <= chunk_len:
        goes = F.when(in_halo, F.array(home - 1, home)).otherwise(F.array(home))
    else:
        goes = F.sequence(home - back, home)
    sent = elements.withColumn("chunk_no", F.explode(goes)).where(F.col("pos") <= (F.col("chunk_no") + 1) * chunk_len + halo_len)
    held = sent.groupBy("seq_id", "chunk_no").agg(F.array_sort(F.collect_list(F.struct("pos", "value"))).alias("all"))
    values = F.transform("all", lambda x: x["value"])
    first = F.col("chunk_no") * chunk_len
    return held.join(lengths, "seq_id").select(
        part_of(F.col("seq_id"), F.col("chunk_no")).alias("part_id"), "seq_id", "chunk_no", (first + 1).alias("start_pos"),
        F.least(F.lit(chunk_len), F.col("seq_len") - first).cast("int").alias("own_len"), "seq_len",
        (bytes_of(values) if elem_bits == 8 else values).alias("payload"),
    )


def replicate(chunks: DataFrame, times: int) -> DataFrame:
    """The same sequences ``times`` over, under new ids: a larger database of the same kind."""
    copies = chunks.sparkSession.range(times).withColumnRenamed("id", "copy")
    return chunks.join(F.broadcast(copies)).withColumn("seq_id", F.col("seq_id") + F.col("copy") * 1_000_000_007).drop("copy")
