"""Connected components of a link table by alternating star contractions, without any collect."""

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strandsift.functions.durable import durable


def _stars(links: DataFrame, large: bool) -> DataFrame:
    """Hang neighbours onto the least node near them: the larger ones, or the smaller ones and the node itself."""
    both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))) if large else links
    least = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    met = both.join(least, "a")
    if large:
        moved = met.where(F.col("b") > F.col("a")).select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        moved = met.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b")))
    return moved.where("a > b").distinct()


def components(links: DataFrame) -> DataFrame:
    """node, component (its least node) for every node of ``links`` (columns a, b of one comparable type).

    Each round writes its links to the shared folder, so lineage stays short. Rounds end when two
    in a row agree in count and checksum; they grow with the logarithm of the longest path.
    """

    def state(df: DataFrame):
        return df.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()

    now = durable(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    seen = state(now)
    while seen[0]:
        now = durable(_stars(_stars(now, True), False))
        if (last := state(now)) == seen:
            break
        seen = last
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
