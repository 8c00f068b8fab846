r"""Mixing sources to target weights through a multivariate-hypergeometric splitting tree.

Every source is a stream of its documents in a fixed pseudo-random order (MD5 of seed and
id), read round and round until its target is met. The streams are cut into blocks of
``block_words`` words, the last one shorter, so a source's quota is a whole number of blocks.
A binary tree deals the quotas out to the output shards: each node sends half of its blocks to
its left child, and how many come from which source is a multivariate hypergeometric draw,
made source by source. So every shard's mix has the law of a uniform shuffle of all blocks
although nothing is sorted, and the quotas add up exactly. The blocks of a source are permuted
by an affine map on their numbers; shards take disjoint intervals of the permuted numbers and
order what they got by a hash of their own.

All steps are DataFrame and SQL functions. Positions in a stream are prefix sums on two levels
(about sqrt(rows) buckets of about sqrt(rows) rows), so no window holds a whole source.

Cases: null text has size 0; documents of size 0 are taken with 0 words; a null source sorts
last and is a source like others; repeated ids and rows are kept apart by their text hash and
counted each; an empty table gives no rows; a source that has no words has target 0; extra
columns are not looked at. The table of sources is small beside the data: a row per source.
"""

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from strandsift.functions.durable import durable
from strandsift.llm.common import WORD, table

#: Weights dealt to the sources in order, and the times a source may be read.
WEIGHTS, MOST_PASSES = (5, 2, 1), 3
#: Number of values of the first 13 hex digits of an MD5.
KEYS = 1 << 52
#: Multipliers of the block permutation.
PRIMES = (1_000_000_007, 998_244_353, 2_147_483_647, 1_000_003)
#: Draws look this many standard deviations to each side; what lies beyond has a chance below 1e-30.
SPREAD = 12.0


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def source_targets(sources: DataFrame) -> DataFrame:
    """source, source_size -> with weight and target: shares by weight, each at most MOST_PASSES sizes.

    The level to which weights are filled is where capped sizes plus level * (weights of
    the rest) meet the total; sources are capped in the order of room per weight.
    """
    order = Window.orderBy(F.col("source").isNull(), "source")
    weights = F.array(*[F.lit(float(w)) for w in WEIGHTS])
    ranked = sources.withColumn("weight", F.get(weights, (F.row_number().over(order) - 1) % len(WEIGHTS)))
    room = ranked.withColumn("cap", (F.col("source_size") * MOST_PASSES).cast("double"))
    by_room = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), "source")
    whole = Window.partitionBy()
    filled = room.select(
        "*",
        F.row_number().over(by_room).alias("nth"),
        F.sum("source_size").over(whole).cast("double").alias("total"),
        F.coalesce(F.sum("cap").over(by_room.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)).alias("capped"),
        F.sum("weight").over(by_room.rowsBetween(0, Window.unboundedFollowing)).alias("open_weight"),
    )
    level = (F.col("total") - F.col("capped")) / F.col("open_weight")
    below = F.when(F.col("cap") / F.col("weight") > level, F.struct("nth", level.alias("level")))
    first = filled.withColumn("met", F.min(below).over(whole))
    open_ = F.col("nth") >= F.col("met.nth")
    return first.select("source", "source_size", "weight", F.when(open_, F.col("met.level") * F.col("weight")).otherwise(F.col("cap")).alias("target"))


def stream_positions(docs: DataFrame, seed: int) -> DataFrame:
    """doc_id, source, size -> with ``start``: words of the same source before the document in its stream."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), F.coalesce(F.col("doc_id").cast("string"), F.lit(""))))
    keyed = docs.withColumn("order_key", F.conv(F.substring(digest, 1, 13), 16, 10).cast("long")).withColumn("digest", digest)
    buckets = max(1, math.isqrt(docs.count()))
    cut = keyed.withColumn("bucket", (F.col("order_key") / F.lit(KEYS) * buckets).cast("long"))
    sums = cut.groupBy("source", "bucket").agg(F.sum("size").alias("bucket_size"))
    ahead = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sums.select("source", "bucket", F.coalesce(F.sum("bucket_size").over(ahead), F.lit(0)).alias("bucket_start"))
    inner = Window.partitionBy("source", "bucket").orderBy("digest", "doc_id", "size", "row_hash")
    local = cut.select(
        "*",
        F.row_number().over(inner).alias("slot"),
        F.coalesce(F.sum("size").over(inner.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("inner_start"),
    )
    on = local["source"].eqNullSafe(offsets["source"]) & (local["bucket"] == offsets["bucket"])
    return local.join(offsets, on).select(
        local["doc_id"], local["source"], local["size"], local["row_hash"], local["bucket"], "slot", (F.col("inner_start") + F.col("bucket_start")).alias("start")
    )


def unit(seed: int, *parts: Column) -> Column:
    """A number in [0, 1) that depends on the parts alone."""
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), *parts), 11) / F.lit(float(1 << 53))


def bind(value: Column, body) -> Column:
    """``body`` of a value that is worked out once, however often the body names it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def hypergeometric(pool: Column, marked: Column, drawn: Column, chance: Column) -> Column:
    """How many of ``drawn`` taken from ``pool`` are among its ``marked`` ones, by inversion.

    Relative probabilities are built from the mode to both sides by the ratio of neighbours, so
    no factorial is needed. ``chance`` picks from their sum in the order mode, above, below.
    """

    def ratio(x: Column, k: Column) -> Column:  # chance of k + 1 over chance of k
        return (x["marked"] - k) * (x["drawn"] - k).cast("double") / ((k + 1.0) * (x["pool"] - x["marked"] - x["drawn"] + k + 1))

    def above(x: Column, k: Column) -> Column:
        return ratio(x, k)

    def below(x: Column, k: Column) -> Column:
        return 1 / ratio(x, k)

    def mass(x: Column, steps: Column, factor) -> Column:
        start = F.struct(F.lit(1.0).alias("p"), F.lit(0.0).alias("sum"))
        return F.aggregate(steps, start, lambda s, k: bind(s["p"] * factor(x, k), lambda p: F.struct(p.alias("p"), (s["sum"] + p).alias("sum"))))["sum"]

    def passed(x: Column, steps: Column, factor, aim: Column) -> Column:
        """Steps whose cumulated mass is at most ``aim``."""
        start = F.struct(F.lit(1.0).alias("p"), F.lit(0.0).alias("sum"), F.lit(0).cast("long").alias("n"))
        return F.aggregate(
            steps, start,
            lambda s, k: bind(
                s["p"] * factor(x, k), lambda p: F.struct(p.alias("p"), (s["sum"] + p).alias("sum"), (s["n"] + F.when(s["sum"] + p <= aim, 1).otherwise(0)).alias("n"))
            ),
        )["n"]

    def ranged(x: Column) -> Column:
        mean = x["drawn"] * x["marked"] / F.greatest(x["pool"], F.lit(1))
        spread = F.sqrt(F.greatest(mean * (1 - x["marked"] / F.greatest(x["pool"], F.lit(1))), F.lit(0.0))) * SPREAD + SPREAD
        low = F.greatest(F.lit(0), x["drawn"] + x["marked"] - x["pool"], F.floor(mean - spread)).cast("long")
        high = F.least(x["drawn"], x["marked"], F.ceil(mean + spread)).cast("long")
        top = F.floor((x["drawn"] + 1.0) * (x["marked"] + 1.0) / (x["pool"] + 2.0)).cast("long")
        return F.struct(*own(x), low.alias("low"), high.alias("high"), F.least(F.greatest(top, low), high).alias("mode"))

    def own(x: Column) -> list[Column]:
        return [x[c].alias(c) for c in ("pool", "marked", "drawn", "chance")]

    def stepped(x: Column) -> Column:
        none = F.expr("cast(array() as array<bigint>)")
        up = F.when(x["high"] > x["mode"], F.sequence(x["mode"], x["high"] - 1)).otherwise(none)
        down = F.when(x["low"] < x["mode"], F.sequence(x["mode"] - 1, x["low"], F.lit(-1).cast("long"))).otherwise(none)
        return F.struct(*own(x), x["mode"].alias("mode"), x["low"].alias("low"), x["high"].alias("high"), up.alias("up"), down.alias("down"))

    def weighed(x: Column) -> Column:
        return F.struct(x.alias("x"), mass(x, x["up"], above).alias("up"), mass(x, x["down"], below).alias("down"))

    def picked(y: Column) -> Column:
        x, aim = y["x"], y["x"]["chance"] * (1 + y["up"] + y["down"])
        higher = F.least(x["mode"] + 1 + passed(x, x["up"], above, aim - 1), x["high"])
        lower = F.greatest(x["mode"] - 1 - passed(x, x["down"], below, aim - 1 - y["up"]), x["low"])
        return F.when(aim < 1, x["mode"]).when(aim < 1 + y["up"], higher).otherwise(lower)

    given = F.struct(pool.alias("pool"), marked.alias("marked"), drawn.alias("drawn"), chance.alias("chance"))
    return bind(given, lambda x: bind(ranged(x), lambda r: bind(stepped(r), lambda q: bind(weighed(q), picked))))


def split_quotas(quotas: DataFrame, levels: int, seed: int) -> DataFrame:
    """One row of quotas (``parts``: array of blocks per source) -> a row per shard (node) with its parts.

    ``levels`` halvings give 2**levels shards; each halving is one more projection and explode.
    """
    nodes = quotas.select(F.lit(1).cast("long").alias("node"), "parts")
    for _ in range(levels):
        total = F.aggregate("parts", F.lit(0).cast("long"), lambda a, x: a + x)
        start = F.struct(
            total.alias("pool"), F.floor((total + (F.col("node") % 2)) / 2).cast("long").alias("need"),
            F.expr("cast(array() as array<bigint>)").alias("left"),
        )

        def draw(state: Column, marked: Column) -> Column:
            chance = unit(seed, F.col("node"), F.size(state["left"]))
            return bind(
                hypergeometric(state["pool"], marked, state["need"], chance),
                lambda got: F.struct((state["pool"] - marked).alias("pool"), (state["need"] - got).alias("need"), F.concat(state["left"], F.array(got)).alias("left")),
            )

        left = nodes.withColumn("left", F.aggregate("parts", start, draw)["left"])
        both = F.array(
            F.struct((F.col("node") * 2).alias("node"), F.col("left").alias("parts")),
            F.struct((F.col("node") * 2 + 1).alias("node"), F.zip_with("parts", "left", lambda a, b: a - b).alias("parts")),
        )
        nodes = left.select(F.explode(both).alias("x")).select("x.*")
    return nodes.select((F.col("node") - (1 << levels)).alias("shard"), "parts")


def _multiplier(blocks: Column) -> Column:
    """The first of PRIMES that doesn't divide ``blocks``: block -> prime * block + shift is then a permutation."""
    return F.coalesce(*[F.when(blocks % p != 0, F.lit(p)) for p in PRIMES], F.lit(1))


def mix(docs: DataFrame, block_words: int = 4096, levels: int = 4, seed: int = 7) -> DataFrame:
    """Pieces of the mix: doc_id, source, row_hash (of the text), bucket and slot (which tell rows apart), size, source_size, target and,
    where the document gives words, shard, place (order in the shard), from_word, to_word (in the document, to_word excluded).

    Shards are 2**levels; a document that gives no word has one row with null shard.
    """
    sized = durable(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "source", word_count(F.col("text")).alias("size"), F.xxhash64("text").alias("row_hash")))
    placed = stream_positions(sized, seed)
    sums = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    targets = source_targets(sums).withColumn("words", F.floor(F.col("target")).cast("long"))
    targets = targets.withColumn("blocks", F.ceil(F.col("words") / block_words).cast("long"))
    ordered = F.array_sort(F.collect_list(F.struct(F.col("source").isNull().alias("last"), "source", "blocks")))
    listed = targets.agg(ordered.alias("all")).withColumn("parts", F.transform("all", lambda x: x["blocks"]))
    shards = split_quotas(listed.select("parts"), levels, seed)
    # For each source the cumulated quotas of the shards: where a shard's interval of permuted block numbers ends.
    per_source = shards.select("shard", F.posexplode("parts").alias("i", "quota"))
    ends = per_source.groupBy("i").agg(F.transform(F.array_sort(F.collect_list(F.struct("shard", "quota"))), lambda x: x["quota"]).alias("quotas"))
    named = listed.select(F.posexplode("all").alias("i", "s")).select("i", F.col("s.source").alias("source"))
    plan = (
        targets.join(named, targets["source"].eqNullSafe(named["source"])).drop(named["source"]).join(ends, "i")
        .select("source", "source_size", "target", "words", "blocks", "quotas", _multiplier(F.col("blocks")).alias("multiplier"))
    )
    full = placed.join(plan, placed["source"].eqNullSafe(plan["source"])).drop(plan["source"])
    # Passes over the stream, and in each the blocks that the document's words fall in.
    passes = F.when((F.col("size") > 0) & (F.col("words") > 0), F.sequence(F.lit(0).cast("long"), F.floor((F.col("words") - 1) / F.col("source_size")).cast("long")))
    each = full.withColumn("turn", F.explode_outer(passes))
    at = F.col("turn") * F.col("source_size") + F.col("start")
    stop = F.least(at + F.col("size"), F.col("words"))
    spans = each.withColumn("at", at).withColumn("stop", stop)
    hit = F.when(F.col("stop") > F.col("at"), F.sequence(F.floor(F.col("at") / block_words).cast("long"), F.floor((F.col("stop") - 1) / block_words).cast("long")))
    pieces = spans.withColumn("block", F.explode_outer(hit))
    rank = F.pmod(
        F.col("block").cast("decimal(20,0)") * F.col("multiplier") + F.pmod(F.xxhash64(F.lit(seed), "source"), F.col("blocks")), F.col("blocks")
    ).cast("long")
    ended = F.aggregate(
        "quotas", F.struct(F.lit(0).cast("long").alias("sum"), F.lit(0).alias("shard")),
        lambda s, q: F.struct((s["sum"] + q).alias("sum"), (s["shard"] + F.when(s["sum"] + q <= F.col("rank"), 1).otherwise(0)).alias("shard")),
    )["shard"]
    drawn = F.col("block").isNotNull()
    return pieces.withColumn("rank", rank).select(
        "doc_id", "source", "row_hash", "bucket", "slot", "size", "source_size", "target",
        F.when(drawn, ended).alias("shard"),
        F.when(drawn, F.xxhash64(F.lit(seed), "source", "block")).alias("place"),
        F.when(drawn, F.greatest(F.col("at"), F.col("block") * block_words) - F.col("at")).alias("from_word"),
        F.when(drawn, F.least(F.col("stop"), (F.col("block") + 1) * block_words) - F.col("at")).alias("to_word"),
    )


def mixed_documents(docs: DataFrame) -> DataFrame:
    """All columns of ``docs`` for the rows of which the mix takes words, with mix_size, mix_target, mix_taken and mix_pieces.

    Rows that are equal in id, source and text share one list of pieces on each of them.
    """
    piece = F.struct("shard", "place", "from_word", "to_word")
    key = ["doc_id", "source", "row_hash"]
    taken = mix(docs).where(F.col("shard").isNotNull()).groupBy(*key).agg(
        F.first("size").alias("mix_size"), F.first("target").alias("mix_target"),
        F.sum(F.col("to_word") - F.col("from_word")).alias("mix_taken"), F.array_sort(F.collect_list(piece)).alias("mix_pieces"),
    ).select(*[F.col(c).alias(f"mix_{c}") for c in key], "mix_size", "mix_target", "mix_taken", "mix_pieces")
    own = docs.select(*[c for c in docs.columns if not c.startswith("mix_")])
    on = own["doc_id"].eqNullSafe(taken["mix_doc_id"]) & own["source"].eqNullSafe(taken["mix_source"]) & (F.xxhash64(own["text"]) == taken["mix_row_hash"])
    return own.join(taken, on).drop("mix_doc_id", "mix_source", "mix_row_hash")


def op4_source_mix(spark, sf_dir: str) -> DataFrame:
    """Words that the mix takes of every document, summed over the pieces that the shards drew."""
    pieces = mix(table(spark, sf_dir, "documents"))
    taken = F.coalesce(F.sum(F.col("to_word") - F.col("from_word")), F.lit(0)).alias("taken")
    return pieces.groupBy("doc_id", "source", "bucket", "slot", "size", "source_size", "target").agg(taken).select("doc_id", "size", "source_size", "target", "taken")


OP4_SQL = r"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size FROM documents
), p AS (
  SELECT *, coalesce(sum(size) OVER (PARTITION BY source ORDER BY md5('7:' || doc_id::VARCHAR), doc_id
    ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start FROM d
), s AS (
  SELECT source, sum(size)::BIGINT AS source_size,
    CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5.0::DOUBLE WHEN 1 THEN 2.0::DOUBLE ELSE 1.0::DOUBLE END AS weight
  FROM d GROUP BY source
), f AS (
  SELECT *, 3.0::DOUBLE * source_size AS cap,
    row_number() OVER (ORDER BY 3.0::DOUBLE * source_size / weight, source NULLS LAST) AS nth,
    (sum(source_size) OVER ())::DOUBLE AS total,
    coalesce(sum(3.0::DOUBLE * source_size) OVER (ORDER BY 3.0::DOUBLE * source_size / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS capped,
    sum(weight) OVER (ORDER BY 3.0::DOUBLE * source_size / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS open_weight
  FROM s
), l AS (
  SELECT *, min(CASE WHEN cap / weight > (total - capped) / open_weight THEN nth END) OVER () AS first_open FROM f
), t AS (
  SELECT source, source_size, CASE WHEN nth >= first_open
    THEN (SELECT (total - capped) / open_weight FROM l x WHERE x.nth = x.first_open) * weight ELSE cap END AS target
  FROM l
)
SELECT doc_id, size, source_size, target, (CASE WHEN size = 0 THEN 0 ELSE
    greatest(0, least(start + size, floor(target)::BIGINT) - start)
  + greatest(0, least(start + size, floor(target)::BIGINT - source_size) - start)
  + greatest(0, least(start + size, floor(target)::BIGINT - 2 * source_size) - start) END)::BIGINT AS taken
FROM p JOIN t ON p.source IS NOT DISTINCT FROM t.source
"""
