"""Sharding by rendezvous hashing of stable record keys, in DataFrame operations only.

Every shard draws a number from the key and its own number; the record goes to the shard with the highest weighted draw. A
new shard only takes what it wins, so no record moves between old shards.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Fixed number of slot buckets of a shard: a slot is a rank inside a bucket plus what earlier buckets hold.
BUCKETS = 1024


def draw(key: Column, shard: int) -> Column:
    """A number in (0, 1) from a key and a shard: 52 bits of an MD5."""
    bits = F.conv(F.substring(F.md5(F.concat(key, F.lit(f"/{shard}")).cast("binary")), 1, 13), 16, 10).cast("double")
    return (bits + 0.5) / F.lit(float(1 << 52))


def winner(key: Column, weights: list[float]) -> Column:
    """Shard with the highest weight / -ln(draw); the smallest of equal ones."""
    scores = [F.struct((F.lit(float(w)) / -F.ln(draw(key, k))).alias("s"), F.lit(-k).alias("k")) for k, w in enumerate(weights) if w > 0]
    if not scores:
        raise ValueError("at least one shard needs a weight")
    return -(F.greatest(*scores) if len(scores) > 1 else scores[0])["k"]


def shard_records(docs: DataFrame, weights: list[float], grown: list[float] | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per record: id, size, text_crc32, law, shard, slot, grown_shard.

    The key is the id as text (null: the word null). size is the UTF-8 bytes of the text plus one; null text has none.
    Slots count from 0 in each shard without gaps, by bucket of the key, id, checksum and size; rows that repeat all of
    these share one bucket. grown_shard is the shard under the weights ``grown`` (null without them).
    """
    key = F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))
    text = F.coalesce(F.col(text_col), F.lit(""))
    named = docs.select(F.col(id_col).alias("doc_id"), (F.octet_length(text).cast("long") + 1).alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"))
    # The copies of a repeated id are spread by their checksum.
    spread = F.conv(F.substring(F.md5(F.concat(F.lit("slot/"), key, F.lit("/"), F.col("text_crc32").cast("string")).cast("binary")), 1, 8), 16, 10).cast("long")
    placed = named.select("*", winner(key, weights).cast("int").alias("shard"), (winner(key, grown).cast("int") if grown else F.lit(None).cast("int")).alias("grown_shard"), (spread % BUCKETS).cast("int").alias("bucket"))
    counts = placed.groupBy(F.col("shard").alias("s"), F.col("bucket").alias("b")).agg(F.count(F.lit(1)).alias("n"))
    before = Window.partitionBy("s").orderBy("b").rowsBetween(Window.unboundedPreceding, -1)
    # At most shards x BUCKETS rows: a fixed bound, so the broadcast does not grow with the data.
    base = counts.select("s", "b", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    rank = F.row_number().over(Window.partitionBy("shard", "bucket").orderBy("doc_id", "text_crc32", "size"))
    ranked = placed.withColumn("rank", rank)
    joined = ranked.join(F.broadcast(base), (F.col("shard") == F.col("s")) & (F.col("bucket") == F.col("b")))
    return joined.select(
        F.col("doc_id").alias(id_col), "size", "text_crc32", F.lit("key").alias("law"), "shard", (F.col("base") + F.col("rank") - 1).cast("long").alias("slot"), "grown_shard"
    )
