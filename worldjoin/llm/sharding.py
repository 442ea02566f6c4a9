"""Operator 1: two-pass external shuffle into shards, in DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from worldjoin.llm.common import body, read

SHARDS = 24
#: Payload a bucket is meant to hold while it is shuffled in memory.
BUCKET_BYTES = 32 << 20
#: Buckets of a shard at least, so that few shards still use many tasks.
LEAST_BUCKETS = 8


def shard_of(doc_id: Column, shards: int, seed: int = 0) -> tuple[Column, Column]:
    """(shard, grown shard) by highest seeded hash: doc_id and shard count alone decide, and with one more shard a row stays or moves into the new one."""
    score = lambda s: F.xxhash64(F.lit(seed), F.lit(s), doc_id)
    scores = F.array(*[score(s) for s in range(shards)])
    shard = (F.array_position(scores, F.array_max(scores)) - 1).cast("int")
    return shard, F.when(score(shards) > F.array_max(scores), F.lit(shards)).otherwise(shard)


#: Bytes that a row without carried columns takes in a bucket.
ROW_BYTES = 64


def buckets_for(docs: DataFrame, text: str, shards: int, bucket_bytes: int, carried: bool = True) -> int:
    """Buckets of each shard, from the bytes of all rows; a row whose columns do not travel counts ROW_BYTES."""
    total = (docs.agg(F.sum(F.octet_length(body(text)) + ROW_BYTES)).first()[0] if carried else docs.count() * ROW_BYTES) or 0
    return max(LEAST_BUCKETS, -(-total // (shards * bucket_bytes)))


def shuffled(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", shards: int = SHARDS, seed: int = 0, bucket_bytes: int = BUCKET_BYTES, carry: tuple[str, ...] = ()) -> DataFrame:
    """One row per input row: doc_id, size, text_crc32, law 'key', shard, slot, grown_shard, bucket, and the columns of `carry` in a struct `row`.

    Pass 1 scatters rows by seeded hash into buckets of about bucket_bytes; pass 2 brings each bucket into a
    canonical order and shuffles it (Spark's array shuffle is a seeded Fisher-Yates). Slots run from 0 in each
    shard: a bucket starts where the buckets before it end. Rows of one doc_id share a shard, being one key by the law, but not a bucket: that goes
    by id and text, so only rows equal in both meet for certain. A null doc_id is a key like any other; null text has no bytes and the checksum of the empty text.
    The permutation repeats for the same seed and table; which of two equal rows comes first has no meaning.
    """
    count = buckets_for(docs, text, shards, bucket_bytes, bool(carry))
    key = F.col(doc_id)
    shard, grown = shard_of(key, shards, seed)
    bucket = F.pmod(F.xxhash64(F.lit(seed + 1), key, body(text)), F.lit(count)).cast("int")
    place = docs.select(shard.alias("shard"), bucket.alias("bucket"))
    before = F.sum("n").over(_within_shard())
    starts = place.groupBy("shard", "bucket").agg(F.count("*").alias("n")).select("shard", "bucket", (before - F.col("n")).alias("begin"))
    item = F.struct(
        key.alias("doc_id"), (F.octet_length(body(text)) + 8).cast("long").alias("size"), F.crc32(body(text).cast("binary")).alias("crc"), grown.alias("grown"),
        *([F.struct(*carry).alias("row")] if carry else []),
    )
    scattered = docs.select(shard.alias("shard"), bucket.alias("bucket"), item.alias("item")).repartition(shards * count, "shard", "bucket")
    gathered = scattered.groupBy("shard", "bucket").agg(F.array_sort(F.collect_list("item")).alias("items")).sortWithinPartitions("shard", "bucket")
    dealt = gathered.select("shard", "bucket", F.posexplode(F.shuffle("items", seed)).alias("at", "item"))
    return dealt.join(starts, ["shard", "bucket"]).select(
        F.col("item.doc_id").alias(doc_id), F.col("item.size").alias("size"), F.col("item.crc").alias("text_crc32"), F.lit("key").alias("law"), "shard",
        (F.col("begin") + F.col("at")).alias("slot"), F.col("item.grown").alias("grown_shard"), "bucket", *(["item.row"] if carry else []),
    )


def _within_shard():
    from pyspark.sql import Window

    return Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, 0)


def write_shards(docs: DataFrame, path: str, doc_id: str = "doc_id", text: str = "text", **options) -> None:
    """Write every row, with all its columns, to path/shard=s/, one bucket a file, in slot order."""
    rows = shuffled(docs, doc_id, text, carry=tuple(f"`{c}`" for c in docs.columns), **options)
    rows.select("shard", "slot", "row").sortWithinPartitions("shard", "slot").write.mode("overwrite").partitionBy("shard").parquet(path)


def op1_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The whole rows travel through both passes; sizes and checksums are those of the texts that have arrived in their slots."""
    docs = read(spark, sf_dir, "documents")
    rows = shuffled(docs, carry=tuple(f"`{c}`" for c in docs.columns))
    arrived = F.coalesce(F.col("row.text").cast("string"), F.lit(""))
    return rows.select("doc_id", (F.octet_length(arrived) + 8).cast("long").alias("size"), F.crc32(arrived.cast("binary")).alias("text_crc32"), "law", "shard", "slot", "grown_shard", "bucket")
