"""Sharding by a two-pass external shuffle.

Pass one scatters the records with a seeded hash into buckets that fit in memory; pass
two permutes each bucket (Spark's shuffle() draws a Fisher-Yates permutation) and writes
it behind the buckets before it. The place g in the permuted whole gives shard g mod n
and slot g div n, so that shards differ by one record at most (law `rows`).

A record is known by its place in the read, so docs must be a plain read of a table;
copies of one record, however many, spread over all buckets. Bucket offsets are prefix
sums of counts in two levels, by groups of buckets.

Defined results: null text counts no bytes; null or repeated ids are records like any
other; an empty table gives an empty table; other columns pass through unread.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from edgeveil.llm.common import numbered, table

SHARDS, SEED, BUCKET_BYTES = 16, 2024, 8 << 20
GROUP = 1024
#: Shuffle partitions, each with many buckets where there are more of these.
MOST_PARTITIONS = 20_000


def offsets(counts: DataFrame) -> DataFrame:
    """counts(bucket, n) -> (bucket, before): records in the buckets ahead."""
    ahead = Window.partitionBy("grp").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    c = counts.withColumn("grp", F.floor(F.col("bucket") / GROUP))
    groups = c.groupBy("grp").agg(F.sum("n").alias("n"))
    over = Window.orderBy("grp").rowsBetween(Window.unboundedPreceding, -1)
    groups = groups.select("grp", F.coalesce(F.sum("n").over(over), F.lit(0)).alias("base"))
    c = c.join(groups, "grp")
    return c.select("bucket", (F.col("base") + F.coalesce(F.sum("n").over(ahead), F.lit(0))).alias("before"))


def shard(docs: DataFrame, shards: int = SHARDS, seed: int = SEED, bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
    """docs with its place: all columns inside `rec`, and shard int, slot long."""
    total = docs.agg(F.sum(F.coalesce(F.octet_length("text"), F.lit(0)) + 64)).first()[0] or 0
    n = max(1, -(-total // bucket_bytes))
    rows = numbered(docs).withColumn("h", F.xxhash64(F.lit(seed), "rid")).withColumn("bucket", F.pmod("h", F.lit(n)))
    # the same expression over the same read, without the records
    placed = docs.select(F.monotonically_increasing_id().alias("rid")).select(F.pmod(F.xxhash64(F.lit(seed), "rid"), F.lit(n)).alias("bucket"))
    before = offsets(placed.groupBy("bucket").agg(F.count("*").alias("n")))
    by_hash = lambda a, b: F.when(a["h"] < b["h"], -1).when(a["h"] > b["h"], 1).otherwise(0)
    full = rows.repartition(min(n, MOST_PARTITIONS), "bucket").groupBy("bucket").agg(F.collect_list(F.struct("h", "rec")).alias("all"))
    full = full.select("bucket", F.array_sort("all", by_hash).alias("all")).sortWithinPartitions("bucket")
    full = full.select("bucket", F.shuffle("all", seed).alias("all")).join(before, "bucket")
    out = full.select("before", F.posexplode("all").alias("at", "one"))
    place = F.col("before") + F.col("at")
    return out.select("one.rec", F.pmod(place, F.lit(shards)).cast("int").alias("shard"), F.floor(place / shards).cast("long").alias("slot"))


def write_shards(docs: DataFrame, path: str, **options) -> None:
    """Writes the shards as folders shard=k, records of a file in slot order within their bucket."""
    shard(docs, **options).select("rec.*", "shard", "slot").write.partitionBy("shard").parquet(path)


def op2_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = shard(table(spark, sf_dir, "documents").select("doc_id", "text"))
    text = F.coalesce("rec.text", F.lit(""))
    return placed.select(
        "rec.doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text).alias("text_crc32"),
        F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"),
    )
