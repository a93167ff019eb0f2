"""Reading and writing stores of segments and postings."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..schemas import SEGMENTS


def write_segments(segments: DataFrame, path: str, buckets: int = 16) -> None:
    """Folders by hash of the list, files sorted by list and position: row groups skip by first_key and last_key."""
    b = F.pmod(F.xxhash64("list_id"), F.lit(buckets)).cast("int")
    segments.withColumn("list_bucket", b).repartition("list_bucket").sortWithinPartitions("list_bucket", "list_id", "s").write.partitionBy("list_bucket").parquet(path)


def read_segments(spark: SparkSession, path: str, lists: list[str] | None = None, buckets: int = 16, lo: int | None = None, hi: int | None = None) -> DataFrame:
    """Segments of some lists and keys: folder pruning by bucket, file skipping by pushed filters."""
    s = spark.read.schema(SEGMENTS + ", list_bucket int").parquet(path)
    if lists is not None:
        own = spark.createDataFrame([(x,) for x in lists], "list_id string").select(F.pmod(F.xxhash64("list_id"), F.lit(buckets)).cast("int").alias("b")).distinct().collect()
        s = s.where(F.col("list_bucket").isin([r.b for r in own]) & F.col("list_id").isin(lists))
    if lo is not None:
        s = s.where(F.col("last_key") >= lo)
    if hi is not None:
        s = s.where(F.col("first_key") <= hi)
    return s.drop("list_bucket")


def export(postings: DataFrame, path: str, fmt: str) -> None:
    postings.write.format(fmt).option("header", True).save(path)


def load(spark: SparkSession, path: str, fmt: str) -> DataFrame:
    return spark.read.format(fmt).schema("list_id string, pos long, key long").option("header", True).load(path)
