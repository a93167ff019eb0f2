"""Unsorted sequences: locally sorted blocks, compressed as lists, with what restores the order."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .codec import Options, compress, decode, size_bits


def compress_unsorted(seq: DataFrame, block: int = 1024, o: Options = Options()) -> tuple[DataFrame, DataFrame]:
    """(list_id, pos, value) -> compressed distinct values of each block, and order rows (list_id, block, ranks).

    ranks[i] is the place among the block's distinct values of the i-th value; values may be negative: the block's least is kept apart.
    """
    b = seq.withColumn("block", F.floor(F.col("pos") / block))
    least = F.min("value").over(Window.partitionBy("list_id", "block"))
    b = b.withColumn("least", least).withColumn("rank", F.dense_rank().over(Window.partitionBy("list_id", "block").orderBy("value")) - 1)
    name = F.concat_ws("/", "list_id", F.col("block").cast("string"))
    values = b.select(name.alias("list_id"), F.col("rank").cast("long").alias("pos"), (F.col("value") - F.col("least")).alias("key")).distinct()
    order = b.groupBy("list_id", "block").agg(F.transform(F.array_sort(F.collect_list(F.struct("pos", "rank"))), lambda x: x["rank"]).alias("ranks"), F.first("least").alias("least"))
    return compress(values, o), order


def decode_unsorted(compressed: DataFrame, order: DataFrame, block: int = 1024) -> DataFrame:
    """(list_id, pos, value), as it was."""
    name = F.concat_ws("/", "list_id", F.col("block").cast("string"))
    o = order.select(name.alias("name"), "list_id", "block", "least", F.posexplode("ranks").alias("i", "rank"))
    v = decode(compressed).select(F.col("list_id").alias("name"), F.col("pos").alias("rank"), "key")
    return o.join(v, ["name", "rank"]).select("list_id", (F.col("block") * block + F.col("i")).alias("pos"), (F.col("key") + F.col("least")).alias("value"))


def unsorted_bits(compressed: DataFrame, order: DataFrame, block: int = 1024, o: Options = Options()) -> DataFrame:
    """One row: keys, bits of the values, bits of the order at log2(block) a value."""
    v = size_bits(compressed, o).agg(F.sum("bits").alias("value_bits"))
    w = max(1, (block - 1).bit_length())
    return order.agg(F.sum(F.size("ranks")).alias("n"), F.sum(F.size("ranks") * w).alias("order_bits")).crossJoin(F.broadcast(v))
