"""Space, accuracy and dominance measures in long form: (codec, corpus, metric, value)."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def row(codec: str, corpus: str, metric: str, df: DataFrame, value) -> DataFrame:
    return df.select(F.lit(codec).alias("codec"), F.lit(corpus).alias("corpus"), F.lit(metric).alias("metric"), value.cast("double").alias("value"))


def bits_per_int(sizes: DataFrame, codec: str, corpus: str) -> DataFrame:
    """From (list_id, n, bits)."""
    a = sizes.agg(F.sum("bits").alias("b"), F.sum("n").alias("n"))
    return row(codec, corpus, "bits_per_int", a, F.col("b") / F.col("n"))


def bits_per_int_of(sizes: DataFrame, codecs, corpus: str) -> DataFrame:
    """From (list_id, n, a column of bits for each codec)."""
    a = sizes.agg(F.sum("n").alias("n"), *[F.sum(c).alias(c) for c in codecs])
    each = F.explode(F.array(*[F.struct(F.lit(c).alias("codec"), (F.col(c) / F.col("n")).alias("value")) for c in codecs])).alias("x")
    return a.select(each).select("x.codec", F.lit(corpus).alias("corpus"), F.lit("bits_per_int").alias("metric"), "x.value")


def fit_summary(segments: DataFrame) -> DataFrame:
    """Keys, segments, keys a segment, largest residual."""
    top = F.array_max(F.transform("residuals", F.abs))
    return segments.agg(F.sum("n").alias("n"), F.count("*").alias("segments"), F.avg("n").alias("keys_per_segment"), F.max(top).alias("max_residual"), F.max(F.coalesce(top, F.lit(0)) - F.col("eps")).alias("worst_excess"))


def itlb_gap(results: DataFrame, bound: DataFrame) -> DataFrame:
    """results (codec, corpus, bits_per_int rows) over the bound (corpus, itlb_per_int)."""
    return results.where("metric = 'bits_per_int'").join(bound, "corpus").select("codec", "corpus", F.lit("over_itlb").alias("metric"), (F.col("value") - F.col("itlb_per_int")).alias("value"))


def ratio(results: DataFrame, a: str, b: str) -> DataFrame:
    x = results.where(F.col("codec") == a).select("corpus", "metric", F.col("value").alias("x"))
    y = results.where(F.col("codec") == b).select("corpus", "metric", F.col("value").alias("y"))
    return x.join(y, ["corpus", "metric"]).select("corpus", "metric", (F.col("x") / F.col("y")).alias("ratio"))


def pareto(points: DataFrame) -> DataFrame:
    """Points (codec, space, time) that none other beats in both; a summary table, at most 100,000 points."""
    if points.count() > 100_000:
        raise ValueError("pareto takes a summary of codecs, not a data set")
    a, b = points.alias("a"), points.alias("b")
    beats = (F.col("b.space") <= F.col("a.space")) & (F.col("b.time") <= F.col("a.time")) & ((F.col("b.space") < F.col("a.space")) | (F.col("b.time") < F.col("a.time")))
    return a.join(F.broadcast(b), beats, "left_anti")


def lossless(raw: DataFrame, decoded: DataFrame) -> DataFrame:
    """One row: keys missing from and added to the decoded lists."""
    cols = ["list_id", "pos", "key"]
    both = raw.select(*cols).withColumn("d", F.lit(1)).unionByName(decoded.select(*cols).withColumn("d", F.lit(-1)))
    left = both.groupBy(*cols).agg(F.sum("d").alias("d"))
    return left.agg(F.coalesce(F.sum(F.when(F.col("d") > 0, F.col("d"))), F.lit(0)).alias("missing"), F.coalesce(F.sum(F.when(F.col("d") < 0, -F.col("d"))), F.lit(0)).alias("added"))


def by_arity(results: DataFrame) -> DataFrame:
    """(codec, arity, ms) -> unweighted mean over arities."""
    return results.groupBy("codec").agg(F.avg("ms").alias("mean_ms"))


def speedup(results: DataFrame, own: list[str]) -> DataFrame:
    """(codec, corpus, ms): best of the others over best of one's own, by corpus."""
    mine = F.col("codec").isin(own)
    return results.groupBy("corpus").agg((F.min(F.when(~mine, F.col("ms"))) / F.min(F.when(mine, F.col("ms")))).alias("speedup"))


def best_of(results: DataFrame) -> DataFrame:
    return results.withColumn("rank", F.rank().over(Window.partitionBy("corpus", "metric").orderBy("value"))).where("rank = 1").drop("rank")


def timed(df: DataFrame, repeats: int = 5) -> float:
    """Mean seconds of a full run into the noop sink."""
    t = time.perf_counter()
    for _ in range(repeats):
        df.write.format("noop").mode("overwrite").save()
    return (time.perf_counter() - t) / repeats
