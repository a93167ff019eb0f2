"""Gaps, list and page statistics, hardness, information bounds."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions import exprs as X
from . import plafit
from .runs import whole_shards


def before(postings: DataFrame, shard_bits: int = 20) -> DataFrame:
    """Adds `before`, the key at the position before, null at a list's first.

    Lists are taken in shards of 2^shard_bits positions, so a list of any length is
    many groups; the key that leads into a shard comes from one row a shard.
    """
    p = postings.withColumn("__shard", F.shiftright("pos", shard_bits))
    lead = p.groupBy("list_id", (F.col("__shard") + 1).alias("__shard")).agg(F.max("key").alias("__lead"))
    w = Window.partitionBy("list_id", "__shard").orderBy("pos")
    inside = p.withColumn("before", F.lag("key").over(w))
    return inside.join(lead, ["list_id", "__shard"], "left").withColumn("before", F.coalesce("before", "__lead")).drop("__shard", "__lead")


def gaps(postings: DataFrame) -> DataFrame:
    """(list_id, pos, key, gap); the first key of a list has none."""
    return before(postings).select("list_id", "pos", "key", (F.col("key") - F.col("before")).alias("gap"))


def list_stats(postings: DataFrame, universe: int | None = None) -> DataFrame:
    """n, first and last key, universe, gap mean and population variance of each list."""
    g = gaps(postings)
    u = F.lit(universe).cast("long") if universe is not None else F.max("key") + 1
    return g.groupBy("list_id").agg(F.count("*").alias("n"), F.min("key").alias("first_key"), F.max("key").alias("last_key"), u.alias("universe"), F.avg("gap").alias("gap_mean"), F.var_pop(F.col("gap").cast("double")).alias("gap_var"))


def corpus_stats(postings: DataFrame, min_n: int = 3) -> DataFrame:
    """One row: lists, keys, universe, mean and deviation over lists of gap mean and gap variance."""
    return corpus_of(list_stats(postings), min_n)


def corpus_of(lists: DataFrame, min_n: int = 3) -> DataFrame:
    """The row of corpus_stats from list_stats."""
    return lists.where(F.col("n") >= min_n).agg(
        F.count("*").alias("lists"), F.sum("n").alias("keys"), F.max("universe").alias("universe"), F.avg("gap_mean").alias("gap_mean"), F.stddev_pop("gap_mean").alias("gap_mean_sd"), F.avg("gap_var").alias("gap_var"), F.stddev_pop("gap_var").alias("gap_var_sd")
    )


def page_stats(postings: DataFrame, page_size: int = 1024) -> DataFrame:
    """Sums of the gaps inside each page of page_size keys; lead_gap leads into the page from its predecessor."""
    g = gaps(postings).withColumn("page_no", F.floor(F.col("pos") / page_size))
    inside = F.when(F.col("pos") % page_size != 0, F.col("gap"))
    return g.groupBy("list_id", "page_no").agg(
        F.count("*").alias("n"), F.min("key").alias("first_key"), F.max("key").alias("last_key"), F.max(F.when(F.col("pos") % page_size == 0, F.col("gap"))).alias("lead_gap"), F.count(inside).alias("in_n"), F.coalesce(F.sum(inside), F.lit(0)).alias("in_sum"), F.coalesce(F.sum(inside.cast("decimal(19,0)") * inside.cast("decimal(19,0)")), F.lit(0)).cast("decimal(38,0)").alias("in_sumsq")
    )


def merge_pages(pages: DataFrame, factor: int) -> DataFrame:
    """Pages of `factor` times the size from smaller ones, without the keys."""
    p = pages.withColumn("sub", F.col("page_no") % factor).withColumn("page_no", F.floor(F.col("page_no") / factor))
    lead = F.when(F.col("sub") > 0, F.col("lead_gap"))
    return p.groupBy("list_id", "page_no").agg(
        F.sum("n").alias("n"), F.min("first_key").alias("first_key"), F.max("last_key").alias("last_key"), F.max(F.when(F.col("sub") == 0, F.col("lead_gap"))).alias("lead_gap"), (F.sum("in_n") + F.count(lead)).alias("in_n"),
        (F.sum("in_sum") + F.coalesce(F.sum(lead), F.lit(0))).alias("in_sum"), (F.sum("in_sumsq") + F.coalesce(F.sum(lead.cast("decimal(19,0)") * lead.cast("decimal(19,0)")), F.lit(0))).cast("decimal(38,0)").alias("in_sumsq"),
    )


def page_variance(pages: DataFrame) -> DataFrame:
    n, s, q = F.col("in_n").cast("double"), F.col("in_sum").cast("double"), F.col("in_sumsq").cast("double")
    return pages.where("in_n > 0").select("list_id", "page_no", "n", (q / n - (s / n) * (s / n)).alias("gap_var"))


def variance_profile(pages: DataFrame) -> DataFrame:
    """Box plot of page variances of each list."""
    v = page_variance(pages)
    q = [F.percentile("gap_var", F.lit(p)).alias(a) for p, a in ((0.25, "q1"), (0.5, "median"), (0.75, "q3"))]
    return v.groupBy("list_id").agg(F.count("*").alias("pages"), F.min("gap_var").alias("least"), *q, F.max("gap_var").alias("most"))


def segment_counts(postings: DataFrame, eps: list[int], fitter: str = "optimal") -> DataFrame:
    """(list_id, eps, n, segments) of whole lists at fixed bounds; shards of 2^20 keys are fitted apart.

    One shuffle and one pass of Python take all bounds; short lists share batches.
    """
    fit = plafit.FITTERS[fitter]

    def work(t: pa.Table) -> pa.RecordBatch:
        # Most lists of a text have a key or two: a list costs no table of its own, and one key no fit.
        name, shard, keys = t.column("list_id").combine_chunks().dictionary_encode(), t.column("shard").to_numpy(), t.column("key").to_numpy()
        code = name.indices.to_numpy()
        start = np.flatnonzero(np.append(True, (code[1:] != code[:-1]) | (shard[1:] != shard[:-1])))
        end = np.append(start[1:], len(keys))
        made = np.ones((len(start), len(eps)), np.int64)
        for i in np.flatnonzero(end - start > 1).tolist():
            k = keys[start[i] : end[i]]
            lim = plafit.NARROW if k[-1] < 1 << 32 else plafit.WIDE64
            made[i] = [len(fit(k, 0, e, lim)) for e in eps]
        each = np.repeat(start, len(eps))
        return pa.RecordBatch.from_arrays([name.dictionary.take(pa.array(code[each])).cast(pa.string()), pa.array(np.tile(np.array(eps, np.int64), len(start))), pa.array(np.repeat(end - start, len(eps))), pa.array(made.ravel())], names=["list_id", "eps", "n", "segments"])

    p = postings.select("list_id", "key", F.shiftright("pos", 20).alias("shard"))
    parts = int(postings.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    made = p.repartition(parts, "list_id", "shard").sortWithinPartitions("list_id", "shard", "key").mapInArrow(whole_shards(work, 1 << 14), "list_id string, eps long, n long, segments long")
    return made.groupBy("list_id", "eps").agg(F.sum("n").alias("n"), F.sum("segments").alias("segments"))


def hardness(postings: DataFrame, eps: list[int] = (31, 63, 127)) -> DataFrame:
    """Segments H and keys a segment V of the corpus at each bound."""
    return hardness_of(segment_counts(postings, list(eps)))


def hardness_of(counts: DataFrame) -> DataFrame:
    """The rows of hardness from segment_counts."""
    return counts.groupBy("eps").agg(F.sum("segments").alias("h"), F.sum("n").alias("n")).select("eps", "h", (F.col("n") / F.col("h")).alias("v"))


@F.pandas_udf(T.DoubleType())
def itlb_exact(universe: pd.Series, n: pd.Series) -> pd.Series:
    """log2 of the number of n-subsets of the universe, by log-gamma."""
    g = math.lgamma
    return pd.Series([(g(u + 1) - g(k + 1) - g(u - k + 1)) / math.log(2) for u, k in zip(universe, n)])


def itlb(stats: DataFrame) -> DataFrame:
    """Exact and approximate least bits of each list."""
    return stats.select("list_id", "n", "universe", itlb_exact(F.col("universe").cast("double"), F.col("n").cast("double")).alias("exact_bits"), X.itlb_bits("universe", "n").alias("approx_bits"))


def fit_constant(samples: DataFrame, thresholds: list[float]) -> DataFrame:
    """Least-squares C of segments = C n var / eps^2 over samples (n, gap_var, eps, segments) with deviation/eps below each threshold, and R^2."""
    t = samples.sparkSession.createDataFrame([(float(x),) for x in thresholds], "threshold double")
    s = samples.where("gap_var > 0").withColumn("x", F.col("n") * F.col("gap_var") / (F.col("eps") * F.col("eps"))).withColumn("y", F.col("segments").cast("double")).withColumn("ratio", F.sqrt("gap_var") / F.col("eps"))
    s = s.crossJoin(F.broadcast(t)).where(F.col("ratio") <= F.col("threshold"))
    a = s.groupBy("threshold").agg(F.count("*").alias("samples"), F.try_divide(F.sum(F.col("x") * F.col("y")), F.sum(F.col("x") * F.col("x"))).alias("c"), F.sum("y").alias("sy"), F.sum(F.col("y") * F.col("y")).alias("syy"), F.sum(F.col("x") * F.col("y")).alias("sxy"), F.sum(F.col("x") * F.col("x")).alias("sxx"))
    sse = F.col("syy") - 2 * F.col("c") * F.col("sxy") + F.col("c") * F.col("c") * F.col("sxx")
    return a.select("threshold", "samples", "c", (1 - F.try_divide(sse, F.col("syy") - F.col("sy") * F.col("sy") / F.col("samples"))).alias("r2"))
