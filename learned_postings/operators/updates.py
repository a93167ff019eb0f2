"""Updates of compressed lists: a mutable buffer over immutable segments, fresh reads, compaction.

An op is (list_id, key, op, seq) with op `ins` or `del`; the op of the highest seq
of a (list_id, key) holds. An update is a delete and an insert.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schemas import SEGMENTS
from ..plans.storage import stored
from . import plafit
from .codec import decode
from .listops import locate


def last_ops(ops: DataFrame) -> DataFrame:
    """(list_id, key, op): the op that holds for each key."""
    return ops.groupBy("list_id", "key").agg(F.max_by("op", "seq").alias("op"))


def updates_to_ops(updates: DataFrame) -> DataFrame:
    """(list_id, old_key, new_key, seq) -> ops, the delete before the insert."""
    both = F.array(F.struct(F.col("old_key").alias("key"), F.lit("del").alias("op"), (F.col("seq") * 2).alias("seq")), F.struct(F.col("new_key").alias("key"), F.lit("ins").alias("op"), (F.col("seq") * 2 + 1).alias("seq")))
    return updates.select("list_id", F.explode(both).alias("o")).select("list_id", "o.key", "o.op", "o.seq")


def read_merged(segments: DataFrame, ops: DataFrame) -> DataFrame:
    """(list_id, key) as of now: buffered keys come from the buffer, others from the segments."""
    held = last_ops(ops)
    old = decode(segments).select("list_id", "key").join(held.select("list_id", "key"), ["list_id", "key"], "left_anti")
    return old.unionByName(held.where("op = 'ins'").select("list_id", "key"))


def compact(segments: DataFrame, ops: DataFrame, fitter: str = "optimal", default_eps: int = 31) -> DataFrame:
    """Segments with the buffer merged in. Only segments that an op falls into are decoded and fitted anew.

    Other rows are copied; their positions move by what was inserted or deleted before
    them, which shifts a segment's corner along with its start and changes no value.
    """
    held = last_ops(ops)
    at = locate(segments, held.select("list_id", "key", F.col("op").alias("query_id"))).withColumnRenamed("at", "s").withColumnRenamed("query_id", "op")
    touched = at.select("list_id", "s").distinct()
    kept = segments.join(touched, ["list_id", "s"], "left_anti")
    hit = segments.join(touched, ["list_id", "s"], "left_semi")
    old = decode(hit).select("list_id", "key")
    eps = hit.groupBy("list_id").agg(F.max("eps").alias("eps"))
    fresh = old.join(held.select("list_id", "key"), ["list_id", "key"], "left_anti").unionByName(held.where("op = 'ins'").select("list_id", "key"))
    # The touched segment of each key bounds its group: new keys fall between untouched neighbours.
    base = locate(segments, fresh.withColumn("query_id", F.lit("x"))).withColumnRenamed("at", "s").drop("query_id", "next_key").join(eps, "list_id", "left")
    fit = plafit.FITTERS[fitter]

    def refit(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("key")
        keys = pdf["key"].to_numpy()
        e = pdf["eps"].iloc[0]
        e = default_eps if e != e else int(e)
        lim = plafit.NARROW if keys[-1] < 1 << 32 else plafit.WIDE64
        rows, at = [], int(pdf["s"].iloc[0])
        for no, (s, n, dx, dy, x_lo, y_lo) in enumerate(fit(keys, 0, e, lim)):
            k = keys[s : s + n]
            rows.append((pdf["list_id"].iloc[0], -1, no, s, n, dx, dy, x_lo, y_lo, e, int(k[0]), int(k[-1]), lim is not plafit.NARROW, (k - plafit.predict(np.arange(s, s + n), dx, dy, x_lo, y_lo)).tolist(), at))
        return pd.DataFrame(rows, columns=[*[c.split()[0] for c in SEGMENTS.split(", ")], "base"])

    new = base.groupBy("list_id", "s").applyInPandas(refit, SEGMENTS + ", base long")
    # Positions are running sums in two steps, so that no group holds a whole list: over cells of
    # 2^20 old positions, one row each, and within a cell.
    both = kept.withColumn("cell", F.shiftright("s", 20)).unionByName(new.withColumn("cell", F.shiftright("base", 20)).drop("base"), allowMissingColumns=True)
    both = stored(both, "merged")
    sums = both.groupBy("list_id", "cell").agg(F.sum("n").alias("keys"), F.count("*").alias("rows"))
    earlier = Window.partitionBy("list_id").orderBy("cell").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select("list_id", "cell", F.coalesce(F.sum("keys").over(earlier), F.lit(0)).alias("keys0"), F.coalesce(F.sum("rows").over(earlier), F.lit(0)).alias("rows0"))
    w = Window.partitionBy("list_id", "cell").orderBy("first_key")
    both = both.join(sums, ["list_id", "cell"])
    start = F.col("keys0") + F.coalesce(F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    both = both.withColumn("start", start.cast("long")).withColumn("no", (F.col("rows0") + F.row_number().over(w) - 1).cast("int"))
    both = both.withColumn("x_lo", F.col("x_lo") - F.col("s") + F.col("start")).withColumn("s", F.col("start")).withColumn("seg_no", F.col("no"))
    return both.select(*[c.split()[0] for c in SEGMENTS.split(", ")])


def compact_if_full(segments: DataFrame, ops: DataFrame, capacity: int) -> tuple[DataFrame, DataFrame]:
    """(segments, ops) after compaction if the buffer holds more than capacity keys, else as they are."""
    if last_ops(ops).count() <= capacity:
        return segments, ops
    return compact(segments, ops), ops.limit(0)
