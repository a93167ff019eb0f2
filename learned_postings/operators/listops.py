"""Operators on compressed lists: random access, next-greater-or-equal, intersection, union.

They take segments in array layout, or the blocks of any codec as a Store. Segment
descriptors narrow first; payloads are read only of the segments that can hold an
answer, each once, whatever the number of questions that fall into it.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import exprs as X
from ..plans.storage import stored
from .codec import decode

#: Most asked segments, counted, that are sent to every task (some dozen bytes each).
BROADCAST_SEGMENTS = 200_000


@dataclass(frozen=True)
class Store:
    """Compressed lists as rows with list_id, s, n, first_key, last_key, and how rows become (list_id, s, pos, key).

    first_key may be any key above the last of the segment before.
    """

    frame: DataFrame
    keys: Callable[[DataFrame], DataFrame]


def _segment_keys(rows: DataFrame) -> DataFrame:
    x = rows.select("list_id", "s", "dx", "dy", "x_lo", "y_lo", F.posexplode("residuals").alias("i", "r"))
    at = F.col("s") + F.col("i")
    return x.select("list_id", "s", at.alias("pos"), (X.predict(at, "dx", "dy", "x_lo", "y_lo") + F.col("r")).alias("key"))


def as_store(lists: DataFrame | Store) -> Store:
    return lists if isinstance(lists, Store) else Store(lists, _segment_keys)


def keys_of(lists: DataFrame | Store, asked: DataFrame, written: bool = False) -> DataFrame:
    """(list_id, s, pos, key) of the asked (list_id, s), each segment read once.

    A counted, small table of asked segments goes to the data; a large one meets it in a
    shuffle. written says that asked comes from a written table.
    """
    store = as_store(lists)
    asked = asked.distinct() if written else stored(asked.distinct(), "asked")
    few = asked.count() <= BROADCAST_SEGMENTS
    return store.keys(store.frame.join(F.broadcast(asked) if few else asked, ["list_id", "s"], "left_semi"))


def _descriptors(lists: DataFrame | Store) -> DataFrame:
    return as_store(lists).frame.select("list_id", "s", "n", "first_key", "last_key")


def random_access(segments: DataFrame | Store, probes: DataFrame) -> DataFrame:
    """(query_id, list_id, pos, key) of probes (query_id, list_id, pos); probes past a list's end have no row.

    Descriptors and probes meet in cells of positions; only segments with a probe are read.
    """
    cells = F.sequence(F.shiftright("s", 12), F.shiftright(F.col("s") + F.col("n") - 1, 12))
    d = _descriptors(segments).withColumn("cell", F.explode(cells))
    p = probes.withColumn("cell", F.shiftright("pos", 12))
    hit = p.join(d, ["list_id", "cell"]).where((F.col("pos") >= F.col("s")) & (F.col("pos") < F.col("s") + F.col("n")))
    hit = stored(hit.select("query_id", "list_id", "pos", "s"), "probes")
    if not isinstance(segments, Store):
        # One residual of an array is read in place.
        asked = hit.groupBy("list_id", "s").agg(F.count("*").alias("probes"))
        few = asked.count() <= BROADCAST_SEGMENTS
        rows = segments.join(F.broadcast(asked) if few else asked, ["list_id", "s"]).select("list_id", "s", "dx", "dy", "x_lo", "y_lo", "residuals")
        value = X.predict("pos", "dx", "dy", "x_lo", "y_lo") + F.element_at("residuals", (F.col("pos") - F.col("s") + 1).cast("int"))
        return hit.join(rows, ["list_id", "s"]).select("query_id", "list_id", "pos", value.alias("key"))
    return hit.join(keys_of(segments, hit.select("list_id", "s"), written=True).drop("s"), ["list_id", "pos"]).select("query_id", "list_id", "pos", "key")


def with_next(segments: DataFrame) -> DataFrame:
    """Adds next_key, the first key of the list's next segment, by an equi-join on where that segment starts."""
    n = segments.select("list_id", F.col("s").alias("__at"), F.col("first_key").alias("next_key"))
    return segments.withColumn("__at", F.col("s") + F.col("n")).join(n, ["list_id", "__at"], "left").drop("__at")


def descriptor_index(segments: DataFrame | Store) -> tuple[DataFrame, DataFrame]:
    """Where a key is to be looked for, without residuals: (segments by cell, ranges of lists), both written.

    A list's key range is cut into cells, one for sixteen segments, so however its
    keys lie a list has no more rows than segments and cells together, and a long
    list is many groups.
    """
    d = stored(_descriptors(segments), "descriptors")
    ends = d.groupBy("list_id").agg(F.min("first_key").alias("lo"), F.max("last_key").alias("hi"), F.ceil(F.count("*") / 16).alias("cells"))
    ends = stored(ends.select("list_id", "lo", "hi", (F.call_function("div", F.col("hi") - F.col("lo"), F.col("cells")) + 1).alias("width")), "ranges")
    seg = with_next(d).join(ends, "list_id").withColumn("end", F.coalesce("next_key", F.col("hi") + 1))
    cells = F.explode(F.sequence(_cell(F.col("first_key")), _cell(F.col("end") - 1))).alias("cell")
    return stored(seg.select("list_id", F.col("s").alias("at"), "n", "first_key", "last_key", "end", "next_key", cells), "cells"), ends


def _cell(k: Column) -> Column:
    return F.call_function("div", k - F.col("lo"), F.col("width"))


def _located(segments: DataFrame | Store, candidates: DataFrame, index: tuple[DataFrame, DataFrame] | None) -> DataFrame:
    seg, ends = index or descriptor_index(segments)
    c = candidates.join(ends, "list_id", "left").withColumn("k", F.least(F.greatest("key", "lo"), "hi"))
    c = c.select("query_id", "list_id", "key", "k", _cell(F.col("k")).alias("cell")).alias("c")
    g = seg.alias("g")
    inside = (F.col("c.list_id") == F.col("g.list_id")) & (F.col("c.cell") == F.col("g.cell")) & (F.col("g.first_key") <= F.col("c.k")) & (F.col("c.k") < F.col("g.end"))
    return c.join(g, inside, "left").select("c.query_id", "c.list_id", "c.key", F.coalesce("g.at", F.lit(0).cast("long")).alias("at"), "g.next_key", "g.n", "g.last_key")


def locate(segments: DataFrame | Store, candidates: DataFrame, index: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """Each candidate (query_id, list_id, key) with `at`, the first position of the last segment that begins at or below it, and next_key.

    An as-of join as an equi-join on cells. A candidate below all keys gets the
    first segment, one of an unknown list position 0.
    """
    return _located(segments, candidates, index).drop("n", "last_key")


def next_geq(segments: DataFrame | Store, candidates: DataFrame, metrics: bool = False, index: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """(query_id, list_id, candidate, key): the least key of the list at or above the candidate, null past its end.

    Candidates gather at the segment they fall into, which is read once; keys and
    candidates are sorted together and each candidate takes the key before it in
    falling order. Beyond the segment's last key, the first key of the next is the answer.
    """
    at = stored(_located(segments, candidates, index), "located")
    inside = F.col("key") <= F.col("last_key")
    keys = keys_of(segments, at.where(inside).select("list_id", F.col("at").alias("s")), written=True)
    k = keys.select("list_id", "s", F.col("key").alias("v"), F.col("key").alias("own"), F.lit(None).cast("long").alias("next_key"), F.lit(0).alias("asked"))
    qtype = dict(candidates.dtypes)["query_id"]
    c = at.select("list_id", F.col("at").alias("s"), F.col("key").alias("v"), F.lit(None).cast("long").alias("own"), "next_key", F.lit(1).alias("asked"), "query_id", F.when(inside, F.col("n")).otherwise(0).alias("keys_decoded"))
    both = k.withColumn("query_id", F.lit(None).cast(qtype)).withColumn("keys_decoded", F.lit(0)).unionByName(c)
    w = Window.partitionBy("list_id", "s").orderBy(F.desc("v"), "asked").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = both.withColumn("least", F.last("own", ignorenulls=True).over(w)).where("asked = 1")
    out = out.select("query_id", "list_id", F.col("v").alias("candidate"), F.coalesce("least", "next_key").alias("key"), "keys_decoded")
    return out if metrics else out.drop("keys_decoded")


def overlapping(pairs: DataFrame, index: tuple[DataFrame, DataFrame]) -> DataFrame:
    """(query_id, a, sa, b, sb): segments of lists a and b of pairs (query_id, a, b) whose key ranges meet, from descriptors only.

    A segment of a is looked up in the cells of b that it covers. Segments of a list do
    not overlap, so these are no more than a's segments and b's cells together.
    """
    seg, ends = index
    one = seg.select("list_id", "at", "first_key", "last_key").distinct()
    x = pairs.join(one.select(F.col("list_id").alias("a"), F.col("at").alias("sa"), F.col("first_key").alias("fa"), F.col("last_key").alias("la")), "a")
    x = x.join(ends.withColumnRenamed("list_id", "b"), "b").where("fa <= hi and la >= lo")
    x = x.withColumn("cell", F.explode(F.sequence(_cell(F.greatest("fa", "lo")), _cell(F.least("la", "hi")))))
    y = seg.select(F.col("list_id").alias("b"), F.col("at").alias("sb"), F.col("first_key").alias("fb"), F.col("last_key").alias("lb"), "cell")
    return x.join(y, ["b", "cell"]).where("fa <= lb and fb <= la").select("query_id", "a", "sa", "b", "sb").distinct()


def window_merge(a: np.ndarray, b: np.ndarray, w: int = 16) -> np.ndarray:
    """Common keys of two sorted arrays by windows of w keys: all pairs of two windows are compared, then the one with the smaller end slides."""
    out, i, j = [], 0, 0
    while i < len(a) and j < len(b):
        x, y = a[i : i + w], b[j : j + w]
        out.append(x[(x[:, None] == y).any(axis=1)])
        if x[-1] <= y[-1]:
            i += w
        if y[-1] <= x[-1]:
            j += w
    return np.concatenate(out) if out else a[:0]


def _keys_of(segments: DataFrame | Store, asked: DataFrame) -> DataFrame:
    """(query_id, key) of the asked (query_id, list_id[, s]) segments; a segment that several queries ask for is read once."""
    on = [c for c in ("list_id", "s") if c in asked.columns]
    store = as_store(segments)
    if on == ["list_id"]:
        lists = asked.select("list_id").distinct()
        keys = store.keys(store.frame.join(lists, "list_id", "left_semi"))
    else:
        keys = keys_of(store, asked.select(*on))
    return asked.select("query_id", *on).distinct().join(keys, on).select("query_id", "key")


def intersect(segments: DataFrame | Store, pairs: DataFrame, impl: str = "join", index: tuple[DataFrame, DataFrame] | None = None) -> DataFrame:
    """(query_id, key) common to lists a and b of pairs (query_id, a, b). impl: join, window, nextgeq, count."""
    a = pairs.select("query_id", F.col("a").alias("list_id"))
    b = pairs.select("query_id", F.col("b").alias("list_id"))
    if impl == "nextgeq":
        c = _keys_of(segments, a).join(b, "query_id")
        return next_geq(segments, c, index=index).where("candidate = key").select("query_id", "key").distinct()
    if impl == "join":
        meet = stored(overlapping(pairs, index or descriptor_index(segments)), "overlaps")
        ka = _keys_of(segments, meet.select("query_id", F.col("a").alias("list_id"), F.col("sa").alias("s")))
        kb = _keys_of(segments, meet.select("query_id", F.col("b").alias("list_id"), F.col("sb").alias("s")))
        return ka.join(kb, ["query_id", "key"]).select("query_id", "key").distinct()
    ka, kb = _keys_of(segments, a), _keys_of(segments, b)
    if impl == "count":
        both = ka.withColumn("side", F.lit(0)).unionByName(kb.withColumn("side", F.lit(1)))
        return both.groupBy("query_id", "key").agg(F.count_distinct("side").alias("c")).where("c = 2").select("query_id", "key")
    if impl == "window":

        def run(x: pd.DataFrame, y: pd.DataFrame) -> pd.DataFrame:
            k = window_merge(np.sort(x["key"].unique()), np.sort(y["other"].unique()))
            return pd.DataFrame({"query_id": x["query_id"].iloc[0] if len(x) else y["query"].iloc[0], "key": k})

        # Ranges of keys bound a group, however long the lists are.
        ka = ka.select("query_id", "key", F.shiftright("key", 20).alias("cell"))
        kb = kb.select(F.col("query_id").alias("query"), F.col("key").alias("other"), F.shiftright("key", 20).alias("cell_b"))
        return ka.groupBy("query_id", "cell").cogroup(kb.groupBy("query", "cell_b")).applyInPandas(run, "query_id long, key long")
    raise ValueError(impl)


def _ordered(segments: DataFrame | Store, workload: DataFrame) -> DataFrame:
    """Workload with the rank of each term by list length within its query."""
    n = _descriptors(segments).groupBy("list_id").agg(F.sum("n").alias("len"))
    w = workload.select("query_id", "list_id").distinct()
    w = w.withColumn("terms", F.count("*").over(Window.partitionBy("query_id"))).join(n, "list_id")
    return w.withColumn("rank", F.row_number().over(Window.partitionBy("query_id").orderBy("len", "list_id")))


def intersect_by_count(segments: DataFrame | Store, terms: DataFrame) -> DataFrame:
    """(query_id, key) that all lists of a query hold, in one pass: terms (query_id, list_id, terms) with the number of terms.

    Only segments whose keys lie in the range that all lists of the query have in common are read.
    """
    d = _descriptors(segments)
    ends = d.groupBy("list_id").agg(F.min("first_key").alias("lo"), F.max("last_key").alias("hi"))
    common = terms.join(ends, "list_id").groupBy("query_id").agg(F.max("lo").alias("lo"), F.min("hi").alias("hi"), F.count("*").alias("held"), F.max("terms").alias("terms")).where("held = terms and lo <= hi")
    asked = terms.select("query_id", "list_id").join(common, "query_id").join(d, "list_id").where("first_key <= hi and last_key >= lo")
    asked = stored(asked.select("query_id", "list_id", "s", F.col("terms").cast("int").alias("terms")), "asked")
    keys = keys_of(segments, asked.select("list_id", "s"), written=True)
    # Lists hold a key once, so the rows of a key are the lists that hold it.
    both = asked.join(keys, ["list_id", "s"]).groupBy("query_id", "key").agg(F.count("*").alias("held"), F.first("terms").alias("terms"))
    return both.where("held = terms").select("query_id", "key")


def intersect_many(segments: DataFrame | Store, workload: DataFrame, window_passes: int = 1, impl: str = "join", probe_from: float = 64.0) -> DataFrame:
    """(query_id, key) of every query of workload (query_id, list_id).

    join: one or two merged passes over the smallest lists, then probes; the loop builds
    one stage a rank, and nothing but the highest rank reaches the driver. auto: queries
    whose lists together are less than probe_from times their shortest are counted in
    one pass, which reads each key once; probes, which read a segment for each survivor,
    are left for the others.
    """
    t = _ordered(segments, workload)
    if impl == "auto":
        w = Window.partitionBy("query_id")
        t = t.withColumn("probe", F.sum("len").over(w) >= probe_from * F.min("len").over(w)).withColumn("held", F.count("*").over(w))
        t = stored(t.where("held = terms"), "terms")
        counted = intersect_by_count(segments, t.where("not probe"))
        if t.where("probe").isEmpty():
            return counted
        return counted.unionByName(intersect_many(segments, t.where("probe").select("query_id", "list_id"), window_passes))
    t = stored(t, "terms")
    top = t.agg(F.max("rank")).first()[0] or 0
    at = lambda r: t.where(F.col("rank") == r)
    have = t.groupBy("query_id").agg(F.max("rank").alias("have"), F.max("terms").alias("terms"))
    # A term without a list empties its query.
    whole = have.where("have = terms").select("query_id", "terms")
    index = descriptor_index(segments) if top > window_passes + 1 or impl == "join" and top > 1 else None
    alive = _keys_of(segments, at(1).select("query_id", "list_id"))
    for r in range(2, top + 1):
        ask = at(r).select("query_id", "list_id")
        done = alive.join(ask.select("query_id"), "query_id", "left_anti")
        cand = alive.join(ask, "query_id")
        if r == 2 and impl == "join":
            pairs = at(1).select("query_id", F.col("list_id").alias("a")).join(at(2).select("query_id", F.col("list_id").alias("b")), "query_id")
            kept = intersect(segments, pairs, index=index)
        elif r - 1 <= window_passes:
            kept = cand.select("query_id", "key").join(_keys_of(segments, ask), ["query_id", "key"], "left_semi")
        else:
            kept = next_geq(segments, cand, index=index).where("candidate = key").select("query_id", "key")
        # Survivors feed two branches of the next stage: written once, not computed twice at every rank.
        alive = done.unionByName(kept) if r == top else stored(done.unionByName(kept), "survivors")
    return alive.join(whole, "query_id").select("query_id", "key")


def union_many(segments: DataFrame | Store, workload: DataFrame, impl: str = "merge", range_bits: int = 16) -> DataFrame:
    """(query_id, key) of the union of each query's lists. merge: sorted ranges of keys, equal predecessors dropped."""
    keys = _keys_of(segments, workload.select("query_id", "list_id").distinct())
    if impl == "distinct":
        return keys.distinct()
    if impl == "merge":
        w = Window.partitionBy("query_id", F.shiftright("key", range_bits)).orderBy("key")
        return keys.withColumn("before", F.lag("key").over(w)).where("before is null or before <> key").select("query_id", "key")
    if impl == "arrow":

        def run(x: pd.DataFrame) -> pd.DataFrame:
            return pd.DataFrame({"query_id": x["query_id"].iloc[0], "key": np.unique(x["key"].to_numpy())})

        return keys.groupBy("query_id", F.shiftright("key", range_bits).alias("cell")).applyInPandas(lambda x: run(x), "query_id long, key long")
    raise ValueError(impl)


def hot_lists(segments: DataFrame, workload: DataFrame, top_k: int) -> DataFrame:
    """Decoded postings of the top_k lists that a workload asks for most, written once: a buffer for repeated queries."""
    freq = workload.groupBy("list_id").agg(F.count("*").alias("asked")).orderBy(F.desc("asked"), "list_id").limit(top_k)
    return stored(decode(segments.join(F.broadcast(freq.select("list_id")), "list_id")), "hot")


def relayout(segments: DataFrame, lane: int = 8, shard_bits: int = 20) -> DataFrame:
    """Lane batches: segments of a shard of a list by length, longest first; offsets shared by all of a batch lie side by side.

    Shards of 2^shard_bits positions bound a group. Full batches only; a remainder of
    fewer segments is a batch whose arrays are all tail.
    """
    shard = F.shiftright("s", shard_bits)
    w = Window.partitionBy("list_id", shard).orderBy(F.desc("n"), "s")
    x = segments.withColumn("batch_no", F.shiftleft(shard, shard_bits) + F.floor((F.row_number().over(w) - 1) / lane))
    desc = F.struct("s", "n", "dx", "dy", "x_lo", "y_lo", "eps")
    g = x.groupBy("list_id", "batch_no").agg(F.array_sort(F.collect_list(F.struct("s", desc.alias("seg"), "residuals"))).alias("rows"), F.min("n").alias("m"), F.count("*").alias("k"))
    g = g.withColumn("c_min", F.when(F.col("k") == lane, F.col("m")).otherwise(0))
    lanes = F.flatten(F.transform(F.when(F.col("c_min") > 0, F.sequence(F.lit(1), F.col("c_min"))).otherwise(F.array().cast("array<int>")), lambda i: F.transform("rows", lambda r: F.element_at(r["residuals"], i))))
    tail = F.transform("rows", lambda r: F.slice(r["residuals"], F.col("c_min") + 1, F.greatest(F.size(r["residuals"]) - F.col("c_min"), F.lit(0))))
    return g.select("list_id", "batch_no", F.transform("rows", lambda r: r["seg"]).alias("lanes"), "c_min", lanes.alias("simd"), tail.alias("tail"))


def decode_lanes(batches: DataFrame) -> DataFrame:
    """(list_id, pos, key) from lane batches: the transposed part by stride, then the tails."""
    k = F.size("lanes")
    at = F.posexplode("lanes").alias("j", "g")
    b = batches.select("list_id", "c_min", "simd", "tail", k.alias("k"), at)
    head = F.when(F.col("c_min") > 0, F.transform(F.sequence(F.lit(0), F.col("c_min") - 1), lambda i: F.element_at("simd", (i * F.col("k") + F.col("j") + 1).cast("int")))).otherwise(F.array().cast("array<bigint>"))
    r = b.select("list_id", "g.*", F.concat(head, F.element_at("tail", F.col("j") + 1)).alias("residuals"))
    return decode(r)
