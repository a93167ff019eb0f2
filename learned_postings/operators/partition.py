"""Splitting lists into blocks of even gap variance, over rows of page sums.

A block's gaps are those inside its pages and those that lead into every page but
its first: a jump at a block border costs nothing. Cut points lie between pages.
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import exprs as X
from ..schemas import BLOCKS


class PageSums:
    """Prefix sums by which the cost of any run of pages takes constant time."""

    def __init__(self, n, in_n, in_sum, in_sumsq, lead, C: float = X.C_DEFAULT, b_seg: int = 136):
        wide = [int(x) for x in in_sumsq]
        lead = [0 if x is None or x != x else int(x) for x in lead]
        # Exact integers where squares outgrow doubles; doubles otherwise.
        self.kind = object if sum(wide) + sum(x * x for x in lead) >= 1 << 53 else np.float64
        cum = lambda v: np.concatenate([[0], np.cumsum(np.array(v, self.kind))]).astype(self.kind)
        self.keys = cum([int(x) for x in n])
        self.cnt, self.sum, self.sq = cum([int(x) for x in in_n]), cum([int(x) for x in in_sum]), cum(wide)
        has = [0] + [1] * (len(lead) - 1)
        self.lc, self.ls, self.lq = cum(has), cum([x * h for x, h in zip(lead, has)]), cum([x * x * h for x, h in zip(lead, has)])
        self.base, self.b_seg, self.pages = X.base_bits(C, b_seg), b_seg, len(lead)

    def stats(self, a, b):
        """Keys and gap variance of pages a..b-1 (arrays allowed)."""
        lead_a = a + 1  # a block has a page
        n = self.cnt[b] - self.cnt[a] + self.lc[b] - self.lc[lead_a]
        s = self.sum[b] - self.sum[a] + self.ls[b] - self.ls[lead_a]
        q = self.sq[b] - self.sq[a] + self.lq[b] - self.lq[lead_a]
        num = n * q - s * s  # n^2 times the variance, exact for integers
        n2 = np.maximum(np.asarray(n * n, np.float64), 1)
        return np.asarray(self.keys[b] - self.keys[a], np.float64), np.maximum(np.asarray(num, np.float64) / n2, 0)

    def squares(self, a, b):
        """Keys, squares about the mean gap and number of gaps of pages a..b-1."""
        n, var = self.stats(a, b)
        gaps = np.maximum(np.asarray(self.cnt[b] - self.cnt[a] + self.lc[b] - self.lc[a + 1], np.float64), 1)
        return n, var * gaps, gaps

    def law(self, n, squares, gaps):
        """Bits of the cost model without its lower limits; minus infinity without squares."""
        with np.errstate(divide="ignore"):
            return n * (self.base + 0.5 * np.log2(squares / gaps))

    def cost(self, a, b):
        n, var = self.stats(a, b)
        with np.errstate(divide="ignore"):
            each = self.base + 0.5 * np.log2(np.where(var > 0, var, 1))
        return np.where(var > 0, np.maximum(self.b_seg, n * np.maximum(0, each)), float(self.b_seg))


def greedy_cuts(p: PageSums, m: int, min_pages: int = 1) -> list[int]:
    """Best-first splitting: always the split that saves most, until m blocks or no split saves."""

    def best(a: int, b: int):
        cuts = np.arange(a + min_pages, b - min_pages + 1)
        if not len(cuts):
            return None
        both = p.cost(np.full(len(cuts), a), cuts) + p.cost(cuts, np.full(len(cuts), b))
        k = int(both.argmin())
        gain = float(p.cost(np.array([a]), np.array([b]))[0] - both[k])
        return (-gain, a, b, int(cuts[k])) if gain > 1e-9 else None

    cuts, heap = [0, p.pages], []
    if (x := best(0, p.pages)) and m > 1:
        heap.append(x)
    while heap and len(cuts) - 1 < m:
        _, a, b, c = heapq.heappop(heap)
        cuts.append(c)
        for x in (best(a, c), best(c, b)):
            if x:
                heapq.heappush(heap, x)
    return sorted(cuts)


def _least(p: PageSums, m: int, ends: int = 16, places: np.ndarray | None = None) -> np.ndarray:
    """least[k - 1, b]: least cost of the first b pages in exactly k blocks; the row of m blocks is filled for all pages only.

    With `places`, the first of them 0 and the last all pages, blocks begin and end there
    only, and b counts places. Ends are taken some at a time: their costs are computed once for all numbers of
    blocks and not kept, so memory grows with pages times blocks, time with pages squared.
    """
    at = np.arange(p.pages + 1) if places is None else places
    n = len(at) - 1
    least = np.full((m, n + 1), np.inf)
    least[0, 1:] = p.cost(at[np.zeros(n, np.int64)], at[1:])
    for lo in range(1, n + 1, ends) if m > 2 else ():
        hi = min(lo + ends, n + 1)
        if lo > 1:  # from starts before these ends
            cost = p.cost(at[None, :lo], at[lo:hi, None])
            total = np.empty_like(cost)
            for k in range(1, m - 1):
                least[k, lo:hi] = np.add(cost, least[k - 1, :lo], out=total).min(axis=1)
        for b in range(lo + 1, hi):  # from starts among them
            each = least[: m - 2, lo:b] + p.cost(at[lo:b], at[np.full(b - lo, b)])
            np.minimum(least[1 : m - 1, b], each.min(axis=1), out=least[1 : m - 1, b])
    if m > 1:
        least[m - 1, n] = (least[m - 2, :n] + p.cost(at[:n], at[np.full(n, n)])).min()
    return least


class _Backward:
    """Costs of the same pages from the last to the first."""

    def __init__(self, p: PageSums):
        self.pages, self.b_seg, self.law = p.pages, p.b_seg, p.law
        self.cost = lambda a, b: p.cost(p.pages - b, p.pages - a)
        self.squares = lambda a, b: p.squares(p.pages - b, p.pages - a)


def _penalised(p: PageSums | _Backward, price: float, size: int = 256) -> np.ndarray:
    """Least cost of the first b pages for all b where every block costs `price` more, without a limit to their number.

    Starts are taken `size` at a time and left out for an end where a bound says that none of them can be best.
    Squares about the mean of a block are no fewer than those of its two parts together, so by the law's concavity
    a block costs no less than its parts by squares over keys; nor does it cost less than its longer part by squares over all its gaps.
    """
    n = p.pages
    out = np.zeros(n + 1)
    edges = np.arange(0, n + size, size)
    joint, least = np.full(len(edges), -np.inf), np.full(len(edges), np.inf)  # of the starts between two edges
    last = np.zeros(1, np.int64)  # starts that were best for some end of the round before
    for e, lo in enumerate(edges[:-1].tolist()):
        b = np.arange(lo + 1, min(lo + size, n) + 1)
        best, start = np.full(len(b), np.inf), np.zeros(len(b), np.int64)

        def take(a: np.ndarray, own: np.ndarray) -> None:
            total = out[a][:, None] + p.cost(a[:, None], b[None, own]) + price
            k = total.argmin(axis=0)
            value = total[k, np.arange(len(own))]
            better = value < best[own]
            best[own[better]], start[own[better]] = value[better], a[k[better]]

        every = np.arange(len(b))
        if lo:
            take(last, every)
            first, end = edges[:e, None], edges[1 : e + 1, None]
            keys, squares, gaps = p.squares(np.minimum(end, b[None, :] - 1), b[None, :])
            alone = np.maximum(p.b_seg, np.maximum(p.law(keys, squares, p.squares(first, b[None, :])[2]), 0))
            bound = np.maximum(joint[:e, None] + p.law(keys, squares, keys), least[:e, None] + alone) + price
            bound[-1, 0] = -np.inf  # the only end next to its starts
            some = np.flatnonzero((bound < best + 1e-6 + 1e-9 * best).any(axis=1))
            for k in some[np.argsort(bound[some].min(axis=1))].tolist():
                own = np.flatnonzero(bound[k] < best + 1e-6 + 1e-9 * best)
                if len(own):
                    take(np.arange(edges[k], edges[k + 1]), own)
        # From starts among these ends, an end at a time.
        a = np.arange(lo, lo + len(b))
        inner = p.cost(a[:, None], np.maximum(b[None, :], a[:, None] + 1)) + price
        for i in range(len(b)):
            x = out[lo : lo + i + 1] + inner[: i + 1, i]
            k = int(x.argmin())
            if x[k] < best[i]:
                best[i], start[i] = x[k], lo + k
            out[lo + i + 1] = best[i]
        least[e] = out[a].min()
        if lo + size <= n:
            keys, squares, _ = p.squares(a, np.full(len(a), lo + size))
            joint[e] = (out[a] + p.law(keys, squares, keys)).min()
        last = np.unique(start)
    return out


def _prices(bits: np.ndarray, m: int) -> float:
    """A price at which m blocks, or the numbers next to m on the convex hull of bits, are best."""
    hull: list[int] = []
    for k in range(len(bits)):
        while len(hull) > 1 and (bits[hull[-1]] - bits[hull[-2]]) * (k - hull[-2]) >= (bits[k] - bits[hull[-2]]) * (hull[-1] - hull[-2]):
            hull.pop()
        hull.append(k)
    slope = [(bits[a] - bits[b]) / (b - a) for a, b in zip(hull[:-1], hull[1:])]
    at = int(np.searchsorted(hull, m - 1))
    if hull[min(at, len(hull) - 1)] != m - 1:
        return max(0.0, slope[at - 1])
    before, after = slope[at - 1], max(0.0, slope[at]) if at < len(slope) else 0.0
    return float(np.sqrt(max(before, 0.0) * max(after, 1.0)))


def exact_total(p: PageSums, m: int, many: int = 6000) -> float:
    """Least total cost of at most m blocks of many pages: the dynamic program over the places where a block of a least partition may end.

    A partition of at most m blocks with a cut at b costs no less than the least costs of both
    sides at a price a block, less m prices; where that is above a known partition, b is no place to cut.
    """
    if min(m, p.pages) < 3:
        return float(_least(p, min(m, p.pages))[:, p.pages].min())
    some = np.array(greedy_cuts(p, max(16 * m, 512)))
    known = np.minimum.accumulate(_least(p, min(2 * m, len(some) - 1), places=some)[:, -1])
    top = known[min(m, len(known)) - 1]
    price = _prices(known, min(m, len(known))) if len(known) > 1 else float(p.b_seg)
    bound = _penalised(p, price) + _penalised(_Backward(p), price)[::-1] - m * price
    bound[[0, -1]] = -np.inf

    def within(places: np.ndarray) -> float:
        return float(_least(p, min(m, len(places) - 1), places=places)[:, -1].min())

    if (bound <= top).sum() > many:  # a better partition is known after the likeliest places
        top = min(top, within(np.union1d(some, np.argsort(bound, kind="stable")[:many])))
    return within(np.flatnonzero(bound <= top + 1e-6 + 1e-9 * abs(top)))


def exact_cuts(p: PageSums, m: int) -> list[int]:
    """Least total cost of at most m blocks, by dynamic programming over pages."""
    n = p.pages
    m = min(m, n)
    least = _least(p, m)
    cuts, at = [n], n
    for k in range(int(least[:, n].argmin()), 0, -1):
        at = int((least[k - 1, :at] + p.cost(np.arange(at), np.full(at, at))).argmin())
        cuts.append(at)
    return sorted([0, *cuts])


def exact_bits(pages: DataFrame, ms: list[int], shard_pages: int = 1 << 20, C: float = X.C_DEFAULT, b_seg: int = 136, direct: int = 4096) -> DataFrame:
    """(list_id, m, model_bits) of the exact partition of each list for all m.

    One pass of the dynamic program gives every number of blocks; shards of more than `direct` pages take a
    task for each m, which leaves out places where no block of a least partition ends.
    """

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        p, part = _sums(pdf.sort_values("page_no"), C, b_seg), int(pdf["part"].iloc[0])
        if part:
            own, bits = [part], [exact_total(p, part)]
        else:
            least = np.minimum.accumulate(_least(p, min(max(ms), p.pages))[:, p.pages])
            own, bits = ms, [float(least[min(m, len(least)) - 1]) for m in ms]
        return pd.DataFrame({"list_id": pdf["list_id"].iloc[0], "m": np.array(own, np.int32), "model_bits": bits})

    p = pages.withColumn("shard", F.floor(F.col("page_no") / shard_pages))
    many = F.count("*").over(Window.partitionBy("list_id", "shard")) > direct
    p = p.withColumn("many", many).withColumn("part", F.explode(F.when(F.col("many"), F.array(*map(F.lit, ms))).otherwise(F.array(F.lit(0))))).drop("many")
    # The number is given: page rows are few bytes, and adaptive plans would put the long programs into one task.
    p = p.repartition(int(pages.sparkSession.conf.get("spark.sql.shuffle.partitions")), "list_id", "shard", "part")
    return p.groupBy("list_id", "shard", "part").applyInPandas(run, "list_id string, m int, model_bits double").groupBy("list_id", "m").agg(F.sum("model_bits").alias("model_bits"))


def fixed_cuts(p: PageSums, pages: int) -> list[int]:
    return sorted({*range(0, p.pages, pages), p.pages})


def cuts_for(p: PageSums, method: str, m: int, block_pages: int = 1, min_pages: int = 1) -> list[int]:
    if method == "none" or p.pages == 1:
        return [0, p.pages]
    if method == "greedy":
        return greedy_cuts(p, m, min_pages)
    if method == "dp":
        return exact_cuts(p, m)
    if method == "fixed":
        return fixed_cuts(p, block_pages)
    raise ValueError(method)


def _sums(pdf: pd.DataFrame, C: float, b_seg: int) -> PageSums:
    return PageSums(pdf["n"], pdf["in_n"], pdf["in_sum"], pdf["in_sumsq"], pdf["lead_gap"].where(pdf["lead_gap"].notna(), 0), C, b_seg)


def partition(pages: DataFrame, method: str = "greedy", m: int = 2048, block_pages: int = 1, min_pages: int = 1, shard_pages: int = 1 << 20, C: float = X.C_DEFAULT, b_seg: int = 136) -> DataFrame:
    """Blocks of each list from its page rows; only page rows reach Python, a thousandth of the keys.

    Lists of more than shard_pages pages are split by shards of their page range
    (greedy_sharded), so no group is unbounded; m holds for each shard.
    """

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("page_no")
        p = _sums(pdf, C, b_seg)
        cuts = np.array(cuts_for(p, method, m, block_pages, min_pages))
        a, b = cuts[:-1], cuts[1:]
        n, var = p.stats(a, b)
        first = int(pdf["page_no"].iloc[0])
        return pd.DataFrame({"list_id": pdf["list_id"].iloc[0], "block_no": np.arange(len(a), dtype=np.int32), "page_from": (a + first).astype(np.int32), "page_to": (b + first).astype(np.int32), "n": n.astype(np.int64), "gap_var": var, "model_bits": p.cost(a, b)})

    p = pages.withColumn("shard", F.floor(F.col("page_no") / shard_pages))
    made = p.groupBy("list_id", "shard").applyInPandas(run, BLOCKS)
    return made.withColumn("block_no", (F.row_number().over(Window.partitionBy("list_id").orderBy("page_from")) - 1).cast("int"))


def scale_and_merge(blocks: DataFrame, scale: bool = True, merge: bool = True, C: float = X.C_DEFAULT, b_seg: int = 136) -> DataFrame:
    """(list_id, block_no, page_from, page_to, n, eps): bounds rounded up to their residual width, equal neighbours joined."""
    b = blocks.withColumn("eps", X.chosen_eps("gap_var", scale, C, b_seg)).select("list_id", "block_no", "page_from", "page_to", "n", "eps")
    return merge_equal(b) if merge else b


def merge_equal(blocks: DataFrame) -> DataFrame:
    """Joins neighbouring blocks of equal eps: islands by a running count of changes."""
    w = Window.partitionBy("list_id").orderBy("page_from")
    changed = F.when(F.col("eps").eqNullSafe(F.lag("eps").over(w)), 0).otherwise(1)
    g = blocks.withColumn("c", changed).withColumn("island", F.sum("c").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return g.groupBy("list_id", "island").agg(F.min("page_from").alias("page_from"), F.max("page_to").alias("page_to"), F.sum("n").alias("n"), F.first("eps").alias("eps")).select("list_id", (F.col("island") - 1).cast("int").alias("block_no"), "page_from", "page_to", "n", "eps")
