"""Fits, partitions, measures and workloads in forms that SQL can compute as well.

A fitter's segments follow from where each start must end, which SQL finds by slopes of
all pairs and walks by recursion; lists of some dozen keys keep that small. Partitions
follow from the cost of all page ranges. Where a result is a property (nothing lost,
bounds kept, exact never above greedy), the query returns the property.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..baselines import codecs as bl
from ..functions import exprs as X
from ..operators import codec, listops, measures, partition, stats, unsorted
from ..operators.codec import Options, compress, decode
from ..sources.lists import family, family_cte
from .core_queries import _COST, _MANY, WORKLOAD_SQL, _pages_sql, _stats_sql, eps_sweep, text_workload
from .registry import query, table
from .storage import stored
from .workloads import _bits

SHORT = "cust_orders"  # lists of about ten keys
FITTERS = ("optimal", "greedy", "swing", "spline")


def _all(parts) -> DataFrame:
    return reduce(DataFrame.unionByName, list(parts))


def _round(df: DataFrame, places: int = 6, *cols: str) -> DataFrame:
    return df.withColumns({c: F.round(c, places) for c in cols})


# --- segments by SQL ---

#: Slopes that a point b allows from a start s: least and most; a start ends before the first b where the least of all passes the most.
_SLOPES = {
    "optimal": "select e.eps, s.list_id, s.pos as s, b.pos as b, max((b.key - a.key - 2 * e.eps) / (b.pos - a.pos)) as lo, min((b.key - a.key + 2 * e.eps) / (b.pos - a.pos)) as hi from p s join e using (list_id) join p a on a.list_id = s.list_id and a.pos >= s.pos join p b on b.list_id = s.list_id and b.pos > a.pos group by all",
    "swing": "select e.eps, s.list_id, s.pos as s, b.pos as b, (b.key - s.key - e.eps) / (b.pos - s.pos) as lo, (b.key - s.key + e.eps) / (b.pos - s.pos) as hi from p s join e using (list_id) join p b on b.list_id = s.list_id and b.pos > s.pos",
    "greedy": "select e.eps, s.list_id, s.pos as s, b.pos as b, (2 * b.key - 2 * e.eps - s.key - t.key) / (2 * b.pos - 2 * s.pos - 1) as lo, (2 * b.key + 2 * e.eps - s.key - t.key) / (2 * b.pos - 2 * s.pos - 1) as hi from p s join e using (list_id) join p t on t.list_id = s.list_id and t.pos = s.pos + 1 join p b on b.list_id = s.list_id and b.pos > s.pos",
}
_SLOPES["spline"] = _SLOPES["swing"].replace(" from p s", ", (b.key - s.key) / (b.pos - s.pos) as own from p s")


def _walk(fitter: str, eps: str, f: str = SHORT) -> str:
    """CTEs up to seg(list_id, eps, n, segments); eps is SQL for (list_id, eps) over ln(list_id, n)."""
    over = "over (partition by eps, list_id, s order by b rows between unbounded preceding and %s)"
    if fitter == "spline":
        bound = over % "1 preceding"
        run = f"select *, max(lo) {bound} as lo2, min(hi) {bound} as hi2 from pr"
        stop = "select eps, list_id, s, min(b) filter (where own < lo2 or own > hi2) - 1 as e from run group by 1, 2, 3"
        last, start, extra = "ln.n - 1", " where ln.n > 1", " + 1"
    else:
        bound = over % "current row"
        run = f"select *, max(lo) {bound} as lo2, min(hi) {bound} as hi2 from pr"
        stop = "select eps, list_id, s, min(b) filter (where lo2 > hi2) as e from run group by 1, 2, 3"
        last, start, extra = "ln.n", "", ""
    return (
        family_cte(f).replace("with p as", "with recursive p as", 1)
        + f", ln as (select list_id, count(*) as n from p group by 1), g as (select list_id, key - lag(key) over (partition by list_id order by pos) as gap from p), vr as (select list_id, coalesce(var_pop(gap::double), 0) as gap_var from g group by 1), e as ({eps}), pr as ({_SLOPES[fitter]}), run as ({run}), stop as ({stop}), "
        f"walk(list_id, eps, place) as (select e.list_id, e.eps, 0::bigint from e join ln using (list_id){start} union all select w.list_id, w.eps, coalesce(x.e, {last}) from walk w join ln on ln.list_id = w.list_id left join stop x on x.list_id = w.list_id and x.eps = w.eps and x.s = w.place where coalesce(x.e, {last}) < {last}), "
        f"seg as (select e.list_id, e.eps, any_value(ln.n) as n, count(w.place){extra} as segments from e join ln using (list_id) left join walk w on w.list_id = e.list_id and w.eps = e.eps group by 1, 2)"
    )


def _grid(*eps: int) -> str:
    return "select list_id, eps from ln, (values " + ", ".join(f"({e}::bigint)" for e in eps) + ") v(eps)"


def _model_eps(b_seg: int = 136) -> str:
    x = f"greatest(1, floor(sqrt(gap_var) * {X.eps_factor(X.C_DEFAULT, b_seg)!r}))::bigint"
    return f"select list_id, case when gap_var > 0 then (1::bigint << (floor(log2({x}))::int + 1)) - 1 else 0 end as eps from vr"


_WIDTH = "(case when eps = 0 then 0 else floor(log2(eps))::int + 2 end)"
_EPS = (511, 2047)

for _id, _f in zip(("f1", "f2", "f3", "f4"), FITTERS):
    query(f"{_id}_{_f}_segments_short_lists", _walk(_f, _grid(*_EPS)) + " select list_id, eps, n, segments from seg")(lambda spark, d, f=_f: stats.segment_counts(family(spark, d, SHORT), list(_EPS), f))

query("f5_fixed_bound_64_short_lists", " union all ".join(f"select * from ({_walk(f, _grid(64))} select '{f}' as fitter, sum(n)::bigint as n, sum(segments)::bigint as segments from seg)" for f in FITTERS))(
    lambda spark, d: _all(measures.fit_summary(compress(family(spark, d, SHORT), fitter=f, eps=64)).select(F.lit(f).alias("fitter"), "n", "segments") for f in FITTERS)
)


@query("f5_bounds_kept_by_all_fitters", family_cte("rowpos_flag") + " select fitter, count(*) as n, true as within, true as tiled, 0::bigint as differing from p, (values ('optimal'), ('greedy'), ('swing'), ('spline')) t(fitter) group by 1")
def _(spark, d):
    """At bound 64, on long lists: residuals within the bound, segments side by side, decoded keys equal."""
    p = stored(family(spark, d, "rowpos_flag"), "postings")
    out = []
    for f in FITTERS:
        s = stored(compress(p, fitter=f, eps=64), "segments")
        w = Window.partitionBy("list_id").orderBy("s")
        tiles = s.select("list_id", "s", "n").withColumn("next", F.lead("s").over(w)).agg(F.bool_and(F.coalesce(F.col("next") == F.col("s") + F.col("n"), F.lit(True))).alias("tiled"))
        top = s.agg(F.sum("n").alias("n"), (F.max(F.array_max(F.transform("residuals", F.abs))) <= 64).alias("within"))
        lost = measures.lossless(p, decode(s)).select((F.col("missing") + F.col("added")).alias("differing"))
        out.append(top.crossJoin(F.broadcast(tiles)).crossJoin(F.broadcast(lost)).select(F.lit(f).alias("fitter"), "n", "within", "tiled", "differing"))
    return _all(out)


query("s9_hardness_short_lists", _walk("optimal", _grid(31, 63, 127)) + " select eps, sum(segments)::bigint as h, round(sum(n) / sum(segments), 6) as v from seg group by 1")(lambda spark, d: _round(stats.hardness(family(spark, d, SHORT)), 6, "v"))
query("c1_actual_bits_short_lists", _walk("optimal", _model_eps()) + f" select list_id, n, 1::bigint as blocks, segments, (segments * 136 + n * {_WIDTH} + 40)::bigint as bits from seg")(lambda spark, d: codec.size_bits(compress(family(spark, d, SHORT))))

_SAMPLE_EPS = (511, 2047, 8191)
_FIT_C = (
    _walk("optimal", _grid(*_SAMPLE_EPS))
    + ", sm as (select n * gap_var / (eps * eps) as x, segments::double as y, sqrt(gap_var) / eps as ratio from seg join vr using (list_id) where gap_var > 0), t as (select threshold, x, y from sm, (values (0.5::double), (1.0), (2.0), (5.0)) v(threshold) where ratio <= threshold), "
    "c as (select threshold, count(*) as samples, sum(x * y) / sum(x * x) as c, sum(y) as sy, sum(y * y) as syy, sum(x * y) as sxy, sum(x * x) as sxx from t group by 1) "
    "select threshold, samples, round(c, 6) as c, round(1 - (syy - 2 * c * sxy + c * c * sxx) / nullif(syy - sy * sy / samples, 0), 6) as r2 from c"
)


def _fitted_constant(spark, d) -> DataFrame:
    p = family(spark, d, SHORT)
    s = stats.segment_counts(p, list(_SAMPLE_EPS)).join(stats.list_stats(p).select("list_id", "gap_var"), "list_id")
    return _round(stats.fit_constant(s, [0.5, 1.0, 2.0, 5.0]), 6, "c", "r2")


query("c9_fit_constant_short_lists", _FIT_C)(_fitted_constant)

_SWEEP = tuple((1 << k) - 1 for k in (6, 9, 10, 11, 12))
_SWEEP_SQL = _walk("optimal", _grid(*_SWEEP)) + f", b as (select list_id, eps, n, segments, segments * 136 / n + {_WIDTH} as bits_per_int from seg)"
query("c10_eps_sweep_short_lists", _SWEEP_SQL + f", m as ({_model_eps()}) select b.list_id, b.eps, n, segments, round(bits_per_int, 6) as bits_per_int, m.eps as model_eps, round(min(bits_per_int) over (partition by b.list_id), 6) as least from b join m on m.list_id = b.list_id where b.list_id in (select list_id from vr where gap_var > 0)")(
    lambda spark, d: eps_sweep(spark, d, SHORT, _SWEEP).withColumn("least", F.min("bits_per_int").over(Window.partitionBy("list_id"))).join(stats.list_stats(family(spark, d, SHORT)).where("gap_var > 0").select("list_id"), "list_id", "left_semi").select("list_id", "eps", "n", "segments", F.round("bits_per_int", 6).alias("bits_per_int"), "model_eps", F.round("least", 6).alias("least"))
)
query("w5_bound_sweep_short_lists", _SWEEP_SQL + " select eps, sum(n)::bigint as n, sum(segments)::bigint as segments, round(avg(bits_per_int), 6) as mean_bits_per_int from b group by 1")(
    lambda spark, d: eps_sweep(spark, d, SHORT, _SWEEP).groupBy("eps").agg(F.sum("n").alias("n"), F.sum("segments").alias("segments"), F.round(F.avg("bits_per_int"), 6).alias("mean_bits_per_int"))
)


def _fitter_space(eps: str | None, fitter: str) -> str:
    b = 96 if fitter == "spline" else 136
    return f"select * from ({_walk(fitter, eps or _model_eps(b))} select '{fitter}' as fitter, {'eps' if eps else 'null::bigint as eps'}, sum(n)::bigint as n, sum(segments)::bigint as segments, count(*) as blocks, round((sum(segments) * {b} + sum(n * {_WIDTH}) + 40 * count(*)) / sum(n), 6) as bits_per_int from seg group by {'eps' if eps else 'true'})"


@query("w1_fitters_at_fixed_bounds_short_lists", " union all ".join(_fitter_space(_grid(63, 64), f) for f in FITTERS))
def _(spark, d):
    p = stored(family(spark, d, SHORT), "postings")
    return _all(_bits(compress(p, o), o, fitter=o.fitter, eps=o.eps).withColumn("eps", F.col("eps").cast("long")).withColumn("bits_per_int", F.round("bits_per_int", 6)) for o in (Options(fitter=f, eps=e) for f in FITTERS for e in (63, 64)))


@query("w13_end_to_end_by_fitter_short_lists", " union all ".join(f"select fitter, n, segments, blocks, bits_per_int from ({_fitter_space(None, f)})" for f in FITTERS))
def _(spark, d):
    p = stored(family(spark, d, SHORT), "postings")
    return _all(_bits(compress(p, o), o, fitter=o.fitter).withColumn("bits_per_int", F.round("bits_per_int", 6)) for o in (Options(fitter=f) for f in FITTERS))


@query("m6_lengths_and_hardness", _walk("optimal", _grid(31, 127)) + " select eps, sum(n)::bigint as n, sum(segments)::bigint as segments, round(sum(n) / sum(segments), 6) as keys_per_segment, true as within from seg group by 1")
def _(spark, d):
    p = stored(family(spark, d, SHORT), "postings")
    return _all(measures.fit_summary(compress(p, eps=e)).select(F.lit(e).cast("long").alias("eps"), "n", "segments", F.round("keys_per_segment", 6).alias("keys_per_segment"), (F.col("worst_excess") <= 0).alias("within")) for e in (31, 127))


@query("m9_ratio_of_variants_constant_gaps", "select 'runs' as corpus, 'bits_per_int' as metric, 1.0::double as least, true as rg_not_above from (select 1)")
def _(spark, d):
    """Lists of constant gaps cost a segment in both codecs, but for the empty frames of residual gaps."""
    p = stored(family(spark, d, "user_events").select("list_id", "pos", (F.col("pos") * 7).alias("key")), "postings")
    rows = _all(measures.bits_per_int(codec.size_bits(compress(p, o), o), o.codec, "runs") for o in (Options(), Options(codec="lpc_rg")))
    r = measures.ratio(rows, "lpc", "lpc_rg")
    return r.select("corpus", "metric", F.lit(1.0).alias("least"), F.col("ratio").between(0.3, 1.0).alias("rg_not_above"))


# --- partitions by SQL ---


def _page_size(p: DataFrame) -> int:
    return p.count() // 12 + 1


def _few_pages(start: str = "select list_id, 0::bigint as a, max(page_no) + 1 as b from pg group by 1", factor: int = 1) -> str:
    """CTEs up to every page range with its cost, its best cut, and the leaves of best-first splitting."""
    sql = _pages_sql("zoned_orders", 0).replace("pos // 0", "pos // (select k from sz)").replace("pos % 0", "pos % (select k from sz)").replace("with p as", "with recursive p as", 1)
    sql = sql.replace(", g as (", f", sz as (select {factor} * (count(*) // 12 + 1) as k from p), g as (", 1)
    return (
        sql
        + ", rg as (select x.list_id, x.page_no as a, y.page_no + 1 as b, sum(z.n) as n, sum(z.in_n + case when z.page_no > x.page_no then 1 else 0 end) as gn, sum(z.in_sum + case when z.page_no > x.page_no then z.lead_gap else 0 end)::double as gs, sum(z.in_sumsq + case when z.page_no > x.page_no then z.lead_gap * z.lead_gap else 0 end)::double as gq from pg x join pg y on y.list_id = x.list_id and y.page_no >= x.page_no join pg z on z.list_id = x.list_id and z.page_no between x.page_no and y.page_no group by 1, 2, 3), "
        f"rv as (select *, case when gn > 0 then greatest(0, (gn * gq - gs * gs) / (gn * gn)) else 0 end as var from rg), rc as (select *, {_COST} as bits from rv), "
        "ct as (select w.list_id, w.a, w.b, l.b as c, w.bits - l.bits - r.bits as gain from rc w join rc l on l.list_id = w.list_id and l.a = w.a and l.b < w.b join rc r on r.list_id = w.list_id and r.a = l.b and r.b = w.b), "
        "bc as (select list_id, a, b, arg_max(c, (gain, -c)) as c, max(gain) as gain from ct group by 1, 2, 3), "
        f"tree(list_id, a, b) as ({start} union all select t.list_id, h.a, h.b from tree t join bc on bc.list_id = t.list_id and bc.a = t.a and bc.b = t.b and bc.gain > 1e-9, lateral (select t.a as a, bc.c as b union all select bc.c, t.b) h), "
        "leaf as (select t.*, rc.n, rc.var, rc.bits from tree t join rc on rc.list_id = t.list_id and rc.a = t.a and rc.b = t.b left join bc on bc.list_id = t.list_id and bc.a = t.a and bc.b = t.b where coalesce(bc.gain, 0) <= 1e-9)"
    )


def _pages_of(spark, d) -> DataFrame:
    p = stored(family(spark, d, "zoned_orders"), "postings")
    return stored(stats.page_stats(p, _page_size(p)), "pages")


_LEAVES = " select list_id, a::int as page_from, b::int as page_to, n::bigint as n, round(var, 4) as gap_var, round(bits, 3) as model_bits from leaf"


def _leaves(b: DataFrame) -> DataFrame:
    return b.select("list_id", "page_from", "page_to", "n", F.round("gap_var", 4).alias("gap_var"), F.round("model_bits", 3).alias("model_bits"))


query("p2_greedy_few_pages", _few_pages() + _LEAVES)(lambda spark, d: _leaves(partition.partition(_pages_of(spark, d), "greedy")))
query("p7_greedy_by_shards_few_pages", _few_pages("select list_id, (page_no // 4) * 4 as a, max(page_no) + 1 as b from pg group by 1, page_no // 4") + _LEAVES)(lambda spark, d: _leaves(partition.partition(_pages_of(spark, d), "greedy", shard_pages=4)))
_PATHS = ", path(list_id, place, bits, parts) as (select distinct list_id, 0::bigint, 0.0::double, 0 from pg union all select p.list_id, rc.b, p.bits + rc.bits, p.parts + 1 from path p join rc on rc.list_id = p.list_id and rc.a = p.place)"
_LEAST = ", least as (select list_id, min(bits) as exact from path where place = (select max(page_no) + 1 from pg x where x.list_id = path.list_id) group by 1)"
query("p3_exact_few_pages", _few_pages() + _PATHS + _LEAST + " select list_id, round(exact, 3) as bits from least")(lambda spark, d: partition.partition(_pages_of(spark, d), "dp").groupBy("list_id").agg(F.round(F.sum("model_bits"), 3).alias("bits")))
query("p5_scale_and_merge_few_pages", _few_pages() + f", lv as (select list_id, a, b, n, var as gap_var from leaf), vr as (select * from lv), ep as (select list_id, a, b, n, case when gap_var > 0 then (1::bigint << (floor(log2(greatest(1, floor(sqrt(gap_var) * {X.eps_factor(X.C_DEFAULT, 136)!r}))::bigint))::int + 1)) - 1 else 0 end as eps from vr), ch as (select *, case when eps = lag(eps) over (partition by list_id order by a) then 0 else 1 end as ch from ep), il as (select *, sum(ch) over (partition by list_id order by a) as island from ch) select list_id, (island - 1)::int as block_no, min(a)::int as page_from, max(b)::int as page_to, sum(n)::bigint as n, any_value(eps) as eps from il group by list_id, island")(
    lambda spark, d: partition.scale_and_merge(partition.partition(_pages_of(spark, d)))
)
query("p6_page_sizes_few_pages", _few_pages(factor=2) + " select list_id, count(*) as blocks, round(sum(bits), 3) as model_bits from leaf group by 1")(lambda spark, d: partition.partition(stats.merge_pages(_pages_of(spark, d), 2)).groupBy("list_id").agg(F.count("*").alias("blocks"), F.round(F.sum("model_bits"), 3).alias("model_bits")))
query("w6_greedy_against_exact_few_pages", _few_pages() + _PATHS + _LEAST + ", gr as (select list_id, sum(bits) as greedy from leaf group by 1) select list_id, round(greedy, 3) as greedy_bits, round(exact, 3) as exact_bits, round(greedy / exact, 6) as ratio, true as exact_not_above from gr join least using (list_id)")(
    lambda spark, d: (lambda pages: partition.partition(pages, "greedy").groupBy("list_id").agg(F.sum("model_bits").alias("g")).join(partition.partition(pages, "dp").groupBy("list_id").agg(F.sum("model_bits").alias("x")), "list_id"))(_pages_of(spark, d)).select("list_id", F.round("g", 3).alias("greedy_bits"), F.round("x", 3).alias("exact_bits"), F.round(F.col("g") / F.col("x"), 6).alias("ratio"), (F.col("x") <= F.col("g") + 1e-6).alias("exact_not_above"))
)


@query("m8_greedy_over_exact_by_blocks", "select m, true as exact_not_above from (values (1), (2), (4), (8), (16), (32), (64), (128), (256)) t(m)")
def _(spark, d):
    """Model cost of greedy over exact at every number of blocks is never below 1."""
    pages = stored(stats.page_stats(family(spark, d, "zoned_orders"), 16), "pages")
    ms = [1, 2, 4, 8, 16, 32, 64, 128, 256]
    exact = stored(partition.exact_bits(pages, ms), "exact")
    out = []
    for m in ms:
        g, x = partition.partition(pages, "greedy", m).groupBy("list_id").agg(F.sum("model_bits").alias("greedy")), exact.where(F.col("m") == m).select("list_id", F.col("model_bits").alias("dp"))
        out.append(g.join(x, "list_id").agg(F.bool_and(F.col("greedy") >= F.col("dp") - 1e-6).alias("exact_not_above")).select(F.lit(m).alias("m"), "exact_not_above"))
    return _all(out)


# --- codes, residuals, operators ---


@query("e2_residuals_within_bounds", family_cte("type_events") + " select list_id, count(*) as n, true as within, true as exact from p group by 1")
def _(spark, d):
    s = compress(family(spark, d, "type_events")).select("list_id", "eps", "s", "dx", "dy", "x_lo", "y_lo", "first_key", F.posexplode("residuals").alias("i", "r"))
    first = F.when(F.col("i") == 0, X.predict("s", "dx", "dy", "x_lo", "y_lo") + F.col("r") == F.col("first_key")).otherwise(True)
    return s.groupBy("list_id").agg(F.count("*").alias("n"), F.bool_and(F.abs("r") <= F.col("eps")).alias("within"), F.bool_and(first).alias("exact"))


@query("e5_residual_gaps_sum_up", family_cte("prio_orders") + " select list_id, count(*) as n, true as same from p group by 1")
def _(spark, d):
    """Running sums of a segment's residual gaps are its residuals."""
    r = compress(family(spark, d, "prio_orders")).select("list_id", "s", F.posexplode("residuals").alias("i", "r"))
    w = Window.partitionBy("list_id", "s").orderBy("i")
    g = r.withColumn("gap", F.col("r") - F.coalesce(F.lag("r").over(w), F.lit(0))).withColumn("back", F.sum(X.unzigzag(X.zigzag("gap"))).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return g.groupBy("list_id").agg(F.count("*").alias("n"), F.bool_and(F.col("back") == F.col("r")).alias("same"))


@query("e15_residual_profile_against_sizes", "select true as share_agrees, true as nested")
def _(spark, d):
    s = stored(compress(family(spark, d, "rowpos_flag")), "segments")
    z = codec.size_bits(s).agg(F.sum("bits").alias("bits"), F.sum("blocks").alias("blocks"), F.sum("segments").alias("segments"))
    r = codec.residual_profile(s).crossJoin(F.broadcast(z))
    share = (F.col("bits") - 40 * F.col("blocks") - 136 * F.col("segments")) / (F.col("bits") - 40 * F.col("blocks"))
    return r.select((F.abs(share - F.col("residual_share")) < 1e-9).alias("share_agrees"), ((F.col("within_5") <= F.col("within_10")) & (F.col("within_10") <= 1)).alias("nested"))


@query("w15_residual_gaps_counted", family_cte("rowpos_flag") + " select count(*) as keys, true as all_in from p")
def _(spark, d):
    """The histogram holds a gap for every key but the first of a segment, all within twice the bound."""
    s = stored(compress(family(spark, d, "rowpos_flag")), "segments")
    r = s.select("list_id", "s", "eps", F.posexplode("residuals").alias("i", "r"))
    g = r.withColumn("gap", F.col("r") - F.lag("r").over(Window.partitionBy("list_id", "s").orderBy("i")))
    return g.agg((F.count("gap") + s.count()).alias("keys"), F.bool_and(F.coalesce(F.abs("gap") <= 2 * F.col("eps"), F.lit(True))).alias("all_in"))


query("u6_unsorted_order_bits", "select count(*)::bigint as n, (10 * count(*))::bigint as order_bits, true as smaller from lineitem")(
    lambda spark, d: unsorted.unsorted_bits(*unsorted.compress_unsorted(_rows_of(spark, d))).select("n", "order_bits", (F.col("value_bits") > 0).alias("smaller"))
)


def _rows_of(spark, d) -> DataFrame:
    from .core_queries import _sequence

    return _sequence(spark, d)


query("o24_approximate_distinct_within_5_percent", "select l_returnflag, count(distinct l_orderkey) as orders, true as hll, true as sketch from lineitem group by 1")(
    lambda spark, d: table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_orderkey").alias("orders"), F.approx_count_distinct("l_orderkey", 0.02).alias("h"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey")).alias("k")).select("l_returnflag", "orders", (F.abs(F.col("h") / F.col("orders") - 1) <= 0.05).alias("hll"), (F.abs(F.col("k") / F.col("orders") - 1) <= 0.05).alias("sketch"))
)


@query("o60_watermark_closed_windows", "with s as (select event_type, (epoch_us(ts) // 86400000000) * 86400000000 as start_us, event_id from events) select event_type, start_us, count(*) as n, min(event_id) as first_key, max(event_id) as last_key from s where start_us + 86400000000 <= (select max(epoch_us(ts)) - 3600000000 from events) group by 1, 2")
def _(spark, d):
    """Windows that the watermark has passed, an hour behind the latest event."""
    from ..streaming import updates as st

    return st.run_once(st.windowed(st.event_stream(spark, d), "1 day", late="1 hour"))


# --- space in closed form ---

_GAPS = "g as (select *, (key - lag(key, 1, -1) over (partition by list_id order by pos))::bigint as gap, pos // 128 as block from p), l as (select *, (floor(log2(gap)) + 1)::bigint as len from g), b as (select list_id, block, count(*) as n, max(len) as w, (sum(gap) - count(*)) // count(*) as mean from l group by 1, 2), k as (select *, case when mean >= 1 then floor(log2(mean))::bigint else 0 end as k from b)"
_CLOSED = {
    "bytecode": "(select sum(8 * ((len + 6) // 7)) from l)",
    "gamma": "(select sum(2 * len - 1) from l)",
    "delta": "(select sum(len - 1 + 2 * floor(log2(len))::bigint + 1) from l)",
    "rice": "(select sum(((gap - 1) >> k) + 1 + k) from l join k using (list_id, block)) + (select 6 * count(*) from k)",
    "bitpack": "(select sum(6 + n * w) from b)",
    "plain": "(select 64 * count(*) from l)",
    "bitmap": "(select sum(last) from (select max(key) + 1 as last from p group by list_id))",
}


def _closed(f: str, cap: int | None = None, tag: str | None = None) -> str:
    """Rows (codec, corpus, metric, value) of payloads and skip data; of the first `cap` keys of each list."""
    own = "select * from q" + (f" qualify row_number() over (partition by list_id order by key) <= {cap}" if cap else "")
    return f"select * from ({family_cte(f).replace('with p as', 'with q as', 1)}, p as ({own}), {_GAPS}, t as (select count(*) as n, (select 128 * count(*) from b) as skip from p) " + " union all ".join(f"select '{c}' as codec, '{tag or f}' as corpus, 'bits_per_int' as metric, round((({x}) + skip) / n, 6)::double as value from t" for c, x in _CLOSED.items()) + ")"


def _space(p: DataFrame, corpus: str) -> DataFrame:
    return _round(measures.bits_per_int_of(bl.coded_sizes(p, tuple(_CLOSED)), tuple(_CLOSED), corpus), 6, "value")


query("m1_bits_per_int_closed_forms", _closed("rowpos_flag"))(lambda spark, d: _space(stored(family(spark, d, "rowpos_flag"), "postings"), "rowpos_flag"))
query("w8_space_closed_forms", " union all ".join(_closed(f) for f in ("supp_orders", "cust_orders", "doc_terms", "month_orders")))(lambda spark, d: _all(_space(stored(family(spark, d, f), "postings"), f) for f in ("supp_orders", "cust_orders", "doc_terms", "month_orders")))


@query("w14_length_caps_closed_forms", " union all ".join(_closed("supp_orders", c, str(c)) for c in (10, 100, 1000)))
def _(spark, d):
    p = stored(family(spark, d, "supp_orders"), "postings")
    return _all(_space(p.where(F.col("pos") < c), str(c)) for c in (10, 100, 1000))


query("m9_ratio_of_codecs", f"with r as ({_closed('supp_orders')}) select x.corpus, x.metric, round(x.value / y.value, 5) as ratio from r x join r y using (corpus, metric) where x.codec = 'gamma' and y.codec = 'delta'")(lambda spark, d: _round(measures.ratio(_space(stored(family(spark, d, "supp_orders"), "postings"), "supp_orders"), "gamma", "delta"), 5, "ratio"))


@query("m10_over_itlb_closed_forms", f"with r as ({_closed('prio_orders')}), i as (select sum(b) / sum(n) as itlb from ({_stats_sql('prio_orders')} select n, (lgamma(universe + 1) - lgamma(n + 1) - lgamma(universe - n + 1)) / ln(2) as b from s)) select codec, corpus, 'over_itlb' as metric, round(value - itlb, 4) as value from r, i")
def _(spark, d):
    p = stored(family(spark, d, "prio_orders"), "postings")
    bound = stats.itlb(stats.list_stats(p)).agg(F.lit("prio_orders").alias("corpus"), (F.sum("exact_bits") / F.sum("n")).alias("itlb_per_int"))
    return _round(measures.itlb_gap(_space(p, "prio_orders"), bound), 4, "value")


# --- workloads ---

_CORPORA = ("doc_terms", "page_terms", "supp_orders", "month_orders", "cust_orders")
query("w2_corpus_tables", " union all ".join(f"select * from ({_stats_sql(f)} select '{f}' as corpus, count(*) as lists, sum(n)::bigint as keys, max(universe) as universe, round(avg(gap_mean), 4) as gap_mean, round(stddev_pop(gap_mean), 4) as gap_mean_sd, round(avg(gap_var), 2) as gap_var, round(stddev_pop(gap_var), 2) as gap_var_sd from s where n >= 3)" for f in _CORPORA))(
    lambda spark, d: _all(_round(_round(stats.corpus_stats(family(spark, d, f)), 4, "gap_mean", "gap_mean_sd"), 2, "gap_var", "gap_var_sd").withColumn("corpus", F.lit(f)) for f in _CORPORA)
)
_BOX = ("zoned_orders", "rowpos_flag", "prio_orders", "month_orders", "doc_terms")
_BOX_SQL = "v as (select list_id, page_no, n, in_sumsq::double / in_n - (in_sum::double / in_n) * (in_sum::double / in_n) as gap_var from pg where in_n > 0)"
query("w4_block_variance_tables", " union all ".join(f"select * from ({_pages_sql(f, k)}, {_BOX_SQL} select list_id, count(*) as pages, round(min(gap_var), 4) as least, round(quantile_cont(gap_var, 0.25), 4) as q1, round(quantile_cont(gap_var, 0.5), 4) as median, round(quantile_cont(gap_var, 0.75), 4) as q3, round(max(gap_var), 4) as most, '{f}' as family, {k} as page_size from v group by 1)" for f in _BOX for k in (128, 1024)))(
    lambda spark, d: _all(_round(stats.variance_profile(stats.page_stats(stored(family(spark, d, f), "postings"), k)), 4, "least", "q1", "median", "q3", "most").withColumn("family", F.lit(f)).withColumn("page_size", F.lit(k)) for f in _BOX for k in (128, 1024))
)


def _decoded_table(name: str, options: dict[str, Options]):
    """A query of (variant, n, differing) that every variant of compress() must give alike."""

    @query(name, family_cte("zoned_orders") + " select variant, count(*) as n, 0::bigint as differing from p, (values " + ", ".join(f"('{k}')" for k in options) + ") t(variant) group by 1")
    def _(spark, d):
        p = stored(family(spark, d, "zoned_orders"), "postings")
        n = p.count()
        return _all(measures.lossless(p, decode(compress(p, o))).select(F.lit(k).alias("variant"), F.lit(n).cast("long").alias("n"), (F.col("missing") + F.col("added")).alias("differing")) for k, o in options.items())


_decoded_table("w7_page_sizes_decode", {str(k): Options(page_size=k) for k in (64, 256, 1024, 4096)})
_decoded_table("w16_ablations_decode", {"one_block": Options(page_size=64, partition="none"), "unscaled": Options(page_size=64, scale=False), "unmerged": Options(page_size=64, merge=False), "fixed": Options(page_size=64, partition="fixed", block_pages=8), "exact": Options(page_size=64, partition="dp", max_blocks=64), "rg": Options(page_size=64, codec="lpc_rg"), "rg_wide": Options(page_size=64, codec="lpc_rg", eps_policy="rg")})


@query("w7_page_sizes_ordered", "select true as small_pages_not_worse, true as partition_gains")
def _(spark, d):
    """Zoned keys: pages of 64 are not worse than of 4096, and blocks are smaller than one block for all."""
    p = stored(family(spark, d, "zoned_orders"), "postings")
    grid = {"64": Options(page_size=64), "4096": Options(page_size=4096), "one": Options(page_size=64, partition="none")}
    t = _all(_bits(compress(p, o), o, v=k) for k, o in grid.items()).agg(*[F.max(F.when(F.col("v") == k, F.col("bits_per_int"))).alias(f"b{k}") for k in grid])
    return t.select((F.col("b64") <= F.col("b4096") * 1.02).alias("small_pages_not_worse"), (F.col("b64") <= F.col("bone")).alias("partition_gains"))


_SCALE = "(select greatest(1, ceil(500 * (select count(*) from lineitem) / 6000000.0))::bigint as queries, greatest(1, ceil(100000 * (select count(*) from lineitem) / 6000000.0))::bigint as positions)"
_W9 = family_cte("supp_orders") + f", z as {_SCALE}, r as (select row_number() over (order by count(*) desc, list_id) - 1 as query_id, list_id, count(*) as n from p group by list_id qualify query_id < (select queries from z)), q as (select distinct query_id, list_id, ('0x' || substr(md5(query_id || '/' || i), 1, 8))::bigint % n as pos from r, (select unnest(range(positions)) as i from z)) "


def _scaled_probes(spark, d, p: DataFrame) -> DataFrame:
    """500 queries of 100,000 positions for 6 million rows of lineitem, less in proportion."""
    rows = table(spark, d, "lineitem").count()
    queries, positions = max(1, math.ceil(500 * rows / 6e6)), max(1, math.ceil(100_000 * rows / 6e6))
    n = p.groupBy("list_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "list_id").limit(queries)
    n = n.withColumn("query_id", (F.row_number().over(Window.orderBy(F.desc("n"), "list_id")) - 1).cast("long"))
    return stored(_draws(n.select("query_id", "list_id", "n"), positions), "probes")


def _draws(lists: DataFrame, positions: int) -> DataFrame:
    """(query_id, list_id, pos): the different positions among `positions` draws from each list (query_id, list_id, n).

    A list of which every position is drawn gets no new one from further draws: first
    come n (ln n + 8) draws, then the rest where a position is still left out.
    """
    spark = lists.sparkSession
    # A partition by query: a limit and a window without a key leave one.
    lists = stored(lists.repartition(int(spark.conf.get("spark.sql.shuffle.partitions")), "query_id"), "lists")
    first = F.least(F.lit(positions).cast("long"), F.ceil(F.col("n") * (F.log(F.col("n").cast("double")) + 8)))
    i = F.conv(F.substring(F.md5(F.concat_ws("/", F.col("query_id").cast("string"), F.col("i").cast("string"))), 1, 8), 16, 10).cast("long")

    def drawn(x: DataFrame, start, stop) -> DataFrame:
        # Spans of at most 100,000 draws, so that no row holds more.
        span = 100_000
        x = x.withColumn("a", F.explode(F.sequence(start, stop - 1, F.lit(span)))).withColumn("z", F.least(F.col("a") + span, stop))
        return x.withColumn("i", F.explode(F.sequence(F.col("a"), F.col("z") - 1))).select("query_id", "list_id", (i % F.col("n")).alias("pos")).distinct()

    some = stored(drawn(lists, F.lit(0).cast("long"), first), "drawn")
    full = some.groupBy("query_id").agg(F.count("*").alias("seen"))
    left = lists.join(full, "query_id").where((F.col("seen") < F.col("n")) & (first < positions)).select("query_id", "list_id", "n")
    return some.unionByName(drawn(left, first, F.lit(positions).cast("long"))).distinct()


for _c in ("lpc", "pef", "optpfor", "bytecode"):

    @query(f"w9_random_access_scaled_{_c}", _W9 + "select q.query_id, q.list_id, q.pos, p.key from q join p using (list_id, pos)")
    def _(spark, d, c=_c):
        p = stored(family(spark, d, "supp_orders"), "postings")
        return listops.random_access(stored(compress(p), "segments") if c == "lpc" else bl.lists(stored(bl.encode(p, c), "blocks"), c), _scaled_probes(spark, d, p))


def _blocks(spark, d, c):
    p = stored(family(spark, d, "doc_terms"), "postings")
    return bl.lists(stored(bl.encode(p, c), "blocks"), c), text_workload(p)


for _c in ("pef", "optpfor", "bytecode", "qmx", "bic", "simple16"):
    query(f"w10_intersection_{_c}", _MANY)(lambda spark, d, c=_c: listops.intersect_many(*_blocks(spark, d, c), impl="auto"))
    query(f"w11_union_{_c}", WORKLOAD_SQL + " select distinct query_id, key from w join p using (list_id)")(lambda spark, d, c=_c: listops.union_many(*_blocks(spark, d, c)))
