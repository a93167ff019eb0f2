"""Queries of the methods: statistics, cost model, partitioning, fits, coding, list operators, updates, baselines, measures."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..baselines import codecs as bl
from ..functions import exprs as X
from ..operators import bitpack, codec, listops, measures, partition, stats, unsorted, updates
from ..operators.codec import Options, compress, decode
from ..sources.lists import assign_ids_by_url, family, family_cte, family_keys, with_positions
from .registry import query, table
from .storage import stored


def _rows(spark: SparkSession, rows, schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def _round(df: DataFrame, *cols: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 6) for c in cols})


# --- building and statistics ---

for _f in ("prio_orders", "supp_orders", "month_orders", "type_events", "user_events", "zoned_orders", "uniform", "rowpos_flag", "ts_events"):
    query(f"s1_postings_{_f}", family_cte(_f) + " select * from p")(lambda spark, d, f=_f: family(spark, d, f))

query("s2_invert_text", family_cte("doc_terms") + " select * from p")(lambda spark, d: family(spark, d, "doc_terms"))
query("s2_invert_text_all", family_cte("doc_terms_all") + " select * from p")(lambda spark, d: family(spark, d, "doc_terms_all"))


@query("s3_ids_by_url", "select page_id, url, row_number() over (order by url, page_id) - 1 as doc from pages")
def _(spark, d):
    return assign_ids_by_url(table(spark, d, "pages"))


@query("s3_page_terms", family_cte("page_terms") + " select * from p")
def _(spark, d):
    return family(spark, d, "page_terms")


@query("s3_page_terms_all", family_cte("page_terms_all") + " select * from p")
def _(spark, d):
    return family(spark, d, "page_terms_all")


@query("s4_positions_by_range", family_cte("supp_orders") + " select * from p")
def _(spark, d):
    return with_positions(family_keys(spark, d, "supp_orders"))


@query("s5_gaps", family_cte("month_orders") + " select list_id, pos, key, key - lag(key) over (partition by list_id order by pos) as gap from p")
def _(spark, d):
    return stats.gaps(family(spark, d, "month_orders"))


def _stats_sql(f: str) -> str:
    return family_cte(f) + ", g as (select *, key - lag(key) over (partition by list_id order by pos) as gap from p), s as (select list_id, count(*) as n, min(key) as first_key, max(key) as last_key, max(key) + 1 as universe, avg(gap) as gap_mean, var_pop(gap::double) as gap_var from g group by list_id)"


for _f in ("rowpos_flag", "supp_orders", "doc_terms"):
    query(f"s6_list_stats_{_f}", _stats_sql(_f) + " select list_id, n, first_key, last_key, universe, round(gap_mean, 6) as gap_mean, round(gap_var, 6) as gap_var from s")(lambda spark, d, f=_f: _round(stats.list_stats(family(spark, d, f)), "gap_mean", "gap_var"))


@query("s6_corpus_stats", _stats_sql("month_orders") + " select count(*) as lists, sum(n)::bigint as keys, max(universe) as universe, round(avg(gap_mean), 6) as gap_mean, round(stddev_pop(gap_mean), 6) as gap_mean_sd, round(avg(gap_var), 6) as gap_var, round(stddev_pop(gap_var), 6) as gap_var_sd from s where n >= 3")
def _(spark, d):
    return _round(stats.corpus_stats(family(spark, d, "month_orders")), "gap_mean", "gap_mean_sd", "gap_var", "gap_var_sd")


def _pages_sql(f: str, size: int) -> str:
    return (
        family_cte(f)
        + f", g as (select *, key - lag(key) over (partition by list_id order by pos) as gap from p), pg as (select list_id, pos // {size} as page_no, count(*) as n, min(key) as first_key, max(key) as last_key, max(case when pos % {size} = 0 then gap end) as lead_gap, count(case when pos % {size} <> 0 then gap end) as in_n, coalesce(sum(case when pos % {size} <> 0 then gap end), 0)::bigint as in_sum, coalesce(sum(case when pos % {size} <> 0 then gap::hugeint * gap end), 0)::decimal(38, 0) as in_sumsq from g group by 1, 2)"
    )


query("s7_page_stats", _pages_sql("rowpos_flag", 1024) + " select * from pg")(lambda spark, d: stats.page_stats(family(spark, d, "rowpos_flag"), 1024))
query("s7_page_stats_wide", _pages_sql("ts_events", 128) + " select * from pg")(lambda spark, d: stats.page_stats(family(spark, d, "ts_events"), 128))
query("s7_merged_pages", _pages_sql("rowpos_flag", 512) + " select * from pg")(lambda spark, d: stats.merge_pages(stats.page_stats(family(spark, d, "rowpos_flag"), 64), 8))

_VAR = "v as (select list_id, page_no, n, in_sumsq::double / in_n - (in_sum::double / in_n) * (in_sum::double / in_n) as gap_var from pg where in_n > 0)"


@query("s8_variance_profile", _pages_sql("zoned_orders", 128) + f", {_VAR} select list_id, count(*) as pages, round(min(gap_var), 6) as least, round(quantile_cont(gap_var, 0.25), 6) as q1, round(quantile_cont(gap_var, 0.5), 6) as median, round(quantile_cont(gap_var, 0.75), 6) as q3, round(max(gap_var), 6) as most from v group by 1")
def _(spark, d):
    return _round(stats.variance_profile(stats.page_stats(family(spark, d, "zoned_orders"), 128)), "least", "q1", "median", "q3", "most")


query("s9_hardness")(lambda spark, d: stats.hardness(family(spark, d, "supp_orders")))


@query("s10_itlb", _stats_sql("prio_orders") + " select list_id, n, universe, round((lgamma(universe + 1) - lgamma(n + 1) - lgamma(universe - n + 1)) / ln(2), 3) as exact_bits, round(n * (1 / ln(2) + log2(universe / n)), 3) as approx_bits from s")
def _(spark, d):
    s = stats.itlb(stats.list_stats(family(spark, d, "prio_orders")))
    return s.withColumn("exact_bits", F.round("exact_bits", 3)).withColumn("approx_bits", F.round("approx_bits", 3))


# --- cost model ---

_C, _SEG = X.C_DEFAULT, 136


def _model(spark, d, f="month_orders") -> DataFrame:
    return stats.list_stats(family(spark, d, f)).where("n >= 3 and gap_var > 0.01")


def _model_sql(select: str, f="month_orders") -> str:
    return _stats_sql(f) + f", m as (select * from s where n >= 3 and gap_var > 0.01) select {select} from m"


query("c1_actual_bits")(lambda spark, d: codec.size_bits(compress(family(spark, d, "month_orders"))))
query("c2_expected_segments", _model_sql(f"list_id, round({_C} * n * gap_var / (31.0 * 31.0), 6) as segments"))(lambda spark, d: _model(spark, d).select("list_id", F.round(X.expected_segments("n", "gap_var", F.lit(31.0)), 6).alias("segments")))
query("c3_predicted_bits", _model_sql(f"list_id, round({_C} * n * gap_var / (100.0 * 100.0) * 136 + n * ceil(log2(201.0)), 6) as bits"))(lambda spark, d: _model(spark, d).select("list_id", F.round(X.predicted_bits("n", "gap_var", F.lit(100.0)), 6).alias("bits")))
query("c4_eps_star", _model_sql(f"list_id, round(sqrt(gap_var) * sqrt(2 * ln(2) * {_C} * 136), 6) as eps, round(sqrt(gap_var) * sqrt(2 * ln(2) * {_C} * 136) * sqrt(n / (n + 1)), 6) as eps_exact"))(
    lambda spark, d: _model(spark, d).select("list_id", F.round(X.eps_star("gap_var"), 6).alias("eps"), F.round(X.eps_star("gap_var", "n", exact=True), 6).alias("eps_exact"))
)
_BASE_SQL = f"(1 / (2 * ln(2)) + 1 + 0.5 * log2(2 * ln(2)) + 0.5 * log2({_C} * 136))"
query("c5_min_bits", _model_sql(f"list_id, round(greatest(136, n * greatest(0, {_BASE_SQL} + 0.5 * log2(gap_var))), 6) as bits"))(lambda spark, d: _model(spark, d).select("list_id", F.round(X.min_bits("n", "gap_var"), 6).alias("bits")))
query("c6_index_segments", _model_sql("list_id, round(n * gap_var / ((gap_mean * 31.0) * (gap_mean * 31.0)), 6) as segments"))(lambda spark, d: _model(spark, d).select("list_id", F.round(X.index_segments("n", "gap_var", "gap_mean", F.lit(31.0)), 6).alias("segments")))
query("c7_scaled_eps", "select l_orderkey as eps, (1::bigint << (floor(log2(l_orderkey))::int + 1)) - 1 as scaled, (floor(log2(l_orderkey))::int + 2) as bits from lineitem where l_orderkey > 0")(
    lambda spark, d: table(spark, d, "lineitem").where("l_orderkey > 0").select(F.col("l_orderkey").alias("eps"), X.scale_eps("l_orderkey").alias("scaled"), X.residual_bits("l_orderkey").alias("bits"))
)
_UV = "universe::double * universe * n / ((n + 1.0) * (n + 1.0) * (n + 2.0))"
query("c8_uniform_model", _stats_sql("uniform") + f" select list_id, n, round(gap_var / ({_UV}), 6) as measured_over_model, round(n * ({_BASE_SQL} + 0.5 * log2({_UV})), 3) as bits from s")(
    lambda spark, d: stats.list_stats(family(spark, d, "uniform")).select("list_id", "n", F.round(F.col("gap_var") / X.uniform_gap_var("universe", "n"), 6).alias("measured_over_model"), F.round(X.uniform_bits("universe", "n"), 3).alias("bits"))
)


def constant_samples(spark, d, eps=tuple(1 << k for k in range(2, 13))) -> DataFrame:
    """Runs of 512 keys of several families with their gap variance and fitted segments at each bound."""
    parts = []
    for f in ("rowpos_flag", "month_orders", "supp_orders", "zoned_orders", "prio_orders", "type_events", "doc_terms", "uniform_three"):
        p = family(spark, d, f)
        p = p.select(F.concat_ws("/", F.lit(f), "list_id", F.floor(F.col("pos") / 512).cast("string")).alias("list_id"), "pos", "key")
        parts.append(p)
    p = stored(reduce(DataFrame.unionByName, parts), "runs")
    # A hash sample of 5,355 runs of all families, all of them where there are fewer.
    runs = p.groupBy("list_id").agg(F.count("*").alias("n")).where("n >= 256")
    total = runs.count()
    if total > 5355:
        runs = runs.where(F.pmod(F.xxhash64("list_id"), F.lit(1 << 24)) < int(5355 / total * (1 << 24)))
    p = p.join(F.broadcast(runs.select("list_id")), "list_id", "left_semi")
    s = stats.list_stats(p).where("n >= 256").select("list_id", "gap_var")
    return stats.segment_counts(p, list(eps)).join(s, "list_id").select("list_id", "n", "gap_var", "eps", "segments")


query("c9_fit_constant")(lambda spark, d: stats.fit_constant(constant_samples(spark, d), [0.05, 0.1, 0.25, 0.5, 1.0, 2.0, 5.0]))


def eps_sweep(spark, d, f: str = "prio_orders", eps=tuple((1 << k) - 1 for k in range(2, 13))) -> DataFrame:
    """Actual bits a key at each bound, and the model's choice."""
    p = family(spark, d, f)
    s = stats.list_stats(p).select("list_id", X.chosen_eps("gap_var").alias("model_eps"))
    n = stats.segment_counts(p, list(eps)).withColumn("bits_per_int", F.col("segments") * 136 / F.col("n") + X.residual_bits("eps"))
    best = F.min_by("eps", "bits_per_int").over(Window.partitionBy("list_id"))
    return n.withColumn("best_eps", best).join(s, "list_id")


query("c10_eps_sweep")(lambda spark, d: eps_sweep(spark, d))

# --- partitioning ---


def _zoned_pages(spark, d, size=64) -> DataFrame:
    return stored(stats.page_stats(family(spark, d, "zoned_orders"), size), "pages")


query("p1_one_block", _stats_sql("zoned_orders") + f" select list_id, 0 as block_no, n, round(gap_var, 4) as gap_var, round(greatest(136, n * ({_BASE_SQL} + 0.5 * log2(gap_var))), 3) as model_bits from s")(
    lambda spark, d: partition.partition(_zoned_pages(spark, d), "none").select("list_id", "block_no", "n", F.round("gap_var", 4).alias("gap_var"), F.round("model_bits", 3).alias("model_bits"))
)
query("p2_greedy_blocks")(lambda spark, d: partition.partition(_zoned_pages(spark, d), "greedy"))
_COST = f"case when var > 0 then greatest(136, n * greatest(0, {_BASE_SQL} + 0.5 * log2(var))) else 136.0 end"
_TWO = (
    _pages_sql("zoned_orders", 64)
    + """, c as (select l.page_no as cut, r.side, sum(pg.n) as n, sum(pg.in_n + case when pg.page_no > r.lo then 1 else 0 end) as gn,
 sum(pg.in_sum + case when pg.page_no > r.lo then pg.lead_gap else 0 end)::double as gs, sum(pg.in_sumsq + case when pg.page_no > r.lo then pg.lead_gap * pg.lead_gap else 0 end)::double as gq
 from pg l, lateral (select 0 as side, 0 as lo, l.page_no as hi union all select 1, l.page_no, 1 << 30) r, pg where l.page_no > 0 and pg.page_no >= r.lo and pg.page_no < r.hi group by 1, 2),
 k as (select cut, n, (gn * gq - gs * gs) / (gn * gn) as var from c), """
    + f"b as (select cut, sum({_COST}) as bits from k group by 1)"
)


@query("p2_first_split", _TWO + " select 'zoned' as list_id, arg_min(cut, (bits, cut))::bigint as cut, round(min(bits), 3) as bits from b")
def _(spark, d):
    b = partition.partition(_zoned_pages(spark, d), "greedy", m=2)
    return b.groupBy("list_id").agg(F.max("page_from").cast("long").alias("cut"), F.round(F.sum("model_bits"), 3).alias("bits"))


@query("p3_exact_two_blocks", _TWO + " select 'zoned' as list_id, arg_min(cut, (bits, cut))::bigint as cut, round(min(bits), 3) as bits from b")
def _(spark, d):
    b = partition.partition(_zoned_pages(spark, d), "dp", m=2)
    return b.groupBy("list_id").agg(F.max("page_from").cast("long").alias("cut"), F.round(F.sum("model_bits"), 3).alias("bits"))


query("p3_exact_blocks")(lambda spark, d: partition.partition(_zoned_pages(spark, d), "dp", m=16))
query("p4_fixed_blocks", _pages_sql("zoned_orders", 64) + " select list_id, (page_no // 4)::int as block_no, (min(page_no))::int as page_from, (max(page_no) + 1)::int as page_to, sum(n)::bigint as n from pg group by 1, 2")(
    lambda spark, d: partition.partition(_zoned_pages(spark, d), "fixed", block_pages=4).select("list_id", "block_no", "page_from", "page_to", "n")
)
_BLOCKS = [("a", k, k, k + 1, 10, e) for k, e in enumerate((7, 7, 15, 15, 15, 7, 31, 31))] + [("b", k, k, k + 1, 10, e) for k, e in enumerate((3, 7, 7, 0))]


@query(
    "p5_merge_equal_bounds",
    "with b(list_id, block_no, page_from, page_to, n, eps) as (values "
    + ", ".join(f"('{a}', {b}, {c}, {e}, {n}, {x})" for a, b, c, e, n, x in _BLOCKS)
    + "), c as (select *, case when eps = lag(eps) over (partition by list_id order by page_from) then 0 else 1 end as ch from b), i as (select *, sum(ch) over (partition by list_id order by page_from) as island from c) select list_id, (island - 1)::int as block_no, min(page_from) as page_from, max(page_to) as page_to, sum(n)::bigint as n, any_value(eps)::bigint as eps from i group by list_id, island",
)
def _(spark, d):
    return partition.merge_equal(_rows(spark, _BLOCKS, "list_id string, block_no int, page_from int, page_to int, n long, eps long"))


query("p5_scale_and_merge")(lambda spark, d: partition.scale_and_merge(partition.partition(_zoned_pages(spark, d))))


@query("p6_page_sizes")
def _(spark, d):
    small = _zoned_pages(spark, d)
    out = []
    for k in (64, 128, 256, 512, 1024):
        b = partition.partition(small if k == 64 else stats.merge_pages(small, k // 64))
        out.append(b.groupBy("list_id").agg(F.lit(k).alias("page_size"), F.count("*").alias("blocks"), F.sum("model_bits").alias("model_bits")))
    return reduce(DataFrame.unionByName, out)


query("p7_greedy_by_shards")(lambda spark, d: partition.partition(_zoned_pages(spark, d), shard_pages=32))

# --- fits ---

for _name in ("optimal", "greedy", "swing", "spline"):
    query({"optimal": "f1_optimal", "greedy": "f2_greedy", "swing": "f3_swing", "spline": "f4_spline"}[_name] + "_fit")(
        lambda spark, d, f=_name: measures.fit_summary(compress(family(spark, d, "prio_orders"), fitter=f, eps=31)).select("n", "segments", "keys_per_segment", "max_residual", "worst_excess")
    )


@query(
    "f1_first_segment",
    family_cte("prio_orders")
    + ", q as (select * from p where key < 800), pr as (select b.list_id, b.pos, max((b.key - a.key - 14) / (b.pos - a.pos)) as lo, min((b.key - a.key + 14) / (b.pos - a.pos)) as hi from q a join q b on a.list_id = b.list_id and a.pos < b.pos group by 1, 2), r as (select list_id, pos, max(lo) over w as lo, min(hi) over w as hi from pr window w as (partition by list_id order by pos)) select list_id, min(pos) as length from r where lo > hi group by 1",
)
def _(spark, d):
    s = compress(family(spark, d, "prio_orders"), eps=7)
    return s.where("s = 0").select("list_id", F.col("n").cast("long").alias("length"))


query("f5_fixed_bound_64")(lambda spark, d: reduce(DataFrame.unionByName, [measures.fit_summary(compress(family(spark, d, "rowpos_flag"), fitter=f, eps=64)).withColumn("fitter", F.lit(f)) for f in ("optimal", "greedy", "swing", "spline")]))
query("f6_field_limits", "select 'long' as list_id, row_number() over (order by key) - 1 as pos, key from (select o_orderkey + (o_orderkey // 100000) * 40000000 as key from orders)")(
    lambda spark, d: decode(compress(with_positions(table(spark, d, "orders").select(F.lit("long").alias("list_id"), (F.col("o_orderkey") + F.call_function("div", "o_orderkey", F.lit(100000)) * 40000000).alias("key")))))
)

# --- coding ---


@query("e1_predict", "select i, dx, dy, x_lo, y_lo, case when dx = 0 then y_lo else (dy * (i - x_lo) + sign(i - x_lo)::bigint * (dx // 2)) // dx + y_lo end as key from (select l_orderkey as i, (l_linenumber - 1)::bigint as dx, l_suppkey::bigint as dy, l_partkey::bigint as x_lo, 100::bigint as y_lo from lineitem)")
def _(spark, d):
    x = table(spark, d, "lineitem").select(F.col("l_orderkey").alias("i"), (F.col("l_linenumber") - 1).cast("long").alias("dx"), F.col("l_suppkey").cast("long").alias("dy"), F.col("l_partkey").cast("long").alias("x_lo"), F.lit(100).cast("long").alias("y_lo"))
    return x.select("*", X.predict("i", "dx", "dy", "x_lo", "y_lo").alias("key"))


query("e2_residuals")(lambda spark, d: compress(family(spark, d, "type_events")).select("list_id", F.explode("residuals").alias("r"), "eps").groupBy("list_id", "eps").agg(F.min("r").alias("least"), F.max("r").alias("most"), F.count("*").alias("n")))

for _name, _o, _fam in (
    ("e3_decode_packed", Options(residual_layout="packed"), "month_orders"),
    ("e8_decode_lpc", Options(), "supp_orders"),
    ("e8_decode_lpc_text", Options(page_size=64), "doc_terms"),
    ("e8_decode_lpc_pages", Options(), "page_terms"),
    ("e8_decode_lpc_text_all", Options(page_size=64), "doc_terms_all"),
    ("e8_decode_lpc_pages_all", Options(), "page_terms_all"),
    ("e8_decode_lpc_short", Options(), "cust_orders"),
    ("e8_decode_lpc_rowpos", Options(), "rowpos_flag"),
    ("e8_decode_lpc_wide_keys", Options(key_bits=64), "ts_events"),
    ("e8_decode_zoned", Options(page_size=64), "zoned_orders"),
    ("e7_decode_lpc_rg", Options(codec="lpc_rg"), "rowpos_flag"),
    ("e7_decode_lpc_rg_wide_keys", Options(codec="lpc_rg", key_bits=64), "ts_events"),
    ("e9_decode_rg_bounds", Options(codec="lpc_rg", eps_policy="rg"), "type_events"),
    ("e8_decode_swing", Options(fitter="swing"), "prio_orders"),
    ("e8_decode_greedy_fit", Options(fitter="greedy"), "prio_orders"),
    ("e8_decode_spline", Options(fitter="spline"), "prio_orders"),
    ("e8_decode_exact_partition", Options(partition="dp", max_blocks=16, page_size=64), "zoned_orders"),
    ("e8_decode_fixed_partition", Options(partition="fixed", page_size=64, block_pages=4), "zoned_orders"),
    ("e8_decode_unscaled", Options(scale=False, merge=False, page_size=64), "zoned_orders"),
):
    query(_name, family_cte(_fam) + " select * from p")(lambda spark, d, o=_o, f=_fam: decode(compress(family(spark, d, f), o)))

query("e10_decode_lanes", family_cte("type_events") + " select * from p")(lambda spark, d: decode(compress(family(spark, d, "type_events")), "lanes"))
query("e10_decode_scalar", family_cte("type_events") + " select * from p")(lambda spark, d: decode(compress(family(spark, d, "type_events")), "scalar"))
query("e11_incremental_numerator", family_cte("month_orders") + " select * from p")(lambda spark, d: decode(compress(family(spark, d, "month_orders"), residual_layout="packed"), "lanes"))
query("e12_decode_lane_batches", family_cte("rowpos_flag") + " select * from p")(lambda spark, d: listops.decode_lanes(listops.relayout(compress(family(spark, d, "rowpos_flag")), 4)))
query("e13_pair_words", "select l_orderkey as i, l_partkey as j, (l_partkey << 32) | l_orderkey as word from lineitem")(
    lambda spark, d: table(spark, d, "lineitem").select(F.col("l_orderkey").alias("i"), F.col("l_partkey").alias("j"), X.pair_word("l_orderkey", "l_partkey").alias("word"))
)


@query("e4_segment_bytes", "select 17 as bytes, true as same")
def _(spark, d):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        packs = [bitpack.pack_segment(r.dx, r.dy, r.x_lo, r.y_lo, r.s, r.eps) for r in pdf.itertuples()]
        ok = [bitpack.unpack_segment(p, r.eps) == (r.dx, r.dy, r.x_lo, r.y_lo, r.s) for p, r in zip(packs, pdf.itertuples())]
        return pd.DataFrame({"bytes": [len(p) for p in packs], "same": ok})

    s = compress(family(spark, d, "prio_orders")).select("dx", "dy", "x_lo", "y_lo", "s", "eps")
    return s.mapInPandas(lambda it: map(run, it), "bytes int, same boolean").groupBy("bytes").agg(F.bool_and("same").alias("same"))


query("e5_residual_gaps")(
    lambda spark, d: compress(family(spark, d, "prio_orders")).select("list_id", "seg_no", F.posexplode("residuals").alias("i", "r")).withColumn("gap", F.col("r") - F.coalesce(F.lag("r").over(Window.partitionBy("list_id", "seg_no").orderBy("i")), F.lit(0))).groupBy("list_id").agg(F.count("*").alias("n"), F.avg(F.abs("gap")).alias("mean_gap"))
)


@query("e6_zigzag", "select v, case when v < 0 then -v * 2 - 1 else v * 2 end as z, v as back from (select (l_orderkey - 5 * l_partkey)::bigint as v from lineitem)")
def _(spark, d):
    v = table(spark, d, "lineitem").select((F.col("l_orderkey") - 5 * F.col("l_partkey")).cast("long").alias("v")).withColumn("z", X.zigzag("v"))
    return v.withColumn("back", X.unzigzag("z"))


@query("e14_hot_lists", family_cte("type_events") + " select * from p where list_id in ('view', 'click')")
def _(spark, d):
    w = _rows(spark, [(1, "view"), (2, "view"), (3, "click"), (4, "click"), (5, "error")], "query_id long, list_id string")
    return listops.hot_lists(compress(family(spark, d, "type_events")), w, 2)


query("e15_residual_profile")(lambda spark, d: codec.residual_profile(compress(family(spark, d, "rowpos_flag"))))

# --- list operators ---

_PROBES = "(select 1::bigint as query_id, list_id, (i * 7919 + 13) % n as pos from (select list_id, max(pos) + 1 as n from p group by 1), (select i::bigint as i from range(500) t(i)))"


def _probes(spark, p: DataFrame, count: int = 500) -> DataFrame:
    n = p.groupBy("list_id").agg((F.max("pos") + 1).alias("n"))
    return n.crossJoin(F.broadcast(spark.range(count))).select(F.lit(1).cast("long").alias("query_id"), "list_id", ((F.col("id") * 7919 + 13) % F.col("n")).alias("pos"))


@query("q1_random_access", family_cte("prio_orders") + f" select q.query_id, q.list_id, q.pos, p.key from {_PROBES} q join p on p.list_id = q.list_id and p.pos = q.pos")
def _(spark, d):
    p = stored(family(spark, d, "prio_orders"), "postings")
    return listops.random_access(compress(p), _probes(spark, p))


query("q2_full_decode", family_cte("prio_orders") + " select * from p")(lambda spark, d: decode(compress(family(spark, d, "prio_orders"))))

_CAND = "(select 1::bigint as query_id, list_id, i * 7 - 10 as candidate from (select distinct list_id from p), (select i::bigint as i from range(2200) t(i)))"


def _candidates(spark, p: DataFrame) -> DataFrame:
    return p.select("list_id").distinct().crossJoin(F.broadcast(spark.range(2200))).select(F.lit(1).cast("long").alias("query_id"), "list_id", (F.col("id") * 7 - 10).alias("key"))


@query("q3_next_geq", family_cte("prio_orders") + f" select c.query_id, c.list_id, c.candidate, (select min(key) from p where p.list_id = c.list_id and p.key >= c.candidate) as key from {_CAND} c")
def _(spark, d):
    p = stored(family(spark, d, "prio_orders"), "postings")
    return listops.next_geq(compress(p), _candidates(spark, p))


_PAIRS = [(1, "1", "2"), (2, "3", "7"), (3, "10", "10"), (4, "5", "99"), (5, "12", "none")]
_PAIR_SQL = family_cte("supp_orders") + ", w(query_id, a, b) as (values " + ", ".join(f"({q}::bigint, '{a}', '{b}')" for q, a, b in _PAIRS) + ") select w.query_id, x.key from w join p x on x.list_id = w.a join p y on y.list_id = w.b and y.key = x.key"
for _impl in ("join", "window", "nextgeq", "count"):
    query({"join": "q4_intersect_pruned_join", "window": "q4_intersect_windows", "nextgeq": "q5_intersect_probing", "count": "q7_intersect_counting"}[_impl], _PAIR_SQL)(
        lambda spark, d, i=_impl: listops.intersect(stored(compress(family(spark, d, "supp_orders")), "segments"), _rows(spark, _PAIRS, "query_id long, a string, b string"), i)
    )

#: Query mix by arity, in percent, and offsets of the terms of a query in the ranking by document frequency.
MIX = {2: 45, 3: 34, 4: 15, 5: 6}


def text_workload(postings: DataFrame, queries: int = 40) -> DataFrame:
    """(query_id, arity, list_id): terms at ranks (7 j + 3 t^2 + t) mod R of the ranking by (frequency, term)."""
    n = postings.groupBy("list_id").agg(F.count("*").alias("df"))
    # Lists of the ranking only, one row a term.
    ranked = n.orderBy(F.desc("df"), "list_id").limit(400).withColumn("rank", F.row_number().over(Window.orderBy(F.desc("df"), "list_id")) - 1)
    r = ranked.agg(F.count("*").alias("r"))
    j = postings.sparkSession.range(queries).withColumnRenamed("id", "query_id")
    share = F.col("query_id") * 100 / queries
    arity = F.when(share < 45, 2).when(share < 79, 3).when(share < 94, 4).otherwise(5)
    j = j.withColumn("arity", arity).withColumn("t", F.explode(F.sequence(F.lit(0), F.col("arity") - 1))).crossJoin(F.broadcast(r))
    j = j.withColumn("rank", (F.col("query_id") * 7 + 3 * F.col("t") * F.col("t") + F.col("t")) % F.col("r"))
    return j.join(ranked, "rank").select("query_id", "arity", "list_id").distinct()


WORKLOAD_SQL = (
    family_cte("doc_terms")
    + ", rk as (select list_id, row_number() over (order by count(*) desc, list_id) - 1 as rank from p group by 1 qualify rank < 400), j as (select i::bigint as query_id, case when i * 100 / 40 < 45 then 2 when i * 100 / 40 < 79 then 3 when i * 100 / 40 < 94 then 4 else 5 end as arity from range(40) x(i)), w as (select distinct query_id, arity, list_id from (select query_id, arity, unnest(range(arity)) as t from j) join rk on rk.rank = (query_id * 7 + 3 * t * t + t) % (select count(*) from rk))"
)


def _text(spark, d):
    p = stored(family(spark, d, "doc_terms"), "postings")
    return stored(compress(p, page_size=64), "segments"), text_workload(p)


query("w10_workload", WORKLOAD_SQL + " select query_id, arity, list_id from w")(lambda spark, d: text_workload(family(spark, d, "doc_terms")))
_MANY = WORKLOAD_SQL + " select query_id, key from w join p using (list_id) group by 1, 2 having count(distinct list_id) = (select count(distinct list_id) from w x where x.query_id = w.query_id)"


for _name, _passes in (("q6_intersect_many_one_pass", 1), ("q6_intersect_many_two_passes", 2)):

    @query(_name, _MANY)
    def _(spark, d, passes=_passes):
        s, w = _text(spark, d)
        return listops.intersect_many(s, w, passes)


for _name, _impl in (("q8_union_merge", "merge"), ("q8_union_sorted_arrays", "arrow"), ("q9_union_distinct", "distinct")):

    @query(_name, WORKLOAD_SQL + " select distinct query_id, key from w join p using (list_id)")
    def _(spark, d, i=_impl):
        s, w = _text(spark, d)
        return listops.union_many(s, w, i)


@query("q8_union_rg", WORKLOAD_SQL + " select distinct query_id, key from w join p using (list_id)")
def _(spark, d):
    p = stored(family(spark, d, "doc_terms"), "postings")
    return listops.union_many(codec.to_segments(compress(p, codec="lpc_rg", page_size=64)), text_workload(p))


@query("q6_intersect_many_auto", _MANY)
def _(spark, d):
    s, w = _text(spark, d)
    return listops.intersect_many(s, w, impl="auto")


@query("q6_intersect_many_wide_keys", family_cte("ts_events") + " select 1::bigint as query_id, key from p where list_id in ('view', 'click', 'purchase') group by key having count(*) = 3 union all select 2, key from p where list_id = 'view'")
def _(spark, d):
    s = stored(compress(family(spark, d, "ts_events"), key_bits=64), "segments")
    w = _rows(spark, [(1, "view"), (1, "click"), (1, "purchase"), (2, "view")], "query_id long, list_id string")
    return listops.intersect_many(s, w)


_TS_PAIR = family_cte("ts_events") + ", h as (select key from p where list_id = 'view' and key % 3 = 0) select 1::bigint as query_id, h.key from h join p on p.key = h.key and p.list_id = 'view'"
for _name, _impl in (("q4_intersect_wide_keys", "join"), ("q5_probe_wide_keys", "nextgeq")):

    @query(_name, _TS_PAIR)
    def _(spark, d, i=_impl):
        from ..sources.lists import build_postings

        p = stored(family(spark, d, "ts_events").where("list_id = 'view'"), "postings")
        third = build_postings(p.where("key % 3 = 0").select(F.lit("third").alias("t"), "key"), "t", "key", long_lists=True)
        s = stored(compress(p.unionByName(third), key_bits=64), "segments")
        return listops.intersect(s, _rows(spark, [(1, "view", "third")], "query_id long, a string, b string"), i)


_OPS = (
    family_cte("prio_orders")
    + ", m as (select list_id, max(pos) + 1 as n, max(key) as last from p group by 1), c as (select list_id, unnest(range(-3, last + 20, greatest(1, last // 97))) as candidate from m), q as (select list_id, (i * 7919 + 13) % n as pos from m, (select i::bigint as i from range(40) t(i))) "
    "select distinct 'access' as op, p.list_id, p.pos as asked, p.key from q join p using (list_id, pos) "
    "union all select 'next', list_id, candidate, (select min(key) from p where p.list_id = c.list_id and p.key >= candidate) from c "
    "union all select 'both', 'all', null, x.key from p x join p y on x.key = y.key and x.list_id = '1-URGENT' and y.list_id = '1-URGENT' "
    "union all select 'either', 'all', null, key from p where list_id in ('1-URGENT', '5-LOW')"
)
for _codec in bl.LISTED:

    @query(f"q_list_operators_{_codec}", _OPS)
    def _(spark, d, name=_codec):
        """Random access, next-greater-or-equal, intersection and union on the blocks of a conventional codec."""
        p = stored(family(spark, d, "prio_orders"), "postings")
        c = bl.get(name, p)
        s = bl.lists(stored(bl.encode(p, c), "blocks"), c)
        ends = p.groupBy("list_id").agg((F.max("pos") + 1).alias("n"), F.max("key").alias("last"))
        probes = ends.crossJoin(F.broadcast(spark.range(40))).select(F.lit(1).alias("query_id"), "list_id", ((F.col("id") * 7919 + 13) % F.col("n")).alias("pos")).distinct()
        cand = ends.select(F.lit(1).alias("query_id"), "list_id", F.explode(F.sequence(F.lit(-3).cast("long"), F.col("last") + 19, F.greatest(F.lit(1).cast("long"), F.call_function("div", F.col("last"), F.lit(97))))).alias("key"))
        both = _rows(spark, [(1, "1-URGENT", "1-URGENT")], "query_id long, a string, b string")
        either = _rows(spark, [(1, "1-URGENT"), (1, "5-LOW")], "query_id long, list_id string")
        of = lambda df, op, name, asked: df.select(F.lit(op).alias("op"), name.alias("list_id"), asked.cast("long").alias("asked"), "key")
        out = [of(listops.random_access(s, probes), "access", F.col("list_id"), F.col("pos")), of(listops.next_geq(s, cand), "next", F.col("list_id"), F.col("candidate")), of(listops.intersect(s, both), "both", F.lit("all"), F.lit(None)), of(listops.union_many(s, either), "either", F.lit("all"), F.lit(None))]
        return reduce(DataFrame.unionByName, out)


_BLOCKWISE = family_cte("prio_orders") + f", b as (select list_id, pos // 128 as block, count(*) as n from p group by 1, 2), a as (select c.list_id, c.candidate, (select min(pos) from p where p.list_id = c.list_id and p.key >= c.candidate) as pos from {_CAND} c) select sum(n)::bigint as keys_decoded, count(*) as blocks_touched from a join b on b.list_id = a.list_id and b.block = a.pos // 128"


@query("q11_keys_decoded_blocks", _BLOCKWISE)
def _(spark, d):
    p = stored(family(spark, d, "prio_orders"), "postings")
    s = bl.lists(stored(bl.encode(p, "bytecode"), "blocks"), "bytecode")
    return listops.next_geq(s, _candidates(spark, p), metrics=True).agg(F.sum("keys_decoded").cast("long").alias("keys_decoded"), F.sum((F.col("keys_decoded") > 0).cast("long")).alias("blocks_touched"))


_WHOLE = "(select 1::bigint as query_id, list_id, unnest(range(-7, last + 15, 7)) as candidate from (select list_id, max(key) as last from p group by 1))"


@query("q3_next_geq_whole", family_cte("prio_orders") + f", c as (select * from {_WHOLE}) select c.query_id, c.list_id, c.candidate, min(p.key) as key from c left join lateral (select key from p where p.list_id = c.list_id and p.key >= c.candidate order by key limit 1) p on true group by all")
def _(spark, d):
    """Candidates at every seventh value from below the first key to above the last, at any size."""
    p = stored(family(spark, d, "prio_orders"), "postings")
    c = p.groupBy("list_id").agg(F.max("key").alias("last")).select(F.lit(1).cast("long").alias("query_id"), "list_id", F.explode(F.sequence(F.lit(-7).cast("long"), F.col("last") + 14, F.lit(7).cast("long"))).alias("key"))
    return listops.next_geq(compress(p), c)


query(
    "q10_capabilities",
    'select * from (values '
    + ", ".join(
        f"('{c}', true, {str(i).lower()}, {str(i).lower()}, {str(s).lower()})"
        for c, i, s in (("bic", 1 == 1, 1 == 0), ("bytecode", 1 == 1, 1 == 1), ("delta", 1 == 1, 1 == 0), ("dint", 1 == 1, 1 == 0), ("fastpfor", 1 == 0, 1 == 1), ("lpc", 1 == 1, 1 == 1), ("lpc_rg", 1 == 1, 1 == 1), ("optpfor", 1 == 1, 1 == 0), ("optvbyte", 1 == 1, 1 == 1), ("pef", 1 == 1, 1 == 0), ("prior_gen", 1 == 0, 1 == 0), ("prior_seg", 1 == 0, 1 == 0), ("qmx", 1 == 1, 1 == 1), ("rice", 1 == 1, 1 == 0), ("simple16", 1 == 1, 1 == 0))
    )
    + ') t(codec, "decode", "intersect", "union", simd)',
)(lambda spark, d: bl.capabilities(spark))


@query("q11_keys_decoded")
def _(spark, d):
    p = stored(family(spark, d, "prio_orders"), "postings")
    out = [listops.next_geq(s, _candidates(spark, p), metrics=True).agg(F.lit(c).alias("codec"), F.sum("keys_decoded").cast("long").alias("keys_decoded"), F.sum((F.col("keys_decoded") > 0).cast("long")).alias("segments_touched")) for c, s in (("lpc", compress(p)), ("lpc_rg", codec.to_segments(compress(p, codec="lpc_rg", eps_policy="rg"))))]
    return reduce(DataFrame.unionByName, out)


# --- updates, unsorted ---

_OPS_SQL = "ops as (select user_id::varchar as list_id, case when event_type = 'error' then event_id - 1 else event_id end as key, case when event_type = 'error' then 'del' else 'ins' end as op, event_id as seq from events where event_id >= 300), base as (select distinct user_id::varchar as list_id, event_id as key from events where event_id < 300), held as (select list_id, key, arg_max(op, seq) as op from ops group by 1, 2), final as (select list_id, key from held where op = 'ins' union all select list_id, key from base b where not exists (select 1 from held h where h.list_id = b.list_id and h.key = b.key))"


def _update_case(spark, d):
    from ..sources.lists import build_postings
    from ..streaming.updates import event_ops

    e = table(spark, d, "events")
    base = build_postings(e.where("event_id < 300"), "user_id", "event_id")
    return stored(compress(base), "segments"), stored(event_ops(e.where("event_id >= 300")), "ops")


query("u1_last_ops", f"with {_OPS_SQL} select * from held")(lambda spark, d: updates.last_ops(_update_case(spark, d)[1]))
query("u2_read_merged", f"with {_OPS_SQL} select * from final")(lambda spark, d: updates.read_merged(*_update_case(spark, d)))
query("u3_compact", f"with {_OPS_SQL} select list_id, row_number() over (partition by list_id order by key) - 1 as pos, key from final")(lambda spark, d: decode(updates.compact(*_update_case(spark, d))))
query("u4_update_is_delete_and_insert", "select '1' as list_id, k as key, op, (2 * i + s)::bigint as seq from (select i, unnest([{'k': i, 'op': 'del', 's': 0}, {'k': i + 1000, 'op': 'ins', 's': 1}], recursive := true) from (select i::bigint as i from range(50) t(i)))")(
    lambda spark, d: updates.updates_to_ops(spark.range(50).select(F.lit("1").alias("list_id"), F.col("id").alias("old_key"), (F.col("id") + 1000).alias("new_key"), F.col("id").alias("seq")))
)


@query("u5_stream_ingest", f"with {_OPS_SQL} select * from final")
def _(spark, d):
    from ..streaming.updates import event_ops, event_stream, stream_updates
    from .storage import new_path

    path = new_path(spark, "buffer")
    stream_updates(event_ops(event_stream(spark, d).where("event_id >= 300")), path)
    ops = spark.read.schema("list_id string, key long, op string, seq long").parquet(path)
    return updates.read_merged(_update_case(spark, d)[0], ops)


_SEQ = "select 'rows' as list_id, row_number() over (order by l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus) - 1 as pos, l_partkey as value from lineitem"


def _sequence(spark, d) -> DataFrame:
    from ..sources.lists import ROWPOS, global_rank

    return global_rank(table(spark, d, "lineitem").select(*ROWPOS.split(", ")), ROWPOS.split(", "), "pos").select(F.lit("rows").alias("list_id"), "pos", F.col("l_partkey").alias("value"))


query("u6_unsorted_round_trip", _SEQ)(lambda spark, d: unsorted.decode_unsorted(*unsorted.compress_unsorted(_sequence(spark, d))))
query("u6_unsorted_bits")(lambda spark, d: unsorted.unsorted_bits(*unsorted.compress_unsorted(_sequence(spark, d))))

# --- baselines ---

_IDS = {"bytecode": "b1", "optvbyte": "b2", "bic": "b3", "delta": "b4", "gamma": "b4b", "rice": "b5", "pef": "b6", "dint": "b7", "fastpfor": "b8", "optpfor": "b9", "simple16": "b10", "qmx": "b11", "bitpack": "b14", "pfor": "b15", "plain": "b16", "bitmap": "b16b"}
for _name, _id in _IDS.items():

    @query(f"{_id}_{_name}_round_trip", family_cte("month_orders") + " select * from p")
    def _(spark, d, name=_name):
        p = family(spark, d, "month_orders")
        c = bl.get(name, p)
        return bl.decode(bl.encode(p, c), c)


_GAPS = "g as (select *, (key - lag(key, 1, -1) over (partition by list_id order by pos))::bigint as gap, pos // 128 as block from p), l as (select *, (floor(log2(gap)) + 1)::bigint as len from g)"
for _name, _f in (
    ("b1_bytecode_bits", "sum(8 * ((len + 6) // 7))"),
    ("b4_delta_bits", "sum(len - 1 + 2 * floor(log2(len))::bigint + 1)"),
    ("b4b_gamma_bits", "sum(2 * len - 1)"),
    ("b16_plain_bits", "count(*) * 32"),
    ("b16b_bitmap_bits", "max(key) + 1"),
):
    query(_name, family_cte("supp_orders") + f", {_GAPS} select list_id, count(*) as n, ({_f})::bigint as bits from l group by 1")(
        lambda spark, d, c=_name.split("_")[1]: bl.size_formulas(family(spark, d, "supp_orders")).select("list_id", "n", F.col(c).cast("long").alias("bits"))
    )
query("b14_bitpack_bits", family_cte("supp_orders") + f", {_GAPS}, b as (select list_id, block, count(*) as n, max(len) as w from l group by 1, 2) select list_id, sum(n)::bigint as n, sum(6 + n * w)::bigint as bits from b group by 1")(lambda spark, d: bl.size_formulas(family(spark, d, "supp_orders")).select("list_id", "n", F.col("bitpack").alias("bits")))
_RICE = family_cte("supp_orders") + f", {_GAPS}, b as (select list_id, block, (sum(gap) - count(*)) // count(*) as mean from l group by 1, 2), r as (select *, case when mean >= 1 then floor(log2(mean))::bigint else 0 end as k from b) select list_id, count(*) as n, (sum(((gap - 1) >> k) + 1 + k) + 6 * count(distinct l.block))::bigint as bits from l join r using (list_id, block) group by 1"
query("b5_rice_bits", _RICE)(lambda spark, d: bl.size_formulas(family(spark, d, "supp_orders")).select("list_id", "n", F.col("rice").alias("bits")))
query("b5_rice_payload_bits", _RICE)(lambda spark, d: bl.size_bits(bl.encode(family(spark, d, "supp_orders"), "rice"), skip=False))
query("b1_bytecode_payload_bits", family_cte("supp_orders") + f", {_GAPS} select list_id, count(*) as n, sum(8 * ((len + 6) // 7))::bigint as bits from l group by 1")(lambda spark, d: bl.size_bits(bl.encode(family(spark, d, "supp_orders"), "bytecode"), skip=False))
query("b6_elias_fano_bits", family_cte("supp_orders") + ", s as (select list_id, count(*) as n, max(key) + 1 as u from p group by 1), k as (select *, greatest(0, case when u // n >= 1 then floor(log2(u // n))::bigint else 0 end) as low from s) select list_id, n, (n * low + n + (u >> low) + 1)::bigint as bits from k")(lambda spark, d: bl.elias_fano_formula(family(spark, d, "supp_orders")).withColumn("bits", F.col("bits").cast("long")))
query("b17_entropy_bits", family_cte("supp_orders") + f", {_GAPS}, h as (select list_id, len, count(*) as c from l group by 1, 2), t as (select *, sum(c) over (partition by list_id) as n from h) select list_id, max(n)::bigint as n, round(sum(c * (log2(n / c) + len - 1)), 3) as bits from t group by 1")(lambda spark, d: bl.entropy_bound(family(spark, d, "supp_orders")).withColumn("bits", F.round("bits", 3)))
query("b12_prior_seg_round_trip", family_cte("month_orders") + " select * from p")(lambda spark, d: bl.prior_segmented_decode(stored(bl.prior_segmented(family(spark, d, "month_orders")), "blocks")))
query("b12_prior_seg_bits")(lambda spark, d: bl.prior_segments_bits(family(spark, d, "month_orders")))
query("b13_prior_gen_round_trip", family_cte("month_orders") + " select * from p")(lambda spark, d: bl.prior_general_decode(bl.prior_general(family(spark, d, "month_orders"))))
query("b13_prior_gen_bits")(lambda spark, d: bl.prior_general_bits(bl.prior_general(family(spark, d, "month_orders"))))

# --- measures ---


def space_table(spark, d, f: str, codecs=("bytecode", "delta", "rice", "pef", "optpfor", "simple16")) -> DataFrame:
    """bits_per_int of the learned codecs and of some baselines on a family."""
    p = stored(family(spark, d, f), "postings")
    kb = 64 if f == "ts_events" else 32
    out = [measures.bits_per_int(codec.size_bits(compress(p, o), o), o.codec, f) for o in (Options(key_bits=kb), Options(codec="lpc_rg", eps_policy="rg", key_bits=kb))]
    out += [measures.bits_per_int(bl.size_bits(bl.encode(p, c)), c, f) for c in codecs]
    return reduce(DataFrame.unionByName, out)


query("m1_bits_per_int")(lambda spark, d: space_table(spark, d, "rowpos_flag"))
query("m9_ratio_of_variants")(lambda spark, d: measures.ratio(space_table(spark, d, "rowpos_flag", ()), "lpc", "lpc_rg"))


@query("m10_over_itlb")
def _(spark, d):
    s = stats.itlb(stats.list_stats(family(spark, d, "rowpos_flag")))
    bound = s.agg(F.lit("rowpos_flag").alias("corpus"), (F.sum("exact_bits") / F.sum("n")).alias("itlb_per_int"))
    return measures.itlb_gap(space_table(spark, d, "rowpos_flag", ("pef",)), bound)


# Months of lineitem stand for codecs: two sums of whole numbers for space and time.
query("m12_pareto", "with t as (select strftime(l_shipdate, '%Y-%m') as codec, sum(l_quantity)::double as space, sum(l_linenumber)::double as time from lineitem group by 1) select * from t a where not exists (select 1 from t b where b.space <= a.space and b.time <= a.time and (b.space < a.space or b.time < a.time))")(
    lambda spark, d: measures.pareto(table(spark, d, "lineitem").groupBy(F.date_format("l_shipdate", "yyyy-MM").alias("codec")).agg(F.sum("l_quantity").cast("double").alias("space"), F.sum("l_linenumber").cast("double").alias("time")))
)


def _ms(spark, d, ms: str) -> DataFrame:
    """Lines in the form of timings: flag, month and line number for codec, corpus and arity."""
    return table(spark, d, "lineitem").select(F.col("l_returnflag").alias("codec"), F.date_format("l_shipdate", "yyyy-MM").alias("corpus"), F.col("l_linenumber").alias("arity"), F.col(ms).cast("double").alias("ms"))


query("m5_mean_by_arity", "select l_returnflag as codec, round(avg(l_quantity), 6) as mean_ms from lineitem group by 1")(lambda spark, d: _round(measures.by_arity(_ms(spark, d, "l_quantity")), "mean_ms"))
query("m13_speedup", "select strftime(l_shipdate, '%Y-%m') as corpus, round(min(case when l_returnflag = 'N' then l_extendedprice end) / min(case when l_returnflag <> 'N' then l_extendedprice end), 6) as speedup from lineitem group by 1")(lambda spark, d: _round(measures.speedup(_ms(spark, d, "l_extendedprice"), ["A", "R"]), "speedup"))


@query("m14_lossless", "select 0::bigint as missing, 0::bigint as added")
def _(spark, d):
    p = stored(family(spark, d, "rowpos_flag"), "postings")
    return measures.lossless(p, decode(compress(p)))
