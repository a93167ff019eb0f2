"""Queries of the operators around the methods: sources, joins, aggregates, windows, sets, functions, streams, UDFs."""

from __future__ import annotations


import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.sqlfuncs import register
from ..operators import measures, stats
from ..operators.codec import compress, decode
from ..sources import store
from ..sources.lists import family, family_cte
from ..streaming import updates as st
from .registry import query, table
from .storage import new_path, stored



# Windows are made when a query runs: they need a session.
def _by_pos():
    return Window.partitionBy("list_id").orderBy("pos")


def _by_group(*more):
    return Window.partitionBy("g").orderBy(F.desc("n"), *more)


def _by_page():
    return Window.partitionBy("list_id", F.floor(F.col("pos") / 64)).orderBy("pos").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)



def _p(spark, d, f="prio_orders") -> DataFrame:
    return family(spark, d, f)


def _path(spark, what: str) -> str:
    return new_path(spark, what)


# --- scans, sources, sinks, filters ---

query("o1_pruned_scan", "select l_orderkey, l_partkey from lineitem where l_orderkey < 500")(lambda spark, d: spark.read.schema("l_orderkey long, l_partkey long").parquet(f"{d}/lineitem.parquet").where("l_orderkey < 500"))


@query("o2_skip_by_key_range", family_cte("rowpos_flag") + " select * from p where list_id = 'R' and key between 20000 and 21000")
def _(spark, d):
    path = _path(spark, "segments")
    store.write_segments(compress(_p(spark, d, "rowpos_flag")), path)
    return decode(store.read_segments(spark, path, ["R"], lo=20000, hi=21000)).where(F.col("key").between(20000, 21000))


for _fmt in ("json", "csv", "orc"):

    @query(f"o3_{_fmt}_round_trip", family_cte("prio_orders") + " select * from p")
    def _(spark, d, fmt=_fmt):
        path = _path(spark, fmt)
        store.export(_p(spark, d), path, fmt)
        return store.load(spark, path, fmt)


@query("o4_partitioned_sink", family_cte("supp_orders") + " select * from p where list_id in ('7', '8')")
def _(spark, d):
    path = _path(spark, "buckets")
    _p(spark, d, "supp_orders").withColumn("list_bucket", F.pmod(F.xxhash64("list_id"), F.lit(8)).cast("int")).repartition("list_bucket").write.partitionBy("list_bucket").parquet(path)
    return spark.read.parquet(path).where(F.col("list_id").isin("7", "8")).select("list_id", "pos", "key")


@query("o5_custom_source", family_cte("prio_orders") + " select * from p where list_id = '1-URGENT' and key >= 5000 and key <= 9000")
def _(spark, d):
    from ..sources.datasource import LearnedPostingsSource

    path = _path(spark, "source")
    compress(_p(spark, d)).write.parquet(path)
    spark.dataSource.register(LearnedPostingsSource)
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    return spark.read.format("learned_postings").option("path", path).load().where("list_id = '1-URGENT' and key >= 5000 and key <= 9000")


query("o6_generated_keys", family_cte("uniform") + " select * from p")(lambda spark, d: _p(spark, d, "uniform"))
query("o7_key_range", family_cte("rowpos_flag") + " select * from p where key between 1000 and 1999 and pos % 3 = 0")(lambda spark, d: _p(spark, d, "rowpos_flag").where(F.col("key").between(1000, 1999) & (F.col("pos") % 3 == 0)))
query("o8_term_filters", family_cte("doc_terms") + " select * from p where list_id in ('the', 'of') or regexp_matches(list_id, '^th.t$') or list_id is not distinct from 'en'")(lambda spark, d: _p(spark, d, "doc_terms").where(F.col("list_id").isin("the", "of") | F.col("list_id").rlike("^th.t$") | F.col("list_id").eqNullSafe("en")))
query("o9_frequent_terms", family_cte("doc_terms") + " select list_id, count(*) as df from p group by 1 having count(*) >= 200")(lambda spark, d: _p(spark, d, "doc_terms").groupBy("list_id").agg(F.count("*").alias("df")).where("df >= 200"))

# --- joins ---

_LEN = "n as (select list_id, count(*) as n from p group by 1)"


def _lengths(p: DataFrame) -> DataFrame:
    return p.groupBy("list_id").agg(F.count("*").alias("n"))


query("o10_broadcast_join", family_cte("type_events") + f", {_LEN} select p.list_id, p.key, n.n from p join n using (list_id)")(lambda spark, d: (lambda p: p.join(F.broadcast(_lengths(p)), "list_id").select("list_id", "key", "n"))(_p(spark, d, "type_events")))
_AB = family_cte("month_orders") + " select a.key, a.pos as pa, b.pos as pb from p a join p b on a.key = b.key where a.list_id = '1995-03' and b.list_id = '1995-04'"


def _ab(spark, d):
    p = _p(spark, d, "month_orders")
    return p.where("list_id = '1995-03'").select("key", F.col("pos").alias("pa")), p.where("list_id = '1995-04'").select("key", F.col("pos").alias("pb"))


query("o11_sort_merge_join", _AB)(lambda spark, d: (lambda a, b: a.hint("merge").join(b, "key"))(*_ab(spark, d)))
query("o12_shuffle_hash_join", family_cte("supp_orders") + " select p.list_id, p.key, o.o_custkey from p join orders o on o.o_orderkey = p.key where p.list_id = '3'")(lambda spark, d: _p(spark, d, "supp_orders").where("list_id = '3'").join(table(spark, d, "orders").hint("shuffle_hash"), F.col("key") == F.col("o_orderkey")).select("list_id", "key", "o_custkey"))
for _how, _sql in (("left", "left"), ("right", "right"), ("outer", "full")):
    query(f"o13_{_how}_join", _AB.replace("a.key, a.pos", "coalesce(a.key, b.key) as key, a.pos").replace(" from p a join p b on a.key = b.key where a.list_id = '1995-03' and b.list_id = '1995-04'", f" from (select * from p where list_id = '1995-03') a {_sql} join (select * from p where list_id = '1995-04') b on a.key = b.key"))(lambda spark, d, h=_how: (lambda a, b: a.join(b, "key", h))(*_ab(spark, d)))
_VOC = "v as (select distinct unnest(regexp_extract_all(lower(text), '[a-z]+')) as list_id from benchmark)"


def _vocabulary(spark, d) -> DataFrame:
    return table(spark, d, "benchmark").select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("list_id")).distinct()


for _all, _f in (("", "doc_terms"), ("_all", "doc_terms_all")):
    query(f"o14_semi_join{_all}", family_cte(_f) + f", {_VOC} select distinct list_id from p where list_id in (select list_id from v)")(lambda spark, d, f=_f: _p(spark, d, f).join(_vocabulary(spark, d), "list_id", "left_semi").select("list_id").distinct())
query("o15_anti_join", family_cte("month_orders") + " select key from p where list_id = '1995-03' and key not in (select key from p where list_id = '1995-04')")(lambda spark, d: (lambda a, b: a.join(b, "key", "left_anti").select("key"))(*_ab(spark, d)))
query("o16_cross_join", family_cte("prio_orders") + f", {_LEN} select list_id, n, e as eps from n, (values (31), (63), (127)) v(e)")(lambda spark, d: _lengths(_p(spark, d)).crossJoin(F.broadcast(spark.createDataFrame([(31,), (63,), (127,)], "eps int"))))
_SP = "with t as (select s_suppkey::varchar as codec, s_acctbal as space, s_nationkey::double as time from supplier)"
query("o17_theta_join", _SP + " select * from t a where not exists (select 1 from t b where b.space <= a.space and b.time <= a.time and (b.space < a.space or b.time < a.time))")(lambda spark, d: measures.pareto(table(spark, d, "supplier").select(F.col("s_suppkey").cast("string").alias("codec"), F.col("s_acctbal").alias("space"), F.col("s_nationkey").cast("double").alias("time"))))
_PG = ", g as (select list_id, pos // 64 as page, min(key) as lo, max(key) as hi from p group by 1, 2)"


def _pages(p: DataFrame) -> DataFrame:
    return p.groupBy("list_id", F.floor(F.col("pos") / 64).alias("page")).agg(F.min("key").alias("lo"), F.max("key").alias("hi"))


@query("o18_range_join", family_cte("prio_orders") + _PG + " select a.page as pa, b.page as pb from g a join g b on a.lo <= b.hi and b.lo <= a.hi where a.list_id = '1-URGENT' and b.list_id = '2-HIGH'")
def _(spark, d):
    g = stored(_pages(_p(spark, d)), "pages")
    cells = F.explode(F.sequence(F.shiftright("lo", 9), F.shiftright("hi", 9))).alias("cell")
    a = g.where("list_id = '1-URGENT'").select(F.col("page").alias("pa"), F.col("lo").alias("alo"), F.col("hi").alias("ahi"), cells)
    b = g.where("list_id = '2-HIGH'").select(F.col("page").alias("pb"), F.col("lo").alias("blo"), F.col("hi").alias("bhi"), cells)
    return a.join(b, "cell").where("alo <= bhi and blo <= ahi").select("pa", "pb").distinct()


@query("o19_as_of_join", family_cte("prio_orders") + _PG + ", c as (select i * 31 as cand from range(480) t(i)) select cand, (select max(page) from g where list_id = '1-URGENT' and lo <= cand) as page from c")
def _(spark, d):
    g = _pages(_p(spark, d)).where("list_id = '1-URGENT'").select(F.col("lo").alias("k"), "page", F.lit(0).alias("kind"))
    c = spark.range(480).select((F.col("id") * 31).alias("k"), F.lit(None).cast("long").alias("page"), F.lit(1).alias("kind"))
    w = Window.partitionBy(F.lit(0)).orderBy("k", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return g.unionByName(c).withColumn("page", F.last("page", ignorenulls=True).over(w)).where("kind = 1").select(F.col("k").alias("cand"), "page")


@query("o20_interval_join", "select a.event_id as a, b.event_id as b from events a join events b on a.user_id = b.user_id and a.event_id < b.event_id and abs(epoch_us(b.ts) - epoch_us(a.ts)) <= 3600000000")
def _(spark, d):
    e = table(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us")).withColumn("cell", F.floor(F.col("us") / 3600000000))
    a = e.alias("a")
    b = e.withColumn("cell", F.explode(F.array(F.col("cell") - 1, F.col("cell"), F.col("cell") + 1))).alias("b")
    j = a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & (F.col("a.cell") == F.col("b.cell")))
    return j.where((F.col("a.event_id") < F.col("b.event_id")) & (F.abs(F.col("b.us") - F.col("a.us")) <= 3600000000)).select(F.col("a.event_id").alias("a"), F.col("b.event_id").alias("b"))


@query("o21_self_join", family_cte("prio_orders") + ", g as (select list_id, pos // 64 as page, (max(key) - min(key)) // 64 as step from p group by 1, 2) select a.list_id, a.page, a.step from g a join g b on a.list_id = b.list_id and b.page = a.page + 1 and a.step = b.step")
def _(spark, d):
    g = _pages(_p(spark, d)).select("list_id", "page", F.call_function("div", F.col("hi") - F.col("lo"), F.lit(64)).alias("step"))
    b = g.select("list_id", (F.col("page") - 1).alias("page"), F.col("step").alias("next"))
    return g.join(b, ["list_id", "page"]).where("step = next").select("list_id", "page", "step")


# --- aggregates ---

_STAT = family_cte("month_orders") + ", g as (select *, key - lag(key) over (partition by list_id order by pos) as gap from p)"
query("o22_group_aggregate", _STAT + " select list_id, count(*) as n, sum(gap)::bigint as total, min(gap) as least, max(gap) as most, round(avg(gap), 6) as mean from g group by 1")(
    lambda spark, d: stats.gaps(_p(spark, d, "month_orders")).groupBy("list_id").agg(F.count("*").alias("n"), F.sum("gap").alias("total"), F.min("gap").alias("least"), F.max("gap").alias("most"), F.round(F.avg("gap"), 6).alias("mean"))
)
query("o23_distinct_aggregate", "select l_returnflag as flag, count(distinct l_orderkey) as orders, count(distinct l_partkey) as parts from lineitem group by 1")(lambda spark, d: table(spark, d, "lineitem").groupBy(F.col("l_returnflag").alias("flag")).agg(F.count_distinct("l_orderkey").alias("orders"), F.count_distinct("l_partkey").alias("parts")))
query("o24_approximate_distinct")(lambda spark, d: table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_orderkey", 0.02).alias("hll"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey")).alias("sketch")))
query("o25_variance_family", _STAT + " select list_id, round(var_pop(gap::double), 4) as vp, round(var_samp(gap::double), 4) as vs, round(stddev_pop(gap::double), 4) as sp from g group by 1")(
    lambda spark, d: (lambda g: g.groupBy("list_id").agg(F.round(F.var_pop("gap"), 4).alias("vp"), F.round(F.var_samp("gap"), 4).alias("vs"), F.round(F.stddev_pop("gap"), 4).alias("sp")))(stats.gaps(_p(spark, d, "month_orders")))
)
query("o26_quantiles", _STAT + " select list_id, round(quantile_cont(gap, 0.5), 6) as median, round(quantile_cont(gap, 0.9), 6) as p90 from g group by 1")(lambda spark, d: stats.gaps(_p(spark, d, "month_orders")).groupBy("list_id").agg(F.round(F.percentile("gap", F.lit(0.5)), 6).alias("median"), F.round(F.percentile("gap", F.lit(0.9)), 6).alias("p90")))
query("o26_approximate_quantiles")(lambda spark, d: stats.gaps(_p(spark, d, "month_orders")).groupBy("list_id").agg(F.percentile_approx("gap", 0.5).alias("median"), F.kll_sketch_get_quantile_bigint(F.kll_sketch_agg_bigint("gap"), F.lit(0.5)).alias("kll")))
query("o27_longest_list", family_cte("supp_orders") + f", {_LEN} select arg_max(list_id, (n, list_id)) as longest, arg_min(list_id, (n, list_id)) as shortest, max(n) as n from n")(lambda spark, d: _lengths(_p(spark, d, "supp_orders")).agg(F.max_by("list_id", F.struct("n", "list_id")).alias("longest"), F.min_by("list_id", F.struct("n", "list_id")).alias("shortest"), F.max("n").alias("n")))
query("o28_sorted_arrays", family_cte("cust_orders") + " select list_id, array_to_string(list(key order by key), ',') as keys from p group by 1")(lambda spark, d: _p(spark, d, "cust_orders").groupBy("list_id").agg(F.array_join(F.transform(F.array_sort(F.collect_list("key")), lambda k: k.cast("string")), ",").alias("keys")))


@query("o29_bitmap_aggregate", "select event_type as list_id, count(distinct event_id) as n from events group by 1")
def _(spark, d):
    e = table(spark, d, "events").select(F.col("event_type").alias("list_id"), F.col("event_id").alias("key"))
    b = e.groupBy("list_id", F.bitmap_bucket_number("key").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("key")).alias("bits"))
    return b.groupBy("list_id").agg(F.sum(F.bitmap_count("bits")).alias("n"))




def _grouped(g) -> DataFrame:
    return g.agg(F.count("*").alias("n"))


query("o30_grouping_sets", "select l_returnflag as flag, l_linestatus as status, count(*) as n from lineitem group by grouping sets ((l_returnflag), (l_linestatus), (l_returnflag, l_linestatus))")(
    lambda spark, d: table(spark, d, "lineitem").select(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status")).groupingSets([[F.col("flag")], [F.col("status")], [F.col("flag"), F.col("status")]], "flag", "status").agg(F.count("*").alias("n"))
)
query("o31_cube", "select l_returnflag as flag, l_linestatus as status, year(l_shipdate) as y, count(*) as n from lineitem group by cube (1, 2, 3)")(lambda spark, d: _grouped(table(spark, d, "lineitem").select(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"), F.year("l_shipdate").cast("long").alias("y")).cube("flag", "status", "y")))
query("o31_rollup", "select l_returnflag as flag, l_linestatus as status, count(*) as n from lineitem group by rollup (1, 2)")(lambda spark, d: _grouped(table(spark, d, "lineitem").select(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status")).rollup("flag", "status")))
query("o32_pivot", "select l_linestatus as status, count(*) filter (where l_returnflag = 'A') as a, count(*) filter (where l_returnflag = 'N') as n, count(*) filter (where l_returnflag = 'R') as r from lineitem group by 1")(
    lambda spark, d: table(spark, d, "lineitem").groupBy(F.col("l_linestatus").alias("status")).pivot("l_returnflag", ["A", "N", "R"]).count().na.fill(0).select("status", F.col("A").alias("a"), F.col("N").alias("n"), F.col("R").alias("r"))
)
query("o33_filter_having", _STAT + " select list_id, count(*) filter (where gap = 1) as ones, count(*) as n from g group by 1 having count(*) >= 100")(lambda spark, d: stats.gaps(_p(spark, d, "month_orders")).groupBy("list_id").agg(F.count_if(F.col("gap") == 1).alias("ones"), F.count("*").alias("n")).where("n >= 100"))
query("o34_regression", family_cte("prio_orders") + " select list_id, round(regr_slope(key, pos), 6) as slope, round(regr_r2(key, pos), 6) as r2 from p group by 1")(lambda spark, d: _p(spark, d).groupBy("list_id").agg(F.round(F.regr_slope("key", "pos"), 6).alias("slope"), F.round(F.regr_r2("key", "pos"), 6).alias("r2")))

# --- windows ---

_N = ", n as (select list_id, count(*) as n, substr(list_id, 1, 1) as g from p group by 1)"
_DF, _DF_ALL = family_cte("doc_terms") + _N, family_cte("doc_terms_all") + _N


def _df(spark, d, f: str = "doc_terms") -> DataFrame:
    return _lengths(_p(spark, d, f)).withColumn("g", F.substring("list_id", 1, 1))


for _all, _sql, _f in (("", _DF, "doc_terms"), ("_all", _DF_ALL, "doc_terms_all")):
    query(f"o35_ranking_windows{_all}", _sql + " select list_id, row_number() over (partition by g order by n desc, list_id) as rn, rank() over (partition by g order by n desc) as rk, dense_rank() over (partition by g order by n desc) as dr from n")(lambda spark, d, f=_f: _df(spark, d, f).select("list_id", F.row_number().over(_by_group("list_id")).alias("rn"), F.rank().over(_by_group()).alias("rk"), F.dense_rank().over(_by_group()).alias("dr")))
for _all, _sql, _f in (("", _DF, "doc_terms"), ("_all", _DF_ALL, "doc_terms_all")):
    query(f"o36_distribution_windows{_all}", _sql + " select list_id, ntile(4) over (partition by g order by n desc, list_id) as nt, round(percent_rank() over (partition by g order by n desc), 6) as pr, round(cume_dist() over (partition by g order by n desc), 6) as cd from n")(lambda spark, d, f=_f: _df(spark, d, f).select("list_id", F.ntile(4).over(_by_group("list_id")).alias("nt"), F.round(F.percent_rank().over(_by_group()), 6).alias("pr"), F.round(F.cume_dist().over(_by_group()), 6).alias("cd")))
query("o37_offset_windows", family_cte("type_events") + " select list_id, pos, lag(key, 2) over w as two_before, lead(key) over w as after from p window w as (partition by list_id order by pos)")(lambda spark, d: _p(spark, d, "type_events").select("list_id", "pos", F.lag("key", 2).over(_by_pos()).alias("two_before"), F.lead("key").over(_by_pos()).alias("after")))
query("o38_value_windows", family_cte("type_events") + " select list_id, pos, first_value(key) over w as f, last_value(key) over w as l, nth_value(key, 3) over w as t from p window w as (partition by list_id, pos // 64 order by pos rows between unbounded preceding and unbounded following)")(lambda spark, d: _p(spark, d, "type_events").select("list_id", "pos", F.first("key").over(_by_page()).alias("f"), F.last("key").over(_by_page()).alias("l"), F.nth_value("key", 3).over(_by_page()).alias("t")))
query("o39_rows_frame", family_cte("type_events") + ", g as (select *, key - lag(key) over (partition by list_id order by pos) as gap from p) select list_id, pos, round(avg(gap) over (partition by list_id order by pos rows between 31 preceding and current row), 6) as mean from g")(lambda spark, d: stats.gaps(_p(spark, d, "type_events")).select("list_id", "pos", F.round(F.avg("gap").over(_by_pos().rowsBetween(-31, 0)), 6).alias("mean")))
query("o40_range_frame", family_cte("type_events") + " select list_id, key, count(*) over (partition by list_id order by key range between 1000 preceding and current row) as near from p")(lambda spark, d: _p(spark, d, "type_events").select("list_id", "key", F.count("*").over(Window.partitionBy("list_id").orderBy("key").rangeBetween(-1000, 0)).alias("near")))
query("o41_islands", family_cte("zoned_orders") + ", i as (select list_id, key - pos as g, count(*) as n, min(key) as lo from p group by 1, 2) select list_id, lo, n from i where n >= 5")(lambda spark, d: _p(spark, d, "zoned_orders").groupBy("list_id", (F.col("key") - F.col("pos")).alias("g")).agg(F.min("key").alias("lo"), F.count("*").alias("n")).where("n >= 5").select("list_id", "lo", "n"))
query("o42_top_with_offset", _DF + " select list_id, n from n order by n desc, list_id limit 20 offset 5")(lambda spark, d: _df(spark, d).orderBy(F.desc("n"), "list_id").offset(5).limit(20).select("list_id", "n"))
for _all, _sql, _f in (("", _DF, "doc_terms"), ("_all", _DF_ALL, "doc_terms_all")):
    query(f"o43_top_per_group{_all}", _sql + " select g, list_id, n from n qualify row_number() over (partition by g order by n desc, list_id) <= 3")(lambda spark, d, f=_f: _df(spark, d, f).withColumn("rn", F.row_number().over(_by_group("list_id"))).where("rn <= 3").select("g", "list_id", "n"))

# --- sets ---

_SETS = family_cte("month_orders")


def _keys(spark, d):
    p = _p(spark, d, "month_orders")
    a, b = (p.where(F.col("list_id") == m).select((F.col("key") % 500).alias("k")) for m in ("1995-03", "1995-04"))
    return a, b


for _name, _sql, _fn in (
    ("o44_union_all", "union all", lambda a, b: a.unionByName(b)),
    ("o44_union", "union", lambda a, b: a.unionByName(b).distinct()),
    ("o45_intersect", "intersect", lambda a, b: a.intersect(b)),
    ("o45_intersect_all", "intersect all", lambda a, b: a.intersectAll(b)),
    ("o46_except", "except", lambda a, b: a.subtract(b)),
    ("o46_except_all", "except all", lambda a, b: a.exceptAll(b)),
):
    query(_name, _SETS + f" select key % 500 as k from p where list_id = '1995-03' {_sql} select key % 500 as k from p where list_id = '1995-04'")(lambda spark, d, f=_fn: f(*_keys(spark, d)))

# --- functions ---

query("o47_string_functions", "select item_id, lower(text) as l, length(text) as n, instr(text, 'th') as i, md5(text) as m, split_part(text, ' ', 2) as w, substr(text, 3, 5) as s, concat_ws('-', item_id::varchar, left(text, 2)) as c, regexp_replace(text, '[aeiou]', '_', 'g') as r from benchmark")(
    lambda spark, d: table(spark, d, "benchmark").select("item_id", F.lower("text").alias("l"), F.length("text").cast("long").alias("n"), F.instr("text", "th").cast("long").alias("i"), F.md5("text").alias("m"), F.split_part("text", F.lit(" "), F.lit(2)).alias("w"), F.substring("text", 3, 5).alias("s"), F.concat_ws("-", F.col("item_id").cast("string"), F.left("text", F.lit(2))).alias("c"), F.regexp_replace("text", "[aeiou]", "_").alias("r"))
)
query("o48_hosts", "select regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) as host, count(*) as pages from pages group by 1")(lambda spark, d: table(spark, d, "pages").groupBy(F.parse_url(F.col("url"), F.lit("HOST")).alias("host")).agg(F.count("*").alias("pages")))
query("o49_date_functions", "select date_trunc('month', l_shipdate)::timestamp as month, year(l_shipdate) as y, month(l_shipdate) as m, sum(date_diff('day', date '1992-01-01', l_shipdate::date))::bigint as days from lineitem group by 1, 2, 3")(
    lambda spark, d: table(spark, d, "lineitem").groupBy(F.date_trunc("month", "l_shipdate").cast("timestamp_ntz").alias("month"), F.year("l_shipdate").cast("long").alias("y"), F.month("l_shipdate").cast("long").alias("m")).agg(F.sum(F.datediff(F.col("l_shipdate").cast("date"), F.lit("1992-01-01").cast("date"))).alias("days"))
)
query("o50_math_and_bits", "select o_orderkey as k, o_orderkey // 7 as q, o_orderkey % 7 as r, bit_count(o_orderkey)::int as b, round(log2(o_orderkey + 1), 6) as l, (o_orderkey << 3) as s, greatest(o_orderkey, o_custkey) as g, xor(o_orderkey, o_custkey) as x from orders")(
    lambda spark, d: table(spark, d, "orders").select(F.col("o_orderkey").alias("k"), F.call_function("div", F.col("o_orderkey"), F.lit(7)).alias("q"), F.pmod("o_orderkey", F.lit(7)).alias("r"), F.bit_count("o_orderkey").alias("b"), F.round(F.log2(F.col("o_orderkey") + 1), 6).alias("l"), F.shiftleft("o_orderkey", 3).alias("s"), F.greatest("o_orderkey", "o_custkey").alias("g"), F.col("o_orderkey").bitwiseXOR(F.col("o_custkey")).alias("x"))
)


@query("o51_array_functions", family_cte("cust_orders") + ", a as (select list_id, list(key order by key) as k from p group by 1) select list_id, list_sum(list_transform(range(2, len(k) + 1), lambda i: k[i] - k[i - 1]))::bigint as gaps, list_aggregate(list_filter(k, lambda x: x % 2 = 0), 'count')::bigint as even, k[1] + k[len(k)] as ends, len(k[2:4]) as mid from a")
def _(spark, d):
    a = _p(spark, d, "cust_orders").groupBy("list_id").agg(F.array_sort(F.collect_list("key")).alias("k"))
    gaps = F.zip_with(F.slice("k", 2, F.size("k")), F.slice("k", F.lit(1), F.size("k") - 1), lambda x, y: x - y)
    total = F.when(F.size("k") > 1, F.aggregate(gaps, F.lit(0).cast("long"), lambda s, x: s + x))
    return a.select("list_id", total.alias("gaps"), F.size(F.filter("k", lambda x: x % 2 == 0)).cast("long").alias("even"), (F.element_at("k", 1) + F.element_at("k", -1)).alias("ends"), F.size(F.slice("k", 2, 3)).cast("long").alias("mid"))


@query("o52_array_sets", family_cte("cust_orders") + ", a as (select list_id, list(key % 50 order by key) as k from p group by 1) select a.list_id, len(list_distinct(list_intersect(a.k, b.k))) as both, len(list_distinct(list_concat(a.k, b.k))) as either, len(list_distinct(list_filter(a.k, lambda x: not list_contains(b.k, x)))) as only from a, a b where b.list_id = '1'")
def _(spark, d):
    a = _p(spark, d, "cust_orders").groupBy("list_id").agg(F.collect_list(F.col("key") % 50).alias("k"))
    b = a.where("list_id = '1'").select(F.col("k").alias("b"))
    return a.crossJoin(F.broadcast(b)).select("list_id", F.size(F.array_intersect("k", "b")).cast("long").alias("both"), F.size(F.array_union("k", "b")).cast("long").alias("either"), F.size(F.array_except("k", "b")).cast("long").alias("only"))


query("o53_explode_positions", family_cte("cust_orders") + " select list_id, pos, key from p where list_id in ('1', '2', '4')")(lambda spark, d: _p(spark, d, "cust_orders").where(F.col("list_id").isin("1", "2", "4")).groupBy("list_id").agg(F.array_sort(F.collect_list("key")).alias("k")).select("list_id", F.posexplode("k").alias("pos", "key")).withColumn("pos", F.col("pos").cast("long")))


@query("o54_maps", "with t as (select item_id, unnest(regexp_extract_all(lower(text), '[a-z]+')) as term from benchmark) select item_id, term, count(*) as tf from t group by 1, 2")
def _(spark, d):
    t = table(spark, d, "benchmark").select("item_id", F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("term")).groupBy("item_id", "term").agg(F.count("*").alias("tf"))
    m = t.groupBy("item_id").agg(F.map_from_entries(F.collect_list(F.struct("term", "tf"))).alias("m"))
    return m.select("item_id", F.explode("m").alias("term", "tf"))


query("o55_json", "select event_id, (props->>'$.k')::int as k from events")(lambda spark, d: table(spark, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k")))
query("o56_array_columns", "select label::varchar as list_id, vec_id as key, len(embedding) as n, round(embedding[1]::double, 5) as first from embeddings")(lambda spark, d: table(spark, d, "embeddings").select(F.col("label").cast("string").alias("list_id"), F.col("vec_id").alias("key"), F.size("embedding").cast("long").alias("n"), F.round(F.element_at("embedding", 1).cast("double"), 5).alias("first")))

# --- streams ---


def _events(spark, d) -> DataFrame:
    return table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))


_DAY = "select event_type, epoch_us(time_bucket(interval '1 day', ts, timestamp '1970-01-01')) as start_us, count(*) as n, min(event_id) as first_key, max(event_id) as last_key from events group by 1, 2"
query("o57_tumbling_windows", _DAY)(lambda spark, d: st.windowed(_events(spark, d), "1 day"))
query("o57_tumbling_windows_stream", _DAY)(lambda spark, d: st.run_once(st.windowed(st.event_stream(spark, d), "1 day", late="60 days"), "complete"))
query("o58_sliding_windows", "with s as (select *, epoch_us(ts) as us, unnest([0, 1, 2, 3]) as k from events) select event_type, ((us // 21600000000) - k) * 21600000000 as start_us, count(*) as n, min(event_id) as first_key, max(event_id) as last_key from s group by 1, 2")(lambda spark, d: st.windowed(_events(spark, d), "1 day", "6 hours"))
query("o59_session_windows", "with e as (select user_id, epoch_us(ts) as us from events), b as (select *, case when us - lag(us) over (partition by user_id order by us) < 3600000000 then 0 else 1 end as nw from e), s as (select *, sum(nw) over (partition by user_id order by us rows unbounded preceding) as s from b) select user_id, min(us) as start_us, max(us) + 3600000000 as end_us, count(*) as n from s group by user_id, s")(lambda spark, d: st.sessions(_events(spark, d), "1 hour"))
query("o60_watermark")(lambda spark, d: st.run_once(st.windowed(st.event_stream(spark, d), "1 day", late="1 hour")))
query("o61_stream_dedup", "select event_type, count(*) as n from events group by 1")(lambda spark, d: st.run_once(st.event_stream(spark, d).withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type")).groupBy("event_type").agg(F.count("*").alias("n")))


@query("o62_stream_static_join", "select e.event_id, c.c_mktsegment as segment from events e join customer c on c.c_custkey = e.user_id where e.event_type = 'purchase'")
def _(spark, d):
    c = table(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return st.run_once(st.event_stream(spark, d).where("event_type = 'purchase'").join(c, "user_id").select("event_id", "segment"))


@query("o62_stream_stream_join", "select v.event_id as view_id, p.event_id as purchase_id from events v join events p on v.user_id = p.user_id and v.event_type = 'view' and p.event_type = 'purchase' and p.ts >= v.ts and p.ts <= v.ts + interval 1 hour")
def _(spark, d):
    e = st.event_stream(spark, d)
    v = e.where("event_type = 'view'").select(F.col("user_id").alias("u"), F.col("ts").alias("vts"), F.col("event_id").alias("view_id")).withWatermark("vts", "60 days")
    p = e.where("event_type = 'purchase'").select("user_id", F.col("ts").alias("pts"), F.col("event_id").alias("purchase_id")).withWatermark("pts", "60 days")
    return st.run_once(v.join(p, F.expr("u = user_id and pts >= vts and pts <= vts + interval 1 hour")).select("view_id", "purchase_id"))


@query("o63_stateful_buffer", "select event_type, count(*) as n, max(event_id) as last_key from events group by 1")
def _(spark, d):
    path = new_path(spark, "state")
    q = st.stateful_lengths(st.event_stream(spark, d)).writeStream.outputMode("update").trigger(availableNow=True).option("checkpointLocation", path + "-progress")
    q.foreachBatch(lambda df, no: df.write.mode("append").parquet(path)).start().awaitTermination()
    return spark.read.schema("event_type string, n long, last_key long").parquet(path).groupBy("event_type").agg(F.max("n").alias("n"), F.max("last_key").alias("last_key"))


# --- user functions ---


@F.pandas_udf(T.LongType())
def _zigzag_pandas(v: pd.Series) -> pd.Series:
    a = v.to_numpy()
    return pd.Series((a << 1) ^ (a >> 63))


@F.pandas_udf(T.DoubleType())
def _lower_bound(key: pd.Series) -> float:
    import math

    n, u = len(key), int(key.max()) + 1
    return (math.lgamma(u + 1) - math.lgamma(n + 1) - math.lgamma(u - n + 1)) / math.log(2)


query("o64_scalar_pandas_udf", "select o_orderkey - 500 as v, case when o_orderkey < 500 then (500 - o_orderkey) * 2 - 1 else (o_orderkey - 500) * 2 end as z from orders")(lambda spark, d: table(spark, d, "orders").select((F.col("o_orderkey") - 500).alias("v"), _zigzag_pandas(F.col("o_orderkey") - 500).alias("z")))


@query("o65_grouped_map", family_cte("prio_orders") + " select list_id, count(*) as n, max(key) - min(key) as spread from p group by 1")
def _(spark, d):
    def run(g: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame({"list_id": [g["list_id"].iloc[0]], "n": [len(g)], "spread": [int(g["key"].max() - g["key"].min())]})

    return _p(spark, d).groupBy("list_id").applyInPandas(run, "list_id string, n long, spread long")


query("o66_grouped_aggregate_udf", family_cte("prio_orders") + " select list_id, round((lgamma(max(key) + 2) - lgamma(count(*) + 1) - lgamma(max(key) + 2 - count(*))) / ln(2), 2) as bits from p group by 1")(lambda spark, d: _p(spark, d).groupBy("list_id").agg(F.round(_lower_bound("key"), 2).alias("bits")))


@query("o67_table_function", family_cte("type_events") + " select list_id, pos, key from p")
def _(spark, d):
    register(spark)
    stored(compress(_p(spark, d, "type_events")), "segments").createOrReplaceTempView("lpc_segments")
    return spark.sql("select g.list_id, t.pos, t.key from lpc_segments g, lateral decode_segment(g.s, g.dx, g.dy, g.x_lo, g.y_lo, g.residuals) t")


@query("o68_sql_functions", "select i as x, case when i = 0 then 0 else (1::bigint << (floor(log2(i))::int + 1)) - 1 end as scaled, case when i = 0 then 0 else floor(log2(i))::int + 2 end as bits, 2 * i as z, round(sqrt(i) * 4.553383797572, 3) as e from (select o_orderkey as i from orders)")
def _(spark, d):
    register(spark)
    table(spark, d, "orders").select(F.col("o_orderkey").alias("id")).createOrReplaceTempView("lpc_orders")
    return spark.sql("select id as x, lpc_scale_eps(id) as scaled, lpc_residual_bits(id) as bits, lpc_zigzag(id) as z, round(lpc_eps_star(cast(id as double)), 3) as e from lpc_orders")


@query("o68_sql_predict", family_cte("type_events") + " select list_id, pos, key from p")
def _(spark, d):
    register(spark)
    stored(compress(_p(spark, d, "type_events")), "segments").createOrReplaceTempView("lpc_segments")
    return spark.sql("select list_id, s + i as pos, lpc_predict(s + i, dx, dy, x_lo, y_lo) + r as key from lpc_segments lateral view posexplode(residuals) x as i, r")


