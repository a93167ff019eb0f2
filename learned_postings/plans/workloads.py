"""The experiments, as rows of results; timings belong to bench.py."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..baselines import codecs as bl
from ..operators import codec, listops, measures, partition, stats
from ..operators.codec import Options, compress, decode
from ..sources.lists import build_postings, family, family_cte, family_keys
from .core_queries import _MANY, WORKLOAD_SQL, constant_samples, eps_sweep, text_workload
from .registry import query
from .storage import stored


def _all(parts) -> DataFrame:
    return reduce(DataFrame.unionByName, list(parts))


def _bits(compressed: DataFrame, o: Options, **tags) -> DataFrame:
    s = codec.size_bits(compressed, o).agg(F.sum("n").alias("n"), F.sum("segments").alias("segments"), F.sum("blocks").alias("blocks"), F.sum("bits").alias("bits"))
    return s.select(*[F.lit(v).alias(k) for k, v in tags.items()], "n", "segments", "blocks", (F.col("bits") / F.col("n")).alias("bits_per_int"))


def _bits_of(p: DataFrame, every: list[Options], tags: list[dict]) -> DataFrame:
    """The rows of _bits for each of the options, all in one pass."""
    s = codec.sizes(p, [codec.way(o) for o in every]).groupBy("way").agg(F.sum("n").alias("n"), F.sum("segments").alias("segments"), F.sum("blocks").alias("blocks"), F.sum("bits").alias("bits"))
    tag = F.array(*[F.struct(*[F.lit(v).alias(k) for k, v in t.items()]) for t in tags])
    return s.withColumn("tag", F.get(tag, F.col("way").cast("int"))).select("tag.*", "n", "segments", "blocks", (F.col("bits") / F.col("n")).alias("bits_per_int"))


@query("w1_fitters_at_fixed_bounds")
def _(spark, d):
    """Segments and space of the four fitters at bounds 63 and 64."""
    out = []
    for f in ("rowpos_flag", "zoned_orders", "doc_terms"):
        every = [Options(fitter=x, eps=e) for x in ("optimal", "greedy", "swing", "spline") for e in (63, 64)]
        out.append(_bits_of(stored(family(spark, d, f), "postings"), every, [{"family": f, "fitter": o.fitter, "eps": o.eps, "parallel": o.fitter != "spline"} for o in every]))
    return _all(out)


@query("w2_corpus_statistics")
def _(spark, d):
    out = []
    # The cut families are the lists of 64 keys or more of those of all terms.
    for f, cut in (("doc_terms_all", "doc_terms"), ("page_terms_all", "page_terms"), ("supp_orders", None), ("month_orders", None)):
        p = stored(family(spark, d, f), "postings")
        s, c = stored(stats.list_stats(p), "stats"), stored(stats.segment_counts(p, [31, 63, 127]), "counts")
        for name, least in ((f, 1), (cut, 64)):
            if name:
                v = stats.hardness_of(c.where(F.col("n") >= least)).agg(*[F.max(F.when(F.col("eps") == e, F.col("v"))).alias(f"v_{e}") for e in (31, 63, 127)])
                out.append(stats.corpus_of(s.where(F.col("n") >= least)).withColumn("corpus", F.lit(name)).crossJoin(F.broadcast(v)))
    return _all(out)


@query("w3_constant_estimation")
def _(spark, d):
    return stats.fit_constant(constant_samples(spark, d), [0.01, 0.02, 0.05, 0.1, 0.2, 0.5, 1.0, 2.0, 5.0])


@query("w4_block_variance")
def _(spark, d):
    return _all(stats.variance_profile(stats.page_stats(family(spark, d, f), k)).withColumn("family", F.lit(f)).withColumn("page_size", F.lit(k)) for f in ("zoned_orders", "rowpos_flag", "prio_orders", "doc_terms") for k in (128, 1024))


@query("w5_bound_sweep")
def _(spark, d):
    return _all(eps_sweep(spark, d, f).withColumn("family", F.lit(f)) for f in ("rowpos_flag", "zoned_orders", "uniform", "uniform_three"))


@query("w6_greedy_against_exact")
def _(spark, d):
    """Cost of greedy and exact partitions by the number of blocks: by the model, and in bits after compression with and without scaled bounds."""
    out = []
    for f in ("prio_orders", "zoned_orders", "rowpos_flag", "type_events"):
        p = stored(family(spark, d, f), "postings")
        # Pages of 16 keys or, for longer lists, so many that the exact method takes at most 1,024 pages.
        longest = p.groupBy("list_id").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 1
        size = max(16, -(-longest // 1024))
        pages = stored(stats.page_stats(p, size), "pages")
        for m in (1, 4, 16, 64, 256, 1024):
            g, e = (partition.partition(pages, method, m).groupBy("list_id").agg(F.sum("model_bits").alias(method)) for method in ("greedy", "dp"))
            model = g.join(e, "list_id").select("list_id", F.col("greedy").alias("greedy_bits"), F.col("dp").alias("exact_bits"))
            for scale in (True, False):
                if m not in (16, 256):
                    continue
                both = [(x, Options(page_size=size, partition=x, max_blocks=m, scale=scale)) for x in ("greedy", "dp")]
                real = [codec.size_bits(compress(p, o), o).select("list_id", F.col("bits").alias(f"{x}_{'scaled' if scale else 'plain'}")) for x, o in both]
                model = model.join(real[0], "list_id").join(real[1], "list_id")
            for c in ("greedy_scaled", "dp_scaled", "greedy_plain", "dp_plain"):
                if c not in model.columns:
                    model = model.withColumn(c, F.lit(None).cast("long"))
            out.append(model.select(F.lit(f).alias("family"), "list_id", F.lit(m).alias("m"), "greedy_bits", "exact_bits", (F.col("greedy_bits") / F.col("exact_bits")).alias("ratio"), "greedy_scaled", "dp_scaled", "greedy_plain", "dp_plain"))
    return _all(out)


@query("w7_page_sizes")
def _(spark, d):
    p = stored(family(spark, d, "zoned_orders"), "postings")
    return _all(_bits(compress(p, o), o, page_size=o.page_size) for o in (Options(page_size=k) for k in (64, 128, 256, 512, 1024, 2048, 4096)))


@query("w8_space_of_codecs")
def _(spark, d):
    every = ("bytecode", "optvbyte", "bic", "delta", "gamma", "rice", "pef", "dint", "fastpfor", "optpfor", "simple16", "qmx", "bitpack", "pfor")
    out = []
    for f in ("doc_terms", "supp_orders", "rowpos_flag", "zoned_orders"):
        p = stored(family(spark, d, f), "postings")
        ways = {"lpc": codec.way(Options()), "lpc_rg": codec.way(Options(codec="lpc_rg", eps_policy="rg")), "prior_seg": bl.prior_segments_size, "prior_gen": bl.prior_general_size}
        s = codec.sizes(p, list(ways.values())).groupBy("list_id").agg(F.max("n").alias("n"), *[F.sum(F.when(F.col("way") == i, F.col("bits"))).alias(c) for i, c in enumerate(ways)])
        out += [measures.bits_per_int_of(s, tuple(ways), f), measures.bits_per_int_of(bl.coded_sizes(p, every), every, f), measures.bits_per_int(bl.entropy_bound(p), "entropy", f)]
    return _all(out)


_PROBE = ", q as (select query_id, list_id, ('0x' || substr(md5(query_id || '/' || i), 1, 8))::bigint % n as pos from (select row_number() over (order by count(*) desc, list_id) - 1 as query_id, list_id, count(*) as n from p group by list_id qualify query_id < 5) x, (select i::bigint as i from range(1000) t(i)))"


@query("w9_random_access", family_cte("supp_orders") + _PROBE + " select distinct q.query_id, q.list_id, q.pos, p.key from q join p using (list_id, pos)")
def _(spark, d):
    p = stored(family(spark, d, "supp_orders"), "postings")
    n = p.groupBy("list_id").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "list_id").limit(5)
    n = n.withColumn("query_id", (F.row_number().over(Window.orderBy(F.desc("n"), "list_id")) - 1).cast("long"))
    i = F.conv(F.substring(F.md5(F.concat_ws("/", F.col("query_id").cast("string"), F.col("id").cast("string"))), 1, 8), 16, 10).cast("long")
    probes = n.crossJoin(F.broadcast(spark.range(1000))).select("query_id", "list_id", (i % F.col("n")).alias("pos")).distinct()
    return listops.random_access(compress(p), probes)


def _text(spark, d, o: Options):
    p = stored(family(spark, d, "doc_terms"), "postings")
    c = compress(p, o)
    return stored(codec.to_segments(c) if o.codec == "lpc_rg" else c, "segments"), text_workload(p)


for _c in ("lpc", "lpc_rg"):

    @query(f"w10_intersection_{_c}", _MANY)
    def _(spark, d, c=_c):
        return listops.intersect_many(*_text(spark, d, Options(codec=c, page_size=64)), impl="auto")

    @query(f"w11_union_{_c}", WORKLOAD_SQL + " select distinct query_id, key from w join p using (list_id)")
    def _(spark, d, c=_c):
        return listops.union_many(*_text(spark, d, Options(codec=c, page_size=64)))


_REAL = (
    "with r as (select distinct l_orderkey as key, l_returnflag as flag, strftime(l_shipdate, '%Y') as y, l_suppkey % 10 as s from lineitem) "
    "select a.key from (select distinct key from r where flag = 'R') a join (select distinct key from r where y = '1994') b using (key) join (select distinct key from r where s = 3) c using (key)"
)


@query("w10_attribute_intersection", _REAL)
def _(spark, d):
    li = spark.read.parquet(f"{d}/lineitem.parquet").select("l_orderkey", "l_returnflag", "l_shipdate", "l_suppkey")
    terms = F.array(F.concat(F.lit("flag:"), "l_returnflag"), F.concat(F.lit("year:"), F.year("l_shipdate").cast("string")), F.concat(F.lit("supp:"), (F.col("l_suppkey") % 10).cast("string")))
    p = stored(build_postings(li.select(F.explode(terms).alias("t"), "l_orderkey"), "t", "l_orderkey"), "postings")
    w = spark.createDataFrame([(1, "flag:R"), (1, "year:1994"), (1, "supp:3")], "query_id long, list_id string")
    return listops.intersect_many(compress(p), w).select("key")


@query("w12_decoders_agree", "select impl, 0::bigint as differing from (values ('expr'), ('lanes'), ('scalar'), ('lane_batches')) t(impl)")
def _(spark, d):
    p = stored(family(spark, d, "type_events"), "postings")
    c = stored(compress(p), "segments")
    forms = {**{i: decode(c, i) for i in ("expr", "lanes", "scalar")}, "lane_batches": listops.decode_lanes(listops.relayout(c))}
    return _all(measures.lossless(p, x).select(F.lit(i).alias("impl"), (F.col("missing") + F.col("added")).alias("differing")) for i, x in forms.items())


@query("w13_end_to_end_by_fitter")
def _(spark, d):
    out = []
    for f in ("doc_terms", "month_orders", "rowpos_flag", "supp_orders"):
        p = stored(family(spark, d, f), "postings")
        out += [_bits(compress(p, o), o, family=f, fitter=o.fitter) for o in (Options(fitter=x) for x in ("optimal", "swing", "spline"))]
    return _all(out)


@query("w14_length_caps")
def _(spark, d):
    """Space by list length, against two baselines."""
    p = stored(_all(family_keys(spark, d, f).select(F.concat_ws("/", F.lit(f), "list_id").alias("list_id"), "key") for f in ("rowpos_flag", "month_orders", "supp_orders")).transform(lambda x: build_postings(x, "list_id", "key")), "postings")
    out = []
    for cap in (10, 100, 1000, 10000):
        x = p.where(F.col("pos") < cap)
        out += [measures.bits_per_int(codec.size_bits(compress(x, o), o), o.codec, str(cap)) for o in (Options(), Options(codec="lpc_rg"))]
        out += [measures.bits_per_int(bl.size_bits(bl.encode(x, c)), c, str(cap)) for c in ("pef", "optpfor")]
    return _all(out)


@query("w15_residual_gap_histogram")
def _(spark, d):
    s = compress(family(spark, d, "rowpos_flag")).where("eps > 0 and n > 1")
    r = s.select("list_id", "seg_no", "eps", F.posexplode("residuals").alias("i", "r"))
    g = r.withColumn("gap", F.col("r") - F.lag("r").over(Window.partitionBy("list_id", "seg_no").orderBy("i"))).where("gap is not null")
    return g.select(F.width_bucket(F.col("gap") / (2 * F.col("eps")), F.lit(-1.0), F.lit(1.0), F.lit(20)).alias("bucket")).groupBy("bucket").agg(F.count("*").alias("n"))


@query("w16_ablations")
def _(spark, d):
    p = stored(family(spark, d, "zoned_orders"), "postings")
    grid = {
        "whole": Options(page_size=64), "one_block": Options(page_size=64, partition="none"), "unscaled": Options(page_size=64, scale=False), "unmerged": Options(page_size=64, merge=False),
        "fixed_blocks": Options(page_size=64, partition="fixed", block_pages=8), "exact": Options(page_size=64, partition="dp", max_blocks=64), "residual_gaps": Options(page_size=64, codec="lpc_rg"), "residual_gaps_wide": Options(page_size=64, codec="lpc_rg", eps_policy="rg"),
    }
    return _all(_bits(compress(p, o), o, variant=k) for k, o in grid.items())


@query("w17_update_rounds", "with e as (select user_id::varchar as list_id, case when event_type = 'error' then event_id - 1 else event_id end as key, case when event_type = 'error' then 'del' else 'ins' end as op, event_id as seq from events) select list_id, key from (select list_id, key, arg_max(op, seq) as op from e group by 1, 2) where op = 'ins'")
def _(spark, d):
    """Three rounds of ops, each merged into the segments before the next."""
    from ..operators.updates import compact
    from ..streaming.updates import event_ops

    ops = stored(event_ops(spark.read.parquet(f"{d}/events.parquet")), "ops")
    s = compress(ops.limit(0).select("list_id", F.lit(0).cast("long").alias("pos"), "key"))
    top = ops.agg(F.max("seq")).first()[0] or 0
    for k in range(3):
        part = ops.where((F.col("seq") * 3 >= k * (top + 1)) & (F.col("seq") * 3 < (k + 1) * (top + 1)))
        s = stored(compact(s, part), "segments")
    return decode(s).select("list_id", "key")


