"""Headline timings: prints one JSON line.

BENCH_SF_DIR (default /root/testdata/sf0.1), BENCH_CPUS (default 4). Every query is
run into the noop sink, after one run that warms code and caches.
"""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    cpus = int(os.environ.get("BENCH_CPUS", "4"))
    d = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(2 * cpus))
        .config("spark.driver.memory", "8g")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")

    from learned_postings.baselines import codecs as bl
    from learned_postings.operators import codec, listops, partition, stats
    from learned_postings.operators import measures as mea
    from learned_postings.operators.codec import Options, compress, decode
    from learned_postings.plans.core_queries import text_workload
    from learned_postings.plans.storage import stored
    from learned_postings.sources.lists import family

    took: dict[str, float] = {}
    measures: dict[str, float] = {}

    def run(name: str, make, repeats: int = 2) -> None:
        times = []
        for _ in range(repeats):
            t = time.perf_counter()
            make().write.format("noop").mode("overwrite").save()
            times.append(time.perf_counter() - t)
        took[name] = round(min(times), 3)

    def space(name: str, sizes) -> None:
        r = sizes.agg(F.sum("bits").alias("b"), F.sum("n").alias("n")).first()
        measures[f"bits_per_int_{name}"] = round(float(r.b) / float(r.n), 3)

    corpora = {f: stored(family(spark, d, f), "postings") for f in ("rowpos_flag", "doc_terms", "zoned_orders")}
    for f, p in corpora.items():
        n = p.count()
        run(f"page_stats_{f}", lambda p=p: stats.page_stats(p))
        for label, o in (("lpc", Options()), ("lpc_rg", Options(codec="lpc_rg", eps_policy="rg")), ("swing", Options(fitter="swing")), ("spline", Options(fitter="spline"))):
            run(f"build_{label}_{f}", lambda p=p, o=o: compress(p, o), 1)
            c = stored(compress(p, o), "compressed")
            run(f"decode_{label}_{f}", lambda c=c: decode(c))
            space(f"{label}_{f}", codec.size_bits(c, o))
            measures[f"build_ns_per_int_{label}_{f}"] = round(took[f"build_{label}_{f}"] / n * 1e9, 1)
            measures[f"decode_ns_per_int_{label}_{f}"] = round(took[f"decode_{label}_{f}"] / n * 1e9, 1)
            if label == "lpc":
                run(f"decode_lanes_{f}", lambda c=c: decode(c, "lanes"))
    for name in ("bytecode", "pef", "optpfor", "simple16"):
        p = corpora["rowpos_flag"]
        run(f"build_{name}_rowpos_flag", lambda name=name: bl.encode(p, name), 1)
        e = stored(bl.encode(p, name), "encoded")
        run(f"decode_{name}_rowpos_flag", lambda e=e, name=name: bl.decode(e, name), 1)
        space(f"{name}_rowpos_flag", bl.size_bits(e))

    p = corpora["doc_terms"]
    s = stored(compress(p, page_size=64), "segments")
    w = stored(text_workload(p), "workload")
    for arity in (2, 3, 4, 5):
        own = stored(w.where(F.col("arity") == arity), "queries")
        q = max(1, own.select("query_id").distinct().count())
        run(f"intersect_{arity}_terms", lambda own=own: listops.intersect_many(s, own, impl="auto"))
        run(f"union_{arity}_terms", lambda own=own: listops.union_many(s, own))
        measures[f"intersect_ms_per_query_{arity}"] = round(took[f"intersect_{arity}_terms"] / q * 1000, 2)
        measures[f"union_ms_per_query_{arity}"] = round(took[f"union_{arity}_terms"] / q * 1000, 2)
    seg = stored(compress(corpora["rowpos_flag"]), "segments")
    probes = stored(spark.range(100_000).select((F.col("id") % 5).alias("query_id"), F.lit("R").alias("list_id"), F.pmod(F.xxhash64("id"), F.lit(100_000)).alias("pos")), "probes")
    run("random_access_100k", lambda: listops.random_access(seg, probes))
    cand = stored(spark.range(20_000).select(F.lit(1).cast("long").alias("query_id"), F.lit("R").alias("list_id"), (F.col("id") * 29).alias("key")), "candidates")
    run("next_geq_20k", lambda: listops.next_geq(seg, cand))
    measures["ratio_lpc_over_rg_rowpos_flag"] = round(measures["bits_per_int_lpc_rowpos_flag"] / measures["bits_per_int_lpc_rg_rowpos_flag"], 3)

    # Further measures, of our own runs: rows (codec, corpus, arity, ms), not part of the headline.
    rows: list[tuple[str, str, int, float]] = []

    def seconds(make, repeats: int) -> float:
        make().write.format("noop").mode("overwrite").save()
        t = time.perf_counter()
        for _ in range(repeats):
            make().write.format("noop").mode("overwrite").save()
        return (time.perf_counter() - t) / repeats

    p = corpora["doc_terms"]
    n, repeats = p.count(), int(os.environ.get("BENCH_REPEATS", "2"))
    stores = {"lpc": s}
    for name in ("bytecode", "optpfor", "pef", "simple16", "qmx", "bic", "rice"):
        c = bl.get(name, p)
        measures[f"build_ns_per_int_{name}_doc_terms"] = round(seconds(lambda c=c: bl.encode(p, c), 1) / n * 1e9, 1)
        e = stored(bl.encode(p, c), "encoded")
        measures[f"decode_ns_per_int_{name}_doc_terms"] = round(seconds(lambda e=e, c=c: bl.decode(e, c), repeats) / n * 1e9, 1)
        space(f"{name}_doc_terms", bl.size_bits(e))
        if name in ("bytecode", "optpfor", "pef"):
            stores[name] = bl.lists(e, c)
    few = stored(spark.range(20_000).select(F.lit(1).cast("long").alias("query_id"), F.lit("in").alias("list_id"), F.pmod(F.xxhash64("id"), F.lit(500)).alias("pos")).distinct(), "probes")
    for name, x in stores.items():
        measures[f"random_access_ms_{name}"] = round(seconds(lambda x=x: listops.random_access(x, few), 1) * 1000, 1)
        for arity in (2, 3, 4, 5):
            own = stored(w.where(F.col("arity") == arity), "queries")
            q = max(1, own.select("query_id").distinct().count())
            rows.append((name, "doc_terms", arity, seconds(lambda own=own, x=x: listops.intersect_many(x, own, impl="auto"), 1) / q * 1000))
    ms = spark.createDataFrame(rows, "codec string, corpus string, arity int, ms double")
    for r in mea.by_arity(ms).collect():
        measures[f"intersect_mean_ms_{r.codec}"] = round(r.mean_ms, 2)
    measures["intersect_speedup"] = round(mea.speedup(ms, ["lpc"]).first().speedup, 3)
    points = [(c, measures[f"bits_per_int_{c}_doc_terms"], measures[f"decode_ns_per_int_{c}_doc_terms"]) for c in ("lpc", "lpc_rg", "bytecode", "optpfor", "pef", "simple16", "qmx", "bic", "rice")]
    best = mea.pareto(spark.createDataFrame(points, "codec string, space double, time double"))
    pages = stored(stats.page_stats(corpora["zoned_orders"], 256), "pages")
    for method in ("greedy", "dp"):
        measures[f"partition_seconds_{method}"] = round(seconds(lambda m=method: partition.partition(pages, m, 64), 1), 3)
    pareto = sorted(r.codec for r in best.collect())

    print(json.dumps({"metric": "headline_total_seconds", "value": round(sum(took.values()), 3), "unit": "sec", "queries": took, "measures": measures, "pareto": pareto, "by_arity": [[c, k, a, round(x, 2)] for c, k, a, x in rows], "sf": os.path.basename(d.rstrip("/")), "cpus": cpus}))


if __name__ == "__main__":
    main()
