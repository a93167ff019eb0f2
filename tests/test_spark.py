"""Compressed lists and their operators on Spark, edge cases, plans, and the entry contract."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from learned_postings.baselines import codecs as bl
from learned_postings.functions import exprs as X
from learned_postings.operators import codec, listops, partition, plafit, stats, unsorted, updates
from learned_postings.operators.codec import Options, compress, decode
from learned_postings.sources import store
from learned_postings.sources.lists import family


def frame(spark, lists):
    return spark.createDataFrame([(n, i, int(k)) for n, ks in lists.items() for i, k in enumerate(ks)], "list_id string, pos long, key long")


def rows(df):
    return sorted(map(tuple, df.collect()))


EDGE = {"one": [7], "two": [3, 9], "run": range(1000), "jump": [0, 1, 1 << 31, (1 << 32) - 1], "mixed": [*range(100), *range(5000, 9000, 37), 1 << 30]}


@pytest.mark.parametrize("o", [Options(), Options(codec="lpc_rg"), Options(residual_layout="packed", fitter="greedy"), Options(fitter="spline", page_size=64), Options(partition="dp", page_size=64), Options(partition="none", scale=False), Options(eps=0)])
def test_lossless_on_edge_lists(spark, o):
    p = frame(spark, EDGE)
    assert rows(decode(compress(p, o))) == rows(p)


def test_empty_lists(spark):
    p = frame(spark, {"a": [1]}).limit(0)
    assert decode(compress(p)).count() == 0 and decode(compress(p, codec="lpc_rg")).count() == 0


def test_wide_keys(spark):
    keys = np.cumsum(np.random.default_rng(0).integers(1, 1 << 40, 300))
    p = frame(spark, {"w": keys})
    assert rows(decode(compress(p, key_bits=64))) == rows(p)


def test_segment_counts_take_all_bounds_in_one_pass(spark):
    rng = np.random.default_rng(7)
    lists = {str(i): np.cumsum(rng.integers(1, 900, 1 + i % 9)) for i in range(60)}
    df = stats.segment_counts(frame(spark, lists), [3, 63, 511])
    assert {(r.list_id, r.eps): (r.n, r.segments) for r in df.collect()} == {(n, e): (len(k), len(plafit.optimal(k, 0, e))) for n, k in lists.items() for e in (3, 63, 511)}
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "MapInArrow" in plan and "FlatMapGroups" not in plan and "REPARTITION_BY_NUM" in plan


def test_scaled_draws_are_all_draws(spark):
    from hashlib import md5

    from learned_postings.plans.checked_queries import _draws

    lists = [(0, "a", 40), (1, "b", 7), (2, "c", 1), (3, "d", 3000)]
    df = _draws(spark.createDataFrame(lists, "query_id long, list_id string, n long"), 2500)
    want = {(q, x, int(md5(f"{q}/{i}".encode()).hexdigest()[:8], 16) % n) for q, x, n in lists for i in range(2500)}
    assert rows(df) == sorted(want)
    # Draws of lists that are whole stop: far more positions are no more work.
    assert _draws(spark.createDataFrame(lists[:3], "query_id long, list_id string, n long"), 1 << 34).count() == 48


def test_field_limits_are_kept(spark):
    df = spark.range(70000).select(F.lit("long").alias("list_id"), F.col("id").alias("pos"), (F.col("id") + F.call_function("div", "id", F.lit(40000)) * 40000000).alias("key"))
    c = compress(df).persist()
    assert rows(decode(c)) == rows(df)
    assert c.agg(F.max("dx"), F.max("dy")).first() < (1 << 16, 1 << 24)


@pytest.mark.parametrize("name", ["c7_scaled_eps", "e13_pair_words", "e1_predict", "e6_zigzag", "f6_field_limits", "m12_pareto", "m13_speedup", "m5_mean_by_arity", "m9_ratio_of_variants_constant_gaps", "o68_sql_functions"])
def test_query_reads_a_table(spark, sf, name):
    import __spark_entry__ as e

    df = e.queries()[name](spark, sf)
    assert df.inputFiles() and df.count()


def test_exact_bits_of_all_numbers_of_blocks(spark):
    rng = np.random.default_rng(3)
    keys = np.cumsum(np.concatenate([rng.integers(1, 2 + 40 * (k % 3), 40) for k in range(110)]))
    pages = stats.page_stats(frame(spark, {"a": keys, "b": keys[:30], "c": keys[::3]}), 16).persist()
    got = {(r.list_id, r.m): r.model_bits for r in partition.exact_bits(pages, [1, 2, 3, 8]).collect()}
    assert len(got) == 12
    for m in (1, 2, 3, 8):
        for r in partition.partition(pages, "dp", m).groupBy("list_id").agg(F.sum("model_bits").alias("b")).collect():
            assert got[r.list_id, m] == pytest.approx(r.b)
    apart = {(r.list_id, r.m): r.model_bits for r in partition.exact_bits(pages, [1, 2, 3, 8], direct=16).collect()}
    assert apart == pytest.approx(got)


def test_list_operators(spark):
    rng = np.random.default_rng(5)
    lists = {n: np.unique(rng.integers(0, 3000, k)) for n, k in (("a", 900), ("b", 500), ("c", 1200), ("d", 5))}
    s = compress(frame(spark, lists), page_size=64).persist()
    pairs = spark.createDataFrame([(1, "a", "b"), (2, "c", "d"), (3, "a", "a")], "query_id long, a string, b string")
    want = sorted((q, int(k)) for q, x, y in [(1, "a", "b"), (2, "c", "d"), (3, "a", "a")] for k in np.intersect1d(lists[x], lists[y]))
    for impl in ("join", "window", "nextgeq", "count"):
        assert rows(listops.intersect(s, pairs, impl)) == want, impl
    w = spark.createDataFrame([(1, x) for x in "abc"] + [(2, "a")] + [(3, "a"), (3, "none")], "query_id long, list_id string")
    three = np.intersect1d(np.intersect1d(lists["a"], lists["b"]), lists["c"])
    assert rows(listops.intersect_many(s, w)) == sorted([(1, int(k)) for k in three] + [(2, int(k)) for k in lists["a"]])
    assert rows(listops.union_many(s, w.where("query_id = 1"))) == [(1, int(k)) for k in np.unique(np.concatenate([lists[x] for x in "abc"]))]
    cand = spark.createDataFrame([(1, "a", c) for c in (-5, 0, 1500, 2999, 4000)], "query_id long, list_id string, key long")
    got = {r.candidate: r.key for r in listops.next_geq(s, cand).collect()}
    assert got == {c: next((int(k) for k in lists["a"] if k >= c), None) for c in got}
    assert rows(listops.decode_lanes(listops.relayout(s, 4))) == rows(frame(spark, lists))


def test_updates_and_compaction(spark):
    p = frame(spark, {"x": range(0, 2000, 3), "y": range(10)})
    s = compress(p, page_size=64)
    ops = spark.createDataFrame([("x", 1, "ins", 1), ("x", 3, "del", 2), ("x", 1, "del", 3), ("x", 1, "ins", 4), ("x", 5000, "ins", 5), ("z", 4, "ins", 6), ("y", 0, "del", 7)], "list_id string, key long, op string, seq long")
    want = sorted([("x", k) for k in ({*range(0, 2000, 3)} | {1, 5000}) - {3}] + [("y", k) for k in range(1, 10)] + [("z", 4)])
    assert rows(updates.read_merged(s, ops)) == want
    c = updates.compact(s, ops).persist()
    assert rows(decode(c).select("list_id", "key")) == want
    assert sorted((r.list_id, r.pos) for r in decode(c).collect()) == sorted((n, i) for n in "xyz" for i in range(sum(k[0] == n for k in want)))
    same, left = updates.compact_if_full(s, ops, 100)
    assert same is s and left is ops


def test_unsorted_values(spark):
    v = np.random.default_rng(1).integers(-50, 200, 777)
    seq = spark.createDataFrame([("s", i, int(x)) for i, x in enumerate(v)], "list_id string, pos long, value long")
    assert rows(unsorted.decode_unsorted(*unsorted.compress_unsorted(seq, 128), 128)) == rows(seq)


def test_store_skips(spark, tmp_path):
    p = frame(spark, {n: range(k, 9000 + k, 7) for k, n in enumerate("abcdef")})
    store.write_segments(compress(p, page_size=64, eps=3), f"file://{tmp_path}/s")
    df = store.read_segments(spark, f"file://{tmp_path}/s", ["c"], lo=4000, hi=4100)
    spark.conf.set("spark.sql.maxMetadataStringLength", "2000")
    plan = store.read_segments(spark, f"file://{tmp_path}/s", ["c"], lo=4000, hi=4100)._jdf.queryExecution().executedPlan().toString()
    spark.conf.unset("spark.sql.maxMetadataStringLength")
    assert "GreaterThanOrEqual(last_key,4000)" in plan and "list_bucket" in plan[plan.index("PartitionFilters") : plan.index("PushedFilters")]
    assert rows(decode(df).where("key between 4000 and 4100").select("key")) == [(k,) for k in range(2, 9002, 7) if 4000 <= k <= 4100]


def test_plain_decode_has_no_python_and_no_shuffle(spark, tmp_path):
    compress(frame(spark, EDGE)).write.parquet(f"file://{tmp_path}/s")
    plan = decode(spark.read.parquet(f"file://{tmp_path}/s"))._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Python" not in plan and "Arrow" not in plan


def test_probing_has_no_cross_join(spark):
    s = compress(frame(spark, EDGE))
    c = spark.createDataFrame([(1, "run", 5)], "query_id long, list_id string, key long")
    plan = listops.next_geq(s, c)._jdf.queryExecution().executedPlan().toString()
    assert "Cartesian" not in plan and "NestedLoop" not in plan


def test_segments_fall_with_the_bound(spark, sf):
    n = {r.eps: r.segments for r in stats.segment_counts(family(spark, "/root/testdata/sf0.01", "rowpos_flag").where("list_id = 'R'"), [7, 15, 31]).collect()}
    assert 2.5 < n[7] / n[15] < 5 and 2.5 < n[15] / n[31] < 5


def test_scaled_bounds(spark):
    got = [r.s for r in spark.createDataFrame([(e,) for e in (1, 2, 4, 7, 8, 63, 64)], "e long").select(X.scale_eps("e").alias("s")).collect()]
    assert got == [1, 3, 7, 7, 15, 63, 127]


def test_constant_gaps_cost_one_segment(spark):
    s = compress(frame(spark, {"run": range(0, 5000, 5)}))
    r = codec.size_bits(s).first()
    assert r.segments == 1 and r.bits == 136 + X.BLOCK_HEADER_BITS


def test_residual_gap_codec_is_smaller(spark):
    p = family(spark, "/root/testdata/sf0.01", "rowpos_flag").persist()
    bits = {c: codec.size_bits(compress(p, codec=c, eps_policy=e), Options()).agg(F.sum("bits")).first()[0] for c, e in (("lpc", "model"), ("lpc_rg", "rg"))}
    assert bits["lpc_rg"] < bits["lpc"]


def test_entry(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 6000
    assert set(e.oracle_sql()) <= set(e.queries())
    assert all(callable(f) for f in e.queries().values())


def test_list_operators_on_wide_keys(spark):
    rng = np.random.default_rng(8)
    base = np.cumsum(rng.integers(1, 1 << 36, 400))
    lists = {"a": base, "b": np.unique(np.append(base[::3], rng.integers(1, 1 << 44, 200))), "c": base[5::7]}
    s = compress(frame(spark, lists), key_bits=64, page_size=64).persist()
    pairs = spark.createDataFrame([(1, "a", "b"), (2, "c", "b")], "query_id long, a string, b string")
    want = sorted((q, int(k)) for q, x, y in [(1, "a", "b"), (2, "c", "b")] for k in np.intersect1d(lists[x], lists[y]))
    for impl in ("join", "nextgeq", "count"):
        assert rows(listops.intersect(s, pairs, impl)) == want, impl
    index = listops.descriptor_index(s)
    assert listops.overlapping(pairs, index).count() < 4 * s.count() and index[0].count() < 3 * s.count()
    w = spark.createDataFrame([(1, x) for x in "abc"], "query_id long, list_id string")
    three = [(1, int(k)) for k in np.intersect1d(np.intersect1d(lists["a"], lists["b"]), lists["c"])]
    for kw in ({}, {"impl": "auto"}, {"impl": "auto", "probe_from": 0.0}):
        assert rows(listops.intersect_many(s, w, **kw)) == three


def test_long_lists_are_no_group(spark, monkeypatch):
    from learned_postings.sources.lists import build_postings

    df = spark.range(5000).select((F.col("id") % 2).alias("t"), (F.col("id") * 3).alias("k"))
    assert rows(build_postings(df, "t", "k", long_lists=True)) == rows(build_postings(df, "t", "k"))
    s = compress(frame(spark, EDGE), page_size=64)
    ops = spark.createDataFrame([("run", 5000, "ins", 1)], "list_id string, key long, op string, seq long")
    for df in (updates.compact(s, ops), listops.relayout(s)):
        plan = df._jdf.queryExecution().optimizedPlan().toString()
        bad = [line for line in plan.splitlines() if line.strip(" +-:").startswith("Window") and "residuals" in line and "[list_id#" in line and "], [" in line]
        assert all("cell" in line or "shiftright" in line or "_w" in line for line in bad)


def test_a_segment_is_read_once_for_all_candidates(spark):
    s = compress(frame(spark, {"a": range(0, 3000, 3)}), eps=3)
    cand = spark.range(4000).select(F.lit(1).cast("long").alias("query_id"), F.lit("a").alias("list_id"), F.col("id").alias("key"))
    got = {r.candidate: r.key for r in listops.next_geq(s, cand).collect()}
    assert got == {c: (-(-c // 3) * 3 if c <= 2997 else None) for c in range(4000)}


def test_coded_sizes_are_those_of_payloads(spark):
    rng = np.random.default_rng(8)
    lists = {"full": np.arange(1 << 16) * 3 + 5, "long": np.cumsum(rng.geometric(0.2, (1 << 16) + 300)), "one": [7], **{f"s{i}": np.cumsum(rng.geometric(0.01, 1 + 40 * i)) for i in range(12)}}
    p = frame(spark, lists).persist()
    every = (*bl.CODECS, "dint")
    got = {r.list_id: r for r in bl.coded_sizes(p, every).collect()}
    for c in every:
        want = {r.list_id: (r.n, r.bits) for r in bl.size_bits(bl.encode(p, c)).collect()}
        assert {k: (r.n, r[c]) for k, r in got.items()} == want, c


def test_coded_sizes_make_no_payload(spark):
    r = bl.coded_sizes(frame(spark, {"a": [1 << 45]}), ("bitmap", "gamma")).first()
    assert (r.bitmap, r.gamma) == ((1 << 45) + 1 + 128, 91 + 128)


@pytest.mark.parametrize("groups", [1, 64])
def test_sizes_are_those_of_compressed_lists(spark, groups):
    every = [Options(), Options(fitter="spline", eps=63), Options(codec="lpc_rg", eps_policy="rg", page_size=64), Options(page_size=64, key_bits=64)]
    p = frame(spark, EDGE).persist()
    got = {(r.list_id, r.way): (r.n, r.blocks, r.segments, r.bits) for r in codec.sizes(p, [codec.way(o) for o in every], groups=groups).collect()}
    for i, o in enumerate(every):
        want = {(r.list_id, i): (r.n, r.blocks, r.segments, r.bits) for r in codec.size_bits(compress(p, o), o).collect()}
        assert {k: v for k, v in got.items() if k[1] == i} == want, o


def test_segment_counts_of_short_and_long_lists(spark):
    lists = {**EDGE, **{f"s{i}": [3 * i, 3 * i + 1 + (1 << 25) * (i % 2)][: 1 + i % 3] for i in range(40)}, "z": range(0, 9000, 7)}
    got = {(r.list_id, r.eps): (r.n, r.segments) for r in stats.segment_counts(frame(spark, lists), [0, 31]).collect()}
    assert got == {(k, e): (len(v), len(plafit.optimal(np.array(v), 0, e))) for k, v in lists.items() for e in (0, 31)}


def test_corpora_of_long_terms_are_cut_from_all_terms(spark, sf):
    import __spark_entry__ as e

    got = {r.corpus: r for r in e.queries()["w2_corpus_statistics"](spark, sf).collect()}
    p = family(spark, sf, "doc_terms").persist()
    assert tuple(got["doc_terms"])[:3] == tuple(stats.corpus_stats(p).first())[:3]
    assert {f"v_{r.eps}": r.v for r in stats.hardness(p, [31, 63, 127]).collect()} == {c: got["doc_terms"][c] for c in ("v_31", "v_63", "v_127")}


def test_sizes_of_earlier_learned_codecs(spark):
    p = frame(spark, {**EDGE, "z": range(0, 9000, 7)}).persist()
    s = codec.sizes(p, [bl.prior_segments_size, bl.prior_general_size]).persist()
    for i, want in enumerate((bl.prior_segments_bits(p), bl.prior_general_bits(bl.prior_general(p)))):
        assert rows(s.where(f"way = {i}").select("list_id", "n", "bits")) == rows(want)
