"""Hot groups, clashing names, empty tables, and results against plain computations on the given tables."""

import random
import zlib

import numpy as np
import pytest

import corpus_pipeline
from learned_postings.llm import common, decontamination, language_id, minhash_dedup, packing, quality, substring_dedup, token_counts, vector_dedup, warc
from learned_postings.llm.common import table, tokenizer_path

SF = "/root/testdata/sf0.01"


def brute_links(x, lab, least=0.93):
    x = x / np.linalg.norm(x, axis=1, keepdims=True)
    near = (x @ x.T >= least) & (lab[:, None] == lab)
    np.fill_diagonal(near, False)
    return near


def test_vectors_of_the_given_table(spark):
    rows = [r for r in table(spark, SF, "embeddings").collect() if r.embedding and r.label is not None and None not in r.embedding and np.isfinite(r.embedding).all() and any(r.embedding)]
    near = brute_links(np.array([r.embedding for r in rows], np.float64), np.array([r.label for r in rows]))
    got = {r.vec_id: r.n_links for r in vector_dedup.near_vectors(table(spark, SF, "embeddings")).collect()}
    true = near.sum(axis=1)
    found = np.array([got[r.vec_id] for r in rows])
    assert (found <= true).all() and found.sum() >= 0.99 * true.sum()


def test_a_hot_bucket_is_compared_in_blocks(spark):
    rng = np.random.default_rng(6)
    base = rng.standard_normal(32)
    x = np.concatenate([base + 0.1 * rng.standard_normal((150, 32)), rng.standard_normal((20, 32))]).astype("f4").astype(float)
    rows = [(i, v.tolist(), 1, "a", 2, b"x") for i, v in enumerate(x)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int, bucket string, rep int, code binary")
    near = brute_links(x, np.ones(len(x)))
    for block in (1024, 16):
        got = sorted((r.vec_id, r.n_links) for r in vector_dedup.near_vectors(df, vector_dedup.VectorConfig(block=block, miss=1e-6)).collect())
        assert got == [(i, int(n)) for i, n in enumerate(near.sum(axis=1))]


def test_codes_come_back():
    rng = np.random.default_rng(7)
    for dim in (1, 7, 64):
        x = rng.standard_normal((200, dim))
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        turn = vector_dedup.rotations(dim, 96, 3)
        turned, signs, factor = vector_dedup.encode(x, turn)
        code, step = vector_dedup.pack_codes(signs, x, np.arange(200))
        back, about = vector_dedup.unpack_codes(code, step, turn.shape[1], dim)
        assert (back == signs).all() and (np.abs(about - x) <= step[:, None] * 1.0001).all()
        assert abs((about - x).mean()) < 0.01
        assert len(code[0]) == -(-turn.shape[1] // 8) + -(-dim // 2)


def test_most_long_texts_are_spliced(spark):
    import sentencepiece

    docs = table(spark, SF, "documents")
    model = sentencepiece.SentencePieceProcessor(model_file=tokenizer_path("piece_bpe_32k.model"))
    texts = {r.doc_id: r.text or "" for r in docs.select("doc_id", "text").collect()}
    got = {r.doc_id: r for r in token_counts.token_counts(docs).collect()}
    assert all(got[i].n_tokens == len(model.encode(t)) for i, t in texts.items())
    assert {i for i, r in got.items() if r.n_chunks > 1} == {i for i, t in texts.items() if len(t) > 4096}
    assert sum(r.n_chunks > 1 for r in got.values()) > 50


def test_a_rare_language_is_learned(spark):
    rng = random.Random(5)
    word = lambda letters: "".join(rng.choice(letters) for _ in range(rng.randint(2, 8)))
    say = lambda letters, n: " ".join(word(letters) for _ in range(n))
    rows = [(i, say("abcdefghij", 30), "aa") for i in range(600)] + [(1000 + i, say("klmnopqrst", 30), "bb") for i in range(3)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    cfg = language_id.LanguageConfig(fit_docs=20)
    model = language_id.train(df, cfg)
    assert model.names == ["aa", "bb"]
    late = "zz " * 2000 + say("klmnopqrst", 4000)
    got = {r.doc_id: r.lang_pred for r in language_id.predict(spark.createDataFrame([(1, late), (2, say("abcdefghij", 5))], "doc_id long, text string"), model, cfg).collect()}
    assert got == {1: "bb", 2: "aa"}


def test_languages_and_quality_held_out(spark):
    docs, labels = table(spark, SF, "documents"), table(spark, SF, "labels")
    model = language_id.train(docs.where(~quality.held_out()))
    lang = {r.doc_id: r.lang for r in docs.where("lang is not null and text is not null").where(quality.held_out()).collect()}
    got = {r.doc_id: r.lang_pred for r in language_id.predict(docs, model).collect()}
    assert np.mean([got[i] == x for i, x in lang.items()]) > 0.95
    q = quality.train(docs, labels.where(~quality.held_out()))
    score = {r.doc_id: r.score for r in quality.score(docs, q).collect()}
    pairs = [(score[r.doc_id], r.quality) for r in labels.where(quality.held_out()).collect() if r.doc_id in score and r.quality is not None]
    ones, zeros = [s for s, y in pairs if y], [s for s, y in pairs if not y]
    assert np.mean([(a > b) + 0.5 * (a == b) for a in ones for b in zeros]) > 0.95


def test_dual_descent_reaches_the_least_loss():
    """Against subgradient descent on the primal problem of the same features."""
    rng = np.random.default_rng(4)
    x = [np.unique(rng.integers(0, 12, rng.integers(2, 6))) for _ in range(60)]
    y = np.array([1.0 if (0 in i) or (1 in i) else -1.0 for i in x])
    y[:6] *= -1
    r = rng.uniform(0.5, 1.5, 12)
    cfg = quality.QualityConfig(epochs=3000)
    weight = np.where(y > 0, 1.0, (y > 0).sum() / (y < 0).sum()) * cfg.c
    design = np.zeros((60, 13))
    for k, i in enumerate(x):
        design[k, i], design[k, 12] = r[i] / np.sqrt(len(i)), 1.0
    loss = lambda v: 0.5 * v @ v + (weight * np.maximum(0, 1 - y * (design @ v))).sum()
    w, bias = quality.dual_descent(x, y, r, cfg)
    v, best = np.zeros(13), np.inf
    for t in range(1, 40_000):
        on = y * (design @ v) < 1
        v = v - (v - (weight * y * on) @ design) / (t + 50)
        best = min(best, loss(v)) if t % 50 == 0 else best
    assert loss(np.append(w, bias)) <= best * 1.005


@pytest.mark.parametrize("line", [["na"], ["ab", "cd"], ["a", "b", "c", "d", "e"]])
def test_periodic_passages_leave(spark, line):
    rng = random.Random(2)
    own = lambda: [f"w{rng.randint(0, 10**9)}" for _ in range(40)]
    passage = line * (500 // len(line))
    rows = [(i, " ".join(own() + passage + own())) for i in (1, 2)]
    got = {r.doc_id: r.removed_words for r in substring_dedup.dedup_substrings(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    # All of the second copy leaves; of the first, all but the words that its own first stretch of 50 holds.
    assert got[2] == len(passage) and got[1] >= len(passage) - 50 - len(line)


def test_tied_curve_keys_pack_alike(spark):
    texts = [f"{c} tree {d}" for c in "abcdefgh" for d in "xyz"]
    cfg = packing.PackConfig(buckets=1, seq_len=16)

    def places(rows):
        got = packing.pack(spark.createDataFrame(rows, "doc_id long, text string"), cfg).collect()
        assert len({r.curve_key for r in got}) < len(got) / 4
        return sorted((r.sequence_id, r.offset, r.length, r.ids_crc32) for r in got)

    for i in (5, None):
        rows = [(i, t) for t in texts]
        assert places(rows) == places(rows[::-1])


def test_equal_documents_pack(spark):
    rows = [(i % 3, "same words again " * 50) for i in range(40)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = packing.pack(df).collect()
    by = {}
    for r in got:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in by.values():
        at = 0
        for off, n in sorted(parts):
            assert off == at
            at += n
    total, short = sum(r.length for r in got), sum(sum(n for _, n in p) < 1024 for p in by.values())
    assert total == sum({r.doc_id: r.doc_tokens for r in got}[i] for i, _ in rows) and short <= 4


def test_padding_is_little(spark):
    got = packing.pack(table(spark, SF, "documents")).selectExpr("sum(length) as ids", "count(distinct sequence_id) as sequences").first()
    assert got.ids / (1024 * got.sequences) > 0.98


def test_null_url_with_a_page(spark):
    df = spark.createDataFrame([(1, None, "<p>" + "x" * 200), (2, "http://a/", None), (3, None, None)], "page_id long, url string, html string")
    got = {r.page_id: (r.payload_bytes, r.record_type) for r in warc.round_trip(df).collect()}
    assert got == {1: (203, "response"), 2: (0, "response"), 3: (0, "response")}


def test_stages_take_an_empty_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    none = docs.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        out = stage(spark, none, sf)
        assert out.count() == 0
    labels, benchmark = table(spark, sf, "labels"), table(spark, sf, "benchmark")
    assert quality.keep_good(none, quality.train(docs, labels)).count() == 0
    assert minhash_dedup.keep_one(none).columns == docs.columns and minhash_dedup.keep_one(none).count() == 0
    assert substring_dedup.clean_documents(none).count() == 0
    assert decontamination.drop_contaminated(none, benchmark).count() == 0
    assert decontamination.drop_contaminated(docs, benchmark.limit(0)).count() == docs.count()


def test_stages_take_nulls_and_repeats(spark, sf):
    rows = [(None, None), (1, None), (1, ""), (2, "a b c"), (2, "a b c"), (3, "x" * 50_000), (None, "text without an id that goes on for a while")]
    schema = spark.read.parquet(f"{sf}/documents.parquet").schema
    docs = spark.createDataFrame([(i, t, None, None, None) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long").select(*[f.name for f in schema.fields])
    for name, stage in corpus_pipeline.STAGES[1:-1]:
        out = stage(spark, docs, sf)
        assert out.columns == docs.columns and out.count() >= 3, name
    assert corpus_pipeline.STAGES[-1][1](spark, docs, sf).where("start = 0").count() == len(rows)


def test_written_tables_are_dropped(spark):
    import os

    before = set(common.written(spark))
    df = common.stored(spark.range(5), "five")
    path = next(iter(set(common.written(spark)) - before))
    assert df.count() == 5 and os.path.isdir(path.removeprefix("file://"))
    common.drop_written(spark, list(before))
    assert not os.path.isdir(path.removeprefix("file://")) and set(common.written(spark)) <= before


def test_held_out_is_the_stated_fold(spark):
    ids = [0, 1, 17, 123456, -5]
    got = {r.doc_id: r.h for r in spark.createDataFrame([(i,) for i in ids], "doc_id long").select("doc_id", quality.held_out().alias("h")).collect()}
    assert got == {i: zlib.crc32(str(i).encode()) % 5 == 0 for i in ids}
