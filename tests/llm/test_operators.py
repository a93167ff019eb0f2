"""The ten operators against brute force on small fixtures, with nulls, empty and long texts, repeats and clashing columns."""

import random
import re
import zlib
from hashlib import sha256

import numpy as np
import pytest

from learned_postings.llm import components, decontamination, html_text, language_id, minhash_dedup, packing, quality, substring_dedup, token_counts, vector_dedup, warc
from learned_postings.llm.common import tokenizer_path

WORDS = [a + b for a in ("ka", "lo", "mi", "ne", "ru", "ta", "wo", "zu") for b in ("ban", "dor", "fel", "gim", "han", "jas", "kel")]


def text(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n))


def docs(spark, rows):
    """Documents with a further column and one that clashes with names the operators use inside."""
    return spark.createDataFrame([(i, t, "x", None) for i, t in rows], "doc_id long, text string, rep string, n_words long")


EDGE = [(0, None), (1, ""), (2, "   \n\t "), (3, "one"), (4, "ONE"), (5, "é漢字 😀 ½"), (None, "no id here"), (6, "w" * 70_000), (7, "a b c d e f g h i j k l"), (7, "a b c d e f g h i j k l")]


# --- packing ---


def check_packing(spark, rows):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(tokenizer_path("byte_bpe_50k.json"))
    got = packing.pack(docs(spark, rows)).collect()
    want = sorted((np.array([*tok.encode(t or "", add_special_tokens=False).ids, 0], "<u4") for _, t in rows), key=len)
    assert sum(r.length for r in got) == sum(map(len, want))
    by_seq = {}
    for r in got:
        by_seq.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for parts in by_seq.values():
        at = 0
        for off, n in sorted(parts):
            assert off == at
            at += n
        assert at <= 1024
    ids = {i: np.array([*tok.encode(t or "", add_special_tokens=False).ids, 0], "<u4") for i, t in rows}
    for r in got:
        piece = ids[r.doc_id][r.start : r.start + r.length]
        assert len(piece) == r.length and zlib.crc32(piece.tobytes()) == r.ids_crc32 and r.doc_tokens == len(ids[r.doc_id])
    return got


def test_packing(spark):
    rng = random.Random(1)
    check_packing(spark, EDGE + [(100 + i, text(rng, rng.randint(1, 900))) for i in range(60)] + [(200, "a<|endoftext|>b")])
    assert packing.pack(docs(spark, EDGE).limit(0)).count() == 0


def test_hilbert_neighbours_touch():
    grid = np.stack(np.meshgrid(*[np.arange(8)] * 3, indexing="ij"), -1).reshape(-1, 3)
    k = packing.hilbert_keys(grid, 3)
    assert sorted(k) == list(range(512))
    assert (np.abs(np.diff(grid[np.argsort(k)], axis=0)).sum(1) == 1).all()


def test_like_documents_are_neighbours(spark):
    rng = random.Random(2)
    a, b = ["alpha beta gamma " * 60] * 6, ["один два три " * 60] * 6
    rows = [(i, t + text(rng, 3)) for i, t in enumerate(x for p in zip(a, b) for x in p)]
    key = {}
    for r in packing.pack(docs(spark, rows)).collect():
        key[r.doc_id] = r.curve_key
    order = sorted(key, key=key.get)
    assert [i % 2 for i in order] in ([0] * 6 + [1] * 6, [1] * 6 + [0] * 6)


# --- near-duplicate vectors ---


def test_vectors(spark):
    rng = np.random.default_rng(3)
    rows = []
    for base in rng.standard_normal((80, 64)):
        for _ in range(rng.integers(1, 6)):
            rows.append((len(rows), (base + rng.standard_normal(64) * rng.choice([0, 0.05, 0.2, 0.36])).astype("f4").astype(float).tolist(), int(rng.integers(0, 2))))
    n = len(rows)
    rows += [(n, None, 1), (n + 1, [0.0] * 64, 1), (n + 2, [float("nan")] * 64, 0), (n + 3, rows[0][1], None), (n + 4, [1.0, None] * 32, 0), (None, rows[0][1], 0), (n + 5, [], 1), (n + 6, [1.0, 2.0], 1), (n + 7, [2.0, 4.0], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in vector_dedup.near_vectors(df).collect()}
    x = np.array([r[1] for r in rows[:n]])
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    lab = np.array([r[2] for r in rows[:n]])
    near = (x @ x.T >= 0.93) & (lab[:, None] == lab)
    np.fill_diagonal(near, False)
    true, found = near.sum(1), np.array([got[i][0] for i in range(n)])
    assert (found <= true).all() and found.sum() >= 0.99 * true.sum()
    comp = np.arange(n)
    for _ in range(n):
        comp = np.array([min(comp[i], comp[near[i]].min(initial=n)) for i in range(n)])
    assert np.mean([got[i][1] == comp[i] for i in range(n)]) > 0.98
    assert all(got[n + k] == (0, n + k, True) for k in (0, 1, 2, 3, 4, 5)) and got[None] == (0, None, True)
    assert got[n + 6] == (1, n + 6, True) and got[n + 7] == (1, n + 6, False)
    assert vector_dedup.near_vectors(df.limit(0)).count() == 0


def test_estimates_are_unbiased_and_bounded():
    rng = np.random.default_rng(4)
    x = rng.standard_normal((400, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    turned, signs, factor = vector_dedup.encode(x, vector_dedup.rotations(64, 448, 1))
    value, width = vector_dedup.estimate(signs, factor, turned, 4.0)
    error = value - x @ x.T
    assert abs(error.mean()) < 2e-3 and (np.abs(error) <= width).mean() > 0.9995


# --- decontamination ---


def brute_contamination(rows, items):
    word = re.compile("[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+")
    cut = lambda t: word.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    windows = []
    for i, t in items:
        w = cut(t)
        windows += [(i, w[k : k + 10]) for k in range(max(1, len(w) - 9))] if w else []
    out = []
    for d, t in rows:
        w, hit, got = cut(t), set(), set()
        for i, x in windows:
            for k in range(len(w) - len(x) + 1):
                if w[k : k + len(x)] == x:
                    hit.update(range(k, k + len(x)))
                    got.add(str(i))
        out.append((d, len(w), len(hit), len(got), sha256(",".join(sorted(got)).encode()).hexdigest(), bool(hit)))
    return out


def key(r):
    return [(x is not None, x) for x in r]


def test_decontamination(spark):
    rng = random.Random(5)
    items = [(i, text(rng, rng.choice([1, 4, 9, 10, 14, 30]))) for i in range(14)] + [(50, None), (51, "..."), (3, "again"), (60, "É漢字 wORD")]
    rows = EDGE + [(8, "x " + items[3][1].upper() + " y"), (9, items[5][1]), (10, text(rng, 20) + " " + items[0][1] + " " + text(rng, 10)), (11, "é漢字-word É漢字 word"), (12, (items[6][1] + " ") * 3)]
    rows += [(100 + i, text(rng, 40)) for i in range(30)]
    b = spark.createDataFrame(items, "item_id long, text string")
    for cfg in (decontamination.DecontaminationConfig(), decontamination.DecontaminationConfig(broadcast_bytes=0)):
        got = [tuple(r) for r in decontamination.contamination(docs(spark, rows), b, cfg).collect()]
        assert sorted(got, key=key) == sorted(brute_contamination(rows, items), key=key)
    assert decontamination.contamination(docs(spark, rows), b.limit(0)).where("contaminated").count() == 0
    assert decontamination.contamination(docs(spark, rows).limit(0), b).count() == 0
    kept = decontamination.drop_contaminated(docs(spark, rows), b)
    assert kept.columns == ["doc_id", "text", "rep", "n_words"]
    assert sorted((r.doc_id for r in kept.collect()), key=lambda x: (x is not None, x)) == sorted((r[0] for r in brute_contamination(rows, items) if not r[5]), key=lambda x: (x is not None, x))


def test_decontamination_is_native(spark):
    found = decontamination.positional_index(docs(spark, EDGE))
    assert "Python" not in found._jdf.queryExecution().executedPlan().toString()
    near = decontamination.proximity_matches(found, "b", "e", 3)
    assert sorted((r.pos_a, r.pos_b) for r in near.distinct().collect()) == [(1, 4)]


# --- language ---


def test_viterbi_against_enumeration():
    from itertools import product

    rng = np.random.default_rng(6)
    for _ in range(30):
        lens = rng.integers(0, 6, 4)
        bounds = np.append(0, np.cumsum(lens))
        s = rng.normal(0, 3, (bounds[-1], 3)).astype(np.float32)
        path = language_id.viterbi(s, bounds, 2.0)
        for a, b in zip(bounds[:-1], bounds[1:]):
            value = lambda p: sum(s[a + i, x] for i, x in enumerate(p)) - 2 * sum(x != y for x, y in zip(p, p[1:]))  # noqa: E731, B023
            if b > a:
                assert abs(value(path[a:b]) - max(map(value, product(range(3), repeat=b - a)))) < 1e-4


def test_language(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    model = language_id.train(d)
    got = language_id.predict(d, model).join(d.select("doc_id", "lang"), "doc_id").collect()
    assert sum(r.lang_pred == r.lang for r in got) > 0.97 * len(got)
    edge = {r.doc_id: (r.lang_pred, r.score) for r in language_id.predict(docs(spark, EDGE), model).collect()}
    assert edge[0] == edge[1] == edge[2] == ("und", 0.0) and all(0 <= s <= 1 for _, s in edge.values()) and edge[3][0] in model.names
    en, fr = (d.where(f"lang = '{x}' and length(text) > 900").first().text for x in ("en", "fr"))
    spans = sorted(language_id.label_spans(docs(spark, [(1, en + " " + fr)]), model).collect(), key=lambda r: r.first_word)
    assert spans[0].lang == "en" and spans[-1].lang == "fr" and sum(r.n_words for r in spans if r.lang in ("en", "fr")) > 0.95 * sum(r.n_words for r in spans)
    assert language_id.predict(d.limit(0), model).count() == 0


# --- substrings ---


def windows(t, n):
    w = (t or "").split()
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)}


def test_substrings(spark):
    rng = random.Random(7)
    passages = [text(rng, n) for n in (51, 60, 75, 120)]
    rows = EDGE[:6] + [(None, passages[0])] + [(10 + i, text(rng, 150)) for i in range(20)]
    for i in range(12):
        p = passages[i % 4]
        rows.append((100 + i, text(rng, rng.randint(0, 80)) + " " + p + "\n" + text(rng, rng.randint(0, 80))))
    rows += [(200, text(rng, 30) + " the shared line of ten words is left as it is " + text(rng, 30)), (201, text(rng, 30) + " the shared line of ten words is left as it is " + text(rng, 30))]
    rows += [(300, rows[10][1]), (301, passages[3].replace(" ", "  ")), (302, "z" * 9000), (303, "z" * 9000)]
    got = {r.doc_id: r for r in substring_dedup.dedup_substrings(docs(spark, rows)).collect()}
    assert len(got) == len({i for i, _ in rows})
    for p in passages:
        holders = [i for i, r in got.items() if i is not None and windows(p, 50) & windows(r.text, 50)]
        assert holders == [min(i for i, t in rows if i is not None and windows(p, 50) & windows(t, 50))]
    for i, t in rows:
        if i is None or i < 30 or i in (200, 201):
            assert got[i].text == t
    assert got[300].text == "" and got[300].removed_words == got[300].n_words
    for i, t in rows:
        # What is left is the text without whole stretches of it.
        left = (got[i].text or "").split()
        it = iter((t or "").split())
        assert all(w in it for w in left)
    kept = substring_dedup.clean_documents(docs(spark, rows))
    assert kept.columns == ["doc_id", "text", "rep", "n_words"] and 300 not in {r.doc_id for r in kept.collect()}
    assert substring_dedup.dedup_substrings(docs(spark, rows).limit(0)).count() == 0


def test_chunks_resist_insertions():
    import pyarrow as pa

    rng = random.Random(8)
    base = text(rng, 400)
    cfg = substring_dedup.SubstringConfig()
    a, b = (set(d.tolist()) for t in (base, "new words here " + base) for *_, d, _ in substring_dedup.chunks(pa.array([t]), cfg))
    assert len(a - b) <= 2


# --- quality ---


def test_quality(spark, sf):
    d, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    model = quality.train(d, labels.where(~quality.held_out()))
    got = quality.score(d, model).join(labels.where(quality.held_out()), "doc_id").collect()
    assert sum(r.predicted == r.quality for r in got) > 0.93 * len(got)
    edge = quality.score(docs(spark, EDGE), model).collect()
    assert len(edge) == len(EDGE) and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in edge)
    kept = quality.keep_good(docs(spark, EDGE), model)
    assert kept.columns == ["doc_id", "text", "rep", "n_words"] and kept.count() == sum(r.predicted for r in edge)
    assert quality.score(d.limit(0), model).count() == 0


def test_one_class_alone():
    x = [np.array([1, 2]), np.array([3])] * 10
    m = quality.fit(x, np.ones(20))
    assert m.score(np.array([m.margin(x[0])]))[0] > 0.9


# --- WARC ---


def test_warc(spark):
    big = "<p>" + "long page " * 40_000
    rows = [(1, "http://a/", "x" * 200), (2, "http://b/", "x" * 200), (0, "http://c/\r\nX: y", "x" * 200), (3, None, None), (4, "u", ""), (5, "u", "tiny"), (6, "u", "tiny"), (7, "é", "漢" * 50), (7, "é", "漢" * 50), (8, "u", "\r\n\r\nWARC/1.1\r\n" * 20), (9, "u", big), (None, "u", "y" * 300), (10, "u", "x" * 99), (11, "u", "x" * 99)]
    df = spark.createDataFrame([(*r, "other") for r in rows], "page_id long, url string, html string, digest string")
    got = sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in warc.round_trip(df).collect()), key=key)
    want = []
    for i, _, h in rows:
        p = (h or "").encode()
        first = min((j for j, _, g in rows if j is not None and (g or "") == (h or "")), default=None)
        again = len(p) >= 100 and i is not None and i != first
        want.append((i, len(p), sha256(p).hexdigest(), "revisit" if again else "response", first if again else None))
    assert got == sorted(want, key=key)
    assert warc.round_trip(df.limit(0)).count() == 0


def test_normaliser_offsets_and_broken_streams():
    import io

    recs = [warc.record(i, f"http://h/{i}", (b"body %d " % i) * i, "d", None, warc.WarcConfig()) for i in range(1, 30)]
    pack = zlib.compressobj(9, zlib.DEFLATED, 31)
    mono = b"".join(map(pack.compress, recs)) + pack.flush()
    for step in (1, 7, 1000, len(mono)):
        out = io.BytesIO()
        index = list(warc.normalise(iter([mono[i : i + step] for i in range(0, len(mono), step)]), out))
        members = [zlib.decompress(out.getvalue()[e["offset"] : e["offset"] + e["length"]], 31) for e in index]
        assert members == recs
    again = io.BytesIO()
    assert len(list(warc.normalise(iter([out.getvalue()]), again))) == len(recs) and again.getvalue() == out.getvalue()
    with pytest.raises(ValueError):
        list(warc.normalise(iter([mono[: len(mono) // 2]]), io.BytesIO()))


# --- token counts ---


def test_token_counts(spark):
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=tokenizer_path("piece_bpe_32k.model"))
    rng = random.Random(9)
    signs = list("ab  '\n\t x1²éß漢字▁.\x85\xa0😀") + ["<s>", "</s>", "  ", "▁▁"]
    rows = EDGE + [(100 + i, "".join(rng.choice(signs) for _ in range(rng.randint(0, 90)))) for i in range(300)] + [(500, text(rng, 20_000)), (501, " " * 3000), (502, "漢" * 5000)]
    for cfg in (token_counts.CountConfig(), token_counts.CountConfig(huge_chars=30, chunk_chars=64, overlap_chars=4)):
        got = sorted(((r.doc_id, r.n_bytes, r.n_tokens, r.over_limit) for r in token_counts.token_counts(docs(spark, rows), cfg).collect()), key=key)
        want = [(i, len((t or "").encode()), n := len(m.encode(t or "")), n > 4096) for i, t in rows]
        assert got == sorted(want, key=key)
    assert token_counts.token_counts(docs(spark, rows).limit(0)).count() == 0


# --- near-duplicate documents ---


def brute_near(rows, words=5, percent=80):
    sets = {}
    for i, t in rows:
        w = re.split("[\\x20\\x09-\\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "").strip(" \t\n\x0b\x0c\r"))
        w = [x for x in w if x]
        sets[i] = {tuple(w[k : k + words]) for k in range(len(w) - words + 1)} if len(w) >= words else {tuple(w)} if w else set()
    comp = {i: i for i in sets}
    pairs = [(a, b) for a in sets for b in sets if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])]
    for _ in sets:
        for a, b in pairs:
            comp[a] = comp[b] = min(comp[a], comp[b])
    return {i: (len(sets[i]), comp[i], comp[i] == i) for i in sets}


@pytest.mark.parametrize("block", [768, 3])
def test_near_duplicates(spark, block):
    rng = random.Random(10)
    rows = [r for r in EDGE if r[0] is not None]
    for g in range(6):
        w = text(rng, rng.choice([6, 40, 120])).split()
        for _ in range(rng.randint(1, 14)):
            v = list(w)
            for _ in range(rng.randint(0, 3)):
                v[rng.randrange(len(v))] = rng.choice(WORDS)
            rows.append((len(rows) + 20, " ".join(v).upper() if rng.random() < 0.3 else " ".join(v)))
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in minhash_dedup.near_duplicates(docs(spark, rows), minhash_dedup.MinHashConfig(block=block)).collect()}
    assert got == brute_near(rows)
    none = minhash_dedup.near_duplicates(docs(spark, EDGE)).where("doc_id is null").first()
    assert none.component_id is None and none.kept
    one = minhash_dedup.keep_one(docs(spark, rows))
    assert sorted(r.doc_id for r in one.collect()) == sorted(i for i, x in brute_near(rows).items() if x[2])
    assert minhash_dedup.near_duplicates(docs(spark, EDGE).limit(0)).count() == 0


def test_components(spark):
    rng = random.Random(11)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(160)] + [(1000 + i, 1001 + i) for i in range(60)] + [(5, 5)]
    got = {r.node: r.component for r in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    root = {n: n for e in edges if e[0] != e[1] for n in e}
    for _ in root:
        for a, b in edges:
            if a != b:
                root[a] = root[b] = min(root[a], root[b])
    assert got == root


def test_components_of_stars_need_no_round(spark, monkeypatch):
    monkeypatch.setattr(components, "_large_star", None)
    edges = [(1, 9), (7, 1), (1, 7), (2, 5), (4, 4), (None, 3), (3, None)]
    got = {r.node: r.component for r in components.components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {1: 1, 7: 1, 9: 1, 2: 2, 5: 2}
    assert components.components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_edges_that_are_no_stars(spark):
    for edges in ([(3, 2), (2, 1)], [(3, 1), (3, 2)]):
        assert not components._is_stars(spark.createDataFrame(edges, "u long, v long"))


# --- HTML ---


@pytest.mark.parametrize(
    ("page", "want"),
    [
        ("<html><head><title>T</title></head><body><nav>menu</nav><article><h1>Head &amp; line</h1><p>one<b>two</b>\n three<br>four</article><footer>f</footer>", "Head & line onetwo three four"),
        ("<article>a<script>var x='</p>'</script><style>p{}</style><!-- c --><div class='ad box'>buy</div><form>f</form><p>b&nbsp;c&#233;&am</p></article>", "a b cé&am"),
        ("<body><div id=sidebar>s</div><div class='cookie-notice'>n</div><p>kept</p><aside>x</aside><div role=\"navigation\">y</div></body>", "kept"),
        ("<main><article><header><h1>T</h1></header><p>t</p><section class='comments'><article>c</article></section></article></main>", "T t"),
        ("plain text", "plain text"),
        ("", ""),
        ("<p>unclosed <nav>menu", "unclosed"),
        ("<p title='a > b'>x</p>", "x"),
    ],
)
def test_main_text(page, want):
    assert html_text.main_text(page)[0] == want


def test_repeated_runs_leave(spark):
    rng = random.Random(12)
    same = "this site uses small files to make pages work well for you"
    own = [text(rng, 30) for _ in range(12)]
    rows = [(i, f"http://h.example/{i}", f"<body><p>{t}</p><p>{same}</p></body>") for i, t in enumerate(own)]
    rows += [(50, None, None), (51, "no url", "<article></article>"), (52, "http://other/", f"<article>{same} and more</article>"), (52, "http://other/", "<p>x</p>")]
    df = spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, size int")
    got = sorted(((r.page_id, r.text, r.n_chars) for r in html_text.extract(df).collect()), key=key)
    want = [(i, t) for i, t in enumerate(own)] + [(50, ""), (51, ""), (52, same + " and more"), (52, "x")]
    assert got == sorted(((i, t, len(t)) for i, t in want), key=key)
    assert html_text.extract(df.limit(0)).count() == 0
