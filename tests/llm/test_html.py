"""Main text where a name in a class, or an end tag that is left out, must not lose it."""

import random
import time

import pytest

from learned_postings.llm import html_text


@pytest.mark.parametrize(
    ("page", "want"),
    [
        ("<div class='has-sidebar'><article>whole text</article></div>", "whole text"),
        ("<body><div class='header-fixed'><p>whole text</p></div></body>", "whole text"),
        ("<main class='search-results'>whole text</main>", "whole text"),
        ("<main class='search'>whole text</main>", "whole text"),
        ("<form><div class='menu'><div id=nav>n</div><div class=widget><article>whole text</article></div></div></form><p>x", "whole text"),
        ("<body><p class='ad'>buy<p>main text</p></body>", "main text"),
        ("<body><p class='ad'>buy<div>main text</div></body>", "main text"),
        ("<ul><li class=ad>buy<ul><li>deep</ul><li>kept</ul><p>after", "kept after"),
        ("<ul><li>kept<li class=ad>buy</ul><p>after", "kept after"),
        ("<dl><dt class=ad>a<dd>kept<dt>b</dl>after", "kept b after"),
        ("<table><tr><td class=ad>a<td>kept<tr class=ad><td>b<td>c<tr><td>last</table>after", "kept last after"),
        ("<table><tr><td class=ad>a<table><tr><td>deep</table>b<td>kept</table>after", "kept after"),
        ("<section><div class=ad>a</section><p>after", "after"),
        ("<div class=ad>a<div>b</div>c</div>after", "after"),
        ("<body><div class='cookie-notice'>n</div><div id=ad_banner>n</div>kept", "kept"),
        ("<b><div class=ad>a</b>c</div>after", "after"),
    ],
)
def test_nothing_is_lost(page, want):
    assert html_text.main_text(page)[0] == want


def test_deep_pages_take_time_in_proportion():
    began = time.time()
    assert html_text.main_text("<div class=ad>" * 20_000 + "<article>whole text</article>")[0] == "whole text"
    assert html_text.main_text("<p class=ad>a" * 20_000 + "<p>kept")[0] == "kept"
    assert time.time() - began < 5


@pytest.mark.parametrize("tag", ["article", "p"])
def test_copies_are_one_page(spark, tag):
    rng = random.Random(7)
    words = lambda n: " ".join("".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(n))
    shared, copied = words(12), words(60)
    own = [words(30) for _ in range(11)]
    rows = [(i, copied) for i in range(30)] + [(100 + i, f"{t} {shared}") for i, t in enumerate(own)]
    df = spark.createDataFrame([(i, f"http://h.example/{i}", f"<{tag}>{t}</{tag}>") for i, t in rows], "page_id long, url string, html string")
    got = {r.page_id: r.text for r in html_text.extract(df).collect()}
    assert got == {i: copied for i in range(30)} | {100 + i: t for i, t in enumerate(own)}


def brute_runs(pages, cfg):
    """Texts after removal, by looking at every run of every text; pages: (host, main text, marked, furniture)."""
    out = []
    for host, text, _, apart in pages:
        own = {(t, m, a) for h, t, m, a in pages if h == host}
        texts = sorted({t for t, _, _ in own})
        grams = lambda t: {tuple(t.split()[i : i + cfg.run_tokens]) for i in range(len(t.split()) - cfg.run_tokens + 1)}
        side = {t: set().union(*[grams(a) for u, _, a in own if u == t]) for t in texts}
        marked = any(m for u, m, _ in own if u == text)
        w = text.split()
        gone = set()
        for i in range(len(w) - cfg.run_tokens + 1):
            r = tuple(w[i : i + cfg.run_tokens])
            c, s = sum(r in grams(t) | side[t] for t in texts), sum(r in side[t] for t in texts)
            main = c >= cfg.main_pages and c > cfg.main_share * len(texts)
            other = main or (c >= cfg.least_pages and c > cfg.body_share * len(texts)) or (s >= cfg.side_pages and s > cfg.side_share * len(texts))
            if main if marked else other:
                gone |= set(range(i, i + cfg.run_tokens))
        out.append(" ".join(x for i, x in enumerate(w) if i not in gone))
    return out


def test_runs_against_brute_force_at_any_number_of_shards(spark):
    rng = random.Random(9)
    words = lambda n: " ".join(rng.choice(["ab", "cd", "ef", "gh", "ij", "kl", "mn", "op"]) + str(rng.randint(0, 9)) for _ in range(n))
    lines = [words(12) for _ in range(4)]
    rows, plain = [], []
    for host, n in (("a.example", 60), ("b.example", 14), ("c.example", 5)):
        for k in range(n):
            tag = "article" if k % 3 else "p"
            text, apart = words(20), words(9)
            if k % 4 < 3:
                text += " " + lines[0]
            if k % 3 == 0 and k % 2:
                text += " " + lines[1] + " " + words(4)
            if k % 7 == 0:
                apart = lines[2]
            if k % 9 == 0:
                text += " " + lines[2]
            if k % 10 == 5:
                text = plain[-1][1]  # a copy
            rows.append((len(rows), f"https://{host}/{k}", f"<nav>{apart}</nav><{tag}>{text}</{tag}>"))
            plain.append((host, text, tag == "article", apart))
    cfg = html_text.HtmlConfig()
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    want = dict(enumerate(brute_runs(plain, cfg)))
    assert any(want[i] != p[1] for i, p in enumerate(plain))
    for size in (cfg.shard_bytes, 2000, 300):
        got = html_text.extract(df, html_text.HtmlConfig(shard_bytes=size, list_runs=7)).collect()
        assert {r.page_id: r.text for r in got} == want
        assert sum(r.repeated_words for r in got) > 0


def test_a_very_long_page(spark):
    rng = random.Random(10)
    long = " ".join("w%d" % rng.randint(0, 10**9) for _ in range(200_000))
    df = spark.createDataFrame([(1, "http://h/1", f"<nav>m</nav><article>{long}</article>"), (2, "http://h/2", "<p>short</p>")], "page_id long, url string, html string")
    assert {r.page_id: r.text for r in html_text.extract(df, html_text.HtmlConfig(shard_bytes=1000)).collect()} == {1: long, 2: "short"}


def test_runs_of_whole_pages_are_found(spark):
    from learned_postings.llm.common import table

    got = html_text.extract(table(spark, "/root/testdata/sf0.01", "pages")).selectExpr("sum(repeated_words) r", "sum(furniture_words) f", "sum(n_chars) c").first()
    assert got.r > 0 and got.f > 0 and got.c > 0
