"""Families of text tables against brute force."""

import re
from collections import defaultdict

import pytest


def inverted(texts):
    lists = defaultdict(set)
    for k, t in texts:
        for w in re.findall("[a-z]+", (t or "").lower()):
            lists[w].add(k)
    return {(w, i, k) for w, ks in lists.items() for i, k in enumerate(sorted(ks))}


@pytest.mark.parametrize("name", ["s2_invert_text_all", "e8_decode_lpc_text_all"])
def test_all_terms_of_documents(spark, sf, name):
    import __spark_entry__ as e

    want = inverted(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect())
    got = [tuple(r) for r in e.queries()[name](spark, sf).select("list_id", "pos", "key").collect()]
    assert len(got) == len(want) and set(got) == want
    assert len({w for w, _, _ in got}) > len({w for w, i, _ in got if i == 1}) > 0  # lists of one document are there too


def test_all_terms_of_pages(spark, sf):
    import __spark_entry__ as e

    pages = sorted(spark.read.parquet(f"{sf}/pages.parquet").select("url", "page_id", "html").collect(), key=lambda r: (r.url, r.page_id))
    want = inverted((i, r.html) for i, r in enumerate(pages))
    got = [tuple(r) for r in e.queries()["s3_page_terms_all"](spark, sf).select("list_id", "pos", "key").collect()]
    assert len(got) == len(want) and set(got) == want


def test_vocabulary_meets_rare_terms(spark, sf):
    import __spark_entry__ as e

    words = lambda t: {w for r in spark.read.parquet(f"{sf}/{t}.parquet").select("text").collect() for w in re.findall("[a-z]+", (r.text or "").lower())}
    assert {r.list_id for r in e.queries()["o14_semi_join_all"](spark, sf).collect()} == words("documents") & words("benchmark")
    assert e.queries()["o35_ranking_windows_all"](spark, sf).count() == len(words("documents"))
