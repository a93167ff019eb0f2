"""Substring dedup against brute force over all stretches of 50 words."""

import random

from learned_postings.llm import substring_dedup

N = 50


def brute(rows):
    """Words that are left of each document; ids are unique."""
    first = {}
    for i, t in sorted(rows):
        w = t.split()
        for s in range(len(w) - N + 1):
            first.setdefault(tuple(w[s : s + N]), (i, s))
    out = {}
    for i, t in rows:
        w = t.split()
        gone = {k for s in range(len(w) - N + 1) if first[tuple(w[s : s + N])] != (i, s) for k in range(s, s + N)}
        out[i] = [x for k, x in enumerate(w) if k not in gone]
    return out


def left(spark, rows):
    got = substring_dedup.dedup_substrings(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert all(r.removed_words == r.n_words - len(r.text.split()) for r in got if max(map(len, r.text.split()), default=0) < 60)
    return {r.doc_id: (r.text or "").split() for r in got}


def test_every_repeat_of_fifty_words_leaves(spark):
    rng = random.Random(3)
    words = ["".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(3000)]
    t = lambda n: [rng.choice(words) for _ in range(n)]
    rows = []
    for k in range(400):  # passages of 50 to 55 words, each in three documents
        p = t(50 + k % 6)
        rows += [(1000 * j + k, " ".join(t(rng.randint(0, 40)) + p + t(rng.randint(0, 40)))) for j in range(3)]
    a, b = t(45), t(45)
    rows += [(5000, " ".join(t(9) + a + t(9))), (5001, " ".join(t(9) + a + b + t(9))), (5002, " ".join(t(9) + a + b + t(9))), (5003, " ".join(t(20) + a[:30]))]
    line = t(4)
    rows += [(6000, " ".join(t(20) + line * 40 + t(20))), (6001, " ".join(t(20) + line * 33 + t(30))), (6002, "same " * 200), (6003, " ".join(t(5)) + " same" * 60)]
    assert left(spark, rows) == brute(rows)


def test_long_words_are_cut_between_characters(spark):
    rng = random.Random(4)
    run = lambda n: "".join(chr(0x4E00 + rng.randint(0, 5000)) for _ in range(n))
    p = run(1500)
    got = substring_dedup.dedup_substrings(spark.createDataFrame([(1, run(200) + p + run(100)), (2, run(171) + p + run(300))], "doc_id long, text string")).collect()
    text = {r.doc_id: r.text for r in got}
    assert p in text[1] and 471 <= len(text[2]) < 671
