"""Benchmark decontamination by a positional inverted index, in DataFrame operations only.

Windows of benchmark words are phrases to find. Over the whole corpus the words
of the benchmark are counted; each window is looked up by its two rarest words:
their posting lists, shifted by their offsets in the window, are intersected, and
what both lists agree on is compared word by word with the text. Postings are
stored only for words that some window is looked up by.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, stored

#: Fixed value: what a word is, after A-Z are lower-cased.
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"


@dataclass(frozen=True)
class DecontaminationConfig:
    window: int = 10
    broadcast_bytes: int = 8 << 20  # most bytes of benchmark words that are sent to every task


def words(text: Column) -> Column:
    return F.regexp_extract_all(ascii_lower(F.coalesce(text, F.lit(""))), F.lit(WORD), F.lit(0))


def _keyed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """doc_id, h (tells apart texts under one id), text."""
    return docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(F.col(text_col)).alias("h"), F.col(text_col).alias("text"))


def windows(items: DataFrame, n: int, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """item_id, wid, words, len: every n consecutive words, or all words of a shorter item."""
    w = items.select(F.col(id_col).alias("item_id"), words(F.col(text_col)).alias("ws")).where(F.size("ws") > 0)
    starts = F.sequence(F.lit(1), F.greatest(F.size("ws") - n + 1, F.lit(1)))
    w = w.select("item_id", F.explode(F.transform(starts, lambda i: F.slice(F.col("ws"), i, F.lit(n)))).alias("words"))
    return w.select("item_id", F.unhex(F.md5(F.array_join("words", " "))).alias("wid"), "words", F.size("words").alias("len")).distinct()


def positional_index(docs: DataFrame, terms: DataFrame | None = None, id_col: str = "doc_id", text_col: str = "text", small: bool = True) -> DataFrame:
    """Postings (term, doc_id, h, pos) of whole texts, of all words or of those in terms(term).

    small says that terms was measured to fit a broadcast; otherwise both sides are shuffled.
    """
    d = _keyed(docs, id_col, text_col)
    p = d.select("doc_id", "h", F.posexplode(words(F.col("text"))).alias("pos", "term"))
    if terms is not None:
        p = p.join(F.broadcast(terms) if small else terms, "term", "left_semi")
    return p.select("term", "doc_id", "h", "pos")


def term_counts(docs: DataFrame, terms: DataFrame, text_col: str = "text", small: bool = True) -> DataFrame:
    """Occurrences (term, tf) of the given terms over all texts, summed before the shuffle."""
    t = docs.select(F.explode(words(F.col(text_col))).alias("term"))
    if small:
        return t.join(F.broadcast(terms), "term", "left_semi").groupBy("term").agg(F.count("*").alias("tf"))
    return t.groupBy("term").agg(F.count("*").alias("tf")).join(terms, "term", "left_semi")


def phrase_matches(docs: DataFrame, phrases: DataFrame, small: bool = True, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Occurrences (doc_id, h, wid, words, len, start) of phrases (wid, words, len) agreed on by their rarest terms.

    Phrases of one or two words are whole matches; longer ones are candidates for
    the comparison with the text.
    """
    vocabulary = phrases.select(F.explode("words").alias("term")).distinct()
    counts = stored(term_counts(docs, vocabulary, text_col, small), "term-counts")
    at = phrases.select("wid", "words", "len", F.posexplode("words").alias("off", "term"))
    ranked = at.join(F.broadcast(counts) if small else counts, "term").groupBy("wid", "words", "len").agg(F.array_sort(F.collect_list(F.struct("tf", "term", "off"))).alias("by"))
    # A window with a word that the corpus lacks occurs nowhere.
    ranked = stored(ranked.where(F.size("by") == F.col("len")).select("wid", "words", "len", F.col("by")[0].alias("a"), F.get("by", F.lit(1)).alias("b")), "phrases")
    anchors = ranked.select(F.explode(F.array("a.term", "b.term")).alias("term")).where("term is not null").distinct()
    index = stored(positional_index(docs, anchors, id_col, text_col, small), "postings")
    ask = ranked.select("wid", "words", "len", F.col("a.term").alias("term"), F.col("a.off").alias("off"), "b")
    first = index.join(F.broadcast(ask) if small else ask, "term").withColumn("start", F.col("pos") - F.col("off")).where("start >= 0")
    first = first.select("doc_id", "h", "wid", "words", "len", "start", F.col("b.term").alias("term"), (F.col("start") + F.col("b.off")).alias("pos"))
    both = first.alias("x").join(index.distinct().alias("y"), (F.col("x.term") == F.col("y.term")) & F.col("x.doc_id").eqNullSafe(F.col("y.doc_id")) & (F.col("x.h") == F.col("y.h")) & (F.col("x.pos") == F.col("y.pos")), "left_semi")
    return both.unionByName(first.where("term is null")).select("doc_id", "h", "wid", "words", "len", "start")


def proximity_matches(index: DataFrame, a: str, b: str, within: int) -> DataFrame:
    """Pairs of places (doc_id, h, pos_a, pos_b) of two terms at most `within` words apart, from a positional index."""
    wide = within + 1
    x = index.where(F.col("term") == a).select("doc_id", "h", F.col("pos").alias("pos_a"), F.floor(F.col("pos") / wide).alias("cell"))
    y = index.where(F.col("term") == b).select("doc_id", "h", F.col("pos").alias("pos_b"), F.explode(F.array(*[F.floor(F.col("pos") / wide) + k for k in (-1, 0, 1)])).alias("cell"))
    return x.join(y, ["doc_id", "h", "cell"]).where(F.abs(F.col("pos_a") - F.col("pos_b")).between(1, within)).select("doc_id", "h", "pos_a", "pos_b")


def _candidates(docs: DataFrame, win: DataFrame, cfg: DecontaminationConfig, id_col: str, text_col: str) -> DataFrame:
    """(doc_id, h, found) with the places of a text where the two rarest words of a window stand as in the window."""
    phrases = win.select("wid", "words", "len").distinct()
    # Measured: all words of all windows together.
    size = phrases.agg(F.sum(F.octet_length(F.array_join("words", " ")))).first()[0] or 0
    found = phrase_matches(docs, phrases, size <= cfg.broadcast_bytes, id_col, text_col)
    return found.groupBy("doc_id", "h").agg(F.collect_set(F.struct("start", "len", "wid", "words")).alias("found"))


def contamination(docs: DataFrame, items: DataFrame, cfg: DecontaminationConfig = DecontaminationConfig(), id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", with_key: bool = False) -> DataFrame:
    """One row per input row: doc_id, n_words, n_hit, n_items, items_sha256, contaminated.

    with_key adds h, the hash of the text that tells rows of one id apart.

    A null or wordless text has no words and no hits; items that are null or
    wordless have no window. Rows that repeat an id are judged each by its own text.
    Items that repeat an id count once. Without documents the result is empty,
    without items nothing is hit; other columns are not read.
    """
    win = stored(windows(items, cfg.window, item_col, item_text), "windows")
    found = _candidates(docs, win, cfg, id_col, text_col)
    d = _keyed(docs, id_col, text_col).alias("d")
    # What was found grows with the corpus, so it is joined by shuffle at any size.
    both = d.join(found.hint("merge").alias("f"), F.col("d.doc_id").eqNullSafe(F.col("f.doc_id")) & (F.col("d.h") == F.col("f.h")), "left")
    both = both.select("d.doc_id", "d.h", words(F.col("d.text")).alias("ws"), F.coalesce("f.found", F.array()).alias("found"))
    same = F.filter("found", lambda c: F.slice(F.col("ws"), c["start"] + 1, c["len"]) == c["words"])
    both = both.select("doc_id", "h", F.size("ws").cast("long").alias("n_words"), same.alias("m"))
    places = F.flatten(F.transform("m", lambda c: F.sequence(c["start"], c["start"] + c["len"] - 1)))
    hit = stored(both.select("doc_id", "h", "n_words", F.size(F.array_distinct(places)).cast("long").alias("n_hit"), F.array_distinct(F.transform("m", lambda c: c["wid"])).alias("wids")), "hits")
    of = hit.where(F.size("wids") > 0).select("doc_id", "h", F.explode("wids").alias("wid")).join(win.select("wid", "item_id"), "wid").select("doc_id", "h", F.col("item_id").cast("string").alias("item")).distinct()
    of = of.groupBy("doc_id", "h").agg(F.array_sort(F.collect_list("item")).alias("items"))
    out = hit.alias("d").join(of.alias("f"), F.col("d.doc_id").eqNullSafe(F.col("f.doc_id")) & (F.col("d.h") == F.col("f.h")), "left")
    items_ = F.coalesce("f.items", F.array().cast("array<string>"))
    return out.select(
        "d.doc_id", *(["d.h"] if with_key else []), "d.n_words", "d.n_hit", F.size(items_).cast("long").alias("n_items"), F.sha2(F.array_join(items_, ",").cast("binary"), 256).alias("items_sha256"), (F.col("d.n_hit") > 0).alias("contaminated")
    )


def drop_contaminated(docs: DataFrame, items: DataFrame, cfg: DecontaminationConfig = DecontaminationConfig()) -> DataFrame:
    """The rows of docs in which no window of an item occurs, in the columns of docs.

    Candidates meet the rows themselves, so texts are shuffled once; only texts with a
    candidate are cut into words again, to be compared.
    """
    found = _candidates(docs, stored(windows(items, cfg.window), "windows"), cfg, "doc_id", "text")
    found = found.select(F.col("doc_id").alias("__id"), F.col("h").alias("__h"), F.col("found").alias("__found"))
    both = docs.withColumn("__text", F.xxhash64("text")).join(found.hint("merge"), F.col("doc_id").eqNullSafe(F.col("__id")) & (F.col("__text") == F.col("__h")), "left")
    occurs = F.exists("__found", lambda c: F.slice(F.col("__words"), c["start"] + 1, c["len"]) == c["words"])
    both = both.withColumn("__words", F.when(F.col("__found").isNotNull(), words(F.col("text"))))
    return both.where(~F.coalesce(occurs, F.lit(False))).select(*docs.columns)
