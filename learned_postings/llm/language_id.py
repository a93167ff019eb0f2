"""Language identification of mixed-language text.

The scripts of a word's letters narrow the candidate languages; letter n-grams
score the word under each candidate; a Viterbi pass over the words of the whole
text, with a penalty for every switch, labels spans. A document's language is the
one whose spans hold most letters.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .textvec import GRAM, U, mix, text_pieces

#: First code points of script ranges; letters below U+0370 count as Latin.
SCRIPTS = [
    (0x0000, "latin"), (0x0370, "greek"), (0x0400, "cyrillic"), (0x0530, "armenian"), (0x0590, "hebrew"), (0x0600, "arabic"),
    (0x0900, "devanagari"), (0x0980, "indic"), (0x0E00, "thai"), (0x0E80, "other"), (0x10A0, "georgian"), (0x1100, "hangul"),
    (0x1200, "other"), (0x1E00, "latin"), (0x1F00, "greek"), (0x2000, "other"), (0x3040, "kana"), (0x3100, "other"),
    (0x3400, "han"), (0xA000, "other"), (0xAC00, "hangul"), (0xD7B0, "other"), (0xF900, "han"), (0xFB00, "other"), (0x20000, "han"),
]
SCRIPT_NAMES = sorted({s for _, s in SCRIPTS})
_FIRST = np.array([c for c, _ in SCRIPTS])
_OF_RANGE = np.array([SCRIPT_NAMES.index(s) for _, s in SCRIPTS], np.int8)


@dataclass(frozen=True)
class LanguageConfig:
    orders: int = 4  # letter n-grams of 1 to so many letters
    bits: int = 16  # of the hashed table of each order
    smooth: float = 0.5
    fit_docs: int = 1_500  # expected size of the training sample of a language
    script_share: float = 0.01  # a language is a candidate for scripts of at least so many of its letters
    switch: float = 8.0  # penalty of a change of language between two words
    batch_chars: int = 6_000_000  # texts decoded together


@cache
def _tables(top: int) -> tuple[np.ndarray, np.ndarray]:
    """Lower case and letterhood by code point."""
    low = np.arange(top, dtype=np.uint32)
    letter = np.zeros(top, bool)
    for c in range(top):
        if 0xD800 <= c < 0xE000:
            continue
        s = chr(c)
        if s.isalpha():
            letter[c] = True
            t = s.lower()
            if len(t) == 1:
                low[c] = ord(t)
    return low, letter


def _words(data: np.ndarray, off: np.ndarray):
    """Letters of all words, bounds of the words in them, and the index of each text's first word."""
    cp = np.frombuffer(data.tobytes().decode("utf-8").encode("utf-32-le"), np.uint32)
    if len(cp) == len(data):
        at = off
    else:
        firsts = np.zeros(len(data) + 1, np.int64)
        np.cumsum((data & 0xC0) != 0x80, out=firsts[1:])
        at = firsts[off]
    low, letter = _tables(0x10000 if not len(cp) or cp.max() < 0x10000 else 0x110000)
    inside = letter[cp]
    edge = inside.copy()
    edge[1:] &= ~inside[:-1]
    begins = at[:-1][at[:-1] < len(cp)]
    edge[begins] = inside[begins]
    place = np.cumsum(inside) - 1  # of a character among the letters
    starts = np.flatnonzero(edge)
    letters = low[cp[inside]]
    return letters, place[starts], np.searchsorted(starts, at)


def _grams(letters: np.ndarray, starts: np.ndarray, cfg: LanguageConfig):
    """For each order: table slots of the n-grams that end at each letter, cut at the word's start (value 0 beyond it)."""
    n = len(letters)
    within = np.arange(n) - np.repeat(starts, np.diff(np.append(starts, n)))
    last = np.zeros(n, bool)
    if n:
        last[np.append(starts[1:], n) - 1] = True
    h = np.zeros(n, U)
    code = letters.astype(U) + U(1)
    for k in range(cfg.orders):
        if k < n:
            h[k:] += np.where(within[k:] >= k, code[: n - k], U(0)) * GRAM[k % len(GRAM)]
        # The last letter of a word is told apart, so endings are features too.
        yield (mix(h + np.where(last, U(0x51ED270B), U(0)) + U(k)) >> U(64 - cfg.bits)).astype(np.int64)


def _scripts(letters: np.ndarray) -> np.ndarray:
    return _OF_RANGE[np.searchsorted(_FIRST, letters, "right") - 1]


@dataclass
class LanguageModel:
    names: list[str]
    tables: list[np.ndarray]  # of each order: slots x languages, log probabilities
    allowed: np.ndarray  # scripts x languages

    def word_scores(self, letters: np.ndarray, starts: np.ndarray, cfg: LanguageConfig) -> np.ndarray:
        total = np.zeros((len(letters), len(self.names)), np.float32)
        for t, slot in zip(self.tables, _grams(letters, starts, cfg)):
            total += t[slot]
        s = np.add.reduceat(total, starts, axis=0) / len(self.tables)
        s -= s.max(axis=1, keepdims=True)
        may = self.allowed[_scripts(letters[starts])]
        some = may.any(axis=1)
        s[some] = np.where(may[some], s[some], -1e4)
        s[~some] = 0
        return np.maximum(s, -1e4)


def viterbi(scores: np.ndarray, bounds: np.ndarray, penalty: float) -> np.ndarray:
    """Best label of each word. bounds: first word of each text, n+1 values. Texts advance together, longest first."""
    lens = np.diff(bounds)
    order = np.argsort(-lens, kind="stable")
    first, lens = bounds[:-1][order], lens[order]
    path = np.zeros(len(scores), np.int16)
    if not len(lens) or lens[0] == 0:
        return path
    live = np.searchsorted(-lens, -np.arange(1, lens[0] + 1), "right")  # texts of more than t words
    value = scores.copy()
    top = np.zeros(len(scores), np.int16)
    for t in range(1, int(lens[0])):
        at = first[: live[t]] + t
        before = value[at - 1]
        value[at] += np.maximum(before, before.max(axis=1, keepdims=True) - penalty)
    top[:] = value.argmax(axis=1)
    for t in range(int(lens[0]) - 1, -1, -1):
        m = live[t]
        at = first[:m] + t
        ends = lens[:m] == t + 1
        if t + 1 < lens[0]:
            nxt = path[np.where(ends, at, at + 1)]
            stay = value[at, nxt] >= value[at, top[at]] - penalty
            path[at] = np.where(ends | ~stay, top[at], nxt)
        else:
            path[at] = top[at]
    return path


def train(docs: DataFrame, cfg: LanguageConfig = LanguageConfig(), id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> LanguageModel:
    """Learn from rows of non-null text and lang; a hash sample of about cfg.fit_docs rows of each language, read whole, sets the tables.

    A language of fewer rows is learned from all of them, so none is lost however rare it is.
    """
    rows = docs.select(F.col(id_col).alias("k"), F.col(text_col).alias("t"), F.col(lang_col).alias("lang")).where("t is not null and lang is not null")
    # One number for each language that the model will know.
    share = {r.lang: min(1.0, cfg.fit_docs / r.n) for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if any(x < 1 for x in share.values()):
        limit = F.create_map(*[c for name, x in share.items() for c in (F.lit(name), F.lit(int(x * (1 << 24))))])
        rows = rows.where(F.pmod(F.xxhash64("k", F.lit(5)), F.lit(1 << 24)) < limit[F.col("lang")])
    rows = rows.select("lang", "t")

    def run(batches):
        sums: dict[tuple[str, int], np.ndarray] = {}
        for b in batches:
            langs = b.column(0).to_pylist()
            for lo, hi, data, off in text_pieces(b.column(1)):
                letters, starts, at = _words(data, off)
                if not len(letters):
                    continue
                begin = np.append(starts, len(letters))[at]
                kinds = [*_grams(letters, starts, cfg), _scripts(letters).astype(np.int64)]
                for r in range(lo, hi):
                    a, z = begin[r - lo], begin[r - lo + 1]
                    for k, slot in enumerate(kinds):
                        key = (langs[r], k)
                        if key not in sums:
                            sums[key] = np.zeros(1 << cfg.bits, np.int64)
                        np.add.at(sums[key], slot[a:z], 1)
        for (lang, k), c in sums.items():
            at = np.flatnonzero(c)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(at)), pa.array([k] * len(at), pa.int32()), pa.array(at), pa.array(c[at])], names=["lang", "k", "slot", "n"])

    # At most languages x (orders + 1) x 2^bits rows, whatever the input.
    found = rows.mapInArrow(run, "lang string, k int, slot long, n long").groupBy("lang", "k", "slot").agg(F.sum("n").alias("n")).toArrow().to_pandas()
    names = sorted(found.lang.unique())
    counts = np.zeros((cfg.orders + 1, 1 << cfg.bits, max(1, len(names))))
    counts[found.k.to_numpy(), found.slot.to_numpy(), [names.index(x) for x in found.lang]] = found.n.to_numpy()
    tables = []
    for k in range(cfg.orders):
        c = counts[k] + cfg.smooth
        tables.append(np.log(c / c.sum(axis=0)).astype(np.float32))
    script = counts[cfg.orders, : len(SCRIPT_NAMES)]
    allowed = script >= cfg.script_share * np.maximum(1, script.sum(axis=0))
    return LanguageModel(names, tables, allowed)


def _decode(model: LanguageModel, cfg: LanguageConfig, column: pa.Array):
    """Yield (first row, end row, path, bounds of texts in words, letters of each word)."""
    held, size = [], 0
    pieces = text_pieces(column)
    while True:
        piece = next(pieces, None)
        if held and (piece is None or size >= cfg.batch_chars):
            scores = np.concatenate([h[2] for h in held])
            bounds, base = [np.zeros(1, np.int64)], 0
            for h in held:
                bounds.append(h[3][1:] + base)
                base += h[3][-1]
            bounds = np.concatenate(bounds)
            yield held[0][0], held[-1][1], viterbi(scores, bounds, cfg.switch), bounds, np.concatenate([h[4] for h in held])
            held, size = [], 0
        if piece is None:
            return
        lo, hi, data, off = piece
        letters, starts, at = _words(data, off)
        s = model.word_scores(letters, starts, cfg) if len(letters) else np.zeros((0, len(model.names)), np.float32)
        held.append((lo, hi, s, at, np.diff(np.append(starts, len(letters)))))
        size += len(data)


def predict(docs: DataFrame, model: LanguageModel, cfg: LanguageConfig = LanguageConfig(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: doc_id, lang_pred, score.

    score is the share of letters in spans of lang_pred; ties go to the first name.
    A null text or one without letters is `und` with score 0. Rows that repeat an
    id stay apart; an empty table gives no rows.
    """
    schema = pa.schema([("doc_id", pa.int64()), ("lang_pred", pa.string()), ("score", pa.float64())])

    def run(batches):
        for b in batches:
            for lo, hi, path, bounds, letters in _decode(model, cfg, b.column(1)):
                text = np.repeat(np.arange(hi - lo), np.diff(bounds))
                held = np.zeros((hi - lo, max(1, len(model.names))))
                np.add.at(held, (text, path), letters)
                total = held.sum(axis=1)
                best = held.argmax(axis=1)
                score = held[np.arange(hi - lo), best] / np.maximum(total, 1)
                names = [model.names[k] if t and model.names else "und" for k, t in zip(best, total)]
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), pa.array(names, pa.string()), pa.array(score)], schema=schema)

    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return docs.mapInArrow(run, "doc_id long, lang_pred string, score double")


def label_spans(docs: DataFrame, model: LanguageModel, cfg: LanguageConfig = LanguageConfig(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per span: doc_id, first_word, n_words, lang. Words are runs of letters, counted from 0."""
    schema = pa.schema([("doc_id", pa.int64()), ("first_word", pa.int64()), ("n_words", pa.int64()), ("lang", pa.string())])

    def run(batches):
        for b in batches:
            for lo, hi, path, bounds, _ in _decode(model, cfg, b.column(1)):
                if not len(path):
                    continue
                cut = np.ones(len(path), bool)
                cut[1:] = path[1:] != path[:-1]
                cut[bounds[:-1][bounds[:-1] < len(path)]] = True
                first = np.flatnonzero(cut)
                row = np.searchsorted(bounds, first, "right") - 1
                n = np.diff(np.append(first, len(path)))
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(lo + row)), pa.array(first - bounds[row]), pa.array(n), pa.array([model.names[k] for k in path[first]])], schema=schema)

    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return docs.mapInArrow(run, "doc_id long, first_word long, n_words long, lang string")
