"""Substring dedup by content-defined chunks.

Words are the symbols of a gear hash, h = (h << 1) + gear[word], over chunk_words
words. Of any least_words - chunk_words + 1 chunks that start side by side, the one
of the least hash, the last among equals, is taken: so each stretch of least_words
words has a taken chunk that depends on nothing outside of it, and every copy of it
has the same. Chunks whose digest stands elsewhere show where repeats can be; there
all stretches of least_words words are compared by digest over the whole corpus.
Words of stretches that stand before leave. The copy in the smallest document stays.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import stored
from .textvec import U, mix, space_table, span_hashes, text_pieces, word_bounds


@dataclass(frozen=True)
class SubstringConfig:
    least_words: int = 50  # shortest run that is removed
    chunk_words: int = 25  # words of a chunk, fewer than least_words
    longest_word: int = 64  # bytes; longer ones are cut into symbols by content


def _symbol_starts(word: np.ndarray) -> np.ndarray:
    """Where the symbols of a long word start: characters whose four bytes before have a hash that ends in three zeros."""
    b = word.astype(U)
    last = b[3:-1] | b[2:-2] << U(8) | b[1:-3] << U(16) | b[:-4] << U(24)
    plain = (b[3:-1] == b[2:-2]) & (b[2:-2] == b[1:-3]) & (b[1:-3] == b[:-4])
    return np.append(0, np.flatnonzero(((word[4:] & 0xC0) != 0x80) & ~plain & (mix(last) & U(7) == 0)) + 4)


def symbols(data: np.ndarray, off: np.ndarray, longest: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bounds of words, long ones cut up between characters, and the index of each text's first word."""
    starts, ends, at = word_bounds(data, off, space_table())
    wide = np.flatnonzero(ends - starts > max(longest, 4))
    if not len(wide):
        return starts, ends, at
    more = [starts[k] + _symbol_starts(data[starts[k] : ends[k]])[1:] for k in wide]
    inner = np.concatenate(more)
    starts, ends = np.union1d(starts, inner), np.union1d(ends, inner)
    return starts, ends, np.searchsorted(starts, off)


def rolled(h: np.ndarray, n: int, base: int) -> np.ndarray:
    """Sums of h[i + j] * base ** j over j < n for every i, by doubling; past the end h counts as 0."""
    out, have = np.zeros(len(h), U), 0
    part, size = h.copy(), 1
    while n:
        if n & 1:
            out[: len(h) - have] += part[have:] * U(pow(base, have, 1 << 64))
            have += size
        n >>= 1
        if n:
            longer = part.copy()
            longer[: max(len(h) - size, 0)] += part[size:] * U(pow(base, size, 1 << 64))
            part, size = longer, 2 * size
        if have >= len(h):
            break
    return out


def digests(h: np.ndarray, n: int) -> np.ndarray:
    return mix(rolled(h, n, 0x9E3779B97F4A7C15) ^ U(n * 0x8EBC6AF09C88C6E3 % (1 << 64)))


def _starts(at: np.ndarray, cfg: SubstringConfig) -> tuple[np.ndarray, np.ndarray]:
    """First words of all chunks of texts that have least_words words, and their texts."""
    count = np.diff(at)
    n = np.where(count >= cfg.least_words, count - cfg.chunk_words + 1, 0)
    text = np.repeat(np.arange(len(count)), n)
    return np.arange(len(text)) - np.repeat(np.cumsum(n) - n, n) + np.repeat(at[:-1], n), text


def _taken(h: np.ndarray, at: np.ndarray, cfg: SubstringConfig) -> tuple[np.ndarray, np.ndarray]:
    """First words of all stretches of least_words words, and of the chunk that each takes."""
    start, text = _starts(at, cfg)
    side = cfg.least_words - cfg.chunk_words + 1
    if len(start) < side:
        return start[:0], start[:0]
    roll = mix(rolled(mix(h ^ U(0x1D8E4E27C47D124F)), cfg.chunk_words, 2))[start]
    # Least of `side` neighbours by doubling, the last among equals.
    least, size = np.arange(len(roll)), 1
    while size < side:
        step = min(size, side - size)
        x, y = least[: len(least) - step], least[step:]
        least = np.where(roll[y] <= roll[x], y, x)
        size += step
    whole = text[: len(least)] == text[side - 1 :]
    return start[: len(least)][whole], start[least[whole]]


def chunks(column: pa.Array, cfg: SubstringConfig):
    """Yield, for each stretch of rows: first row, end row, bytes, offsets, word bounds, first words, word hashes, chunks' first words, digests, first chunks."""
    for lo, hi, data, off in text_pieces(column):
        starts, ends, at = symbols(data, off, cfg.longest_word)
        h = span_hashes(data, starts, ends)
        begin = np.unique(_taken(h, at, cfg)[1])
        d = digests(h, cfg.chunk_words)[begin] if len(begin) else np.zeros(0, U)
        yield lo, hi, data, off, starts, ends, at, h, begin, d, np.searchsorted(begin, at)


def _first_of_text(d: np.ndarray, text: np.ndarray) -> np.ndarray:
    """Whether a digest stands for the first time in its text; places are in order."""
    order = np.lexsort((np.arange(len(d)), d, text))
    again = np.append(False, (d[order][1:] == d[order][:-1]) & (text[order][1:] == text[order][:-1])) if len(d) else np.zeros(0, bool)
    out = np.empty(len(d), bool)
    out[order] = ~again
    return out


def _places(cfg: SubstringConfig):
    """(doc_id, tag, text) -> (digest, doc_id, place) of each text's chunks; place is the tag, and a text that says a chunk twice has a row without digest."""
    schema = pa.schema([("digest", pa.int64()), ("doc_id", pa.int64()), ("place", pa.int64())])

    def run(batches):
        for b in batches:
            ids, tags = b.column(0).to_numpy(zero_copy_only=False), b.column(1).to_numpy(zero_copy_only=False)
            for lo, hi, _, _, _, _, _, _, _, d, first in chunks(b.column(2), cfg):
                if not len(d):
                    continue
                text = np.repeat(np.arange(hi - lo), np.diff(first))
                once = _first_of_text(d, text)
                twice = np.unique(text[~once])
                row = np.append(text[once], twice) + lo
                digest = pa.array(np.append(d[once], np.zeros(len(twice), U)).view(np.int64), mask=np.arange(len(row)) >= len(row) - len(twice))
                yield pa.RecordBatch.from_arrays([digest, pa.array(ids[row]), pa.array(tags[row].astype(np.int64))], schema=schema)

    return run


def _lists(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values of a column of lists of integers and the bounds of rows."""
    n = np.asarray(column.value_lengths().fill_null(0))
    return column.flatten().to_numpy(zero_copy_only=False), np.append(0, np.cumsum(n)).astype(np.int64)


def _stretches(cfg: SubstringConfig):
    """(doc_id, tag, text, repeated digests) -> (digest, doc_id, place) of the stretches that take a repeated chunk.

    place: tag and first word. A stretch that stands earlier in its text has no digest: it leaves in any case.
    """
    schema = pa.schema([("digest", pa.int64()), ("doc_id", pa.int64()), ("place", pa.int64())])

    def run(batches):
        for b in batches:
            ids, tags = b.column(0).to_numpy(zero_copy_only=False), b.column(1).to_numpy(zero_copy_only=False)
            found, bound = _lists(b.column(3))
            for lo, hi, data, off in text_pieces(b.column(2)):
                starts, ends, at = symbols(data, off, cfg.longest_word)
                h = span_hashes(data, starts, ends)
                s, taken = _taken(h, at, cfg)
                if not len(s):
                    continue
                r = np.searchsorted(at, s, "right") - 1
                # Repeated in its text or in other documents; what stands in another text of the batch is compared in vain, no more.
                begin, which = np.unique(taken, return_inverse=True)
                d = digests(h, cfg.chunk_words)[begin]
                many = np.unique(d, return_inverse=True, return_counts=True)
                repeated = (many[2][many[1]] > 1) | np.isin(d.view(np.int64), found[bound[lo] : bound[hi]])
                s, r = s[repeated[which]], r[repeated[which]]
                if not len(s):
                    continue
                g = digests(h, cfg.least_words)[s]
                place = (tags[lo + r].astype(np.int64) << 48) | (s - at[r])
                yield pa.RecordBatch.from_arrays([pa.array(g.view(np.int64), mask=~_first_of_text(g, r)), pa.array(ids[lo + r]), pa.array(place)], schema=schema)

    return run


def _cut(cfg: SubstringConfig):
    """(row, text, first words of stretches that stand before) -> row, the text without them, and what was removed."""

    def run(batches):
        for b in batches:
            schema = pa.schema([b.schema.field(0), ("text", pa.string()), ("n_words", pa.int64()), ("removed_words", pa.int64()), ("n_spans", pa.int64())])
            found, bound = _lists(b.column(2))
            for lo, hi, data, off in text_pieces(b.column(1)):
                starts, _, at = symbols(data, off, cfg.longest_word)
                texts, removed, spans = [], [], []
                for r in range(lo, hi):
                    p = np.unique(found[bound[r] : bound[r + 1]])
                    if not len(p):
                        texts.append(b.column(1)[r].as_py())
                        removed.append(0)
                        spans.append(0)
                        continue
                    w0, w1 = int(at[r - lo]), int(at[r - lo + 1])
                    new = np.append(True, np.diff(p) > cfg.least_words)
                    first, last = p[new] + w0, p[np.append(new[1:], True)] + w0 + cfg.least_words
                    at0, keep = int(off[r - lo]), []
                    for s, e in zip(first.tolist(), last.tolist()):
                        keep.append(data[at0 : starts[s]].tobytes())
                        at0 = int(starts[e]) if e < w1 else int(off[r - lo + 1])
                    texts.append((b"".join(keep) + data[at0 : off[r - lo + 1]].tobytes()).decode())
                    removed.append(int((last - first).sum()))
                    spans.append(len(first))
                yield pa.RecordBatch.from_arrays([b.column(0).slice(lo, hi - lo), pa.array(texts, pa.string()), pa.array(np.diff(at)), pa.array(removed, pa.int64()), pa.array(spans, pa.int64())], schema=schema)

    return run


def _with_first(place: DataFrame) -> DataFrame:
    """Rows with the number of rows of their digest and its smallest document. A digest has at most one row a text, and one shuffle serves both."""
    w = Window.partitionBy("digest")
    return place.where("digest is not null").select("*", F.count("*").over(w).alias("n"), F.min("doc_id").over(w).alias("first_doc"))


def dedup_substrings(docs: DataFrame, cfg: SubstringConfig = SubstringConfig(), id_col: str = "doc_id", text_col: str = "text", carry: list[str] | None = None) -> DataFrame:
    """One row per input row: doc_id, text (what is left), n_words, removed_words, n_spans.

    carry names columns of docs that come along in a struct `row`, instead of doc_id.

    Runs of cfg.least_words words or more that stand in a document of smaller id, or
    earlier in the same text, are removed, all of them; white space between words does
    not count. An earlier copy may overlap, so of a line that is said over and over
    the first stays. Words of over cfg.longest_word bytes are cut by content between
    characters and count as so many words. A null text stays null, texts without repeats come back byte for byte.
    Rows without id are left as they are and are no one's copy. Rows that repeat id
    and text are one document and are treated alike. An empty table gives no rows.
    """
    d = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.pmod(F.xxhash64(F.col(text_col)), F.lit(1 << 15)).cast("long").alias("tag"), F.col(text_col).alias("text"), F.struct(*([F.col(c) for c in carry] if carry is not None else [F.col(id_col).cast("long").alias("doc_id")])).alias("row"))
    tag, word = F.shiftright("place", 48).alias("tag"), F.col("place").bitwiseAND(F.lit((1 << 48) - 1)).alias("word")
    place = stored(d.where("doc_id is not null").select("doc_id", "tag", "text").mapInArrow(_places(cfg), "digest long, doc_id long, place long"), "chunks")
    found = _with_first(place).where("n > 1").select("doc_id", "place", "digest").unionByName(place.where("digest is null"))
    found = found.groupBy("doc_id", F.col("place").alias("tag")).agg(F.collect_set("digest").alias("digests"))
    held = stored(d.select("doc_id", "tag", "text").join(found, ["doc_id", "tag"]).mapInArrow(_stretches(cfg), "digest long, doc_id long, place long"), "stretches")
    # In the smallest document each text keeps its own first place.
    gone = _with_first(held).where("doc_id > first_doc").select("doc_id", "place").unionByName(held.where("digest is null").select("doc_id", "place"))
    spans = gone.groupBy("doc_id", tag).agg(F.collect_set(word).alias("runs"))
    both = d.join(spans, ["doc_id", "tag"], "left").select("row", "text", "runs")
    made = T.StructType([both.schema["row"], *T._parse_datatype_string("text string, n_words long, removed_words long, n_spans long").fields])
    out = both.mapInArrow(_cut(cfg), made)
    return out if carry is not None else out.select("row.doc_id", "text", "n_words", "removed_words", "n_spans")


def clean_documents(docs: DataFrame, cfg: SubstringConfig = SubstringConfig()) -> DataFrame:
    """Documents with their repeated runs removed, in the columns of docs; those of which nothing is left go."""
    out = dedup_substrings(docs, cfg, carry=[c for c in docs.columns if c != "text"])
    out = out.where("n_spans = 0 or removed_words < n_words")
    cols = {c: F.col("row")[c] for c in docs.columns if c != "text"}
    if "n_chars" in cols:
        cols["n_chars"] = F.when(F.col("n_spans") > 0, F.length("text").cast(docs.schema["n_chars"].dataType)).otherwise(cols["n_chars"])
    return out.select(*[F.col("text") if c == "text" else cols[c].alias(c) for c in docs.columns])
