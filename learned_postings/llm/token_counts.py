"""Token counts of whole texts by a SentencePiece BPE model.

A merge joins two neighbouring pieces into a piece of the vocabulary, so no piece
ever spans two characters that stand side by side in no piece of the vocabulary.
A boundary between such characters is stable: the pieces on either side are the
same whatever else is encoded along with them. A text of more than one chunk is
encoded in overlapping chunks whose piece offsets are compared; chunks are spliced
at a stable boundary that both have, and an overlap without one is widened. Words of
texts that fit into one chunk are counted once and kept in a bounded cache.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import tokenizer_path

SPACE = "▁"  # how the model writes a space


@dataclass(frozen=True)
class CountConfig:
    model: str = "piece_bpe_32k.model"
    limit: int = 4096
    huge_chars: int = 4_096  # longer texts are encoded in overlapping chunks
    chunk_chars: int = 4_096
    overlap_chars: int = 96
    cache_words: int = 600_000


class PieceCounter(dict):
    """Maps a word to the number of its pieces."""

    def __init__(self, path: str, cfg: CountConfig = CountConfig()):
        super().__init__()
        self.cfg = cfg
        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.joined: set[str] = set()  # neighbouring characters inside pieces
        for i in range(self.model.get_piece_size()):
            if not (self.model.is_control(i) or self.model.is_byte(i) or self.model.is_unknown(i)):
                p = self.model.id_to_piece(i)
                self.joined.update(p[k : k + 2] for k in range(len(p) - 1))
        chars = {c for pair in self.joined for c in pair}
        self.words_are_stable = not any(b == SPACE and a != SPACE for a, b in self.joined)
        self.lines_are_stable = not ({"\n"} & chars) and self._pieces("\n") == 2
        self.runs = re.compile("[ ▁]*[^ ▁]+|[ ▁]+")

    def _pieces(self, text: str) -> int:
        return len(self.model.encode(text))

    def __missing__(self, word: str) -> int:
        if "\n" in word and self.lines_are_stable and not word.startswith("\n"):
            first, *rest = word.split("\n")
            # A newline has no piece of its own: its bytes stand alone, and what follows gets no leading space.
            return self[first] + sum(1 + self[("", w)] for w in rest)
        if isinstance(word, tuple):
            n = self._pieces("\n" + word[1]) - 2 if word[1] else 0
        else:
            n = self._pieces(word)
        if len(self) < self.cfg.cache_words and len(word[1] if isinstance(word, tuple) else word) <= 64:
            self[word] = n
        return n

    def stable(self, text: str, at: int) -> bool:
        """Whether no piece can span the boundary before text[at]."""
        a, b = (SPACE if c == " " else c for c in text[at - 1 : at + 1])
        return a + b not in self.joined

    def _offsets(self, text: str, lead: bool) -> list[int]:
        """Starts of the pieces as character positions in the text; lead: a text begins here, which gets a space."""
        # A newline in front keeps the library from adding a space to a chunk; its pieces are dropped.
        shown = text if lead else "\n" + text
        firsts = np.flatnonzero((np.frombuffer(shown.encode(), np.uint8) & 0xC0) != 0x80)  # of characters
        begins = [p.begin for p in self.model.encode(shown, return_type="proto").pieces]
        at = np.searchsorted(firsts, begins, "right") - 1
        return at.tolist() if lead else (at[at > 0] - 1).tolist()

    def count_chunked(self, text: str) -> tuple[int, int]:
        """The count of a huge text by overlapping chunks, spliced at stable common boundaries, and the number of chunks."""
        cfg, n, total, begin, lead, chunks = self.cfg, len(text), 0, 0, True, 1
        while True:
            overlap, size = cfg.overlap_chars, cfg.chunk_chars
            while True:
                end = min(begin + size, n)
                if end == n:
                    return total + len(self._offsets(text[begin:], lead)), chunks
                left = self._offsets(text[begin:end], lead)
                reach = max(end - overlap, begin + 1)
                right = set(self._offsets(text[reach : min(end + overlap, n)], False))
                at = next((begin + o for o in reversed(left) if begin + o > reach and begin + o - reach in right and self.stable(text, begin + o)), None)
                if at is not None:
                    total += sum(begin + o < at for o in left)
                    begin, lead = at, False
                    chunks += 1
                    break
                overlap *= 2
                if overlap >= size:
                    size *= 2

    def count(self, text: str) -> int:
        return self.count_chunked(text)[0] if len(text) > self.cfg.huge_chars else self.count_words(text)

    def count_words(self, text: str) -> int:
        """The count of a text by its words, which a stable boundary parts."""
        if not self.words_are_stable:
            return self._pieces(text)
        if "  " in text or text[:1] == " " or text[-1:] == " " or SPACE in text:
            segments = self.runs.findall(text)
            return sum(self[s] if i == 0 else self[s[1:]] if len(s) > 1 else 1 for i, s in enumerate(segments))
        return sum(map(self.__getitem__, text.split(" "))) if text else 0


_loaded: dict[tuple, PieceCounter] = {}


def piece_counter(path: str, cfg: CountConfig) -> PieceCounter:
    if (path, cfg) not in _loaded:
        _loaded[path, cfg] = PieceCounter(path, cfg)
    return _loaded[path, cfg]


def _count(path: str, cfg: CountConfig):
    schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_tokens", pa.int64()), ("over_limit", pa.bool_()), ("n_chunks", pa.int64())])

    def run(batches):
        counter = piece_counter(path, cfg)
        for batch in batches:
            for lo in range(0, batch.num_rows, 256):
                part = batch.slice(lo, 256)
                texts = [t or "" for t in part.column(1).to_pylist()]
                both = [counter.count_chunked(t) if len(t) > cfg.huge_chars else (counter.count_words(t), 1) for t in texts]
                counts = [c for c, _ in both]
                sizes = [len(t.encode()) for t in texts]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(sizes, pa.int64()), pa.array(counts, pa.int64()), pa.array([c > cfg.limit for c in counts], pa.bool_()), pa.array([k for _, k in both], pa.int64())], schema=schema)

    return run


def token_counts(docs: DataFrame, cfg: CountConfig = CountConfig(), id_col: str = "doc_id", text_col: str = "text", model: str | None = None) -> DataFrame:
    """One row per input row: doc_id, n_bytes, n_tokens, over_limit, n_chunks (1: nothing was spliced).

    Null texts count as empty, an empty text has no tokens; rows that repeat an id
    stay apart; an id may be null. An empty table gives no rows; other columns are
    not read. No shuffle: a row is read, counted and written in one task.
    """
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return docs.mapInArrow(_count(model or tokenizer_path(cfg.model), cfg), "doc_id long, n_bytes long, n_tokens long, over_limit boolean, n_chunks long")
