"""Byte-level BPE ids of whole texts, word by word with a bounded cache.

Byte-level BPE first cuts a text into words by a fixed pattern, then merges bytes
inside each word, so the ids of a text are those of its words in turn. Words that
were met before come from a cache; others are encoded by the tokenizers library.
Special strings are ids of their own, as the library's default has it.
"""

from __future__ import annotations

import re
from array import array

import regex
from tokenizers import Tokenizer

#: The word pattern of this vocabulary, in full and for texts of code points below U+02B0.
WORD = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
_L = "A-Za-zªµºÀ-ÖØ-öø-ʯ"
_N = "0-9²³¹¼-¾"
_S = "\t-\r \x85\xa0"
LATIN_WORD = rf"'s|'t|'re|'ve|'m|'ll|'d| ?[{_L}]+| ?[{_N}]+| ?[^{_S}{_L}{_N}]+|[{_S}]+(?![^{_S}])|[{_S}]+"


class WordBpe(dict):
    """Maps a word to its ids as bytes (unsigned 16 bit, native order)."""

    def __init__(self, path: str, cache_words: int = 600_000):
        super().__init__()
        self.tokenizer = Tokenizer.from_file(path)
        self.cache_words = cache_words
        if self.tokenizer.get_vocab_size() > 1 << 16:
            raise ValueError("ids do not fit 16 bits")
        self.model = self.tokenizer.model
        shown = [*range(33, 127), *range(161, 173), *range(174, 256)]  # bytes that stand for themselves; others follow from 256 on
        self.byte_char = {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(b for b in range(256) if b not in set(shown))}
        added = self.tokenizer.get_added_tokens_decoder()
        self.special = {t.content: array("H", [i]).tobytes() for i, t in added.items()}
        self.cut = re.compile("(" + "|".join(map(re.escape, self.special)) + ")") if self.special else None
        self.latin = re.compile(LATIN_WORD)
        self.full = regex.compile(WORD)
        self.beyond = re.compile("[^\x00-ʯ]")

    def __missing__(self, word: str) -> bytes:
        tokens = self.model.tokenize(word.encode().decode("latin-1").translate(self.byte_char))
        out = array("H", [t.id for t in tokens]).tobytes()
        if len(word) <= 64 and len(self) < self.cache_words:
            self[word] = out
        return out

    def _plain(self, text: str) -> bytes:
        words = (self.full if self.beyond.search(text) else self.latin).findall(text)
        return b"".join(map(self.__getitem__, words))

    def encode(self, text: str) -> bytes:
        """Ids of the text as unsigned 16-bit values."""
        if self.cut is None or not any(s in text for s in self.special):
            return self._plain(text)
        return b"".join(self.special[p] if p in self.special else self._plain(p) for p in self.cut.split(text) if p)


_loaded: dict[str, WordBpe] = {}


def word_bpe(path: str) -> WordBpe:
    """One encoder for each worker process."""
    if path not in _loaded:
        _loaded[path] = WordBpe(path)
    return _loaded[path]
