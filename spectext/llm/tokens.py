"""Exact token ids of whole texts with a public tokenizer, through a word cache.

A text is cut before single spaces between two characters that are not white
space. No token of the two vocabularies crosses such a cut, so the ids of a text
are those of its pieces, and a piece that was met before needs no work. A text
with other white space around a space goes to the tokenizer whole, and so does one
that spells an added token: the library takes that out before it looks at words.
"""

from __future__ import annotations

import os
import re
import zlib
from array import array
from functools import lru_cache

import numpy as np

#: Words after which a Python worker's cache becomes the older one, in which words not met since are forgotten at the next change.
CACHE_WORDS = 600_000

#: Runs of Latin letters, of ASCII punctuation but the apostrophe, and single line feeds between such.
_LETTERS = "[A-Za-z\u00aa\u00b5\u00ba\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0131-\u023f]"
_PUNCTUATION = "[!-&(-/:-@\\[-`{-~]"
_RUNS = re.compile(f"{_LETTERS}+|{_PUNCTUATION}+|\n")
_COMPOSED = re.compile(f"(?:{_LETTERS}|{_PUNCTUATION}|(?<!\n)\n)+")


def _byte_letters() -> dict[int, str]:
    """The public byte-level rule: printable bytes stand for themselves, the others for letters from U+0100."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = (b for b in range(256) if b not in set(plain))
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


_BYTE_LETTERS = _byte_letters()


def _simple(word: str) -> bool:
    """Latin letters only: one pre-token in both vocabularies, and normal in form."""
    return word.isalpha() and (word.isascii() or max(word) < "\u0240" and "\u0130" not in word)


class _OddSpace(Exception):
    """A space that has other white space, or an end of the text, beside it."""


class WordEncoder(dict):
    """Encodes texts to little-endian unsigned 16-bit ids, as one tokenizer does.

    As a dict it maps a word, as it stands after a space, to its ids.
    spaced: whether a word's leading space is part of its tokens (byte-level
    vocabularies), or white space leaves no token (vocabularies with word ends).
    """

    def __init__(self, path: str, spaced: bool, words: int = CACHE_WORDS):
        super().__init__()
        self.words = words
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.added = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        if self.tokenizer.get_vocab_size() > 1 << 16:
            raise ValueError("ids don't fit 16 bits")
        self.model = self.tokenizer.model
        self.spaced = spaced
        self.older: dict[str, bytes] = {}
        self.runs: dict[tuple[str, bool], bytes] = {}

    def whole(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, dtype="<u2").tobytes()

    def _model_ids(self, word: str, space: bool = False) -> bytes:
        if not word.isascii():
            word = word.encode().decode("latin-1").translate(_BYTE_LETTERS)
        return array("H", [t.id for t in self.model.tokenize(_BYTE_LETTERS[32] + word if space else word)]).tobytes()

    def __missing__(self, word: str) -> bytes:
        found = self.older.get(word)
        if found is not None:
            self[word] = found
            return found
        if _simple(word):
            if self.spaced:
                found = self._model_ids(word, True)
            else:
                low = word.lower()
                found = self.get(low) if low != word else None
                found = self[low] = self._model_ids(low) if found is None else found
        elif not word or word[0].isspace() or word[-1].isspace():
            raise _OddSpace
        elif _COMPOSED.fullmatch(word):
            # Letters, punctuation and line feeds are never in one pre-token.
            first, *rest = _RUNS.findall(word)
            found = self._run(first, True)
            for run in rest:
                found += self.runs.get((run, False)) or self._run(run, False)
        else:
            found = self.whole(" " + word if self.spaced else word)
        self[word] = found
        return found

    def _run(self, run: str, after_space: bool) -> bytes:
        """Ids of a run of letters or of punctuation, or of a line feed, inside a word or at its beginning."""
        if after_space and run[0].isalpha():
            return self[run]
        found = self.runs.get((run, after_space))
        if found is None:
            found = self.runs[run, after_space] = self._opening(run) if run[0].isalpha() else self.whole(" " + run if after_space and self.spaced else run)
        return found

    def _opening(self, word: str) -> bytes:
        """Ids of a text's first word, or of letters that no space stands before."""
        if not self.spaced:
            return self[word]
        return self._model_ids(word) if _simple(word) else self.whole(word)

    def encode(self, text: str) -> bytes:
        first, *words = text.split(" ")
        if not words or not first or first[-1].isspace() or any(map(text.__contains__, self.added)):
            return self.whole(text)
        if len(self) > self.words:
            self.older = dict(self)
            self.clear()
            self.runs.clear()
        try:
            return self._opening(first) + b"".join(map(self.__getitem__, words))
        except _OddSpace:
            return self.whole(text)


@lru_cache(maxsize=2)
def encoder(name: str, words: int = CACHE_WORDS) -> WordEncoder:
    """One encoder for each vocabulary file and Python worker, kept between tasks."""
    from spectext import _tokenizer_assets

    return WordEncoder(_tokenizer_assets.path(name), spaced=name.startswith("byte"), words=words)


def let_go() -> None:
    """Give back what the encoders of a Python worker hold: tasks of other operators, which the worker runs next, call it."""
    if not encoder.cache_info().currsize:
        return
    encoder.cache_clear()
    import ctypes

    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim:
        trim(0)


def ids_crc32(ids: np.ndarray) -> int:
    """Unsigned crc32 of ids as little-endian unsigned 32-bit integers."""
    return zlib.crc32(ids.astype("<u4").tobytes())
