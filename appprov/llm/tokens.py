"""Token ids of whole texts by a public tokenizer file, fast through a cache of words.

Valid for tokenizers whose pieces never span white space and that drop white space, lower-case letters and split
runs of letters from what follows, as `word_bpe_49k.json`: the ids of a text are those of its words, one after
the other, and those of a word are those of its leading letters and of the marks after them.
"""

from __future__ import annotations

import os
import struct
import unicodedata

import numpy as np

_coders: dict[str, "WordCoder"] = {}
MARKS = b".,;:!?*$%&#|)"


def byte_letters() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    out, spare = [], 256
    for b in range(256):
        out.append(chr(b) if b in plain else chr(spare))
        spare += b not in plain
    return out


class WordCoder:
    """Bytes of a text -> its ids as little-endian unsigned 32-bit bytes.  The caches are bounded."""

    MOST, LONG = 200_000, 48

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.cache: dict[bytes, bytes] = {}
        self.letters = dict(enumerate(byte_letters()))

    def _whole(self, word: str) -> bytes:
        return np.array(self.tokenizer.encode(word, add_special_tokens=False).ids, "<u4").tobytes()

    def _fresh(self, word: bytes) -> bytes:
        """The ids of a word that isn't in the cache."""
        core = word.rstrip(MARKS)
        if core is not word and len(core) < len(word) and core and core.decode("utf-8", "replace")[-1].isalpha():
            marks = word[len(core) :]
            if (tail := self.cache.get(marks)) is None:
                tail = self.cache[marks] = self._whole(marks.decode())
            return (self.cache.get(core) or self._fresh(core)) + tail
        text = word.decode("utf-8", "replace")
        if text.isalpha() and text == text.lower() and (text.isascii() or unicodedata.is_normalized("NFC", text)):
            # one run of letters, as the normaliser would leave it: straight to the merges
            ids = [t.id for t in self.model.tokenize(text if text.isascii() else word.decode("latin-1").translate(self.letters))]
            coded = struct.pack(f"<{len(ids)}I", *ids)
        else:
            coded = self._whole(text)
        if len(word) <= self.LONG:
            self.cache[word] = coded
        return coded

    def encode(self, texts: list[bytes | None]) -> list[bytes]:
        known = self.cache
        if len(known) > self.MOST:
            known.clear()
        out = []
        for text in texts:
            # the tokenizer lower-cases, too, but looks for special tokens before
            words = [] if text is None else (text if b"<|" in text else text.lower()).split()
            try:
                out.append(b"".join(map(known.__getitem__, words)))
            except KeyError:
                parts = []
                for w in words:
                    if (ids := known.get(w)) is None:
                        ids = self._fresh(w)
                        if len(w) <= self.LONG:
                            known[w] = ids
                    parts.append(ids)
                out.append(b"".join(parts))
        return out


def coder(path: str) -> WordCoder:
    """One for each worker process."""
    if path not in _coders:
        _coders[path] = WordCoder(path)
    return _coders[path]


def largest_id(path: str) -> int:
    """The largest id that the tokenizer can give."""
    return max(coder(path).tokenizer.get_vocab(with_added_tokens=True).values(), default=0)


def word_bpe() -> str:
    from appprov import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")
