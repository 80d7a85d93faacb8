"""Token ids of whole texts by a public tokenizer file, with a bounded memory of words.

The tokenizer file lower-cases, parts at white space, parts letters from digits and signs, and works on each such run
alone. So a text's ids are those of its words, and a word's those of its stem and of the signs after it;
`test_tokens.py` holds this against the library on whole texts.
"""

from __future__ import annotations

import os
import re
from array import array

#: Words remembered in a Python worker, in each of two generations (about 200 bytes each).
REMEMBERED = 250_000
#: Signs that may end a word; they are one run if a letter or digit of ASCII stands before them.
TAIL = b".,!?*&%$#|;:"
#: Words of Latin letters, each one character that composition leaves as it is and that has one lower-case letter.
LATIN = re.compile("[A-Za-z\u00c0-\u00d6\u00d8-\u00f6\u00f8-\u012f\u0131-\u024f]+")
_loaded: dict[str, "WordTokenizer"] = {}


class WordTokenizer:
    """Ids as little-endian unsigned 32-bit integers in bytes: they join, cut and checksum without conversion."""

    def __init__(self, path: str, remembered: int = REMEMBERED):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer
        from tokenizers.pre_tokenizers import ByteLevel

        signs = ByteLevel(add_prefix_space=False, use_regex=False)
        #: Of LATIN's letters, what the model is given for them: a sign for each byte of their lower case.
        self.signs = {c: signs.pre_tokenize_str(chr(c).lower())[0][0] for c in range(0x250) if LATIN.fullmatch(chr(c))}
        self.whole = Tokenizer.from_file(path)
        self.run, self.remembered = self.whole.model.tokenize, remembered
        self.known: dict[bytes, bytes] = {}
        self.before: dict[bytes, bytes] = {}

    @classmethod
    def of(cls, path: str) -> "WordTokenizer":
        if path not in _loaded:
            _loaded[path] = cls(path)
        return _loaded[path]

    def _new(self, word: bytes) -> bytes:
        """Ids of a word that is in neither generation."""
        if word.isalpha() and word.islower():  # letters of ASCII alone: one run
            return array("I", [t.id for t in self.run(word.decode())]).tobytes()
        stem = word.rstrip(TAIL)
        if stem and len(stem) < len(word) and (stem[-1:].isalnum() or LATIN.fullmatch(stem.decode("utf-8", "replace"))):
            return self._ids(stem) + self._ids(word[len(stem) :])
        if LATIN.fullmatch(text := word.decode("utf-8", "replace")):  # one run too
            return array("I", [t.id for t in self.run(text.translate(self.signs))]).tobytes()
        return array("I", self.whole.encode(word.decode("utf-8", "replace"), add_special_tokens=False).ids).tobytes()

    def _ids(self, word: bytes) -> bytes:
        ids = self.known.get(word)
        if ids is None:
            ids = self.before.get(word)
            if ids is None:
                ids = self._new(word)
            if len(self.known) >= self.remembered:
                self.before, self.known = self.known, {}
            self.known[word] = ids
        return ids

    def encode(self, text: bytes | None) -> bytes:
        """text: UTF-8."""
        if not text:
            return b""
        # Lower case comes first here and after composition there: only a combining mark can tell; "<|" may open a special token.
        if b"\xcc" not in text and b"\xcd" not in text and b"<|" not in text:
            text = text.lower()
        words = text.split()
        found = list(map(self.known.get, words))
        if None in found:
            ids = self._ids
            found = [ids(w) if x is None else x for w, x in zip(words, found, strict=True)]
        return b"".join(found)
