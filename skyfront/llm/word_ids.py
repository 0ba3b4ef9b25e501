"""Token ids of words, remembered per Python worker, as the tokenizer library gives them."""

from __future__ import annotations

import re
import sys
from array import array

import numpy as np

END_OF_TEXT = 2
#: Characters for which lower-casing letter by letter, splitting and composing are what Python's are too.
PLAIN = re.compile("[\t\n\r\x20-\x7eÀ-ÖØ-öø-įı-ž]*")
#: Fixed pattern of the vocabulary file, in terms of Python's re, which knows no letter classes; the same for plain characters.
PARTS = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\s\w]|_)+")


def byte_letters() -> list[str]:
    """The letter that byte-level vocabularies write for each byte: itself if printable, else one from 256 on."""
    own = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    rest = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(rest)) for b in range(256)]


BYTE_LETTERS = dict(enumerate(byte_letters()))


def spelled(word: str) -> str:
    """The word in the letters of byte-level vocabularies; printable ASCII is spelled as it is."""
    return word.encode().decode("latin-1").translate(BYTE_LETTERS)


class WordIds:
    """Ids of whole texts. The vocabulary drops white space and never joins tokens across it, so a text of
    plain characters is the ids of its white-space separated parts in turn; each distinct part is
    encoded once. Any other text goes to the library as it is."""

    def __init__(self, path: str, most: int = 300_000):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.merge = self.tokenizer.model.tokenize
        self.special = [t.content.lower() for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.known: dict[str, bytes] = {}
        self.most = most

    def encode(self, text: str) -> bytes:
        """Little-endian unsigned 32-bit ids."""
        low = text.lower()
        if not PLAIN.fullmatch(text) or any(s in low for s in self.special):
            return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        parts = low.split()
        new = list({p for p in parts if p not in self.known})
        if new:
            if len(self.known) + len(new) > self.most:
                self.known.clear()
                new = list(set(parts))
            merge, find = self.merge, PARTS.findall
            ids = [array("I", [t.id for w in find(p) for t in merge(w if w.isascii() else spelled(w))]) for p in new]
            if sys.byteorder == "big":
                for x in ids:
                    x.byteswap()
            self.known.update(zip(new, map(array.tobytes, ids)))
        return b"".join(map(self.known.__getitem__, parts))


_OPEN: dict[str, WordIds] = {}


def word_ids(path: str) -> WordIds:
    if path not in _OPEN:
        _OPEN[path] = WordIds(path)
    return _OPEN[path]
