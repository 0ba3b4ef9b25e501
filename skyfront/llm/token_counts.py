"""Exact token counts by a compiled finite-state tokenizer.

Two deterministic transducers. The first reads character classes and marks where words (the
tokenizer's pre-tokens) start, now or one character back: the split pattern as a table of eleven
states. A stream of texts is cut into chunks of equal length; each chunk is turned into its map from
entry state to exit state, all chunks in step, the maps are composed by a parallel prefix scan, and
with every chunk's entry state known the marks are emitted, again all chunks in step. The second
transducer (:mod:`.automaton`) reads the bytes of words, each transition annotated with the tokens it emits;
a word start is its reset, so all words of a batch run in step. Merges never cross words, so a text's
count is the sum over its words.
"""

from __future__ import annotations

import json
import unicodedata
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import without
from .automaton import Transducer
from .common import give_back, ship_texts, text_of

END, LETTER, STMD, RV, ELL, EE, NUMBER, SPACE, BLANK, APOSTROPHE, OTHER = range(11)
#: States: between words; in letters, numbers, other marks; one blank, one space, more ending in a blank,
#: in a space; after an apostrophe that starts a word; after r or v, or l, behind it.
FRESH, IN_LETTERS, IN_NUMBERS, IN_OTHER, ONE_BLANK, ONE_SPACE, MORE_BLANK, MORE_SPACE, QUOTE, QUOTE_RV, QUOTE_L = range(11)
STARTS_HERE, STARTED_BEFORE = 16, 32
CHUNK = 128


@lru_cache(1)
def transitions() -> np.ndarray:
    """[state * 16 + class]: next state, plus STARTS_HERE and STARTED_BEFORE."""
    t = np.zeros(11 * 16, np.uint8)
    letters = (LETTER, STMD, RV, ELL, EE)
    begin = {**dict.fromkeys(letters, IN_LETTERS), NUMBER: IN_NUMBERS, SPACE: ONE_SPACE, BLANK: ONE_BLANK, APOSTROPHE: QUOTE, OTHER: IN_OTHER}
    joined = begin | {APOSTROPHE: IN_OTHER}  # what a space goes before
    for state in range(11):
        for k in range(11):
            if k == END:
                to, out = FRESH, STARTED_BEFORE if state in (QUOTE_RV, QUOTE_L) else 0
            elif state == IN_LETTERS and k in letters or state == IN_NUMBERS and k == NUMBER or state == IN_OTHER and k in (APOSTROPHE, OTHER):
                to, out = state, 0
            elif state in (ONE_BLANK, ONE_SPACE, MORE_BLANK, MORE_SPACE):
                if k in (SPACE, BLANK):
                    to, out = MORE_SPACE if k == SPACE else MORE_BLANK, 0
                else:
                    spaced = state in (ONE_SPACE, MORE_SPACE)
                    to = (joined if spaced else begin)[k]
                    out = (0 if spaced else STARTS_HERE) + (STARTED_BEFORE if state in (MORE_BLANK, MORE_SPACE) else 0)
            elif state == QUOTE and k in (STMD, RV, ELL, APOSTROPHE, OTHER):
                to, out = {STMD: FRESH, RV: QUOTE_RV, ELL: QUOTE_L}.get(k, IN_OTHER), 0
            elif (state, k) in ((QUOTE_RV, EE), (QUOTE_L, ELL)):
                to, out = FRESH, 0
            elif state in (QUOTE_RV, QUOTE_L):
                to, out = begin[k], STARTED_BEFORE + (0 if k in letters else STARTS_HERE)
            else:
                to, out = begin[k], STARTS_HERE
            t[state * 16 + k] = to + out
    return t


@lru_cache(1)
def character_classes() -> np.ndarray:
    k = np.full(0x110000, OTHER, np.uint8)
    for i in range(0x110000):
        kind = unicodedata.category(chr(i))
        if kind[0] == "L":
            k[i] = LETTER
        elif kind[0] == "N":
            k[i] = NUMBER
    k[[*range(9, 14), 0x85, 0xA0, 0x1680, *range(0x2000, 0x200B), 0x2028, 0x2029, 0x202F, 0x205F, 0x3000]] = BLANK
    k[32], k[39] = SPACE, APOSTROPHE
    k[[ord(x) for x in "stmd"]] = STMD
    k[[ord(x) for x in "rv"]] = RV
    k[ord("l")], k[ord("e")] = ELL, EE
    return k


def compose(first: np.ndarray, then: np.ndarray) -> np.ndarray:
    """Chunk maps (rows): ``first``, after it ``then``."""
    return np.take_along_axis(then, first, axis=1)


def prefix_scan(maps: np.ndarray) -> np.ndarray:
    """Row i: the composition of rows 0 to i, in a logarithmic number of rounds."""
    done, reach = maps.copy(), 1
    while reach < len(done):
        done[reach:] = compose(done[:-reach], done[reach:])
        reach *= 2
    return done


def word_starts(classes: np.ndarray, chunk: int = CHUNK) -> np.ndarray:
    """Places in a stream of character classes at which words start; END divides texts."""
    t, n = transitions(), len(classes)
    rows = -(-n // chunk)
    padded = np.full(rows * chunk, END, np.uint8)
    padded[:n] = classes
    columns = np.ascontiguousarray(padded.reshape(rows, chunk).T)
    to = t & 15
    state = np.repeat(np.arange(11, dtype=np.uint8)[:, None], rows, axis=1)
    for column in columns:
        state = to[state * np.uint8(16) + column]
    entry = np.zeros(rows, np.uint8)
    entry[1:] = prefix_scan(np.ascontiguousarray(state.T).astype(np.int64))[:-1, FRESH]
    emitted = np.empty((chunk, rows), np.uint8)
    state = entry
    for j, column in enumerate(columns):
        emitted[j] = t[state * np.uint8(16) + column]
        state = emitted[j] & np.uint8(15)
    out = emitted.T.ravel()
    starts = (out & STARTS_HERE) > 0
    starts[:-1] |= (out[1:] & STARTED_BEFORE) > 0
    return np.flatnonzero(starts[:n])


class TokenCounter:
    """Counts as the library gives them for a byte-level vocabulary file, special strings included."""

    def __init__(self, path: str, most_states: int = 200_000):
        with open(path, encoding="utf-8") as f:
            self.special = [t["content"] for t in json.load(f)["added_tokens"]]
        self.words = Transducer(path, most_states)

    def count(self, texts: list[str]) -> np.ndarray:
        parts, owner, extra = [], [], np.zeros(len(texts), np.int64)
        for i, t in enumerate(texts):
            some = [t]
            for s in self.special:  # each is one token, and the text on either side is tokenized alone
                if s in t:
                    some = [x for y in some for x in y.split(s)]
            extra[i] = len(some) - 1
            parts += some
            owner += [i] * len(some)
        stream = "\0".join(parts) + "\0"
        codes = np.frombuffer(stream.encode("utf-32-le", "surrogatepass"), np.uint32)
        classes = character_classes()[codes]
        sizes = np.array([len(p) + 1 for p in parts], np.int64)
        ends = np.cumsum(sizes) - 1
        classes[ends] = END
        starts = word_starts(classes)
        if not len(starts):
            return extra
        which = np.searchsorted(ends, starts)
        stops = np.minimum(np.append(starts[1:], len(codes)), ends[which])
        # every word start sets the second transducer back to its first state: pieces that begin there need no composing
        width = np.ones(len(codes), np.int8) + (codes >= 0x80) + (codes >= 0x800) + (codes >= 0x10000)
        place = np.concatenate([[0], np.cumsum(width, dtype=np.int64)])
        tokens = self.words.follow(np.frombuffer(stream.encode("utf-8", "surrogatepass"), np.uint8), place[starts], place[stops])
        totals = np.bincount(which, weights=tokens, minlength=len(parts))
        np.add.at(extra, np.array(owner), totals.astype(np.int64))
        return extra


_OPEN: dict[str, TokenCounter] = {}


def counter(path: str) -> TokenCounter:
    if path not in _OPEN:
        _OPEN[path] = TokenCounter(path)
    return _OPEN[path]


def count_tokens(df: DataFrame, tokenizer_path: str, text_col: str = "text", limit: int = 1024) -> DataFrame:
    """``df`` with n_bytes, n_tokens and over_limit; columns of these names are replaced.

    Null text is empty and has no token. Texts of any length are counted whole. Empty tables stay empty.
    """
    ship_texts(df.sparkSession)

    def run(columns: Iterator) -> Iterator:
        import pyarrow as pa

        for texts in columns:
            out, some, held = [], [], 0
            for t in texts:
                some.append(t.as_py() or "")
                held += len(some[-1])
                if held > 1_000_000:
                    out.append(counter(tokenizer_path).count(some))
                    some, held = [], 0
            if some:
                out.append(counter(tokenizer_path).count(some))
            yield pa.array(np.concatenate(out) if out else np.empty(0, np.int64))

    import pyarrow as pa

    def whole(columns: Iterator) -> Iterator:
        return give_back(run(columns))

    whole.__annotations__ = {"columns": Iterator[pa.Array], "return": Iterator[pa.Array]}
    counted = df.select(*without(df, ["n_bytes", "n_tokens", "over_limit"]), F.octet_length(text_of(text_col)).cast("long").alias("n_bytes"), F.arrow_udf(whole, "long")(text_of(text_col)).alias("n_tokens"))
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)

