"""A tokenizer's merges as a deterministic transducer from bytes to emitted-token counts.

Two tokens that meet in a text stay apart exactly when merging the bytes of both gives the two back;
a row of tokens of which every two neighbours stay apart is what merging gives for its bytes. So the last
token of a prefix is the one suffix of it that stays apart from the last token before that suffix. A state holds
what later bytes can still ask: the longest suffix that some token begins with, and for every suffix of that kind the
last token before it and how many tokens have come since. A transition is annotated with the change of
the count. Only the vocabulary's merges are used. States and transitions are compiled as texts ask for them.
"""

from __future__ import annotations

import json
from itertools import count

import numpy as np

from .word_ids import byte_letters

MULTIPLIER = np.uint64(0x9E3779B97F4A7C15)


class LongMap:
    """Non-negative long keys to ints by open addressing, looked up and filled by arrays."""

    def __init__(self, bits: int = 16):
        self.size = 0
        self._room(bits)

    def _room(self, bits: int) -> None:
        self.bits, self.shift = bits, np.uint64(64 - bits)
        self.keys, self.values = np.full(1 << bits, -1, np.int64), np.zeros(1 << bits, np.int64)

    def _slots(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * MULTIPLIER) >> self.shift).astype(np.int64)

    def get(self, keys: np.ndarray) -> np.ndarray:
        """Values, -1 where a key is not there."""
        at = self._slots(keys)
        found = self.keys[at]
        out = np.where(found == keys, self.values[at], -1)
        todo = np.flatnonzero((found != keys) & (found >= 0))
        at, mask = at[todo], (1 << self.bits) - 1
        while len(todo):
            at = (at + 1) & mask
            found = self.keys[at]
            hit = found == keys[todo]
            out[todo[hit]] = self.values[at[hit]]
            more = ~hit & (found >= 0)
            todo, at = todo[more], at[more]
        return out

    def put(self, keys: np.ndarray, values: np.ndarray) -> None:
        """Distinct new keys."""
        if 2 * (self.size + len(keys)) > 1 << self.bits:
            old = self.keys >= 0
            k, v = self.keys[old], self.values[old]
            self._room(max(self.bits + 1, int(2 * (self.size + len(keys)) + 1).bit_length() + 1))
            self._fill(k, v)
        self._fill(keys, values)
        self.size += len(keys)

    def _fill(self, keys: np.ndarray, values: np.ndarray) -> None:
        at, mask, todo = self._slots(keys), (1 << self.bits) - 1, np.arange(len(keys))
        while len(todo):
            free = todo[self.keys[at[todo]] < 0]
            self.keys[at[free]] = keys[free]  # of several for one slot the last stays
            self.values[at[free]] = values[free]
            todo = todo[self.keys[at[todo]] != keys[todo]]
            at[todo] = (at[todo] + 1) & mask


class Merges:
    """The merges of a byte-level vocabulary, over bytes.

    Every token is made by one merge, later than its parts are: so merges run in the order of their ranks, and the
    piece at a token's edge is, until merge m, the last of its chain of halves made before m.
    """

    def __init__(self, path: str):
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        byte_of = {letter: b for b, letter in enumerate(byte_letters())}
        raw = lambda s: bytes(map(byte_of.__getitem__, s))
        self.rank: dict[tuple[bytes, bytes], int] = {}
        self.halves: dict[bytes, tuple[bytes, bytes]] = {}
        for i, pair in enumerate(model["merges"]):
            a, b = map(raw, pair if isinstance(pair, list) else pair.split(" "))
            self.rank[a, b] = i
            if a + b in self.halves or any(x in self.halves and self.rank[self.halves[x]] > i for x in (a, b)):
                raise ValueError("a vocabulary with two ways to a token, or parts later than the whole")
            self.halves[a + b] = a, b
        usable = {raw(t) for t in model["vocab"] if all(x in byte_of for x in t)}
        self.edges: dict[tuple[bytes, int], list[tuple[bytes, int]]] = {}
        # a token that merging its own bytes does not give is never emitted; parts come before wholes
        self.tokens = {bytes((b,)) for b in range(256)} & usable
        for t, (a, b) in self.halves.items():
            if t in usable and a in self.tokens and b in self.tokens and self._first_across(a, b) == self.rank[a, b]:
                self.tokens.add(t)
        self.prefixes = {t[:k] for t in self.tokens for k in range(1, len(t))}
        self.apart: dict[tuple[bytes, bytes], bool] = {}

    def _edge(self, token: bytes, side: int) -> list[tuple[bytes, int]]:
        """The pieces at the token's left (0) or right (1) end, the whole first, each with the merge that takes it in."""
        got = self.edges.get((token, side))
        if got is None:
            got, until = [], 1 << 60
            while True:
                got.append((token, until))
                if token not in self.halves:
                    break
                pair = self.halves[token]
                until, token = self.rank[pair], pair[side]
            self.edges[got[0][0], side] = got
        return got

    def _first_across(self, a: bytes, b: bytes) -> int | None:
        """The first merge across the border when the bytes of tokens a and b are merged, if there is one."""
        best = None
        for x, x_until in self._edge(a, 1):
            for y, y_until in self._edge(b, 0):
                m = self.rank.get((x, y))
                # of equal merges the leftmost runs first: before this one on the left, after it on the right
                if m is not None and m < x_until and m <= y_until and (best is None or m < best):
                    best = m
        return best

    def merge(self, text: bytes) -> list[bytes]:
        """Tokens of a text by definition: the lowest-ranked adjacent pair merges, the leftmost of equals, until none is left."""
        parts = [text[i : i + 1] for i in range(len(text))]
        while len(parts) > 1:
            best, at = min((self.rank.get(p, 1 << 60), i) for i, p in enumerate(zip(parts, parts[1:])))
            if best == 1 << 60:
                break
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def stay_apart(self, a: bytes | None, b: bytes) -> bool:
        """Whether merging the bytes of tokens a and b gives the two back."""
        if a is None:
            return True
        known = self.apart.get((a, b))
        if known is None:
            known = self.apart[a, b] = self._first_across(a, b) is None
        return known


class Transducer:
    """States are numbers, 0 the start of a word. ``follow`` runs many words in step."""

    def __init__(self, path: str, most_states: int = 200_000):
        self.merges, self.most = Merges(path), most_states
        self.clear()

    def clear(self) -> None:
        self.number: dict[tuple, int] = {}
        self.states: list[tuple] = []
        self.arrows = LongMap(18)  # state * 256 + byte -> next state * 512 + change + 256
        self.merges.apart.clear()
        self._state((b"", ((0, None, 0),)))

    def _state(self, key: tuple) -> int:
        n = self.number.get(key)
        if n is None:
            n = self.number[key] = len(self.states)
            self.states.append(key)
        return n

    def compile(self, state: int, byte: int) -> tuple[int, int]:
        """(next state, change of the count)."""
        m = self.merges
        suffix, open_ = self.states[state]
        longer = suffix + bytes((byte,))
        n, tokens = len(longer), m.tokens
        for size, last, since in open_:  # longest suffix first
            token = longer[n - size - 1 :]
            if token in tokens and m.stay_apart(last, token):
                change = 1 - since
                break
        else:
            raise ValueError("a byte that is no token")
        kept = [(size + 1, last, since + change) for size, last, since in open_ if longer[n - size - 1 :] in m.prefixes]
        suffix = longer[n - kept[0][0] :] if kept else b""
        return self._state((suffix, (*kept, (0, token, 0)))), change

    def _arrows(self, keys: np.ndarray) -> np.ndarray:
        got = self.arrows.get(keys)
        missing = np.unique(keys[got < 0])
        if len(missing):
            new = [self.compile(k >> 8, k & 255) for k in missing.tolist()]
            self.arrows.put(missing, np.array([to * 512 + change + 256 for to, change in new], np.int64))
            got = self.arrows.get(keys)
        return got

    def follow(self, stream: np.ndarray, starts: np.ndarray, stops: np.ndarray) -> np.ndarray:
        """Tokens of each word stream[start:stop]. Beyond ``most_states`` all states are forgotten before the words are run."""
        if len(self.states) > self.most:
            self.clear()
        order = np.argsort(starts - stops, kind="stable")  # longest first: those still running are the first
        at, size = starts[order], (stops - starts)[order]
        state, total = np.zeros(len(order), np.int64), np.zeros(len(order), np.int64)
        live = len(order)
        for j in count():
            live = int(np.searchsorted(-size[:live], -j, side="left"))
            if not live:
                break
            arrow = self._arrows(state[:live] << 8 | stream[at[:live] + j])
            state[:live] = arrow >> 9
            total[:live] += (arrow & 511) - 256
        out = np.empty(len(order), np.int64)
        out[order] = total
        return out
