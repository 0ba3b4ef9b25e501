"""SentencePiece encoding and decoding by batched numpy Viterbi.

A text is cut before each run of spaces; no piece reaches across such a cut. Distinct words are encoded once per
worker and batch, words of one length advancing together: rolling hashes of all their substrings probe the sorted
hashes of the pieces (a hit is verified letter by letter), and at every position vectorised maxima over the pieces
that end there store the backpointers. In a unigram model every piece may follow every other. In a BPE model a piece
may follow another only if merging the letters of both gives the two back: of all paths that keep to this there is
one for each word, the one that merging gives.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import c
from .automaton import LongMap
from .common import give_back, ship_texts, text_of

UNIGRAM, BPE = 1, 2
MULTIPLIER = 0x9E3779B97F4A7C15 | 1
WORDS = re.compile(" +[^ ]*")
UNKNOWN_PENALTY = 10.0  # fixed value: how far an unknown character lies below the worst piece


def model_type(proto: bytes) -> int:
    """The trainer's model_type of a serialised model: field 3 of its field 2; unigram if absent."""

    def fields(b: bytes) -> Iterator[tuple[int, object]]:
        i = 0

        def number() -> int:
            nonlocal i
            v = s = 0
            while True:
                x = b[i]
                i += 1
                v |= (x & 127) << s
                s += 7
                if x < 128:
                    return v

        while i < len(b):
            key = number()
            kind = key & 7
            if kind == 0:
                yield key >> 3, number()
            elif kind == 2:
                n = number()
                yield key >> 3, b[i : i + n]
                i += n
            else:
                n = 8 if kind == 1 else 4
                yield key >> 3, b[i : i + n]
                i += n

    for f, v in fields(proto):
        if f == 2:
            for g, w in fields(v):
                if g == 3:
                    return int(w)
    return UNIGRAM


class PieceCodec:
    def __init__(self, path: str | None = None, proto: bytes | None = None, most: int = 600_000):
        from sentencepiece import SentencePieceProcessor

        if proto is None:
            with open(path, "rb") as f:
                proto = f.read()
        sp = SentencePieceProcessor(model_proto=proto)
        self.kind, n = model_type(proto), sp.get_piece_size()
        self.unknown = sp.unk_id()
        self.byte_ids = [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        self.bytes_known = all(sp.is_byte(i) for i in self.byte_ids)
        usable = [i for i in range(n) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))]
        text = [sp.id_to_piece(i) for i in usable]
        self.longest = max(map(len, text))
        codes = np.zeros((len(text), self.longest), np.uint32)
        for k, t in enumerate(text):
            codes[k, : len(t)] = [ord(x) for x in t]
        sizes = np.array([len(t) for t in text])
        keys = np.zeros(len(text), np.uint64)
        for j in range(self.longest):
            keys = np.where(j < sizes, keys * np.uint64(MULTIPLIER) + codes[:, j] + np.uint64(1), keys)
        order = np.argsort(keys, kind="stable")
        self.keys, self.codes, self.sizes = keys[order], codes[order], sizes[order]
        self.ids, self.scores = np.array(usable)[order], np.array([sp.get_score(usable[k]) for k in order])
        # which upper 20 bits any key has: most substrings are no piece, and need no search to tell
        self.maybe = np.zeros(1 << 20, bool)
        self.maybe[self.keys >> np.uint64(44)] = True
        self.floor = self.scores.min() - UNKNOWN_PENALTY
        self.score_of = {t: sp.get_score(i) for t, i in zip(text, usable)}
        self.bytes_of = [b""] * n
        for i, t in zip(usable, text):
            self.bytes_of[i] = t.replace("▁", " ").encode()
        for b, i in enumerate(self.byte_ids):
            if self.bytes_known:
                self.bytes_of[i] = bytes([b])
        self.bytes_of[self.unknown] = " ⁇ ".encode()
        self.size, self.text_of = n, {i: t for i, t in zip(usable, text)}
        self.rank_of = {t: -x for t, x in self.score_of.items()}
        self.edges: dict[tuple[str, int], list[tuple[str, float]] | None] = {}
        self.pairs = LongMap()
        self.known: dict[str, bytes] = {}
        self.most = most

    def pieces_in(self, codes: np.ndarray) -> tuple[np.ndarray, ...]:
        """Pieces in words (rows of equal length): row, start, length, id and score of each, by the place where it ends.

        A letter that is no piece is one as well, of the lowest score, its id lying behind the vocabulary's.
        """
        rows, n = codes.shape
        key = np.zeros((rows, n), np.uint64)
        found = []
        for l in range(min(self.longest, n)):
            wide = n - l
            key = key[:, :wide] * np.uint64(MULTIPLIER) + codes[:, l:].astype(np.uint64) + np.uint64(1)
            r, s = np.nonzero(self.maybe[key >> np.uint64(44)])
            probe = key[r, s]
            k = np.minimum(np.searchsorted(self.keys, probe), len(self.keys) - 1)
            hit = (self.keys[k] == probe) & (self.sizes[k] == l + 1)
            r, s, k = r[hit], s[hit], k[hit]
            same = np.all(self.codes[k, : l + 1] == codes[r[:, None], s[:, None] + np.arange(l + 1)], axis=1)
            r, s, k = r[same], s[same], k[same]
            found.append((r, s, np.full(len(r), l + 1), self.ids[k], self.scores[k]))
            if l == 0:
                other = np.ones((rows, n), bool)
                other[r, s] = False
                r, s = np.nonzero(other)
                found.append((r, s, np.ones(len(r), np.int64), self.size + codes[r, s].astype(np.int64), np.full(len(r), self.floor)))
        columns = [np.concatenate(x) for x in zip(*found)]
        order = np.argsort(columns[1] + columns[2], kind="stable")
        return tuple(x[order] for x in columns)

    def spelled(self, unit: int) -> str:
        return self.text_of[unit] if unit < self.size else chr(unit - self.size)

    def merge(self, text: str, takes: dict[str, list[str]] | None = None) -> list[str]:
        """Pieces of a short text: the best-scoring adjacent pair merges, the leftmost of equals, until none is a piece.

        ``takes`` collects the two halves of each piece made.
        """
        parts, rank = list(text), self.rank_of
        while len(parts) > 1:
            best, at = min((rank.get(a + b, np.inf), i) for i, (a, b) in enumerate(zip(parts, parts[1:])))
            if best == np.inf:
                break
            if takes is not None:
                takes[parts[at] + parts[at + 1]] = parts[at : at + 2]
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def edge(self, piece: str, side: int) -> list[tuple[str, float]] | None:
        """What stands at the piece's left (0) or right (1) end while it is merged: the whole first, each with the rank of the
        merge that takes it in. None if merging it does not give it, or runs through a rank lower than one before."""
        if (piece, side) not in self.edges:
            takes: dict[str, list[str]] = {}
            fine = self.merge(piece, takes) == [piece]
            rank = lambda x: self.rank_of.get(x, -np.inf) if len(x) > 1 else -np.inf
            fine = fine and all(max(map(rank, halves)) < rank(x) for x, halves in takes.items())
            got, until, x = [], np.inf, piece
            while fine:
                got.append((x, until))
                if x not in takes:
                    break
                until, x = rank(x), takes[x][side]
            self.edges[piece, side] = got if fine else None
        return self.edges[piece, side]

    def stay_apart(self, a: str, b: str) -> bool:
        """Whether merging the letters of pieces a and b gives the two back.

        Merges run by rank, so a merge across the border runs if it comes before those that take in its two sides. Where
        ranks are not in order, the letters are merged.
        """
        left, right, rank = self.edge(a, 1), self.edge(b, 0), self.rank_of
        if left is None or right is None:
            return self.merge(a + b) == [a, b]
        across = False
        for x, x_until in left:
            for y, y_until in right:
                m = rank.get(x + y)
                if m is None:
                    continue
                if len(x) > 1 and m < rank[x] or len(y) > 1 and m < rank[y]:
                    return self.merge(a + b) == [a, b]
                across |= m < x_until and m <= y_until  # of equal ranks the leftmost first
        return not across

    def may_follow(self, last: np.ndarray, unit: np.ndarray) -> np.ndarray:
        """Whether each unit may stand behind ``last`` (-1: the word's beginning), by merging, remembered by pair."""
        key = (last + 1) << 22 | unit
        got = self.pairs.get(key)
        missing = np.unique(key[got < 0])
        if len(missing):
            if self.pairs.size + len(missing) > 1_000_000:
                self.pairs = LongMap()
                missing = np.unique(key)
            answers = []
            for k in missing.tolist():
                before, b = (k >> 22) - 1, self.spelled(k & (1 << 22) - 1)
                answers.append(self.merge(b) == [b] if before < 0 else self.stay_apart(self.spelled(before), b))
            self.pairs.put(missing, np.array(answers, np.int64))
            got = self.pairs.get(key)
        return got > 0

    def viterbi(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """[row, end]: length and id of the piece that ends there on the best path. Ties go to the longer last piece."""
        rows, n = codes.shape
        row, start, length, unit, score = self.pieces_in(codes)
        edge = np.searchsorted(start + length, np.arange(1, n + 2))
        best, back = np.full((rows, n + 1), -np.inf), np.zeros((rows, n + 1), np.int64)
        last = np.full((rows, n + 1), -1)
        best[:, 0] = 0
        for end in range(1, n + 1):
            some = slice(edge[end - 1], edge[end])
            r, s, l, u = row[some], start[some], length[some], unit[some]
            total = best[r, s] + score[some]
            if self.kind == BPE:
                total[~self.may_follow(last[r, s], u)] = -np.inf
            top = np.full(rows, -np.inf)
            np.maximum.at(top, r, total)
            hit = np.flatnonzero(np.isfinite(total) & (total == top[r]))  # in order of length: of equals the longest stays
            best[:, end] = top
            back[r[hit], end], last[r[hit], end] = l[hit], u[hit]
        return back, last

    def bytes_of_units(self, units: list[int]) -> bytes:
        """Ids of a word's pieces, letters that are none spelled in bytes or, without these, unknown."""
        out: list[int] = []
        for u in units:
            if u < self.size:
                out.append(u)
            elif self.bytes_known:
                out += [self.byte_ids[b] for b in chr(u - self.size).encode()]
            elif self.kind != UNIGRAM or not out or out[-1] != self.unknown:
                out.append(self.unknown)
        return np.array(out, "<u4").tobytes()

    def learn(self, words: list[str]) -> None:
        """Encode words given without the space before them."""
        by_size: dict[int, list[str]] = {}
        for w in words:
            by_size.setdefault(len(w) + 1, []).append(w)
        for n, same in by_size.items():
            step = max(1, 400_000 // n)
            for k in range(0, len(same), step):
                some = same[k : k + step]
                codes = np.frombuffer("".join(["▁" + w.replace(" ", "▁") for w in some]).encode("utf-32-le"), np.uint32).reshape(len(some), n)
                back, last = self.viterbi(codes)
                at, todo = np.full(len(some), n), np.arange(len(some))
                rows, units = [], []
                while len(todo):  # all words walk back one piece at a time
                    rows.append(todo)
                    units.append(last[todo, at[todo]])
                    at[todo] -= back[todo, at[todo]]
                    todo = todo[at[todo] > 0]
                row, unit = np.concatenate(rows[::-1]), np.concatenate(units[::-1])
                order = np.argsort(row, kind="stable")
                row, unit = row[order], unit[order]
                ends = np.searchsorted(row, np.arange(len(some) + 1))
                plain, places = unit.astype("<u4").tobytes(), (4 * ends).tolist()
                self.known.update(zip(some, [plain[a:e] for a, e in zip(places, places[1:])]))
                for i in set(row[unit >= self.size].tolist()):
                    self.known[some[i]] = self.bytes_of_units(unit[ends[i] : ends[i + 1]].tolist())

    def encode(self, text: str) -> bytes:
        """Ids as little-endian unsigned 32-bit numbers, a space put before the text."""
        return self.encode_batch([text])[0]

    def encode_batch(self, texts: list[str]) -> list[bytes]:
        """Ids of each text. New words of all the texts are encoded together, so that those of one length are many."""
        split = [self.words(t) if t else [] for t in texts]
        new = {w for words in split for w in words if w not in self.known}
        if len(self.known) + len(new) > self.most:
            self.known.clear()
            new = {w for words in split for w in words}
        self.learn(list(new))
        return [b"".join(map(self.known.__getitem__, words)) for words in split]

    def words(self, text: str) -> list[str]:
        """The parts that are encoded alone, each without the one space before it."""
        text = text.replace("▁", " ")  # the mark itself reads as a space
        if "  " in text or text[0] == " " or text[-1] == " ":
            return [w[1:] for w in WORDS.findall(" " + text)]
        return text.split(" ")

    def decode(self, ids: bytes) -> str:
        """The text of ids, without the space put before it."""
        out = b"".join(map(self.bytes_of.__getitem__, np.frombuffer(ids, "<u4").tolist()))
        return out.removeprefix(b" ").decode("utf-8", "replace")


_OPEN: dict[str, PieceCodec] = {}


def codec(path: str) -> PieceCodec:
    if path not in _OPEN:
        _OPEN[path] = PieceCodec(path)
    return _OPEN[path]


def encode(df: DataFrame, model_path: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, ids (binary, little-endian unsigned 32-bit), n_pieces, ids_crc32 and decoded_same per row.

    ids are those of the library for the model, without begin or end. decoded_same says whether decoding the
    ids of the whole text gives it back. Null and empty texts have no ids. Other columns are not carried.
    """
    ship_texts(df.sparkSession)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        m = codec(model_path)
        for b in batches:
            column = b.column("t")
            at = 0
            while at < b.num_rows:
                texts, first, held = [], at, 0
                while at < b.num_rows and held < 4_000_000:
                    texts.append(column[at].as_py() or "")
                    held += len(texts[-1])
                    at += 1
                ids = m.encode_batch(texts)
                same = [m.decode(x) == t for x, t in zip(ids, texts)]
                cols = [b.column(0).slice(first, at - first), pa.array(ids, pa.binary()), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array([zlib.crc32(x) for x in ids], pa.int64()), pa.array(same, pa.bool_())]
                yield pa.RecordBatch.from_arrays(cols, ["doc_id", "ids", "n_pieces", "ids_crc32", "decoded_same"])

    kind = df.schema[id_col].dataType.simpleString()
    return df.select(c(id_col).alias("doc_id"), text_of(text_col).alias("t")).mapInArrow(lambda batches: give_back(run(batches)), f"doc_id {kind}, ids binary, n_pieces long, ids_crc32 long, decoded_same boolean")


def decode(df: DataFrame, model_path: str, ids_col: str = "ids") -> DataFrame:
    """``df`` with ``text`` decoded from binary ids; null ids give null."""
    ship_texts(df.sparkSession)

    def run(columns: Iterator) -> Iterator:
        import pyarrow as pa

        for ids in columns:
            yield pa.array([codec(model_path).decode(x.as_py()) if x.is_valid else None for x in ids], pa.string())

    import pyarrow as pa

    run.__annotations__ = {"columns": Iterator[pa.Array], "return": Iterator[pa.Array]}
    return df.withColumn("text", F.arrow_udf(run, "string")(c(ids_col)))
