"""SimHash near duplicates, with candidates from Golay-code fuzzy hashing.

A 64-bit fingerprint is cut into three segments of 22, 21 and 21 bits. Padded to 23 bits, a segment
has one codeword of the perfect binary Golay code within three bits, and up to five more at four;
the indices of all these are its fuzzy keys. Two segments that differ in two bits or fewer share a
key: the word half-way between them decodes to a codeword within four bits of both.

Four differing bits over three segments leave two segments with at most two between them: either
one of them is equal and the other shares a fuzzy key, or each has one error, and the third then at
most two. Of a segment with one error one half is equal. So each fingerprint is filed under

* an equal segment with a fuzzy key of another (6 ordered pairs), and
* an equal half of each of two segments with a fuzzy key of the third (3 x 4 ways),

and any two fingerprints within four bits meet under one of these at least. All meetings are verified.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations, permutations

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import c, cut, ship
from .common import components, forest, give_back, keep_rows, salted_lookup, ship_texts, text_of

WIDTHS = (22, 21, 21)
RADIUS = 4
#: Fixed value: a generator polynomial of the binary Golay code of length 23.
GOLAY = 0b101011100011


def shingle_hashes(text: bytes, words: int = 4) -> np.ndarray:
    """XXH64 of every run of ``words`` words of the lower-cased text, or of all if there are fewer."""
    found = text.lower().split()  # bytes: A-Z only, and the six ASCII white-space characters
    if not found:
        return np.empty(0, np.uint64)
    joined = b" ".join(found)
    if len(found) <= words:
        return np.array([xxhash.xxh64_intdigest(joined, 42)], np.uint64)
    gaps = np.flatnonzero(np.frombuffer(joined, np.uint8) == 32)
    starts = [0, *(gaps[: len(found) - words] + 1).tolist()]
    ends = [*gaps[words - 1 :].tolist(), len(joined)]
    digest = xxhash.xxh64_intdigest
    return np.array([digest(joined[i:j], 42) for i, j in zip(starts, ends)], np.uint64)


def fingerprint(text: bytes, words: int = 4) -> int:
    """Bit k is set when it is set in over half of the shingle hashes; 0 without words."""
    h = shingle_hashes(text, words)
    if not len(h):
        return 0
    ones = np.zeros(64, np.int64)
    for k in range(0, len(h), 8192):
        ones += np.unpackbits(h[k : k + 8192].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<u8")[0])


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4) -> DataFrame:
    """(__rid, id, fp) for every row, over whole texts."""
    ship_texts(df.sparkSession)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            fp = [fingerprint(x.as_buffer().to_pybytes() if x.is_valid else b"", words) for x in b.column("t")]
            yield pa.RecordBatch.from_arrays([b.column("__rid"), b.column("__id"), pa.array(np.array(fp, np.uint64).view(np.int64))], ["__rid", "__id", "fp"])

    kind = df.schema[id_col].dataType.simpleString()
    return df.select(F.monotonically_increasing_id().alias("__rid"), c(id_col).alias("__id"), text_of(text_col).alias("t")).mapInArrow(lambda batches: give_back(run(batches)), f"__rid long, __id {kind}, fp long")


def _syndromes(words: np.ndarray) -> np.ndarray:
    for bit in range(22, 10, -1):
        words = words ^ np.where(words >> bit & 1, np.uint32(GOLAY << (bit - 11)), np.uint32(0))
    return words


@lru_cache(1)
def _golay_halves() -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Syndromes of the low 12 and of the high 11 bits of a word, whose exclusive or is the word's: the code is linear, so no
    worker holds a table of all words. And per syndrome the six error patterns of weight 4 or less (repeated if fewer)."""
    low, high = _syndromes(np.arange(1 << 12, dtype=np.uint32)), _syndromes(np.arange(1 << 11, dtype=np.uint32) << 12)
    patterns = np.array([sum(1 << b for b in bits) for weight in range(5) for bits in combinations(range(23), weight)], np.uint32)
    errors: list[list[int]] = [[] for _ in range(1 << 11)]
    for e, s in zip(patterns.tolist(), (low[patterns & 4095] ^ high[patterns >> 12]).tolist()):
        errors[s].append(e)
    # the leader is the one pattern within three bits; those of four bits count only beside a leader of three
    kept = [e[:1] if e[0].bit_count() < 3 else e for e in errors]
    return low, high, np.array([(e * 6)[:6] for e in kept], np.uint32)


def golay_tables() -> tuple[np.ndarray, np.ndarray]:
    """Syndrome of every 23-bit word, and the error patterns of each syndrome."""
    low, high, errors = _golay_halves()
    words = np.arange(1 << 23, dtype=np.uint32)
    return (low[words & 4095] ^ high[words >> 12]).astype(np.uint16), errors


def fuzzy_keys(segment: np.ndarray) -> np.ndarray:
    """Six codeword indices (12 bits) for each word, repeated where there is only one."""
    low, high, errors = _golay_halves()
    return (segment[:, None].astype(np.uint32) ^ errors[low[segment & 4095] ^ high[segment >> 12]]) >> 11


def key_rows(fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All (key, index into fp) of fingerprints given as uint64."""
    segments, shift = [], 0
    for w in WIDTHS:
        segments.append((fp >> np.uint64(shift) & np.uint64((1 << w) - 1)).astype(np.int64))
        shift += w
    fuzzy = [fuzzy_keys(s).astype(np.int64) for s in segments]
    single = [np.all(f == f[:, :1], axis=1) for f in fuzzy]
    halves = [[s & 2047, (s >> 11) + 2048] for s in segments]
    keys, rows, everyone = [], [], np.arange(len(fp))

    def file(kind: int, exact: np.ndarray, k: int) -> None:
        base = (np.int64(kind) << 40 | exact) << 12
        keys.append(base | fuzzy[k][:, 0])
        rows.append(everyone)
        more = np.flatnonzero(~single[k])
        keys.append((base[more, None] | fuzzy[k][more, 1:]).ravel())
        rows.append(np.repeat(more, 5))

    for n, (i, k) in enumerate(permutations(range(3), 2)):
        file(n, segments[i], k)
    for n, (i, j) in enumerate(combinations(range(3), 2)):
        k = 3 - i - j
        for a in range(2):
            for b in range(2):
                file(8 + 4 * n + 2 * a + b, halves[i][a] << 12 | halves[j][b], k)
    return np.concatenate(keys), np.concatenate(rows)


def _keys(batches: Iterator) -> Iterator:
    import pyarrow as pa

    for batch in batches:
        every = batch.column(0).to_numpy()
        for s in range(0, len(every), 1024):  # a hundred keys each
            fp = every[s : s + 1024]
            key, row = key_rows(fp.view(np.uint64))
            yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(fp[row])], ["key", "fp"])


def _close(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return np.bitwise_count(x ^ y) <= RADIUS


def links_within(key: np.ndarray, fp: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links among rows of equal key (sorted by it), reduced to a forest."""
    links: list[tuple[np.ndarray, np.ndarray]] = []
    starts = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.empty(0, np.int64)
    sizes = np.diff(np.concatenate([starts, [len(key)]]))
    large = sizes > 64
    few = ~np.repeat(large, sizes)
    k, f = key[few], fp[few]
    for d in range(1, int(sizes[~large].max(initial=1))):
        hit = np.flatnonzero((k[d:] == k[:-d]) & _close(f[d:].view(np.uint64), f[:-d].view(np.uint64)))
        links.append((f[hit], f[hit + d]))
    for s, n in zip(starts[large], sizes[large]):
        group = fp[s : s + n]
        links.append(_links_of_blocks(group, group))
    if not links:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    return forest(*map(np.concatenate, zip(*links)))


def _links_of_blocks(x: np.ndarray, y: np.ndarray, most: int = 1 << 17) -> tuple[np.ndarray, np.ndarray]:
    """``most`` pairs at a time: where all are close, each of them is held some ten times over."""
    links, step = [], max(1, most // max(1, len(y)))
    for s in range(0, len(x), step):
        i, j = np.nonzero(_close(x[s : s + step, None].view(np.uint64), y[None, :].view(np.uint64)))
        links.append(forest(x[s + i], y[j]))
    return forest(*map(np.concatenate, zip(*links)))


def _sorted_groups(batches: Iterator, ids: int, most: int) -> Iterator[tuple[list[np.ndarray], bool]]:
    """Columns of whole groups (rows sorted by the first ``ids`` columns), a bounded number of rows at a
    time. Groups over ``most`` rows come in parts, marked True."""
    held: list[np.ndarray] | None = None
    open_ended = False
    for batch in batches:
        new = [batch.column(i).to_numpy() for i in range(batch.num_columns)]
        held = new if held is None else [np.concatenate(x) for x in zip(held, new)]
        while held and len(held[0]) > 8 * most:
            edge = np.flatnonzero(np.any([x[1:] != x[:-1] for x in held[:ids]], axis=0)) + 1
            first = edge[0] if len(edge) else len(held[0])
            if open_ended or first > most:
                yield [x[:first] for x in held], True
                open_ended = not len(edge)
                held = [x[first:] for x in held]
                continue
            sizes = np.diff(np.concatenate([[0], edge]))
            big = np.flatnonzero(sizes > most)
            last = edge[big[0] - 1] if len(big) else edge[-1]
            yield [x[:last] for x in held], False
            held = [x[last:] for x in held]
    while held and len(held[0]):
        edge = np.concatenate([np.flatnonzero(np.any([x[1:] != x[:-1] for x in held[:ids]], axis=0)) + 1, [len(held[0])]])
        if open_ended or edge[0] > most:
            yield [x[: edge[0]] for x in held], True
            held, open_ended = [x[edge[0] :] for x in held], False
            continue
        big = np.flatnonzero(np.diff(np.concatenate([[0], edge])) > most)
        last = edge[big[0] - 1] if len(big) else edge[-1]
        yield [x[:last] for x in held], False
        held = [x[last:] for x in held]


def _one_by_one(batches: Iterator, ids: int) -> Iterator[list[np.ndarray]]:
    """The columns of each group, rows being sorted by the first ``ids`` columns; no more than one group and one batch is held."""
    held: list[list[np.ndarray]] = []
    for batch in batches:
        new = [batch.column(i).to_numpy() for i in range(batch.num_columns)]
        edge = np.flatnonzero(np.any([x[1:] != x[:-1] for x in new[:ids]], axis=0)) + 1
        for a, e in zip([0, *edge.tolist()], [*edge.tolist(), batch.num_rows]):
            part = [x[a:e] for x in new]
            if held and len(part[0]) and any(x[0] != y[0] for x, y in zip(held[0][:ids], part[:ids])):
                yield [np.concatenate(x) for x in zip(*held)]
                held = []
            if len(part[0]):
                held.append(part)
    if held:
        yield [np.concatenate(x) for x in zip(*held)]


def links(distinct: DataFrame, most: int = 4096) -> DataFrame:
    """(a, b) long: links among distinct fingerprints, a spanning forest of them per task.

    Rows filed under one key are compared in one task up to ``most`` of them; a larger group is dealt
    in blocks of that size, each pair of blocks compared in a task of its own.
    """
    spark = distinct.sparkSession
    ship(spark)
    n = distinct.count()
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-n * 100 // 4_000_000))
    keyed = distinct.select("fp").mapInArrow(lambda batches: give_back(_keys(batches)), "key long, fp long")

    def compare(batches: Iterator) -> Iterator:
        import pyarrow as pa

        a, b = [], []
        for (key, fp), part in _sorted_groups(batches, 1, most):
            if part:
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(fp), pa.array(np.ones(len(key), bool))], ["a", "b", "hot"])
                continue
            x, y = links_within(key, fp)
            a.append(x)
            b.append(y)
        if a:
            x, y = forest(np.concatenate(a), np.concatenate(b))
            yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(y), pa.array(np.zeros(len(x), bool))], ["a", "b", "hot"])

    found = cut(keyed.repartition(parts, "key").sortWithinPartitions("key").mapInArrow(lambda batches: give_back(compare(batches)), "a long, b long, hot boolean"))
    hot = found.where("hot").select(F.col("a").alias("key"), F.col("b").alias("fp"))
    if hot.isEmpty():
        return found.where("not hot").select("a", "b")
    blocks = hot.groupBy("key").agg(F.ceil(F.count("*") / most).cast("int").alias("n"))
    dealt = salted_lookup(hot, blocks, ["key"]).withColumn("block", F.pmod(F.xxhash64(F.lit(7), "fp"), F.col("n")).cast("int"))
    paired = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("n") - 1)))
    paired = paired.select("key", F.least("block", "other").cast("long").alias("low"), F.greatest("block", "other").cast("long").alias("high"), F.col("block").cast("long").alias("block"), "fp")

    def compare_blocks(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for _, low, high, block, fp in _one_by_one(batches, 3):
            left = block == low[0]
            x, y = _links_of_blocks(fp[left], fp if low[0] == high[0] else fp[~left])
            yield pa.RecordBatch.from_arrays([pa.array(x), pa.array(y)], ["a", "b"])

    more = paired.repartition(parts, "key", "low", "high").sortWithinPartitions("key", "low", "high").mapInArrow(lambda batches: give_back(compare_blocks(batches)), "a long, b long")
    return found.where("not hot").select("a", "b").unionByName(more)


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4) -> DataFrame:
    """One row per input row: __rid, id, fingerprint (16 hex digits), component_id, kept.

    Texts whose fingerprints differ in four bits or fewer are linked; component_id is the smallest
    id reachable by links. Null, empty and blank texts have fingerprint 0 and link like others.
    One row of a component is kept: the smallest id, of repeated ids the first by position; a
    component of null ids only has a null component_id. ``df`` must be a file scan or checkpointed.
    """
    prints = cut(fingerprints(df, id_col, text_col, words))
    first = F.min(F.struct(F.col("__id").isNull().alias("n"), F.col("__id").alias("i"), F.col("__rid").alias("r")))
    distinct = cut(prints.groupBy("fp").agg(first.alias("first")))
    roots = components(links(distinct))
    placed = cut(distinct.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp")))
    best = placed.groupBy("root").agg(F.min("first").alias("best"))
    labelled = cut(salted_lookup(placed, best, ["root"]).select("fp", "best"))
    out = salted_lookup(prints, labelled, ["fp"])
    return out.select("__rid", F.col("__id").alias(id_col), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("best.i").alias("component_id"), (F.col("best.r") == F.col("__rid")).alias("kept"))


def drop_near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 4) -> DataFrame:
    """``df`` with one row of each component; see :func:`near_duplicates`."""
    return keep_rows(df, near_duplicates(df, id_col, text_col, words).where("kept").select("__rid"))
