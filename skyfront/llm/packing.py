"""Packing documents into sequences by cutting-stock column generation.

A document of more than one sequence gives full pieces and a rest; rests stay whole. The rests'
length histogram, in bins, is a cutting-stock problem: patterns of bins that fit a sequence, as few
sequences as possible. A linear program over some patterns gives each bin a price, knapsack dynamic
programming finds the pattern worth most at these prices, and this goes on until none is worth more
than a sequence. Pattern counts are rounded down, what is left over is filled best-fit, and the
documents of each bin take the bin's places by rank. Only the histogram, of a fixed size, comes to the driver.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..runtime import c, cut
from .common import give_back, ship_texts, text_of
from .word_ids import END_OF_TEXT, word_ids

LENGTH = 4096
BIN = 32


def pieces(df: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, with_ids: bool = False) -> DataFrame:
    """Documents as pieces of at most ``length`` ids: doc_id, start, length, ids_crc32, doc_tokens, and ids (binary) if wanted."""
    ship_texts(df.sparkSession)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        encode, end = word_ids(tokenizer_path).encode, np.array([END_OF_TEXT], "<u4").tobytes()
        for b in batches:
            row, start, size, crc, total, kept = [], [], [], [], [], []
            for i, t in enumerate(b.column("t")):
                ids = encode(t.as_py() or "") + end
                for s in range(0, len(ids), 4 * length):
                    part = ids[s : s + 4 * length]
                    row.append(i)
                    start.append(s // 4)
                    size.append(len(part) // 4)
                    crc.append(zlib.crc32(part))
                    total.append(len(ids) // 4)
                    kept.append(part if with_ids else b"")
            cols = [b.column(0).take(pa.array(row, pa.int64())), *[pa.array(x, pa.int64()) for x in (start, size, crc, total)]]
            yield pa.RecordBatch.from_arrays([*cols, *[pa.array(kept, pa.binary())] * with_ids], ["doc_id", "start", "length", "ids_crc32", "doc_tokens", *["ids"] * with_ids])

    kind = df.schema[id_col].dataType.simpleString()
    return df.select(c(id_col).alias("doc_id"), text_of(text_col).alias("t")).mapInArrow(lambda batches: give_back(run(batches)), f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long" + ", ids binary" * with_ids)


def best_pattern(sizes: np.ndarray, price: np.ndarray, room: int) -> tuple[float, np.ndarray]:
    """Unbounded knapsack: the counts of sizes (in units) within ``room`` whose prices add up to most."""
    worth, chosen = np.zeros(room + 1), np.full(room + 1, -1)
    for r in range(1, room + 1):
        fit = np.searchsorted(sizes, r, side="right")
        best, which = worth[r - 1], -1
        if fit:
            gain = price[:fit] + worth[r - sizes[:fit]]
            k = int(gain.argmax())
            if gain[k] > best + 1e-12:
                best, which = gain[k], k
        worth[r], chosen[r] = best, which
    counts, r = np.zeros(len(sizes), np.int64), room
    while r > 0:
        if chosen[r] < 0:
            r -= 1
        else:
            counts[chosen[r]] += 1
            r -= sizes[chosen[r]]
    return float(worth[room]), counts


def cutting_stock(sizes: np.ndarray, demand: np.ndarray, room: int, gap: float = 0.0005, most_rounds: int = 20_000) -> tuple[np.ndarray, np.ndarray, float]:
    """(patterns, uses, share of the sequences that a better basis could still save): the linear program's basis, by revised simplex with priced columns.

    ``sizes`` ascending in units, all within ``room``. The start is one pattern for each size. It ends
    when no pattern is worth more than a sequence, or when the best pattern's worth proves that at most
    ``gap`` of the sequences (or half a sequence) can still be saved; an error if ``most_rounds`` do not get there.
    """
    m = len(sizes)
    demand = demand + 1e-4 * np.random.default_rng(6).random(m)  # no ties in the ratio test, so no cycles
    basis = np.zeros((m, m))  # columns are patterns
    basis[np.arange(m), np.arange(m)] = room // sizes
    inverse = np.diag(1.0 / (room // sizes))
    x = inverse @ demand
    for step in range(most_rounds):
        price = inverse.sum(axis=0)  # every pattern costs one sequence
        worth, column = best_pattern(sizes, np.maximum(price, 0), room)
        left = max(0.0, 1 - 1 / worth)
        if worth <= 1 + 1e-6 or x.sum() * left < max(0.5, gap * x.sum()):
            return basis.T.round().astype(np.int64), x, left
        d = inverse @ column
        ratio = np.where(d > 1e-9, x / np.where(d > 1e-9, d, 1), np.inf)
        out = int(ratio.argmin())
        basis[:, out] = column
        row = inverse[out] / d[out]
        inverse = inverse - np.outer(d, row)
        inverse[out] = row
        if step % 64 == 63:  # a Newton step takes off what rounding has added
            inverse = 2 * inverse - np.einsum("ij,jk,kl->il", inverse, basis, inverse, optimize=["einsum_path", (0, 1), (0, 1)])
        x = np.maximum(inverse @ demand, 0)
    raise ArithmeticError(f"no basis within {gap} of the best after {most_rounds} rounds")


def plan(histogram: dict[int, int], length: int = LENGTH, unit: int = BIN) -> tuple[list[tuple[int, dict[int, int]]], float]:
    """From {bin: documents} to [(sequences, {bin: documents in each})] and the linear program's gap; a bin is the length in units, rounded up."""
    room = length // unit
    sizes = np.array(sorted(histogram), np.int64)
    if not len(sizes):
        return [], 0.0
    demand = np.array([histogram[int(s)] for s in sizes], np.int64)
    patterns, uses, gap = cutting_stock(sizes, demand.astype(float), room)
    chosen: list[tuple[int, dict[int, int]]] = []
    left = demand.copy()
    for k in np.argsort(-uses, kind="stable"):
        p = patterns[k]
        on = p > 0
        n = int(min(np.floor(uses[k] + 1e-9), (left[on] // p[on]).min())) if on.any() else 0
        if n > 0:
            chosen.append((n, {int(s): int(q) for s, q in zip(sizes[on], p[on])}))
            left -= n * p
    # rounding left fewer than a sequence a pattern; whole repeats of a mix of these go largest first into the fullest that has room
    while left.any():
        mix, free = np.zeros(len(sizes), np.int64), room
        for i in range(len(sizes) - 1, -1, -1):
            take = min(free // sizes[i], left[i])
            mix[i], free = take, free - take * sizes[i]
        on = mix > 0
        n = int((left[on] // mix[on]).min())
        chosen.append((n, {int(s): int(q) for s, q in zip(sizes[on], mix[on])}))
        left -= n * mix
    return chosen, gap


def pack(cut_pieces: DataFrame, length: int = LENGTH, unit: int = BIN) -> DataFrame:
    """Pieces with sequence_id, offset (gapless), padded_to and lp_gap, the share of sequences that the linear program may have left to save.

    Every sequence holds whole pieces in rank order. Full pieces fill sequences of their own, numbered
    by rank. A sequence is padded to ``length``, except when its ids come to a power of two. Pieces are
    ranked in their bin by file part and position, so a bin's or a key's share of rows does not
    matter. An empty table stays empty.
    """
    spark = cut_pieces.sparkSession
    rows = cut(cut_pieces)  # fixes parts and positions
    rows = rows.withColumn("__bin", F.ceil(F.col("length") / unit).cast("int")).withColumn("__part", F.spark_partition_id()).withColumn("__at", F.monotonically_increasing_id())
    counts = rows.groupBy("__bin", "__part").agg(F.count("*").alias("n"))
    counts = cut(counts)
    whole = length // unit
    histogram = {r[0]: r[1] for r in counts.groupBy("__bin").agg(F.sum("n")).collect()}  # at most length / unit rows
    patterns, gap = plan(histogram, length, unit)
    places, base, used = [], 0, dict.fromkeys(histogram, 0)
    for n, mix in patterns:
        for b, q in mix.items():
            places.append((b, used[b], used[b] + n * q, base, q))
            used[b] += n * q
        base += n
    slots = spark.createDataFrame(places, "__bin int, __lo long, __hi long, __base long, __each int")
    by_bin = Window.partitionBy("__bin").orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)
    before = counts.select("__bin", "__part", F.coalesce(F.sum("n").over(by_bin), F.lit(0)).alias("__before"))
    ranked = rows.withColumn("__n", F.row_number().over(Window.partitionBy("__bin", "__part").orderBy("__at")))
    ranked = ranked.join(before, ["__bin", "__part"]).withColumn("__rank", F.col("__before") + F.col("__n") - 1)
    # places are a few for each of at most length / unit bins
    placed = ranked.join(F.broadcast(slots), "__bin").where("__rank >= __lo and __rank < __hi")
    placed = placed.withColumn("sequence_id", (F.col("__base") + F.floor((F.col("__rank") - F.col("__lo")) / F.col("__each"))).cast("long"))
    inside = Window.partitionBy("sequence_id").orderBy(F.desc("__bin"), "__rank")
    placed = placed.withColumn("offset", F.sum("length").over(inside.rowsBetween(Window.unboundedPreceding, 0)) - F.col("length"))
    total = F.sum("length").over(Window.partitionBy("sequence_id"))
    power = F.bit_count(total) == 1
    return placed.withColumn("padded_to", F.when(power, total).otherwise(F.lit(length)).cast("long")).withColumn("lp_gap", F.lit(gap)).drop("__bin", "__part", "__at", "__n", "__before", "__rank", "__lo", "__hi", "__base", "__each")


def materialise(packed: DataFrame) -> DataFrame:
    """Packed pieces that carry ids as one row a sequence: sequence_id, ids (array of int), padded_to."""
    joined = packed.groupBy("sequence_id").agg(F.sort_array(F.collect_list(F.struct("offset", "ids"))).alias("x"), F.max("padded_to").alias("padded_to"))

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            ids = [np.frombuffer(b"".join(p["ids"] for p in x.as_py()), "<u4").astype(np.int32) for x in b.column("x")]
            yield pa.RecordBatch.from_arrays([b.column("sequence_id"), pa.array(ids, pa.list_(pa.int32())), b.column("padded_to")], ["sequence_id", "ids", "padded_to"])

    return joined.mapInArrow(run, "sequence_id long, ids array<int>, padded_to long")


def pack_documents(df: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, with_ids: bool = False) -> DataFrame:
    """Tokenise, cut and pack ``df``; see :func:`pack`. Null text is empty: its one id is the end of text. Other columns are not carried."""
    return pack(pieces(df, tokenizer_path, id_col, text_col, length, with_ids), length)
