"""A global shuffle in two passes: scatter into memory-sized buckets by seeded hash, then Fisher-Yates in each."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import c, cut, ship
from .common import text_of

CELLS = 1 << 14


def fisher_yates(n: int, seed: int, bucket: int) -> np.ndarray:
    """A uniform permutation of 0..n-1: from the top down, each place swaps with a random one not above it."""
    order = np.arange(n)
    if n > 1:
        top = np.arange(n - 1, 0, -1)
        draws = (np.random.Generator(np.random.PCG64([seed, bucket])).random(n - 1) * (top + 1)).astype(np.int64)
        places = order.tolist()
        for i, j in zip(top.tolist(), draws.tolist()):
            places[i], places[j] = places[j], places[i]
        order = np.array(places)
    return order


def bucket_plan(n: np.ndarray, size: np.ndarray, bucket_bytes: int) -> tuple[np.ndarray, np.ndarray]:
    """For each hash cell its first bucket and over how many buckets it is spread.

    Neighbouring cells fill a bucket up to ``bucket_bytes``; a cell above that (a hot key, or a
    very large table) gets several buckets of its own.
    """
    base, ways = np.zeros(len(n), np.int64), np.ones(len(n), np.int64)
    bucket, room = 0, bucket_bytes
    for i in range(len(n)):
        if size[i] > bucket_bytes and n[i] > 1:
            bucket += room < bucket_bytes
            ways[i] = min(n[i], -(-size[i] // bucket_bytes))
            base[i] = bucket
            bucket, room = bucket + int(ways[i]), bucket_bytes
            continue
        if size[i] > room and room < bucket_bytes:
            bucket, room = bucket + 1, bucket_bytes
        base[i] = bucket
        room -= int(size[i])
    return base, ways


def shuffle_into_shards(df: DataFrame, shards: int = 16, id_col: str = "doc_id", text_col: str = "text", seed: int = 20, bucket_bytes: int | None = None, cells: int | None = None, most_buckets: int = 100_000, most_bytes: int = 512 << 20) -> DataFrame:
    """``df`` in a uniformly random global order, cut into ``shards`` runs whose row counts differ by at most one.

    Adds size (UTF-8 bytes of the text, plus 1; null text: 1), shard and slot (place in the shard,
    gapless from 0); input columns of these names are replaced. Null ids and texts hash like any
    value. Rows that repeat are spread by their position in the scan when their hash cell is larger than a
    bucket, so no key fills a task; only then is the table written once more, to fix positions.
    A bucket holds at most ``bucket_bytes`` of text, or one row: by default 24 MB, or more so that ``most_buckets``
    are enough, up to the ``most_bytes`` that a task may hold. An empty table stays empty.
    """
    spark = df.sparkSession
    ship(spark)
    names = [x for x in df.columns if x.lower() not in ("size", "shard", "slot")]
    plain = [f"__c{i}" for i in range(len(names))]  # own names on the way: Python resolves dots in a name as fields, and helpers clash with none
    if cells is None:  # cells that are not larger than buckets, by the size that the plan expects
        expected = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
        cells = 1 << min(18, max(CELLS.bit_length() - 1, (expected // (64 << 20)).bit_length()))
    key = F.xxhash64(F.lit(seed), c(id_col), text_of(text_col))
    keyed = df.select(*[c(x).alias(n) for x, n in zip(names, plain)], (F.octet_length(text_of(text_col)).cast("long") + 1).alias("size"), key.alias("__key"))
    keyed = keyed.withColumn("__cell", F.shiftrightunsigned("__key", 64 - (cells.bit_length() - 1)).cast("int"))
    found = keyed.groupBy("__cell").agg(F.count("*").alias("n"), F.sum("size").alias("b")).collect()  # at most ``cells`` rows
    n, size = np.zeros(cells, np.int64), np.zeros(cells, np.int64)
    for cell, k, b in found:
        n[cell], size[cell] = k, b
    bucket_bytes = bucket_bytes or min(most_bytes, max(24 << 20, int(size.sum()) // most_buckets))
    base, ways = bucket_plan(n, size, bucket_bytes)
    buckets = int((base + ways).max()) if found else 1
    lookup = spark.createDataFrame([(i, int(base[i]), int(ways[i])) for i in np.flatnonzero(n).tolist()], "__cell int, __base long, __ways long")
    if (ways > 1).any():
        keyed = cut(keyed.withColumn("__pos", F.monotonically_increasing_id()))
        spread = F.pmod(F.xxhash64("__pos"), F.col("__ways"))
    else:
        keyed, spread = keyed.withColumn("__pos", F.lit(0).cast("long")), F.lit(0)
    placed = keyed.join(F.broadcast(lookup), "__cell").withColumn("__bucket", (F.col("__base") + spread).cast("int"))
    in_bucket = np.zeros(buckets, np.int64)
    if (ways > 1).any():
        for b, k in placed.groupBy("__bucket").count().collect():
            in_bucket[b] = k
    else:
        np.add.at(in_bucket, base, n)
    offset, total = np.concatenate([[0], np.cumsum(in_bucket)]), int(n.sum())
    starts = np.array([k * total // shards for k in range(shards + 1)])

    def second_pass(batches: Iterator) -> Iterator:
        import pyarrow as pa

        held = list(batches)
        if not sum(x.num_rows for x in held):
            return
        rows = pa.Table.from_batches(held)
        bucket = rows.column("__bucket")[0].as_py()
        order = np.lexsort((rows.column("__pos").to_numpy(), rows.column("__key").to_numpy()))  # not the order of arrival
        order = order[fisher_yates(len(order), seed, bucket)]
        place = offset[bucket] + np.arange(len(order))
        shard = np.searchsorted(starts, place, side="right") - 1
        for k in range(0, len(order), 2000):
            some = rows.select([*plain, "size"]).take(pa.array(order[k : k + 2000])).combine_chunks()
            for x in some.to_batches():
                extra = [pa.array(shard[k : k + x.num_rows].astype(np.int32)), pa.array((place - starts[shard])[k : k + x.num_rows])]
                yield pa.RecordBatch.from_arrays([*x.columns, *extra], [*x.schema.names, "shard", "slot"])

    kinds = [df.select(c(x)).schema[0].dataType.simpleString() for x in names]
    placed = placed.select(*plain, "size", "__key", "__pos", "__bucket").repartitionById(buckets, F.col("__bucket"))
    fields = [f"{n} {k}" for n, k in zip(plain, kinds)]
    return placed.mapInArrow(second_pass, ", ".join([*fields, "size long", "shard int", "slot long"])).toDF(*names, "size", "shard", "slot")


def write_shards(sharded: DataFrame, path: str) -> None:
    """One folder per shard. A bucket's task writes its rows as they lie, so files and rows are in slot order."""
    sharded.write.mode("overwrite").partitionBy("shard").parquet(path)
