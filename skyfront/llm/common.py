"""Helpers that several training-data operators share."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..runtime import c, cut, free_name, ship

#: One third of all rows may share a key; a lookup then spreads each key over so many tasks.
SALTS = 32


#: Rows of an Arrow batch of texts: ten thousand long ones, Spark's default, are held several times over by a task.
TEXT_ROWS = 2000


def ship_texts(spark: SparkSession) -> None:
    """:func:`ship` for operators that take whole texts to Python: batches of fewer rows, unless the session has its own number."""
    ship(spark)
    name = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if spark.conf.get(name) == "10000":
        spark.conf.set(name, str(TEXT_ROWS))


def give_back(batches: Iterator) -> Iterator:
    """The batches, and when they are out what the worker no longer uses goes back to the system: idle workers keep little."""
    yield from batches
    import ctypes
    import gc

    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # glibc only
    if trim:
        trim(0)


def text_of(name: str = "text") -> Column:
    return F.coalesce(c(name).cast("string"), F.lit(""))


def with_row_id(df: DataFrame, name: str = "__rid") -> DataFrame:
    """A long per row. The same for every evaluation of one file scan or checkpointed frame."""
    return df.withColumn(name, F.monotonically_increasing_id())


def keep_rows(df: DataFrame, rids: DataFrame) -> DataFrame:
    """The rows of ``df`` whose place in the scan is in ``rids`` (__rid); all columns as they were, whatever their names."""
    hidden = free_name(df, "__rid")
    kept = rids.select(c("__rid").alias(hidden))
    return with_row_id(df, hidden).join(kept, hidden, "left_semi").select(*[c(x) for x in df.columns])


def salted_lookup(rows: DataFrame, values: DataFrame, keys: list[str], salts: int = SALTS) -> DataFrame:
    """``rows`` left-joined with ``values`` (unique on ``keys``), no task getting all rows of a hot key.

    Every row gets a salt; the (key, salt) pairs that occur are looked up first (at most ``salts``
    rows a key meet in one task), and the rows then join on key and salt. ``rows`` must be
    checkpointed or a file scan, so that the salts are the same in both evaluations.
    """
    salted = rows.withColumn("__salt", F.pmod(F.monotonically_increasing_id(), F.lit(salts)).cast("int"))
    present = salted.select(*keys, "__salt").distinct().join(values, keys)
    return salted.join(present, [*keys, "__salt"], "left").drop("__salt")


def forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links (a, b) reduced to one (node, smallest node of its component) per node but the smallest."""
    if not len(a):
        return a, b
    nodes, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    i, j = flat[: len(a)], flat[len(a) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[i], label[j])
        new = label.copy()
        np.minimum.at(new, label[i], low)
        np.minimum.at(new, label[j], low)
        while True:
            jumped = new[new]
            if np.array_equal(jumped, new):
                break
            new = jumped
        if np.array_equal(new, label):
            break
        label = new
    moved = label != np.arange(len(nodes))
    return nodes[moved], nodes[label[moved]]


def _local_forest(batches: Iterator) -> Iterator:
    import pyarrow as pa

    def out(a: np.ndarray, b: np.ndarray) -> Iterator:
        for k in range(0, len(a), 100_000):
            yield pa.RecordBatch.from_arrays([pa.array(a[k : k + 100_000]), pa.array(b[k : k + 100_000])], ["a", "b"])

    a, b = np.empty(0, np.int64), np.empty(0, np.int64)
    for batch in batches:
        a = np.concatenate([a, batch.column(0).to_numpy()])
        b = np.concatenate([b, batch.column(1).to_numpy()])
        if len(a) > 4_000_000:
            a, b = forest(a, b)
            if len(a) > 2_000_000:  # no longer reducible: out with them, to hold and to look through no more than that
                yield from out(a, b)
                a, b = a[:0], b[:0]
    yield from out(*forest(a, b))


def components(links: DataFrame) -> DataFrame:
    """(node, root) for every node of ``links`` (long columns a, b): root is the smallest reachable.

    Star contraction: every node hands its smallest neighbour first to its larger neighbours, then
    to its smaller ones, until all links are stars around their smallest node. Rounds grow with the
    logarithm of the longest path. Hubs are pre-aggregated, and looked up with salts. Each
    partition drops links that close a cycle before the first round. No links: no rows.
    """
    ship(links.sparkSession)
    links = links.select(F.col("a").cast("long"), F.col("b").cast("long")).where("a <> b")
    links = cut(links.mapInArrow(lambda batches: give_back(_local_forest(batches)), "a long, b long").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    before = None
    while True:
        both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = cut(salted_lookup(both, low, ["a"]).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct())
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = salted_lookup(large, low, ["a"])
        small = small.select(F.explode(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct("a", F.col("m").alias("b")))).alias("x"))
        links = cut(small.select("x.a", "x.b").where("a <> b").distinct())
        now = links.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    return links.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(links.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
