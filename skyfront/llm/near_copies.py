"""Near copies by the Jaccard similarity of word shingles: MinHash bands give candidates, whole sets decide.

Texts with equal shingle sets are one node. A node is filed under one key for each band of its MinHash
signature; nodes under one key are compared by their whole sets, so no pair below the similarity is linked.
A pair of similarity s shares no key with probability (1 - s**ROWS)**BANDS: 0.00003 at 0.8.
On request the components that :mod:`.simhash` finds by fingerprints are linked as well.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import brief_shuffles, c, cut
from .common import components, give_back, keep_rows, salted_lookup, ship_texts, text_of
from .simhash import fingerprint, shingle_hashes
from .simhash import links as links_of_fingerprints

WORDS = 5
SIMILARITY = 0.8
BANDS, ROWS = 20, 4
_DRAWN = np.random.default_rng(5).integers(0, 1 << 63, (2, BANDS * ROWS, 1), dtype=np.uint64)


def shingle_set(text: bytes, words: int = WORDS) -> np.ndarray:
    """Sorted distinct hashes of the runs of ``words`` words."""
    return np.unique(shingle_hashes(text, words))


def band_keys(shingles: np.ndarray) -> list[int]:
    """A key for each band; none without shingles."""
    if not len(shingles):
        return []
    low = np.full(BANDS * ROWS, np.iinfo(np.uint64).max)
    for k in range(0, len(shingles), 1024):
        low = np.minimum(low, (shingles[k : k + 1024] * (_DRAWN[0] * np.uint64(2) + np.uint64(1)) + _DRAWN[1]).min(axis=1))
    bands = low.reshape(BANDS, ROWS)
    return np.array([xxhash.xxh64_intdigest(b.tobytes(), i) for i, b in enumerate(bands)], np.uint64).view(np.int64).tolist()


def links_among(nodes: np.ndarray, sets: list[np.ndarray], least: float = SIMILARITY) -> list[tuple[int, int]]:
    """A spanning forest of the pairs of at least that similarity: each node with the first of its component."""
    n = len(sets)
    sizes = np.array([len(s) for s in sets])
    place = np.unique(np.concatenate(sets), return_inverse=True)[1]
    owner = np.repeat(np.arange(n), sizes)
    begin = np.concatenate([[0], np.cumsum(sizes)])
    mark = np.zeros(int(place.max()) + 1, bool)
    rest, rest_owner, free = place, owner, np.ones(n, bool)
    found = []
    for first in range(n):
        if not free[first]:
            continue
        free[first] = False
        todo = [first]
        while todo and free.any():
            at = todo.pop()
            mine = place[begin[at] : begin[at + 1]]
            mark[mine] = True
            shared = np.bincount(rest_owner[mark[rest]], minlength=n)
            mark[mine] = False
            new = np.flatnonzero(free & (shared / (sizes + sizes[at] - shared) >= least))
            free[new] = False
            todo += new.tolist()
            found += [(int(nodes[first]), int(nodes[k])) for k in new]
            if len(new):
                keep = free[rest_owner]
                rest, rest_owner = rest[keep], rest_owner[keep]
    return found


def _few_rows(batches: Iterator, rows: int = 256) -> Iterator:
    """The batches in slices, whose sets are small enough to be held beside the texts."""
    for b in batches:
        for k in range(0, b.num_rows, rows):
            yield b.slice(k, rows)


def _groups(batches: Iterator) -> Iterator[tuple[list[int], list[np.ndarray]]]:
    """Nodes and sets of each run of equal (key, low, high)."""
    now, nodes, sets = None, [], []
    for b in batches:
        for key, low, high, node, shingles in zip(*[b.column(i).to_pylist() for i in range(4)], b.column(4)):
            if (key, low, high) != now:
                if len(nodes) > 1:
                    yield nodes, sets
                now, nodes, sets = (key, low, high), [], []
            nodes.append(node)
            sets.append(np.frombuffer(shingles.as_buffer().to_pybytes(), np.uint64))
    if len(nodes) > 1:
        yield nodes, sets


def _compare(batches: Iterator) -> Iterator:
    import pyarrow as pa

    for nodes, sets in _groups(batches):
        found = links_among(np.array(nodes), sets)
        if found:
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*found)], ["a", "b"])


def links(nodes: DataFrame, texts: DataFrame, most_rows: int = 1024, most_bytes: int = 1 << 22) -> DataFrame:
    """(a, b): links among ``nodes`` (node, size, keys), whose texts are in ``texts`` (__rid = node, t).

    Keys with the same members are compared once. A group over a bound is dealt in blocks, each two
    blocks compared in a task of their own.
    """
    parts = int(nodes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    keyed = nodes.select("node", "size", F.explode("keys").alias("key"))
    members = [F.count("*").alias("n"), F.bit_xor(F.xxhash64("node")).alias("x"), F.bit_xor(F.xxhash64(F.lit(1), "node")).alias("y"), F.sum("size").alias("size")]
    groups = keyed.groupBy("key").agg(*members).where("n > 1").groupBy("n", "x", "y", "size").agg(F.min("key").alias("key"))
    blocks = cut(groups.select("key", F.greatest(F.ceil(F.col("n") / most_rows), F.ceil(F.col("size") * 8 / most_bytes)).cast("int").alias("blocks")))
    rows = salted_lookup(keyed, blocks, ["key"]).where("blocks is not null")
    rows = rows.withColumn("block", F.pmod(F.xxhash64(F.lit(7), "node"), F.col("blocks")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).where("blocks = 1 or other <> block")
    dealt = cut(rows.select("key", F.least("block", "other").alias("low"), F.greatest("block", "other").alias("high"), "node"))

    def sets(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in _few_rows(batches):
            found = [shingle_set(x.as_buffer().to_pybytes()).tobytes() for x in b.column("t")]
            yield pa.RecordBatch.from_arrays([b.column("node"), pa.array(found, pa.binary())], ["node", "shingles"])

    wanted = texts.select(F.col("__rid").alias("node"), "t").join(dealt.select("node").distinct(), "node", "left_semi").mapInArrow(lambda batches: give_back(sets(batches)), "node long, shingles binary")
    order = ["key", "low", "high"]
    return dealt.join(wanted, "node").select(*order, "node", "shingles").repartition(parts, *order).sortWithinPartitions(*order).mapInArrow(lambda batches: give_back(_compare(batches)), "a long, b long")


def _links_by_fingerprint(prints: DataFrame, nodes: DataFrame) -> DataFrame:
    """(a, b): each node with the first of all nodes that have a text in its component of near fingerprints."""
    held = cut(prints.select("digest", "fp").distinct().join(nodes.select("digest", "node"), "digest").select("node", "fp"))
    roots = components(links_of_fingerprints(cut(held.select("fp").distinct())))
    placed = cut(salted_lookup(held, roots.withColumnRenamed("node", "fp"), ["fp"]).select("node", F.coalesce("root", "fp").alias("root")))
    firsts = placed.groupBy("root").agg(F.min("node").alias("b"))
    return salted_lookup(placed, firsts, ["root"]).select(F.col("node").alias("a"), "b").where("a <> b")


def near_copies(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", fingerprints: bool = False, **bounds) -> DataFrame:
    """One row per input row: __rid, id, component_id, kept.

    Texts whose sets of five-word shingles (of all words, if there are fewer) have a Jaccard similarity of 0.8 or
    more are linked, texts without words with one another; with ``fingerprints`` those that
    :func:`.simhash.near_duplicates` links are, too. One row of a component is kept: the smallest
    id, of repeated ids the first by position. ``df`` must be a file scan or checkpointed.
    """
    with brief_shuffles(df.sparkSession):
        return _near_copies(df, id_col, text_col, fingerprints, **bounds)


def _near_copies(df: DataFrame, id_col: str, text_col: str, fingerprints: bool, **bounds) -> DataFrame:
    ship_texts(df.sparkSession)
    kind = df.schema[id_col].dataType.simpleString()
    texts = df.select(F.monotonically_increasing_id().alias("__rid"), c(id_col).alias("__id"), text_of(text_col).alias("t"))

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in _few_rows(batches):
            digest, size, keys, fp = [], [], [], []
            for x in b.column("t"):
                text = x.as_buffer().to_pybytes()
                s = shingle_set(text)
                digest.append(hashlib.blake2b(s.tobytes(), digest_size=16).digest())
                size.append(len(s))
                keys.append(band_keys(s))
                fp.append(fingerprint(text) if fingerprints else 0)
            columns = [pa.array(digest, pa.binary()), pa.array(size, pa.int64()), pa.array(keys, pa.list_(pa.int64())), pa.array(np.array(fp, np.uint64).view(np.int64))]
            yield pa.RecordBatch.from_arrays([b.column("__rid"), b.column("__id"), *columns], ["__rid", "__id", "digest", "size", "keys", "fp"])

    prints = cut(texts.mapInArrow(lambda batches: give_back(run(batches)), f"__rid long, __id {kind}, digest binary, size long, keys array<long>, fp long"))
    best = F.min(F.struct(F.col("__id").isNull().alias("n"), F.col("__id").alias("i"), F.col("__rid").alias("r")))
    nodes = cut(prints.groupBy("digest").agg(best.alias("first"), F.min("__rid").alias("node"), F.first("size").alias("size"), F.first("keys").alias("keys")))
    found = links(nodes.select("node", "size", "keys"), texts.select("__rid", "t"), **bounds)
    roots = components(found.unionByName(_links_by_fingerprint(prints, nodes)) if fingerprints else found)
    placed = cut(nodes.select("digest", "first", "node").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node")))
    firsts = placed.groupBy("root").agg(F.min("first").alias("best"))
    labelled = cut(salted_lookup(placed, firsts, ["root"]).select("digest", "best"))
    out = salted_lookup(prints.select("__rid", "__id", "digest"), labelled, ["digest"])
    return out.select("__rid", F.col("__id").alias(id_col), F.col("best.i").alias("component_id"), (F.col("best.r") == F.col("__rid")).alias("kept"))


def drop_near_copies(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", fingerprints: bool = False) -> DataFrame:
    """``df`` with one row of each component; see :func:`near_copies`."""
    kept = near_copies(df, id_col, text_col, fingerprints).where("kept").select("__rid")
    return keep_rows(df, kept)
