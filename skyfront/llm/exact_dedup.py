"""Exact duplicate texts by content-defined chunk recipes, in DataFrame functions only.

Texts are cut where their own content says so, so equal passages give equal chunks wherever they
stand. A chunk travels once: map-side grouping leaves one copy of each distinct chunk per task, and
one shuffle finds the hashes that stand for more than one chunk text. With those told apart, a
chunk's identifier (hash, ordinal among the texts of that hash) is verified, and two texts are equal
exactly when their ordered identifier lists are. Documents are compared by these lists.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..runtime import c, cut
from .common import keep_rows, salted_lookup, text_of

SPACE = r"[\x20\x09-\x0D]+"
#: Chunks that share a hash with others and go along as literals: 64 bits over 10^12 chunks make about 27,000. Beyond, they are joined.
MOST_COLLISIONS = 200_000


def chunk_pattern(least: int = 512, most: int = 8192) -> str:
    """A chunk ends after ``least`` characters at the next space between an e or t and a letter of a to m, or after ``most``."""
    return rf"(?s).{{{least},{most}}}?[et] (?=[a-mA-M])|.{{1,{most}}}"


def normalised(name: str = "text") -> Column:
    return F.regexp_replace(text_of(name), SPACE, " ")


def chunks_of(text: Column, pattern: str) -> Column:
    return F.regexp_extract_all(text, F.lit(pattern), F.lit(0))


def chunk_dictionary(df: DataFrame, text_col: str = "text", pattern: str | None = None) -> DataFrame:
    """Every distinct chunk of the texts, once."""
    return df.select(F.explode(chunks_of(normalised(text_col), pattern or chunk_pattern())).alias("chunk")).groupBy("chunk").agg(F.count("*").alias("uses"))


def collisions(dictionary: DataFrame, chunk_hash) -> DataFrame | None:
    """(h, chunk, ordinal) of the chunks whose hash several chunk texts share, numbered from 1 in their order; None if there are none."""
    hashed = dictionary.select(chunk_hash(F.col("chunk")).alias("h"), "chunk")
    shared = cut(hashed.groupBy("h").agg(F.count("*").alias("n")).where("n > 1"))
    if shared.isEmpty():
        return None
    some = hashed.join(shared, "h", "left_semi")
    return cut(some.withColumn("ordinal", F.row_number().over(Window.partitionBy("h").orderBy("chunk")).cast("long")))


def recipe_of(chunks: Column, chunk_hash, ordinal=None) -> Column:
    """The ordered identifiers of a text's chunks: hashes, or with ``ordinal`` (chunk and place to a number, 0 where a hash is not shared) pairs."""
    if ordinal is None:
        return F.transform(chunks, lambda x: chunk_hash(x))
    return F.flatten(F.transform(chunks, lambda x, i: F.array(chunk_hash(x), F.coalesce(ordinal(x, i), F.lit(0)).cast("long"))))


def _with_recipes(rows: DataFrame, pattern: str, chunk_hash, shared: DataFrame | None, most: int) -> DataFrame:
    """``rows`` (__rid, __norm, ..) with __recipe, a list of verified identifiers."""
    chunks = chunks_of(F.col("__norm"), pattern)
    if shared is None:
        return rows.withColumn("__recipe", recipe_of(chunks, chunk_hash))
    if shared.count() <= most:
        texts = F.create_map(*[x for r in shared.collect() for x in (F.lit(r["chunk"]), F.lit(r["ordinal"]))])  # at most ``most`` chunks
        return rows.withColumn("__recipe", recipe_of(chunks, chunk_hash, lambda x, i: F.try_element_at(texts, x)))
    # too many for literals: the places of shared chunks in each text, by a join on hash and chunk
    placed = rows.select("__rid", F.posexplode(chunks).alias("i", "chunk")).withColumn("h", chunk_hash(F.col("chunk")))
    found = placed.join(shared, ["h", "chunk"]).groupBy("__rid").agg(F.map_from_entries(F.collect_list(F.struct("i", "ordinal"))).alias("__ordinals"))
    return rows.join(found, "__rid", "left").withColumn("__recipe", recipe_of(chunks, chunk_hash, lambda x, i: F.try_element_at(F.col("__ordinals"), i))).drop("__ordinals")


def exact_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", pattern: str | None = None, chunk_hash=F.xxhash64, most_collisions: int = MOST_COLLISIONS) -> DataFrame:
    """One row per input row: __rid, id, keep_id, group_size, kept, text_sha256.

    Texts count as equal after each run of white space becomes one space; null is the empty text.
    Of equal texts the row of the smallest id stays (null ids last; of repeated rows the first by
    position, so exactly one row of a group is kept). An empty table gives an empty result; other
    columns are ignored, whatever their names. ``df`` must be a file scan or checkpointed.
    """
    pattern = pattern or chunk_pattern()
    shared = collisions(chunk_dictionary(df, text_col, pattern), chunk_hash)
    norm = normalised(text_col)
    rows = df.select(F.monotonically_increasing_id().alias("__rid"), c(id_col).alias("__id"), norm.alias("__norm"))
    recipes = cut(_with_recipes(rows, pattern, chunk_hash, shared, most_collisions).select("__rid", "__id", "__recipe", F.sha2("__norm", 256).alias("text_sha256")))
    first = F.min(F.struct(F.col("__id").isNull().alias("n"), F.col("__id").alias("i"), F.col("__rid").alias("r")))
    groups = recipes.groupBy("__recipe").agg(first.alias("__first"), F.count("*").alias("group_size"))
    out = salted_lookup(recipes, groups, ["__recipe"])
    return out.select("__rid", F.col("__id").alias(id_col), F.col("__first.i").alias("keep_id"), "group_size", (F.col("__first.r") == F.col("__rid")).alias("kept"), "text_sha256")


def drop_exact_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``df`` without the rows whose text an earlier row has; see :func:`exact_duplicates`."""
    kept = exact_duplicates(df, id_col, text_col).where("kept").select("__rid")
    return keep_rows(df, kept)
