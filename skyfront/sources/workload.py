"""Tables, derived data sets, query boxes, the zoned layout, and a data source of boxes."""

from __future__ import annotations

import json

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from ..functions.prefs import bind
from ..plans.space import GridZones, ListZones, Zones
from ..runtime import c, cut, table

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()

#: Fixed values of the derived data sets: the modulus, and (A, B, C) of each h_j.
M = 1000003
COEFFICIENTS = (
    (314159, 271828, 161803),
    (577215, 141421, 173205),
    (223606, 244948, 264575),
    (282842, 316227, 331662),
    (346410, 360555, 374165),
    (387298, 400000, 412310),
)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in TABLES:
        raise ValueError(f"no table {name!r}; there are {', '.join(TABLES)}")
    return table(spark, sf_dir, name)


def load_all(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    return {n: load(spark, sf_dir, n) for n in TABLES}


def _h(j: int) -> str:
    a, b, k = COEFFICIENTS[j]
    q = f"(k % {M})"
    return f"((({q}*{q}) % {M})*{a} + {q}*{b} + {k}) % {M}"


def family_sql(family: str, d: int) -> str:
    """Select list k, x1..xd over a relation with a unique BIGINT k; the same text in Spark and DuckDB."""
    total = " + ".join(f"({_h(j)})" for j in range(1, d + 1))
    one = {
        "independent": lambda j: _h(j),
        "anticorrelated": lambda j: f"{d}*({_h(j)}) - ({total}) + {d}*(({_h(0)}) % 200000) + {(d - 1) * M}",
        "correlated": lambda j: f"({_h(0)}) + ({_h(j)}) % 100000",
    }[family]
    return ", ".join(["k", *[f"CAST({one(j)} AS BIGINT) AS x{j}" for j in range(1, d + 1)]])


def derive(orders: DataFrame, family: str, d: int, each: int = 1) -> DataFrame:
    """``each`` tuples for every order."""
    keys = orders.selectExpr("CAST(o_orderkey AS BIGINT) AS k")
    if each > 1:
        keys = keys.selectExpr(f"explode(sequence(k * {each}, k * {each} + {each - 1})) AS k")
    return keys.selectExpr(*_items(family, d))


def with_keys(rows: DataFrame, d: int) -> DataFrame:
    """The rows of :func:`derive` that have a key, so have all their values, by their types too: a filter on nulls works each value out
    once more, with all that the values share, in code that soon is too long to be compiled."""
    return rows.where("k IS NOT NULL").select("k", *[F.coalesce(F.col(f"x{j}"), F.lit(0).cast("long")).alias(f"x{j}") for j in range(1, d + 1)])


def generate(spark: SparkSession, family: str, n: int, d: int) -> DataFrame:
    return spark.range(n).selectExpr("id AS k").selectExpr(*_items(family, d))


def _items(family: str, d: int) -> list[str]:
    text = family_sql(family, d)
    return [text[:1], *[x if x.startswith("CAST") else f"CAST{x}" for x in text[3:].split(", CAST")]]


def prefs_of(d: int) -> str:
    return ", ".join(f"x{j} min" for j in range(1, d + 1))


def boxes(pattern: str, n: int, d: int, seed: int = 1, shares: tuple[float, ...] = (0.2, 0.4, 0.6, 0.8, 1.0)) -> list[tuple[int, float, np.ndarray, np.ndarray]]:
    """(query_id, share, lo, hi) in fractions of the space.

    random: two uniform draws an axis, in order. biased: 80 % of low corners in a hot cube of side 0.2. zipf: low corners
    on a grid of ten with Zipf weights. whole: the space. share: ``n`` boxes of each share, randomly placed.
    fixed: 0.3 to 0.9.
    """
    rng, out = np.random.default_rng(seed), []
    if pattern == "share":
        for s in shares:
            side = s ** (1 / d)
            for _ in range(n):
                lo = rng.uniform(0, 1 - side + 1e-12, d)
                out.append((len(out), s, lo, np.minimum(lo + side, 1.0)))
        return out
    weights = 1 / np.arange(1, 11)
    for i in range(n):
        a, b = rng.random(d), rng.random(d)
        lo, hi = np.minimum(a, b), np.maximum(a, b)
        if pattern == "biased" and rng.random() < 0.8:
            lo = rng.random(d) * 0.2
            hi = lo + rng.random(d) * (1 - lo)
        elif pattern == "zipf":
            lo = (rng.choice(10, d, p=weights / weights.sum()) + rng.random(d)) / 10
            hi = lo + rng.random(d) * (1 - lo)
        elif pattern == "whole":
            lo, hi = np.zeros(d), np.ones(d)
        elif pattern == "fixed":
            lo, hi = np.full(d, 0.3), np.full(d, 0.9)
        out.append((i, float(np.prod(hi - lo)), lo, hi))
    return out


def boxes_frame(spark: SparkSession, pattern: str, n: int, d: int, seed: int = 1) -> DataFrame:
    rows = [(i, j, float(lo[j]), float(hi[j]), s) for i, s, lo, hi in boxes(pattern, n, d, seed) for j in range(d)]
    return spark.createDataFrame(rows, "query_id int, dim int, lo double, hi double, share double")


def boxes_sql(pattern: str, n: int, d: int, seed: int = 1) -> str:
    """The rows of :func:`boxes_frame` as SQL values."""
    rows = [f"({i}, {j}, {float(lo[j])!r}::DOUBLE, {float(hi[j])!r}::DOUBLE, {float(s)!r}::DOUBLE)" for i, s, lo, hi in boxes(pattern, n, d, seed) for j in range(d)]
    return f"SELECT CAST(query_id AS INTEGER) AS query_id, CAST(dim AS INTEGER) AS dim, lo, hi, share FROM (VALUES {', '.join(rows)}) v(query_id, dim, lo, hi, share)"


def boxes_over(boxes: DataFrame, points: DataFrame, d: int) -> DataFrame:
    """Boxes in fractions of a space, by dimension, as boxes over the bounds of ``points`` (x1..xd), with the tuples inside each."""
    spread = F.broadcast(points.agg(*[f(f"x{j}").cast("double").alias(f"{n}{j}") for j in range(1, d + 1) for n, f in (("a", F.min), ("b", F.max))]))  # a row
    ends = [F.element_at(F.array(*[F.col(f"{n}{j}") for j in range(1, d + 1)]), F.col("dim") + 1) for n in "ab"]
    own = [(ends[0] + F.col(x) * (ends[1] - ends[0])).alias(x) for x in ("lo", "hi")]
    placed = cut(boxes.crossJoin(spread).select("query_id", "dim", *own, "share"))
    end = lambda x, j: F.max(F.when(F.col("dim") == j - 1, F.col(x))).alias(f"{x}{j}")
    wide = F.broadcast(placed.groupBy("query_id").agg(*[end(x, j) for j in range(1, d + 1) for x in ("lo", "hi")]))  # a row a query
    inside = F.lit(True)
    for j in range(1, d + 1):
        inside = inside & F.col(f"x{j}").cast("double").between(F.col(f"lo{j}"), F.col(f"hi{j}"))
    counts = points.join(wide, inside).groupBy("query_id").agg(F.count("*").alias("tuples"))
    return placed.join(counts, "query_id", "left").fillna(0, ["tuples"])


def boxes_over_sql(boxes: str, points: str, d: int) -> str:
    """The rows of :func:`boxes_over` in DuckDB."""
    axes = range(1, d + 1)
    own = lambda x: "CASE dim " + " ".join(f"WHEN {j - 1} THEN a{j} + {x} * (b{j} - a{j})" for j in axes) + f" END AS {x}"
    return f"""WITH pts AS MATERIALIZED ({points}),
spread AS (SELECT {", ".join(f"CAST(min(x{j}) AS DOUBLE) AS a{j}, CAST(max(x{j}) AS DOUBLE) AS b{j}" for j in axes)} FROM pts),
placed AS MATERIALIZED (SELECT query_id, dim, {own("lo")}, {own("hi")}, share FROM ({boxes}), spread),
wide AS MATERIALIZED (SELECT query_id, {", ".join(f"max({x}) FILTER (WHERE dim = {j - 1}) AS {x}{j}" for j in axes for x in ("lo", "hi"))} FROM placed GROUP BY query_id),
inside AS (SELECT query_id, count(*) AS tuples FROM wide JOIN pts ON {" AND ".join(f"CAST(x{j} AS DOUBLE) BETWEEN lo{j} AND hi{j}" for j in axes)} GROUP BY query_id)
SELECT query_id, dim, lo, hi, share, coalesce(tuples, 0) AS tuples FROM placed LEFT JOIN inside USING (query_id)"""


class _BoxReader(DataSourceReader):
    def __init__(self, options: dict):
        self.options = options

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(int(self.options.get("parts", 4)))]

    def read(self, partition: InputPartition):
        o = self.options
        parts = int(o.get("parts", 4))
        for i, s, lo, hi in boxes(o.get("pattern", "random"), int(o.get("n", 100)), int(o.get("dims", 2)), int(o.get("seed", 1))):
            if i % parts == partition.value:
                for j, (a, b) in enumerate(zip(lo, hi)):
                    yield i, j, float(a), float(b), float(s)


class BoxSource(DataSource):
    """``spark.read.format("skyline_boxes")`` with options pattern, n, dims, seed, parts."""

    @classmethod
    def name(cls) -> str:
        return "skyline_boxes"

    def schema(self) -> str:
        return "query_id int, dim int, lo double, hi double, share double"

    def reader(self, schema) -> DataSourceReader:
        return _BoxReader(dict(self.options))


# -- zoned layout -------------------------------------------------------------------------------------------------


def write_zoned(df: DataFrame, prefs: str, zones: Zones, path: str, mode: str = "overwrite", groups: int = 16) -> None:
    """One shuffle: rows by zone, in files whose row groups hold few zones, folders for groups of zones, the catalogue beside."""
    b = bind(df, prefs)
    rows = zones.with_zone(b).select(*[c(x) for x in b.payload], "__zone")
    per = -(-len(zones) // groups)
    rows = rows.withColumn("zone_group", F.floor(F.col("__zone") / per).cast("int"))
    rows.repartitionByRange(F.col("__zone")).sortWithinPartitions("zone_group", "__zone").write.mode(mode).partitionBy("zone_group").parquet(f"{path}/data")
    cat = zones.catalogue(df.sparkSession)
    cat.withColumn("prefs", F.lit(prefs)).withColumn("per_group", F.lit(per)).coalesce(1).write.mode("overwrite").json(f"{path}/zones")


def read_zoned(spark: SparkSession, path: str, zones: Zones | None = None, lo=None, hi=None) -> DataFrame:
    """The rows, with __zone; a box leaves out the folders and row groups of zones that it does not meet."""
    df = spark.read.parquet(f"{path}/data")
    if zones is not None and lo is not None:
        ids = zones.overlap(lo, hi)
        per = spark.read.json(f"{path}/zones").select("per_group").first()[0]
        df = df.where(F.col("zone_group").isin(sorted({i // per for i in ids})) & F.col("__zone").isin(ids))
    return df.drop("zone_group")


def split_stored(spark: SparkSession, path: str, zones: Zones, zone_id: int, axis: int, at: float) -> Zones:
    """Cut a stored zone in two at ``at``: its rows beyond go to a new zone with the next free id.

    Only the folder of the zone's group is rewritten, the new zone going to the last group. Gives the zones as they
    are then, which the catalogue beside the data says as well.
    """
    old, new = zones.zones[zone_id], len(zones)
    if not old.lo[axis] < at < old.hi[axis]:
        raise ValueError(f"{at} does not cut zone {zone_id} on axis {axis}")
    cat = spark.read.json(f"{path}/zones")
    prefs, per = cat.select("prefs", "per_group").first()
    stored, group = spark.read.parquet(f"{path}/data"), zone_id // per
    b = bind(stored.where(F.col("zone_group") == group).drop("zone_group"), prefs)
    beyond = (F.col("__zone") == zone_id) & (F.col(f"__d{axis}") >= F.lit(float(at)))
    rows = cut(b.df.withColumn("__zone", F.when(beyond, F.lit(new).cast("long")).otherwise(F.col("__zone"))).select(*[c(x) for x in b.payload], "__zone"))
    rows = rows.repartitionByRange(F.col("__zone")).sortWithinPartitions("__zone")
    rows.where(F.col("__zone") != new).write.mode("overwrite").parquet(f"{path}/data/zone_group={group}")
    rows.where(F.col("__zone") == new).write.mode("append").parquet(f"{path}/data/zone_group={new // per}")  # beside zones that were split off before
    swap = lambda t, v: (*t[:axis], v, *t[axis + 1 :])
    boxes = [(z.lo, swap(z.hi, at)) if z.zone_id == zone_id else (z.lo, z.hi) for z in zones.zones]
    after = ListZones([*boxes, (swap(old.lo, at), old.hi)])
    after.catalogue(spark).withColumn("prefs", F.lit(prefs)).withColumn("per_group", F.lit(per)).coalesce(1).write.mode("overwrite").json(f"{path}/zones")
    return after


def grid_catalogue(path: str, spark: SparkSession) -> list[dict]:
    return [json.loads(x) for x in spark.read.text(f"{path}/zones").toPandas()["value"]]


def sink_steps(parts, path: str, fmt: str = "parquet") -> int:
    """Append every step as it comes; a file stream can read along. Gives the number of steps."""
    n = 0
    for n, part in enumerate(parts, 1):
        part.write.mode("append").format(fmt).save(path)
    return n


__all__ = ["GridZones", "BoxSource", "boxes", "boxes_frame", "boxes_over", "boxes_over_sql", "boxes_sql", "derive", "family_sql", "generate", "grid_catalogue", "load", "load_all", "prefs_of", "read_zoned", "sink_steps", "split_stored", "with_keys", "write_zoned"]
