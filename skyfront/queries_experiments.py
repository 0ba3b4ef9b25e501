"""Registered experiments, replication and workload queries, at the sizes of the survey."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import experiments as X
from .functions.prefs import bind, expected_size
from .operators import measures as K
from .operators import methods as M
from .operators.replicate import frames
from .plans.space import GridZones
from .queries_skyline import CAR, N5, derived, frontier_sql, grid_sql
from .runtime import cut, forget, use_shared_folder
from .sources import workload as W

Query = Callable[[SparkSession, str], DataFrame]
Q: dict[str, Query] = {}
O: dict[str, str] = {}

#: Queries of an experiment, zones, dimensions and families, as surveyed.
QUERIES = 1000
FAMILIES = ("independent", "anticorrelated")
DIMS = (2, 3, 4, 5)
E2_ZONES = 1024
E3_ZONES = (16, 100, 484, 1024, 4096)
E5_ZONES = (100, 484, 1024, 10_000)
DIM_ZONES = 256
LOAD_ZONES = 1024
HEAT_ZONES = (64, 256, 1024)


def add(name: str, query: Query, oracle: str | None = None) -> None:
    Q[name] = query
    if oracle:
        O[name] = oracle


def union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def cells(n: int, d: int) -> int:
    return max(1, round(n ** (1 / d)))


# -- boxes, laid over the tuples of the orders
BOXED, BOXED_SQL = derived("independent", 2)
for p, n in (("random", 50), ("biased", 50), ("share", 10), ("zipf", 50), ("whole", 1), ("fixed", 1)):
    add(f"boxes_{p}", lambda s, d, p=p, n=n: W.boxes_over(W.boxes_frame(s, p, n, 2), BOXED(s, d), 2), W.boxes_over_sql(W.boxes_sql(p, n, 2), BOXED_SQL, 2))

# -- a million tuples and more: seven for every order (150,000 at sf0.1)
EACH = 7
BETTER = " AND ".join(f"s.x{j} <= t.x{j}" for j in (1, 2, 3)) + " AND (" + " OR ".join(f"s.x{j} < t.x{j}" for j in (1, 2, 3)) + ")"
#: Tuples that a few of least sum dominate go first, then the rest is compared with itself.
MILLION_SQL = f"""WITH src AS MATERIALIZED (SELECT {W.family_sql('independent', 3)} FROM (SELECT CAST(CAST(o_orderkey AS BIGINT) * {EACH} + i AS BIGINT) AS k FROM orders, range({EACH}) r(i))),
seed AS MATERIALIZED (SELECT * FROM src ORDER BY x1 + x2 + x3, k LIMIT 100),
cand AS MATERIALIZED (SELECT * FROM src t WHERE NOT EXISTS (SELECT 1 FROM seed s WHERE {BETTER}))
SELECT * FROM cand t WHERE NOT EXISTS (SELECT 1 FROM cand s WHERE {BETTER})"""
add("generate_million", lambda s, d: M.skyline(W.derive(W.load(s, d, "orders"), "independent", 3, EACH), W.prefs_of(3), method="bulk"), MILLION_SQL)


def _expected(s: SparkSession, d: str) -> DataFrame:
    """Independent data: what the frontier's size is, and what chance alone would make it."""
    rows = []
    for k in DIMS:
        df = derived("independent", k)[0](s, d)
        rows.append((k, round(expected_size(df.count(), k), 3), M.skyline(df, W.prefs_of(k), method="bulk").count()))
    return s.createDataFrame(rows, "d int, expected double, found long")


add("expected_size", _expected)

# -- share of zones visited
VISITED_SQL = "SELECT method, round(share, 6) AS share, round(queries, 6) AS queries FROM (SELECT DISTINCT method, share, cume_dist() OVER (PARTITION BY method ORDER BY share) AS queries FROM ({0}))"


def _rounded(df: DataFrame, *more: str) -> DataFrame:
    return df.select("method", F.round("share", 6).alias("share"), F.round("queries", 6).alias("queries"), *more)


def visited_sql(family: str, d: int, n: int, extra: str = "", methods: tuple[str, ...] = ("ordered",)) -> str:
    g = cells(n, d)
    some = {"ordered": f"SELECT 'ordered' AS method, count(*) / {g**d}.0::DOUBLE AS share FROM need GROUP BY query_id", "treecast": f"SELECT 'treecast', count(*) / {g**d}.0::DOUBLE FROM meet GROUP BY query_id", "flat": "SELECT 'flat', 1.0::DOUBLE FROM q"}
    shares = " UNION ALL ".join(some[m] for m in methods)
    return f"SELECT *{extra} FROM ({grid_sql(family, d, g, W.boxes('random', QUERIES, d))} {VISITED_SQL.format(shares)})"


METHODS = ("ordered", "treecast", "flat")
add("e2_visited_cdf", lambda s, d: _rounded(X.visited(s, d, n_zones=E2_ZONES, queries=QUERIES, methods=METHODS)), visited_sql("anticorrelated", 2, E2_ZONES, methods=METHODS))
add("e5_visited_by_workers", lambda s, d: union([_rounded(X.visited(s, d, n_zones=n, queries=QUERIES, methods=("ordered",)).withColumn("workers", F.lit(n)), "workers") for n in E5_ZONES]), " UNION ALL ".join(visited_sql("anticorrelated", 2, n, f", CAST({n} AS INTEGER) AS workers") for n in E5_ZONES))
add("e8_dims_visited", lambda s, d: union([_rounded(X.visited(s, d, "independent", k, DIM_ZONES, QUERIES, ("ordered",)).withColumn("d", F.lit(k)), "d") for k in DIMS]), " UNION ALL ".join(visited_sql("independent", k, DIM_ZONES, f", CAST({k} AS INTEGER) AS d") for k in DIMS))

# -- tuples sent: what passes along an order of regions is not for SQL to say
add("e3_tuples_by_workers", lambda s, d: union([X.bandwidth(s, d, n_zones=n, queries=QUERIES) for n in E3_ZONES]))
add("e3_million", lambda s, d: union([X.bandwidth(s, d, f, n_zones=1024, queries=100, each=EACH).withColumn("family", F.lit(f)) for f in FAMILIES]))
add("e7_dims_tuples", lambda s, d: union([X.bandwidth(s, d, d=k, n_zones=DIM_ZONES, queries=QUERIES, methods=("ordered",)) for k in DIMS]))

# -- times
D1 = derived("independent", 3)[0]
add("emission_curve", lambda s, d: X.response(s, D1(s, d), W.prefs_of(3), ("ordered", "flat"), 27))
add("mean_delay", lambda s, d: K.mean_delay(X.response(s, D1(s, d), W.prefs_of(3), ("zone_order", "flat"), 27)))
add("e4_response", lambda s, d: X.response(s, D1(s, d), W.prefs_of(3), zones=64))
add("e4_response_n7", lambda s, d: X.response(s, W.load(s, d, "lineitem"), f"{N5}, l_tax min, l_shipdate max", ("zone_order", "flat", "treecast"), 32))
add("e9_dims_delay", lambda s, d: union([K.mean_delay(X.response(s, derived("independent", k)[0](s, d), W.prefs_of(k), ("zone_order",), cells(64, k) ** k)).withColumn("d", F.lit(k)) for k in DIMS]))
add("e10_share_delay", lambda s, d: X.delay_by_share(s, d))
add("e12_tree_cost", lambda s, d: X.response(s, D1(s, d), W.prefs_of(3), ("flat", "treecast"), 64))

# -- ablations
ABLATION = W.boxes("random", 20, 2)
add(
    "e11_ablation",
    lambda s, d: (lambda b, z, x: K.local_calls(X.replay(b, x, z, ("ordered", "no_skip", "zone_order"))))(*X.setting(s, d, "independent", 2, 64, queries=20)),
    f"{grid_sql('independent', 2, 8, ABLATION)} SELECT query_id, method, count(*) AS calls, count(*) AS zones FROM (SELECT query_id, 'ordered' AS method FROM need UNION ALL SELECT query_id, 'zone_order' FROM need UNION ALL SELECT query_id, 'no_skip' FROM meet) GROUP BY ALL",
)


def _kernels(s: SparkSession, d: str) -> DataFrame:
    rows = [(k, *X.timed(D1(s, d), W.prefs_of(3), "partial", local=k)[0]) for k in ("bnl", "sfs", "dnc")]
    return s.createDataFrame(rows, "kernel string, results int, seconds double")


def _maps(s: SparkSession, d: str) -> DataFrame:
    parts = []
    for kind in ("grid", "halving", "quantile"):
        b, z, x = X.setting(s, d, "anticorrelated", 2, 64, queries=100, zones=kind)
        calls = K.local_calls(X.replay(b, x, z, ("ordered", "zone_order", "bound")))
        parts.append(calls.groupBy("method").agg(F.sum("calls").alias("calls"), F.sum("zones").alias("zones")).withColumn("map", F.lit(kind)))
    return union(parts)


add("e11_kernels", _kernels)
add("e11_zone_maps", _maps)
add("local_calls_halving", lambda s, d: (lambda b, z, x: K.local_calls(X.replay(b, x, z, ("ordered", "zone_order", "bound"))))(*X.setting(s, d, "anticorrelated", 2, 64, queries=20, zones="halving")))


# -- loads and replication
def _loads(which: int, out: Callable, zones: tuple = (LOAD_ZONES,), pattern: str = "biased") -> Query:
    def query(s: SparkSession, d: str) -> DataFrame:
        parts = []
        for family in FAMILIES:
            for n in zones:
                got = X.loads(s, d, family, n_zones=n, queries=QUERIES, pattern=pattern)
                load = frames(got[which], s)[0].where("load > 0").withColumn("method", F.lit(("before", "after")[which]))
                parts.append(out(load, got[2]).withColumn("family", F.lit(family)).withColumn("workers", F.lit(len(got[2]))))
        return union(parts)

    return query


def load_sql(select: str, zones: tuple = (LOAD_ZONES,), pattern: str = "biased") -> str:
    """Over load (zone_id, load), the calls of each zone when nobody helps."""
    one = lambda f, n: f"SELECT *, '{f}' AS family, CAST({n} AS INTEGER) AS workers FROM ({grid_sql(f, 2, cells(n, 2), W.boxes(pattern, QUERIES, 2))}, load AS (SELECT CAST(zone_id AS BIGINT) AS zone_id, count(*) AS load FROM need GROUP BY 1) {select.format(n=n)})"
    return " UNION ALL ".join(one(f, n) for f in FAMILIES for n in zones)


HIST_SQL = "SELECT 'before' AS method, bin, round(sum(zones) / {n}.0::DOUBLE, 6) AS zones FROM (SELECT CAST(floor(load / (SELECT sum(load) FROM load)::DOUBLE / 0.0005::DOUBLE) AS INTEGER) AS bin, count(*) AS zones FROM load GROUP BY 1 UNION ALL SELECT 0, {n} - count(*) FROM load) GROUP BY bin"


def _hist(x: DataFrame, z) -> DataFrame:
    return K.load_hist(x, len(z)).withColumn("zones", F.round("zones", 6))


def _overload(x: DataFrame, z) -> DataFrame:
    return K.overload(x, len(z)).withColumn("overload", F.round("overload", 6))


add("load_hist_before", _loads(0, _hist), load_sql(HIST_SQL))
add("load_hist_after", _loads(1, _hist))
add("overload_factor", _loads(0, _overload), load_sql("SELECT zone_id, load, 'before' AS method, round(load / (SELECT sum(load) FROM load)::DOUBLE * {n}, 6) AS overload FROM load"))
add("load_heat_before", _loads(0, lambda x, z: K.load_heat(x.drop("method"), z).select("zone_id", "load"), HEAT_ZONES, "random"), load_sql("SELECT z.zone_id, coalesce(load, 0) AS load FROM (SELECT CAST(range AS BIGINT) AS zone_id FROM range({n})) z LEFT JOIN load USING (zone_id)", HEAT_ZONES, "random"))
add("load_heat", _loads(1, lambda x, z: K.load_heat(x, z), HEAT_ZONES, "random"))
add("replica_plan", lambda s, d: frames(X.loads(s, d, n_zones=64, queries=60)[1], s)[1])
add("replica_cost", lambda s, d: K.replica_cost(frames(X.loads(s, d, n_zones=64, queries=60)[1], s)[2]))
ZONE_FRONT_SQL = f"""{grid_sql("anticorrelated", 2, 8, W.boxes("biased", 60, 2))},
placed AS (SELECT query_id, CAST((SELECT count(*) FROM cuts WHERE c1 <= x1) + 8 * (SELECT count(*) FROM cuts WHERE c2 <= x2) AS BIGINT) AS zone_id, x1, x2 FROM inside),
best AS (SELECT *, min(x2) OVER (PARTITION BY query_id, zone_id ORDER BY x1 RANGE BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS low, min(x2) OVER (PARTITION BY query_id, zone_id, x1) AS own FROM placed),
counted AS (SELECT query_id, zone_id, count(*) AS tuples FROM best WHERE x2 = own AND (low IS NULL OR x2 < low) GROUP BY ALL)"""
add("replica_run", lambda s, d: X.replicated_run(s, d, every=20).select("query_id", "zone_id", "tuples"), f"{ZONE_FRONT_SQL} SELECT query_id, CAST(zone_id AS BIGINT) AS zone_id, coalesce(tuples, 0) AS tuples FROM need LEFT JOIN counted USING (query_id, zone_id)")
add("replica_run_load", lambda s, d: X.replicated_run(s, d, every=20).groupBy("worker").agg(F.count("*").alias("calls"), F.count_distinct("zone_id").alias("zones")))

# -- methods side by side
COMPARED = ("flat", "treecast", "ordered", "zone_order", "bulk")
BOXES = {0: None, 1: CAR}


def _compare(s: SparkSession, d: str) -> DataFrame:
    return X.compare(W.load(s, d, "lineitem"), N5, BOXES, COMPARED)[0].groupBy("query_id", "method").agg(F.count("*").alias("results"), F.round(F.sum("l_extendedprice"), 2).alias("price"))


WHERE = {0: "", 1: " WHERE l_extendedprice BETWEEN 10000 AND 15000 AND l_quantity BETWEEN 10 AND 30"}
add("compare_methods", _compare, " UNION ALL ".join(f"SELECT CAST({q} AS INTEGER) AS query_id, method, results, price FROM (SELECT count(*) AS results, round(sum(l_extendedprice), 2) AS price FROM ({frontier_sql('SELECT * FROM lineitem' + w, N5)})), (VALUES {', '.join(f'({m!r})' for m in COMPARED)}) v(method)" for q, w in WHERE.items()))
add("physical_cost", lambda s, d: X.compare(W.load(s, d, "lineitem"), N5, {0: None}, COMPARED)[1])


# -- a zoned layout: progressive sink, a zone split in place
def _folder(s: SparkSession) -> str:
    use_shared_folder(s)
    return f"{s.sparkContext._jsc.sc().getCheckpointDir().get()}/run-{uuid.uuid4().hex}"


def _sink(s: SparkSession, d: str) -> DataFrame:
    """All steps, appended as they come and read back."""
    path = _folder(s)
    W.sink_steps(M.steps(W.load(s, d, "lineitem"), N5, zones=27, mode="zone_order"), path)
    out = cut(s.read.parquet(path).drop("__step", "__zone"))
    forget(s, path)
    return out


add("io_sink_steps", _sink, frontier_sql("SELECT * FROM lineitem", N5))


def _split(s: SparkSession, d: str) -> DataFrame:
    """A stored layout of four zones, the first of them cut in two where it lies; rows by zone, and a query that runs on it."""
    path, df = _folder(s), W.load(s, d, "part")
    prefs = "p_size min, p_retailprice min"
    zones = GridZones([0.0, 900.0], [50.0, 1000.0], 2)
    W.write_zoned(df, prefs, zones, path, groups=4)
    zones = W.split_stored(s, path, zones, 0, 0, 10.0)
    stored = W.read_zoned(s, path)
    best = M.ordered(stored, prefs, zones=zones).select("p_partkey").withColumn("best", F.lit(True))
    out = cut(stored.join(best, "p_partkey", "left").select("p_partkey", F.col("__zone").alias("zone_id"), F.coalesce("best", F.lit(False)).alias("best")))
    forget(s, path)
    return out


add(
    "io_split_zone",
    _split,
    f"SELECT p_partkey, CAST(CASE WHEN p_size < 10 AND p_retailprice < 950 THEN 0 WHEN p_size < 25 AND p_retailprice < 950 THEN 4 ELSE (p_size >= 25)::INTEGER + 2 * (p_retailprice >= 950)::INTEGER END AS BIGINT) AS zone_id, p_partkey IN (SELECT p_partkey FROM ({frontier_sql('SELECT * FROM part', 'p_size min, p_retailprice min')})) AS best FROM part",
)
