"""Registered skyline queries: methods on workloads, kernels, zone maps, plans, measures, experiments."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import experiments as X
from .functions import sql as SQLF
from .functions.prefs import Pref, bind
from .operators import measures as K
from .operators import methods as M
from .operators.local import local_frontiers, schema_of
from .plans import region as R
from .plans.space import GridZones, ListZones
from .runtime import cut, ship
from .sources import workload as W

Query = Callable[[SparkSession, str], DataFrame]
Q: dict[str, Query] = {}
O: dict[str, str] = {}


def frontier_sql(source: str, prefs: str, select: str = "*", by: str = "") -> str:
    """DuckDB: rows of ``source`` that no other dominates. Points that a few real points dominate go first, then the rest
    is compared with itself: a dominated point always has a dominator that nothing dominates."""
    dims = [(p.col, "<" if p.sense == "min" else ">") for p in M.parse_prefs(prefs)]
    keys = [x for x in [by, *[c for c, _ in dims]] if x]
    dom = lambda s, t: " AND ".join([*[f"{s}.{by} = {t}.{by}"] * bool(by), *[f"{s}.{c} {o}= {t}.{c}" for c, o in dims], "(" + " OR ".join(f"{s}.{c} {o} {t}.{c}" for c, o in dims) + ")"])
    order = ", ".join(f"{c} {'ASC' if o == '<' else 'DESC'}" for c, o in dims)
    return f"""WITH src AS MATERIALIZED (SELECT * FROM ({source}) WHERE {" AND ".join(f"{c} IS NOT NULL" for c, _ in dims)}),
pts AS MATERIALIZED (SELECT DISTINCT {", ".join(keys)} FROM src),
seed AS MATERIALIZED (SELECT * FROM pts QUALIFY row_number() OVER ({f"PARTITION BY {by} " * bool(by)}ORDER BY {order}) % 97 = 1),
cand AS MATERIALIZED (SELECT * FROM pts t WHERE NOT EXISTS (SELECT 1 FROM seed s WHERE {dom("s", "t")})),
best AS MATERIALIZED (SELECT * FROM cand t WHERE NOT EXISTS (SELECT 1 FROM cand s WHERE {dom("s", "t")}))
SELECT {select} FROM src SEMI JOIN best USING ({", ".join(keys)})"""


def add(name: str, query: Query, oracle: str | None = None) -> None:
    Q[name] = query
    if oracle:
        O[name] = oracle


def t(name: str) -> Query:
    return lambda s, d: W.load(s, d, name)


def derived(family: str, d: int) -> tuple[Query, str]:
    return (lambda s, sf: W.derive(W.load(s, sf, "orders"), family, d)), f"SELECT {W.family_sql(family, d)} FROM (SELECT CAST(o_orderkey AS BIGINT) AS k FROM orders)"


N5 = "l_extendedprice min, l_quantity max, l_discount max"
WORKLOADS: dict[str, tuple[Query, str, str]] = {
    "n1": (t("part"), "part", "p_retailprice min, p_size max"),
    "n2": (t("lineitem"), "lineitem", "l_extendedprice min, l_discount max"),
    "n3": (t("lineitem"), "lineitem", "l_extendedprice min, l_discount max, l_tax min"),
    "n4": (t("lineitem"), "lineitem", "l_extendedprice min, l_quantity max"),
    "n5": (t("lineitem"), "lineitem", N5),
    "n6": (t("lineitem"), "lineitem", f"{N5}, l_tax min"),
    "n7": (t("lineitem"), "lineitem", f"{N5}, l_tax min, l_shipdate max"),
    "n8": (t("orders"), "orders", "o_totalprice min, o_orderdate max"),
    "n13": (t("events"), "events", "ts max, value min"),
    "d1": (*derived("independent", 3), W.prefs_of(3)),
    "d2": (*derived("anticorrelated", 2), W.prefs_of(2)),
    "d3": (*derived("correlated", 3), W.prefs_of(3)),
}


def oracle_of(w: str) -> str:
    _, source, prefs = WORKLOADS[w]
    return frontier_sql(source if source.startswith("SELECT") else f"SELECT * FROM {source}", prefs)


def run(w: str, method: str, **options) -> Query:
    load, _, prefs = WORKLOADS[w]
    return lambda s, d: M.skyline(load(s, d), prefs, method=method, **options)


CELLS = {"n3": 8, "n5": 27, "n6": 16, "n8": 16, "d1": 27, "d2": 16}
for w in ("n3", "n5", "n6", "n8", "d1", "d2"):
    for name, method, options in (("flat", "flat", {"workers": 16}), ("flat_tree", "flat", {"workers": 16, "fan_in": 4}), ("treecast", "treecast", {"zones": CELLS[w]}), ("ordered", "ordered", {"zones": CELLS[w]}), ("zone_order", "zone_order", {"zones": CELLS[w]}), ("bulk", "bulk", {"zones": CELLS[w]})):
        add(f"{name}_{w}", run(w, method, **options), oracle_of(w))
for w in ("n1", "n2", "n4", "n7", "n13", "d3"):
    add(f"auto_{w}", run(w, "auto"), oracle_of(w))
    add(f"bulk_{w}", run(w, "bulk"), oracle_of(w))  # what auto is on large tables
for w in ("n7", "d1"):  # blocks of candidates compared two by two
    add(f"bulk_blocks_{w}", run(w, "bulk", most_broadcast=2000), oracle_of(w))
add("treecast_bfs", run("n8", "treecast", zones="halving", n=16, rule="bfs"), oracle_of("n8"))
add("treecast_other_root", run("n8", "treecast", zones=16, root=9), oracle_of("n8"))
for k in (2, 3, 4, 5):
    for f, short in (("independent", "ind"), ("anticorrelated", "anti")):
        WORKLOADS[f"{short}{k}"] = (*derived(f, k), W.prefs_of(k))
        add(f"bulk_{short}_d{k}", run(f"{short}{k}", "bulk"), oracle_of(f"{short}{k}"))
        if f == "independent":
            add(f"zone_order_{short}_d{k}", run(f"{short}{k}", "zone_order", zones=2**k * 2), oracle_of(f"{short}{k}"))

# -- definition and kernels
add("sky_bruteforce_part", run("n1", "brute"), oracle_of("n1"))
add("sky_bruteforce_orders", run("n8", "brute"), oracle_of("n8"))
add("sky_max_prefs_supplier", lambda s, d: M.skyline(W.load(s, d, "supplier"), "s_acctbal max, s_nationkey max"), frontier_sql("SELECT * FROM supplier", "s_acctbal max, s_nationkey max"))
add("sky_ties_part", lambda s, d: M.skyline(W.load(s, d, "part"), "p_size min", method="partial"), frontier_sql("SELECT * FROM part", "p_size min"))
add(
    "sky_nulls_dropped",
    lambda s, d: M.skyline(W.load(s, d, "part").withColumn("p", F.expr("nullif(p_retailprice, 900.0)")).withColumn("z", F.expr("nullif(p_size, 50)")), "p min, z max", method="partial"),
    frontier_sql("SELECT *, nullif(p_retailprice, 900.0) AS p, nullif(p_size, 50) AS z FROM part", "p min, z max"),
)
for k in ("bnl", "sfs", "dnc"):
    add(f"sky_local_{k}", run("n5", "partial", local=k), oracle_of("n5"))
add("sky_local_native", run("n5", "native"), oracle_of("n5"))
add("sky_local_twodim", run("n8", "two_dim"), oracle_of("n8"))
add("sky_centralised", run("n5", "central"), oracle_of("n5"))
add("sky_divide_conquer", run("d1", "partial", local="dnc"), oracle_of("d1"))


def _udaf(s: SparkSession, d: str) -> DataFrame:
    ship(s)
    agg = SQLF.frontier_agg_function()
    x = F.array(F.col("l_extendedprice"), -F.col("l_quantity"), -F.col("l_discount"))
    rows = W.load(s, d, "lineitem").select(x.alias("x"), F.spark_partition_id().alias("p"), F.pmod(F.xxhash64("l_orderkey"), F.lit(16)).alias("h"))
    part = rows.groupBy("p", "h").agg(agg("x").alias("f"))
    total = part.select(F.explode("f").alias("x")).agg(agg("x").alias("f")).select(F.explode("f").alias("x"))
    return total.select(F.col("x")[0].alias("price"), (-F.col("x")[1]).alias("quantity"), (-F.col("x")[2]).alias("discount"))


add("sky_frontier_udaf", _udaf, frontier_sql("SELECT * FROM lineitem", N5, "l_extendedprice AS price, l_quantity AS quantity, l_discount AS discount"))


def _udtf(s: SparkSession, d: str) -> DataFrame:
    SQLF.register(s)
    W.load(s, d, "lineitem").selectExpr("l_orderkey", "l_linenumber", "l_extendedprice", "l_quantity", "l_discount", "l_orderkey % 8 AS part").createOrReplaceTempView("__udtf_rows")
    p = N5
    return s.sql(f"SELECT l_orderkey, l_linenumber, l_extendedprice, l_quantity, l_discount FROM skyline_tvf(TABLE(SELECT * FROM skyline_tvf(TABLE(SELECT * FROM __udtf_rows) PARTITION BY (part), '{p}')) WITH SINGLE PARTITION, '{p}')")


add("sky_udtf", _udtf, frontier_sql("SELECT * FROM lineitem", N5, "l_orderkey, l_linenumber, l_extendedprice, l_quantity, l_discount"))

# -- constrained
CAR = {"l_extendedprice": (10000.0, 15000.0), "l_quantity": (10.0, 30.0)}
CAR_SQL = frontier_sql("SELECT * FROM lineitem WHERE l_extendedprice BETWEEN 10000 AND 15000 AND l_quantity BETWEEN 10 AND 30", N5)
for m, options in (("flat", {}), ("treecast", {"zones": 27}), ("ordered", {"zones": 27}), ("zone_order", {"zones": 27}), ("bulk", {"zones": 27})):
    add(f"{m}_box_lineitem", lambda s, d, m=m, o=options: M.skyline(W.load(s, d, "lineitem"), N5, CAR, m, **o), CAR_SQL)
#: A box whose upper end is a zone border: the rows on it lie in the next zone.
BORDER = {"p_size": (5, 25), "p_retailprice": (900.0, 950.0)}
add("ordered_box_border", lambda s, d: M.ordered(W.load(s, d, "part"), "p_size min, p_retailprice min", BORDER, ListZones([((-1e18, -1e18), (25.0, 950.0)), ((25.0, -1e18), (1e18, 950.0)), ((-1e18, 950.0), (25.0, 1e18)), ((25.0, 950.0), (1e18, 1e18))])), frontier_sql("SELECT * FROM part WHERE p_size BETWEEN 5 AND 25 AND p_retailprice BETWEEN 900 AND 950", "p_size min, p_retailprice min"))
add("ordered_box_empty", lambda s, d: M.ordered(W.load(s, d, "part"), "p_size min, p_retailprice min", {"p_size": (1000, 2000)}, 16), "SELECT * FROM part WHERE p_size > 999")

# -- zone maps
for kind in ("grid", "halving", "quantile"):
    add(f"ordered_{kind}", lambda s, d, k=kind: M.ordered(W.load(s, d, "orders"), WORKLOADS["n8"][2], zones=k, n=16), oracle_of("n8"))


def _grid(b: X.Bound, g: int) -> GridZones:
    x = X.Bounds.from_df(b)
    return GridZones(x.lo, x.hi, g)


def _zone_counts(s: SparkSession, d: str) -> DataFrame:
    b = bind(derived("anticorrelated", 2)[0](s, d), W.prefs_of(2))
    return _grid(b, 8).with_zone(b).groupBy(F.col("__zone").alias("zone_id")).agg(F.count("*").alias("n"))


D2_SQL = derived("anticorrelated", 2)[1]


def grid_sql(family: str, d: int, g: int, boxes: list | None = None) -> str:
    """CTEs over a derived data set and a grid of ``g`` cells an axis: pts, cuts, and with boxes (fractions of the space) q, the
    tuples inside, their frontier per query, the zones that meet each box with their clipped low corners (meet), and those
    of them that no frontier tuple dominates (need), which is what an evaluation in order has to ask."""
    axes = range(1, d + 1)
    out = f"""WITH pts AS MATERIALIZED ({derived(family, d)[1]}),
b AS (SELECT {", ".join(f"CAST(min(x{j}) AS DOUBLE) AS a{j}, CAST(max(x{j}) AS DOUBLE) AS b{j}" for j in axes)} FROM pts),
cuts AS MATERIALIZED (SELECT i, {", ".join(f"a{j} + (b{j} - a{j}) * i / {g} AS c{j}" for j in axes)} FROM b, range(1, {g}) r(i))"""
    if boxes is None:
        return out
    number = lambda v: f"{float(v)!r}::DOUBLE"
    rows = ", ".join("(" + ", ".join([str(i), *map(number, lo), *map(number, hi)]) + ")" for i, _, lo, hi in boxes)
    ends = lambda x: ", ".join(f"{x}{j}" for j in axes)
    better = lambda s, t: " AND ".join(f"{s}.x{j} <= {t}.x{j}" for j in axes) + " AND (" + " OR ".join(f"{s}.x{j} < {t}.x{j}" for j in axes) + ")"
    out += f""",
f(query_id, {ends("l")}, {ends("h")}) AS (VALUES {rows}),
q AS MATERIALIZED (SELECT CAST(query_id AS BIGINT) AS query_id, {", ".join(f"a{j} + l{j} * (b{j} - a{j}) AS l{j}, a{j} + h{j} * (b{j} - a{j}) AS h{j}" for j in axes)} FROM f, b),
inside AS MATERIALIZED (SELECT query_id, k, {", ".join(f"CAST(x{j} AS DOUBLE) AS x{j}" for j in axes)} FROM q JOIN pts ON {" AND ".join(f"x{j} BETWEEN l{j} AND h{j}" for j in axes)}),"""
    if d == 2:
        out += """
front AS MATERIALIZED (SELECT query_id, k, x1, x2 FROM (SELECT *, min(x2) OVER (PARTITION BY query_id ORDER BY x1 RANGE BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS low, min(x2) OVER (PARTITION BY query_id, x1) AS own FROM inside) WHERE x2 = own AND (low IS NULL OR x2 < low)),"""
    else:  # points that a few points of least sum dominate go first
        out += f"""
seed AS MATERIALIZED (SELECT * FROM inside QUALIFY row_number() OVER (PARTITION BY query_id ORDER BY {" + ".join(f"x{j}" for j in axes)}, k) <= 12),
cand AS MATERIALIZED (SELECT * FROM inside t WHERE NOT EXISTS (SELECT 1 FROM seed s WHERE s.query_id = t.query_id AND {better("s", "t")})),
front AS MATERIALIZED (SELECT * FROM cand t WHERE NOT EXISTS (SELECT 1 FROM cand s WHERE s.query_id = t.query_id AND {better("s", "t")})),"""
    for j in axes:
        out += f"""
ax{j} AS (SELECT i, CASE WHEN i = 0 THEN '-infinity'::DOUBLE ELSE (SELECT c{j} FROM cuts c WHERE c.i = r.i) END AS lo, CASE WHEN i = {g - 1} THEN 'infinity'::DOUBLE ELSE (SELECT c{j} FROM cuts c WHERE c.i = r.i + 1) END AS hi FROM range(0, {g}) r(i)),
m{j} AS MATERIALIZED (SELECT query_id, i AS i{j}, greatest(lo, l{j}) AS c{j} FROM q, ax{j} WHERE lo <= h{j} AND l{j} < hi),"""
    joined = "m1" + "".join(f" JOIN m{j} USING (query_id)" for j in axes if j > 1)
    return f"""{out}
meet AS MATERIALIZED (SELECT query_id, {" + ".join(f"{g**(j - 1)} * i{j}" for j in axes)} AS zone_id, {ends("c")} FROM {joined}),
need AS MATERIALIZED (SELECT query_id, zone_id FROM meet m WHERE NOT EXISTS (SELECT 1 FROM front p WHERE p.query_id = m.query_id AND {" AND ".join(f"p.x{j} <= m.c{j}" for j in axes)} AND ({" OR ".join(f"p.x{j} < m.c{j}" for j in axes)})))"""


GRID_SQL = grid_sql("anticorrelated", 2, 8)
add("zone_counts", _zone_counts, f"{GRID_SQL} SELECT zone_id, count(*) AS n FROM (SELECT CAST((SELECT count(*) FROM cuts WHERE c1 <= x1) + 8 * (SELECT count(*) FROM cuts WHERE c2 <= x2) AS BIGINT) AS zone_id FROM pts) GROUP BY zone_id")

BOXES = W.boxes("random", 24, 2, seed=5)
BOX_SQL = grid_sql("anticorrelated", 2, 8, BOXES)


def _ledger(s: SparkSession, d: str, methods: tuple[str, ...], family: str = "anticorrelated") -> tuple[DataFrame, GridZones]:
    b = bind(derived(family, 2)[0](s, d), W.prefs_of(2))
    z = _grid(b, 8)
    return X.replay(b, X.scaled(BOXES, X.Bounds.from_df(b)), z, methods), z


def _share(m: str) -> Query:
    return lambda s, d: K.visited_share(_ledger(s, d, (m,))[0], 64).select("query_id", F.round("share", 6).alias("share"))


add("zones_overlap_box", lambda s, d: _ledger(s, d, ("treecast",))[0].where("event = 'local'").select("query_id", F.col("from_zone").alias("zone_id")), f"{BOX_SQL} SELECT query_id, CAST(zone_id AS BIGINT) AS zone_id FROM meet")
add("visited_flat", _share("flat"), f"{BOX_SQL} SELECT query_id, 1.0::DOUBLE AS share FROM q")
add("visited_treecast", _share("treecast"), f"{BOX_SQL} SELECT query_id, round(count(*) / 64.0::DOUBLE, 6) AS share FROM meet GROUP BY query_id")
add("visited_ordered_grid", _share("ordered"), f"{BOX_SQL} SELECT query_id, round(count(*) / 64.0::DOUBLE, 6) AS share FROM need GROUP BY query_id")
add("visited_zone_order", _share("zone_order"), f"{BOX_SQL} SELECT query_id, round(count(*) / 64.0::DOUBLE, 6) AS share FROM need GROUP BY query_id")
add("call_lower_bound_grid", lambda s, d: _ledger(s, d, ("bound",))[0].groupBy("query_id").agg(F.count("*").alias("calls")), f"{BOX_SQL} SELECT query_id, count(*) AS calls FROM need GROUP BY query_id")
add("visited_cdf_grid", lambda s, d: K.visited_cdf(K.visited_share(_ledger(s, d, ("ordered",))[0], 64)).select(F.round("share", 6).alias("share"), F.round("queries", 6).alias("queries")), f"{BOX_SQL} SELECT DISTINCT round(share, 6) AS share, round(cume_dist() OVER (ORDER BY share), 6) AS queries FROM (SELECT count(*) / 64.0::DOUBLE AS share FROM need GROUP BY query_id)")



def _final(s: SparkSession, d: str) -> DataFrame:
    """Per query the tuples found, which must be the frontier, and of those sent the ones that are not in it."""
    ledger = _ledger(s, d, ("ordered",))[0]
    found, sent = F.when(F.col("event") == "local", F.col("tuples")), F.when(K._message(), F.col("not_final"))
    return ledger.groupBy("query_id").agg(F.sum(found).alias("results"), F.coalesce(F.sum(sent), F.lit(0)).alias("not_final"))


add("non_final_ordered", _final, f"{BOX_SQL} SELECT query_id, count(k) AS results, 0::BIGINT AS not_final FROM q LEFT JOIN front USING (query_id) GROUP BY query_id")


def _flat_sent(s: SparkSession, d: str) -> DataFrame:
    b = bind(derived("anticorrelated", 2)[0](s, d), W.prefs_of(2))
    ship(s)
    rows = b.df.withColumn("__w", (F.col("k") % 16).cast("long"))
    return cut(rows.repartition(8, "__w").mapInArrow(local_frontiers(2, "__w"), schema_of(rows)))


FLAT_SQL = f"WITH pts AS MATERIALIZED ({D2_SQL}), loc AS MATERIALIZED (SELECT * FROM pts t WHERE NOT EXISTS (SELECT 1 FROM pts s WHERE s.k % 16 = t.k % 16 AND s.x1 <= t.x1 AND s.x2 <= t.x2 AND (s.x1 < t.x1 OR s.x2 < t.x2)))"
add("sent_flat_one_level", lambda s, d: _flat_sent(s, d).agg(F.count("*").alias("sent")), f"{FLAT_SQL} SELECT count(*) AS sent FROM loc")
add("non_final_flat", lambda s, d: (lambda x: x.join(M.centralised(x, W.prefs_of(2)).select("k"), "k", "left_anti").agg(F.count("*").alias("not_final")))(_flat_sent(s, d).select("k", "x1", "x2")), f"{FLAT_SQL} SELECT count(*) AS not_final FROM loc t WHERE EXISTS (SELECT 1 FROM loc s WHERE s.x1 <= t.x1 AND s.x2 <= t.x2 AND (s.x1 < t.x1 OR s.x2 < t.x2))")
add("sent_ordered", lambda s, d: K.tuples_sent(_ledger(s, d, ("ordered",))[0]))
#: The subtree of a zone of the axis tree: its column from there on if it is off the root's row, else all columns from there on.
SUBTREE_SQL = f"""{BOX_SQL},
root AS (SELECT query_id, min(zone_id % 8) AS rx, min(zone_id // 8) AS ry FROM meet GROUP BY query_id),
placed AS MATERIALIZED (SELECT query_id, CAST((SELECT count(*) FROM cuts WHERE c1 <= x1) AS BIGINT) AS px, CAST((SELECT count(*) FROM cuts WHERE c2 <= x2) AS BIGINT) AS py, x1, x2 FROM inside),
under AS MATERIALIZED (SELECT m.query_id, m.zone_id, x1, x2 FROM meet m JOIN root r USING (query_id) JOIN placed p ON p.query_id = m.query_id AND CASE WHEN m.zone_id // 8 > ry THEN px = m.zone_id % 8 AND py >= m.zone_id // 8 ELSE px >= m.zone_id % 8 END WHERE m.zone_id // 8 > ry OR m.zone_id % 8 > rx),
best AS (SELECT *, min(x2) OVER (PARTITION BY query_id, zone_id ORDER BY x1 RANGE BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS low, min(x2) OVER (PARTITION BY query_id, zone_id, x1) AS own FROM under),
sent AS (SELECT query_id, count(*) AS sent FROM best WHERE x2 = own AND (low IS NULL OR x2 < low) GROUP BY query_id)"""
add("sent_treecast", lambda s, d: K.tuples_sent(_ledger(s, d, ("treecast",))[0]), f"{SUBTREE_SQL} SELECT query_id, 'treecast' AS method, coalesce(sent, 0) AS sent FROM q LEFT JOIN sent USING (query_id)")
# the axis tree goes from face to face, so every message crosses one
add("sent_treecast_overlay", lambda s, d: (lambda ledger, z: K.tuples_sent(ledger, overlay=z))(*_ledger(s, d, ("treecast",))), f"{SUBTREE_SQL} SELECT query_id, 'treecast' AS method, coalesce(sent, 0) AS sent FROM q LEFT JOIN sent USING (query_id)")
add("sent_ordered_overlay", lambda s, d: (lambda ledger, z: K.tuples_sent(ledger, overlay=z))(*_ledger(s, d, ("ordered",))))
add("tuples_per_worker_treecast", lambda s, d: K.tuples_per_worker(_ledger(s, d, ("treecast",))[0], 64).select("method", F.round("per_worker", 6).alias("per_worker")), f"{SUBTREE_SQL} SELECT 'treecast' AS method, round(sum(coalesce(sent, 0)) / count(*) / 64, 6) AS per_worker FROM q LEFT JOIN sent USING (query_id)")
add("tuples_per_worker", lambda s, d: K.tuples_per_worker(_ledger(s, d, ("ordered", "treecast", "flat"))[0], 64))
add("progress_curve", lambda s, d: K.progress_curve(_ledger(s, d, ("ordered",))[0]))
add("local_calls_halving", lambda s, d: (lambda b, z, x: K.local_calls(X.replay(b, x, z, ("ordered", "zone_order", "bound"))))(*X.setting(s, d, "anticorrelated", 2, 64, queries=20, zones="halving")))
add("emission_curve", lambda s, d: X.response(s, WORKLOADS["d1"][0](s, d), W.prefs_of(3), ("ordered", "flat"), 27))
add("mean_delay", lambda s, d: K.mean_delay(X.response(s, WORKLOADS["d1"][0](s, d), W.prefs_of(3), ("zone_order", "flat"), 27)))
add("explain_methods", lambda s, d: X.explain_methods(W.load(s, d, "lineitem"), N5))

# -- joins, groups, arrays
PROFILE = """SELECT s_suppkey, s_acctbal, round(avg(l_extendedprice), 6) AS avg_price, round(avg(l_discount), 6) AS avg_discount FROM supplier JOIN lineitem ON s_suppkey = l_suppkey GROUP BY s_suppkey, s_acctbal"""
VALUE = """SELECT c_custkey, c_acctbal, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey, c_acctbal"""
PART = """SELECT p_partkey, p_retailprice, p_size, round(avg(l_extendedprice), 6) AS avg_price, round(avg(l_discount), 6) AS avg_discount FROM part JOIN lineitem ON p_partkey = l_partkey GROUP BY p_partkey, p_retailprice, p_size"""
LANG = """SELECT d.doc_id, d.lang, l.quality, l.toxic, d.n_chars FROM documents d JOIN labels l ON d.doc_id = l.doc_id"""
EMB = "SELECT vec_id, CAST(embedding[{0}] AS DOUBLE) AS e1, CAST(embedding[{1}] AS DOUBLE) AS e2, CAST(embedding[{2}] AS DOUBLE) AS e3 FROM embeddings"


def spark_sql(text: str, *tables: str) -> Query:
    def query(s: SparkSession, d: str) -> DataFrame:
        for n in tables:
            W.load(s, d, n).createOrReplaceTempView(n)
        return s.sql(text)

    return query


add("sky_supplier_profile", lambda s, d: M.skyline(cut(spark_sql(PROFILE, "supplier", "lineitem")(s, d)), "s_acctbal max, avg_price min, avg_discount max"), frontier_sql(PROFILE, "s_acctbal max, avg_price min, avg_discount max"))
add("sky_customer_value", lambda s, d: M.skyline(cut(spark_sql(VALUE, "customer", "orders")(s, d)), "c_acctbal max, n max, total max"), frontier_sql(VALUE, "c_acctbal max, n max, total max"))
add("sky_part_profile", lambda s, d: M.skyline(cut(spark_sql(PART, "part", "lineitem")(s, d)), "p_retailprice min, p_size max, avg_price min, avg_discount max"), frontier_sql(PART, "p_retailprice min, p_size max, avg_price min, avg_discount max"))
add("sky_documents_by_lang", lambda s, d: M.by_group(spark_sql(LANG, "documents", "labels")(s, d), "quality max, toxic min, n_chars max", ["lang"]), frontier_sql(LANG, "quality max, toxic min, n_chars max", by="lang"))
for k in (2, 5):
    names = [f"e{j + 1}" for j in range(k)]
    dims = lambda first, names=names: "SELECT vec_id, " + ", ".join(f"CAST(embedding[{first + j}] AS DOUBLE) AS {n}" for j, n in enumerate(names)) + " FROM embeddings"
    add(f"sky_embeddings_d{k}", lambda s, d, q=dims(0), p=", ".join(f"{n} min" for n in names): M.skyline(spark_sql(q, "embeddings")(s, d), p), frontier_sql(dims(1), ", ".join(f"{n} min" for n in names)))
add("sky_embeddings_d3", lambda s, d: M.skyline(spark_sql(EMB.format(0, 1, 2), "embeddings")(s, d), "e1 min, e2 min, e3 min"), frontier_sql(EMB.format(1, 2, 3), "e1 min, e2 min, e3 min"))
add("sky_grouped_returnflag", lambda s, d: M.by_group(W.load(s, d, "lineitem"), N5, ["l_returnflag"]), frontier_sql("SELECT * FROM lineitem", N5, by="l_returnflag"))

# -- static plans of the worked box
WORKED = ListZones([((0, 0), (0.5, 0.5)), ((0.5, 0), (9, 0.5)), ((0, 0.5), (0.5, 0.75)), ((0, 0.75), (0.5, 9)), ((0.5, 0.5), (0.75, 0.75)), ((0.75, 0.5), (9, 0.75)), ((0.5, 0.75), (0.75, 9)), ((0.75, 0.75), (9, 9))])
WORKED_BOX = R.box_region((0.3, 0.3), (0.9, 0.9))
add("plan_codes", lambda s, d: R.plan_table(s, WORKED_BOX, WORKED).select("path", "code", "zone_id", "level", "parts"), "SELECT path, code, CAST(zone_id AS BIGINT) AS zone_id, CAST(level AS INTEGER) AS level, CAST(parts AS INTEGER) AS parts FROM (VALUES ('', '', 0, 0, 4), ('01', '01', 2, 1, 2), ('01/*1', '*1', 3, 2, 0), ('10', '10', 1, 1, 0), ('11', '11', 4, 1, 4), ('11/01', '01', 6, 2, 0), ('11/10', '10', 5, 2, 0), ('11/11', '11', 7, 2, 0)) v(path, code, zone_id, level, parts)")
add("plan_edges", lambda s, d: R.plan_table(s, WORKED_BOX, WORKED).select("path", F.explode("waits_for").alias("waits_for")), "SELECT * FROM (VALUES ('01', '00'), ('01/*1', '*0'), ('10', '00'), ('11', '01'), ('11', '10'), ('11/01', '00'), ('11/10', '00'), ('11/11', '01'), ('11/11', '10')) v(path, waits_for)")


def _relations(s: SparkSession, d: str) -> DataFrame:
    """Of every two parts of the worked box: whether the first depends on the second, comes directly behind it, and is reached by direct steps."""
    parts = R.split_region(WORKED_BOX, WORKED.zones[0].hi)
    codes = [p.code for p in parts]
    rows = [(a.code, b.code, R.depends_on(a, b), R.precedes(b.code, a.code), R.chain_exists(a.code, b.code, codes)) for a in parts for b in parts if a is not b]
    return s.createDataFrame(rows, "a string, b string, depends boolean, directly boolean, chained boolean")


RELATED = {("01", "00"): True, ("10", "00"): True, ("11", "01"): True, ("11", "10"): True, ("11", "00"): False}  # dependent: directly or not
ALL_PAIRS = [(a, b) for a in ("00", "01", "10", "11") for b in ("00", "01", "10", "11") if a != b]
add("plan_relations", _relations, "SELECT * FROM (VALUES " + ", ".join(f"('{a}', '{b}', {(a, b) in RELATED}, {RELATED.get((a, b), False)}, {(a, b) in RELATED})" for a, b in ALL_PAIRS) + ") v(a, b, depends, directly, chained)")


def _waves(s: SparkSession, d: str) -> DataFrame:
    run_, out, wave = R.Recursion((0.3, 0.3), (0.9, 0.9), WORKED, prune=False), [], 0
    while todo := run_.ready():
        wave += 1
        for path, _, zone in todo:
            out.append((wave, path, zone))
            run_.report(path, run_.points[:0])
    return s.createDataFrame(out, "wave int, path string, zone_id long")


add("plan_waves", _waves, "SELECT CAST(wave AS INTEGER) AS wave, path, CAST(zone_id AS BIGINT) AS zone_id FROM (VALUES (1, '', 0), (2, '10', 1), (2, '01', 2), (3, '01/*1', 3), (4, '11', 4), (5, '11/01', 6), (5, '11/10', 5), (6, '11/11', 7)) v(wave, path, zone_id)")

# -- progressive, extras, workloads
add("ordered_steps_union", lambda s, d: M.ordered(W.load(s, d, "lineitem"), N5, zones=27, mode="zone_order"), oracle_of("n5"))


def _first(s: SparkSession, d: str) -> DataFrame:
    """Of the first steps' rows, how many are not on the frontier; and whether they are as many as wanted."""
    df = W.load(s, d, "lineitem")
    got, whole = cut(M.first_k(df, N5, 5, zones=27)), M.skyline(df, N5, method="bulk")
    wrong = got.exceptAll(whole).agg(F.count("*").alias("outside"))
    return wrong.crossJoin(got.agg((F.count("*") >= 5).alias("enough")))  # one row each


add("ordered_first_k_subset", _first, f"SELECT 0::BIGINT AS outside, count(*) >= 5 AS enough FROM ({oracle_of('n5')})")
add("ordered_no_skip", lambda s, d: M.ordered(W.load(s, d, "orders"), WORKLOADS["n8"][2], zones=9, prune=False), oracle_of("n8"))
add("bulk_no_order", run("n5", "bulk", order=False, zones=27), oracle_of("n5"))
add("bulk_joined", run("n5", "bulk", most_broadcast=0, zones=27), oracle_of("n5"))
PART_DOM = "s.p_retailprice <= t.p_retailprice AND s.p_size >= t.p_size AND (s.p_retailprice < t.p_retailprice OR s.p_size > t.p_size)"
add("skyband_k2", lambda s, d: M.skyband(W.load(s, d, "part"), WORKLOADS["n1"][2], 2), f"SELECT * FROM part t WHERE (SELECT count(*) FROM part s WHERE {PART_DOM}) < 2")
LAYER = "SELECT *, 1 AS layer FROM part t WHERE NOT EXISTS (SELECT 1 FROM part s WHERE {0})"
add("layers_3", lambda s, d: M.layers(W.load(s, d, "part"), WORKLOADS["n1"][2], 3), f"""WITH l1 AS MATERIALIZED (SELECT * FROM part t WHERE NOT EXISTS (SELECT 1 FROM part s WHERE {PART_DOM})),
r1 AS MATERIALIZED (SELECT * FROM part EXCEPT ALL SELECT * FROM l1), l2 AS MATERIALIZED (SELECT * FROM r1 t WHERE NOT EXISTS (SELECT 1 FROM r1 s WHERE {PART_DOM})),
r2 AS MATERIALIZED (SELECT * FROM r1 EXCEPT ALL SELECT * FROM l2), l3 AS (SELECT * FROM r2 t WHERE NOT EXISTS (SELECT 1 FROM r2 s WHERE {PART_DOM}))
SELECT *, 1 AS layer FROM l1 UNION ALL SELECT *, 2 FROM l2 UNION ALL SELECT *, 3 FROM l3""")
add("topk_by_score", lambda s, d: M.topk_by_score(W.load(s, d, "orders").select("o_orderkey", "o_totalprice", "o_custkey"), {"o_totalprice": 1.0, "o_custkey": 0.5}, 5), "SELECT o_orderkey, o_totalprice, o_custkey, round(o_totalprice + 0.5 * o_custkey, 6) AS score FROM orders ORDER BY score, o_orderkey LIMIT 5")
add("sky_union_law", lambda s, d: (lambda x, p: M.skyline(M.skyline(x.where("l_orderkey % 2 = 0"), p, method="partial").unionByName(M.skyline(x.where("l_orderkey % 2 = 1"), p, method="partial")), p, method="partial"))(W.load(s, d, "lineitem"), N5), oracle_of("n5"))
for f in ("independent", "anticorrelated", "correlated"):
    add(f"derive_{f}", derived(f, 3)[0], derived(f, 3)[1])
def entry(s: SparkSession) -> DataFrame:
    """The ordered method on three preferences of lineitem."""
    return M.ordered(W.load(s, "/root/testdata/sf0.001", "lineitem"), WORKLOADS["n3"][2], zones=27)


__all__ = ["O", "Pref", "Q", "entry"]
