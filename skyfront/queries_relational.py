"""Registered relational, scalar, source and sink queries: what a user of the skyline methods needs around them."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions.prefs import bind
from .functions.sql import dominates_arrays, register
from .operators import methods as M
from .plans.space import Bounds, GridZones
from .runtime import use_shared_folder
from .sources import workload as W

Query = Callable[[SparkSession, str], DataFrame]
Q: dict[str, Query] = {}
O: dict[str, str] = {}


class Tables:
    """Tables as attributes."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return W.load(self.spark, self.sf_dir, name)


def add(name: str, build: Callable[[Tables], DataFrame], oracle: str | None = None) -> None:
    Q[name] = lambda s, d: build(Tables(s, d))
    if oracle:
        O[name] = oracle


def both(name: str, text: str, *tables: str) -> None:
    """The same SQL text in both engines."""

    def build(t: Tables) -> DataFrame:
        for x in tables:
            getattr(t, x).createOrReplaceTempView(x)
        return t.spark.sql(text)

    add(name, build, text)


CO = "customer JOIN orders ON c_custkey = o_custkey"

# -- scans and filters
add("op_scan_parquet", lambda t: t.orders, "SELECT * FROM orders")
add("op_filter_box", lambda t: t.lineitem.where("l_extendedprice BETWEEN 10000 AND 15000 AND l_quantity <= 30").select("l_orderkey", "l_extendedprice", "l_quantity"), "SELECT l_orderkey, l_extendedprice, l_quantity FROM lineitem WHERE l_extendedprice BETWEEN 10000 AND 15000 AND l_quantity <= 30")
add("op_filter_in_like", lambda t: t.part.where(F.col("p_size").isin(1, 5, 9) & F.col("p_name").like("%a%")).select("p_partkey", "p_name"), "SELECT p_partkey, p_name FROM part WHERE p_size IN (1, 5, 9) AND p_name LIKE '%a%'")
add("op_filter_rlike", lambda t: t.part.where(F.col("p_name").rlike("^[a-m].*e")).select("p_partkey"), "SELECT p_partkey FROM part WHERE regexp_matches(p_name, '^[a-m].*e')")
add("op_is_null", lambda t: t.part.select("p_partkey", F.expr("nullif(p_size, 7)").alias("z")).where("z IS NULL").select("p_partkey"), "SELECT p_partkey FROM part WHERE nullif(p_size, 7) IS NULL")
add("op_case_cast", lambda t: t.orders.select("o_orderkey", F.when(F.col("o_totalprice") > 250000, "high").when(F.col("o_totalprice") > 100000, "middle").otherwise("low").alias("band"), F.floor("o_totalprice").cast("long").alias("whole")), "SELECT o_orderkey, CASE WHEN o_totalprice > 250000 THEN 'high' WHEN o_totalprice > 100000 THEN 'middle' ELSE 'low' END AS band, CAST(floor(o_totalprice) AS BIGINT) AS whole FROM orders")

# -- joins
add("op_join_broadcast", lambda t: t.customer.join(F.broadcast(t.nation), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name"), "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")
add("op_join_merge", lambda t: t.orders.hint("merge").join(t.customer.hint("merge"), F.col("c_custkey") == F.col("o_custkey")).select("o_orderkey", "c_acctbal"), "SELECT o_orderkey, c_acctbal FROM orders JOIN customer ON c_custkey = o_custkey")
add("op_join_shuffle_hash", lambda t: t.orders.join(t.customer.hint("shuffle_hash"), F.col("c_custkey") == F.col("o_custkey")).select("o_orderkey", "c_mktsegment"), "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON c_custkey = o_custkey")
add("op_join_theta", lambda t: t.supplier.alias("a").join(t.supplier.alias("b"), (F.col("a.s_acctbal") > F.col("b.s_acctbal")) & (F.col("a.s_nationkey") < F.col("b.s_nationkey"))).groupBy(F.col("a.s_suppkey").alias("s_suppkey")).agg(F.count("*").alias("n")), "SELECT a.s_suppkey, count(*) AS n FROM supplier a JOIN supplier b ON a.s_acctbal > b.s_acctbal AND a.s_nationkey < b.s_nationkey GROUP BY a.s_suppkey")
RANGES = [(0, 1000.0, 50000.0), (1, 40000.0, 120000.0), (2, 100000.0, 500000.0)]
add("op_join_range", lambda t: t.orders.join(F.broadcast(t.spark.createDataFrame(RANGES, "box int, lo double, hi double")), F.col("o_totalprice").between(F.col("lo"), F.col("hi"))).groupBy("box").agg(F.count("*").alias("n")), f"SELECT CAST(box AS INTEGER) AS box, count(*) AS n FROM orders JOIN (VALUES {', '.join(map(str, RANGES))}) v(box, lo, hi) ON o_totalprice BETWEEN lo AND hi GROUP BY box")


def _asof(t: Tables) -> DataFrame:
    """For each event the user's last purchase before it, by a running last value: one shuffle, no range join."""
    e = t.events.select("event_id", "ts", "user_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    bought = F.max(F.when(F.col("event_type") == "purchase", F.col("ts"))).over(w)
    return e.select("event_id", bought.alias("last_purchase"))


add("op_join_asof", _asof, "SELECT e.event_id, max(p.ts) AS last_purchase FROM events e LEFT JOIN (SELECT user_id, ts FROM events WHERE event_type = 'purchase') p ON p.user_id = e.user_id AND p.ts <= e.ts GROUP BY e.event_id")
add("op_join_interval", lambda t: (lambda a, b: a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("INTERVAL 1 HOUR"))).groupBy(F.col("a.event_id").alias("event_id")).agg(F.count("*").alias("n")))(t.events.alias("a"), t.events.alias("b")), "SELECT a.event_id, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY a.event_id")
add("op_join_semi", lambda t: t.customer.join(t.orders, F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey"), "SELECT c_custkey FROM customer SEMI JOIN orders ON c_custkey = o_custkey")
add("op_join_anti", lambda t: t.part.join(t.lineitem.where("l_quantity > 45"), F.col("p_partkey") == F.col("l_partkey"), "left_anti").select("p_partkey"), "SELECT p_partkey FROM part ANTI JOIN (SELECT * FROM lineitem WHERE l_quantity > 45) ON p_partkey = l_partkey")
add("op_join_left", lambda t: t.nation.join(t.supplier, F.col("n_nationkey") == F.col("s_nationkey"), "left").groupBy("n_name").agg(F.count("s_suppkey").alias("n")), "SELECT n_name, count(s_suppkey) AS n FROM nation LEFT JOIN supplier ON n_nationkey = s_nationkey GROUP BY n_name")
add("op_join_right", lambda t: t.supplier.join(t.nation, F.col("n_nationkey") == F.col("s_nationkey"), "right").select("n_name", "s_suppkey"), "SELECT n_name, s_suppkey FROM supplier RIGHT JOIN nation ON n_nationkey = s_nationkey")
# customers of one segment against the customers of urgent orders: either side has keys of its own
add(
    "op_join_full",
    lambda t: t.customer.where("c_mktsegment = 'BUILDING'").select("c_custkey").join(t.orders.where("o_orderpriority = '1-URGENT'").select("o_custkey").distinct(), F.col("c_custkey") == F.col("o_custkey"), "full").select(F.coalesce("c_custkey", F.lit(-1)).alias("c"), F.coalesce("o_custkey", F.lit(-1)).alias("o")),
    "SELECT coalesce(c_custkey, -1) AS c, coalesce(o_custkey, -1) AS o FROM (SELECT c_custkey FROM customer WHERE c_mktsegment = 'BUILDING') FULL JOIN (SELECT DISTINCT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT') ON c_custkey = o_custkey",
)
add("op_join_cross", lambda t: t.region.crossJoin(t.nation).select("r_name", "n_name"), "SELECT r_name, n_name FROM region CROSS JOIN nation")
both("op_join_self", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey", "nation")
both("op_join_lateral", "SELECT c.c_custkey, o.total FROM customer c, LATERAL (SELECT max(o_totalprice) AS total FROM orders WHERE o_custkey = c.c_custkey) o", "customer", "orders")

# -- aggregation
both("op_agg_basic", "SELECT l_returnflag, count(*) AS n, round(sum(l_quantity), 2) AS q, round(avg(l_extendedprice), 4) AS p, min(l_tax) AS t, max(l_discount) AS d, round(stddev(l_quantity), 6) AS sd FROM lineitem GROUP BY l_returnflag", "lineitem")
both("op_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_returnflag", "lineitem")
both("op_agg_filter", "SELECT o_orderstatus, count(*) FILTER (WHERE o_totalprice > 200000) AS n FROM orders GROUP BY o_orderstatus", "orders")


def _approx(t) -> DataFrame:
    """Sketches beside the exact answers: within 10 % of the count, ten standard deviations of the sketch, and between the
    45th and 55th percentile, which counting the rows below the sketch's answer tells without holding the values."""
    rows = t.lineitem.select("l_partkey", "l_extendedprice")
    sketch = rows.agg(F.approx_count_distinct("l_partkey", 0.01).alias("near"), F.percentile_approx("l_extendedprice", 0.5).alias("middle"))
    exact = rows.groupBy("l_partkey").agg(F.count("*").alias("n")).agg(F.count("l_partkey").alias("parts"), F.coalesce(F.sum("n"), F.lit(0)).alias("n"))
    beside = rows.where("l_extendedprice is not null").crossJoin(F.broadcast(sketch))  # a row
    below = beside.agg(F.count("*").alias("known"), F.count_if(F.col("l_extendedprice") < F.col("middle")).alias("less"), F.count_if(F.col("l_extendedprice") <= F.col("middle")).alias("up_to"))
    one = sketch.crossJoin(exact).crossJoin(below)  # a row each
    near = (F.col("n") > 0) & (F.abs(F.col("near") - F.col("parts")) <= 0.1 * F.col("parts"))
    return one.select(near.alias("parts"), ((F.col("known") > 0) & (F.col("less") <= 0.55 * F.col("known")) & (F.col("up_to") >= 0.45 * F.col("known"))).alias("middle"))


add("op_agg_approx", _approx, "SELECT count(*) > 0 AS parts, count(*) > 0 AS middle FROM lineitem")
both("op_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())", "lineitem")
add("op_cube", lambda t: t.lineitem.cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
add("op_rollup", lambda t: t.orders.rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")), "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
add("op_pivot", lambda t: t.lineitem.groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).fillna(0), "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'F') AS F, count(*) FILTER (WHERE l_linestatus = 'O') AS O FROM lineitem GROUP BY l_returnflag")


def _two_phase(t: Tables) -> DataFrame:
    b = bind(t.orders, "o_totalprice min, o_custkey min")
    x = Bounds.from_df(b)
    by = GridZones(x.lo, x.hi, 4).with_zone(b).groupBy("__zone").agg(F.count("*").alias("n"), F.min("o_totalprice").alias("low"))
    return by.agg(F.sum("n").alias("n"), F.min("low").alias("low"))


add("op_two_phase", _two_phase, "SELECT count(*) AS n, min(o_totalprice) AS low FROM orders")

# -- windows
both("op_rank", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER (PARTITION BY o_orderstatus ORDER BY o_custkey) AS rk, dense_rank() OVER (PARTITION BY o_orderstatus ORDER BY o_custkey) AS dr FROM orders WINDOW w AS (PARTITION BY o_orderstatus ORDER BY o_custkey, o_orderkey)", "orders")
both("op_cume_dist", "SELECT o_orderkey, round(percent_rank() OVER (PARTITION BY o_orderstatus ORDER BY o_custkey), 6) AS pr, round(cume_dist() OVER (PARTITION BY o_orderstatus ORDER BY o_custkey), 6) AS cd, ntile(4) OVER (PARTITION BY o_orderstatus ORDER BY o_custkey, o_orderkey) AS nt FROM orders", "orders")
both("op_lag", "SELECT o_orderkey, lag(o_totalprice) OVER w AS before, lead(o_totalprice) OVER w AS after, first_value(o_totalprice) OVER w AS first FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)", "orders")
both("op_running_min", "SELECT o_orderkey, min(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS low FROM orders", "orders")
add("op_range_frame", lambda t: t.orders.select("o_orderkey", F.count("*").over(Window.partitionBy("o_orderstatus").orderBy("o_custkey").rangeBetween(-10, 10)).alias("n")), "SELECT o_orderkey, count(*) OVER (PARTITION BY o_orderstatus ORDER BY o_custkey RANGE BETWEEN 10 PRECEDING AND 10 FOLLOWING) AS n FROM orders")
both("op_rows_frame", "SELECT o_orderkey, max(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING) AS top FROM orders", "orders")

# -- sort, limit, top-k
both("op_sort_limit", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC NULLS LAST, o_orderkey LIMIT 20 OFFSET 5", "orders")
add("op_topk_group", lambda t: t.orders.withColumn("rn", F.row_number().over(Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("rn <= 2").select("o_custkey", "o_orderkey", "rn"), "SELECT o_custkey, o_orderkey, rn FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 2")
add("op_frontier_then_topk", lambda t: M.skyline(t.lineitem, "l_extendedprice min, l_quantity max, l_discount max").orderBy("l_extendedprice", "l_orderkey", "l_linenumber").limit(3).select("l_orderkey", "l_linenumber", "l_extendedprice"), "SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem t WHERE l_extendedprice <= (SELECT min(l_extendedprice) FROM lineitem WHERE l_quantity = (SELECT max(l_quantity) FROM lineitem)) AND NOT EXISTS (SELECT 1 FROM (SELECT l_quantity, l_discount, min(l_extendedprice) AS p FROM lineitem GROUP BY ALL) s WHERE s.p <= t.l_extendedprice AND s.l_quantity >= t.l_quantity AND s.l_discount >= t.l_discount AND (s.p < t.l_extendedprice OR s.l_quantity > t.l_quantity OR s.l_discount > t.l_discount)) ORDER BY l_extendedprice, l_orderkey, l_linenumber LIMIT 3")

# -- set operations
A, B = "SELECT l_partkey, l_suppkey FROM lineitem WHERE l_quantity < 10", "SELECT l_partkey, l_suppkey FROM lineitem WHERE l_discount > 0.05"
for name, word in (("union", "UNION ALL"), ("union_distinct", "UNION"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL")):
    both(f"op_{name}", f"({A}) {word} ({B})", "lineitem")
add("op_union_by_name", lambda t: t.customer.select("c_custkey", "c_acctbal").unionByName(t.customer.select("c_acctbal", "c_custkey")).distinct(), "SELECT DISTINCT c_custkey, c_acctbal FROM customer")

# -- scalar functions
both("op_strings", "SELECT p_partkey, upper(p_name) AS u, trim(p_brand) AS b, substring(p_type, 1, 5) AS s, length(p_name) AS n, replace(p_name, 'e', '3') AS r, concat(p_brand, '-', p_type) AS c FROM part", "part")
add("op_split_regexp", lambda t: t.pages.select("page_id", F.split("url", "/")[2].alias("host"), F.regexp_extract("url", r"/([a-z]{2})/", 1).alias("lang"), F.regexp_replace("url", r"[0-9]+", "#").alias("shape")), "SELECT page_id, string_split(url, '/')[3] AS host, regexp_extract(url, '/([a-z]{2})/', 1) AS lang, regexp_replace(url, '[0-9]+', '#', 'g') AS shape FROM pages")
add("op_dates", lambda t: t.orders.select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("date").cast("string").alias("m"), F.year("o_orderdate").cast("long").alias("y"), F.datediff(F.lit("2001-12-31").cast("date"), F.col("o_orderdate")).cast("long").alias("days"), F.date_add(F.col("o_orderdate").cast("date"), 30).cast("string").alias("due")), "SELECT o_orderkey, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS m, year(o_orderdate) AS y, date_diff('day', CAST(o_orderdate AS DATE), DATE '2001-12-31') AS days, CAST(CAST(CAST(o_orderdate AS DATE) + INTERVAL 30 DAY AS DATE) AS VARCHAR) AS due FROM orders")
add("op_math", lambda t: t.orders.select("o_orderkey", F.round(F.log("o_totalprice"), 6).alias("l"), F.round(F.pow("o_totalprice", F.lit(0.5)), 6).alias("s"), F.abs(F.col("o_totalprice") - 200000).alias("a"), F.floor(F.col("o_totalprice") / 1000).cast("long").alias("k")), "SELECT o_orderkey, round(ln(o_totalprice), 6) AS l, round(pow(o_totalprice, 0.5), 6) AS s, abs(o_totalprice - 200000) AS a, CAST(floor(o_totalprice / 1000) AS BIGINT) AS k FROM orders")
add("op_arrays", lambda t: t.embeddings.select("vec_id", F.exists("embedding", lambda x: x > 0.4).alias("some"), F.forall("embedding", lambda x: x > -0.9).alias("every"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"), F.round(F.aggregate(F.slice("embedding", 1, 4), F.lit(0.0), lambda a, x: a + x.cast("double")), 5).alias("head")), "SELECT vec_id, list_bool_or(list_transform(embedding, lambda x: x > 0.4)) AS some, list_bool_and(list_transform(embedding, lambda x: x > -0.9)) AS every, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive, round(list_sum(list_transform(embedding[1:4], lambda x: CAST(x AS DOUBLE))), 5) AS head FROM embeddings")
add("op_maps", lambda t: t.nation.select("n_nationkey", F.create_map(F.lit("name"), F.col("n_name"), F.lit("region"), F.col("n_regionkey").cast("string")).alias("m")).select("n_nationkey", F.col("m")["name"].alias("name"), F.size(F.map_keys("m")).cast("long").alias("n")), "SELECT n_nationkey, n_name AS name, 2::BIGINT AS n FROM nation")
add("op_json", lambda t: t.events.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k long")["k"].alias("k2")), "SELECT event_id, CAST(props->>'$.k' AS BIGINT) AS k, CAST(props->>'$.k' AS BIGINT) AS k2 FROM events")
add("op_interval", lambda t: t.events.groupBy("user_id").agg((F.unix_micros(F.max("ts").cast("timestamp")) - F.unix_micros(F.min("ts").cast("timestamp"))).alias("us")), "SELECT user_id, epoch_us(max(ts)) - epoch_us(min(ts)) AS us FROM events GROUP BY user_id")
P2 = "array(CAST(a.s_acctbal AS DOUBLE), CAST(a.s_nationkey AS DOUBLE))"


def _tasks(t: Tables) -> int:
    """Parts of one side of a join without equal keys, whose pairs of parts are its tasks: a small file is one part else."""
    return max(t.spark.sparkContext.defaultParallelism, int(t.spark.conf.get("spark.sql.shuffle.partitions")))


def _dominates(t: Tables) -> DataFrame:
    register(t.spark)
    t.supplier.createOrReplaceTempView("supplier")
    return t.spark.sql(f"SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM (SELECT /*+ REPARTITION({_tasks(t)}) */ * FROM supplier) a JOIN supplier b ON dominates({P2}, {P2.replace('a.s', 'b.s')})")


DOM2 = "SELECT a.s_suppkey AS a, b.s_suppkey AS b FROM supplier a JOIN supplier b ON a.s_acctbal <= b.s_acctbal AND a.s_nationkey <= b.s_nationkey AND (a.s_acctbal < b.s_acctbal OR a.s_nationkey < b.s_nationkey)"
add("fn_dominates", _dominates, DOM2)


def _dominates_column(t: Tables) -> DataFrame:
    """The arrays are made where they are compared, so the optimizer sees their places."""
    side = lambda x: t.supplier.select(F.col("s_suppkey").alias(x), F.col("s_acctbal").alias(f"{x}1"), F.col("s_nationkey").cast("double").alias(f"{x}2"))
    return side("a").repartition(_tasks(t)).join(side("b"), dominates_arrays(F.array("a1", "a2"), F.array("b1", "b2"))).select("a", "b")


add("fn_dominates_column", _dominates_column, DOM2)


def _zone_of(t: Tables) -> DataFrame:
    register(t.spark, GridZones([0.0, 0.0], [50.0, 0.1], 5))
    t.lineitem.createOrReplaceTempView("lineitem")
    return t.spark.sql("SELECT zone_of(l_quantity, l_discount) AS zone_id, count(*) AS n FROM lineitem GROUP BY 1")


CUT = lambda x, w: " + ".join(f"(CASE WHEN {x} >= {0.0 + (w - 0.0) * k / 5!r}::DOUBLE THEN 1 ELSE 0 END)" for k in range(1, 5))
add("fn_zone_of", _zone_of, f"SELECT CAST(({CUT('l_quantity', 50.0)}) + 5 * ({CUT('l_discount', 0.1)}) AS BIGINT) AS zone_id, count(*) AS n FROM lineitem GROUP BY 1")

# -- subqueries
both("op_scalar_subquery", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.8 FROM orders)", "orders")
both("op_exists", "SELECT p_partkey FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 48)", "part", "lineitem")
both("op_not_exists_frontier", "SELECT p_partkey FROM part t WHERE NOT EXISTS (SELECT 1 FROM part s WHERE s.p_retailprice <= t.p_retailprice AND s.p_size >= t.p_size AND (s.p_retailprice < t.p_retailprice OR s.p_size > t.p_size))", "part")
both("op_in_subquery", "SELECT c_custkey FROM customer WHERE c_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 2)", "customer", "nation")
both("op_correlated_exists", f"SELECT c_custkey, o_orderkey FROM {CO} WHERE o_totalprice = (SELECT max(x.o_totalprice) FROM orders x WHERE x.o_custkey = c_custkey)", "customer", "orders")
both("op_cte", "WITH big AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) SELECT n, count(*) AS customers FROM big GROUP BY n", "orders")

# -- sources and sinks


def _folder(t: Tables) -> str:
    use_shared_folder(t.spark)
    return f"{t.spark.sparkContext._jsc.sc().getCheckpointDir().get()}/io-{uuid.uuid4().hex}"


def _round_trip(fmt: str) -> Callable[[Tables], DataFrame]:
    def build(t: Tables) -> DataFrame:
        df, path = t.orders.select("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice"), _folder(t)
        df.write.format(fmt).options(**({"header": "true"} if fmt == "csv" else {})).save(path)
        return t.spark.read.schema(df.schema).format(fmt).options(**({"header": "true"} if fmt == "csv" else {})).load(path)

    return build


for fmt in ("csv", "json", "orc", "parquet"):
    add(f"io_{fmt}_roundtrip", _round_trip(fmt), "SELECT o_orderkey, o_custkey, o_orderstatus, o_totalprice FROM orders")


def _partitioned(t: Tables) -> DataFrame:
    path = _folder(t)
    t.orders.select("o_orderkey", "o_orderstatus").repartition("o_orderstatus").write.partitionBy("o_orderstatus").parquet(path)
    return t.spark.read.parquet(path).where("o_orderstatus = 'O'").select("o_orderkey", F.col("o_orderstatus").cast("string").alias("o_orderstatus"))


add("io_partitioned", _partitioned, "SELECT o_orderkey, o_orderstatus FROM orders WHERE o_orderstatus = 'O'")


def _zoned(t: Tables) -> DataFrame:
    """Write by zones, read what a box meets, and evaluate on the stored zone column."""
    path, prefs = _folder(t), "o_totalprice min, o_custkey min"
    x = Bounds.from_df(bind(t.orders, prefs))
    zones = GridZones(x.lo, x.hi, 8)
    W.write_zoned(t.orders, prefs, zones, path)
    lo, hi = (100000.0, 0.0), (200000.0, 1e18)
    some = W.read_zoned(t.spark, path, zones, lo, hi)
    return M.ordered(some, prefs, {"o_totalprice": (100000.0, 200000.0), "o_custkey": (0, None)}, zones, mode="zone_order").select("o_orderkey", "o_custkey", "o_totalprice")


add("io_zoned_roundtrip", _zoned, "WITH b AS (SELECT * FROM orders WHERE o_totalprice BETWEEN 100000 AND 200000) SELECT o_orderkey, o_custkey, o_totalprice FROM b t WHERE NOT EXISTS (SELECT 1 FROM b s WHERE s.o_totalprice <= t.o_totalprice AND s.o_custkey <= t.o_custkey AND (s.o_totalprice < t.o_totalprice OR s.o_custkey < t.o_custkey))")


def _source(t: Tables) -> DataFrame:
    t.spark.dataSource.register(W.BoxSource)
    boxes = t.spark.read.format("skyline_boxes").options(pattern="random", n=40, dims=2, seed=3).load()
    return W.boxes_over(boxes, W.derive(t.orders, "independent", 2), 2)


add("io_datasource_boxes", _source, W.boxes_over_sql(W.boxes_sql("random", 40, 2, 3), f"SELECT {W.family_sql('independent', 2)} FROM (SELECT CAST(o_orderkey AS BIGINT) AS k FROM orders)", 2))
add("io_text", lambda t: (lambda p: (t.nation.select("n_name").write.text(p), t.spark.read.text(p))[1])(_folder(t)).withColumnRenamed("value", "n_name"), "SELECT n_name FROM nation")
