"""Methods over Spark frames against brute force, with the edges of types and values."""

import datetime as dt
from decimal import Decimal

import numpy as np
import pytest
from pyspark.sql import functions as F

from skyfront import experiments as X
from skyfront.functions.prefs import Pref, bind, dominance_expr, dominates, expected_size, parse_prefs
from skyfront.operators import measures as K
from skyfront.operators import methods as M
from skyfront.operators.replicate import balance, frames
from skyfront.plans.space import GridZones, HalvingZones
from skyfront.sources import workload as W

SF = "/root/testdata/sf0.001"
N5 = "l_extendedprice min, l_quantity max, l_discount max"


def got(df):
    return sorted(map(str, df.collect()))


OPTIONS = [("flat", {}), ("flat", {"fan_in": 4}), ("treecast", {"zones": 8}), ("treecast", {"zones": "halving", "n": 10}), ("ordered", {"zones": 8}), ("ordered", {"zones": "halving", "n": 10, "shared": False}), ("zone_order", {"zones": "quantile", "n": 8}), ("bulk", {"zones": 8}), ("bulk", {"zones": 8, "most_broadcast": 0}), ("central", {}), ("native", {}), ("partial", {"local": "bnl"}), ("partial", {"local": "dnc"})]


@pytest.fixture(scope="module")
def small(spark):
    df = W.load(spark, SF, "lineitem").limit(1500).cache()
    return df, {b: got(M.bruteforce(df, N5, box)) for b, box in BOXES.items()}


BOXES = {"all": None, "car": {"l_extendedprice": (10000.0, 30000.0), "l_quantity": (10.0, 30.0), "l_linenumber": (1, 5)}}


@pytest.mark.parametrize(("method", "options"), OPTIONS)
@pytest.mark.parametrize("box", BOXES)
def test_methods(small, method, options, box):
    df, want = small
    assert got(M.skyline(df, N5, BOXES[box], method, **options)) == want[box]


@pytest.mark.parametrize("zones", [GridZones([0, 0], [1000, 1000], 8), GridZones([0, 0], [1000, 1000], 40), HalvingZones([0, 0], [1000, 1000], 50), HalvingZones([0, 0], [1000, 1000], 400)])
def test_zone_columns_equal_the_lookup(spark, zones):
    df = W.derive(W.load(spark, SF, "orders"), "independent", 2).selectExpr("k", "x1 % 1100 AS x1", "x2 % 1100 AS x2")
    b = bind(df, "x1 min, x2 min")
    rows = zones.with_zone(b).select("x1", "x2", "__zone").collect()
    assert all(r["__zone"] == zones.find((r["x1"], r["x2"])) for r in rows) and len({r["__zone"] for r in rows}) > len(zones) // 2


def test_two_dimensions_over_many_parts(spark):
    df = W.derive(W.load(spark, SF, "orders"), "anticorrelated", 2).selectExpr("k", "x1 div 5000 AS x1", "x2 / 7.0 AS x2").repartition(6)
    for p in ("x1 min, x2 min", "x1 max, x2 min"):
        assert got(M.skyline(df, p, method="two_dim")) == got(M.skyline(df, p, method="partial"))
    assert M.skyline(df.limit(0), "x1, x2", method="two_dim").count() == 0


def test_types_nulls_and_ties(spark):
    big = 2**60
    rows = [(big, 1.0, dt.date(2020, 1, 1), Decimal("1.10")), (big + 1, 0.5, dt.date(2020, 1, 1), Decimal("1.10")), (big, 1.0, dt.date(2020, 1, 1), Decimal("1.10")), (None, 0.0, dt.date(2021, 1, 1), Decimal("0.10")), (0, float("nan"), dt.date(2021, 1, 1), Decimal("0.10"))]
    df = spark.createDataFrame(rows, "a long, b double, c date, e decimal(10,2)")
    for m in ("partial", "ordered", "bulk", "brute", "flat", "treecast"):
        out = M.skyline(df, "a min, b min, c max, e min", method=m).collect()
        assert sorted(r[0] for r in out) == [big, big, big + 1], m
    with pytest.raises(Exception, match="null or NaN"):
        bind(df, "a min", nulls="error").df.collect()


@pytest.mark.parametrize("method", ["partial", "ordered", "zone_order", "bulk", "flat", "treecast"])
def test_empty_single_and_equal(spark, method):
    df = spark.createDataFrame([(1, 2.0), (1, 2.0)], "a int, b double")
    assert M.skyline(df.limit(0), "a min, b min", method=method).count() == 0
    assert M.skyline(df, "a min, b max", method=method).count() == 2
    assert M.skyline(df.limit(1), "a min", method=method).count() == 1


def test_steps_are_final_disjoint_and_complete(spark):
    df = W.derive(W.load(spark, SF, "orders"), "anticorrelated", 2)
    want = {r[0] for r in M.skyline(df, W.prefs_of(2), method="partial").collect()}
    seen = set()
    for part in M.steps(df, W.prefs_of(2), zones=16):
        ids = {r["k"] for r in part.collect()}
        assert ids <= want and not ids & seen
        seen |= ids
    assert seen == want
    assert {r["k"] for r in M.first_k(df, W.prefs_of(2), 2, zones=16).collect()} <= want


def test_best_by_a_monotone_score_is_on_the_frontier(spark):
    df = W.load(spark, SF, "orders").select("o_orderkey", "o_totalprice", "o_custkey")
    best = M.topk_by_score(df, {"o_totalprice": 1.0, "o_custkey": 100.0}).first()
    assert best["o_orderkey"] in {r["o_orderkey"] for r in M.skyline(df, "o_totalprice min, o_custkey min").collect()}


def test_union_law_and_constraints(spark):
    df = W.load(spark, SF, "part")
    p = "p_retailprice min, p_size max"
    a, b = df.where("p_partkey % 2 = 0"), df.where("p_partkey % 2 = 1")
    assert got(M.skyline(M.skyline(a, p).unionByName(M.skyline(b, p)), p)) == got(M.skyline(df, p))
    assert got(M.skyline(M.skyline(df, p), p)) == got(M.skyline(df, p))
    inside = {r["p_partkey"] for r in M.skyline(df, p, {"p_size": (1, 20)}).collect()}
    assert not inside <= {r["p_partkey"] for r in M.skyline(df, p).collect()}  # a constraint brings new rows


def test_predicates_reach_the_scan(spark):
    b = bind(W.load(spark, SF, "lineitem"), N5, BOXES["car"])
    plan = b.df._jdf.queryExecution().explainString(b.df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))
    assert "GreaterThanOrEqual(l_extendedprice,10000.0)" in plan
    slim = M.bulk(W.load(spark, SF, "lineitem").select("l_extendedprice", "l_quantity", "l_discount"), N5, zones=8)
    assert slim.count() > 0


def test_preferences():
    assert parse_prefs("a, b max") == [Pref("a"), Pref("b", "max")]
    assert dominates((1, 2), (1, 3)) and not dominates((1, 2), (1, 2))
    with pytest.raises(ValueError):
        parse_prefs("a up")
    assert abs(expected_size(1_000_000, 3) - 104) < 2


def test_dominance_expression(spark):
    df = spark.createDataFrame([(0, 1, 3), (1, 2, 2), (2, 3, 1), (3, 3, 3)], "i int, a int, b int")
    cond = dominance_expr("a min, b min", "s", "t")
    assert {r[0] for r in df.alias("t").join(df.alias("s"), cond, "left_anti").select("i").collect()} == {0, 1, 2}


def test_derived_sums(spark):
    df = W.derive(W.load(spark, "/root/testdata/sf0.01", "orders"), "anticorrelated", 3)
    assert tuple(df.agg(F.sum("x1"), F.sum("x2"), F.sum("x3"), F.min("x1"), F.max("x3")).first()) == (34451060746, 34440823672, 34639831978, 240592, 4408442)
    assert W.generate(spark, "independent", 100, 4).columns == ["k", "x1", "x2", "x3", "x4"]


def test_measures_order_the_methods(spark):
    b, z, boxes = X.setting(spark, SF, "anticorrelated", 2, 64, queries=15)
    ledger = X.replay(b, boxes, z, ("ordered", "treecast", "flat", "bound")).cache()
    share = {(r["query_id"], r["method"]): r["share"] for r in K.visited_share(ledger, len(z)).collect()}
    for q in range(15):
        assert share.get((q, "ordered"), 0) <= share[(q, "treecast")] <= share[(q, "flat")] == 1.0
        assert share.get((q, "ordered"), 0) == share.get((q, "bound"), 0)
    sent = {r["method"]: r["not_final"] for r in K.non_final_sent(ledger).collect()}
    assert sent["ordered"] == 0 < sent["flat"]


def test_more_zones_lower_share_and_more_dims_more_tuples(spark):
    def mean_share(n):
        b, z, boxes = X.setting(spark, SF, "independent", 2, n, queries=15)
        return K.visited_share(X.replay(b, boxes, z, ("ordered",)), len(z)).agg(F.avg("share")).first()[0]

    shares = [mean_share(n) for n in (16, 256)]
    assert shares[1] < shares[0]
    per = [X.bandwidth(spark, SF, d=d, n_zones=64, queries=8, methods=("ordered",)).first()["per_worker"] for d in (2, 3)]
    assert per[1] > per[0]


def test_replication_evens_the_load(spark):
    z = GridZones([0, 0], [1, 1], 8)
    calls = [0, 1, 0, 8, 0, 9] * 200
    before, after = balance(calls, z, [0, 0], [1, 1], every=10**9), balance(calls, z, [0, 0], [1, 1], np.full(64, 5), every=40)
    assert before.load.sum() == after.load.sum() == len(calls)
    assert after.load.max() < before.load.max()
    assert {e[1] for e in after.events} == {"probe", "copy", "forward"} and all(e[4] == 5 for e in after.events if e[1] == "copy")
    assert all(len(set(r)) == len(r) for r in after.replicas.values())
    even = balance(list(range(64)) * 3, z, [0, 0], [1, 1], every=64)
    assert not even.replicas
    assert frames(after, spark)[0].count() == 64
    again = balance(calls, z, [0, 0], [1, 1], np.full(64, 5), every=40)
    assert again.events == after.events


def test_by_group_with_null_group(spark):
    df = spark.createDataFrame([("a", 1, 2), ("a", 2, 1), ("a", 2, 2), (None, 5, 5), (None, 6, 6)], "g string, x int, y int")
    assert got(M.by_group(df, "x min, y min", ["g"]).select("x", "y")) == ["Row(x=1, y=2)", "Row(x=2, y=1)", "Row(x=5, y=5)"]
