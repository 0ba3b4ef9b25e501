"""What the reference reports of its methods, at sizes of ours: counts by replay, and the plans of the methods."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from skyfront import experiments as X
from skyfront.functions.prefs import bind
from skyfront.operators import measures as K
from skyfront.operators import methods as M
from skyfront.operators.replicate import with_replicas, write_replicas
from skyfront.plans.space import Bounds, GridZones
from skyfront.sources import workload as W

SF = "/root/testdata/sf0.01"


def shares(spark, family="anticorrelated", d=2, n=1024, queries=150, methods=("ordered",)):
    b, z, boxes = X.setting(spark, SF, family, d, n, queries=queries)
    rows = K.visited_share(X.replay(b, boxes, z, methods), len(z)).collect()
    return {m: np.array(sorted(r["share"] for r in rows if r["method"] == m)) for m in methods}


def test_order_visits_a_small_share_and_the_tree_what_meets_the_box(spark):
    got = shares(spark, methods=("ordered", "treecast", "flat"))
    assert (got["flat"] == 1).all()
    assert np.quantile(got["treecast"], 0.9) < 0.4  # nine queries in ten below 40 %
    assert (got["ordered"] <= got["treecast"]).all() and got["ordered"].mean() < 0.5 * got["treecast"].mean()


def test_the_share_visited_falls_with_the_number_of_zones(spark):
    means = [shares(spark, n=n)["ordered"].mean() for n in (16, 100, 484, 2500)]
    assert means == sorted(means, reverse=True)
    assert np.quantile(shares(spark, n=2500)["ordered"], 0.8) < 0.1


def test_most_queries_visit_few_zones_in_up_to_five_dimensions(spark):
    for d in (2, 3, 4, 5):
        assert np.quantile(shares(spark, "independent", d, 256)["ordered"], 0.5) < 0.15


def test_tuples_sent_rise_with_dimensions_and_order_sends_final_ones_only(spark):
    per = []
    for d in (2, 3, 4):
        row = X.bandwidth(spark, SF, d=d, n_zones=256, queries=60, methods=("ordered",)).first()
        assert row["not_final"] == 0
        per.append(row["per_worker"])
    assert per == sorted(per)
    rows = {r["method"]: r for r in X.bandwidth(spark, SF, n_zones=256, queries=60).collect()}
    assert rows["flat"]["not_final"] > 0 and rows["treecast"]["not_final"] > 0


def test_replication_evens_the_loads_of_biased_queries(spark):
    for family in ("independent", "anticorrelated"):
        before, after, z = X.loads(spark, SF, family, n_zones=256, queries=300)
        assert before.load.sum() == after.load.sum() and after.load.max() < before.load.max()
        uneven = [b.load.std() / b.load.mean() for b in (before, after)]
        assert uneven[1] < 0.6 * uneven[0]
        busy = [np.sort(b.load)[::-1][: len(z) // 10].sum() / b.load.sum() for b in (before, after)]
        assert busy[1] < 0.7 * busy[0]  # what the busiest tenth does


def test_distances_between_zones(spark):
    from skyfront.plans.space import HalvingZones, ListZones

    pairs = spark.createDataFrame([(a, b) for a in range(-1, 9) for b in range(9)], "from_zone long, to_zone long")
    grid = GridZones([0, 0], [3, 3], 3)
    same = ListZones([(z.lo, z.hi) for z in grid.zones])
    far = [[r[0] for r in pairs.select(K.zone_distance(z)).collect()] for z in (grid, same)]
    assert far[0] == far[1] and far[0][9 + 8] == 4 and far[0][:9] == [1] * 9
    assert max(r[0] for r in pairs.select(K.zone_distance(HalvingZones([0, 0], [1, 1], 9))).collect()) >= 2


def test_recent_loads_only(spark):
    calls = [0] * 400 + [63] * 400
    z = GridZones([0, 0], [1, 1], 8)
    from skyfront.operators.replicate import balance

    late = balance(calls, z, [0, 0], [1, 1], every=40, window=100)
    assert late.felt.sum() == 100 and late.load.sum() == 800 and 63 in late.replicas


def test_replicas_hold_and_serve_what_their_zone_does(spark, tmp_path):
    b = bind(W.derive(W.load(spark, "/root/testdata/sf0.001", "orders"), "independent", 2), W.prefs_of(2))
    x = Bounds.from_df(b)
    rows = GridZones(x.lo, x.hi, 4).with_zone(b)
    write_replicas(rows, {0: [5, 9], 3: [5]}, str(tmp_path / "r"))
    stored = spark.read.parquet(str(tmp_path / "r"))
    n = {r[0]: r[1] for r in rows.groupBy("__zone").count().collect()}
    held = {(r[0], r[1]): r[2] for r in stored.groupBy("__worker", "__zone").count().collect()}
    assert held == {**{(k, k): v for k, v in n.items()}, (5, 0): n[0], (9, 0): n[0], (5, 3): n[3]}
    assert stored.where("replica = true").count() == 2 * n[0] + n[3] == with_replicas(rows, {0: [5, 9], 3: [5]}).count() - rows.count()
    done = X.replicated_run(spark, "/root/testdata/sf0.001", every=10)
    plain = X.replicated_run(spark, "/root/testdata/sf0.001", every=1 << 60)
    key = lambda df: sorted(map(tuple, df.select("query_id", "zone_id", "tuples").collect()))
    assert key(done) == key(plain) and done.where("worker <> zone_id").count() > 0 == plain.where("worker <> zone_id").count()


def test_first_results_come_before_the_last_and_a_plain_table_is_read_once(spark):
    df = W.derive(W.load(spark, SF, "orders"), "independent", 3)
    curve = X.response(spark, df, W.prefs_of(3), ("zone_order",), 27)
    ends = K.mean_delay(curve).first()
    assert ends["first"] < ends["last"] and curve.count() == 62
    with K.PhysicalCost(spark) as cost:
        M.ordered(df, W.prefs_of(3), zones=27).collect()
    size = sum(f.stat().st_size for f in __import__("pathlib").Path(f"{SF}").glob("orders.parquet"))
    assert cost.jobs > 3 and cost.read < 2 * size


def plan_of(df):
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_a_wave_over_a_zoned_layout_pushes_its_zones_and_ranges(spark, tmp_path, monkeypatch):
    prefs, path = "o_totalprice min, o_custkey max", str(tmp_path / "z")
    orders = W.load(spark, SF, "orders")
    x = Bounds.from_df(bind(orders, prefs))
    zones = GridZones(x.lo, x.hi, 4)
    W.write_zoned(orders, prefs, zones, path)
    plans, wave = [], M._run_wave
    monkeypatch.setattr(M, "_run_wave", lambda *a: plans.append(plan_of(out := wave(*a))) or out)
    got = M.ordered(W.read_zoned(spark, path), prefs, zones=zones, mode="zone_order").select("o_orderkey").collect()
    assert sorted(r[0] for r in got) == sorted(r[0] for r in M.skyline(orders, prefs, method="bulk").select("o_orderkey").collect())
    assert plans and all("PushedFilters" in p and "__zone" in p.split("PushedFilters")[1].split("]")[0] for p in plans)
    assert any("LessThanOrEqual(o_totalprice" in p or "GreaterThanOrEqual(o_custkey" in p for p in plans)


def test_a_frontier_too_large_for_the_driver_is_ended_in_bulk(spark):
    df = W.derive(W.load(spark, "/root/testdata/sf0.001", "orders"), "anticorrelated", 3)
    want = sorted(r["k"] for r in M.skyline(df, W.prefs_of(3), method="bulk").collect())
    for mode in ("waves", "zone_order"):
        parts = [r["k"] for p in M.steps(df, W.prefs_of(3), zones=27, mode=mode, most_held=500) for r in p.collect()]
        assert sorted(parts) == want


@pytest.mark.parametrize("k", [1, 2, 5])
def test_skyband_is_what_counting_says(spark, k):
    df = W.derive(W.load(spark, "/root/testdata/sf0.001", "orders"), "anticorrelated", 2).selectExpr("k", "x1 div 20000 AS x1", "x2 div 20000 AS x2")
    want = M.dominator_counts(df, W.prefs_of(2)).where(F.col("n_dominators") < k).select("k").collect()
    assert sorted(r[0] for r in M.skyband(df.repartition(5), W.prefs_of(2), k).select("k").collect()) == sorted(r[0] for r in want)
