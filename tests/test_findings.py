"""One small test for each fault that a review has found."""

import pytest

from skyfront import registry

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["st_dedup_in_watermark", "st_session", "st_stream_static", "st_running_frontier"])
def test_a_streams_result_lies_in_files_and_not_on_the_driver(spark, name):
    out = registry.queries()[name](spark, SF)
    assert out.inputFiles() and out.count()


def test_a_stream_without_rows_gives_an_empty_result(spark, tmp_path):
    from skyfront.streaming import frontiers as S

    spark.read.parquet(f"{SF}/events.parquet").limit(0).coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    for mode in ("append", "complete"):
        rows = S.read_stream(spark, str(tmp_path / "events.parquet"))
        rows = rows.groupBy("user_id").count() if mode == "complete" else rows
        assert S.drain(rows, f"empty_{mode}", mode).columns == rows.columns


def test_sets_of_bits_tell_what_comparing_does():
    import numpy as np

    from skyfront.operators import local

    rng = np.random.default_rng(1)
    for d in (1, 2, 3, 5):
        for top in (3, 10, 100_000):
            x, s = rng.integers(0, top, (300, d)), rng.integers(0, top, (2500, d))
            s = np.concatenate([s, x])  # equal rows do not dominate
            want = [((s <= r).all(axis=1) & (s < r).any(axis=1)).any() for r in x]
            assert local._beaten(x, s).tolist() == want


def test_a_large_antichain_is_told_in_seconds():
    import time

    import numpy as np

    from skyfront.operators import local

    x = np.random.default_rng(2).integers(0, 1 << 40, (50_000, 5))
    x[:, 4] = (5 << 40) - x[:, :4].sum(axis=1)  # equal sums: none dominates another
    start = time.thread_time()
    assert not local.dominated_by(x, x).any()
    spent = time.thread_time() - start
    a, b = x[:2000], x[2000:4000]
    start = time.thread_time()
    ((b[None] <= a[:, None]).all(axis=2) & (b[None] < a[:, None]).any(axis=2)).any(axis=1)
    assert spent < 0.1 * (time.thread_time() - start) * 25 * 25  # a tenth of comparing pair by pair


@pytest.mark.parametrize("name", ["fn_dominates", "fn_dominates_column"])
def test_pairs_of_a_small_file_are_dealt_over_tasks(spark, name):
    assert registry.queries()[name](spark, SF).rdd.getNumPartitions() > 1


def test_dominance_of_arrays_is_what_it_was(spark):
    import itertools

    from pyspark.sql import functions as F

    from skyfront.functions import sql

    sql.register(spark)
    values = [None, 1.0, 2.0, float("nan")]
    some = [list(x) for n in (0, 1, 2) for x in itertools.product(values, repeat=n)]
    rows = [(a, b) for a in some for b in some] + [(None, [1.0]), ([1.0], None), ([1.0] * 10, [1.0] * 9 + [2.0]), ([2.0] + [1.0] * 9, [1.0] * 10)]
    whole = F.forall(F.zip_with("p", "q", lambda a, b: a <= b), lambda x: x) & F.exists(F.zip_with("p", "q", lambda a, b: a < b), lambda x: x)
    df = spark.createDataFrame(rows, "p array<double>, q array<double>").select(whole.alias("w"), sql.dominates_arrays(F.col("p"), F.col("q")).alias("c"), F.expr("dominates(p, q)").alias("f"))
    assert df.where("not (w <=> c) or not (w <=> f)").count() == 0


def test_the_sketch_of_counts_is_ten_deviations_from_its_bound_and_no_value_is_held(spark):
    out = registry.queries()["op_agg_approx"](spark, SF)
    plan = out._jdf.queryExecution().optimizedPlan().toString()
    assert out.collect() == [(True, True)] and "0.01" in plan and "percentile(" not in plan
    assert registry.queries()["op_agg_approx"](spark, SF).schema.simpleString() == "struct<parts:boolean,middle:boolean>"


def spark_reads(spark, name, sf=SF):
    """Rows in, as the tasks of Spark count them."""
    tracker = spark.sparkContext.statusTracker()
    group = f"reads-{name}"
    spark.sparkContext.setJobGroup(group, group)
    out = registry.queries()[name](spark, sf)
    rows, names = out.collect(), out.columns
    spark.sparkContext._jsc.sc().clearJobGroup()
    store = spark.sparkContext._jsc.sc().statusStore()
    stages = {i for job in tracker.getJobIdsForGroup(group) for i in tracker.getJobInfo(job).stageIds if tracker.getStageInfo(i) and tracker.getStageInfo(i).numCompletedTasks}
    return rows, names, sum(store.lastStageAttempt(i).inputRecords() for i in stages)


@pytest.mark.parametrize("name", [f"boxes_{p}" for p in ("biased", "fixed", "random", "share", "whole", "zipf")] + ["io_datasource_boxes"])
def test_boxes_are_laid_over_a_table_that_spark_reads(spark, name):
    import duckdb

    rows, names, read = spark_reads(spark, name)
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM '{SF}/orders.parquet'")
    got = con.execute(registry.oracle_sql()[name])
    order = [names.index(x[0]) for x in got.description]
    assert sorted(tuple(r[i] for i in order) for r in rows) == sorted(got.fetchall()) and len(order) == len(names)
    assert read >= 2 * 1500  # bounds, tuples


def test_a_million_tuples_come_from_a_table_that_spark_reads(spark):
    import duckdb

    rows, names, read = spark_reads(spark, "generate_million")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM '{SF}/orders.parquet'")
    got = con.execute(registry.oracle_sql()["generate_million"])
    assert [x[0] for x in got.description] == names and sorted(map(tuple, rows)) == sorted(got.fetchall()) and read >= 1500


def test_the_million_tuples_of_the_experiment_come_from_the_orders(spark, monkeypatch):
    from pyspark.sql import functions as F

    from skyfront import experiments as X

    asked, plain = [], X.setting
    monkeypatch.setattr(X, "setting", lambda *a, **k: asked.append(plain(*a, **k)) or asked[-1])
    monkeypatch.setattr(X, "replay", lambda b, *a: spark.createDataFrame([], "query_id long, method string, event string, tuples long, not_final long"))
    registry.queries()["e3_million"](spark, SF)
    for bound, _, _ in asked:
        assert bound.df.inputFiles() and bound.df.agg(F.count_distinct("k")).first()[0] == 7 * spark.read.parquet(f"{SF}/orders.parquet").count()
    assert len(asked) == 2


def test_the_near_copies_stage_takes_the_links_of_fingerprints_too(spark):
    """Texts that repeat one passage have near fingerprints, whatever their sets; a chain goes by both kinds of links."""
    pytest.importorskip("skyfront.llm")
    import corpus_pipeline as P
    from skyfront.llm import common, near_copies, simhash

    words = [f"w{i * i}" for i in range(200)]
    passage, tail = " ".join(words[:13]), " ".join(words[50:100])
    many = " ".join([passage] * 40)
    texts = [many, f"{many} {tail}", f"{passage} {tail}", " ".join(words[100:160])]
    df = common.cut(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(2))
    by_print = {r["doc_id"]: r["component_id"] for r in simhash.near_duplicates(df).collect()}
    by_set = {r["doc_id"]: r["component_id"] for r in near_copies.near_copies(df).collect()}
    assert by_print == {0: 0, 1: 0, 2: 2, 3: 3} and by_set == {0: 0, 1: 1, 2: 1, 3: 3}
    stage = dict(P.STAGES)["near_dedup"]
    assert sorted(r["doc_id"] for r in stage(spark, df, SF).collect()) == [0, 3]
    assert stage(spark, df.limit(0), SF).count() == 0


@pytest.mark.parametrize("d", [1, 2, 3, 5])
def test_frontiers_of_boxes_from_buckets_are_those_of_all_rows_and_look_at_fewer(d, monkeypatch):
    import numpy as np

    from skyfront import experiments as X

    rng, looked, plain = np.random.default_rng(d), [], X.grouped_frontier
    for top in (4, 1 << 40):
        for places in (1, 7):
            place, x = rng.integers(0, places, 6000), rng.integers(0, top, (6000, d)).astype(float)
            order = np.lexsort([*x.T[::-1], place])
            place, x = place[order], x[order]
            held = X._Buckets(place, x)
            for _ in range(12):
                lo, hi = np.sort(rng.integers(0, top, (2, d)), axis=0).astype(float)
                inside = np.flatnonzero(((x >= lo) & (x <= hi)).all(axis=1))
                want = inside[plain(place[inside], x[inside])] if len(inside) else inside
                monkeypatch.setattr(X, "grouped_frontier", lambda p, y: looked.append(len(p)) or plain(p, y))
                got = held.frontiers(lo, hi)
                monkeypatch.setattr(X, "grouped_frontier", plain)
                assert sorted(got.tolist()) == sorted(want.tolist()) and (np.diff(place[got]) >= 0).all()
            looked.clear()
            whole = held.frontiers(np.full(d, -1.0), np.full(d, 2.0**41))
            assert len(whole) == len(plain(place, x))
    if d == 2:
        looked.clear()
        monkeypatch.setattr(X, "grouped_frontier", lambda p, y: looked.append(len(p)) or plain(p, y))
        held.frontiers(np.zeros(d), np.full(d, 2.0**41))
        assert looked[0] < 0.5 * 6000


def test_linking_fingerprints_holds_little_in_a_worker():
    pytest.importorskip("skyfront.llm")
    import tracemalloc

    import numpy as np
    import pyarrow as pa

    from skyfront.llm import simhash

    rng = np.random.default_rng(3)
    near = np.unique(rng.integers(0, 1 << 62, 1) ^ (1 << rng.integers(0, 62, 4000)) ^ (1 << rng.integers(0, 62, 4000)))  # each within four bits of all
    many = [pa.RecordBatch.from_arrays([pa.array(rng.integers(0, 1 << 62, 8192))], ["fp"])]
    tracemalloc.start()
    keys = sum(b.num_rows for b in simhash._keys(iter(many)))
    a, b = simhash.links_within(np.zeros(len(near), np.int64), near)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert keys > 18 * 8192 and len(a) == len(near) - 1 and set(b) == {near[0]}
    assert peak < 30e6


def test_the_values_of_derived_tuples_are_not_worked_out_for_a_filter_on_nulls(spark, tmp_path):
    from skyfront import experiments as X

    spark.sql("SELECT * FROM VALUES (1L), (2L), (null), (7L) AS t(o_orderkey)").coalesce(1).write.parquet(str(tmp_path / "orders.parquet"))
    b = X.setting(spark, str(tmp_path), "anticorrelated", 5, 16, queries=1)[0]
    plan = b.df._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("isnotnull") == plan.count("isnotnull(o_orderkey") == 1
    plain = X.workload.derive(X.workload.load(spark, str(tmp_path), "orders"), "anticorrelated", 5).where("k IS NOT NULL")
    assert sorted(b.df.select(plain.columns).collect()) == sorted(plain.collect()) and b.df.count() == 3


@pytest.mark.parametrize("d", [3, 4])
def test_few_tuples_of_a_box_are_compared_as_others_have_witnesses(d, monkeypatch):
    import numpy as np

    from skyfront import experiments as X

    rng, looked = np.random.default_rng(d), []
    x = rng.random((20_000, d))
    x = x[np.lexsort(x.T[::-1])]
    held, plain = X._Buckets(np.zeros(len(x), np.int64), x), X.sorted_frontiers
    monkeypatch.setattr(X, "sorted_frontiers", lambda g, r: looked.append(len(r)) or plain(g, r))
    for lo in (0.0, 0.1, 0.3):
        lo, hi = np.full(d, lo), np.full(d, 0.9)
        inside = np.flatnonzero(((x >= lo) & (x <= hi)).all(axis=1))
        want = inside[X.frontier(list(x[inside].T))]
        assert sorted(held.frontiers(lo, hi).tolist()) == want.tolist()
        assert looked[-1] < 0.35 * len(inside)


def test_a_place_that_a_task_can_hold_comes_out_as_one_frontier(spark):
    import numpy as np
    from pyspark.sql import functions as F

    from skyfront import experiments as X
    from skyfront.operators.measures import merged

    b, z, boxes = X.setting(spark, SF, "anticorrelated", 3, 27, queries=12)
    rows = z.with_zone(b)
    x = np.array([[*r] for r in rows.select("__zone", "__d0", "__d1", "__d2").collect()], float)
    size = dict(zip(*np.unique(x[:, 0], return_counts=True)))
    got, hold, name = {}, 100, "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(name)
    spark.conf.set(name, "40")
    try:
        for q, p, data in X.cell_frontiers(X.Bound(rows, b.prefs, b.kinds, b.payload), boxes, F.col("__zone"), 1, hold).collect():
            got.setdefault((q, p), []).append(np.frombuffer(bytes(data)).reshape(-1, 3))
    finally:
        spark.conf.set(name, before)
    assert any(len(v) > 1 for v in got.values()) and all(len(v) == 1 for (_, p), v in got.items() if size[p] <= hold)
    for i, _, lo, hi in boxes:
        for p in size:
            inside = x[(x[:, 0] == p) & ((x[:, 1:] >= lo) & (x[:, 1:] <= hi)).all(axis=1), 1:]
            want = inside[X.frontier(list(inside.T))] if len(inside) else inside
            mine = merged(got[i, p]) if (i, p) in got else inside[:0]
            assert sorted(map(tuple, mine)) == sorted(map(tuple, want))


def test_a_replay_compares_near_tuples_only_and_still_counts_what_is_not_final(monkeypatch):
    import numpy as np

    from skyfront.operators import measures as K
    from skyfront.plans.space import GridZones

    rng, z = np.random.default_rng(4), GridZones([0] * 3, [1] * 3, 4)
    x = rng.random((4000, 3))
    where, compared, plain = z.assign(x), [], K.dominated_by
    sets = {int(p): K._front(x[where == p]) for p in np.unique(where)}
    want = K.replay_ordered({p: x[where == p] for p in sets}, [0.3] * 3, [0.9] * 3, z)
    assert sorted(map(tuple, K._front(x[((x >= 0.3) & (x <= 0.9)).all(axis=1)]))) == sorted(map(tuple, want[1]))
    monkeypatch.setattr(K, "dominated_by", lambda a, s: compared.append(len(s)) or plain(a, s))
    inner = {p: y[((y >= 0.3) & (y <= 0.9)).all(axis=1)] for p, y in {p: x[where == p] for p in sets}.items()}
    got = K.replay_ordered({p: K._front(y) for p, y in inner.items()}, [0.3] * 3, [0.9] * 3, z, reduced=True)
    assert got[0] == want[0] and compared and min(compared) < len(want[1])
    monkeypatch.setattr(K.Recursion, "upstream", lambda self, path: np.empty(0, np.int64))  # as if messages brought nothing
    two = {0: np.array([[0.1, 0.1]]), 1: np.array([[0.6, 0.2]])}
    events, _ = K.replay_ordered(two, (0, 0), (1, 1), GridZones([0, 0], [1, 1], 2), prune=False, reduced=True)
    assert max(e[7] for e in events) == 1 and all(e[7] <= e[6] for e in events)
