"""Registered queries against their SQL on the smallest tables, and the engine without the training-data operators."""

import inspect
import subprocess
import sys
from pathlib import Path

import duckdb
import pytest

from skyfront import experiments, registry
from skyfront import queries_experiments as E
from skyfront.sources.workload import TABLES

SF = "/root/testdata/sf0.001"
REPO = Path(__file__).resolve().parents[1]
SOME = ["sky_bruteforce_part", "sky_udtf", "sky_frontier_udaf", "flat_tree_n5", "treecast_d1", "zone_order_n6", "bulk_d2", "ordered_box_border", "plan_waves", "visited_ordered_grid", "visited_cdf_grid", "zones_overlap_box", "layers_3", "bulk_blocks_n7", "zone_order_ind_d3", "treecast_bfs", "sent_treecast", "non_final_ordered", "e2_visited_cdf", "load_hist_before", "replica_run", "compare_methods", "io_sink_steps", "io_split_zone", "st_zoned_feed", "st_frontier_sliding", "st_frontier_window", "skyband_k2", "op_join_asof", "op_cube", "op_arrays", "fn_zone_of", "io_zoned_roundtrip", "st_session", "st_stream_stream", "st_running_frontier", "st_frontier_window_batch"]


def plain(rows, names):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return sorted(tuple(repr(round(r[i], 6)) if isinstance(r[i], float) else str(r[i]) for i in order) for r in rows)


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", SOME)
def test_query_equals_its_sql(spark, con, name):
    df = registry.queries()[name](spark, SF)
    want = con.execute(registry.oracle_sql()[name])
    names = [x[0] for x in want.description]
    assert sorted(df.columns) == sorted(names)
    assert plain(df.collect(), df.columns) == plain(want.fetchall(), names)


def test_every_oracle_has_a_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())


def test_experiments_have_the_surveyed_sizes():
    """1,000 queries, two to five dimensions, up to 10,000 zones, both families, ten boxes at each of five shares."""
    assert E.QUERIES == 1000 and E.DIMS == (2, 3, 4, 5) and set(E.FAMILIES) == {"independent", "anticorrelated"}
    assert E.E2_ZONES == E.LOAD_ZONES == 1024 and max(E.E3_ZONES) == 4096 and E.E5_ZONES == (100, 484, 1024, 10_000)
    asked = inspect.signature(experiments.delay_by_share).parameters
    assert asked["shares"].default == (0.2, 0.4, 0.6, 0.8, 1.0) and asked["per_share"].default == 10 and asked["d"].default == 3


def test_window_frontiers_of_a_stream_are_those_of_the_batch(spark):
    batch = {tuple(r) for r in registry.queries()["st_frontier_window_batch"](spark, SF).collect()}
    stream = {tuple(r) for r in registry.queries()["st_frontier_window"](spark, SF).collect()}
    assert stream and stream <= batch  # windows still open at the end of the stream are not out yet


def test_imports_without_the_training_data_operators(tmp_path):
    for x in ("skyfront", "__spark_entry__.py"):
        (tmp_path / x).symlink_to(REPO / x) if x.endswith(".py") else None
    import shutil

    shutil.copytree(REPO / "skyfront", tmp_path / "skyfront", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    code = "import __spark_entry__ as e; q = e.queries(); assert 'ordered_n3' in q and not any(n.startswith('op1_') for n in q); print(len(q))"
    (tmp_path / "__spark_entry__.py").unlink()
    shutil.copy(REPO / "__spark_entry__.py", tmp_path)
    out = subprocess.run([sys.executable, "-c", code], cwd=tmp_path, capture_output=True, text=True, timeout=120, check=False)
    assert out.returncode == 0, out.stderr
