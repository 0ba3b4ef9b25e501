"""Splits, codes, orders and the recursion, on worked layouts."""

import itertools

import numpy as np
import pytest

from skyfront.operators import measures as K
from skyfront.operators.local import KERNELS, dominated_by, frontier, ranked
from skyfront.plans import region as R
from skyfront.plans.space import GridZones, HalvingZones, ListZones, QuantileZones
from skyfront.queries_skyline import WORKED, WORKED_BOX

INF = float("inf")


def brute(x):
    return x[[not any((y <= p).all() and (y < p).any() for y in x) for p in x]] if len(x) else x


def rows(x):
    return sorted(map(tuple, np.asarray(x).tolist()))


@pytest.mark.parametrize(("top", "parts"), [((0.5, 0.5), 4), ((0.5, 2.0), 2), ((2.0, 0.5), 2), ((2.0, 2.0), 1)])
def test_split_counts(top, parts):
    assert len(R.split_region(R.box_region((0.3, 0.3), (0.9, 0.9)), top)) == parts


def test_dependencies_of_four_parts():
    r = R.split_region(R.box_region((0.3, 0.3), (0.9, 0.9)), (0.5, 0.5))
    by = {x.code: x for x in r}
    pairs = {(a, b) for a in by for b in by if a != b and R.depends_on(by[a], by[b])}
    assert pairs == {("01", "00"), ("10", "00"), ("11", "00"), ("11", "01"), ("11", "10")}


def test_closed_parts_would_depend_on_each_other():
    a = R.Region((0.0, 0.5), (0.5, 1.0), (True, True))
    b = R.Region((0.5, 0.0), (1.0, 0.5), (True, True))
    assert R.depends_on(b, a) and R.depends_on(a, b)


def test_successor_of_the_lower_right_part():
    box = R.box_region((0.3, 0.3), (0.9, 0.9))
    r = next(x for x in R.split_region(box, (0.5, 0.5)) if x.code == "10")
    (s,) = R.successors(r, (0.5, 0.5))
    assert (s.code, s.lo, s.hi) == ("11", (0.5, 0.5), (0.9, 0.9))
    assert [p.code for p in R.predecessors(r, (0.5, 0.5))] == ["00"]


def test_three_splits_of_the_worked_box():
    assert sum(bool(parts) for _, _, parts in R.expand(WORKED_BOX, WORKED)) == 3


@pytest.mark.parametrize("mask", [m for d in range(1, 6) for m in itertools.product("x*", repeat=d)][:62])
def test_chains_are_dependence(mask):
    codes = ["".join(c) for c in itertools.product(*["01" if m == "x" else "*" for m in mask])]
    if len(codes) > 16:
        codes = codes[::2] + codes[1::2]
    for a, b in itertools.product(codes, codes):
        if a != b:
            assert R.chain_exists(a, b, codes) == R.code_depends(a, b)


def test_half_open_parts_are_partially_ordered():
    parts = R.split_region(R.box_region((0,) * 3, (1,) * 3), (0.5,) * 3)
    for a, b in itertools.permutations(parts, 2):
        assert not (R.depends_on(a, b) and R.depends_on(b, a))
        for c in parts:
            if R.depends_on(a, b) and R.depends_on(b, c):
                assert R.depends_on(a, c)


def test_equal_corner_is_not_dominated():
    assert not R.corner_dominated(np.array([[1.0, 1.0]]), (1.0, 1.0))
    assert R.corner_dominated(np.array([[1.0, 0.5]]), (1.0, 1.0))
    big = np.array([[2.0**60, 0.0]])
    assert not R.corner_dominated(big, (2.0**60, 1.0))  # the double may hide a larger whole number


def test_dominated_regions_run_nothing():
    z = GridZones([0, 0], [1, 1], 2)
    events, result = K.replay_ordered({0: np.array([[0.1, 0.1]])}, (0, 0), (1, 1), z)
    assert rows(result) == [(0.1, 0.1)]
    assert [e[1] for e in events if e[4] == "11"].count("skip") == 1
    assert {e[2] for e in events if e[1] == "local"} == {0, 1, 2}


def test_side_parts_share_a_wave():
    run = R.Recursion((0, 0), (1, 1), GridZones([0, 0], [1, 1], 2))
    waves = []
    while todo := run.ready():
        waves.append(sorted(r.code for _, r, _ in todo))
        for p, _, _ in todo:
            run.report(p, np.empty((0, 2)))
    assert waves == [[""], ["01", "10"], ["11"]] and run.done


def test_tuple_on_the_border_of_zone_and_box():
    z = GridZones([0, 0], [1, 1], 2)
    x = np.array([[0.5, 0.1], [0.6, 0.05]])
    sets = {}
    for p in x:
        sets.setdefault(z.find(p), []).append(p)
    _, got = K.replay_ordered({k: np.array(v) for k, v in sets.items()}, (0.3, 0.0), (0.5, 1.0), z)
    assert rows(got) == [(0.5, 0.1)]


MAPS = {
    "grid": lambda x, d, rng: GridZones([0] * d, [1] * d, 3),
    "halving": lambda x, d, rng: HalvingZones([0] * d, [1] * d, 20, int(rng.integers(99))),
    "quantile": lambda x, d, rng: QuantileZones(x, 12),
}


@pytest.mark.parametrize("kind", MAPS)
@pytest.mark.parametrize("d", [1, 2, 3])
@pytest.mark.parametrize("mode", ["waves", "shared", "zone_order", "treecast"])
def test_methods_equal_brute_force(kind, d, mode):
    rng = np.random.default_rng(len(kind) * 10 + d)
    for trial in range(6):
        x = rng.random((150, d)) if trial % 2 else rng.integers(0, 8, (150, d)) / 8
        zones = MAPS[kind](x, d, rng)
        a, b = rng.random(d), rng.random(d)
        lo, hi = (np.minimum(a, b), np.maximum(a, b)) if trial % 3 else (np.zeros(d), np.ones(d))
        if trial == 2:
            lo, hi = np.round(lo * 4) / 4, np.round(hi * 4) / 4
        inside = x[((x >= lo) & (x <= hi)).all(axis=1)]
        where = zones.assign(inside)
        sets = {int(z): inside[where == z] for z in np.unique(where)}
        sets = {z: v[frontier(list(v.T))] for z, v in sets.items()}
        want = brute(inside)
        if mode == "treecast":
            events, got = K.replay_treecast(sets, lo, hi, zones, rule="axis" if kind == "grid" else "bfs")
        else:
            events, got = K.replay_ordered(sets, lo, hi, zones, "zone_order" if mode == "zone_order" else "waves", shared=mode == "shared")
            assert all(e[7] == 0 for e in events)  # nothing but final tuples travels
            asked = {e[2] for e in events if e[1] == "local"}
            assert asked == set(K.call_lower_bound(want, lo, hi, zones))
            if kind == "grid" or mode == "zone_order":
                assert len([e for e in events if e[1] == "local"]) == len(asked)
        assert rows(got) == rows(want)


def test_a_cut_zone_is_asked_twice():
    z = ListZones([((-INF, -INF), (0.25, 0.5)), ((0.25, -INF), (0.5, 0.5)), ((-INF, 0.5), (0.5, INF)), ((0.5, -INF), (INF, 0.5)), ((0.5, 0.5), (INF, INF))])
    events, _ = K.replay_ordered({}, (0, 0), (1, 1), z)
    calls = [e[2] for e in events if e[1] == "local"]
    assert calls.count(2) == 2 and len(set(calls)) == 5


def test_root_does_not_matter():
    rng = np.random.default_rng(5)
    x, z = rng.random((200, 2)), GridZones([0, 0], [1, 1], 4)
    where = z.assign(x)
    sets = {int(k): x[where == k] for k in np.unique(where)}
    got = [rows(K.replay_treecast(sets, (0, 0), (1, 1), z, "axis", root)[1]) for root in (0, 5, 15)]
    assert got[0] == got[1] == got[2] == rows(brute(x))


def test_flat_levels_agree_and_send_non_final():
    rng = np.random.default_rng(6)
    x = rng.random((400, 2))
    sets = {k: x[k::10] for k in range(10)}
    e1, a = K.replay_flat(sets, 10)
    e2, b = K.replay_flat(sets, 10, 3)
    assert rows(a) == rows(b) == rows(brute(x))
    assert sum(e[7] for e in e1) > 0


@pytest.mark.parametrize("kernel", KERNELS)
@pytest.mark.parametrize("d", [1, 2, 3, 5])
def test_kernels(kernel, d):
    if kernel == "two_dim" and d != 2:
        pytest.skip("two dimensions only")
    rng = np.random.default_rng(d)
    for x in (rng.random((300, d)), rng.integers(0, 4, (300, d)), np.zeros((5, d)), np.empty((0, d)), rng.random((1, d)) - 5):
        r = ranked(list(np.asarray(x).T))
        assert rows(x[KERNELS[kernel](r)]) == rows(brute(np.asarray(x)))


def test_kernel_keeps_large_whole_numbers_and_zeros_apart():
    big = 2**60
    assert len(frontier([np.array([big, big + 1]), np.array([1, 0])])) == 2
    assert len(frontier([np.array([0.0, -0.0]), np.array([1.0, 1.0])])) == 2
    assert frontier([np.array([1.0, 2.0])], known=[np.array([1.0])]).tolist() == [0]
    assert dominated_by(np.array([[1]]), np.empty((0, 1), int)).tolist() == [False]


def test_zone_split_adds_one():
    z = HalvingZones([0, 0], [1, 1], 8)
    k = next(i for i, y in enumerate(z.zones) if all(np.isfinite(y.lo)) and all(np.isfinite(y.hi)) or True)
    before = len(z)
    z.split(k, 0, 0.05)
    assert len(z) == before + 1
    x = np.random.default_rng(1).random((100, 2))
    assert z.assign(x).tolist() == [z.find(p) for p in x]
