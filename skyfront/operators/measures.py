"""Ledgers of what an evaluation sends, and the measures taken from them.

A ledger row is one logical event: query_id, method, seq, wave, event, from_zone, to_zone, region_path,
code, tuples, not_final. Messages between equal zones weigh nothing, control messages neither. The set that
a completion carries to the parent (``rebound``) is traffic when the two zones differ.
"""

from __future__ import annotations

import uuid

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.region import Recursion, ZoneOrder, corner_dominated
from ..plans.space import GridZones, Zones
from .local import dominated_by, frontier, ranked, sfs
from .methods import build_tree, depths

LEDGER = "query_id long, method string, seq long, wave int, event string, from_zone long, to_zone long, region_path string, code string, tuples long, not_final long, bytes long"


def _front(x: np.ndarray) -> np.ndarray:
    return x[frontier(list(x.T))] if len(x) else x


def _among(x: np.ndarray, result: np.ndarray) -> np.ndarray:
    """Which rows of ``x`` are among those of ``result``."""
    if not len(x) or not len(result):
        return np.zeros(len(x), bool)
    whole = lambda v: (np.ascontiguousarray(v, np.float64) + 0.0).view(f"V{8 * v.shape[1]}").ravel()
    return np.isin(whole(x), whole(result))


def _same(x: np.ndarray, result: np.ndarray) -> int:
    """How many rows of ``x`` are not among those of ``result``."""
    return int((~_among(x, result)).sum())


def _no_worse(r: np.ndarray, top: np.ndarray) -> np.ndarray:
    """Which rows of ``r`` are nowhere more than ``top``."""
    ok = r[:, 0] <= top[0]
    for j in range(1, r.shape[1]):
        ok &= r[:, j] <= top[j]
    return ok


def merged(parts: list[np.ndarray]) -> np.ndarray:
    """The frontier of several frontiers: a row of one can be dominated by rows of others only."""
    edge = np.cumsum([0, *map(len, parts)])
    x = np.concatenate(parts)
    r, out = ranked(list(x.T)), np.zeros(len(x), bool)
    for a, e in zip(edge[:-1], edge[1:]):
        for c, f in zip(edge[:-1], edge[1:]):
            if a != c and e > a and f > c:
                mine = a + np.flatnonzero(~out[a:e])
                out[mine] = _beaten_near(r[mine], r[c:f])
    return x[~out]


def _beaten_near(r: np.ndarray, s: np.ndarray) -> np.ndarray:
    """Which rows of ``r`` some row of ``s`` dominates; only rows of ``s`` below the greatest of ``r`` are compared, with rows above the least of these."""
    out = np.zeros(len(r), bool)
    if len(r) and len(s):
        s = s[_no_worse(s, r.max(axis=0))]
        if len(s):
            some = np.flatnonzero(_no_worse(-r, -s.min(axis=0)))
            out[some] = dominated_by(r[some], s)
    return out


def replay_ordered(points: dict[int, np.ndarray], lo, hi, zones: Zones, mode: str = "waves", prune: bool = True, shared: bool = False, reduced: bool = False) -> tuple[list[tuple], np.ndarray]:
    """Events of one query from each zone's own frontier inside the box, and the result. ``reduced``: the points are frontiers already.

    A region's local evaluation needs no more than these: what a zone's own tuple dominates, some
    tuple of the same or an earlier region dominates.
    """
    run = ZoneOrder(lo, hi, zones, prune) if mode == "zone_order" else Recursion(lo, hi, zones, prune, shared)
    rows, wave, seen = [], 0, 0
    # ranks over all zones stand for the values wherever tuples are compared; ``which`` tells the places of the run's points in them
    first = dict(zip(points, np.cumsum([0, *map(len, points.values())])))
    r = ranked(list(np.concatenate(list(points.values())).T)) if any(map(len, points.values())) else np.empty((0, len(lo)), np.int64)
    which, beaten = np.empty(0, np.int64), np.empty(0, bool)
    while todo := run.ready():
        wave += 1
        known, found = r[which], []
        for path, region, zone in todo:
            x = points.get(zone)
            if x is None or not len(x):
                found.append((np.empty((0, len(lo))), np.empty(0, np.int64), None))
                continue
            at = np.flatnonzero(run.cell(region, zone).holds(x))
            mine = r[first[zone] + at]
            if not reduced:
                own = sfs(mine)
                at, mine = at[own], mine[own]
            up = None if mode == "zone_order" or shared else run.upstream(path)
            open_ = at[~_beaten_near(mine, known if up is None else known[up])]
            found.append((x[open_], first[zone] + open_, up))
        for (path, _, _), (x, new, up) in zip(todo, found):
            run.report(path, x)
            # upstream ones do not dominate it; others may, and it them
            other = np.ones(len(which), bool)
            other[np.arange(len(known)) if up is None else up] = False
            late = _beaten_near(r[new], r[which[other]])
            beaten |= _beaten_near(r[which], r[new])
            which, beaten = np.concatenate([which, new]), np.concatenate([beaten, late])
        rows += [(wave, *e[:6], 0) for e in run.events[seen:]]
        seen = len(run.events)
    rows += [(wave, *e[:6], 0) for e in run.events[seen:]]  # what the last look for ready regions has completed
    mask = int.from_bytes(np.packbits(beaten, bitorder="little").tobytes(), "little")
    rows = [(*row[:7], (e[6] & mask).bit_count() if e[0] in ("query", "rebound") else 0) for row, e in zip(rows, run.events)]
    return rows, run.points


def replay_treecast(points: dict[int, np.ndarray], lo, hi, zones: Zones, rule: str = "axis", root: int | None = None, reduced: bool = False) -> tuple[list[tuple], np.ndarray]:
    """Every zone in the box evaluates; each sends its subtree's frontier to its parent. ``reduced``: the points are frontiers already."""
    ids, d = zones.overlap(lo, hi), len(lo)
    top = zones.find(lo) if root is None else root
    parents = build_tree(zones, ids, top, rule)
    deep = depths(parents, top)
    first = (lambda x: x) if reduced else _front
    sets = {z: first(points.get(z, np.empty((0, d)))) for z in {*ids, top}}
    rows, sent = [(1, "local", z, z, "", "", len(sets[z]), 0) for z in ids], []
    for z in sorted(parents, key=lambda y: (-deep[y], y)):
        sent.append((1 + deep[z], "up", z, parents[z], "", "", sets[z]))
        if len(sets[z]):
            sets[parents[z]] = _front(np.concatenate([sets[parents[z]], sets[z]])) if len(sets[parents[z]]) else sets[z]
    result = sets[top]
    return rows + [(*e[:6], len(e[6]), _same(e[6], result)) for e in sent], result


def replay_flat(points: dict[int, np.ndarray], workers: int, fan_in: int | None = None, reduced: bool = False) -> tuple[list[tuple], np.ndarray]:
    """Every worker evaluates; frontiers go to the centre (worker -1), or up levels of ``fan_in``. ``reduced``: the points are frontiers already."""
    d = next((x.shape[1] for x in points.values()), 1)
    first, none = (lambda x: x) if reduced else _front, np.empty((0, d))
    sets = {w: first(points.get(w, none)) for w in range(workers)}
    rows, sent, level = [(1, "local", w, w, "", "", len(x), 0) for w, x in sets.items()], [], 2
    while fan_in and len(sets) > fan_in:
        up: dict[int, list[np.ndarray]] = {}
        for w, x in sets.items():
            sent.append((level, "up", w * (w % fan_in > 0) or -2, w // fan_in, "", "", x if w % fan_in else x[:0]))
            up.setdefault(w // fan_in, []).append(x)
        sets, level = {w: _front(np.concatenate(x)) for w, x in up.items()}, level + 1
    sent += [(level, "up", w, -1, "", "", x) for w, x in sets.items()]
    result = _front(np.concatenate(list(sets.values())))
    sizes = np.array([len(e[6]) for e in sent])
    every = np.concatenate([e[6] for e in sent]) if len(sent) else result
    ends = np.concatenate([[0], np.cumsum(~_among(every, result))])[np.concatenate([[0], np.cumsum(sizes)])]
    return rows + [(*e[:6], int(n), int(b - a)) for e, n, a, b in zip(sent, sizes, ends, ends[1:])], result


def call_lower_bound(result: np.ndarray, lo, hi, zones: Zones) -> list[int]:
    """Zones meeting the box whose low corner, clipped by it, no result tuple dominates: all of them must be asked."""
    out = []
    for z in zones.overlap(lo, hi):
        corner = [max(a, b) for a, b in zip(zones.zones[z].lo, lo)]
        if not corner_dominated(result, corner):
            out.append(z)
    return out


# -- measures over ledgers ----------------------------------------------------------------------------------------



def _message() -> Column:
    return F.col("event").isin("query", "rebound", "up")


def visited_share(ledger: DataFrame, n: int) -> DataFrame:
    """Per query and method the share of zones that ran a local evaluation."""
    return ledger.groupBy("query_id", "method").agg((F.count_distinct(F.when(F.col("event") == "local", F.col("from_zone"))) / n).alias("share"))


def visited_cdf(shares: DataFrame) -> DataFrame:
    """share visited against share of queries that visit no more."""
    w = Window.partitionBy("method").orderBy("share")
    return shares.select("method", "share", F.cume_dist().over(w).alias("queries")).distinct()


def zone_distance(zones: Zones) -> Column:
    """Faces to cross from from_zone to to_zone; 1 to a worker that holds no zone (a centre)."""
    a, b = F.col("from_zone"), F.col("to_zone")
    if isinstance(zones, GridZones):
        out = F.lit(0)
        for k in zones.strides:
            at = lambda z, k=k: F.floor(z / F.lit(k)) % F.lit(zones.g)
            out = out + F.abs(at(a) - at(b))
        return F.when((a < 0) | (b < 0), 1).otherwise(out).cast("long")
    if len(zones) > 2000:
        raise ValueError("distances between zones of this kind are looked up for 2,000 of them at most")
    near, rows = zones.neighbours(), []
    for z in near:
        far, todo = {z: 0}, [z]
        for y in todo:  # grows on the way
            for v in near[y]:
                if v not in far:
                    far[v] = far[y] + 1
                    todo.append(v)
        rows.append(F.array(*[F.lit(far.get(k, 1)) for k in range(len(zones))]))
    return F.when((a < 0) | (b < 0), 1).otherwise(F.get(F.get(F.array(*rows), a.cast("int")), b.cast("int"))).cast("long")


def tuples_sent(ledger: DataFrame, count_rebound: bool = True, overlay: Zones | None = None) -> DataFrame:
    """Tuples sent per query and method. A message counts once, or with ``overlay`` once for each face between its two zones."""
    events: Column = _message() if count_rebound else F.col("event").isin("query", "up")
    weight = F.col("tuples") if overlay is None else F.col("tuples") * zone_distance(overlay)
    return ledger.groupBy("query_id", "method").agg(F.coalesce(F.sum(F.when(events, weight)), F.lit(0)).alias("sent"))


def tuples_per_worker(ledger: DataFrame, n: int) -> DataFrame:
    """Tuples sent per query and worker, in the mean over queries."""
    return tuples_sent(ledger).groupBy("method").agg((F.avg("sent") / n).alias("per_worker"))


def non_final_sent(ledger: DataFrame) -> DataFrame:
    return ledger.groupBy("method").agg(F.sum(F.when(_message(), F.col("not_final")).otherwise(0)).alias("not_final"))


def local_calls(ledger: DataFrame) -> DataFrame:
    calls = ledger.where(F.col("event") == "local")
    return calls.groupBy("query_id", "method").agg(F.count("*").alias("calls"), F.count_distinct("from_zone").alias("zones"))


def zone_load(ledger: DataFrame) -> DataFrame:
    """Local evaluations by zone over all queries."""
    return ledger.where(F.col("event") == "local").groupBy("method", F.col("from_zone").alias("zone_id")).agg(F.count("*").alias("load"))


def load_hist(load: DataFrame, n: int, width: float = 0.0005) -> DataFrame:
    """Share of zones by bins of their share of all calls; zones without a call are in bin 0."""
    total = Window.partitionBy("method")
    share = load.withColumn("share", F.col("load") / F.sum("load").over(total))
    bins = share.groupBy("method", F.floor(F.col("share") / width).cast("int").alias("bin")).agg(F.count("*").alias("zones"))
    idle = share.groupBy("method").agg((F.lit(n) - F.count("*")).alias("zones")).withColumn("bin", F.lit(0))
    return bins.unionByName(idle).groupBy("method", "bin").agg((F.sum("zones") / n).alias("zones"))


def overload(load: DataFrame, n: int) -> DataFrame:
    """Load share times the number of zones: 1 is an even share."""
    return load.withColumn("overload", F.col("load") / F.sum("load").over(Window.partitionBy("method")) * n)


def load_heat(load: DataFrame, zones: Zones) -> DataFrame:
    """Zone boxes with their load, for a map."""
    return zones.catalogue(load.sparkSession).join(load, "zone_id", "left").fillna(0, ["load"])


def emission_curve(times: list[tuple[str, int, float]], spark) -> DataFrame:
    """(method, results, seconds) per step as the time of each result: rank, seconds."""
    rows, count = [], {}
    for method, k, s in times:
        for _ in range(k):
            count[method] = count.get(method, 0) + 1
            rows.append((method, count[method], s))
    return spark.createDataFrame(rows, "method string, rank int, seconds double")


def mean_delay(curve: DataFrame) -> DataFrame:
    return curve.groupBy("method").agg(F.avg("seconds").alias("mean_delay"), F.coalesce(F.stddev("seconds"), F.lit(0.0)).alias("sd"), F.min("seconds").alias("first"), F.max("seconds").alias("last"))


def progress_curve(ledger: DataFrame) -> DataFrame:
    """By wave, the share of results out and of local evaluations done."""
    w = Window.partitionBy("query_id", "method").orderBy("wave").rangeBetween(Window.unboundedPreceding, 0)
    whole = Window.partitionBy("query_id", "method")
    by = ledger.where(F.col("event") == "local").groupBy("query_id", "method", "wave").agg(F.sum("tuples").alias("r"), F.count("*").alias("z"))
    return by.select("query_id", "method", "wave", F.try_divide(F.sum("r").over(w), F.sum("r").over(whole)).alias("results"), (F.sum("z").over(w) / F.sum("z").over(whole)).alias("zones"))


class PhysicalCost:
    """What Spark did inside a ``with``: jobs, stages, tasks, bytes read and shuffled."""

    def __init__(self, spark):
        self.sc = spark.sparkContext
        self.group = f"cost-{uuid.uuid4().hex}"

    def __enter__(self) -> PhysicalCost:
        self.sc.setJobGroup(self.group, self.group)
        return self

    def __exit__(self, *error) -> None:
        self.sc._jsc.sc().clearJobGroup()
        tracker, store = self.sc.statusTracker(), self.sc._jsc.sc().statusStore()
        self.jobs = self.stages = self.tasks = self.shuffled = self.read = 0
        for job in tracker.getJobIdsForGroup(self.group):
            self.jobs += 1
            for stage in tracker.getJobInfo(job).stageIds:
                info = tracker.getStageInfo(stage)
                if info is None or not info.numCompletedTasks:  # skipped: what it makes was there
                    continue
                data = store.lastStageAttempt(stage)
                self.stages, self.tasks = self.stages + 1, self.tasks + info.numCompletedTasks
                self.shuffled, self.read = self.shuffled + data.shuffleWriteBytes(), self.read + data.inputBytes()


def replica_cost(events: DataFrame) -> DataFrame:
    """Probes, copies, tuples copied and forwards from a replication ledger."""
    return events.groupBy("event").agg(F.sum("times").alias("n"), F.sum("tuples").alias("tuples"))
