"""The experiments: many queries replayed from few jobs, and timed runs of single queries."""

from __future__ import annotations

import time
from collections import OrderedDict
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.prefs import Bound, bind, d_cols
from .operators import measures
from .operators.local import frontier, sorted_frontier
from .operators.methods import flat, make_zones, skyline, steps, treecast
from .operators.replicate import Balancer, balance, serve, with_replicas
from .plans.space import Bounds, GridZones, Zones
from .runtime import cut, ship
from .sources import workload

Box = tuple[int, float, np.ndarray, np.ndarray]


def scaled(boxes: list[Box], b: Bounds) -> list[Box]:
    """Boxes in fractions of the space as boxes of working values."""
    lo, hi = np.array(b.lo), np.array(b.hi)
    return [(i, s, lo + x * (hi - lo), lo + y * (hi - lo)) for i, s, x, y in boxes]


def grouped_frontier(group: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Positions of each group's frontier. ``group`` ascends; in two dimensions the rows of a group ascend by x1, then x2, and one pass does all groups."""
    if not len(group):
        return group
    first = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]]))
    if x.shape[1] == 2:
        rank = np.unique(x[:, 1], return_inverse=True)[1]
        width = int(rank.max()) + 2
        number = np.cumsum(np.concatenate([[0], group[1:] != group[:-1]]))
        value = rank - number * width  # a later group lies below all earlier ones, so the running minimum starts anew
        low = np.minimum.accumulate(value)
        run = np.concatenate([[True], (group[1:] != group[:-1]) | (x[1:, 0] != x[:-1, 0])])
        start = np.maximum.accumulate(np.where(run, np.arange(len(group)), 0))  # the first row of equal x1
        before = np.where(start > 0, low[np.maximum(start - 1, 0)], width)
        return np.flatnonzero((value < before) & (value == value[start]))
    edge = np.append(first, len(group))
    return np.concatenate([a + frontier(list(x[a:e].T)) for a, e in zip(edge[:-1], edge[1:])])


def _spans(begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    """All numbers from each begin up to its end."""
    size = end - begin
    return np.repeat(begin - np.cumsum(size) + size, size) + np.arange(size.sum())


def _within(x: np.ndarray, lo, hi=None) -> np.ndarray:
    """Which columns of ``x`` (d, n) are nowhere less than ``lo``, nor more than ``hi``."""
    ok = x[0] >= lo[0]
    for j in range(1, len(x)):
        ok &= x[j] >= lo[j]
    for j in range(len(x) if hi is not None else 0):
        ok &= x[j] <= hi[j]
    return ok


class _Buckets:
    """Tuples of places, cut into small buckets of near ones place by place, for the frontiers of many boxes.

    ``place`` ascends, and the tuples of a place as :func:`grouped_frontier` has them. A tuple that others of its
    bucket dominate keeps some of these, its witnesses: of each dimension the nearest, and the one of greatest sum. What no
    other dominates goes on to the next level, whose buckets hold twice as many, until hardly any are dominated there. A
    tuple of a box is out when a witness lies above the low corner: all that dominates it lies below the high one.
    In a bucket that lies above the low corner that holds of all that have witnesses, so these are not looked at.
    """

    def __init__(self, place: np.ndarray, x: np.ndarray, rows: int = 64, most: int = 1024):
        n, d = x.shape
        self.place = place
        pairs = [np.unique(c, return_inverse=True) for c in x.T]
        self.values = [v for v, _ in pairs]
        self.ranks = np.stack([i for _, i in pairs]).astype(np.int32)  # (d, n); they stand for the values in all boxes
        self.total = self.ranks.sum(axis=0, dtype=np.int64)
        number = np.cumsum(np.concatenate([[0], place[1:] != place[:-1]]))
        self.order = np.arange(n) if d == 2 else np.lexsort([self.total, number])
        self.turn = np.empty(n, np.int64)
        self.turn[self.order] = np.arange(n)
        bits, code = min(16, 60 // d), np.zeros(n, np.int64)
        shares = [r.astype(np.int64) * ((1 << bits) - 1) // max(1, len(v) - 1) for r, v in zip(self.ranks, self.values)]
        for k in range(bits - 1, -1, -1):
            for c in shares:
                code = code << 1 | (c >> k & 1)
        left, self.levels = np.lexsort([code, number]), []
        while True:
            of = number[left]
            start = np.flatnonzero(np.concatenate([[True], of[1:] != of[:-1]]))
            within = np.arange(len(left)) - np.repeat(start, np.diff(np.append(start, len(left))))
            first = np.flatnonzero(within % rows == 0)
            r = self.ranks[:, left]
            ends = np.minimum.reduceat(r, first, axis=1), np.maximum.reduceat(r, first, axis=1)
            out, witnesses = self._beaten_within(r, self.total[left], np.append(first, len(left)), rows)
            edge = np.append(0, np.cumsum(out))[np.append(first, len(left))]
            self.levels.append((*ends, edge, left[out], r[:, out], witnesses))
            if rows == most and 10 * out.sum() < len(left) or not out.any() and len(first) == len(start):  # the rest is looked at whenever its bucket meets the box
                self.levels.append((*ends, np.append(first, len(left)) - edge, left[~out], r[:, ~out], None))
                break
            left, rows = left[~out], min(2 * rows, most)

    @staticmethod
    def _beaten_within(r: np.ndarray, total: np.ndarray, edge: np.ndarray, rows: int) -> tuple[np.ndarray, list[np.ndarray]]:
        """Which columns of ``r`` others of their bucket dominate, and for these the witnesses (d, n) of each kind."""
        out, found = np.zeros(r.shape[1], bool), [[] for _ in range(len(r) + 1)]
        step = max(1, (1 << 21) // rows**2)
        for k in range(0, len(edge) - 1, step):
            begin, end = edge[k : k + step + 1][:-1], edge[k : k + step + 1][1:]
            at = begin[:, None] + np.arange(rows)
            real = at < end[:, None]
            at = np.where(real, at, begin[:, None])
            t = total[at]
            beats = (t[:, None, :] < t[:, :, None]) & real[:, None, :]  # [bucket, the beaten, the better]
            for c in r:
                beats &= c[at][:, None, :] <= c[at][:, :, None]
            hit = beats.any(axis=2) & real
            out[at[hit]] = True
            bucket, some = np.nonzero(hit)[0], beats[hit]
            for c, kind in zip([*r, total], found):
                best = np.where(some, c[at][bucket], -1).argmax(axis=1)
                kind.append(r[:, at[bucket, best]])
        return out, [np.concatenate(kind, axis=1) for kind in found]

    def frontiers(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Positions of each place's frontier inside the box, place by place."""
        a = [np.searchsorted(v, y, "left") for v, y in zip(self.values, lo)]
        b = [np.searchsorted(v, y, "right") - 1 for v, y in zip(self.values, hi)]
        found = []
        for low, high, edge, rows, r, witnesses in self.levels:
            look = _within(high, a)
            for c, y in zip(low, b):
                look &= c <= y
            if witnesses is not None:
                look &= ~_within(low, a)
            look = np.flatnonzero(look)
            at = _spans(edge[look], edge[look + 1])
            at = at[_within(r[:, at], a, b)]
            for w in witnesses or ():
                at = at[~_within(w[:, at], a)]
            found.append(rows[at])
        turn = np.sort(self.turn[np.concatenate(found)])
        at = self.order[turn]
        if not len(at):
            return at
        r, place = self.ranks[:, at].T, self.place[at]
        return at[grouped_frontier(place, r) if len(self.ranks) == 2 else sorted_frontiers(place, r)]


def sorted_frontiers(group: np.ndarray, r: np.ndarray) -> np.ndarray:
    """Positions of each group's frontier; ``group`` ascends, and the ranks of a group by their sums."""
    edge = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1], [True]]))
    return np.concatenate([a + sorted_frontier(r[a:e]) for a, e in zip(edge[:-1], edge[1:])])


def cell_frontiers(b: Bound, boxes: list[Box], key, parts: int | None = None, hold: int = 200_000) -> DataFrame:
    """(query_id, place, x): for each box the frontier of each place's tuples inside it, as the bytes of its doubles; a place is a zone or a worker.

    One shuffle of the tuples by place; the boxes go along, being as many as the queries asked. A task holds
    ``hold`` tuples at a time, and whole places where they are no larger. A place with more comes out as
    the frontiers of its parts, a row each: whoever reads several rows of one takes their frontier once more.
    """
    names, spark = d_cols(b.d), b.df.sparkSession
    rows = b.df.select(key.cast("long").alias("place"), *[F.col(n).cast("double") for n in names])
    ship(spark)

    def block(place: np.ndarray, x: np.ndarray) -> Iterator:
        import pyarrow as pa

        order = np.lexsort([*x.T[::-1], place])
        place, x = place[order], x[order]
        held, out, size = _Buckets(place, x), [], 0
        for i, _, lo, hi in boxes:
            at = held.frontiers(lo, hi)
            p = place[at]
            edge = np.flatnonzero(np.concatenate([[True], p[1:] != p[:-1], [True]])) if len(p) else []
            out += [(i, p[a], x[at[a:e]].tobytes()) for a, e in zip(edge[:-1], edge[1:])]
            size += x.itemsize * x.shape[1] * len(at)
            if out and (size > 4 << 20 or i == boxes[-1][0]):
                yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(zip(*out), (pa.int64(), pa.int64(), pa.binary()))], ["query_id", "place", "x"])
                out, size = [], 0

    def run(batches: Iterator) -> Iterator:
        place, x, n = [], [], 0
        for t in batches:
            place.append(t.column("place").to_numpy())
            x.append(np.stack([t.column(c).to_numpy() for c in names], axis=1))
            n += t.num_rows
            if n >= hold:
                p, y = np.concatenate(place), np.concatenate(x)
                end = int(np.searchsorted(p, p[-1])) or n  # the last place may go on
                yield from block(p[:end], y[:end])
                place, x, n = [p[end:]], [y[end:]], n - end
        if n:
            yield from block(np.concatenate(place), np.concatenate(x))

    parts = parts or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    return rows.repartition(parts, "place").sortWithinPartitions("place").mapInArrow(run, "query_id long, place long, x binary")


def replay(b: Bound, boxes: list[Box], zones: Zones, methods: tuple[str, ...] = ("ordered", "treecast", "flat"), fan_in: int | None = None) -> DataFrame:
    """The ledger of every query under every method: two jobs of frontiers, then each query is replayed in a task of its own.

    ``boxes`` are in working values. flat's random placement is a hash of the tuple over as many workers as zones.
    """
    spark = b.df.sparkSession
    ship(spark)
    n, d = len(zones), b.d
    by_id = {i: (lo, hi) for i, _, lo, hi in boxes}
    zoned = zones.with_zone(b)
    cells = cell_frontiers(Bound(zoned, b.prefs, b.kinds, b.payload), boxes, F.col("__zone")).withColumn("kind", F.lit("z"))
    if "flat" in methods:
        worker = F.pmod(F.xxhash64(*[F.col(x) for x in d_cols(d)]), F.lit(n))
        cells = cells.unionByName(cell_frontiers(b, boxes, worker).withColumn("kind", F.lit("w")))
    every = spark.createDataFrame([(i, -1, None, "q") for i in by_id], "query_id long, place long, x binary, kind string")
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    gathered = cells.unionByName(every).repartition(parts, "query_id")  # by number: the sets are small, their replays long, and few tasks would do them all

    def one(t):
        import pyarrow as pa

        q = t.column("query_id")[0].as_py()
        lo, hi = by_id[q]
        rows = list(zip(t.column("place").to_pylist(), t.column("kind").to_pylist(), t.column("x")))

        def sets(k: str) -> dict[int, np.ndarray]:
            found: dict[int, list[np.ndarray]] = {}
            for place, kind, x in rows:
                if kind == k:
                    found.setdefault(place, []).append(np.frombuffer(x.as_buffer(), np.float64).reshape(-1, d))
            return {p: x[0] if len(x) == 1 else measures.merged(x) for p, x in sorted(found.items())}

        out, z = [], sets("z")
        for m in methods:
            if m == "flat":
                events, _ = measures.replay_flat(sets("w"), n, fan_in, reduced=True)
            elif m == "treecast":
                events, _ = measures.replay_treecast(z, lo, hi, zones, reduced=True)
            elif m == "bound":
                front = np.concatenate(list(z.values())) if z else np.empty((0, d))
                front = front[frontier(list(front.T))] if len(front) else front
                events = [(1, "local", k, k, "", "", 0, 0) for k in measures.call_lower_bound(front, lo, hi, zones)]
            else:
                events, _ = measures.replay_ordered(z, lo, hi, zones, "zone_order" if m == "zone_order" else "waves", prune=m != "no_skip", reduced=True)
            out += [(q, m, i, *e, 8 * d * e[6] if e[1] in ("query", "rebound", "up") else 0) for i, e in enumerate(events)]
        names = ["query_id", "method", "seq", "wave", "event", "from_zone", "to_zone", "region_path", "code", "tuples", "not_final", "bytes"]
        kinds = [pa.int64(), pa.string(), pa.int64(), pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int64()]
        return pa.table([pa.array(v, k) for v, k in zip(zip(*out), kinds)], names=names) if out else pa.table([pa.array([], k) for k in kinds], names=names)

    return gathered.groupBy("query_id").applyInArrow(one, measures.LEDGER)


def setting(spark: SparkSession, sf_dir: str, family: str, d: int, n_zones: int, pattern: str = "random", queries: int = 100, seed: int = 1, zones: str = "grid", tuples: int | None = None, each: int = 1) -> tuple[Bound, Zones, list[Box]]:
    """A data set derived from the orders, with ``each`` tuples for one, or of so many ``tuples``; its zones and boxes."""
    rows = workload.generate(spark, family, tuples, d) if tuples else workload.derive(workload.load(spark, sf_dir, "orders"), family, d, each)
    b = bind(workload.with_keys(rows, d), workload.prefs_of(d))
    bounds = Bounds.from_df(b)
    z = GridZones(bounds.lo, bounds.hi, max(1, round(n_zones ** (1 / d)))) if zones == "grid" else make_zones(b, zones, n_zones)
    return b, z, scaled(workload.boxes(pattern, queries, d, seed), bounds)


def visited(spark: SparkSession, sf_dir: str, family: str = "anticorrelated", d: int = 2, n_zones: int = 1024, queries: int = 100, methods: tuple[str, ...] = ("flat", "treecast", "ordered"), tuples: int | None = None) -> DataFrame:
    """Share of zones visited, as the share of queries that visit no more."""
    b, z, boxes = setting(spark, sf_dir, family, d, n_zones, queries=queries, tuples=tuples)
    return measures.visited_cdf(measures.visited_share(replay(b, boxes, z, methods), len(z)))


def bandwidth(spark: SparkSession, sf_dir: str, family: str = "anticorrelated", d: int = 2, n_zones: int = 1024, queries: int = 100, methods: tuple[str, ...] = ("flat", "treecast", "ordered"), tuples: int | None = None, each: int = 1) -> DataFrame:
    """Tuples sent per worker and query, and how many of all were not final."""
    b, z, boxes = setting(spark, sf_dir, family, d, n_zones, queries=queries, tuples=tuples, each=each)
    ledger = cut(replay(b, boxes, z, methods))
    return measures.tuples_per_worker(ledger, len(z)).join(measures.non_final_sent(ledger), "method").withColumn("workers", F.lit(len(z))).withColumn("d", F.lit(d))


_CALLS: OrderedDict[tuple, list[tuple[int, int]]] = OrderedDict()


def call_sequence(spark: SparkSession, sf_dir: str, family: str, n_zones: int, queries: int, pattern: str, d: int = 2) -> tuple[list[tuple[int, int]], np.ndarray, Zones, Bounds, list[Box], Bound]:
    """(query, zone) of every local evaluation of a query sequence, in order, with the zones' row counts.

    One number a call comes to the driver, whose part is the balancer's; the last few sequences are kept, as
    several measures are taken from each.
    """
    b, z, boxes = setting(spark, sf_dir, family, d, n_zones, pattern, queries)
    bounds = Bounds.from_df(b)
    key = (spark.sparkContext.applicationId, sf_dir, family, n_zones, queries, pattern, d)
    if key not in _CALLS:
        ledger = replay(b, boxes, z, ("ordered",)).where("event = 'local'")
        _CALLS[key] = [(r[0], r[1]) for r in ledger.orderBy("query_id", "seq").select("query_id", "from_zone").toLocalIterator()]
        if len(_CALLS) > 12:
            _CALLS.popitem(last=False)
    rows = np.zeros(len(z), np.int64)
    for zone, k in z.with_zone(b).groupBy("__zone").count().collect():  # a row a zone
        rows[zone] = k
    return _CALLS[key], rows, z, bounds, boxes, b


def loads(spark: SparkSession, sf_dir: str, family: str = "anticorrelated", n_zones: int = 1024, queries: int = 200, pattern: str = "biased", **options) -> tuple[Balancer, Balancer, Zones]:
    """The loads of a query sequence without and with replication."""
    calls, rows, z, bounds, _, _ = call_sequence(spark, sf_dir, family, n_zones, queries, pattern)
    asked = [zone for _, zone in calls]
    never = balance(asked, z, bounds.lo, bounds.hi, rows, every=1 << 60)
    return never, balance(asked, z, bounds.lo, bounds.hi, rows, **options), z


def replicated_run(spark: SparkSession, sf_dir: str, family: str = "anticorrelated", n_zones: int = 64, queries: int = 60, pattern: str = "biased", **options) -> DataFrame:
    """A query sequence on replicated zones: every local evaluation runs where the round robin has handed it, over the rows that worker holds.

    (query_id, zone_id, worker, tuples of the zone's frontier inside the box).
    """
    calls, rows, z, bounds, boxes, b = call_sequence(spark, sf_dir, family, n_zones, queries, pattern)
    served: list[int] = []
    after = balance([zone for _, zone in calls], z, bounds.lo, bounds.hi, rows, served, **options)
    held = with_replicas(z.with_zone(b), after.replicas)
    found = serve(held, b, [(q, zone, w) for (q, zone), w in zip(calls, served)], {i: (lo, hi) for i, _, lo, hi in boxes})
    counts = found.groupBy("query_id", "zone_id", "worker").agg(F.count("*").alias("tuples"))
    every = spark.createDataFrame([(q, zone, w) for (q, zone), w in zip(calls, served)], "query_id long, zone_id long, worker long")
    return every.join(counts, ["query_id", "zone_id", "worker"], "left").fillna(0, ["tuples"])


def compare(df: DataFrame, prefs: str, boxes: dict[int, dict], methods: tuple[str, ...], zones: Zones | str | int | None = 27) -> tuple[DataFrame, DataFrame]:
    """Every box under every method on Spark: (query_id, method, rows) of results, and what each run cost physically."""
    spark = df.sparkSession
    results, costs = None, []
    for q, box in boxes.items():
        for m in methods:
            with measures.PhysicalCost(spark) as cost:
                start = time.time()
                out = cut(skyline(df, prefs, box, m, **({} if m == "flat" else {"zones": zones})))
            costs.append((q, m, time.time() - start, cost.jobs, cost.stages, cost.tasks, cost.read, cost.shuffled))
            part = out.select(F.lit(q).alias("query_id"), F.lit(m).alias("method"), "*")
            results = part if results is None else results.unionByName(part)
    return results, spark.createDataFrame(costs, "query_id int, method string, seconds double, jobs long, stages long, tasks long, bytes_read long, bytes_shuffled long")


def timed(df: DataFrame, prefs: str, method: str, box: dict | None = None, zones: Zones | str | int | None = None, **options) -> list[tuple[int, float]]:
    """(results, seconds since the start) for each emission; one for methods that are not progressive."""
    start, out = time.time(), []
    if method in ("ordered", "zone_order"):
        for part in steps(df, prefs, box, zones, mode="zone_order" if method == "zone_order" else "waves", **options):
            out.append((part.count(), time.time() - start))
        return [x for x in out if x[0]]
    run = {"flat": lambda: flat(df, prefs, box, **options), "treecast": lambda: treecast(df, prefs, box, zones, **options)}.get(method, lambda: skyline(df, prefs, box, method, **options))
    return [(run().count(), time.time() - start)]


def response(spark: SparkSession, df: DataFrame, prefs: str, methods: tuple[str, ...] = ("ordered", "zone_order", "flat", "treecast"), zones: int = 64) -> DataFrame:
    """Emission curves of one whole-space query under each method."""
    times = [(m, k, s) for m in methods for k, s in timed(df, prefs, m, zones=None if m == "flat" else zones)]
    return measures.emission_curve(times, spark)


def delay_by_share(spark: SparkSession, sf_dir: str, d: int = 3, per_share: int = 10, shares: tuple[float, ...] = (0.2, 0.4, 0.6, 0.8, 1.0), method: str = "zone_order") -> DataFrame:
    """Mean delay and its deviation by the share of the space that the box covers."""
    df = cut(workload.derive(workload.load(spark, sf_dir, "orders"), "independent", d))
    prefs = workload.prefs_of(d)
    bounds = Bounds.from_df(bind(df, prefs))
    times = []
    for _, s, lo, hi in scaled(workload.boxes("share", per_share, d, shares=shares), bounds):
        box = {f"x{j + 1}": (int(np.ceil(lo[j])), int(np.floor(hi[j]))) for j in range(d)}
        times += [(f"{s:.1f}", k, t) for k, t in timed(df, prefs, method, box, zones=4**d)]
    return measures.mean_delay(measures.emission_curve(times, spark)).withColumnRenamed("method", "share")


def explain_methods(df: DataFrame, prefs: str, box: dict | None = None, zones: Zones | str | int | None = None) -> DataFrame:
    """Per method: zones asked, tuples expected to move, jobs; and which one auto would take."""
    from .functions.prefs import expected_size
    from .operators.methods import box_corners, choose

    b = bind(df, prefs, box)
    z = make_zones(b, zones)
    rows = b.df.count()
    ids = z.overlap(*box_corners(b, b.prefs, box))
    front = expected_size(min(rows, 1_000_000), b.d)
    each = expected_size(max(1, rows // max(1, len(ids))), b.d)
    g = round(len(ids) ** (1 / b.d))
    auto = choose(rows, b.d)
    table = [("flat", len(z), int(each * len(z)), 1), ("treecast", len(ids), int(each * len(ids)), 1), ("ordered", len(ids), int(front), 2 * g**b.d), ("zone_order", len(ids), int(front), b.d * (g - 1) + 1), ("bulk", len(ids), int(each * len(ids)), 3)]
    return df.sparkSession.createDataFrame([(*r, r[0] == auto) for r in table], "method string, zones long, tuples_moved long, jobs long, auto boolean")
