"""The evaluation methods: two baselines, the ordered method in its variants, the bulk form, and references.

All take a frame, preferences and a box, and return the rows no other row dominates, with the columns
of the frame. Equal rows are all returned. See ``functions.prefs.bind`` for nulls and boxes.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
from pyspark.sql import Column, DataFrame, Observation, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.prefs import Bound, Pref, bind, d_cols, expected_size, orient_value, parse_prefs
from ..plans.region import Recursion, Region, ZoneOrder, corner_dominated
from ..plans.space import Bounds, GridZones, HalvingZones, QuantileZones, Zones, auto_zones
from ..runtime import c, cut, ship
from .local import band, dominated_by, frontier, local_frontiers, partial_then_total, ranked, schema_of

#: Bytes of found tuples' dimensions that the driver may hold; beyond, ``bulk`` ends the evaluation.
MAX_DRIVER_FRONTIER = 256 << 20


def _plain(bound: Bound, df: DataFrame) -> DataFrame:
    return df.select(*[c(x) for x in bound.payload])


def box_corners(bound: Bound, prefs: list[Pref], box: dict | None) -> tuple[list[float], list[float]]:
    """The box in working values; open where it says nothing."""
    lo, hi = [], []
    for p, k in zip(prefs, bound.kinds):
        a, b = (box or {}).get(p.col, (None, None))
        ends = (a, b) if p.sense == "min" else (b, a)
        inf = float("inf")
        lo.append(float(orient_value(k, ends[0], p.sense)) if ends[0] is not None else -inf)
        hi.append(float(orient_value(k, ends[1], p.sense)) if ends[1] is not None else inf)
    return lo, hi


def make_zones(bound: Bound, zones: Zones | str | int | None, n: int = 64, seed: int = 7, bounds: Bounds | None = None) -> Zones:
    """A zone map from a name (grid, halving, quantile), a number of zones, or as it is; without ``bounds`` they take a scan."""
    if isinstance(zones, Zones):
        return zones
    if isinstance(zones, int):
        n, zones = zones, "grid"
    if zones == "quantile":
        return QuantileZones.of(bound, n)
    b = bounds or Bounds.from_df(bound)
    if zones == "halving":
        return HalvingZones(b.lo, b.hi, n, seed)
    return GridZones(b.lo, b.hi, max(1, round(n ** (1 / bound.d))))


# -- references ---------------------------------------------------------------------------------------------------


def bruteforce(df: DataFrame, prefs: str | list[Pref], box: dict | None = None) -> DataFrame:
    """By definition: a nested-loop anti join. Small tables only."""
    b = bind(df, prefs, box)
    s, t, names = b.df.alias("s"), b.df.alias("t"), d_cols(b.d)
    worse, better = F.lit(True), F.lit(False)
    for n in names:
        worse, better = worse & (F.col(f"s.{n}") <= F.col(f"t.{n}")), better | (F.col(f"s.{n}") < F.col(f"t.{n}"))
    return _plain(b, t.join(s, worse & better, "left_anti"))


def centralised(df: DataFrame, prefs: str | list[Pref], box: dict | None = None, local: str = "sfs") -> DataFrame:
    """One worker does it all: the setting that distribution replaces."""
    b = bind(df, prefs, box)
    ship(df.sparkSession)
    return _plain(b, b.df.coalesce(1).mapInArrow(local_frontiers(b.d, None, local), schema_of(b.df)))


def native(df: DataFrame, prefs: str | list[Pref], box: dict | None = None, reduce_on: str | None = None) -> DataFrame:
    """DataFrame functions only: keep the best value of one dimension per combination of the others, then anti-join.

    ``reduce_on`` is the dimension to take the best of (by default the first); the join's small side is what
    is left, which must be small: meant for other dimensions of few values.
    """
    b = bind(df, prefs, box)
    names = d_cols(b.d)
    best = names[[p.col for p in b.prefs].index(reduce_on)] if reduce_on else names[0]
    others = [n for n in names if n != best]
    slim = b.df.groupBy(*others).agg(F.min(best).alias(best)) if others else b.df.agg(F.min(best).alias(best))
    slim = cut(slim)
    worse, better = F.lit(True), F.lit(False)
    for n in names:
        worse, better = worse & (F.col(f"s.{n}") <= F.col(f"t.{n}")), better | (F.col(f"s.{n}") < F.col(f"t.{n}"))
    kept = slim.alias("t").join(slim.alias("s"), worse & better, "left_anti")
    return _plain(b, b.df.join(kept, names, "left_semi"))


def two_dim_window(df: DataFrame, prefs: str | list[Pref], box: dict | None = None) -> DataFrame:
    """Two dimensions by a running minimum over partial frontiers, which a first pass leaves few of."""
    b = bind(df, prefs, box)
    if b.d != 2:
        raise ValueError("two dimensions only")
    ship(df.sparkSession)
    few = b.df.mapInArrow(local_frontiers(2), schema_of(b.df)).repartitionByRange("__d0")
    few = cut(few.withColumn("__part", F.spark_partition_id()))  # parts in order of the first dimension, equal values in one
    lows, carried, least = few.groupBy("__part").agg(F.min("__d1").alias("m")).orderBy("__part").collect(), [], None  # a row a part
    for part, m in lows:
        carried.append((part, least))
        least = m if least is None or m < least else least
    kind = few.schema["__d1"].dataType.simpleString()
    few = few.join(F.broadcast(df.sparkSession.createDataFrame(carried, f"__part int, __carried {kind}")), "__part")
    few = few.withColumn("__r", F.dense_rank().over(Window.partitionBy("__part").orderBy("__d0")))  # no range frame below a double: number its values
    before = Window.partitionBy("__part").orderBy("__r").rangeBetween(Window.unboundedPreceding, -1)
    few = few.withColumn("__low", F.least(F.min("__d1").over(before), F.col("__carried"))).withColumn("__own", F.min("__d1").over(Window.partitionBy("__part", "__r")))
    return _plain(b, few.where((F.col("__d1") == F.col("__own")) & (F.col("__low").isNull() | (F.col("__d1") < F.col("__low")))))


# -- baselines ----------------------------------------------------------------------------------------------------


def flat(df: DataFrame, prefs: str | list[Pref], box: dict | None = None, workers: int = 16, fan_in: int | None = None, local: str = "sfs", placement=None) -> DataFrame:
    """Random placement, a frontier at every worker, merged at the centre at once or in levels of ``fan_in``.

    ``placement`` is the worker of a row, by default a hash of its columns. Not progressive.
    """
    b = bind(df, prefs, box)
    ship(df.sparkSession)
    where = placement if placement is not None else F.pmod(F.xxhash64(*[F.col(n) for n in d_cols(b.d)], F.monotonically_increasing_id()), F.lit(workers))
    spec = schema_of(b.df.withColumn("__w", F.lit(0)))
    out = b.df.withColumn("__w", where.cast("int")).repartition(workers, "__w").mapInArrow(local_frontiers(b.d, "__w", local), spec)
    while fan_in and workers > fan_in:
        workers = -(-workers // fan_in)
        out = out.withColumn("__w", F.floor(F.col("__w") / fan_in).cast("int")).repartition(workers, "__w").mapInArrow(local_frontiers(b.d, "__w", local), spec)
    return _plain(b, out.drop("__w").coalesce(1).mapInArrow(local_frontiers(b.d, None, local), schema_of(b.df)))


def build_tree(zones: Zones, ids: list[int], root: int, rule: str = "axis") -> dict[int, int]:
    """Parent of each zone but the root. ``axis`` (grids): one step back on the last axis on which it differs from
    the root; ``bfs``: first found from the root over shared faces, ties by id."""
    if rule == "axis" and isinstance(zones, GridZones):
        home, parents = zones.index(root), {}
        for z in ids:
            at = zones.index(z)
            j = max((k for k in range(zones.d) if at[k] != home[k]), default=None)
            if j is not None:
                at[j] -= 1 if at[j] > home[j] else -1
                parents[z] = sum(v * zones.g**k for k, v in enumerate(at))
        return parents
    near, inside, parents, todo = zones.neighbours(), set(ids), {}, [root]
    seen = {root}
    while todo:
        z = todo.pop(0)
        for y in sorted(near[z]):
            if y in inside and y not in seen:
                seen.add(y)
                parents[y] = z
                todo.append(y)
    for z in ids:  # zones that meet the root's only at an edge
        if z not in seen:
            parents[z] = root
    return parents


def depths(parents: dict[int, int], root: int) -> dict[int, int]:
    out = {root: 0}
    for z in parents:
        path = []
        while z not in out:
            path.append(z)
            z = parents[z]
        for k, y in enumerate(reversed(path), 1):
            out[y] = out[z] + k
    return out


def treecast(df: DataFrame, prefs: str | list[Pref], box: dict | None = None, zones: Zones | str | int | None = None, local: str = "sfs", rule: str = "axis", root: int | None = None, levels: int = 2, n: int = 64) -> DataFrame:
    """Content placement; zones that meet the box; frontiers merged up a tree rooted at the box's low corner.

    The logical tree may be deep; at most ``levels`` of its levels become shuffles, each zone's rows
    going to the ancestor that stands there.
    """
    b = bind(df, prefs, box)
    ship(df.sparkSession)
    zones = make_zones(b, zones, n)
    lo, hi = box_corners(b, b.prefs, box)
    ids = zones.overlap(lo, hi)
    top = zones.find(lo) if root is None else root
    parents = build_tree(zones, ids, top, rule)
    deep = depths(parents, top)
    rows = zones.with_zone(b)
    spec = schema_of(rows)
    shuffles = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    out = rows.mapInArrow(local_frontiers(b.d, "__zone", local), spec)
    out = out.repartition(shuffles, "__zone").mapInArrow(local_frontiers(b.d, "__zone", local), spec)
    most = max(deep.values(), default=0)
    for level in sorted({most * k // (levels + 1) for k in range(1, levels + 1)} - {0, most}, reverse=True):
        up = {}
        for z in ids:
            y = z
            while deep[y] > level:
                y = parents[y]
            up[z] = y
        table = df.sparkSession.createDataFrame([(int(a), int(z)) for a, z in up.items()], "__zone long, __up long")
        out = out.join(F.broadcast(table), "__zone").drop("__zone").withColumnRenamed("__up", "__zone").select(*rows.columns)  # one row a zone
        out = out.repartition(shuffles, "__zone").mapInArrow(local_frontiers(b.d, "__zone", local), spec)
    return _plain(b, out.drop("__zone").coalesce(1).mapInArrow(local_frontiers(b.d, None, local), schema_of(b.df)))


# -- one pass -----------------------------------------------------------------------------------------------------


def seed_tuples(b: Bound, rows: int = 2000) -> list[np.ndarray]:
    """The frontier of the first rows that a scan meets: real tuples, so whatever they dominate is out. A pruning aid only, and no pass over the table."""
    few = b.df.select(*d_cols(b.d)).limit(rows).toPandas()
    cols = [few[n].to_numpy() for n in few.columns]
    return [x[frontier(cols)] for x in cols] if len(few) else cols


def survivors(b: Bound, local: str = "sfs", known: list[np.ndarray] | None = None, rows_a_part: int = 50_000) -> tuple[Bound, Bounds, int]:
    """The one pass over a table: each partition's own frontier, checkpointed, with the bounds of all rows seen and the number kept.

    A row that a row of its partition dominates is in no result, whatever zones come after.
    """
    seen, left, names = Observation(), Observation(), d_cols(b.d)
    ends = [f(n).alias(f"{f.__name__}{j}") for j, n in enumerate(names) for f in (F.min, F.max)]
    reduced = b.df.observe(seen, F.count("*").alias("n"), *ends).mapInArrow(local_frontiers(b.d, None, local, known), schema_of(b.df))
    kept = cut(reduced.observe(left, F.count("*").alias("n")))
    got, n = seen.get, left.get["n"]
    if got["n"]:
        bounds = Bounds([float(got[f"min{j}"]) for j in range(b.d)], [float(got[f"max{j}"]) for j in range(b.d)], got["n"])
    else:
        bounds = Bounds([0.0] * b.d, [1.0] * b.d, 0)
    return Bound(kept.coalesce(max(1, n // rows_a_part)), b.prefs, b.kinds, b.payload), bounds, n


# -- the ordered method -------------------------------------------------------------------------------------------


def raw_ranges(bound: Bound, cells: list[Region]) -> Column:
    """The hull of some cells as ranges of the raw columns, which reach the scan and its row-group statistics.

    For whole numbers one wider on both sides (max inverts bits, which is the sign changed, less one);
    ends too far out for a double to be exact are left open, as are other types.
    """
    out = F.lit(True)
    for j, (p, kind) in enumerate(zip(bound.prefs, bound.kinds)):
        whole = isinstance(kind, (T.IntegerType, T.LongType))
        if not whole and not isinstance(kind, T.DoubleType):
            continue
        lo, hi = min(x.lo[j] for x in cells), max(x.hi[j] for x in cells)
        if p.sense == "max":
            lo, hi = -hi, -lo
        far = 2.0**52 if whole else 1e300
        if abs(lo) < far:
            out = out & (c(p.col) >= F.lit(math.floor(lo) - 1 if whole else lo))
        if abs(hi) < far:
            out = out & (c(p.col) <= F.lit(math.ceil(hi) + 1 if whole else hi))
    return out


def _run_wave(rows: DataFrame, bound: Bound, todo: list[tuple[str, Region, int]], cells: list[Region], known: list[np.ndarray], local: str, single: bool) -> DataFrame:
    """One Spark job: the frontier of every ready cell against what is known. Adds __cell, a number into ``todo``."""
    by_zone: dict[int, list[int]] = {}
    for k, (_, _, z) in enumerate(todo):
        by_zone.setdefault(z, []).append(k)
    d, names = bound.d, d_cols(bound.d)

    def place(t):
        import pyarrow as pa

        x = np.stack([t.column(n).to_numpy().astype(np.float64) for n in names], axis=1) if t.num_rows else np.empty((0, d))
        zone = t.column("__zone").to_numpy()
        at, cell = [], []
        for z, ks in by_zone.items():
            here = np.flatnonzero(zone == z)
            for k in ks:
                inside = here[cells[k].holds(x[here])]
                at.append(inside)
                cell.append(np.full(len(inside), k))
        at = np.concatenate(at) if at else np.empty(0, np.int64)
        t = t.take(pa.array(at))
        return t.append_column("__cell", pa.array(np.concatenate(cell) if cell else at, pa.int64()))

    def first(batches: Iterator) -> Iterator:
        import pyarrow as pa

        def placed() -> Iterator:
            for b in batches:
                yield from place(pa.Table.from_batches([b])).to_batches()

        return local_frontiers(d, "__cell", local, known if len(known[0]) else None)(placed())

    spec = schema_of(rows) + ", __cell long"
    # the wave's zones reach the scan of a zoned layout as a filter on its zone column, their hull as ranges of raw columns
    some = rows.where(F.col("__zone").isin([int(z) for z in by_zone]) & raw_ranges(bound, cells))
    out = some.mapInArrow(first, spec)
    if single:
        return out
    parts = min(len(todo), max(1, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    return out.repartition(parts, "__cell").mapInArrow(local_frontiers(d, "__cell", local), spec)


def steps(df: DataFrame, prefs: str | list[Pref], box: dict | None = None, zones: Zones | str | int | None = None, mode: str = "waves", local: str = "sfs", prune: bool = True, shared: bool = True, n: int = 64, evaluation: list | None = None, most_held: int = MAX_DRIVER_FRONTIER) -> Iterator[DataFrame]:
    """The ordered method, progressively: each frame has final rows only, with __step and __zone.

    ``mode`` waves follows the recursive regions; zone_order takes each zone as soon as all zones that can
    dominate it are done. A wave is one Spark job over the zones of an antichain. In a zoned layout
    (column __zone) a wave's scan opens its own zones only, so zones whose corner a known tuple dominates are
    never read. Any other table is read once: its partitions' frontiers are kept, and the waves run over them.
    ``shared`` lets a wave skip by all tuples found so far, and filter by them; else by what its predecessors have
    sent. The evaluation (events, points) is appended to ``evaluation``. When the tuples found outgrow
    ``most_held`` bytes on the driver, what is left comes in one last step by :func:`bulk`.
    """
    b = bind(df, prefs, box)
    ship(df.sparkSession)
    lo, hi = box_corners(b, b.prefs, box)
    names = d_cols(b.d)
    if "__zone" in b.df.columns:
        zones, rows, single = make_zones(b, zones, n), b.df, False
    else:
        b, bounds, _ = survivors(b, local)
        zones = make_zones(b, zones, n, bounds=bounds)
        rows = zones.with_zone(b)
        single = b.df.rdd.getNumPartitions() == 1
    run = ZoneOrder(lo, hi, zones, prune) if mode == "zone_order" else Recursion(lo, hi, zones, prune, shared)
    if evaluation is not None:
        evaluation.append(run)
    step, held, emitted = 0, [np.empty(0) for _ in names], []
    while todo := run.ready():
        # with shared=False a region filters by the tuples that messages have brought to every region of its wave
        known = held
        if not shared and mode != "zone_order":
            sent = set.intersection(*[set(run.upstream(path).tolist()) for path, _, _ in todo])
            known = [x[sorted(sent)] for x in held]
        out = _run_wave(rows, b, todo, [run.cell(r, z) for _, r, z in todo], known, local, single)
        out = out if single else cut(out)  # over one checkpointed partition a wave is cheap to repeat
        found = out.select("__cell", *names).toPandas()
        cell, new = found["__cell"].to_numpy(), [found[n].to_numpy() for n in names]
        order = np.concatenate([np.flatnonzero(cell == k) for k in range(len(todo))]) if len(cell) else np.empty(0, int)
        held = [np.concatenate([x.astype(y.dtype), y[order]]) for x, y in zip(held, new)]  # numbered as run numbers them
        points = np.stack([x.astype(np.float64) for x in new], axis=1)
        for k, (path, _, _) in enumerate(todo):
            run.report(path, points[cell == k])
        step += 1
        emitted.append(out.select(*names))
        yield out.select(*[c(x) for x in b.payload], F.lit(step).alias("__step"), F.col("__zone"))
        if len(held[0]) * b.d * 8 > most_held:
            rest = _finish(rows, b, zones, local)
            for part in emitted:  # equal tuples come out in one step, so a step's tuples are out with all their equals
                rest = rest.join(part.distinct(), names, "left_anti")
            yield rest.select(*[c(x) for x in b.payload], F.lit(step + 1).alias("__step"), F.col("__zone"))
            return


def ordered(df: DataFrame, prefs: str | list[Pref], box: dict | None = None, zones: Zones | str | int | None = None, **options) -> DataFrame:
    """All steps of the ordered method in one frame."""
    out = None
    for part in steps(df, prefs, box, zones, **options):
        out = part if out is None else out.unionByName(part)
    return df.limit(0) if out is None else out.select(*[c(x) for x in df.columns])


def first_k(df: DataFrame, prefs: str | list[Pref], k: int, box: dict | None = None, zones: Zones | str | int | None = None, **options) -> DataFrame:
    """At least ``k`` final rows, if there are so many, stopping at the first step that has them."""
    out, have = None, 0
    for part in steps(df, prefs, box, zones, **options):
        out = part if out is None else out.unionByName(part)
        have += part.count()
        if have >= k:
            break
    return df.limit(0) if out is None else out.select(*[c(x) for x in df.columns])


# -- bulk ---------------------------------------------------------------------------------------------------------


def bulk(df: DataFrame, prefs: str | list[Pref], box: dict | None = None, zones: Zones | str | int | None = None, local: str = "sfs", order: bool = True, n: int | None = None, most_broadcast: int = 64 << 20, seed_rows: int = 2000) -> DataFrame:
    """The form for very large tables: one pass over them, few jobs, not progressive.

    Each partition's frontier, without what the frontier of the first ``seed_rows`` rows dominates, is
    checkpointed; the rest works on these candidates. Zones whose low corner another zone's high corner
    dominates are dropped, every zone left is reduced to its own frontier, and each candidate is held against
    the candidates of zones that can dominate its own. Those travel as a broadcast if they fit ``most_broadcast``
    bytes; beyond, blocks of zones of that size are compared two by two. ``order=False`` leaves the cross-check to
    one merge in the end. ``n`` zones, by default as many as the candidates' bytes ask for.
    """
    b = bind(df, prefs, box)
    ship(df.sparkSession)
    seeds = seed_tuples(b, seed_rows)
    b, bounds, kept = survivors(b, local, seeds if len(seeds[0]) else None)
    zones = make_zones(b, zones, n or max(2**b.d, auto_zones(kept * b.d * 8, 8 << 20)), bounds=bounds)
    return _plain(b, _finish(zones.with_zone(b), b, zones, local, order, most_broadcast))


def _finish(rows: DataFrame, b: Bound, zones: Zones, local: str, order: bool = True, most_broadcast: int = 64 << 20) -> DataFrame:
    """The frontier of zoned rows: corners, each zone's own frontier, then the check across zones."""
    names, spark = d_cols(b.d), rows.sparkSession
    stats = rows.groupBy("__zone").agg(*[f(x).cast("double") for x in names for f in (F.min, F.max)]).collect()  # a row a zone
    if not stats:
        return rows.limit(0)
    ids = np.array([r[0] for r in stats])
    low = np.array([[r[1 + 2 * j] for j in range(b.d)] for r in stats])
    high = np.array([[r[2 + 2 * j] for j in range(b.d)] for r in stats])
    alive = np.array([not corner_dominated(high, x) for x in low])
    ids, low, high = ids[alive], low[alive], high[alive]
    spec = schema_of(rows)
    candidates = rows.where(F.col("__zone").isin([int(z) for z in ids]))
    if rows.rdd.getNumPartitions() > 1:
        candidates = candidates.mapInArrow(local_frontiers(b.d, "__zone", local), spec)
        shuffles = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
        candidates = candidates.repartition(min(shuffles, len(ids)), "__zone")
    candidates = cut(candidates.mapInArrow(local_frontiers(b.d, "__zone", local), spec))
    if not order:
        return candidates.coalesce(1).mapInArrow(local_frontiers(b.d, None, local), spec)
    counts = {r[0]: r[1] for r in candidates.groupBy("__zone").count().collect()}  # a row a zone
    if sum(counts.values()) * b.d * 8 <= most_broadcast:
        return _check_by_broadcast(candidates, names, ids, low, high, spec)
    return _check_by_blocks(candidates, names, ids, low, high, counts, max(1, most_broadcast // (8 * b.d)), spec)


def _check_by_broadcast(candidates: DataFrame, names: list[str], ids: np.ndarray, low: np.ndarray, high: np.ndarray, spec: str) -> DataFrame:
    got = candidates.select("__zone", *names).toPandas()
    zone_of, cols = got["__zone"].to_numpy(), [got[x].to_numpy() for x in names]
    place = {int(z): i for i, z in enumerate(ids)}

    def check(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for t in batches:
            zone = t.column("__zone").to_numpy()
            mine = [t.column(x).to_numpy() for x in names]
            keep = np.ones(t.num_rows, bool)
            for z in np.unique(zone):
                before = ids[(low <= high[place[int(z)]]).all(axis=1) & (ids != z)]
                at, ups = np.flatnonzero(zone == z), np.flatnonzero(np.isin(zone_of, before))
                if len(ups):
                    r = ranked([np.concatenate([m[at], x[ups]]) for m, x in zip(mine, cols)])
                    keep[at] = ~dominated_by(r[: len(at)], r[len(at) :])
            yield t.filter(pa.array(keep))

    return candidates.mapInArrow(check, spec)


def _check_by_blocks(candidates: DataFrame, names: list[str], ids: np.ndarray, low: np.ndarray, high: np.ndarray, counts: dict[int, int], most: int, spec: str) -> DataFrame:
    """Zones in blocks of at most ``most`` rows (a larger zone in blocks of its own); a task holds two blocks.

    A row travels to the blocks that hold possible dominators, or victims, of its own block: as many copies
    as there are blocks at most, not as many as zones.
    """
    spark = candidates.sparkSession
    blocks, spread, held = [], [], most + 1  # blocks: (low corner, high corner, zone or -1 for several)
    for i in np.argsort(ids):
        z, k = int(ids[i]), counts.get(int(ids[i]), 0)
        ways = -(-k // most)
        if ways > 1:
            spread.append((z, len(blocks), ways))
            blocks += [(low[i], high[i], z)] * ways
            held = most + 1
        elif k:
            if held + k > most:
                blocks.append((low[i], high[i], -1))
                held = 0
            a, e, _ = blocks[-1]
            blocks[-1] = (np.minimum(a, low[i]), np.maximum(e, high[i]), -1)
            spread.append((z, len(blocks) - 1, 1))
            held += k
    able = [(i, j) for i, x in enumerate(blocks) for j, y in enumerate(blocks) if (x[0] <= y[1]).all() and (x[2] < 0 or x[2] != y[2])]  # i may dominate in j
    where = F.broadcast(spark.createDataFrame(spread, "__zone long, __first long, __ways long"))  # a row a zone
    pairs = F.broadcast(spark.createDataFrame([(i, i, j, True) for i, j in able] + [(j, i, j, False) for i, j in able], "__block long, __from long, __into long, __up boolean"))
    rows = candidates.withColumn("__row", F.monotonically_increasing_id())
    placed = rows.select("__row", "__zone", *names).join(where, "__zone").withColumn("__block", F.col("__first") + F.pmod(F.xxhash64("__row"), F.col("__ways")))

    def pair(t):
        import pyarrow as pa
        import pyarrow.compute as pc

        up = t.column("__up")
        left, right = t.filter(pc.invert(up)), t.filter(up)
        r = ranked([np.concatenate([left.column(x).to_numpy(), right.column(x).to_numpy()]) for x in names])
        beaten = np.zeros(left.num_rows, bool)
        if left.num_rows and right.num_rows:
            beaten = dominated_by(r[: left.num_rows], r[left.num_rows :])
        return left.filter(pa.array(beaten)).select(["__row"])

    beaten = placed.drop("__zone", "__first", "__ways").join(pairs, "__block").groupBy("__from", "__into").applyInArrow(pair, "__row long").distinct()
    return rows.join(beaten, "__row", "left_anti").drop("__row")


# -- extras -------------------------------------------------------------------------------------------------------


def by_group(df: DataFrame, prefs: str | list[Pref], by: list[str], box: dict | None = None, local: str = "sfs") -> DataFrame:
    """A frontier for each combination of ``by``: per partition first, so no group comes whole to one task."""
    b = bind(df, prefs, box)
    ship(df.sparkSession)
    # equal hashes of different groups would mix them, so the dense number of the group is the key
    groups = cut(b.df.select(*by).distinct().withColumn("__g", F.monotonically_increasing_id()))
    keyed = b.df.alias("l").join(groups.alias("r"), [F.col(f"l.`{x}`").eqNullSafe(F.col(f"r.`{x}`")) for x in by]).select("l.*", "r.__g")
    spec = schema_of(keyed)
    shuffles = max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    out = keyed.mapInArrow(local_frontiers(b.d, "__g", local), spec).repartition(shuffles, "__g").mapInArrow(local_frontiers(b.d, "__g", local), spec)
    return _plain(b, out)


def dominator_counts(df: DataFrame, prefs: str | list[Pref], box: dict | None = None) -> DataFrame:
    """Each row with n_dominators, by a nested loop over distinct points. Small tables only."""
    b = bind(df, prefs, box)
    names = d_cols(b.d)
    points = b.df.groupBy(*names).agg(F.count("*").alias("__w"))
    worse, better = F.lit(True), F.lit(False)
    for n in names:
        worse, better = worse & (F.col(f"s.{n}") <= F.col(f"t.{n}")), better | (F.col(f"s.{n}") < F.col(f"t.{n}"))
    counted = points.alias("t").join(points.alias("s"), worse & better, "left").groupBy(*[F.col(f"t.{n}") for n in names]).agg(F.coalesce(F.sum("s.__w"), F.lit(0)).alias("n_dominators"))
    return b.df.join(counted, names).select(*[c(x) for x in b.payload], "n_dominators")


def skyband(df: DataFrame, prefs: str | list[Pref], k: int, box: dict | None = None) -> DataFrame:
    """Rows that fewer than ``k`` rows dominate.

    Each partition keeps the rows that fewer than ``k`` of its own dominate, and the rows kept are held against
    each other in one task: a row that k rows dominate has k dominators among the rows that stay.
    """
    b = bind(df, prefs, box)
    ship(df.sparkSession)
    kernel = lambda r: band(r, k)
    spec = schema_of(b.df)
    return _plain(b, b.df.mapInArrow(local_frontiers(b.d, None, kernel), spec).coalesce(1).mapInArrow(local_frontiers(b.d, None, kernel), spec))


def layers(df: DataFrame, prefs: str | list[Pref], k: int) -> DataFrame:
    """The first ``k`` layers: the frontier, the frontier of the rest, and so on, numbered from 1."""
    left, out = cut(df), None
    for i in range(1, k + 1):
        top = cut(skyline(left, prefs, method="partial"))
        names = [p.col for p in parse_prefs(prefs)]
        left = cut(left.join(top.select(*names).distinct(), names, "left_anti"))
        part = top.withColumn("layer", F.lit(i))
        out = part if out is None else out.unionByName(part)
    return out


def topk_by_score(df: DataFrame, weights: dict[str, float], k: int = 1) -> DataFrame:
    """The ``k`` rows of least weighted sum: with positive weights the best is always on the frontier."""
    total = F.lit(0.0)
    for name, w in weights.items():
        total = total + F.lit(w) * c(name).cast("double")
    return df.withColumn("score", F.round(total, 6)).orderBy("score", *df.columns).limit(k)


METHODS: dict[str, Callable[..., DataFrame]] = {"ordered": ordered, "zone_order": lambda *a, **k: ordered(*a, mode="zone_order", **k), "flat": flat, "treecast": treecast, "bulk": bulk, "central": centralised, "brute": bruteforce, "native": native, "two_dim": two_dim_window, "partial": lambda df, prefs, box=None, **k: _partial(df, prefs, box, **k)}


def _partial(df: DataFrame, prefs, box=None, local: str = "sfs") -> DataFrame:
    b = bind(df, prefs, box)
    ship(df.sparkSession)
    return _plain(b, partial_then_total(b, local))


def choose(rows: int, d: int, progressive: bool = False) -> str:
    """The method for a table of so many rows; never a baseline."""
    if rows < 100_000:
        return "partial"
    if progressive and expected_size(min(rows, 10_000_000), d) < 100_000:
        return "zone_order"
    return "bulk"


def skyline(df: DataFrame, prefs: str | list[Pref], box: dict | None = None, method: str = "auto", **options) -> DataFrame:
    """Rows of ``df`` that no other row dominates, by any method of METHODS; auto chooses by size."""
    if method == "auto":
        method = choose(df.count(), len(parse_prefs(prefs)))
    return METHODS[method](df, prefs, box, **options)
