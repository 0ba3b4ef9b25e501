"""Zone maps: content partitionings of the oriented space.

A zone is a half-open cell, unbounded at the border. Whatever the map, zone coordinates never decrease with a
raw dimension, and driver and executors compare with the same constants.
"""

from __future__ import annotations

from bisect import bisect_right
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.prefs import Bound, d_cols

INF = float("inf")


@dataclass(frozen=True)
class Zone:
    zone_id: int
    lo: tuple[float, ...]
    hi: tuple[float, ...]
    depth: int = 0


class Zones:
    zones: list[Zone]

    def find(self, point) -> int:
        """The zone of a point."""
        for z in self.zones:
            if all(a <= x < b or (x == b == INF) for a, x, b in zip(z.lo, point, z.hi)):
                return z.zone_id
        raise ValueError(f"no zone holds {point}")

    def overlap(self, lo, hi) -> list[int]:
        """Zones that meet the closed box."""
        return [z.zone_id for z in self.zones if all(a <= h and l < b for a, b, l, h in zip(z.lo, z.hi, lo, hi))]

    def before(self, ids: list[int]) -> list[list[int]]:
        """For each of ``ids`` the places in ``ids`` of the other zones that can hold a dominator of one of its points."""
        lo, hi = np.array([self.zones[i].lo for i in ids]), np.array([self.zones[i].hi for i in ids])
        out = []
        for k in range(len(ids)):
            hit = (lo < hi[k]).all(axis=1)
            hit[k] = False
            out.append(np.flatnonzero(hit).tolist())
        return out

    def neighbours(self) -> dict[int, list[int]]:
        """Zones that share a face."""
        lo, hi = np.array([z.lo for z in self.zones]), np.array([z.hi for z in self.zones])
        touch = (lo[:, None] <= hi[None]) & (lo[None] <= hi[:, None])
        inner = (lo[:, None] < hi[None]) & (lo[None] < hi[:, None])
        near = touch.all(axis=2) & (inner.sum(axis=2) == lo.shape[1] - 1)
        return {z.zone_id: [self.zones[j].zone_id for j in np.flatnonzero(near[i])] for i, z in enumerate(self.zones)}

    def column(self, cols: list[Column]) -> Column:
        raise NotImplementedError

    def assign(self, x: np.ndarray) -> np.ndarray:
        """Zone of each row."""
        return np.array([self.find(p) for p in x], np.int64)

    def with_zone(self, bound: Bound) -> DataFrame:
        return bound.df.withColumn("__zone", self.column([F.col(n) for n in d_cols(bound.d)]).cast("long"))

    def catalogue(self, spark) -> DataFrame:
        return spark.createDataFrame([(z.zone_id, list(map(float, z.lo)), list(map(float, z.hi)), z.depth) for z in self.zones], "zone_id long, lo array<double>, hi array<double>, depth int")

    def __len__(self) -> int:
        return len(self.zones)


class GridZones(Zones):
    """An aligned grid of ``g`` cells an axis between ``lo`` and ``hi``; the first axis varies fastest in ids."""

    def __init__(self, lo, hi, g: int):
        self.g, self.d = g, len(lo)
        self.strides = [g**j for j in range(self.d)]
        self.cuts = [np.array([a + (b - a) * k / g for k in range(1, g)]) if b > a else np.full(g - 1, INF) for a, b in zip(lo, hi)]
        self.sorted_cuts = [x.tolist() for x in self.cuts]
        edges = [np.concatenate([[-INF], x, [INF]]) for x in self.cuts]
        self.zones = []
        for i in range(g**self.d):
            at = [i // g**j % g for j in range(self.d)]
            self.zones.append(Zone(i, tuple(float(edges[j][k]) for j, k in enumerate(at)), tuple(float(edges[j][k + 1]) for j, k in enumerate(at))))

    def index(self, zone_id: int) -> list[int]:
        return [zone_id // self.g**j % self.g for j in range(self.d)]

    def find(self, point) -> int:
        return sum(bisect_right(x, p) * k for x, p, k in zip(self.sorted_cuts, point, self.strides))

    def overlap(self, lo, hi) -> list[int]:
        """By ranges of cells an axis: no look at the other zones."""
        ids = [0]
        for x, a, b, k in reversed(list(zip(self.sorted_cuts, lo, hi, self.strides))):
            # a zone meets the box when it starts at or before the high end and ends after the low one
            ids = [i + c * k for i in ids for c in range(bisect_right(x, a), bisect_right(x, b) + 1)]
        return ids

    def before(self, ids: list[int]) -> list[list[int]]:
        """For each of ``ids`` (a box's zones) the places in ``ids`` of the zones right before it, one step back on one axis."""
        at = {z: i for i, z in enumerate(ids)}
        return [[at[z - k] for k in self.strides if z // k % self.g and z - k in at] for z in ids]

    def assign(self, x: np.ndarray) -> np.ndarray:
        return sum((np.searchsorted(c, x[:, j], side="right") * self.g**j for j, c in enumerate(self.cuts)), np.zeros(len(x), np.int64))

    def column(self, cols: list[Column]) -> Column:
        def at_or_below(col: Column):
            return lambda v: v <= col  # one argument: Spark would hand an index to a second one

        out = F.lit(0).cast("long")
        for j, (x, col) in enumerate(zip(self.cuts, cols)):
            cuts = F.array(*map(F.lit, x.tolist()))
            at = F.size(F.filter(cuts, at_or_below(col))) if len(x) > 16 else sum((F.when(col >= F.lit(v), 1).otherwise(0) for v in x.tolist()), F.lit(0))
            out = out + at * F.lit(self.g**j)
        return out


@dataclass
class _Node:
    lo: tuple[float, ...]
    hi: tuple[float, ...]
    depth: int
    axis: int = -1
    cut: float = 0.0
    low: _Node | None = field(default=None)
    high: _Node | None = field(default=None)
    zone_id: int = -1

    def split(self, axis: int, cut: float) -> None:
        self.axis, self.cut = axis, cut
        self.low = _Node(self.lo, tuple(cut if j == axis else h for j, h in enumerate(self.hi)), self.depth + 1)
        self.high = _Node(tuple(cut if j == axis else l for j, l in enumerate(self.lo)), self.hi, self.depth + 1)


class TreeZones(Zones):
    """Zones from a tree of cuts; ids run low child first, which is a linear extension of their order."""

    root: _Node

    def number(self) -> None:
        self.zones = []

        def walk(n: _Node) -> None:
            if n.axis < 0:
                n.zone_id = len(self.zones)
                self.zones.append(Zone(n.zone_id, n.lo, n.hi, n.depth))
            else:
                walk(n.low)
                walk(n.high)

        walk(self.root)

    def leaf(self, point) -> _Node:
        n = self.root
        while n.axis >= 0:
            n = n.low if point[n.axis] < n.cut else n.high
        return n

    def find(self, point) -> int:
        return self.leaf(point).zone_id

    def assign(self, x: np.ndarray) -> np.ndarray:
        out = np.zeros(len(x), np.int64)

        def walk(n: _Node, at: np.ndarray) -> None:
            if n.axis < 0:
                out[at] = n.zone_id
            elif len(at):
                low = x[at, n.axis] < n.cut
                walk(n.low, at[low])
                walk(n.high, at[~low])

        walk(self.root, np.arange(len(x)))
        return out

    def column(self, cols: list[Column]) -> Column:
        def walk(n: _Node) -> Column:
            if n.axis < 0:
                return F.lit(n.zone_id)
            return F.when(cols[n.axis] < F.lit(n.cut), walk(n.low)).otherwise(walk(n.high))

        if len(self.zones) <= 256:
            return walk(self.root)
        import pyarrow as pa

        from ..runtime import ship

        ship(_active())
        assign = self.assign

        def lookup(*columns: pa.Array) -> pa.Array:
            return pa.array(assign(np.stack([x.to_numpy(zero_copy_only=False).astype(np.float64) for x in columns], axis=1)))

        lookup.__annotations__ = {"columns": pa.Array, "return": pa.Array}
        return F.arrow_udf(lookup, "long")(*[x.cast("double") for x in cols])

    def split(self, zone_id: int, axis: int, cut: float | None = None) -> None:
        """Add a zone: cut one in two, by default at the middle; later ids move up."""
        z = self.zones[zone_id]
        n = self.leaf([max(l, -1e300) for l in z.lo])
        n.split(axis, cut if cut is not None else (z.lo[axis] + z.hi[axis]) / 2)
        self.number()


def _active():
    from pyspark.sql import SparkSession

    return SparkSession.getActiveSession()


class HalvingZones(TreeZones):
    """Workers join one by one at random points; the zone there is cut in half, axes in turn."""

    def __init__(self, lo, hi, n: int, seed: int = 7):
        d, rng = len(lo), np.random.default_rng(seed)
        self.root = _Node((-INF,) * d, (INF,) * d, 0)
        inner = {id(self.root): (tuple(map(float, lo)), tuple(map(float, hi)))}
        while n > 1:
            leaf = self.leaf(rng.uniform(lo, hi))
            a, b = inner[id(leaf)]
            axis = leaf.depth % d
            cut = (a[axis] + b[axis]) / 2
            if not a[axis] < cut < b[axis]:
                break
            leaf.split(axis, cut)
            inner[id(leaf.low)] = (a, tuple(cut if j == axis else h for j, h in enumerate(b)))
            inner[id(leaf.high)] = (tuple(cut if j == axis else l for j, l in enumerate(a)), b)
            n -= 1
        self.number()


class QuantileZones(TreeZones):
    """Cuts at medians of a sample of rows, axes in turn, so zones hold about as many rows each."""

    def __init__(self, sample: np.ndarray, n: int):
        d = sample.shape[1]
        self.root = _Node((-INF,) * d, (INF,) * d, 0)
        leaves = [(self.root, sample)]
        while len(leaves) < n:
            leaves.sort(key=lambda x: -len(x[1]))
            leaf, rows = leaves.pop(0)
            axes = [(leaf.depth + j) % d for j in range(d)]
            axis = next((j for j in axes if len(rows) and rows[:, j].min() < rows[:, j].max()), None)
            if axis is None:
                leaves.append((leaf, rows[:0]))
                if not any(len(x[1]) for x in leaves):
                    break
                continue
            cut = float(np.median(rows[:, axis]))
            if cut <= rows[:, axis].min():
                cut = float(rows[rows[:, axis] > cut, axis].min())
            leaf.split(axis, cut)
            low = rows[:, axis] < cut
            leaves += [(leaf.low, rows[low]), (leaf.high, rows[~low])]
        self.number()

    @classmethod
    def of(cls, bound: Bound, n: int, sample_rows: int = 20_000) -> QuantileZones:
        """From at most ``sample_rows`` rows (planning only: any cuts give the same answers)."""
        from ..runtime import ship

        ship(bound.df.sparkSession)
        names = d_cols(bound.d)
        rows = bound.df.select(*[F.col(x).cast("double") for x in names]).orderBy(F.xxhash64(*names)).limit(sample_rows).toPandas()
        return cls(rows.to_numpy(dtype=np.float64), n)


class ListZones(Zones):
    """Zones given one by one; they must cover the space without overlap."""

    def __init__(self, boxes: list[tuple[tuple[float, ...], tuple[float, ...]]]):
        self.zones = [Zone(i, tuple(lo), tuple(hi)) for i, (lo, hi) in enumerate(boxes)]

    def column(self, cols: list[Column]) -> Column:
        out = F.lit(None).cast("long")
        for z in self.zones:
            inside = F.lit(True)
            for col, a, b in zip(cols, z.lo, z.hi):
                inside = inside & (col >= F.lit(float(a))) & ((col < F.lit(float(b))) if b != INF else F.lit(True))
            out = F.when(inside, z.zone_id).otherwise(out)
        return out


@dataclass
class Bounds:
    lo: list[float]
    hi: list[float]
    rows: int

    @classmethod
    def from_df(cls, bound: Bound) -> Bounds:
        """Least and greatest of each working column, in one scan; for planning only."""
        names = d_cols(bound.d)
        row = bound.df.agg(F.count("*"), *[f(n) for n in names for f in (F.min, F.max)]).first()
        if not row[0]:
            return cls([0.0] * bound.d, [1.0] * bound.d, 0)
        return cls([float(x) for x in row[1::2]], [float(x) for x in row[2::2]], row[0])

    def normalise(self, x: np.ndarray) -> np.ndarray:
        lo, hi = np.array(self.lo), np.array(self.hi)
        return (x - lo) / np.where(hi > lo, hi - lo, 1)


def auto_zones(total_bytes: int, each: int = 256 << 20) -> int:
    """Zones of about ``each`` bytes, at most 10,000."""
    return max(1, min(10_000, total_bytes // each))
