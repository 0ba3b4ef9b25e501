"""Regions of a query box: splitting, digit codes, order, and the recursion that drives an evaluation.

All of this is metadata: a region is a box, its code among its siblings and its parent.
"""

from __future__ import annotations

from collections import deque
from dataclasses import dataclass, field
from itertools import product

import numpy as np

from .space import Zones

ROOT = ""


@dataclass(frozen=True)
class Region:
    lo: tuple[float, ...]
    hi: tuple[float, ...]
    closed: tuple[bool, ...]  # whether the upper end belongs to it
    code: str = ROOT
    parent: Region | None = field(default=None, compare=False, repr=False)
    path: str = field(default=ROOT, compare=False)  # codes from the root down; kept, not walked up for anew
    level: int = field(default=0, compare=False)

    def holds(self, x: np.ndarray) -> np.ndarray:
        ok = np.ones(len(x), bool)
        for j, (a, b, e) in enumerate(zip(self.lo, self.hi, self.closed)):
            ok &= (x[:, j] >= a) & ((x[:, j] <= b) if e else (x[:, j] < b))
        return ok


def box_region(lo, hi) -> Region:
    return Region(tuple(map(float, lo)), tuple(map(float, hi)), (True,) * len(lo))


def axes_to_split(region: Region, top) -> list[bool]:
    """Whether the anchor's upper corner ``top`` cuts each axis: inside, or on a closed end it does not own."""
    return [x < b or (x == b and e and x != float("inf")) for x, b, e in zip(top, region.hi, region.closed)]


def _part(region: Region, top, code: str) -> Region:
    lo, hi, closed = list(region.lo), list(region.hi), list(region.closed)
    for i, digit in enumerate(code):
        if digit == "0":
            hi[i], closed[i] = top[i], False
        elif digit == "1":
            lo[i] = top[i]
    return Region(tuple(lo), tuple(hi), tuple(closed), code, region, f"{region.path}/{code}" if region.path else code, region.level + 1)


def split_region(region: Region, top) -> list[Region]:
    """Its parts, low part first; [region] alone if the anchor covers it."""
    cuts = axes_to_split(region, top)
    if not any(cuts):
        return [region]
    return [_part(region, top, "".join(code)) for code in product(*["01" if x else "*" for x in cuts])]


def precedes(a: str, b: str) -> bool:
    """Directly: equal but for one digit, 0 in ``a`` and 1 in ``b``."""
    differ = [(x, y) for x, y in zip(a, b) if x != y]
    return differ == [("0", "1")]


def successors(region: Region, top) -> list[Region]:
    """Siblings right behind ``region``: one 0 becomes 1, and that interval the upper one."""
    return [_part(region.parent, top, region.code[:i] + "1" + region.code[i + 1 :]) for i, x in enumerate(region.code) if x == "0"]


def predecessors(region: Region, top) -> list[Region]:
    return [_part(region.parent, top, region.code[:i] + "0" + region.code[i + 1 :]) for i, x in enumerate(region.code) if x == "1"]


def depends_on(a: Region, b: Region) -> bool:
    """Some point of ``b`` is no worse anywhere than some point of ``a``."""
    return all(y < x or (y == x and e) for y, x, e in zip(b.lo, a.hi, a.closed))


def code_depends(a: str, b: str) -> bool:
    """By codes: where they differ, ``a`` has 1 and ``b`` has 0."""
    return all(x == y or (x, y) == ("1", "0") for x, y in zip(a, b))


def chain_exists(a: str, b: str, codes: list[str]) -> bool:
    """A chain of direct steps leads from ``b`` to ``a``."""
    reached, todo = {b}, [b]
    while todo:
        x = todo.pop()
        for y in codes:
            if y not in reached and precedes(x, y):
                reached.add(y)
                todo.append(y)
    return a in reached


def anchor(region: Region, zones: Zones) -> int:
    return zones.find(region.lo)


def expand(region: Region, zones: Zones) -> list[tuple[Region, int, list[Region]]]:
    """The whole static plan, nothing skipped: (region, anchor zone, its parts)."""
    out, todo = [], [region]
    while todo:
        r = todo.pop()
        z = anchor(r, zones)
        parts = split_region(r, zones.zones[z].hi)
        out.append((r, z, parts if len(parts) > 1 else []))
        if len(parts) > 1:
            todo += reversed(parts[1:])
    return out


def corner_dominated(found: np.ndarray, lo) -> bool:
    """Some tuple dominates the corner. A tuple equal to it does not: its equals would be lost."""
    if not len(found):
        return False
    lo, near = np.asarray(lo), np.ones(len(found), bool)
    for j, x in enumerate(lo):
        near &= found[:, j] <= x
    found = found[near]
    if not len(found):
        return False
    big = np.abs(found) > 2.0**53  # rounded whole numbers: only a smaller double is surely smaller
    return bool((((found <= lo) & ~big) | (found < lo)).all(axis=1)[(found < lo).any(axis=1)].any())


def members(mask: int) -> np.ndarray:
    """The numbers whose bits are set, ascending."""
    if not mask:
        return np.empty(0, np.int64)
    raw = np.frombuffer(mask.to_bytes((mask.bit_length() + 7) // 8, "little"), np.uint8)
    return np.flatnonzero(np.unpackbits(raw, bitorder="little"))


@dataclass(slots=True)
class _State:
    region: Region
    waits: int
    inbox: int = 0  # a bit for each tuple received
    zone: int = -1


class Recursion:
    """One evaluation of a box: which regions may run now, and what each outcome triggers.

    ``ready()`` gives an antichain of regions with their zones; ``report()`` takes the tuples that a region's
    local evaluation found (row numbers into ``points``). Events go to ``events`` as (kind, from zone, to zone,
    path, code, tuples sent, which ones). Sets of tuples are the bits of whole numbers: joining and counting
    them costs a few machine words. With ``shared`` each region sees all tuples found so far, else just
    what messages have brought to it.
    """

    def __init__(self, lo, hi, zones: Zones, prune: bool = True, shared: bool = False):
        self.zones, self.prune, self.shared = zones, prune, shared
        self.points = np.empty((0, len(lo)))
        self.events: list[tuple[str, int, int, str, str, int, int]] = []
        root = box_region(lo, hi)
        self.states: dict[str, _State] = {root.path: _State(root, 0)}
        self.queue: deque[str] = deque([root.path])
        self.done = False

    def _state(self, r: Region) -> _State:
        if r.path not in self.states:
            self.states[r.path] = _State(r, r.code.count("1"))
        return self.states[r.path]

    def upstream(self, path: str) -> np.ndarray:
        return np.arange(len(self.points)) if self.shared else members(self.states[path].inbox)

    def ready(self) -> list[tuple[str, Region, int]]:
        """Regions to evaluate now; the dominated ones are completed on the way."""
        out = []
        while self.queue:
            path = self.queue.popleft()
            s = self.states[path]
            s.zone = anchor(s.region, self.zones)
            if self.prune and self._corner_dominated(s):
                self.events.append(("skip", s.zone, s.zone, path, s.region.code, 0, 0))
                self._complete(path, s.zone, s.inbox)
            else:
                out.append((path, s.region, s.zone))
        return out

    def _corner_dominated(self, s: _State) -> bool:
        near = np.ones(len(self.points), bool)
        for j, x in enumerate(s.region.lo):
            near &= self.points[:, j] <= x
        if near.any() and not self.shared:
            known = np.zeros(len(near), bool)
            known[members(s.inbox)] = True
            near &= known
        return corner_dominated(self.points[near], s.region.lo)

    def cell(self, region: Region, zone: int) -> Region:
        """Where a local evaluation looks: the region within the anchor's zone."""
        top = self.zones.zones[zone].hi
        return split_region(region, top)[0]

    def report(self, path: str, rows: np.ndarray) -> None:
        s = self.states[path]
        first = len(self.points)
        self.points = np.concatenate([self.points, rows.reshape(-1, self.points.shape[1])])
        new = ((1 << len(rows)) - 1) << first
        self.events.append(("local", s.zone, s.zone, path, s.region.code, len(rows), new))
        known = s.inbox | new
        parts = split_region(s.region, self.zones.zones[s.zone].hi)
        if len(parts) == 1:
            self._complete(path, s.zone, known)
            return
        for p in parts[1:]:
            if p.code.count("1") == 1:
                self._send("query", s.zone, p, known)

    def _send(self, kind: str, zone: int, to: Region, known: int) -> None:
        target = anchor(to, self.zones)
        sent = known if zone != target else 0
        self.events.append((kind, zone, target, to.path, to.code, sent.bit_count(), sent))
        s = self._state(to)
        s.inbox |= known
        s.waits -= 1
        if s.waits == 0:
            self.queue.append(to.path)

    def _complete(self, path: str, zone: int, known: int) -> None:
        while True:
            s = self.states[path]
            r = s.region
            if r.parent is None:
                self.done = True
                self.events.append(("complete", zone, zone, path, r.code, 0, 0))
                return
            parent = self.states[r.parent.path]
            top = self.zones.zones[parent.zone].hi
            after = successors(r, top)
            self.events.append(("complete", zone, zone, path, r.code, 0, 0))
            if after:
                for q in after:
                    self._send("query", zone, q, known)
                return
            sent = known if zone != parent.zone else 0
            self.events.append(("rebound", zone, parent.zone, parent.region.path, parent.region.code, sent.bit_count(), sent))
            path, zone = parent.region.path, parent.zone


class ZoneOrder:
    """The same interface, zones in geometric order: one may run when all that can dominate it are done."""

    def __init__(self, lo, hi, zones: Zones, prune: bool = True):
        self.zones, self.prune = zones, prune
        self.box = box_region(lo, hi)
        self.points = np.empty((0, len(lo)))
        self.events: list[tuple] = []
        self.ids = zones.overlap(lo, hi)
        self.place = {z: i for i, z in enumerate(self.ids)}
        before = zones.before(self.ids)
        self.after: list[list[int]] = [[] for _ in self.ids]
        for i, some in enumerate(before):
            for m in some:
                self.after[m].append(i)
        self.left = [len(x) for x in before]
        self.queue: deque[int] = deque(i for i, n in enumerate(self.left) if not n)
        self.running = self.finished = 0

    @property
    def done(self) -> bool:
        return self.finished == len(self.ids)

    def ready(self) -> list[tuple[str, Region, int]]:
        out = []
        while self.queue:
            i = self.queue.popleft()
            z = self.zones.zones[self.ids[i]]
            lo = tuple(max(a, b) for a, b in zip(z.lo, self.box.lo))
            hi = tuple(min(a, b) for a, b in zip(z.hi, self.box.hi))
            cell = Region(lo, hi, tuple(h == b and (a > b or a == float("inf")) for h, a, b in zip(hi, z.hi, self.box.hi)), str(z.zone_id))
            if self.prune and corner_dominated(self.points, lo):
                self.events.append(("skip", z.zone_id, z.zone_id, cell.code, cell.code, 0, 0))
                self._finish(i)
            else:
                self.running += 1
                out.append((cell.code, cell, z.zone_id))
        if not out and not self.done and not self.running:
            raise ValueError("zones depend on each other in a circle; use the recursion")
        return out

    def cell(self, region: Region, zone: int) -> Region:
        return region

    def _finish(self, i: int) -> None:
        self.finished += 1
        for k in self.after[i]:
            self.left[k] -= 1
            if not self.left[k]:
                self.queue.append(k)

    def report(self, path: str, rows: np.ndarray) -> None:
        first = len(self.points)
        self.points = np.concatenate([self.points, rows.reshape(-1, self.points.shape[1])])
        self.events.append(("local", int(path), int(path), path, path, len(rows), ((1 << len(rows)) - 1) << first))
        self.running -= 1
        self._finish(self.place[int(path)])


def plan_table(spark, region: Region, zones: Zones):
    """The static plan as rows: path, code, zone_id, level, parts, and the siblings waited for."""
    rows = []
    for r, z, parts in expand(region, zones):
        waits = [] if r.parent is None else sorted(p.code for p in predecessors(r, zones.zones[anchor(r.parent, zones)].hi))
        rows.append((r.path, r.code, z, r.level, len(parts), waits))
    return spark.createDataFrame(rows, "path string, code string, zone_id long, level int, parts int, waits_for array<string>")
