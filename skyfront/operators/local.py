"""Frontiers of arrays: the kernels that a task runs, and the task functions around them.

Kernels work on ranks: each dimension is replaced by its dense rank, which keeps dominance exactly,
whatever the types, and makes sums exact.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np

from ..functions.prefs import Bound, d_cols

BLOCK = 4_000_000


def ranked(columns: list[np.ndarray]) -> np.ndarray:
    """(n, d) dense ranks. NaN must be gone; -0.0 equals 0.0."""
    return np.stack([np.unique(x + 0 if x.dtype.kind == "f" else x, return_inverse=True)[1] for x in columns], axis=1) if len(columns[0]) else np.empty((0, len(columns)), np.int64)


def _beaten(x: np.ndarray, s: np.ndarray) -> np.ndarray:
    """Which rows of ``x`` some row of ``s`` dominates. For each dimension there is a set of bits for every number of least
    values: the rows of ``s`` that hold them. A row of ``x`` is no better than what its sets have in common."""
    if len(s) < 48:
        return _beaten_by_few(x, s)
    out = np.zeros(len(x), bool)
    for k in range(0, len(s), 2048):
        some = s[k : k + 2048]
        todo = np.flatnonzero(~out)
        if not len(todo):
            break
        words, n = -(-len(some) // 64), len(some)
        values, sets = [], []
        for j in range(s.shape[1]):
            order = np.argsort(some[:, j])
            bits = np.zeros((n + 1, words), np.uint64)
            bits[np.arange(1, n + 1), order >> 6] = np.uint64(1) << (order & 63).astype(np.uint64)
            values.append(some[order, j])
            sets.append(np.bitwise_or.accumulate(bits, axis=0))
        step = max(1, BLOCK // (8 * words))
        for i in range(0, len(todo), step):
            at = todo[i : i + step]
            part = x[at]
            common = sets[0][np.searchsorted(values[0], part[:, 0], "right")]
            for j in range(1, x.shape[1]):
                common &= sets[j][np.searchsorted(values[j], part[:, j], "right")]
            some_hit = np.flatnonzero(common.any(axis=1))
            if len(some_hit):  # equal rows are among them; what is less somewhere dominates
                less = sets[0][np.searchsorted(values[0], part[some_hit, 0], "left")]
                for j in range(1, x.shape[1]):
                    less |= sets[j][np.searchsorted(values[j], part[some_hit, j], "left")]
                out[at[some_hit[(common[some_hit] & less).any(axis=1)]]] = True
    return out


def _beaten_by_few(x: np.ndarray, s: np.ndarray) -> np.ndarray:
    out = np.zeros(len(x), bool)
    step = max(1, BLOCK // len(s))
    for i in range(0, len(x), step):
        part = x[i : i + step]
        no_worse = s[None, :, 0] <= part[:, 0, None]
        for j in range(1, x.shape[1]):
            no_worse &= s[None, :, j] <= part[:, j, None]
        some = np.flatnonzero(no_worse.any(axis=1))  # equal rows are among them
        better = s[None, :, 0] < part[some, 0, None]
        for j in range(1, x.shape[1]):
            better |= s[None, :, j] < part[some, j, None]
        out[i + some] = (no_worse[some] & better).any(axis=1)
    return out


def dominated_by(x: np.ndarray, s: np.ndarray) -> np.ndarray:
    """Which rows of ``x`` some row of ``s`` dominates.

    The rows of ``s`` of least sum, which dominate most, are tried first and more of them each time; rows of ``x``
    are looked at until one has dominated them, or all that are left have larger sums.
    """
    out = np.zeros(len(x), bool)
    if not len(s) or not len(x):
        return out
    total = s.sum(axis=1)
    order, own = np.argsort(total, kind="stable"), x.sum(axis=1)
    todo, start, size = np.arange(len(x)), 0, 32
    while start < len(s):
        some = order[start : start + size]
        todo = todo[own[todo] >= total[some[0]]]
        if not len(todo):
            break
        hit = _beaten(x[todo], s[some])
        out[todo[hit]] = True
        todo = todo[~hit]
        start, size = start + size, min(4 * size, 4096)
    return out


def sfs(r: np.ndarray) -> np.ndarray:
    """Sort by rank sum, then filter: a dominator has a smaller sum, so what is accepted is final. Positions."""
    order = np.argsort(r.sum(axis=1), kind="stable")
    return np.sort(order[sorted_frontier(r[order])])


def sorted_frontier(r: np.ndarray) -> np.ndarray:
    """The filter of :func:`sfs` over rows that ascend by their rank sums already. Positions, ascending."""
    left = np.arange(len(r))
    kept, size = [], 16
    while len(left):
        head = left[:size]
        head = head[~dominated_by(r[head], r[head])]
        kept.append(head)
        left = left[size:]
        left = left[~dominated_by(r[left], r[head])]
        size = min(2 * size, 2048)
    return np.concatenate(kept) if kept else np.empty(0, np.int64)


def bnl(r: np.ndarray) -> np.ndarray:
    """Block-nested window: each tuple is held against the window, and evicts from it what it dominates."""
    window = np.empty(0, np.int64)
    for i in range(len(r)):
        w = r[window]
        no_worse = (w <= r[i]).all(axis=1)
        if (no_worse & (w < r[i]).any(axis=1)).any():
            continue
        beaten = (r[i] <= w).all(axis=1) & (r[i] < w).any(axis=1)
        window = np.append(window[~beaten], i)
    return np.sort(window)


def dnc(r: np.ndarray, at: np.ndarray | None = None) -> np.ndarray:
    """Divide by the median of a dimension with several values, conquer both halves, take off the high half what the low one dominates."""
    at = np.arange(len(r)) if at is None else at
    if len(at) <= 32:
        return at[~dominated_by(r[at], r[at])]
    spread = r[at].max(axis=0) - r[at].min(axis=0)
    if not spread.any():
        return at
    j = int(spread.argmax())
    v = r[at, j]
    middle = np.median(v)
    low = v <= middle if (v > middle).any() else v < middle
    a, b = dnc(r, at[low]), dnc(r, at[~low])
    return np.sort(np.concatenate([a, b[~dominated_by(r[b], r[a])]]))


def two_dim(r: np.ndarray) -> np.ndarray:
    """Two dimensions: in order of the first, only a new minimum of the second is kept, with its equals."""
    if r.shape[1] != 2:
        raise ValueError("two dimensions only")
    order = np.lexsort((r[:, 1], r[:, 0]))
    s = r[order]
    best_before = np.concatenate([[np.iinfo(np.int64).max], np.minimum.accumulate(s[:, 1])[:-1]]) if len(s) else np.empty(0)
    first = np.searchsorted(s[:, 0], s[:, 0])  # the first of equal x: the minimum before it, and its own y
    keep = (s[:, 1] < best_before[first]) & (s[:, 1] == s[first, 1]) if len(s) else np.empty(0, bool)
    return np.sort(order[keep])


def band(r: np.ndarray, k: int) -> np.ndarray:
    """Positions of the rows that fewer than ``k`` rows dominate, in the order of rank sums: later rows dominate no earlier one."""
    left = np.argsort(r.sum(axis=1), kind="stable")
    kept, size = np.empty(0, np.int64), 256
    while len(left):
        head, left = left[:size], left[size:]
        # the first k dominators of a row are dominated by fewer than k rows, so counting those kept is enough
        kept = np.concatenate([kept, head[(dominators(r[head], r[kept]) + dominators(r[head], r[head])) < k]])
        left = left[dominators(r[left], r[kept]) < k]
        size = min(2 * size, 2048)
    return np.sort(kept)


def dominators(x: np.ndarray, s: np.ndarray) -> np.ndarray:
    """How many rows of ``s`` dominate each row of ``x``."""
    out = np.zeros(len(x), np.int64)
    step = max(1, BLOCK // max(1, len(s)))
    for i in range(0, len(x) if len(s) else 0, step):
        part = x[i : i + step]
        no_worse = (s[None] <= part[:, None]).all(axis=2)
        out[i : i + step] = (no_worse & (s[None] < part[:, None]).any(axis=2)).sum(axis=1)
    return out


KERNELS: dict[str, Callable[[np.ndarray], np.ndarray]] = {"sfs": sfs, "bnl": bnl, "dnc": dnc, "two_dim": two_dim}


Kernel = Callable[[np.ndarray], np.ndarray]


def frontier(columns: list[np.ndarray], local: str | Kernel = "sfs", known: list[np.ndarray] | None = None) -> np.ndarray:
    """Positions of the tuples that neither each other nor ``known`` tuples dominate."""
    n, kernel = len(columns[0]), KERNELS[local] if isinstance(local, str) else local
    if not n:
        return np.empty(0, np.int64)
    if known is None or not len(known[0]):
        return kernel(ranked(columns))
    r = ranked([np.concatenate([a, b.astype(a.dtype)]) for a, b in zip(columns, known)])
    open_ = np.flatnonzero(~dominated_by(r[:n], r[n:]))
    return open_[kernel(r[:n][open_])]


def schema_of(df) -> str:
    return ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in df.schema.fields)


def local_frontiers(d: int, key: str | None = None, local: str | Kernel = "sfs", known: list[np.ndarray] | None = None, boxes: Callable | None = None, batch_rows: int = 50_000) -> Callable[[Iterator], Iterator]:
    """A mapInArrow function: the frontier of the partition, or of each value of ``key`` in it.

    Only survivors are held, and are reduced again whenever as many new rows have come in. ``boxes`` may
    take a table and return the positions to look at.
    """

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        names = d_cols(d)

        def reduce(parts: list):
            t = pa.Table.from_batches(parts)
            if boxes is not None:
                t = boxes(t)
            cols = [t.column(n).to_numpy() for n in names]
            if key is None:
                return t.take(pa.array(frontier(cols, local, known)))
            k = t.column(key).to_numpy()
            order = np.argsort(k, kind="stable")
            edge = np.flatnonzero(np.concatenate([[True], np.diff(k[order]) != 0, [True]])) if len(k) else np.zeros(1, int)
            found = [g[frontier([x[g] for x in cols], local, known)] for g in (order[a:b] for a, b in zip(edge[:-1], edge[1:]))]
            return t.take(pa.array(np.concatenate(found) if found else np.empty(0, np.int64)))

        parts, rows, held = [], 0, 0
        for b in batches:
            parts.append(b)
            rows += b.num_rows
            if rows > max(batch_rows, 2 * held):
                t = reduce(parts)
                parts, rows, held = t.to_batches(), t.num_rows, t.num_rows
        if parts:
            yield from reduce(parts).to_batches(max_chunksize=10_000)

    return run


def partial_then_total(bound: Bound, local: str = "sfs", key: str | None = None, known: list[np.ndarray] | None = None, parts: int = 1, boxes: Callable | None = None):
    """Frontier per partition, then of what is left, per ``key`` or in all: only survivors are shuffled."""
    df, spec = bound.df, schema_of(bound.df)
    first = df.mapInArrow(local_frontiers(bound.d, key, local, known, boxes), spec)
    dealt = first.repartition(parts, key) if key else first.coalesce(1) if parts == 1 else first.repartition(parts)
    return dealt.mapInArrow(local_frontiers(bound.d, key, local), spec)
