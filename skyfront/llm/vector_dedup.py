"""Near-duplicate vectors by hierarchical navigable small-world graphs, one per shard.

Equal vectors are one class. Classes are dealt over shards by hash; each shard's task builds a graph over its
classes and streams the classes of all shards through it. A search keeps a beam of its best
vectors and expands them until none is left to expand; while a whole beam lies within the threshold
it is doubled and the search goes on, so large groups are found whole. Vectors that no path leads to are
linked from their nearest. Before the stream, an audit searches for vectors of all shards and for
probes set at the threshold from vectors of the shard, and compares with brute force, no vector counting as
its own link; the beam of all queries doubles until the audit finds the wanted share of links, over all
and in the mean by query. Every hit is verified in double precision.

Graphs are built and searched in batches: all queries of a batch take each step together.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..runtime import c, cut, ship
from .common import components, forest, salted_lookup


class Graph:
    """Unit vectors (float32) in layers; layer 0 holds all, each higher one a random sixteenth of the one below."""

    def __init__(self, vectors: np.ndarray, links: int = 10, beam: int = 40, seed: int = 9):
        self.x, self.links = vectors, links
        n = len(vectors)
        rng = np.random.default_rng(seed)
        level = np.minimum((-np.log(1 - rng.random(n)) / np.log(16)).astype(int), 5) if n else np.empty(0, int)
        order = np.lexsort((rng.random(n), -level))  # higher layers first: these are entered from
        self.x, self.label = vectors[order], order
        level = level[order]
        self.counts = [int((level >= k).sum()) for k in range(int(level.max(initial=0)) + 1)]
        self.near = [np.full((m, links * (2 if k == 0 else 1)), -1, np.int32) for k, m in enumerate(self.counts)]
        for k in range(len(self.counts) - 1, -1, -1):
            self._build(k, beam)
        self._repair(beam)

    def reached(self) -> np.ndarray:
        """Which vectors some path of layer 0 leads to from where searches enter it."""
        seen = np.zeros(len(self.x), bool)
        todo = np.arange(self.counts[1] if len(self.counts) > 1 else min(1, len(self.x)))
        while len(todo):
            seen[todo] = True
            found = np.unique(self.near[0][todo])
            todo = found[(found >= 0) & ~seen[np.maximum(found, 0)]]
        return seen

    def _repair(self, beam: int) -> None:
        """Give every vector out of reach a link from the nearest one found in reach."""
        seen = self.reached()
        while not seen.all():
            lost = np.flatnonzero(~seen)
            for s in range(0, len(lost), 1024):
                some = lost[s : s + 1024]
                hosts = self.beam(self.x[some], 0, beam)[0][:, 0]  # a search meets vectors in reach only
                while len(some):
                    free = (self.near[0][hosts] < 0).argmax(axis=1)
                    if (self.near[0][hosts, free] >= 0).any():
                        self.near[0] = np.concatenate([self.near[0], np.full((len(self.x), 2), -1, self.near[0].dtype)], axis=1)
                        continue
                    once = np.unique(hosts, return_index=True)[1]  # a host takes one at a time
                    self.near[0][hosts[once], free[once]] = some[once]
                    left = np.ones(len(some), bool)
                    left[once] = False
                    some, hosts = some[left], hosts[left]
            seen = self.reached()

    def _build(self, k: int, beam: int) -> None:
        m, near = self.counts[k], self.near[k]
        done = 0
        while done < m:
            batch = np.arange(done, min(m, max(done + 32, min(2 * done, done + 1024))))
            q = self.x[batch]
            ids, sims = [], []
            if done:
                a, s = self.beam(q, k, min(beam, done), top=done)
                ids.append(a)
                sims.append(s)
            own = q @ q.T
            own[np.arange(len(batch)), np.arange(len(batch))] = -2
            own[np.triu_indices(len(batch))] = -2  # earlier ones of the batch only; links back follow
            w = min(beam, len(batch))
            best = np.argpartition(-own, w - 1, axis=1)[:, :w]
            s = np.take_along_axis(own, best, axis=1)
            ids.append(np.where(s > -2, batch[best], -1))
            sims.append(s)
            ids, sims = np.concatenate(ids, axis=1), np.concatenate(sims, axis=1)
            picked = self._diverse(ids, np.where(ids < 0, -2, sims), self.links)
            near[batch, : self.links] = picked
            done = int(batch[-1]) + 1
            self._link_back(k, np.repeat(batch, picked.shape[1]), picked.ravel())

    def _diverse(self, ids: np.ndarray, sims: np.ndarray, most: int) -> np.ndarray:
        """Of each row's candidates those that are closer to the vector than to any picked before; then the closest others."""
        order = np.argsort(-sims, axis=1, kind="stable")[:, : 3 * most]
        ids, sims = np.take_along_axis(ids, order, axis=1), np.take_along_axis(sims, order, axis=1)
        v = self.x[np.maximum(ids, 0)]
        between = np.einsum("bid,bjd->bij", v, v)
        rows, width = ids.shape
        chosen = np.zeros((rows, width), bool)
        for j in range(width):
            blocked = (chosen[:, :j] & (between[:, j, :j] > sims[:, j, None])).any(axis=1) if j else False
            chosen[:, j] = (ids[:, j] >= 0) & np.logical_not(blocked) & (chosen[:, :j].sum(axis=1) < most)
        rank = np.where(chosen, 0, 1) * width + np.arange(width)
        take = np.argsort(rank, axis=1)[:, :most]
        out = np.take_along_axis(ids, take, axis=1)
        if out.shape[1] < most:
            out = np.concatenate([out, np.full((rows, most - out.shape[1]), -1)], axis=1)
        return out

    def _link_back(self, k: int, new: np.ndarray, to: np.ndarray) -> None:
        near = self.near[k]
        new, to = new[to >= 0], to[to >= 0]
        if not len(to):
            return
        targets, flat = np.unique(to, return_inverse=True)
        order = np.argsort(flat, kind="stable")
        flat, new = flat[order], new[order]
        at = np.arange(len(flat)) - np.searchsorted(flat, flat)
        keep = at < 4 * near.shape[1]
        flat, new, at = flat[keep], new[keep], at[keep]
        for s in range(0, len(targets), 2048):
            rows = targets[s : s + 2048]
            here = (flat >= s) & (flat < s + 2048)
            wide = np.full((len(rows), int(at[here].max()) + 1), -1, np.int64)
            wide[flat[here] - s, at[here]] = new[here]
            ids = np.concatenate([near[rows], wide], axis=1)
            sims = np.einsum("bd,bjd->bj", self.x[rows], self.x[np.maximum(ids, 0)])
            near[rows] = self._diverse(ids, np.where(ids < 0, -2, sims), near.shape[1])

    def beam(self, q: np.ndarray, k: int, width: int, top: int | None = None, entry: np.ndarray | None = None, expand: int = 3) -> tuple[np.ndarray, np.ndarray]:
        """The ``width`` best of layer k (its first ``top`` vectors) found for each query, best first."""
        if entry is None:
            entry = self._descend(q, k, top)
        near, rows = self.near[k], np.arange(len(q))[:, None]
        ids = np.full((len(q), width), -1, np.int64)
        ids[:, 0] = entry
        sims = np.full((len(q), width), -2, np.float32)
        sims[:, 0] = np.einsum("bd,bd->b", q, self.x[entry])
        open_ = ids >= 0
        live = np.arange(len(q))
        while len(live):
            i, s, o = ids[live], sims[live], open_[live]
            e = min(expand, width)
            pick = np.argpartition(-np.where(o, s, -3), e - 1, axis=1)[:, :e]
            r = np.arange(len(live))[:, None]
            source = np.where(o[r, pick], i[r, pick], -1)
            o[r, pick] = False
            found = np.where(source[:, :, None] >= 0, near[np.maximum(source, 0)], -1).reshape(len(live), -1)
            found.sort(axis=1)
            found[:, 1:][found[:, 1:] == found[:, :-1]] = -1
            if top is not None:
                found[found >= top] = -1
            found[(found[:, :, None] == i[:, None, :]).any(axis=2)] = -1
            sim = np.einsum("bd,bjd->bj", q[live], self.x[np.maximum(found, 0)])
            sim[found < 0] = -2
            ids2, sims2 = np.concatenate([i, found], axis=1), np.concatenate([s, sim], axis=1)
            open2 = np.concatenate([o, found >= 0], axis=1)
            best = np.argsort(-sims2, axis=1, kind="stable")[:, :width]
            ids[live], sims[live], open_[live] = ids2[r, best], sims2[r, best], open2[r, best]
            live = live[open_[live].any(axis=1)]
        del rows
        return ids, sims

    def _descend(self, q: np.ndarray, k: int, top: int | None) -> np.ndarray:
        entry = np.zeros(len(q), np.int64)
        for j in range(len(self.counts) - 1, k, -1):
            entry = self.beam(q, j, 4, entry=entry)[0][:, 0]
        return entry if top is None else np.where(entry < top, entry, 0)

    def within(self, q: np.ndarray, least: float, width: int) -> tuple[np.ndarray, np.ndarray]:
        """(query, vector) for all found with a similarity of ``least`` or more."""
        n = len(self.x)
        out_q, out_v = [], []
        todo, entry = np.arange(len(q)), self._descend(q, 0, None)
        while len(todo):
            width = min(width, n)
            ids, sims = self.beam(q[todo], 0, width, entry=entry)
            full = (sims[:, -1] >= least) & (width < n)
            r, s = np.nonzero((sims >= least) & ~full[:, None])
            out_q.append(todo[r])
            out_v.append(self.label[ids[r, s]])
            todo, entry, width = todo[full], ids[full, 0], 2 * width
        return np.concatenate(out_q) if out_q else todo, np.concatenate(out_v) if out_v else todo


def probes(x: np.ndarray, least: float, seed: int = 9) -> np.ndarray:
    """For each unit vector one at a cosine between ``least`` and half-way to 1, in a random direction: a link that a search has to find."""
    rng = np.random.default_rng(seed)
    side = rng.normal(size=x.shape)
    side -= (side * x).sum(axis=1, keepdims=True) * x
    side /= np.maximum(np.sqrt((side * side).sum(axis=1, keepdims=True)), 1e-12)
    cosine = least + (1 - least) * rng.uniform(0.02, 0.5, (len(x), 1))
    out = cosine * x + np.sqrt(1 - cosine**2) * side
    return out / np.sqrt((out * out).sum(axis=1, keepdims=True))


def audit(graph: Graph, q: np.ndarray, own: np.ndarray, least: float, width: int) -> tuple[float, float, int]:
    """(share of links found, the same in the mean by query, links) of ``q`` against brute force; ``own`` is the place of a query's own vector, or -1."""
    truth = np.zeros(len(q), np.int64)
    for i in range(0, len(q), 64):
        hit = q[i : i + 64] @ graph.x.T >= least
        mine = own[i : i + 64]
        inside = np.flatnonzero(mine >= 0)
        hit[inside, mine[inside]] = False
        truth[i : i + 64] = hit.sum(axis=1)
    a, b = graph.within(q, least, width)
    place = np.empty(len(graph.x), np.int64)
    place[graph.label] = np.arange(len(graph.x))
    found = np.bincount(a[place[b] != own[a]], minlength=len(q))
    some = truth > 0
    if not some.any():
        return 1.0, 1.0, 0
    share = np.minimum(found[some], truth[some]) / truth[some]
    return float(np.minimum(found, truth).sum() / truth.sum()), float(share.mean()), int(truth.sum())


def audited_width(graph: Graph, q: np.ndarray, own: np.ndarray, least: float, wanted: float, width: int = 16) -> int:
    """The smallest beam, doubling, that finds the wanted share of the links of ``q``, over all and by query."""
    while width < len(graph.x) and min(audit(graph, q, own, least, width)[:2]) < wanted:
        width *= 2
    return width


def search_shard(index: np.ndarray, index_id: np.ndarray, weight: np.ndarray, queries: Iterator[tuple[np.ndarray, np.ndarray]], least: float, wanted: float, sample: tuple[np.ndarray, np.ndarray] | None = None, audited: int = 512) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    """For each block of queries: their ids, the weights of what they link to, and links reduced to a forest.

    ``sample`` (ids, vectors) are audited besides probes around ``audited`` vectors of the shard.
    """

    def unit(v: np.ndarray) -> np.ndarray:
        d = v.astype(np.float64)
        d /= np.abs(d).max(axis=1, keepdims=True)
        return d / np.sqrt((d * d).sum(axis=1, keepdims=True))

    exact = unit(index)
    graph = Graph(exact.astype(np.float32))
    near = least - 1e-5  # single precision decides what is verified, double precision what is linked
    some = np.random.default_rng(9).permutation(len(exact))[:audited]
    q, own = probes(exact[some], least), np.full(len(some), -1)
    if sample is not None and len(sample[0]):
        place = np.empty(len(exact), np.int64)
        place[graph.label] = np.arange(len(exact))
        at = {int(i): int(place[k]) for k, i in enumerate(index_id)}
        q, own = np.concatenate([q, unit(sample[1])]), np.concatenate([own, [at.get(int(i), -1) for i in sample[0]]])
    width = audited_width(graph, q.astype(np.float32), own, near, wanted)
    for ids, vectors in queries:
        q = unit(vectors)
        a, b = graph.within(q.astype(np.float32), near, width)
        keep = (ids[a] != index_id[b])
        a, b = a[keep], b[keep]
        if len(a):
            cosine = np.concatenate([(q[a[s : s + 65536]] * exact[b[s : s + 65536]]).sum(axis=1) for s in range(0, len(a), 65536)])
            a, b = a[cosine >= least], b[cosine >= least]
        linked = np.bincount(a, weights=weight[b], minlength=len(ids)).astype(np.int64)
        yield ids, linked, *forest(ids[a], index_id[b])


def near_duplicate_vectors(df: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", least: float = 0.95, shards: int = 8, shard_rows: int = 500_000, wanted: float = 0.98, sampled: int = 1024) -> DataFrame:
    """One row per input row: id, n_links, component_id, kept.

    Rows with a cosine of ``least`` or more are linked (found by search; never below it). n_links counts other
    rows, copies included; component_id is the smallest id reachable. Vectors that are null, zero, or
    hold nulls or non-finite components link with nothing, nor do vectors of different lengths. A
    null id counts as no id: it cannot name a component. Repeated ids are rows like others. There
    are ``shards`` shards, or as many as keep each to ``shard_rows`` distinct vectors; every vector is sent to
    each, single-precision ones as they are. ``sampled`` vectors of all shards are in every shard's audit.
    """
    ship(df.sparkSession)
    v = F.transform(c(vector_col), lambda x: x.cast("double"))
    rows = df.select(c(id_col).alias("__id"), v.alias("__v"))
    fine = F.col("__v").isNotNull() & F.forall("__v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists("__v", lambda x: x != 0)
    rows = cut(rows.withColumn("__fine", F.coalesce(fine, F.lit(False))))
    valid = rows.where("__fine")
    classes = valid.groupBy("__v").agg(F.min("__id").alias("first"), F.count("*").alias("n"))
    classes = cut(classes.withColumn("node", F.monotonically_increasing_id()))
    count = classes.count()
    n_shards = max(shards, -(-count // shard_rows))
    home = F.pmod(F.xxhash64(F.lit(9), "node"), F.lit(n_shards)).cast("int")
    single = df.schema[vector_col].dataType.simpleString() == "array<float>"
    fields = ["node", "n", F.col("__v").cast("array<float>" if single else "array<double>").alias("v")]
    drawn = classes.select("node", "__v").orderBy(F.xxhash64(F.lit(11), "node")).limit(sampled).collect()
    samples: dict[int, tuple[np.ndarray, np.ndarray]] = {}
    for size in {len(r["__v"]) for r in drawn}:
        mine = [r for r in drawn if len(r["__v"]) == size]
        samples[size] = np.array([r["node"] for r in mine]), np.array([r["__v"] for r in mine])
    index = classes.select(home.alias("shard"), F.lit(0).alias("query"), *fields)
    asked = classes.select(F.explode(F.sequence(F.lit(0), F.lit(n_shards - 1))).alias("shard"), F.lit(1).alias("query"), *fields)
    dealt = index.unionByName(asked).repartitionById(n_shards, F.col("shard")).sortWithinPartitions("query")

    def search(batches: Iterator) -> Iterator:
        import pyarrow as pa

        held: list = []  # the index rows come first

        def matrix(column) -> np.ndarray:
            return column.flatten().to_numpy().reshape(len(column), -1)

        def parts() -> Iterator:
            for b in batches:
                k = int(np.searchsorted(b.column("query").to_numpy(), 1))
                if k:
                    held.append(b.slice(0, k))
                if k < b.num_rows:
                    yield b.slice(k)

        def by_length(b) -> dict[int, object]:
            import pyarrow.compute as pc

            size = pc.list_value_length(b.column("v"))
            return {x: b.filter(pc.equal(size, x)) for x in pc.unique(size).to_pylist()}

        stream = parts()
        first = next(stream, None)
        if first is None or not held:
            return
        whole = pa.Table.from_batches(held).combine_chunks().to_batches(max_chunksize=1 << 30)[0]
        blocks: dict[int, list] = {}
        engines: dict[int, Iterator] = {}

        def queue(size: int) -> Iterator:
            while True:
                yield blocks[size].pop()

        for size, b in by_length(whole).items():
            blocks[size] = []
            engines[size] = search_shard(matrix(b.column("v")), b.column("node").to_numpy(), b.column("n").to_numpy(), queue(size), least, wanted, samples.get(size))
        block: object = first
        while block is not None:
            for size, b in by_length(block).items():
                for s in range(0, b.num_rows if size in engines else 0, 512):
                    some = b.slice(s, 512)
                    blocks[size].append((some.column("node").to_numpy(), matrix(some.column("v"))))
                    ids, linked, x, y = next(engines[size])
                    ids, linked = ids[linked > 0], linked[linked > 0]
                    n, m = len(ids), len(x)
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([ids, x])), pa.array(np.concatenate([np.full(n, -1), y])), pa.array(np.concatenate([linked, np.zeros(m, np.int64)]))], ["a", "b", "links"])
            block = next(stream, None)

    found = cut(dealt.mapInArrow(search, "a long, b long, links long"))
    links = found.where("b < 0").groupBy(F.col("a").alias("node")).agg(F.sum("links").alias("links"))
    roots = components(found.where("b >= 0").select("a", "b"))
    placed = classes.join(links, "node", "left").join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    placed = cut(placed.select("__v", "root", "first", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links")))
    best = placed.groupBy("root").agg(F.min("first").alias("component_id"))
    labelled = cut(salted_lookup(placed, best, ["root"]).select("__v", "n_links", "component_id"))
    out = salted_lookup(valid, labelled, ["__v"]).select("__id", "n_links", "component_id")
    alone = rows.where("not __fine").select("__id", F.lit(0).cast("long").alias("n_links"), F.col("__id").alias("component_id"))
    out = out.unionByName(alone)
    return out.select(F.col("__id").alias(id_col), "n_links", "component_id", F.coalesce(F.col("__id") == F.col("component_id"), F.lit(False)).alias("kept"))
