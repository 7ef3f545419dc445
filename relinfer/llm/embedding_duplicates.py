"""Near-duplicate embeddings by hierarchical navigable small-world graphs, one for each shard of a label's vectors.

Equal vectors of a label are one point with a count. Shards hold near points: a label that exceeds one shard gets pivots (a
bounded sample of its points), every point belongs to the cell of its nearest pivot, and a cell that is too large is cut by
hash. Every shard's points query their own graph, and the graphs of all other shards of the label but those that the triangle
inequality rules out: from a point's angles to the pivots and the angles that a cell spans follows whether anything in the cell
can lie within the threshold, so a skip loses nothing. Of two shards only one queries the other, and a hit counts for both ends.

A visit is greedy descent through the upper layers, a beam search on the ground layer, and from there a walk to every neighbour
within the threshold. Before that the graph is audited: some of its points, some points planted next to others right at the
threshold, and some of each batch of queries are compared with all points, and while a pair is missed the beam is doubled.
Hits are verified in double precision; a visit returns how many vectors each point links with and a spanning forest of its
links, so a group of near copies costs its size. Components are found from the forests.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .components import components
from .shared import bounded_batches, codes, cut

THRESHOLD = 0.98
#: Points in a shard and in a batch that looks for its cells, on average.
SHARD = 4096
#: Pivots of a label, and queries from other shards that one task puts to a graph, on average.
PIVOTS, QUEUE = 256, 1 << 16
#: Links of a point on upper layers (twice that on the ground; lists are pruned once SLACK longer), beam of insertion, first beam of queries.
LINKS, SLACK, BUILD_BEAM, BEAM = 12, 8, 48, 32
#: One query in so many is audited, and so many planted points.
AUDIT, PLANTED = 16, 64
#: Rounding of angles and cosines that a skip allows for.
_ROOM = 1e-6


class Graph:
    """A layered proximity graph over unit vectors, searched by cosine."""

    def __init__(self, points: np.ndarray, links: int = LINKS, beam: int = BUILD_BEAM):
        self.points, self.links = points, links
        n = len(points)
        u = (codes(n, 77) >> np.uint64(11)).astype(np.float64) / (1 << 53)
        self.level = np.floor(-np.log(np.maximum(u, 1e-12)) / np.log(links)).astype(int)
        self.near: list[dict[int, np.ndarray]] = [{} for _ in range(int(self.level.max()) + 1 if n else 1)]
        self.entry = 0
        for i in range(n):
            self._insert(i, beam)
        self._both_ways()

    def _both_ways(self) -> None:
        """Ground-layer links are walked in both directions, so a point that all its neighbours have dropped is still reached."""
        ground = self.near[0]
        if not ground:
            return
        out = np.repeat(np.fromiter(ground, np.int64, len(ground)), [len(v) for v in ground.values()])
        to = np.concatenate(list(ground.values()))
        pairs = np.unique(np.concatenate((np.stack((out, to), 1), np.stack((to, out), 1))), axis=0)
        ends = np.searchsorted(pairs[:, 0], np.arange(len(self.points) + 1))
        for i in ground:
            ground[i] = pairs[ends[i] : ends[i + 1], 1]

    def _insert(self, i: int, beam: int) -> None:
        top = int(self.level[i])
        if i == 0:
            for layer in range(top + 1):
                self.near[layer][0] = np.zeros(0, np.int64)
            return
        q, at, high = self.points[i], self.entry, int(self.level[self.entry])
        for layer in range(high, top, -1):
            at = self._descend(q, at, layer)
        entry = [at]
        for layer in range(min(top, high), -1, -1):
            found = self.search(q, entry, beam, layer)
            most = self.links * (2 if layer == 0 else 1)
            chosen = self._choose(found, self.links)
            self.near[layer][i] = np.array(chosen, np.int64)
            for j in chosen:
                old = np.append(self.near[layer][j], i)
                if len(old) > most + SLACK:
                    sims = self.points[old] @ self.points[j]
                    order = np.argsort(-sims, kind="stable")
                    old = np.array(self._choose(list(zip(sims[order].tolist(), old[order].tolist(), strict=True)), most), np.int64)
                self.near[layer][j] = old
            entry = [x for _, x in found]
        for layer in range(high + 1, top + 1):
            self.near[layer][i] = np.zeros(0, np.int64)
        if top > high:
            self.entry = i

    def _choose(self, found: list[tuple[float, int]], most: int) -> list[int]:
        """Neighbours in different directions: one is taken unless a taken one is nearer to it than the point is. The nearest others fill up."""
        ids = np.array([x for _, x in found], np.int64)
        between = self.points[ids] @ self.points[ids].T
        taken: list[int] = []
        for k, (s, _) in enumerate(found):
            if len(taken) == most:
                break
            if not taken or between[k, taken].max() < s:
                taken.append(k)
        have = set(taken)
        taken += [k for k in range(len(found)) if k not in have][: most - len(taken)]
        return [found[k][1] for k in taken]

    def _descend(self, q: np.ndarray, at: int, layer: int) -> int:
        best = float(self.points[at] @ q)
        while True:
            around = self.near[layer].get(at)
            if around is None or not len(around):
                return at
            sims = self.points[around] @ q
            k = int(np.argmax(sims))
            if sims[k] <= best:
                return at
            best, at = float(sims[k]), int(around[k])

    def search(self, q: np.ndarray, entry: list[int], beam: int, layer: int = 0) -> list[tuple[float, int]]:
        """The beam's (similarity, point) pairs, best first."""
        near, points = self.near[layer], self.points
        seen = np.zeros(len(points), bool)
        entry = [e for e in entry if e in near] or entry[:1]
        seen[entry] = True
        sims = points[entry] @ q
        todo = [(-s, e) for s, e in zip(sims.tolist(), entry, strict=True)]
        heapq.heapify(todo)
        best = [(s, e) for s, e in zip(sims.tolist(), entry, strict=True)]
        heapq.heapify(best)
        while len(best) > beam:
            heapq.heappop(best)
        while todo:
            s, e = heapq.heappop(todo)
            if len(best) >= beam and -s < best[0][0]:
                break
            around = near.get(e)
            if around is None:
                continue
            around = around[~seen[around]]
            if not len(around):
                continue
            seen[around] = True
            for s2, j in zip((points[around] @ q).tolist(), around.tolist(), strict=True):
                if len(best) < beam:
                    heapq.heappush(best, (s2, j))
                    heapq.heappush(todo, (-s2, j))
                elif s2 > best[0][0]:
                    heapq.heapreplace(best, (s2, j))
                    heapq.heappush(todo, (-s2, j))
        return sorted(best, reverse=True)

    def within(self, q: np.ndarray, least: float, beam: int, at: int | None = None) -> np.ndarray:
        """Points at least this similar that a beam search and a walk from its finds reach. at: a point to begin at."""
        if at is None:
            at = self.entry
            for layer in range(len(self.near) - 1, 0, -1):
                if at in self.near[layer]:
                    at = self._descend(q, at, layer)
        found = self.search(q, [at], beam)
        hit = {x for s, x in found if s >= least}
        todo = list(hit)
        while todo:
            around = np.unique(np.concatenate([self.near[0][x] for x in todo]))
            around = around[self.points[around] @ q >= least]
            todo = [x for x in around.tolist() if x not in hit]
            hit.update(todo)
        return np.fromiter(hit, np.int64, len(hit))


def _number(embeddings: DataFrame) -> str:
    """How components travel: as they are given, 32 or 64 bits."""
    kind = embeddings.schema["embedding"].dataType
    return "<f4" if isinstance(getattr(kind, "elementType", None), T.FloatType) else "<f8"


def points(embeddings: DataFrame) -> DataFrame:
    """Every row's vec_id, label, and its vector as bytes: null where it cannot link (no id, no label, empty, zero, a component null or not finite)."""
    number = _number(embeddings)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raw = []
            for i, label, v in zip(*(b.column(c).to_pylist() for c in ("vec_id", "label", "embedding")), strict=True):
                x = np.array(v, np.float64) if i is not None and label is not None and v and None not in v else np.zeros(1)
                raw.append((x + 0.0).astype(number).tobytes() if np.isfinite(x).all() and x.any() else None)
            yield pa.RecordBatch.from_arrays([b.column("vec_id"), b.column("label"), pa.array(raw, pa.binary())], names=["vec_id", "label", "vector"])

    return embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label").cast("string").alias("label"), "embedding").mapInArrow(run, "vec_id long, label string, vector binary")


def _unit(raw: bytes, dim: int, number: str) -> np.ndarray:
    x = np.frombuffer(raw, number).reshape(-1, dim // np.dtype(number).itemsize).astype(np.float64)
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]


def _angles(x: np.ndarray) -> np.ndarray:
    return np.arccos(np.clip(x, -1, 1))


class Shard:
    """A graph with the beam that its audits have found to be wide enough."""

    def __init__(self, unit: np.ndarray, least: float, audit: int = AUDIT, planted: int = PLANTED):
        self.graph, self.unit, self.least, self.audit, self.beam = Graph(unit), unit, least, audit, BEAM
        n, dim = unit.shape
        rng = np.random.default_rng(n)
        own = rng.choice(n, -(-n // audit), replace=False)
        self._widen(unit[own], [np.flatnonzero(unit @ q >= least) for q in unit[own]], own)
        near = rng.choice(n, min(n, planted), replace=False)
        away = rng.normal(size=(len(near), dim))
        away -= np.einsum("ij,ij->i", away, unit[near])[:, None] * unit[near]
        length = np.sqrt(np.einsum("ij,ij->i", away, away))
        near, away, length = near[length > 1e-9], away[length > 1e-9], length[length > 1e-9]
        cos = min(1.0, least + 1e-6)
        queries = cos * unit[near] + np.sqrt(1 - cos * cos) * away / length[:, None]
        self._widen(queries, [np.array([i]) for i in near])

    def _widen(self, queries: np.ndarray, truth: list[np.ndarray], at: np.ndarray | None = None) -> None:
        """Doubles the beam until every query finds what is near it."""
        todo = list(range(len(queries)))
        while todo and self.beam < len(self.unit):
            todo = [k for k in todo if len(np.setdiff1d(truth[k], self.graph.within(queries[k], self.least, self.beam, None if at is None else int(at[k]))))]
            if todo:
                self.beam *= 2

    def _true(self, q: np.ndarray, hits: np.ndarray) -> np.ndarray:
        return hits[np.einsum("ij,j->i", self.unit[hits], q) >= self.least + 1e-9] if len(hits) else hits

    def among(self) -> np.ndarray:
        """Which points link with each other."""
        n = len(self.unit)
        out = np.zeros((n, n), bool)
        for i in range(n):
            out[i, self._true(self.unit[i], self.graph.within(self.unit[i], self.least, self.beam, i))] = True
        out |= out.T
        np.fill_diagonal(out, False)
        return out

    def hits(self, queries: np.ndarray) -> list[np.ndarray]:
        """Points that link with each of some queries from elsewhere."""
        some = queries[:: self.audit]
        self._widen(some, [np.flatnonzero(self.unit @ q >= self.least) for q in some])
        return [self._true(q, self.graph.within(q, self.least, self.beam)) for q in queries]


class _Forest:
    def __init__(self) -> None:
        self.up: dict[int, int] = {}

    def root(self, x: int) -> int:
        self.up.setdefault(x, x)
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.root(a), self.root(b)
        if a == b:
            return False
        self.up[max(a, b)] = min(a, b)
        return True


_PIECE = "label string, dim int, cell int, sub int, kind int, origin int, size int, nodes array<long>, times array<long>, vectors binary"


def _cells(b: pa.RecordBatch, k: int, number: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A batch's points, their cosines with the pivots, and their cells."""
    dim = b.column("dim")[k].as_py()
    unit = _unit(b"".join(b.column("vectors")[k].as_py()), dim, number)
    pivots = b.column("pivots")[k].as_py()
    cos = unit @ _unit(b"".join(pivots), dim, number).T if pivots else np.ones((len(unit), 1))
    return unit, cos, np.argmax(cos, axis=1)


def _wanted(cos: np.ndarray, between: np.ndarray, cell: np.ndarray, low: np.ndarray, high: np.ndarray, threshold: float) -> np.ndarray:
    """For each point and cell, whether the cell may hold anything within the threshold of the point.

    Something that near differs by at most the threshold's angle in its angle to the pivot, which the cell bounds on either side;
    and as it lies nearer to its own pivot than to the point's, the point cannot be farther beyond the middle of the two than the
    threshold's chord.
    """
    angle, most, chord = _angles(cos), np.arccos(threshold) + _ROOM, np.sqrt(2 - 2 * threshold) + _ROOM
    beyond = cos[np.arange(len(cos)), cell][:, None] - cos
    return (angle <= high + most) & (angle >= low - most) & (beyond <= chord * between[cell] + _ROOM)


def pieces(batches_of: DataFrame, threshold: float, shard: int, number: str) -> DataFrame:
    """Packed rows for shards: their points (kind 0) and queries from elsewhere (kind 1). batches_of has pivots and cells with each batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(b.num_rows):
                unit, cos, cell = _cells(b, k, number)
                dim, raw = b.column("dim")[k].as_py(), np.frombuffer(b"".join(b.column("vectors")[k].as_py()), np.uint8).reshape(len(unit), -1)
                nodes, times = (np.array(b.column(c)[k].as_py()) for c in ("nodes", "times"))
                width = cos.shape[1]
                parts, low, high = np.zeros(width, np.int64), np.zeros(width), np.full(width, -np.inf)
                for c in b.column("cells")[k].as_py():
                    parts[c["cell"]], low[c["cell"]], high[c["cell"]] = -(-c["n"] // shard), c["low"], c["high"]
                pivots = b.column("pivots")[k].as_py()
                p = _unit(b"".join(pivots), dim, number) if pivots else unit[:1]
                between = np.sqrt(np.maximum(0, 2 - 2 * (p @ p.T)))
                sub = ((codes_of(nodes) >> np.uint64(8)) % parts[cell].astype(np.uint64)).astype(np.int64)
                to = _wanted(cos, between, cell, low, high, threshold)
                out: list[tuple] = []

                def add(c: int, s: int, kind: int, at: np.ndarray, b=b, k=k, dim=dim, raw=raw, nodes=nodes, times=times, out=out) -> None:
                    if len(at):
                        out.append((b.column("label")[k].as_py(), dim, c, s, kind, b.column("batch")[k].as_py(), len(at), nodes[at], times[at], raw[at].tobytes()))

                for c in np.flatnonzero(parts).tolist():
                    own = cell == c
                    lower = np.flatnonzero(to[:, c] & (cell < c))
                    for s in range(int(parts[c])):
                        add(c, s, 0, np.flatnonzero(own & (sub == s)))
                        # of two shards the lower one queries
                        add(c, s, 1, np.concatenate((lower, np.flatnonzero(own & (sub < s)))))
                cols = list(zip(*out, strict=True))
                kinds = (pa.string(), *[pa.int32()] * 6, pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["label", "dim", "cell", "sub", "kind", "origin", "size", "nodes", "times", "vectors"])

    return batches_of.mapInArrow(run, _PIECE)


def codes_of(nodes: np.ndarray) -> np.ndarray:
    x = nodes.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)


def visits(dealt: DataFrame, threshold: float, audit: int, number: str) -> DataFrame:
    """node and links, or node and with (a link of a spanning forest), of shards whose points come before their queries."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, members, shard = None, [], None
        forest, edges, found = _Forest(), [], []

        def rows() -> pa.RecordBatch:
            a, e = zip(*edges, strict=True) if edges else ((), ())
            n, m = zip(*found, strict=True) if found else ((), ())
            edges.clear(), found.clear()
            return pa.RecordBatch.from_arrays([pa.array([*n, *a], pa.int64()), pa.array([*m, *[None] * len(a)], pa.int64()), pa.array([*[None] * len(n), *e], pa.int64())], names=["node", "links", "with"])

        def opened() -> Shard:
            nonlocal nodes, times, totals
            nodes, times = (np.concatenate([m[c] for m in members]) for c in (0, 1))
            made = Shard(np.concatenate([m[2] for m in members]), threshold - 1e-9, audit)
            totals = np.zeros(len(nodes), np.int64)
            if key[-1] == 0:  # the points' own links are found in one part
                linked = made.among()
                totals += linked @ times
                for i in range(len(nodes)):
                    edges.extend((int(nodes[i]), int(nodes[j])) for j in np.flatnonzero(linked[i, :i]) if forest.join(int(nodes[i]), int(nodes[j])))
            return made

        def closed() -> None:
            found.extend((int(n), int(t)) for n, t in zip(nodes, totals, strict=True) if t or key[-1] == 0)

        nodes = times = totals = np.zeros(0, np.int64)
        for b in batches:
            for k in range(b.num_rows):
                at = tuple(b.column(c)[k].as_py() for c in ("label", "dim", "cell", "sub", "part"))
                if at != key:
                    if members:
                        shard = shard or opened()
                        closed()
                        yield rows()
                    key, members, shard, forest = at, [], None, _Forest()
                piece = (*(np.array(b.column(c)[k].as_py()) for c in ("nodes", "times")), _unit(b.column("vectors")[k].as_py(), at[1], number))
                if b.column("kind")[k].as_py() == 0:
                    members.append(piece)
                    continue
                shard = shard or opened()
                for node, count, hits in zip(piece[0].tolist(), piece[1].tolist(), shard.hits(piece[2]), strict=True):
                    if len(hits):
                        totals[hits] += count
                        found.append((node, int(times[hits].sum())))
                        edges.extend((node, h) for h in nodes[hits].tolist() if forest.join(node, h))
                yield rows()
        if members:
            shard = shard or opened()
            closed()
            yield rows()

    return dealt.mapInArrow(run, "node long, links long, with long")


def links(alike: DataFrame, threshold: float, shard: int, audit: int, pivots: int, number: str) -> DataFrame:
    """(node, links) and (node, with) rows for classes of equal vectors: node, label, dim, times, vector."""
    spark = alike.sparkSession
    per_label = alike.groupBy("label", "dim").agg(F.count("*").alias("count"))
    sized = alike.join(per_label, ["label", "dim"])
    some = F.least(F.ceil(F.col("count") / shard), F.lit(pivots))
    chance = F.pmod(F.xxhash64("node", F.lit("pivot")), F.lit(1 << 40)) / float(1 << 40)
    # a sample of twice as many on average, of which the lowest are taken
    chosen = sized.where((F.col("count") > shard) & (chance * F.col("count") <= 2 * some)).groupBy("label", "dim", "count").agg(F.sort_array(F.collect_list(F.struct(chance.alias("chance"), "node", "vector"))).alias("p"))
    chosen = chosen.select("label", "dim", F.slice("p.vector", F.lit(1), some.cast("int")).alias("pivots"))
    # a batch is bounded on average; it becomes one packed row
    batch = F.pmod(F.xxhash64("node", F.lit("batch")), F.ceil(F.col("count") / shard)).cast("int").alias("batch")
    rows = F.sort_array(F.collect_list(F.struct("node", "times", "vector"))).alias("r")
    packed = sized.select("label", "dim", batch, "node", "times", "vector").groupBy("label", "dim", "batch").agg(rows)
    packed = packed.select("label", "dim", "batch", F.col("r.node").alias("nodes"), F.col("r.times").alias("times"), F.col("r.vector").alias("vectors"))
    packed = cut(packed.join(chosen, ["label", "dim"], "left"), "vec-batches", clean=True)

    def spans(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k in range(b.num_rows):
                unit, cos, cell = _cells(b, k, number)
                angle = _angles(cos[np.arange(len(unit)), cell])
                at = np.unique(cell)
                n = len(at)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([b.column("label")[k].as_py()] * n, pa.string()), pa.array([b.column("dim")[k].as_py()] * n, pa.int32()), pa.array(at.astype(np.int32))]
                    + [pa.array([f(angle[cell == c]) for c in at]) for f in (len, min, max)],
                    names=["label", "dim", "cell", "n", "low", "high"],
                )

    spread = packed.mapInArrow(spans, "label string, dim int, cell int, n long, low double, high double").groupBy("label", "dim", "cell").agg(F.sum("n").alias("n"), F.min("low").alias("low"), F.max("high").alias("high"))
    # at most `pivots` cells a label
    listed = cut(spread.groupBy("label", "dim").agg(F.sort_array(F.collect_list(F.struct("cell", "n", "low", "high"))).alias("cells")), "vec-cells")
    sent = cut(pieces(packed.join(listed, ["label", "dim"]), threshold, shard, number), "vec-pieces", clean=True)
    place = ["label", "dim", "cell", "sub"]
    queues = sent.where("kind = 1").groupBy(*place).agg(F.floor((F.sum("size") - 1) / QUEUE + 1).cast("int").alias("parts"))
    placed = sent.join(queues, place, "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    every = F.when(F.col("kind") == 0, F.sequence(F.lit(0), F.col("parts") - 1)).otherwise(F.array(F.pmod("origin", "parts")))
    dealt = placed.withColumn("part", F.explode(every)).repartition(*place, "part").sortWithinPartitions(*place, "part", "kind", "origin")
    bounded_batches(spark)
    return visits(dealt.select(*place, "part", "kind", "nodes", "times", "vectors"), threshold, audit, number)


def duplicates(embeddings: DataFrame, threshold: float = THRESHOLD, shard: int = SHARD, audit: int = AUDIT, pivots: int = PIVOTS) -> DataFrame:
    """One row per vector: vec_id, n_links, component_id, kept.

    Vectors without an id or a label, null, empty, zero, or with a null or non-finite component link with nothing and are kept.
    Vectors of different lengths link with nothing across lengths. Rows that repeat a vec_id are vectors of their own that share
    its name, equal or not. An empty table gives no rows; other columns are ignored.
    """
    number = _number(embeddings)
    every = cut(points(embeddings), "vec-points")
    linkable = every.where("vector is not null")
    classes = linkable.groupBy("label", "vector").agg(F.min("vec_id").alias("rep"), F.count("*").alias("times"))
    # numbers that hold once they are written; they need only tell classes apart
    alike = cut(classes.select(F.monotonically_increasing_id().alias("node"), "label", F.octet_length("vector").alias("dim"), "rep", "times", "vector"), "vec-classes", clean=True)
    found = cut(links(alike.drop("rep"), threshold, shard, audit, pivots, number), "vec-found", clean=True)
    label = components(found.where("`with` is not null").select(F.col("node").alias("a"), F.col("with").alias("b"))).withColumnRenamed("id", "node")
    counts = found.where("links is not null").groupBy("node").agg(F.sum("links").alias("links"))
    by_class = alike.join(counts, "node", "left").join(label, "node", "left")
    by_class = by_class.select("label", "vector", "rep", F.coalesce("component", "node").alias("component"), (F.coalesce("links", F.lit(0)) + F.col("times") - 1).alias("n_links"))
    by_class = cut(by_class, "vec-by-class")
    least = by_class.groupBy("component").agg(F.min("rep").alias("component_id"))
    of = by_class.join(least, "component").select("label", "vector", "n_links", "component_id")
    out = linkable.join(of, ["label", "vector"]).select("vec_id", "n_links", "component_id")
    lone = every.where("vector is null").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return out.unionByName(lone).select("vec_id", "n_links", "component_id", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)).alias("kept"))
