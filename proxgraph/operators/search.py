"""Greedy and beam search over a graph: the kernel, and three engines that return the same rows.

The kernel keeps one pool of everything seen, ordered by (distance, id), and expands the nearest vertex not yet
expanded. ``stop='beam'`` ends when the best ``beam`` vertices of the pool are all expanded; ``stop='k'`` ends as soon as
the next vertex is farther than the k-th result. Every vertex's distance is computed once per query: ``ndc``.
``ndc_raw`` counts neighbours that had not been expanded, repeats included.
"""

from __future__ import annotations

import heapq
import time
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from proxgraph.functions.distance import l2
from proxgraph.operators.dealt import TOGETHER, Rows, beam_many, between_rows, flat, fresh_path, held, nearest, table_at
from proxgraph.operators.knn import matrix

FOUND = "qid long, rank int, id long, dist double, ndc long, ndc_raw long, hops long, ns long"
TRACE = "qid long, step int, node long, dist double, from_node long, queue_len int"


@dataclass
class Graph:
    """One cell: sorted ids, vectors, out-neighbours by row number."""

    ids: np.ndarray
    x: np.ndarray
    indptr: np.ndarray
    heads: np.ndarray
    seeds: list[int] = field(default_factory=list)

    @classmethod
    def build(cls, ids: np.ndarray, x: np.ndarray, src: np.ndarray, dst: np.ndarray) -> Graph:
        order = np.argsort(ids, kind="stable")
        ids, x = ids[order], x[order]
        s, d = np.searchsorted(ids, src), np.searchsorted(ids, dst)
        by = np.lexsort((d, s))
        return cls(ids, x, np.searchsorted(s[by], np.arange(len(ids) + 1)), d[by])

    def out(self, i: int) -> np.ndarray:
        return self.heads[self.indptr[i] : self.indptr[i + 1]]


@dataclass
class Adaptive:
    """Reaction to capture: after ``patience`` expansions that improve the best distance by less than ``epsilon`` (as a share), widen the beam by ``widen``, once,
    and go on from ``restarts`` vertices drawn at random as well."""

    epsilon: float = 0.0
    patience: int = 4
    widen: float = 2.0
    restarts: int = 0
    seed: int = 5


def distances(x: np.ndarray, rows: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Distances of some rows to a query; the running sum adds from left to right, as the Column form does."""
    step = x[rows] - q
    return np.sqrt(np.cumsum(step * step, axis=1)[:, -1])


def beam(graph: Graph, q: np.ndarray, k: int, width: int, stop: str = "beam", adaptive: Adaptive | None = None, trace: list | None = None) -> tuple[list[tuple[float, int]], int, int, int]:
    """([(distance, row)] of the k best, ndc, ndc_raw, hops). Rows are numbered in order of id, so ties go to the smaller id."""
    seen = dict.fromkeys(graph.seeds)
    rows = np.fromiter(seen, np.int64, len(seen))
    d = distances(graph.x, rows, q)
    open_ = [(float(a), int(b), -1) for a, b in zip(d, rows, strict=True)]
    heapq.heapify(open_)
    best = [(-a, -b) for a, b, _ in open_]  # the worst of the kept ones on top
    heapq.heapify(best)
    keep = k if stop == "k" else width
    while len(best) > keep:
        heapq.heappop(best)
    expanded: set[int] = set()
    done: list[tuple[float, int]] = []
    ndc, raw, hops, stalled, last = len(rows), len(rows), 0, 0, np.inf
    while open_:
        dist, row, parent = heapq.heappop(open_)
        if stop == "k":
            if len(done) >= k and (dist, row) > done[k - 1]:
                break
        elif len(best) >= keep and (dist, row) > (-best[0][0], -best[0][1]):
            break
        hops += 1
        expanded.add(row)
        if trace is not None:
            trace.append((hops, row, dist, parent, len(open_) + 1))
        if stop == "k":
            done.append((dist, row))
            done.sort()
        if adaptive:
            near = -max(best)[0]
            stalled = stalled + 1 if last - near <= adaptive.epsilon * max(last, 1e-300) and last < np.inf else 0
            last = near
            if stalled >= adaptive.patience and adaptive.epsilon > 0:
                keep, stalled = int(np.ceil(width * adaptive.widen)), -(1 << 30)
                # Drawn vertices are expanded whatever their distance: as seeds, with room made for them.
                drawn = [r for r in np.random.default_rng(adaptive.seed + row).integers(0, len(graph.ids), adaptive.restarts).tolist() if r not in seen]
                for r in dict.fromkeys(drawn):
                    seen[r] = None
                    far = float(distances(graph.x, np.array([r]), q)[0])
                    ndc, raw, keep = ndc + 1, raw + 1, keep + 1
                    heapq.heappush(open_, (far, r, row))
                    heapq.heappush(best, (-far, -r))
        heads = graph.out(row)
        raw += sum(1 for h in heads.tolist() if h not in expanded)
        fresh = [h for h in heads.tolist() if h not in seen]
        if not fresh:
            continue
        for h in fresh:
            seen[h] = None
        fresh = np.array(fresh)
        ndc += len(fresh)
        for a, b in zip(distances(graph.x, fresh, q).tolist(), fresh.tolist(), strict=True):
            if stop == "k" or len(best) < keep or (a, b) < (-best[0][0], -best[0][1]):
                heapq.heappush(open_, (a, b, row))
                heapq.heappush(best, (-a, -b))
                if len(best) > keep:
                    heapq.heappop(best)
    found = sorted(done)[:k] if stop == "k" else sorted((-a, -b) for a, b in best)[:k]
    return found, ndc, raw, hops


def reached(graph: Graph) -> np.ndarray:
    """Rows that the seeds reach, in order."""
    seen, now = np.zeros(len(graph.ids), bool), np.array(graph.seeds, np.int64)
    while len(now):
        seen[now] = True
        _, heads = Rows.of_graph(graph).of_rows(now)
        now = np.unique(heads[~seen[heads]])
    return np.flatnonzero(seen)


def nearest_of(x: np.ndarray, rows: np.ndarray, square: np.ndarray, q: np.ndarray, k: int) -> list[tuple[float, int]]:
    """[(distance, row)] of the k nearest of some rows, ties by row: what ``beam`` returns at a width that leaves nothing out. ``square``: the rows' squared lengths."""
    if not k or not len(rows):
        return []
    inner = x @ q if len(rows) == len(x) else x[rows] @ q
    about = square - 2 * inner + q @ q
    margin = 1e-12 * (float(square.max()) + float(q @ q)) + 1e-300
    bound = np.partition(about, min(k, len(rows)) - 1)[min(k, len(rows)) - 1]
    near = rows[about <= bound * (1 + 1e-9) + 2 * margin]
    d = distances(x, near, q)
    order = np.lexsort((near, d))[:k]
    return [(float(d[i]), int(near[i])) for i in order]


#: Beams up to this width go in step.
WIDE = 512


def beam_or_nearest(graph: Graph, q: np.ndarray, k: int, width: int) -> list[list[tuple[float, int]]]:
    """[(distance, row)] that ``beam`` finds for each query.

    A beam that holds all that the seeds reach finds the nearest of these. A narrower one expands first what one of ``WIDE`` expands, so where that has found the
    nearest already, nothing nearer can come; the other queries are searched one by one.
    """
    def narrow(width: int) -> list[list[tuple[float, int]]]:
        w = beam_many(Rows.of_graph(graph), graph.x, q, np.tile(graph.seeds, (len(q), 1)), min(width, len(graph.x)))
        return [[(d, r) for d, r in zip(dist, row, strict=True) if r >= 0] for dist, row in zip(w.dist[:, :k].tolist(), w.row[:, :k].tolist(), strict=True)]

    if not k or not len(q):
        return [[] for _ in q]
    if width <= WIDE:
        return narrow(width)
    rows, x = _reach(graph)
    i, at, dist = nearest(q, np.full(len(q), -1), x, rows, k, lambda r, c: between_rows(q, r, x, c))
    lists: list[list[tuple[float, int]]] = [[] for _ in q]
    for one, d, r in zip(i.tolist(), dist.tolist(), rows[at].tolist(), strict=True):
        lists[one].append((d, r))
    if width >= len(rows):
        return lists
    return [near if near == found else beam(graph, one, k, width)[0] for one, near, found in zip(q, lists, narrow(WIDE), strict=True)]


def _reach(graph: Graph) -> tuple[np.ndarray, np.ndarray]:
    """(rows that the seeds reach, their vectors), kept with the graph."""
    if "_reach" not in graph.__dict__:
        rows = reached(graph)
        graph.__dict__["_reach"] = rows, graph.x if len(rows) == len(graph.x) else graph.x[rows]
    return graph.__dict__["_reach"]


def greedy(graph: Graph, q: np.ndarray, seed: int) -> list[tuple[int, float]]:
    """Path of the pure greedy walk: to the nearest out-neighbour while that is nearer."""
    here, dist = seed, float(distances(graph.x, np.array([seed]), q)[0])
    path = [(here, dist)]
    while True:
        heads = graph.out(here)
        if not len(heads):
            return path
        d = distances(graph.x, heads, q)
        at = np.lexsort((heads, d))[0]
        if d[at] >= dist:
            return path
        here, dist = int(heads[at]), float(d[at])
        path.append((here, dist))


def layered_beam(layers: list[Graph], q: np.ndarray, k: int, width: int, top: int) -> tuple[list[tuple[float, int]], int, int, int]:
    """Search of a layered graph: from ``top`` the greedy walk of each upper layer, down to a beam on the lowest; the result of ``beam``, with the walks' costs."""
    at, ndc, hops = _descent(layers, q, top)
    layers[0].seeds = [at]
    found, n, raw, steps = beam(layers[0], q, k, width)
    return found, ndc + n, ndc + raw, hops + steps


def _descent(layers: list[Graph], q: np.ndarray, top: int) -> tuple[int, int, int]:
    """(vertex of the lowest layer, ndc, hops) of the greedy walks through the upper layers."""
    at, ndc, hops = top, 0, 0
    for g in reversed(layers[1:]):
        path = greedy(g, q, at)
        hops += len(path) - 1
        ndc += len({at}.union(*(g.out(r).tolist() for r, _ in path)))
        at = path[-1][0]
    return at, ndc, hops


def entry_medoid(vectors: DataFrame) -> DataFrame:
    """(node): the vector nearest the mean, ties by id."""
    from proxgraph.operators.intrinsic import centroid

    return vectors.crossJoin(F.broadcast(centroid(vectors))).select("id", l2("vec", "mean").alias("d")).orderBy("d", "id").limit(1).select(F.col("id").alias("node"))


def entry_random(vectors: DataFrame, m: int, seed: int = 17) -> DataFrame:
    """(node): the same ``m`` vectors in every run, by a linear congruence of the id."""
    return vectors.select("id").orderBy(F.pmod(F.col("id") * 1103515245 + seed * 12345, F.lit(2147483648)), "id").limit(m).select(F.col("id").alias("node"))


def entry_gateways(edges: DataFrame, degrees: DataFrame, m: int) -> DataFrame:
    """(node): the ``m`` vertices with most out-edges to vertices of at most the median in-degree."""
    low = degrees.where(F.col("indeg") <= degrees.agg(F.percentile("indeg", F.lit(0.5))).scalar())
    return edges.join(low.select(F.col("node").alias("dst")), "dst", "left_semi").groupBy(F.col("src").alias("node")).agg(F.count(F.lit(1)).alias("n")).orderBy(F.col("n").desc(), "node").limit(m).select("node")


def packed(vectors: DataFrame, edges: DataFrame, seeds: DataFrame) -> DataFrame:
    """(cell, id, vec, heads, seed): what an engine needs, one row per vertex."""
    cell = "cell" if "cell" in vectors.columns else None
    nodes = vectors.select(F.col("cell") if cell else F.lit(0).alias("cell"), "id", "vec")
    keys = ["cell", "id"] if cell and "cell" in edges.columns else ["id"]
    heads = edges.withColumnRenamed("src", "id").groupBy(*keys).agg(F.collect_list("dst").alias("heads"))  # out-degree is bounded by construction
    return nodes.join(heads, keys, "left").join(seeds.select(F.col("node").alias("id"), F.lit(True).alias("seed")).distinct(), "id", "left").select("cell", "id", "vec", "heads", F.coalesce("seed", F.lit(False)).alias("seed"))


def graph_of(t: pa.Table) -> Graph:
    ids = t.column("id").to_numpy()
    lengths, dst = flat(t.column("heads"))
    src = np.repeat(ids, lengths)
    inside = np.isin(dst, ids)
    g = Graph.build(ids, matrix(t.column("vec")), src[inside], dst[inside])
    seeds = np.sort(ids[t.column("seed").to_numpy(zero_copy_only=False)])
    # A cell without a seed starts at its own medoid.
    g.seeds = np.searchsorted(g.ids, seeds).tolist() if len(seeds) else [int(np.argmin(((g.x - g.x.mean(0)) ** 2).sum(1)))]
    return g


def sweep(nodes: DataFrame, queries: DataFrame, k: int, widths: tuple[int, ...]) -> DataFrame:
    """Rows of ``FOUND`` and ``beam``: one cell searched with several beams in one pass, the narrower ones on the way of the widest."""

    return _dealt(nodes, queries, graph_of, lambda g, q: (g.ids, _walked(Rows.of_graph(g), g.x, q, np.tile(g.seeds, (len(q), 1)), k, widths)), widths)


def sharded(nodes: DataFrame, queries: DataFrame, k: int, width: int, stop: str = "beam", adaptive: Adaptive | None = None, centres: np.ndarray | None = None, probes: int = 1) -> DataFrame:
    """Search every cell a query is routed to and merge; rows of ``FOUND``. One cell: the local engine.

    Two shuffles: queries to the cells of their nearest centres, and k results of each cell back to the query.
    """
    def search(g: Graph, q: np.ndarray):
        return g.ids, beam(g, q, k, width, stop, adaptive)

    if centres is None and stop == "beam" and adaptive is None:
        return _dealt(nodes, queries, graph_of, lambda g, q: (g.ids, _walked(Rows.of_graph(g), g.x, q, np.tile(g.seeds, (len(q), 1)), k, (width,))))
    if centres is None:
        return _dealt(nodes, queries, graph_of, lambda g, q: (g.ids, [_one_by_one(search, g, q)]))
    return _per_cell(nodes, _routed(queries, centres, probes), k, graph_of, search)


#: Queries of a task of a search over one cell.
QUERIES = 512
NAMES = ("qid", "rank", "id", "dist", "ndc", "ndc_raw", "hops", "ns", "beam")
KINDS = (pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32())


def _walked(rows: Rows, x: np.ndarray, q: np.ndarray, seeds: np.ndarray, k: int, widths: tuple[int, ...], more: tuple | None = None) -> list[tuple[np.ndarray, ...]]:
    """(query, rank, row, dist, ndc, ndc_raw, hops, ns) of beam searches in step, for each of some widths; ``more``: ndc and hops that each query had before. The widest
    beam passes through the results of the others. A query's time is its share of what its batch took, up to the last that was through with the width."""
    began = time.perf_counter_ns()
    sizes = sorted({min(v, len(x)) for v in widths})
    stands = [_Stand(len(q), min(k, v)) for v in sizes]

    def through(place: int, who: np.ndarray, w) -> None:
        stands[place].take(who, w, time.perf_counter_ns() - began)

    w = beam_many(rows, x, q, seeds, sizes[-1], reached=through, narrower=tuple(sizes[:-1]))
    through(len(sizes) - 1, np.arange(len(q)), w)
    ndc, hops = more or (0, 0)
    out = []
    for v in widths:
        s = stands[sizes.index(min(v, len(x)))]
        i, j = np.nonzero(s.row >= 0)
        out.append((i, j + 1, s.row[i, j], s.dist[i, j], (s.ndc + ndc)[i], (s.raw + ndc)[i], (s.hops + hops)[i], np.full(len(i), s.took // max(1, len(q)))))
    return out


class _Stand:
    """What searches had found, and at what cost, when they were through with a width."""

    def __init__(self, many: int, k: int):
        self.row, self.dist = np.full((many, k), -1, np.int64), np.full((many, k), np.inf)
        self.ndc, self.raw, self.hops = (np.zeros(many, np.int64) for _ in range(3))
        self.took = 0

    def take(self, who: np.ndarray, w, took: int) -> None:
        k = self.row.shape[1]
        self.row[who], self.dist[who] = w.row[who, :k], w.dist[who, :k]
        self.ndc[who], self.raw[who], self.hops[who] = w.ndc[who], w.raw[who], w.hops[who]
        self.took = took


def _one_by_one(search, graph, q: np.ndarray) -> tuple[np.ndarray, ...]:
    out: list[tuple] = []
    for i, one in enumerate(q):
        began = time.perf_counter_ns()
        _, (found, ndc, raw, hops) = search(graph, one)
        took = time.perf_counter_ns() - began
        out += [(i, rank, row, dist, ndc, raw, hops, took) for rank, (dist, row) in enumerate(found, 1)]
    return tuple(np.array(c) for c in zip(*out, strict=True)) or tuple(np.empty(0, np.int64) for _ in range(8))


def _shared(nodes: DataFrame, queries: DataFrame, prepare, work, schema: str) -> DataFrame:
    """Rows of ``work(graph, qids, vectors)``: the nodes of the one cell go to the shared folder, the queries are dealt to tasks, and a worker makes the graph once."""
    path = fresh_path(nodes.sparkSession)
    nodes.where("cell = 0").drop("cell").write.parquet(path)
    routed = queries.select(F.col("id").cast("long").alias("qid"), F.col("vec").alias("q"))
    parts = max(1, -(-routed.count() // QUERIES))

    def read(path: str):
        t = table_at(path, None)
        return prepare(t) if t.num_rows else None

    def run(batches):
        for batch in batches:
            graph = held(path, read) if batch.num_rows else None
            if graph is not None:
                t = pa.Table.from_batches([batch])
                qids, q = t.column("qid").to_numpy(), matrix(t.column("q"))
                for at in range(0, len(qids), TOGETHER):
                    yield from work(graph, qids[at : at + TOGETHER], q[at : at + TOGETHER])

    return routed.repartition(parts, "qid").mapInArrow(run, schema)


def _dealt(nodes: DataFrame, queries: DataFrame, prepare, search, widths: tuple[int, ...] | None = None) -> DataFrame:
    """Rows of ``FOUND``, with several widths also ``beam``, of a search over one cell. ``search(graph, vectors)``: ids, and results for each width."""

    def work(graph, qids: np.ndarray, q: np.ndarray):
        ids, results = search(graph, q)
        for width, (i, rank, row, *rest) in zip(widths or (0,), results, strict=True):
            columns = (qids[i], rank, ids[row], *rest, np.full(len(i), width))
            t = pa.RecordBatch.from_arrays([pa.array(c, kind) for c, kind in zip(columns, KINDS, strict=True)], names=list(NAMES))
            yield t if widths else t.select(list(NAMES[:-1]))

    return _shared(nodes, queries, prepare, work, FOUND + ", beam int" if widths else FOUND)


def _routed(queries: DataFrame, centres: np.ndarray, probes: int) -> DataFrame:
    from proxgraph.operators.knn import assign_cells

    return assign_cells(queries, centres, probes).select(F.col("id").alias("qid"), F.col("vec").alias("q"), "cell")


def _per_cell(nodes: DataFrame, routed: DataFrame, k: int, prepare, search, widths: tuple[int, ...] | None = None) -> DataFrame:
    """Rows of ``FOUND``: every cell's graph is prepared once and searched for each query that was routed to it; the cells' lists are merged."""
    names, kinds = NAMES, KINDS

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        out: list[list] = [[] for _ in names]
        if left.num_rows and right.num_rows:
            graph = prepare(left)
            for qid, q in zip(right.column("qid").to_pylist(), matrix(right.column("q")), strict=True):
                began = time.perf_counter_ns()
                ids, results = search(graph, q)
                took = time.perf_counter_ns() - began
                for width, (found, ndc, raw, hops) in zip(widths or (0,), results if widths else [results], strict=True):
                    for rank, (dist, row) in enumerate(found, 1):
                        for column, value in zip(out, (qid, rank, int(ids[row]), dist, ndc, raw, hops, took, width), strict=True):
                            column.append(value)
        table = pa.table({n: pa.array(c, t) for n, c, t in zip(names, out, kinds, strict=True)})
        return table if widths else table.drop_columns("beam")

    per_cell = nodes.groupBy("cell").cogroup(routed.groupBy("cell")).applyInArrow(run, FOUND + ", beam int" if widths else FOUND)
    costs = per_cell.where("rank = 1").groupBy("qid").agg(*[F.sum(c).alias(c) for c in ("ndc", "ndc_raw", "hops", "ns")])
    merged = per_cell.select("qid", "id", "dist").distinct().withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("dist", "id"))).where(F.col("rank") <= k)
    return merged.join(costs, "qid").select("qid", "rank", "id", "dist", "ndc", "ndc_raw", "hops", "ns")


def layered(vectors: DataFrame, edges: DataFrame, queries: DataFrame, k: int, width: int | tuple[int, ...], most: int, centres: np.ndarray | None = None, probes: int = 1) -> DataFrame:
    """Search of a graph with a ``layer`` column through its layers, from the first vertex of the top one; rows of ``FOUND``, with several widths also ``beam``.
    Cells as in ``sharded``.

    The layers of a vertex follow from its id and ``most``, as in the builder.
    """
    from proxgraph.operators.builders import level_of

    cell = "cell" in vectors.columns
    nodes = vectors.select(F.col("cell") if cell else F.lit(0).alias("cell"), "id", "vec")
    keys = ["cell", "id"] if cell and "cell" in edges.columns else ["id"]
    heads = edges.withColumnRenamed("src", "id").groupBy(*keys).agg(F.collect_list(F.struct("layer", "dst")).alias("heads"))  # layers and out-degree are bounded
    nodes = nodes.join(heads, keys, "left").select("cell", "id", "vec", "heads")

    def prepare(t: pa.Table):
        ids, x = t.column("id").to_numpy(), matrix(t.column("vec"))
        lengths = pc.fill_null(pc.list_value_length(t.column("heads")), 0).to_numpy()
        heads = pc.list_flatten(t.column("heads"))
        src = np.repeat(ids, lengths)
        at, dst = (pc.struct_field(heads, c).to_numpy().astype(np.int64) if len(heads) else np.empty(0, np.int64) for c in ("layer", "dst"))
        inside = np.isin(dst, ids)
        layers = [Graph.build(ids, x, src[inside & (at == l)], dst[inside & (at == l)]) for l in range(int(at.max(initial=0)) + 1)]
        level = level_of(layers[0].ids, most)
        order = (layers[0].ids.astype(np.int64) * 2654435761) % 4294967296
        top = int(min(np.flatnonzero(level >= len(layers) - 1 if (level >= len(layers) - 1).any() else level >= 0), key=lambda r: order[r]))
        return layers, top

    def search(graph, q):
        layers, top = graph
        if isinstance(width, tuple):
            return layers[0].ids, [layered_beam(layers, q, k, w, top) for w in width]
        return layers[0].ids, layered_beam(layers, q, k, width, top)

    if centres is not None:
        return _per_cell(nodes, _routed(queries, centres, probes), k, prepare, search, width if isinstance(width, tuple) else None)

    def together(graph, q: np.ndarray):
        layers, top = graph
        down = [_descent(layers, one, top) for one in q]
        at, ndc, hops = (np.array(c, np.int64) for c in zip(*down, strict=True))
        return layers[0].ids, _walked(Rows.of_graph(layers[0]), layers[0].x, q, at[:, None], k, width if isinstance(width, tuple) else (width,), (ndc, hops))

    return _dealt(nodes, queries, prepare, together, width if isinstance(width, tuple) else None)


def traced(nodes: DataFrame, queries: DataFrame, k: int, width: int, walk: str = "beam") -> DataFrame:
    """Expansions of every query in order, rows of ``TRACE``; ``walk='greedy'``: the greedy path from the first seed."""

    def work(g: Graph, qids: np.ndarray, q: np.ndarray):
        if walk == "greedy":
            steps = [(i, at, r, d, path[at - 1][0] if at else -1, 1) for i, path in enumerate(greedy(g, one, g.seeds[0]) for one in q) for at, (r, d) in enumerate(path)]
            i, at, row, dist, parent, queue = (np.array(c) for c in zip(*steps, strict=True))
        else:
            w = beam_many(Rows.of_graph(g), g.x, q, np.tile(g.seeds, (len(q), 1)), min(width, len(g.x)), trace=True)
            i, at, row, dist, parent, queue = (np.concatenate(c) for c in zip(*w.trace, strict=True))
        order = np.lexsort((at, i))
        i, at, row, dist, parent, queue = (c[order] for c in (i, at, row, dist, parent, queue))
        kinds = (pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.int64(), pa.int32())
        columns = (qids[i], at, g.ids[row], dist, np.ma.array(g.ids[parent], mask=parent < 0), queue)
        arrays = [pa.array(c.data, kind, mask=c.mask) if isinstance(c, np.ma.MaskedArray) else pa.array(c, kind) for c, kind in zip(columns, kinds, strict=True)]
        yield pa.RecordBatch.from_arrays(arrays, names=["qid", "step", "node", "dist", "from_node", "queue_len"])

    return _shared(nodes, queries, graph_of, work, TRACE)


def superstep(nodes: DataFrame, queries: DataFrame, k: int, width: int) -> DataFrame:
    """The same search by joins only, one expansion of every unfinished query per round; (qid, rank, id, dist, ndc, hops).

    State: one row per query and seen vertex (qid, id, dist, expanded). A round takes the nearest unexpanded of each query's
    best ``width``, joins its out-edges and the heads' vectors, and drops what has been seen. Three shuffles a round: a
    correctness reference and a tool for few queries over a graph larger than any worker.
    """
    from proxgraph.operators.topology import pinned

    qs = queries.select(F.col("id").alias("qid"), F.col("vec").alias("q"))
    # The few queries are the small side by the tool's purpose; without a hint Spark decides by their size.
    edges = pinned(nodes.select("id", F.explode("heads").alias("dst")))
    vectors = nodes.select("id", "vec")
    state = pinned(qs.crossJoin(nodes.where("seed").select("id", "vec")).select("qid", "id", l2("q", "vec").alias("dist"), F.lit(False).alias("expanded")))
    best = Window.partitionBy("qid").orderBy("dist", "id")
    while True:  # a round expands a vertex of every unfinished query, so the rounds end
        ranked = state.withColumn("place", F.row_number().over(best))
        turn = ranked.where((F.col("place") <= width) & ~F.col("expanded")).withColumn("first", F.row_number().over(best)).where("first = 1").select("qid", F.col("id").alias("now"))
        turn = pinned(turn)
        if turn.isEmpty():
            break
        fresh = turn.join(edges.withColumnRenamed("id", "now"), "now").select("qid", F.col("dst").alias("id")).distinct().join(state.select("qid", "id"), ["qid", "id"], "left_anti")
        fresh = fresh.join(vectors, "id").join(qs, "qid").select("qid", "id", l2("q", "vec").alias("dist"), F.lit(False).alias("expanded"))
        marked = state.join(turn.select("qid", F.col("now").alias("id"), F.lit(True).alias("hit")), ["qid", "id"], "left").select("qid", "id", "dist", (F.col("expanded") | F.coalesce("hit", F.lit(False))).alias("expanded"))
        state = pinned(marked.unionByName(fresh))
    costs = state.groupBy("qid").agg(F.count(F.lit(1)).alias("ndc"), F.sum(F.col("expanded").cast("long")).alias("hops"))
    top = state.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
    return top.join(costs, "qid").select("qid", "rank", "id", "dist", "ndc", "hops")


def choose_engine(n: int, dim: int, degree: int, worker_bytes: int = 4 << 30) -> str:
    """Which engine a set calls for: one cell that a worker can hold, or cells."""
    return "local" if n * (dim * 8 + degree * 8) <= worker_bytes // 2 else "sharded"
