"""Graph builders. Each works in a cell on (ids, vectors) and returns edges; at scale cells run in parallel and are merged.

All share one kernel: a pool of candidates for each node, in ascending distance, pruned by an occlusion rule. They
differ in where the pool comes from, how long it is, which distance governs it and which rule prunes it.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from proxgraph.operators.knn import EDGES, block_lists, by_cell, edge_table, first_ranks
from proxgraph.operators.prune import Distances, Rule, occlude, offset, ratio, strict
from proxgraph.operators.search import Graph, beam

@dataclass(frozen=True)
class Params:
    most: int = 16  # out-edges of a node
    pool: int = 64  # candidates of a node
    beam: int = 32
    ratio: float = 1.2
    tau: float | None = None  # none: 3 % of the median distance to the nearest
    power: float = 1.0
    budget: int = 32
    exchange: bool = False
    hub_quantile: float = 0.99
    seed: int = 7


def _lists(between: Distances, n: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(rows, distances) of the k nearest of every row, itself left out, ties by row number."""
    k = min(k, n - 1)
    if between.mu is None and between.full is None:  # large cells: candidates by matrix products
        t = block_lists(np.arange(n), between.x, np.arange(n), between.x, k)
        return t.column("dst").to_numpy().reshape(n, k), t.column("dist").to_numpy().reshape(n, k)
    rows, dist = np.empty((n, k), np.int64), np.empty((n, k))
    everyone = np.arange(n)
    for i in range(n):
        d = between(i, everyone)
        d[i] = np.inf
        near = np.argpartition(d, k - 1)[:k] if k < n - 1 else everyone[everyone != i]
        border = d[near].max()
        near = np.flatnonzero(d <= border)
        near = near[near != i]
        near = near[np.lexsort((near, d[near]))][:k]
        rows[i], dist[i] = near, d[near]
    return rows, dist


def _as_edges(ids: np.ndarray, kept: list[np.ndarray], plain: Distances) -> pa.Table:
    src = np.repeat(np.arange(len(ids)), [len(k) for k in kept])
    dst = np.concatenate(kept) if len(kept) else np.empty(0, int)
    dist = np.concatenate([plain.plain(i, k) for i, k in enumerate(kept)]) if len(kept) else np.empty(0)
    order = np.lexsort((dst, dist, src))
    src, dst, dist = src[order], dst[order].astype(int), dist[order]
    rank = np.arange(len(src)) - np.searchsorted(src, src) + 1
    return edge_table(ids[src], ids[dst], dist, rank)


def _pruned_lists(between: Distances, rows: np.ndarray, dist: np.ndarray, rule: Rule, most: int, lengths=None, factor=None) -> list[np.ndarray]:
    out = []
    for i in range(len(rows)):
        c = slice(0, None if lengths is None else int(lengths[i]))
        f = 1.0 if factor is None else factor(i, rows[i][c])
        out.append(rows[i][c][occlude(i, rows[i][c], dist[i][c], between, rule, most, f)])
    return out


def flat_kernel(ids: np.ndarray, x: np.ndarray, p: Params) -> pa.Table:
    d = Distances(x)
    rows, _ = _lists(d, len(ids), p.most)
    return _as_edges(ids, list(rows), d)


def rule_kernel(ids: np.ndarray, x: np.ndarray, p: Params, kind: str) -> pa.Table:
    """Neighbour lists pruned by one rule: ``strict``, ``ratio`` or ``offset``."""
    d = Distances(x)
    rows, dist = _lists(d, len(ids), p.pool)
    rule = strict() if kind == "strict" else ratio(p.ratio) if kind == "ratio" else offset(default_tau(dist) if p.tau is None else p.tau)
    return _as_edges(ids, _pruned_lists(d, rows, dist, rule, p.most), d)


def default_tau(dist: np.ndarray) -> float:
    return 0.03 * float(np.median(dist[:, 0]))


def scaled_kernel(ids: np.ndarray, x: np.ndarray, p: Params) -> pa.Table:
    """Pool and pruning under locally scaled distance; the scale is the mean distance to the ``most`` nearest."""
    plain = Distances(x)
    _, near = _lists(plain, len(ids), p.most)
    mu = near.mean(1)
    d = Distances(x, np.maximum(mu, 1e-300), p.power)
    rows, dist = _lists(d, len(ids), p.pool)
    return _as_edges(ids, _pruned_lists(d, rows, dist, strict(), p.most), plain)


def budget_kernel(ids: np.ndarray, x: np.ndarray, p: Params) -> pa.Table:
    """Strict pruning of pools whose length falls with the in-degree of the neighbour graph; then the exchange at hubs."""
    d = Distances(x)
    rows, dist = _lists(d, len(ids), 2 * p.budget)
    indeg = np.bincount(rows[:, : p.most].ravel(), minlength=len(ids))
    lengths = 2 * p.budget - np.minimum(p.budget, indeg)
    kept = _pruned_lists(d, rows, dist, strict(), p.most, lengths)
    return _as_edges(ids, exchange(kept, d, p) if p.exchange else kept, d)


def exchange(kept: list[np.ndarray], d: Distances, p: Params, rounds: int = 3) -> list[np.ndarray]:
    """Move out-edges of hubs to one of their other heads: h->x becomes y->x where y is a head of h with room and without x.

    The number of edges and every vertex's in-degree stay as they are, and x is still reached from h by way of y.
    """
    lists = [k.tolist() for k in kept]
    for _ in range(rounds):
        indeg = np.bincount(np.concatenate([np.array(v, int) for v in lists]), minlength=len(lists))
        hubs = np.flatnonzero(indeg > np.quantile(indeg, p.hub_quantile))
        moved = 0
        for h in hubs:
            fixed: set[int] = set()
            for x in sorted(lists[h], key=lambda v: -float(d.plain(h, np.array([v]))[0])):
                if x in fixed:
                    continue
                near = [y for y in lists[h] if y != x and len(lists[y]) < p.most and x not in lists[y] and y != x]
                if near:
                    y = min(near, key=lambda v: (float(d.plain(x, np.array([v]))[0]), v))
                    lists[h].remove(x)
                    lists[y].append(x)
                    fixed.add(y)  # the way to x
                    moved += 1
        if not moved:
            break
    return [np.array(v, int) for v in lists]


def _search_pool(g: Graph, i: int, p: Params) -> np.ndarray:
    trace: list = []
    found, _, _, _ = beam(g, g.x[i], p.beam, p.beam, trace=trace)
    return np.array(sorted({r for _, r in found} | {t[1] for t in trace} - {i} | {r for _, r in found if r != i} - {i}), int)


def _repruned(i: int, pool: np.ndarray, d: Distances, rule: Rule, most: int) -> np.ndarray:
    pool = pool[pool != i]
    dist = d(i, pool)
    order = np.lexsort((pool, dist))
    return pool[order][occlude(i, pool[order], dist[order], d, rule, most)]


def _graph(x: np.ndarray, lists: list[np.ndarray], seeds: list[int]) -> Graph:
    n = np.array([len(v) for v in lists])
    heads = np.concatenate(lists).astype(int) if len(lists) else np.empty(0, int)
    return Graph(np.arange(len(x)), x, np.concatenate([[0], np.cumsum(n)]), heads, seeds)


def medoid(x: np.ndarray) -> int:
    return int(np.argmin(((x - x.mean(0)) ** 2).sum(1)))


def two_pass_kernel(ids: np.ndarray, x: np.ndarray, p: Params) -> pa.Table:
    """From a random graph, two passes: search each node in the frozen graph, prune (first strict, then by ratio), add reverse edges, prune again where there are too many."""
    n, d = len(ids), Distances(x)
    draw = np.random.default_rng(p.seed)
    lists = [np.setdiff1d(draw.choice(n, min(p.most, n - 1), replace=False), [i]) for i in range(n)]
    for rule in (strict(), ratio(p.ratio)):
        g = _graph(x, lists, [medoid(x)])
        fresh = [_repruned(i, np.union1d(_search_pool(g, i, p), lists[i]).astype(int), d, rule, p.most) for i in range(n)]
        lists = _with_reverse(fresh, d, rule, p.most)
    return _as_edges(ids, lists, d)


def _with_reverse(lists: list[np.ndarray], d: Distances, rule: Rule, most: int) -> list[np.ndarray]:
    back: list[list[int]] = [[] for _ in lists]
    for i, heads in enumerate(lists):
        for h in heads.tolist():
            back[h].append(i)
    out = []
    for i, heads in enumerate(lists):
        both = np.union1d(heads, np.array(back[i], int)).astype(int)
        out.append(both if len(both) <= most else _repruned(i, both, d, rule, most))
    return out


def refined_kernel(ids: np.ndarray, x: np.ndarray, p: Params) -> pa.Table:
    """Pools from a search of each node from the medoid in the neighbour graph, strict pruning, then a way to every node."""
    n, d = len(ids), Distances(x)
    rows, _ = _lists(d, n, p.most)
    g = _graph(x, list(rows), [medoid(x)])
    lists = [_repruned(i, np.union1d(_search_pool(g, i, p), rows[i]).astype(int), d, strict(), p.most) for i in range(n)]
    return _as_edges(ids, attach(lists, d, medoid(x), p.most), d)


def attach(lists: list[np.ndarray], d: Distances, root: int, most: int) -> list[np.ndarray]:
    """Give every node that cannot be reached from ``root`` an edge from its nearest reached node with room, from the nearest of all where none has."""
    n = len(lists)
    while True:
        seen, stack = {root}, [root]
        while stack:
            for h in lists[stack.pop()].tolist():
                if h not in seen:
                    seen.add(h)
                    stack.append(h)
        lost = [i for i in range(n) if i not in seen]
        if not lost:
            return lists
        reached = np.array([i for i in sorted(seen) if len(lists[i]) < most] or sorted(seen), int)
        dist = d(lost[0], reached)
        y = int(reached[np.lexsort((reached, dist))[0]])
        lists[y] = np.append(lists[y], lost[0])


def level_of(ids: np.ndarray, most: int) -> np.ndarray:
    """Level of each node from its id alone: geometric with rate 1 / most."""
    u = ((ids.astype(np.int64) * 7919 + 104729) % 1000003 + 1) / 1000004.0
    return np.floor(-np.log(u) / np.log(most)).astype(int)


def layered_kernel(ids: np.ndarray, x: np.ndarray, p: Params) -> pa.Table:
    """Incremental build in doubling batches: each batch searches the frozen graph of those before it, prunes by the strict
    rule and adds reverse edges; upper layers hold the nodes of higher level. Columns of edges and ``layer``."""
    n, d = len(ids), Distances(x)
    level = level_of(ids, p.most)
    parts = []
    for layer in range(int(level.max()) + 1):
        members = np.flatnonzero(level >= layer)
        order = members[np.argsort((ids[members].astype(np.int64) * 2654435761) % 4294967296, kind="stable")]
        lists: list[np.ndarray] = [np.empty(0, int) for _ in range(n)]
        done = 1
        while done < len(order):
            batch = order[done : 2 * done]
            g = _graph(x, lists, [int(order[0])])
            for i in batch:
                pool = _search_pool(g, int(i), p)
                lists[i] = _repruned(int(i), pool, d, strict(), p.most)
            for i in batch:
                for h in lists[i].tolist():
                    if i not in lists[h]:
                        both = np.append(lists[h], i)
                        lists[h] = both if len(both) <= p.most else _repruned(h, both, d, strict(), p.most)
            done += len(batch)
        t = _as_edges(ids, lists, d)
        parts.append(t.append_column("layer", pa.array(np.full(t.num_rows, layer, np.int32))))
    return pa.concat_tables(parts)


KERNELS = {
    "flat_knn": flat_kernel,
    "refined_knnpool": lambda i, x, p: rule_kernel(i, x, p, "strict"),
    "ratio_knnpool": lambda i, x, p: rule_kernel(i, x, p, "ratio"),
    "relaxed_offset": lambda i, x, p: rule_kernel(i, x, p, "offset"),
    "density_scaled": scaled_kernel,
    "budgeted_exchange": budget_kernel,
    "refined_occlusion": refined_kernel,
    "relaxed_ratio": two_pass_kernel,
}


def build(vectors: DataFrame, name: str, params: Params = Params()) -> DataFrame:
    """Edges (src, dst, dist, rank) of a builder; of layered ones, also ``layer``. With a ``cell`` column, one graph per cell; a set without it is one cell,
    whose rows are dealt to tasks beyond ``Distances.WHOLE``."""
    if name == "uniform_random":
        return random_graph(vectors, params.most, params.seed)
    if "cell" not in vectors.columns:
        from proxgraph.operators import dealt, dealt_builders

        cell = dealt.Cell.of(vectors)
        if cell.n > Distances.WHOLE:
            # Stored, since a graph is read more than once: for its degrees, its searches and what is made of it.
            return cell.spark.read.parquet(cell.kept(dealt_builders.BUILDERS[name](cell, params)))
        vectors = cell.frame()
    if name == "layered_occlusion":
        return by_cell(vectors, lambda i, x: layered_kernel(i, x, params), EDGES + ", layer int")
    kernel = KERNELS[name]
    return by_cell(vectors, lambda i, x: kernel(i, x, params), EDGES)


#: Rows that one cell is meant to hold, and cells at most: ``build_cells`` and the searches over cells go by it.
CELL_ROWS = 4096
CELLS = 4096


def cells_for(rows: int) -> int:
    return max(1, min(CELLS, -(-rows // CELL_ROWS)))


def merge_cells(edges: DataFrame, most: int, vectors: DataFrame | None = None, rule: Rule | None = None, seeds: DataFrame | None = None) -> DataFrame:
    """Union of overlapping cells' edges: the ``most`` shortest of each source, or with ``vectors`` and a ``rule`` each source's pool pruned by that rule.

    With ``seeds`` (node), nodes that these no longer reach get an edge from their nearest reached node.
    """
    from proxgraph.operators.topology import pruned_union, repaired

    if rule is None:
        return first_ranks(edges.select("src", "dst", "dist").distinct(), most)
    merged = pruned_union(edges, vectors, rule, most)
    return merged if seeds is None else repaired(merged, vectors, seeds, most)


def build_cells(vectors: DataFrame, name: str, params: Params = Params(), cells: int | None = None, overlap: int = 2) -> DataFrame:
    """The graph of a builder over overlapping k-means cells, merged by the strict rule (the builder's own, for the ratio and offset ones) and with every
    node reachable from the medoid. One cell, where the set has at most ``CELL_ROWS`` rows: the builder's graph as it is."""
    from proxgraph.operators.knn import assign_cells, kmeans_centres
    from proxgraph.operators.search import entry_medoid
    from proxgraph.operators.topology import pinned

    vectors = pinned(vectors.select("id", "vec"))
    cells = cells_for(vectors.count()) if cells is None else cells
    if cells == 1 or name in ("uniform_random", "layered_occlusion"):
        return build(vectors, name, params)
    placed = assign_cells(vectors, kmeans_centres(vectors, cells), overlap)
    rule = ratio(params.ratio) if name in ("ratio_knnpool", "relaxed_ratio") else strict()
    edges = pinned(build(placed, name, params))
    if name == "flat_knn":
        return merge_cells(edges, params.most)
    if name == "relaxed_offset":
        rule = offset(params.tau if params.tau is not None else 0.03 * edges.where("rank = 1").agg(F.median("dist")).first()[0])
    return merge_cells(edges, params.most, vectors, rule, entry_medoid(vectors))


def random_graph(vectors: DataFrame, most: int, seed: int = 7) -> DataFrame:
    """``most`` draws of a head for every node by a linear congruence over dense node numbers; loops and repeats are dropped."""
    from proxgraph.functions.distance import l2
    from proxgraph.operators.topology import numbered

    # Only ids are numbered, and vectors joined to them.
    numbered = vectors.join(numbered(vectors.select("id"), "id"), "id").select("id", "vec", "at")
    n = vectors.agg(F.count(F.lit(1))).scalar()
    drawn = numbered.select(F.col("id").alias("src"), F.col("vec").alias("a"), F.col("at").alias("s"), F.explode(F.sequence(F.lit(1), F.lit(most))).alias("draw")).withColumn("n", n)
    drawn = drawn.withColumn("t", F.pmod(F.pmod((F.col("s") * 1000003 + F.col("draw") * 7919 + seed) * 48271, F.lit(2147483647)) * 16807, F.lit(2147483647)) % F.col("n"))
    joined = drawn.join(numbered.select(F.col("at").alias("t"), F.col("id").alias("dst"), F.col("vec").alias("b")), "t").where("src <> dst")
    return first_ranks(joined.select("src", "dst", l2("a", "b").alias("dist")).distinct(), most)


def capped(knn: DataFrame, most: int, max_in: int, rounds: int = 4) -> DataFrame:
    """Build with a cap on in-degree: in rounds, every node asks for its next nearest candidates, and each head accepts
    the nearest askers while it has room; (src, dst, dist, rank). ``knn`` holds the candidates in rank order."""
    from pyspark.sql import Window

    from proxgraph.operators.topology import pinned

    taken = None
    tried = pinned(knn.select("src", "dst", "dist"))
    left = tried
    for _ in range(rounds):
        have_out = taken.groupBy("src").agg(F.count(F.lit(1)).alias("o")) if taken is not None else None
        have_in = taken.groupBy("dst").agg(F.count(F.lit(1)).alias("i")) if taken is not None else None
        ask = left if taken is None else left.join(have_out, "src", "left").join(have_in, "dst", "left").where(F.coalesce("i", F.lit(0)) < max_in)
        ask = (ask.withColumn("o", F.lit(0)).withColumn("i", F.lit(0)) if taken is None else ask.withColumn("o", F.coalesce("o", F.lit(0))).withColumn("i", F.coalesce("i", F.lit(0))))
        ask = ask.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy("dist", "dst"))).where(F.col("r") <= F.lit(most) - F.col("o"))
        got = ask.withColumn("a", F.row_number().over(Window.partitionBy("dst").orderBy("dist", "src"))).where(F.col("a") <= F.lit(max_in) - F.col("i")).select("src", "dst", "dist")
        taken = pinned(got if taken is None else taken.unionByName(got))
        left = pinned(left.join(ask.select("src", "dst"), ["src", "dst"], "left_anti"))
    return first_ranks(taken, most)
