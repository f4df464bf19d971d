"""Degree-aware rebalancing of a finished graph: the bound of its own rule is multiplied by a factor that falls with in-degree.

Nodes of low in-degree get a factor above 1, so edges to them survive; hubs one below 1. A strict rule with factors
below 1 empties rows (distances concentrate), so its default only relaxes.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from proxgraph.operators.builders import Params, _as_edges, _graph, _lists, _pruned_lists, _search_pool, attach, medoid
from proxgraph.operators.knn import EDGES, by_cell, matrix
from proxgraph.operators.prune import Distances, Rule, occlude, offset, ratio, strict


@dataclass(frozen=True)
class Profile:
    """``kind``: power ((mean + 1) / (degree + 1)) ** beta between ``low`` and ``high``; step; rank; const."""

    kind: str = "power"
    beta: float = 0.25
    low: float = 0.85
    high: float = 1.2
    low_q: float = 0.25
    high_q: float = 0.75

    def factors(self, indeg: np.ndarray) -> np.ndarray:
        if self.kind == "shuffled":  # a placebo: the power profile of other nodes' degrees
            return Profile("power", self.beta, self.low, self.high).factors(np.random.default_rng(1).permutation(indeg))
        if self.kind == "power":
            return np.clip(((indeg.mean() + 1) / (indeg + 1)) ** self.beta, self.low, self.high)
        if self.kind == "step":
            a, b = np.quantile(indeg, [self.low_q, self.high_q])
            return np.where(indeg <= a, self.high, np.where(indeg > b, self.low, 1.0))
        if self.kind == "rank":
            order = np.argsort(np.argsort(indeg, kind="stable"), kind="stable") / max(1, len(indeg) - 1)
            return self.high + (self.low - self.high) * order
        return np.ones(len(indeg))


def factor_column(indeg: Column, mean: Column, p: Profile) -> Column:
    """The power profile as a Column, for reports."""
    return F.greatest(F.lit(p.low), F.least(F.lit(p.high), F.pow((mean + 1) / (indeg + 1), F.lit(p.beta))))


DEFAULTS = {"strict": Profile(low=1.0), "scaled": Profile(low=1.0), "ratio": Profile(), "offset": Profile()}
#: The rule that each builder prunes by; ``scaled`` is the strict one under local scale.
RULES = {
    "layered_occlusion": "strict", "refined_occlusion": "strict", "refined_knnpool": "strict", "budgeted_exchange": "strict", "relaxed_ratio": "ratio", "ratio_knnpool": "ratio",
    "relaxed_offset": "offset", "density_scaled": "scaled",
}


def rule_of(kind: str, p: Params, nearest: np.ndarray) -> Rule:
    if kind in ("strict", "scaled"):
        return strict()
    if kind == "ratio":
        return ratio(p.ratio)
    if kind == "offset":
        return offset(0.03 * float(np.median(nearest)) if p.tau is None else p.tau)
    raise ValueError(f"no rule is named {kind}")


def rebalance(vectors: DataFrame, edges: DataFrame, kind: str = "ratio", profile: Profile | None = None, on: str = "target", pool: str = "knn", rounds: int = 1, params: Params = Params(), guard: float | None = None, lists: DataFrame | None = None, fill: bool = False, connect: bool = False) -> DataFrame:
    """Edges pruned again, per cell. ``on``: whose in-degree sets the factor. ``pool``: candidates from the node's ``out`` edges, from ``two_hop``, from its nearest (``knn``),
    or from a ``search`` of the graph for each node, with its out-edges.

    ``lists``: the nearest (src, dst, dist) of every node in rank order, where the build has them already; they spare the pass that finds them.
    ``fill``: rows that prune to fewer than half of ``most`` get their nearest other candidates up to that. ``connect``: every node stays reachable from the medoid.
    ``guard``: undo a round after which recall of self-queries at equal cost falls by more than this.
    """
    if pool not in ("out", "two_hop", "knn", "search") or on not in ("target", "source"):
        raise ValueError(f"no pool {pool} by {on}")
    profile = profile or DEFAULTS[kind]
    rule_of(kind, params, np.zeros(1))
    if "cell" not in vectors.columns and lists is None:
        from proxgraph.operators import dealt, dealt_builders

        held = dealt.Cell.of(vectors)
        if held.n > Distances.WHOLE:
            return held.spark.read.parquet(held.kept(dealt_builders.rebalanced(held, edges, kind, profile, on, pool, rounds, params, guard, fill, connect)))
        vectors = held.frame()
    cell = "cell" if "cell" in vectors.columns else None
    nodes = vectors.select(F.col("cell") if cell else F.lit(0).alias("cell"), "id", "vec")
    in_cell = lambda e: F.col("cell") if "cell" in e.columns else F.lit(0).alias("cell")
    placed, given = edges.select(in_cell(edges), "src", "dst", F.lit(False).alias("near")), lists is not None
    if given:
        placed = placed.unionByName(lists.select(in_cell(lists), "src", "dst", F.lit(True).alias("near")))

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        order = np.argsort(left.column("id").to_numpy(), kind="stable")
        left = left.take(pa.array(order))
        ids, x = left.column("id").to_numpy(), matrix(left.column("vec"))
        n, plain = len(ids), Distances(x)
        src, dst = np.searchsorted(ids, right.column("src").to_numpy()), np.searchsorted(ids, right.column("dst").to_numpy())
        near = right.column("near").to_numpy(zero_copy_only=False)

        def grouped(mask: np.ndarray) -> list[np.ndarray]:
            out: list[np.ndarray] = [np.empty(0, int) for _ in ids]
            by = np.lexsort((dst[mask], src[mask]))
            for i, part in zip(*_runs(src[mask][by], dst[mask][by]), strict=True):
                out[i] = part
            return out

        d, own, first = plain, grouped(~near), None
        if kind == "scaled" or (pool == "knn" and not given):
            rows, dist = _lists(plain, n, max(params.pool, params.most))
            first = dist[:, 0]
            if kind == "scaled":
                d = Distances(x, np.maximum(dist[:, : params.most].mean(1), 1e-300), params.power)
                rows, _ = _lists(d, n, params.pool)
            nearest = list(rows[:, : params.pool])
        elif given:
            nearest = grouped(near)
            first = np.array([plain.plain(i, c).min() if len(c) else 0.0 for i, c in enumerate(nearest)])
        if first is None:
            first = _lists(plain, n, 1)[1][:, 0] if kind == "offset" else np.zeros(1)
        rule = rule_of(kind, params, first)
        for _ in range(rounds):
            f = profile.factors(np.bincount(np.concatenate(own), minlength=n))
            g = _graph(x, own, [medoid(x)]) if pool == "search" else None
            fresh = []
            for i in range(n):
                c = nearest[i] if pool == "knn" else own[i] if pool == "out" else np.union1d(own[i], _search_pool(g, i, params)).astype(int) if pool == "search" else np.unique(np.concatenate([own[i], *[own[h] for h in own[i]]])).astype(int)
                c = c[c != i]
                dc = d(i, c)
                o = np.lexsort((c, dc))
                c, dc = c[o], dc[o]
                kept = occlude(i, c, dc, d, rule, params.most, f[c] if on == "target" else float(f[i]))
                if fill and len(kept) < params.most // 2:
                    more = np.setdiff1d(np.arange(len(c)), kept)[: params.most // 2 - len(kept)]
                    kept = np.sort(np.concatenate([kept, more])).astype(int)
                fresh.append(c[kept])
            if guard is not None and _self_recall(x, fresh) < _self_recall(x, own) - guard:
                break
            own = fresh
        return _as_edges(ids, attach(own, plain, medoid(x), params.most) if connect else own, plain)

    return nodes.groupBy("cell").cogroup(placed.groupBy("cell")).applyInArrow(run, EDGES)


def built_and_rebalanced(vectors: DataFrame, name: str, profile: Profile | None = None, params: Params = Params()) -> DataFrame:
    """A rule builder's graph, rebalanced in the same pass: the pools that the build found are pruned once more. ``name``: refined_knnpool, ratio_knnpool, relaxed_offset."""
    kind = RULES[name]
    if name not in ("refined_knnpool", "ratio_knnpool", "relaxed_offset"):
        raise ValueError(f"{name} keeps no pools")
    profile = profile or DEFAULTS[kind]

    def kernel(ids: np.ndarray, x: np.ndarray) -> pa.Table:
        d = Distances(x)
        rows, dist = _lists(d, len(ids), params.pool)
        rule = rule_of(kind, params, dist[:, 0])
        kept = _pruned_lists(d, rows, dist, rule, params.most)
        f = profile.factors(np.bincount(np.concatenate(kept), minlength=len(ids)))
        return _as_edges(ids, _pruned_lists(d, rows, dist, rule, params.most, factor=lambda i, c: f[c]), d)

    return by_cell(vectors, kernel)


def _runs(src: np.ndarray, dst: np.ndarray) -> tuple[list[int], list[np.ndarray]]:
    cuts = np.flatnonzero(np.diff(src)) + 1
    starts = [0, *cuts] if len(src) else []
    ends = [*cuts, len(src)] if len(src) else []
    return [int(src[a]) for a in starts], [dst[a:b] for a, b in zip(starts, ends, strict=True)]


def _self_recall(x: np.ndarray, lists: list[np.ndarray], sample: int = 64, width: int = 16) -> float:
    """Share of a fixed sample of nodes that a search from the medoid finds."""
    from proxgraph.operators.search import beam

    g = _graph(x, lists, [medoid(x)])
    picks = np.linspace(0, len(x) - 1, min(sample, len(x))).astype(int)
    return float(np.mean([beam(g, x[i], 1, width)[0][0][1] == i for i in picks]))
