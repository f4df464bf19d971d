"""The builders of ``builders`` for one large cell, dealt to tasks by ranges of rows: the same edges. What needs all rows in turn (the repair of reachability, the
exchange at hubs, the first batches of a layer) is one task over lists that the others have made."""

from __future__ import annotations

from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from proxgraph.operators import dealt
from proxgraph.operators.dealt import LISTS, STEP, Cell, Measure, Rows, list_batch, occlude_many, read_rows, repruned, search_pools, united
from proxgraph.operators.knn import EDGES
from proxgraph.operators.prune import Distances, Rule, offset, ratio, strict

#: Rows of a layer whose first batches one task takes; the later batches are dealt.
ALONE = 4096
NUMBERS = "at long, value double"


def picked(pools: np.ndarray, kept: np.ndarray) -> list[np.ndarray]:
    return [p[k] for p, k in zip(pools, kept, strict=True)]


def read_numbers(path: str) -> np.ndarray:
    t = dealt.table_at(path, ["at", "value"])
    return t.column("value").to_numpy()[np.argsort(t.column("at").to_numpy(), kind="stable")]


def graph_at(path: str, n: int, first: int | None = None) -> Rows:
    """Stored lists as a graph, of longer ones the ``first`` heads."""

    def read(path: str) -> Rows:
        rows = read_rows(path, n)
        if first is None:
            return rows
        many = np.diff(rows.indptr)
        return Rows(np.minimum(many, first), rows.heads[dealt.places(np.repeat(np.arange(n), many)) < first])

    return dealt.held(path if first is None else f"{path}#{first}", lambda _: read(path))


def edges_of(cell: Cell, path: str) -> DataFrame:
    """Edges of stored lists."""
    n = cell.n

    def work(ids, x, low, high):
        rows = graph_at(path, n)
        yield dealt.edge_batch(ids, np.arange(low, high), [rows[i] for i in range(low, high)], x)

    return cell.ranges(work, EDGES)


def flat(cell: Cell, p) -> DataFrame:
    most = min(p.most, cell.n - 1)
    return cell.over(cell.lists(max(p.most, p.pool)), lambda ids, x, at, heads, dist: dealt.edge_batch(ids, at, list(heads[:, :most]), x), EDGES)


def tau_of(cell: Cell, p) -> float:
    """The builders' default slack, from the median of all distances to the nearest."""
    return p.tau if p.tau is not None else 0.03 * cell.spark.read.parquet(cell.lists(p.pool)).agg(F.median(F.col("dist")[0])).first()[0]


def ruled(cell: Cell, p, kind: str) -> DataFrame:
    rule = strict() if kind == "strict" else ratio(p.ratio) if kind == "ratio" else offset(tau_of(cell, p))

    def work(ids, x, at, heads, dist):
        heads, dist = heads[:, : p.pool], dist[:, : p.pool]
        return dealt.edge_batch(ids, at, picked(heads, occlude_many(heads, dist, Measure(x), rule, p.most)), x)

    return cell.over(cell.lists(p.pool), work, EDGES)


def scale_of(cell: Cell, p) -> str:
    """Folder of every row's mean distance to its ``most`` nearest."""

    def work(ids, x, at, heads, dist):
        return pa.RecordBatch.from_arrays([pa.array(at), pa.array(np.ascontiguousarray(dist[:, : p.most]).mean(1))], names=["at", "value"])

    return cell.kept(cell.over(cell.lists(max(p.most, p.pool)), work, NUMBERS))


def scaled_measure(x: np.ndarray, path: str, power: float) -> Measure:
    return Measure(x, np.maximum(dealt.held(path, read_numbers), 1e-300), power)


def scaled(cell: Cell, p) -> DataFrame:
    path = scale_of(cell, p)

    def work(ids, x, low, high):
        measure = scaled_measure(x, path, p.power)
        for a in range(low, high, dealt.TOGETHER):
            b = min(high, a + dealt.TOGETHER)
            heads, dist = dealt.row_lists(measure, a, b, p.pool)
            yield dealt.edge_batch(ids, np.arange(a, b), picked(heads, occlude_many(heads, dist, measure, strict(), p.most)), x)

    return cell.ranges(work, EDGES)


def budgeted(cell: Cell, p) -> DataFrame:
    from proxgraph.operators.builders import _as_edges, exchange

    pool, n = 2 * p.budget, cell.n
    lists = cell.lists(pool)
    heads = cell.spark.read.parquet(lists).select(F.explode(F.slice("heads", 1, p.most)).alias("at")).groupBy(F.col("at").cast("long").alias("at")).agg(F.count(F.lit(1)).alias("n"))
    every = cell.spark.range(n).select(F.col("id").alias("at"))
    counts = cell.kept(every.join(heads, "at", "left").select("at", F.coalesce("n", F.lit(0)).cast("double").alias("value")))

    def prune(x, at, heads, dist) -> list[np.ndarray]:
        lengths = pool - np.minimum(p.budget, dealt.held(counts, read_numbers)[at])
        heads = np.where(np.arange(min(pool, heads.shape[1]))[None, :] < lengths[:, None], heads[:, :pool], -1)
        return picked(heads, occlude_many(heads, dist[:, :pool], Measure(x), strict(), p.most))

    if not p.exchange:
        return cell.over(lists, lambda ids, x, at, heads, dist: dealt.edge_batch(ids, at, prune(x, at, heads, dist), x), EDGES)
    path = cell.kept(cell.over(lists, lambda ids, x, at, heads, dist: list_batch(at, prune(x, at, heads, dist)), LISTS))

    def work(ids, x, low, high):
        d = Distances(x)
        yield from _as_edges(ids, exchange(read_rows(path, n).lists(), d, p), d).to_batches()

    return cell.ranges(work, EDGES, step=n)


#: Numbers of the table of bounds that ``attached`` holds at once.
BOUNDS = 1 << 23


def attached(lists: list[np.ndarray], x: np.ndarray, root: int, most: int) -> list[np.ndarray]:
    """``builders.attach`` with what is reached kept from one lost row to the next. Many lost rows meet all rows by one product in single precision, and
    distances are computed only of those that can be the nearest."""
    n, measure = len(lists), Measure(x)
    seen, room = np.zeros(n, bool), np.array([len(v) < most for v in lists])

    def walk(start: int) -> None:
        stack = [start]
        seen[start] = True
        while stack:
            heads = lists[stack.pop()]
            new = np.unique(heads[~seen[heads]]) if len(heads) else heads
            seen[new] = True
            stack += new.tolist()

    walk(root)
    bounds = dealt.Bounds(x)
    lost = np.flatnonzero(~seen)
    while len(lost):
        batch = lost[: max(1, BOUNDS // n)]
        least = bounds.of(batch)
        for at, i in enumerate(batch.tolist()):
            if seen[i]:
                continue
            usable = seen & room
            usable = usable if usable.any() else seen
            reached = np.flatnonzero(usable) if least is None else bounds.nearest(i, least[at], usable)
            dist = measure(np.full(len(reached), i), reached)
            y = int(reached[np.lexsort((reached, dist))[0]])
            lists[y] = np.append(lists[y], i)
            room[y] = len(lists[y]) < most
            walk(i)
        lost = lost[len(batch) :]
        lost = lost[~seen[lost]]
    return lists


def attached_edges(ids: np.ndarray, x: np.ndarray, lists: list[np.ndarray], root: int, most: int):
    lists = attached(lists, x, root, most)
    for low in range(0, len(lists), STEP):
        yield dealt.edge_batch(ids, np.arange(low, min(len(lists), low + STEP)), lists[low : low + STEP], x)


def refined(cell: Cell, p) -> DataFrame:
    from proxgraph.operators.builders import medoid

    n, near = cell.n, cell.lists(p.most)
    most = min(p.most, n - 1)

    def work(ids, x, low, high):
        g, own = graph_at(near, n, most), np.arange(low, high)
        pools = united(search_pools(g, x, own, medoid(x), p.beam), g.of_rows(own))
        yield list_batch(own, repruned(*pools, own, Measure(x), strict(), p.most))

    path = cell.kept(cell.ranges(work, LISTS))

    def repair(ids, x, low, high):
        yield from attached_edges(ids, x, read_rows(path, n).lists(), medoid(x), p.most)

    return cell.ranges(repair, EDGES, step=n)


def two_pass(cell: Cell, p) -> DataFrame:
    from proxgraph.operators.builders import medoid

    n = cell.n

    def random(ids, x, low, high):
        draw = np.random.default_rng(p.seed)
        drawn = (np.sort(draw.choice(n, min(p.most, n - 1), replace=False)) for _ in range(n))
        yield list_batch(np.arange(n), [v[v != i] for i, v in enumerate(drawn)])

    path = cell.kept(cell.ranges(random, LISTS, step=n))
    for rule in (strict(), ratio(p.ratio)):

        def search(ids, x, low, high, path=path, rule=rule):
            g, own = graph_at(path, n), np.arange(low, high)
            pools = united(search_pools(g, x, own, medoid(x), p.beam), g.of_rows(own))
            yield list_batch(own, repruned(*pools, own, Measure(x), rule, p.most))

        fresh = cell.kept(cell.ranges(search, LISTS))
        path = cell.kept(cell.ranges(partial(_reverse, path=fresh, n=n, rule=rule, most=p.most), LISTS))
    return edges_of(cell, path)


def _reverse(ids, x, low, high, path: str, n: int, rule: Rule, most: int):
    """Lists with reverse edges, pruned again where there are too many."""
    rows = graph_at(path, n)
    back = dealt.held(f"{path}#back", lambda _: rows.reversed())
    own = np.arange(low, high)
    row, head = united(rows.of_rows(own), back.of_rows(own))
    row, head = dealt.different(row, head)
    many = np.bincount(row, minlength=len(own))
    cuts = np.concatenate([[0], np.cumsum(many)])
    lists = [head[cuts[i] : cuts[i + 1]] for i in range(len(own))]
    over = np.flatnonzero(many > most)
    place = np.repeat(np.arange(len(over)), many[over])
    again = repruned(place, np.concatenate([np.empty(0, np.int64), *[lists[i] for i in over]]), own[over], Measure(x), rule, most)
    for i, kept in zip(over, again, strict=True):
        lists[i] = kept
    yield list_batch(own, lists)


def with_arrivals(lists: dict[int, list[int]], arrivals: dict[int, list[int]], x: np.ndarray, most: int) -> None:
    """Reverse edges of a batch, of every head in order of arrival: appended while there is room, else all are pruned again. Heads go in step."""
    measure = Measure(x)
    waiting = {h: a for h, a in arrivals.items() if a}
    while waiting:
        full = []
        for h, a in waiting.items():
            # Whoever finds room is only appended, so a head goes on until it is full.
            while a and len(lists[h]) < most:
                i = a.pop(0)
                if i not in lists[h]:
                    lists[h].append(i)
            if a:
                i = a.pop(0)
                if i not in lists[h]:
                    full.append((h, [*lists[h], i]))
        if full:
            own = np.array([h for h, _ in full])
            place = np.repeat(np.arange(len(full)), [len(v) for _, v in full])
            for h, kept in zip(own.tolist(), repruned(place, np.array([j for _, v in full for j in v]), own, measure, strict(), most), strict=True):
                lists[h] = kept.tolist()
        waiting = {h: a for h, a in waiting.items() if a}


def layered(cell: Cell, p) -> DataFrame:
    from proxgraph.operators.builders import level_of

    n = cell.n

    def order_of(ids: np.ndarray, layer: int) -> np.ndarray:
        members = np.flatnonzero(level_of(ids, p.most) >= layer)
        return members[np.argsort((ids[members].astype(np.int64) * 2654435761) % 4294967296, kind="stable")]

    def fresh_of(rows: Rows, x: np.ndarray, batch: np.ndarray, seed: int) -> list[np.ndarray]:
        return repruned(*search_pools(rows, x, batch, seed, p.beam), batch, Measure(x), strict(), p.most)

    def arriving(batch: np.ndarray, heads: list[np.ndarray]) -> dict[int, list[int]]:
        out: dict[int, list[int]] = {}
        for i, own in zip(batch.tolist(), heads, strict=True):
            for h in own.tolist():
                out.setdefault(h, []).append(i)
        return out

    def begin(ids, x, low, high):
        # Rows of (layer, size, row, heads): the first batches of every layer.
        for layer in range(int(level_of(ids, p.most).max()) + 1):
            order = order_of(ids, layer)
            lists: dict[int, list[int]] = {int(i): [] for i in order[:ALONE]}
            done = 1
            while done < min(len(order), ALONE):
                batch = order[done : min(2 * done, len(order))]
                rows = Rows.of([np.array(lists.get(i, []), np.int64) for i in range(n)])
                heads = fresh_of(rows, x, batch, int(order[0]))
                for i, own in zip(batch.tolist(), heads, strict=True):
                    lists[i] = own.tolist()
                with_arrivals(lists, arriving(batch, heads), x, p.most)
                done += len(batch)
            at = np.array(sorted(lists), np.int64)
            batch = list_batch(at, [np.array(lists[i], np.int64) for i in at.tolist()])
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), layer, np.int32)), pa.array(np.full(len(at), len(order), np.int64)), batch.column(0), batch.column(1), batch.column(2)], names=["layer", "size", "at", "heads", "dist"])

    first = cell.spark.read.parquet(cell.kept(cell.ranges(begin, "layer int, size long, " + LISTS, step=n)))
    out = None
    for r in sorted(first.select("layer", "size").distinct().collect(), key=lambda r: r.layer):
        layer, size = r.layer, r.size
        path = cell.kept(first.where(F.col("layer") == layer).select("at", "heads", "dist"))
        # ALONE is a power of two, so the dealt batches start where a batch would.
        done = ALONE
        while done < size:
            span = min(done, size - done)

            def search(ids, x, low, high, path=path, done=done, layer=layer):
                order = dealt.held(f"{cell_path}#order{layer}", lambda _: order_of(ids, layer))
                batch = order[done + low : done + high]
                yield list_batch(batch, fresh_of(graph_at(path, n), x, batch, int(order[0])))

            cell_path = cell.path
            fresh = cell.kept(cell.ranges(search, LISTS, step=min(STEP, max(256, span // 24)), rows=span))

            def grow(ids, x, low, high, path=path, fresh=fresh, done=done, span=span, layer=layer):
                order = dealt.held(f"{cell_path}#order{layer}", lambda _: order_of(ids, layer))
                old, new = graph_at(path, n), graph_at(fresh, n)
                batch = order[done : done + span]
                place, head = new.of_rows(batch)
                mine = (head >= low) & (head < high)
                lists = {i: (old[i] if len(old[i]) else new[i]).tolist() for i in range(low, high)}
                arrivals: dict[int, list[int]] = {}
                for i, h in zip(batch[place[mine]].tolist(), head[mine].tolist(), strict=True):
                    arrivals.setdefault(h, []).append(i)
                with_arrivals(lists, arrivals, x, p.most)
                yield list_batch(np.arange(low, high), [np.array(lists[i], np.int64) for i in range(low, high)])

            path = cell.kept(cell.ranges(grow, LISTS))
            done += span
        part = edges_of(cell, path).withColumn("layer", F.lit(layer))
        out = part if out is None else out.unionByName(part)
    return out


BUILDERS = {
    "flat_knn": flat,
    "refined_knnpool": partial(ruled, kind="strict"),
    "ratio_knnpool": partial(ruled, kind="ratio"),
    "relaxed_offset": partial(ruled, kind="offset"),
    "density_scaled": scaled,
    "budgeted_exchange": budgeted,
    "refined_occlusion": refined,
    "relaxed_ratio": two_pass,
    "layered_occlusion": layered,
}


def rebalanced(cell: Cell, edges: DataFrame, kind: str, profile, on: str, pool: str, rounds: int, p, guard: float | None, fill: bool, connect: bool) -> DataFrame:
    """``rebalance.rebalance`` of one large cell: each round is dealt by ranges of rows, with the factors of all."""
    from proxgraph.operators.builders import medoid
    from proxgraph.operators.rebalance import _self_recall, rule_of

    n, given = cell.n, cell.given(edges)
    rule = offset(tau_of(cell, p)) if kind == "offset" else rule_of(kind, p, np.zeros(1))
    scale = scale_of(cell, p) if kind == "scaled" else None

    def lists_of(path: str, ids: np.ndarray) -> Rows:
        if path != given:
            return graph_at(path, n)

        def read(_):
            t = dealt.table_at(given, ["src", "dst"])
            src, dst = (np.searchsorted(ids, t.column(c).to_numpy()) for c in ("src", "dst"))
            return Rows(np.bincount(src, minlength=n), dst[np.lexsort((dst, src))])

        return dealt.held(given, read)

    def pruned(rows: Rows, path: str, measure: Measure, own: np.ndarray, pools: np.ndarray, to: np.ndarray) -> list[np.ndarray]:
        f = dealt.held(f"{path}#{profile}", lambda _: profile.factors(np.bincount(rows.heads, minlength=n)))
        factor = f[pools] if on == "target" else np.broadcast_to(f[own][:, None], pools.shape)
        kept = occlude_many(pools, to, measure, rule, p.most, factor)
        if fill:
            for i in np.flatnonzero(kept.sum(1) < p.most // 2):
                short = p.most // 2 - int(kept[i].sum())
                kept[i, np.flatnonzero((pools[i] >= 0) & ~kept[i])[:short]] = True
        return picked(pools, kept)

    path = given
    for _ in range(rounds):

        def near(ids, x, at, heads, dist, path=path):
            return list_batch(at, pruned(lists_of(path, ids), path, Measure(x), at, heads[:, : p.pool], dist[:, : p.pool]))

        def work(ids, x, low, high, path=path):
            rows, measure = lists_of(path, ids), Measure(x) if scale is None else scaled_measure(x, scale, p.power)
            for a in range(low, high, dealt.TOGETHER):
                own = np.arange(a, min(high, a + dealt.TOGETHER))
                if pool == "knn":
                    pools, to = dealt.row_lists(measure, a, a + len(own), p.pool)
                else:
                    mine = rows.of_rows(own)
                    if pool == "search":
                        mine = united(mine, search_pools(rows, x, own, medoid(x), p.beam))
                    elif pool == "two_hop":
                        place, head = rows.of_rows(mine[1])
                        mine = united(mine, (mine[0][place], head))
                    pools, to = dealt.sorted_pools(*mine, own, measure)
                yield list_batch(own, pruned(rows, path, measure, own, pools, to))

        frame = cell.over(cell.lists(max(p.pool, p.most)), near, LISTS) if pool == "knn" and scale is None else cell.ranges(work, LISTS)
        fresh = cell.kept(frame)
        if guard is not None:

            def fell(ids, x, low, high, path=path, fresh=fresh):
                worse = _self_recall(x, graph_at(fresh, n).lists()) < _self_recall(x, lists_of(path, ids).lists()) - guard
                yield pa.RecordBatch.from_arrays([pa.array([worse])], names=["worse"])

            if cell.ranges(fell, "worse boolean", step=n).first().worse:
                break
        path = fresh

    def repair(ids, x, low, high):
        yield from attached_edges(ids, x, lists_of(path, ids).lists(), medoid(x), p.most)

    def whole(ids, x, low, high):
        rows = lists_of(path, ids)
        yield dealt.edge_batch(ids, np.arange(low, high), [rows[i] for i in range(low, high)], x)

    return cell.ranges(repair, EDGES, step=n) if connect else cell.ranges(whole, EDGES)
