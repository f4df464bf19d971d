"""DuckDB common table expressions for graphs: pruning and search as recursive queries, used only as oracles."""

from __future__ import annotations

from proxgraph.sources.sets import sql_knn, sql_with

#: Dense numbers of the base rows and, for each, the list of its distances to all of them.
DENSE = (
    "idx AS MATERIALIZED (SELECT id, row_number() OVER (ORDER BY id) AS i FROM b)",
    "dl AS MATERIALIZED (SELECT x.id, list(list_distance(x.vec, y.vec) ORDER BY y.id) AS dl FROM b x, b y GROUP BY x.id)",
)
#: Local scale by the mean of the 16 nearest, and lists of scaled distances.
SCALED = (
    "mu AS MATERIALIZED (SELECT src AS id, avg(dist) AS mu FROM near GROUP BY src)",
    "mh AS MATERIALIZED (SELECT avg(mu) AS m FROM mu)",
    "sp AS MATERIALIZED (SELECT x.id AS src, y.id AS dst, list_distance(x.vec, y.vec) AS plain, list_distance(x.vec, y.vec) * pow(m * m / (u.mu * v.mu), 1.0) AS dist FROM b x, b y, mu u, mu v, mh WHERE u.id = x.id AND v.id = y.id)",
    "sdl AS MATERIALIZED (SELECT src AS id, list(dist ORDER BY dst) AS dl FROM sp GROUP BY src)",
    "scand AS MATERIALIZED (SELECT src, dst, dist, rank FROM (SELECT src, dst, dist, row_number() OVER (PARTITION BY src ORDER BY dist, dst)::INTEGER AS rank FROM sp WHERE src <> dst) WHERE rank <= 64)",
)


TAU_LISTS = "dlt AS MATERIALIZED (SELECT id, dl, t FROM dl, tau)"


def prune(name: str, cand: str, bound: str, most: int = 16, lists: str = "dl", factor: str | None = None) -> tuple[str, ...]:
    """``name`` (src, dst, dist, rank): candidates ``cand`` pruned; ``bound`` is an expression of ``z``, the distance of two candidates."""
    f = f"JOIN {factor} f ON f.id = c.dst" if factor else ""
    test = f"({bound}) * f.f" if factor else bound
    return (
        f"{name}_c AS MATERIALIZED (SELECT c.src, c.dst, c.dist, c.rank, x.i FROM {cand} c JOIN idx x ON x.id = c.dst)",
        f"{name}_r(src, rank, kept) AS (SELECT src, rank, [i] FROM {name}_c WHERE rank = 1 UNION ALL SELECT p.src, c.rank, CASE WHEN len(p.kept) < {most} AND len(list_filter(list_transform(p.kept, lambda j: l.dl[j]), lambda z: NOT (c.dist < {test}))) = 0 "
        f"THEN list_append(p.kept, c.i) ELSE p.kept END FROM {name}_r p JOIN {name}_c c ON c.src = p.src AND c.rank = p.rank + 1 JOIN {lists} l ON l.id = c.dst {f})",
        f"{name}_k AS MATERIALIZED (SELECT src, unnest(kept) AS i FROM (SELECT src, arg_max(kept, rank) AS kept FROM {name}_r GROUP BY src))",
        f"{name} AS MATERIALIZED (SELECT k.src, x.id AS dst, l.dl[k.i] AS dist, row_number() OVER (PARTITION BY k.src ORDER BY l.dl[k.i], x.id)::INTEGER AS rank FROM {name}_k k JOIN idx x ON x.i = k.i JOIN dl l ON l.id = k.src)",
    )


def graph(kind: str, most: int = 16, pool: int = 64) -> tuple[str, ...]:
    """CTEs ending in ``e`` (src, dst, dist, rank) of a builder over base ``b``."""
    near, cand = sql_knn(most, "near"), sql_knn(pool, "cand")
    if kind == "flat_knn":
        return (near, *DENSE, "e AS MATERIALIZED (SELECT * FROM near)")
    if kind == "refined_knnpool":
        return (cand, *DENSE, *prune("e", "cand", "z", most))
    if kind == "ratio_knnpool":
        return (cand, *DENSE, *prune("e", "cand", "z * 1.2", most))
    if kind == "relaxed_offset":
        tau = "tau AS MATERIALIZED (SELECT 3 * (0.03 * median(dist)) AS t FROM cand WHERE rank = 1)"
        return (cand, *DENSE, tau, TAU_LISTS, *prune("e", "cand", "z + l.t", most, "dlt"))
    if kind == "density_scaled":
        return (near, *DENSE, *SCALED, *prune("e", "scand", "z", most, "sdl"))
    if kind == "budgeted_exchange":
        budget = "bud AS MATERIALIZED (SELECT id, 64 - least(32, count(n.src)) AS c FROM b LEFT JOIN near n ON n.dst = b.id GROUP BY id)"
        short = "bcand AS MATERIALIZED (SELECT c.* FROM cand c JOIN bud ON bud.id = c.src WHERE c.rank <= bud.c)"
        return (near, cand, budget, short, *DENSE, *prune("e", "bcand", "z", most))
    raise KeyError(kind)


def rebalanced(kind: str, low: float, high: float, most: int = 16) -> tuple[str, ...]:
    """CTEs ending in ``g``: the builder's graph pruned again from the neighbour pool with the power factor of the head's in-degree."""
    bound = {"refined_knnpool": "z", "budgeted_exchange": "z", "density_scaled": "z", "ratio_knnpool": "z * 1.2", "relaxed_offset": "z + l.t"}[kind]
    lists = {"relaxed_offset": "dlt", "density_scaled": "sdl"}.get(kind, "dl")
    degree = "gd AS MATERIALIZED (SELECT id, count(e.src) AS n FROM b LEFT JOIN e ON e.dst = b.id GROUP BY id)"
    factor = f"gf AS MATERIALIZED (SELECT id, greatest({low}, least({high}, pow(((SELECT avg(n) FROM gd) + 1) / (n + 1), 0.25))) AS f FROM gd)"
    return (*graph(kind, most), degree, factor, *prune("g", "scand" if kind == "density_scaled" else "cand", bound, most, lists, "gf"))


def moments(degrees: str, trim: float = 0.0, rows: str = "") -> str:
    """SELECT list of a histogram's moments over ``degrees`` (n), one row per node."""
    cut = f"floor({trim} * count(*) OVER () + 1e-9)"
    inner = f"SELECT n, row_number() OVER (ORDER BY n) AS r, count(*) OVER () AS a, {cut} AS cut FROM {degrees}"
    return (
        f"SELECT {rows} count(*) AS n, avg(n) AS mean, stddev_pop(n) AS sd, CASE WHEN var_pop(n) > 1e-12 THEN (avg(n * n * n) - 3 * avg(n) * avg(n * n) + 2 * avg(n) ** 3) / var_pop(n) ** 1.5 END AS skew "
        f"FROM (SELECT n::DOUBLE AS n FROM ({inner}) WHERE r > cut AND r <= a - cut)"
    )


def degrees(edges: str = "e") -> str:
    return f"deg AS MATERIALIZED (SELECT b.id AS node, count(x.src) AS n FROM b LEFT JOIN {edges} x ON x.dst = b.id GROUP BY b.id)"


MEDOID = (
    "mean AS MATERIALIZED (SELECT list(m ORDER BY pos) AS mean FROM (SELECT pos, avg(x) AS m FROM (SELECT unnest(vec) AS x, unnest(range(1, len(vec) + 1)) AS pos FROM b) GROUP BY pos))",
    "medoid AS MATERIALIZED (SELECT id FROM b, mean ORDER BY list_distance(vec, mean), id LIMIT 1)",
)


def search(k: int, width: int, edges: str = "e", entry: str = "medoid") -> tuple[str, ...]:
    """CTEs ending in ``found`` (qid, rank, id, dist) and ``cost`` (qid, ndc, hops) of beam search; needs ``idx``."""
    state = "{'d': dql[h], 'i': h, 'x': false}"
    return (
        f"adj AS MATERIALIZED (SELECT s.i, list(t.i ORDER BY t.i) AS heads FROM {edges} x JOIN idx s ON s.id = x.src JOIN idx t ON t.id = x.dst GROUP BY s.i)",
        "dq AS MATERIALIZED (SELECT q.id AS qid, list(list_distance(b.vec, q.vec) ORDER BY b.id) AS dql FROM q, b GROUP BY q.id)",
        f"walk(qid, step, pool, seen) AS (SELECT qid, 0, [{{'d': dql[i], 'i': i, 'x': false}}], [i] FROM dq, idx JOIN {entry} m ON m.id = idx.id "
        f"UNION ALL SELECT qid, step + 1, list_slice(list_sort(list_concat(list_transform(pool, lambda p: {{'d': p.d, 'i': p.i, 'x': p.x OR p.i = cur}}), list_transform(fresh, lambda h: {state}))), 1, {width}), list_concat(seen, fresh) "
        "FROM (SELECT t.qid, step, pool, seen, cur, dql, list_filter(coalesce(heads, []), lambda h: NOT list_contains(seen, h)) AS fresh FROM "
        "(SELECT qid, step, pool, seen, list_filter(pool, lambda p: NOT p.x)[1].i AS cur FROM walk WHERE len(list_filter(pool, lambda p: NOT p.x)) > 0) t LEFT JOIN adj ON adj.i = t.cur JOIN dq ON dq.qid = t.qid))",
        "fin AS MATERIALIZED (SELECT qid, max(step) AS hops, arg_max(pool, step) AS pool, arg_max(len(seen), step) AS ndc FROM walk GROUP BY qid)",
        f"found AS MATERIALIZED (SELECT qid, r AS rank, idx.id, p.d AS dist FROM (SELECT qid, unnest(list_slice(pool, 1, {k})) AS p, unnest(range(1, least({k}, len(pool)) + 1)) AS r FROM fin) JOIN idx ON idx.i = p.i)",
        "cost AS MATERIALIZED (SELECT qid, ndc, hops FROM fin)",
    )


def with_graph(dataset: str, kind: str, *more: str, most: int = 16) -> str:
    return sql_with(dataset, *graph(kind, most), *more)
