"""Nearest neighbours by a block matrix join with int8 tiles.

Query blocks and base blocks form a grid; a cell is one tile, computed by one task in bounded memory. Vectors are
scaled to length one and quantised to int8 codes with one step size each; the exact norms of the codes and of what
quantisation left over bound the error of every product. A tile multiplies codes only. A pair goes on if its upper
bound reaches the query's k-th best lower bound; survivors are recomputed in double precision, coordinate by
coordinate from left to right, and a heap keeps each query's k best. The lists of the tiles of a query are merged by
one more grouped heap.

Of equal base vectors in a tile only those of the k + 1 least ids can be in any answer; the others are left out beforehand.

Edge cases: vectors that are null, empty, zero, or hold null or non-finite components take no part, as queries or
candidates; very small and very large vectors are scaled by powers of two, which changes no score; queries only meet
vectors of their own dimension; a query with fewer than k candidates gets them all. Where rows repeat an id, a query id
has one list and a list names an id once, by its best score; rows of the query's own id are never in it. Null ids take no
part; other columns, whatever their names, are not read; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, FloatType

QUERY_BLOCK = 4096
BASE_BLOCK = 16384
#: Slack for rounding in the bounds, far above what double precision loses and far below what quantisation does.
SLACK = 1e-9


def quantise(unit: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(int8 codes, step of each row, norm of the decoded rows, norm of what is left over)."""
    step = np.abs(unit).max(1) / 127.0
    codes = np.rint(unit / step[:, None]).astype(np.int8)
    decoded = codes * step[:, None]
    return codes, step, np.linalg.norm(decoded, axis=1), np.linalg.norm(unit - decoded, axis=1)


def code_products(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Exact integer products of int8 rows: single precision holds integers to 2**24, so 1,040 coordinates at a time."""
    out = np.zeros((len(a), len(b)), np.float32 if a.shape[1] <= 1040 else np.float64)
    for start in range(0, a.shape[1], 1040):
        out += a[:, start : start + 1040].astype(np.float32) @ b[:, start : start + 1040].astype(np.float32).T
    return out


def ordered_dot(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Row-wise products summed from left to right in double precision."""
    total = np.zeros(len(a))
    for k in range(a.shape[1]):
        total = total + a[:, k] * b[:, k]
    return total


def rescaled(x: np.ndarray) -> np.ndarray:
    """Rows times the power of two that brings their largest component to between 1/2 and 1: exact, and products neither vanish nor overflow."""
    return np.ldexp(x, -np.frexp(np.abs(x).max(1))[1][:, None])


class TopLists:
    """The k best (score, id) of every query, each id once; ties go to the smaller id."""

    def __init__(self, n: int, k: int):
        self.k, self.score, self.id = k, np.full((n, k), -np.inf), np.full((n, k), np.iinfo(np.int64).max)

    def offer(self, query: np.ndarray, score: np.ndarray, ids: np.ndarray) -> None:
        """Merge candidates, given in ascending order of their query; each query's list stays sorted."""
        cuts = [0, *(np.flatnonzero(np.diff(query)) + 1).tolist(), len(query)]
        for a, b in zip(cuts, cuts[1:], strict=False):
            if a == b:
                continue
            q = query[a]
            s, i = np.append(self.score[q], score[a:b]), np.append(self.id[q], ids[a:b])
            order = np.lexsort((i, -s))
            best = order[np.sort(np.unique(i[order], return_index=True)[1])[: self.k]]
            self.score[q], self.id[q] = -np.inf, np.iinfo(np.int64).max
            self.score[q, : len(best)], self.id[q, : len(best)] = s[best], i[best]


def least_copies(rows: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Places of rows, by ascending id: of equal rows those of the ``k + 1`` least ids, at most ``k`` of each id."""
    order = np.argsort(ids, kind="stable")
    seen: dict[bytes, list[int]] = {}  # different ids, the last one, and its rows
    out = []
    for i in order:
        state = seen.setdefault(rows[i].tobytes(), [0, -1, 0])
        if state[0] == 0 or state[1] != ids[i]:
            state[0], state[1], state[2] = state[0] + 1, ids[i], 0
        # A query's own id is never a neighbour: of the other ids, at least k come before.
        if state[0] <= k + 1 and state[2] < k:
            out.append(i)
            state[2] += 1
    return np.array(out, np.int64)


def _kth_best(low: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Each row's k-th best value over different ids; the ids are sorted."""
    first = np.flatnonzero(np.diff(ids, prepend=ids[0] - 1))
    if len(first) < len(ids):
        low = np.maximum.reduceat(low, first, axis=1)
    if low.shape[1] < k:
        return np.full(len(low), -np.inf)
    return np.partition(low, low.shape[1] - k, axis=1)[:, low.shape[1] - k]


def search_tile(query_ids: np.ndarray, queries: np.ndarray, ids: np.ndarray, base: np.ndarray, k: int, chunk: int = 2048) -> tuple[TopLists, int]:
    """Best lists of the queries over the base rows of a tile, and how many pairs were recomputed."""
    places = least_copies(base, ids, k)
    ids, base, queries = ids[places], rescaled(base[places]), rescaled(queries)
    norm_q, norm_b = np.sqrt(ordered_dot(queries, queries)), np.sqrt(ordered_dot(base, base))
    cq, sq, lq, eq = quantise(queries / norm_q[:, None])
    cb, sb, _, eb = quantise(base / norm_b[:, None])
    lists, recomputed = TopLists(len(queries), k), 0
    for start in range(0, len(ids), chunk):
        part = slice(start, start + chunk)
        near = code_products(cq, cb[part]) * sq[:, None] * sb[part][None, :]
        error = lq[:, None] * eb[part][None, :] + eq[:, None] + SLACK
        own = query_ids[:, None] == ids[part][None, :]
        low = np.where(own, -np.inf, near - error)
        # The k-th best that is sure: from the list so far or from this part's lower bounds.
        floor = np.maximum(lists.score[:, -1], _kth_best(low, ids[part], k))
        q, b = np.nonzero((near + error >= floor[:, None]) & ~own)
        recomputed += len(q)
        for at in range(0, len(q), 1 << 18):
            qi, bi = q[at : at + (1 << 18)], b[at : at + (1 << 18)] + start
            score = ordered_dot(queries[qi], base[bi]) / (norm_q[qi] * norm_b[bi])
            lists.offer(qi, score, ids[bi])
    return lists, recomputed


def _matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return flat.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(flat), -1)


def _tile(left: pa.Table, right: pa.Table, k: int) -> pa.Table:
    """One grid cell: queries on the left, base rows on the right."""
    q, rank, v, s = [], [], [], []
    if left.num_rows and right.num_rows:
        query_ids = left.column("query_id").to_numpy()
        lists, _ = search_tile(query_ids, _matrix(left.column("q")), right.column("vec_id").to_numpy(), _matrix(right.column("v")), k)
        real = np.isfinite(lists.score)
        q, v, s = np.repeat(query_ids, real.sum(1)), lists.id[real], lists.score[real]
        rank = np.zeros(len(q), np.int32)
    return pa.table({"query_id": pa.array(q, pa.int64()), "rank": pa.array(rank, pa.int32()), "vec_id": pa.array(v, pa.int64()), "score": pa.array(s, pa.float64())})


def _merge(table: pa.Table, k: int) -> pa.Table:
    """The k best of many tiles' lists for each query of a group of queries."""
    import heapq

    lists: dict[int, dict[int, float]] = {}
    for q, v, s in zip(*(table.column(c).to_pylist() for c in ("query_id", "vec_id", "score")), strict=True):
        best = lists.setdefault(q, {})
        best[v] = max(s, best.get(v, s))
    rows = [(q, i + 1, v, s) for q, best in lists.items() for i, (v, s) in enumerate(heapq.nsmallest(k, best.items(), key=lambda e: (-e[1], e[0])))]
    return pa.table({"query_id": pa.array([r[0] for r in rows], pa.int64()), "rank": pa.array([r[1] for r in rows], pa.int32()), "vec_id": pa.array([r[2] for r in rows], pa.int64()), "score": pa.array([r[3] for r in rows], pa.float64())})


RESULT = "query_id long, rank int, vec_id long, score double"


def usable(vectors: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(vec_id, v) of the vectors that take part, in their own precision; kernels compute in double precision."""
    own = vectors.schema[vec_col].dataType
    v = F.col(vec_col) if isinstance(getattr(own, "elementType", None), (FloatType, DoubleType)) else F.transform(F.col(vec_col), lambda x: x.cast("double"))
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists("v", lambda x: x != 0)
    return vectors.select(F.col(id_col).cast("long").alias("vec_id"), v.alias("v")).where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & F.coalesce(fine, F.lit(False)))


def nearest(queries: DataFrame, base: DataFrame, k: int = 5, query_block: int = QUERY_BLOCK, base_block: int = BASE_BLOCK) -> DataFrame:
    """k nearest of ``base`` (vec_id, v) by cosine for each of ``queries`` (vec_id, v); rows of ``RESULT``.

    The number of blocks of each side follows its row count, a scalar subquery. Each side is dealt to its blocks by a
    hash of its id and repeated once for every block of the other: queries as often as there are base blocks, base rows
    as often as there are query blocks.
    """
    dim = F.size("v").alias("dim")

    def blocks(frame: DataFrame, rows: int):
        return frame.agg(F.greatest(F.lit(1), F.ceil(F.count(F.lit(1)) / rows)).cast("long")).scalar()

    nq, nb = blocks(queries, query_block), blocks(base, base_block)
    left = queries.select(F.col("vec_id").alias("query_id"), F.col("v").alias("q"), dim, nq.alias("nq"), nb.alias("nb"))
    left = left.withColumn("qb", F.pmod(F.xxhash64("query_id"), "nq")).withColumn("bb", F.explode(F.sequence(F.lit(0).cast("long"), F.col("nb") - 1)))
    right = base.select("vec_id", "v", dim, nq.alias("nq"), nb.alias("nb"))
    right = right.withColumn("bb", F.pmod(F.xxhash64("vec_id"), "nb")).withColumn("qb", F.explode(F.sequence(F.lit(0).cast("long"), F.col("nq") - 1)))
    cells = left.select("dim", "qb", "bb", "query_id", "q").groupBy("dim", "qb", "bb").cogroup(right.select("dim", "qb", "bb", "vec_id", "v").groupBy("dim", "qb", "bb"))
    tiles = cells.applyInArrow(lambda a, b: _tile(a, b, k), RESULT)
    # A group of queries, not one query, per call: the merge's groups are few and even.
    groups = tiles.withColumn("part", F.pmod(F.xxhash64("query_id"), nq * 8))
    return groups.groupBy("part").applyInArrow(lambda t: _merge(t, k), RESULT)


def search_every(vectors: DataFrame, every: int = 50, k: int = 5, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """Queries: vectors whose id is divisible by ``every``; candidates: every vector but the query's own row."""
    base = usable(vectors, id_col, vec_col)
    return nearest(base.where(F.col("vec_id") % every == 0), base, k)


ORACLE = """
WITH base AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS v FROM embeddings
  WHERE vec_id IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
scored AS (SELECT q.vec_id AS query_id, b.vec_id, list_inner_product(q.v, b.v) / (sqrt(list_inner_product(q.v, q.v)) * sqrt(list_inner_product(b.v, b.v))) AS score
  FROM base q JOIN base b ON q.vec_id % 50 = 0 AND q.vec_id <> b.vec_id AND len(q.v) = len(b.v)),
ranked AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM scored)
SELECT query_id, rank, vec_id, score FROM ranked WHERE rank <= 5
"""
