"""Exact and approximate neighbour lists, and cells.

``exact_knn`` deals both sides to a grid of blocks (as many as their row counts need) and computes one block
pair per task: candidates by a matrix product, the final order by distances added in double precision from left to
right. Its memory per task is bounded; its work is the product of both sides, so at scale it serves sampled truths and
cells, not whole sets. ``pruned_knn`` gives the same lists of sets of few dimensions at a fraction of the work: vectors are
dealt to balls around centres, and a row meets only the balls that its k-th distance so far can reach. Copies among such sets are searched once
(``copied_knn``). A base of more dimensions that no task can hold is streamed by boxes (``boxes.box_knn``).
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from proxgraph.functions.distance import block_l2, l2, l2sq, near_candidates
from proxgraph.operators.topology import pinned

EDGES = "src long, dst long, dist double, rank int"
BLOCK = 4096
#: Candidates kept beyond k, against rounding in the matrix product.
SLACK = 16
#: Sets of at most so many dimensions, and of more rows than four blocks, go through balls of about so many rows; at most so many balls.
FEW_DIMS = 8
BALL = 512
BALLS = 4096
#: Bytes of vectors that a task may hold whole: a right side of more than one block and of no more bytes is read by every task from the shared folder.
HELD = 64 << 20
#: Pairs up to which such a right side of few dimensions is held as well, since balls cost more than the product.
PRODUCT = 1 << 32


def matrix(column: pa.ChunkedArray) -> np.ndarray:
    flat = column.combine_chunks()
    if isinstance(flat, pa.ChunkedArray):
        flat = flat.chunk(0)
    return flat.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(flat), -1)


def edge_table(src, dst, dist, rank) -> pa.Table:
    return pa.table({"src": pa.array(src, pa.int64()), "dst": pa.array(dst, pa.int64()), "dist": pa.array(dist, pa.float64()), "rank": pa.array(rank, pa.int32())})


def block_lists(src: np.ndarray, a: np.ndarray, dst: np.ndarray, b: np.ndarray, k: int, chunk: int = 1024) -> pa.Table:
    """k nearest of block ``b`` for each row of ``a``, never the row of equal id; ties by id."""
    out = [[], [], [], []]
    for start in range(0, len(a), chunk):
        ids, rows = src[start : start + chunk], a[start : start + chunk]
        if len(b) <= 2 * (k + SLACK):
            near = np.broadcast_to(np.arange(len(b)), (len(rows), len(b)))
        else:
            near = near_candidates(rows, b, k + 1 + SLACK)
        dist = np.zeros(near.shape)
        for d in range(a.shape[1]):
            step = rows[:, d, None] - b[near, d]
            dist += step * step
        dist = np.sqrt(dist)
        # If ties reach the border of the candidates, the whole row is compared.
        if near.shape[1] < len(b):
            full = np.flatnonzero(np.partition(dist, k, axis=1)[:, k] >= dist.max(1) * (1 - 1e-6))
        else:
            full = np.empty(0, int)
        for i in range(len(rows)):
            places, d = near[i], dist[i]
            if i in full:
                places, d = np.arange(len(b)), block_l2(rows[i : i + 1], b)[0]
            keep = dst[places] != ids[i]
            places, d = places[keep], d[keep]
            best = np.lexsort((dst[places], d))[:k]
            out[0].append(np.full(len(best), ids[i]))
            out[1].append(dst[places[best]])
            out[2].append(d[best])
            out[3].append(np.arange(1, len(best) + 1))
    return edge_table(*(np.concatenate(o) if o else np.empty(0) for o in out))


def _grid(left: DataFrame, right: DataFrame, block: int) -> tuple[DataFrame, DataFrame]:
    """Both sides dealt to a grid of blocks: (lb, rb, src, a) and (lb, rb, dst, b)."""

    def blocks(frame: DataFrame):
        return frame.agg(F.greatest(F.lit(1), F.ceil(F.count(F.lit(1)) / block)).cast("long")).scalar()

    nl, nr = blocks(left), blocks(right)
    a = left.select(F.col("id").alias("src"), F.col("vec").alias("a"), nl.alias("nl"), nr.alias("nr"))
    a = a.withColumn("lb", F.pmod(F.xxhash64("src"), "nl")).withColumn("rb", F.explode(F.sequence(F.lit(0).cast("long"), F.col("nr") - 1))).select("lb", "rb", "src", "a")
    b = right.select(F.col("id").alias("dst"), F.col("vec").alias("b"), nl.alias("nl"), nr.alias("nr"))
    b = b.withColumn("rb", F.pmod(F.xxhash64("dst"), "nr")).withColumn("lb", F.explode(F.sequence(F.lit(0).cast("long"), F.col("nl") - 1))).select("lb", "rb", "dst", "b")
    return a, b


def exact_knn(left: DataFrame, right: DataFrame, k: int, block: int = BLOCK) -> DataFrame:
    """Edges from every row of ``left`` to its k nearest rows of ``right`` of another id."""
    first = right.select(F.size("vec").alias("d")).first()
    if first and first.d <= FEW_DIMS:
        same, right = left is right, pinned(right.select("id", "vec"))
        rows = right.count()
        if rows > 4 * block:
            return copied_knn(right, k, rows, first.d, block) if same else _few_dims(left, right, k, rows, first.d, block)
    elif first:
        from proxgraph.operators.boxes import box_knn
        from proxgraph.operators.dealt import Cell

        cell = Cell.of(right)
        if cell.n > block:
            if cell.n * first.d * 8 <= HELD:
                return held_knn(left, right, k)
            frame = cell.frame()
            return box_knn(frame if left is right else left, frame, k, cell.n)

    a, b = _grid(left, right, block)

    def cell(x: pa.Table, y: pa.Table) -> pa.Table:
        if not x.num_rows or not y.num_rows:
            return edge_table([], [], [], [])
        return block_lists(x.column("src").to_numpy(), matrix(x.column("a")), y.column("dst").to_numpy(), matrix(y.column("b")), k)

    partial = a.groupBy("lb", "rb").cogroup(b.groupBy("lb", "rb")).applyInArrow(cell, EDGES)
    return first_ranks(partial.drop("rank"), k)


def _few_dims(left: DataFrame, right: DataFrame, k: int, rows: int, dims: int, block: int) -> DataFrame:
    if rows <= block:
        return exact_knn(left, right, k, block)
    if rows * dims * 8 <= HELD and left.count() * rows <= PRODUCT:
        return held_knn(left, right, k)
    return pruned_knn(left, right, k, max(1, min(BALLS, rows // BALL)), block)


def copied_knn(vectors: DataFrame, k: int, rows: int, dims: int, block: int = BLOCK) -> DataFrame:
    """The lists of ``exact_knn`` of a set with itself where rows may be copies of each other: only different vectors are searched.

    A vector's ids, the k + 1 least, are what its rows' lists begin with. A vector of at most k rows is searched for its k nearest other vectors, in order of
    distance and least id: what is nearest to its rows is among their rows.
    """
    from proxgraph.operators.dealt import fresh_path

    spark = vectors.sparkSession
    ids = vectors.withColumn("r", F.row_number().over(Window.partitionBy("vec").orderBy("id"))).where(F.col("r") <= k + 1).groupBy("vec").agg(F.sort_array(F.collect_list("id")).alias("ids"))
    path = fresh_path(spark)
    ids.select(F.col("ids")[0].alias("id"), "vec", "ids").write.parquet(path)
    kinds = spark.read.parquet(path)
    different = kinds.count()
    if 2 * different > rows:
        return _few_dims(vectors, vectors, k, rows, dims, block)
    few = kinds.where(F.size("ids") <= k)
    if few.isEmpty():
        whole = kinds.select("vec", "ids", F.array().cast("array<struct<dst:bigint,dist:double>>").alias("others"))
    else:
        near = _few_dims(few.select("id", "vec"), kinds.select("id", "vec"), k, different, dims, block).select("src", F.col("dst").alias("id"), "dist")
        near = near.join(kinds.select("id", F.explode("ids").alias("dst")), "id").select("src", "dst", "dist")
        others = first_ranks(near, k).groupBy("src").agg(F.sort_array(F.collect_list(F.struct("rank", "dst", "dist"))).alias("others"))
        others = others.select(F.col("src").alias("id"), F.transform("others", lambda o: F.struct(o["dst"].alias("dst"), o["dist"].alias("dist"))).alias("others"))
        whole = kinds.join(others, "id", "left").select("vec", "ids", F.coalesce("others", F.array().cast("array<struct<dst:bigint,dist:double>>")).alias("others"))
    own = F.transform(F.filter("ids", lambda i: i != F.col("id")), lambda i: F.struct(i.alias("dst"), l2("vec", "vec").alias("dist")))
    lists = vectors.join(whole, "vec").select(F.col("id").cast("long").alias("src"), F.posexplode(F.slice(F.concat(own, "others"), 1, k)).alias("at", "near"))
    return lists.select("src", F.col("near.dst").cast("long").alias("dst"), F.col("near.dist").alias("dist"), (F.col("at") + 1).alias("rank"))


def held_knn(left: DataFrame, right: DataFrame, k: int) -> DataFrame:
    """The lists of ``exact_knn`` where every task holds the right side: only the left rows are dealt."""
    from proxgraph.operators.dealt import STEP, TOGETHER, Cell, between_rows, held, nearest, places, read_vectors

    path = Cell.of(right).path
    left = left.select(F.col("id").cast("long").alias("id"), F.col("vec").cast("array<double>").alias("vec"))
    parts = max(1, -(-left.count() // STEP))

    def run(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            ids, x = held(path, read_vectors)
            own, rows = batch.column("id").to_numpy(), matrix(pa.Table.from_batches([batch]).column("vec"))
            for at in range(0, len(own), TOGETHER):
                src, a = own[at : at + TOGETHER], rows[at : at + TOGETHER]
                row, near, dist = nearest(a, src, x, ids, k, lambda r, c, a=a: between_rows(a, r, x, c))
                yield from edge_table(src[row], ids[near], dist, places(row) + 1).to_batches()

    return left.repartition(parts, "id").mapInArrow(run, EDGES)


def _dealt(vectors: DataFrame, centres: np.ndarray) -> DataFrame:
    """(id, vec, cell, far): every vector with its nearest centre and the distance to it."""

    def deal(batches):
        for batch in batches:
            if batch.num_rows:
                d = block_l2(matrix(pa.Table.from_batches([batch]).column("vec")), centres)
                near = d.argmin(1)
                yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("vec"), pa.array(near, pa.int32()), pa.array(d[np.arange(len(d)), near])], names=["id", "vec", "cell", "far"])

    return vectors.select(F.col("id").cast("long").alias("id"), F.col("vec").cast("array<double>").alias("vec")).mapInArrow(deal, "id long, vec array<double>, cell int, far double")


def pruned_knn(left: DataFrame, right: DataFrame, k: int, cells: int, block: int = BLOCK) -> DataFrame:
    """The lists of ``exact_knn`` by balls: first each row's own ball, then every other ball that is nearer than the k-th distance found.

    What the driver and each task hold of the balls is their centres, radii and counts, ``BALLS`` rows at most. A ball of many
    rows is split into parts of about ``block``.
    """
    centres = kmeans_centres(right, cells)
    base = pinned(_dealt(right, centres))
    radius, parts = np.full(len(centres), -np.inf), np.zeros(len(centres), np.int64)
    for r in base.groupBy("cell").agg(F.max("far").alias("far"), F.ceil(F.count(F.lit(1)) / block).cast("long").alias("parts")).collect():
        radius[r.cell], parts[r.cell] = r.far, r.parts
    own = pinned(_dealt(left, centres))

    def routed(batches, nearest: bool):
        for batch in batches:
            if not batch.num_rows:
                continue
            cell = batch.column("cell").to_numpy()
            if nearest:
                hit = np.zeros((len(cell), len(centres)), bool)
                hit[np.arange(len(cell)), cell] = True
            else:
                d = block_l2(matrix(pa.Table.from_batches([batch]).column("vec")), centres)
                # Rounding slack: a ball at the very border is visited.
                hit = d - radius <= batch.column("reach").to_numpy()[:, None] * (1 + 1e-9) + d * 1e-9
                hit[np.arange(len(cell)), cell] = False
            row, ball = np.nonzero(hit & (parts > 0))
            times = parts[ball]
            row, ball = np.repeat(row, times), np.repeat(ball, times)
            part = np.arange(len(row)) - np.repeat(np.cumsum(times) - times, times)
            for at in range(0, len(row), 10_000):
                take = pa.array(row[at : at + 10_000])
                yield pa.RecordBatch.from_arrays([pa.array(ball[at : at + 10_000], pa.int32()), pa.array(part[at : at + 10_000], pa.int32()), batch.column("id").take(take), batch.column("vec").take(take)], names=["cell", "part", "src", "a"])

    schema = "cell int, part int, src long, a array<double>"
    counts = F.array(*[F.lit(int(max(1, p))) for p in parts])
    held = base.select("cell", F.pmod(F.xxhash64("id"), F.get(counts, F.col("cell"))).cast("int").alias("part"), F.col("id").alias("dst"), F.col("vec").alias("b"))

    def run(_, x: pa.Table, y: pa.Table) -> pa.Table:
        if not x.num_rows or not y.num_rows:
            return edge_table([], [], [], [])
        return block_lists(x.column("src").to_numpy(), matrix(x.column("a")), y.column("dst").to_numpy(), matrix(y.column("b")), k)

    def met(visits: DataFrame) -> DataFrame:
        # Any number of rows may meet a ball, so they come in blocks too; the ball's parts are repeated for each of its blocks.
        visits = pinned(visits)
        most = {r.cell: r.n for r in visits.where("part = 0").groupBy("cell").agg(F.count(F.lit(1)).alias("n")).collect()}
        turns = F.get(F.array(*[F.lit(max(1, -(-most.get(c, 0) // (4 * block)))) for c in range(len(centres))]), F.col("cell"))
        visits = visits.withColumn("turn", F.pmod(F.xxhash64("src"), turns).cast("int"))
        again = held.withColumn("turn", F.explode(F.sequence(F.lit(0), turns - 1)))
        keys = ("cell", "part", "turn")
        return visits.groupBy(*keys).cogroup(again.groupBy(*keys)).applyInArrow(run, EDGES).drop("rank")

    near = pinned(first_ranks(met(own.mapInArrow(lambda b: routed(b, True), schema)), k))
    reach = near.where(F.col("rank") == k).select(F.col("src").alias("id"), F.col("dist").alias("reach"))
    rest = own.join(reach, "id", "left").select("id", "vec", "cell", F.coalesce("reach", F.lit(float("inf"))).alias("reach"))
    return first_ranks(near.drop("rank").unionByName(met(rest.mapInArrow(lambda b: routed(b, False), schema))), k)


def within(left: DataFrame, right: DataFrame, radius: float, block: int = 4 * BLOCK) -> DataFrame:
    """(src, dst, dist) of all pairs nearer than ``radius``, equal ids too: block pairs by matrix products, and exact distances of those that can be near enough."""
    from proxgraph.operators.dealt import TOGETHER, between_rows

    a, b = _grid(left, right, block)

    def cell(x: pa.Table, y: pa.Table) -> pa.Table:
        src, dst, dist = [np.empty(0, np.int64)], [np.empty(0, np.int64)], [np.empty(0)]
        if x.num_rows and y.num_rows:
            ids, rows, names, base = x.column("src").to_numpy(), matrix(x.column("a")), y.column("dst").to_numpy(), matrix(y.column("b"))
            squares = (base * base).sum(1)
            for at in range(0, len(ids), TOGETHER):
                part = rows[at : at + TOGETHER]
                square = (part * part).sum(1)[:, None] + squares
                i, j = np.nonzero(square - 2 * (part @ base.T) <= radius * radius * (1 + 1e-9) + 1e-12 * square)
                d = between_rows(part, i, base, j)
                near = d < radius
                src.append(ids[at + i[near]])
                dst.append(names[j[near]])
                dist.append(d[near])
        return pa.table({"src": np.concatenate(src), "dst": np.concatenate(dst), "dist": np.concatenate(dist)})

    return a.groupBy("lb", "rb").cogroup(b.groupBy("lb", "rb")).applyInArrow(cell, "src long, dst long, dist double")


def first_ranks(edges: DataFrame, k: int) -> DataFrame:
    """The k nearest of each source, by window: Spark limits every group before the shuffle and after it."""
    order = Window.partitionBy("src").orderBy("dist", "dst")
    return edges.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def sql_knn(left: DataFrame, right: DataFrame, k: int) -> DataFrame:
    """The same lists by a nested-loop join and a window; for small sets and as a check of the block form."""
    pairs = left.select(F.col("id").alias("src"), F.col("vec").alias("a")).join(right.select(F.col("id").alias("dst"), F.col("vec").alias("b")), F.col("src") != F.col("dst"))
    return first_ranks(pairs.select("src", "dst", l2("a", "b").alias("dist")), k)


def ground_truth(queries: DataFrame, base: DataFrame, k: int) -> DataFrame:
    """(qid, rank, id, dist): the k nearest base rows of every query."""
    return exact_knn(queries, base, k).select(F.col("src").alias("qid"), "rank", F.col("dst").alias("id"), "dist")


def kmeans_centres(vectors: DataFrame, cells: int, sample: int = 20_000, rounds: int = 8) -> np.ndarray:
    """Centres by Lloyd's rounds on a hash sample of at most about ``sample`` rows, the bound of what the driver gathers."""
    n = vectors.count()
    share = min(1.0, sample / max(1, n))
    limit = int(share * (1 << 30))
    rows = vectors.where(F.pmod(F.xxhash64("id"), F.lit(1 << 30)) < limit).orderBy(F.xxhash64("id"), "id").limit(sample).select("vec").collect()
    x = np.array([r.vec for r in rows])
    cells = min(cells, len(x))
    centres = x[np.linspace(0, len(x) - 1, cells).astype(int)].copy()
    for _ in range(rounds):
        own = near_candidates(x, centres, 1)[:, 0]
        for c in range(cells):
            if (own == c).any():
                centres[c] = x[own == c].mean(0)
    return centres


def assign_cells(vectors: DataFrame, centres: np.ndarray, overlap: int = 1) -> DataFrame:
    """Every vector once for each of its ``overlap`` nearest centres: columns of the input and ``cell``. Centres travel with the task; there are as many as cells."""
    schema = vectors.select("id", "vec").schema.simpleString().removeprefix("struct<").removesuffix(">")

    def deal(batches):
        for batch in batches:
            if batch.num_rows:
                near = near_candidates(matrix(pa.Table.from_batches([batch]).column("vec")), centres, overlap)
                for o in range(near.shape[1]):
                    yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("vec"), pa.array(near[:, o], pa.int32())], names=["id", "vec", "cell"])

    return vectors.select("id", "vec").mapInArrow(deal, schema.replace(":", " ") + ", cell int")


def approx_knn(vectors: DataFrame, k: int, cells: int, overlap: int = 2, rounds: int = 1) -> DataFrame:
    """Lists within overlapping cells, then rounds that try the neighbours of neighbours."""
    placed = assign_cells(vectors, kmeans_centres(vectors, cells), overlap)

    def within(t: pa.Table) -> pa.Table:
        ids, x = t.column("id").to_numpy(), matrix(t.column("vec"))
        return block_lists(ids, x, ids, x, k)

    edges = first_ranks(placed.groupBy("cell").applyInArrow(within, EDGES).select("src", "dst", "dist").distinct(), k)
    for _ in range(rounds):
        edges = edges.checkpoint() if edges.sparkSession.sparkContext.getCheckpointDir() else edges
        step = edges.select("src", F.col("dst").alias("via")).join(edges.select(F.col("src").alias("via"), "dst"), "via").select("src", "dst").where("src <> dst").distinct()
        step = step.join(edges.select("src", "dst"), ["src", "dst"], "left_anti")
        ends = vectors.select(F.col("id").alias("src"), F.col("vec").alias("a")), vectors.select(F.col("id").alias("dst"), F.col("vec").alias("b"))
        tried = step.join(ends[0], "src").join(ends[1], "dst").select("src", "dst", F.sqrt(l2sq("a", "b")).alias("dist"))
        edges = first_ranks(edges.select("src", "dst", "dist").unionByName(tried), k)
    return edges


def by_cell(vectors: DataFrame, kernel: Callable[[np.ndarray, np.ndarray], pa.Table], schema: str = EDGES) -> DataFrame:
    """Run a graph kernel (ids, matrix) in every cell; without a ``cell`` column the set is one cell."""
    placed = vectors if "cell" in vectors.columns else vectors.withColumn("cell", F.lit(0))

    def run(t: pa.Table) -> pa.Table:
        order = np.argsort(t.column("id").to_numpy(), kind="stable")
        t = t.take(pa.array(order))
        return kernel(t.column("id").to_numpy(), matrix(t.column("vec")))

    return placed.select("cell", "id", "vec").groupBy("cell").applyInArrow(run, schema)
