"""Exact lists against a base that no task can hold. Rows are dealt to boxes in the space of a few projections, by cuts that a sample gives; the base is
written once to the shared folder in the order of the boxes. A task takes the left rows of some neighbouring boxes and streams the base: a projection never
lengthens a distance, so of each row's boxes only those are compared whose gap to it is within its k-th distance so far. Nothing is shuffled but the base, once."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from proxgraph.operators import dealt
from proxgraph.operators.dealt import between_rows, places
from proxgraph.operators.knn import EDGES, edge_table, matrix

AXES = 8
#: Rows that a box is meant to hold, boxes at most, rows that the driver gathers to cut them, boxes of a stored group.
BOX = 1024
BOXES = 1024
SAMPLE = 4096
GROUP = 8
#: Left rows of a task, rows that go in step, rows of the base that a task looks at together.
ROWS = 4096
TILE = 512
CHUNK = 2048


def sampled(vectors: DataFrame, n: int) -> np.ndarray:
    """A hash sample of about ``SAMPLE`` rows; it shapes the boxes, not the lists."""
    limit = int(min(1.0, SAMPLE / max(1, n)) * (1 << 30))
    t = vectors.where(F.pmod(F.xxhash64("id"), F.lit(1 << 30)) < limit).select("vec").limit(2 * SAMPLE).toArrow()
    return matrix(t.column("vec")) if t.num_rows else np.empty((0, 1))


class Cuts:
    """Projections and a tree of cuts at medians: node ``i`` has the children ``2i + 1`` and ``2i + 2``."""

    def __init__(self, x: np.ndarray, n: int):
        self.mean = x.mean(0)
        centred = x - self.mean
        self.axes = np.linalg.svd(centred, full_matrices=False)[2][:AXES].T if np.isfinite(centred).all() else np.eye(x.shape[1])[:, :AXES]
        self.depth = max(0, int(np.ceil(np.log2(max(1, min(BOXES, n / BOX, len(x) / 4))))))
        self.axis, self.cut = np.zeros((1 << self.depth) - 1, int), np.zeros((1 << self.depth) - 1)
        parts = {0: self.project(x)}
        for node in range(len(self.axis)):
            p = parts.pop(node)
            if len(p):
                self.axis[node] = (p.max(0) - p.min(0)).argmax()
                self.cut[node] = np.median(p[:, self.axis[node]])
            right = p[:, self.axis[node]] > self.cut[node]
            parts[2 * node + 1], parts[2 * node + 2] = p[~right], p[right]

    def project(self, x: np.ndarray) -> np.ndarray:
        return (x - self.mean) @ self.axes

    def boxes(self, p: np.ndarray) -> np.ndarray:
        node = np.zeros(len(p), np.int64)
        for _ in range(self.depth):
            node = 2 * node + 1 + (p[np.arange(len(p)), self.axis[node]] > self.cut[node])
        return node - len(self.axis)


def stored(vectors: DataFrame, cuts: Cuts) -> str:
    """Folder of (box, id, vec) by groups of boxes, each in the order of its boxes."""

    def deal(batches):
        for batch in batches:
            if batch.num_rows:
                box = cuts.boxes(cuts.project(matrix(pa.Table.from_batches([batch]).column("vec"))))
                yield pa.RecordBatch.from_arrays([pa.array(box // GROUP, pa.int32()), pa.array(box, pa.int32()), batch.column("id"), batch.column("vec")], names=["part", "box", "id", "vec"])

    path = dealt.fresh_path(vectors.sparkSession)
    placed = vectors.select(F.col("id").cast("long").alias("id"), F.col("vec").cast("array<double>").alias("vec")).mapInArrow(deal, "part int, box int, id long, vec array<double>")
    placed.repartition("part").sortWithinPartitions("part", "box").write.partitionBy("part").parquet(path)
    return path


def extents(vectors: DataFrame, path: str, cuts: Cuts) -> dict[int, tuple[int, np.ndarray, np.ndarray]]:
    """Rows, least and greatest projections of every box that has rows; ``BOXES`` at most."""

    def measure(batches):
        for batch in batches:
            box = batch.column("box").to_numpy()
            if len(box):
                p = cuts.project(matrix(pa.Table.from_batches([batch]).column("vec")))
                own = np.unique(box)
                low, high = ([getattr(p[box == b], f)(0).tolist() for b in own] for f in ("min", "max"))
                yield pa.RecordBatch.from_arrays([pa.array(own), pa.array(np.array([(box == b).sum() for b in own], np.int64)), pa.array(low), pa.array(high)], names=["box", "n", "low", "high"])

    found: dict[int, tuple[int, np.ndarray, np.ndarray]] = {}
    frame = vectors.sparkSession.read.parquet(path).select("box", "vec").mapInArrow(measure, "box int, n long, low array<double>, high array<double>")
    for r in frame.collect():
        n, low, high = found.get(r.box, (0, np.full(len(r.low), np.inf), np.full(len(r.low), -np.inf)))
        found[r.box] = n + r.n, np.minimum(low, r.low), np.maximum(high, r.high)
    return found


def turns(sizes: dict[int, int]) -> list[tuple[int, int, int, int]]:
    """(first box, last box, share, shares) of tasks of about ``ROWS`` left rows; a box of more rows is shared by several."""
    out, first, rows = [], None, 0
    for box in sorted(sizes):
        n = sizes[box]
        if first is not None and (rows + n > ROWS or box // GROUP != first // GROUP):
            out.append((first, last, 0, 1))
            first = None
        if n > ROWS:
            shares = -(-n // ROWS)
            out += [(box, box, s, shares) for s in range(shares)]
            continue
        if first is None:
            first, rows = box, 0
        last, rows = box, rows + n
    return out if first is None else [*out, (first, last, 0, 1)]


class Tile:
    """Lists of some left rows, as far as the base has been seen."""

    def __init__(self, ids: np.ndarray, a: np.ndarray, mean: np.ndarray, k: int):
        self.ids, self.a, self.k = ids, a, k
        centred = a - mean
        self.square = (centred * centred).sum(1)
        self.left = dealt.left_half(centred, self.square)
        self.bound = np.full(len(a), np.inf)
        self.row, self.name, self.value = np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0)
        self.waiting: list[tuple[np.ndarray, ...]] = []

    def meet(self, rows: np.ndarray, base: np.ndarray, right: np.ndarray, most: float, names: np.ndarray) -> None:
        """``right``: the other half of the product of ``left``, ``most`` its largest squared length."""
        k = self.k
        s = self.left[rows] @ right
        if len(names) > k + 1 and np.isinf(self.bound[rows]).any():
            new = np.flatnonzero(np.isinf(self.bound[rows]))
            c = np.argpartition(np.nan_to_num(s[new], nan=np.inf), k, axis=1)[:, : k + 1]
            r = np.repeat(rows[new], k + 1)
            v = np.where(names[c.ravel()] == self.ids[r], np.inf, between_rows(self.a, r, base, c.ravel())).reshape(c.shape)
            self.bound[rows[new]] = np.partition(v, k - 1, axis=1)[:, k - 1]
        bound = self.bound[rows]
        r, c = np.nonzero(dealt.within(s, bound * bound * (1 + 1e-9), self.square[rows], most))
        r = rows[r]
        other = names[c] != self.ids[r]
        r, c = r[other], c[other]
        v = between_rows(self.a, r, base, c)
        near = ~(v > self.bound[r])
        if near.any():
            self.waiting.append((r[near], names[c[near]], v[near]))
            if sum(len(w[0]) for w in self.waiting) > 2 * k * len(self.ids) or np.isinf(self.bound[rows]).any():
                self.merge()

    def merge(self) -> None:
        self.row, self.name, self.value = (np.concatenate([old, *new]) for old, new in zip((self.row, self.name, self.value), zip(*self.waiting, strict=True), strict=True)) if self.waiting else (self.row, self.name, self.value)
        self.waiting = []
        order = np.lexsort((self.name, self.value, self.row))
        order = order[places(self.row[order]) < self.k]
        self.row, self.name, self.value = self.row[order], self.name[order], self.value[order]
        many = np.bincount(self.row, minlength=len(self.ids))
        full = many == self.k
        self.bound[full] = self.value[np.cumsum(many)[full] - 1]


def box_knn(left: DataFrame, right: DataFrame, k: int, n: int) -> DataFrame:
    """The lists of ``exact_knn``; ``n`` rows of the right side."""
    cuts = Cuts(sampled(right, n), n)
    path = stored(right, cuts)
    boxes = extents(right, path, cuts)
    own = path if left is right else stored(left, cuts)
    sizes = {b: v[0] for b, v in boxes.items()} if left is right else {r.box: r.n for r in left.sparkSession.read.parquet(own).groupBy("box").agg(F.count(F.lit(1)).alias("n")).collect()}
    numbers = np.array(sorted(boxes))
    low, high = (np.array([boxes[b][i] for b in numbers]).reshape(len(numbers), -1) for i in (1, 2))
    tasks = turns(sizes)

    def batches_of(folder: str, part: int):
        data = dealt.held(f"{folder}#{part}", lambda _: dealt.dataset_at(f"{folder}/part={part}"))
        return data.to_batches(columns=["box", "id", "vec"], batch_size=CHUNK, batch_readahead=0, fragment_readahead=0, use_threads=False)

    def mine(first: int, last: int, share: int, shares: int):
        for batch in batches_of(own, first // GROUP):
            box, ids = batch.column("box").to_numpy(), batch.column("id").to_numpy()
            take = np.flatnonzero((box >= first) & (box <= last) & ((np.abs(ids) % shares == share) if shares > 1 else True))
            if len(take):
                yield ids[take], matrix(pa.Table.from_batches([batch]).column("vec"))[take]

    def run(batches):
        for batch in batches:
            for number in batch.column(0).to_pylist():
                for ids, a in whole(mine(*tasks[number])):
                    tiles = [Tile(ids[at : at + TILE], a[at : at + TILE], cuts.mean, k) for at in range(0, len(ids), TILE)]
                    p = cuts.project(a)
                    gap = np.zeros((len(p), len(numbers)))
                    for d in range(p.shape[1]):
                        gap += np.square(np.maximum(0, np.maximum(low[:, d] - p[:, d, None], p[:, d, None] - high[:, d])))
                    # Rounding slack of the projections.
                    gap = gap * (1 - 1e-9) - 1e-9 * (np.abs(p).max(1, initial=0.0) ** 2)[:, None]
                    parts = numbers // GROUP
                    nearest = {int(q): float(gap[:, parts == q].min(0).mean()) for q in np.unique(parts)}
                    for part in sorted(nearest, key=nearest.get):
                        if any((gap[at * TILE : at * TILE + len(t.ids)][:, parts == part] <= np.square(t.bound)[:, None]).any() for at, t in enumerate(tiles)):
                            visit(part, tiles, gap)
                    for t in tiles:
                        t.merge()
                        yield from edge_table(t.ids[t.row], t.name, t.value, places(t.row) + 1).to_batches()

    def visit(part: int, tiles: list[Tile], gap: np.ndarray) -> None:
        for batch in batches_of(path, part):
            box, names = batch.column("box").to_numpy(), batch.column("id").to_numpy()
            base = matrix(pa.Table.from_batches([batch]).column("vec"))
            centred = base - cuts.mean
            squares = (centred * centred).sum(1)
            right = dealt.right_half(centred, squares).T
            for b in np.unique(box):
                at = np.flatnonzero(box == b)
                s = slice(at[0], at[-1] + 1)
                column = np.searchsorted(numbers, b)
                for i, t in enumerate(tiles):
                    rows = np.flatnonzero(~(gap[i * TILE : i * TILE + len(t.ids), column] > np.square(t.bound)))
                    if len(rows):
                        t.meet(rows, base[s], right[:, s], squares[s].max(), names[s])

    return left.sparkSession.range(0, max(1, len(tasks)), 1, max(1, len(tasks))).mapInArrow(run if tasks else lambda b: iter(()), EDGES)


def whole(parts):
    """Some rows as one: a task's, which are about ``ROWS``."""
    parts = list(parts)
    if parts:
        yield np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
