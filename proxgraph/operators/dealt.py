"""One cell on many tasks. Its vectors are written once to the shared folder; every task reads them, as the task of a whole cell would, and works on its own
range of rows. Lists between two passes go through the shared folder too, so nothing is shuffled but what a caller joins.

The kernels here take many rows in step and give what those of ``builders``, ``prune`` and ``search`` give row by row, to the last bit.
"""

from __future__ import annotations

import sys
import threading
import uuid
from collections.abc import Callable, Iterator
from concurrent.futures import ThreadPoolExecutor
from types import SimpleNamespace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from proxgraph.operators.prune import Rule

#: Rows of a task, and rows that go in step.
STEP = 2048
TOGETHER = 256
#: Pairs whose distances are computed at once.
PAIRS = 1 << 10
#: Numbers of the tables of inner products that are held at once.
TABLE = 1 << 18
LISTS = "at long, heads array<int>, dist array<double>"

_held: dict[str, object] = {}
#: Bytes that a worker keeps for its next task beyond what a task holds.
KEPT = 1 << 28


def _process() -> SimpleNamespace:
    """What lives as long as the process: this module is pickled by value, so its own names are new in every task. ``lock``: several threads may build graphs of a set."""
    if "_proxgraph" not in vars(sys):
        sys._proxgraph = SimpleNamespace(held={}, lock=threading.RLock())
    return sys._proxgraph


def _bytes(value: object, seen: set[int]) -> int:
    if id(value) in seen:
        return 0
    seen.add(id(value))
    if isinstance(value, np.ndarray):
        return value.nbytes
    return sum(_bytes(v, seen) for v in (value if isinstance(value, (tuple, list)) else vars(value).values() if hasattr(value, "__dict__") else ()))


def at_once(calls: list[Callable[[], object]], threads: int = 3) -> list:
    """Results of calls that start jobs of their own, a few at once: a job of one task leaves cores that another can use."""
    with ThreadPoolExecutor(threads) as pool:
        return [f.result() for f in [pool.submit(inheritable_thread_target(c)) for c in calls]]



def held(path: str, read: Callable[[str], object]) -> object:
    """What ``read`` makes of a stored folder; a task keeps the last few, and a worker those of its last tasks up to ``KEPT``."""
    if path not in _held:
        kept = _process().held
        while len(_held) >= 6:
            kept.pop(first := next(iter(_held)), None)
            _held.pop(first)
        if path not in kept:
            for old in [p for p in kept if p not in _held]:
                if _bytes(list(kept.values()), set()) <= KEPT:
                    break
                kept.pop(old)
            kept[path] = read(path)
        _held[path] = kept[path] = kept.pop(path)
    _held[path] = _held.pop(path)  # the last one used goes last
    return _held[path]


def dataset_at(path: str):
    from proxgraph.sources.index import _dataset

    folder, _, name = path.rpartition("/")
    return _dataset(folder, name)


def table_at(path: str, columns: list[str] | None) -> pa.Table:
    return dataset_at(path).to_table(columns=columns, use_threads=False)


def fresh_path(spark: SparkSession) -> str:
    from proxgraph.operators.topology import shared_dir

    return f"{shared_dir(spark)}/cell-{uuid.uuid4().hex}"


def flat(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """(lengths, values) of a list column; null is empty."""
    lengths = pc.fill_null(pc.list_value_length(column), 0).to_numpy().astype(np.int64)
    values = pc.list_flatten(column)
    return lengths, values.to_numpy() if len(values) else np.empty(0, np.int64)


def read_vectors(path: str) -> tuple[np.ndarray, np.ndarray]:
    """(ids, vectors) in order of id; besides them no more than a batch is held."""
    from proxgraph.operators.knn import matrix

    ids = table_at(path, ["id"]).column("id").to_numpy()
    order = np.argsort(ids, kind="stable")
    place = np.empty(len(ids), np.int64)
    place[order] = np.arange(len(ids))
    x, done = np.empty((0, 0)), 0
    for batch in dataset_at(path).scanner(columns=["id", "vec"], use_threads=False, batch_size=STEP, batch_readahead=1, fragment_readahead=1).to_batches():
        if batch.num_rows:
            part = matrix(pa.Table.from_batches([batch]).column("vec"))
            x = x if done else np.empty((len(ids), part.shape[1]))
            at = place[done : done + len(part)]
            if not (batch.column("id").to_numpy() == ids[done : done + len(part)]).all():
                raise RuntimeError(f"{path} was read in two orders")
            x[at] = part
            done += len(part)
    return ids[order], x


class Rows:
    """Lists of heads by row number: ``heads[indptr[i]:indptr[i + 1]]``."""

    def __init__(self, lengths: np.ndarray, heads: np.ndarray):
        self.indptr = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int64)
        self.heads = heads.astype(np.int64)

    @classmethod
    def of(cls, lists: list[np.ndarray]) -> Rows:
        return cls(np.array([len(v) for v in lists], np.int64), np.concatenate(lists) if lists else np.empty(0, np.int64))

    @classmethod
    def of_graph(cls, g) -> Rows:
        out = cls.__new__(cls)
        out.indptr, out.heads = g.indptr, g.heads
        return out

    def __getitem__(self, i: int) -> np.ndarray:
        return self.heads[self.indptr[i] : self.indptr[i + 1]]

    def __len__(self) -> int:
        return len(self.indptr) - 1

    def of_rows(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(place in ``rows``, head) of all heads of some rows."""
        start, many = self.indptr[rows], self.indptr[rows + 1] - self.indptr[rows]
        place = np.repeat(np.arange(len(rows)), many)
        at = np.arange(len(place)) - np.repeat(np.cumsum(many) - many, many) + np.repeat(start, many)
        return place, self.heads[at]

    def lists(self) -> list[np.ndarray]:
        return [self[i] for i in range(len(self))]

    def reversed(self) -> Rows:
        """Of every row the rows that have it as a head, ascending."""
        src = np.repeat(np.arange(len(self)), np.diff(self.indptr))
        order = np.lexsort((src, self.heads))
        return Rows(np.bincount(self.heads, minlength=len(self)), src[order])


def read_rows(path: str, n: int) -> Rows:
    t = table_at(path, ["at", "heads"])
    at = t.column("at").to_numpy()
    order = np.argsort(at, kind="stable")
    lengths, heads = flat(t.column("heads").take(pa.array(order)))
    whole = np.zeros(n, np.int64)
    whole[at[order]] = lengths
    return Rows(whole, heads)


# --- kernels of many rows ------------------------------------------------------------------------------------------------


class Measure:
    """Distances of pairs of rows; ``mu`` scales by local density. The sums and products of ``Distances``."""

    def __init__(self, x: np.ndarray, mu: np.ndarray | None = None, power: float = 1.0):
        self.x, self.mu, self.power = x, mu, power
        self.mean = float(np.mean(mu)) if mu is not None else 1.0
        # What a squared distance is divided by on the side of the other row, up to a factor for all.
        with np.errstate(all="ignore"):
            self.widen = None if mu is None else np.power(mu / np.median(mu), 2 * power)

    def plain(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return between_rows(self.x, a, self.x, b)

    def scale(self, a: np.ndarray, b: np.ndarray) -> np.ndarray | float:
        return 1.0 if self.mu is None else np.power(self.mean * self.mean / (self.mu[a] * self.mu[b]), self.power)

    def __call__(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        d = self.plain(a, b)
        return d if self.mu is None else d * self.scale(a, b)


def between_rows(x: np.ndarray, a: np.ndarray, y: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Distances of ``x[a]`` and ``y[b]``, squares added from left to right."""
    out = np.empty(len(a))
    for at in range(0, len(a), PAIRS):
        step = np.take(x, a[at : at + PAIRS], axis=0)
        step -= np.take(y, b[at : at + PAIRS], axis=0)
        step *= step
        # Column after column, as long as there is more than one row: of a single one numpy would add in another order.
        out[at : at + PAIRS] = np.add.reduce(np.asfortranarray(step), axis=1) if len(step) > 1 else np.cumsum(step, axis=1)[:, -1]
    return np.sqrt(out, out=out)


def places(row: np.ndarray) -> np.ndarray:
    """0, 1, ... within each run of equal numbers."""
    if not len(row):
        return np.empty(0, np.int64)
    starts = np.concatenate([[0], np.flatnonzero(np.diff(row)) + 1])
    return np.arange(len(row)) - np.repeat(starts, np.diff(np.concatenate([starts, [len(row)]])))


def true_places(mask: np.ndarray) -> np.ndarray:
    """``np.flatnonzero`` of a mask that is mostly false: eight at a time."""
    flat = mask.reshape(-1)
    if len(flat) % 8:
        return np.flatnonzero(flat)
    words = np.flatnonzero(flat.view(np.uint64))
    i, j = np.nonzero(flat.reshape(-1, 8)[words])
    return words[i] * 8 + j


#: Squared lengths beyond which single precision may overflow.
LONGEST = 1e30


def left_half(a: np.ndarray, square: np.ndarray) -> np.ndarray:
    """Rows whose product with those of ``right_half`` is a lower bound of the squared distance: the rounding of single precision is below the share of both
    squared lengths that is left out."""
    share = 1 - (a.shape[1] + 10) * 2.0**-22
    with np.errstate(over="ignore", invalid="ignore"):
        return np.concatenate([-2 * a, np.full((len(a), 1), share), share * square[:, None]], axis=1).astype(np.float32)


def right_half(b: np.ndarray, squares: np.ndarray, widen: np.ndarray | None = None) -> np.ndarray:
    with np.errstate(over="ignore", invalid="ignore"):
        half = np.concatenate([b, squares[:, None], np.ones((len(b), 1))], axis=1)
        return (half if widen is None else half / widen[:, None]).astype(np.float32)


def within(s: np.ndarray, reach: np.ndarray, square: np.ndarray, most: float) -> np.ndarray:
    """Which of the bounds ``s`` are at most each row's ``reach``; all where a reach is infinite or no number, or where lengths are beyond single precision."""
    with np.errstate(over="ignore", invalid="ignore"):
        limit = np.nextafter((reach + 1e-30).astype(np.float32), np.float32(np.inf))
    mask = s <= limit[:, None]
    mask[~((limit < np.inf) & (square + most < LONGEST))] = True
    return mask


class Right:
    """The right side of products in single precision: blocks of rows from their mean, with their squared lengths; the last one is kept. ``widen``: products are over it."""

    last: Right | None = None

    def __init__(self, base: np.ndarray, block: int, widen: np.ndarray | None = None):
        mean = base[:: max(1, len(base) // 4096)].mean(0) if len(base) else np.zeros(base.shape[1])
        self.base, self.block, self.widen = base, block, widen
        self.mean = mean if np.isfinite(mean).all() else np.zeros(base.shape[1])
        self.blocks, self.most, squares = [], [], [np.empty(0)]
        for low in range(0, len(base), block):
            part = base[low : low + block] - self.mean
            squares.append((part * part).sum(1))
            half = right_half(part, squares[-1]) if widen is None else right_half(part, squares[-1], widen[low : low + block])
            self.blocks.append(half)
            self.most.append(squares[-1].max())
        self.squares = np.concatenate(squares)

    @classmethod
    def of(cls, base: np.ndarray, block: int, widen: np.ndarray | None = None) -> Right:
        if cls.last is None or cls.last.base is not base or cls.last.block != block or cls.last.widen is not widen:
            cls.last = cls(base, block, widen)
        return cls.last

    def left(self, a: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(the other half of the product, squared lengths) of some rows."""
        a = a - self.mean
        square = (a * a).sum(1)
        return left_half(a, square), square

    def fits(self, square: np.ndarray) -> bool:
        """Whether single precision holds all products with rows of these squared lengths."""
        far = np.max(square, initial=0) + np.max(self.most, initial=0)
        return bool(far < LONGEST) if self.widen is None else bool(max(far, 1) / self.widen.min(initial=1) < LONGEST)


class Bounds:
    """What the squared distances of some rows to all rows are at least, by products in single precision, and which of some rows can be the nearest."""

    def __init__(self, x: np.ndarray):
        self.x, self.right, self.share = x, Right.of(x, 1024), (x.shape[1] + 10) * 2.0**-21

    def of(self, rows: np.ndarray) -> np.ndarray | None:
        """(rows x all rows); none where single precision does not hold them."""
        left, square = self.right.left(self.x[rows])
        return np.concatenate([left @ part.T for part in self.right.blocks], axis=1) if self.right.fits(square) else None

    def nearest(self, i: int, least: np.ndarray, usable: np.ndarray) -> np.ndarray:
        """The rows of ``usable`` that can be the nearest of row ``i``; ``least``: its row of bounds."""
        least = np.where(usable, least, np.float32(np.inf))
        at = int(least.argmin())
        most = float(least[at]) + self.share * (self.right.squares[i] + self.right.squares[at]) + 1e-30
        return np.flatnonzero(least <= np.nextafter(np.float32(most * (1 + 1e-9) + 1e-30), np.float32(np.inf)))


def nearest(a: np.ndarray, own: np.ndarray, base: np.ndarray, names: np.ndarray, k: int, exact: Callable, widen: np.ndarray | None = None, block: int = 1024) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, place in ``base``, value) of the k least of every row of ``a``, in order of (row, value, ``names``); never the row of equal name.

    Blocks of the base meet a bound that falls: the k-th least of what the squared distances so far can be at most. A matrix product in single precision is
    what they are at least, and at most that and twice the share it leaves out. ``exact`` gives the values of the pairs that can be among the k.
    ``widen``: a row's values go by the squared distance over ``widen`` of the other.
    """
    right = Right.of(base, block, widen)
    left, square = right.left(a)
    if not right.fits(square):
        return _nearest_exact(len(a), own, len(base), names, k, exact)
    share = (a.shape[1] + 10) * 2.0**-21
    row, at, least, most = np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0), np.empty(0)
    bound = np.full(len(a), np.inf)
    waiting: list[tuple[np.ndarray, ...]] = []
    room, product = 0, np.empty((len(a), block), np.float32)

    def upper(r: np.ndarray, c: np.ndarray, s: np.ndarray) -> np.ndarray:
        out = share * (square[r] + right.squares[c])
        return s + (out if widen is None else out / widen[c]) + 1e-30

    def limit_of(bound: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return np.nextafter((bound * (1 + 1e-9) + 1e-30).astype(np.float32), np.float32(np.inf))[:, None]

    limit = limit_of(bound)
    for low in range(0, len(base), block):
        part = right.blocks[low // block]
        s = np.matmul(left, part.T, out=product) if len(part) == block else left @ part.T
        if low == 0 and len(part) > k + 1:
            first = np.argpartition(s, k, axis=1)[:, : k + 1]
            r, c = np.repeat(np.arange(len(a)), k + 1), first.ravel()
            u = np.where(names[c] == own[r], np.inf, upper(r, c, s[r, c])).reshape(len(a), k + 1)
            bound = np.partition(u, k - 1, axis=1)[:, k - 1]
            limit = limit_of(bound)
        hit = true_places(s <= limit)
        r, c = np.divmod(hit, len(part))
        v = s.ravel()[hit].astype(np.float64)
        c += low
        other = names[c] != own[r]
        waiting.append((r[other], c[other], v[other]))
        room += len(hit)
        # A bound that is not yet one is made at once; later ones when there is enough to sort.
        if room and (low + block >= len(base) or np.isinf(bound).any() or room > k * len(a)):
            r, c, v = (np.concatenate(w) for w in zip(*waiting, strict=True))
            row, at, least, most = np.concatenate([row, r]), np.concatenate([at, c]), np.concatenate([least, v]), np.concatenate([most, upper(r, c, v)])
            waiting, room = [], 0
            order = np.lexsort((most, row))
            last = order[places(row[order]) == k - 1]
            bound[row[last]] = np.minimum(bound[row[last]], most[last])
            limit = limit_of(bound)
            near = least <= limit[row, 0]
            row, at, least, most = row[near], at[near], least[near], most[near]
    value = exact(row, at)
    order = np.lexsort((names[at], value, row))
    order = order[places(row[order]) < k]
    return row[order], at[order], value[order]


def _nearest_exact(many: int, own: np.ndarray, n: int, names: np.ndarray, k: int, exact: Callable) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """``nearest`` where lengths are beyond single precision or no numbers: every pair is looked at."""
    out: list[tuple[np.ndarray, ...]] = [(np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))]
    for i in range(many):
        c = np.flatnonzero(names != own[i])
        value = exact(np.full(len(c), i), c)
        order = np.lexsort((names[c], value))[:k]
        out.append((np.full(len(order), i), c[order], value[order]))
    return tuple(np.concatenate(o) for o in zip(*out, strict=True))


def row_lists(measure: Measure, low: int, high: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(rows, values) of the k nearest of rows ``low`` to ``high``, the row itself left out, ties by row number; what ``builders._lists`` gives of them."""
    x, n = measure.x, len(measure.x)
    k = min(k, n - 1)
    numbers = np.arange(n)
    widen = None
    if measure.mu is not None:
        widen = measure.widen
        if not (np.isfinite(widen).all() and np.isfinite(1 / widen).all()):
            # Copies make scales of zero, which no bound survives: every pair is looked at, as in a small cell.
            return _plain_lists(measure, low, high, k)
    out = [np.empty((0, k), np.int64)], [np.empty((0, k))]
    for start in range(low, high, TOGETHER):
        own = np.arange(start, min(high, start + TOGETHER))
        _, at, value = nearest(x[own], own, x, numbers, k, lambda r, c, own=own: measure(own[r], c), widen)
        out[0].append(at.reshape(len(own), k))
        out[1].append(value.reshape(len(own), k))
    return np.concatenate(out[0]), np.concatenate(out[1])


def _plain_lists(measure: Measure, low: int, high: int, k: int) -> tuple[np.ndarray, np.ndarray]:
    from proxgraph.operators.prune import Distances

    n = len(measure.x)
    d, everyone = Distances(measure.x, measure.mu, measure.power, whole=0), np.arange(n)
    rows, dist = np.empty((high - low, k), np.int64), np.empty((high - low, k))
    for i in range(low, high):
        v = d(i, everyone)
        v[i] = np.inf
        near = np.argpartition(v, k - 1)[:k] if k < n - 1 else everyone[everyone != i]
        near = np.flatnonzero(v <= v[near].max())
        near = near[near != i]
        near = near[np.lexsort((near, v[near]))][:k]
        rows[i - low], dist[i - low] = near, v[near]
    return rows, dist


def occlude_many(pools: np.ndarray, to: np.ndarray, measure: Measure, rule: Rule, most: int, factor: np.ndarray | None = None) -> np.ndarray:
    """Which candidates of each row stay, as ``prune.occlude`` keeps them. ``pools``: row numbers in ascending order of ``to``, -1 behind the last; ``factor`` of every candidate.

    Inner products tell most pairs by far; distances are computed for those that they leave open.
    """
    kept = np.zeros(pools.shape, bool)
    width = pools.shape[1]
    together = TABLE // max(1, width * max(width, measure.x.shape[1]))
    if not together:
        return _occluded(pools, to, measure, rule, most, factor, None)
    for low in range(0, len(pools), together):
        part = slice(low, low + together)
        rows = measure.x[pools[part]]
        with np.errstate(over="ignore", invalid="ignore"):
            rows -= rows[:, :1].copy()
            table = np.matmul(rows, rows.transpose(0, 2, 1))
        kept[part] = _occluded(pools[part], to[part], measure, rule, most, None if factor is None else factor[part], table)
    return kept


def _occluded(pools: np.ndarray, to: np.ndarray, measure: Measure, rule: Rule, most: int, factor: np.ndarray | None, table: np.ndarray | None) -> np.ndarray:
    """``occlude_many`` of some rows; ``table``: the inner products of their candidates."""
    alive = pools >= 0
    kept = np.zeros(pools.shape, bool)
    count = np.zeros(len(pools), np.int64)
    share = (measure.x.shape[1] + 10) * 2.0**-50
    square = None if table is None else np.einsum("ijj->ij", table)
    for at in range(pools.shape[1]):
        live = np.flatnonzero(alive[:, at] & (count < most))
        if not len(live):
            continue
        kept[live, at] = True
        count[live] += 1
        go = live[count[live] < most]
        i, j = np.nonzero(alive[go, at + 1 :])
        if not len(i):
            continue
        i, j = go[i], j + at + 1
        far, f = to[i, j], 1.0 if factor is None else factor[i, j]
        if table is not None:
            with np.errstate(over="ignore", invalid="ignore"):
                both = square[i, at] + square[i, j]
                mid, room = both - 2 * table[i, at, j], share * both
                scale = measure.scale(pools[i, at], pools[i, j])
                low = rule.bound(np.sqrt(np.maximum(mid - room, 0)) * scale, f) * (1 - 1e-12)
                high = rule.bound(np.sqrt(np.maximum(mid + room, 0)) * scale, f) * (1 + 1e-12)
                gone = far > high
                open_ = ~(gone | (far < low))
            alive[i[gone], j[gone]] = False
            i, j, far, f = i[open_], j[open_], far[open_], f if factor is None else f[open_]
        if len(i):
            bound = rule.bound(measure(pools[i, at], pools[i, j]), f)
            stays = far <= bound if rule.keep_ties else far < bound
            alive[i[~stays], j[~stays]] = False
    return kept


def different(row: np.ndarray, head: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of two small numbers, each once, in order."""
    span = int(head.max(initial=0)) + 1
    return np.divmod(np.unique(row.astype(np.int64) * span + head), span)


def sorted_pools(row: np.ndarray, head: np.ndarray, own: np.ndarray, measure: Measure) -> tuple[np.ndarray, np.ndarray]:
    """(pools, to) of pairs (place in ``own``, head): different heads, without the row itself, by distance and number, in one padded array."""
    row, head = different(row, head)
    other = own[row] != head
    row, head = row[other], head[other]
    dist = measure(own[row], head)
    order = np.lexsort((head, dist, row))
    row, head, dist = row[order], head[order], dist[order]
    at = places(row)
    width = int(at.max(initial=-1)) + 1
    pools, to = np.full((len(own), width), -1, np.int64), np.full((len(own), width), np.inf)
    pools[row, at], to[row, at] = head, dist
    return pools, to


def repruned(row: np.ndarray, head: np.ndarray, own: np.ndarray, measure: Measure, rule: Rule, most: int) -> list[np.ndarray]:
    """Heads of each row's pool that stay, as ``builders._repruned`` gives them. ``row`` ascends; rows of like pools go together, so that a wide one widens few."""
    many = np.bincount(row, minlength=len(own)) if len(row) else np.zeros(len(own), np.int64)
    starts = np.cumsum(many) - many
    out: list[np.ndarray] = [np.empty(0, np.int64)] * len(own)
    by = np.argsort(many, kind="stable")
    for low in range(0, len(own), TOGETHER):
        part = by[low : low + TOGETHER]
        place = np.repeat(np.arange(len(part)), many[part])
        pools, to = sorted_pools(place, head[np.repeat(starts[part], many[part]) + places(place)], own[part], measure)
        kept = occlude_many(pools, to, measure, rule, most)
        for i, p, k in zip(part.tolist(), pools, kept, strict=True):
            out[i] = p[k]
    return out


class Walks:
    """State and results of searches that go in step: found pools by (distance, row), costs, and the expansions in order."""

    def __init__(self, many: int, width: int):
        self.dist, self.row = np.full((many, width), np.inf), np.full((many, width), -1, np.int64)
        self.parent, self.done = np.full((many, width), -1, np.int64), np.zeros((many, width), bool)
        self.ndc, self.raw, self.hops, self.pushed = (np.zeros(many, np.int64) for _ in range(4))
        self.trace: list[tuple[np.ndarray, ...]] = []  # (walk, hop, row, distance, parent, queue length)


def beam_many(rows: Rows, x: np.ndarray, queries: np.ndarray, seeds: np.ndarray, width: int, trace: bool = False, steps: bool = False, reached: Callable | None = None, narrower: tuple[int, ...] = ()) -> Walks:
    """What ``search.beam`` finds for every query from its seeds (queries x seeds): each step expands the nearest open vertex of every unfinished query.
    ``steps``: of the trace only which vertices were expanded.

    A narrower beam takes the same steps until its best vertices are all expanded. ``narrower``: such widths, ascending; ``reached(width's place, queries, walks)``
    is called with the queries that are through with one, as they stand then.
    """
    many, n = len(queries), len(x)
    w, flags = Walks(many, width), np.zeros((many, n), np.uint8)  # 1: seen, 2: expanded

    def insert(walk: np.ndarray, head: np.ndarray, parent: np.ndarray) -> None:
        """New vertices of some walks (ascending), each once."""
        dist = between_rows(queries, walk, x, head)
        if trace:
            # A vertex is queued if fewer than ``width`` of those before it are nearer.
            near = ((w.dist[walk] < dist[:, None]) | ((w.dist[walk] == dist[:, None]) & (w.row[walk] < head[:, None]) & (w.row[walk] >= 0))).sum(1)
            at = places(walk)
            for back in range(1, int(at.max(initial=0)) + 1):
                i = np.flatnonzero(at >= back)
                near[i] += (dist[i - back] < dist[i]) | ((dist[i - back] == dist[i]) & (head[i - back] < head[i]))
            np.add.at(w.pushed, walk[near < width], 1)
        worst = w.dist[walk, -1]
        good = dist <= worst
        walk, head, parent, dist = walk[good], head[good], parent[good], dist[good]
        if not len(walk):
            return
        order = np.lexsort((head, dist, walk))
        walk, head, parent, dist = walk[order], head[order], parent[order], dist[order]
        # How many of the pool are nearer, by halving; among the new ones they go in order.
        begin, nearer, step = walk * width, np.zeros(len(walk), np.int64), 1 << (width.bit_length() - 1)
        while step:
            to = nearer + step
            at = begin + np.minimum(to, width) - 1
            d, r = every[0].take(at), every[1].take(at)
            nearer = np.where((to <= width) & ((d < dist) | ((d == dist) & (r < head) & (r >= 0))), to, nearer)
            step >>= 1
        place = nearer + places(walk)
        inside = place < width
        walk, head, parent, dist, place = walk[inside], head[inside], parent[inside], dist[inside], place[inside]
        if not len(walk):
            return
        starts = np.flatnonzero(places(walk) == 0)
        who, where = walk[starts], np.repeat(np.arange(len(starts)), np.diff([*starts, len(walk)]))
        new = np.zeros((len(who), width), np.int8)
        new[where, place] = 1
        came = np.cumsum(new, axis=1, dtype=np.int64)
        came = np.subtract((who * width)[:, None] + columns, came, out=came)
        # A new one at the very front leaves no place before it: what is taken there is written over.
        np.maximum(came, 0, out=came)
        for mine, flat, value in zip(pools, every, (dist, head, False, parent), strict=False):
            moved = flat.take(came)
            moved[where, place] = value
            mine[who] = moved

    columns = np.arange(width)
    pools = [w.dist, w.row, w.done, *([w.parent] if trace else [])]
    every = [p.reshape(-1) for p in pools]
    start = np.repeat(np.arange(many), seeds.shape[1])
    first = seeds.ravel()
    flags[start, first] = 1
    w.ndc += seeds.shape[1]
    w.raw += seeds.shape[1]
    insert(start, first, np.full(len(first), -1))
    w.pushed[:] = seeds.shape[1]
    active, passed = np.arange(many), np.zeros(many, np.int64)
    limits = np.array([*narrower, width + 1])
    while len(active):
        open_ = (w.row[active] >= 0) & ~w.done[active]
        at = open_.argmax(1)
        going = open_[np.arange(len(active)), at]
        if narrower:
            # Whoever has nothing open is through with every narrower beam.
            first = np.where(going, at, width)
            while (through := first >= limits[passed[active]]).any():
                for place in np.unique(passed[active[through]]).tolist():
                    reached(place, active[through & (passed[active] == place)], w)
                passed[active[through]] += 1
        active, at = active[going], at[going]
        if not len(active):
            break
        here = w.row[active, at]
        w.done[active, at] = True
        w.hops[active] += 1
        if trace:
            w.trace.append((active, w.hops[active], here, w.dist[active, at], w.parent[active, at], w.pushed[active] - w.hops[active] + 1))
        elif steps:
            w.trace.append((active, w.hops[active], here))
        flags[active, here] |= 2
        place, head = rows.of_rows(here)
        walk = active[place]
        state = flags[walk, head]
        w.raw += np.bincount(walk[state < 2], minlength=many)
        new = state == 0
        walk, head, place = walk[new], head[new], place[new]
        flags[walk, head] = 1
        w.ndc += np.bincount(walk, minlength=many)
        insert(walk, head, here[place])
    return w


def search_pools(rows: Rows, x: np.ndarray, own: np.ndarray, seed: int, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(place in ``own``, head) of what searches for some rows find and expand, in order of place."""
    place, head = [], []
    for at in range(0, len(own), TOGETHER):
        part = own[at : at + TOGETHER]
        w = beam_many(rows, x, x[part], np.full((len(part), 1), seed), width, steps=True)
        i, j = np.nonzero(w.row >= 0)
        p = np.concatenate([i, *[t[0] for t in w.trace]])
        h = np.concatenate([w.row[i, j], *[t[2] for t in w.trace]])
        order = np.argsort(p, kind="stable")
        place.append(p[order] + at)
        head.append(h[order])
    return (np.concatenate(place), np.concatenate(head)) if place else (np.empty(0, np.int64), np.empty(0, np.int64))


def united(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    row, head = np.concatenate([a[0], b[0]]), np.concatenate([a[1], b[1]])
    order = np.argsort(row, kind="stable")
    return row[order], head[order]


# --- tasks ---------------------------------------------------------------------------------------------------------------


def list_batch(at: np.ndarray, lists: list[np.ndarray], dist: np.ndarray | None = None) -> pa.RecordBatch:
    offsets = pa.array(np.concatenate([[0], np.cumsum([len(v) for v in lists])]).astype(np.int32))
    heads = pa.ListArray.from_arrays(offsets, pa.array(np.concatenate(lists).astype(np.int32) if lists else np.empty(0, np.int32)))
    values = pa.ListArray.from_arrays(offsets, pa.array(dist.ravel())) if dist is not None else pa.nulls(len(at), pa.list_(pa.float64()))
    return pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), heads, values], names=["at", "heads", "dist"])


def edge_batch(ids: np.ndarray, at: np.ndarray, lists: list[np.ndarray], x: np.ndarray) -> pa.RecordBatch:
    """Edges of some rows, each row's by distance and number, as ``builders._as_edges`` gives them."""
    src, dst = np.repeat(at, [len(v) for v in lists]).astype(np.int64), np.concatenate([np.empty(0, np.int64), *lists]).astype(np.int64)
    dist = between_rows(x, src, x, dst)
    order = np.lexsort((dst, dist, src))
    src, dst, dist = src[order], dst[order], dist[order]
    return pa.RecordBatch.from_arrays([pa.array(ids[src], pa.int64()), pa.array(ids[dst], pa.int64()), pa.array(dist), pa.array(places(src) + 1, pa.int32())], names=["src", "dst", "dist", "rank"])


class Cell:
    """A set's vectors in the shared folder, in which a row's number is its place by id, and the lists that passes have left there."""

    def __init__(self, spark: SparkSession, path: str, n: int):
        self.spark, self.path, self.n = spark, path, n
        self.known: dict[int, str] = {}

    @classmethod
    def of(cls, vectors: DataFrame) -> Cell:
        """The stored form of a set; the same frame is stored once."""
        with _process().lock:
            found = vectors.__dict__.get("_cell")
            if found is None:
                spark, path = vectors.sparkSession, fresh_path(vectors.sparkSession)
                vectors.select(F.col("id").cast("long").alias("id"), F.col("vec").cast("array<double>").alias("vec")).write.parquet(path)
                found = vectors.__dict__["_cell"] = cls(spark, path, spark.read.parquet(path).count())
        return found

    def frame(self) -> DataFrame:
        return self.spark.read.parquet(self.path)

    def ranges(self, work: Callable[[np.ndarray, np.ndarray, int, int], Iterator[pa.RecordBatch]], schema: str, step: int | None = None, rows: int | None = None) -> DataFrame:
        """Rows of ``work(ids, x, low, high)`` over all ranges of ``step`` rows."""
        path, n, step = self.path, self.n if rows is None else rows, step or STEP

        def run(batches):
            for batch in batches:
                for part in batch.column(0).to_pylist():
                    ids, x = held(path, read_vectors)
                    yield from work(ids, x, part * step, min(n, (part + 1) * step))

        parts = max(1, -(-n // step))
        return self.spark.range(0, parts, 1, parts).mapInArrow(run, schema)

    def kept(self, frame: DataFrame) -> str:
        path = fresh_path(self.spark)
        frame.write.parquet(path)
        return path

    def given(self, edges: DataFrame) -> str:
        """Folder of a graph's (src, dst); the same frame is stored once."""
        with _process().lock:
            if "_given" not in edges.__dict__:
                edges.__dict__["_given"] = self.kept(edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")))
            return edges.__dict__["_given"]

    def lists(self, k: int) -> str:
        """Folder of every row's nearest by plain distance, ``k`` or more."""
        def work(ids, x, low, high):
            rows, dist = row_lists(Measure(x), low, high, k)
            yield list_batch(np.arange(low, high), list(rows), dist)

        with _process().lock:
            for at, path in self.known.items():
                if at >= k:
                    return path
            self.known[k] = self.kept(self.ranges(work, LISTS))
            return self.known[k]

    def over(self, path: str, work: Callable, schema: str) -> DataFrame:
        """Rows of ``work(ids, x, at, heads, dist)`` over the batches of stored lists of one length."""
        vectors = self.path

        def run(batches):
            for batch in batches:
                if not batch.num_rows:
                    continue
                ids, x = held(vectors, read_vectors)
                at = batch.column("at").to_numpy()
                shape = (len(at), -1)
                heads, dist = (np.asarray(batch.column(c).flatten()).reshape(shape) for c in ("heads", "dist"))
                for low in range(0, len(at), TOGETHER):
                    part = slice(low, low + TOGETHER)
                    yield work(ids, x, at[part], heads[part].astype(np.int64), dist[part])

        return self.spark.read.parquet(path).mapInArrow(run, schema)
