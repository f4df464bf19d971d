"""Near duplicates by a multi-index Hamming join over b-bit MinHash signatures, confirmed on whole shingle sets.

A signature holds K minima of b bits. Two sets of similarity J differ in a binomial number of places with rate 1 - J;
``distance_bound`` gives the distance that a pair at the threshold exceeds with a probability below ``miss``. The
places are split into so few chunks that, by pigeonhole, a pair within that distance has a chunk with at most
``errors`` differing places. A chunk is filed once for every choice of places that may differ, so such pairs always
meet in a bucket.

Work in a bucket stays linear where it can: first every node is held against the nearest of the least members of its
buckets only; confirmed links are joined to components. What is left are buckets whose members are still in different
components. There signatures pick the members that have a partner of another component within the distance, and
their whole sets are compared in tiles of bounded bytes; a tile returns no more links than it has members. Equal
sets are one node throughout.

Edge cases: null, empty and white-space texts have no shingles, size 0, and are linked with nothing; texts with fewer
words than a shingle have one shingle, all their words; rows that repeat a doc_id verbatim give equal rows; null ids
give a null component and are kept; where different texts carry one id, each of them is compared, and all that they are
linked with is one component; an empty table gives no rows; other columns, whatever their names, are not read.
"""

from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from proxgraph.llm.shared import WORD, keyed_runs, pin, slices, texts_of, worker_cache

PLACES = 48
BITS = 16
#: Bytes of sets in one block of a tile.
BLOCK_BYTES = 8 << 20
#: Rows of one block, of signatures and of sets.
SIGN_ROWS = 8192
BLOCK_ROWS = 2048
#: Words whose codes a worker remembers.
KNOWN_WORDS = 1 << 16
#: Bits of the filter that spares most texts a shuffle, for each wanted text and at most; beyond, texts are joined before they are hashed.
FILTER_SHARE = 8
FILTER_BITS = 1 << 28


def distance_bound(threshold: float, places: int = PLACES, miss: float = 1e-5) -> int:
    """Least distance t with P(Binomial(places, 1 - threshold) > t) < miss."""
    p, tail, t = 1 - threshold, 1.0, -1
    while tail >= miss:
        t += 1
        tail -= math.comb(places, t) * p**t * (1 - p) ** (places - t)
    return t


def chunk_keys(bound: int, errors: int, places: int = PLACES) -> list[tuple[int, list[int]]]:
    """(chunk number, kept places) of every key: chunks by pigeonhole, ``errors`` places of a chunk left out."""
    from itertools import combinations

    chunks = bound // (errors + 1) + 1
    cuts = [round(places * i / chunks) for i in range(chunks + 1)]
    out = []
    for c, (a, b) in enumerate(zip(cuts, cuts[1:], strict=False)):
        out += [(c, [x for x in range(a, b) if x not in gone]) for gone in combinations(range(a, b), min(errors, b - a - 1))]
    return out


def _mixed(x: np.ndarray) -> np.ndarray:
    """A fixed bijection of 64-bit numbers that spreads all bits."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def shingle_hashes(text: str, width: int, words=re.compile(WORD)) -> np.ndarray:
    """Sorted distinct 64-bit hashes of a text's word shingles, upper-case A-Z lowered."""
    found = words.findall(_lowered(text))
    if not found:
        return np.empty(0, np.uint64)
    known = worker_cache().setdefault("neardup-words", {})
    if len(known) > KNOWN_WORDS:
        known.clear()
    codes = list(map(known.get, found))
    if None in codes:
        for i, code in enumerate(codes):
            if code is None:
                w = found[i]
                codes[i] = known[w] = int.from_bytes(hashlib.blake2b(w.encode("utf-8", "surrogatepass"), digest_size=8).digest(), "little")
    a = np.array(codes, np.uint64)
    n = min(width, len(a))
    h = np.full(len(a) - n + 1, n, np.uint64)
    for k in range(n):
        h = _mixed(h + a[k : len(a) - n + 1 + k] + np.uint64(0x9E3779B97F4A7C15))
    return np.unique(h)


UPPER = {c: c + 32 for c in range(ord("A"), ord("Z") + 1)}


def _lowered(text: str) -> str:
    return text.lower() if text.isascii() else text.translate(UPPER)


def signature(hashes: np.ndarray, seeds: np.ndarray) -> np.ndarray:
    """b-bit minima: each place is some bits of the least product of a shingle's hash and the place's odd factor."""
    out = np.empty(len(seeds), np.uint64)
    for start in range(0, len(seeds), 8):
        part = seeds[start : start + 8]
        if len(hashes) <= 20_000:
            out[start : start + 8] = (hashes[:, None] * part[None, :]).min(0)
        else:
            out[start : start + 8] = [(hashes * s).min() for s in part]
    return (_mixed(out) & np.uint64((1 << BITS) - 1)).astype("<u2")


def place_seeds(places: int = PLACES) -> np.ndarray:
    return _mixed(np.arange(1, places + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


def _sign_batches(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[pa.RecordBatch]:
    seeds = place_seeds()
    for batch in slices(batches, "text"):
        sizes, digests, signs = [], [], []
        for text in texts_of(batch.column("text")):
            h = shingle_hashes(text, width)
            sizes.append(len(h))
            digests.append(hashlib.blake2b(h.tobytes(), digest_size=16).digest() if len(h) else None)
            signs.append(signature(h, seeds).tobytes() if len(h) else None)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("tie"), pa.array(sizes, pa.int64()), pa.array(digests, pa.binary()), pa.array(signs, pa.binary())], names=["doc_id", "tie", "n_shingles", "digest", "sign"])


def _key_batches(batches: Iterator[pa.RecordBatch], keys: list[tuple[int, list[int]]]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        nodes = batch.column("node").to_numpy()
        signs = np.frombuffer(b"".join(batch.column("sign").to_pylist()), "<u2").reshape(len(nodes), -1).astype(np.uint64)
        for number, (_, kept) in enumerate(keys):
            h = np.full(len(nodes), number + 1, np.uint64)
            for x in kept:
                h = _mixed(h * np.uint64(0x9E3779B97F4A7C15) + signs[:, x])
            yield pa.RecordBatch.from_arrays([pa.array(h.view(np.int64)), pa.array(nodes)], names=["bucket", "node"])


def _tiled(placed: DataFrame, parts: DataFrame) -> DataFrame:
    """Deal (bucket, node, component) to blocks, and every pair of blocks that spans components to a tile.

    A member goes to as many tiles as its bucket has blocks, once to each: (least part, greatest part) names the tile.
    """
    rows = placed.join(parts, "bucket").withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")))
    rows = rows.select("bucket", "node", "component", "part", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("other"))
    low, high = F.least("part", "other"), F.greatest("part", "other")
    rows = rows.select("bucket", F.xxhash64("bucket", low, high).alias("tile"), "node", "component", F.when(F.col("part") == low, 0).otherwise(1).cast("int").alias("side"))
    mixed = rows.groupBy("tile").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo <> hi").select("tile")
    return rows.join(mixed, "tile", "left_semi")


def _partner_batches(batches: Iterator[pa.RecordBatch], bound: int, percent: int) -> Iterator[pa.RecordBatch]:
    """Members of tiles that have a partner of another component within the signature distance and of a fitting size."""
    for run in keyed_runs(batches, "tile"):
        tiles = run.column("tile").to_numpy()
        signs = np.frombuffer(b"".join(run.column("sign").to_pylist()), "<u2").reshape(len(tiles), -1)
        comps, sides, sizes = (run.column(c).to_numpy() for c in ("component", "side", "n"))
        keep = np.zeros(len(tiles), bool)
        edges = np.flatnonzero(np.diff(tiles)) + 1
        for a, b in zip([0, *edges], [*edges, len(tiles)], strict=True):
            two = bool(sides[a:b].any())
            for i in range(a, b - 1):
                rest = np.flatnonzero(comps[i + 1 : b] != comps[i]) + i + 1
                rest = rest[100 * np.minimum(sizes[rest], sizes[i]) >= percent * np.maximum(sizes[rest], sizes[i])]
                if two:
                    rest = rest[sides[rest] != sides[i]]
                if len(rest):
                    rest = rest[(signs[rest] != signs[i]).sum(1) <= bound]
                    keep[rest] = True
                    keep[i] |= bool(len(rest))
        yield from run.select(["bucket", "node", "component", "n"]).filter(pa.array(keep)).combine_chunks().to_batches()


def _near_batches(batches: Iterator[pa.RecordBatch], bound: int) -> Iterator[pa.RecordBatch]:
    """Pairs whose signatures are within the bound, with their distance."""
    for batch in batches:
        if batch.num_rows:
            a, b = (np.frombuffer(b"".join(batch.column(c).to_pylist()), "<u2").reshape(batch.num_rows, -1) for c in ("sign_a", "sign_b"))
            apart = (a != b).sum(1)
            near = pa.array(apart <= bound)
            yield pa.RecordBatch.from_arrays([batch.column("a").filter(near), batch.column("b").filter(near), pa.array(apart, pa.int32()).filter(near)], names=["a", "b", "apart"])


def _set_batches(batches: Iterator[pa.RecordBatch], width: int, bits: np.ndarray | None) -> Iterator[pa.RecordBatch]:
    """Sets of the rows whose slot is in the filter; of all rows without one."""
    for batch in slices(batches, "text"):
        if bits is not None:
            slots = batch.column("slot").to_numpy(zero_copy_only=False).astype(np.int64)
            batch = batch.filter(pa.array((bits[slots >> 6] >> (slots & 63).astype(np.uint64) & np.uint64(1)).astype(bool)))
        sets = [shingle_hashes(t, width).tobytes() for t in texts_of(batch.column("text"))]
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("tie"), pa.array(sets, pa.binary())], names=["doc_id", "tie", "shingles"])


def _slot(size: int):
    return F.pmod(F.xxhash64("doc_id", "tie"), F.lit(size))


def _filter_bits(wanted: DataFrame, size: int) -> np.ndarray:
    """A bitmap of hashed rows, built by a grouped OR: at most ``size`` / 64 words reach the driver."""
    words = wanted.select(_slot(size).alias("slot")).groupBy(F.shiftright("slot", 6).alias("at")).agg(F.bit_or(F.expr("shiftleft(CAST(1 AS BIGINT), CAST(slot % 64 AS INT))")).alias("bits"))
    t = words.toArrow()
    out = np.zeros(size >> 6, np.uint64)
    out[t.column("at").to_numpy()] = t.column("bits").to_numpy().view(np.uint64)
    return out


def linked(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    common = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * common >= percent * (len(a) + len(b) - common)


def _confirm_batches(batches: Iterator[pa.RecordBatch], percent: int) -> Iterator[pa.RecordBatch]:
    for batch in (part for whole in slices(batches, "set_a") for part in slices(iter([whole]), "set_b")):
        sa, sb = batch.column("set_a").to_pylist(), batch.column("set_b").to_pylist()
        ok = pa.array([linked(np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64), percent) for x, y in zip(sa, sb, strict=True)], pa.bool_())
        yield pa.RecordBatch.from_arrays([batch.column("a").filter(ok), batch.column("b").filter(ok)], names=["a", "b"])


def tile_links(sets: list[np.ndarray], components: np.ndarray, blocks: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """Links that join different components of a tile, each confirmed; at most one fewer than members.

    ``blocks``: 0 and 1 for the two sides of a tile between blocks, all 0 for a tile within one block. A member is
    compared at once with all members that are still in other components, by marking its shingles.
    """
    sizes = np.array([len(s) for s in sets])
    _, flat = np.unique(np.concatenate(sets), return_inverse=True)
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    mark = np.zeros(flat.max() + 1, np.int32)
    _, label = np.unique(components, return_inverse=True)
    out = []
    two = bool(blocks.any())
    for i in range(len(sets) - 1):
        other = (label != label[i]) & (100 * np.minimum(sizes, sizes[i]) >= percent * np.maximum(sizes, sizes[i]))
        other[: i + 1] = False
        if two:
            other &= blocks != blocks[i]
        rest = np.flatnonzero(other)
        if not len(rest):
            continue
        mine = flat[starts[i] : starts[i] + sizes[i]]
        mark[mine] = 1
        if len(rest) * 4 < len(sets):
            common = np.array([mark[flat[starts[j] : starts[j] + sizes[j]]].sum() for j in rest])
        else:
            common = np.add.reduceat(mark[flat], starts)[rest]
        mark[mine] = 0
        for j in rest[100 * common >= percent * (sizes[i] + sizes[rest] - common)]:
            if label[j] != label[i]:
                out.append((i, int(j)))
                label[label == label[j]] = label[i]
    return out


def _tile_batches(batches: Iterator[pa.RecordBatch], percent: int) -> Iterator[pa.RecordBatch]:
    for run in keyed_runs(batches, "tile"):
        tiles = run.column("tile").to_numpy()
        nodes, comps, blocks = (run.column(c).to_numpy() for c in ("node", "component", "side"))
        shingles = run.column("shingles").to_pylist()
        edges = np.flatnonzero(np.diff(tiles)) + 1
        left, right = [], []
        for a, b in zip([0, *edges], [*edges, len(tiles)], strict=True):
            if b - a > 1:
                for i, j in tile_links([np.frombuffer(x, np.uint64) for x in shingles[a:b]], comps[a:b], blocks[a:b], percent):
                    left.append(nodes[a + i])
                    right.append(nodes[a + j])
        yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], names=["a", "b"])


def _state(edges: DataFrame) -> tuple:
    """One row that changes with the set of edges."""
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.col("v").cast("decimal(38,0)")), F.bit_xor(F.xxhash64("u", "v"))).first())


def components(links: DataFrame) -> DataFrame:
    """(node, component) of every node in (a, b) links; component: the least node reachable.

    Alternates two steps until nothing changes: every node tells its larger neighbours the least node it knows, then
    every node ties its smaller neighbours to the least of them. Each step is a grouped minimum and a join on
    the node, so a node of very many links is pre-aggregated and its rows can be split between tasks.
    """
    edges = pin(links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct())
    before = _state(edges)
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        below = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(below, "u")
        small = small.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(below.select("u", F.col("m").alias("v"))).where("u <> v").distinct()
        after = pin(small)
        state, edges = _state(after), after
        if state == before:
            break
        before = state
    nodes = edges.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return pin(nodes.unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("component"))).groupBy("node").agg(F.min("component").alias("component")))


def rows_of(docs: DataFrame) -> DataFrame:
    """(doc_id, tie, text): a digest of the text tells apart the rows of one id."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("tie"), F.col("text").cast("string").alias("text"))


def clusters(docs: DataFrame, width: int, percent: int, errors: int = 1, miss: float = 1e-5, by_id: bool = True) -> tuple[DataFrame, DataFrame]:
    """(doc_id, tie, n_shingles, digest) of every row, and (digest, least, component) of every different set: the least id that has it, and the least node reachable.

    ``by_id``: the sets of one id are in one component.
    """
    docs = rows_of(docs)
    bound = distance_bound(percent / 100, miss=miss)
    keys = chunk_keys(bound, errors)
    signed = pin(docs.mapInArrow(lambda b: _sign_batches(b, width), "doc_id long, tie long, n_shingles long, digest binary, sign binary"))
    # One node per different set, numbered once and for all by the checkpoint; its row of least id stands for it.
    groups = signed.where("digest is not null and doc_id is not null").groupBy("digest").agg(F.min(F.struct("doc_id", "tie")).alias("row"), F.min("sign").alias("sign"), F.min("n_shingles").alias("n"))
    groups = pin(groups.withColumn("node", F.monotonically_increasing_id()))
    nodes = groups.select("node", "n", "sign")
    filed = nodes.select("node", "sign").mapInArrow(lambda b: _key_batches(b, keys), "bucket long, node long")
    buckets = filed.groupBy("bucket").agg(F.min("node").alias("leader"), F.count(F.lit(1)).alias("rows")).where("rows > 1")
    members = pin(filed.join(buckets.select("bucket", "leader"), "bucket").select("bucket", "node", "leader"))

    # First pass: every node against the nearest of the leaders of its buckets.
    star = members.where("node <> leader").select(F.col("node").alias("a"), F.col("leader").alias("b")).distinct()
    star = star.join(nodes.toDF("a", "n_a", "sign_a"), "a").join(nodes.toDF("b", "n_b", "sign_b"), "b")
    star = star.where(100 * F.least("n_a", "n_b") >= percent * F.greatest("n_a", "n_b")).select("a", "b", "sign_a", "sign_b")
    star = star.mapInArrow(lambda b: _near_batches(b, bound), "a long, b long, apart int")
    star = pin(star.groupBy("a").agg(F.min(F.struct("apart", "b"))["b"].alias("b")))

    def sets_of(wanted: DataFrame) -> DataFrame:
        """(node, shingles) of the wanted nodes. Only texts that pass the filter are hashed, and only their sets are shuffled."""
        rows = pin(wanted.join(groups.select("node", "row.doc_id", "row.tie"), "node"))
        size = 1 << max(6, (FILTER_SHARE * rows.count()).bit_length())
        if size <= FILTER_BITS:
            bits, some = _filter_bits(rows, size), docs.where("doc_id IS NOT NULL").withColumn("slot", _slot(size))
        else:
            bits, some = None, docs.join(rows.select("doc_id", "tie"), ["doc_id", "tie"], "left_semi")
        found = some.mapInArrow(lambda b: _set_batches(b, width, bits), "doc_id long, tie long, shingles binary")
        # A node has one row; its repeats are dropped on the keys of the join, so the sets are shuffled once.
        return found.join(rows, ["doc_id", "tie"]).dropDuplicates(["doc_id", "tie"]).select("node", "shingles")

    wanted = star.select(F.col("a").alias("node")).unionByName(star.select(F.col("b").alias("node"))).distinct()
    sets = pin(sets_of(wanted))
    paired = star.join(sets.toDF("a", "set_a"), "a").join(sets.toDF("b", "set_b"), "b")
    links = paired.mapInArrow(lambda b: _confirm_batches(b, percent), "a long, b long")
    if by_id:
        claims = signed.where("digest is not null and doc_id is not null").select("doc_id", "digest").distinct().join(groups.select("digest", "node"), "digest").select("doc_id", "node")
        several = claims.groupBy("doc_id").agg(F.min("node").alias("b"), F.count(F.lit(1)).alias("sets")).where("sets > 1")
        links = links.unionByName(claims.join(several, "doc_id").where("node <> b").select(F.col("node").alias("a"), "b"))
    links = pin(links)
    known = components(links)

    # Second pass: buckets that still hold several components. Of buckets with the same members one is enough.
    placed = members.select("bucket", "node").join(known, "node", "left").select("bucket", "node", F.coalesce("component", "node").alias("component"))
    open_ = placed.groupBy("bucket").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count(F.lit(1)).alias("rows"), F.bit_xor(F.xxhash64("node")).alias("x"), F.bit_xor(F.xxhash64("node", F.lit(1))).alias("y")).where("lo <> hi")
    open_ = open_.groupBy("rows", "x", "y").agg(F.min("bucket").alias("bucket"))
    near = _tiled(placed, open_.select("bucket", F.ceil(F.col("rows") / SIGN_ROWS).cast("long").alias("parts")))
    near = near.join(nodes, "node").repartition("tile").sortWithinPartitions("tile", "node")
    # Signatures leave the members that have a partner of another component within the distance.
    needed = pin(near.mapInArrow(lambda b: _partner_batches(b, bound, percent), "bucket long, node long, component long, n long"))
    needed = needed.groupBy("bucket", "node").agg(F.min("component").alias("component"), F.min("n").alias("n"))
    heavy = needed.groupBy("bucket").agg(F.count(F.lit(1)).alias("rows"), F.sum("n").alias("total"))
    parts = F.greatest(F.ceil(F.col("rows") / BLOCK_ROWS), F.ceil(F.col("total") * 8 / BLOCK_BYTES)).cast("long")
    tiled = pin(_tiled(needed, heavy.select("bucket", parts.alias("parts"))))
    more = sets_of(tiled.select("node").distinct())
    tiles = tiled.join(more, "node").repartition("tile").sortWithinPartitions("tile", "node")
    late = tiles.mapInArrow(lambda b: _tile_batches(b, percent), "a long, b long")
    final = components(pin(links.unionByName(late)))
    return signed.drop("sign"), groups.select("digest", "node", F.col("row.doc_id").alias("least")).join(final, "node", "left").select("digest", "least", F.coalesce("component", "node").alias("component"))


def near_duplicates(docs: DataFrame, width: int = 3, percent: int = 85, errors: int = 1, miss: float = 1e-5) -> DataFrame:
    """Per row: doc_id, n_shingles, component_id (least id reachable over links of at least ``percent``), kept."""
    signed, sets = clusters(docs, width, percent, errors, miss)
    named = sets.groupBy("component").agg(F.min("least").alias("component_id"))
    reach = sets.join(named, "component").select("digest", "component_id")
    out = signed.join(reach, "digest", "left")
    component = F.when(F.col("doc_id").isNull(), F.lit(None)).otherwise(F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def keep_one(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """One document of each group of near duplicates: that of the least id. Different texts of one id are documents of their own
    here, each kept unless it is near to another; of rows that repeat an id and its text, one stays; rows without an id all stay."""
    signed, sets = clusters(docs, width, percent, by_id=False)
    rows = signed.where("doc_id is not null").join(sets, "digest", "left")
    # Rows without words are groups of their own.
    apart = F.when(F.col("digest").isNull(), F.struct("doc_id", "tie"))
    kept = rows.groupBy("component", apart.alias("apart")).agg(F.min(F.struct("doc_id", "tie")).alias("row")).select(F.col("row.doc_id").alias("id"), F.col("row.tie").alias("tie"))
    whole = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("doc_id").cast("long").alias("id"), F.xxhash64("text").alias("tie"))
    some = whole.join(kept, ["id", "tie"], "left_semi").dropDuplicates(["id", "tie"])
    return some.unionByName(whole.where("id is null")).select("row.*")


ORACLE = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sets AS (SELECT doc_id, list_distinct(CASE WHEN len(w) = 0 THEN []::VARCHAR[] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) END) AS s FROM words),
flat AS (SELECT doc_id, len(s) AS n, unnest(s) AS x FROM sets),
pairs AS (SELECT a.doc_id AS a, b.doc_id AS b, any_value(a.n) AS na, any_value(b.n) AS nb, count(*) AS c FROM flat a JOIN flat b ON a.x = b.x AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS MATERIALIZED (SELECT a, b FROM pairs WHERE 100 * c >= 85 * (na + nb - c)),
sym AS MATERIALIZED (SELECT a, b FROM links UNION SELECT b, a FROM links),
reach AS (SELECT doc_id AS node, doc_id AS seen FROM documents UNION SELECT r.node, s.b FROM reach r JOIN sym s ON r.seen = s.a)
SELECT s.doc_id, len(s.s)::BIGINT AS n_shingles, min(r.seen) AS component_id, min(r.seen) = s.doc_id AS kept
FROM sets s JOIN reach r ON r.node = s.doc_id GROUP BY s.doc_id, s.s
"""
