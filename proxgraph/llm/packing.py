"""Conflict-constrained best-fit packing of documents into fixed-size bins.

Documents are dealt by hash to shards of bounded size; each shard packs its own bins, largest piece first. Open bins
are kept in order of what is left in them. For a piece the successor search starts at the tightest bin that can hold
it and goes on to looser ones until the bin's bitmaps of sources and of duplicate clusters do not meet the piece's.
A document longer than a bin is cut into full bins and one last piece; its pieces belong to one cluster.

Edge cases: null text or no words gives a piece of length 0, which takes no room but obeys the conflicts; null
sources and null clusters conflict with nothing; rows that repeat a doc_id and its text count as copies and never share a
bin; null ids are packed like others; an empty table gives no rows; other columns, whatever their names, are not read.
"""

from __future__ import annotations

from bisect import bisect_left, insort
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from proxgraph.llm.shared import keyed_runs, pin, word_count

PACKED = "doc_id long, piece int, length long, bin_id long, position int, start long, bin_room long"
#: Rows of one shard; its size is bounded whatever the sources and clusters are.
SHARD_ROWS = 4096
SHARD_BINS = 1 << 31
#: Shards of one task, where there are many: packing is work of the processor, which the bytes of its rows don't tell.
TASK_SHARDS = 16


def pack_shard(ids: list, lengths: list[int], sources: list, clusters: list, capacity: int, per_source: int = 1) -> list[tuple]:
    """(index, piece, length, bin, position, start) for one shard; bins count from 0. ``per_source``: documents of a source that a bin may hold."""
    source_bit: dict = {}
    cluster_bit: dict = {}
    pieces = []
    for i, length in enumerate(lengths):
        whole, rest = divmod(length, capacity)
        pieces += [(capacity, i, k) for k in range(whole)]
        if rest or not whole:
            pieces.append((rest, i, whole))
    pieces.sort(key=lambda p: (-p[0], ids[p[1]] is None, ids[p[1]] or 0, p[1], p[2]))
    room: list[tuple[int, int]] = []  # (what is left, bin), ascending
    bins: list[list] = []  # source bitmaps by level, cluster bitmap, documents, used
    out = []
    for length, i, k in pieces:
        s = 0 if sources[i] is None else 1 << source_bit.setdefault(sources[i], len(source_bit))
        c = 0 if clusters[i] is None else 1 << cluster_bit.setdefault(clusters[i], len(cluster_bit))
        at = bisect_left(room, (length, -1))
        while at < len(room):
            levels, held, _, _ = bins[room[at][1]]
            if not (held & c or levels[-1] & s):
                break
            at += 1
        if at < len(room):
            left, b = room.pop(at)
        else:
            left, b = capacity, len(bins)
            bins.append([[0] * per_source, 0, 0, 0])
        bin_ = bins[b]
        for level in range(per_source):  # the first level that lacks this source takes it
            if not bin_[0][level] & s:
                bin_[0][level] |= s
                break
        bin_[1] |= c
        out.append((i, k, length, b, bin_[2], bin_[3]))
        bin_[2] += 1
        bin_[3] += length
        insort(room, (left - length, b))
    return out


def _pack_runs(batches: Iterator[pa.RecordBatch], capacity: int, per_source: int) -> Iterator[pa.RecordBatch]:
    for run in keyed_runs(batches, "shard"):
        shards = run.column("shard").to_pylist()
        rows = run.select(["doc_id", "length", "source", "cluster"]).to_pydict()
        first = 0
        while first < len(shards):
            end = first
            while end < len(shards) and shards[end] == shards[first]:
                end += 1
            ids = rows["doc_id"][first:end]
            packed = pack_shard(ids, rows["length"][first:end], rows["source"][first:end], rows["cluster"][first:end], capacity, per_source)
            used: dict[int, int] = {}
            for p in packed:
                used[p[3]] = used.get(p[3], 0) + p[2]
            yield pa.RecordBatch.from_pydict(
                {
                    "doc_id": pa.array([ids[p[0]] for p in packed], pa.int64()),
                    "piece": pa.array([p[1] for p in packed], pa.int32()),
                    "length": pa.array([p[2] for p in packed], pa.int64()),
                    "bin_id": pa.array([shards[first] * SHARD_BINS + p[3] for p in packed], pa.int64()),
                    "position": pa.array([p[4] for p in packed], pa.int32()),
                    "start": pa.array([p[5] for p in packed], pa.int64()),
                    "bin_room": pa.array([capacity - used[p[3]] for p in packed], pa.int64()),
                }
            )
            first = end


def pack(items: DataFrame, capacity: int = 2048, per_source: int = 1, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """Pack (doc_id long, length long, source string, cluster long) into bins of ``capacity``; rows of ``PACKED``."""
    items = pin(items.select("doc_id", "length", "source", "cluster"))
    shards = max(1, -(-items.count() // shard_rows))
    tasks = min(shards, max(int(items.sparkSession.conf.get("spark.sql.shuffle.partitions")), -(-shards // TASK_SHARDS)))
    # ``items`` is pinned, so numbering its rows salts the copies of a row the same way each time.
    salt = F.when(F.col("doc_id").isNull(), F.monotonically_increasing_id()).otherwise(F.lit(0))
    dealt = items.withColumn("shard", F.pmod(F.xxhash64("doc_id", "length", "source", "cluster", salt), F.lit(shards)))
    ordered = dealt.withColumn("task", F.pmod("shard", F.lit(tasks)).cast("int")).repartitionById(tasks, "task").drop("task").sortWithinPartitions("shard", F.col("doc_id").asc_nulls_last(), "length", "source", "cluster")
    return ordered.mapInArrow(lambda batches: _pack_runs(batches, capacity, per_source), PACKED)


def pack_documents(docs: DataFrame, capacity: int = 2048, per_source: int = 1) -> DataFrame:
    """Pack documents by their number of words. Clusters: texts that are equal but for the case of A-Z and white space; repeated ids count as copies through their text."""
    text = F.coalesce(F.col("text"), F.lit(""))
    words = F.trim(F.regexp_replace(F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), r"[\x20\x09-\x0D]+", " "))
    items = docs.select(F.col("doc_id").cast("long").alias("doc_id"), word_count(F.col("text")).alias("length"), F.col("source").cast("string").alias("source"), F.xxhash64(words).alias("cluster"))
    return pack(items, capacity, per_source)
