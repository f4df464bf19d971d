"""Token ids in binary shards, with Elias-Fano document boundaries.

Documents are encoded where they are read; their ids, little-endian integers of two bytes if the vocabulary allows, else
four, are range-partitioned and sorted by document id, and a task streams them into one shard file. A shard ends with two
Elias-Fano sequences, the ends of its documents in the id array and their doc_ids, and a footer that finds them. A
select on the sequence gives any document's offset in about two bits more than its share of the range, with no
table of 64-bit offsets.

Files are written beside their final name and moved, so that a repeated or speculative task leaves one whole file.

Edge cases: null and empty texts are one end id; null ids come first and are counted in the footer; rows of equal id
are ordered by a digest of their text, then by their ids, which fixes their places; very long texts pass through one at a
time; an empty table writes no shard and gives no rows; other columns, whatever their names, are not read.
"""

from __future__ import annotations

import json
import uuid
import zlib
from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from proxgraph.llm.piece_counts import byte_signs
from proxgraph.llm.shared import fresh_dir, open_fs, pin, slices, worker_cache

MAGIC = b"PGTOK1\0\0"
END_ID = 2
#: Every so many set bits the select structure keeps a place.
SAMPLE = 256
CACHE_WORDS = 1_000_000
#: Rows and bytes of texts that are encoded together.
SLICE_ROWS, SLICE_BYTES = 1024, 4 << 20


class EliasFano:
    """A non-decreasing sequence of non-negative integers: low bits packed, high bits in unary, sampled select."""

    def __init__(self, n: int, low_bits: int, low: np.ndarray, high: np.ndarray, samples: np.ndarray):
        self.n, self.low_bits, self.low, self.high, self.samples = n, low_bits, low, high, samples

    @classmethod
    def build(cls, values: np.ndarray) -> EliasFano:
        values = np.asarray(values, np.uint64)
        n = len(values)
        top = int(values[-1]) + 1 if n else 1
        low_bits = max(0, (top // max(n, 1)).bit_length() - 1)
        places = (values >> np.uint64(low_bits)).astype(np.int64) + np.arange(n)
        high = np.zeros(int(places[-1]) + 1 if n else 0, np.uint8)
        high[places] = 1
        if low_bits:
            shifts = np.arange(low_bits, dtype=np.uint64)
            low = np.packbits(((values[:, None] >> shifts) & np.uint64(1)).astype(np.uint8).ravel(), bitorder="little")
        else:
            low = np.empty(0, np.uint8)
        return cls(n, low_bits, low, np.packbits(high, bitorder="little"), places[::SAMPLE].astype(np.uint32 if n and places[-1] < 1 << 32 else np.uint64))

    def select(self, i: int) -> int:
        """Value number i: from the sampled place on, whole bytes are counted, then bits."""
        place = int(self.samples[i // SAMPLE])
        left = i % SAMPLE
        byte = place >> 3
        word = int(self.high[byte]) >> (place & 7) << (place & 7)
        while (ones := word.bit_count()) <= left:
            left -= ones
            byte += 1
            word = int(self.high[byte])
        for _ in range(left):
            word &= word - 1
        at = byte * 8 + (word & -word).bit_length() - 1
        value = at - i
        if not self.low_bits:
            return value
        first = i * self.low_bits
        chunk = int.from_bytes(self.low[first >> 3 : (first + self.low_bits + 7) >> 3].tobytes(), "little")
        return value << self.low_bits | (chunk >> (first & 7)) & ((1 << self.low_bits) - 1)

    def all(self) -> np.ndarray:
        places = np.flatnonzero(np.unpackbits(self.high, bitorder="little"))
        out = (places - np.arange(self.n)).astype(np.uint64) << np.uint64(self.low_bits)
        if self.low_bits:
            bits = np.unpackbits(self.low, bitorder="little", count=self.n * self.low_bits).reshape(self.n, self.low_bits)
            for b in range(self.low_bits):
                out |= bits[:, b].astype(np.uint64) << np.uint64(b)
        return out

    def to_bytes(self) -> bytes:
        head = json.dumps({"n": self.n, "low_bits": self.low_bits, "low": len(self.low), "high": len(self.high), "samples": len(self.samples), "sample_type": self.samples.dtype.str}).encode()
        return len(head).to_bytes(4, "little") + head + self.low.tobytes() + self.high.tobytes() + self.samples.tobytes()

    @classmethod
    def from_bytes(cls, data: bytes) -> EliasFano:
        size = int.from_bytes(data[:4], "little")
        head = json.loads(data[4 : 4 + size])
        at = 4 + size
        low = np.frombuffer(data, np.uint8, head["low"], at)
        high = np.frombuffer(data, np.uint8, head["high"], at + head["low"])
        samples = np.frombuffer(data, np.dtype(head["sample_type"]), head["samples"], at + head["low"] + head["high"])
        return cls(head["n"], head["low_bits"], low, high, samples)


class _Numbers(dict):
    """Numbers keys in the order in which they are first asked for."""

    def __init__(self):
        self.fresh: list[str] = []

    def __missing__(self, key: str) -> int:
        self[key] = n = len(self)
        self.fresh.append(key)
        return n


class WordEncoder:
    """Ids of texts by a tokenizer whose ids of white-space separated words do not depend on each other.

    Words are encoded once per worker. A text with characters beyond the range in which lowering and splitting here
    and in the tokenizer agree goes to the tokenizer whole.
    """

    #: Characters for which Arrow's lowering and white space differ from the tokenizer's, and all that may compose.
    UNUSUAL = "[\x1c-\x1f\u0085\u00a0\u0130\u0180-\U0010ffff]"

    ENDS = r"([a-zà-öø-ÿ])([.,])(\s|$)"

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.width = 2 if self.tokenizer.get_vocab_size() <= 1 << 16 else 4
        self.known = _Numbers()
        self.flat = np.empty(1 << 20, np.uint32)
        self.starts = np.zeros(1 << 18, np.int64)
        self.size = 0
        #: Only a tokenizer that lowers case and drops white space may be fed word by word.
        self.by_word = [self.tokenizer.encode(x, add_special_tokens=False).ids for x in ("Ab c.", "ab\n c.")]
        self.by_word = self.by_word[0] == self.by_word[1]
        self.signs = {b: c for c, b in byte_signs().items() if b > 127}
        tried = ("the", "zxqvw", "straße", "çéàñ", "überkeitñ")
        whole = lambda w: self.tokenizer.encode(w, add_special_tokens=False).ids
        self.by_model = all(self._merged(w) == whole(w) for w in tried)

    def _learn(self, words: list[str]) -> None:
        """Append the ids of new words. A run of letters is one piece for the tokenizer and goes to its merges directly; other words go in whole."""
        direct = [self.by_model and w.isalpha() for w in words]
        rest = iter(self.tokenizer.encode_batch_fast([w for w, d in zip(words, direct, strict=True) if not d], add_special_tokens=False))
        ids = [self._merged(w) if d else next(rest).ids for w, d in zip(words, direct, strict=True)]
        k = len(self.known) - len(words)
        lengths = np.fromiter(map(len, ids), np.int64, len(ids))
        while len(self.known) >= len(self.starts):
            self.starts = np.append(self.starts, np.zeros(len(self.starts), np.int64))
        total = int(lengths.sum())
        while self.size + total > len(self.flat):
            self.flat = np.append(self.flat, np.empty(len(self.flat), np.uint32))
        self.flat[self.size : self.size + total] = np.fromiter(chain.from_iterable(ids), np.uint32, total)
        self.starts[k + 1 : k + 1 + len(words)] = self.size + np.cumsum(lengths)
        self.size += total

    def _merged(self, letters: str) -> list[int]:
        text = letters if letters.isascii() else letters.encode().decode("latin-1").translate(self.signs)
        return [t.id for t in self.tokenizer.model.tokenize(text)]

    def _table(self, words: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(first place, length) of each word's ids in a table of them all; new words are learnt together."""
        if len(self.known) > CACHE_WORDS:
            self.known.clear()
            self.size = 0
        codes = np.fromiter(map(self.known.__getitem__, words), np.int64, len(words))
        if self.known.fresh:
            self._learn(self.known.fresh)
            self.known.fresh = []
        far = self.starts[codes]
        lengths = self.starts[codes + 1] - far
        first = np.cumsum(lengths) - lengths
        return first, lengths, self.flat[np.arange(int(lengths.sum())) + np.repeat(far - first, lengths)]

    def encode_flat(self, texts: pa.Array, end_id: int) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts one after another, each with the end id; how many ids each has). Lowering, splitting and the numbering of the words of
        these texts are Arrow kernels; the large table is then asked once for each different word."""
        texts = pc.fill_null(texts, "")
        odd = pc.match_substring_regex(texts, self.UNUSUAL) if self.by_word else pa.array([True] * len(texts))
        # A full stop or comma between a letter and white space is a piece of its own.
        usual = pc.replace_substring_regex(pc.utf8_lower(pc.if_else(odd, "", texts)), self.ENDS, r"\1 \2\3")
        lists = pc.ascii_split_whitespace(usual)
        sizes = pc.list_value_length(lists).to_numpy(zero_copy_only=False).astype(np.int64)
        coded = lists.flatten().dictionary_encode()
        whole = {i: np.array(self.tokenizer.encode(texts[i].as_py(), add_special_tokens=False).ids, np.uint32) for i in np.flatnonzero(odd.to_numpy(zero_copy_only=False)).tolist()}
        places = coded.indices.to_numpy(zero_copy_only=False)
        first, lengths, table = self._table(coded.dictionary.to_pylist())
        first, lengths = first[places], lengths[places]
        upto = np.concatenate([[0], np.cumsum(lengths)])
        flat = table[np.arange(upto[-1]) + np.repeat(first - upto[:-1], lengths)]
        ends = upto[np.cumsum(sizes)]
        counts = np.diff(ends, prepend=0)
        if whole:
            parts = np.split(flat, ends[:-1])
            for i, ids in whole.items():
                parts[i], counts[i] = ids, len(ids)
            flat, ends = np.concatenate(parts), np.cumsum(counts)
        return np.insert(flat, ends, np.uint32(end_id)), counts + 1


def encoder(path: str) -> WordEncoder:
    cache = worker_cache()
    if ("encoder", path) not in cache:
        cache["encoder", path] = WordEncoder(path)
    return cache["encoder", path]


class ShardWriter:
    """Streams documents' ids to a file; boundaries and ids of documents follow at the end."""

    def __init__(self, uri: str, name: str, width: int):
        self.fs, folder = open_fs(uri)
        self.fs.create_dir(folder, recursive=True)
        self.final, self.draft = f"{folder}/{name}", f"{folder}/.{name}.{uuid.uuid4().hex}"
        self.out = self.fs.open_output_stream(self.draft)
        self.type = np.dtype("<u2" if width == 2 else "<u4")
        self.out.write(MAGIC)
        self.ends: list[np.ndarray] = [np.empty(0, np.int64)]
        self.docs: list[np.ndarray] = [np.empty(0, np.int64)]
        self.nulls = self.total = self.crc = 0

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        self.add_many([doc_id], np.array([len(ids)]), ids.astype(self.type).tobytes())

    def add_many(self, doc_ids: list[int | None], counts: np.ndarray, data: bytes) -> None:
        """Documents in order: their ids, how many token ids each has, and all token ids as bytes."""
        self.out.write(data)
        self.crc = zlib.crc32(data, self.crc)
        self.ends.append(self.total + np.cumsum(counts))
        self.total += int(counts.sum())
        known = [d for d in doc_ids if d is not None]
        self.nulls += len(doc_ids) - len(known)
        self.docs.append(np.array(known, np.int64))

    def close(self) -> None:
        known, places = np.concatenate(self.docs), np.concatenate(self.ends)
        base = int(known[0]) if len(known) else 0
        ends, docs = (EliasFano.build(v.astype(np.uint64)).to_bytes() for v in (places, known - base))
        footer = json.dumps({"n_docs": len(places), "nulls": self.nulls, "base": base, "n_ids": self.total, "type": self.type.str, "crc": self.crc, "ends": len(ends), "docs": len(docs)}).encode()
        self.out.write(ends + docs + footer + len(footer).to_bytes(4, "little") + MAGIC)
        self.out.close()
        self.fs.move(self.draft, self.final)


class ShardReader:
    """One shard: footer and boundaries in memory, ids read as asked for."""

    def __init__(self, uri: str):
        fs, path = open_fs(uri)
        self.file = fs.open_input_file(path)
        size = self.file.size()
        tail = self.file.read_at(12, size - 12)
        if tail[4:] != MAGIC:
            raise ValueError(f"{uri} is no token shard")
        length = int.from_bytes(tail[:4], "little")
        self.footer = json.loads(self.file.read_at(length, size - 12 - length))
        at = size - 12 - length - self.footer["docs"]
        self.docs = EliasFano.from_bytes(self.file.read_at(self.footer["docs"], at))
        self.ends = EliasFano.from_bytes(self.file.read_at(self.footer["ends"], at - self.footer["ends"]))
        self.type = np.dtype(self.footer["type"])

    def ids(self, i: int) -> np.ndarray:
        """Ids of document number i, by two selects and one read."""
        first = self.ends.select(i - 1) if i else 0
        return np.frombuffer(self.file.read_at((self.ends.select(i) - first) * self.type.itemsize, len(MAGIC) + first * self.type.itemsize), self.type)

    def documents(self) -> Iterator[tuple[int | None, int, np.ndarray]]:
        """(doc_id, start, ids) of all documents in order."""
        for docs, start, counts, window in self.windows():
            ends = np.cumsum(counts)
            for doc_id, a, b in zip(docs, (ends - counts).tolist(), ends.tolist(), strict=True):
                yield doc_id, start + a, window[a:b]

    def windows(self) -> Iterator[tuple[list[int | None], int, np.ndarray, np.ndarray]]:
        """(doc_ids, start, counts, ids) of all documents in order, some documents at a time; the checksum is verified at the end."""
        ends = self.ends.all().astype(np.int64)
        docs = [None] * self.footer["nulls"] + [int(d) + self.footer["base"] for d in self.docs.all().tolist()]
        crc, at, i = 0, 0, 0
        while i < len(ends):
            j = min(i + 4096, max(i + 1, int(np.searchsorted(ends, at + (1 << 21), "right"))))
            data = self.file.read_at(int(ends[j - 1] - at) * self.type.itemsize, len(MAGIC) + at * self.type.itemsize)
            crc = zlib.crc32(data, crc)
            yield docs[i:j], at, np.diff(ends[i:j], prepend=at), np.frombuffer(data, self.type)
            at, i = int(ends[j - 1]), j
        if crc != self.footer["crc"]:
            raise ValueError("the id array fails its checksum")


ENCODED = "shard int, doc_id long, tie long, n long, ids binary"
#: Documents that one shard is meant to hold.
SHARD_ROWS = 1 << 16


class Ranges:
    """Bounds of the shards: the least (id, tie) of each but the first, null ids before all others. One row per shard."""

    def __init__(self, bounds: list[tuple[int | None, int]]):
        self.nulls = [t for d, t in bounds if d is None]
        self.ids, self.ties = (np.array([b[i] for b in bounds if b[0] is not None], np.int64) for i in (0, 1))

    def place(self, ids: pa.Array, ties: np.ndarray) -> np.ndarray:
        from bisect import bisect_right

        missing = ids.is_null().to_numpy(zero_copy_only=False)
        known = ids.fill_null(0).to_numpy()
        low, out = np.searchsorted(self.ids, known, "left"), np.searchsorted(self.ids, known, "right")
        for i in np.flatnonzero((low < out) & ~missing):  # bounds within one repeated id
            out[i] = bisect_right(self.ties, ties[i], lo=low[i], hi=out[i])
        out += len(self.nulls)
        for i in np.flatnonzero(missing):
            out[i] = bisect_right(self.nulls, ties[i])
        return out


def _encode_batches(batches: Iterator[pa.RecordBatch], path: str, end_id: int, ranges: Ranges) -> Iterator[pa.RecordBatch]:
    coder = encoder(path)
    kind = np.dtype("<u2" if coder.width == 2 else "<u4")
    for batch in slices(batches, "text", SLICE_ROWS, SLICE_BYTES):
        flat, counts = coder.encode_flat(batch.column("text"), end_id)
        offsets = np.concatenate([[0], np.cumsum(counts)]) * kind.itemsize
        ids = pa.Array.from_buffers(pa.binary(), len(counts), [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(flat.astype(kind))])
        shard = ranges.place(batch.column("doc_id"), batch.column("tie").to_numpy())
        yield pa.RecordBatch.from_arrays([pa.array(shard, pa.int32()), batch.column("doc_id"), batch.column("tie"), pa.array(counts, pa.int64()), ids], names=["shard", "doc_id", "tie", "n", "ids"])


def _write_batches(batches: Iterator[pa.RecordBatch], folder: str, path: str) -> Iterator[pa.RecordBatch]:
    writer = shard = None
    width = encoder(path).width

    def closed() -> pa.RecordBatch:
        writer.close()
        return pa.RecordBatch.from_pydict({"shard": pa.array([shard], pa.int64()), "n_docs": pa.array([sum(map(len, writer.ends))], pa.int64()), "n_ids": pa.array([writer.total], pa.int64())})

    for batch in batches:
        shards = batch.column("shard").to_numpy()
        cuts = [0, *(np.flatnonzero(np.diff(shards)) + 1), batch.num_rows]
        for a, b in zip(cuts, cuts[1:], strict=False):
            if a == b:
                continue
            if shards[a] != shard:
                if writer is not None:
                    yield closed()
                shard = int(shards[a])
                writer = ShardWriter(folder, f"shard-{shard:06d}.tok", width)
            part = batch.slice(a, b - a)
            writer.add_many(part.column("doc_id").to_pylist(), part.column("n").to_numpy(), b"".join(part.column("ids").to_pylist()))
    if writer is not None:
        yield closed()


def write_shards(docs: DataFrame, folder: str, tokenizer_path: str, end_id: int = END_ID, shards: int | None = None) -> DataFrame:
    """Write all documents in ascending order of id; returns (shard, n_docs, n_ids, first), one row per shard written.

    Shards are ranges of (id, digest of the text), so that rows of one repeated id are dealt to several where they are many.
    Their bounds come from the keys alone; texts are encoded where they are read, and only token ids are shuffled.
    """
    spark = docs.sparkSession
    narrow = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("tie"), F.col("text").cast("string").alias("text"))
    keys = pin(narrow.select("doc_id", "tie"))
    if shards is None:
        shards = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-keys.count() // SHARD_ROWS))
    order = (F.col("doc_id").asc_nulls_first(), F.col("tie"))
    least = keys.repartitionByRange(shards, *order).groupBy(F.spark_partition_id()).agg(F.min(F.struct(F.col("doc_id").isNotNull().alias("known"), "doc_id", "tie")).alias("m"))
    bounds = sorted((r.m.known, r.m.doc_id or 0, r.m.tie) for r in least.collect())
    ranges = Ranges([(d if known else None, tie) for known, d, tie in bounds[1:]])
    count = max(1, len(bounds))
    encoded = narrow.mapInArrow(lambda b: _encode_batches(b, tokenizer_path, end_id, ranges), ENCODED)
    ordered = encoded.repartitionById(count, "shard").sortWithinPartitions("shard", *order, "ids")
    written = pin(ordered.mapInArrow(lambda b: _write_batches(b, folder, tokenizer_path), "shard long, n_docs long, n_ids long"))
    before = Window.orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    return written.withColumn("first", F.coalesce(F.sum("n_ids").over(before), F.lit(0)))


def _read_batches(batches: Iterator[pa.RecordBatch], folder: str) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for shard, first in zip(batch.column("shard").to_pylist(), batch.column("first").to_pylist(), strict=True):
            for docs, start, counts, window in ShardReader(f"{folder}/shard-{shard:06d}.tok").windows():
                ends = np.cumsum(counts)
                data = memoryview(np.ascontiguousarray(window, "<u4")).cast("B")
                crcs = [zlib.crc32(data[4 * a : 4 * b]) for a, b in zip((ends - counts).tolist(), ends.tolist(), strict=True)]
                columns = [pa.array(docs, pa.int64()), pa.array(first + start + ends - counts), pa.array(counts), pa.array(crcs, pa.int64())]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "start", "n_tokens", "ids_crc32"])


def read_shards(written: DataFrame, folder: str) -> DataFrame:
    """Per document, from the files: doc_id, start, n_tokens, ids_crc32. As many tasks as shards."""
    one_each = written.select("shard", "first", F.col("shard").cast("int").alias("task")).repartitionById(max(1, written.count()), "task")
    return one_each.mapInArrow(lambda b: _read_batches(b, folder), "doc_id long, start long, n_tokens long, ids_crc32 long")


def store_tokens(spark: SparkSession, docs: DataFrame, tokenizer_path: str, end_id: int = END_ID) -> DataFrame:
    folder = fresh_dir(spark, "token-shards")
    return read_shards(write_shards(docs, folder, tokenizer_path, end_id), folder)
