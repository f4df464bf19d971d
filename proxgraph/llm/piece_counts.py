"""Token counts by a linear longest-match automaton.

The vocabulary is a trie over bytes in which the end of a word is one more symbol. Every state has a failure link: the
state reached after the longest pieces of what has been read are taken off the front, together with how many
pieces that takes off. A word is read once from left to right; its count is the sum of the counts on the links taken,
and no piece is ever built.

Words are runs of letters or of single digits or of other signs, as the tokenizer file splits them. A word that no
sequence of pieces spells counts as one unknown piece.

Edge cases: null and empty texts have no words and count 0; very long words are read in linear time; repeated rows
give equal rows; null ids pass through; an empty table gives no rows; other columns, whatever their names, are not read.
"""

from __future__ import annotations

import json
import unicodedata
from collections import deque
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from proxgraph.llm.shared import slices, texts_of, worker_cache

#: How the tokenizer file splits text; a fixed pattern of that file.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
WORD_END = "</w>"
CACHE_WORDS = 400_000


def byte_signs() -> dict[str, int]:
    """The sign that byte-level vocabularies use for each byte: printable bytes as themselves, others from 256 on."""
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    out = {chr(b): b for b in printable}
    spare = 256
    for b in range(256):
        if b not in printable:
            out[chr(spare)] = b
            spare += 1
    return out


class LongestMatch:
    """Greedy longest-match counts over a set of pieces, each a sequence of symbols; 256 stands for the end of a word."""

    END = 256

    def __init__(self, pieces: list[tuple[int, ...]]):
        self.step: list[dict[int, int]] = [{}]
        final = [False]
        for piece in pieces:
            state = 0
            for symbol in piece:
                after = self.step[state].get(symbol)
                if after is None:
                    after = self.step[state][symbol] = len(self.step)
                    self.step.append({})
                    final.append(False)
                state = after
            final[state] = True
        final[0] = False
        # Breadth first: a state that is a piece fails to the root by one pop; another follows its parent's link until
        # its symbol can be read there, and pops what those links pop. -1: no way on.
        self.fail, self.pops = [-1] * len(self.step), [0] * len(self.step)
        queue = deque([0])
        while queue:
            parent = queue.popleft()
            for symbol, state in self.step[parent].items():
                if final[state]:
                    self.fail[state], self.pops[state] = 0, 0 if parent == 0 and symbol == self.END else 1
                else:
                    at, popped = self.fail[parent], self.pops[parent]
                    while at != -1 and symbol not in self.step[at]:
                        popped += self.pops[at]
                        at = self.fail[at]
                    if at != -1:
                        self.fail[state], self.pops[state] = self.step[at][symbol], popped
                queue.append(state)

    def count(self, symbols) -> int:
        """Number of pieces; -1 if the symbols cannot be spelled."""
        step, fail, pops = self.step, self.fail, self.pops
        state = total = 0
        for symbol in symbols:
            while (after := step[state].get(symbol)) is None:
                total += pops[state]
                state = fail[state]
                if state == -1:
                    return -1
            state = after
        while state:
            total += pops[state]
            state = fail[state]
            if state == -1:
                return -1
        return total


def automaton(path: str) -> LongestMatch:
    """From a tokenizer file with byte-level pieces, some of which end a word."""
    cache = worker_cache()
    if ("automaton", path) not in cache:
        with open(path, encoding="utf-8") as f:
            vocabulary = json.load(f)["model"]["vocab"]
        signs, pieces = byte_signs(), []
        for piece in vocabulary:
            ends = piece.endswith(WORD_END) and piece != WORD_END
            body = piece.removesuffix(WORD_END) if ends else piece
            if all(c in signs for c in body):
                pieces.append((*(signs[c] for c in body), LongestMatch.END) if ends else tuple(signs[c] for c in body))
        # A last piece that no word-ending form of the vocabulary matches is followed by the bare end, which is free.
        cache["automaton", path] = LongestMatch([*pieces, (LongestMatch.END,)])
    return cache["automaton", path]


#: Bits of one number in a word's packed counts: words, tokens and unknown words of a white-space separated chunk.
FIELD = 40


def _chunk_counts(chunk: str, machine: LongestMatch, words) -> int:
    n = tokens = unknown = 0
    for word in words.findall(unicodedata.normalize("NFC", chunk).lower()):
        count = machine.count([*word.encode("utf-8", "surrogatepass"), LongestMatch.END])
        n += 1
        tokens += max(count, 1)
        unknown += count < 0
    return n | tokens << FIELD | unknown << 2 * FIELD


def _count_batches(batches: Iterator[pa.RecordBatch], path: str) -> Iterator[pa.RecordBatch]:
    machine, words, mask = automaton(path), regex.compile(SPLIT), (1 << FIELD) - 1
    known = worker_cache().setdefault(("piece-counts", path), {})
    for batch in slices(batches, "text"):
        rows = [[], [], []]
        for text in texts_of(batch.column("text")):
            chunks = text.split()  # no piece crosses white space
            counts = list(map(known.get, chunks))
            if None in counts:
                if len(known) > CACHE_WORDS:
                    known.clear()
                for i, c in enumerate(counts):
                    if c is None:
                        counts[i] = known[chunks[i]] = _chunk_counts(chunks[i], machine, words)
            total = sum(counts)
            for row, value in zip(rows, (total & mask, total >> FIELD & mask, total >> 2 * FIELD), strict=True):
                row.append(value)
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(r, pa.int64()) for r in rows)], names=["doc_id", "n_words", "n_tokens", "n_unknown"])


def count_tokens(docs: DataFrame, tokenizer_path: str) -> DataFrame:
    """Per row: doc_id, n_words, n_tokens (unknown words count one), n_unknown."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(lambda b: _count_batches(b, tokenizer_path), "doc_id long, n_words long, n_tokens long, n_unknown long")
