"""Benchmark decontamination by greedy string tiling.

Seeds are runs of ``least`` words that a text shares with a benchmark item (a hash join with the items' seeds). For each text
and item that share one, tiles are marked greedily: Karp-Rabin fingerprints of runs of the current length are rolled over the
unmarked words of both, the longest common runs are marked first, and the length falls until ``least``. Tiles never overlap and
may lie in any order, so reordered passages count. An item is found when tiles cover ``percent`` of its words.

The benchmark is read in blocks of at most ``block_words`` words; each block is one pass over the documents with that block
broadcast, so the broadcast has a fixed bound and a benchmark of any size is covered exactly.

Edge cases: null and empty texts hold nothing; an item with fewer than ``least`` words is one tile of all its words; items with
a null id or without words are skipped; repeated rows are each judged; either table may be empty.
"""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sampleforge.llm.common import LOWER, shingle_hashes, small, through, word_hashes

_SPACED = bytes(LOWER[b] if chr(LOWER[b]).isalnum() or b >= 128 else 32 for b in range(256))


@dataclass(frozen=True)
class Tiling:
    least: int = 5  # words of a tile
    percent: int = 50  # of an item's words
    block_words: int = 2_000_000  # benchmark words broadcast at once


def words_of(text: str | None) -> np.ndarray:
    return word_hashes((text or "").encode("utf-8", "surrogatepass").translate(_SPACED).split())


_BASE, _PRIME = 1_000_003, (1 << 61) - 1


def _rolled(words: list[int], marked: list[bool], length: int):
    """(fingerprint, start) of every run of `length` unmarked words, the fingerprint rolled along each unmarked stretch."""
    top, h, run = pow(_BASE, length - 1, _PRIME), 0, 0
    for i, w in enumerate(words):
        if marked[i]:
            h = run = 0
            continue
        if run >= length:
            h = (h - words[i - length] * top) % _PRIME
        h = (h * _BASE + w) % _PRIME
        run += 1
        if run >= length:
            yield h, i - length + 1


def tiles(item: list[int], text: list[int], least: int) -> list[tuple[int, int, int]]:
    """Greedy tiles (item start, text start, words), longest first; ties by place in the item, then in the text."""
    free_item, free_text, out = [False] * len(item), [False] * len(text), []
    length = min(len(item), len(text))
    while length >= min(least, len(item)) and length > 0:
        places = defaultdict(list)
        for h, j in _rolled(text, free_text, length):
            places[h].append(j)
        longest, found = 0, []
        for h, i in _rolled(item, free_item, length):
            for j in places.get(h, ()):
                if item[i : i + length] != text[j : j + length]:
                    continue
                n = length
                while i + n < len(item) and j + n < len(text) and item[i + n] == text[j + n] and not free_item[i + n] and not free_text[j + n]:
                    n += 1
                found.append((n, i, j))
                longest = max(longest, n)
        if not found:
            length = length // 2 if length // 2 > least else least if length > least else 0
            if length == 0:
                break
            continue
        if longest > length:  # halving stepped over the longest run: mark exactly that length first
            length = longest
        for n, i, j in sorted(found, key=lambda x: (-x[0], x[1], x[2])):
            if n == length and not any(free_item[i : i + n]) and not any(free_text[j : j + n]):
                free_item[i : i + n], free_text[j : j + n] = [True] * n, [True] * n
                out.append((i, j, n))
    return out


class Block:
    """Some items, with their seeds."""

    def __init__(self, items: list[tuple[int, str]], how: Tiling):
        self.how = how
        self.words = {}
        seeds = []
        for k, (name, text) in enumerate(items):
            own = words_of(text)
            if len(own):
                self.words[k] = (name, own.tolist())
                seeds += [(int(s), k) for s in set(shingle_hashes(own, how.least).tolist())]
        seeds.sort()
        self.keys = np.array([s for s, _ in seeds], np.uint64)
        self.owner = np.array([k for _, k in seeds], np.int64)
        self.short = sorted({len(w) for _, w in self.words.values() if len(w) < how.least})

    def find(self, text: str | None) -> list[tuple[int, int, int, int]]:
        """(item, words covered, words, tiles) of the items that the text covers far enough."""
        words = words_of(text)
        if not len(words) or not len(self.keys):
            return []
        shared: dict[int, list[np.ndarray]] = defaultdict(list)
        for width in [self.how.least, *self.short]:
            if width > len(words):
                continue
            runs = shingle_hashes(words, width)
            at = np.searchsorted(self.keys, runs)
            near = np.flatnonzero(self.keys[np.minimum(at, len(self.keys) - 1)] == runs)
            for i in near.tolist():
                k = int(at[i])
                while k < len(self.keys) and self.keys[k] == runs[i]:
                    shared[int(self.owner[k])].append(np.arange(i, i + width))
                    k += 1
        out = []
        for k, places in sorted(shared.items()):
            name, item = self.words[k]
            # Only words inside shared seeds can lie in a tile; a cut between separate stretches keeps runs apart.
            held = np.unique(np.concatenate(places))
            text_words, last = [], None
            for i in held.tolist():
                if last is not None and i != last + 1:
                    text_words.append(-len(text_words) - 1)
                text_words.append(int(words[i]))
                last = i
            own = tiles(item, text_words, self.how.least)
            covered = sum(n for _, _, n in own)
            if 100 * covered >= self.how.percent * len(item):
                out.append((name, covered, len(item), len(own)))
        return out


def contaminated(docs: DataFrame, benchmark: DataFrame, how: Tiling = Tiling()) -> DataFrame:  # noqa: B008
    """(doc_id, item_id, covered_words, item_words, n_tiles): a row for each benchmark item that a text of docs covers."""
    schema = "doc_id long, item_id long, covered_words long, item_words long, n_tiles long"
    names = ["doc_id", "item_id", "covered_words", "item_words", "n_tiles"]
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("string"))

    def passing(items):
        def run(batches):
            block = Block(items, how)
            for batch in small(batches):
                out: list[list] = [[], [], [], [], []]
                for doc, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    for found in block.find(text):
                        for column, x in zip(out, (doc, *found), strict=True):
                            column.append(x)
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], names)

        return through(rows, run, schema)

    out = None
    for items in _blocks(benchmark, how):
        found = passing(items)
        out = found if out is None else out.unionByName(found)
    return out


def _blocks(benchmark: DataFrame, how: Tiling):
    """Lists of (item_id, text) of bounded size; one empty list where there is no item."""
    block, size, any_block = [], 0, False
    items = benchmark.select(F.col("item_id").cast("long"), F.col("text").cast("string")).where("item_id is not null and text is not null")
    for item_id, text in items.orderBy("item_id", "text").toLocalIterator():
        n = text.count(" ") + 1
        if block and size + n > how.block_words:
            yield block
            block, size, any_block = [], 0, True
        block.append((item_id, text))
        size += n
    if block or not any_block:
        yield block


def uncontaminated(docs: DataFrame, benchmark: DataFrame, how: Tiling = Tiling()) -> DataFrame:  # noqa: B008
    """The rows of docs, with all columns, whose text covers no benchmark item."""
    out, name = docs, "__text"
    while name in docs.columns:
        name += "_"
    for items in _blocks(benchmark, how):

        def run(batches, items=items):
            block = Block(items, how)
            for batch in small(batches):
                clean = [not block.find(t) for t in batch.column(batch.num_columns - 1).to_pylist()]
                yield batch.filter(pa.array(clean, pa.bool_())).select(list(range(batch.num_columns - 1)))

        out = through(out.select("*", F.col("text").cast("string").alias(name)), run, docs.schema)
    return out
