"""Benchmark decontamination: size-partitioned MinHash containment search, verified exactly.

The short side is indexed, the long side is probed. Items fall into partitions by size (shingles), each
twice as wide as the one before. Every partition has sketches of its own: the k least min-hash values of each item, with
k = floor((1 - threshold) * upper) + 1 from its upper size. A document that holds
`threshold` of an item's shingles misses at most k - 1 of them, so at least one sketch value is among its own, and no
leak is lost however long the document. A document probes the partitions that it can hold an item of, those whose lower size times `threshold` is not above
its own size, and each with the values that can be in a sketch there: below the partition's greatest one.
An item that was hit is verified by counting all of its shingles in the document.

Shingles are runs of five words; words are lower-cased in all alphabets and separated by white space and ASCII signs, so
that a passage in capitals or with other marks is found. An item of fewer words is one run of all its words and is looked for as such, in a partition of such items.

The item index goes to the executors in blocks of at most MAX_INDEX_BYTES of item text; a larger benchmark is searched block by block, each
over all documents. `leaks` is one plan over all blocks, whose indexes the driver holds together; `clean` adds a step for each.

Defined cases: null or empty texts on either side match nothing; repeated rows give repeated pairs; items equal in text are all
reported; a null doc_id is reported as such; empty tables give no rows; other columns are dropped in `leaks` and kept in `clean`.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from typing import NamedTuple

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import tidied
from .shingles import WIDTH, run_hashes, text_words

THRESHOLD = 0.8
MAX_INDEX_BYTES = 32 << 20
LEAK_SCHEMA = "doc_id long, item_id long, n_item long, n_common long, containment double"


class _Partition(NamedTuple):
    """Items of one run length and one range of sizes: the least size, sketch values in ascending order and the item of each."""

    least: int
    values: np.ndarray
    owners: np.ndarray


class ItemIndex:
    """Partitions and full shingle sets of a block of items."""

    def __init__(self, ids: list[int], texts: list[str], threshold: float = THRESHOLD) -> None:
        self.ids, self.threshold = ids, threshold
        self.sets: list[np.ndarray] = [np.empty(0, np.uint64)] * len(ids)
        partitions: dict[int, dict[int, list[int]]] = defaultdict(lambda: defaultdict(list))
        for i, words in text_words(pa.array(texts, pa.large_string()), loosely=True):
            if len(words):
                width = min(WIDTH, len(words))
                self.sets[i] = np.unique(run_hashes(words, width))  # ascending: the least are the min-hash sample without replacement
                partitions[width][(len(self.sets[i]) - 1).bit_length()].append(i)
        self.partitions = {width: [self._partition(1 << level, items) for level, items in sorted(levels.items())] for width, levels in sorted(partitions.items())}

    def _partition(self, upper: int, items: list[int]) -> _Partition:
        k = int((1 - self.threshold) * upper + 1e-9) + 1
        values = np.concatenate([self.sets[i][:k] for i in items])
        owners = np.repeat(items, [len(self.sets[i][:k]) for i in items])
        order = np.argsort(values, kind="stable")
        return _Partition(upper // 2 + 1, values[order], owners[order])

    def search(self, words: np.ndarray) -> Iterator[tuple[int, int, int]]:
        """(item number, its shingles, those in the document) of every item contained in the words."""
        for width, partitions in self.partitions.items():
            runs = run_hashes(words, width)
            if not len(runs):
                continue
            # Only values up to the greatest sketch value of the width can hit; they alone are sorted for the probes.
            top = max(p.values[-1] for p in partitions)
            low = np.unique(runs[runs <= top])
            whole = None
            for partition in partitions:
                if len(runs) < self.threshold * partition.least - 1e-9:
                    break  # this partition and those after it hold larger items than the document can
                at = np.searchsorted(partition.values, low)
                at[at == len(partition.values)] = 0
                hit = low[partition.values[at] == low]
                if not len(hit):
                    continue
                if whole is None:
                    whole = np.unique(runs)
                first, last = np.searchsorted(partition.values, hit, "left"), np.searchsorted(partition.values, hit, "right")
                for i in sorted({int(o) for a, b in zip(first, last, strict=True) for o in partition.owners[a:b]}):
                    own = self.sets[i]
                    at = np.searchsorted(whole, own)
                    at[at == len(whole)] = 0
                    common = int((whole[at] == own).sum())
                    if common * 1000 >= round(self.threshold * 1000) * len(own):
                        yield i, len(own), common


def _blocks(benchmark: DataFrame, limit: int) -> Iterator[tuple[list[int], list[str]]]:
    """Items in blocks of bounded size; the driver holds one block at a time."""
    ids: list[int] = []
    texts: list[str] = []
    size = 0
    for row in benchmark.select("item_id", "text").filter(F.col("text").isNotNull()).orderBy("item_id", "text").toLocalIterator():
        ids.append(row["item_id"])
        texts.append(row["text"])
        size += len(row["text"].encode("utf-8", "surrogatepass"))
        if size >= limit:
            yield ids, texts
            ids, texts, size = [], [], 0
    if ids:
        yield ids, texts


def leaks(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, max_index_bytes: int = MAX_INDEX_BYTES) -> DataFrame:
    """One row per (document, item contained in it): doc_id, item_id, n_item, n_common, containment. No shuffle."""
    found = []
    for ids, texts in _blocks(benchmark, max_index_bytes):
        index = docs.sparkSession.sparkContext.broadcast(ItemIndex(ids, texts, threshold))

        def probe(batches: Iterator[pa.RecordBatch], index=index) -> Iterator[pa.RecordBatch]:
            items = index.value
            for batch in batches:
                out = [[], [], [], []]
                numbers = batch.column(0).to_pylist()
                for d, words in text_words(batch.column(1), loosely=True):
                    if len(words):
                        for i, n, common in items.search(words):
                            for column, value in zip(out, (numbers[d], items.ids[i], n, common), strict=True):
                                column.append(value)
                yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in out), pa.array([c / n for c, n in zip(out[3], out[2], strict=True)], pa.float64())], ["doc_id", "item_id", "n_item", "n_common", "containment"])

        found.append(docs.select("doc_id", "text").mapInArrow(tidied(probe), LEAK_SCHEMA))
    if not found:
        return docs.sparkSession.createDataFrame([], LEAK_SCHEMA)
    result = found[0]
    for more in found[1:]:
        result = result.unionAll(more)
    return result


def clean(docs: DataFrame, benchmark: DataFrame, threshold: float = THRESHOLD, max_index_bytes: int = MAX_INDEX_BYTES) -> DataFrame:
    """The documents that hold no item, with all their columns, in one pass and without a join.

    Each block of items filters what the blocks before it left.
    """
    schema, names = docs.schema, docs.columns
    at = names.index("text")
    for ids, texts in _blocks(benchmark, max_index_bytes):
        index = docs.sparkSession.sparkContext.broadcast(ItemIndex(ids, texts, threshold))

        def keep(batches: Iterator[pa.RecordBatch], index=index) -> Iterator[pa.RecordBatch]:
            items = index.value
            for batch in batches:
                kept = np.ones(batch.num_rows, bool)
                for d, words in text_words(batch.column(at), loosely=True):
                    kept[d] = not len(words) or next(items.search(words), None) is None
                yield batch.filter(pa.array(kept))

        docs = docs.mapInArrow(tidied(keep), schema)
    return docs
