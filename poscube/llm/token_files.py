"""Token ids of documents in range-coded files.

Documents are tokenized where they are read, and each task counts its ids on the way; the counts give one frequency table. The ids, not the texts, are then
range-partitioned by doc_id, and each partition is cut into blocks of whole
documents (BLOCK_IDS ids or a little more; a longer document is one block) that are encoded by `rans`. A dataset is
`<path>/table` (one row: the frequency table) and `<path>/blocks/part=<k>`: rows (start, n_ids, block), where start counts the
ids of the partition before the block. Parts ascend by doc_id, blocks by start. The container is Parquet, so Spark's committer
makes the write survive lost tasks and any store that Spark writes will do; each block is complete in itself and decoded without the others.

A byte-level vocabulary is applied to segments, which such a tokenizer never joins: parts between single spaces and line breaks, and the signs behind their
words. Segments met before come from a bounded memory of each worker, others go through the tokenizers library in bulk. Texts with other white space next to these, or with
the string of a special token, and all texts of other kinds of tokenizers, go through the library as a whole.

Defined cases: null text is empty and encodes to the end id alone; rows of one doc_id follow in order of the checksum of their ids; a null doc_id comes
last; an empty table gives an empty dataset that reads back without rows; other columns are dropped.
"""

from __future__ import annotations

import json
import string
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import rans
from .common import checkpoint_dir, small_batches, text_or_empty, tidied, trim_memory
from .shingles import stretches

BLOCK_IDS, BLOCKS_AT_ONCE = 1 << 14, 64
#: Segments that a worker remembers, and bytes of text that are encoded together.
REMEMBERED, AT_ONCE = 1_000_000, 1 << 19
#: Segments that the library encodes as one text.
TOGETHER = 200
#: Signs behind a word that are encoded apart from it, at most.
SIGN_RUN = 16
#: ASCII signs, and the end of the alphabets (Latin to Cyrillic) in which all Unicode versions agree on the letters.
SIGNS, _LETTERS_END = string.punctuation, "\u0530"
END_ID = 0


def tokenizer_json(path: str | None = None) -> str:
    """The tokenizer file as text, read on the driver; by default the public byte-level vocabulary."""
    if path is None:
        from poscube import _tokenizer_assets

        path = _tokenizer_assets.path("byte_bpe_50k.json")
    with open(path, encoding="utf-8") as f:
        return f.read()


class Encoder:
    """Ids of texts by one tokenizer, each text followed by the end id.

    Texts are cut into segments that the tokenizer encodes by themselves. Segments of up to 8 * WORDS bytes are remembered in an open-addressing table of
    arrays (their bytes, their ids), so that looking up a batch takes a few array operations; what is not in the table is encoded by the library.
    """

    WORDS = 3

    def __init__(self, definition: str, remembered: int = REMEMBERED) -> None:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_str(definition)
        spec = json.loads(definition)
        self.size = self.tokenizer.get_vocab_size()
        self.type = np.dtype("<u2" if self.size <= 1 << 16 else "<u4")
        before = spec.get("pre_tokenizer") or {}
        self.by_segments = spec.get("normalizer") is None and before.get("type") == "ByteLevel" and before.get("use_regex", True) and not before.get("add_prefix_space") and spec["model"].get("type") == "BPE" and not spec["model"].get("dropout")
        self.special = [t["content"].encode("utf-8") for t in spec.get("added_tokens", [])]
        self.bytes_of = np.zeros(self.size, np.int64)
        for token, i in self.tokenizer.get_vocab().items():
            self.bytes_of[i] = len(token)  # one character stands for one byte
        # Entry 0 is the end id; entries from `kept` on belong to one batch only.
        self.remembered, self.kept, self.entries = remembered, 1, 1
        self.keys = np.zeros((1024, self.WORDS), np.uint64)
        self.marks = np.zeros(1024, np.int16)
        self.first = np.zeros(1024, np.int32)
        self.count = np.ones(1024, np.int32)
        self.pool = np.zeros(4096, self.type)
        self.pool[0], self.used, self.kept_ids = END_ID, 1, 1
        self.slots = np.zeros(4096, np.int32)  # 0: free
        trim_memory()  # what the definition took while it was read

    def _library(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, self.type) for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)] if texts else []

    def _together(self, segments: list[str], sizes: np.ndarray, lead: str) -> tuple[np.ndarray, np.ndarray]:
        """Ids of segments of known sizes in bytes, each with `lead` before it, and their numbers: many are encoded as one text and told apart by their bytes."""
        groups = [(i, min(i + TOGETHER, len(segments))) for i in range(0, len(segments), TOGETHER)]
        counts, flat = np.zeros(len(segments), np.int64), []
        for (i, j), ids in zip(groups, self._library([lead + lead.join(segments[i:j]) for i, j in groups]), strict=True):
            ends = np.cumsum(sizes[i:j] + len(lead))
            reach = np.cumsum(self.bytes_of[ids])
            cuts = np.searchsorted(reach, ends) + 1
            if cuts[-1] != len(reach) or not (reach[cuts - 1] == ends).all():
                apart = self._library([lead + c for c in segments[i:j]])
                counts[i:j] = [len(x) for x in apart]
                flat += apart
            else:
                counts[i:j] = np.diff(cuts, prepend=0)
                flat.append(ids)
        return counts, np.concatenate(flat) if flat else self.pool[:0]

    def _learn(self, data: np.ndarray, begins: np.ndarray, stops: np.ndarray, bare: np.ndarray) -> int:
        """Adds segments, bare ones as they are and others with a space before them; the number of the first entry. A count of -1 marks those that touch further white space."""
        texts = _texts(data, begins, stops)
        broken = data[begins] == 10
        inner = begins + broken
        touching = np.zeros(len(texts), bool)
        for i in np.flatnonzero((data[np.minimum(inner, stops - 1)] >= 128) | (data[stops - 1] >= 128)).tolist():
            own = texts[i][1:] if broken[i] else texts[i]
            touching[i] = own[0].isspace() or own[-1].isspace()
        touching |= inner == stops
        entry = self._room(len(texts))
        self.count[entry : entry + len(texts)] = -1
        for kind, lead in ((~bare, " "), (bare & broken, ""), (bare & ~broken, None)):
            where = np.flatnonzero(kind & ~touching)
            segments = [texts[i] for i in where]
            if lead is None:
                apart = self._library(segments)
                counts, flat = np.array([len(x) for x in apart], np.int64), np.concatenate(apart) if apart else self.pool[:0]
            else:
                counts, flat = self._together(segments, (stops - begins)[where], lead)
            self._fill(entry + where, counts, flat)
        return entry

    def _room(self, n: int) -> int:
        """Makes room for n entries; the number of the first one."""
        while self.entries + n > len(self.first):
            self.keys, self.marks, self.first, self.count = (np.concatenate([a, np.zeros_like(a)]) for a in (self.keys, self.marks, self.first, self.count))
        self.entries += n
        return self.entries - n

    def _fill(self, entries: np.ndarray, counts: np.ndarray, flat: np.ndarray) -> None:
        """Gives entries their ids, which stand in `flat` one after the other."""
        if self.used + len(flat) > len(self.pool):
            self.pool = np.concatenate([self.pool[: self.used], np.zeros(self.used // 4 + 2 * len(flat), self.type)])
        self.pool[self.used : self.used + len(flat)] = flat
        self.first[entries] = self.used + np.cumsum(counts) - counts
        self.count[entries] = counts
        self.used += len(flat)

    def _probe(self, hashes: np.ndarray, keys: list[np.ndarray], marks: np.ndarray) -> np.ndarray:
        """The entry of each segment; 0 for those that are not in the table."""
        mask = np.uint64(len(self.slots) - 1)
        found = np.zeros(len(hashes), np.int64)
        open_ = None
        place = hashes & mask
        while len(place):
            entry = self.slots[place]
            same = self.marks[entry] == marks
            for k, key in enumerate(keys):
                same &= self.keys[entry, k] == key
            same &= entry > 0
            if open_ is None:
                found[same] = entry[same]
            else:
                found[open_[same]] = entry[same]
            go = np.flatnonzero(~same & (entry > 0))
            open_ = go if open_ is None else open_[go]
            place = (place[go] + np.uint64(1)) & mask
            keys, marks = [key[go] for key in keys], marks[go]
        return found

    def _remember(self, first: int, hashes: np.ndarray) -> None:
        """Puts the entries from `first` on, which stand last, into the table."""
        if 2 * self.entries > len(self.slots):
            grown = 1 << int(2 * self.entries).bit_length()
            numbers = np.flatnonzero(self.slots)
            entries = self.slots[numbers]
            self.slots = np.zeros(grown, np.int32)
            self._place(entries, _hashed([self.keys[entries, k] for k in range(self.WORDS)], self.marks[entries]))
        self._place(np.arange(first, first + len(hashes), dtype=np.int32), hashes)
        self.kept, self.kept_ids = self.entries, self.used

    def _place(self, entries: np.ndarray, hashes: np.ndarray) -> None:
        mask = np.uint64(len(self.slots) - 1)
        place = (hashes & mask).astype(np.int64)
        while len(entries):
            free = self.slots[place] == 0
            self.slots[place[free]] = entries[free]  # of several for one slot the last one stays
            left = self.slots[place] != entries
            entries, place = entries[left], (place[left] + 1) & int(mask)

    def encode(self, column: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(number of the first text, ids of each text, all these ids) of some texts at a time."""
        for first, data, starts, ends in stretches(column, AT_ONCE):
            yield first, *self._encode(data, starts, ends)

    def _encode(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        odd = self._odd(data, starts, ends)
        begins, stops, of, bare = _segments(data, starts, ends)
        plain = ~odd[of]
        begins, stops, of, bare = begins[plain], stops[plain], of[plain], bare[plain]
        entries = self._entries(data, begins, stops, bare)
        touching = of[self.count[entries] < 0]
        if len(touching):
            odd[touching] = True
            plain = ~odd[of]
            of, entries = of[plain], entries[plain]
        # Behind the segments of a text, or the one entry of an odd text, comes the end id.
        odd &= ends > starts
        whole = np.flatnonzero(odd)
        extra = self._room(len(whole))
        apart = self._library([data[starts[i] : ends[i]].tobytes().decode("utf-8", "replace") for i in whole])
        self._fill(np.arange(extra, extra + len(whole)), np.array([len(x) for x in apart], np.int64), np.concatenate(apart) if apart else self.pool[:0])
        per_text = np.bincount(of, minlength=len(starts)) + odd
        last = np.cumsum(per_text + 1) - 1
        flow = np.zeros(int(last[-1]) + 1 if len(last) else 0, np.int64)
        flow[last[whole] - 1] = np.arange(extra, extra + len(whole))
        flow[np.arange(len(of)) + of + np.cumsum(odd)[of]] = entries
        counts = self.count[flow].astype(np.int64)
        upto = np.cumsum(counts)
        ids = self.pool[np.repeat(self.first[flow] - (upto - counts), counts) + np.arange(upto[-1] if len(upto) else 0)]
        sizes = np.diff(upto[last], prepend=0)
        self.entries, self.used = self.kept, self.kept_ids
        return sizes, ids

    def _odd(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """The texts that the library has to take whole: with white space side by side, of unusual kinds or at the ends, or with special tokens."""
        odd = np.zeros(len(starts), bool)
        if not self.by_segments:
            return ~odd
        filled = np.flatnonzero(ends > starts)
        if not len(filled):
            return odd
        kind = _SPACES[data]
        marked = kind == 2
        marked[:-1] |= (kind[:-1] > 0) & (kind[1:] > 0)
        marked[ends[filled] - 1] = kind[ends[filled] - 1] > 0
        marked[starts[filled]] |= data[starts[filled]] == 32
        odd[filled[np.searchsorted(starts[filled], np.flatnonzero(marked), side="right") - 1]] = True
        blob = data.tobytes()
        for token in self.special:
            at = blob.find(token)
            while at >= 0:
                odd[filled[np.searchsorted(starts[filled], at, side="right") - 1]] = True
                at = blob.find(token, at + 1)
        return odd

    def _entries(self, data: np.ndarray, begins: np.ndarray, stops: np.ndarray, bare: np.ndarray) -> np.ndarray:
        """The entry of each segment; new ones are learned."""
        sizes = stops - begins
        padded = np.concatenate([data, np.zeros(8 * self.WORDS, np.uint8)])
        eights = np.ndarray((len(padded) - 7,), "<u8", padded, strides=(1,))
        keys = [eights[begins + 8 * k] & _BELOW[(sizes - 8 * k).clip(0, 8)] for k in range(self.WORDS)]
        marks = (2 * sizes.clip(0, 8 * self.WORDS + 1) + bare).astype(np.int16)
        hashes = _hashed(keys, marks)
        short = sizes <= 8 * self.WORDS
        entries = np.zeros(len(begins), np.int64)
        near = np.flatnonzero(short)
        entries[near] = self._probe(hashes[near], [k[near] for k in keys], marks[near])
        missing = np.flatnonzero(short & (entries == 0))
        if len(missing):
            _, which, slot = np.unique(hashes[missing], return_index=True, return_inverse=True)
            new = missing[which]
            first = self._learn(data, begins[new], stops[new], bare[new])
            if self.kept + len(new) <= self.remembered:
                for k, key in enumerate(keys):
                    self.keys[first : self.entries, k] = key[new]
                self.marks[first : self.entries] = marks[new]
                self._remember(first, hashes[new])
            entries[missing] = first + slot
            same = marks[missing] == marks[new][slot]
            for key in keys:
                same &= key[missing] == key[new][slot]
            short[missing[~same]] = False  # different segments of one hash
        far = np.flatnonzero(~short)
        if len(far):
            number: dict[tuple[bytes, bool], int] = {}
            blob = data.tobytes()
            slots = np.array([number.setdefault((blob[i:j], alone), len(number)) for i, j, alone in zip(begins[far].tolist(), stops[far].tolist(), bare[far].tolist(), strict=True)])
            _, which = np.unique(slots, return_index=True)
            entries[far] = self._learn(data, begins[far[which]], stops[far[which]], bare[far[which]]) + slots
        return entries


_BELOW = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
#: 1 for space and line break, 2 for other white space.
_SPACES = np.zeros(256, np.uint8)
_SPACES[[9, 11, 12, 13, 28, 29, 30, 31]] = 2
_SPACES[[10, 32]] = 1
_IS_SIGN = np.zeros(256, bool)
_IS_SIGN[[ord(c) for c in SIGNS]] = True
_IS_LETTER = np.array([chr(i).isalpha() for i in range(ord(_LETTERS_END))])


def _hashed(keys: list[np.ndarray], marks: np.ndarray) -> np.ndarray:
    h = marks.astype(np.uint64)
    for key in reversed(keys):
        h = (h ^ key) * np.uint64(0x9E3779B97F4A7C15)
        h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    return h ^ h >> np.uint64(29)


def _texts(data: np.ndarray, begins: np.ndarray, stops: np.ndarray) -> list[str]:
    blob = data.tobytes()
    return [blob[i:j].decode("utf-8", "replace") for i, j in zip(begins.tolist(), stops.tolist(), strict=True)]


def _segments(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Begin, end, text number and bareness (no space belongs before it) of all segments.

    Segments begin at a text's start, after a space, at a line break, and at ASCII signs that stand between a letter and the end of such a part.
    """
    filled = np.flatnonzero(ends > starts)
    head = np.zeros(len(data) + 1, bool)
    space = data == 32
    head[1:] = space
    head[:-1] |= data == 10
    head[starts[filled]] = True
    head[-1] = False
    begins = np.flatnonzero(head)
    of = filled[np.searchsorted(starts[filled], begins, side="right") - 1] if len(begins) else np.zeros(0, np.int64)
    stops = np.append(begins[1:], len(data))
    stops = np.minimum(stops, ends[of]) if len(begins) else stops[:0]
    stops = stops - ((stops < ends[of]) & space[np.minimum(stops, len(data)) - 1]) if len(begins) else stops
    bare = (begins == starts[of]) | (data[begins] == 10) if len(begins) else np.zeros(0, bool)
    # Signs behind a letter: at most SIGN_RUN of them, longer runs stay with their word.
    where = np.flatnonzero((stops - begins > 1) & _IS_SIGN[data[stops - 1]]) if len(begins) else np.zeros(0, np.int64)
    tail = stops[where] - 1
    going = np.arange(len(where))
    for _ in range(SIGN_RUN):
        going = going[(tail[going] - 1 > begins[where[going]]) & _IS_SIGN[data[tail[going] - 1]]]
        tail[going] -= 1
    before, lead = data[tail - 1].astype(np.int64), data[np.maximum(tail - 2, 0)].astype(np.int64)
    two = (before >= 128) & (before < 192) & (lead >= 0xC2) & (lead < 0xD5) & (tail - 2 >= begins[where])
    letter = np.where(before < 128, before, np.where(two, (lead & 31) << 6 | before & 63, 0))
    split = _IS_LETTER[np.minimum(letter, len(_IS_LETTER) - 1)] & (letter < len(_IS_LETTER))
    where, tail = where[split], tail[split]
    if not len(where):
        return begins, stops, of, bare
    tails_end = stops[where]
    stops = stops.copy()
    stops[where] = tail
    order = np.insert(np.arange(len(begins)), where + 1, np.arange(len(begins), len(begins) + len(where)))
    return np.append(begins, tail)[order], np.append(stops, tails_end)[order], np.append(of, of[where])[order], np.append(bare, np.ones(len(where), bool))[order]


_encoders: dict[int, Encoder] = {}


def _encoder(definition: str) -> Encoder:
    """One encoder for each tokenizer in a worker's life."""
    key = zlib.crc32(definition.encode("utf-8"))
    if key not in _encoders:
        _encoders[key] = Encoder(definition)
    return _encoders[key]


_TOKENS = "doc_id long, row long, tie long, ids binary, counts binary"


def _tokenized(docs: DataFrame, definition: str) -> DataFrame:
    """A row for each document, in no order, and for each task one row more with the numbers of occurrences of its ids."""
    shared = docs.sparkSession.sparkContext.broadcast(definition)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        context = TaskContext.get()
        row = (context.partitionId() if context else 0) << 40
        encoder = _encoder(shared.value)
        width = encoder.type.itemsize
        total = np.zeros(encoder.size, np.int64)
        for batch in batches:
            numbers = batch.column(0).cast(pa.int64())
            for first, sizes, ids in encoder.encode(batch.column(1)):
                total += np.bincount(ids, minlength=encoder.size)
                n, offsets = len(sizes), np.concatenate([[0], np.cumsum(sizes * width)])
                held = memoryview(ids.tobytes())
                ties = [zlib.crc32(held[i:j]) for i, j in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)]
                column = pa.Array.from_buffers(pa.binary(), n, [None, pa.py_buffer(offsets.astype(np.int32)), pa.py_buffer(held)])
                yield pa.RecordBatch.from_arrays([numbers.slice(first, n), pa.array(np.arange(row, row + n)), pa.array(ties, pa.int64()), column, pa.nulls(n, pa.binary())], ["doc_id", "row", "tie", "ids", "counts"])
                row += n
        seen = np.flatnonzero(total)
        found = np.stack([seen, total[seen]]).astype("<i8").tobytes()
        yield pa.RecordBatch.from_arrays([*(pa.nulls(1, pa.int64()) for _ in range(3)), pa.nulls(1, pa.binary()), pa.array([found], pa.binary())], ["doc_id", "row", "tie", "ids", "counts"])

    return docs.select("doc_id", text_or_empty().alias("text")).mapInArrow(tidied(each), _TOKENS)


def _counts(tokens: DataFrame, size: int) -> np.ndarray:
    """Occurrences of all ids, from one column of few rows; at most one row for each id and task is shuffled."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(size, np.int64)
        for batch in batches:
            for value in batch.column(0).to_pylist():
                seen, n = np.frombuffer(value, "<i8").reshape(2, -1)
                total[seen] += n
        seen = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(seen), pa.array(total[seen])], ["id", "n"])

    counts = np.zeros(size, np.int64)
    for row in tokens.select("counts").filter("counts is not null").mapInArrow(each, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).collect():
        counts[row["id"]] = row["n"]
    return counts


def _encoded(tokens: DataFrame, table: rans.Table, kind: np.dtype) -> DataFrame:
    """Blocks of the documents, which are range-partitioned by doc_id, checksum and row, so that even rows of one doc_id are spread."""
    spark = tokens.sparkSession
    shared = spark.sparkContext.broadcast(table)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        _encoders.clear()  # the worker may have tokenized before
        context = TaskContext.get()
        part, start = context.partitionId() if context else 0, 0
        waiting: list[tuple[int, int, tuple]] = []
        doc_ids, pieces, size = [], [], 0

        def close() -> None:
            nonlocal doc_ids, pieces, size, start
            if doc_ids:
                waiting.append((start, size, (doc_ids, np.array([len(p) for p in pieces]), np.concatenate(pieces))))
            start += size
            doc_ids, pieces, size = [], [], 0

        def flush() -> pa.RecordBatch:
            blocks = rans.encode(shared.value, [w[2] for w in waiting])
            batch = pa.RecordBatch.from_arrays([pa.array([part] * len(waiting), pa.int32()), pa.array([w[0] for w in waiting], pa.int64()), pa.array([w[1] for w in waiting], pa.int64()), pa.array(blocks, pa.binary())], ["part", "start", "n_ids", "block"])
            waiting.clear()
            return batch

        for batch in batches:
            for doc_id, ids in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                own = np.frombuffer(ids.as_buffer(), kind)
                doc_ids.append(doc_id)
                pieces.append(own)
                size += len(own)
                if size >= BLOCK_IDS:
                    close()
                    if sum(w[1] for w in waiting) >= BLOCK_IDS * BLOCKS_AT_ONCE:
                        yield flush()
        close()
        if waiting:
            yield flush()

    order = [F.col("doc_id").asc_nulls_last(), F.col("tie"), F.col("row")]
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = tokens.filter("row is not null").select("doc_id", "tie", "row", "ids").repartitionByRange(parts, *order).sortWithinPartitions(*order)
    return rows.select("doc_id", "ids").mapInArrow(tidied(each), "part int, start long, n_ids long, block binary")


def write_tokens(docs: DataFrame, path: str, definition: str | None = None) -> None:
    """Tokenizes the documents and writes the dataset to path, a folder that Spark can write."""
    spark = docs.sparkSession
    definition = definition or tokenizer_json()
    encoder = _encoder(definition)
    size, kind = encoder.size, encoder.type
    held = f"{checkpoint_dir(spark)}/tokens-{uuid.uuid4().hex}"
    with small_batches(spark):
        _tokenized(docs, definition).write.option("compression", "snappy").parquet(held)
        tokens = spark.read.schema(_TOKENS).parquet(held)
        table = rans.Table(_counts(tokens, size))
        spark.createDataFrame([(bytearray(table.to_bytes()),)], "frequencies binary").coalesce(1).write.parquet(f"{path}/table")
        _encoded(tokens, table, kind).write.option("compression", "none").partitionBy("part").parquet(f"{path}/blocks")
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(held)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


_BLOCKS = "start long, n_ids long, block binary, part int"


def _decoded(spark: SparkSession, path: str, with_ids: bool) -> DataFrame:
    """Documents of all blocks with part and start, and the crc32 of their ids or the ids themselves."""
    row = spark.read.parquet(f"{path}/table").first()
    shared = spark.sparkContext.broadcast(rans.Table.from_bytes(bytes(row["frequencies"])))

    def rows(part: list[int], start: list[int], data: list[bytes]) -> pa.RecordBatch:
        blocks = [rans.Block(d) for d in data]
        out: list[list] = [[], [], [], [], []]
        for p, at, block, ids in zip(part, start, blocks, rans.decode(shared.value, blocks), strict=True):
            ends = np.cumsum(block.sizes)
            for doc_id, lo, hi in zip(block.doc_ids, (ends - block.sizes).tolist(), ends.tolist(), strict=True):
                own = ids[lo:hi].astype("<u4")
                for column, value in zip(out, (doc_id, p, at + lo, hi - lo, own.astype(np.int32) if with_ids else zlib.crc32(own.tobytes())), strict=True):
                    column.append(value)
        types = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.list_(pa.int32()) if with_ids else pa.int64()]
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(out, types, strict=True)], ["doc_id", "part", "local", "n_tokens", "ids" if with_ids else "ids_crc32"])

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, start, data, size = [], [], [], 0
        for batch in batches:
            for p, s, n, d in (row for first in range(0, batch.num_rows, BLOCKS_AT_ONCE) for row in zip(*(batch.column(k).slice(first, BLOCKS_AT_ONCE).to_pylist() for k in range(4)), strict=True)):
                part.append(p)
                start.append(s)
                data.append(d)
                size += n
                if size >= BLOCK_IDS * BLOCKS_AT_ONCE:
                    yield rows(part, start, data)
                    part, start, data, size = [], [], [], 0
        if data:
            yield rows(part, start, data)

    last = "ids array<int>" if with_ids else "ids_crc32 long"
    return spark.read.schema(_BLOCKS).parquet(f"{path}/blocks").select("part", "start", "n_ids", "block").mapInArrow(tidied(each), f"doc_id long, part int, local long, n_tokens long, {last}")


def read_tokens(spark: SparkSession, path: str, with_ids: bool = True) -> DataFrame:
    """doc_id, start (ids of all documents before), n_tokens, and ids or else their ids_crc32, from the files alone.

    There are as many parts as partitions were written; their sizes are added up in one task.
    """
    docs = _decoded(spark, path, with_ids)
    sizes = spark.read.schema(_BLOCKS).parquet(f"{path}/blocks").groupBy("part").agg(F.sum("n_ids").alias("size"))
    offsets = sizes.select("part", (F.sum("size").over(W.orderBy("part")) - F.col("size")).alias("offset"))
    return docs.join(F.broadcast(offsets), "part").select("doc_id", (F.col("local") + F.col("offset")).alias("start"), "n_tokens", "ids" if with_ids else "ids_crc32")
