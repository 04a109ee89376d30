"""Document fingerprints: a quartile bucket digest of hashed byte triplets.

A window of five bytes slides over the UTF-8 text; each step counts six triplets that hold the newest byte (three
for the first full window's neighbours nearest to it), each hashed into one of BUCKETS counters. A digest holds the
logarithm of the length, two ratios of the counters' quartiles, a checksum byte of all bytes and, for every counter, its
quartile (two bits). Digests are compared by a bounded difference: steps of length, ratios and checksum, and for each counter
the distance of the quartiles, where opposite ends count double.

`pairs_with_next` fingerprints each document, an edited text of it and compares both with the document next in
descending doc_id. Documents are range-partitioned by doc_id; only the first and the last text of each partition go through a join.

Defined cases: null text is empty; texts without a full window have a digest of all-zero quartiles and their
length; equal texts have equal digests; two rows of one doc_id follow in order of text; a null doc_id comes last; a single
document is its own next; an empty table gives no rows; other columns are dropped.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import staged, text_or_empty, tidied

BUCKETS = 256
#: Offsets, from the newest byte back, of the two other bytes of each triplet.
TRIPLETS = ((1, 2), (1, 3), (2, 3), (1, 4), (2, 4), (3, 4))
#: A permutation of the byte values for hashing, from a linear congruence with odd factor.
_SHUFFLE = np.argsort((np.arange(256, dtype=np.uint32) * np.uint32(2654435761)) ^ np.uint32(0x5BD1E995), kind="stable").astype(np.uint8)
_SALTED = [np.roll(_SHUFFLE, 41 * k + 7)[_SHUFFLE] for k in range(len(TRIPLETS))]
_PIECE = 1 << 17
#: Characters of a text that tell rows of one doc_id apart when they are dealt to partitions.
RANGE_CHARS = 32


def counters(data: np.ndarray) -> np.ndarray:
    """Counts of the hashed triplets of some bytes."""
    counts = np.zeros(BUCKETS, np.int64)
    for first in range(0, max(0, len(data) - 4), _PIECE):
        part = data[first : first + _PIECE + 4]
        n = len(part) - 4
        if n <= 0:
            break
        for salt, (i, j) in zip(_SALTED, TRIPLETS, strict=True):
            h = _SHUFFLE[salt[part[4 : 4 + n]] ^ part[4 - i : 4 - i + n]] ^ part[4 - j : 4 - j + n]
            counts += np.bincount(_SHUFFLE[h], minlength=BUCKETS)
    return counts


def _length_code(n: int) -> int:
    return min(255, int(np.log(n) / np.log(1.1))) if n else 0


def digest(data: bytes) -> str:
    """Hexadecimal: checksum, length, ratios (one byte each), then the quartiles of the counters, four to a byte."""
    array = np.frombuffer(data, np.uint8)
    counts = counters(array)
    q1, q2, q3 = np.partition(counts, [BUCKETS // 4 - 1, BUCKETS // 2 - 1, 3 * BUCKETS // 4 - 1])[[BUCKETS // 4 - 1, BUCKETS // 2 - 1, 3 * BUCKETS // 4 - 1]]
    codes = (counts > q1).astype(np.uint8) + (counts > q2) + (counts > q3)
    packed = (codes.reshape(-1, 4) << np.array([6, 4, 2, 0], np.uint8)).sum(axis=1).astype(np.uint8)
    ratios = (int(q1 * 16 // q3) % 16 << 4 | int(q2 * 16 // q3) % 16) if q3 else 0
    checksum = int(_SHUFFLE[int(array.sum(dtype=np.int64)) % 256])
    return bytes([checksum, _length_code(len(array)), ratios]).hex() + packed.tobytes().hex()


def _decoded(code: str) -> tuple[bytes, np.ndarray]:
    raw = bytes.fromhex(code)
    packed = np.frombuffer(raw, np.uint8, offset=3)
    return raw[:3], (packed[:, None] >> np.array([6, 4, 2, 0], np.uint8) & 3).astype(np.int16).ravel()


#: Difference at which two digests count as wholly unlike.
FAR = 2 * BUCKETS
_LENGTH_STEPS, _RATIO_STEPS = 24, 15


def difference(a: str, b: str) -> int:
    """0 for equal digests, growing up to FAR."""
    if a == b:
        return 0
    (head_a, codes_a), (head_b, codes_b) = _decoded(a), _decoded(b)
    gap = np.abs(codes_a - codes_b)
    total = int(gap.sum() + 3 * (gap == 3).sum())
    total += min(_LENGTH_STEPS, abs(head_a[1] - head_b[1])) + (head_a[0] != head_b[0])
    for shift in (4, 0):
        d = abs((head_a[2] >> shift & 15) - (head_b[2] >> shift & 15))
        total += min(d, 16 - d)
    return min(FAR, total)


def likeness(a: str, b: str) -> float:
    return 1.0 - difference(a, b) / FAR


def fingerprint(docs: DataFrame) -> DataFrame:
    """doc_id and fingerprint of every document."""

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            codes = [digest((t or "").encode("utf-8")) for t in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(codes, pa.string())], ["doc_id", "fingerprint"])

    return docs.select("doc_id", "text").mapInArrow(each, "doc_id long, fingerprint string")


_ROW = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
_PART = _ROW + ", part int, head boolean, tail boolean, text string"


def edited(text: str, following: str) -> str:
    """The text with its last third, rounded down, replaced by as much of the beginning of the following text."""
    n = len(text) // 3
    return text[: len(text) - n] + following[:n]


def _compared(doc_id: int | None, text: str, code: str, following: str, next_code: str) -> tuple:
    new = edited(text, following).encode("utf-8")
    new_code = digest(new)
    return doc_id, len(text), hashlib.sha256(new).hexdigest(), code, new_code, likeness(code, new_code), likeness(code, next_code)


def _within(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows of one partition in order; its first text comes along, its last row waits for the next partition."""
    from pyspark import TaskContext

    context = TaskContext.get()
    part = context.partitionId() if context else 0
    held: tuple | None = None
    schema = pa.schema([("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64()), ("part", pa.int32()), ("head", pa.bool_()), ("tail", pa.bool_()), ("text", pa.string())])
    for batch in batches:
        rows = []
        for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            text = text or ""
            code = digest(text.encode("utf-8"))
            if held is None:
                rows.append((doc_id, len(text), None, code, None, None, None, part, True, False, text))
            else:
                rows.append((*_compared(*held, text, code), part, False, False, None))
            held = (doc_id, text, code)
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], f.type) for k, f in enumerate(schema)], schema=schema)
    if held is not None:
        doc_id, text, code = held
        yield pa.RecordBatch.from_arrays([pa.array([v], f.type) for v, f in zip((doc_id, len(text), None, code, None, None, None, part, False, True, text), schema, strict=True)], schema=schema)


def _across(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        rows = [_compared(*r) for r in zip(*(c.to_pylist() for c in batch.columns), strict=True)]
        names = ["doc_id", "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", "near_edited", "near_next"]
        types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64()]
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], t) for k, t in enumerate(types)], names)


def pairs_with_next(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next of every document."""
    spark = docs.sparkSession
    order = [F.col("doc_id").desc_nulls_last(), F.col("text")]
    # Rows of one doc_id are spread by the beginnings of their texts, which agree with the order of the texts.
    ranges = [order[0], F.substring("text", 1, RANGE_CHARS)]
    sorted_docs = docs.select("doc_id", text_or_empty().alias("text")).repartitionByRange(int(spark.conf.get("spark.sql.shuffle.partitions")), *ranges).sortWithinPartitions(*order)
    rows = staged(sorted_docs.mapInArrow(tidied(_within), _PART))
    inner = rows.filter("not head and not tail").drop("part", "head", "tail", "text")
    # One head and one tail a partition: their numbers are ordered in one task, their texts are joined to them.
    heads = rows.filter("head").select(F.col("part").alias("next_part"), F.col("text").alias("next_text"), F.col("fingerprint").alias("next_code"))
    tails = rows.filter("tail").select("part", "doc_id", "text", "fingerprint")
    numbers = rows.filter("head").select("part")
    every = W.partitionBy()
    along = numbers.withColumn("next_part", F.coalesce(F.lead("part").over(W.orderBy("part")), F.min("part").over(every)))
    edge = tails.join(along, "part").join(heads, "next_part").select("doc_id", "text", "fingerprint", "next_text", "next_code")
    return inner.unionByName(edge.mapInArrow(_across, _ROW))
