"""A general-purpose dictionary compressor as the baseline for chunks: growing phrases, codes of growing width.

It knows nothing of cells, so the whole chunk, empty cells included, must be laid out before it packs and again before a cell can be read.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import Shape

#: The dictionary starts anew when it holds so many phrases.
PHRASES = 1 << 16


def lz_compress(data: bytes) -> bytes:
    """Phrases seen before are replaced by their numbers; each number takes as many bits as the dictionary needs by then."""
    known: dict[bytes, int] = {bytes([b]): b for b in range(256)}
    bits = held = 0
    out = bytearray(struct.pack("<I", len(data)))
    phrase = b""

    def put(code: int) -> None:
        nonlocal bits, held
        width = max(8, (len(known)).bit_length())
        bits |= code << held
        held += width
        while held >= 8:
            out.append(bits & 255)
            bits >>= 8
            held -= 8

    for b in data:
        longer = phrase + bytes([b])
        if longer in known:
            phrase = longer
            continue
        put(known[phrase])
        if len(known) >= PHRASES:
            known = {bytes([x]): x for x in range(256)}
        else:
            known[longer] = len(known)
        phrase = bytes([b])
    if phrase:
        put(known[phrase])
    if held:
        out.append(bits & 255)
    return bytes(out)


def lz_expand(code: bytes) -> bytes:
    length = struct.unpack_from("<I", code)[0]
    out = bytearray()
    phrases: list[bytes] = [bytes([b]) for b in range(256)]
    bits = held = 0
    at, last = 4, b""
    size = 256  # phrases the writer knew when it wrote the next number
    while len(out) < length:
        width = max(8, size.bit_length())
        while held < width:
            bits |= code[at] << held
            at += 1
            held += 8
        number = bits & ((1 << width) - 1)
        bits >>= width
        held -= width
        if last:
            entry = phrases[number] if number < len(phrases) else last + last[:1]
            phrases.append(last + entry[:1])
        else:
            entry = phrases[number]
        out += entry
        last = entry
        if size >= PHRASES:  # the writer has forgotten all after this number
            phrases, size, last = phrases[:256], 256, b""
        else:
            size += 1
    return bytes(out)


def compare_codecs(chunks: DataFrame, shape: Shape, element_bytes: int = 8) -> DataFrame:
    """chunk_id, n_valid and the bytes of each chunk laid out in full, as offset pairs, and dictionary-compressed."""
    capacity = shape.capacity

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = []
            for offs, vals in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist(), strict=True):
                full = [None] * capacity
                for o, v in zip(range(capacity) if offs is None else offs, vals, strict=True):
                    full[o] = v
                raw = b"".join(struct.pack("<?q", v is not None, v or 0) for v in full)
                code = lz_compress(raw)
                if lz_expand(code) != raw:
                    raise ValueError("a chunk does not expand to itself")
                sizes.append(len(code))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1).cast(pa.int64()), pa.array(sizes, pa.int64())], ["chunk_id", "n_valid", "lz_bytes"])

    packed = chunks.select("chunk_id", "n_valid", "offs", "vals").mapInArrow(each, "chunk_id long, n_valid long, lz_bytes long")
    return packed.select("chunk_id", "n_valid", F.lit(capacity * element_bytes).cast("long").alias("full_bytes"), (F.col("n_valid") * (4 + element_bytes)).cast("long").alias("pair_bytes"), "lz_bytes")
