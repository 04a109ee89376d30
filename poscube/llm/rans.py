"""Static range asymmetric numeral system over token ids, many interleaved blocks at a time.

One frequency table serves all blocks. A block holds the ids of whole documents; its ids are dealt over LANES states in turn,
and the states' 32-bit words are interleaved in the order a decoder needs them. Blocks are independent of each other. In a block,
checkpoints (states and place in the words) allow decoding from the middle, and checksums cover the ids and the block.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np

MAGIC, VERSION = b"TRNS", 1
SCALE_BITS, LANES, CHECKPOINT_STEPS = 20, 32, 256
_LOW = np.uint64(1 << 31)
_U = np.uint64
_HEAD = struct.Struct("<4sHHIIIIII")  # magic, version, lanes, checksum of the table, documents, ids, words, checkpoints, checksum of the ids


class Table:
    """Frequencies of all ids, scaled to 2^SCALE_BITS; ids that occur have at least 1."""

    def __init__(self, counts: np.ndarray) -> None:
        counts = np.asarray(counts, np.int64)
        total, whole = int(counts.sum()), 1 << SCALE_BITS
        if (counts > 0).sum() > whole:
            raise ValueError("more distinct ids than slots")
        scaled = np.where(counts > 0, np.maximum(1, (counts.astype(np.float64) * (whole / max(1, total))).astype(np.int64)), 0)
        rest = whole - int(scaled.sum())
        if total and rest > 0:
            scaled[int(scaled.argmax())] += rest
        while total and rest < 0:  # take from the most frequent ones, never below 1
            order = np.argsort(-scaled, kind="stable")[:64]
            for i in order:
                take = min(-rest, int(scaled[i]) // 2)
                scaled[i] -= take
                rest += take
        self.frequency = scaled.astype(_U)
        self.first = (np.cumsum(scaled) - scaled).astype(_U)
        self.of_slot = np.repeat(np.arange(len(scaled), dtype=np.uint32), scaled)
        self.checksum = zlib.crc32(scaled.astype("<u4").tobytes())

    def to_bytes(self) -> bytes:
        return self.frequency.astype("<u4").tobytes()

    @classmethod
    def from_bytes(cls, data: bytes) -> Table:
        table = cls(np.frombuffer(data, "<u4").astype(np.int64))
        if table.to_bytes() != data:
            raise ValueError("not a scaled frequency table")
        return table


def _pack(table: Table, doc_ids: list[int | None], sizes: np.ndarray, ids: np.ndarray, states: np.ndarray, words: np.ndarray, checkpoints: list[tuple[int, np.ndarray]]) -> bytes:
    parts = [_HEAD.pack(MAGIC, VERSION, LANES, table.checksum, len(sizes), len(ids), len(words), len(checkpoints), zlib.crc32(ids.astype("<u4").tobytes()))]
    parts += [np.array([d is None for d in doc_ids], np.uint8).tobytes(), np.array([d or 0 for d in doc_ids], "<i8").tobytes(), sizes.astype("<u4").tobytes(), states.astype("<u8").tobytes()]
    for place, held in checkpoints:
        parts += [struct.pack("<I", place), held.astype("<u8").tobytes()]
    parts.append(words.astype("<u4").tobytes())
    body = b"".join(parts)
    return body + struct.pack("<I", zlib.crc32(body))


class Block:
    """A parsed block; raises ValueError if it is damaged."""

    def __init__(self, data: bytes) -> None:
        if len(data) < _HEAD.size + 4 or zlib.crc32(data[:-4]) != struct.unpack("<I", data[-4:])[0]:
            raise ValueError("damaged block")
        magic, version, lanes, self.table, docs, self.n, words, checkpoints, self.checksum = _HEAD.unpack_from(data)
        if magic != MAGIC or version != VERSION or lanes != LANES:
            raise ValueError("not a block of this format")
        at = _HEAD.size
        empty = np.frombuffer(data, np.uint8, docs, at)
        at += docs
        numbers = np.frombuffer(data, "<i8", docs, at)
        self.doc_ids = [None if e else int(d) for d, e in zip(numbers, empty, strict=True)]
        at += 8 * docs
        self.sizes = np.frombuffer(data, "<u4", docs, at).astype(np.int64)
        at += 4 * docs
        self.states = np.frombuffer(data, "<u8", LANES, at)
        at += 8 * LANES
        self.checkpoints: list[tuple[int, np.ndarray]] = []
        for _ in range(checkpoints):
            place = struct.unpack_from("<I", data, at)[0]
            self.checkpoints.append((place, np.frombuffer(data, "<u8", LANES, at + 4)))
            at += 4 + 8 * LANES
        self.words = np.frombuffer(data, "<u4", words, at)


def encode(table: Table, blocks: list[tuple[list[int | None], np.ndarray, np.ndarray]]) -> list[bytes]:
    """Encodes blocks (doc_ids, sizes, ids) side by side."""
    lengths = np.array([len(ids) for _, _, ids in blocks])
    steps, width = int(-(-lengths.max(initial=0) // LANES)), len(blocks)
    # A symbol that fills the whole range leaves a state as it is: it pads short blocks.
    pad = len(table.frequency)
    frequency, first = np.append(table.frequency, _U(1 << SCALE_BITS)), np.append(table.first, _U(0))
    grid = np.full((steps, width, LANES), pad, np.uint32)
    for b, (_, _, ids) in enumerate(blocks):
        own = np.full(-(-len(ids) // LANES) * LANES, pad, np.uint32)
        own[: len(ids)] = ids
        grid[: len(own) // LANES, b] = own.reshape(-1, LANES)
    x = np.full((width, LANES), _LOW, _U)
    written: list[np.ndarray] = []
    counts = np.zeros((steps, width), np.int64)
    held: list[tuple[int, np.ndarray]] = []
    shift, scale, top = _U(32), _U(SCALE_BITS), _U(63 - SCALE_BITS)
    for s in range(steps - 1, -1, -1):
        symbols = grid[s]
        f = frequency[symbols]
        full = x >= f << top
        written.append(x[full].astype(np.uint32))
        counts[s] = full.sum(axis=1)
        x = np.where(full, x >> shift, x)
        q = x // f
        x = (q << scale) + (x - q * f) + first[symbols]
        if s and s % CHECKPOINT_STEPS == 0:
            held.append((s, x.copy()))
    flat = np.concatenate(written[::-1]) if written else np.empty(0, np.uint32)
    owner = np.repeat(np.tile(np.arange(width, dtype=np.uint16), steps), counts.ravel())
    flat = flat[np.argsort(owner, kind="stable")]
    ends = np.cumsum(counts.sum(axis=0))
    places = np.cumsum(counts, axis=0)
    out = []
    for b, (doc_ids, sizes, ids) in enumerate(blocks):
        points = [(int(places[s - 1, b]), states[b]) for s, states in reversed(held) if s * LANES < len(ids)]
        out.append(_pack(table, doc_ids, np.asarray(sizes), np.asarray(ids), x[b], flat[ends[b] - counts[:, b].sum() : ends[b]], points))
    return out


def decode(table: Table, blocks: list[Block], first_checkpoint: int = 0) -> list[np.ndarray]:
    """The ids of blocks, decoded side by side; with first_checkpoint k only those from the k-th checkpoint on (0: all)."""
    if not blocks:
        return []
    skip = first_checkpoint * CHECKPOINT_STEPS * LANES
    lengths = np.array([max(0, b.n - skip) for b in blocks])
    for b in blocks:
        if b.table != table.checksum:
            raise ValueError("a block of another table")
    begin = [(0, b.states) if not first_checkpoint else b.checkpoints[first_checkpoint - 1] for b in blocks]
    x = np.stack([states for _, states in begin]).astype(_U)
    bases = np.cumsum([0] + [len(b.words) for b in blocks])[:-1]
    at = bases + np.array([place for place, _ in begin])
    words = np.concatenate([b.words for b in blocks]).astype(_U)
    steps, even = int(-(-lengths.max(initial=0) // LANES)), int(lengths.min(initial=0) // LANES)
    out = np.zeros((steps, len(blocks), LANES), np.uint32)
    mask, scale, shift = _U((1 << SCALE_BITS) - 1), _U(SCALE_BITS), _U(32)
    lane = np.arange(LANES)
    for s in range(steps):
        slot = x & mask
        symbols = table.of_slot[slot]
        moved = table.frequency[symbols] * (x >> scale) + slot - table.first[symbols]
        if s >= even:
            live = s * LANES + lane[None, :] < lengths[:, None]
            x = np.where(live, moved, x)
        else:
            x = moved
        out[s] = symbols
        low = x < _LOW
        where = np.flatnonzero(low)
        if len(where):
            owner = where // LANES
            taken = low.sum(axis=1)
            rank = np.arange(len(where)) - (np.cumsum(taken) - taken)[owner]
            flat = x.reshape(-1)
            flat[where] = flat[where] << shift | words[at[owner] + rank]
            at += taken
    result = []
    for b, block in enumerate(blocks):
        ids = np.ascontiguousarray(out[:, b]).reshape(-1)[: lengths[b]]
        if not first_checkpoint and zlib.crc32(ids.astype("<u4").tobytes()) != block.checksum:
            raise ValueError("the ids do not have the checksum of their block")
        result.append(ids)
    return result
