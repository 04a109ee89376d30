"""Quality classifier: a factorisation machine.

Inputs are the distinct words of a text, hashed to WORD_CELLS cells, statistics of its structure, and its length as metadata
(one cell for each power of two of n_chars). The score is a logistic function of the weights of the inputs and the
pairwise products of their low-rank factors, which the sum-of-squares identity gives in time linear in the inputs. The
machine is fitted on a bounded sample of labelled documents.

Documents whose crc32 of doc_id modulo 4 is 2 are never learned from; labels, lang, source and doc_id are never inputs.

Defined cases: null text is scored as empty text; a null n_chars has a cell of its own; labels without document and null labels are not learned; without
any label every score is 0.5; repeated rows get equal scores; an empty table gives no rows; other columns are dropped.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import crc_part, tidied
from .shingles import slices

WORD_CELLS, LENGTH_CELLS, FACTORS = 1 << 15, 40, 8
#: Bound of the labelled sample.
TRAIN_DOCS = 4000
EPOCHS, RATE, DECAY, BATCH = 12, 0.05, 1e-4, 128
GOOD = 0.7

_STATS = ("letters", "upper", "digits", "space", "bar", "bang", "odd symbols", "stops", "mean word", "long words", "distinct words", "lines", "repeated lines", "short lines", "bare")
CELLS = WORD_CELLS + LENGTH_CELLS + len(_STATS)


def _classes() -> bytes:
    """One class number for each byte value."""
    kinds = np.zeros(256, np.uint8)
    kinds[[ord(c) for c in "abcdefghijklmnopqrstuvwxyz"]] = kinds[128:] = 1
    kinds[128:] = 1
    kinds[[ord(c) for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ"]] = 2
    kinds[[ord(c) for c in "0123456789"]] = 3
    kinds[[9, 10, 11, 12, 13, 32]] = 4
    kinds[ord("|")] = 5
    kinds[ord("!")] = 6
    kinds[[ord(c) for c in "#$%&*+<=>@[]^_`{}~\\/"]] = 7
    kinds[[ord(c) for c in ".,;:?-'\"()"]] = 8
    return kinds


_KIND = _classes()


class _Cells(dict):
    """Cells of words; it forgets all when it has grown large."""

    def __missing__(self, word: str) -> int:
        if len(self) > 400_000:
            self.clear()
        cell = self[word] = zlib.crc32(word.encode("utf-8", "surrogatepass")) % WORD_CELLS
        return cell


_cells = _Cells()


def features(text: str | None, n_chars: int | None) -> tuple[np.ndarray, np.ndarray]:
    """Cells and values of one document; each cell stands once."""
    text = text or ""
    words = text.split()
    distinct = set(words)
    cells = np.unique(np.fromiter(map(_cells.__getitem__, distinct), np.int32, len(distinct)))
    lines = text.split("\n")
    raw = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    share = np.bincount(_KIND[raw], minlength=9) / max(1, len(raw))
    n, m = max(1, len(words)), len(lines)
    sizes = len(text) / n
    stats = np.array([
        share[1], share[2] * 4, share[3] * 4, share[4], min(1.0, share[5] * 20), min(1.0, share[6] * 20), min(1.0, share[7] * 10), share[8] * 4,
        min(2.0, sizes / 8), min(1.0, max(map(len, distinct), default=0) / 60), len(distinct) / n, min(1.0, np.log1p(m) / 8), 1 - len(set(lines)) / m, min(1.0, m / n), float(not words),
    ], np.float32)
    length = LENGTH_CELLS - 1 if n_chars is None else min(LENGTH_CELLS - 2, max(0, int(n_chars)).bit_length())
    where = np.concatenate([cells, [WORD_CELLS + length], np.arange(CELLS - len(_STATS), CELLS)]).astype(np.int32)
    return where, np.concatenate([np.full(len(cells), 1 / np.sqrt(max(1, len(cells))), np.float32), np.ones(1, np.float32) * 0.5, stats])


class Machine:
    """bias, weights (CELLS) and factors (CELLS x FACTORS)."""

    def __init__(self, bias: float, weights: np.ndarray, factors: np.ndarray) -> None:
        self.bias, self.weights, self.factors = bias, weights, factors

    def raw(self, cells: np.ndarray, values: np.ndarray) -> float:
        own = self.factors[cells] * values[:, None]
        total = own.sum(axis=0)
        return float(self.bias + self.weights[cells] @ values + 0.5 * (total @ total - np.einsum("ij,ij->", own, own)))

    def score(self, cells: np.ndarray, values: np.ndarray) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.raw(cells, values), -30, 30))))


def fit(rows: list[tuple[np.ndarray, np.ndarray]], labels: list[int], seed: int = 7) -> Machine:
    """Logistic loss, adaptive gradient steps on shuffled batches."""
    draw = np.random.default_rng(seed)
    weights, factors = np.zeros(CELLS), draw.normal(0, 0.01, (CELLS, FACTORS))
    if not labels:
        return Machine(0.0, weights.astype(np.float32), np.zeros((CELLS, FACTORS), np.float32))
    rate = (sum(labels) + 1) / (len(labels) + 2)
    bias = float(np.log(rate / (1 - rate)))
    w_past, f_past, b_past = np.full(CELLS, 1e-3), np.full((CELLS, FACTORS), 1e-3), 1e-3
    goals = np.array(labels, float)
    for _ in range(EPOCHS):
        order = draw.permutation(len(rows))
        for first in range(0, len(order), BATCH):
            part = order[first : first + BATCH]
            sizes = np.array([len(rows[i][0]) for i in part])
            cells = np.concatenate([rows[i][0] for i in part])
            values = np.concatenate([rows[i][1] for i in part]).astype(float)
            starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
            of = np.repeat(np.arange(len(part)), sizes)
            own = factors[cells] * values[:, None]
            totals = np.add.reduceat(own, starts, axis=0)
            raw = bias + np.add.reduceat(weights[cells] * values, starts) + 0.5 * ((totals**2).sum(axis=1) - np.add.reduceat((own**2).sum(axis=1), starts))
            miss = (1 / (1 + np.exp(-np.clip(raw, -30, 30))) - goals[part]) / len(part)
            pull = miss[of] * values
            used, slot = np.unique(cells, return_inverse=True)
            w_step = np.bincount(slot, pull, len(used)) + DECAY * weights[used]
            f_pull = pull[:, None] * (totals[of] - own)
            f_step = np.stack([np.bincount(slot, f_pull[:, k], len(used)) for k in range(FACTORS)], axis=1) + DECAY * factors[used]
            b_step = miss.sum()
            w_past[used] += w_step**2
            f_past[used] += f_step**2
            b_past += b_step**2
            weights[used] -= RATE * w_step / np.sqrt(w_past[used])
            factors[used] -= RATE * f_step / np.sqrt(f_past[used])
            bias -= RATE * b_step / np.sqrt(b_past)
    return Machine(float(bias), weights.astype(np.float32), factors.astype(np.float32))


def _inputs(docs: DataFrame) -> DataFrame:
    n_chars = F.col("n_chars").cast("long") if "n_chars" in docs.columns else F.char_length("text").cast("long")
    return docs.select("doc_id", "text", n_chars.alias("n_chars"))


def train(docs: DataFrame, labels: DataFrame, train_docs: int = TRAIN_DOCS) -> Machine:
    """Learns from the train_docs labelled documents outside the held-out part with the least hash of doc_id; their features are built on the executors."""
    known = labels.filter(F.col("doc_id").isNotNull() & F.col("quality").isNotNull() & (crc_part(F.col("doc_id")) != 2))
    chosen = known.groupBy("doc_id").agg(F.max("quality").cast("int").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(train_docs)
    rows = _inputs(docs).join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "n_chars", "quality")

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [features(t, n) for t, n in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(3), pa.array([c.astype(np.int32).tobytes() for c, _ in found], pa.binary()), pa.array([v.astype(np.float32).tobytes() for _, v in found], pa.binary())], ["doc_id", "quality", "cells", "amounts"])

    # One row for each document, however often its number is repeated: train_docs rows at most reach the driver.
    inputs = rows.mapInArrow(tidied(each), "doc_id long, quality int, cells binary, amounts binary")
    got = inputs.groupBy("doc_id").agg(F.min(F.struct("quality", "cells", "amounts")).alias("r")).select("doc_id", "r.*").collect()
    got.sort(key=lambda r: r["doc_id"])
    return fit([(np.frombuffer(r["cells"], np.int32), np.frombuffer(r["amounts"], np.float32)) for r in got], [r["quality"] for r in got])


def score(self, cells: np.ndarray, values: np.ndarray) -> float:
        return float(1 / (1 + np.exp(-np.clip(self.raw(cells, values), -30, 30))))


def fit(rows: list[tuple[np.ndarray, np.ndarray]], labels: list[int], seed: int = 7) -> Machine:
    """Logistic loss, adaptive gradient steps on shuffled batches."""
    draw = np.random.default_rng(seed)
    weights, factors = np.zeros(CELLS), draw.normal(0, 0.01, (CELLS, FACTORS))
    if not labels:
        return Machine(0.0, weights.astype(np.float32), np.zeros((CELLS, FACTORS), np.float32))
    rate = (sum(labels) + 1) / (len(labels) + 2)
    bias = float(np.log(rate / (1 - rate)))
    w_past, f_past, b_past = np.full(CELLS, 1e-3), np.full((CELLS, FACTORS), 1e-3), 1e-3
    goals = np.array(labels, float)
    for _ in range(EPOCHS):
        order = draw.permutation(len(rows))
        for first in range(0, len(order), BATCH):
            part = order[first : first + BATCH]
            sizes = np.array([len(rows[i][0]) for i in part])
            cells = np.concatenate([rows[i][0] for i in part])
            values = np.concatenate([rows[i][1] for i in part]).astype(float)
            starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
            of = np.repeat(np.arange(len(part)), sizes)
            own = factors[cells] * values[:, None]
            totals = np.add.reduceat(own, starts, axis=0)
            raw = bias + np.add.reduceat(weights[cells] * values, starts) + 0.5 * ((totals**2).sum(axis=1) - np.add.reduceat((own**2).sum(axis=1), starts))
            miss = (1 / (1 + np.exp(-np.clip(raw, -30, 30))) - goals[part]) / len(part)
            pull = miss[of] * values
            used, slot = np.unique(cells, return_inverse=True)
            w_step = np.bincount(slot, pull, len(used)) + DECAY * weights[used]
            f_pull = pull[:, None] * (totals[of] - own)
            f_step = np.stack([np.bincount(slot, f_pull[:, k], len(used)) for k in range(FACTORS)], axis=1) + DECAY * factors[used]
            b_step = miss.sum()
            w_past[used] += w_step**2
            f_past[used] += f_step**2
            b_past += b_step**2
            weights[used] -= RATE * w_step / np.sqrt(w_past[used])
            factors[used] -= RATE * f_step / np.sqrt(f_past[used])
            bias -= RATE * b_step / np.sqrt(b_past)
    return Machine(float(bias), weights.astype(np.float32), factors.astype(np.float32))


def _inputs(docs: DataFrame) -> DataFrame:
    n_chars = F.col("n_chars").cast("long") if "n_chars" in docs.columns else F.char_length("text").cast("long")
    return docs.select("doc_id", "text", n_chars.alias("n_chars"))


def train(docs: DataFrame, labels: DataFrame, train_docs: int = TRAIN_DOCS) -> Machine:
    """Learns from the train_docs labelled documents outside the held-out part with the least hash of doc_id; their features are built on the executors."""
    known = labels.filter(F.col("doc_id").isNotNull() & F.col("quality").isNotNull() & (crc_part(F.col("doc_id")) != 2))
    chosen = known.groupBy("doc_id").agg(F.max("quality").cast("int").alias("quality")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(train_docs)
    rows = _inputs(docs).join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "n_chars", "quality")

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [features(t, n) for t, n in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(3), pa.array([c.astype(np.int32).tobytes() for c, _ in found], pa.binary()), pa.array([v.astype(np.float32).tobytes() for _, v in found], pa.binary())], ["doc_id", "quality", "cells", "amounts"])

    got = rows.mapInArrow(each, "doc_id long, quality int, cells binary, amounts binary").collect()
    got = sorted(got, key=lambda r: (r["doc_id"], bytes(r["cells"]), bytes(r["amounts"])))[: 2 * train_docs]
    return fit([(np.frombuffer(r["cells"], np.int32), np.frombuffer(r["amounts"], np.float32)) for r in got], [r["quality"] for r in got])


def score(docs: DataFrame, machine: Machine) -> DataFrame:
    """doc_id and score of every document."""
    shared = docs.sparkSession.sparkContext.broadcast(machine)

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = (t for _, some in slices(batch.column(1)) for t in some.to_pylist())
            scores = [shared.value.score(*features(t, n)) for t, n in zip(texts, batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(scores, pa.float64())], ["doc_id", "score"])

    return _inputs(docs).mapInArrow(tidied(each), "doc_id long, score double")
