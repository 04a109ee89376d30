"""Language identification by a string kernel.

The kernel of two texts is the number of character n-grams of lengths 1 to MAX_GRAM that both hold (presence, hashed to
DIMENSIONS), normalised to 1 for equal texts. A longer text is cut into consecutive windows of equal length, at most WINDOW characters each, and its row is the
sum of its windows' unit rows, brought to unit length: each window sets a part of the cells only, however long the text, and all of it is read.
A bounded sample of labelled documents is the training set, part of it are the
landmarks of a Nystroem map, and one ridge regression for each language against the rest is fitted on the mapped kernel rows. Kernel rows against the
landmarks, the map and the regressions are linear one after the other, so their product is one matrix (DIMENSIONS x languages): batches
of presence rows are scored by one matrix product.

Documents whose crc32 of doc_id modulo 4 is 2 are never learned from, nor are lang, source and doc_id ever inputs.

Defined cases: null text and text without a letter are `und` with score 0; so is everything if no document has a language; null languages are
not learned; repeated rows get equal results; an empty table gives no rows; other columns are dropped in `identify` and kept in `keep_known`.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import crc_part, tidied
from .shingles import slices

MAX_GRAM, DIMENSIONS = 4, 1 << 14
#: Characters of a window; at most four new n-grams begin at each, which leaves cells free even if none comes twice.
WINDOW = 2048
#: Bounds of the labelled sample: documents in all, and landmarks among them.
TRAIN_DOCS, LANDMARKS = 1600, 320
RIDGE = 1e-2
#: Score under which `keep_known` rejects a document.
LEAST_SCORE = 0.25
UNKNOWN = "und"
_LETTER = re.compile(r"[^\W\d_]")
_BATCH = 128


def _mark(row: np.ndarray, codes: np.ndarray) -> None:
    """Sets the cells of all n-grams of a text's lower-case characters."""
    grams = np.zeros(0, np.uint32)
    for n in range(1, MAX_GRAM + 1):
        if len(codes) < n:
            return
        grams = codes * np.uint32(0x9E3779B1) + np.uint32(1) if n == 1 else (grams[:-1] ^ (grams[:-1] >> np.uint32(15))) * np.uint32(0x85EBCA6B) + codes[n - 1 :] * np.uint32(0x9E3779B1) + np.uint32(n)
        row[(grams ^ (grams >> np.uint32(13))) * np.uint32(0xC2B2AE35) >> np.uint32(32 - DIMENSIONS.bit_length() + 1)] = 1


def _add_windows(row: np.ndarray, text: str) -> None:
    """Adds the unit rows of a text's windows; n-grams over a border belong to the window before it."""
    codes = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    count = -(-len(codes) // WINDOW)
    if count <= 1:
        return _mark(row, codes)
    cells = np.empty(DIMENSIONS, np.float32)
    for k in range(count):
        cells.fill(0)
        _mark(cells, codes[k * len(codes) // count : (k + 1) * len(codes) // count + MAX_GRAM - 1])
        row += cells * np.float32(1 / np.sqrt(cells.sum()))


def presence(texts: list[str]) -> np.ndarray:
    """Rows of unit length: the kernel of two texts is the product of their rows."""
    rows = np.zeros((len(texts), DIMENSIONS), np.float32)
    for row, text in zip(rows, texts, strict=True):
        _add_windows(row, text)
        row /= np.sqrt(max(float(row @ row), 1.0))
    return rows


class Model:
    def __init__(self, languages: list[str], weights: np.ndarray) -> None:
        self.languages, self.weights = languages, weights

    def predict_column(self, column: pa.Array) -> tuple[list[str], list[float]]:
        """Predictions for a column, some texts at a time; null stays null."""
        names, scores = [], []
        empty = column.is_null().to_pylist()
        for first, texts in slices(column):
            some = self.predict([None if empty[first + i] else t for i, t in enumerate(texts.to_pylist())])
            names += some[0]
            scores += some[1]
        return names, scores

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        names, scores = [UNKNOWN] * len(texts), [0.0] * len(texts)
        lettered = [i for i, t in enumerate(texts) if t and _LETTER.search(t)] if self.languages else []
        for first in range(0, len(lettered), _BATCH):
            part = lettered[first : first + _BATCH]
            out = presence([texts[i] for i in part]) @ self.weights
            best = out.argmax(axis=1)
            for i, k, row in zip(part, best, out, strict=True):
                names[i], scores[i] = self.languages[k], float(np.clip((row[k] + 1) / 2, 0, 1))
        return names, scores


def fit(texts: list[str], labels: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE) -> Model:
    """Kernel ridge regression on landmarks taken in turn from each language."""
    return fit_rows(lambda chosen: presence([texts[i] for i in chosen]), labels, landmarks, ridge)


def fit_rows(rows: Callable[[Sequence[int]], np.ndarray], labels: list[str], landmarks: int = LANDMARKS, ridge: float = RIDGE) -> Model:
    """The same from the unit rows of texts, which `rows` gives by their numbers."""
    languages = sorted(set(labels))
    if not languages:
        return Model([], np.zeros((DIMENSIONS, 0), np.float32))
    queues = [[i for i, l in enumerate(labels) if l == language] for language in languages]
    marks = [q[k] for k in range(max(map(len, queues))) for q in queues if k < len(q)][:landmarks]
    anchors = rows(marks)
    values, vectors = np.linalg.eigh((anchors @ anchors.T).astype(np.float64))
    good = values > 1e-6 * values.max()
    root = vectors[:, good] / np.sqrt(values[good])  # inverse square root of the landmarks' kernel
    kernel = np.concatenate([rows(range(i, min(i + _BATCH, len(labels)))) @ anchors.T for i in range(0, len(labels), _BATCH)])
    mapped = kernel.astype(np.float64) @ root
    goals = np.where(np.array(labels)[:, None] == np.array(languages)[None, :], 1.0, -1.0)
    size = np.array([labels.count(l) for l in labels], float)
    weighted = mapped / size[:, None]
    solved = np.linalg.solve(weighted.T @ mapped + ridge / len(labels) * np.eye(mapped.shape[1]), weighted.T @ goals)
    return Model(languages, anchors.T @ (root @ solved).astype(np.float32))


def _sparse(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Filled cells and values of each text's unit row, of DIMENSIONS cells at most however long the text."""
    for batch in batches:
        cells, values = [], []
        for _, texts in slices(batch.column(2)):
            for text in texts.to_pylist():
                row = presence([text])[0]
                filled = np.flatnonzero(row)
                cells.append(filled.astype("<u2").tobytes())
                values.append(row[filled].astype("<f4").tobytes())
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(cells, pa.binary()), pa.array(values, pa.binary())], ["doc_id", "lang", "cells", "amounts"])


def train(docs: DataFrame, train_docs: int = TRAIN_DOCS, landmarks: int = LANDMARKS) -> Model:
    """Learns from at most train_docs labelled documents outside the held-out part, about as many of each language, chosen by hash of doc_id.

    Their rows are made on the executors; the driver gets one row for each document, of bounded size.
    """
    known = docs.filter((crc_part(F.col("doc_id")) != 2) & F.col("doc_id").isNotNull() & F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = {r["lang"]: r["count"] for r in known.groupBy("lang").count().orderBy(F.desc("count"), "lang").limit(train_docs).collect()}
    if not counts:
        return fit([], [])
    each = max(1, train_docs // len(counts))
    draw = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 32)) / F.lit(float(1 << 32))
    share = F.create_map(*[x for lang, n in counts.items() for x in (F.lit(lang), F.lit(min(1.0, 1.3 * each / n + 10 / n)))])
    drawn = known.filter(draw < F.element_at(share, F.col("lang"))).select("doc_id", "lang").distinct().orderBy(F.xxhash64("doc_id"), "doc_id", "lang").limit(2 * train_docs)
    place = F.row_number().over(W.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id"))
    chosen = drawn.withColumn("place", place).filter(F.col("place") <= each).drop("place")
    rows = known.select("doc_id", "lang", "text").join(F.broadcast(chosen), ["doc_id", "lang"], "left_semi").mapInArrow(tidied(_sparse), "doc_id long, lang string, cells binary, amounts binary")
    # Of rows of one number and language the one of the least row counts.
    got = rows.groupBy("doc_id", "lang").agg(F.min(F.struct("cells", "amounts")).alias("r")).orderBy(F.xxhash64("doc_id"), "doc_id", "lang").select("lang", "r.*").collect()

    def dense(numbers: Sequence[int]) -> np.ndarray:
        out = np.zeros((len(numbers), DIMENSIONS), np.float32)
        for row, i in zip(out, numbers, strict=True):
            row[np.frombuffer(got[i]["cells"], "<u2")] = np.frombuffer(got[i]["amounts"], "<f4")
        return out

    return fit_rows(dense, [r["lang"] for r in got], landmarks)


def identify(docs: DataFrame, model: Model | None = None) -> DataFrame:
    """doc_id, lang_pred and score of every document."""
    shared = docs.sparkSession.sparkContext.broadcast(model or train(docs))

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names, scores = shared.value.predict_column(batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(names, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])

    return docs.select("doc_id", "text").mapInArrow(tidied(each), "doc_id long, lang_pred string, score double")


def keep_known(docs: DataFrame, model: Model | None = None, least_score: float = LEAST_SCORE) -> DataFrame:
    """The documents whose language is told with at least least_score, with all their columns; `und` goes."""
    shared = docs.sparkSession.sparkContext.broadcast(model or train(docs))
    at = docs.columns.index("text")

    def each(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            names, scores = shared.value.predict_column(batch.column(at))
            yield batch.filter(pa.array([n != UNKNOWN and s >= least_score for n, s in zip(names, scores, strict=True)], pa.bool_()))

    return docs.mapInArrow(tidied(each), docs.schema)
